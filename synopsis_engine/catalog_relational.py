"""Relational, aggregate, window and scalar-function queries around the synopses, with their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from .functions import windows as win
from .functions.hashing import fingerprint, row_hash, sql_fingerprint, sql_row_hash
from .operators import relational as rel
from .operators.cells import CountMin
from .sources.io import table

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def add(name: str, sql: str | None, read: str = ""):
    """read: names of tables that the function takes after (spark)."""

    def put(f):
        QUERIES[name] = lambda spark, d: f(*[table(spark, d, t) for t in read.split()])
        if sql is not None:
            SQL[name] = sql
        return f

    return put


# --- projections, predicates, joins, sets -------------------------------------------------------------------------------


@add("rel_project", "select event_id, user_id as uid, round(value * 100)::bigint as cents from events", "events")
def _(e):
    return e.select("event_id", F.col("user_id").alias("uid"), F.round(F.col("value") * 100).cast("long").alias("cents"))


@add("rel_filter_range", "select l_orderkey, l_extendedprice from lineitem where l_extendedprice between 20000 and 40000 and l_returnflag in ('A', 'R') and not l_linestatus like 'F%'", "lineitem")
def _(li):
    keep = F.col("l_extendedprice").between(20000, 40000) & F.col("l_returnflag").isin("A", "R") & ~F.col("l_linestatus").like("F%")
    return li.where(keep).select("l_orderkey", "l_extendedprice")


@add("rel_join_broadcast", "select p_brand, count(*) as n, sum(l_quantity)::bigint as qty from lineitem join part on l_partkey = p_partkey group by 1", "lineitem part")
def _(li, p):
    both = rel.join(li.select("l_partkey", "l_quantity"), p.select("p_partkey", "p_brand"), F.col("l_partkey") == F.col("p_partkey"), strategy="broadcast")
    return both.groupBy("p_brand").agg(F.count("*").alias("n"), F.sum("l_quantity").cast("long").alias("qty"))


def _order_lines(strategy: str):
    def run(o, li):
        both = rel.join(o.select("o_orderkey", "o_orderpriority"), li.select("l_orderkey"), F.col("o_orderkey") == F.col("l_orderkey"), strategy=strategy)
        return both.groupBy("o_orderpriority").agg(F.count("*").alias("n"))

    return run


_LINES = "select o_orderpriority, count(*) as n from orders join lineitem on o_orderkey = l_orderkey group by 1"
add("rel_join_merge", _LINES, "orders lineitem")(_order_lines("merge"))
add("rel_join_hash", _LINES, "orders lineitem")(_order_lines("shuffle_hash"))


@add(
    "rel_outer_repair",
    """with o as (select event_id, (row_number() over (order by event_id) - 1) // 100 as w from events where event_id % 10 <> 3),
 n as (select event_id, (row_number() over (order by event_id) - 1) // 100 as w from events)
 select event_id, o.w::bigint as old_w, n.w::bigint as new_w from o full join n using (event_id) where o.w is distinct from n.w""",
    "events",
)
def _(e):
    number = lambda df, n: win.count_window(win.global_index(df, F.col("event_id"), ["event_id"]), win.CountWindow(100)).select("event_id", F.col("window_id").alias(n))
    both = number(e.where("event_id % 10 <> 3"), "old_w").join(number(e, "new_w"), "event_id", "full_outer")
    return both.where(~F.col("old_w").eqNullSafe(F.col("new_w")))


_LINE = "(select doc_id, unnest(string_split(text, chr(10))) as line from documents)"


@add("rel_semi_members", f"select distinct doc_id from {_LINE} where line in (select text from benchmark)", "documents benchmark")
def _(d, b):
    lines = d.select("doc_id", F.explode(F.split("text", "\n")).alias("line"))
    return lines.join(b.select(F.col("text").alias("line")), "line", "left_semi").select("doc_id").distinct()


@add("rel_anti_false_positive", "select page_id from pages where url not in (select url from pages where page_id % 2 = 0 and url is not null) and url is not null", "pages")
def _(p):
    return p.where("url is not null").join(p.where("page_id % 2 = 0").select("url"), "url", "left_anti").select("page_id")


@add("rel_theta_windows", "select r_regionkey, count(*) as n from nation join region on n_nationkey <= r_regionkey * 5 group by 1", "nation region")
def _(n, r):
    return rel.theta(n, r, F.col("n_nationkey") <= F.col("r_regionkey") * 5).groupBy("r_regionkey").agg(F.count("*").alias("n"))


@add("rel_range_join", "select lo, count(*) as n from (select i * 700 as lo, i * 700 + 1000 as hi from range(12) t(i)) r join events on event_id >= lo and event_id < hi group by 1", "events")
def _(e):
    ranges = e.sparkSession.range(12).select((F.col("id") * 700).alias("lo"), (F.col("id") * 700 + 1000).alias("hi"))
    return rel.range_join(e.select("event_id"), ranges, "event_id", "lo", "hi", 1000).groupBy("lo").agg(F.count("*").alias("n"))


@add(
    "rel_interval_join",
    """select a.event_id as click_id, b.event_id as view_id from events a join events b on a.user_id = b.user_id
 and b.ts between a.ts and a.ts + interval '6 hours' where a.event_type = 'click' and b.event_type = 'view'""",
    "events",
)
def _(e):
    a = e.where("event_type = 'click'").select("user_id", F.col("ts").alias("ta"), F.col("event_id").alias("click_id"))
    b = e.where("event_type = 'view'").select("user_id", F.col("ts").alias("tb"), F.col("event_id").alias("view_id"))
    return rel.interval_join(a, b, "user_id", "ta", "tb", "0 hours", "6 hours").select("click_id", "view_id")


_ASOF = """select q.event_id, s.event_id as found from (select * from events where event_type = 'view') q asof left join
 (select * from events where event_type = 'purchase') s on q.user_id = s.user_id and q.ts {op} s.ts"""


def _asof(direction: str):
    def run(e):
        q = e.where("event_type = 'view'").select("event_id", "user_id", "ts")
        s = e.where("event_type = 'purchase'").select("user_id", "ts", F.col("event_id").alias("found"))
        return rel.asof(q, s, "ts", ["user_id"], "found", direction).select("event_id", "found")

    return run


add("rel_asof", _ASOF.format(op=">="), "events")(_asof("backward"))
add("rel_asof_forward", _ASOF.format(op="<="), "events")(_asof("forward"))


@add("rel_lateral_candidates", "select c_custkey, o_orderkey from customer, lateral (select o_orderkey from orders where o_custkey = c_custkey order by o_totalprice desc, o_orderkey limit 2) t", "customer orders")
def _(c, o):
    best = rel.top_k(o, ["o_custkey"], [F.desc("o_totalprice"), "o_orderkey"], 2)
    return c.select("c_custkey").join(best, F.col("c_custkey") == F.col("o_custkey")).select("c_custkey", "o_orderkey")


@add("rel_cross", "select event_type, r_name from (select distinct event_type from events), region", "events region")
def _(e, r):
    return rel.cross(e.select("event_type").distinct(), r.select("r_name"))


for _kind, _sql in (("union_all", "union all"), ("union", "union"), ("intersect", "intersect"), ("intersect_all", "intersect all"), ("except", "except"), ("except_all", "except all")):
    add(f"rel_{_kind}", f"select o_custkey as k from orders {_sql} select c_custkey from customer", "orders customer")(
        lambda o, c, kind=_kind: rel.set_op(o.select(F.col("o_custkey").alias("k")), c.select(F.col("c_custkey").alias("k")), kind)
    )


@add("rel_dedup", "select distinct md5(text) as h from documents", "documents")
def _(d):
    return rel.dedup(d.select(F.md5("text").alias("h")), ["h"])


@add("rel_topk", "select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 20 offset 5", "orders")
def _(o):
    return rel.order(o.select("o_orderkey", "o_totalprice"), [F.desc("o_totalprice"), "o_orderkey"], 20, 5)


@add("rel_topk_group", "select o_orderpriority, o_orderkey, rk::int as rk from (select *, row_number() over (partition by o_orderpriority order by o_totalprice desc, o_orderkey) as rk from orders) where rk <= 5", "orders")
def _(o):
    return rel.top_k(o, ["o_orderpriority"], [F.desc("o_totalprice"), "o_orderkey"], 5).select("o_orderpriority", "o_orderkey", "rk")


@add("rel_sample_by", None, "documents")
def _(d):
    return rel.sample_by(d.select("doc_id", "lang"), "lang", {"en": 0.1, "fr": 0.3, "de": 0.3, "es": 0.3})


# --- aggregates ---------------------------------------------------------------------------------------------------------


@add(
    "agg_basic",
    "select l_returnflag, count(*) as n, sum(l_quantity)::bigint as qty, round(avg(l_extendedprice), 4) as price, min(l_quantity) as lo, max(l_quantity) as hi, round(stddev(l_quantity), 6) as sd from lineitem group by 1",
    "lineitem",
)
def _(li):
    return li.groupBy("l_returnflag").agg(
        F.count("*").alias("n"), F.sum("l_quantity").cast("long").alias("qty"), F.round(F.avg("l_extendedprice"), 4).alias("price"),
        F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi"), F.round(F.stddev("l_quantity"), 6).alias("sd"),
    )


@add("agg_count_distinct", "select l_returnflag, count(distinct l_partkey) as parts, count(distinct l_suppkey) as suppliers from lineitem group by 1", "lineitem")
def _(li):
    return li.groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("suppliers"))


@add("agg_filtered", "select event_type, count(*) filter (value > 50) as high, count(*) filter (value <= 50) as low from events group by 1", "events")
def _(e):
    return e.groupBy("event_type").agg(F.count_if(F.col("value") > 50).alias("high"), F.count_if(F.col("value") <= 50).alias("low"))


_CM = CountMin(width=256, depth=5, hash="portable")


@add("agg_rollup_states", f"with f as (select {sql_fingerprint('user_id')} as x from events) select r, c, count(*)::bigint as v from ({' union all '.join(f'select {r} as r, {sql_row_hash("x", r, 256)} as c from f' for r in range(5))}) group by all", "events")
def _(e):
    return _CM.combine([], _CM.partial(e, ["event_type"], "user_id"))


@add("agg_cube_counts", "select coalesce(event_type, 'all') as event_type, coalesce(user_id % 3, -1)::bigint as g, count(*) as n from events group by cube (event_type, user_id % 3)", "events")
def _(e):
    cubed = e.withColumn("g", F.col("user_id") % 3).cube("event_type", "g").agg(F.count("*").alias("n"))
    return cubed.select(F.coalesce("event_type", F.lit("all")).alias("event_type"), F.coalesce("g", F.lit(-1)).cast("long").alias("g"), "n")


@add("agg_grouping_sets", "select coalesce(l_returnflag, '-') as f, coalesce(l_linestatus, '-') as s, count(*) as n from lineitem group by grouping sets ((l_returnflag), (l_linestatus), ())", "lineitem")
def _(li):
    sets = rel.agg_sets(li, [["l_returnflag"], ["l_linestatus"], []], ["l_returnflag", "l_linestatus"], n=F.count("*"))
    return sets.select(F.coalesce("l_returnflag", F.lit("-")).alias("f"), F.coalesce("l_linestatus", F.lit("-")).alias("s"), "n")


@add("agg_pivot_types", "select user_id % 10 as g, count(*) filter (event_type = 'view') as view, count(*) filter (event_type = 'click') as click from events group by 1", "events")
def _(e):
    wide = rel.pivot(e.withColumn("g", F.col("user_id") % 10), ["g"], "event_type", ["view", "click"], F.count(F.lit(1)))
    return wide.select("g", *[F.coalesce(c, F.lit(0)).alias(c) for c in ("view", "click")])


@add("agg_bits", "select event_type, bit_or(user_id) as o, bit_and(user_id) as a, bit_xor(user_id) as x from events group by 1", "events")
def _(e):
    return e.groupBy("event_type").agg(F.bit_or("user_id").alias("o"), F.bit_and("user_id").alias("a"), F.bit_xor("user_id").alias("x"))


@add("agg_percentiles", "select event_type, round(quantile_cont(value, 0.25), 6) as q1, round(median(value), 6) as q2 from events group by 1", "events")
def _(e):
    return e.groupBy("event_type").agg(F.round(F.percentile("value", 0.25), 6).alias("q1"), F.round(F.median("value"), 6).alias("q2"))


@add("agg_arg_extremes", "select event_type, max_by(event_id, event_id) as newest, min_by(user_id, event_id) as first_user from events group by 1", "events")
def _(e):
    return e.groupBy("event_type").agg(F.max_by("event_id", "event_id").alias("newest"), F.min_by("user_id", "event_id").alias("first_user"))


@add("agg_group_distinct_windows", "select time_bucket(interval '4 hours', ts) as window_start, event_type, count(distinct user_id) as users from events group by 1, 2", "events")
def _(e):
    return win.bucket(e, "ts", win.tumbling(4 * 3600)).groupBy("window_start", "event_type").agg(F.count_distinct("user_id").alias("users"))


# --- window functions ----------------------------------------------------------------------------------------------------


@add(
    "win_ranking",
    """select o_orderkey, row_number() over w as rn, rank() over w as rk, dense_rank() over w as dr, ntile(4) over (partition by o_orderpriority order by o_totalprice, o_orderkey) as q,
 round(percent_rank() over w, 6) as pr, round(cume_dist() over w, 6) as cd from orders window w as (partition by o_orderpriority order by o_totalprice, o_orderkey)""",
    "orders",
)
def _(o):
    w = W.partitionBy("o_orderpriority").orderBy("o_totalprice", "o_orderkey")
    long = lambda c: c.over(w).cast("long")
    return o.select(
        "o_orderkey", long(F.row_number()).alias("rn"), long(F.rank()).alias("rk"), long(F.dense_rank()).alias("dr"), long(F.ntile(4)).alias("q"),
        F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"),
    )


@add("win_lag_gap", "select event_id, event_id - lag(event_id) over w as gap, lead(event_id) over w as nxt from events window w as (partition by user_id order by ts, event_id)", "events")
def _(e):
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    return e.select("event_id", (F.col("event_id") - F.lag("event_id").over(w)).alias("gap"), F.lead("event_id").over(w).alias("nxt"))


@add("win_running", "select event_id, sum(user_id) over (partition by event_type order by event_id rows unbounded preceding)::bigint as s from events", "events")
def _(e):
    return e.select("event_id", F.sum("user_id").over(W.partitionBy("event_type").orderBy("event_id").rowsBetween(W.unboundedPreceding, 0)).alias("s"))


@add("win_moving", "select event_id, round(avg(value) over (partition by event_type order by event_id rows between 4 preceding and current row), 6) as m from events", "events")
def _(e):
    return e.select("event_id", F.round(F.avg("value").over(W.partitionBy("event_type").orderBy("event_id").rowsBetween(-4, 0)), 6).alias("m"))


@add("win_range_time", "select event_id, count(*) over (partition by user_id order by ts range between interval '1 day' preceding and current row) as n from events", "events")
def _(e):
    e.createOrReplaceTempView("_win_events")
    return e.sparkSession.sql("select event_id, count(*) over (partition by user_id order by ts range between interval 1 day preceding and current row) as n from _win_events")


@add("win_last_known", "select event_id, last_value(case when event_type = 'view' then value end ignore nulls) over (partition by user_id order by ts, event_id) as v from events", "events")
def _(e):
    seen = F.when(F.col("event_type") == "view", F.col("value"))
    return e.select("event_id", F.last(seen, ignorenulls=True).over(W.partitionBy("user_id").orderBy("ts", "event_id")).alias("v"))


# --- scalar functions -----------------------------------------------------------------------------------------------------


@add("fn_hash_portable", f"select user_id, {sql_fingerprint('user_id')} as x, {sql_row_hash(sql_fingerprint('user_id'), 0, 256)} as c, bit_count(user_id)::int as bits from (select distinct user_id from events)", "events")
def _(e):
    u = e.select("user_id").distinct()
    return u.select("user_id", fingerprint(F.col("user_id")).alias("x"), row_hash(fingerprint(F.col("user_id")), 0, 256).alias("c"), F.bit_count("user_id").alias("bits"))


@add("fn_math_buckets", "select event_id, floor(value / 10)::bigint as b, ceil(ln(value + 1))::bigint as l, round(sqrt(value), 6) as s, least(greatest(value, 10), 90) as k from events", "events")
def _(e):
    return e.select(
        "event_id", F.floor(F.col("value") / 10).alias("b"), F.ceil(F.log(F.col("value") + 1)).alias("l"), F.round(F.sqrt("value"), 6).alias("s"),
        F.least(F.greatest("value", F.lit(10.0)), F.lit(90.0)).alias("k"),
    )


@add("fn_time_slices", "select event_id, time_bucket(interval '1 hour', ts) as h, date_trunc('day', ts)::date as d, (ts + interval '90 minutes') as later, extract(hour from ts)::int as hr from events", "events")
def _(e):
    return win.slice_of(e, "ts", win.Sliding(14400, 3600)).select("event_id", F.col("slice_start").alias("h"), F.to_date("ts").alias("d"), (F.col("ts") + F.expr("interval 90 minutes")).alias("later"), F.hour("ts").alias("hr"))


@add("fn_tokens", "select t, count(*) as n from (select unnest(string_split(lower(text), ' ')) as t from documents) where t <> '' group by 1", "documents")
def _(d):
    return d.select(F.explode(F.split(F.lower("text"), " ")).alias("t")).where("t <> ''").groupBy("t").agg(F.count("*").alias("n"))


@add("fn_urls", "select page_id, regexp_extract(url, '^https?://([^/]+)', 1) as host, length(url)::int as n from pages", "pages")
def _(p):
    return p.select("page_id", F.regexp_extract("url", "^https?://([^/]+)", 1).alias("host"), F.length("url").alias("n"))


@add("fn_array_pack", "select vec_id, round(list_sum(embedding::double[]), 4) as s, round(list_max(embedding)::double, 6) as hi, len(list_filter(embedding, lambda x: x > 0))::int as pos from embeddings", "embeddings")
def _(e):
    total = F.aggregate("embedding", F.lit(0.0), lambda a, x: a + x.cast("double"))
    return e.select("vec_id", F.round(total, 4).alias("s"), F.round(F.array_max("embedding").cast("double"), 6).alias("hi"), F.size(F.filter("embedding", lambda x: x > 0)).alias("pos"))


@add("fn_map_merge", "select event_type, count(*) filter (user_id % 2 = 0) as even, count(*) filter (user_id % 2 = 1) as odd from events group by 1", "events")
def _(e):
    counts = e.groupBy("event_type", (F.col("user_id") % 2).alias("k")).agg(F.count("*").alias("n"))
    packed = counts.groupBy("event_type").agg(F.map_from_entries(F.collect_list(F.struct("k", "n"))).alias("m"))
    at = lambda k: F.coalesce(F.element_at("m", F.lit(k).cast("long")), F.lit(0))
    return packed.select("event_type", at(0).alias("even"), at(1).alias("odd"))


@add("fn_json_key", "select json_extract_string(props, '$.k')::int as k, count(*) as n from events group by 1", "events")
def _(e):
    return e.groupBy(F.get_json_object("props", "$.k").cast("int").alias("k")).agg(F.count("*").alias("n"))


@add("fn_nulls", "select event_id, coalesce(nullif(event_type, 'view'), 'seen') as t, case when value > 50 then 'high' else 'low' end as h from events", "events")
def _(e):
    return e.select("event_id", F.coalesce(F.nullif("event_type", F.lit("view")), F.lit("seen")).alias("t"), F.when(F.col("value") > 50, "high").otherwise("low").alias("h"))


@add("fn_casts", "select event_id, value::decimal(18, 2)::double as v, user_id::varchar as u, try_cast(event_type as bigint) is null as bad from events", "events")
def _(e):
    return e.select("event_id", F.col("value").cast("decimal(18,2)").cast("double").alias("v"), F.col("user_id").cast("string").alias("u"), F.col("event_type").try_cast("long").isNull().alias("bad"))


