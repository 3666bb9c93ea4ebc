"""Named queries of the engine with their SQL for DuckDB. Registration: name -> (query, SQL or None)."""

from __future__ import annotations

import math
import pickle
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import windows as win
from .functions.hashing import sql_fingerprint, sql_row_hash, sql_sign_hash
from .operators import baselines, late, sequential
from .operators.cells import PRESETS, BloomFilter, CountMin, CuckooFilter, DDSketch, EquiDepthHistogram, EquiWidthHistogram, FastAgms, HyperLogLog
from .operators.samples import BiasedReservoir, FifoSample, ReservoirSample
from .operators.wavelet import HaarWavelet, Manager, SliceManager, local_left, local_right
from .plans import planner
from .plans.job import SynopsisJob
from .sources.io import combine, keyed, table

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}

#: Parameters of the test workloads.
W, D = 256, 5
H4 = win.Sliding(4 * 3600, 3600)
T4 = win.tumbling(4 * 3600)
UNEVEN = win.Sliding(5 * 3600, 2 * 3600)
PORTABLE = "portable"  # cells that DuckDB gives as well
CM, AGMS = CountMin(width=W, depth=D, hash=PORTABLE), FastAgms(width=W, depth=D, hash=PORTABLE)
HLL, BLOOM, CUCKOO = HyperLogLog(4096, PORTABLE), BloomFilter(1024, 4, hash=PORTABLE), CuckooFilter(8, 1 << 10, 8, PORTABLE)
DD, EQW, EQD = DDSketch(alpha=0.05), EquiWidthHistogram(lo=0.0, hi=110000.0, n_buckets=100), EquiDepthHistogram(alpha=0.1, n_buckets=20)
GAMMA = DD.gamma


def add(name: str, sql: str | None = None):
    def put(f: Query) -> Query:
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return put


def events(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "events")


# --- count-min ---------------------------------------------------------------------------------------------------------

FP = sql_fingerprint("user_id")
CELLS = " union all ".join(f"select *, {r} as r, {sql_row_hash('x', r, W)} as c from f" for r in range(D))


def sql_windows(w: win.Sliding) -> str:
    """Rows of f to each of their windows, as ws."""
    return f"""select c.*, b - to_seconds(k * {w.slide}) as ws from (select *, time_bucket(interval '{w.slide} seconds', ts) as b from cells) c,
 range({w.overlap}) t(k) where b - to_seconds(k * {w.slide}) + to_seconds({w.length}) > ts"""


def sql_cells(w: win.Sliding, extra: str = "", source: str = "events") -> str:
    e = f"{extra}, " if extra else ""
    return f"""with f as (select *, {FP} as x from {source}), cells as ({CELLS})
select {e}ws as window_start, r, c, count(*)::bigint as v from ({sql_windows(w)}) group by all"""


def job(spark: SparkSession, d: str, w, **more) -> SynopsisJob:
    return SynopsisJob(events(spark, d), CM, "user_id", "ts", w, **more)


@add("cm_cells_tumbling", sql_cells(T4))
def _(spark, d):
    return job(spark, d, T4).synopses().drop("window_end")


@add("cm_cells_sliding_bucketed", sql_cells(H4))
def _(spark, d):
    return CM.partial(win.bucket(events(spark, d), "ts", H4), ["window_start"], "user_id")


@add("cm_cells_sliding_sliced", sql_cells(H4))
def _(spark, d):
    return job(spark, d, H4).synopses().drop("window_end")


@add("cm_cells_sliding_uneven", sql_cells(UNEVEN))
def _(spark, d):
    return job(spark, d, UNEVEN).synopses().drop("window_end")


WIDE = win.Sliding(16 * 3600, 3600)


@add("cm_overlap16_bucketed", sql_cells(WIDE))
def _(spark, d):
    return CM.partial(win.bucket(events(spark, d), "ts", WIDE), ["window_start"], "user_id")


@add("cm_overlap16_sliced", sql_cells(WIDE))
def _(spark, d):
    return job(spark, d, WIDE).synopses().drop("window_end")


@add("cm_cells_stratified", sql_cells(H4, "event_type"))
def _(spark, d):
    return job(spark, d, H4, output="stratified", partition_by="event_type").synopses().drop("window_end")


def sql_sessions(gap: int, by: str, source: str = "events") -> str:
    part = f"partition by {by} " if by else ""
    comma = f"{by}, " if by else ""
    return f"""with a as (select *, case when ts > lag(ts) over ({part}order by ts) + to_seconds({gap}) then 1 else 0 end as nw from {source}),
 b as (select *, sum(nw) over ({part}order by ts) as sid from a),
 f as (select *, {FP} as x, min(ts) over (partition by {comma}sid) as session_start,
  max(ts) over (partition by {comma}sid) + to_seconds({gap}) as session_end from b), cells as ({CELLS})"""


@add("cm_cells_session", sql_sessions(6 * 3600, "user_id") + " select user_id, session_start, session_end, r, c, count(*)::bigint as v from cells group by all")
def _(spark, d):
    rows = win.sessions(events(spark, d), "ts", 6 * 3600, ["user_id"], ["event_id"])
    return CM.partial(rows, ["user_id", "session_start", "session_end"], "user_id")


@add("cm_cells_global_session", sql_sessions(900, "") + " select session_start, session_end, r, c, count(*)::bigint as v from cells group by all")
def _(spark, d):
    return job(spark, d, win.Session(900)).synopses()


@add(
    "cm_cells_count_window",
    f"""with i as (select *, ((row_number() over (order by ts, event_id) - 1) // 500)::bigint as window_id from events),
 f as (select *, {FP} as x from i), cells as ({CELLS}) select window_id, r, c, count(*)::bigint as v from cells group by all""",
)
def _(spark, d):
    rows = win.global_index(events(spark, d), F.col("event_id"), ["ts", "event_id"])
    return CM.partial(win.count_window(rows, win.CountWindow(500)), ["window_id"], "user_id")


POINTS = f"""cmw as ({sql_cells(H4)}), keys as (select distinct user_id, {FP} as x from events),
 kc as ({" union all ".join(f"select user_id, {r} as r, {sql_row_hash('x', r, W)} as c from keys" for r in range(D))}),
 cand as (select distinct b - to_seconds(k * {H4.slide}) as window_start, user_id from (select *, time_bucket(interval '{H4.slide} seconds', ts) as b from events),
  range({H4.overlap}) t(k) where b - to_seconds(k * {H4.slide}) + to_seconds({H4.length}) > ts),
 pts as (select cand.window_start, cand.user_id, min(coalesce(cmw.v, 0))::bigint as estimate
  from cand join kc on kc.user_id = cand.user_id
  left join cmw on cmw.window_start = cand.window_start and cmw.r = kc.r and cmw.c = kc.c group by all)"""


def _points(spark, d):
    """Window states, and the keys that each window's elements name: candidates grow with the data, not with windows times keys."""
    states = job(spark, d, H4).synopses().drop("window_end")
    held = win.slice_of(events(spark, d), "ts", H4).select("slice_start", "user_id").distinct()
    return states, win.assemble(held, H4).select("window_start", "user_id").distinct()


@add("cm_point", f"with {POINTS} select * from pts")
def _(spark, d):
    states, grid = _points(spark, d)
    return CM.point(states, grid, ["window_start"], "user_id")


@add(
    "cm_topk_window",
    f"with {POINTS} select * from (select *, row_number() over (partition by window_start order by estimate desc, user_id)::int as rk from pts) where rk <= 10",
)
def _(spark, d):
    states, grid = _points(spark, d)
    return CM.top_k(states, grid, ["window_start"], "user_id", 10)


def sql_matrix(source: str, key: str, signed: bool, name: str) -> str:
    v = lambda r: sql_sign_hash("x", r) if signed else "1"
    rows = " union all ".join(f"select {r} as r, {sql_row_hash('x', r, W)} as c, {v(r)} as s from {name}x" for r in range(D))
    return f"{name}x as (select {sql_fingerprint(key)} as x from {source}), {name} as (select r, c, sum(s)::bigint as v from ({rows}) group by r, c)"


JOINED = "select r, sum(o.v * l.v)::bigint as e from o join l using (r, c) group by r"


@add("cm_inner_product", f"with {sql_matrix('orders', 'o_orderkey', False, 'o')}, {sql_matrix('lineitem', 'l_orderkey', False, 'l')} select min(e) as estimate from ({JOINED})")
def _(spark, d):
    a, b = CM.partial(table(spark, d, "orders"), [], "o_orderkey"), CM.partial(table(spark, d, "lineitem"), [], "l_orderkey")
    return CM.inner_product(a, b)


MEDIAN = "list_sort(list(e))[3] as estimate"


@add("agms_cells", f"with {sql_matrix('lineitem', 'l_suppkey', True, 'a')} select r, c, v from a")
def _(spark, d):
    return AGMS.partial(table(spark, d, "lineitem"), [], "l_suppkey")


@add("agms_f2", f"with {sql_matrix('lineitem', 'l_suppkey', True, 'a')} select {MEDIAN} from (select r, sum(v * v)::bigint as e from a group by r)")
def _(spark, d):
    return AGMS.second_moment(AGMS.partial(table(spark, d, "lineitem"), [], "l_suppkey"))


@add("agms_join_size", f"with {sql_matrix('orders', 'o_orderkey', True, 'o')}, {sql_matrix('lineitem', 'l_orderkey', True, 'l')} select {MEDIAN} from ({JOINED})")
def _(spark, d):
    a, b = AGMS.partial(table(spark, d, "orders"), [], "o_orderkey"), AGMS.partial(table(spark, d, "lineitem"), [], "l_orderkey")
    return AGMS.join_size(a, b)


_AGMS_KEYS = " union all ".join(f"select l_suppkey, {r} as r, {sql_row_hash('x', r, W)} as c, {sql_sign_hash('x', r)} as s from k" for r in range(D))


@add(
    "agms_point",
    f"""with {sql_matrix('lineitem', 'l_suppkey', True, 'a')}, k as (select distinct l_suppkey, {sql_fingerprint('l_suppkey')} as x from lineitem),
 q as ({_AGMS_KEYS}) select l_suppkey, list_sort(list(coalesce(v, 0) * s))[3]::bigint as estimate from q left join a using (r, c) group by l_suppkey""",
)
def _(spark, d):
    li = table(spark, d, "lineitem")
    return AGMS.point(AGMS.partial(li, [], "l_suppkey"), li.select("l_suppkey").distinct(), [], "l_suppkey")


# --- HyperLogLog -------------------------------------------------------------------------------------------------------


def sql_hll(scope: str, source: str, key: str) -> str:
    s = f"{scope}, " if scope else ""
    a, b = sql_fingerprint(key), sql_fingerprint(key, 1)
    return f"""hr as (select {s}({a} >> 20)::int as reg, max(case when {b} = 0 then 33 else 33 - length(bin({b})) end)::int as v from {source} group by all)"""


def sql_hll_estimate(scope: str) -> str:
    s, m = (f"{scope}, " if scope else ""), 4096
    alpha = 0.7213 / (1 + 1.079 / m)
    return f"""select {s}round(case when {alpha * m * m} / (z + {m} - n) <= {2.5 * m} and {m} - n > 0 then {m} * ln({m}::double / ({m} - n))
 else {alpha * m * m} / (z + {m} - n) end, 6) as estimate from (select {s}sum(pow(2.0::double, -v)) as z, count(*) as n from hr group by all)"""


@add("hll_registers_windowed", f"with {sql_hll('ws', '''(select *, time_bucket(interval '4 hours', ts) as ws from events)''', 'user_id')} select ws as window_start, reg, v from hr")
def _(spark, d):
    return HLL.partial(win.bucket(events(spark, d), "ts", T4), ["window_start"], "user_id")


def _rounded(df: DataFrame, *cols: str) -> DataFrame:
    return df.withColumns({c: F.round(F.col(c).cast("double"), 6) for c in cols or ("estimate",)})


@add("hll_estimate", f"with {sql_hll('', 'lineitem', 'l_partkey')} {sql_hll_estimate('')}")
def _(spark, d):
    return _rounded(HLL.distinct(HLL.partial(table(spark, d, "lineitem"), [], "l_partkey"), []))


@add("hll_estimate_grouped", f"with {sql_hll('event_type', 'events', 'user_id')} {sql_hll_estimate('event_type')}")
def _(spark, d):
    return _rounded(HLL.distinct(HLL.partial(events(spark, d), ["event_type"], "user_id"), ["event_type"]))


# --- membership --------------------------------------------------------------------------------------------------------

_BITS = " union all ".join(f"select *, {sql_row_hash('x', 100 + i, 1024)} as pos from bx" for i in range(4))
_PROBE_BITS = " union all ".join(f"select *, {sql_row_hash('x', 100 + i, 1024)} as pos from px" for i in range(4))
SQL_BLOOM = f"bx as (select {sql_fingerprint('text')} as x from benchmark where text is not null), bb as (select distinct pos from ({_BITS}))"
SQL_PROBES = "probes as (select distinct line from (select unnest(string_split(text, chr(10))) as line from documents) where line <> '')"


def _bloom(spark, d):
    return BLOOM.partial(table(spark, d, "benchmark"), [], "text")


def _probes(spark, d):
    lines = table(spark, d, "documents").select(F.explode(F.split("text", "\n")).alias("line")).where("line <> ''")
    return lines.distinct()


@add("bloom_bits", f"with {SQL_BLOOM} select pos, 1 as v from bb")
def _(spark, d):
    return _bloom(spark, d)


@add(
    "bloom_contains",
    f"""with {SQL_BLOOM}, {SQL_PROBES}, px as (select line, {sql_fingerprint('line')} as x from probes),
 pb as (select distinct line, pos from ({_PROBE_BITS})) select line, count(bb.pos) = count(*) as member from pb left join bb using (pos) group by line""",
)
def _(spark, d):
    return BLOOM.contains(_bloom(spark, d), _probes(spark, d), [], "line")


@add("bloom_fill", f"with {SQL_BLOOM} select count(*) as set_bits, round(count(*) / 1024.0::double, 6) as fill, round(-256.0::double * ln(1 - count(*) / 1024.0::double), 6) as cardinality from bb")
def _(spark, d):
    return _rounded(BLOOM.fill(_bloom(spark, d), []), "fill", "cardinality")


def sql_cuckoo(source: str, key: str) -> str:
    return f"""select *, least(i, j) as b1, greatest(i, j) as b2 from (select *, xor(i, (fp * {0x5BD1E995}) % 1024) as j from
 (select *, {sql_fingerprint(key)} % 1024 as i, {sql_fingerprint(key, 1)} % 255 + 1 as fp from {source}))"""


@add("cuckoo_fingerprints", f"select b1, b2, fp, count(*)::bigint as v from ({sql_cuckoo('pages', 'url')}) group by all")
def _(spark, d):
    return CUCKOO.partial(table(spark, d, "pages"), [], "url")


_EVEN = "(select * from pages where page_id % 2 = 0)"


@add(
    "cuckoo_contains",
    f"with s as (select distinct b1, b2, fp from ({sql_cuckoo(_EVEN, 'url')})) select page_id, s.fp is not null as member from ({sql_cuckoo('pages', 'url')}) p left join s using (b1, b2, fp)",
)
def _(spark, d):
    pages = table(spark, d, "pages")
    state = CUCKOO.partial(pages.where("page_id % 2 = 0"), [], "url")
    return CUCKOO.contains(state, pages.select("page_id", "url"), [], "url").drop("url")


@add("cuckoo_after_delete", f"select b1, b2, fp, sum(case when page_id % 3 = 0 then 0 else 1 end)::bigint as v from ({sql_cuckoo('pages', 'url')}) group by all having v <> 0")
def _(spark, d):
    pages = table(spark, d, "pages")
    return CUCKOO.remove([], CUCKOO.partial(pages, [], "url"), pages.where("page_id % 3 = 0"), "url")


@add("cuckoo_layout_contains", "select page_id, true as ok from pages where url is not null")
def _(spark, d):
    pages = table(spark, d, "pages").where("url is not null").select("page_id", "url")
    state = sequential.build(pages, [], "url", lambda: sequential.CuckooLayout(buckets=1 << 10), "state binary", lambda k, s: {"state": [pickle.dumps(s)]})
    return sequential.members(pages, "url", state.head()["state"], "ok").drop("url")


# --- histograms and quantiles ------------------------------------------------------------------------------------------

_EQW = "select (case when l_extendedprice < 0 then -1 when l_extendedprice >= 110000 then 100 else floor((l_extendedprice - 0.0) / 110000.0::double * 100) end)::int as bucket, count(*)::bigint as v from lineitem where l_extendedprice is not null group by all"


@add("eqwidth_hist", _EQW)
def _(spark, d):
    return EQW.partial(table(spark, d, "lineitem"), [], "l_extendedprice")


@add(
    "eqwidth_range_count",
    f"select round(sum(v * greatest(0.0, least(bucket * 1100.0 + 1100.0, 40000.0) - greatest(bucket * 1100.0, 20000.0)) / 1100.0)::double, 6) as estimate from ({_EQW}) where bucket between 0 and 99",
)
def _(spark, d):
    return _rounded(EQW.range_count(EQW.partial(table(spark, d, "lineitem"), [], "l_extendedprice"), [], 20000.0, 40000.0))


def sql_dd(source: str, value: str, gamma: float, scope: str = "") -> str:
    s = f"{scope}, " if scope else ""
    return f"""select {s}sign({value})::int as sign, (case when {value} = 0 then 0 else ceil(ln(abs({value})) / {math.log(gamma)!r}::double) end)::int as bin,
 count(*)::bigint as v from {source} where {value} is not null group by all"""


def _value(gamma: float) -> str:
    return f"sign * pow({gamma!r}::double, bin) * 2 / {gamma + 1!r}::double"


def _cum(inner: str, scope: str = "") -> str:
    p = f"partition by {scope} " if scope else ""
    return f"select *, sum(v) over ({p}order by sign, sign * bin) as cum, sum(v) over ({p}) as n from ({inner})"


@add("dd_bins", sql_dd("events", "value", GAMMA, "event_type"))
def _(spark, d):
    return DD.partial(events(spark, d), ["event_type"], "value")


QS = (0.01, 0.25, 0.5, 0.75, 0.95, 0.99)


@add(
    "dd_quantiles",
    f"""select event_type, q, round({_value(GAMMA)}, 6) as estimate from ({_cum(sql_dd("events", "value", GAMMA, "event_type"), "event_type")}),
 (select unnest([{", ".join(f"{q}::double" for q in QS)}]) as q) where cum > floor(q * (n - 1)) and cum - v <= floor(q * (n - 1))""",
)
def _(spark, d):
    return _rounded(DD.quantile(DD.partial(events(spark, d), ["event_type"], "value"), ["event_type"], list(QS)))


@add("dd_rank", f"select sum(case when {_value(GAMMA)} <= 50 then v else 0 end)::bigint as rank, sum(v)::bigint as n from ({sql_dd('events', 'value', GAMMA)})")
def _(spark, d):
    return DD.rank(DD.partial(events(spark, d), [], "value"), [], 50.0)


@add("dd_zero_negative", sql_dd("(select case when c_custkey % 50 = 0 then 0.0::double else c_acctbal end as b from customer)", "b", GAMMA))
def _(spark, d):
    rows = table(spark, d, "customer").select(F.when(F.col("c_custkey") % 50 == 0, F.lit(0.0)).otherwise(F.col("c_acctbal")).alias("b"))
    return DD.partial(rows, [], "b")


_EQD = _cum(sql_dd("orders", "o_totalprice", EQD.gamma))


@add(
    "eqdepth_bounds",
    f"select i::int as i, round({_value(EQD.gamma)}, 6) as bound from ({_EQD}), range(1, 20) t(i) where cum >= ceil(i * n / 20.0::double) and cum - v < ceil(i * n / 20.0::double)",
)
def _(spark, d):
    return _rounded(EQD.bounds(EQD.partial(table(spark, d, "orders"), [], "o_totalprice"), []), "bound")


@add("eqdepth_range_count", f"select sum(case when {_value(EQD.gamma)} between 50000 and 150000 then v else 0 end)::bigint as estimate from ({sql_dd('orders', 'o_totalprice', EQD.gamma)})")
def _(spark, d):
    return EQD.range_count(EQD.partial(table(spark, d, "orders"), [], "o_totalprice"), [], 50000.0, 150000.0)


# --- samples -----------------------------------------------------------------------------------------------------------


def sql_priority(row_id: str, seed: int = 42) -> str:
    return f"('0x' || substr(md5(({row_id})::varchar || '-{seed}'), 1, 8))::bigint"


RES, FIFO, BIASED = ReservoirSample(50), FifoSample(50), BiasedReservoir(50, rate=1 / 50)


@add(
    "reservoir_rows",
    f"""select window_start, event_id, user_id, priority from (select *, row_number() over (partition by window_start order by priority, event_id) as rn
 from (select *, time_bucket(interval '4 hours', ts) as window_start, {sql_priority("event_id")} as priority from events)) where rn <= 50""",
)
def _(spark, d):
    rows = RES.partial(win.bucket(events(spark, d), "ts", T4), ["window_start"], "event_id")
    return rows.select("window_start", "event_id", "user_id", "priority")


@add(
    "reservoir_avg",
    f"select round(avg(o_totalprice), 6) as estimate, round(stddev(o_totalprice) / sqrt(count(*)), 6) as stderr from (select * from orders order by {sql_priority('o_orderkey')}, o_orderkey limit 50)",
)
def _(spark, d):
    one = table(spark, d, "orders").withColumn("all", F.lit(0))
    state = RES.keep_salted(one.withColumn("priority", _priority("o_orderkey")), ["all"], ["priority", "o_orderkey"], 16, F.col("o_orderkey"))
    return _rounded(RES.mean(state, ["all"], "o_totalprice").drop("all"), "estimate", "stderr")


def _priority(col: str):
    from .operators.samples import hash_priority

    return hash_priority(F.col(col), 42)


@add("reservoir_classic")
def _(spark, d):
    rows = lambda k, s: {"event_type": [k[0]], "seen": [s.seen], "kept": [len(s.rows)], "mean": [float(sum(s.rows) / len(s.rows))]}
    return sequential.build(events(spark, d), ["event_type"], "value", lambda: sequential.ClassicReservoir(50), "event_type string, seen long, kept long, mean double", rows)


@add("biased_classic")
def _(spark, d):
    rows = lambda k, s: {"event_type": [k[0]], "seen": [s.seen], "kept": [len(s.rows)]}
    return sequential.build(events(spark, d), ["event_type"], "event_id", lambda: sequential.ClassicBiasedReservoir(50), "event_type string, seen long, kept long", rows)


@add("fifo_last_k", "select event_type, event_id, ts from (select *, row_number() over (partition by event_type order by ts desc, event_id desc) as rn from events) where rn <= 50")
def _(spark, d):
    return FIFO.partial(events(spark, d), ["event_type"], "ts", "event_id").select("event_type", "event_id", "ts")


@add("fifo_turns", "select conv_id, turn, role from (select *, row_number() over (partition by conv_id order by turn desc, role desc) as rn from conversations) where rn <= 3")
def _(spark, d):
    return FifoSample(3).partial(table(spark, d, "conversations"), ["conv_id"], "turn", "role").select("conv_id", "turn", "role")


@add(
    "biased_rows",
    f"""select event_type, event_id, priority from (select *, row_number() over (partition by event_type order by priority, event_id) as rn from
 (select *, round(ln(-ln(({sql_priority("event_id")} + 0.5::double) / 4294967296.0::double)) - event_id * 0.02::double, 6) as priority from events)) where rn <= 50""",
)
def _(spark, d):
    return BIASED.partial(events(spark, d), ["event_type"], "event_id", "event_id").select("event_type", "event_id", "priority")


@add(
    "stratified_sample_rates",
    f"""with l as (select d.doc_id, lang, quality, toxic from documents d join labels using (doc_id)),
 s as (select *, row_number() over (partition by lang order by {sql_priority("doc_id")}, doc_id) as rn from l)
 select lang, count(*) as n, round(avg(quality), 6) as quality_rate, round(avg(toxic), 6) as toxic_rate from s where rn <= 50 group by lang""",
)
def _(spark, d):
    rows = table(spark, d, "documents").select("doc_id", "lang").join(table(spark, d, "labels"), "doc_id")
    s = RES.partial(rows, ["lang"], "doc_id")
    return s.groupBy("lang").agg(F.count("*").alias("n"), F.round(F.avg("quality"), 6).alias("quality_rate"), F.round(F.avg("toxic"), 6).alias("toxic_rate"))


# --- wavelets and managers ---------------------------------------------------------------------------------------------

LINE_ORDER = "l_shipdate, l_orderkey, l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice"
FULL, TRIMMED = HaarWavelet(None), HaarWavelet(64)
SQL_SEQ = f"seq as (select row_number() over (order by {LINE_ORDER}) - 1 as idx, l_quantity::bigint as value from lineitem)"
SQL_EV = "ev as (select row_number() over (order by ts, event_id) - 1 as idx, round(value * 100)::bigint as value, ts from events)"


def line_sequence(spark, d) -> DataFrame:
    li = table(spark, d, "lineitem")
    day = F.datediff("l_shipdate", F.lit("1970-01-01").cast("timestamp_ntz")).cast("long")
    day = day * (1 << 40) + F.col("l_orderkey")  # ship dates are whole days: finer blocks than a day
    return win.global_index(li, day, LINE_ORDER.split(", ")).select("idx", F.col("l_quantity").cast("long").alias("value"))


def sql_haar(levels: int, source: str) -> str:
    return f"""select l::int as lvl, (idx >> (l + 1))::bigint as pos, sum(case when (idx >> l) % 2 = 0 then value else -value end)::bigint as diff
 from {source}, range({levels}) t(l) group by all union all select -1, 0, sum(value)::bigint from {source}"""


@add("haar_range_sum_blocks", f"with {SQL_SEQ} select (idx // 10000 * 10000)::bigint as l, (idx // 10000 * 10000 + 9999)::bigint as r, sum(value)::double as estimate from seq group by all")
def _(spark, d):
    seq = line_sequence(spark, d)
    levels = max(1, (seq.agg(F.max("idx")).head()[0] or 0).bit_length())
    blocks = seq.select((F.floor(F.col("idx") / 10000) * 10000).alias("l")).distinct().withColumn("r", F.col("l") + 9999)
    return _rounded(FULL.range_sum_by_keys(FULL.partial(seq, [], "idx", "value", levels), blocks, [], levels))


# Levels follow from the length of the sequence, and every index is asked.

SQL_HAAR_ALL = f"""{SQL_SEQ}, lv as (select unnest(range(greatest(1, length(bin(max(idx)))))) as l from seq),
 h as (select l::int as lvl, (idx >> (l + 1))::bigint as pos, sum(case when (idx >> l) % 2 = 0 then value else -value end)::bigint as diff
 from seq, lv group by all union all select -1, 0, sum(value)::bigint from seq)"""


def _whole(spark, d) -> tuple[DataFrame, int, int]:
    """The sequence, its length and its levels."""
    seq = line_sequence(spark, d)
    n = table(spark, d, "lineitem").count()
    return seq, n, max(1, (n - 1).bit_length())


def _every_index(spark, n: int) -> DataFrame:
    return spark.range(n).select(F.col("id").alias("i"))


@add("haar_coeffs", f"with {SQL_HAAR_ALL} select lvl, pos, diff from h")
def _(spark, d):
    seq, _, levels = _whole(spark, d)
    return FULL.partial(seq, [], "idx", "value", levels)


@add(
    "haar_topn",
    f"with {SQL_HAAR_ALL} select lvl, pos, diff from (select *, row_number() over (partition by lvl = -1 order by diff * diff / pow(2.0::double, lvl + 1) desc, lvl, pos) as rn from h) where rn <= 64",
)
def _(spark, d):
    seq, _, levels = _whole(spark, d)
    return TRIMMED.partial(seq, [], "idx", "value", levels)


for _name in ("haar_point", "haar_reconstruct"):

    @add(_name, f"with {SQL_SEQ} select idx as i, value::double as estimate from seq")
    def _(spark, d):
        seq, n, levels = _whole(spark, d)
        return _rounded(FULL.point(FULL.partial(seq, [], "idx", "value", levels), _every_index(spark, n), [], levels))


@add(
    "haar_embeddings",
    """with e as (select vec_id, unnest(range(64)) as idx, unnest(embedding)::double as x from embeddings),
 h as (select vec_id, l, idx >> (l + 1) as pos, sum(case when (idx >> l) % 2 = 0 then x else -x end) as diff from e, range(6) t(l) group by all),
 k as (select *, diff * diff / pow(2.0::double, l + 1) as energy from h),
 t as (select vec_id, sum(x) * sum(x) / 64 as mean_energy, sum(x * x) as whole from e group by vec_id),
 s as (select *, row_number() over (partition by vec_id order by energy desc, l, pos) as rn from k)
 select vec_id, round((any_value(mean_energy) + sum(energy)) / any_value(whole), 4) as kept from s join t using (vec_id) where rn <= 16 group by vec_id""",
)
def _(spark, d):
    e = table(spark, d, "embeddings").select("vec_id", F.posexplode("embedding").alias("idx", "x")).withColumn("x", F.col("x").cast("double"))
    cells = HaarWavelet(16).partial(e, ["vec_id"], "idx", "x", 6)
    size = F.when(F.col("lvl") == -1, F.col("diff") * F.col("diff") / 64).otherwise(F.col("diff") * F.col("diff") / F.pow(F.lit(2.0), F.col("lvl") + 1))
    whole = e.groupBy("vec_id").agg(F.sum(F.col("x") * F.col("x")).alias("whole"))
    return cells.groupBy("vec_id").agg(F.sum(size).alias("e")).join(whole, "vec_id").select("vec_id", F.round(F.col("e") / F.col("whole"), 4).alias("kept"))


PARTS = 4


def _whole_manager(spark, d) -> tuple[Manager, DataFrame, int]:
    """A manager of the whole sequence, its cells and the length."""
    seq, n, _ = _whole(spark, d)
    m = Manager(FULL, PARTS, max(1, (max(0, n - 1) // PARTS).bit_length()))
    return m, m.register(seq, [], "idx", "value"), n


#: A range from every STEP-th index, SPAN long or up to the end, and the whole range: together they cover every index.
STEP, SPAN = 1009, 50_000


@add(
    "manager_range_sum",
    f"""with {SQL_SEQ}, c as (select idx, value, sum(value) over (order by idx) as upto from seq), n as (select count(*) as n from seq),
 q as (select idx // {STEP} + 1 as q_id, idx as l, least(n - 1, idx + {SPAN - 1}) as r from seq, n where idx % {STEP} = 0 union all select 0, 0, n - 1 from n)
 select q_id, l, r, (b.upto - a.upto + a.value)::double as estimate from q join c a on a.idx = l join c b on b.idx = r""",
)
def _(spark, d):
    m, cells, n = _whole_manager(spark, d)
    first = F.col("id") * STEP
    spans = spark.range(-(-n // STEP)).select((F.col("id") + 1).alias("q_id"), first.alias("l"), F.least(F.lit(n - 1).cast("long"), first + SPAN - 1).alias("r"))
    whole = spark.range(1 if n else 0).select(F.col("id").alias("q_id"), F.col("id").alias("l"), F.lit(n - 1).cast("long").alias("r"))
    return _rounded(m.range_sum(cells, spans.union(whole), []))


@add("manager_point", f"with {SQL_SEQ} select idx as i, value::double as estimate from seq")
def _(spark, d):
    m, cells, n = _whole_manager(spark, d)
    return _rounded(m.point(cells, _every_index(spark, n), []))


SQL_SPANS = "(select o_custkey as q_id, min(o_orderkey) as l, max(o_orderkey) as r from orders group by 1)"


@add(
    "manager_local_ranges",
    f"""select q_id, p::int as p, greatest(0, (l // 4) + case when l // 4 * 4 + p < l then 1 else 0 end)::bigint as local_l,
 ((r // 4) - case when r // 4 * 4 + p > r then 1 else 0 end)::bigint as local_r from {SQL_SPANS}, range(4) s(p)""",
)
def _(spark, d):
    """Requests for the range of each customer's orders, in the sequence of all orders."""
    spans = table(spark, d, "orders").groupBy(F.col("o_custkey").alias("q_id")).agg(F.min("o_orderkey").alias("l"), F.max("o_orderkey").alias("r"))
    rows = spans.withColumn("p", F.explode(F.sequence(F.lit(0), F.lit(3))))
    return rows.select("q_id", "p", local_left(F.col("l"), F.col("p"), 4).cast("long").alias("local_l"), local_right(F.col("r"), F.col("p"), 4).cast("long").alias("local_r"))


@add(
    "slice_manager_range_sum",
    f"""with {SQL_EV}, w as (select ev.*, time_bucket(interval '1 hour', ts) - to_seconds(k * 3600) as window_start from ev, range(4) t(k)),
 n as (select *, row_number() over (partition by window_start order by idx) - 1 as j from w),
 q as (select window_start, 2::bigint as l, (count(*) - 2)::bigint as r from w group by window_start having count(*) >= 6)
 select q.window_start, l, r, sum(value)::double as estimate from q join n on n.window_start = q.window_start and j between l and r group by all""",
)
def _(spark, d):
    rows = win.slice_of(events(spark, d), "ts", H4).withColumn("value", F.round(F.col("value") * 100).cast("long"))
    sm = SliceManager.sized(FULL, rows, "slice_start")
    cells, slices = sm.register(rows, "slice_start", ["ts", "event_id"], "value")
    placed = win.assemble(slices.withColumn("s", F.col("slice_start")), H4).select("window_start", F.col("s").alias("slice_start"), "n")
    sizes = placed.groupBy("window_start").agg(F.sum("n").alias("k")).where("k >= 6")
    asked = sizes.select("window_start", F.lit(2).cast("long").alias("l"), (F.col("k") - 2).cast("long").alias("r"))
    return _rounded(sm.range_sum(cells, placed, asked, "slice_start", "window_start"))


SQL_NESTED = f"""with {SQL_EV}, w as (select ev.*, time_bucket(interval '1 hour', ts) - to_seconds(k * 3600) as window_start from ev, range(4) t(k)),
 n as (select *, row_number() over (partition by window_start order by idx) - 1 as j, count(*) over (partition by window_start) as k from w),
 c as (select *, sum(value) over (partition by window_start order by j) as upto from n),
 q as (select window_start, f as q_id, case f when 0 then 0 when 1 then k // 3 else k // 2 end as l, case f when 0 then k - 1 when 1 then k // 2 else k // 2 end as r
  from (select distinct window_start, k from n), range(3) t(f))
select q.window_start, q_id, q.l::bigint as l, q.r::bigint as r, (b.upto - a.upto + a.value)::double as estimate from q
 join c a on a.window_start = q.window_start and a.j = q.l join c b on b.window_start = q.window_start and b.j = q.r"""


@add("nested_manager_range_sum", SQL_NESTED)
def _(spark, d):
    ev = events(spark, d).withColumn("value", F.round(F.col("value") * 100).cast("long"))
    rows = win.global_index(ev, F.unix_micros(F.col("ts").cast("timestamp")), ["ts", "event_id"]).select("idx", "ts", "value")
    sizes = win.bucket(rows, "ts", H4).groupBy("window_start").agg(F.count("*").alias("k"))
    third, half = F.floor(F.col("k") / 3).cast("long"), F.floor(F.col("k") / 2).cast("long")
    spans = [F.struct(F.lit(q).cast("long").alias("q_id"), a.alias("l"), b.alias("r")) for q, (a, b) in enumerate(((F.lit(0).cast("long"), F.col("k") - 1), (third, half), (half, half)))]
    asked = sizes.select("window_start", F.explode(F.array(*spans)).alias("x")).select("window_start", "x.*")
    return _rounded(SynopsisJob(rows, FULL, "value", "ts", H4, queries=asked, parts=PARTS).answers())


# --- requests ----------------------------------------------------------------------------------------------------------

TYPES = "(select list_sort(list(distinct event_type)) from events)"
SQL_ASKED = f"""asked as (select event_id as q_id, ts as q_arrival, ts - interval '2 hours' as q_ts, user_id,
 {TYPES}[(json_extract_string(props, '$.k')::int % 5) + 1] as event_type from events where event_type = 'view')"""


def requests(spark, d) -> DataFrame:
    ev = events(spark, d)
    types = F.array(*[F.lit(r[0]) for r in sorted(ev.select("event_type").distinct().collect())])
    k = F.get_json_object("props", "$.k").cast("int") % 5
    q = ev.where("event_type = 'view'")
    return q.select(F.col("event_id").alias("q_id"), F.col("ts").alias("q_arrival"), (F.col("ts") - F.expr("interval 2 hours")).alias("q_ts"), "user_id", F.get(types, k).alias("event_type"))


def sql_answers(windows: str, by: str) -> str:
    """windows: (q columns, window_start) chosen; then the cell join."""
    on = " and cmw.event_type = a.event_type" if by else ""
    rows = " union all ".join(f"select *, {r} as r, {sql_row_hash('x', r, W)} as c from qx" for r in range(D))
    return f"""qx as (select q_id, user_id, event_type, window_start, {FP} as x from ({windows})), qc as ({rows})
select a.q_id, a.window_start + interval '4 hours' as window_end, min(coalesce(cmw.v, 0))::bigint as estimate from qc a
 left join cmw on cmw.window_start = a.window_start and cmw.r = a.r and cmw.c = a.c{on} group by a.q_id, a.window_start"""


def sql_latest(by: str) -> str:
    on = "w.event_type = asked.event_type and " if by else ""
    e = "event_type, " if by else ""
    chosen = f"""select asked.*, max(w.window_start) as window_start from asked join (select distinct {e}window_start from cmw) w
 on {on}w.window_start + interval '4 hours' <= q_arrival group by all"""
    return f"with cmw as ({sql_cells(H4, 'event_type' if by else '')}), {SQL_ASKED}, {sql_answers(chosen, by)}"


def sql_timestamped(by: str, newest: int) -> str:
    on = "w.event_type = asked.event_type and " if by else ""
    e, p = ("event_type, ", "partition by event_type ") if by else ("", "")
    chosen = f"""select q_id, user_id, event_type, q_ts, window_start from (select asked.*, w.window_start,
  max(w.no) over (partition by q_id) as last_no, w.no from asked join
  (select *, row_number() over ({p}order by window_start) as no from (select distinct {e}window_start from cmw)) w on {on}w.window_start + interval '4 hours' <= q_arrival)
 where no > last_no - {newest} and window_start <= q_ts and q_ts < window_start + interval '4 hours'"""
    return f"with cmw as ({sql_cells(H4, 'event_type' if by else '')}), {SQL_ASKED}, {sql_answers(chosen, by)}"


def _answers(spark, d, kind: str, by: str | None, newest: int = 120) -> DataFrame:
    out = {"output": "stratified", "partition_by": by} if by else {}
    j = job(spark, d, H4, queries=requests(spark, d), evaluate=kind, newest=newest, windowing="cost", **out)
    return j.answers().select("q_id", "window_end", "estimate")


@add("query_latest", sql_latest(""))
def _(spark, d):
    return _answers(spark, d, "latest", None)


@add("query_latest_stratified", sql_latest("event_type"))
def _(spark, d):
    return _answers(spark, d, "latest", "event_type")


@add("query_timestamped", sql_timestamped("", 120))
def _(spark, d):
    return _answers(spark, d, "timestamped", None)


@add("query_timestamped_n2", sql_timestamped("", 2))
def _(spark, d):
    return _answers(spark, d, "timestamped", None, 2)


@add("query_timestamped_stratified", sql_timestamped("event_type", 120))
def _(spark, d):
    return _answers(spark, d, "timestamped", "event_type")


# --- late elements -----------------------------------------------------------------------------------------------------

T1 = win.tumbling(3600)
SQL_LATE = "late as (select * replace (case when event_id % 10 = 3 then ts - interval '6 hours' else ts end as ts) from events)"
COUNTED = "select ws as window_start, user_id, count(*)::bigint as v from"
SQL_DROPPED = f"""{COUNTED} (select *, time_bucket(interval '1 hour', ts) as ws,
 max(ts) over (order by event_id rows between unbounded preceding and 1 preceding) as seen from late)
 where seen is null or ws + interval '1 hour' > seen - interval '1 hour' group by all"""
SQL_ACCEPTED = f"{COUNTED} (select *, time_bucket(interval '1 hour', ts) as ws from late) group by all"


def delayed(spark, d) -> DataFrame:
    shift = F.when(F.col("event_id") % 10 == 3, F.col("ts") - F.expr("interval 6 hours")).otherwise(F.col("ts"))
    return events(spark, d).withColumn("ts", shift)


def _counts(rows: DataFrame) -> DataFrame:
    return rows.groupBy("window_start", "user_id").agg(F.count("*").alias("v"))


@add("late_dropped", f"with {SQL_LATE} {SQL_DROPPED}")
def _(spark, d):
    return _counts(late.drop_behind_watermark(delayed(spark, d), "ts", "event_id", 3600, T1))


@add("late_accepted", f"with {SQL_LATE} {SQL_ACCEPTED}")
def _(spark, d):
    rows = win.bucket(delayed(spark, d), "ts", T1)
    is_late = F.col("event_id") % 10 == 3
    both = _counts(rows.where(~is_late)).unionByName(_counts(rows.where(is_late)))
    return both.groupBy("window_start", "user_id").agg(F.sum("v").alias("v"))


@add(
    "late_repaired_count_windows",
    f"with {SQL_LATE} select ((row_number() over (order by ts, event_id) - 1) // 500)::bigint as window_id, user_id from late".replace("select ((", "select window_id, user_id, count(*)::bigint as v from (select ((")
    + ") group by all",
)
def _(spark, d):
    rows = delayed(spark, d)
    key = F.unix_micros(F.col("ts").cast("timestamp"))
    base, deltas = late.repair_count_windows(rows, F.col("event_id") % 10 == 3, key, ["ts", "event_id"], win.CountWindow(500), "user_id", "event_id")
    return late.apply_deltas(base, deltas, ["window_id", "user_id"])


@add("late_sessions", f"with {SQL_LATE}, " + sql_sessions(6 * 3600, "user_id", "late")[5:] + " select user_id, session_start, session_end, r, c, count(*)::bigint as v from cells group by all")
def _(spark, d):
    rows = win.sessions(delayed(spark, d), "ts", 6 * 3600, ["user_id"], ["event_id"])
    return CM.partial(rows, ["user_id", "session_start", "session_end"], "user_id")


@add(
    "late_loss",
    f"""with {SQL_LATE}, e as ({SQL_ACCEPTED}), g as ({SQL_DROPPED}), es as (select window_start, sum(v)::bigint as exact from e group by 1),
 gs as (select window_start, sum(v)::bigint as got from g group by 1) select window_start, exact, (exact - coalesce(got, 0))::bigint as lost_when_dropped, 0::bigint as lost_when_accepted
 from es left join gs using (window_start)""",
)
def _(spark, d):
    exact = _counts(win.bucket(delayed(spark, d), "ts", T1)).groupBy("window_start").agg(F.sum("v").alias("exact"))
    got = QUERIES["late_dropped"](spark, d).groupBy("window_start").agg(F.sum("v").alias("got"))
    ok = QUERIES["late_accepted"](spark, d).groupBy("window_start").agg(F.sum("v").alias("ok"))
    both = exact.join(got, "window_start", "left").join(ok, "window_start", "left")
    return both.select("window_start", "exact", (F.col("exact") - F.coalesce("got", F.lit(0))).alias("lost_when_dropped"), (F.col("exact") - F.coalesce("ok", F.lit(0))).alias("lost_when_accepted"))


# --- guarantees --------------------------------------------------------------------------------------------------------


@add("cm_bound", "select l_suppkey, count(*)::bigint as exact, true as ok from lineitem group by 1")
def _(spark, d):
    li, cm = table(spark, d, "lineitem"), CountMin(width=2048, depth=5)
    exact = li.groupBy("l_suppkey").agg(F.count("*").alias("exact"))
    got = cm.point(cm.partial(li, [], "l_suppkey"), exact, [], "l_suppkey")
    n = F.lit(li.count())
    return got.select("l_suppkey", "exact", ((F.col("estimate") >= F.col("exact")) & (F.col("estimate") <= F.col("exact") + n * math.e / 2048)).alias("ok"))


@add("dd_bound", f"select q, list_sort(list(value))[floor(q * (count(*) - 1))::int + 1] as exact, true as ok from events, (select unnest([{', '.join(f'{q}::double' for q in QS)}]) as q) group by q")
def _(spark, d):
    ev = events(spark, d)
    got = DD.quantile(DD.partial(ev, [], "value"), [], list(QS))
    n = ev.count()
    ranked = win.global_index(ev.select("value"), F.floor(F.col("value") * 1000).cast("long"), ["value"]).withColumnRenamed("idx", "rk")
    exact = ranked.join(got.withColumn("rk", F.floor(F.col("q") * (n - 1))), "rk")
    return exact.select("q", F.col("value").alias("exact"), (F.abs(F.col("estimate") - F.col("value")) <= 0.0501 * F.abs("value")).alias("ok"))


@add("hll_bound", "select event_type, count(distinct user_id)::bigint as exact, true as ok from events group by 1")
def _(spark, d):
    ev = events(spark, d)
    exact = ev.groupBy("event_type").agg(F.count_distinct("user_id").alias("exact"))
    got = HLL.distinct(HLL.partial(ev, ["event_type"], "user_id"), ["event_type"])
    return exact.join(got, "event_type").select("event_type", "exact", (F.abs(F.col("estimate") - F.col("exact")) <= 3 * 1.04 / 64 * F.col("exact") + 1).alias("ok"))


@add("hll_fast_bound", "select l_suppkey % 8 as p, count(distinct l_partkey)::bigint as exact, true as ok from lineitem group by 1")
def _(spark, d):
    """Distinct counts by the fast hash, a stratum each, within three standard errors."""
    li, s = table(spark, d, "lineitem").select((F.col("l_suppkey") % 8).alias("p"), "l_partkey"), HyperLogLog(4096, hash="fast")
    exact = li.groupBy("p").agg(F.count_distinct("l_partkey").alias("exact"))
    return exact.join(s.distinct(s.partial(li, ["p"], "l_partkey"), ["p"]), "p").select("p", "exact", (F.abs(F.col("estimate") - F.col("exact")) <= 3 * 1.04 / 64 * F.col("exact") + 1).alias("ok"))


@add("hll_estimate_fast")
def _(spark, d):
    """The estimate of `wrapped_library_hll` by the engine's own sketch with the fast hash."""
    s = HyperLogLog(4096, hash="fast")
    return s.distinct(s.partial(table(spark, d, "lineitem"), [], "l_partkey"), [])


@add("agms_bound", "select sum(n * n)::bigint as exact, true as ok from (select count(*)::bigint as n from lineitem group by l_suppkey)")
def _(spark, d):
    li, s = table(spark, d, "lineitem"), FastAgms(width=4096, depth=5)
    got = s.second_moment(s.partial(li, [], "l_suppkey"))
    exact = li.groupBy("l_suppkey").agg(F.count("*").alias("n")).agg(F.sum(F.col("n") * F.col("n")).alias("exact"))
    return exact.crossJoin(F.broadcast(got)).select("exact", (F.abs(F.col("estimate") - F.col("exact")) <= 3 * math.sqrt(2 / 4096) * F.col("exact")).alias("ok"))


@add("bloom_no_false_negative", "select item_id, true as ok from benchmark where text is not null")
def _(spark, d):
    asked = table(spark, d, "benchmark").where("text is not null").select("item_id", "text")
    return BLOOM.contains(_bloom(spark, d), asked, [], "text").select("item_id", F.col("member").alias("ok"))


@add("cuckoo_no_false_negative", "select page_id, true as ok from pages where url is not null")
def _(spark, d):
    pages = table(spark, d, "pages").where("url is not null")
    return CUCKOO.contains(CUCKOO.partial(pages, [], "url"), pages.select("page_id", "url"), [], "url").select("page_id", F.col("member").alias("ok"))


# --- baselines, tables of the experiments ------------------------------------------------------------------------------


@add("base_centralized_cm", sql_cells(H4))
def _(spark, d):
    return baselines.centralized(events(spark, d), CM, "ts", H4, "user_id")


@add("base_distributed_cm", sql_cells(H4))
def _(spark, d):
    return baselines.distributed_bucketing(events(spark, d), CM, "ts", H4, "user_id")


@add("base_library_hll_global")
def _(spark, d):
    return baselines.library_distinct(table(spark, d, "lineitem"), "l_partkey", [], one_task=True)


@add("base_library_hll_partition")
def _(spark, d):
    return baselines.library_distinct(table(spark, d, "lineitem").withColumn("p", F.col("l_suppkey") % 8), "l_partkey", ["p"])


@add("wrapped_library_hll")
def _(spark, d):
    s = baselines.BuiltinHll()
    parts = s.partial(table(spark, d, "lineitem").withColumn("p", F.col("l_suppkey") % 8), ["p"], "l_partkey")
    return s.distinct(s.combine([], parts), [])


@add("base_builtin_accuracy")
def _(spark, d):
    """Other built-in sketches beside exact values."""
    ev = events(spark, d)
    return ev.agg(
        F.approx_count_distinct("user_id").alias("acd"), F.count_distinct("user_id").alias("distinct"), F.percentile_approx("value", 0.5).alias("median_approx"),
        F.median("value").alias("median"), F.expr("kll_sketch_get_quantile_double(kll_sketch_agg_double(value), 0.5D)").alias("median_kll"),
        F.expr("theta_sketch_estimate(theta_sketch_agg(user_id))").alias("theta"),
    )


def accuracy(spark, d, parts: int = 8, coefficients: int = 10_000, block: int = 10_000) -> DataFrame:
    """Five questions: mean relative error of one central state and of `parts` partial ones, and the ratio of state sizes."""
    li = table(spark, d, "lineitem")
    split = li.withColumn("p", F.pmod(F.xxhash64(*li.columns), F.lit(parts)))
    err = lambda e, x: F.avg(F.abs(F.col(e) - F.col(x)) / F.greatest(F.abs(F.col(x)), F.lit(1)))
    cm, out = CountMin(**PRESETS["count_min"]), []

    def row(name: str, central: float, distributed: float, ratio: float) -> None:
        out.append((name, float(central), float(distributed), float(ratio)))

    exact = li.groupBy("l_suppkey").agg(F.count("*").alias("x"))
    one, many = cm.partial(li, [], "l_suppkey"), cm.combine([], cm.partial(split, ["p"], "l_suppkey"))
    cm_err = lambda s: cm.point(s, exact, [], "l_suppkey").agg(err("estimate", "x")).head()[0]
    row("count_min", cm_err(one), cm_err(many), many.count() / one.count())
    n = li.agg(F.count_distinct("l_partkey")).head()[0]
    one, many = HLL.partial(li, [], "l_partkey"), HLL.combine([], HLL.partial(split, ["p"], "l_partkey"))
    hll_err = lambda s: abs(HLL.distinct(s, []).head()["estimate"] - n) / n
    row("hyperloglog", hll_err(one), hll_err(many), many.count() / one.count())
    x = li.where("l_extendedprice between 20000 and 40000").count()
    one, many = EQW.partial(li, [], "l_extendedprice"), EQW.combine([], EQW.partial(split, ["p"], "l_extendedprice"))
    eqw_err = lambda s: abs(EQW.range_count(s, [], 20000.0, 40000.0).head()["estimate"] - x) / x
    row("equi_width", eqw_err(one), eqw_err(many), many.count() / one.count())
    keyed = split.withColumns({"rid": F.xxhash64(*li.columns), "g": F.lit(0)})
    res, mean = ReservoirSample(10_000), li.agg(F.avg("l_quantity")).head()[0]
    one = res.partial(keyed, ["g"], "rid")
    many = res.combine(["g"], ["priority", "rid"], res.partial(keyed, ["g", "p"], "rid"))
    res_err = lambda s: abs(res.mean(s, ["g"], "l_quantity").head()["estimate"] - mean) / mean
    row("reservoir", res_err(one), res_err(many), many.count() / one.count())
    seq = line_sequence(spark, d)
    size = seq.count()
    levels, wave = max(1, (size - 1).bit_length()), HaarWavelet(coefficients)
    asked = seq.groupBy((F.floor(F.col("idx") / block) * block).alias("l")).agg(F.sum("value").alias("x")).withColumn("r", F.col("l") + block - 1)
    central = wave.partial(seq, [], "idx", "value", levels)
    manager = Manager(wave, parts, max(1, (size // parts).bit_length()))
    cells = manager.register(seq, [], "idx", "value")
    one_err = wave.range_sum_by_keys(central, asked, [], levels).agg(err("estimate", "x")).head()[0]
    row("haar", one_err, manager.range_sum(cells, asked, []).agg(err("estimate", "x")).head()[0], cells.count() / central.count())
    return spark.createDataFrame(out, "query string, central double, distributed double, size_ratio double")


@add("table2_accuracy")
def _(spark, d):
    return accuracy(spark, d).drop("size_ratio")


@add("table2_size_ratio")
def _(spark, d):
    return accuracy(spark, d).select("query", "size_ratio")


CONFIGS = [(h, s) for s in (1, 2) for h in (1, 2, 4, 8, 16) if h >= s]


@add("updates_per_element", "select h::int as hours, s::int as slide_hours, ceil(h / s::double)::int as bucketing, 1 as slicing from (values " + ", ".join(f"({h}, {s})" for h, s in CONFIGS) + ") t(h, s)")
def _(spark, d):
    """Rows that the windows make of all events, an event."""
    ev, made = events(spark, d).select("ts").where("ts is not null"), []
    for h, s in CONFIGS:
        w = win.Sliding(h * 3600, s * 3600)
        for kind, rows in (("bucketing", win.bucket(ev, "ts", w)), ("slicing", win.slice_of(ev, "ts", w))):
            made.append(rows.select(F.lit(h).alias("hours"), F.lit(s).alias("slide_hours"), F.lit(kind).alias("kind")))
    counts = combine(*made).groupBy("hours", "slide_hours").agg(*[F.count_if(F.col("kind") == k).alias(k) for k in ("bucketing", "slicing")])
    n = F.lit(ev.count())
    return counts.select("hours", "slide_hours", *[(F.col(k) / n).cast("int").alias(k) for k in ("bucketing", "slicing")])


@add(
    "planner_decisions",
    """select event_id, cls, output, kind,
 case when output = 'stratified' then 'stratification' when cls = 'neither' then 'centralized' when cls = 'order_based' then 'order_based' when kind = 'count' then 'global_index' else 'round_robin' end as divide,
 case when cls = 'neither' or kind = 'tumbling' then 'bucketing' else 'slicing' end as windowing,
 case when cls = 'neither' then 'none' when cls = 'mergeable' then case when output = 'global' then 'merge' else 'none' end
  when output = 'global' then case when kind = 'tumbling' then 'general_manager' else 'nested_manager' end when kind = 'tumbling' then 'none' else 'slice_manager' end as merge,
 case when cls <> 'order_based' then 'synopsis' when output = 'global' then 'manager' when kind = 'tumbling' then 'synopsis' else 'slice_manager' end as evaluator
 from (select event_id, ['mergeable', 'order_based', 'neither'][event_id % 3 + 1] as cls, ['global', 'stratified'][event_id // 3 % 2 + 1] as output,
  ['tumbling', 'sliding', 'session', 'count'][event_id // 6 % 4 + 1] as kind from events)""",
)
def _(spark, d):
    """Every event asks for a job: its number names the class, the output and the kind of window."""
    made = spark.createDataFrame(planner.decisions(), "cls string, output string, kind string, divide string, windowing string, merge string, evaluator string")
    named = lambda each, *names: F.get(F.array(*[F.lit(x) for x in names]), (F.floor(F.col("event_id") / each) % len(names)).cast("int"))
    cls, kind = named(1, "mergeable", "order_based", "neither"), named(6, "tumbling", "sliding", "session", "count")
    asked = events(spark, d).select("event_id", cls.alias("cls"), named(3, "global", "stratified").alias("output"), kind.alias("kind"))
    return asked.join(F.broadcast(made), ["cls", "output", "kind"], "left").select("event_id", *made.columns)


@add("custom_synopsis_minmax", "select time_bucket(interval '4 hours', ts) as window_start, min(value) as lo, max(value) as hi from events group by 1")
def _(spark, d):
    rows = lambda k, s: {"window_start": [k[0]], "lo": [s.lo], "hi": [s.hi]}
    made = sequential.REGISTRY["minmax"]
    text = win.bucket(events(spark, d), "ts", T4).withColumn("window_start", F.col("window_start").cast("string"))
    out = sequential.build(text, ["window_start"], "value", made, "window_start string, lo double, hi double", rows)
    return out.withColumn("window_start", F.col("window_start").cast("timestamp_ntz"))


#: Keys are generated for every event, by its number.
_NUMBERS = "(select event_id as i from events) t"
_UNIT = "(('0x' || substr(md5(i::varchar || '-42'), 1, 8))::bigint + 0.5::double) / 4294967296.0::double"


@add("gen_uniform_counts", f"select floor({_UNIT} * 1000)::bigint as key, count(*) as n from {_NUMBERS} group by 1")
def _(spark, d):
    return keyed(events(spark, d), "event_id", "uniform").groupBy("key").agg(F.count("*").alias("n"))


@add("gen_zipf_counts")
def _(spark, d):
    return keyed(events(spark, d), "event_id", "zipf").groupBy("key").agg(F.count("*").alias("n"))


@add("gen_normal_counts")
def _(spark, d):
    return keyed(events(spark, d), "event_id", "normal").groupBy("key").agg(F.count("*").alias("n"))


@add("gen_ip_cells", f"with i as (select floor({_UNIT} * 4294967296.0::double)::bigint as user_id from {_NUMBERS}), f as (select *, {FP} as x from i), cells as ({CELLS}) select r, c, count(*)::bigint as v from cells group by all")
def _(spark, d):
    return CM.partial(keyed(events(spark, d), "event_id", "ip"), [], "key")


def queries() -> dict[str, Query]:
    from . import catalog_relational

    return QUERIES | catalog_relational.QUERIES


def oracle_sql() -> dict[str, str]:
    from . import catalog_relational

    return SQL | catalog_relational.SQL

