"""Secret scans over a trigram inverted index, on DataFrame functions only.

Each rule's regular expression is parsed into a Boolean query of trigrams that every match must contain (lower case):
a conjunction over what is mandatory, alternatives where the expression has some. The index holds a posting
(trigram, document key) for every trigram that a query names, so another set of rules means another index; intersecting postings is one aggregate by key, combined before the
exchange. Documents that a rule's query keeps are verified by the rule itself. A rule without mandatory trigrams scans
every text.

The candidates are written to the shared folder and joined back to the documents; from the size of that table
Spark chooses a broadcast (under its size limit) or a shuffled join. The key is a hash of id and text: equal keys only
add candidates, which are verified anyway, so a collision loses nothing.

Spans are leftmost and do not overlap within a kind; offsets are code points, the end is exclusive. Matches that fail
a rule's length check are dropped after matching.

Defined cases: null text is empty and has no span; a null id is carried through; repeated rows give repeated rows; an
empty table gives none; other columns are ignored, and kept by `redacted`.
"""

from __future__ import annotations

from dataclasses import dataclass, replace
from functools import reduce
from re import _constants as op
from re import _parser

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import pinned, scratch

#: Most strings that a part of an expression may stand for before it is cut at that point.
MOST_STRINGS = 64
#: Spans of one text are placed in blocks of this many, so that the work stays linear in practice.
SPAN_BLOCK = 256


@dataclass(frozen=True)
class Rule:
    kind: str
    pattern: str
    any_case: bool = False
    group: int = 0
    least: int = 0
    base: bool = False

    @property
    def expression(self) -> str:
        return f"(?i){self.pattern}" if self.any_case else self.pattern


#: The rules of the contract, then public formats of further secrets.
RULES = (
    Rule("assign", r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", True, 2, 6, True),
    Rule("access", r"AKIA[A-Z0-9]+", least=20, base=True),
    Rule("hex", r"[0-9a-f]{24,}", base=True),
    Rule("private_key", r"-----BEGIN [A-Z ]*PRIVATE KEY-----"),
    Rule("github", r"gh[pousr]_[A-Za-z0-9]{36,}"),
    Rule("jwt", r"eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}"),
    Rule("slack", r"xox[abprs]-[A-Za-z0-9-]{10,}"),
)

_GAP = r"(?:\s|\\[nr])*+"
#: What follows the BEGIN line of a private key: all to its END line; if that is missing, the header lines, the lines of 40
#: or more base64 characters and a shorter last line. A gap may be written as an escape, as in JSON.
KEY_BODY = (
    r"(?:[^-]*+(?:-(?!----)[^-]*+)*+-----END [A-Z ]*PRIVATE KEY-----"
    rf"|(?:{_GAP}(?:Proc-Type|DEK-Info): [^\n]*+)*+(?:{_GAP}[A-Za-z0-9+/=]{{40,}}+)++(?:(?:\r?\n|(?:\\r)?\\n)[A-Za-z0-9+/]++={{0,2}}+(?=\s|\\|[\"']|$))?)?"
)
#: The rules with whole private keys instead of their BEGIN lines, for taking secrets out of a text.
WHOLE = tuple(replace(r, pattern=r.pattern + KEY_BODY) if r.kind == "private_key" else r for r in RULES)

#: A query is a set of alternatives, each a set of trigrams that must all occur; ALL keeps every document.
Query = frozenset
ALL: Query = frozenset({frozenset()})


def _either(a: Query, b: Query) -> Query:
    """a or b, without alternatives that another one implies."""
    both = a | b
    return frozenset(x for x in both if not any(y < x for y in both))


def _both(a: Query, b: Query) -> Query:
    return reduce(_either, [frozenset({x | y}) for x in a for y in b])


def _of_strings(strings: set[str]) -> Query:
    return reduce(_either, [frozenset({frozenset(s[i : i + 3] for i in range(len(s) - 2))}) for s in strings])


def _class_members(items: list) -> set[str] | None:
    out: set[str] = set()
    for kind, arg in items:
        if kind is op.LITERAL:
            out.add(chr(arg).lower())
        elif kind is op.RANGE and arg[1] - arg[0] < 8:
            out |= {chr(c).lower() for c in range(arg[0], arg[1] + 1)}
        else:
            return None
    return out if len(out) <= 8 else None


def _node(kind, arg) -> tuple[set[str] | None, Query]:
    """The strings a part stands for (None: too many), and a query that each of its matches passes."""
    if kind is op.LITERAL:
        return {chr(arg).lower()}, ALL
    if kind is op.IN:
        return _class_members(arg), ALL
    if kind is op.SUBPATTERN:
        return _sequence(arg[3])
    if kind is op.BRANCH:
        parts = [_sequence(x) for x in arg[1]]
        if all(s is not None for s, _ in parts):
            return set().union(*(s for s, _ in parts)), ALL
        return None, reduce(_either, [_both(ALL if s is None else _of_strings(s), q) for s, q in parts])
    if kind in (op.MAX_REPEAT, op.MIN_REPEAT):
        low, high, inner = arg
        strings, query = _sequence(inner)
        if low == 0:
            return (strings | {""} if strings is not None and high == 1 else None), ALL
        if low == high == 1:
            return strings, query
        return None, query if strings is None else _both(query, _of_strings(strings))
    return ({""}, ALL) if kind is op.AT else (None, ALL)


def _sequence(items) -> tuple[set[str] | None, Query]:
    run, query, whole = {""}, ALL, True
    for kind, arg in items:
        strings, more = _node(kind, arg)
        query = _both(query, more)
        if strings is not None and len(run) * len(strings) <= MOST_STRINGS:
            run = {a + b for a in run for b in strings}
        else:
            query, whole = _both(query, _of_strings(run)), False
            run = strings if strings is not None else {""}
    return (run, query) if whole else (None, _both(query, _of_strings(run)))


def trigram_query(pattern: str) -> Query:
    """Alternatives of trigrams; the one empty alternative (ALL) if none is mandatory."""
    strings, query = _sequence(_parser.parse(pattern))
    return query if strings is None else _both(query, _of_strings(strings))


def postings(keyed: DataFrame, trigrams: list[str]) -> DataFrame:
    """trigram (its number in `trigrams`), key: the inverted index of keyed(key, text) for these trigrams."""
    low = keyed.select("key", F.lower("text").alias("low"))
    held = F.array_compact(F.array(*[F.when(F.contains("low", F.lit(t)), F.lit(i)) for i, t in enumerate(trigrams)]))
    return low.select("key", F.explode(held).alias("trigram"))


def _bits(numbers: list[int]) -> list[int]:
    """Numbers below 62 times w as w masks."""
    return [sum(1 << n % 62 for n in numbers if n // 62 == w) for w in range(max(numbers, default=0) // 62 + 1)]


def candidates(keyed: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """key, rules (bit i: rule i may match) for the rules with mandatory trigrams."""
    queries = {i: q for i, r in enumerate(rules) if (q := trigram_query(r.pattern)) != ALL}
    trigrams = sorted({t for q in queries.values() for alternative in q for t in alternative})
    number = {t: i for i, t in enumerate(trigrams)}
    words = max(1, -(-len(trigrams) // 62))
    one = lambda w: F.when(F.floor(F.col("trigram") / 62) == w, F.expr("shiftleft(1L, trigram % 62)")).otherwise(F.lit(0).cast("long"))
    by_key = postings(keyed, trigrams).groupBy("key").agg(*[F.bit_or(one(w)).alias(f"held{w}") for w in range(words)])

    def passes(query: Query) -> Column:
        alternatives = []
        for alternative in sorted(query, key=sorted):
            need = _bits([number[t] for t in alternative])
            alternatives.append(reduce(Column.__and__, [F.col(f"held{w}").bitwiseAND(F.lit(m).cast("long")) == m for w, m in enumerate(need) if m]))
        return reduce(Column.__or__, alternatives)

    hits = [F.when(passes(q), F.lit(1 << i).cast("long")).otherwise(F.lit(0).cast("long")) for i, q in queries.items()]
    mask = reduce(Column.bitwiseOR, hits) if hits else F.lit(0).cast("long")
    return by_key.select("key", mask.alias("rules")).where(F.col("rules") != 0)


EMPTY_SPANS = "array<struct<start:int,ord:int,finish:int>>"
STEP = "array<struct<gap:int,hit:int,size:int>>"


def _steps(text: Column, rule: Rule) -> Column:
    """Of each match: code points between it and the one before, its length, and the length that the rule checks."""
    hits = F.regexp_extract_all(text, F.lit(rule.expression), F.lit(0))
    values = F.regexp_extract_all(text, F.lit(rule.expression), F.lit(rule.group)) if rule.group else hits
    return F.zip_with(
        F.arrays_zip(F.split(text, rule.expression, -1).alias("gap"), hits.alias("hit")),
        values,
        lambda x, v: F.struct(F.length(x["gap"]).alias("gap"), F.length(x["hit"]).alias("hit"), F.length(v).alias("size")),
    )


def _spans(steps: Column, rule: Rule, order: int) -> Column:
    """array<struct<start, ord, finish>> from a column of steps; the last step is the rest of the text."""
    n = F.size(steps) - 1
    blocks = F.sequence(F.lit(0), F.floor((n - 1) / SPAN_BLOCK).cast("int"))
    total = lambda a, x: a + x["gap"] + x["hit"]
    none = F.expr("array()").cast("array<struct<start:int,ord:int,finish:int,size:int>>")

    def place(a: Column, x: Column) -> Column:
        start = a["at"] + x["gap"]
        end = start + x["hit"]
        one = F.struct(start.alias("start"), F.lit(order).alias("ord"), end.alias("finish"), x["size"].alias("size"))
        return F.struct(end.alias("at"), F.concat(a["out"], F.array(one)).alias("out"))

    def block(b: Column) -> Column:
        before = F.aggregate(F.slice(steps, 1, b * SPAN_BLOCK), F.lit(0), total)
        own = F.slice(steps, b * SPAN_BLOCK + 1, F.least(F.lit(SPAN_BLOCK), n - b * SPAN_BLOCK))
        return F.aggregate(own, F.struct(before.alias("at"), none.alias("out")), place, lambda a: a["out"])

    placed = F.filter(F.flatten(F.transform(blocks, block)), lambda x: x["size"] >= rule.least)
    found = F.transform(placed, lambda x: F.struct(x["start"], x["ord"], x["finish"]))
    return F.when(n > 0, found).otherwise(F.expr("array()").cast(EMPTY_SPANS))


def find_spans(docs: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """docs with column `secret_spans`, array<struct<start, ord, finish>> by start and rule number."""
    text = F.coalesce(docs["text"], F.lit(""))
    key = F.xxhash64(docs["doc_id"], docs["text"])
    path = scratch(docs.sparkSession, "secret-candidates")
    candidates(docs.select(key.alias("key"), text.alias("text")), rules).write.parquet(path)
    found = docs.sparkSession.read.parquet(path).select(F.col("key").alias("_secret_key"), F.col("rules").alias("_secret_rules"))
    joined = docs.withColumn("_key", key).join(found, F.col("_key") == found["_secret_key"], "left")
    for i, rule in enumerate(rules):
        scan_all = trigram_query(rule.pattern) == ALL
        may = F.rlike(text, F.lit(rule.expression)) if scan_all else F.coalesce(F.col("_secret_rules"), F.lit(0)).bitwiseAND(F.lit(1 << i).cast("long")) != 0
        joined = joined.withColumn(f"_steps{i}", pinned(F.when(may, _steps(text, rule)).otherwise(F.expr("array()").cast(STEP))))
    spans = F.array_sort(F.concat(*[_spans(F.col(f"_steps{i}"), rule, i) for i, rule in enumerate(rules)]))
    own = ["_key", "_secret_key", "_secret_rules", *[f"_steps{i}" for i in range(len(rules))]]
    return joined.withColumn("secret_spans", spans).drop(*own)


def listed(spans: Column, rules: tuple[Rule, ...] = RULES) -> Column:
    """kind:start:end, comma-joined."""
    kinds = F.array(*[F.lit(r.kind) for r in rules])
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.element_at(kinds, s["ord"] + 1), s["start"], s["finish"])), ",")


def digests(docs: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """doc_id, n_<kind> of the base kinds, base_sha256, spans for docs(doc_id, text)."""
    spans = find_spans(docs.select("doc_id", "text"), rules).select("doc_id", "secret_spans")
    base = [i for i, r in enumerate(rules) if r.base]
    of_kind = lambda i: F.size(F.filter("secret_spans", lambda s: s["ord"] == i)).cast("long")
    counts = [of_kind(i).alias(f"n_{rules[i].kind}") for i in base]
    own = F.filter("secret_spans", lambda s: s["ord"].isin(base))
    return spans.select("doc_id", *counts, F.sha2(listed(own, rules), 256).alias("base_sha256"), listed(F.col("secret_spans"), rules).alias("spans"))


def redacted(docs: DataFrame, rules: tuple[Rule, ...] = WHOLE, mark: str = "[REDACTED]") -> DataFrame:
    """docs with every span of `text` (overlapping ones as one) replaced by the mark; private keys from BEGIN to END."""
    found = find_spans(docs, rules)

    def step(a: Column, s: Column) -> Column:
        between = F.substring(F.col("text"), a["at"] + 1, s["start"] - a["at"])
        gap = F.when((s["start"] > a["at"]) | (a["at"] == 0), F.concat(between, F.lit(mark))).otherwise(F.lit(""))
        return F.struct(F.greatest(a["at"], s["finish"]).alias("at"), F.concat(a["out"], gap).alias("out"))

    start = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))
    finish = lambda a: F.concat(a["out"], F.substring(F.col("text"), a["at"] + 1, F.length("text")))
    clean = F.when(F.size("secret_spans") > 0, F.aggregate("secret_spans", start, step, finish)).otherwise(F.col("text"))
    return found.withColumn("text", clean).drop("secret_spans")
