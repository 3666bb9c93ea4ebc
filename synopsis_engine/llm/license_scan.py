"""License scans: MinHash bands over overlapping text windows find templates, exact containment verifies them.

Words are runs of letters and digits, lower case; shingles are five words. A document's shingles meet the shingles of all
templates in a hash join; what remains of a document is its known shingles and where they stand. A template of m distinct shingles meets
windows that begin at every multiple of a step (m // 16, one at least) and are as long as to hold every run of m shingles. A window is
tried if its first step holds a known shingle; another one holds no more of them than a window that begins later. The MinHash
signature of a window, `BANDS` bands of `ROWS` values over its known shingles, is joined with the signatures of the templates of m
shingles. A window that contains 0.8 of a template has a Jaccard similarity of at least 0.8 / (1 + 17 / 16 - 0.8) = 0.63 with it, and
leaving out what no template holds only raises that; 14 bands of 2 rows miss 0.63 with probability (1 - 0.4) ** 14, under one
in a thousand, and never an exact copy. Candidates are verified by the share of the template's shingles in the window, at least 0.8.

Templates are a bounded list (`license_texts`, or the caller's; `MOST_TEMPLATE_WORDS` words at most), so their tables are broadcast, checked.
Only hits are exchanged, never texts. Only DataFrame functions are used.

Defined cases: null and empty texts match nothing; texts and templates of fewer than five words match nothing; repeated rows give
repeated results; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import pinned, plain_docs
from .license_texts import TEMPLATES

SHINGLE, BANDS, ROWS, CONTAINMENT, STEPS = 5, 14, 2, 0.8, 16
MOST_TEMPLATE_WORDS = 1_000_000


def _words(text: Column) -> Column:
    return F.array_remove(F.split(F.lower(text), r"[^\p{L}\p{N}]+"), "")


def _shingle_hashes(words: Column) -> Column:
    n = F.size(words)
    starts = F.when(n >= SHINGLE, F.sequence(F.lit(0), n - SHINGLE)).otherwise(F.array().cast("array<int>"))
    return F.transform(starts, lambda i: F.xxhash64(*[F.get(words, i + j) for j in range(SHINGLE)]))


def _bands(shingles: Column) -> Column:
    """array<struct<band, value>>: the MinHash signature of an array of hashes, folded by band."""
    least = lambda k: F.array_min(F.transform(shingles, lambda x: F.xxhash64(x, F.lit(k))))
    fold = lambda b: F.xxhash64(*[least(b * ROWS + r) for r in range(ROWS)])
    return F.array(*[F.struct(F.lit(b).alias("band"), fold(b).alias("value")) for b in range(BANDS)])


def template_shingles(spark: SparkSession, templates: dict[str, str]) -> DataFrame:
    """license, shingles (array of hashes, distinct), m."""
    if sum(len(body.split()) for body in templates.values()) > MOST_TEMPLATE_WORDS:
        raise ValueError(f"templates of more than {MOST_TEMPLATE_WORDS} words in all: scan with parts of them")
    rows = spark.createDataFrame(sorted(templates.items()), "license string, body string")
    worded = rows.select("license", pinned(_words(F.col("body"))).alias("words"))
    hashed = worded.select("license", pinned(F.array_distinct(_shingle_hashes(F.col("words")))).alias("shingles"))
    return hashed.withColumn("m", F.size("shingles")).where("m > 0")


def _hits(docs: DataFrame, known: DataFrame) -> DataFrame:
    """doc_id, row, at (its known shingles: position i, hash x, sizes ms of the templates that hold it; by position)."""
    # `row` is not deterministic and is used to the end, so the optimizer moves nothing below the word split; and
    # posexplode_outer brings no filter of its own. Either would carry the split into the lambdas, once for every word.
    words = _words(F.coalesce("text", F.lit("")))
    rows = plain_docs(docs, "doc_id", "text").select("doc_id", F.monotonically_increasing_id().alias("row"), words.alias("words"))
    every = rows.select("doc_id", "row", F.posexplode_outer(_shingle_hashes(F.col("words"))).alias("i", "x"))
    sizes = known.select(F.explode("shingles").alias("x"), "m").groupBy("x").agg(F.sort_array(F.collect_set("m")).alias("ms"))
    met = every.join(F.broadcast(sizes), "x")
    return met.groupBy("row").agg(F.first("doc_id").alias("doc_id"), F.array_sort(F.collect_list(F.struct("i", "x", "ms"))).alias("at"))


def find_licenses(docs: DataFrame, templates: dict[str, str] | None = None) -> DataFrame:
    """doc_id, license, containment (the best window's), start_word for docs(doc_id, text)."""
    known = template_shingles(docs.sparkSession, TEMPLATES if templates is None else templates)
    hits = _hits(docs, known)
    m, step = F.col("m"), F.greatest(F.lit(1), F.floor(F.col("m") / STEPS)).cast("int")
    own_size = F.filter("at", lambda s: F.array_contains(s["ms"], m))
    by_size = hits.select("row", "doc_id", "at", F.explode(F.array_distinct(F.flatten(F.transform("at", lambda s: s["ms"])))).alias("m"))
    by_size = by_size.select("row", "doc_id", "m", step.alias("step"), pinned(F.transform(own_size, lambda s: F.struct(s["i"].alias("i"), s["x"].alias("x")))).alias("at"))
    # a window from the j-th hit, the first of its step: as many hits follow as it has places, those below its end are its own
    begin = F.transform("at", lambda s, j: F.struct(j.alias("j"), (s["i"] - s["i"] % F.col("step")).alias("start")))
    begins = by_size.withColumn("begins", pinned(begin))
    first = F.filter("begins", lambda b: (b["j"] == 0) | (F.get("begins", b["j"] - 1)["start"] != b["start"]))
    starts = begins.select("row", "doc_id", "m", "step", "at", F.explode(first).alias("b")).select("row", "doc_id", "m", "step", "at", "b.j", "b.start")
    places = m + F.col("step") - 1
    inside = F.filter(F.slice("at", F.col("j") + 1, places), lambda s: s["i"] < F.col("start") + places)
    windows = starts.select("row", "doc_id", "start", "m", pinned(F.transform(inside, lambda s: s["x"])).alias("own"))
    banded = windows.select("row", "doc_id", "start", "m", "own", F.explode_outer(_bands(F.col("own"))).alias("s"))
    signatures = known.select("license", "m", "shingles", F.explode_outer(_bands(F.col("shingles"))).alias("t"))
    same = (banded["m"] == signatures["m"]) & (banded["s.band"] == signatures["t.band"]) & (banded["s.value"] == signatures["t.value"])
    found = banded.join(F.broadcast(signatures), same).select(
        "doc_id", "row", "license", "start",
        (F.size(F.array_intersect("own", "shingles")) / F.size("shingles")).alias("containment"),
    )
    best = found.where(F.col("containment") >= CONTAINMENT).groupBy("doc_id", "row", "license").agg(
        F.max(F.struct("containment", (-F.col("start")).alias("start"))).alias("best")
    )
    return best.select("doc_id", "license", F.col("best.containment").alias("containment"), (-F.col("best.start")).cast("long").alias("start_word"))
