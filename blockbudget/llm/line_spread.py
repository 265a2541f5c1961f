"""Boilerplate lines by the number of distinct sites they appear on, with DataFrame functions only.

Lines seen on two sites or more get a HyperLogLog sketch of their sites, merged by aggregation. Lines whose
estimate is clear of the threshold are decided by it; those near it get exact distinct counts. A
boilerplate line stays in the document of least doc_id that holds it and goes from all others.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import settle, unused

#: Sites from which on a line is boilerplate: long lines are hardly written twice by chance, short ones are.
LONG_SITES, SHORT_SITES = 3, 5
#: Characters from which on a line is long.
LONG_CHARS = 25
#: log2 of a sketch's registers; its standard error is about 1.04 / sqrt(registers).
SKETCH = 10
#: Standard errors within which an estimate is not trusted.
DOUBT = 5.0
#: Lines of a text that are held against its boilerplate at once.
CHUNK = 256
#: Up to so many line hashes (16 bytes each) are broadcast.
BROADCAST_LINES = 1_000_000


def _hash(line: Column) -> Column:
    return F.xxhash64(line)


def boilerplate_lines(docs: DataFrame, short_sites: int = SHORT_SITES, long_sites: int = LONG_SITES) -> DataFrame:
    """(h, first): hashes of lines on ``short_sites`` sites or more (long ones: ``long_sites``), and the least doc_id of each."""
    needed = F.when(F.length(F.trim("line")) >= LONG_CHARS, long_sites).otherwise(short_sites)
    site = F.xxhash64(F.coalesce(F.col("source").cast("string"), F.lit(""))).alias("site")
    lines = docs.select("doc_id", site, F.explode(F.split("text", "\n")).alias("line")).filter("trim(line) <> ''").select("doc_id", "site", _hash(F.col("line")).alias("h"), needed.alias("need"))
    spread = lines.groupBy("h").agg(F.min("site").alias("s0"), F.max("site").alias("s1"), F.min("doc_id").alias("first"))
    shared = settle(spread.filter("s0 <> s1").select("h", "first"), "shared_lines")
    few = shared.count() <= BROADCAST_LINES
    known = shared.select("h")
    estimates = lines.join(F.broadcast(known) if few else known, "h", "left_semi").groupBy("h", "need").agg(F.hll_sketch_estimate(F.hll_sketch_agg("site", F.lit(SKETCH))).alias("sites"))
    estimates = settle(estimates, "line_sites")
    margin = DOUBT * 1.04 / 2 ** (SKETCH / 2)
    low, high = F.col("need") * (1 - margin) - 1, F.col("need") * (1 + margin) + 1
    near = estimates.filter(F.col("sites").between(low, high)).select("h")
    exact = lines.join(F.broadcast(near) if few else near, "h", "left_semi").groupBy("h", "need").agg(F.count_distinct("site").alias("n")).filter(F.col("n") >= F.col("need")).select("h")
    return estimates.filter(F.col("sites") > high).select("h").union(exact).join(shared, "h")


def _without(lines: Column, gone: Column) -> Column:
    """``lines`` but for those whose hash is in ``gone``; by chunks, so that long texts cost no line for line comparison."""
    chunks = F.transform(F.sequence(F.lit(1), F.greatest(F.size(lines), F.lit(1)), F.lit(CHUNK)), lambda at: F.slice(lines, at, CHUNK))
    hits = F.transform(chunks, lambda c: F.struct(c.alias("lines"), F.array_intersect(F.transform(c, _hash), gone).alias("gone")))
    return F.flatten(F.transform(hits, lambda s: F.filter(s["lines"], lambda x: ~F.array_contains(s["gone"], _hash(x)) | (F.trim(x) == ""))))


def drop_boilerplate(docs: DataFrame, short_sites: int = SHORT_SITES, long_sites: int = LONG_SITES) -> DataFrame:
    """``docs`` with n_lines and n_removed, and boilerplate lines taken out of ``text``.

    A null text stays null and an empty one empty, with no line removed; blank lines are never
    boilerplate; a document of boilerplate alone ends empty. Rows that share a doc_id are
    treated alike; rows without one keep no line that others hold, too. A null source is a site
    of its own. All further columns pass through, whatever their names; where ``docs`` has an n_lines or
    n_removed of its own, that stays as it is and the counts' names end with an underscore. An empty table gives none.
    """
    found = settle(boilerplate_lines(docs.select("doc_id", "source", "text"), short_sites, long_sites), "boilerplate")
    few = found.count() <= BROADCAST_LINES
    own = docs.select(F.col("doc_id").alias("d"), F.explode(F.array_distinct(F.split("text", "\n"))).alias("line")).filter("trim(line) <> ''").select("d", _hash(F.col("line")).alias("h"))
    hits = own.join(F.broadcast(found) if few else found, "h").filter("not (d <=> first)")
    key, gone, rest, n_lines, n_removed = (unused(x, docs.columns) for x in ("_doc", "_gone", "_rest", "n_lines", "n_removed"))
    per = hits.groupBy(F.col("d").alias(key)).agg(F.collect_set("h").alias(gone))
    joined = docs.join(per, docs["doc_id"].eqNullSafe(per[key]), "left").drop(key)
    lines = F.split("text", "\n")
    # one step after the other: a lambda would see the new text beside the old one
    joined = joined.withColumn(rest, F.when(F.col(gone).isNotNull(), _without(lines, F.col(gone))))
    n = F.when(F.coalesce(F.length("text"), F.lit(0)) > 0, F.size(lines)).otherwise(0)
    left = F.when(F.col(gone).isNull(), n).otherwise(F.size(rest))
    counted = joined.withColumns({n_lines: n, n_removed: n - left})
    text = F.when(F.col(gone).isNull() | F.col("text").isNull(), F.col("text")).otherwise(F.array_join(rest, "\n"))
    return counted.withColumn("text", text).drop(gone, rest)
