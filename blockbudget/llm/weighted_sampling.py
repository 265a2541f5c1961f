"""Document fingerprints by consistent weighted sampling, with DataFrame functions only.

Terms are lower-case words, weighted by their counts. For each sample every term draws, from its hash,
r and c of Gamma(2, 1) and b of U(0, 1); with t = floor(ln w / r + b) the sample is the term with the
least ln c - r (t - b) - r, kept as that value, which tells term and t. Two texts agree on a sample
with a probability equal to their generalised Jaccard similarity.

Each text meets its neighbour without a second shuffle: rows are dealt into ranges of doc_id,
the last row of each range is repeated in the next one, and all that follows (windows,
counts, minima) groups within ranges.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import settle

#: Samples of a fingerprint.
SAMPLES = 64
#: Rows that a range of doc_id aims at; ranges between two neighbouring quantiles are of equal width.
RANGE_ROWS = 500
QUANTILES = 4_096
#: Ranges whose successors are found together.
GROUP = 4_096
#: Up to so many ranges (some 60 bytes each) their last rows are found by broadcast.
BROADCAST_RANGES = 500_000
#: Partitions that the ranges are dealt to, at most.
MOST_PARTITIONS = 65_536


def _draws(h: Column, k: int) -> tuple[Column, Column, Column]:
    """r, ln c and b of a term for sample k."""
    one, two = F.xxhash64(h, F.lit(2 * k)), F.xxhash64(h, F.lit(2 * k + 1))
    unit = lambda x, bits: (x + 0.5) * float(2.0**-bits)
    low = lambda x, bits: x.bitwiseAND(F.lit((1 << bits) - 1))
    r = -F.log(unit(F.shiftrightunsigned(one, 32), 32) * unit(low(one, 32), 32))
    c = F.log(-F.log(unit(F.shiftrightunsigned(two, 40), 24) * unit(low(F.shiftrightunsigned(two, 16), 24), 24)))
    return r, c, unit(low(two, 16), 16)


def sample_value(h: Column, log_weight: Column, k: int) -> Column:
    r, c, b = _draws(h, k)
    t = F.floor(log_weight / r + b)
    return c - r * (t - b) - r


def likeness(a: Column, b: Column) -> Column:
    """Share of equal samples; texts without terms are like each other only."""
    equal = F.size(F.filter(F.zip_with(a, b, lambda x, y: x == y), lambda e: e)) / float(SAMPLES)
    return F.when(a.isNull() & b.isNull(), 1.0).when(a.isNull() | b.isNull(), 0.0).otherwise(equal)


def _printed(samples: Column) -> Column:
    hexed = F.transform(samples, lambda x: F.lower(F.lpad(F.hex(F.xxhash64(x).bitwiseAND(F.lit(0xFFFFFFFF))), 8, "0")))
    return F.coalesce(F.array_join(hexed, ""), F.lit(""))


def _place(key: Column, marks: list[int]) -> Column:
    """How many of the sorted ``marks`` are below the key, by halving."""
    if not marks:
        return F.lit(0)
    table = F.lit(marks).cast("array<bigint>")
    steps = [1 << k for k in reversed(range(len(marks).bit_length()))]
    ahead = lambda at, step: F.when((at + step <= len(marks)) & (F.get(table, at + step - 1) < key), at + step).otherwise(at)
    return F.aggregate(F.lit(steps).cast("array<int>"), F.lit(0), ahead)


def _ranges(rows: DataFrame) -> tuple[Column, int]:
    """The range of a row, ascending in (doc_id, hash of the text) with null doc_ids first, and how many ranges there are."""
    found = rows.agg(F.count("*").alias("n"), F.count("doc_id").alias("known"), F.min("doc_id").alias("low"), F.max("doc_id").alias("high")).first()
    unknown = -(-(found["n"] - found["known"]) // RANGE_ROWS)
    parts = max(1, -(-found["known"] // RANGE_ROWS))
    coarse = min(parts, QUANTILES)
    fine = -(-parts // coarse)
    marks = []
    if coarse > 1:
        steps = F.array(*[F.lit(i / coarse) for i in range(1, coarse)])
        marks = sorted(set(rows.agg(F.percentile_approx("doc_id", steps, F.lit(10_000))).first()[0]))
    low, high = found["low"] or 0, found["high"] or 0
    at = _place(F.col("doc_id"), marks)
    edge = lambda values: F.get(F.lit(values).cast("array<bigint>"), at).cast("double")
    width = edge([*marks, high]) - edge([low, *marks]) + 1
    step = F.floor((F.col("doc_id").cast("double") - edge([low, *marks])) / width * fine)
    inside = at * fine + F.greatest(F.lit(0), F.least(F.lit(fine - 1), step))
    by_text = F.least(F.lit(unknown - 1), F.floor((F.col("tie") * float(2.0**-64) + 0.5) * unknown))
    return F.when(F.col("doc_id").isNull(), by_text).otherwise(inside + unknown).cast("long"), unknown + (len(marks) + 1) * fine


def _dealt(docs: DataFrame) -> DataFrame:
    """Rows with their range and, in front of each range, the row before it; the first range begins with the last row of all."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text")).withColumn("tie", F.xxhash64("text"))
    bucket, ranges = _ranges(rows)
    rows = rows.withColumn("bucket", bucket)
    last = F.max(F.struct(F.coalesce("doc_id", F.lit(-(1 << 63))).alias("key"), "tie")).alias("last")
    lasts = settle(rows.groupBy("bucket").agg(last).withColumn("group", F.floor(F.col("bucket") / GROUP)), "range_ends")
    firsts = sorted(r["first"] for r in lasts.groupBy("group").agg(F.min("bucket").alias("first")).collect())  # one of GROUP ranges
    if not firsts:
        return rows.withColumn("ghost", F.lit(False))
    heads = F.lit(firsts).cast("array<bigint>")
    after = F.coalesce(F.lead("bucket").over(Window.partitionBy("group").orderBy("bucket")), F.get(heads, _place(F.col("bucket") + 1, firsts)), F.lit(firsts[0]))
    ends = lasts.select(F.col("bucket").alias("of"), after.alias("after"), F.col("last.key").alias("end_key"), F.col("last.tie").alias("end_tie"))
    same = (F.col("bucket") == F.col("of")) & (F.coalesce("doc_id", F.lit(-(1 << 63))) == F.col("end_key")) & (F.col("tie") == F.col("end_tie"))
    edge = rows.join(F.broadcast(ends) if ranges <= BROADCAST_RANGES else ends, same)
    edge = edge.dropDuplicates(["bucket"])  # rows that are the same in doc_id and text
    ghosts = edge.select("doc_id", "text", "tie", F.col("after").alias("bucket"), F.lit(True).alias("ghost"))
    # many small partitions: each holds the counts of its own terms in memory
    return rows.withColumn("ghost", F.lit(False)).unionByName(ghosts).repartition(min(ranges, MOST_PARTITIONS), "bucket")


def fingerprints(docs: DataFrame) -> DataFrame:
    """Per row: doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next.

    The edited text has its last half replaced by the beginning of the next one in descending doc_id
    (the first follows the last). Null texts are empty. Texts without words have the empty
    fingerprint, which is like itself only. Rows of one doc_id follow each other in the order of a hash
    of their texts; null doc_ids come last. A single row is its own next. Extra columns are ignored;
    an empty table gives none.
    """
    line = Window.partitionBy("bucket").orderBy(F.desc("ghost"), F.asc_nulls_first("doc_id"), "tie")
    dealt = _dealt(docs)
    half = F.floor(F.length("text") / 2).cast("int")
    rows = dealt.withColumn("rn", F.row_number().over(line)).withColumn("next", F.lag("text").over(line))
    edited = F.concat(F.substring("text", F.lit(1), F.length("text") - half), F.substring(F.coalesce("next", F.lit("")), F.lit(1), half))
    rows = rows.select("bucket", "rn", "ghost", "doc_id", "text", edited.alias("edited"))

    words = lambda c: F.split(F.lower(c), "\\s+")
    meta = F.concat_ws("|", F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.length("text"), F.sha2("edited", 256), F.col("ghost").cast("string"))
    three = F.array(
        F.struct(F.lit(0).alias("which"), words(F.col("text")).alias("words")),
        F.struct(F.lit(1).alias("which"), F.when(~F.col("ghost"), words(F.col("edited"))).otherwise(F.array().cast("array<string>")).alias("words")),
        F.struct(F.lit(2).alias("which"), F.array(meta).alias("words")),
    )
    parted = rows.select("bucket", "rn", F.explode(three).alias("part")).select("bucket", "rn", F.col("part.which").alias("which"), F.explode("part.words").alias("word"))
    terms = parted.filter("word <> ''").select("bucket", "rn", "which", F.when(F.col("which") < 2, F.xxhash64("word")).alias("h"), F.when(F.col("which") == 2, F.col("word")).alias("meta"))
    counted = terms.groupBy("bucket", "rn", "which", "meta", "h").agg(F.count("*").alias("w")).withColumn("lw", F.log(F.col("w").cast("double")))
    minima = counted.groupBy("bucket", "rn", "which", "meta").agg(*[F.min(sample_value(F.col("h"), F.col("lw"), k)).alias(f"a{k}") for k in range(SAMPLES)])
    samples = minima.select("bucket", "rn", "which", "meta", F.when(F.col("which") < 2, F.array(*[f"a{k}" for k in range(SAMPLES)])).alias("samples"))
    one = samples.groupBy("bucket", "rn").agg(F.max("meta").alias("meta"), F.max(F.when(F.col("which") == 0, F.col("samples"))).alias("own"), F.max(F.when(F.col("which") == 1, F.col("samples"))).alias("edited"))
    beside = one.withColumn("next", F.lag("own").over(Window.partitionBy("bucket").orderBy("rn"))).withColumn("m", F.split("meta", "\\|")).filter("m[3] = 'false'")
    return beside.select(
        F.when(F.col("m")[0] != "", F.col("m")[0].cast("long")).alias("doc_id"),
        F.col("m")[1].cast("long").alias("n_chars"),
        F.col("m")[2].alias("edited_sha256"),
        _printed(F.col("own")).alias("fingerprint"),
        _printed(F.col("edited")).alias("edited_fingerprint"),
        likeness(F.col("own"), F.col("edited")).alias("near_edited"),
        likeness(F.col("own"), F.col("next")).alias("near_next"),
    )
