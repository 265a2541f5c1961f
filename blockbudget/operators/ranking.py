"""Global order of scores, and the choice of the least relevant share."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Ranges that a frame's scores are dealt into by the distributed order.
RANGES = 32


def rank_blocks(scores: DataFrame) -> DataFrame:
    """+ pos (1 = least relevant, ties by id) and n, per frame and metric; parallel over frames."""
    group = [c for c in ("frame", "metric") if c in scores.columns]
    line = Window.partitionBy(*group).orderBy("score", "block_id")
    return scores.withColumn("pos", F.row_number().over(line).cast("long")).withColumn("n", F.count("*").over(Window.partitionBy(*group)))


def rank_blocks_ranged(scores: DataFrame, ranges: int = RANGES) -> DataFrame:
    """The same order inside huge frames: ranges of (score, block_id) are ranked apart and offset by the counts below them.

    Range marks are approximate quantiles of the scores; rows that tie at a mark, often most of a frame, are
    dealt by their ids besides. Marks only steer the load, so the order stays exact.
    """
    group = [c for c in ("frame", "metric") if c in scores.columns]
    steps = [F.lit(i / ranges) for i in range(1, ranges)]
    marks = scores.groupBy(*group).agg(F.percentile_approx("score", F.array(*steps), F.lit(1000)).alias("marks"), F.min("block_id").alias("low"), F.max("block_id").alias("high"))
    r = F.size(F.filter("marks", lambda m: m < F.col("score")))
    share = F.floor((F.col("block_id") - F.col("low")) * ranges / (F.col("high") - F.col("low") + 1))
    tied = F.get("marks", r) == F.col("score")  # the last of its range, after all smaller scores
    dealt = scores.join(F.broadcast(marks), group).withColumn("r", (r * (ranges + 1) + F.when(tied, share + 1).otherwise(0)).cast("int")).drop("marks", "low", "high")
    counts = dealt.groupBy(*group, "r").agg(F.count("*").alias("c"))
    below = Window.partitionBy(*group).orderBy("r").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.withColumn("before", F.coalesce(F.sum("c").over(below), F.lit(0))).withColumn("n", F.sum("c").over(Window.partitionBy(*group)))
    line = Window.partitionBy(*group, "r").orderBy("score", "block_id")
    ranked = dealt.withColumn("k", F.row_number().over(line)).join(F.broadcast(offsets.drop("c")), [*group, "r"])
    return ranked.select(*scores.columns, (F.col("before") + F.col("k")).cast("long").alias("pos"), "n")


def cut_rank(p: Column | float, n: Column) -> Column:
    """Blocks to reduce at ``p`` percent: the share of n, rounded down."""
    p = F.lit(float(p)) if isinstance(p, (int, float)) else p
    return F.floor(p * n / 100)


def choose(ranked: DataFrame, p: Column | float) -> DataFrame:
    return ranked.withColumn("reduced", F.col("pos") <= cut_rank(p, F.col("n")))


def choose_by_hash(blocks: DataFrame, p: float, seed: int = 7) -> DataFrame:
    """A choice without scores: the same share in the order of a hash of the ids."""
    key = F.md5(F.concat(F.lit(f"{seed}:"), F.col("block_id").cast("string")))
    line = Window.partitionBy("frame").orderBy(key, "block_id")
    n = F.count("*").over(Window.partitionBy("frame"))
    return blocks.withColumn("pos", F.row_number().over(line).cast("long")).withColumn("n", n).withColumn("reduced", F.col("pos") <= cut_rank(p, F.col("n")))


def _reach(counts: DataFrame, by: str, wanted: str) -> DataFrame:
    """Per frame the first ``by`` at which the running count gets to ``wanted``, and how many of it are still wanted."""
    line = Window.partitionBy("frame").orderBy(by)
    running = counts.withColumn("upto", F.sum("c").over(line))
    return running.filter((F.col("upto") >= F.col(wanted)) & (F.col("upto") - F.col("c") < F.col(wanted))).withColumn("left", F.col(wanted) - F.col("upto") + F.col("c"))


def cut_pair(scores: DataFrame, p: float, slack: float = 0.02, slots: int = 1024) -> DataFrame:
    """(frame, cut_score, cut_id): the last pair that is reduced, found without ordering a whole frame.

    Quantiles from a sketch bracket the cut's score; inside the bracket rows are counted by score, which gives the
    score itself however many rows tie at it. Those ties are counted by slots of ids, and one slot is ordered.
    """
    q = p / 100
    low, high = max(0.0, q - slack), min(1.0, q + slack)
    ends = scores.groupBy("frame").agg(F.percentile_approx("score", F.array(F.lit(low), F.lit(high)), F.lit(10_000)).alias("e"), F.count("*").alias("n"), F.min("score").alias("least"), F.max("score").alias("most"), F.min("block_id").alias("first"), F.max("block_id").alias("last"))
    ends = ends.select("frame", "first", "last", cut_rank(p, F.col("n")).alias("k"), (F.col("least") if low == 0 else F.col("e")[0]).alias("lo"), (F.col("most") if high == 1 else F.col("e")[1]).alias("hi"))
    marked = scores.join(F.broadcast(ends), "frame").filter(F.col("score") <= F.col("hi"))
    # scores under the bracket count as one
    counted = marked.groupBy("frame", "k", F.when(F.col("score") >= F.col("lo"), F.col("score")).alias("cut_score")).agg(F.count("*").alias("c"))
    score = _reach(counted, "cut_score", "k").select("frame", "cut_score", F.col("left").alias("j"))
    ties = scores.join(F.broadcast(score), "frame").filter(F.col("score") == F.col("cut_score")).join(F.broadcast(ends.select("frame", "first", "last")), "frame")
    slot = F.floor((F.col("block_id") - F.col("first")) * slots / (F.col("last") - F.col("first") + 1))
    ties = ties.select("frame", "cut_score", "block_id", "j", slot.alias("slot"))
    place = _reach(ties.groupBy("frame", "j", "slot").agg(F.count("*").alias("c")), "slot", "j").select("frame", "slot", "left")
    line = Window.partitionBy("frame").orderBy("block_id")
    last = ties.join(F.broadcast(place), ["frame", "slot"]).withColumn("at", F.row_number().over(line))
    return last.filter(F.col("at") == F.col("left")).select("frame", "cut_score", F.col("block_id").alias("cut_id"))


def choose_by_pair(scores: DataFrame, pairs: DataFrame) -> DataFrame:
    """Verdicts from a broadcast pair a frame; frames without a pair keep all."""
    s = scores.join(F.broadcast(pairs), "frame", "left")
    under = (F.col("score") < F.col("cut_score")) | ((F.col("score") == F.col("cut_score")) & (F.col("block_id") <= F.col("cut_id")))
    return s.withColumn("reduced", F.coalesce(under, F.lit(False))).drop("cut_score", "cut_id")
