"""Which rank a block goes to, what moves, and the move itself."""

from __future__ import annotations

import heapq

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


#: Up to so many blocks (16 bytes each) a plan is broadcast.
BROADCAST_PLAN = 2_000_000


def hash_key(seed: int) -> Column:
    return F.md5(F.concat(F.lit(f"{seed}:"), F.col("block_id").cast("string")))


def hash_rank(ranks: int, seed: int = 7) -> Column:
    return F.pmod(F.xxhash64("block_id", F.lit(seed)), F.lit(ranks)).cast("int")


def place(ranked: DataFrame, how: str, ranks: int, seed: int = 7, load: str = "load") -> DataFrame:
    """+ dst. ``ranked`` has frame, block_id, owner, pos and n.

    none: stays; random: equal counts in the order of a keyed hash that every rank can compute;
    deal: round-robin from the highest score; snake: the same, turning at each end;
    queue: hash of the id alone, equal counts only on average, no order needed at all;
    greedy: longest first on ``load``; sticky: stays while its owner has room under an equal quota.
    """
    per = Window.partitionBy("frame")
    if how == "none":
        return ranked.withColumn("dst", F.col("owner").cast("int"))
    if how == "random":
        line = per.orderBy(hash_key(seed), "block_id")
        return ranked.withColumn("dst", ((F.row_number().over(line) - 1) % ranks).cast("int"))
    if how == "deal":
        return ranked.withColumn("dst", ((F.col("n") - F.col("pos")) % ranks).cast("int"))
    if how == "snake":
        turn = (F.col("n") - F.col("pos")) % (2 * ranks)
        return ranked.withColumn("dst", F.least(turn, F.lit(2 * ranks - 1) - turn).cast("int"))
    if how == "queue":
        return ranked.withColumn("dst", hash_rank(ranks, seed))
    if how == "greedy":
        return _greedy(ranked, ranks, load)
    if how == "sticky":
        return _sticky(ranked, ranks)
    raise ValueError(f"unknown placement {how!r}")


def _greedy(ranked: DataFrame, ranks: int, load: str) -> DataFrame:
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in ranked.schema) + ", dst int"

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        heap = [(0, r) for r in range(ranks)]
        out = {}
        for i in pdf.sort_values([load, "block_id"], ascending=[False, True]).index:
            total, r = heapq.heappop(heap)
            out[i] = r
            heapq.heappush(heap, (total + pdf.at[i, load], r))
        return pdf.assign(dst=pd.Series(out).astype("int32"))

    return ranked.groupBy("frame").applyInPandas(run, schema)


def _sticky(ranked: DataFrame, ranks: int) -> DataFrame:
    """The highest-scored blocks of an owner stay up to its quota; the rest fills free places in order."""
    home = Window.partitionBy("frame", "owner").orderBy(F.desc("pos"))
    quota = F.floor((F.col("n") - 1 - F.col("owner")) / ranks) + 1
    seated = ranked.withColumn("seat", F.row_number().over(home)).withColumn("quota", quota).withColumn("stays", F.col("seat") <= F.col("quota"))
    stay = seated.filter("stays").withColumn("dst", F.col("owner").cast("int"))
    taken = stay.groupBy("frame", "owner").agg(F.count("*").alias("taken"))
    frames = ranked.select("frame", "n").distinct()
    seats = frames.join(F.broadcast(ranked.sparkSession.range(ranks).select(F.col("id").cast("int").alias("owner"))))
    room = seats.join(taken, ["frame", "owner"], "left").withColumn("free", F.floor((F.col("n") - 1 - F.col("owner")) / ranks) + 1 - F.coalesce("taken", F.lit(0))).filter("free > 0")
    open_ = room.select("frame", F.col("owner").alias("dst"), F.explode(F.expr("sequence(1, free)")).alias("turn"))
    open_ = open_.withColumn("k", F.row_number().over(Window.partitionBy("frame").orderBy("turn", "dst")))
    movers = seated.filter("not stays").withColumn("k", F.row_number().over(Window.partitionBy("frame").orderBy(F.desc("pos"))))
    moved = movers.join(open_, ["frame", "k"]).select(*ranked.columns, F.col("dst").cast("int").alias("dst"))
    return stay.select(*ranked.columns, "dst").unionByName(moved)


def transfers(plan: DataFrame, block_bytes: int, reduced_bytes: int) -> DataFrame:
    """frame, src, dst, blocks, bytes of what leaves its owner; reduced blocks are small by then."""
    size = F.when(F.col("reduced"), F.lit(reduced_bytes)).otherwise(F.lit(block_bytes)).cast("long") if "reduced" in plan.columns else F.lit(block_bytes).cast("long")
    gone = plan.filter("owner <> dst").withColumn("size", size)
    return gone.groupBy("frame", F.col("owner").alias("src"), "dst").agg(F.count("*").alias("blocks"), F.sum("size").alias("bytes"))


def apply_plan(blocks: DataFrame, plan: DataFrame, ranks: int) -> DataFrame:
    """Moves the payload once: partition r of the result holds the blocks of rank r (one frame at a time).

    The plan goes to the payload by broadcast while it is small; a larger one is dealt by block ids, which costs a
    second move of the payload, so prefer a placement that needs no plan (``queue``) there.
    """
    narrow = plan.select("frame", "block_id", "dst")
    few = narrow.count() <= BROADCAST_PLAN
    return blocks.join(F.broadcast(narrow) if few else narrow, ["frame", "block_id"]).repartitionById(ranks, F.col("dst"))
