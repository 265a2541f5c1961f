"""Costs and accuracies of a configuration."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .control import CostModel


def block_costs(loads: DataFrame, points: int, reduced_points: int = 8, model: CostModel = CostModel()) -> DataFrame:
    """frame, block_id, full, small: microseconds of a block as it is and reduced, from its loads both ways."""
    full = model.block_cost(F.col("cells"), F.col("tris"), F.lit(points)).alias("full")
    small = model.block_cost(F.col("small_cells"), F.col("small_tris"), F.lit(reduced_points)).alias("small")
    return loads.select("frame", "block_id", full, small)


def cost_surface(placed: DataFrame, costs: DataFrame, keys: tuple[str, ...] = (), model: CostModel = CostModel()) -> DataFrame:
    """keys, frame, p, micros for p = 0..100: the slowest rank's time at every whole percentage.

    Each block turns small at one first percentage, so its saving is put there; running sums over 101
    places a rank give every time at once: one scan, whatever the number of percentages.
    """
    first = F.ceil(F.col("pos") * 100 / F.col("n")).cast("int").alias("p")
    rows = placed.join(costs, ["frame", "block_id"]).select(*keys, "frame", "dst", first, "full", (F.col("small") - F.col("full")).alias("gain"))
    group = [*keys, "frame", "dst"]
    at = rows.groupBy(*group, "p").agg(F.sum("gain").alias("gain"))
    total = rows.groupBy(*group).agg(F.sum("full").alias("total"))
    grid = total.select(*group, "total", F.explode(F.sequence(F.lit(0), F.lit(100))).alias("p"))
    line = Window.partitionBy(*group).orderBy("p")
    run = grid.join(at, [*group, "p"], "left").select(*group, "p", (F.col("total") + F.sum(F.coalesce("gain", F.lit(0))).over(line)).alias("work"))
    return run.groupBy(*keys, "frame", "p").agg((F.max("work") + model.fixed).cast("long").alias("micros"))


def makespan(surface: DataFrame) -> DataFrame:
    return surface.withColumn("seconds", F.col("micros") / 1e6)


def spread(df: DataFrame, *keys: str, value: str = "seconds") -> DataFrame:
    """Average, least, largest and deviation over frames."""
    r = lambda c: F.round(c, 6)
    return df.groupBy(*keys).agg(r(F.avg(value)).alias("avg_s"), r(F.min(value)).alias("min_s"), r(F.max(value)).alias("max_s"), r(F.stddev_pop(value)).alias("dev_s"))


def speedup(df: DataFrame, base: str, *keys: str) -> DataFrame:
    """Each placement's average against ``base`` at the same keys."""
    ref = df.filter(F.col("place") == base).select(*keys, F.col("avg_s").alias("base_s"))
    both = df.join(F.broadcast(ref), list(keys)) if keys else df.join(F.broadcast(ref))  # without keys one row
    return both.withColumn("speedup", F.round(F.try_divide("base_s", "avg_s"), 6)).drop("base_s")


def imbalance(loads: DataFrame, ranks: int, value: str = "tris") -> DataFrame:
    """Per frame: largest over mean load of all ``ranks``, and the gap between them."""
    per = loads.groupBy("frame").agg(F.max(value).alias("most"), F.sum(value).alias("total"))
    mean = F.col("total") / ranks
    return per.select("frame", "most", F.round(mean, 6).alias("mean_load"), F.round(F.try_divide(F.col("most"), mean), 6).alias("imbalance"), F.round(F.col("most") - mean, 6).alias("gap"))


def kept(plan: DataFrame, points: int, reduced_points: int = 8) -> DataFrame:
    """Points and bytes that a verdict leaves of a frame."""
    left = F.sum(F.when(F.col("reduced"), reduced_points).otherwise(points).cast("long"))
    return plan.groupBy("frame").agg(left.alias("points_kept"), (left * 4).alias("bytes_kept"), F.round(left / (F.count("*") * points), 6).alias("ratio"))


def rank_pairs(ranked: DataFrame) -> DataFrame:
    """Positions of each block under every two metrics, the first by name before the second."""
    a = ranked.select("frame", "block_id", F.col("metric").alias("metric_a"), F.col("pos").alias("pos_a"))
    b = ranked.select("frame", "block_id", F.col("metric").alias("metric_b"), F.col("pos").alias("pos_b"))
    return a.join(b, ["frame", "block_id"]).filter("metric_a < metric_b")


def spearman(pairs: DataFrame) -> DataFrame:
    """Rank correlation per frame and metric pair, from exact sums of squared differences."""
    d = F.col("pos_a") - F.col("pos_b")
    n = F.count("*")
    return pairs.groupBy("frame", "metric_a", "metric_b").agg(F.round(1 - 6 * F.sum(d * d) / (n * (n * n - 1)), 6).alias("spearman"))


def inversions(order: np.ndarray) -> int:
    """Pairs that stand in falling order, by merging sorted halves."""
    if len(order) < 2:
        return 0
    if len(order) <= 64:
        return int(np.triu(order[:, None] > order, 1).sum())
    half = len(order) // 2
    left, right = np.sort(order[:half]), order[half:]
    return inversions(order[:half]) + inversions(right) + int((half - np.searchsorted(left, right, "right")).sum())


def kendall(pairs: DataFrame) -> DataFrame:
    """Share of concordant minus discordant block pairs, from the inversions of one order in the other; positions do not tie."""

    def run(table: pa.Table) -> pa.Table:
        b = table.column("pos_b").to_numpy()[np.argsort(table.column("pos_a").to_numpy())]
        n = len(b)
        tau = 1 - 4 * inversions(b) / (n * (n - 1)) if n > 1 else None
        return pa.table({"frame": table.column("frame").slice(0, 1), "metric_a": table.column("metric_a").slice(0, 1), "metric_b": table.column("metric_b").slice(0, 1), "kendall": pa.array([tau], pa.float64())})

    narrow = pairs.select(F.col("frame").cast("int"), "metric_a", "metric_b", "pos_a", "pos_b")
    found = narrow.groupBy("frame", "metric_a", "metric_b").applyInArrow(run, "frame int, metric_a string, metric_b string, kendall double")
    return found.withColumn("kendall", F.round("kendall", 6))


def top_jaccard(pairs: DataFrame, n: Column, share: float = 0.1) -> DataFrame:
    """Overlap of the highest ``share`` of two metrics."""
    a, b = F.col("pos_a") > n * (1 - share), F.col("pos_b") > n * (1 - share)
    return pairs.groupBy("frame", "metric_a", "metric_b").agg(F.round(F.try_divide(F.count_if(a & b), F.count_if(a | b)), 6).alias("jaccard"))


def agree_set(scores: DataFrame, metrics: int) -> DataFrame:
    """Blocks that have the least score of their frame under every metric: all order them by id alone."""
    least = F.min("score").over(Window.partitionBy("frame", "metric"))
    low = scores.withColumn("least", least).filter("score = least")
    return low.groupBy("frame", "block_id").agg(F.count("*").alias("c")).filter(F.col("c") == metrics).select("frame", "block_id")


def implication(pairs: DataFrame, n: Column, share: float = 0.1) -> DataFrame:
    """How much of the top of one metric is in the top of the other, both ways."""
    a, b = F.col("pos_a") > n * (1 - share), F.col("pos_b") > n * (1 - share)
    return pairs.groupBy("metric_a", "metric_b").agg(F.round(F.try_divide(F.count_if(a & b), F.count_if(a)), 6).alias("share_ab"), F.round(F.try_divide(F.count_if(a & b), F.count_if(b)), 6).alias("share_ba"))


def tracking(control: DataFrame, keys: tuple[str, ...], tolerance: float = 0.15) -> DataFrame:
    """Mean relative error, share of frames within tolerance, first frame after which p moves by at most 1."""
    error = F.abs(F.col("t") - F.col("target")) / F.col("target")
    moved = F.abs(F.col("p_next") - F.col("p")) > 1
    return control.groupBy(*keys).agg(
        F.round(F.avg(error), 6).alias("mean_error"), F.round(F.avg((error <= tolerance).cast("double")), 6).alias("share_in_tolerance"), (F.coalesce(F.max(F.when(moved, F.col("frame"))), F.lit(-1)) + 1).cast("int").alias("settle_frame")
    )


def rebuild_error(original: DataFrame, rebuilt: DataFrame) -> DataFrame:
    """Mean squared error of each frame between values before and after reduction and rebuild."""
    both = original.select("frame", "block_id", F.col("values").alias("v")).join(rebuilt.select("frame", "block_id", F.col("values").alias("w")), ["frame", "block_id"])
    gaps = F.aggregate(F.zip_with("v", "w", lambda a, b: (a.cast("double") - b.cast("double")) * (a.cast("double") - b.cast("double"))), F.lit(0.0), lambda s, x: s + x)
    return both.groupBy("frame").agg(F.round(F.sum(gaps) / F.sum(F.size("v")), 4).alias("mse"))


def skipped_frames(costs: DataFrame, period: float) -> DataFrame:
    """Frames drawn by a renderer that skips while it is busy: an ordered fold over each run's frames."""
    rows = costs.groupBy("run").agg(F.array_sort(F.collect_list(F.struct("frame", "seconds"))).alias("f"))
    start = F.struct(F.lit(0.0).alias("free"), F.array().cast("array<int>").alias("drawn"))

    def step(acc, f):
        now = f["frame"].cast("double") * period
        idle = acc["free"] <= now
        return F.struct(F.when(idle, now + f["seconds"]).otherwise(acc["free"]).alias("free"), F.when(idle, F.concat(acc["drawn"], F.array(f["frame"].cast("int")))).otherwise(acc["drawn"]).alias("drawn"))

    return rows.select("run", F.explode(F.aggregate("f", start, step)["drawn"]).alias("frame"))


def stalled(costs: DataFrame) -> DataFrame:
    """Time that a run has lost after each frame when it waits for the drawing."""
    return costs.withColumn("lost", F.round(F.sum("seconds").over(Window.partitionBy("run").orderBy("frame")), 6))


def label_auc(ranked: DataFrame, labels: DataFrame) -> DataFrame:
    """Chance that a positive block is ranked above a negative one, by the rank sum."""
    per = Window.partitionBy("metric").orderBy("pos")
    both = ranked.join(labels, "block_id").withColumn("r", F.row_number().over(per))
    pos, neg = F.count_if(F.col("y") == 1), F.count_if(F.col("y") == 0)
    total = F.sum(F.when(F.col("y") == 1, F.col("r")))
    return both.groupBy("metric").agg(F.round((total - pos * (pos + 1) / 2) / (pos * neg), 6).alias("auc"))
