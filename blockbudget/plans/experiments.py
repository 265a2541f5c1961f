"""The experiment workloads on the given tables."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.kernels import REGISTRY, SIX
from ..functions.scores import score, score_texts
from ..operators import rendering
from ..operators.blocks import SHIP_GRID, STORM_GRID, assign_owner, to_blocks
from ..operators.placement import hash_key, place, transfers
from ..operators.ranking import choose, cut_rank, rank_blocks
from ..operators.reduction import rebuild, reduce_to_corners
from ..sources import lenses
from . import measures
from .control import Controller, CostModel

LEVEL = 45.0
RANKS = {4: (2, 2), 25: (5, 5), 100: (10, 10)}
PLACES = ("none", "random", "deal")
BLOCK_BYTES, SMALL_BYTES = 4 * 64, 4 * 8
#: Targets as shares of the plain pipeline's mean time.
TARGETS_PLAIN = (0.75, 0.6, 0.375, 0.3, 0.14, 0.125)
TARGETS_PLACED = (0.156, 0.14, 0.0625, 0.06)


def scored_storm(spark: SparkSession, sf_dir: str, metrics: tuple[str, ...]) -> DataFrame:
    return score(lenses.storm(spark, sf_dir), metrics, lenses.RANGES["storm"])


def ranked_storm(spark: SparkSession, sf_dir: str, metrics: tuple[str, ...] = ("variance",)) -> DataFrame:
    return rank_blocks(scored_storm(spark, sf_dir, metrics))


def placed_storm(spark: SparkSession, sf_dir: str, metric: str, how: str, ranks: int) -> DataFrame:
    ranked = assign_owner(ranked_storm(spark, sf_dir, (metric,)), STORM_GRID, RANKS[ranks])
    return place(ranked, how, ranks).withColumn("place", F.lit(how)).withColumn("ranks", F.lit(ranks))


def storm_costs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cost of each block as it is and reduced, in microseconds."""
    return measures.block_costs(rendering.iso_loads_both_ways(lenses.storm(spark, sf_dir), LEVEL), 64)


def placements(ranked: DataFrame, owners: dict[int, Column], places: tuple[str, ...] = PLACES, seed: int = 7) -> DataFrame:
    """Rows of ``ranked`` once for each (ranks, place), with owner and dst: one more order in the window of the ranking, then a projection.

    ``owners``: each rank count, and the owner of a block under it.
    """
    group = [c for c in ("frame", "metric") if c in ranked.columns]
    drawn = ranked.withColumn("rr", F.row_number().over(Window.partitionBy(*group).orderBy(hash_key(seed), "block_id"))) if "random" in places else ranked
    every = []
    for ranks, owner in owners.items():
        to = {"none": owner, "random": F.col("rr") - 1, "deal": F.col("n") - F.col("pos")}
        every += [F.struct(F.lit(ranks).alias("ranks"), F.lit(how).alias("place"), owner.cast("int").alias("owner"), F.pmod(to[how], F.lit(ranks)).cast("int").alias("dst")) for how in places]
    return drawn.select(*ranked.columns, F.explode(F.array(*every)).alias("to")).select(*ranked.columns, "to.*")


def storm_owner(ranks: int) -> Column:
    return STORM_GRID.owner(F.col("block_id"), RANKS[ranks])


def surface(spark: SparkSession, sf_dir: str, metric: str = "variance", ranks: int = 25, places: tuple[str, ...] = PLACES) -> DataFrame:
    """place, frame, p, micros: modelled time of every frame at every whole percentage; one scan for scores, one for loads."""
    placed = placements(ranked_storm(spark, sf_dir, (metric,)), {ranks: storm_owner(ranks)}, places)
    return measures.cost_surface(placed.select("place", "frame", "block_id", "dst", "pos", "n"), storm_costs(spark, sf_dir), ("place",))


def placement_times(ranked: DataFrame, costs: DataFrame, owners: dict[int, Column], size: Column | int) -> DataFrame:
    """Time, spread, imbalance, bytes moved and speedup of each placement with nothing reduced, for each metric and rank count.

    ``ranked``: frame, metric, block_id, pos, n; ``costs``: frame, block_id, full; ``size``: bytes of a block.
    """
    keys = ["place", "metric", "ranks"]
    moved = F.when(F.col("owner") != F.col("dst"), F.lit(size) if isinstance(size, int) else size).otherwise(0).cast("long")
    work = placements(ranked, owners).join(costs, ["frame", "block_id"]).groupBy(*keys, "frame", "dst").agg(F.sum("full").alias("w"), F.sum(moved).alias("moved"))
    times = work.groupBy(*keys, "frame").agg(((F.max("w") + CostModel().fixed) / 1e6).alias("s"), (F.max("w") / (F.sum("w") / F.col("ranks"))).alias("uneven"), F.sum("moved").cast("double").alias("moved"))
    r = lambda c: F.round(c, 6)
    per = times.groupBy(*keys).agg(r(F.avg("s")).alias("avg_s"), r(F.min("s")).alias("min_s"), r(F.max("s")).alias("max_s"), r(F.stddev_pop("s")).alias("dev_s"), r(F.avg("uneven")).alias("imbalance"), r(F.avg("moved")).alias("bytes_moved"))
    plain = F.max(F.when(F.col("place") == "none", F.col("avg_s"))).over(Window.partitionBy("metric", "ranks"))
    return per.withColumn("speedup", r(plain / F.col("avg_s")))


def placement_only(spark: SparkSession, sf_dir: str, metrics: tuple[str, ...] = SIX) -> DataFrame:
    return placement_times(ranked_storm(spark, sf_dir, metrics), storm_costs(spark, sf_dir), {r: storm_owner(r) for r in RANKS}, BLOCK_BYTES)


#: Level of the surface through the price grid: near its middle, so that loads are as even as the data.
SHIP_LEVEL = 45_000.0
SHIP_RANKS = {4: (2, 2), 16: (4, 4)}


def placement_ship(spark: SparkSession, sf_dir: str, metrics: tuple[str, ...] = SIX) -> DataFrame:
    """The same on a field without locality, where there is little to gain."""
    blocks = to_blocks(lenses.ship_points(spark, sf_dir), SHIP_GRID)
    ranked = rank_blocks(score(blocks, metrics, lenses.RANGES["ship"]))
    load = rendering.iso_load(blocks, (SHIP_LEVEL,))
    costs = load.select("frame", "block_id", CostModel().block_cost(F.col("cells"), F.col("tris"), F.lit(64)).alias("full"))
    return placement_times(ranked, costs, {r: SHIP_GRID.owner(F.col("block_id"), shape) for r, shape in SHIP_RANKS.items()}, BLOCK_BYTES)


def scored_texts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """frame, metric, block_id, score of documents as blocks: byte entropy and length."""
    docs = lenses.doc_blocks(spark, sf_dir)
    entropy = score_texts(docs).withColumn("metric", F.lit("byte_entropy"))
    length = docs.select("frame", "block_id", F.col("load").cast("double").alias("score"), F.lit("length").alias("metric"))
    return entropy.unionByName(length)


def placement_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same on documents owned by their source, whose load is their length."""
    docs = lenses.doc_blocks(spark, sf_dir)
    sources = docs.select("source").distinct().withColumn("home", F.row_number().over(Window.orderBy("source")) - 1)  # some twenty rows
    costs = docs.join(F.broadcast(sources), "source").select("frame", "block_id", "home", F.octet_length("bytes").alias("bytes"), F.col("load").alias("full"))
    homes = costs.select("frame", "block_id", "home", "bytes")
    ranked = rank_blocks(scored_texts(spark, sf_dir)).join(homes, ["frame", "block_id"])
    return placement_times(ranked, costs.select("frame", "block_id", "full"), {20: F.col("home")}, F.col("bytes"))


def sweep(spark: SparkSession, sf_dir: str, places: tuple[str, ...] = ("none",), step: int = 10) -> DataFrame:
    """Times of ten equally spaced frames at p = 0, 10, ... 100."""
    from ..operators.blocks import sample_frames

    every = surface(spark, sf_dir, places=places).filter(F.col("p") % step == 0)
    return sample_frames(every, 10).select("place", "frame", "p", F.round(F.col("micros") / 1e6, 6).alias("seconds"))


def exchange(spark: SparkSession, sf_dir: str, metric: str = "byte_entropy", ranks: int = 25, percents: tuple[int, ...] = tuple(range(0, 101, 20))) -> DataFrame:
    """Blocks and bytes that leave their owner at each percentage, least, mean and most over frames; one scan for all."""
    placed = placements(ranked_storm(spark, sf_dir, (metric,)), {ranks: storm_owner(ranks)}, ("random", "deal")).filter("owner <> dst")
    at = placed.withColumn("p", F.explode(F.array(*[F.lit(p) for p in percents])))
    size = F.when(F.col("pos") <= cut_rank(F.col("p"), F.col("n")), SMALL_BYTES).otherwise(BLOCK_BYTES).cast("long")
    moved = at.groupBy("place", "p", "frame").agg(F.count("*").alias("blocks"), F.sum(size).alias("bytes"))
    return moved.groupBy("place", "p").agg(F.max("blocks").alias("most_blocks"), F.round(F.avg("bytes"), 6).alias("avg_bytes"), F.min("bytes").alias("min_bytes"), F.max("bytes").alias("max_bytes"))


def fold_control(times: DataFrame, fractions: tuple[float, ...], step: float = 1.0, p_max: float = 100.0) -> DataFrame:
    """CONTROL rows of each (place, fraction): the loop over frames, each waiting for the one before.

    ``times``: place, frame, p, micros. One group is one run: 101 numbers a frame. Targets are
    shares of the mean time of the first placement at p = 0 (the plain pipeline, if it is there).
    """
    rows = times.groupBy("place", "frame").agg(F.array_sort(F.collect_list(F.struct("p", "micros"))).alias("cells")).select("place", "frame", F.col("cells.micros").alias("micros"))
    runs = rows.select("*", F.explode(F.array(*[F.lit(f) for f in fractions])).alias("fraction"))
    base = times.filter("p = 0").groupBy("place").agg((F.sum("micros") / F.count("*") / 1e6).alias("base"))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("frame")
        target = float(pdf["fraction"].iloc[0] * pdf["base"].iloc[0])
        control, out = Controller(target, p_max=p_max, step=step), []
        for frame, cells in zip(pdf["frame"], pdf["micros"]):
            p = control.now
            t = float(np.interp(p, np.arange(101), np.asarray(cells, float))) / 1e6
            after = control.observe(t)
            out.append((pdf["place"].iloc[0], pdf["fraction"].iloc[0], int(frame), p, round(t, 6), round(target, 6), control.branch, after))
        return pd.DataFrame(out, columns=["place", "fraction", "frame", "p", "t", "target", "branch", "p_next"])

    plain = base.filter("place = 'none'").select(F.col("base").alias("plain"))
    joined = runs.join(F.broadcast(base), "place").join(F.broadcast(plain), how="left").withColumn("base", F.coalesce("plain", "base")).drop("plain")
    return joined.groupBy("place", "fraction").applyInPandas(run, "place string, fraction double, frame int, p double, t double, target double, branch string, p_next double")


def control(spark: SparkSession, sf_dir: str, places: tuple[str, ...], fractions: tuple[float, ...], step: float = 1.0) -> DataFrame:
    needed = places if "none" in places else ("none", *places)
    folded = fold_control(surface(spark, sf_dir, places=needed), fractions, step)
    return folded.filter(F.col("place").isin(*places))


def metric_pairs(spark: SparkSession, sf_dir: str, lens: str = "vec") -> DataFrame:
    blocks = lenses.vec_cube(spark, sf_dir) if lens == "vec" else lenses.storm(spark, sf_dir)
    return measures.rank_pairs(rank_blocks(score(blocks, SIX, lenses.RANGES[lens])))


def fidelity(spark: SparkSession, sf_dir: str, percents: tuple[int, ...] = (0, 50, 75, 90, 100)) -> DataFrame:
    """Points kept, rebuild error, signal to noise, active cells and triangles of every frame at each percentage, and the shares of both that are left."""
    blocks = lenses.storm(spark, sf_dir)
    ranked = rank_blocks(score(blocks, ("variance",)))
    out = None
    for p in percents:
        verdict = choose(ranked, p)
        reduced = reduce_to_corners(blocks.join(F.broadcast(verdict.select("frame", "block_id", "reduced")), ["frame", "block_id"]))
        error = measures.rebuild_error(blocks, rebuild(reduced))
        load = rendering.iso_load(reduced.select("frame", "block_id", F.col("lattice").alias("dims"), "values"), (LEVEL,)).groupBy("frame").agg(F.sum("cells").alias("active_cells"), F.sum("tris").alias("tris"))
        one = measures.kept(verdict, 64).join(error, "frame").join(load, "frame").withColumn("p", F.lit(p)).select("frame", "p", "points_kept", "mse", "active_cells", "tris")
        out = one if out is None else out.unionByName(one)
    low, high = lenses.RANGES["storm"]
    whole = Window.partitionBy("frame")
    share = lambda c: F.round(F.try_divide(c, F.max(F.when(F.col("p") == 0, F.col(c))).over(whole)), 6)
    psnr = F.when(F.col("mse") > 0, F.round(10 * F.log10(F.lit((high - low) ** 2) / F.col("mse")), 4))
    return out.withColumns({"psnr": psnr, "cells_kept": share("active_cells"), "tris_kept": share("tris")})


def variants(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every registered variant on the vector cubes: extent, distinct scores, agreement with variance."""
    low = lenses.vec_cube(spark, sf_dir)
    ranked = rank_blocks(score(low, tuple(REGISTRY), lenses.RANGES["vec"]))
    v = ranked.filter("metric = 'variance'").select("frame", "block_id", F.col("pos").alias("vpos"))
    d = F.col("pos") - F.col("vpos")
    per = ranked.join(v, ["frame", "block_id"]).groupBy("metric", "frame").agg((1 - 6 * F.sum(d * d) / (F.count("*") * (F.count("*") * F.count("*") - 1))).alias("s"), F.min("score").alias("lo"), F.max("score").alias("hi"), F.count_distinct("score").alias("k"))
    return per.groupBy(F.col("metric").alias("variant")).agg(F.min("lo").alias("least"), F.max("hi").alias("most"), F.sum("k").alias("distinct_scores"), F.round(F.avg("s"), 6).alias("spearman_to_variance"))


def region_contrast(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Mean normalised position of blocks near the storm's core, and of all others, per metric."""
    blocks = lenses.storm(spark, sf_dir)
    kernels = lenses.storm_kernels(spark, sf_dir).select("frame", "main")
    ranked = rank_blocks(score(blocks, SIX, lenses.RANGES["storm"]))
    x, y, z = STORM_GRID.origin(F.col("block_id"))
    d2 = sum(((o + 2 - F.col(f"main.{c}")) * (o + 2 - F.col(f"main.{c}")) for o, c in ((x, "cx"), (y, "cy"), (z, "cz"))), F.lit(0))
    marked = ranked.join(F.broadcast(kernels), "frame").withColumn("inside", d2 <= F.col("main.r2"))
    place_ = F.col("pos") / F.col("n")
    return marked.groupBy("metric").agg(F.round(F.avg(F.when(F.col("inside"), place_)), 6).alias("mean_inside"), F.round(F.avg(F.when(~F.col("inside"), place_)), 6).alias("mean_around"))


def contour_bias(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Mean position of blocks on the level's contour against blocks wholly above it."""
    blocks = lenses.storm(spark, sf_dir)
    kind = F.when(F.array_min("values") > LEVEL, "inside").when(F.array_max("values") > LEVEL, "contour")
    tagged = blocks.select("frame", "block_id", kind.alias("kind")).filter("kind is not null")
    ranked = rank_blocks(score(blocks, SIX, lenses.RANGES["storm"]))
    return ranked.join(tagged, ["frame", "block_id"]).groupBy("metric", "kind").agg(F.round(F.avg(F.col("pos")), 6).alias("mean_pos"), F.count("*").alias("blocks"))


def first_drop(times: DataFrame, share: float = 0.1) -> DataFrame:
    """The first percentage at which a placement's mean time has fallen by ``share``."""
    mean = times.groupBy("place", "p").agg(F.avg("seconds").alias("t"))
    base = F.first("t").over(Window.partitionBy("place").orderBy("p"))
    return mean.withColumn("base", base).filter(F.col("t") <= (1 - share) * F.col("base")).groupBy("place").agg(F.min("p").alias("first_p"))
