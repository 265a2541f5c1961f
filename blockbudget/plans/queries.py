"""Every query of the block engine, by name; oracle/texts.py has the twins."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.kernels import SIX
from ..functions.scores import block_statistics, from_statistics, histogram_entropy_points, multivariate, range_native, score, score_texts, variance_native, with_score
from ..operators import blocks as B
from ..operators import rendering as V
from ..operators.placement import apply_plan, place, transfers
from ..operators.ranking import choose, choose_by_hash, choose_by_pair, cut_pair, rank_blocks, rank_blocks_ranged
from ..operators.reduction import rebuild, reduce_graded, reduce_to_corners, reduce_to_mean
from ..sources import lenses as L
from . import experiments as X
from . import loop
from . import measures as M
from .control import next_percent_columns

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}



def query(name: str):
    def add(f: Query) -> Query:
        QUERIES[name] = f
        return f

    return add


def _scores(df: DataFrame) -> DataFrame:
    return df.select(F.col("frame").cast("int").alias("frame"), F.col("block_id").cast("long").alias("block_id"), F.round("score", 6).alias("score"))


def _lens(spark: SparkSession, sf_dir: str, lens: str) -> DataFrame:
    if lens == "storm":
        return L.storm(spark, sf_dir)
    if lens == "vec":
        return L.vec_cube(spark, sf_dir)
    if lens == "ship":
        return B.to_blocks(L.ship_points(spark, sf_dir), B.SHIP_GRID)
    return B.to_blocks(L.user_hours(spark, sf_dir), B.HOURS_GRID)


def _ids(df: DataFrame, *more: str) -> DataFrame:
    return df.select(F.col("frame").cast("int").alias("frame"), F.col("block_id").cast("long").alias("block_id"), *more)


# domain -------------------------------------------------------------------------------


@query("d1_storm_blocks")
def _(s, d):
    b = B.to_blocks(L.storm_points(s, d), B.STORM_GRID)
    total = F.aggregate("values", F.lit(0.0), lambda a, x: a + x.cast("double"))
    return _ids(b, F.size("values").alias("points"), total.alias("total"), F.col("values")[0].cast("double").alias("first_v"), F.col("values")[63].cast("double").alias("last_v"))


@query("d2_owners")
def _(s, d):
    ids = s.range(B.STORM_GRID.count).select(F.col("id").alias("block_id"))
    out = None
    for ranks, shape in X.RANKS.items():
        one = B.assign_owner(ids, B.STORM_GRID, shape).select(F.lit(ranks).alias("ranks"), "block_id", "owner")
        out = one if out is None else out.unionByName(one)
    return out


@query("d2_owners_linear")
def _(s, d):
    return _ids(B.assign_owner_linear(L.vec_cube(s, d).select("frame", "block_id"), 8), "owner")


@query("d3_points_again")
def _(s, d):
    p = B.to_points(L.storm(s, d), B.STORM_GRID)
    return p.groupBy("frame", "x").agg(F.sum("v").alias("total"), F.count("*").alias("points")).select(F.col("frame").cast("int").alias("frame"), F.col("x").cast("long").alias("x"), "total", "points")


@query("d4_ship_dense")
def _(s, d):
    p = L.ship_points(s, d)
    return p.select(F.col("frame").cast("int").alias("frame"), *[F.col(c).cast("long").alias(c) for c in "xyz"], F.round(F.col("v").cast("double"), 4).alias("v"))


@query("d4_hours_dense")
def _(s, d):
    p = L.user_hours(s, d)
    return p.select(F.col("frame").cast("int").alias("frame"), *[F.col(c).cast("long").alias(c) for c in "xy"], F.round(F.col("v").cast("double"), 4).alias("v"))


@query("d5_axes")
def _(s, d):
    return B.axes(s, 40, 500.0, 12.5)


@query("d6_select_field")
def _(s, d):
    o = L.read(s, d, "orders").select((F.year("o_orderdate")).alias("frame"), (F.col("o_custkey") % 16).alias("x"), (F.month("o_orderdate") - 1).alias("y"), F.round(F.col("o_totalprice") * 100).cast("long").alias("cents"))
    return o.groupBy("frame", "x", "y").agg(F.sum("cents").alias("cents"), F.count("*").alias("n"))


@query("d7_sample_frames")
def _(s, d):
    return B.sample_frames(L.days(s, d).select("frame"), 10).groupBy("frame").agg(F.count("*").alias("events")).select(F.col("frame").cast("int").alias("frame"), "events")


@query("d8_halo")
def _(s, d):
    h = B.with_halo(L.storm_points(s, d), B.STORM_GRID)
    return _ids(h.groupBy("frame", "block_id").agg(F.count("*").alias("points"), F.sum("v").alias("total")), "points", "total")


# scores -------------------------------------------------------------------------------

for _metric in SIX:
    for _name in L.RANGES:
        QUERIES[f"score_{_metric}_{_name}"] = partial(lambda s, d, m, n: _scores(score(_lens(s, d, n), (m,), L.RANGES[n])), m=_metric, n=_name)


@query("s1_range_native")
def _(s, d):
    return _scores(range_native(L.storm(s, d)))


@query("s2_variance_native")
def _(s, d):
    return _scores(variance_native(L.vec_cube(s, d)))


@query("s4_entropy_points")
def _(s, d):
    return _scores(histogram_entropy_points(B.keyed_points(L.storm_points(s, d), B.STORM_GRID), 256, -60.0, 80.0))


@query("s5_local_entropy")
def _(s, d):
    return _scores(X.scored_storm(s, d, ("local_entropy_1",)))


@query("s6_text_bytes")
def _(s, d):
    """Texts as one-dimensional blocks of bytes: documents, pages and benchmark items."""
    docs = score_texts(L.doc_blocks(s, d)).select(F.lit("doc").alias("kind"), "block_id", F.round("score", 6).alias("score"))
    for kind in ("page", "item"):
        part = score_texts(L.text_any(s, d).filter(F.col("kind") == kind)).select(F.lit(kind).alias("kind"), "block_id", F.round("score", 6).alias("score"))
        docs = docs.unionByName(part)
    return docs


@query("s6_turn_bytes")
def _(s, d):
    return score_texts(L.text_any(s, d).filter("kind = 'turn'")).select("block_id", F.round("score", 6).alias("score"))


@query("s7_predictive_coder")
def _(s, d):
    return _scores(score(L.vec_cube(s, d), ("predictive_coder",)))


@query("s8_transform_coder")
def _(s, d):
    return _scores(score(L.vec_cube(s, d), ("transform_coder_16",)))


@query("s9_dictionary_coder")
def _(s, d):
    return _scores(score(L.vec_cube(s, d), ("dictionary_coder_6",)))


@query("s11_multi_metric")
def _(s, d):
    m = score(L.vec_cube(s, d), SIX, L.RANGES["vec"])
    return m.groupBy("frame", "metric").agg(F.round(F.min("score"), 6).alias("least"), F.round(F.max("score"), 6).alias("most"), F.count("*").alias("blocks"))


@query("s12_multivariate")
def _(s, d):
    b = L.vec_cube(s, d)
    two = [(score(b, (m,)).select("frame", "block_id", "score"), w) for m, w in (("value_range", 0.5), ("variance", 2.0))]
    return _ids(multivariate(two), "score")


@query("s13_precision_sweep")
def _(s, d):
    m = score(L.vec_cube(s, d), ("predictive_coder", "predictive_coder_24", "predictive_coder_16", "predictive_coder_8"))
    return m.groupBy("metric").agg(F.round(F.avg("score"), 6).alias("mean_score"))


@query("s_from_statistics")
def _(s, d):
    t = from_statistics(block_statistics(L.storm(s, d)))
    return _ids(t, F.round("value_range", 6).alias("value_range"), F.round("variance", 6).alias("variance"))


# order and reduction -------------------------------------------------------------------


@query("r1_rank")
def _(s, d):
    return _ids(X.ranked_storm(s, d), "pos", "n")


@query("r2_rank_ranged")
def _(s, d):
    return _ids(rank_blocks_ranged(score(L.storm(s, d), ("variance",))), "pos", "n")


@query("r4_choose")
def _(s, d):
    return _ids(choose(X.ranked_storm(s, d), 62.5), "reduced")


@query("r5_cut_pair")
def _(s, d):
    scores = score(L.storm(s, d), ("variance",))
    return _ids(choose_by_pair(scores, cut_pair(scores, 62.5)), "reduced")


@query("r6_corners")
def _(s, d):
    r = reduce_to_corners(L.storm(s, d).withColumn("reduced", F.col("block_id") % 2 == 0))
    total = F.aggregate("values", F.lit(0.0), lambda a, x: a + x.cast("double"))
    return _ids(r, F.size("values").alias("points"), total.alias("total"))


@query("r7_corners_2d")
def _(s, d):
    r = reduce_to_corners(_lens(s, d, "hour").withColumn("reduced", F.lit(True)))
    total = F.aggregate("values", F.lit(0.0), lambda a, x: a + x.cast("double"))
    return _ids(r, F.size("values").alias("points"), F.round(total, 3).alias("total"))


@query("r8_rebuild")
def _(s, d):
    b = L.storm(s, d)
    again = rebuild(reduce_to_corners(b.withColumn("reduced", F.lit(True))))
    return M.rebuild_error(b, again).select(F.col("frame").cast("int").alias("frame"), "mse")


@query("r9_mean")
def _(s, d):
    r = reduce_to_mean(L.storm(s, d).withColumn("reduced", F.lit(True)))
    return _ids(r, F.round(F.col("values")[0].cast("double"), 4).alias("mean_v"))


@query("r10_graded")
def _(s, d):
    b = L.vec_cube(s, d)
    return _ids(reduce_graded(b.join(rank_blocks(score(b, ("variance",))).drop("metric", "score"), ["frame", "block_id"])), F.size("values").alias("points"))


@query("r11_ends")
def _(s, d):
    r = X.ranked_storm(s, d)
    both = choose(r, 0).withColumn("p", F.lit(0)).unionByName(choose(r, 100).withColumn("p", F.lit(100)))
    return both.groupBy("p").agg(F.count_if("reduced").alias("reduced"), F.count("*").alias("blocks"))


# placement -----------------------------------------------------------------------------

for _how in ("none", "random", "deal", "snake"):
    QUERIES[f"p_place_{_how}"] = partial(lambda s, d, h: _ids(X.placed_storm(s, d, "variance", h, 25), F.col("dst").cast("int").alias("dst")), h=_how)


@query("p3_transfers")
def _(s, d):
    t = transfers(choose(X.placed_storm(s, d, "variance", "deal", 25), 50), X.BLOCK_BYTES, X.SMALL_BYTES)
    return t.select(F.col("frame").cast("int").alias("frame"), F.col("src").cast("int").alias("src"), F.col("dst").cast("int").alias("dst"), "blocks", "bytes")


@query("p4_apply_plan")
def _(s, d):
    """The move itself: what each rank holds afterwards, and how many blocks lie in another rank's partition."""
    moved = apply_plan(L.storm(s, d), X.placed_storm(s, d, "variance", "deal", 25), 25)
    total = F.aggregate("values", F.lit(0.0), lambda a, x: a + x.cast("double"))
    held = moved.select("frame", "dst", total.alias("t"), (F.spark_partition_id() != F.col("dst")).alias("astray"))
    return held.groupBy(F.col("frame").cast("int").alias("frame"), "dst").agg(F.count("*").alias("blocks"), F.sum("t").alias("total"), F.count_if("astray").alias("misplaced"))


@query("p5_greedy")
def _(s, d):
    ranked = B.assign_owner(X.ranked_storm(s, d), B.STORM_GRID, (5, 5)).join(V.iso_load(L.storm(s, d)).select("frame", "block_id", F.col("tris").alias("load")), ["frame", "block_id"])
    g = place(ranked, "greedy", 25)
    return g.groupBy("frame", "dst").agg(F.count("*").alias("blocks"), F.sum("load").alias("load"))


@query("p5_sticky")
def _(s, d):
    g = place(B.assign_owner(X.ranked_storm(s, d), B.STORM_GRID, (5, 5)), "sticky", 25)
    return g.groupBy("frame", "dst").agg(F.count("*").alias("blocks"), F.count_if(F.col("owner") == F.col("dst")).alias("stayed"))


@query("p7_deal_by_load")
def _(s, d):
    load = V.iso_load(L.storm(s, d)).select("frame", F.lit("tris").alias("metric"), "block_id", F.col("tris").cast("double").alias("score"))
    return _ids(place(rank_blocks(load), "deal", 25), F.col("dst").cast("int").alias("dst"))


# rendering -----------------------------------------------------------------------------


@query("v1_isosurface")
def _(s, d):
    return _ids(V.isosurface(L.storm(s, d)).groupBy("frame", "block_id").agg(F.count("*").alias("tris")), "tris")


@query("v2_load")
def _(s, d):
    return _ids(V.iso_load(L.storm(s, d)), "cells", "tris")


@query("v3_levels")
def _(s, d):
    v = V.iso_load(L.storm(s, d), (0.0, 45.0, 70.0))
    return v.groupBy("frame", "level").agg(F.sum("cells").alias("cells"), F.sum("tris").alias("tris"))


@query("v4_isolines")
def _(s, d):
    return _ids(V.iso_load(_lens(s, d, "hour")), "cells", F.col("tris").alias("segments"))


@query("v5_skip")
def _(s, d):
    return _ids(V.skip_transparent(L.storm(s, d), 45.0))


@query("v8_projection")
def _(s, d):
    return V.project(L.storm_points(s, d), -60.0, 80.0).select(F.col("frame").cast("int").alias("frame"), F.col("x").cast("long").alias("x"), F.col("y").cast("long").alias("y"), "light")


@query("v9_rank_load")
def _(s, d):
    r = V.rank_load(X.placed_storm(s, d, "variance", "deal", 25), V.iso_load(L.storm(s, d)))
    return r.select(F.col("frame").cast("int").alias("frame"), F.col("dst").cast("int").alias("dst"), "blocks", "cells", "tris")


@query("v11_coarse_render")
def _(s, d):
    small = reduce_to_corners(L.storm(s, d).withColumn("reduced", F.lit(True)))
    return _ids(V.iso_load(small.select("frame", "block_id", F.col("lattice").alias("dims"), "values")), "cells", "tris")


# control and cost ----------------------------------------------------------------------


def _cases(s, d):
    """id, target, t0, p0, t1, p1: each event as what a run (its user) saw of a frame, beside the frame before.

    The value is the time and the number in its properties the percentage; the target is half of the run's longest
    time, and a run begins as if all reduced took no time.
    """
    events = L.read(s, d, "events").select("event_id", "user_id", F.col("value").alias("t1"), F.get_json_object("props", "$.k").cast("int").cast("double").alias("p1")).filter("t1 is not null and p1 between 0 and 100")
    run = Window.partitionBy("user_id")
    before = lambda c, first: F.coalesce(F.lag(c).over(run.orderBy("event_id")), F.lit(first)).alias(c[0] + "0")
    return events.select(F.col("event_id").alias("id"), (F.max("t1").over(run) / 2).alias("target"), before("t1", 0.0), before("p1", 100.0), "t1", "p1")


def _millionths(p):
    """Six digits, by the same sums in any engine."""
    return (F.floor(p * 1e6 + 0.5) / 1e6).alias("p_next")


@query("a1_next_percent")
def _(s, d):
    p, branch = next_percent_columns(*(F.col(c) for c in ("target", "t0", "p0", "t1", "p1")))
    return _cases(s, d).select("id", _millionths(p), branch.alias("branch"))


@query("a3_bounded_percent")
def _(s, d):
    p, _branch = next_percent_columns(*(F.col(c) for c in ("target", "t0", "p0", "t1", "p1")), p_max=60.0)
    return _cases(s, d).select("id", _millionths(p))


@query("a6_cost_fit")
def _(s, d):
    """Slope and intercept of a frame's time over its slowest rank's triangles."""
    loads = V.rank_load(X.placed_storm(s, d, "variance", "none", 25), V.iso_load(L.storm(s, d)))
    per = loads.groupBy("frame").agg(F.max(F.col("cells") * 10000 + F.col("tris") * 40000).alias("work"), F.max("tris").alias("tris"))
    return per.agg(F.round(F.regr_slope("work", "tris"), 3).alias("per_tri"), F.count("*").alias("frames"))


@query("a8_cost_surface")
def _(s, d):
    return X.surface(s, d).select("place", F.col("frame").cast("int").alias("frame"), "p", "micros")


@query("a9_assumptions")
def _(s, d):
    """Where time rises with p, and how far neighbouring frames differ at p = 0."""
    t = X.surface(s, d)
    rise = F.col("micros") > F.lag("micros").over(Window.partitionBy("place", "frame").orderBy("p"))
    drift = F.abs(F.col("micros") - F.lag("micros").over(Window.partitionBy("place", "p").orderBy("frame"))) / F.col("micros")
    return t.select("place", "p", rise.alias("rise"), drift.alias("drift")).groupBy("place").agg(F.count_if("rise").alias("rises"), F.round(F.max(F.when(F.col("p") == 0, F.col("drift"))), 6).alias("largest_drift"))


@query("b1_plain")
def _(s, d):
    return X.surface(s, d, places=("none",)).filter("p = 0").select(F.col("frame").cast("int").alias("frame"), "micros")


@query("b5_all_reduced")
def _(s, d):
    return X.surface(s, d).filter("p = 100").select("place", F.col("frame").cast("int").alias("frame"), "micros")


@query("b7_skip_frames")
def _(s, d):
    t = X.surface(s, d, places=("none",)).filter("p = 0").select(F.lit("plain").alias("run"), "frame", (F.col("micros") / 1e6).alias("seconds"))
    return M.skipped_frames(t, 2.0)


@query("b8_stall")
def _(s, d):
    t = X.surface(s, d, places=("none",)).filter("p = 0").select(F.lit("plain").alias("run"), F.col("frame").cast("int").alias("frame"), (F.col("micros") / 1e6).alias("seconds"))
    return M.stalled(t).select("run", "frame", "lost")


@query("b9_mean_error")
def _(s, d):
    """Error of one mean a block instead of corners: the reducer runs, and its constant blocks are held against the originals."""
    b = L.storm(s, d)
    small = reduce_to_mean(b.withColumn("reduced", F.lit(True)))
    again = small.select("frame", "block_id", F.array_repeat(F.col("values")[0], 64).alias("values"))
    return M.rebuild_error(b, again).select(F.col("frame").cast("int").alias("frame"), "mse")


@query("b10_choose_by_hash")
def _(s, d):
    return _ids(choose_by_hash(L.storm(s, d).select("frame", "block_id"), 40), "reduced")


# the loop on measured time: rows differ from run to run, so tests hold their invariants


@query("a7_loop_render")
def _(s, d):
    """The rendering alone is timed, as in the runs without placement."""
    return loop.adapted(s, d, 0.5, placement="none", measure="render")


@query("a7_loop_pipeline")
def _(s, d):
    """All steps are timed, with placement."""
    return loop.adapted(s, d, 0.8, placement="deal", measure="pipeline")


@query("c4_step_times")
def _(s, d):
    return loop.step_times(s, d)


@query("c11_score_overhead")
def _(s, d):
    return loop.score_overhead(s, d, SIX)


# measures ------------------------------------------------------------------------------


@query("c7_rank_pairs")
def _(s, d):
    return _ids(X.metric_pairs(s, d), "metric_a", "metric_b", "pos_a", "pos_b")


@query("c8_spearman")
def _(s, d):
    return M.spearman(X.metric_pairs(s, d, "storm"))


@query("c8_kendall")
def _(s, d):
    return M.kendall(X.metric_pairs(s, d))


@query("c8_top_jaccard")
def _(s, d):
    n = F.lit(400)
    return M.top_jaccard(X.metric_pairs(s, d, "storm"), n)


@query("c9_agree")
def _(s, d):
    return _ids(M.agree_set(X.scored_storm(s, d, SIX), len(SIX)))


@query("c10_implication")
def _(s, d):
    return M.implication(X.metric_pairs(s, d, "storm"), F.lit(400))


@query("c12_imbalance")
def _(s, d):
    loads = V.rank_load(X.placed_storm(s, d, "variance", "none", 25), V.iso_load(L.storm(s, d)))
    return M.imbalance(loads, 25).select(F.col("frame").cast("int").alias("frame"), "most", "mean_load", "imbalance", "gap")


@query("c13_kept")
def _(s, d):
    return M.kept(choose(X.ranked_storm(s, d), 80), 64).select(F.col("frame").cast("int").alias("frame"), "points_kept", "bytes_kept", "ratio")


@query("c14_tracking")
def _(s, d):
    return M.tracking(X.control(s, d, ("deal",), X.TARGETS_PLACED), ("place", "fraction"))


@query("c19_discrimination")
def _(s, d):
    m = X.scored_storm(s, d, ("hist_entropy_32", "hist_entropy", "hist_entropy_1024"))
    return m.groupBy("metric").agg(F.count_distinct("score").alias("distinct_scores"), F.count("*").alias("blocks"))


@query("c20_first_drop")
def _(s, d):
    return X.first_drop(X.surface(s, d).withColumn("seconds", F.col("micros") / 1e6))


# workloads -----------------------------------------------------------------------------


@query("w1_colormap")
def _(s, d):
    c = V.colormap(L.storm_points(s, d), 6, -60.0, 80.0)
    return c.select(F.col("frame").cast("int").alias("frame"), F.col("x").cast("long").alias("x"), F.col("y").cast("long").alias("y"), "colour")


@query("w1_fidelity")
def _(s, d):
    return X.fidelity(s, d).select(F.col("frame").cast("int").alias("frame"), "p", "points_kept", "mse", "psnr", "active_cells", "cells_kept", "tris", "tris_kept")


@query("w4_score_map")
def _(s, d):
    m = V.score_map(X.ranked_storm(s, d, SIX), 10, 10)
    return m.select(F.col("frame").cast("int").alias("frame"), "metric", F.col("bx").cast("long").alias("bx"), F.col("by").cast("long").alias("by"), "grey")


@query("w4_contour_bias")
def _(s, d):
    return X.contour_bias(s, d)


@query("w5_placement")
def _(s, d):
    return X.placement_only(s, d)


@query("w5_placement_ship")
def _(s, d):
    return X.placement_ship(s, d)


@query("w5_placement_text")
def _(s, d):
    return X.placement_text(s, d)


@query("w6_sweep")
def _(s, d):
    return X.sweep(s, d).select(F.col("frame").cast("int").alias("frame"), "p", "seconds")


@query("w7_sweep_summary")
def _(s, d):
    return M.spread(X.sweep(s, d), "p").select("p", "avg_s", "min_s", "max_s")


@query("w8_exchange")
def _(s, d):
    return X.exchange(s, d)


@query("w9_combined")
def _(s, d):
    return M.spread(X.sweep(s, d, X.PLACES), "place", "p")


@query("w10_control_plain")
def _(s, d):
    return X.control(s, d, ("none",), X.TARGETS_PLAIN)


@query("w11_control_placed")
def _(s, d):
    return X.control(s, d, ("random", "deal"), X.TARGETS_PLACED)


@query("w11_control_fine")
def _(s, d):
    return X.control(s, d, ("deal",), X.TARGETS_PLACED, step=0.0)


@query("w12_region")
def _(s, d):
    return X.region_contrast(s, d)


@query("w12_label_auc")
def _(s, d):
    """Chance that a good document is scored above a poor one, by a real metric and by mere length."""
    y = L.read(s, d, "labels").select(F.col("doc_id").alias("block_id"), F.col("quality").alias("y"))
    return M.label_auc(rank_blocks(X.scored_texts(s, d)).select("metric", "block_id", "pos"), y)


@query("w13_bins")
def _(s, d):
    m = score(L.vec_cube(s, d), ("hist_entropy_32", "hist_entropy", "hist_entropy_1024"), L.RANGES["vec"])
    return m.groupBy("metric").agg(F.count_distinct("score").alias("distinct_scores"), F.count("*").alias("blocks"), F.round(F.max("score"), 6).alias("most"))


@query("w14_variants")
def _(s, d):
    return X.variants(s, d)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Score, rank and reduce the vector cubes at 50 percent; the payload is scanned and never shuffled.

    The cut comes from narrow rows; in the second scan each block is scored beside its values and held against the
    broadcast cut pair on the spot. Positions are joined to what is left of a block, which is narrow by then.
    """
    blocks = L.vec_cube(spark, sf_dir)
    scores = score(blocks, ("variance",)).drop("metric")
    pairs = cut_pair(scores, 50)
    small = reduce_to_corners(choose_by_pair(with_score(blocks, "variance"), pairs)).select("frame", "block_id", "reduced", F.size("values").alias("n_values"))
    ranked = rank_blocks(scores).select("frame", "block_id", F.round("score", 6).alias("score"), "pos")
    return _ids(ranked.join(small, ["frame", "block_id"]), "score", "pos", "reduced", "n_values")


QUERIES["flagship"] = flagship
__all__ = ["QUERIES", "SIX", "flagship"]
