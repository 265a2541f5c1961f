import numpy as np
import pytest
from pyspark.sql import functions as F

from blockbudget.functions.scores import range_native, score
from blockbudget.operators.placement import apply_plan, place, transfers
from blockbudget.operators.ranking import choose, choose_by_pair, cut_pair, rank_blocks, rank_blocks_ranged
from blockbudget.operators.reduction import rebuild, reduce_to_corners
from blockbudget.plans import experiments as X
from blockbudget.plans import loop
from blockbudget.plans import measures as M
from blockbudget.plans.control import Controller, FixedPercent
from blockbudget.sources import lenses as L


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


@pytest.fixture(scope="module")
def ranked(spark, small):
    out = X.ranked_storm(spark, small).withColumn("owner", (F.col("block_id") % 25).cast("int")).persist()
    yield out
    out.unpersist()


def test_ties_go_by_id(spark):
    ten = spark.range(10).select(F.lit(0).alias("frame"), F.col("id").alias("block_id"), F.lit(1.0).alias("score"))
    r = choose(rank_blocks(ten), 30)
    assert sorted(x["block_id"] for x in r.filter("reduced").collect()) == [0, 1, 2]
    dealt = place(r.withColumn("owner", F.lit(0)), "deal", 4)
    assert dealt.filter("dst = 0").agg(F.max("block_id")).first()[0] == 9


def test_both_orders_agree(ranked):
    scores = ranked.select("frame", "metric", "block_id", "score")
    other = rank_blocks_ranged(scores, 7)
    assert ranked.join(other, ["frame", "block_id", "pos"]).count() == ranked.count()


def test_ties_are_dealt_by_id(spark):
    """Nine of ten blocks share the least score: no range holds them all, and the cut falls among them."""
    score_ = F.when(F.col("id") % 10 == 0, (F.col("id") % 70).cast("double")).otherwise(0.0)
    tied = spark.range(4000).select((F.col("id") % 2).cast("int").alias("frame"), F.col("id").alias("block_id"), score_.alias("score"))
    whole = rank_blocks(tied)
    ranged = rank_blocks_ranged(tied, 8)
    assert whole.exceptAll(ranged).count() == 0 == ranged.exceptAll(whole).count()
    for p in (0, 0.01, 37, 62.5, 95, 100):
        by_pair = choose_by_pair(tied, cut_pair(tied, p, slots=16)).select("frame", "block_id", "reduced")
        assert by_pair.exceptAll(choose(whole, p).select("frame", "block_id", "reduced")).count() == 0


def test_histogram_range_is_the_variables(spark):
    """Values that FIXTURES.md gives for the vectors, from their own range."""
    d = "/root/testdata/sf0.01"
    s = score(L.vec_cube(spark, d), ("hist_entropy",), L.RANGES["vec"])
    low, high, n = s.agg(F.min("score"), F.max("score"), F.count_distinct(F.round("score", 6))).first()
    assert (round(low, 6), round(high, 6), n) == (4.789313, 5.402115, 167)


def test_kendall_counts_inversions(spark):
    rng = np.random.default_rng(1)
    for n in (2, 5, 64, 65, 300):
        x = rng.permutation(n)
        assert M.inversions(x) == sum(x[i] > x[j] for i in range(n) for j in range(i + 1, n))


def test_loop_on_measured_time(spark, small):
    frames = loop.storm_frames(spark, small, 4)
    whole = loop.run(frames, FixedPercent(0.0), loop.storm_setup(placement="deal"))
    none = loop.run(frames, FixedPercent(100.0), loop.storm_setup(placement="none"))
    tris = {r["frame"]: r["tris"] for r in X.fidelity(spark, small, (0, 100)).select("frame", "p", "tris").filter("p = 0").collect()}
    assert all(r["tris"] == tris[r["frame"]] and r["kept"] == 400 and 0 < r["slowest"] <= r["pipeline"] for r in whole)
    assert all(r["kept"] == 0 and r["tris"] < tris[r["frame"]] for r in none)
    setup = loop.storm_setup(placement="none")
    got = loop.run(frames, Controller(1e-9), setup)  # a target that nothing meets
    assert [r["p"] for r in got][0] == 0 and got[-1]["p"] > 90 and all(0 <= r["p_next"] <= 100 for r in got)
    assert [r["kept"] for r in got] == [400 - int(r["p"] * 4) for r in got]
    assert {s for _, s, _ in setup.clock.steps} == {"score_order", "reduce_move_render", "render"}


def test_bricks_have_the_published_size(spark, small):
    b = L.storm_bricks(spark, small, (4, 4, 2), (0,))
    sizes = b.select(F.size("values").alias("n")).distinct().collect()
    assert b.count() == 32 and [r["n"] for r in sizes] == [55 * 55 * 38]
    s = {(r["metric"], r["block_id"]): r["score"] for r in score(b, ("value_range", "variance"), L.RANGES["storm"]).collect()}
    top = max((v, k) for (m, k), v in s.items() if m == "variance")[1]
    assert s["value_range", top] > 0 and min(s.values()) == 0


def test_kept_sets_are_nested(ranked):
    a, b = (choose(ranked, p).filter("not reduced").select("frame", "block_id") for p in (30, 70))
    assert b.join(a, ["frame", "block_id"], "left_anti").count() == 0


@pytest.mark.parametrize("how", ["random", "deal", "snake", "sticky"])
def test_equal_counts(ranked, how):
    placed = place(ranked, how, 25)
    counts = placed.groupBy("frame", "dst").count()
    low, high = counts.agg(F.min("count"), F.max("count")).first()
    assert placed.count() == ranked.count() and high - low <= 1
    assert placed.select("frame", "block_id").distinct().count() == ranked.count()


def test_same_seed_same_plan_and_sticky_moves_least(ranked):
    a, b = (place(ranked, "random", 25, seed=3).select("frame", "block_id", "dst") for _ in range(2))
    assert a.exceptAll(b).count() == 0
    moved = {how: transfers(place(ranked, how, 25), 256, 32).agg(F.sum("bytes")).first()[0] or 0 for how in ("random", "sticky")}
    assert moved["sticky"] < moved["random"]


def test_bytes_moved_fall_with_reduction(ranked):
    placed = place(ranked, "deal", 25)
    moved = [transfers(choose(placed, p), 256, 32).agg(F.sum("bytes")).first()[0] for p in (0, 40, 80, 100)]
    assert moved == sorted(moved, reverse=True)


def test_corners_survive_the_way_back(spark, small):
    b = L.vec_cube(spark, small)
    again = rebuild(reduce_to_corners(b.withColumn("reduced", F.lit(True))))
    both = b.join(again.withColumnRenamed("values", "w"), ["frame", "block_id"])
    assert both.filter("values[0] <> w[0] or values[63] <> w[63] or values[15] <> w[15]").count() == 0


def test_payload_is_moved_once_by_rank(spark, small, ranked):
    blocks = L.storm(spark, small, (0,))
    moved = apply_plan(blocks, place(ranked.filter("frame = 0"), "deal", 25), 25)
    assert "shufflepartitionidpassthrough" in plan_of(moved).lower().replace("_", "")
    by = moved.withColumn("at", F.spark_partition_id()).select("at", "dst").distinct()
    assert by.filter("at <> dst").count() == 0


def test_ranking_branch_is_narrow_and_filters_reach_the_scan(spark, small):
    narrow = rank_blocks(score(L.vec_cube(spark, small), ("variance",)))
    window = plan_of(narrow).split("MapInArrow")[0]
    assert "values" not in window
    scan = plan_of(L.read(spark, small, "lineitem").filter("l_quantity >= 45").select("l_orderkey", "l_quantity"))
    assert "PushedFilters: [IsNotNull(l_quantity), GreaterThanOrEqual(l_quantity,45.0)]" in scan and "l_comment" not in scan
    assert "*(1)" in plan_of(range_native(L.vec_cube(spark, small)))


def test_claims_on_the_storm(spark, small):
    """Placement pays, random and dealt alike; gains come late; times vary less once placed."""
    t = X.surface(spark, small).groupBy("place", "p").agg(F.avg("micros").alias("t"), F.stddev_pop("micros").alias("d")).toPandas().set_index(["place", "p"])
    none, random, deal = (t.loc[k, 0].t for k in ("none", "random", "deal"))
    assert none > 1.8 * deal and abs(random - deal) < 0.35 * deal
    assert t.loc["none", 50].t > 0.9 * none and t.loc["none", 100].t < 0.5 * none
    assert t.loc["deal", 0].d < t.loc["none", 0].d
    for p in range(1, 101):
        assert t.loc["deal", p].t <= t.loc["deal", p - 1].t + 1


def test_control_settles(spark, small):
    c = X.control(spark, small, ("deal",), (0.14,), step=0.0).toPandas().sort_values("frame")
    late = c[c.frame >= 10]
    assert (abs(late.t / late.target - 1)).mean() < 0.6
    assert c.p.between(0, 100).all()


@pytest.mark.parametrize("name", ["s5_local_entropy", "v8_projection", "w1_fidelity", "o54_triangle_rows"])
def test_every_frame(spark, small, name):
    import __spark_entry__ as entry

    every = {r["frame"] for r in L.storm(spark, small).select("frame").distinct().collect()}
    assert len(every) == 30 and {r["frame"] for r in entry.queries()[name](spark, small).select("frame").distinct().collect()} == every
