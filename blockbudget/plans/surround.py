"""Operators around the methods, each as one query on the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.scores import range_native, score
from ..operators import rendering as V
from ..operators.blocks import sample_frames
from ..operators.ranking import choose, rank_blocks
from ..operators.reduction import reduce_to_corners
from ..sources import lenses as L
from . import experiments as X

QUERIES = {}
ORACLES = {}


def both(name: str, text: str = ""):
    def add(f):
        QUERIES[name] = f
        if text:
            ORACLES[name] = text
        return f

    return add


def _read(s: SparkSession, d: str, t: str) -> DataFrame:
    return L.read(s, d, t)


@both("o01_pruned_scan", "SELECT l_orderkey, l_partkey, l_quantity FROM lineitem WHERE l_quantity >= 45 AND l_discount < 0.02")
def _(s, d):
    return _read(s, d, "lineitem").filter("l_quantity >= 45 and l_discount < 0.02").select("l_orderkey", "l_partkey", "l_quantity")


@both("o09_projection", "SELECT l_orderkey, l_partkey % 16 AS x, month(l_shipdate)::INTEGER AS m, round(l_extendedprice * 100)::BIGINT AS cents FROM lineitem")
def _(s, d):
    return _read(s, d, "lineitem").select("l_orderkey", (F.col("l_partkey") % 16).alias("x"), F.month("l_shipdate").alias("m"), F.round(F.col("l_extendedprice") * 100).cast("long").alias("cents"))


@both("o10_filters", "SELECT event_id FROM events WHERE (value BETWEEN 20 AND 80 OR value IS NULL) AND event_type LIKE '%c%' AND user_id IN (SELECT * FROM range(0, 100000, 3))")
def _(s, d):
    e = _read(s, d, "events")
    return e.filter((F.col("value").between(20, 80) | F.col("value").isNull()) & F.col("event_type").like("%c%") & (F.col("user_id") % 3 == 0) & (F.col("user_id") < 100000)).select("event_id")


@both("o11_broadcast_join", "SELECT r::INTEGER AS rank, n_nationkey::INTEGER AS node, n_regionkey::INTEGER AS rack FROM range(100) AS g(r) JOIN nation ON n_nationkey = r % 25")
def _(s, d):
    return L.machine(s, d, 100).select("rank", "node", F.col("rack").cast("int").alias("rack"))



@both("o12_merge_join", "SELECT label AS frame, vec_id AS block_id, len(embedding)::INTEGER AS points, round(list_max(embedding)::DOUBLE - list_min(embedding)::DOUBLE, 6) AS score FROM embeddings")
def _(s, d):
    """Scores beside their blocks."""
    b = L.vec_cube(s, d)
    return b.join(range_native(b).hint("merge"), ["frame", "block_id"]).select("frame", "block_id", F.size("values").alias("points"), "score")


@both("o13_hash_join", ORACLES["o12_merge_join"])
def _(s, d):
    b = L.vec_cube(s, d)
    return b.join(range_native(b).hint("shuffle_hash"), ["frame", "block_id"]).select("frame", "block_id", F.size("values").alias("points"), "score")


@both("o16_range_join", "SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM supplier a JOIN supplier b ON a.s_suppkey < b.s_suppkey AND b.s_acctbal BETWEEN a.s_acctbal - 5 AND a.s_acctbal + 5")
def _(s, d):
    """Values within 5 of each other: both sides binned, so neighbours meet on equal keys."""
    sup = _read(s, d, "supplier").select("s_suppkey", "s_acctbal")
    bin_ = F.floor(F.col("s_acctbal") / 5)
    left = sup.select(F.col("s_suppkey").alias("a"), F.col("s_acctbal").alias("va"), F.explode(F.array(bin_ - 1, bin_, bin_ + 1)).alias("bin"))
    right = sup.select(F.col("s_suppkey").alias("b"), F.col("s_acctbal").alias("vb"), bin_.alias("bin"))
    return left.join(right, "bin").filter("a < b and vb between va - 5 and va + 5").select("a", "b")


@both(
    "o17_asof_join",
    "SELECT e.event_id, (SELECT max(c.event_id) FROM events c WHERE c.user_id = e.user_id AND c.event_type = 'click' AND (c.ts < e.ts OR (c.ts = e.ts AND c.event_id <= e.event_id))) AS last_click FROM events e",
)
def _(s, d):
    """The user's latest click at or before each event: one window, no join."""
    line = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    click = F.when(F.col("event_type") == "click", F.col("event_id"))
    return _read(s, d, "events").select("event_id", F.last(click, ignorenulls=True).over(line).alias("last_click"))


@both(
    "o18_interval_join",
    "SELECT e.event_id, w.event_id AS purchase FROM events e JOIN events w ON w.event_type = 'purchase' AND e.user_id = w.user_id AND e.event_type <> 'purchase' AND e.ts >= w.ts - INTERVAL 6 HOUR AND e.ts < w.ts",
)
def _(s, d):
    """A user's events in the six hours before each purchase: both sides in bins of six hours, so that they meet on equal keys."""
    span = 6 * 3600
    e = _read(s, d, "events").select("event_id", "user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("at"))
    bin_ = F.floor(F.col("at") / (span * 1_000_000))
    bought = e.filter("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase"), F.col("at").alias("till"), F.explode(F.array(bin_ - 1, bin_)).alias("bin"))
    before = e.filter("event_type <> 'purchase'").withColumn("bin", bin_)
    return before.join(bought, ["user_id", "bin"]).filter((F.col("at") < F.col("till")) & (F.col("at") >= F.col("till") - span * 1_000_000)).select("event_id", "purchase")


@both("o19_semi_anti", "SELECT count(*) FILTER (o_custkey IN (SELECT c_custkey FROM customer WHERE c_acctbal > 0)) AS kept, count(*) FILTER (o_custkey NOT IN (SELECT c_custkey FROM customer WHERE c_acctbal > 0)) AS dropped FROM orders")
def _(s, d):
    good = _read(s, d, "customer").filter("c_acctbal > 0").select(F.col("c_custkey").alias("o_custkey"))
    o = _read(s, d, "orders").select("o_custkey")
    kept = o.join(good, "o_custkey", "left_semi").agg(F.count("*").alias("kept"))
    return kept.join(o.join(good, "o_custkey", "left_anti").agg(F.count("*").alias("dropped")))


@both("o20_outer_join", "SELECT c_custkey, count(o_orderkey) AS orders FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY c_custkey")
def _(s, d):
    o = _read(s, d, "orders").groupBy(F.col("o_custkey").alias("c_custkey")).agg(F.count("o_orderkey").alias("orders"))
    return _read(s, d, "customer").select("c_custkey").join(o, "c_custkey", "left").select("c_custkey", F.coalesce("orders", F.lit(0)).alias("orders"))


@both("o22_distinct", "SELECT label::INTEGER AS frame, count(DISTINCT round(list_max(embedding)::DOUBLE - list_min(embedding)::DOUBLE, 3)) AS distinct_ranges FROM embeddings GROUP BY label")
def _(s, d):
    r = F.round(F.array_max("values").cast("double") - F.array_min("values").cast("double"), 3)
    return L.vec_cube(s, d).groupBy("frame").agg(F.count_distinct(r).alias("distinct_ranges"))


@both("o23_rollup", "SELECT n_regionkey::INTEGER AS rack, n_nationkey::INTEGER AS node, count(*) AS ranks FROM range(400) AS g(r) JOIN nation ON n_nationkey = r % 25 GROUP BY ROLLUP (n_regionkey, n_nationkey)")
def _(s, d):
    return L.machine(s, d, 400).select(F.col("rack").cast("int").alias("rack"), "node").rollup("rack", "node").agg(F.count("*").alias("ranks"))


@both("o24_cube", "SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_quantity)::DOUBLE AS quantity FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def _(s, d):
    return _read(s, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("quantity"))


@both("o25_grouping_sets", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")
def _(s, d):
    _read(s, d, "orders").createOrReplaceTempView("bb_orders")
    return s.sql("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM bb_orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")


@both("o26_filtered_aggregate", "SELECT event_type, count(*) FILTER (value > 45) AS hot, count(*) AS n FROM events GROUP BY event_type")
def _(s, d):
    return _read(s, d, "events").groupBy("event_type").agg(F.count_if(F.col("value") > 45).alias("hot"), F.count("*").alias("n"))


@both("o27_pivot", "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS f, count(*) FILTER (o_orderstatus = 'O') AS o, count(*) FILTER (o_orderstatus = 'P') AS p FROM orders GROUP BY o_orderpriority")
def _(s, d):
    w = _read(s, d, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).count()
    return w.select("o_orderpriority", *[F.coalesce(F.col(c), F.lit(0)).alias(c.lower()) for c in "FOP"])


@both("o27_unpivot", "SELECT s_suppkey, 'balance' AS what, round(s_acctbal * 100)::BIGINT AS v FROM supplier UNION ALL SELECT s_suppkey, 'nation', s_nationkey FROM supplier")
def _(s, d):
    w = _read(s, d, "supplier").select("s_suppkey", F.round(F.col("s_acctbal") * 100).cast("long").alias("balance"), F.col("s_nationkey").cast("long").alias("nation"))
    return w.unpivot("s_suppkey", ["balance", "nation"], "what", "v")


@both("o29_quantiles", "SELECT event_type, round(quantile_cont(value, 0.25), 6) AS q1, round(quantile_cont(value, 0.5), 6) AS q2, round(quantile_cont(value, 0.75), 6) AS q3 FROM events GROUP BY event_type")
def _(s, d):
    q = lambda x: F.round(F.percentile("value", F.lit(x)), 6)
    return _read(s, d, "events").groupBy("event_type").agg(q(0.25).alias("q1"), q(0.5).alias("q2"), q(0.75).alias("q3"))


@both("o30_approx_distinct")
def _(s, d):
    return _read(s, d, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users"))


@both("o31_regression", "SELECT event_type, round(regr_slope(value, user_id), 6) AS slope, round(corr(value, user_id), 6) AS r FROM events GROUP BY event_type")
def _(s, d):
    return _read(s, d, "events").groupBy("event_type").agg(F.round(F.regr_slope("value", "user_id"), 6).alias("slope"), F.round(F.corr("value", "user_id"), 6).alias("r"))


@both(
    "o32_ranking_windows",
    "SELECT c_custkey, rank() OVER w AS r, dense_rank() OVER w AS dr, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd, (ntile(4) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey))::INTEGER AS q FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal)",
)
def _(s, d):
    w = Window.partitionBy("c_nationkey").orderBy("c_acctbal")
    q = Window.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")
    return _read(s, d, "customer").select("c_custkey", F.rank().over(w).cast("long").alias("r"), F.dense_rank().over(w).cast("long").alias("dr"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"), F.ntile(4).over(q).alias("q"))


@both(
    "o33_analytic_windows",
    "SELECT o_orderkey, lag(o_orderkey) OVER w AS before, lead(o_orderkey) OVER w AS after, first_value(o_orderkey) OVER w AS first_key, nth_value(o_orderkey, 2) OVER w AS second_key FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)",
)
def _(s, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    k = F.col("o_orderkey")
    return _read(s, d, "orders").select(k, F.lag(k).over(w).alias("before"), F.lead(k).over(w).alias("after"), F.first(k).over(w).alias("first_key"), F.nth_value(k, 2).over(w).alias("second_key"))


@both(
    "o34_window_frames",
    "SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 6) AS recent, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 6 HOUR PRECEDING AND CURRENT ROW) AS in_six_hours FROM events",
)
def _(s, d):
    e = _read(s, d, "events").withColumn("at", F.unix_micros(F.col("ts").cast("timestamp")))
    rows = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 0)
    span = Window.partitionBy("user_id").orderBy("at").rangeBetween(-6 * 3_600_000_000, 0)
    return e.select("event_id", F.round(F.avg("value").over(rows), 6).alias("recent"), F.count("*").over(span).alias("in_six_hours"))


@both("o35_sort_limit", "SELECT event_id, value FROM events ORDER BY value DESC, event_id LIMIT 20 OFFSET 10")
def _(s, d):
    return _read(s, d, "events").select("event_id", "value").orderBy(F.desc("value"), "event_id").offset(10).limit(20)


@both("o36_top_per_group", "SELECT frame, block_id, pos FROM (SELECT label AS frame, vec_id AS block_id, row_number() OVER (PARTITION BY label ORDER BY vec_id DESC) AS pos FROM embeddings) WHERE pos <= 3")
def _(s, d):
    w = Window.partitionBy("frame").orderBy(F.desc("block_id"))
    return L.vec_cube(s, d).select("frame", "block_id").withColumn("pos", F.row_number().over(w).cast("long")).filter("pos <= 3")


@both(
    "o37_set_operations",
    "SELECT 'intersect' AS op, count(*) AS n FROM (SELECT o_custkey FROM orders WHERE o_orderstatus = 'F' INTERSECT SELECT o_custkey FROM orders WHERE o_orderstatus = 'O') UNION ALL SELECT 'except', count(*) FROM (SELECT o_custkey FROM orders WHERE o_orderstatus = 'F' EXCEPT SELECT o_custkey FROM orders WHERE o_orderstatus = 'O') UNION ALL SELECT 'union', count(*) FROM (SELECT o_custkey FROM orders WHERE o_orderstatus = 'F' UNION SELECT o_custkey FROM orders WHERE o_orderstatus = 'O')",
)
def _(s, d):
    o = _read(s, d, "orders")
    f, u = (o.filter(F.col("o_orderstatus") == x).select("o_custkey") for x in "FO")
    count = lambda df, op: df.agg(F.count("*").alias("n")).select(F.lit(op).alias("op"), "n")
    return count(f.intersect(u), "intersect").unionByName(count(f.subtract(u), "except")).unionByName(count(f.union(u).distinct(), "union"))


@both("o38_math_bits", "SELECT p_partkey, bit_count(p_partkey)::INTEGER AS bits, (p_partkey >> 3) AS shifted, (p_partkey % 7)::BIGINT AS m, round(log2(p_partkey + 1), 9) AS lg FROM part")
def _(s, d):
    k = F.col("p_partkey")
    return _read(s, d, "part").select(k, F.bit_count(k).alias("bits"), F.shiftright(k, 3).alias("shifted"), F.pmod(k, F.lit(7)).alias("m"), F.round(F.log2((k + 1).cast("double")), 9).alias("lg"))


@both("o39_arrays", "SELECT vec_id, round(list_sum(list_transform(embedding[1:4], lambda x: x::DOUBLE)), 6) AS head, len(list_filter(embedding, lambda x: x > 0))::INTEGER AS positive FROM embeddings")
def _(s, d):
    v = F.col("values")
    head = F.aggregate(F.slice(v, 1, 4), F.lit(0.0), lambda a, x: a + x.cast("double"))
    return L.vec_cube(s, d).select(F.col("block_id").alias("vec_id"), F.round(head, 6).alias("head"), F.size(F.filter(v, lambda x: x > 0)).alias("positive"))


@both("o40_maps")
def _(s, d):
    bag = score(L.vec_cube(s, d), ("value_range", "variance")).groupBy("frame", "block_id").agg(F.map_from_entries(F.collect_list(F.struct("metric", "score"))).alias("bag"))
    return bag.select("frame", "block_id", F.explode(F.map_filter("bag", lambda k, v: k == "variance")).alias("metric", "score")).withColumn("score", F.round("score", 6))


@both("o41_json", "SELECT (json_extract_string(props, '$.k'))::INTEGER AS k, count(*) AS n FROM events GROUP BY 1")
def _(s, d):
    return _read(s, d, "events").groupBy(F.from_json("props", "k int")["k"].alias("k")).agg(F.count("*").alias("n"))


@both("o42_strings", "SELECT doc_id, md5(text) AS digest, strlen(text)::INTEGER AS bytes, length(text)::INTEGER AS chars, lower(substr(text, 1, 12)) AS head FROM documents")
def _(s, d):
    t = F.col("text")
    return _read(s, d, "documents").select("doc_id", F.md5(t).alias("digest"), F.octet_length(t).alias("bytes"), F.length(t).alias("chars"), F.lower(F.substring(t, 1, 12)).alias("head"))


@both("o43_dates", "SELECT year(o_orderdate)::INTEGER AS y, month(o_orderdate)::INTEGER AS m, count(*) AS n, max(date_diff('day', date_trunc('year', o_orderdate)::DATE, o_orderdate::DATE))::INTEGER AS last_day FROM orders GROUP BY 1, 2")
def _(s, d):
    t = F.col("o_orderdate")
    return _read(s, d, "orders").groupBy(F.year(t).alias("y"), F.month(t).alias("m")).agg(F.count("*").alias("n"), F.max(F.date_diff(F.to_date(t), F.to_date(F.trunc(F.to_date(t), "year")))).alias("last_day"))


@both("o44_nulls", "SELECT event_id, coalesce(nullif(event_type, 'click'), 'none') AS kind, round(value / nullif(user_id % 5, 0), 6) AS share FROM events")
def _(s, d):
    return _read(s, d, "events").select("event_id", F.coalesce(F.nullif(F.col("event_type"), F.lit("click")), F.lit("none")).alias("kind"), F.round(F.try_divide(F.col("value"), F.nullif(F.col("user_id") % 5, F.lit(0))), 6).alias("share"))


@both("o45_tumbling", "SELECT date_trunc('day', ts)::TIMESTAMP AS start, count(*) AS events, max(value) AS top FROM events GROUP BY 1")
def _(s, d):
    w = _read(s, d, "events").groupBy(F.window("ts", "1 day")).agg(F.count("*").alias("events"), F.max("value").alias("top"))
    return w.select(F.col("window.start").cast("timestamp_ntz").alias("start"), "events", "top")


@both("o46_sliding", "SELECT (date_trunc('hour', ts) - (k * INTERVAL 1 HOUR))::TIMESTAMP AS start, count(*) AS events FROM events, range(6) AS g(k) GROUP BY 1")
def _(s, d):
    w = _read(s, d, "events").groupBy(F.window("ts", "6 hours", "1 hour")).agg(F.count("*").alias("events"))
    return w.select(F.col("window.start").cast("timestamp_ntz").alias("start"), "events")


@both(
    "o47_sessions",
    "SELECT user_id, min(ts)::TIMESTAMP AS start, count(*) AS events FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g FROM (SELECT *, (lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) IS NULL OR ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 2 HOUR)::INTEGER AS fresh FROM events)) GROUP BY user_id, g",
)
def _(s, d):
    w = _read(s, d, "events").groupBy("user_id", F.session_window("ts", "2 hours")).agg(F.count("*").alias("events"))
    return w.select("user_id", F.col("session_window.start").cast("timestamp_ntz").alias("start"), "events")


@both("o53_grouped_arrow")
def _(s, d):
    """Entropy of each frame's values by a grouped Arrow function."""
    import numpy as np
    import pyarrow as pa

    def run(table: pa.Table) -> pa.Table:
        v = table.column("v").to_numpy().astype(float)
        c = np.bincount(np.clip(((v + 1) * 128).astype(int), 0, 255), minlength=256)
        p = c[c > 0] / c.sum()
        return pa.table({"frame": table.column("frame").slice(0, 1), "entropy": [float(-(p * np.log2(p)).sum())]})

    points = L.vec_cube(s, d).select("frame", F.explode("values").alias("v"))
    return points.groupBy("frame").applyInArrow(run, "frame int, entropy double").withColumn("entropy", F.round("entropy", 6))


@both("o55_sql_surface")
def _(s, d):
    from ..functions.sqlfns import register

    register(s)
    L.vec_cube(s, d).createOrReplaceTempView("bb_blocks")
    return s.sql("SELECT frame, block_id, round(byte_entropy(values, dims), 6) AS bytes, round(interp_mse(values, dims), 6) AS gap, round(hist_entropy(values, dims, -1D, 1D), 6) AS entropy, next_percent(60, 160, 0, 80, 40) AS p FROM bb_blocks")


@both("o54_triangle_rows")
def _(s, d):
    from ..functions.sqlfns import register

    register(s)
    V.skip_transparent(L.storm(s, d), 45.0).createOrReplaceTempView("bb_storm")
    return s.sql("SELECT b.frame, b.block_id, t.ax, t.ay, t.az FROM bb_storm b, LATERAL triangles(b.values, b.dims, 45D) t")


@both("o56_sampling", "SELECT frame, count(*) AS events FROM (SELECT date_diff('day', (SELECT min(ts)::DATE FROM events), ts::DATE)::INTEGER AS frame FROM events) WHERE frame IN (SELECT min(f) FROM (SELECT f, row_number() OVER (ORDER BY f) - 1 AS r, count(*) OVER () AS n FROM (SELECT DISTINCT date_diff('day', (SELECT min(ts)::DATE FROM events), ts::DATE)::INTEGER AS f FROM events)) GROUP BY (r * 10) // n) GROUP BY frame")
def _(s, d):
    return sample_frames(L.days(s, d).select("frame"), 10).groupBy("frame").agg(F.count("*").alias("events"))


@both("o21_two_stage_aggregate", "SELECT l_returnflag, l_linestatus, sum(round(l_extendedprice * 100)::BIGINT)::BIGINT AS cents, count(*) AS n FROM lineitem GROUP BY ALL")
def _(s, d):
    return _read(s, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.sum(F.round(F.col("l_extendedprice") * 100).cast("long")).alias("cents"), F.count("*").alias("n"))


@both("s14_metric_guide")
def _(s, d):
    """Map, agreement and discrimination of metrics on a few frames: what to look at before choosing one."""
    b = sample_frames(L.storm(s, d), 3)
    ranked = rank_blocks(score(b, ("value_range", "variance", "hist_entropy"), L.RANGES["storm"]))
    per = ranked.groupBy("metric").agg(F.count_distinct("score").alias("distinct_scores"), F.round(F.avg(F.when(F.col("score") > 0, F.col("pos"))), 3).alias("mean_pos_active"))
    return per


@both("b4_reduction_only")
def _(s, d):
    """Nothing moves, 80 percent are reduced: what each owner is left to draw, from the reduced blocks themselves."""
    verdict = choose(X.placed_storm(s, d, "variance", "none", 25), 80).select("frame", "block_id", "dst", "reduced")
    small = reduce_to_corners(L.storm(s, d).join(F.broadcast(verdict), ["frame", "block_id"]))  # 12,000 narrow rows
    load = V.iso_load(small.select("frame", "block_id", F.col("lattice").alias("dims"), "values"))
    drawn = V.rank_load(verdict, load)
    return verdict.groupBy("frame", "dst").agg(F.count_if("reduced").alias("reduced")).join(drawn, ["frame", "dst"]).select(F.col("frame").cast("int").alias("frame"), "dst", "reduced", "blocks", "cells", "tris")
