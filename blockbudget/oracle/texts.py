"""The DuckDB twin of each query that SQL can express."""

from __future__ import annotations

from ..plans.experiments import TARGETS_PLACED, TARGETS_PLAIN
from .parts import OWNER, RANGES, SEGMENTS, SIX, bytes_text, code, control_text, load_text, metric_text, part, placed_text, placements_text, sql

O: dict[str, str] = {}

O["d1_storm_blocks"] = sql("SELECT frame, block_id, count(*)::INTEGER AS points, sum(v) AS total, max(CASE WHEN i = 0 THEN v END) AS first_v, max(CASE WHEN i = 63 THEN v END) AS last_v FROM storm_cells GROUP BY frame, block_id", "storm_cells")
O["d2_owners"] = " UNION ALL ".join(f"SELECT {r} AS ranks, block_id, ({t})::INTEGER AS owner FROM range(400) AS g(block_id)" for r, t in OWNER.items())
O["d2_owners_linear"] = "SELECT label AS frame, vec_id AS block_id, (((row_number() OVER (PARTITION BY label ORDER BY vec_id) - 1) * 8) // count(*) OVER (PARTITION BY label))::INTEGER AS owner FROM embeddings"
O["d3_points_again"] = sql("SELECT frame, x, sum(v) AS total, count(*) AS points FROM storm_points GROUP BY frame, x", "storm_points")
O["d4_ship_dense"] = sql("SELECT frame::INTEGER AS frame, x, y, z, round(v, 4) AS v FROM ship_points", "ship_points")
O["d4_hours_dense"] = sql("SELECT frame, x, y, round(v, 4) AS v FROM hour_points", "hour_points")
O["d5_axes"] = "SELECT i::INTEGER AS i, (i * 500.0 + 12.5 * (i - 20) * abs(i - 20))::DOUBLE AS coordinate FROM range(40) AS r(i)"
O["d6_select_field"] = "SELECT year(o_orderdate)::INTEGER AS frame, o_custkey % 16 AS x, (month(o_orderdate) - 1)::INTEGER AS y, sum(round(o_totalprice * 100)::BIGINT)::BIGINT AS cents, count(*) AS n FROM orders GROUP BY ALL"
O["d7_sample_frames"] = sql("SELECT frame, count(*) AS events FROM ev WHERE frame IN (SELECT frame FROM ten_frames) GROUP BY frame", "ev", "ten_frames")
O["d8_halo"] = sql(
    "SELECT p.frame, b.block_id, count(*) AS points, sum(v) AS total FROM storm_points p, (SELECT i + 10 * j + 100 * k AS block_id, i, j, k FROM range(10) r1(i), range(10) r2(j), range(4) r3(k)) b WHERE p.x BETWEEN 4 * i AND 4 * i + 4 AND p.y BETWEEN 4 * j AND 4 * j + 4 AND p.z BETWEEN 4 * k AND 4 * k + 4 GROUP BY p.frame, b.block_id",
    "storm_points",
)
for _m in SIX:
    for _l in RANGES:
        O[f"score_{_m}_{_l}"] = sql(f"SELECT frame::INTEGER AS frame, block_id, round(score, 6) AS score FROM {_l}_{_m}", f"{_l}_{_m}")
O["s1_range_native"] = O["score_value_range_storm"]
O["s2_variance_native"] = O["score_variance_vec"]
O["s4_entropy_points"] = O["score_hist_entropy_storm"]
O["s7_predictive_coder"] = O["score_predictive_coder_vec"]
_near = "(SELECT a AS i, b AS j FROM range(64) p(a), range(64) q(b) WHERE abs(a % 4 - b % 4) <= 1 AND abs(a // 4 % 4 - b // 4 % 4) <= 1 AND abs(a // 16 - b // 16) <= 1)"
O["s5_local_entropy"] = sql(
    f"""SELECT frame, block_id, round(sum(e) / 64, 6) AS score FROM (SELECT frame, block_id, i, -sum(c / n * log2(c / n)) AS e FROM (SELECT *, sum(c) OVER (PARTITION BY frame, block_id, i) AS n FROM (
  SELECT frame, block_id, w.i, least(31, greatest(0, floor((v + 60) / 140 * 32))) AS bin, count(*)::DOUBLE AS c FROM storm_cells s JOIN {_near} w ON s.i = w.j GROUP BY ALL)) GROUP BY frame, block_id, i) GROUP BY frame, block_id""",
    "storm_cells",
)
O["s11_multi_metric"] = sql("SELECT frame, metric, round(min(score), 6) AS least, round(max(score), 6) AS most, count(*) AS blocks FROM vec_ranked_six GROUP BY frame, metric", "vec_ranked_six")
O["s12_multivariate"] = sql(
    "SELECT a.frame, a.block_id, round(0.5 * a.score / max(a.score) OVER (PARTITION BY a.frame) + 2.0 * b.score / max(b.score) OVER (PARTITION BY a.frame), 6) AS score FROM vec_value_range a JOIN vec_variance b ON a.frame = b.frame AND a.block_id = b.block_id", "vec_value_range", "vec_variance"
)
O["s_from_statistics"] = sql("SELECT a.frame, a.block_id, round(a.score, 6) AS value_range, round(b.score, 6) AS variance FROM storm_value_range a JOIN storm_variance b ON a.frame = b.frame AND a.block_id = b.block_id", "storm_value_range", "storm_variance")

O["r1_rank"] = O["r2_rank_ranged"] = sql("SELECT frame, block_id, pos, n FROM storm_ranked", "storm_ranked")
O["r4_choose"] = O["r5_cut_pair"] = sql("SELECT frame, block_id, pos <= floor(62.5 * n / 100) AS reduced FROM storm_ranked", "storm_ranked")
O["r6_corners"] = sql("SELECT frame, block_id, count(*)::INTEGER AS points, sum(v) AS total FROM storm_cells WHERE block_id % 2 = 1 OR i IN (0, 3, 12, 15, 48, 51, 60, 63) GROUP BY frame, block_id", "storm_cells")
O["r7_corners_2d"] = sql("SELECT frame, block_id, count(*)::INTEGER AS points, round(sum(v), 3) AS total FROM hour_cells WHERE i IN (0, 3, 12, 15) GROUP BY frame, block_id", "hour_cells")
O["r8_rebuild"] = sql("SELECT frame, round(avg(score), 4) AS mse FROM raw GROUP BY frame".replace("raw", f"({metric_text('interp_mse', 'storm_cells')})"), "storm_cells")
O["r9_mean"] = sql("SELECT frame, block_id, round((sum(v) / 64)::FLOAT::DOUBLE, 4) AS mean_v FROM storm_cells GROUP BY frame, block_id", "storm_cells")
O["r10_graded"] = sql("SELECT frame, block_id, CASE ((pos - 1) * 3) // n WHEN 0 THEN 8 WHEN 1 THEN 27 ELSE 64 END::INTEGER AS points FROM vec_ranked", "vec_ranked")
O["r11_ends"] = sql("SELECT p, count(*) FILTER (pos <= floor(p * n / 100)) AS reduced, count(*) AS blocks FROM storm_ranked, (VALUES (0), (100)) AS g(p) GROUP BY p", "storm_ranked")

for _h in ("none", "random", "deal", "snake"):
    O[f"p_place_{_h}"] = sql(f"SELECT frame, block_id, dst::INTEGER AS dst FROM ({placed_text(_h, 25)})", "storm_ranked")
O["p3_transfers"] = sql(f"SELECT frame, owner::INTEGER AS src, dst::INTEGER AS dst, count(*) AS blocks, sum(CASE WHEN pos <= (50 * n) // 100 THEN 32 ELSE 256 END)::BIGINT AS bytes FROM ({placed_text('deal', 25)}) WHERE owner <> dst GROUP BY ALL", "storm_ranked")
O["p7_deal_by_load"] = sql("SELECT frame, block_id, ((count(*) OVER (PARTITION BY frame) - row_number() OVER (PARTITION BY frame ORDER BY tris, block_id)) % 25)::INTEGER AS dst FROM storm_load", "storm_load")

O["v1_isosurface"] = sql("SELECT frame, block_id, tris FROM storm_load WHERE tris > 0", "storm_load")
O["v2_load"] = sql("SELECT frame, block_id, cells, tris FROM storm_load", "storm_load")
O["v3_levels"] = sql(" UNION ALL ".join(f"SELECT frame, {lv}::DOUBLE AS level, sum(cells)::BIGINT AS cells, sum(tris)::BIGINT AS tris FROM ({load_text(lv)}) GROUP BY frame" for lv in (0, 45, 70)), "storm_lists")
O["v4_isolines"] = sql(
    f"SELECT frame, block_id, sum((code > 0 AND code < 15)::INTEGER)::BIGINT AS cells, sum(({SEGMENTS})[code + 1])::BIGINT AS segments FROM (SELECT frame, block_id, {code('b', 45, (0, 1, 4, 5))} AS code FROM (SELECT frame, block_id, list(v ORDER BY i) AS vals FROM hour_cells GROUP BY ALL), (SELECT x + 4 * y AS b FROM range(3) p(x), range(3) q(y))) GROUP BY frame, block_id",
    "hour_cells",
)
O["v5_skip"] = sql("SELECT frame, block_id FROM storm_cells GROUP BY frame, block_id HAVING min(v) <= 45 AND max(v) > 45", "storm_cells")
O["v9_rank_load"] = sql(f"SELECT p.frame, dst::INTEGER AS dst, count(*) AS blocks, sum(cells)::BIGINT AS cells, sum(tris)::BIGINT AS tris FROM ({placed_text('deal', 25)}) p JOIN storm_load l ON p.frame = l.frame AND p.block_id = l.block_id GROUP BY ALL", "storm_ranked", "storm_load")
O["v8_projection"] = sql(
    "SELECT frame, x, y, round(sum(shade * alpha * clear), 6) AS light FROM (SELECT *, coalesce(product(1 - alpha) OVER (PARTITION BY frame, x, y ORDER BY z ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 1) AS clear FROM (SELECT frame, x, y, z, least(1, greatest(0, (v + 60) / 140)) AS shade, 0.2::DOUBLE * least(1, greatest(0, (v + 60) / 140)) AS alpha FROM storm_points)) GROUP BY frame, x, y",
    "storm_points",
)
O["v11_coarse_render"] = sql("SELECT frame, block_id, cells, tris FROM storm_small_load", "storm_small_load")

_branch = "CASE WHEN p1 = p0 AND t1 > target AND p1 < 100 THEN 'nudge_up' WHEN p1 = p0 AND t1 < target AND p1 > 0 THEN 'nudge_down' WHEN p1 = p0 THEN 'hold' WHEN (t1 - t0) / (p1 - p0) >= 0 THEN 'wrong_slope' ELSE 'solve' END"
_after = "CASE branch WHEN 'nudge_up' THEN p1 + 1 WHEN 'wrong_slope' THEN p1 + 1 WHEN 'nudge_down' THEN p1 - 1 WHEN 'hold' THEN p1 ELSE p1 + (target - t1) / ((t1 - t0) / (p1 - p0)) END"
_cases = f"""(SELECT *, {_branch} AS branch FROM (SELECT event_id AS id, max(t1) OVER (PARTITION BY user_id) / 2 AS target, coalesce(lag(t1) OVER w, 0) AS t0, coalesce(lag(p1) OVER w, 100) AS p0, t1, p1
  FROM (SELECT event_id, user_id, value AS t1, json_extract_string(props, '$.k')::INTEGER::DOUBLE AS p1 FROM events) WHERE t1 IS NOT NULL AND p1 BETWEEN 0 AND 100 WINDOW w AS (PARTITION BY user_id ORDER BY event_id)))"""
O["a1_next_percent"] = f"SELECT id, floor(greatest(0, least(100, {_after})) * 1e6 + 0.5::DOUBLE) / 1e6 AS p_next, branch FROM {_cases}"
O["a3_bounded_percent"] = f"SELECT id, floor(greatest(0, least(60, {_after})) * 1e6 + 0.5::DOUBLE) / 1e6 AS p_next FROM {_cases}"
O["a6_cost_fit"] = sql(
    f"SELECT round(regr_slope(work, tris), 3) AS per_tri, count(*) AS frames FROM (SELECT frame, max(w) AS work, max(t) AS tris FROM (SELECT p.frame, dst, sum(cells) * 10000 + sum(tris) * 40000 AS w, sum(tris) AS t FROM ({placed_text('none', 25)}) p JOIN storm_load l ON p.frame = l.frame AND p.block_id = l.block_id GROUP BY ALL) GROUP BY frame)",
    "storm_ranked",
    "storm_load",
)
O["a8_cost_surface"] = sql("SELECT place, frame, p::INTEGER AS p, micros FROM storm_surface", "storm_surface")
O["a9_assumptions"] = sql(
    "SELECT place, count(*) FILTER (rise) AS rises, round(max(CASE WHEN p = 0 THEN drift END), 6) AS largest_drift FROM (SELECT place, p, micros > lag(micros) OVER (PARTITION BY place, frame ORDER BY p) AS rise, abs(micros - lag(micros) OVER (PARTITION BY place, p ORDER BY frame))::DOUBLE / micros AS drift FROM storm_surface) GROUP BY place",
    "storm_surface",
)
O["b1_plain"] = sql("SELECT frame, micros FROM storm_surface WHERE place = 'none' AND p = 0", "storm_surface")
O["b5_all_reduced"] = sql("SELECT place, frame, micros FROM storm_surface WHERE p = 100", "storm_surface")
O["b7_skip_frames"] = sql(
    """, t AS (SELECT frame, micros / 1e6 AS seconds FROM storm_surface WHERE place = 'none' AND p = 0),
  run AS (SELECT 0 AS frame, (SELECT seconds FROM t WHERE frame = 0) AS free, true AS drawn UNION ALL
    SELECT t.frame, CASE WHEN r.free <= t.frame * 2.0 THEN t.frame * 2.0 + t.seconds ELSE r.free END, r.free <= t.frame * 2.0 FROM run r JOIN t ON t.frame = r.frame + 1)
SELECT 'plain' AS run, frame::INTEGER AS frame FROM run WHERE drawn""",
    "storm_surface",
    recursive=True,
)
O["b8_stall"] = sql("SELECT 'plain' AS run, frame, round(sum(micros / 1e6) OVER (ORDER BY frame), 6) AS lost FROM storm_surface WHERE place = 'none' AND p = 0", "storm_surface")
O["b9_mean_error"] = sql("SELECT frame, round(sum((v - m) * (v - m)) / count(*), 4) AS mse FROM (SELECT frame, v, (avg(v) OVER (PARTITION BY frame, block_id))::FLOAT::DOUBLE AS m FROM storm_cells) GROUP BY frame", "storm_cells")
O["b10_choose_by_hash"] = sql("SELECT frame, block_id, row_number() OVER (PARTITION BY frame ORDER BY md5('7:' || block_id::VARCHAR), block_id) <= floor(40.0 * 400 / 100) AS reduced FROM storm_variance", "storm_variance")

O["c7_rank_pairs"] = sql("SELECT frame, block_id, metric_a, metric_b, pos_a, pos_b FROM vec_pairs", "vec_pairs")
O["c8_spearman"] = sql("SELECT frame, metric_a, metric_b, round(1 - 6 * sum((pos_a - pos_b) * (pos_a - pos_b))::DOUBLE / (count(*) * (count(*) * count(*) - 1)), 6) AS spearman FROM storm_pairs GROUP BY ALL", "storm_pairs")
O["c8_kendall"] = sql("SELECT a.frame, a.metric_a, a.metric_b, round(avg(sign((a.pos_a - b.pos_a) * (a.pos_b - b.pos_b))::DOUBLE), 6) AS kendall FROM vec_pairs a JOIN vec_pairs b ON a.frame = b.frame AND a.metric_a = b.metric_a AND a.metric_b = b.metric_b AND a.block_id < b.block_id GROUP BY ALL", "vec_pairs")
O["c8_top_jaccard"] = sql("SELECT frame, metric_a, metric_b, round(count(*) FILTER (pos_a > 360 AND pos_b > 360)::DOUBLE / count(*) FILTER (pos_a > 360 OR pos_b > 360), 6) AS jaccard FROM storm_pairs GROUP BY ALL", "storm_pairs")
O["c9_agree"] = sql("SELECT frame, block_id FROM (SELECT *, min(score) OVER (PARTITION BY frame, metric) AS least FROM storm_ranked_six) WHERE score = least GROUP BY frame, block_id HAVING count(*) = 6", "storm_ranked_six")
O["c10_implication"] = sql("SELECT metric_a, metric_b, round(count(*) FILTER (pos_a > 360 AND pos_b > 360)::DOUBLE / count(*) FILTER (pos_a > 360), 6) AS share_ab, round(count(*) FILTER (pos_a > 360 AND pos_b > 360)::DOUBLE / count(*) FILTER (pos_b > 360), 6) AS share_ba FROM storm_pairs GROUP BY ALL", "storm_pairs")
O["c12_imbalance"] = sql(
    f"SELECT frame, most, round(total / 25.0, 6)::DOUBLE AS mean_load, round(most / (total / 25.0), 6)::DOUBLE AS imbalance, round(most - total / 25.0, 6)::DOUBLE AS gap FROM (SELECT frame, max(t)::BIGINT AS most, sum(t)::DOUBLE AS total FROM (SELECT p.frame, dst, sum(tris) AS t FROM ({placed_text('none', 25)}) p JOIN storm_load l ON p.frame = l.frame AND p.block_id = l.block_id GROUP BY ALL) GROUP BY frame)",
    "storm_ranked",
    "storm_load",
)
O["c13_kept"] = sql("SELECT frame, k AS points_kept, 4 * k AS bytes_kept, round(k::DOUBLE / (n * 64), 6) AS ratio FROM (SELECT frame, max(n) AS n, sum(CASE WHEN pos <= floor(80.0 * n / 100) THEN 8 ELSE 64 END)::BIGINT AS k FROM storm_ranked GROUP BY frame)", "storm_ranked")
_placed = control_text(("deal",), TARGETS_PLACED)
O["c14_tracking"] = sql(
    (lambda t: t[: t.rindex("SELECT place, fraction, frame::INTEGER")].rstrip() + ",\n  ctl AS (" + t[t.rindex("SELECT place, fraction, frame::INTEGER") :] + ")\nSELECT place, fraction, round(avg(abs(t - target) / target), 6) AS mean_error, round(avg((abs(t - target) / target <= 0.15)::INTEGER), 6) AS share_in_tolerance, (coalesce(max(CASE WHEN abs(p_next - p) > 1 THEN frame END), -1) + 1)::INTEGER AS settle_frame FROM ctl GROUP BY place, fraction")(_placed),
    "storm_surface",
    recursive=True,
)
for _b in (32, 256, 1024):
    for _l in ("storm", "vec"):
        part(f"{_l}_bins_{_b}", (f"{_l}_cells",), f"SELECT 'hist_entropy{'' if _b == 256 else f'_{_b}'}' AS metric, round(score, 9) AS score FROM ({metric_text('hist_entropy', f'{_l}_cells', *RANGES[_l], _b)})")
_bins = lambda lens: " UNION ALL ".join(f"SELECT * FROM {lens}_bins_{b}" for b in (32, 256, 1024))
O["c19_discrimination"] = sql(f"SELECT metric, count(DISTINCT score) AS distinct_scores, count(*) AS blocks FROM ({_bins('storm')}) GROUP BY metric", *[f"storm_bins_{b}" for b in (32, 256, 1024)])
O["c20_first_drop"] = sql("SELECT place, min(p)::INTEGER AS first_p FROM (SELECT *, first_value(t) OVER (PARTITION BY place ORDER BY p) AS base FROM (SELECT place, p, avg(micros / 1e6) AS t FROM storm_surface GROUP BY ALL)) WHERE t <= 0.9 * base GROUP BY place", "storm_surface")

O["w1_colormap"] = sql("SELECT frame, x, y, least(15, greatest(0, floor((v + 60) / 140 * 16)))::INTEGER AS colour FROM storm_points WHERE z = 6", "storm_points")
part("storm_errors", ("storm_cells",), metric_text("interp_mse", "storm_cells"))
part(
    "fidelity",
    ("storm_ranked", "storm_errors", "storm_load", "storm_small_load"),
    """SELECT r.frame, p, sum(CASE WHEN pos <= (p * n) // 100 THEN 8 ELSE 64 END)::BIGINT AS points_kept, round(sum(CASE WHEN pos <= (p * n) // 100 THEN e.score ELSE 0 END) / count(*), 4) AS mse,
  sum(CASE WHEN pos <= (p * n) // 100 THEN s.cells ELSE f.cells END)::BIGINT AS active_cells, sum(CASE WHEN pos <= (p * n) // 100 THEN s.tris ELSE f.tris END)::BIGINT AS tris
  FROM storm_ranked r JOIN storm_errors e ON r.frame = e.frame AND r.block_id = e.block_id JOIN storm_load f ON r.frame = f.frame AND r.block_id = f.block_id JOIN storm_small_load s ON r.frame = s.frame AND r.block_id = s.block_id, (VALUES (0), (50), (75), (90), (100)) AS g(p) GROUP BY ALL""",
)
O["w1_fidelity"] = sql(
    "SELECT frame, p, points_kept, mse, CASE WHEN mse > 0 THEN round(10 * log10(19600.0::DOUBLE / mse), 4) END AS psnr, active_cells, round(active_cells / max(CASE WHEN p = 0 THEN active_cells END) OVER w, 6) AS cells_kept, tris, round(tris / max(CASE WHEN p = 0 THEN tris END) OVER w, 6) AS tris_kept FROM fidelity WINDOW w AS (PARTITION BY frame)",
    "fidelity",
)
O["b4_reduction_only"] = sql(
    f"SELECT p.frame, dst::INTEGER AS dst, count(*) FILTER (pos <= (80 * n) // 100) AS reduced, count(*) AS blocks, sum(CASE WHEN pos <= (80 * n) // 100 THEN s.cells ELSE f.cells END)::BIGINT AS cells, sum(CASE WHEN pos <= (80 * n) // 100 THEN s.tris ELSE f.tris END)::BIGINT AS tris FROM ({placed_text('none', 25)}) p JOIN storm_load f ON p.frame = f.frame AND p.block_id = f.block_id JOIN storm_small_load s ON p.frame = s.frame AND p.block_id = s.block_id GROUP BY ALL",
    "storm_ranked",
    "storm_load",
    "storm_small_load",
)
O["o40_maps"] = sql("SELECT frame, block_id, metric, round(score, 6) AS score FROM vec_variance", "vec_variance")
O["o53_grouped_arrow"] = f"SELECT frame, round(-sum(c / n * log2(c / n)), 6) AS entropy FROM (SELECT *, sum(c) OVER (PARTITION BY frame) AS n FROM (SELECT label AS frame, least(255, greatest(0, floor((v + 1) * 128))) AS b, count(*)::DOUBLE AS c FROM (SELECT label, unnest(embedding)::DOUBLE AS v FROM embeddings) GROUP BY ALL)) GROUP BY frame"
O["o55_sql_surface"] = sql("SELECT a.frame, a.block_id, round(a.score, 6) AS bytes, round(b.score, 6) AS gap, round(c.score, 6) AS entropy, 50.0::DOUBLE AS p FROM ({}) a JOIN ({}) b ON a.frame = b.frame AND a.block_id = b.block_id JOIN ({}) c ON a.frame = c.frame AND a.block_id = c.block_id".format(metric_text("byte_entropy", "vec_cells"), metric_text("interp_mse", "vec_cells"), metric_text("hist_entropy", "vec_cells", *RANGES["vec"])), "vec_cells")
O["w4_score_map"] = sql(
    "SELECT frame, metric, block_id % 10 AS bx, block_id // 10 % 10 AS by, grey FROM (SELECT frame, metric, block_id, CASE WHEN hi > lo THEN round((1 - (score - lo) / (hi - lo)) * 255) ELSE 255 END::INTEGER AS grey FROM (SELECT *, min(score) OVER (PARTITION BY frame, metric) AS lo, max(score) OVER (PARTITION BY frame, metric) AS hi FROM storm_ranked_six)) WHERE block_id < 100",
    "storm_ranked_six",
)
O["w4_contour_bias"] = sql(
    "SELECT metric, kind, round(avg(pos), 6) AS mean_pos, count(*) AS blocks FROM storm_ranked_six r JOIN (SELECT frame, block_id, CASE WHEN min(v) > 45 THEN 'inside' WHEN max(v) > 45 THEN 'contour' END AS kind FROM storm_cells GROUP BY frame, block_id) k ON r.frame = k.frame AND r.block_id = k.block_id WHERE kind IS NOT NULL GROUP BY ALL",
    "storm_ranked_six",
    "storm_cells",
)
O["w5_placement"] = sql(placements_text("storm_ranked_six", "storm_costs", OWNER, "256"), "storm_ranked_six", "storm_costs")
SHIP_OWNER = {4: "(block_id % 4) * 2 // 4 + 2 * ((block_id // 4 % 4) * 2 // 4)", 16: "block_id % 16"}
O["w5_placement_ship"] = sql(placements_text("ship_ranked_six", "ship_costs", SHIP_OWNER, "256"), "ship_ranked_six", "ship_costs")
_docs = "SELECT 'doc' AS kind, 0 AS frame, doc_id AS block_id, text FROM documents"
part("doc_scores", (), f"SELECT frame, 'byte_entropy' AS metric, block_id, score FROM ({bytes_text(_docs)}) UNION ALL SELECT 0, 'length', doc_id, n_chars::DOUBLE FROM documents")
part("doc_owners", (), "SELECT doc_id, n_chars, (dense_rank() OVER (ORDER BY source) - 1) AS home, octet_length(encode(text)) AS bytes FROM documents")
part("doc_ranked", ("doc_scores", "doc_owners"), "SELECT s.*, home, bytes, row_number() OVER (PARTITION BY metric ORDER BY score, block_id) AS pos, count(*) OVER (PARTITION BY metric) AS n FROM doc_scores s JOIN doc_owners o ON s.block_id = o.doc_id")
part("doc_costs", (), "SELECT 0 AS frame, doc_id AS block_id, n_chars AS full_cost FROM documents")
O["w5_placement_text"] = sql(placements_text("doc_ranked", "doc_costs", {20: "home"}, "bytes"), "doc_ranked", "doc_costs")
O["s6_text_bytes"] = f"SELECT kind, block_id, round(score, 6) AS score FROM ({bytes_text(_docs)}) UNION ALL SELECT kind, block_id, round(score, 6) FROM (" + bytes_text("SELECT 'page' AS kind, 0 AS frame, page_id AS block_id, html AS text FROM pages UNION ALL SELECT 'item', 0, item_id, text FROM benchmark") + ")"
O["p4_apply_plan"] = sql(f"SELECT p.frame, dst::INTEGER AS dst, count(*) AS blocks, sum(total) AS total, 0::BIGINT AS misplaced FROM ({placed_text('deal', 25)}) p JOIN (SELECT frame, block_id, sum(v) AS total FROM storm_cells GROUP BY ALL) c ON p.frame = c.frame AND p.block_id = c.block_id GROUP BY ALL", "storm_ranked", "storm_cells")
O["w6_sweep"] = sql("SELECT frame, p::INTEGER AS p, seconds FROM sweep WHERE place = 'none'", "sweep")
O["w7_sweep_summary"] = sql("SELECT p::INTEGER AS p, round(avg(seconds), 6) AS avg_s, min(seconds) AS min_s, max(seconds) AS max_s FROM sweep WHERE place = 'none' GROUP BY p", "sweep")
O["w8_exchange"] = sql(
    " UNION ALL ".join(
        f"SELECT '{h}' AS place, p::INTEGER AS p, max(blocks)::BIGINT AS most_blocks, round(avg(bytes), 6) AS avg_bytes, min(bytes)::BIGINT AS min_bytes, max(bytes)::BIGINT AS max_bytes FROM (SELECT frame, p, count(*) AS blocks, sum(CASE WHEN pos <= (p * n) // 100 THEN 32 ELSE 256 END) AS bytes FROM ({placed_text(h, 25, 'storm_ranked_bytes')}), range(0, 101, 20) AS g(p) WHERE owner <> dst GROUP BY ALL) GROUP BY p"
        for h in ("random", "deal")
    ),
    "storm_ranked_bytes",
)
O["w9_combined"] = sql("SELECT place, p::INTEGER AS p, round(avg(seconds), 6) AS avg_s, min(seconds) AS min_s, max(seconds) AS max_s, round(stddev_pop(seconds), 6) AS dev_s FROM sweep GROUP BY place, p", "sweep")
O["w10_control_plain"] = sql(control_text(("none",), TARGETS_PLAIN), "storm_surface", recursive=True)
O["w11_control_placed"] = sql(control_text(("random", "deal"), TARGETS_PLACED), "storm_surface", recursive=True)
O["w12_region"] = sql(
    "SELECT metric, round(avg(CASE WHEN inside THEN q END), 6) AS mean_inside, round(avg(CASE WHEN NOT inside THEN q END), 6) AS mean_around FROM (SELECT metric, pos::DOUBLE / n AS q, (4 * (block_id % 10) + 2 - cx) * (4 * (block_id % 10) + 2 - cx) + (4 * (block_id // 10 % 10) + 2 - cy) * (4 * (block_id // 10 % 10) + 2 - cy) + (4 * (block_id // 100) + 2 - cz) * (4 * (block_id // 100) + 2 - cz) <= r2 AS inside FROM storm_ranked_six t JOIN kernels k ON k.frame = t.frame AND k.k = 0) GROUP BY metric",
    "storm_ranked_six",
    "kernels",
)
O["w12_label_auc"] = sql("SELECT metric, round((sum(CASE WHEN quality = 1 THEN r END) - np * (np + 1) / 2.0) / (np * nn), 6)::DOUBLE AS auc FROM (SELECT metric, quality, row_number() OVER w AS r, count(*) FILTER (quality = 1) OVER (PARTITION BY metric) AS np, count(*) FILTER (quality = 0) OVER (PARTITION BY metric) AS nn FROM doc_scores s JOIN labels l ON s.block_id = l.doc_id WINDOW w AS (PARTITION BY metric ORDER BY score, block_id)) GROUP BY metric, np, nn", "doc_scores")
O["w13_bins"] = sql(f"SELECT metric, count(DISTINCT score) AS distinct_scores, count(*) AS blocks, round(max(score), 6) AS most FROM ({_bins('vec')}) GROUP BY metric", *[f"vec_bins_{b}" for b in (32, 256, 1024)])
O["flagship"] = sql("SELECT frame, block_id, round(score, 6) AS score, pos, pos <= floor(50.0 * n / 100) AS reduced, CASE WHEN pos <= floor(50.0 * n / 100) THEN 8 ELSE 64 END::INTEGER AS n_values FROM vec_ranked", "vec_ranked")

ORACLES = O
