"""Building blocks of the DuckDB twins: named parts, put together in order of need."""

from __future__ import annotations

from ..functions.cases import segment_counts, triangle_counts

#: name -> (parts it needs, text)
PARTS: dict[str, tuple[tuple[str, ...], str]] = {}


def part(name: str, needs: tuple[str, ...], text: str) -> None:
    PARTS[name] = (needs, text)


def sql(final: str, *needs: str, recursive: bool = False) -> str:
    done: list[str] = []

    def add(name: str) -> None:
        if name not in done:
            for n in PARTS[name][0]:
                add(n)
            done.append(name)

    for n in needs:
        add(n)
    body = ",\n".join(f"{n} AS ({PARTS[n][1]})" for n in done)
    return (f"WITH {'RECURSIVE ' if recursive else ''}{body}\n{final}" if body else final).strip()


part("ev", (), "SELECT event_id, user_id, value, ts, date_diff('day', (SELECT min(ts)::DATE FROM events), ts::DATE)::INTEGER AS frame FROM events")
part(
    "kernels",
    ("ev",),
    """SELECT frame, 0 AS k, 8 + (4 * frame) // 5 AS cx, 12 + frame // 2 AS cy, 6 AS cz, 40 + cents // (100 * n) AS r2
  FROM (SELECT frame, sum(round(value * 100)::BIGINT)::BIGINT AS cents, count(value) AS n FROM ev GROUP BY frame)
  UNION ALL SELECT frame, 1, (7 * user_id) % 40, (40 * (hour(ts) * 60 + minute(ts))) // 1440, 4, 10 + floor(value / 10)::BIGINT
  FROM (SELECT *, row_number() OVER (PARTITION BY frame ORDER BY value DESC, event_id) AS rn FROM ev) WHERE rn = 1""",
)
part(
    "storm_points",
    ("kernels",),
    """SELECT frame, x, y, z, max(CASE WHEN w > -60 THEN least(80, w + (7 * x + 13 * y + 5 * z) % 5) ELSE -60 END)::DOUBLE AS v
  FROM (SELECT frame, x, y, z, greatest(-60, 80 - (140 * ((x - cx) * (x - cx) + (y - cy) * (y - cy) + 2 * (z - cz) * (z - cz))) // r2) AS w
    FROM kernels, range(40) AS rx(x), range(40) AS ry(y), range(16) AS rz(z)) GROUP BY ALL""",
)
part("storm_cells", ("storm_points",), "SELECT frame, x // 4 + 10 * (y // 4) + 100 * (z // 4) AS block_id, x % 4 + 4 * (y % 4) + 16 * (z % 4) AS i, v FROM storm_points")
part("vec_cells", (), "SELECT label AS frame, vec_id AS block_id, unnest(range(64)) AS i, unnest(embedding)::DOUBLE AS v FROM embeddings")
part(
    "ship_points",
    (),
    """SELECT f.frame, g.x, g.y, g.z, coalesce(p.v, 0)::FLOAT::DOUBLE AS v
  FROM (SELECT DISTINCT year(l_shipdate) - 1995 AS frame FROM lineitem) f,
  (SELECT x, y, z FROM range(16) a(x), range(16) b(y), range(12) c(z)) g LEFT JOIN
  (SELECT year(l_shipdate) - 1995 AS frame, l_partkey % 16 AS x, l_orderkey % 16 AS y, month(l_shipdate) - 1 AS z,
    (sum(round(l_extendedprice * 100)::BIGINT)::DOUBLE / count(*) / 100)::FLOAT AS v FROM lineitem GROUP BY ALL) p
  ON p.frame = f.frame AND p.x = g.x AND p.y = g.y AND p.z = g.z""",
)
part("ship_cells", ("ship_points",), "SELECT frame, x // 4 + 4 * (y // 4) + 16 * (z // 4) AS block_id, x % 4 + 4 * (y % 4) + 16 * (z % 4) AS i, v FROM ship_points")
part(
    "hour_points",
    ("ev",),
    """SELECT f.frame, g.x, g.y, 0 AS z, coalesce(p.v, 0)::FLOAT::DOUBLE AS v
  FROM (SELECT DISTINCT frame FROM ev) f, (SELECT x, y FROM range(24) a(x), range(24) b(y)) g LEFT JOIN
  (SELECT frame, user_id % 24 AS x, hour(ts) AS y, max(value)::FLOAT AS v FROM ev GROUP BY ALL) p ON p.frame = f.frame AND p.x = g.x AND p.y = g.y""",
)
part("hour_cells", ("hour_points",), "SELECT frame, x // 4 + 6 * (y // 4) AS block_id, x % 4 + 4 * (y % 4) AS i, v FROM hour_points")

#: Known ranges of the lenses, for histograms.
RANGES = {"storm": (-60, 80), "vec": (-1, 1), "ship": (0, 105000), "hour": (0, 600)}
SIX = ("value_range", "variance", "hist_entropy", "byte_entropy", "interp_mse", "predictive_coder")


def metric_text(metric: str, cells: str, low: float = -60, high: float = 80, bins: int = 256, plane: bool = False) -> str:
    """frame, block_id, score of a metric over a part of cells; unrounded."""
    if metric == "value_range":
        return f"SELECT frame, block_id, max(v) - min(v) AS score FROM {cells} GROUP BY ALL"
    if metric == "variance":
        return f"SELECT frame, block_id, (n * q - s * s) / (n * n) AS score FROM (SELECT frame, block_id, count(*)::DOUBLE AS n, sum(v) AS s, sum(v * v) AS q FROM {cells} GROUP BY ALL)"
    if metric == "hist_entropy":
        return f"""SELECT frame, block_id, -sum(c / n * log2(c / n)) AS score FROM (SELECT *, sum(c) OVER (PARTITION BY frame, block_id) AS n FROM
      (SELECT frame, block_id, least({bins - 1}, greatest(0, floor((v - ({low})) / ({high} - ({low})) * {bins}))) AS b, count(*)::DOUBLE AS c FROM {cells} GROUP BY ALL)) GROUP BY frame, block_id"""
    if metric == "byte_entropy":
        return f"""SELECT frame, block_id, -sum(c / n * log2(c / n)) AS score FROM (SELECT *, sum(c) OVER (PARTITION BY frame, block_id, k) AS n FROM
      (SELECT frame, block_id, k, (bits)[8 * k + 1 : 8 * k + 8] AS byte, count(*)::DOUBLE AS c FROM (SELECT frame, block_id, v::FLOAT::BIT::VARCHAR AS bits FROM {cells}), range(4) AS r(k) GROUP BY ALL)) GROUP BY frame, block_id"""
    if metric == "interp_mse":
        axes = [("i % 4", 1), ("i // 4 % 4", 4), ("i // 16", 16)][: 2 if plane else 3]
        terms = []
        for corner in range(2 ** len(axes)):
            w = " * ".join(f"(({a}) / 3.0)" if corner >> k & 1 else f"(1 - ({a}) / 3.0)" for k, (a, _) in enumerate(axes))
            at = sum(3 * s for k, (_, s) in enumerate(axes) if corner >> k & 1)
            terms.append(f"{w} * vals[{at + 1}]")
        gap = "v - (" + " + ".join(terms) + ")"
        return f"""SELECT frame, block_id, avg(({gap}) * ({gap})) AS score FROM (SELECT frame, block_id, vals, unnest(range(len(vals))) AS i, unnest(vals) AS v
      FROM (SELECT frame, block_id, list(v ORDER BY i) AS vals FROM {cells} GROUP BY frame, block_id)) GROUP BY frame, block_id"""
    if metric == "predictive_coder":
        axes = [("i % 4", 1), ("i // 4 % 4", 4), ("i // 16", 16)]
        terms = []
        for corner in range(8):
            used = [axes[k] for k in range(3) if corner >> k & 1]
            near = " AND ".join(f"{a} > 0" for a, _ in used) or "true"
            terms.append(f"{'-' if len(used) % 2 else '+'} CASE WHEN {near} THEN us[i + 1 - {sum(s for _, s in used)}] ELSE 0 END")
        return f"""SELECT frame, block_id, sum(5 + CASE WHEN r = 0 THEN 0 ELSE length(bin(abs(r))) + 1 END) / (32.0::DOUBLE * count(*)) AS score FROM (
      SELECT frame, block_id, ({' '.join(terms)})::BIGINT AS r FROM (SELECT frame, block_id, us, unnest(range(len(us))) AS i FROM (
      SELECT frame, block_id, list(CASE WHEN s >= 0 THEN s + 2147483648 ELSE -1 - s END ORDER BY i) AS us FROM (SELECT frame, block_id, i, v::FLOAT::BIT::INTEGER::BIGINT AS s FROM {cells}) GROUP BY frame, block_id))) GROUP BY frame, block_id"""
    raise ValueError(metric)


for _lens in ("storm", "vec", "ship", "hour"):
    for _metric in SIX:
        _lo, _hi = RANGES[_lens]
        part(f"{_lens}_{_metric}", (f"{_lens}_cells",), f"SELECT frame, '{_metric}' AS metric, block_id, round(score, 9) AS score FROM ({metric_text(_metric, f'{_lens}_cells', _lo, _hi, plane=_lens == 'hour')})")

_ORDER = "row_number() OVER (PARTITION BY frame, metric ORDER BY score, block_id) AS pos, count(*) OVER (PARTITION BY frame, metric) AS n"
for _lens in ("storm", "vec", "ship"):
    part(f"{_lens}_ranked_six", tuple(f"{_lens}_{m}" for m in SIX), f"SELECT *, {_ORDER} FROM (" + " UNION ALL ".join(f"SELECT * FROM {_lens}_{m}" for m in SIX) + ")")
    part(f"{_lens}_ranked", (f"{_lens}_variance",), f"SELECT *, {_ORDER} FROM {_lens}_variance")
    part(f"{_lens}_pairs", (f"{_lens}_ranked_six",), f"SELECT a.frame, a.block_id, a.metric AS metric_a, b.metric AS metric_b, a.pos AS pos_a, b.pos AS pos_b, a.n FROM {_lens}_ranked_six a JOIN {_lens}_ranked_six b ON a.frame = b.frame AND a.block_id = b.block_id AND a.metric < b.metric")
part("storm_ranked_bytes", ("storm_byte_entropy",), f"SELECT *, {_ORDER} FROM storm_byte_entropy")
part("storm_lists", ("storm_cells",), "SELECT frame, block_id, list(v ORDER BY i) AS vals FROM storm_cells GROUP BY frame, block_id")


def code(base: str, level: float, steps: tuple[int, ...]) -> str:
    return " + ".join(f"{1 << k} * (vals[1 + {base} + {s}] > {level})::INTEGER" for k, s in enumerate(steps))


def load_text(level: float, lists: str = "storm_lists") -> str:
    tri = "[" + ", ".join(map(str, triangle_counts())) + "]"
    return f"""SELECT frame, block_id, sum((code > 0 AND code < 255)::INTEGER)::BIGINT AS cells, sum(({tri})[code + 1])::BIGINT AS tris
  FROM (SELECT frame, block_id, {code('b', level, (0, 1, 4, 5, 16, 17, 20, 21))} AS code FROM {lists}, (SELECT x + 4 * y + 16 * z AS b FROM range(3) p(x), range(3) q(y), range(3) r(z))) GROUP BY frame, block_id"""


part("storm_load", ("storm_lists",), load_text(45))
part("storm_small_load", ("storm_lists",), f"SELECT frame, block_id, (code > 0 AND code < 255)::BIGINT AS cells, ([{', '.join(map(str, triangle_counts()))}])[code + 1]::BIGINT AS tris FROM (SELECT frame, block_id, {code('0', 45, (0, 3, 12, 15, 48, 51, 60, 63))} AS code FROM storm_lists)")
part("storm_costs", ("storm_load", "storm_small_load"), "SELECT f.frame, f.block_id, f.cells * 10000 + f.tris * 40000 + 6400 AS full_cost, s.cells * 10000 + s.tris * 40000 + 800 AS small_cost FROM storm_load f JOIN storm_small_load s ON f.frame = s.frame AND f.block_id = s.block_id")

part("ship_lists", ("ship_cells",), "SELECT frame, block_id, list(v ORDER BY i) AS vals FROM ship_cells GROUP BY frame, block_id")
part("ship_costs", ("ship_lists",), f"SELECT frame, block_id, cells * 10000 + tris * 40000 + 6400 AS full_cost FROM ({load_text(45000, 'ship_lists')})")

OWNER = {4: "(block_id % 10) * 2 // 10 + 2 * ((block_id // 10 % 10) * 2 // 10)", 25: "(block_id % 10) * 5 // 10 + 5 * ((block_id // 10 % 10) * 5 // 10)", 100: "block_id % 100"}


def placed_text(how: str, ranks: int, ranked: str = "storm_ranked") -> str:
    dst = {
        "none": OWNER[ranks],
        "random": f"(row_number() OVER (PARTITION BY frame ORDER BY md5('7:' || block_id::VARCHAR), block_id) - 1) % {ranks}",
        "deal": f"(n - pos) % {ranks}",
        "snake": f"least((n - pos) % {2 * ranks}, {2 * ranks - 1} - (n - pos) % {2 * ranks})",
    }[how]
    return f"SELECT frame, block_id, pos, n, {OWNER[ranks]} AS owner, '{how}' AS place, {dst} AS dst FROM {ranked}"


part("storm_placed", ("storm_ranked",), " UNION ALL ".join(placed_text(h, 25) for h in ("none", "random", "deal")))
part(
    "storm_surface",
    ("storm_placed", "storm_costs"),
    """SELECT place, frame, p, (max(work) + 1000000)::BIGINT AS micros FROM (
    SELECT place, s.frame, p, dst, sum(CASE WHEN pos <= (p * n) // 100 THEN small_cost ELSE full_cost END) AS work
    FROM storm_placed s JOIN storm_costs c ON s.frame = c.frame AND s.block_id = c.block_id, range(101) AS g(p) GROUP BY ALL) GROUP BY ALL""",
)
part("ten_frames", ("ev",), "SELECT min(frame) AS frame FROM (SELECT frame, row_number() OVER (ORDER BY frame) - 1 AS r, count(*) OVER () AS n FROM (SELECT DISTINCT frame FROM ev)) GROUP BY (r * 10) // n")
part("sweep", ("storm_surface", "ten_frames"), "SELECT place, frame, p, round(micros / 1e6, 6) AS seconds FROM storm_surface WHERE p % 10 = 0 AND frame IN (SELECT frame FROM ten_frames)")

SEGMENTS = "[" + ", ".join(map(str, segment_counts())) + "]"


def control_text(places: tuple[str, ...], fractions: tuple[float, ...]) -> str:
    """The controller's loop as a recursive query on whole percentages."""
    branch = """CASE WHEN p = p0 AND t > target AND p < 100 THEN 'nudge_up' WHEN p = p0 AND t < target AND p > 0 THEN 'nudge_down'
      WHEN p = p0 THEN 'hold' WHEN (t - t0) / (p - p0) >= 0 THEN 'wrong_slope' ELSE 'solve' END"""
    after = """greatest(0, least(100, CASE WHEN p = p0 AND t > target AND p < 100 THEN p + 1 WHEN p = p0 AND t < target AND p > 0 THEN p - 1
      WHEN p = p0 THEN p WHEN (t - t0) / (p - p0) >= 0 THEN p + 1 ELSE p + (target - t) / ((t - t0) / (p - p0)) END))"""
    shares = ", ".join(f"({f!r}::DOUBLE)" for f in fractions)
    names = ", ".join(f"'{p}'" for p in places)
    return f""", plain AS (SELECT avg(micros) / 1e6 AS base FROM storm_surface WHERE place = 'none' AND p = 0),
  loop AS (
    SELECT place, fraction, 0 AS frame, 0::DOUBLE AS p, (micros / 1e6)::DOUBLE AS t, (fraction * base)::DOUBLE AS target, 100::DOUBLE AS p0, 0::DOUBLE AS t0
    FROM storm_surface, plain, (VALUES {shares}) AS f(fraction) WHERE p = 0 AND frame = 0 AND place IN ({names})
    UNION ALL
    SELECT l.place, l.fraction, l.frame + 1, floor(l.after + 0.5)::DOUBLE, (s.micros / 1e6)::DOUBLE, l.target, l.p, l.t
    FROM (SELECT *, {after} AS after FROM loop) l JOIN storm_surface s ON s.place = l.place AND s.frame = l.frame + 1 AND s.p = floor(l.after + 0.5)::BIGINT
  )
SELECT place, fraction, frame::INTEGER AS frame, p, round(t, 6) AS t, round(target, 6) AS target, {branch} AS branch, floor({after} + 0.5)::DOUBLE AS p_next FROM loop"""


def placements_text(ranked: str, costs: str, owner: dict[int, str], size: str) -> str:
    """Times, imbalance and bytes of the three placements with nothing reduced, for every metric of a ranked part and rank count."""
    owners = "CASE ranks " + " ".join(f"WHEN {r} THEN {t}" for r, t in owner.items()) + " END"
    counts = ", ".join(f"({r})" for r in owner)
    return f"""SELECT place, metric, ranks, avg_s, min_s, max_s, dev_s, imbalance, bytes_moved, round(max(CASE WHEN place = 'none' THEN avg_s END) OVER (PARTITION BY metric, ranks) / avg_s, 6) AS speedup FROM (
  SELECT place, metric, ranks, round(avg(s), 6) AS avg_s, round(min(s), 6) AS min_s, round(max(s), 6) AS max_s, round(stddev_pop(s), 6) AS dev_s, round(avg(uneven), 6) AS imbalance, round(avg(moved), 6) AS bytes_moved FROM (
  SELECT place, metric, ranks, frame, (max(w) + 1000000) / 1e6 AS s, max(w) / (sum(w)::DOUBLE / ranks) AS uneven, sum(moved)::DOUBLE AS moved FROM (
  SELECT place, metric, ranks, p.frame, dst, sum(full_cost)::BIGINT AS w, sum(CASE WHEN owner <> dst THEN {size} ELSE 0 END) AS moved FROM (
  SELECT *, CASE place WHEN 'none' THEN owner WHEN 'random' THEN (rr - 1) % ranks ELSE (n - pos) % ranks END AS dst FROM (
  SELECT *, {owners} AS owner FROM (SELECT *, row_number() OVER (PARTITION BY frame, metric ORDER BY md5('7:' || block_id::VARCHAR), block_id) AS rr FROM {ranked}), (VALUES {counts}) AS k(ranks)), (VALUES ('none'), ('random'), ('deal')) AS h(place)
  ) p JOIN {costs} c ON p.frame = c.frame AND p.block_id = c.block_id GROUP BY place, metric, ranks, p.frame, dst) GROUP BY place, metric, ranks, frame) GROUP BY place, metric, ranks)"""


def bytes_text(source: str) -> str:
    """frame, block_id, score: entropy of the bytes of a (frame, block_id, kind, text) query."""
    return f"""SELECT kind, frame, block_id, round(coalesce(-sum(c / n * log2(c / n)), 0), 9) AS score FROM (SELECT *, sum(c) OVER (PARTITION BY kind, frame, block_id) AS n FROM (
      SELECT kind, frame, block_id, h[2 * j + 1 : 2 * j + 2] AS b, count(*)::DOUBLE AS c FROM (SELECT kind, frame, block_id, h, unnest(range(len(h) // 2)) AS j FROM (SELECT *, hex(encode(text)) AS h FROM ({source}))) GROUP BY ALL)) GROUP BY kind, frame, block_id"""
