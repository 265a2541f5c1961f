"""Near-duplicate vectors by E8 lattice hashing in several tables, with exact cosine checks.

Each table projects the unit vectors onto a few random 8-dimensional subspaces and decodes each projection to
its nearest E8 lattice point; the points together are the key. A search looks in its own
cell and in the neighbouring cells that lie nearest. Of what meets there, pairs that differ in many
sign bits are left out before vectors are fetched.

Tight clusters would pair all their members. So equal vectors form one class, and classes within half
the threshold's angle of a leader form a ball: all in a ball are linked by the triangle
inequality, without pairs. Only pairs between balls are listed and checked.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import mix64, settle
from .components import components

TABLES = 10
#: 8-dimensional projections of a key; each makes buckets some hundred times smaller.
BLOCKS = 2
#: Neighbouring keys that a search looks into besides its own.
PROBES = 7
SCALE = 4.6
#: Rows of a cell that a task holds at once; larger cells are cut into blocks.
BLOCK = 2_000
#: Up to so many large cells (24 bytes each) are broadcast.
BROADCAST_CELLS = 500_000
#: Sign bits of random projections that a pair may differ in (of 64; two vectors at 0.95 differ in 6.5 on average, deviation 2.4).
MOST_BITS = 22


@lru_cache(maxsize=8)
def _projections(dim: int) -> np.ndarray:
    rng = np.random.default_rng(97)
    out = [np.linalg.qr(rng.normal(size=(max(dim, 8 * BLOCKS), 8 * BLOCKS)))[0][:dim] for _ in range(TABLES)]
    return np.stack(out) * SCALE * np.sqrt(dim / 64)


@lru_cache(maxsize=8)
def _sign_planes(dim: int) -> np.ndarray:
    return np.random.default_rng(101).normal(size=(dim, 64))


def sign_bits(unit: np.ndarray) -> np.ndarray:
    return np.packbits(unit @ _sign_planes(unit.shape[1]) > 0, axis=1).view(np.int64)[:, 0].copy()


@lru_cache(maxsize=1)
def _shortest() -> np.ndarray:
    """The 240 shortest vectors: two coordinates of +-1, or all of +-1/2 with an even number of minuses."""
    out = []
    for i in range(8):
        for j in range(i):
            for a in (1, -1):
                for b in (1, -1):
                    v = np.zeros(8)
                    v[i], v[j] = a, b
                    out.append(v)
    for bits in range(256):
        signs = np.array([1 - 2 * (bits >> k & 1) for k in range(8)])
        if (signs < 0).sum() % 2 == 0:
            out.append(signs / 2)
    return np.array(out)


def _nearest_even(x: np.ndarray) -> np.ndarray:
    """Nearest integer points with an even sum: where the sum is odd, the worst-rounded coordinate goes the other way."""
    r = np.rint(x)
    odd = np.flatnonzero(r.sum(1) % 2 != 0)
    gap = x[odd] - r[odd]
    worst = np.abs(gap).argmax(1)
    r[odd, worst] += np.where(gap[np.arange(len(odd)), worst] >= 0, 1, -1)
    return r


def decode_e8(x: np.ndarray) -> np.ndarray:
    """Nearest points of E8: the even integer points, and those shifted by one half."""
    a, b = _nearest_even(x), _nearest_even(x - 0.5) + 0.5
    closer = ((x - a) ** 2).sum(1) <= ((x - b) ** 2).sum(1)
    return np.where(closer[:, None], a, b)


def _key(points: np.ndarray, table: int) -> np.ndarray:
    h = np.full(len(points), table + 1, np.uint64)
    for col in (2 * points).astype(np.int64).T:
        h = mix64(h ^ col.view(np.uint64) if col.flags.c_contiguous else h ^ np.ascontiguousarray(col).view(np.uint64), 3)
    return h.view(np.int64)


def cell_keys(unit: np.ndarray, table: int) -> tuple[np.ndarray, np.ndarray]:
    """Own keys (n) and keys of the nearest neighbouring cells (n, PROBES)."""
    x = unit @ _projections(unit.shape[1])[table]
    own, moves, costs = [], [], []
    for b in range(BLOCKS):
        part = x[:, 8 * b : 8 * b + 8]
        point = decode_e8(part)
        gain = (part - point) @ _shortest().T  # moving by v costs 2 - 2 gain
        best = np.argsort(-gain, 1)[:, :3]
        own.append(point)
        moves.append(point[:, None] + _shortest()[best])
        costs.append(2 - 2 * np.take_along_axis(gain, best, 1))
    ways = [(i, j) for i in range(-1, 3) for j in range(-1, 3) if (i, j) != (-1, -1)] if BLOCKS == 2 else None
    price = np.stack([(costs[0][:, i] if i >= 0 else 0) + (costs[1][:, j] if j >= 0 else 0) for i, j in ways], 1)
    order = np.argsort(price, 1)[:, :PROBES]
    choice = np.stack([_key(np.concatenate([own[0] if i < 0 else moves[0][:, i], own[1] if j < 0 else moves[1][:, j]], 1), table) for i, j in ways], 1)
    return _key(np.concatenate(own, 1), table), np.take_along_axis(choice, order, 1)


def _vectors(column) -> np.ndarray:
    return np.array(column.to_pylist(), np.float64)


def _by_dimension(batch: pa.RecordBatch):
    rows = batch.column(1).to_pylist()
    dims = np.array([len(r) for r in rows])
    for d in np.unique(dims):
        at = np.flatnonzero(dims == d)
        v = np.array([rows[i] for i in at], np.float64)
        yield batch.column(0).to_numpy()[at], v / np.linalg.norm(v, axis=1, keepdims=True), int(d)


def _cells(probes: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for lo in range(0, whole.num_rows, 2000):
                for ids, unit, d in _by_dimension(whole.slice(lo, 2000)):
                    bits = sign_bits(unit)
                    for t in range(TABLES):
                        own, near = cell_keys(unit, t)
                        own, near = own + d, near + d
                        k = near.shape[1] if probes else 0
                        key = np.concatenate([own, near.ravel()]) if k else own
                        yield pa.RecordBatch.from_arrays([pa.array(key), pa.array(np.concatenate([ids, np.repeat(ids, k)]) if k else ids), pa.array(np.r_[np.zeros(len(ids), bool), np.ones(len(ids) * k, bool)]), pa.array(np.concatenate([bits, np.repeat(bits, k)]) if k else bits)], ["key", "id", "asks", "bits"])

    return run


def _across(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """From rows (key, block, ball, id, asks, bits) sorted by key and block: pairs of different balls that meet there.

    Every row searches those that don't ask. Signatures are compared some hundred rows at a time.
    """

    def pairs(ball, ids, asks, bits):
        base = np.flatnonzero(~asks)
        if not len(base) or (ball == ball[0]).all():
            return np.empty((0, 2), np.int64)
        out, every = [], np.r_[base, np.flatnonzero(asks)]
        for lo in range(0, len(every), 256):
            q = every[lo : lo + 256]
            near = np.bitwise_count(bits[q][:, None] ^ bits[base]) <= MOST_BITS  # unsigned, as the count is of magnitudes
            i, j = np.nonzero(near & (ball[q][:, None] != ball[base]))
            if len(i):
                a, b = ids[q[i]], ids[base[j]]
                out.append(np.unique(np.stack([np.minimum(a, b), np.maximum(a, b)], 1), axis=0))
        return np.concatenate(out) if out else np.empty((0, 2), np.int64)

    held, found, count = None, [], 0

    def batch_of(found):
        p = np.unique(np.concatenate(found), axis=0) if found else np.empty((0, 2), np.int64)
        return pa.RecordBatch.from_arrays([pa.array(p[:, 0]), pa.array(p[:, 1])], ["a", "b"])

    def cut(held, last):
        key, block = held[:2]
        edge = np.r_[0, np.flatnonzero((key[1:] != key[:-1]) | (block[1:] != block[:-1])) + 1, len(key)]
        stop = len(edge) - (1 if last else 2)
        got = [pairs(*(c[a:b] for c in held[2:])) for a, b in zip(edge[:stop], edge[1 : stop + 1]) if b - a > 1]
        return [g for g in got if len(g)], [c[edge[stop] :] for c in held]

    for batch in batches:
        if not batch.num_rows:
            continue
        cols = [batch.column(i).to_numpy(zero_copy_only=False) for i in range(6)]
        cols[5] = cols[5].view(np.uint64)
        held = cols if held is None else [np.concatenate(x) for x in zip(held, cols)]
        got, held = cut(held, False)
        found += got
        count += sum(map(len, got))
        if count > 500_000:
            yield batch_of(found)
            found, count = [], 0
    if held is not None:
        got, _ = cut(held, True)
        yield batch_of(found + got)


def _cosines(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        x, y = batch.column(2).to_pylist(), batch.column(3).to_pylist()
        cos = np.empty(len(x))
        for i, (p, q) in enumerate(zip(x, y)):
            if len(p) != len(q):
                cos[i] = -2
                continue
            p, q = np.array(p, np.float64), np.array(q, np.float64)
            cos[i] = p @ q / (np.sqrt(p @ p) * np.sqrt(q @ q))
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(cos)], ["a", "b", "cos"])


def _checked(pairs: DataFrame, vectors: DataFrame) -> DataFrame:
    x, y = vectors.select(F.col("id").alias("a"), F.col("v").alias("x")), vectors.select(F.col("id").alias("b"), F.col("v").alias("y"))
    return pairs.join(x, "a").join(y, "b").select("a", "b", "x", "y").mapInArrow(_cosines, "a long, b long, cos double")


def _in_blocks(cells: DataFrame) -> DataFrame:
    """Rows (key, ball, id, asks, bits) with a block: a large cell's members are dealt into blocks, and who searches goes to all of them.

    A member searches its own block as a member, and those after it as one that asks, so that every two members meet once.
    """
    sizes = cells.filter("not asks").groupBy("key").count().filter(F.col("count") > BLOCK)
    large = settle(sizes.select("key", F.ceil(F.col("count") / BLOCK).cast("int").alias("blocks")), "large_cells")
    n = large.count()
    if not n:
        return cells.withColumn("block", F.lit(0))
    own = F.pmod(F.xxhash64("id"), F.coalesce("blocks", F.lit(1))).cast("int")
    first = F.when(F.col("asks"), 0).otherwise(F.col("own"))
    rows = cells.join(F.broadcast(large) if n <= BROADCAST_CELLS else large, "key", "left").withColumn("own", own)
    spread = rows.withColumn("block", F.explode(F.sequence(first, F.coalesce("blocks", F.lit(1)) - 1)))
    return spread.select("key", "ball", "id", (F.col("asks") | (F.col("block") != F.col("own"))).alias("asks"), "bits", "block")


def _to_leaders(own: DataFrame) -> DataFrame:
    """(a, b): the least member of a cell, and each other member; cells with many rows get their leader by broadcast."""
    leads = settle(own.groupBy("key").agg(F.min("id").alias("lead"), F.count("*").alias("c")).filter("c > 1"), "leads")
    hot = leads.filter(F.col("c") > BLOCK).drop("c")
    rows = own.select("key", "id")
    n = hot.count()
    if 0 < n <= BROADCAST_CELLS:
        rest = rows.join(F.broadcast(hot.select("key")), "key", "left_anti").join(leads.filter(F.col("c") <= BLOCK).drop("c"), "key")
        led = rest.unionByName(rows.join(F.broadcast(hot), "key"))
    else:
        led = rows.join(leads.drop("c"), "key")
    return led.filter("lead < id").select(F.col("lead").alias("a"), F.col("id").alias("b")).distinct()


def near_vectors(table: DataFrame, threshold: float = 0.95) -> DataFrame:
    """Per row: vec_id, n_links, component_id, kept (see the module's description).

    Null, zero and empty vectors, and those with null or non-finite components, link with nothing; vectors
    of different lengths never link. Rows that repeat a vec_id count as one vector each in n_links
    only through their distinct vectors: a vec_id is expected once. Extra columns are ignored;
    an empty table gives none. Null vec_ids stay alone with a null component.
    """
    rows = table.select(F.col("vec_id").cast("long"), F.col("embedding").cast("array<double>").alias("v"))
    whole = F.forall("v", lambda c: c.isNotNull() & ~F.isnan(c) & (F.abs(c) < float("inf")))
    usable = rows.filter(F.col("vec_id").isNotNull() & F.col("v").isNotNull() & (F.size("v") > 0) & whole & F.exists("v", lambda c: c != 0))
    hashed = usable.withColumns({"h0": F.xxhash64("v"), "h1": F.xxhash64("v", F.lit(1))})
    named = settle(hashed.select("vec_id", "h0", "h1"), "vec_names")
    sized = named.groupBy("h0", "h1").agg(F.min("vec_id").alias("id"), F.count_distinct("vec_id").alias("copies"))
    classes = settle(sized, "vec_classes")
    vectors = settle(hashed.select(F.col("vec_id").alias("id"), "v").join(classes.select("id", "copies"), "id").dropDuplicates(["id"]), "vectors")

    # balls: leaders are the least members of cells
    own = vectors.select("id", "v").mapInArrow(_cells(False), "key long, id long, asks boolean, bits long")
    led = _to_leaders(own)
    half = float(np.cos(np.arccos(threshold) / 2)) + 1e-6
    close = settle(_checked(led, vectors).filter(F.col("cos") >= half).select("a", "b"), "close")
    led_by = close.groupBy("b").agg(F.min("a").alias("lead"))
    roots = led_by.select(F.col("lead").alias("b")).distinct().join(led_by.select("b"), "b", "left_anti").select(F.col("b").alias("lead"))
    inside = close.join(roots, close["a"] == roots["lead"]).groupBy("b").agg(F.min("a").alias("ball"))
    balls = settle(vectors.select("id", "copies").join(inside, F.col("id") == F.col("b"), "left").select("id", "copies", F.coalesce("ball", "id").alias("ball")), "balls")

    asked = vectors.select("id", "v").mapInArrow(_cells(True), "key long, id long, asks boolean, bits long").join(balls.select("id", "ball"), "id").select("key", "ball", "id", "asks", "bits")
    dealt = _in_blocks(asked).select("key", "block", "ball", "id", "asks", "bits").repartition("key", "block").sortWithinPartitions("key", "block")
    met = dealt.mapInArrow(_across, "a long, b long").distinct()
    links = settle(_checked(met, vectors).filter(F.col("cos") >= threshold).select("a", "b"), "vec_links")

    # other vectors of the ball, of linked classes outside it
    both = links.union(links.select(F.col("b").alias("a"), F.col("a").alias("b")))
    outside = both.join(balls.select(F.col("id").alias("b"), "copies"), "b").groupBy("a").agg(F.sum("copies").alias("out"))
    weight = balls.groupBy("ball").agg(F.sum("copies").alias("in_ball"))
    counts = balls.join(weight, "ball").join(outside, balls["id"] == outside["a"], "left").select("id", (F.col("in_ball") - 1 + F.coalesce("out", F.lit(0))).alias("n"))
    chains = links.union(balls.filter("ball <> id").select(F.col("ball").alias("a"), F.col("id").alias("b")))
    comp = components(chains)
    per_class = counts.join(comp, counts["id"] == comp["node"], "left").select("id", "n", F.coalesce("component", "id").alias("component"))
    member = named.join(classes.select("h0", "h1", "id"), ["h0", "h1"]).join(per_class, "id").groupBy("vec_id").agg(F.max("n").alias("n"), F.min("component").alias("component"))
    out = rows.select("vec_id").join(member, "vec_id", "left")
    component = F.coalesce("component", "vec_id")
    return out.select("vec_id", F.coalesce("n", F.lit(0)).alias("n_links"), component.alias("component_id"), F.coalesce(component == F.col("vec_id"), F.lit(True)).alias("kept"))
