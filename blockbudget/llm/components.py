"""Connected components of a link table; nothing is gathered on the driver.

Up to LINKS links are joined within one task. More are first contracted in each task to a forest, then by
alternating stars, until they are few enough or settled. A round of stars is a dozen jobs for the driver, which
keeps a thread and a plan of each for a while, so small tables do without.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import remove, settle_at

#: Links that one task holds at once (16 bytes each, some ten times that while they are joined).
LINKS = 1_000_000


def _least_reachable(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The nodes of the links (u, v), and for each the least node reachable by them."""
    nodes, at = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b = at[: len(u)], at[len(u) :]
    root = np.arange(len(nodes))
    while True:
        x, y = root[a], root[b]
        apart = x != y
        if not apart.any():
            return nodes, nodes[root]
        a, b, x, y = a[apart], b[apart], x[apart], y[apart]
        np.minimum.at(root, np.maximum(x, y), np.minimum(x, y))
        while ((up := root[root]) != root).any():
            root = up


def _forests(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of a task's links (u, v): stars that join the same nodes, one for each LINKS links at least."""
    u, v = [], []

    def stars():
        nodes, least = _least_reachable(np.concatenate(u), np.concatenate(v))
        return nodes[nodes != least], least[nodes != least]

    for batch in batches:
        u.append(batch.column(0).to_numpy(zero_copy_only=False))
        v.append(batch.column(1).to_numpy(zero_copy_only=False))
        if sum(map(len, u)) > LINKS:
            x, y = stars()
            u, v = [x], [y]
            if len(x) > LINKS // 2:
                yield pa.RecordBatch.from_arrays([pa.array(x), pa.array(y)], ["u", "v"])
                u, v = [], []
    if u:
        yield pa.RecordBatch.from_arrays([pa.array(x) for x in stars()], ["u", "v"])


def _whole(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(node, component) of all links, which are in this one task."""
    held = [[batch.column(k).to_numpy(zero_copy_only=False) for k in (0, 1)] for batch in batches]
    if held:
        found = _least_reachable(*(np.concatenate(x) for x in zip(*held)))
        yield pa.RecordBatch.from_arrays([pa.array(x) for x in found], ["node", "component"])


def _towards_least(edges: DataFrame, larger_only: bool) -> DataFrame:
    """Each node hangs its neighbours on the least node it sees.

    ``larger_only``: hang only neighbours above the node (the large star); otherwise
    those below it, and itself (the small star).
    """
    if larger_only:
        both = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    else:
        both = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    least = both.groupBy("u").agg(F.least(F.col("u"), F.min("v")).alias("m"))
    hung = both.join(least, "u")
    if larger_only:
        out = hung.filter("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
    else:
        out = hung.select(F.col("v").alias("u"), F.col("m").alias("v")).union(least.select("u", F.col("m").alias("v")))
    return out.filter("u <> v").distinct()


def components(links: DataFrame, a: str = "a", b: str = "b", most_rounds: int = 60) -> DataFrame:
    """(node, component) for every node of ``links``; component: the least node reachable.

    Stops when few enough links are left for one task, or when a round changes no edge. Each round is written to the
    shared folder, so lineage stays short, and the round before is deleted. Self links and repeated links are harmless; an empty table gives none.
    """
    edges, path = settle_at(links.select(F.greatest(a, b).cast("long").alias("u"), F.least(a, b).cast("long").alias("v")).filter("u <> v"), "edges")
    mark = None
    for turn in range(most_rounds + 2):
        now = edges.agg(F.count("*").alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now["n"] <= LINKS:
            return edges.coalesce(1).mapInArrow(_whole, "node long, component long")
        if now == mark:
            break
        mark, before = now if turn else None, path  # the forests of turn 0 may stay as they are and yet share nodes
        more = _towards_least(_towards_least(edges, True), False) if turn else edges.mapInArrow(_forests, "u long, v long")
        edges, path = settle_at(more, "edges")
        remove(edges.sparkSession, before)
    else:
        raise RuntimeError("components did not settle")
    flat = edges.select(F.col("u").alias("node"), F.col("v").alias("component"))
    return flat.union(edges.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())
