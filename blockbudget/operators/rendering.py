"""Surfaces, loads and maps of blocks."""

from __future__ import annotations

import time
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.cases import cell_cases, segment_counts, triangle_counts, triangles
from ..functions.kernels import lattice_weights
from ..functions.scores import _stacks


def _narrow(blocks: DataFrame) -> DataFrame:
    return blocks.select(F.col("frame").cast("int"), F.col("block_id").cast("long"), F.col("dims").cast("array<int>"), F.col("values").cast("array<float>"))


def iso_load(blocks: DataFrame, levels: tuple[float, ...] = (45.0,)) -> DataFrame:
    """frame, block_id, level, cells (active ones), tris; for 2-D blocks tris counts line segments."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n = batch.num_rows
            cells, tris = np.zeros((len(levels), n), np.int64), np.zeros((len(levels), n), np.int64)
            for rows, v, dims in _stacks(batch, 2):
                if min(dims) < 2:
                    continue
                table = triangle_counts() if len(dims) == 3 else segment_counts()
                for k, level in enumerate(levels):
                    cases = cell_cases(v, dims, level)
                    cells[k, rows] = ((cases > 0) & (cases < len(table) - 1)).sum(1)
                    tris[k, rows] = table[cases].sum(1)
            frame, block = (np.tile(batch.column(i).to_numpy(zero_copy_only=False), len(levels)) for i in (0, 1))
            yield pa.RecordBatch.from_arrays([pa.array(frame, pa.int32()), pa.array(block, pa.int64()), pa.array(np.repeat(np.array(levels, float), n)), pa.array(cells.ravel()), pa.array(tris.ravel())], ["frame", "block_id", "level", "cells", "tris"])

    return _narrow(blocks).mapInArrow(run, "frame int, block_id long, level double, cells long, tris long")


def iso_loads_both_ways(blocks: DataFrame, level: float = 45.0) -> DataFrame:
    """frame, block_id, cells, tris, small_cells, small_tris: loads of 3-D blocks as they are and as their corners, in one scan."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = triangle_counts()
        for batch in batches:
            out = np.zeros((4, batch.num_rows), np.int64)
            for rows, v, dims in _stacks(batch, 2):
                if len(dims) != 3 or min(dims) < 2:
                    continue
                corners = v[:, lattice_weights(dims)[0]]
                for k, cases in ((0, cell_cases(v, dims, level)), (2, cell_cases(corners, (2, 2, 2), level))):
                    out[k, rows] = ((cases > 0) & (cases < len(table) - 1)).sum(1)
                    out[k + 1, rows] = table[cases].sum(1)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *map(pa.array, out)], ["frame", "block_id", "cells", "tris", "small_cells", "small_tris"])

    return _narrow(blocks).mapInArrow(run, "frame int, block_id long, cells long, tris long, small_cells long, small_tris long")


def render_ranks(moved: DataFrame, level: float = 45.0) -> DataFrame:
    """One row a rank that has blocks: rank, blocks, tris and the seconds its surface took, timed where it is drawn.

    ``moved``: frame, block_id, dst, lattice, values, dealt so that a partition is a rank.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seconds, blocks, tris, rank = 0.0, 0, 0, None
        for batch in batches:
            began = time.perf_counter()
            for rows, v, dims in _stacks(batch, 2):
                if len(dims) == 3 and min(dims) >= 2:
                    for one in v:
                        if one.max() > level >= one.min():
                            tris += len(triangles(one, dims, level))
            seconds += time.perf_counter() - began
            blocks += batch.num_rows
            rank = batch.column(4)[0].as_py() if batch.num_rows else rank
        if blocks:
            yield pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in ((rank, pa.int32()), (blocks, pa.int64()), (tris, pa.int64()), (seconds, pa.float64()))], ["rank", "blocks", "tris", "seconds"])

    narrow = moved.select(F.col("frame").cast("int"), F.col("block_id").cast("long"), F.col("lattice").cast("array<int>"), F.col("values").cast("array<float>"), F.col("dst").cast("int"))
    return narrow.mapInArrow(run, "rank int, blocks long, tris long, seconds double")


def isosurface(blocks: DataFrame, level: float = 45.0) -> DataFrame:
    """One row a triangle: frame, block_id, three vertices as (x, y, z) in the block's index space."""
    point = "struct<x:double,y:double,z:double>"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kind = pa.struct([("x", pa.float64()), ("y", pa.float64()), ("z", pa.float64())])
        for batch in batches:
            frame, block, corners = [], [], ([], [], [])
            for rows, v, dims in _stacks(batch, 2):
                if len(dims) != 3 or min(dims) < 2:
                    continue
                for r, one in zip(rows, v):
                    if one.max() > level >= one.min():
                        t = triangles(one, dims, level)
                        frame += [batch.column(0)[int(r)].as_py()] * len(t)
                        block += [batch.column(1)[int(r)].as_py()] * len(t)
                        for k in range(3):
                            corners[k].extend({"x": p[0], "y": p[1], "z": p[2]} for p in t[:, k].tolist())
            yield pa.RecordBatch.from_arrays([pa.array(frame, pa.int32()), pa.array(block, pa.int64()), *(pa.array(c, kind) for c in corners)], ["frame", "block_id", "a", "b", "c"])

    return _narrow(blocks).mapInArrow(run, f"frame int, block_id long, a {point}, b {point}, c {point}")


def skip_transparent(blocks: DataFrame, level: float) -> DataFrame:
    """Blocks that the level passes through; on stored low/high columns the filter reaches the scan."""
    if {"low", "high"} <= set(blocks.columns):
        return blocks.filter((F.col("low") <= level) & (F.col("high") > level))
    return blocks.filter((F.array_min("values") <= level) & (F.array_max("values") > level))


def colormap(points: DataFrame, z: int, low: float, high: float, bins: int = 16) -> DataFrame:
    """Colour number of each point of a horizontal layer."""
    shade = F.least(F.lit(bins - 1), F.greatest(F.lit(0), F.floor((F.col("v").cast("double") - low) / (high - low) * bins))).cast("int")
    return points.filter(F.col("z") == z).select("frame", "x", "y", shade.alias("colour"))


def score_map(ranked: DataFrame, nx: int, ny: int, bz: int = 0) -> DataFrame:
    """Grey of each block of a layer (0 is the highest score of the frame) by minimum and maximum."""
    per = Window.partitionBy("frame", "metric")
    low, high = F.min("score").over(per), F.max("score").over(per)
    grey = F.when(high > low, F.round((1 - (F.col("score") - low) / (high - low)) * 255)).otherwise(255).cast("int")
    shaded = ranked.select("frame", "metric", "block_id", grey.alias("grey"))
    at = F.floor(F.col("block_id") / (nx * ny))
    return shaded.filter(at == bz).select("frame", "metric", (F.col("block_id") % nx).alias("bx"), (F.floor(F.col("block_id") / nx) % ny).alias("by"), "grey")


def project(points: DataFrame, low: float, high: float, opacity: float = 0.2) -> DataFrame:
    """Front-to-back compositing along z: light of each ray, folded over its sorted points."""
    ray = points.groupBy("frame", "x", "y").agg(F.array_sort(F.collect_list(F.struct("z", "v"))).alias("cells"))
    start = F.struct(F.lit(0.0).alias("light"), F.lit(1.0).alias("clear"))

    def step(acc, cell):
        shade = F.least(F.lit(1.0), F.greatest(F.lit(0.0), (cell["v"].cast("double") - low) / (high - low)))
        alpha = shade * opacity
        return F.struct((acc["light"] + acc["clear"] * alpha * shade).alias("light"), (acc["clear"] * (1 - alpha)).alias("clear"))

    return ray.select("frame", "x", "y", F.round(F.aggregate("cells", start, step)["light"], 6).alias("light"))


def rank_load(plan: DataFrame, load: DataFrame) -> DataFrame:
    return plan.select("frame", "block_id", "dst").join(load, ["frame", "block_id"]).groupBy("frame", "dst").agg(F.count("*").alias("blocks"), F.sum("cells").alias("cells"), F.sum("tris").alias("tris"))


def pgm(width: int, height: int, grey: bytes) -> bytes:
    """A portable grey map."""
    return f"P5 {width} {height} 255\n".encode() + grey


def images(greys: DataFrame, width: int, height: int) -> DataFrame:
    """frame, image: the grey map of each frame's (bx, by, grey) rows as bytes; missing places are white."""
    place = F.struct((F.col("bx") + width * F.col("by")).alias("i"), "grey")
    rows = greys.groupBy("frame").agg(F.array_sort(F.collect_list(place)).alias("cells"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for cells in batch.column(1).to_pylist():
                body = bytearray(b"\xff" * (width * height))
                for c in cells:
                    body[c["i"]] = c["grey"]
                out.append(pgm(width, height, bytes(body)))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out, pa.binary())], ["frame", "image"])

    return rows.select(F.col("frame").cast("int"), "cells").mapInArrow(run, "frame int, image binary")
