"""Shrinking of blocks to a few lattice points, and the way back."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.kernels import lattice_weights
from ..functions.scores import _stacks


def corner_indices(dims: Column) -> Column:
    """Places of the 2, 4 or 8 corners of a block of any shape, in value order."""
    nx = F.get(dims, 0)
    ny, nz = F.coalesce(F.get(dims, 1), F.lit(1)), F.coalesce(F.get(dims, 2), F.lit(1))
    places = [(a * (nx - 1) + nx * (b * (ny - 1) + ny * c * (nz - 1))) for c in (0, 1) for b in (0, 1) for a in (0, 1)]
    d = F.size(dims)
    return F.when(d == 1, F.array(*places[:2])).when(d == 2, F.array(*places[:4])).otherwise(F.array(*places))


def reduce_to_corners(blocks: DataFrame) -> DataFrame:
    """Where ``reduced``, values become the corners' and dims 2 an axis; the rest is untouched. No UDF."""
    corners = F.transform(corner_indices(F.col("dims")), lambda i: F.get("values", i))
    small = F.transform("dims", lambda d: F.least(d, F.lit(2)))
    return blocks.withColumns({"values": F.when(F.col("reduced"), corners).otherwise(F.col("values")), "lattice": F.when(F.col("reduced"), small).otherwise(F.col("dims"))})


def reduce_to_mean(blocks: DataFrame) -> DataFrame:
    """The rejected way: one mean value a block, which loses its extent."""
    total = F.aggregate("values", F.lit(0.0), lambda a, x: a + x.cast("double"))
    mean = (total / F.size("values")).cast("float")
    return blocks.withColumns({"values": F.when(F.col("reduced"), F.array(mean)).otherwise(F.col("values")), "lattice": F.when(F.col("reduced"), F.transform("dims", lambda d: F.lit(1))).otherwise(F.col("dims"))})


def reduce_graded(ranked_blocks: DataFrame, steps: tuple[int, ...] = (2, 3)) -> DataFrame:
    """More lattice points for higher scores: quarters of the order keep ``steps[0]``, ``steps[1]``, ... an axis, the last all."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            grade = batch.column(4).to_pylist()
            values, lattice = [None] * batch.num_rows, [None] * batch.num_rows
            for rows, v, dims in _stacks(batch, 2):
                for r, one in zip(rows, v):
                    if grade[r] < len(steps):
                        values[r] = one[lattice_weights(dims, steps[grade[r]])[0]].tolist()
                        lattice[r] = [min(steps[grade[r]], d) for d in dims]
                    else:
                        values[r], lattice[r] = one.tolist(), list(dims)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(lattice, pa.list_(pa.int32())), pa.array(values, pa.list_(pa.float32()))], ["frame", "block_id", "lattice", "values"])

    grade = F.floor((F.col("pos") - 1) * (len(steps) + 1) / F.col("n")).cast("int").alias("grade")
    narrow = ranked_blocks.select(F.col("frame").cast("int"), F.col("block_id").cast("long"), F.col("dims").cast("array<int>"), F.col("values").cast("array<float>"), grade)
    return narrow.mapInArrow(run, "frame int, block_id long, lattice array<int>, values array<float>")


def rebuild(reduced: DataFrame) -> DataFrame:
    """Full values again, by multilinear interpolation of the kept lattice (2 an axis)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            dims, values = batch.column(2).to_pylist(), batch.column(3).to_pylist()
            flags, out = batch.column(4).to_pylist(), []
            for d, v, r in zip(dims, values, flags):
                out.append((lattice_weights(tuple(d))[1] @ v).astype("float32").tolist() if r else v)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), batch.column(2), pa.array(out, pa.list_(pa.float32()))], ["frame", "block_id", "dims", "values"])

    narrow = reduced.select(F.col("frame").cast("int"), F.col("block_id").cast("long"), F.col("dims").cast("array<int>"), F.col("values").cast("array<float>"), "reduced")
    return narrow.mapInArrow(run, "frame int, block_id long, dims array<int>, values array<float>")
