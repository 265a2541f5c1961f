"""Scoring: one scan of the blocks, any number of metrics, narrow rows out."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .kernels import clean, kernel_of, text_entropy

#: Points that are scored at once: a bound on a task's memory, whatever the size of a block.
STACK_POINTS = 1 << 21


def _stacks(batch: pa.RecordBatch, at: int):
    """Row numbers, values and dims of the equal-shaped blocks of a batch."""
    dims = [tuple(d or ()) for d in batch.column(at).to_pylist()]
    column = batch.column(at + 1)
    flat = column.flatten().to_numpy(zero_copy_only=False)
    offsets = np.r_[0, np.cumsum(np.diff(column.offsets.to_numpy()))]
    for shape in set(dims):
        n = int(np.prod(shape)) if shape else 0
        every = np.array([i for i, d in enumerate(dims) if d == shape and n and offsets[i + 1] - offsets[i] == n], np.int64)
        step = max(1, STACK_POINTS // max(n, 1))
        for lo in range(0, len(every), step):
            rows = every[lo : lo + step]
            if rows[-1] - rows[0] + 1 == len(rows):  # neighbours: a view
                yield rows, clean(flat[offsets[rows[0]] : offsets[rows[0]] + n * len(rows)].reshape(len(rows), n)), shape
            else:
                yield rows, clean(np.stack([flat[offsets[i] : offsets[i] + n] for i in rows])), shape


def score(blocks: DataFrame, metrics: list[str] | tuple[str, ...], known: tuple[float, float] | None = None, digits: int = 9) -> DataFrame:
    """frame, metric, block_id, score for each block and metric; the values are read once and dropped at once.

    ``known`` is the variable's range, which histogram metrics need. Blocks whose values are missing or don't fill
    their dims score 0, the least a block can. Scores are rounded so that equal ones tie.
    """
    kernels: list[tuple[str, Callable]] = [(m, kernel_of(m, known)) for m in metrics]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            scores = np.zeros((len(kernels), batch.num_rows))
            for rows, values, dims in _stacks(batch, 2):
                for k, (_, kernel) in enumerate(kernels):
                    scores[k, rows] = kernel(values, dims)
            times = len(kernels)
            frame = pa.chunked_array([batch.column(0)] * times).combine_chunks()
            block = pa.chunked_array([batch.column(1)] * times).combine_chunks()
            names = pa.array(np.repeat([m for m, _ in kernels], batch.num_rows).tolist(), pa.string())
            yield pa.RecordBatch.from_arrays([frame, names, block, pa.array(scores.ravel())], ["frame", "metric", "block_id", "score"])

    narrow = blocks.select(F.col("frame").cast("int"), F.col("block_id").cast("long"), F.col("dims").cast("array<int>"), F.col("values").cast("array<float>"))
    return narrow.mapInArrow(run, "frame int, metric string, block_id long, score double").withColumn("score", F.round("score", digits))


def with_score(blocks: DataFrame, metric: str, known: tuple[float, float] | None = None, digits: int = 9) -> DataFrame:
    """frame, block_id, dims, values, score: the score beside the payload, so that a cut decides on the spot and nothing is joined."""
    kernel = kernel_of(metric, known)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            scores = np.zeros(batch.num_rows)
            for rows, values, dims in _stacks(batch, 2):
                scores[rows] = kernel(values, dims)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(scores)], [*batch.schema.names, "score"])

    narrow = blocks.select(F.col("frame").cast("int"), F.col("block_id").cast("long"), F.col("dims").cast("array<int>"), F.col("values").cast("array<float>"))
    return narrow.mapInArrow(run, "frame int, block_id long, dims array<int>, values array<float>, score double").withColumn("score", F.round("score", digits))


def score_texts(texts: DataFrame, digits: int = 9) -> DataFrame:
    """frame, block_id, score: byte entropy of one-dimensional blocks of bytes (frame, block_id, bytes); null texts score 0."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            scores = [text_entropy(batch.column(2).slice(lo, 256).to_pylist()) for lo in range(0, batch.num_rows, 256)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(np.concatenate(scores) if scores else np.zeros(0))], ["frame", "block_id", "score"])

    narrow = texts.select(F.col("frame").cast("int"), F.col("block_id").cast("long"), F.col("bytes").cast("binary"))
    return narrow.mapInArrow(run, "frame int, block_id long, score double").withColumn("score", F.round("score", digits))


def range_native(blocks: DataFrame) -> DataFrame:
    """The value range inside whole-stage codegen: no Python, no shuffle."""
    v = F.col("values")
    return blocks.select("frame", "block_id", F.round(F.array_max(v).cast("double") - F.array_min(v).cast("double"), 6).alias("score"))


def variance_native(blocks: DataFrame) -> DataFrame:
    """Population variance from partial aggregates of exploded values; for small blocks."""
    points = blocks.select("frame", "block_id", F.explode("values").alias("v"))
    return points.groupBy("frame", "block_id").agg(F.round(F.var_pop(F.col("v").cast("double")), 6).alias("score"))


def histogram_entropy_points(points: DataFrame, bins: int, low: float, high: float) -> DataFrame:
    """Histogram entropy of (frame, block_id, v) rows by two aggregations."""
    b = F.least(F.lit(bins - 1), F.greatest(F.lit(0), F.floor((F.col("v").cast("double") - low) / (high - low) * bins))).alias("bin")
    counts = points.select("frame", "block_id", b).groupBy("frame", "block_id", "bin").agg(F.count("*").alias("c"))
    n = F.sum("c").alias("n")
    whole = counts.groupBy("frame", "block_id").agg(n, F.sum(F.col("c") * F.log2(F.col("c").cast("double"))).alias("s"))
    return whole.select("frame", "block_id", F.round(F.log2(F.col("n").cast("double")) - F.col("s") / F.col("n"), 6).alias("score"))


def from_statistics(stats: DataFrame) -> DataFrame:
    """Range and variance from stored (min, max, sum, squares, n) columns, without reading values."""
    n = F.col("n")
    return stats.select("frame", "block_id", (F.col("high") - F.col("low")).alias("value_range"), ((n * F.col("squares") - F.col("total") * F.col("total")) / (n * n)).alias("variance"))


def block_statistics(blocks: DataFrame) -> DataFrame:
    """The statistics to store beside blocks when they are written."""
    d = F.transform("values", lambda x: x.cast("double"))
    total = F.aggregate(d, F.lit(0.0), lambda a, x: a + x)
    squares = F.aggregate(d, F.lit(0.0), lambda a, x: a + x * x)
    return blocks.select("frame", "block_id", F.array_min("values").cast("double").alias("low"), F.array_max("values").cast("double").alias("high"), total.alias("total"), squares.alias("squares"), F.size("values").alias("n"))


def multivariate(scores: list[tuple[DataFrame, float]]) -> DataFrame:
    """Weighted sum of per-variable scores, each scaled by its frame's largest."""
    out = None
    for k, (df, weight) in enumerate(scores):
        top = df.groupBy("frame").agg(F.max("score").alias("top"))
        part = df.join(F.broadcast(top), "frame").select("frame", "block_id", (F.when(F.col("top") > 0, F.col("score") / F.col("top")).otherwise(0.0) * weight).alias(f"part{k}"))
        out = part if out is None else out.join(part, ["frame", "block_id"])
    total: Column = sum((F.col(f"part{k}") for k in range(len(scores))), F.lit(0.0))
    return out.select("frame", "block_id", F.round(total, 6).alias("score"))
