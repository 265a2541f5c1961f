"""Labelled rows of a table: joined behind a size check, and a bounded sample in hash order."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import bounded_batches, remainder

#: Up to so many label rows (about 20 MB) are broadcast; beyond, both sides are shuffled.
BROADCAST_LABELS = 1_000_000


def training_rows(docs: DataFrame, labels: DataFrame, label: str) -> DataFrame:
    """doc_id, text, y of labelled rows whose remainder modulo 4 is not 2; null labels and ids are left out.

    Repeated rows of ``labels`` count once if they agree; a doc_id with both labels takes the greater.
    """
    y = labels.select(F.col("doc_id").cast("long"), F.col(label).cast("int").alias("y")).filter("doc_id is not null and y in (0, 1)")
    y = y.filter(remainder(F.col("doc_id"), 4) != 2).groupBy("doc_id").agg(F.max("y").alias("y"))
    docs = bounded_batches(docs)
    few = labels.count() <= BROADCAST_LABELS
    return docs.select(F.col("doc_id").cast("long"), "text").join(F.broadcast(y) if few else y, "doc_id")


def bounded_sample(rows: DataFrame, most: int) -> DataFrame:
    """At most ``most`` rows, the first in the order of a hash of doc_id: the same at every run."""
    return rows.orderBy(F.xxhash64("doc_id"), "doc_id").limit(most)


def attach_scores(docs: DataFrame, keep: list[str], name: str, scorer: Callable[[], Callable[[list], np.ndarray]], binary: bool = False) -> DataFrame:
    """The ``keep`` columns of ``docs`` and the score of each text; ``scorer`` makes a task's scoring function."""
    docs = bounded_batches(docs)
    data = docs.select(*keep) if "text" in keep else docs.select(*keep, "text")
    kept, at = len(keep), data.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        score = scorer()
        for batch in batches:
            text = batch.column(at).cast(pa.binary() if binary else pa.string())
            scores = [score(text.slice(lo, 256).to_pylist()) for lo in range(0, batch.num_rows, 256)]
            out = pa.array(np.concatenate(scores) if scores else [], pa.float64())
            yield pa.RecordBatch.from_arrays([*batch.columns[:kept], out], [*batch.schema.names[:kept], name])

    return data.mapInArrow(run, T.StructType([*data.schema.fields[:kept], T.StructField(name, T.DoubleType())]))
