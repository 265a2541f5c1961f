"""Toxicity by a factorization machine over hashed terms.

Terms are lower-case words and their beginnings, hashed into buckets. All labelled training
rows are counted; the buckets that tell the classes apart best are inputs of their own, and words of
which no term is among them share hashed inputs, so that no word is left out. The machine's
linear weights and pairwise interactions are learned from a bounded sample.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import remainder, unused
from .labelled import attach_scores, bounded_sample, training_rows

BUCKETS = 1 << 20
#: Buckets that are inputs of their own, and inputs that the other words share.
INPUTS, SHARED = 2048, 2048
#: Labelled rows of each class that the machine is fitted on, at most.
SAMPLE = 12_000
RANK = 6
MEMO = 100_000
_LETTERS = re.compile(r"[^\W\d_]+")


def _of_word(word: str) -> list[int]:
    """Buckets of a word, whole and by its first 3 to 7 letters."""
    data = word.encode()
    if len(data) == len(word):  # the same letters, without encoding each beginning
        parts = [data[:k] for k in range(3, min(7, len(word)) + 1)]
    else:
        parts = [word[:k].encode() for k in range(3, min(7, len(word)) + 1)]
    return [zlib.crc32(x) % BUCKETS for x in (b"=" + data, *parts)]


def terms_of(chunk: str) -> list[int]:
    return [t for word in _LETTERS.findall(chunk) for t in _of_word(word)]


def inputs_of(chunk: str, place: dict[int, int]) -> list[int]:
    """Inputs of the words in a chunk: those of their terms, or a shared one."""
    out = []
    for word in _LETTERS.findall(chunk):
        own = [place[t] for t in _of_word(word) if t in place]
        out += own or [len(place) + zlib.crc32(word.encode(), 1) % SHARED]
    return out


class TermMemo(dict):
    """Chunk -> its inputs; with ``place`` None all its buckets."""

    def __init__(self, place: dict[int, int] | None):
        super().__init__()
        self.place = place

    def __missing__(self, chunk: str) -> tuple[int, ...]:
        if len(self) > MEMO:
            self.clear()
        self[chunk] = out = tuple(terms_of(chunk)) if self.place is None else tuple(inputs_of(chunk, self.place))
        return out

    def of(self, text: str | None) -> list[int]:
        return sorted(set(chain.from_iterable(map(self.__getitem__, set((text or "").lower().split())))))


def _count_terms(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    counts, memo, seen = np.zeros((2, BUCKETS), np.int64), TermMemo(None), False
    for batch in batches:
        for text, y in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist()):
            counts[y, memo.of(text)] += 1
            seen = True
    if seen:
        at = np.flatnonzero(counts.sum(0))
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(counts[0, at]), pa.array(counts[1, at])], ["bucket", "no", "yes"])


def _inputs(rows: DataFrame) -> list[int]:
    """The buckets with the largest likelihood ratio between the classes, over all training rows."""
    totals = rows.groupBy("y").count().collect()
    n = {r["y"]: r["count"] for r in totals}
    no, yes = float(n.get(0, 0)), float(n.get(1, 0))
    if not no or not yes:
        return []
    counted = rows.mapInArrow(_count_terms, "bucket long, no long, yes long").groupBy("bucket").agg(F.sum("no").alias("no"), F.sum("yes").alias("yes"))
    share = (F.col("no") + F.col("yes")) / (no + yes)

    def gain(have, total):
        return have * F.log((have + 1e-9) / (share * total)) + (total - have) * F.log((total - have + 1e-9) / ((1 - share) * total + 1e-9))

    ranked = counted.withColumn("g", gain(F.col("no"), no) + gain(F.col("yes"), yes)).filter("no + yes >= 3")
    return [r["bucket"] for r in ranked.orderBy(F.desc("g"), "bucket").limit(INPUTS).select("bucket").collect()]


class FactorizationMachine:
    """bias + sum of weights + sum over pairs of the products of their factors, for sets of inputs."""

    def __init__(self, inputs: int, rank: int = RANK, seed: int = 5):
        rng = np.random.default_rng(seed)
        self.bias, self.w, self.v = 0.0, np.zeros(inputs), rng.normal(0, 0.01, (inputs, rank))

    def logits(self, flat: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        return self._forward(flat, offsets)[0]

    def _forward(self, flat, offsets):
        n = len(offsets) - 1
        row = np.repeat(np.arange(n), np.diff(offsets))
        linear = np.bincount(row, self.w[flat], n)
        factors = self.v[flat]
        sums = np.stack([np.bincount(row, factors[:, k], n) for k in range(factors.shape[1])], 1)
        own = np.bincount(row, (factors**2).sum(1), n)
        return self.bias + linear + 0.5 * ((sums**2).sum(1) - own), sums, row, factors

    def fit(self, bags: list[np.ndarray], y: np.ndarray, epochs: int = 12, batch: int = 256, rate: float = 0.15, shrink: float = 2e-5, seed: int = 7) -> None:
        rng, n = np.random.default_rng(seed), len(bags)
        gw, gv, gb = np.full(len(self.w), 1e-6), np.full(self.v.shape, 1e-6), 1e-6
        self.bias = float(np.log((y.sum() + 1) / (n - y.sum() + 1)))
        for _ in range(epochs):
            for pick in np.array_split(rng.permutation(n), max(1, n // batch)):
                offsets = np.r_[0, np.cumsum([len(bags[i]) for i in pick])]
                flat = np.concatenate([bags[i] for i in pick]).astype(np.int64)
                z, sums, row, factors = self._forward(flat, offsets)
                error = 1 / (1 + np.exp(-np.clip(z, -30, 30))) - y[pick]
                gb += error.sum() ** 2
                self.bias -= rate * error.sum() / np.sqrt(gb)
                if not len(flat):
                    continue
                used, back = np.unique(flat, return_inverse=True)
                dw = np.bincount(back, error[row]) + shrink * n * self.w[used] / max(1, n // batch)
                each = error[row][:, None] * (sums[row] - factors)
                dv = np.stack([np.bincount(back, each[:, k]) for k in range(each.shape[1])], 1) + shrink * n * self.v[used]
                gw[used] += dw**2
                gv[used] += dv**2
                self.w[used] -= rate * dw / np.sqrt(gw[used])
                self.v[used] -= 0.2 * rate * dv / np.sqrt(gv[used])


def bags_of(lists: pa.ChunkedArray) -> list[np.ndarray]:
    """Each list as a piece of the column's own numbers: as Python objects they would take ten times the driver's memory."""
    out = []
    for chunk in lists.chunks:
        flat, at = chunk.values.to_numpy(), chunk.offsets.to_numpy()
        out += [flat[lo:hi] for lo, hi in zip(at[:-1], at[1:])]
    return out


def fit_toxicity(docs: DataFrame, labels: DataFrame, label: str = "toxic") -> tuple[dict[int, int], FactorizationMachine]:
    """The inputs' places and the machine; without rows of both labels it has no inputs and says the share of label 1."""
    rows = training_rows(docs, labels, label)
    place = {b: i for i, b in enumerate(_inputs(rows))}

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        memo = TermMemo(place)
        for batch in batches:
            found = [memo.of(t) for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found, pa.list_(pa.int32())), batch.column(2)], ["doc_id", "inputs", "y"])

    def sample(value: int) -> DataFrame:
        """Each row is encoded for its own label's sample alone."""
        encoded = rows.filter(F.col("y") == value).mapInArrow(encode, "doc_id long, inputs array<int>, y int")
        return bounded_sample(encoded, SAMPLE)

    found = sample(1).unionByName(sample(0)).toArrow()
    y = found.column("y").to_numpy().astype(float)
    model = FactorizationMachine(len(place) + SHARED)
    bags = bags_of(found.column("inputs"))
    if len(bags):
        order = np.argsort(found.column("doc_id").to_numpy(), kind="stable")
        model.fit([bags[i] for i in order], y[order])
    return place, model


def _scorer(docs: DataFrame, labels: DataFrame):
    shared = docs.sparkSession.sparkContext.broadcast(fit_toxicity(docs, labels))

    def make():
        place, model = shared.value
        memo = TermMemo(place)

        def score(texts: list) -> np.ndarray:
            bags = [memo.of(t) for t in texts]
            flat = np.fromiter(chain.from_iterable(bags), np.int64)
            z = model.logits(flat, np.r_[0, np.cumsum([len(b) for b in bags])].astype(np.int64))
            return 1 / (1 + np.exp(-np.clip(z, -30, 30)))

        return score

    return make


def score_toxicity(docs: DataFrame, labels: DataFrame, threshold: float = 0.3) -> DataFrame:
    """Per row: doc_id, held_out, score (0 to 1), predicted (1 from ``threshold`` on).

    Null and empty texts have no terms and score the bias alone. Rows are scored one by one:
    repeated rows and null doc_ids come through; extra columns are ignored.
    """
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    scored = attach_scores(docs, ["doc_id"], "score", _scorer(docs, labels))
    return scored.select("doc_id", (remainder(F.col("doc_id"), 4) == 2).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def drop_toxic(docs: DataFrame, labels: DataFrame, threshold: float = 0.3) -> DataFrame:
    """Rows of ``docs``, with all their columns, whose score is below ``threshold``."""
    name = unused("_toxicity", docs.columns)
    return attach_scores(docs, docs.columns, name, _scorer(docs, labels)).filter(F.col(name) < threshold).drop(name)
