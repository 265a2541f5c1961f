"""Document quality by attention-based multiple-instance learning over passages.

A document is a bag of passages of some words. Each passage is encoded from shape features
(no vocabulary, so the score carries over to other languages); gated attention weighs the
encodings, and the weighted mean is scored. Only documents have labels; which passage
decides is learned.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import remainder, unused
from .labelled import attach_scores, bounded_sample, training_rows

#: Words of a passage.
PASSAGE = 48
#: Labelled rows of each label that the model is fitted on, at most.
SAMPLE = 4_000
#: Passages of a labelled text that the model is fitted on, at most; evenly spaced over the whole text. Scores see all.
FIT_PASSAGES = 256
HIDDEN, GATES = 16, 8
FEATURES = 14

# classes of bytes: lower, upper, digit, space, line end, bar, sentence end, comma and such, other ASCII, non-ASCII lead, continuation
_CLASS = np.full(256, 8, np.uint8)
_CLASS[ord("a") : ord("z") + 1], _CLASS[ord("A") : ord("Z") + 1], _CLASS[ord("0") : ord("9") + 1] = 0, 1, 2
_CLASS[[9, 11, 12, 13, 32]], _CLASS[10], _CLASS[ord("|")] = 3, 4, 5
_CLASS[[ord(c) for c in ".!?"]], _CLASS[[ord(c) for c in ",;:'\"-()"]] = 6, 7
_CLASS[192:], _CLASS[128:192] = 9, 10
_LEAD_UPPER = 0xC3


def passages(text: bytes | None) -> np.ndarray:
    """Features of every passage of a whole text; an empty text is one passage of zeros."""
    text = text or b""
    words = text.split()
    if not words:
        return np.zeros((1, FEATURES), np.float32)
    raw = np.frombuffer(text, np.uint8)
    kind = _CLASS[raw]
    blank = (kind == 3) | (kind == 4)
    starts = np.flatnonzero(~blank & np.r_[True, blank[:-1]])
    ends = np.flatnonzero(~blank & np.r_[blank[1:], True])
    cut = np.arange(0, len(starts), PASSAGE)
    at = starts[cut]
    at[0] = 0
    # UTF-8 capitals of the Latin-1 supplement count as capitals
    high = (raw[1:] >= 0x80) & (raw[1:] <= 0x9E) & (raw[:-1] == _LEAD_UPPER)
    counts = np.stack([np.add.reduceat(kind == k, at, dtype=np.int64) for k in range(10)], 1).astype(np.float64)
    capitals = np.add.reduceat(np.r_[high, False], at, dtype=np.int64)
    size = np.maximum(counts[:, :3].sum(1) + counts[:, 5:].sum(1), 1)
    counts[:, 1] += capitals
    counts[:, 9] -= capitals
    n = np.diff(np.r_[cut, len(starts)]).astype(np.float64)
    # words that end in a mark other than a letter or digit, and in two such
    last, before = kind[ends], kind[np.maximum(ends - 1, starts)]
    mark = np.isin(last, (5, 6, 7, 8))
    odd = mark & np.isin(last, (5, 8))
    double = mark & np.isin(before, (5, 6, 7, 8)) & (ends > starts)
    same = np.array([False, *map(bytes.__eq__, words[1:], words[:-1])])
    distinct = np.array([len(set(words[i : i + PASSAGE])) for i in cut.tolist()])
    per_word = [np.add.reduceat(x, cut, dtype=np.int64) / n for x in (odd, double, same)]
    out = [
        *(counts[:, k] / size for k in (1, 2, 5, 6, 7, 8, 9)),
        *per_word,
        distinct / n,
        np.log1p(size / n) / 3,
        counts[:, 4] / n,
        np.log1p(n) / 4,
    ]
    return np.stack(out, 1).astype(np.float32)


def spaced(bag: np.ndarray) -> np.ndarray:
    return bag if len(bag) <= FIT_PASSAGES else bag[np.linspace(0, len(bag) - 1, FIT_PASSAGES).astype(np.int64)]


class AttentionModel:
    """relu encoding, gated attention, logistic score; ragged bags lie one after another. Before it is fitted every score is one half."""

    def __init__(self, features: int = FEATURES, seed: int = 11):
        rng = np.random.default_rng(seed)
        draw = lambda *s: rng.normal(0, 1 / np.sqrt(s[0]), s)
        self.mean, self.scale = np.zeros(features), np.ones(features)
        self.p = {"w": draw(features, HIDDEN), "b": np.zeros(HIDDEN), "v": draw(HIDDEN, GATES), "u": draw(HIDDEN, GATES), "a": draw(GATES), "c": np.zeros(HIDDEN), "d": np.zeros(())}

    def _forward(self, x: np.ndarray, offsets: np.ndarray) -> dict[str, np.ndarray]:
        p, first = self.p, offsets[:-1]
        x = (x - self.mean) / self.scale
        h = np.maximum(x @ p["w"] + p["b"], 0)
        t, g = np.tanh(h @ p["v"]), 1 / (1 + np.exp(-np.clip(h @ p["u"], -30, 30)))
        e = (t * g) @ p["a"]
        sizes = np.diff(offsets)
        e = np.exp(e - np.repeat(np.maximum.reduceat(e, first), sizes))
        att = e / np.repeat(np.add.reduceat(e, first), sizes)
        z = np.add.reduceat(h * att[:, None], first)
        return {"x": x, "h": h, "t": t, "g": g, "att": att, "z": z, "logit": z @ p["c"] + p["d"], "sizes": sizes}

    def score(self, x: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self._forward(x, offsets)["logit"], -30, 30)))

    def attention(self, x: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        return self._forward(x, offsets)["att"]

    def _gradients(self, x, offsets, y, weight) -> dict[str, np.ndarray]:
        p, f = self.p, self._forward(x, offsets)
        first, sizes = offsets[:-1], f["sizes"]
        dl = (1 / (1 + np.exp(-np.clip(f["logit"], -30, 30))) - y) * weight / len(y)
        dz = np.repeat(dl[:, None] * p["c"], sizes, 0)
        datt = (dz * f["h"]).sum(1)
        de = f["att"] * (datt - np.repeat(np.add.reduceat(f["att"] * datt, first), sizes))
        dt, dg = de[:, None] * p["a"] * f["g"] * (1 - f["t"] ** 2), de[:, None] * p["a"] * f["t"] * f["g"] * (1 - f["g"])
        dh = (dz * f["att"][:, None] + dt @ p["v"].T + dg @ p["u"].T) * (f["h"] > 0)
        return {"w": f["x"].T @ dh, "b": dh.sum(0), "v": f["h"].T @ dt, "u": f["h"].T @ dg, "a": (f["t"] * f["g"]).T @ de, "c": f["z"].T @ dl, "d": dl.sum()}

    def fit(self, bags: list[np.ndarray], y: np.ndarray, epochs: int = 30, batch: int = 64, rate: float = 0.01, seed: int = 3) -> None:
        everything = np.concatenate(bags)
        self.mean, self.scale = everything.mean(0), everything.std(0) + 1e-3
        rng, n = np.random.default_rng(seed), len(bags)
        self.p["c"] = rng.normal(0, 1 / np.sqrt(HIDDEN), HIDDEN)
        share = np.clip(y.mean(), 0.05, 0.95)
        weights = np.where(y == 1, 0.5 / share, 0.5 / (1 - share))
        m = {k: np.zeros_like(v) for k, v in self.p.items()}
        s = {k: np.zeros_like(v) for k, v in self.p.items()}
        step = 0
        for _ in range(epochs):
            for pick in np.array_split(rng.permutation(n), max(1, n // batch)):
                step += 1
                x = np.concatenate([bags[i] for i in pick])
                offsets = np.r_[0, np.cumsum([len(bags[i]) for i in pick])]
                for k, g in self._gradients(x, offsets, y[pick], weights[pick]).items():
                    g = g + 1e-5 * self.p[k]
                    m[k] = 0.9 * m[k] + 0.1 * g
                    s[k] = 0.999 * s[k] + 0.001 * g * g
                    self.p[k] = self.p[k] - rate * (m[k] / (1 - 0.9**step)) / (np.sqrt(s[k] / (1 - 0.999**step)) + 1e-8)


def fit_quality(docs: DataFrame, labels: DataFrame, label: str = "quality") -> AttentionModel:
    rows = training_rows(docs, labels, label)
    picked = bounded_sample(rows.filter("y = 1").select("doc_id", "y"), SAMPLE).unionByName(bounded_sample(rows.filter("y = 0").select("doc_id", "y"), SAMPLE))
    sample = rows.select("doc_id", F.col("text").cast("binary").alias("text")).join(F.broadcast(picked.dropDuplicates(["doc_id"])), "doc_id")

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [spaced(passages(t)).tobytes() for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found, pa.binary()), batch.column(2)], ["doc_id", "bag", "y"])

    got = sample.mapInArrow(encode, "doc_id long, bag binary, y int").toArrow()
    model = AttentionModel()
    if got.num_rows:
        order = np.argsort(got.column("doc_id").to_numpy(), kind="stable")
        bags = [np.frombuffer(b, np.float32).reshape(-1, FEATURES) for b in got.column("bag").to_pylist()]
        y = np.array(got.column("y").to_pylist(), float)
        model.fit([bags[i] for i in order], y[order])
    return model


def _scorer(docs: DataFrame, labels: DataFrame):
    shared = docs.sparkSession.sparkContext.broadcast(fit_quality(docs, labels))

    def make():
        model = shared.value

        def score(texts: list) -> np.ndarray:
            bags = [passages(t) for t in texts]
            return model.score(np.concatenate(bags), np.r_[0, np.cumsum([len(b) for b in bags])])

        return score

    return make


def score_quality(docs: DataFrame, labels: DataFrame, threshold: float = 0.7) -> DataFrame:
    """Per row: doc_id, held_out, score (0 to 1), predicted (1 from ``threshold`` on).

    Null, empty and white texts are one passage of zeros and get its score. Rows are scored one by
    one: repeated rows and null doc_ids come through; extra columns are ignored. Without
    labelled rows every score is one half.
    """
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    scored = attach_scores(docs, ["doc_id"], "score", _scorer(docs, labels), binary=True)
    return scored.select("doc_id", (remainder(F.col("doc_id"), 4) == 2).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def keep_good(docs: DataFrame, labels: DataFrame, threshold: float = 0.7) -> DataFrame:
    """Rows of ``docs``, with all their columns, whose score is at least ``threshold``."""
    name = unused("_quality", docs.columns)
    return attach_scores(docs, docs.columns, name, _scorer(docs, labels), binary=True).filter(F.col(name) >= threshold).drop(name)
