"""Language-model scores from a subword lattice over an existing vocabulary.

A word's probability sums over all paths through its lattice, by a forward recursion in log space.
Arcs are the pieces of the vocabulary, single bytes where no piece fits, so that every word has a path,
and, for a word seen in training, one arc from end to end whose weight is its relative count. Piece arcs begin
with the share that word arcs leave: that of the words seen just once, the usual estimate of how often a new one comes.

The vocabulary's scores are the ranks of its merges, from frequent to rare. They weigh the pieces by Zipf's law,
as a prior to which the pieces' counts in the vocabulary's own segmentation of the training words are added.

A document is drawn from one of a few components: one for each of the most frequent languages
of the training rows, and one over all; which one is summed out, so a score needs no language. Its score is
the log10 of the marginal probability.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import bounded_batches, remainder, remainder_of, settle

#: Most frequent words whose weights go to every executor; all others are joined.
HEAD = 262_144
#: Languages with a component of their own.
LANGUAGES = 6
#: Prior probability of the component over all languages.
POOLED = 0.1
#: Counts that the vocabulary's own scores stand for, a piece on average.
PRIOR = 0.1
#: Distinct words a mapper counts before it hands them on.
HELD = 400_000
_END = b" "  # no word holds a space


def _log_sum(ways: list[float]) -> float:
    top = max(ways)
    return top if len(ways) == 1 or top == -math.inf else top + math.log(sum([math.exp(w - top) for w in ways]))


class Lattice:
    """Log probabilities of words as the sum over all paths of scored arcs."""

    def __init__(self, path: str, counts: np.ndarray | None = None):
        import sentencepiece

        self.model = sentencepiece.SentencePieceProcessor(model_file=path)
        size = self.model.get_piece_size()
        pieces = [self.model.id_to_piece(i) for i in range(size)]
        given = np.array([self.model.get_score(i) for i in range(size)])
        plain = np.array([not (self.model.is_byte(i) or self.model.is_control(i) or self.model.is_unknown(i)) for i in range(size)])
        rank = np.where(plain, -given, -given.min())  # bytes weigh as the rarest piece does
        zipf = 1 / (rank - rank.min() + 1)
        weight = PRIOR * size * zipf / zipf.sum() + (0 if counts is None else counts)
        # pieces that open a word and pieces that go on with it are drawn apart; the latter's draw may end the word
        opens = np.array([p.startswith("▁") for p in pieces])
        words, rest = weight[opens].sum(), weight[~opens].sum()
        logs = np.log(np.where(opens, weight / words, weight / (rest + words)))
        self.stop = math.log(words / (rest + words))
        self.scores = {pieces[i]: float(logs[i]) for i in np.flatnonzero(plain)}
        self.bytes = [0.0] * 256
        for i in range(size):
            if self.model.is_byte(i):
                self.bytes[int(pieces[i][3:5], 16)] = float(logs[i])
        self.starts = {p[:k] for p in self.scores for k in range(1, len(p) + 1)}

    def segment_counts(self, words: list[str]) -> np.ndarray:
        ids = self.model.encode(words, num_threads=1)
        return np.bincount(np.concatenate([np.asarray(x, np.int64) for x in ids]) if ids else [], minlength=self.model.get_piece_size())

    def log_probabilities(self, word: bytes, arcs: list[tuple[float, float]]) -> list[float]:
        """One for each (log share of piece arcs, log weight of the arc over the whole word).

        The share is a factor of every piece path, so one pass serves all; the last node sums per component.
        """
        text = "▁" + word.decode("utf-8", "surrogateescape")
        n, scores, starts = len(text), self.scores, self.starts
        into: list[list[float]] = [[] for _ in range(n + 1)]
        into[0].append(0.0)
        for i in range(n):
            at, into[i] = _log_sum(into[i]), []
            for j in range(i + 1, n + 1):
                piece = text[i:j]
                if piece not in starts:
                    break
                score = scores.get(piece)
                if score is not None:
                    into[j].append(at + score)
            if text[i] not in scores:
                into[i + 1].append(at + sum(self.bytes[b] for b in text[i].encode("utf-8", "surrogateescape")))
        paths = _log_sum(into[n]) + self.stop
        return [_log_sum([share + paths, whole]) for share, whole in arcs]

    def log_probability(self, word: bytes) -> float:
        """By pieces alone."""
        return self.log_probabilities(word, [(0.0, -math.inf)])[0]


def _count_words(languages: list[str]):
    place = {lang: i for i, lang in enumerate(languages)}

    def rows(held: list[Counter]) -> pa.RecordBatch:
        # held[-1]: words of held-out rows, which only need a place in the table
        words = [w for c in held for w in c]
        which = np.repeat(np.arange(len(held)), [len(c) for c in held])
        counts = np.fromiter((n for c in held for n in c.values()), np.int64, len(words))
        return pa.RecordBatch.from_arrays([pa.array(words, pa.binary()), pa.array(which, pa.int32()), pa.array(counts)], ["word", "part", "c"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [Counter() for _ in range(len(languages) + 2)]
        for batch in batches:
            for doc, text, lang in zip(*(batch.column(i).to_pylist() for i in range(3))):
                into = held[-1] if remainder_of(doc, 5) == 1 else held[place.get(lang, len(languages))]
                into.update((text or b"").lower().split())
                into[_END] += 1
            if sum(map(len, held)) > HELD:
                yield rows(held)
                held = [Counter() for _ in held]
        if any(held):
            yield rows(held)

    return run


def _piece_counts(path: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lattice, total = Lattice(path), 0
        for batch in batches:
            words = [w.decode("utf-8", "replace") for w in batch.column(0).to_pylist() if w != _END]
            total = total + lattice.segment_counts(words)
        if not isinstance(total, int):
            at = np.flatnonzero(total)
            yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(total[at])], ["id", "c"])

    return run


def _lattice_scores(path: str, shared):
    """(word, counts) rows to their log probabilities; the end is no word and has its one arc only."""

    def log(x: np.ndarray) -> np.ndarray:
        return np.log(x, out=np.full(len(x), -math.inf), where=x > 0)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts, n, new = shared.value
        lattice, shares = Lattice(path, counts), log(new).tolist()
        for batch in batches:
            words = batch.column(0).to_pylist()
            seen = [batch.column(i + 1).to_numpy().astype(float) for i in range(len(n))]
            whole = np.stack([log((1 - new[i]) * c / max(n[i], 1)) for i, c in enumerate(seen)], 1)
            out = np.empty((len(words), len(n)))
            for k, (w, arcs) in enumerate(zip(words, whole.tolist())):
                # where nothing was counted a text is as likely to end as to go on
                out[k] = [a if m else math.log(0.5) for a, m in zip(arcs, n)] if w == _END else lattice.log_probabilities(w, [(s if m else s - math.log(2), a) for s, a, m in zip(shares, arcs, n)])
            yield pa.RecordBatch.from_arrays([*batch.columns, *(pa.array(out[:, i]) for i in range(len(n)))], [*batch.schema.names, *(f"l{i}" for i in range(len(n)))])

    return run


def _score_heads(head, parts: int):
    """One row a document with the sums of its frequent words, and a row for each other word."""
    schema = pa.schema([("doc_id", pa.int64()), ("row", pa.int64()), ("word", pa.binary()), ("tf", pa.int64()), ("n_tokens", pa.int64()), ("n_known", pa.int64()), ("base", pa.float64()), *[(f"s{i}", pa.float64()) for i in range(parts)]])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, table = head.value
        place = {w: i for i, w in enumerate(words)}
        for batch in batches:
            for lo in range(0, batch.num_rows, 1000):
                part = batch.slice(lo, 1000)
                tails, sums = ([], [], [], []), []
                for doc, row, text in zip(*(part.column(i).to_pylist() for i in range(3))):
                    count = Counter((text or b"").lower().split())
                    count[_END] += 1
                    at = np.fromiter(map(place.get, count, [-1] * len(count)), np.int64, len(count))
                    tf = np.fromiter(count.values(), np.int64, len(count))
                    seen = at >= 0
                    sums.append((doc, row, int(tf.sum()), *(tf[seen] @ table[at[seen]])))
                    if not seen.all():
                        other = [w for w, a in zip(count, at.tolist()) if a < 0]
                        tails[0].extend([doc] * len(other)), tails[1].extend([row] * len(other)), tails[2].extend(other), tails[3].extend(tf[~seen].tolist())
                k, cols = len(tails[0]), list(zip(*sums))
                mark = [b" " + str(r).encode() for r in cols[1]]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(x, f.type) for x, f in zip([[*cols[0], *tails[0]], [*cols[1], *tails[1]], [*mark, *tails[2]], [*[0] * len(mark), *tails[3]], [*cols[2], *[0] * k], [*map(round, cols[3]), *[0] * k], *([*c, *[0.0] * k] for c in cols[4:])], schema)], schema=schema
                )

    return run


def score_documents(docs: DataFrame, pieces: str) -> DataFrame:
    """Per row: doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score (log10).

    Rows whose crc32(doc_id as text) mod 5 is not 1 are learned from; a null doc_id counts as the
    empty text there, and its row is scored, too. Null, empty and white texts are one end token.
    Repeated rows are learned from and scored as often as they occur. Without training rows
    all scores come from pieces alone and base_score is that of an even guess. Extra columns
    are ignored; ``lang`` may be missing or null.
    """
    spark = docs.sparkSession
    lang = F.col("lang").cast("string") if "lang" in docs.columns else F.lit(None).cast("string")
    docs = bounded_batches(docs).select(F.col("doc_id").cast("long"), F.col("text").cast("binary").alias("text"), lang.alias("lang"))
    training = docs.filter(remainder(F.col("doc_id"), 5) != 1)
    top = training.filter("lang is not null").groupBy("lang").count().orderBy(F.desc("count"), "lang").limit(LANGUAGES).collect()
    languages = [r["lang"] for r in top]
    parts = len(languages) + 1  # the last: all training rows

    counted = docs.mapInArrow(_count_words(languages), "word binary, part int, c long")
    each = [F.coalesce(F.sum(F.when(F.col("part") == i, F.col("c"))), F.lit(0)).alias(f"c{i}") for i in range(parts - 1)]
    known = F.coalesce(F.sum(F.when(F.col("part") < parts, F.col("c"))), F.lit(0)).alias(f"c{parts - 1}")
    counts = settle(counted.groupBy("word").agg(*each, known), "counts")
    everything = f"c{parts - 1}"
    sums = counts.agg(*[F.sum(f"c{i}").alias(f"n{i}") for i in range(parts)], F.count(F.when(F.col(everything) > 0, 1)).alias("v"), *[F.count(F.when(F.col(f"c{i}") == 1, 1)).alias(f"once{i}") for i in range(parts)]).first()
    ends = counts.filter(F.col("word") == F.lit(bytearray(_END))).first()
    n = np.array([sums[f"n{i}"] or 0 for i in range(parts)], float)
    once = np.array([sums[f"once{i}"] or 0 for i in range(parts)], float)
    drawn = np.array([ends[f"c{i}"] if ends else 0 for i in range(parts - 1)], float)
    prior = np.r_[(1 - POOLED) * drawn / drawn.sum(), POOLED] if drawn.sum() else np.r_[np.zeros(parts - 1), 1.0]
    new = np.where(n > 0, (once + 1) / (n + 2), 1.0)  # the chance of a word not seen before
    total, distinct = int(n[-1]), int(sums["v"])

    piece_rows = counts.filter(F.col(everything) > 0).select("word").mapInArrow(_piece_counts(pieces), "id long, c long").groupBy("id").agg(F.sum("c").alias("c")).collect()
    weights = np.zeros(Lattice(pieces).model.get_piece_size())
    for r in piece_rows:
        weights[r["id"]] = r["c"]
    fields = [*counts.schema, *(T.StructField(f"l{i}", T.DoubleType()) for i in range(parts))]
    scored = settle(counts.mapInArrow(_lattice_scores(pieces, spark.sparkContext.broadcast((weights, n, new))), T.StructType(fields)), "lattice")
    # natural logs of the components, and the base's log10
    logs = [F.col(f"l{i}") for i in range(parts)]
    base = F.log10((F.col(everything) + 0.5) / F.lit(total + 0.5 * (distinct + 1))).alias("lb")
    weighted = scored.select("word", (F.col(everything) > 0).cast("long").alias("k"), base, *logs, F.col(everything).alias("c"))

    head_rows = weighted.orderBy(F.desc("c"), "word").limit(HEAD).drop("c").toArrow()
    words = head_rows.column("word").to_pylist()
    matrix = np.stack([head_rows.column(x).to_numpy().astype(float) for x in ("k", "lb", *(f"l{i}" for i in range(parts)))], 1) if words else np.zeros((0, parts + 2))
    head = spark.sparkContext.broadcast((words, matrix))

    rows = docs.select("doc_id", F.monotonically_increasing_id().alias("row"), "text")
    fields = "doc_id long, row long, word binary, tf long, n_tokens long, n_known long, base double, " + ", ".join(f"s{i} double" for i in range(parts))
    split = rows.mapInArrow(_score_heads(head, parts), fields)
    joined = split.join(weighted.drop("c"), "word", "left")
    zero = F.lit(0.0)
    by_doc = joined.groupBy("row").agg(
        F.first("doc_id").alias("doc_id"),
        F.sum(F.col("n_tokens") + F.col("tf") * 0).alias("n_tokens"),
        F.sum(F.col("n_known") + F.col("tf") * F.coalesce("k", F.lit(0))).alias("n_known"),
        F.sum(F.col("base") + F.col("tf") * F.coalesce("lb", zero)).alias("base_score"),
        *[F.sum(F.col(f"s{i}") + F.col("tf") * F.coalesce(f"l{i}", zero)).alias(f"s{i}") for i in range(parts)],
    )
    ways = [F.col(f"s{i}") + float(math.log(prior[i])) for i in range(parts) if prior[i] > 0]
    most = F.greatest(*ways) if len(ways) > 1 else ways[0]
    marginal = (most + F.log(sum((F.exp(w - most) for w in ways), zero))) / math.log(10)
    return by_doc.select("doc_id", (remainder(F.col("doc_id"), 5) == 1).alias("held_out"), "n_tokens", "n_known", F.lit(total).cast("long").alias("train_tokens"), "base_score", marginal.alias("score"))
