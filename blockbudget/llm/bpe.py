"""Byte-pair encoding by a deterministic automaton over tokens.

The automaton starts with one state and an arc for every base symbol. Each merge u+v, in
order, adds one gadget: the target of all u arcs is replaced by a copy that lacks the v arc, and
every state with a u arc gets an arc for the merged token, to where v led. What the automaton
accepts after all merges is just the merged spellings, one for each word.

All arcs of one label share a target, so a state differs from the one it was copied from by
one missing label and by the arcs of later merges; both follow from the merge numbers. The
transition table is filled from that rule as pairs come up. Encoding runs over a word once: at every
position one token leads on from a reached state. Decoding emits the labels of the arcs.
"""

from __future__ import annotations

import hashlib
import json
import re
import unicodedata
from bisect import bisect_right
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded_batches
from .packing import byte_alphabet

#: Entries of a generation of a worker's memo of chunks and of words, and of its table of transitions.
CHUNKS, WORDS, ARCS = 300_000, 150_000, 2_000_000
END = "</w>"
#: Chunks with characters beyond this are pre-split by the tokenizers library.
LATIN = "\u024f"


class MergeAutomaton:
    def __init__(self, vocab: dict[str, int], merges: list[tuple[str, str]]):
        self.labels = {i: t for t, i in vocab.items()}
        self.made: dict[int, int] = {}  # token -> number of its merge; base symbols are missing
        self.left: dict[int, int] = {}
        self.target = {i: 0 for i in vocab.values()}
        self.parent, self.lacks, self.born = [0], [-1], [-1]
        self.arcs: dict[int, bool] = {}
        self.vocab = vocab
        self.void: set[int] = set()
        for number, (u, v) in enumerate(merges):
            self._gadget(number, vocab[u], vocab[v], vocab[u + v])
        # every beginning of a label -> the longest label within it that does not end a word; and each such label's next shorter one
        beginnings = {t[:k] for t in vocab for k in range(1, len(t.removesuffix(END)) + 1)}
        inner = {t: i for t, i in vocab.items() if not t.endswith(END)}
        self.starts: dict[str, tuple[int, int]] = {}
        self.shorter: dict[int, tuple[int, int]] = {}
        for t in sorted(beginnings, key=len):
            less = self.starts.get(t[:-1], (0, -1))
            self.starts[t] = (len(t), inner[t]) if t in inner else less
            if t in inner:
                self.shorter[inner[t]] = less
        self.longest = max(map(len, beginnings))
        self._number_tree()

    def _gadget(self, number: int, u: int, v: int, joined: int) -> None:
        if joined in self.made:
            return
        self.made[joined], self.left[joined] = number, u
        old = self.target[u]
        if not self._has_arc(old, v):
            self.void.add(joined)
            return
        self.target[joined] = self.target[v]
        self.parent.append(old)
        self.lacks.append(v)
        self.born.append(number)
        self.target[u] = len(self.parent) - 1

    def _has_arc(self, state: int, token: int) -> bool:
        born, made = self.born, self.made
        while state:
            since = made.get(token, -1)
            if since >= born[state]:
                if token in self.void:
                    return False
                token = self.left[token]  # arcs of later merges are where their left part has one
            elif token == self.lacks[state]:
                return False
            else:
                state = self.parent[state]
        return token not in self.void

    def _number_tree(self) -> None:
        """Numbers the tree of copied states, so that 'descends from' is a comparison, and lists who lacks what."""
        children: list[list[int]] = [[] for _ in self.parent]
        for state in range(1, len(self.parent)):
            children[self.parent[state]].append(state)
        self.enter, self.leave = [0] * len(self.parent), [0] * len(self.parent)
        count, stack = 0, [0]
        while stack:
            state = stack.pop()
            if state < 0:
                self.leave[~state] = count
                continue
            self.enter[state] = count
            count += 1
            stack.append(~state)
            stack += children[state]
        lacking: dict[int, list[tuple[int, int]]] = {}
        for state in range(1, len(self.parent)):
            lacking.setdefault(self.lacks[state], []).append((self.enter[state], state))
        # a label goes missing once on any way down, so the states that drop it don't descend from each other
        self.lacking = {t: tuple(zip(*sorted(x))) for t, x in lacking.items()}

    def _arc_exists(self, state: int, token: int) -> bool:
        """As _has_arc, by looking up who dropped the label or, for arcs of later merges, their left parts."""
        enter, before = self.enter[state], 1 << 60
        while True:
            if token in self.void:
                return False
            dropped = self.lacking.get(token)
            if dropped is not None:
                at = bisect_right(dropped[0], enter) - 1
                if at >= 0 and enter < self.leave[dropped[1][at]] and self.born[dropped[1][at]] <= before:
                    return False
            before = self.made.get(token, -1)
            if before < 0:
                return True
            token = self.left[token]

    def step(self, state: int, token: int) -> bool:
        at = state << 20 | token
        found = self.arcs.get(at)
        if found is None:
            if len(self.arcs) > ARCS:
                self.arcs.clear()
            self.arcs[at] = found = self._arc_exists(state, token)
        return found

    def encode(self, word: str) -> list[int]:
        """Token ids of one pre-split word, given in the vocabulary's characters without its end mark.

        Follows the longest arc that the state has, and steps back from places where none leads
        on. Any accepted way to a place spells the text before it alike, so a dead place stays dead.
        """
        n, vocab, starts, target, arcs = len(word), self.vocab, self.starts, self.target, self.arcs
        path: list[int] = []
        places, dead = [0], set()
        i = state = 0
        below = n + 1
        while i < n:
            low, high = 1, min(n - i, self.longest)
            while low < high:  # beginnings of labels are closed under shortening
                k = (low + high + 1) >> 1
                if word[i : i + k] in starts:
                    low = k
                else:
                    high = k - 1
            piece = word[i : i + low]
            length, token = starts.get(piece, (0, -1))
            if i + low == n:
                if length == low:
                    length, token = self.shorter[token]
                ends = vocab.get(piece + END)
                if ends is not None and below > n and self.step(state, ends):
                    path.append(ends)
                    return path
            while length:
                j = i + length
                if j < below and j not in dead:
                    ok = arcs.get(state << 20 | token)
                    if ok or ok is None and self.step(state, token):
                        path.append(token)
                        places.append(j)
                        i, state, below = j, target[token], n + 1
                        break
                length, token = self.shorter[token]
            else:
                dead.add(i)
                below = places.pop()
                path.pop()
                i, state = places[-1], target[path[-1]] if path else 0
        return path

    def decode(self, ids) -> list[str]:
        return [self.labels[i] for i in ids]


class WordEncoder(dict):
    """White-space chunk -> (ids, labels), each joined by single spaces; remembers chunks and words."""

    def __init__(self, path: str):
        super().__init__()
        import regex

        model = json.load(open(path, encoding="utf-8"))
        special = {t["content"]: t["id"] for t in model["added_tokens"]}
        vocab = {t: i for t, i in model["model"]["vocab"].items() if t not in special}
        self.automaton = MergeAutomaton(vocab, [tuple(m) for m in model["model"]["merges"]])
        self.automaton.labels |= {i: t for t, i in special.items()}
        self.special = special
        self.find_special = re.compile("(" + "|".join(map(re.escape, special)) + ")")
        # the pre-splitting pattern of this vocabulary, for chunks without white space: a fixed value
        self.split = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\p{L}\p{N}]+").findall
        self.seen = {b: c for c, b in byte_alphabet().items()}
        self.words: dict[str, list[int]] = {}
        self.old_chunks: dict[str, tuple[str, str]] = {}
        self.old_words: dict[str, list[int]] = {}
        self.path, self.library = path, None

    def _word(self, word: str) -> list[int]:
        found = self.words.get(word)
        if found is None:
            if len(self.words) > WORDS:
                self.old_words, self.words = self.words, {}
            found = self.old_words.get(word)
            if found is None:
                plain = word if word.isascii() and word.isalnum() else "".join(map(self.seen.__getitem__, word.encode()))
                found = self.automaton.encode(plain)
            self.words[word] = found
        return found

    def _library_words(self, chunk: str) -> list[str]:
        if self.library is None:
            from tokenizers import Tokenizer

            self.library = Tokenizer.from_file(self.path)
        return [w for w, _ in self.library.pre_tokenizer.pre_tokenize_str(self.library.normalizer.normalize_str(chunk))]

    def __missing__(self, chunk: str) -> tuple[str, str]:
        if len(self) > CHUNKS:  # what is still in use comes back from the older generation
            self.old_chunks = dict(self)
            self.clear()
        found = self.old_chunks.get(chunk)
        if found is not None:
            self[chunk] = found
            return found
        if max(chunk) > LATIN:  # libraries differ in the age of their character tables
            ids = [i for w in self._library_words(chunk) for i in self.automaton.encode(w)]
        else:
            plain = (chunk if chunk.isascii() else unicodedata.normalize("NFC", chunk)).lower()
            ids = [i for w in self.split(plain) for i in self._word(w)]
        self[chunk] = found = (" ".join(map(str, ids)), " ".join(self.automaton.decode(ids)))
        return found

    def encode(self, text: str | None) -> tuple[str, str]:
        """The ids of a whole text and its decoded form, as the tokenizers library gives them."""
        if not text:
            return "", ""
        if "<|" in text:
            pairs = []
            for part in self.find_special.split(text):
                pairs += [(str(self.special[part]), part)] if part in self.special else map(self.__getitem__, chunks(part))
        else:
            pairs = list(map(self.__getitem__, chunks(text)))
        return " ".join([p[0] for p in pairs]), " ".join([p[1] for p in pairs])


_UNLIKE = re.compile("[\x1c-\x1f]")
_SPACE = re.compile("[\t-\r \x85\xa0  -     　]+")


def chunks(text: str) -> list[str]:
    """Cuts at Unicode white space; str.split also cuts at four control characters, which are none."""
    return [c for c in _SPACE.split(text) if c] if _UNLIKE.search(text) else text.split()


_loaded: dict[str, WordEncoder] = {}


def encoder(path: str) -> WordEncoder:
    if path not in _loaded:
        _loaded[path] = WordEncoder(path)
    return _loaded[path]


def _run(path: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = encoder(path).encode
        for batch in batches:
            count, ids, decoded = [], [], []
            for text in batch.column(1).to_pylist():
                a, b = encode(text)
                count.append(a.count(" ") + 1 if a else 0)
                ids.append(hashlib.sha256(a.encode()).hexdigest())
                decoded.append(hashlib.sha256(b.encode()).hexdigest())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(count, pa.int64()), pa.array(ids, pa.string()), pa.array(decoded, pa.string())], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return run


def encode_texts(docs: DataFrame, tokenizer: str) -> DataFrame:
    """doc_id, ids array<int> of every whole text; null texts are empty."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = encoder(tokenizer).encode
        for batch in batches:
            ids = [[int(i) for i in encode(t)[0].split()] for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(ids, pa.list_(pa.int32()))], ["doc_id", "ids"])

    return bounded_batches(docs).select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, ids array<int>")


def decode_ids(encoded: DataFrame, tokenizer: str) -> DataFrame:
    """doc_id, text: the labels of the ids, joined by spaces (this vocabulary names no decoder)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        automaton = encoder(tokenizer).automaton
        for batch in batches:
            text = [" ".join(automaton.decode(x or [])) for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(text, pa.string())], ["doc_id", "text"])

    return encoded.select("doc_id", "ids").mapInArrow(run, "doc_id long, text string")


def round_trip_digests(docs: DataFrame, tokenizer: str) -> DataFrame:
    """Per row: doc_id, n_tokens, ids_sha256, decoded_sha256 of the whole text; one pass, no shuffle.

    Null and empty texts have no ids, and so the digests of the empty text. Rows are independent:
    repeated rows and null doc_ids come through as they are; extra columns are ignored.
    """
    return bounded_batches(docs).select(F.col("doc_id").cast("long"), "text").mapInArrow(_run(tokenizer), "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
