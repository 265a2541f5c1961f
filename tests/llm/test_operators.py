"""Each operator against a plain model, a library, or held-out labels."""

import collections
import hashlib
import html
import itertools
import math
import random
import re
import zlib

import numpy as np
from blockbudget import _tokenizer_assets
import pyarrow as pa
import pytest
from compare import differences, duck
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from blockbudget.llm import bpe, lattice_lm, packing, toxicity
from blockbudget.llm.common import remainder_of, table
from blockbudget.llm.jaccard import bucket_keys, near_duplicates
from blockbudget.llm.parity import least_difference, parity_bits
from blockbudget.llm.queries import QUERIES
from blockbudget.llm.rtree import CountTree, count_vector
from blockbudget.llm.shingles import shingle_set
from blockbudget.llm.sql import ORACLES

WORD, BYTE, PIECE = (_tokenizer_assets.path(n) for n in ("word_bpe_49k.json", "byte_bpe_50k.json", "piece_bpe_32k.model"))


@pytest.fixture(scope="module")
def texts(spark, small):
    return dict(table(spark, small, "documents").select("doc_id", "text").rdd.map(tuple).collect())


def rows(spark, small, name):
    return QUERIES[name](spark, small).collect()


# 1


@pytest.fixture(scope="module")
def word_library():
    return Tokenizer.from_file(WORD)


def test_op1_equals_the_library(spark, small, texts, word_library):
    for r in rows(spark, small, "op1_bpe_round_trip"):
        ids = word_library.encode(texts[r["doc_id"]], add_special_tokens=False).ids
        assert r["n_tokens"] == len(ids)
        assert r["ids_sha256"] == hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest()
        assert r["decoded_sha256"] == hashlib.sha256(word_library.decode(ids, skip_special_tokens=False).encode()).hexdigest()


@settings(max_examples=300, deadline=None)
@given(st.text(alphabet=st.sampled_from("abcdehinorst' .,!1é\n\xa0Σ日<|>"), max_size=40))
def test_op1_any_text(text):
    library = Tokenizer.from_file(WORD) if not hasattr(test_op1_any_text, "lib") else test_op1_any_text.lib
    test_op1_any_text.lib = library
    ids = library.encode(text, add_special_tokens=False).ids
    assert bpe.encoder(WORD).encode(text) == (" ".join(map(str, ids)), library.decode(ids, skip_special_tokens=False))


def test_op1_special_tokens_and_round_trip(spark):
    text = "Hello <|endoftext|> there<|startoftext|>"
    ids = Tokenizer.from_file(WORD).encode(text, add_special_tokens=False).ids
    df = spark.createDataFrame([(1, text)], "doc_id long, text string")
    encoded = bpe.encode_texts(df, WORD)
    assert encoded.first()["ids"] == ids
    assert bpe.decode_ids(encoded, WORD).first()["text"] == Tokenizer.from_file(WORD).decode(ids, skip_special_tokens=False)


def test_op1_automaton_against_merging():
    """A small vocabulary, by merging pairs in rank order."""
    merges = [("a", "b"), ("b", "b"), ("ab", "a"), ("b", "a"), ("aba", "b"), ("ab", "b"), ("a", "a"), ("bb", "b")]
    base = ["a", "b", "a</w>", "b</w>"]
    merges += [("a", "b</w>"), ("ab", "a</w>"), ("b", "a</w>")]
    vocab = {t: i for i, t in enumerate(base + [u + v for u, v in merges])}
    automaton = bpe.MergeAutomaton(vocab, merges)
    rank = {m: i for i, m in enumerate(merges)}
    for n in range(1, 10):
        for word in map("".join, itertools.product("ab", repeat=n)):
            parts = [*word[:-1], word[-1] + "</w>"]
            while pairs := [(rank[p], i) for i, p in enumerate(zip(parts, parts[1:])) if p in rank]:
                _, i = min(pairs)
                parts[i : i + 2] = ["".join(parts[i : i + 2])]
            assert automaton.decode(automaton.encode(word)) == parts


# 2


def test_op2_contract(spark, small, texts):
    count = collections.Counter()
    for i, t in texts.items():
        if remainder_of(i, 5) != 1:
            count.update(t.encode().lower().split())
            count["end"] += 1
    n, v = sum(count.values()), len(count)
    got = rows(spark, small, "op2_lattice_scores")
    assert len(got) == len(texts)
    for r in got:
        tokens = [*texts[r["doc_id"]].encode().lower().split(), "end"]
        base = sum(math.log10((count[w] + 0.5) / (n + 0.5 * (v + 1))) for w in tokens)
        assert r["held_out"] == (remainder_of(r["doc_id"], 5) == 1)
        assert (r["n_tokens"], r["n_known"], r["train_tokens"]) == (len(tokens), sum(count[w] > 0 for w in tokens), n)
        assert r["base_score"] == pytest.approx(base) and r["score"] < 0


def test_op2_end_has_its_counted_share(spark):
    """An empty text is one end token, whose probability leaves out the new words' mass."""
    texts = ["one two two three", "one four", None, "five six one", "", "two one", "seven", None, "one two"]
    rows = [(i, t, "en" if i % 2 else "de") for i, t in enumerate(texts)]
    rows += [(next(i for i in range(100, 200) if remainder_of(i, 5) == 1), "", "en")]
    got = lattice_lm.score_documents(spark.createDataFrame(rows, "doc_id long, text string, lang string"), PIECE).collect()
    learned = [(t or "", lang) for i, t, lang in rows if remainder_of(i, 5) != 1]

    def of_end(some):
        count = collections.Counter(w for t in some for w in [*t.split(), "end"])
        n, once = sum(count.values()), sum(c == 1 for c in count.values())
        return (1 - (once + 1) / (n + 2)) * len(some) / n

    by = {x: [t for t, lang in learned if lang == x] for x in ("de", "en")}
    p = lattice_lm.POOLED * of_end([t for t, _ in learned]) + sum((1 - lattice_lm.POOLED) * len(some) / len(learned) * of_end(some) for some in by.values())
    empties = [r["score"] for r in got if r["n_tokens"] == 1]
    assert len(empties) == 4 and empties == pytest.approx([math.log10(p)] * 4)
    alone = lattice_lm.score_documents(spark.createDataFrame(rows[-1:], "doc_id long, text string, lang string"), PIECE).first()
    assert alone["held_out"] and alone["score"] == pytest.approx(math.log10(0.5))


def test_op2_lattice_sums_all_segmentations():
    lattice = lattice_lm.Lattice(PIECE)

    def total(text):
        if not text:
            return 1.0
        ways = 0.0
        for k in range(1, len(text) + 1):
            if text[:k] in lattice.scores:
                ways += math.exp(lattice.scores[text[:k]]) * total(text[k:])
        if text[0] not in lattice.scores:
            ways += math.exp(sum(lattice.bytes[b] for b in text[0].encode())) * total(text[1:])
        return ways

    for word in ("the", "thntble", "é日", "a,b!"):
        assert lattice.log_probability(word.encode()) == pytest.approx(math.log(total("▁" + word)) + lattice.stop)


def test_op2_document_scores(spark, monkeypatch):
    """Every score from its definition: word arcs and piece paths of each component, components weighed by their documents."""
    monkeypatch.setattr(lattice_lm, "LANGUAGES", 2)
    words = ["sun", "moon", "rain", "thntble", "é日", "q" * 200]
    rng = random.Random(2)
    rows = [(i, " ".join(rng.choice(words[: 4 + i % 3]) for _ in range(rng.randint(0, 6))), "en" if i % 3 else "de") for i in range(30)]
    held = next(i for i in range(1000, 1100) if remainder_of(i, 5) == 1)
    df = spark.createDataFrame([*rows, (held, "unseen " + "z" * 150, None)], "doc_id long, text string, lang string")
    got = {r["doc_id"]: r["score"] for r in lattice_lm.score_documents(df, PIECE).collect()}
    learned = [(t.encode().split(), lang) for i, t, lang in df.collect() if remainder_of(i, 5) != 1]
    model = lattice_lm.Lattice(PIECE)
    pieces = model.segment_counts(sorted({w.decode() for ws, _ in learned for w in ws}))
    lattice = lattice_lm.Lattice(PIECE, pieces)
    tops = [k for k, _ in sorted(collections.Counter(x for _, x in learned if x).items(), key=lambda x: (-x[1], x[0]))[:2]]
    groups = [[ws for ws, lang in learned if lang == x] for x in tops] + [[ws for ws, _ in learned]]
    prior = [0.9 * len(g) / sum(map(len, groups[:-1])) for g in groups[:-1]] + [0.1]

    def chance(ws, group):
        count = collections.Counter(w for d in group for w in [*d, "end"])
        n = sum(count.values())
        new = (sum(c == 1 for c in count.values()) + 1) / (n + 2)
        total = math.log((1 - new) * count["end"] / n)
        for w in ws:
            paths = math.log(new) + lattice.log_probability(w)
            arc = math.log((1 - new) * count[w] / n) if count[w] else -math.inf
            total += np.logaddexp(paths, arc)
        return total

    for i, t, _ in df.collect():
        want = np.logaddexp.reduce([math.log(p) + chance(t.encode().split(), g) for p, g in zip(prior, groups)]) / math.log(10)
        assert got[i] == pytest.approx(want, rel=1e-9)
    assert got[held] < -150  # a long unseen word is as unlikely as its pieces


# 3


def brute_components(texts, percent=80):
    sets = {i: set(shingle_set((t or "").encode()).tolist()) for i, t in texts.items()}
    by = collections.defaultdict(list)
    for i, s in sets.items():
        for h in s:
            by[h].append(i)
    common = collections.Counter(p for ids in by.values() for p in itertools.combinations(sorted(ids), 2))
    root = {i: i for i in texts}

    def find(a):
        while root[a] != a:
            a = root[a]
        return a

    for (a, b), c in common.items():
        if 100 * c >= percent * (len(sets[a]) + len(sets[b]) - c):
            x, y = sorted((find(a), find(b)))
            root[y] = x
    return {i: (len(sets[i]), find(i)) for i in texts}


def test_op3_equals_brute_force(spark, small, texts):
    assert {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in rows(spark, small, "op3_shingle_join")} == brute_components(texts)


def test_op3_near_copies_around_the_threshold(spark):
    rng = random.Random(4)
    words = [f"w{i}" for i in range(400)]
    made, k = {}, 0
    for base in range(12):
        text = [rng.choice(words) for _ in range(rng.choice([6, 9, 14, 30, 70, 150]))]
        for _ in range(25):
            copy = list(text)
            for _ in range(rng.randint(0, max(1, len(copy) // 30))):
                copy[rng.randrange(len(copy))] = rng.choice(words)
            made[k] = " ".join(copy)
            k += 1
    df = spark.createDataFrame(list(made.items()), "doc_id long, text string")
    assert {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in near_duplicates(df).collect()} == brute_components(made)


def test_op3_large_clusters_in_blocks(spark, monkeypatch):
    from blockbudget.llm import jaccard

    monkeypatch.setattr(jaccard, "CLUSTER", 12)
    rng = random.Random(8)
    text = [f"w{i}" for i in range(80)]
    made = {}
    for k in range(70):
        copy = list(text)
        for _ in range(k % 3):
            copy[rng.randrange(80)] = f"x{rng.randrange(40)}"
        made[k] = " ".join(copy)
    df = spark.createDataFrame(list(made.items()), "doc_id long, text string")
    assert {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in near_duplicates(df).collect()} == brute_components(made)


@settings(max_examples=300, deadline=None)
@given(st.integers(1, 400), st.integers(0, 60), st.integers(0, 60), st.integers(0, 10_000))
def test_op3_similar_sets_share_a_key(n, less, more, seed):
    rng = np.random.default_rng(seed)
    pool = rng.integers(0, 1 << 63, n + more, dtype=np.uint64)
    a, b = np.unique(pool[: n]), np.unique(np.r_[pool[min(less, n - 1) : n], pool[n:]])
    both = len(np.intersect1d(a, b))
    if both * 100 >= 80 * (len(a) + len(b) - both):
        assert len(np.intersect1d(bucket_keys(a), bucket_keys(b)))


@settings(max_examples=200, deadline=None)
@given(st.integers(1, 3000), st.integers(0, 900), st.integers(0, 900), st.integers(0, 10_000))
def test_op3_parity_maps_never_overstate_a_difference(n, less, more, seed):
    rng = np.random.default_rng(seed)
    pool = np.unique(rng.integers(0, 1 << 63, n + more, dtype=np.uint64))
    a, b = pool[: max(1, len(pool) - more)], pool[min(less, len(pool) - 1) :]
    apart = least_difference(parity_bits(a), parity_bits(b))
    assert apart == least_difference(parity_bits(b), parity_bits(a)) <= len(np.setxor1d(a, b))
    assert least_difference(parity_bits(a), parity_bits(a)) == 0


def test_op3_unlike_long_texts_move_no_sets(spark, monkeypatch):
    from blockbudget.llm import jaccard

    rng, moved, sets = random.Random(6), [], jaccard._sets
    shared = [f"s{i}" for i in range(400)]
    made = {k: " ".join(shared + [f"w{rng.randrange(10**6)}" for _ in range(6000)]) for k in range(12)}
    made[12] = made[3] + " more"

    def counted(ids, classes, docs):
        moved.append(ids.count())
        return sets(ids, classes, docs)

    monkeypatch.setattr(jaccard, "_sets", counted)
    df = spark.createDataFrame(list(made.items()), "doc_id long, text string")
    assert {r["doc_id"]: r["component_id"] for r in near_duplicates(df).collect()} == {k: 3 if k == 12 else k for k in made}
    assert sum(moved) == 2


def _jobs(spark):
    return int(spark.sparkContext._jsc.sc().dagScheduler().nextJobId())


@pytest.mark.parametrize("links_a_task", [1_000_000, 0])
def test_components_equal_union_find(spark, monkeypatch, links_a_task):
    """In one task, and by forests and rounds of stars: paths against the order of ids, stars, rings, repeated and self links."""
    from blockbudget.llm import components as module

    monkeypatch.setattr(module, "LINKS", links_a_task)
    rng = random.Random(3)
    links = [(i, i + 1) for i in range(100, 140)] + [(200 - i, 199 - i) for i in range(30)] + [(500, 500 + i) for i in range(40)] + [(600, 601), (601, 602), (602, 600), (7, 7), (600, 601)]
    links += [(rng.randrange(1000, 1400), rng.randrange(1000, 1400)) for _ in range(150)]
    links += [(-5, 3), (3, 1 << 60)]
    rng.shuffle(links)
    root = {}

    def find(x):
        root.setdefault(x, x)
        while root[x] != x:
            x = root[x]
        return x

    for a, b in links:
        if a != b:
            x, y = sorted((find(a), find(b)))
            root[y] = x
    df = spark.createDataFrame(links, "a long, b long").repartition(7)
    found = module.components(df).collect()
    assert {r["node"]: r["component"] for r in found} == {x: find(x) for x in root}
    assert len(found) == len(root)
    assert module.components(df.filter("a = 7")).count() == 0


def test_components_of_a_small_table_take_few_jobs(spark):
    """Rounds of stars took 68 jobs for this path; each leaves a thread and a plan in the driver for a while."""
    from blockbudget.llm.components import components

    df = spark.createDataFrame([(i, i + 1) for i in range(64)], "a long, b long").repartition(8)
    before = _jobs(spark)
    assert {r["component"] for r in components(df).collect()} == {0}
    assert _jobs(spark) - before <= 8


def test_op3_near_copies_meet_few_pivots():
    from blockbudget.llm import jaccard

    # 300 near copies that share 90 keys, all but a few each
    rng = np.random.default_rng(5)
    rows = sorted((int(k), int(i)) for i in rng.integers(-(1 << 62), 1 << 62, 300) for k in rng.permutation(90)[:85])
    batch = pa.RecordBatch.from_arrays([pa.array([r[j] for r in rows], pa.int64()) for j in (0, 1)], ["key", "id"])
    stars = {(r["id"], r["pivot"]) for b in jaccard._shared_keys(iter([batch])) for r in b.to_pylist() if r["id"] != r["pivot"]}
    assert len({i for i, _ in stars}) >= 299
    assert len(stars) <= 300 * 3 * jaccard.PIVOTS


def test_op3_sets_are_those_of_their_own_texts(spark):
    from blockbudget.llm import jaccard

    # one doc_id with two texts, the first of them twice
    texts = [" ".join(f"{c}{i}" for i in range(40)) for c in "ab"]
    digests = [jaccard._digest(jaccard.shingle_set(t.encode())) for t in texts]
    classes = spark.createDataFrame([(d, 1, 36) for d in digests], "id long, rep long, n long")
    docs = spark.createDataFrame([(1, t) for t in (*texts, texts[0])], "doc_id long, text string").coalesce(1)
    ids = spark.createDataFrame([(7, 0, digests[0]), (7, 3, digests[0]), (8, 0, digests[1])], "cluster long, block int, id long")
    rows = jaccard._sets(ids, classes, docs).collect()
    assert sorted((r["cluster"], r["block"], r["a"]) for r in rows) == [(7, 0, digests[0]), (7, 3, digests[0]), (8, 0, digests[1])]
    assert all(jaccard._digest(np.array(r["elements"])) == r["a"] for r in rows)


def test_op3_tree_finds_what_a_scan_finds():
    rng = np.random.default_rng(3)
    sets = [np.unique(rng.integers(0, 1 << 63, rng.integers(5, 90), dtype=np.uint64)) for _ in range(300)]
    sets += [np.unique(np.r_[s[: len(s) - 1], rng.integers(0, 1 << 63, 1, dtype=np.uint64)]) for s in sets[:100]]
    points = np.array([np.minimum(count_vector(s), 255) for s in sets], np.uint8)
    sizes = np.array([len(s) for s in sets])
    tree = CountTree(points, sizes)
    for i in range(0, 400, 7):
        bound = np.minimum(np.minimum(points, points[i]).sum(1, dtype=int), np.minimum(sizes, sizes[i]))
        want = set(np.flatnonzero((bound * 180 >= 80 * (sizes + sizes[i])) & (np.minimum(sizes, sizes[i]) * 100 >= 80 * np.maximum(sizes, sizes[i]))))
        assert set(tree.search(points[i], int(sizes[i]), 80)) == want


# 4 and 8


@pytest.mark.parametrize("name, label, least", [("op4_quality", "quality", 0.95), ("op8_toxicity", "toxic", 0.9)])
def test_held_out_accuracy(spark, name, label, least):
    d = "/root/testdata/sf0.1"
    y = {r["doc_id"]: r[label] for r in table(spark, d, "labels").collect()}
    got = QUERIES[name](spark, d).collect()
    assert len(got) == table(spark, d, "documents").count()
    held = [(r["predicted"], y[r["doc_id"]]) for r in got if r["held_out"] and r["doc_id"] in y]
    assert all(0 <= r["score"] <= 1 and r["held_out"] == (remainder_of(r["doc_id"], 4) == 2) for r in got)
    hit = sum(p == 1 and q == 1 for p, q in held)
    f1 = 2 * hit / (sum(p for p, _ in held) + sum(q for _, q in held))
    assert f1 > least


def test_op4_scores_by_hand():
    """Attention, passage by passage and unit by unit."""
    from blockbudget.llm.quality import FEATURES, GATES, HIDDEN, AttentionModel

    rng = np.random.default_rng(1)
    bags = [rng.normal(size=(k, FEATURES)) for k in (1, 4, 9)]
    model = AttentionModel()
    assert list(model.score(np.concatenate(bags), np.array([0, 1, 5, 14]))) == [0.5] * 3
    model.fit(bags * 10, np.array([1.0, 0.0, 1.0] * 10), epochs=2)
    p = model.p
    got = model.score(np.concatenate(bags), np.array([0, 1, 5, 14]))
    for bag, score in zip(bags, got):
        codes, raw = [], []
        for x in (bag - model.mean) / model.scale:
            h = [max(0.0, sum(x[f] * p["w"][f, k] for f in range(FEATURES)) + p["b"][k]) for k in range(HIDDEN)]
            t = [math.tanh(sum(h[k] * p["v"][k, g] for k in range(HIDDEN))) for g in range(GATES)]
            u = [1 / (1 + math.exp(-sum(h[k] * p["u"][k, g] for k in range(HIDDEN)))) for g in range(GATES)]
            codes.append(h)
            raw.append(math.exp(sum(a * b * c for a, b, c in zip(t, u, p["a"]))))
        z = [sum(r * h[k] for r, h in zip(raw, codes)) / sum(raw) for k in range(HIDDEN)]
        assert score == pytest.approx(1 / (1 + math.exp(-sum(a * b for a, b in zip(z, p["c"])) - p["d"])))


def test_op8_scores_by_hand():
    """Interactions, pair by pair."""
    from blockbudget.llm.toxicity import SHARED, FactorizationMachine, TermMemo, terms_of

    place = {t: i for i, t in enumerate(terms_of("awful group"))}
    memo = TermMemo(place)
    bags = [memo.of(t) for t in ("Awful GROUP of things", "", "awful, awful!", "none of these")]
    assert len(bags[3]) == 3 and all(len(place) <= i < len(place) + SHARED for i in bags[3])  # no word is left out
    machine = FactorizationMachine(len(place) + SHARED)
    rng = np.random.default_rng(4)
    machine.bias, machine.w, machine.v = -0.5, rng.normal(size=machine.w.shape), rng.normal(size=machine.v.shape)
    flat = np.array([i for b in bags for i in b])
    got = machine.logits(flat, np.r_[0, np.cumsum([len(b) for b in bags])])
    for bag, z in zip(bags, got):
        pairs = sum(float(machine.v[i] @ machine.v[j]) for i, j in itertools.combinations(bag, 2))
        assert z == pytest.approx(machine.bias + sum(machine.w[i] for i in bag) + pairs)


# 5


def test_op5_twin(spark, small):
    assert not differences(spark, duck(small), "op5_line_spread", QUERIES["op5_line_spread"], ORACLES["op5_line_spread"], small)


def brute_lines(rows, need):
    """Text by doc_id when each line on need(line) sites or more stays in its least document only."""
    on = collections.defaultdict(list)
    for i, text, source in rows:
        for x in set(text.split("\n")):
            on[x].append((i, source))
    goes = {x: min(at)[0] for x, at in on.items() if x.strip() and len({s for _, s in at}) >= need(x)}
    return {i: "\n".join(x for x in text.split("\n") if goes.get(x, i) == i) for i, text, _ in rows}


def test_op5_passages_on_few_sites(spark, small):
    """Passages of 60 words, one of them mostly from a source that holds a third of the rows, go from all documents but one."""
    import corpus_pipeline

    passage = {k: " ".join(f"{k}{i}" for i in range(60)) for k in ("two", "three", "hot")}
    rows = []
    for i in range(60):
        source = "s0" if i % 3 == 0 else f"s{i % 20}"
        text = [f"own line of document {i}"]
        text += [passage["two"]] * (i in (1, 2)) + [passage["three"]] * (i in (4, 5, 7)) + [passage["hot"]] * (i < 21 and i not in (1, 2, 4, 5, 7))
        text += ["Four."] * (i in (1, 2, 4, 5)) + ["Five."] * (i in (1, 2, 4, 5, 7))
        rows.append((i, "\n".join(text), source))
    sites = {s for _, t, s in rows if passage["hot"] in t}
    assert 3 <= len(sites) < 10
    docs = spark.createDataFrame([(i, t, "en", s, len(t)) for i, t, s in rows], "doc_id long, text string, lang string, source string, n_chars long")
    got = {r["doc_id"]: r["text"] for r in corpus_pipeline._lines(spark, docs, small).collect()}
    assert got == brute_lines(rows, lambda x: 3 if len(x) >= 25 else 5)
    count = {k: sum(p in t for t in got.values()) for k, p in passage.items()}
    assert count == {"two": 2, "three": 1, "hot": 1}
    assert sum("Four." in t for t in got.values()) == 4 and sum("Five." in t for t in got.values()) == 1


def test_op5_equals_brute_force(spark, small):
    given_rows = [tuple(r) for r in table(spark, small, "documents").selectExpr("doc_id", "text", "coalesce(source, '')").collect()]
    got = {r["doc_id"]: r["text"] for r in rows(spark, small, "op5_line_spread")}
    assert got == brute_lines(given_rows, lambda x: 3 if len(x.strip(" ")) >= 25 else 5)


# 6


def test_op6_links(spark):
    rng = np.random.default_rng(5)
    x = rng.normal(size=(400, 64))
    x[200:300] = x[0] + rng.normal(size=(100, 64)) * rng.choice([0.05, 0.15, 0.2], (100, 1))
    x[300:400] = x[100:200] + rng.normal(size=(100, 64)) * 0.2
    df = spark.createDataFrame([(i, [float(c) for c in v]) for i, v in enumerate(x)], "vec_id long, embedding array<double>")
    from blockbudget.llm.lattice_hash import near_vectors

    got = {r["vec_id"]: r["n_links"] for r in near_vectors(df).collect()}
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    links = (u @ u.T >= 0.95).sum(1) - 1
    found = np.array([got[i] for i in range(400)])
    assert (found <= links).all() and found.sum() >= 0.98 * links.sum()


def test_op6_large_cells_in_blocks(spark, monkeypatch):
    from blockbudget.llm import lattice_hash

    rng = np.random.default_rng(9)
    x = np.concatenate([rng.normal(size=(1, 16)) + rng.normal(size=(120, 16)) * 0.12, rng.normal(size=(80, 16))])
    df = spark.createDataFrame([(i, [float(c) for c in v]) for i, v in enumerate(x)], "vec_id long, embedding array<double>")
    whole = {tuple(r) for r in lattice_hash.near_vectors(df).collect()}
    monkeypatch.setattr(lattice_hash, "BLOCK", 7)
    assert {tuple(r) for r in lattice_hash.near_vectors(df).collect()} == whole
    assert max(r[1] for r in whole) > 20


# 7


def test_op7_packs_all(spark, small, texts):
    library = Tokenizer.from_file(BYTE)
    got = rows(spark, small, "op7_best_fit_packing")
    pieces, bins = collections.defaultdict(list), collections.defaultdict(list)
    for r in got:
        pieces[r["doc_id"]].append(r)
        bins[r["sequence_id"]].append(r)
    total = 0
    for i, t in texts.items():
        ids = np.array([*library.encode(t, add_special_tokens=False).ids, 2], "<u4")
        at = 0
        for r in sorted(pieces[i], key=lambda r: r["piece"]):
            assert r["start"] == at and r["ids_crc32"] == zlib.crc32(ids[at : at + r["length"]].tobytes())
            assert r["length"] == 1024 or r["piece"] == 0
            at += r["length"]
        assert at == len(ids)
        total += at
    for b in bins.values():
        at = 0
        for r in sorted(b, key=lambda r: r["offset"]):
            assert r["offset"] == at
            at += r["length"]
        assert at <= 1024
    assert len(bins) <= 1.05 * total / 1024 + 1


def test_op7_bins_stay_bounded():
    fit = packing.BestFit(100, 8)
    rng = random.Random(1)
    for _ in range(2000):
        fit.place(rng.randint(1, 100))
        assert fit.open <= 8 and sum(map(len, fit.free)) == fit.open
    assert packing.cut(2500, 1024) == [(0, 452), (452, 1024), (1476, 1024)]
    assert packing.cut(1024, 1024) == [(0, 1024)] and packing.cut(1, 1024) == [(0, 1)]


# 9


def test_op9_articles(spark, small):
    pages = {r["page_id"]: r["html"] for r in table(spark, small, "pages").collect()}
    got = rows(spark, small, "op9_main_text")
    right = 0
    for r in got:
        body = re.search(r"<article>(.*?)</article>", pages[r["page_id"]], re.S).group(1)
        body = re.sub(r"<[^>]*>", "", re.sub(r"</?(p|h1|br)>", " ", body))
        right += r["text"] == " ".join(html.unescape(body).split())
    assert right >= 0.98 * len(got)


def test_op9_made_up_pages():
    from blockbudget.llm.extraction import extract_batch
    from blockbudget.llm.page_model import _Maker, train

    shared = []
    for seed in range(60):
        page = _Maker(random.Random(10_000 + seed)).page()
        text = extract_batch([page], train())[0]
        marks = page.count("\x01")
        shared.append(text.count("\x01") / max(marks, 1))
    assert sum(shared) / len(shared) > 0.93


def test_op9_no_contradictions():
    from blockbudget.llm.extraction import Forest

    forest = Forest()
    forest.add("<div><p>a</p><section><p>b</p><p>c</p></section></div>")
    a = forest.arrays()
    kept = forest.decode(np.random.default_rng(0).normal(size=len(a["parent"])) * 3, a)
    assert all(kept[p] for p, k in zip(a["parent"], kept) if k and p >= 0)


# 10


def test_op8_bags_are_pieces_of_the_column():
    lists = pa.chunked_array([pa.array([[3, 1], [], [7]], pa.list_(pa.int32())), pa.array([[9], [8, 8]], pa.list_(pa.int32())).slice(1)])
    bags = toxicity.bags_of(lists)
    assert [b.tolist() for b in bags] == lists.to_pylist() and all(b.base is not None for b in bags)


def test_op8_encodes_a_row_for_its_own_label_alone(spark, small, monkeypatch):
    seen, bounded = [], toxicity.bounded_sample

    def sampled(rows, most):
        plan = rows._jdf.queryExecution().optimizedPlan().toString()
        seen.append(re.search(r"\(y#\d+ = [01]\)", plan) is not None and plan.index("MapInArrow") < plan.index("(y#"))
        return bounded(rows, most)

    monkeypatch.setattr(toxicity, "bounded_sample", sampled)
    toxicity.fit_toxicity(table(spark, small, "documents"), table(spark, small, "labels"))
    assert seen == [True, True]


def test_op10_likeness_is_generalised_jaccard(spark, small, texts):
    got = {r["doc_id"]: r for r in rows(spark, small, "op10_weighted_sampling")}
    order = sorted(texts, reverse=True)
    error = []
    for i, nxt in zip(order, order[1:] + order[:1]):
        t, n = texts[i], texts[nxt]
        half = len(t) // 2
        edited = t[: len(t) - half] + n[:half]
        r = got[i]
        assert r["n_chars"] == len(t) and r["edited_sha256"] == hashlib.sha256(edited.encode()).hexdigest()
        a, b = (collections.Counter(x.lower().split()) for x in (t, edited))
        error.append(r["near_edited"] - sum((a & b).values()) / sum((a | b).values()))
    assert abs(np.mean(error)) < 0.03 and np.std(error) < 0.15
    prints = {texts[i]: got[i]["fingerprint"] for i in order}
    assert all(got[i]["fingerprint"] == prints[texts[i]] for i in order)


def test_op10_error_of_a_row(spark, small, texts):
    got = {r["doc_id"]: r for r in rows(spark, small, "op10_weighted_sampling")}
    order = sorted(texts, reverse=True)
    error = []
    for i, nxt in zip(order, order[1:] + order[:1]):
        half = len(texts[i]) // 2
        a, b = (collections.Counter(x.lower().split()) for x in (texts[i], texts[i][: len(texts[i]) - half] + texts[nxt][:half]))
        error.append(got[i]["near_edited"] - sum((a & b).values()) / sum((a | b).values()))
    assert np.std(error) < 0.068 and np.mean(np.abs(error)) < 0.055
    assert {len(r["fingerprint"]) for r in got.values()} <= {0, 64 * 8}


def test_op10_fingerprints_by_hand(spark, small, texts):
    """Each sample from its definition: draws from the term's hash, the least value over all terms."""
    import struct

    import xxhash

    from blockbudget.llm.weighted_sampling import SAMPLES

    def signed(x):
        return x - (1 << 64) if x >> 63 else x

    def chain(h, k):
        return xxhash.xxh64_intdigest(struct.pack("<i", k), xxhash.xxh64_intdigest(struct.pack("<q", h), 42))

    got = {r["doc_id"]: r["fingerprint"] for r in rows(spark, small, "op10_weighted_sampling")}
    same = total = 0
    for i in sorted(texts, key=lambda i: len(texts[i]))[20:50]:
        count = collections.Counter(texts[i].lower().split())
        printed = ""
        for k in range(SAMPLES):
            values = []
            for word, n in count.items():
                h = signed(xxhash.xxh64_intdigest(word.encode(), 42))
                one, two = chain(h, 2 * k), chain(h, 2 * k + 1)
                r = -math.log(((one >> 32) + 0.5) * 2.0**-32 * (((one & 0xFFFFFFFF) + 0.5) * 2.0**-32))
                c = math.log(-math.log(((two >> 40) + 0.5) * 2.0**-24 * (((two >> 16 & 0xFFFFFF) + 0.5) * 2.0**-24)))
                t = math.floor(math.log(n) / r + ((two & 0xFFFF) + 0.5) * 2.0**-16)
                values.append(c - r * (t - ((two & 0xFFFF) + 0.5) * 2.0**-16) - r)
            printed += f"{xxhash.xxh64_intdigest(struct.pack('<d', min(values)), 42) & 0xFFFFFFFF:08x}"
        same += sum(printed[8 * k : 8 * k + 8] == got[i][8 * k : 8 * k + 8] for k in range(SAMPLES))
        total += SAMPLES
    assert same >= 0.9 * total  # logarithms may differ in the last bit between the two machines


def test_op10_many_ranges(spark, small, monkeypatch):
    """Ranges within ranges, null ids dealt by text: the same rows as in one range."""
    from pyspark.sql import functions as F

    from blockbudget.llm import weighted_sampling

    docs = table(spark, small, "documents").withColumn("doc_id", F.when(F.col("doc_id") % 5 != 0, F.col("doc_id") * F.col("doc_id")))
    whole = sorted(map(str, weighted_sampling.fingerprints(docs).collect()))
    for name, value in (("RANGE_ROWS", 3), ("QUANTILES", 7), ("GROUP", 4)):
        monkeypatch.setattr(weighted_sampling, name, value)
    assert sorted(map(str, weighted_sampling.fingerprints(docs).collect())) == whole


def test_op10_is_native(spark, small):
    plan = QUERIES["op10_weighted_sampling"](spark, small)._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Arrow|Pandas", plan)


# pipeline


def test_pipeline_stages(spark, small):
    import corpus_pipeline

    from blockbudget.llm.common import settle

    docs = table(spark, small, "documents")
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["toxicity", "quality", "line_dedup", "ngram_jaccard_join", "best_fit_packing"]
    sizes, columns = [docs.count()], docs.columns
    for name, stage in corpus_pipeline.STAGES[:-1]:
        before, docs = docs, settle(stage(spark, docs, small), name)
        assert docs.columns == columns and docs.schema == before.schema or docs.dtypes == before.dtypes
        sizes.append(docs.count())
        if name == "ngram_jaccard_join":
            given_texts = dict(before.select("doc_id", "text").rdd.map(tuple).collect())
            want = {c for _, c in brute_components(given_texts).values()}
            assert {r["doc_id"] for r in docs.collect()} == want
    assert sizes == sorted(sizes, reverse=True) and sizes[1] < sizes[0] and sizes[3] == sizes[2]
    assert corpus_pipeline.STAGES[-1][1](spark, docs, small).select("doc_id").distinct().count() == sizes[-1]


def test_op3_open_buckets_by_hand_and_by_aggregation(spark, monkeypatch):
    import pyarrow as pa

    from blockbudget.llm import jaccard

    rows = [(1, 10, 5), (1, 11, 5), (2, 10, 5), (2, 12, 6), (2, 13, 5), *((3, k, k % 3) for k in range(40)), (4, 1, 1), (4, 2, 2)]
    batches = [pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows[lo : lo + 6]], pa.int64()) for i in range(3)], ["key", "id", "comp"]) for lo in range(0, len(rows), 6)]
    whole = [r for b in jaccard._open_buckets(iter(batches)) for r in b.to_pylist()]
    assert {(r["key"], r["id"]) for r in whole} == {(k, i) for k, i, _ in rows if k != 1}
    assert sum(r["asks"] for r in whole if r["key"] == 2) == 1
    monkeypatch.setattr(jaccard, "_CARRY", 8)
    cut = [r for b in jaccard._open_buckets(iter(batches)) for r in b.to_pylist()]
    hot = [r for r in cut if r["blocks"] < 0]
    assert {r["id"] for r in hot} == set(range(40)) and all(r["key"] == 3 for r in hot)
    df = spark.createDataFrame([(r["key"], r["id"], r["comp"]) for r in hot], "key long, id long, comp long")
    assert jaccard._counted(df).filter("asks").count() == 40 - 14
