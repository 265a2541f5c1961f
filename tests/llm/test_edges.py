"""Nulls, empty and very long texts, ties, repeated rows, empty tables, clashing columns."""

import time

from blockbudget import _tokenizer_assets
import pytest
from cases import awkward, docs, empty, labels
from pyspark.sql import functions as F

from blockbudget.llm import bpe, extraction, jaccard, lattice_hash, lattice_lm, line_spread, packing, quality, toxicity, weighted_sampling

WORD, BYTE, PIECE = (_tokenizer_assets.path(n) for n in ("word_bpe_49k.json", "byte_bpe_50k.json", "piece_bpe_32k.model"))

RUNS = {
    "bpe": lambda s, d: bpe.round_trip_digests(d, WORD),
    "lattice_lm": lambda s, d: lattice_lm.score_documents(d, PIECE),
    "jaccard": lambda s, d: jaccard.near_duplicates(d),
    "keep_one": lambda s, d: jaccard.keep_one(d),
    "quality": lambda s, d: quality.score_quality(d, labels(s)),
    "keep_good": lambda s, d: quality.keep_good(d, labels(s), 0.0),
    "lines": lambda s, d: line_spread.drop_boilerplate(d, 2),
    "packing": lambda s, d: packing.pack(d, BYTE),
    "toxicity": lambda s, d: toxicity.score_toxicity(d, labels(s)),
    "drop_toxic": lambda s, d: toxicity.drop_toxic(d, labels(s), 1.1),
    "sampling": lambda s, d: weighted_sampling.fingerprints(d),
}


@pytest.mark.parametrize("name", sorted(RUNS))
def test_awkward_rows(spark, name):
    df = awkward(spark)
    out = RUNS[name](spark, df).collect()
    if name == "packing":
        assert len({(r["doc_id"]) for r in out}) == len({r["doc_id"] for r in df.collect()})
        assert sum(r["piece"] == 0 for r in out) == df.count()
    elif name == "keep_one":
        assert len(out) == df.count() - 2  # the two rows of doc 5 repeat doc 4
    else:
        assert len(out) == df.count()


@pytest.mark.parametrize("name", sorted(RUNS))
def test_empty_table(spark, name):
    assert RUNS[name](spark, empty(spark)).count() == 0


def test_empty_labels(spark):
    none = labels(spark).filter("doc_id < 0")
    df = awkward(spark)
    assert toxicity.score_toxicity(df, none).count() == quality.score_quality(df, none).count() == df.count()


def test_awkward_pages(spark):
    rows = [(1, "u", None), (2, None, ""), (3, "u", "plain text, no tags"), (4, "u", "<p>unclosed <b>bold &amp; more"), (None, "u", "<div class='x" + "a" * 100_000), (4, "u", "<script>var t = '</p>'"), (6, "u", "<" * 5_000 + "</article></p>" * 100)]
    df = spark.createDataFrame([(*r, 1, "t") for r in rows], "page_id long, url string, html string, n_chars int, text string")
    out = extraction.extract_text(df).collect()
    assert len(out) == len(rows) and all(r["n_chars"] == len(r["text"]) for r in out)
    assert extraction.extract_text(df.limit(0)).count() == 0


TRUNCATED = ["<div class='x" + "a" * n for n in (10, 40, 100_000)] + ["<b " * 40_000, "</a" * 40_000, '<a b="' * 30_000, "<a " + "= " * 40_000, "<b>" * 20_000 + "</i>" * 20_000, "<svg>" * 20_000, "<!--" * 30_000, "a <b and no end"]


@pytest.mark.parametrize("tail", range(len(TRUNCATED)))
def test_truncated_tags_take_linear_time(tail):
    forest, began = extraction.Forest(), time.perf_counter()
    forest.add("<p>kept text</p>" + TRUNCATED[tail])
    assert time.perf_counter() - began < 3 and forest.clean_texts()[2] == "kept text"
    assert "".join(forest.clean_texts()[3:]) == ("a" if tail == len(TRUNCATED) - 1 else "")


@pytest.mark.parametrize("page", ["<html><head><title>t</title><p>told here</p>", "<head><meta x><link y>told here", "<head><script>var a;</script><article><p>told here"])
def test_head_without_end(page):
    forest = extraction.Forest()
    forest.add(page)
    assert "".join(forest.clean_texts()) == "told here"


def test_clashing_columns_pass_through(spark):
    names = ["d", "_doc", "_gone", "n_lines", "N_REMOVED", "_toxicity", "_quality", "first", "line", "need", "y"]
    df = awkward(spark)
    for k, name in enumerate(names):
        df = df.withColumn(name, F.lit(f"mine {k}"))
    for run in (lambda: line_spread.drop_boilerplate(df), lambda: toxicity.drop_toxic(df, labels(spark), 1.1), lambda: quality.keep_good(df, labels(spark), 0.0)):
        out = run()
        assert out.columns[: len(df.columns)] == df.columns and not {"_gone_", "_toxicity_", "_quality_"} & set(out.columns)
        rows = out.collect()
        assert len(rows) == df.count() and all(r[n] == f"mine {k}" for r in rows for k, n in enumerate(names))
    assert line_spread.drop_boilerplate(df).columns[len(df.columns) :] == ["n_lines_", "n_removed_"]


def test_lines_of_long_texts(spark):
    """Texts of more lines than are held against their boilerplate at once."""
    common = [f"a line that all the sites hold, number {i}" for i in range(900)]
    rows = [(i, "\n".join(x for j, c in enumerate(common) for x in (f"own {i} {j}", c)), f"s{i}") for i in range(4)]
    out = {r["doc_id"]: r for r in line_spread.drop_boilerplate(docs(spark, rows)).collect()}
    assert out[0]["text"] == rows[0][1] and all(out[i]["text"] == "\n".join(f"own {i} {j}" for j in range(900)) and out[i]["n_removed"] == 900 for i in (1, 2, 3))


def test_awkward_vectors(spark):
    one = [1.0] + [0.0] * 7
    near = [1.0, 0.01] + [0.0] * 6
    rows = [(1, one), (2, [2.0] + [0.0] * 7), (3, near), (4, None), (5, [0.0] * 8), (6, [float("nan")] + [1.0] * 7), (7, [None] + [1.0] * 7), (8, [float("inf")] * 8), (9, [1.0] * 5), (10, [0.0, 1.0] + [0.0] * 6), (11, []), (12, one)]
    df = spark.createDataFrame([(*r, 0, 1) for r in rows], "vec_id long, embedding array<float>, label int, key long")
    out = {r["vec_id"]: (r["n_links"], r["component_id"], r["kept"]) for r in lattice_hash.near_vectors(df).collect()}
    assert out[1] == (3, 1, True) and out[2] == (3, 1, False) and out[3] == (3, 1, False) and out[12] == (3, 1, False)
    assert all(out[k] == (0, k, True) for k in (4, 5, 6, 7, 8, 9, 10, 11))
    assert lattice_hash.near_vectors(df.limit(0)).count() == 0
