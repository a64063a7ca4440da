"""Nulls, empty and long texts, repeated rows, empty tables and clashing columns, for every operator and stage."""

import pytest
from pyspark.sql import functions as F

from linsketch.llm import decontamination, language_id, lm_scoring, ngram_jaccard, pii, sentencepiece_codec, substring_dedup, token_counts, topk_search, toxicity
from linsketch.llm.common import crc_mod
from linsketch.llm.token_counts import vocabulary_path

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, score double, component_id long, at int, _made string, held_out string, row int"
LONG = " ".join(f"word{i}" for i in range(30_000))
TEXTS = [(1, None), (2, ""), (3, " \t\n"), (4, "one two"), (4, "one two"), (None, "x y z you idiot clown"), (6, LONG), (7, LONG), (8, "a" * 50_000), (9, "mail me at a.b@c.org or 4111 1111 1111 1111"), (10, "é ü 漢字 ▁ \x00 end"), (11, "you are an idiot and a clown"), (12, "you are so nice and kind")]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame([(i, t, "en", None, None, 0.5, 1, 2, "x", "y", 3) for i, t in TEXTS], SCHEMA)


@pytest.fixture(scope="module")
def labels(spark):
    return spark.createDataFrame([(11, 1), (12, 0), (4, 0), (11, 1), (None, 1), (3, None)], "doc_id long, toxic int")


@pytest.fixture(scope="module")
def items(spark):
    return spark.createDataFrame([(1, None), (2, ""), (None, "one two"), (3, "Word10 word11 word12 word13 word14")], "item_id long, text string")


def runs(docs, labels, items):
    learn = crc_mod(F.col("doc_id"), 5) != 0
    return {
        "1": lambda d: ngram_jaccard.jaccard_components(d), "2": lambda d: lm_scoring.score_documents(d, crc_mod(F.col("doc_id"), 7) != 2),
        "3": lambda d: toxicity.score_toxicity(d, labels, learn), "4": substring_dedup.remove_repeats, "5": lambda d: decontamination.find_items(d, items), "6": lambda d: pii.pseudonymise(d, "k"),
        "7": lambda d: token_counts.count_tokens(d, vocabulary_path("word_bpe_49k.json")), "8": lambda d: language_id.identify(d, learn), "10": lambda d: sentencepiece_codec.digest(d, vocabulary_path("piece_bpe_32k.model")),
        "stage 3": lambda d: toxicity.drop_toxic(d, labels, learn), "stage 1": ngram_jaccard.keep_one_per_group, "stage 5": lambda d: decontamination.drop_contaminated(d, items),
    }


NAMES = ["1", "2", "3", "4", "5", "6", "7", "8", "10", "stage 3", "stage 1", "stage 5"]


@pytest.mark.parametrize("name", NAMES)
def test_odd_rows(docs, labels, items, name):
    out = runs(docs, labels, items)[name](docs)
    got = out.collect()
    if name == "5":
        assert {r.doc_id for r in got} == {6, 7} and all(r.item_id == 3 for r in got)
    elif name == "stage 5":
        assert {r.doc_id for r in got} == {i for i, _ in TEXTS} - {6, 7} and out.columns == docs.columns
    elif name == "stage 1":
        assert sorted(r.doc_id or 0 for r in got) == sorted((i or 0) for i, _ in TEXTS if i != 7) and out.columns == docs.columns
    else:
        assert len(got) == len(TEXTS) or name == "stage 3"
    if name == "1":
        assert {(r.doc_id, r.n_shingles, r.component_id) for r in got} >= {(1, 0, 1), (2, 0, 2), (3, 0, 3), (4, 1, 4), (6, 29_997, 6), (7, 29_997, 6), (None, 3, None)}
    if name == "4":
        assert {(r.doc_id, r.n_words, r.n_removed) for r in got} >= {(1, 0, 0), (6, 30_000, 0), (7, 30_000, 30_000), (8, 1, 0)}
    if name == "8":
        assert {r.doc_id: r.lang_pred for r in got}[1] == "und"
    if name == "6":
        text = {r.doc_id: r.text for r in got}
        assert text[1] is None and "a.b@" not in text[9] and "4111 1111" not in text[9] and text[6] == LONG


@pytest.mark.parametrize("name", NAMES)
def test_empty_tables(spark, docs, labels, items, name):
    nothing = docs.where("false")
    assert runs(nothing, labels.where("false"), items.where("false"))[name](nothing).count() == 0
    assert runs(docs, labels.where("false"), items.where("false"))[name](docs).count() >= 0


def test_search_edges(spark):
    rows = [(0, [1, 2]), (0, [1, 2]), (50, [3]), (1, [1, 1]), (2, [1, 1]), (3, None), (None, [1, 1])]
    v = spark.createDataFrame(rows, "vec_id long, v array<long>")
    got = {(r.query_id, r.rank): (r.vec_id, r.score) for r in topk_search.voronoi_topk(v, "vec_id", "v", F.col("vec_id") % 50 == 0, k=5).collect()}
    assert got == {(0, 1): (1, 3), (0, 2): (2, 3), (0, 3): (50, 3), (50, 1): (0, 3), (50, 2): (1, 3), (50, 3): (2, 3)}
    assert topk_search.voronoi_topk(v.where("false"), "vec_id", "v", F.col("vec_id") % 50 == 0).count() == 0
    bad = spark.createDataFrame([(1, [1.0, None]), (2, [float("nan")]), (3, [float("inf")]), (4, None), (5, [-0.5])], "vec_id long, embedding array<float>")
    assert [(r.vec_id, r.v) for r in topk_search.quantised(bad).collect()] == [(5, [-128])]


def test_search_with_other_columns_and_long_vectors(spark):
    rows = [(i, [int(i % 7), 3, *([1] * (i % 400))], 9, "x", 1.5) for i in range(120)]
    v = spark.createDataFrame(rows, "vec_id long, v array<long>, cell int, block string, r double")
    got = {}
    for r in topk_search.voronoi_topk(v, "vec_id", "v", F.col("vec_id") % 50 == 0, 3, 8, 2, 16).collect():
        got.setdefault(r.query_id, {})[r.rank] = (r.vec_id, r.score)
    for q in (0, 50, 100):
        score = [sum(a * b for a, b in zip(rows[q][1], x[1], strict=False)) for x in rows]
        best = sorted((i for i in range(120) if i != q), key=lambda i: (-score[i], i))[:3]
        assert [got[q][k + 1] for k in range(3)] == [(i, score[i]) for i in best]
