"""Token counts: pieces are counted once per distinct pre-token of the corpus and joined to the documents' pre-token
frequencies, so that ids of whole texts never exist.

A pre-token here is a run of bytes without ASCII white space.  The vocabulary's own splitter never
joins across white space, so a text's count is the sum over its runs.  The distinct pre-tokens come from all documents; each
is coded once.  The piece counts of the DICTIONARY most frequent ones (a fixed number) travel to the tasks; all rarer ones
meet their counts in a join on (row, pre-token) pairs, pre-aggregated per row.  Pre-tokens are told apart by 64-bit fingerprints.

Defined results: a null text counts as empty (0 bytes, 0 tokens); special strings inside a text count as the library
counts them; rows that repeat an id count as rows of their own; other columns, whatever their names, are left behind.
"""

from __future__ import annotations

import os

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import cut, each_batch, heaviest, lists, table
from .textkernel import Words, pieces, split_words

LIMIT = 2048
DICTIONARY = 1 << 18
_loaded: dict[str, object] = {}


def vocabulary_path(name: str) -> str:
    from linsketch import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _tokenizer(path: str):
    if path not in _loaded:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        t = Tokenizer.from_file(path)
        t.no_truncation()
        t.no_padding()
        _loaded[path] = t
    return _loaded[path]


def distinct_spans(column: pa.Array, splitter=split_words):
    """Distinct words of a batch: (rows' word counts, per word index into distinct, list of distinct words)."""
    hashes, counts, spans = [], [], []
    for _, _, w in pieces(column, splitter=splitter):
        hashes.append(w.hashes(fold=False))
        counts.append(np.diff(w.first))
        spans.append((w.data, w.start, w.end))
    h = np.concatenate(hashes) if hashes else np.zeros(0, np.uint64)
    _, first, inverse = np.unique(h, return_index=True, return_inverse=True)
    begin = np.concatenate([[0], np.cumsum([len(x) for x in hashes])]).astype(np.int64)
    owner = np.searchsorted(begin, first, "right") - 1
    words: list[bytes] = [b""] * len(first)
    for k, (data, start, end) in enumerate(spans):
        raw = data.tobytes()
        at = np.flatnonzero(owner == k)
        local = first[at] - begin[k]
        for i, a, b in zip(at.tolist(), start[local].tolist(), end[local].tolist(), strict=True):
            words[i] = raw[a:b]
    return (np.concatenate(counts) if counts else np.zeros(0, np.int64)), inverse, words


def pre_tokens(texts: DataFrame, text_col: str) -> DataFrame:
    """(raw, n): every distinct pre-token by its bytes, and its occurrences."""

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        _, index, words = distinct_spans(batch[text_col])
        return pa.RecordBatch.from_arrays([pa.array(words, pa.binary()), pa.array(np.bincount(index, minlength=len(words)))], ["raw", "n"])

    return each_batch(texts.select(text_col), run, "raw binary, n long", text_col, 16 << 20).groupBy("raw").agg(F.sum("n").alias("n"))


def _keys(words: list[bytes]) -> np.ndarray:
    """The fingerprints of words that are given one by one, as `Words.hashes` has them."""
    at = np.concatenate([[0], np.cumsum([len(w) for w in words])]).astype(np.int64)
    return Words(np.frombuffer(b"".join(words), np.uint8), at, at[:-1], at[1:], np.arange(len(at))).hashes(fold=False).view(np.int64)


def priced(words: DataFrame, path: str) -> DataFrame:
    """(word, n, pieces): each pre-token coded once."""

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        tokenizer, raw = _tokenizer(path), batch["raw"].to_pylist()
        size = np.zeros(len(raw), dtype=np.int64)
        for a in range(0, len(raw), 20_000):
            coded = tokenizer.encode_batch_fast([w.decode("utf-8", "replace") for w in raw[a : a + 20_000]], add_special_tokens=False)
            size[a : a + len(coded)] = [len(c) for c in coded]
        return pa.RecordBatch.from_arrays([pa.array(_keys(raw)), batch["n"], pa.array(size)], ["word", "n", "pieces"])

    return each_batch(words, run, "word long, n long, pieces long")


def count_tokens(docs: DataFrame, path: str, limit: int = LIMIT, text_col: str = "text", id_col: str = "doc_id", dictionary: int = DICTIONARY) -> DataFrame:
    prices = cut(priced(pre_tokens(docs, text_col), path))
    top = heaviest(prices, dictionary).select("word", "pieces").toArrow().sort_by("word")
    sent = docs.sparkSession.sparkContext.broadcast((top["word"].to_numpy(), top["pieces"].to_numpy()))  # DICTIONARY pairs

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        known, pieces_of = sent.value
        total, at, rare, times = [], [0], [], []
        for _, _, w in pieces(batch[text_col]):
            h, n = w.hashes(fold=False).view(np.int64), len(w.first) - 1
            place = np.minimum(np.searchsorted(known, h), max(0, len(known) - 1))
            seen = known[place] == h if len(known) else np.zeros(len(h), dtype=bool)
            owner = w.owner
            total.append(np.bincount(owner[seen], weights=pieces_of[place[seen]], minlength=n).astype(np.int64) if len(known) else np.zeros(n, np.int64))
            order = np.lexsort((h[~seen], owner[~seen]))
            o, v = owner[~seen][order], h[~seen][order]
            new = np.ones(len(v), dtype=bool)
            new[1:] = (v[1:] != v[:-1]) | (o[1:] != o[:-1])
            first = np.flatnonzero(new)
            rare.append(v[first])
            times.append(np.diff(np.append(first, len(v))))
            at.append(np.bincount(o[first], minlength=n))
        offsets = np.cumsum(np.concatenate([np.atleast_1d(a) for a in at]))
        n_bytes = pc.binary_length(batch[text_col].fill_null("")).cast(pa.int64())
        columns = [batch[id_col], n_bytes, pa.array(np.concatenate(total))]
        columns += [lists(np.concatenate(rare), offsets, pa.int64()), lists(np.concatenate(times), offsets, pa.int32())]
        return pa.RecordBatch.from_arrays(columns, ["doc_id", "n_bytes", "known", "rare", "times"])

    schema = "doc_id long, n_bytes long, known long, rare array<long>, times array<int>"
    counted = cut(each_batch(docs.select(id_col, text_col), run, schema, text_col, 16 << 20).withColumn("row", F.monotonically_increasing_id()))
    words = counted.select("row", F.explode(F.arrays_zip("rare", "times")).alias("w")).select("row", F.col("w.rare").alias("word"), F.col("w.times").alias("times"))
    more = words.join(prices.select("word", "pieces"), "word").groupBy("row").agg(F.sum(F.col("times") * F.col("pieces")).alias("more"))
    tokens = (F.col("known") + F.coalesce("more", F.lit(0))).alias("n_tokens")
    out = counted.select("row", "doc_id", "n_bytes", "known").join(more, "row", "left").select("doc_id", "n_bytes", tokens)
    return out.withColumn("over_limit", F.col("n_tokens") > limit)


def op7_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return count_tokens(table(spark, sf_dir, "documents"), vocabulary_path("word_bpe_49k.json"))
