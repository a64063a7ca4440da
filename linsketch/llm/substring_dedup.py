"""Substring deduplication by fixed-block anchors.

Reference blocks are the non-overlapping runs of half a window of words (a window of 50 always holds one of 25).
Every rolling run of a block's length is a probe: it passes a bit table of the reference blocks, and the blocks met in
two documents at least are live.  A repeat of a window's length holds a live block of the document
it is a copy of, so only the windows around live blocks are extended: their fingerprints meet in one
aggregation that keeps the smallest document per window, and a window of a later document is covered by it.  Neighbouring
covered windows add up to the maximal exact repeats.  No pairs of documents are ever made, so one passage
in a third of all documents costs no more than its occurrences, and these are dealt to tasks by a salt.

Bit tables are sized by bounds on their keys and only save work.  Beyond MOST_BITS (some 134 million reference blocks) no
table is made: probes and blocks then meet in a shuffle partitioned by their fingerprints, which costs a row for every
word of the corpus.  Words count as equal if their 64-bit fingerprints chain to the same window fingerprint.

Defined results: a null text has no words; texts shorter than the window lose nothing; rows
without an id lose nothing; rows that repeat an id are one document to each other, so neither is
judged by the other; other columns, whatever their names, are left behind.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import BitFilter, cut, each_batch, hot_join, maybe_of, table
from .textkernel import Words, mix64, pieces

WINDOW = 50
MOST_BITS = 30  # 128 MB


def rolling(words: Words, hashes: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """(first word, fingerprint) of every run of `size` words inside one text."""
    if len(hashes) < size:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    value, have, offset = np.zeros(len(hashes), dtype=np.uint64), 0, 0
    power, width = hashes, 1  # fingerprints of runs of 1, 2, 4, ... words
    while width <= size:
        if size & width:
            shifted = power[offset : offset + len(hashes)]
            value[: len(shifted)] = mix64(value[: len(shifted)] * np.uint64(3) + shifted)
            offset += width
        if width * 2 <= size:
            power = mix64(power[: len(power) - width] * np.uint64(0x9FB21C651E98DF25) + power[width:])
        width *= 2
    start = np.arange(len(hashes) - size + 1)
    inside = start + size <= np.repeat(words.first[1:], np.diff(words.first))[start]
    return start[inside], value[start[inside]].view(np.int64)


def _runs(batch: pa.RecordBatch, size: int):
    ids = batch["doc_id"].to_numpy(zero_copy_only=False)
    for row, _, words in pieces(batch["text"], 1 << 20):
        start, value = rolling(words, words.hashes(fold=False), size)
        owner = np.searchsorted(words.first, start, "right") - 1
        yield words, ids[row + owner], owner, start, start - words.first[owner], value


def whole_copies(rows: DataFrame) -> tuple[DataFrame, int]:
    """The ids whose every text is, word for word, also the text of a smaller id, and the number of words of all texts."""

    def sign(batch: pa.RecordBatch) -> pa.RecordBatch:
        out = [[], [], []]
        for _, _, words in pieces(batch["text"], 1 << 20):
            place = np.arange(len(words.start)) - words.first[words.owner]
            turned = words.hashes(fold=False) ^ (place.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
            out[0].append(np.diff(words.first))
            for k, v in ((1, mix64(turned)), (2, mix64(turned + np.uint64(1)))):
                sums = np.concatenate([[np.uint64(0)], np.cumsum(v, dtype=np.uint64)])
                out[k].append((sums[words.first[1:]] - sums[words.first[:-1]]).view(np.int64))
        return pa.RecordBatch.from_arrays([batch["doc_id"], *(pa.array(np.concatenate(c)) for c in out)], ["doc_id", "size", "s1", "s2"])

    signed = cut(each_batch(rows, sign, "doc_id long, size long, s1 long, s2 long", "text"))
    keys = ["size", "s1", "s2"]
    least = signed.groupBy(*keys).agg(F.min("doc_id").alias("least"), F.count("*").alias("n"))
    judged = hot_join(signed, least, keys, F.xxhash64("doc_id")).groupBy("doc_id").agg(F.min((F.col("least") < F.col("doc_id")).cast("int")).alias("copy"))
    return judged.where("copy = 1").select("doc_id"), signed.agg(F.coalesce(F.sum("size"), F.lit(0))).first()[0]


def _emit(columns: list[np.ndarray], names: list[str]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c) for c in columns], names)


def repeated_windows(docs: DataFrame, copies: DataFrame, n_words: int, window: int = WINDOW, most_bits: int = MOST_BITS) -> DataFrame:
    """(doc_id, at): the windows (numbered by their first word) that also start in a smaller document, for the
    documents that aren't among `copies` (whose windows all start in a smaller one)."""
    block = (window + 1) // 2
    context = docs.sparkSession.sparkContext
    rows = docs.where("doc_id IS NOT NULL AND text IS NOT NULL").select("doc_id", "text")
    made = BitFilter.sized(copies)
    if made is None:
        first = rows.join(copies, "doc_id", "left_anti")
    else:
        sieve = context.broadcast(made)
        some = each_batch(rows, lambda b: b.filter(pa.array(maybe_of(b, sieve.value))), "doc_id long, text string")
        mistaken = cut(some.join(copies, "doc_id", "left_anti"))  # what the bit table took for copies

    def over(function, schema: str) -> DataFrame:
        if made is None:
            return each_batch(first, function, schema, "text", 8 << 20)

        def clear(batch: pa.RecordBatch):
            return function(batch.filter(pa.array(~maybe_of(batch, sieve.value))))

        return each_batch(rows, clear, schema, "text", 8 << 20).unionByName(each_batch(mistaken, function, schema, "text", 8 << 20))

    def anchors(batch: pa.RecordBatch):
        for _, _, _, _, at, value in _runs(batch, block):
            yield _emit([np.unique(value[at % block == 0])], ["block"])

    table_of = BitFilter.sized(over(anchors, "block long"), n_words // block + 1, most_bits)
    known = context.broadcast(table_of)

    def probes(batch: pa.RecordBatch):
        for _, ids, _, _, at, value in _runs(batch, block):
            hit = np.flatnonzero(known.value.test(value)) if known.value is not None else np.arange(len(value))
            own = (at[hit] % block == 0).astype(np.int32)
            order = hit[np.lexsort((-own, ids[hit], value[hit]))]
            new = np.ones(len(order), dtype=bool)
            new[1:] = (value[order[1:]] != value[order[:-1]]) | (ids[order[1:]] != ids[order[:-1]])
            order = order[new]
            yield _emit([value[order], ids[order], (at[order] % block == 0).astype(np.int32)], ["block", "doc_id", "anchor"])

    met = over(probes, "block long, doc_id long, anchor int").groupBy("block").agg(F.min("doc_id").alias("a"), F.max("doc_id").alias("b"), F.max("anchor").alias("anchor"))
    lively = cut(met.where("a < b AND anchor = 1").select("block"))
    live = context.broadcast(BitFilter.sized(lively, None, most_bits))

    def windows(batch: pa.RecordBatch):
        ids = batch["doc_id"].to_numpy(zero_copy_only=False)
        for row, _, words in pieces(batch["text"], 1 << 20):
            h = words.hashes(fold=False)
            start, value = rolling(words, h, block)
            near = np.zeros(len(h) + 1, dtype=np.int32)  # windows that begin up to window - block words before a hit
            hit = start[live.value.test(value)] if live.value is not None else start
            np.add.at(near, np.maximum(hit - (window - block), 0), 1)
            np.add.at(near, hit + 1, -1)
            first, whole = rolling(words, h, window)
            keep = np.cumsum(near)[first] > 0
            first, whole = first[keep], whole[keep]
            owner = np.searchsorted(words.first, first, "right") - 1
            yield _emit([whole, ids[row + owner], (first - words.first[owner]).astype(np.int32)], ["window", "doc_id", "at"])

    # read twice below: finding the windows again costs less than a stored copy of them
    found = over(windows, "window long, doc_id long, at int")
    smallest = found.groupBy("window").agg(F.min("doc_id").alias("least"), F.max("doc_id").alias("most"), F.count("*").alias("n")).where("least < most").select("window", "least", "n")
    return hot_join(found, smallest, ["window"], F.xxhash64("doc_id")).where("least < doc_id").select("doc_id", "at")


def _bit_places(packed: pa.StructArray) -> np.ndarray:
    word, bits = packed.field("word").to_numpy(), packed.field("bits").to_numpy().view(np.uint64)
    row, bit = np.nonzero((bits[:, None] >> np.arange(64, dtype=np.uint64)) & np.uint64(1))
    return word[row].astype(np.int64) * 64 + bit


def remove_repeats(docs: DataFrame, window: int = WINDOW, most_bits: int = MOST_BITS) -> DataFrame:
    """`docs` as (doc_id, text, n_words, n_removed, kept): kept is the remaining words joined by a space."""
    copies, n_words = whole_copies(docs.where("doc_id IS NOT NULL AND text IS NOT NULL").select("doc_id", "text"))
    copies = cut(copies)
    covered = repeated_windows(docs, copies, n_words, window, most_bits).withColumn("word", F.shiftright("at", 6))
    # a bit per window: 64 windows of a document in one aggregated row
    covered = covered.groupBy("doc_id", "word").agg(F.bit_or(F.expr("shiftleft(1L, at & 63)")).alias("bits"))
    covered = covered.groupBy("doc_id").agg(F.collect_list(F.struct("word", "bits")).alias("at"))
    kind = covered.schema["at"].dataType
    covered = cut(covered.unionByName(copies.select("doc_id", F.lit(None).cast(kind).alias("at"))))
    sized = BitFilter.sized(covered.select("doc_id"))
    touched = docs.sparkSession.sparkContext.broadcast(sized)

    def maybe(batch: pa.RecordBatch) -> pa.RecordBatch:
        flags = maybe_of(batch, touched.value) if touched.value is not None else np.ones(batch.num_rows, dtype=bool)
        return pa.RecordBatch.from_arrays([batch["doc_id"], batch["text"], pa.array(flags)], ["doc_id", "text", "maybe"])

    split = each_batch(docs.select("doc_id", "text"), maybe, "doc_id long, text string, maybe boolean")
    none = F.array().cast(kind).alias("at")  # a null list stands for all windows
    joined = split.where("maybe").select("doc_id", "text").join(covered.withColumn("met", F.lit(True)), "doc_id", "left")
    joined = joined.select("doc_id", "text", F.when(F.col("met").isNull(), none).otherwise(F.col("at")).alias("at"))

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        n_words, n_removed, kept = [], [], []
        at = batch["at"]
        for i, text in enumerate(batch["text"].to_pylist()):
            words = (text or "").encode().split()
            cover = np.zeros(len(words) + 1, dtype=np.int32)
            starts = _bit_places(at[i].values) if at[i].is_valid else np.arange(max(0, len(words) - window + 1))
            # rows that repeat an id share its windows, as far as they are long enough
            starts = starts[starts <= len(words) - window]
            np.add.at(cover, starts, 1)
            np.add.at(cover, starts + window, -1)
            stay = np.cumsum(cover)[:-1] == 0
            n_words.append(len(words))
            n_removed.append(len(words) - int(stay.sum()))
            kept.append(b" ".join(words if stay.all() else [words[j] for j in np.flatnonzero(stay)]).decode())
        return pa.RecordBatch.from_arrays([batch["doc_id"], batch["text"], pa.array(n_words, pa.int64()), pa.array(n_removed, pa.int64()), pa.array(kept, pa.string())], ["doc_id", "text", "n_words", "n_removed", "kept"])

    schema = "doc_id long, text string, n_words long, n_removed long, kept string"
    plain = split.where("NOT maybe").select("doc_id", "text", none)
    return each_batch(plain, run, schema, "text").unionByName(each_batch(joined, run, schema, "text"))


def op4_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    kept = remove_repeats(table(spark, sf_dir, "documents"))
    return kept.select("doc_id", "n_words", "n_removed", F.sha2(F.col("kept").cast("binary"), 256).alias("kept_sha256"))


OP4_SQL = r"""
WITH w AS (
  SELECT doc_id, list_filter(string_split_regex(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS words FROM documents
), win AS (
  SELECT doc_id, i, array_to_string(words[i:i + 49], ' ') AS seq
  FROM (SELECT doc_id, words, unnest(range(1, len(words) - 48)) AS i FROM w WHERE len(words) >= 50)
), least AS (
  SELECT seq, min(doc_id) AS least FROM win GROUP BY seq
), hit AS (
  SELECT DISTINCT win.doc_id AS doc_id, i + k AS pos
  FROM win JOIN least ON win.seq = least.seq AND least.least < win.doc_id, range(0, 50) t(k)
), gone AS (
  SELECT doc_id, list(pos) AS gone, count(*) AS n FROM hit GROUP BY doc_id
)
SELECT w.doc_id AS doc_id, CAST(len(words) AS BIGINT) AS n_words, CAST(coalesce(n, 0) AS BIGINT) AS n_removed,
  sha256(array_to_string(CASE WHEN n IS NULL THEN words ELSE
    list_filter(list_transform(range(1, len(words) + 1), lambda p: CASE WHEN list_contains(gone, p) THEN NULL ELSE words[p] END), lambda x: x IS NOT NULL) END, ' ')) AS kept_sha256
FROM w LEFT JOIN gone ON w.doc_id = gone.doc_id
"""
