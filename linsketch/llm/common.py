"""Shared pieces of the text operators: table access, hash splits, lineage cuts, fixed-size bit filters."""

from __future__ import annotations

import ctypes
import os
import re
import tempfile
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
BATCH_BYTES = 4 << 20
AT_HAND = 1 << 17  # rows of two numbers that are handled on the driver, or broadcast, at once
_trim = getattr(ctypes.CDLL(None), "malloc_trim", None) if os.name == "posix" else None


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def crc_mod(doc_id: Column, modulus: int) -> Column:
    """crc32 of the id written as text, modulo `modulus`; a null id counts as empty text."""
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % modulus


def shared_folder(spark: SparkSession) -> str:
    """The folder that the session names in spark.checkpoint.dir; one of its own in local sessions without it."""
    context = spark.sparkContext
    named = context.getConf().get("spark.checkpoint.dir")
    if named:
        return named
    if not context.master.startswith("local["):
        raise RuntimeError("a cluster session must name a shared folder in spark.checkpoint.dir")
    have = context._jsc.sc().getCheckpointDir()
    return have.get() if have.isDefined() else tempfile.mkdtemp(prefix="linsketch-")


def cut(df: DataFrame) -> DataFrame:
    """A reliable checkpoint in the shared folder.  The shuffles that led to earlier ones are no longer needed; executors
    delete their files only once the driver's JVM has collected what refers to them, so it is asked to."""
    spark = df.sparkSession
    if not spark.sparkContext._jsc.sc().getCheckpointDir().isDefined():
        spark.sparkContext.setCheckpointDir(shared_folder(spark))
    made = df.checkpoint()
    spark.sparkContext._jvm.System.gc()
    return made


def give_back() -> None:
    """Freed memory goes back to the system, where the C library can do so; else workers keep their peak."""
    pa.default_memory_pool().release_unused()
    if _trim is not None:
        _trim(0)


def heaps_given_back(spark: SparkSession) -> None:
    """The executors' JVMs collect their garbage and give free heap back to the system, by a job of some empty tasks; else a
    heap stays at the peak of what ran before, beside the Python workers of what comes.  On a busy cluster it may miss one."""
    n = 2 * spark.sparkContext.defaultParallelism
    spark.range(0, n, 1, n).selectExpr("java_method('java.lang.System', 'gc') AS done").collect()


def each_batch(
    df: DataFrame, function: Callable[[pa.RecordBatch], Iterator[pa.RecordBatch] | pa.RecordBatch], schema: str | T.StructType,
    text_col: str | None = None, limit: int = 8 << 20, at_end: Callable[[], None] | None = None,
) -> DataFrame:
    """mapInArrow over the batches of `df`, one at a time; with text_col, in runs of rows whose texts
    have at most `limit` bytes (one row at least).  Batches leave the JVM at BATCH_BYTES; smaller than `limit`, they
    are put together first."""
    conf, name = df.sparkSession.conf, "spark.sql.execution.arrow.maxBytesPerBatch"
    now = conf.get(name)
    if not re.fullmatch(r"[0-9]+b?", now) or not 0 < int(now.rstrip("b")) <= BATCH_BYTES:
        conf.set(name, str(BATCH_BYTES))  # a runtime setting; the default lets 64 MB of texts into memory at once

    def gathered(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if text_col is None or limit <= 2 * BATCH_BYTES:
            yield from batches
            return
        held: list[pa.RecordBatch] = []
        for batch in batches:
            held.append(batch)
            if sum(b.nbytes for b in held) >= limit:
                yield pa.Table.from_batches(held).combine_chunks().to_batches()[0]
                held = []
        if held and sum(b.num_rows for b in held):
            yield pa.Table.from_batches(held).combine_chunks().to_batches()[0]

    def runs(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        if text_col is None:
            yield batch
            return
        size = np.cumsum(pc.fill_null(pc.binary_length(batch[text_col]), 0).to_numpy().astype(np.int64))
        row = 0
        while row < batch.num_rows:
            stop = max(row + 1, int(np.searchsorted(size, (size[row - 1] if row else 0) + limit, "right")))
            yield batch.slice(row, stop - row)
            row = stop

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in gathered(batches):
            for batch in runs(whole) if whole.num_rows else ():
                out = function(batch)
                if isinstance(out, pa.RecordBatch):
                    yield out
                else:
                    yield from out
                out = None
                give_back()
        if at_end is not None:
            at_end()
            give_back()

    return df.mapInArrow(run, schema)


def lists(values: np.ndarray, offsets: np.ndarray, kind: pa.DataType) -> pa.ListArray:
    return pa.ListArray.from_arrays(pa.array(offsets.astype(np.int32)), pa.array(values).cast(kind))


def hot_join(left: DataFrame, right: DataFrame, keys: list[str], salt: Column, most: int = 1 << 12, listed: int = 1 << 18, stored: bool = True) -> DataFrame:
    """The inner join of `left` with `right`, whose keys are distinct and whose column n counts their rows in `left`; n leaves.
    A key with more than `most` rows is dealt to n / most tasks: its row of `right` is repeated that often, rows of `left`
    take one of the copies by `salt`.  The hot keys are broadcast if they are `listed` at most; their copies are n / most in sum.
    More hot keys than that are spread by their number, and adaptive execution splits what is still uneven.  `stored` keeps
    `right` in a checkpoint, where it is dear to make twice."""
    right = cut(right) if stored else right
    hot = right.where(F.col("n") > most).select(*keys, F.ceil(F.col("n") / most).cast("int").alias("_parts"))
    if not 0 < hot.limit(listed + 1).count() <= listed:
        return left.join(right.drop("n"), keys)
    left = left.join(F.broadcast(hot), keys, "left").withColumn("_salt", F.coalesce(F.pmod(salt, F.col("_parts")), F.lit(0)).cast("int")).drop("_parts")
    copies = F.when(F.col("n") > most, F.ceil(F.col("n") / most).cast("int")).otherwise(1)
    right = right.withColumn("_salt", F.explode(F.sequence(F.lit(0), copies - 1))).drop("n")
    return left.join(right, [*keys, "_salt"]).drop("_salt")


def heaviest(counts: DataFrame, most: int) -> DataFrame:
    """The rows of (..., n) with the largest n whose number is at most `most`, ties left out together.  The least count
    comes from a histogram of a bounded number of ranges, so no task sorts candidates of all partitions."""
    step = F.floor(F.log2(F.col("n").cast("double")) * 16).cast("int")
    sizes = sorted(counts.groupBy(step.alias("step")).count().collect(), reverse=True)
    fits = int(np.searchsorted(np.cumsum([r["count"] for r in sizes]), most, "right"))
    return counts.where(step >= (sizes[fits - 1].step if fits else 1 << 20))


class BitFilter:
    """A Bloom filter over 64-bit keys: no false negatives, so it only saves work.  `sized` makes it from a count of the
    keys (32 bits a key, down to eight where that is too large) or gives None beyond MOST_BITS: the caller then joins on partitioned keys, so that no
    table fills up as the data grow.
    """

    MOST_BITS = 28  # 32 MB

    def __init__(self, bits: np.ndarray, log2_bits: int):
        self.bits, self.log2_bits = bits, log2_bits

    # fixed values: odd multipliers of the three hash functions
    TURNS = (0xD6E8FEB86659FD93, 0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F)

    @classmethod
    def slot(cls, keys: np.ndarray, log2_bits: int, turn: int) -> np.ndarray:
        mixed = keys.view(np.uint64) * np.uint64(cls.TURNS[turn])
        return (((mixed ^ (mixed >> np.uint64(32))) * np.uint64(cls.TURNS[0])) >> np.uint64(64 - log2_bits)).astype(np.int64)

    @classmethod
    def of(cls, keys: DataFrame, log2_bits: int) -> BitFilter:
        """From a frame with one BIGINT column; what reaches the driver is at most the table itself."""
        name = keys.columns[0]

        def words(batch: pa.RecordBatch) -> pa.RecordBatch:
            key = batch[name].drop_null().to_numpy(zero_copy_only=False).astype(np.int64)
            s = np.unique(np.concatenate([cls.slot(key, log2_bits, t) for t in range(len(cls.TURNS))]))
            word, first = np.unique(s >> 6, return_index=True)
            bits = np.left_shift(np.uint64(1), (s & 63).astype(np.uint64))
            value = np.bitwise_or.reduceat(bits, first) if len(first) else bits
            return pa.RecordBatch.from_arrays([pa.array(word), pa.array(value.view(np.int64))], ["word", "bits"])

        made = each_batch(keys, words, "word long, bits long").groupBy("word").agg(F.bit_or("bits").alias("bits")).toArrow()
        bits = np.zeros(max(1, (1 << log2_bits) >> 6), dtype=np.uint64)
        bits[made["word"].to_numpy()] = made["bits"].to_numpy().view(np.uint64)
        made = None
        give_back()
        return cls(bits, log2_bits)

    @classmethod
    def sized(cls, keys: DataFrame, most_keys: int | None = None, most_bits: int | None = None) -> BitFilter | None:
        """`most_keys`: a bound on the number of keys, where one is known without counting them."""
        n, most = max(1, keys.count() if most_keys is None else most_keys), most_bits or cls.MOST_BITS
        if max(10, int(8 * n - 1).bit_length()) > most:
            return None
        log2_bits = min(most, max(10, int(32 * n - 1).bit_length()))
        if most_keys is None and n <= AT_HAND:  # the keys themselves are no larger than their table
            return cls.on_driver(keys.toArrow().column(0).drop_null().to_numpy().astype(np.int64), log2_bits)
        return cls.of(keys, log2_bits)

    @classmethod
    def on_driver(cls, keys: np.ndarray, log2_bits: int | None = None) -> BitFilter:
        """From keys that are few enough to be on the driver; 32 bits a key where nothing else is said."""
        log2_bits = log2_bits or max(10, int(32 * len(keys) - 1).bit_length())
        bits = np.zeros(max(1, (1 << log2_bits) >> 6), dtype=np.uint64)
        for turn in range(len(cls.TURNS)):
            s = cls.slot(keys, log2_bits, turn)
            np.bitwise_or.at(bits, s >> 6, np.left_shift(np.uint64(1), (s & 63).astype(np.uint64)))
        return cls(bits, log2_bits)

    def __contains__(self, key: int) -> bool:
        return bool(self.test(np.array([key], dtype=np.int64))[0])

    def test(self, keys: np.ndarray) -> np.ndarray:
        out = np.ones(len(keys), dtype=bool)
        left = np.arange(len(keys))
        for turn in range(len(self.TURNS)):
            s = self.slot(keys[left], self.log2_bits, turn)
            hit = (self.bits[s >> 6] >> (s & 63).astype(np.uint64)) & np.uint64(1) != 0
            out[left[~hit]] = False
            left = left[hit]
        return out


def maybe_of(batch: pa.RecordBatch, sieve: BitFilter, name: str = "doc_id") -> np.ndarray:
    """Flags of the rows whose id may be among the keys; a null id is none."""
    ids = batch[name]
    return sieve.test(ids.fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)) & ids.is_valid().to_numpy(zero_copy_only=False)


def without_ids(docs: DataFrame, gone: DataFrame) -> DataFrame:
    """`docs` without the rows whose doc_id is in `gone`; only rows that a bit table can't clear are joined, or all rows
    where the ids are too many for a table."""
    made = BitFilter.sized(gone.select("doc_id"))
    if made is None:
        return docs.join(gone, "doc_id", "left_anti").select(*docs.columns)
    sieve = docs.sparkSession.sparkContext.broadcast(made)

    def side(wanted: bool):
        return each_batch(docs, lambda batch: batch.filter(pa.array(maybe_of(batch, sieve.value) == wanted)), docs.schema)

    return side(False).unionByName(side(True).join(gone, "doc_id", "left_anti").select(*docs.columns))
