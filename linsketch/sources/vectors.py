"""Tables to vectors, matrices and tensors.  Workloads are SQL text with {table} holes that Spark and DuckDB share."""

from __future__ import annotations

import re
from hashlib import md5

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .sinks import workspace

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")

VECTORS = {
    "counts": "SELECT l_partkey AS idx, CAST(1 AS BIGINT) AS val FROM {lineitem}",
    "quantity": "SELECT l_partkey AS idx, CAST(l_quantity AS BIGINT) AS val FROM {lineitem}",
    "signed": "SELECT l_partkey AS idx, CAST(CASE WHEN l_returnflag = 'R' THEN -2 * l_quantity ELSE l_quantity END AS BIGINT) AS val FROM {lineitem}",
    "money": "SELECT o_custkey AS idx, CAST(round(o_totalprice * 100) AS BIGINT) AS val FROM {orders}",
    "sparse": "SELECT l_partkey * 1024 + l_suppkey AS idx, CAST(1 AS BIGINT) AS val FROM {lineitem}",
    "users": "SELECT user_id AS idx, CAST(round(value * 100) AS BIGINT) AS val FROM {events}",
    "suppliers": "SELECT l_suppkey AS idx, CAST(1 AS BIGINT) AS val FROM {lineitem}",
}

#: key of a word: the first five hex digits of its md5, so 2**20 keys
TOKEN_BITS = 20


def load(spark: SparkSession, sf_dir: str, name: str, fmt: str = "parquet", schema: str | None = None) -> DataFrame:
    """A table; formats other than Parquet want an explicit schema, so that nothing is read to guess it."""
    if fmt == "parquet":
        return spark.read.parquet(f"{sf_dir}/{name}.parquet")
    if schema is None and fmt != "text":
        raise ValueError("a schema is needed")
    reader = spark.read.format(fmt)
    return (reader.schema(schema) if schema else reader).load(f"{sf_dir}/{name}.{fmt}")


def sql(spark: SparkSession, sf_dir: str, text: str) -> DataFrame:
    names = set(re.findall(r"\{(\w+)\}", text))
    return spark.sql(text, **{n: load(spark, sf_dir, n) for n in names})


def plain(text: str) -> str:
    return re.sub(r"\{(\w+)\}", r"\1", text)


def vector(spark: SparkSession, sf_dir: str, name: str, where: str | Column | None = None) -> DataFrame:
    """One of VECTORS; `where` is a predicate on the table's own columns and reaches its scan."""
    if where is None:
        return sql(spark, sf_dir, VECTORS[name])
    text = VECTORS[name]
    tables = {n: load(spark, sf_dir, n).where(where) for n in set(re.findall(r"\{(\w+)\}", text))}
    return spark.sql(text, **tables)


def checked(df: DataFrame, log2_d: int) -> DataFrame:
    """(idx, val) with null keys left out and keys outside [0, 2**log2_d) refused when read."""
    outside = (F.col("idx") < 0) | (F.col("idx") >= 1 << log2_d)
    idx = F.when(outside, F.raise_error(F.lit("key outside the domain"))).otherwise(F.col("idx"))
    return df.where("idx IS NOT NULL").select(idx.cast("long").alias("idx"), F.coalesce("val", F.lit(0)).alias("val"))


def bits_of(vector: DataFrame, least: int) -> int:
    """Bits of the domain of a vector's keys: `least`, or more where the largest key needs them."""
    return max(least, int(vector.agg(F.max("idx")).first()[0] or 0).bit_length())


def token_key(token: Column, bits: int = TOKEN_BITS) -> Column:
    return F.conv(F.substring(F.md5(token.cast("binary")), 1, bits // 4), 16, 10).cast("long")


def tokens(docs: DataFrame, text: str = "text") -> DataFrame:
    words = docs.select(F.explode(F.split(F.lower(text), " ")).alias("token"))
    return words.select(token_key(F.col("token")).alias("idx"), F.lit(1).cast("long").alias("val"))


def token_vector(docs: DataFrame, text: str = "text", bits: int = TOKEN_BITS) -> DataFrame:
    """(idx, val) of the words, the same sums as `tokens`.  A batch's words are counted in columns, and only its distinct
    words are hashed and leave the kernel, so a scan does not pay a digest and a row per occurrence."""

    def run(batches):
        for batch in batches:
            words = pc.list_flatten(pc.split_pattern(pc.utf8_lower(batch[0]), " "))
            counted = pc.value_counts(words)
            keys = [int(md5(w.encode()).hexdigest()[: bits // 4], 16) for w in counted.field(0).to_pylist()]
            yield pa.RecordBatch.from_arrays([pa.array(keys, pa.int64()), counted.field(1)], ["idx", "val"])

    return docs.select(text).mapInArrow(run, "idx long, val long")


def tokens_sql(bits: int = TOKEN_BITS, table: str = "documents") -> str:
    return f"SELECT CAST('0x' || substr(md5(token), 1, {bits // 4}) AS BIGINT) AS idx, CAST(1 AS BIGINT) AS val FROM (SELECT unnest(string_split(lower(text), ' ')) AS token FROM {table})"


TOKENS_SQL = tokens_sql()


def to_index(df: DataFrame, columns: list[str], how: str = "fingerprint", bits: int = 62) -> DataFrame:
    """`df` with an idx column from `columns`: 'identity' (one integer column), 'fingerprint' (a hash of `bits` bits, no
    shuffle) or 'dense' (0, 1, ... in the order of the keys, through a dictionary joined back by sort-merge)."""
    if how == "identity":
        return df.withColumn("idx", F.col(columns[0]).cast("long"))
    if how == "fingerprint":
        return df.withColumn("idx", F.xxhash64(*columns).bitwiseAND(F.lit((1 << bits) - 1)))
    if how == "dense":
        return df.join(dictionary(df, columns).hint("merge"), columns)
    raise ValueError(f"unknown index {how}")


def dictionary(df: DataFrame, columns: list[str]) -> DataFrame:
    """(columns..., idx): the distinct keys numbered from 0 in their order, without a single task that sees all of them:
    keys are range-partitioned, and a key's number is its place in the partition plus the sizes of those before.  The
    partitions are stored before they are counted: their bounds are sampled, so made twice they needn't be the same."""
    keys = df.select(*columns).where(" AND ".join(f"`{c}` IS NOT NULL" for c in columns)).distinct()
    placed = keys.repartitionByRange(*columns).sortWithinPartitions(*columns).select(*columns, F.spark_partition_id().alias("_part"), F.monotonically_increasing_id().alias("_at"))
    placed = placed.withColumn("_at", F.col("_at").bitwiseAND(F.lit((1 << 33) - 1)))
    spark, path = df.sparkSession, f"{workspace(df.sparkSession)}/dictionary"
    placed.write.parquet(path)
    placed = spark.read.schema(placed.schema).parquet(path)
    sizes = sorted((r["_part"], r["count"]) for r in placed.groupBy("_part").count().collect())  # one row a partition
    starts, total = {}, 0
    for part, n in sizes:
        starts[part], total = total, total + n
    start = F.lit(0).cast("long") if not starts else F.element_at(F.create_map(*[F.lit(v).cast("long") for kv in starts.items() for v in kv]), F.col("_part").cast("long"))
    return placed.select(*columns, (start + F.col("_at")).alias("idx"))


def matrix_coo(df: DataFrame, row: str, col: str, val: str) -> DataFrame:
    """(row_id, col, val) with equal cells added up and null or zero cells left out."""
    cells = df.where(F.col(row).isNotNull() & F.col(col).isNotNull()).groupBy(F.col(row).alias("row_id"), F.col(col).cast("long").alias("col")).agg(F.sum(val).alias("val"))
    return cells.where("val <> 0")


def tags(pages: DataFrame, html: str = "html") -> DataFrame:
    """(tag): the opening tags of every page, lower case."""
    return pages.select(F.explode(F.regexp_extract_all(F.lower(html), F.lit("<([a-z][a-z0-9]*)"), F.lit(1))).alias("tag"))


def rate_updates(spark: SparkSession, rows_per_second: int, keys: int) -> DataFrame:
    """A stream (ts, idx, val) from the rate source, for load tests."""
    stream = spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()
    return stream.select(F.col("timestamp").alias("ts"), F.pmod("value", F.lit(keys)).alias("idx"), F.lit(1).cast("long").alias("val"))


def distinct_sum(*_: object) -> DataFrame:
    """Refused: a sum over distinct values isn't linear, so no sketch of this library can add it up."""
    raise ValueError("sum(DISTINCT ...) is not a linear function of the rows; deduplicate the rows first and sketch what is left")


def bigrams(docs: DataFrame, text: str = "text") -> DataFrame:
    """(i1, i2, val): keys of neighbouring words, 2**16 per mode, summed per batch in columns."""

    def run(batches):
        for batch in batches:
            words = pc.split_pattern(pc.utf8_lower(batch[0].drop_null()), " ")
            coded = pc.list_flatten(words).dictionary_encode()
            key = np.array([int(md5(w.encode()).hexdigest()[:4], 16) for w in coded.dictionary.to_pylist()], dtype=np.int64)
            at, code = words.offsets.to_numpy(), coded.indices.to_numpy()
            last = np.zeros(len(code), dtype=bool)
            last[at[1:] - 1] = True  # every text has a word, if an empty one
            k = key[code] if len(code) else np.zeros(0, np.int64)
            first = np.flatnonzero(~last)
            pair, n = np.unique(k[first] << 16 | k[first + 1], return_counts=True) if len(first) else (np.zeros(0, np.int64),) * 2
            yield pa.RecordBatch.from_arrays([pa.array(pair >> 16), pa.array(pair & 0xFFFF), pa.array(n)], ["i1", "i2", "val"])

    return docs.select(text).mapInArrow(run, "i1 long, i2 long, val long")


def hosts(pages: DataFrame) -> DataFrame:
    return pages.select(F.regexp_extract("url", "^[a-z]+://([^/:]+)", 1).alias("host"))


def json_key(events: DataFrame, column: str = "props", path: str = "$.k") -> DataFrame:
    return events.select(F.get_json_object(column, path).cast("long").alias("idx"), F.lit(1).cast("long").alias("val"))
