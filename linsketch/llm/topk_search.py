"""Exact top-k inner-product search as a Voronoi kNN join.

Inner products become distances by one extra coordinate: data x gets sqrt(M - |x|^2) with M the largest
squared norm, queries get 0, and then |q - x|^2 = |q|^2 + M - 2 q.x.  Data and queries are grouped by their nearest
pivot; the number of pivots grows with the data.  Per cell a summary holds the smallest distances to the pivot.
From the summaries each query gets an upper bound on its k-th distance, and with it, per cell, the interval of distances
to the pivot (annulus) outside of which no row can be an answer; cells beyond the bisector of the query's own
pivot drop out whole.  A group of queries takes the hull of its members' intervals, a data row goes to the groups whose
interval of its cell holds it, and groups are solved locally by shards of bounded size whose answers are merged.

How much the bounds save follows the vectors: `replication` reports it.  Clustered vectors go to few groups; vectors whose
distances are all alike (64 independent dimensions) go to all of them, and the join then costs what all pairs cost.

Defined results: vectors that are null or hold a null or non-finite component take no part; fully
repeated rows count once; vectors of unequal length are compared as if padded with zeros; ties go to
the smaller id; a query with fewer than k candidates returns all of them; empty tables give no rows; other columns,
whatever their names, are left behind.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import cut, each_batch, table

RESULT = "query_id long, rank int, vec_id long, score long"


def _matrix(column: pa.Array, width: int) -> np.ndarray:
    at = column.offsets.to_numpy()
    out = np.zeros((len(column), width), dtype=np.int64)
    size = np.diff(at)
    flat = column.values.to_numpy(zero_copy_only=False)[at[0] : at[-1]]
    row = np.repeat(np.arange(len(column)), size)
    out[row, np.arange(len(flat)) - np.repeat(at[:-1] - at[0], size)] = flat
    return out


def _scores(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Exact integer products: float64 matrix products while every partial sum stays below 2**53."""
    top = lambda x: float(np.sqrt((x.astype(np.float64) ** 2).sum(1)).max(initial=0))
    if top(a) * top(b) < 2.0**52:
        return (a.astype(np.float64) @ b.T.astype(np.float64)).astype(np.int64)
    return a @ b.T


@dataclass
class Plan:
    """What travels to the tasks: pivots, their gaps and the summary of every cell."""

    pivots: np.ndarray
    gap: np.ndarray
    nearest: np.ndarray  # per cell the `need` smallest distances to its pivot, infinite where it has fewer rows
    group: np.ndarray  # per cell the group of queries it belongs to
    parts: np.ndarray  # per group the blocks its queries are dealt to
    first: np.ndarray
    top: float
    need: int


def _distances(x: np.ndarray, last: np.ndarray, p: np.ndarray) -> np.ndarray:
    d2 = (x**2).sum(1)[:, None] + last[:, None] ** 2 + (p**2).sum(1) - 2 * (x @ p[:, :-1].T + np.outer(last, p[:, -1]))
    return np.sqrt(np.maximum(0, d2))


def _intervals(plan: Plan, d: np.ndarray, slack: float) -> tuple[np.ndarray, np.ndarray]:
    """Per query and cell the least and largest distance to the pivot that an answer may have (least > largest: none)."""
    theta = np.empty(len(d))
    have = np.flatnonzero(np.isfinite(plan.nearest).any(1))
    for a in range(0, len(d), 256):
        reach = (d[a : a + 256, have, None] + plan.nearest[have]).reshape(len(d[a : a + 256]), -1)
        n = plan.need
        theta[a : a + 256] = np.partition(reach, n - 1, axis=1)[:, n - 1] if reach.shape[1] >= n else np.inf
    theta += slack
    near = d.argmin(1)
    with np.errstate(divide="ignore", invalid="ignore"):
        beyond = (d**2 - d.min(1)[:, None] ** 2) / (2 * plan.gap[near])
    out = np.nan_to_num(beyond, nan=0.0, posinf=0.0) > theta[:, None]  # the whole cell lies beyond the bisector
    return np.where(out, np.inf, np.maximum(0, d - theta[:, None])), np.where(out, -np.inf, d + theta[:, None])


class Routed:
    """Rows placed in cells, queries in blocks, and the route of every cell to the blocks that may need it."""

    def __init__(self, placed: DataFrame, route: DataFrame, loads: dict[int, int], rows: int):
        self.placed, self.route, self.loads, self.rows = placed, route, loads, rows

    @property
    def replication(self) -> float:
        """Share of the rows that a block of queries gets, on average: 1.0 if the bounds save nothing."""
        return sum(self.loads.values()) / max(1, self.rows * len(self.loads))


def routed(base: DataFrame, k: int, pivots: int | None, queries_per_block: int, most_pivots: int) -> tuple[Routed, int] | None:
    """The Voronoi placement of (vec_id, v, q) and the bounded routes; None without rows or queries."""
    spark = base.sparkSession
    norm = F.aggregate("v", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double"))
    head = base.agg(F.max(norm).alias("m"), F.max(F.size("v")).alias("w"), F.count("*").alias("n"), F.count_if("q").alias("nq")).first()
    if not head.n or not head.nq:
        return None
    repeat = base.groupBy("vec_id").count().agg(F.max("count")).first()[0]
    width, top, need = head.w, head.m, k + repeat
    count = pivots or int(min(most_pivots, max(16, np.sqrt(head.n))))
    chosen = base.orderBy(F.xxhash64("vec_id"), "vec_id", "v").limit(count).toArrow()
    p = _matrix(chosen["v"].combine_chunks(), width).astype(np.float64)
    p = np.unique(np.column_stack([p, np.sqrt(np.maximum(0, top - (p**2).sum(1)))]), axis=0)
    slack = 1e-6 * (1 + np.sqrt(top))

    def assign(batch: pa.RecordBatch) -> pa.RecordBatch:
        x = _matrix(batch["v"], width).astype(np.float64)
        d = _distances(x, np.sqrt(np.maximum(0, top - (x**2).sum(1))), p)
        own = _distances(x, np.zeros(len(x)), p).argmin(1)
        cell = d.argmin(1)
        return pa.RecordBatch.from_arrays([batch["vec_id"], batch["v"], batch["q"], pa.array(cell.astype(np.int32)), pa.array(d[np.arange(len(x)), cell]), pa.array(own.astype(np.int32))], ["vec_id", "v", "q", "cell", "r", "q_cell"])

    placed = cut(each_batch(base, assign, "vec_id long, v array<long>, q boolean, cell int, r double, q_cell int"))

    def summary(batch: pa.RecordBatch) -> pa.RecordBatch:
        cell, r = batch["cell"].to_numpy(), batch["r"].to_numpy()
        order = np.lexsort((r, cell))
        rank = np.arange(len(cell)) - np.searchsorted(cell[order], cell[order])
        keep = order[rank < need]
        return pa.RecordBatch.from_arrays([pa.array(cell[keep]), pa.array(r[keep])], ["cell", "r"])

    smallest = Window.partitionBy("cell").orderBy("r")
    near = each_batch(placed.select("cell", "r"), summary, "cell int, r double").withColumn("i", F.row_number().over(smallest)).where(F.col("i") <= need).toArrow()
    nearest = np.full((len(p), need), np.inf)
    nearest[near["cell"].to_numpy(), near["i"].to_numpy() - 1] = near["r"].to_numpy()
    gap = np.sqrt(np.maximum(0, (p**2).sum(1)[:, None] + (p**2).sum(1) - 2 * p @ p.T))
    # neighbouring cells of queries make a group: the nearest of as many pivots as blocks are wanted
    wanted = min(len(p), max(1, -(-head.nq // queries_per_block)))
    group = gap[:, :wanted].argmin(1)
    asked = np.zeros(wanted, dtype=np.int64)
    for r in placed.where("q").groupBy("q_cell").count().collect():
        asked[group[r.q_cell]] += r["count"]
    parts = np.maximum(1, -(-asked // queries_per_block))
    plan = Plan(p, gap, nearest, group, parts, np.cumsum(parts) - parts, top, need)
    sent = spark.sparkContext.broadcast(plan)  # pivots * (width + pivots + need) numbers, most_pivots at most

    def bounds(batch: pa.RecordBatch) -> pa.RecordBatch:
        plan = sent.value
        x = _matrix(batch["v"], width).astype(np.float64)
        low, high = _intervals(plan, _distances(x, np.zeros(len(x)), plan.pivots), slack)
        block = batch["block"].to_numpy()
        order = np.argsort(block, kind="stable")
        blocks, first = np.unique(block[order], return_index=True)
        low, high = np.minimum.reduceat(low[order], first, axis=0), np.maximum.reduceat(high[order], first, axis=0)
        b, c = np.nonzero(low <= high)
        return pa.RecordBatch.from_arrays([pa.array(c.astype(np.int32)), pa.array(blocks[b].astype(np.int32)), pa.array(low[b, c]), pa.array(high[b, c])], ["cell", "block", "low", "high"])

    starts, dealt = (F.array(*[F.lit(int(v)) for v in a]) for a in (plan.first[group], plan.parts[group]))
    block = F.get(starts, F.col("q_cell")) + F.pmod(F.xxhash64("vec_id"), F.get(dealt, F.col("q_cell"))).cast("int")
    placed = placed.withColumn("block", F.when(F.col("q"), block))
    made = each_batch(placed.where("q").select("v", "block"), bounds, "cell int, block int, low double, high double")
    route = cut(made.groupBy("cell", "block").agg(F.min("low").alias("low"), F.max("high").alias("high")))
    route = F.broadcast(route) if int(parts.sum()) * len(p) <= 1 << 18 else route  # else joined by cell in a shuffle
    loads = placed.select("cell", "r").join(route, "cell").where("r BETWEEN low AND high").groupBy("block").count().collect()
    return Routed(placed, route, {r.block: r["count"] for r in loads}, head.n), width


def voronoi_topk(
    vectors: DataFrame, id_col: str, vector_col: str, is_query: Column, k: int = 5, pivots: int | None = None,
    queries_per_block: int = 2048, rows_per_shard: int = 8192, most_pivots: int = 1024,
) -> DataFrame:
    """Rows (query_id, rank, vec_id, score) for integer vectors (BIGINT arrays)."""
    spark = vectors.sparkSession
    base = vectors.select(F.col(id_col).alias("vec_id"), F.col(vector_col).alias("v"), F.coalesce(is_query, F.lit(False)).alias("q"))
    base = base.where("vec_id IS NOT NULL AND v IS NOT NULL").dropDuplicates(["vec_id", "v"])
    got = routed(base, k, pivots, queries_per_block, most_pivots)
    if got is None:
        return spark.createDataFrame([], RESULT)
    plan, width = got
    # shards of a block by the rows that it gets
    shards = spark.createDataFrame([(int(b), max(1, -(-n // rows_per_shard))) for b, n in plan.loads.items()], "block int, shards long")
    data = plan.placed.drop("block").join(plan.route, "cell").where("r BETWEEN low AND high").join(F.broadcast(shards), "block")
    data = data.select("block", F.pmod(F.xxhash64("vec_id", "v"), F.col("shards")).alias("shard"), F.lit(False).alias("ask"), "vec_id", "v")
    asks = plan.placed.where("q").join(F.broadcast(shards), "block")
    asks = asks.select("block", F.explode(F.sequence(F.lit(0).cast("long"), F.col("shards") - 1)).alias("shard"), F.lit(True).alias("ask"), "vec_id", "v")

    def solve(rows: pa.Table) -> pa.Table:
        ask = rows["ask"].to_numpy()
        ids, x = rows["vec_id"].to_numpy(), _matrix(rows["v"].combine_chunks(), width)
        qi, qx, di, dx = ids[ask], x[ask], ids[~ask], x[~ask]
        order = np.argsort(di, kind="stable")
        di, dx = di[order], dx[order]
        out = [[], [], []]
        for a in range(0, len(qi) if len(di) else 0, 256):
            s = _scores(qx[a : a + 256], dx)
            own = qi[a : a + 256, None] == di[None, :]
            s[own] = np.iinfo(np.int64).min
            for i, row in enumerate(s):
                n = min(k, int((~own[i]).sum()))
                if n:
                    floor = np.partition(row, len(row) - n)[len(row) - n]
                    near = np.flatnonzero((row >= floor) & ~own[i])
                    near = near[np.argsort(-row[near], kind="stable")][:n]
                    for c, values in zip(out, (np.full(n, qi[a + i]), di[near], row[near]), strict=True):
                        c.append(values)
        flat = [pa.array(np.concatenate(c) if c else np.zeros(0, np.int64)) for c in out]
        return pa.Table.from_arrays(flat, ["query_id", "vec_id", "score"])

    local = data.unionByName(asks).groupBy("block", "shard").applyInArrow(solve, "query_id long, vec_id long, score long")
    best = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return local.distinct().withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def quantised(embeddings: DataFrame) -> DataFrame:
    """(vec_id, v): components floor(256 * x); rows with unusable vectors leave."""
    x = F.col("embedding")
    fine = x.isNotNull() & F.forall(x, lambda c: c.isNotNull() & (F.abs(c.cast("double")) < float("inf")))
    return embeddings.where(fine).select("vec_id", F.transform(x, lambda c: F.floor(c.cast("double") * 256)).alias("v"))


def op9_topk_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    return voronoi_topk(quantised(table(spark, sf_dir, "embeddings")), "vec_id", "v", F.col("vec_id") % 50 == 0)


OP9_SQL = """
WITH good AS (
  SELECT DISTINCT vec_id, list_transform(embedding, lambda x: CAST(floor(256 * CAST(x AS DOUBLE)) AS BIGINT)) AS v
  FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), scored AS (
  SELECT q.vec_id AS query_id, d.vec_id AS vec_id,
         CAST(list_sum(list_transform(list_zip(q.v, d.v), lambda p: coalesce(p[1], 0) * coalesce(p[2], 0))) AS BIGINT) AS score
  FROM good q JOIN good d ON q.vec_id <> d.vec_id WHERE q.vec_id % 50 = 0
), ranked AS (
  SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM scored
)
SELECT query_id, CAST(rank AS INTEGER) AS rank, vec_id, score FROM ranked WHERE rank <= 5
"""
