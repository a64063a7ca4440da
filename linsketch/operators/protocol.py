"""One-way protocols over servers, and the operators around sketches: groups, roll-ups, time."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.hashing import SketchSpec
from . import matrices, moments
from .heavy import decoded
from .maps import countsketch


def server_sketches(rows: DataFrame, spec: SketchSpec) -> DataFrame:
    """(server, rep, row, val) from (server, idx, val)."""
    return countsketch(rows, spec, by=("server",))


def words_sent(sketches: DataFrame) -> DataFrame:
    """(server, words): the non-zero values that each server sends."""
    return sketches.where("val <> 0").groupBy("server").agg(F.count("*").alias("words"))


def merged(sketches: DataFrame) -> DataFrame:
    return sketches.groupBy("rep", "row").agg(F.sum("val").alias("val"))


# --- each method over servers: one message a server, added up by linearity, read by the coordinator ---


def heavy_keys(rows: DataFrame, spec: SketchSpec, eps: float) -> tuple[DataFrame, DataFrame]:
    """((server, words), (idx, est, votes)) of the heavy keys of the servers' sum."""
    sent = server_sketches(rows, spec)
    return words_sent(sent), decoded(merged(sent), spec, eps)


def moment(rows: DataFrame, p: float, spec: SketchSpec, coins: list[tuple], levels: int, domain: DataFrame) -> tuple[DataFrame, float]:
    """((server, words), sum |v|**p): level sketches per server, one set per coin, and the median over coins of what their
    sum shows."""
    runs = [moments.Run(c, c, 1.0) for c in coins]
    tables, words = np.zeros((len(runs), levels, spec.reps, spec.m)), None
    for k, c in enumerate(coins):
        sent = moments.level_sketch(rows, spec, c, levels, by=("server",))
        own = words_sent(sent)
        words = own if words is None else words.unionByName(own)
        got = sent.groupBy("level", "rep", "row").agg(F.sum("val").cast("double").alias("val")).toArrow()
        tables[k, got["level"].to_numpy(), got["rep"].to_numpy(), got["row"].to_numpy()] = got["val"].to_numpy()
    power = moments.class_powers(tables, spec, runs, domain.select("idx").distinct(), p, 0.05)
    return words.groupBy("server").agg(F.sum("words").alias("words")), float(np.median(power))


def least_squares(rows: DataFrame, key: str, features: list[str], target: str, spec: SketchSpec, judge: SketchSpec, m2: int = 128) -> tuple[DataFrame, tuple[list[float], float, int]]:
    """((server, words), (coef, estimated squared error, copy)) from row sketches of every server."""
    columns = [*features, target]
    sent = [matrices.countsketch_rows(rows, key, columns, s, by=("server",)) for s in (spec, judge)]
    words = sent[0].select("server").unionByName(sent[1].select("server")).groupBy("server").agg((F.count("*") * len(columns)).alias("words"))
    blocks = [matrices._blocks(matrices.merged_rows(s, columns), columns, k) for s, k in zip(sent, (spec, judge), strict=True)]
    return words, matrices.best_solution(*blocks, spec, m2, "srht")


def low_rank(rows: DataFrame, key: str, vec: str, d: int, k: int, spec: SketchSpec, m2: int = 128) -> tuple[DataFrame, np.ndarray]:
    """((server, words), basis d x k) where every server holds some columns of the wide matrix."""
    names = [f"c{i}" for i in range(d)]
    flat = rows.select("server", key, *[F.get(vec, F.lit(i)).cast("double").alias(f"c{i}") for i in range(d)])
    sent = matrices.countsketch_rows(flat, key, names, spec, by=("server",))
    words = sent.groupBy("server").agg((F.count("*") * d).alias("words"))
    return words, matrices.best_basis(matrices._blocks(matrices.merged_rows(sent, names), names, spec), k, spec, m2)[0]


def samples(rows: DataFrame, spec: SketchSpec, coins: list[tuple], domain: DataFrame, p: float = 2.0) -> tuple[DataFrame, DataFrame]:
    """((server, words), (sample, idx, z, v_est)): every server sketches its part of the rescaled vectors."""
    scaled = [F.struct(F.lit(k).alias("sample"), F.expr(moments.scaled_sql(c, p)).alias("z")) for k, c in enumerate(coins)]
    each = rows.where("idx IS NOT NULL").select("server", "idx", F.inline(F.array(*scaled))).select("server", "sample", "idx", F.col("z").alias("val"))
    sent = countsketch(each, spec, by=("server", "sample"))
    cell = ((F.col("sample") * spec.reps + F.col("rep")) * spec.m + F.col("row")).cast("long").alias("cell")
    cells = sent.groupBy("sample", "rep", "row").agg(F.sum("val").alias("val")).select(cell, "val")
    return words_sent(sent), moments.read_samples(cells, spec, coins, p, domain)


def everything_sent(rows: DataFrame) -> DataFrame:
    """The exact comparator: every server sends each of its distinct keys."""
    return rows.groupBy("server", "idx").agg(F.sum("val").alias("val")).groupBy("server").agg(F.count("*").alias("words"))


def top_k_per_server(rows: DataFrame, k: int) -> DataFrame:
    """(server, idx, val, rank): local heaviest keys; their merge can miss keys that are heavy only in sum."""
    local = rows.groupBy("server", "idx").agg(F.sum("val").alias("val"))
    rank = F.row_number().over(Window.partitionBy("server").orderBy(F.desc(F.abs("val")), "idx"))
    return local.withColumn("rank", rank).where(F.col("rank") <= k)


def merged_top_k(rows: DataFrame, k: int) -> DataFrame:
    """(idx, val): the coordinator's k heaviest keys when servers send only their own k heaviest: the comparator that loses
    keys which are heavy only in sum, and weighs signed keys by what happened to be sent."""
    total = top_k_per_server(rows, k).groupBy("idx").agg(F.sum("val").alias("val"))
    return total.orderBy(F.desc(F.abs("val")), "idx").limit(k)


def sketch_rollup(rows: DataFrame, groups: list[str], spec: SketchSpec, cube: bool = False) -> DataFrame:
    """Sketches of every grouping level: the finest from the rows, the coarser from sketches, by linearity."""
    finest = countsketch(rows, spec, by=tuple(groups))
    keyed = [F.col(g) for g in groups]
    sets = [groups[:n] for n in range(len(groups), -1, -1)]
    if cube:
        sets = [[g for i, g in enumerate(groups) if mask >> i & 1] for mask in range((1 << len(groups)) - 1, -1, -1)]
    parts = [finest.select(*[c if g in s else F.lit(None).cast(finest.schema[g].dataType).alias(g) for g, c in zip(groups, keyed, strict=True)], F.lit(len(s)).alias("level"), "rep", "row", "val") for s in sets]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.groupBy(*groups, "level", "rep", "row").agg(F.sum("val").alias("val"))


def running_sketches(panes: DataFrame, order: str, back: int | None = None) -> DataFrame:
    """Running (or sliding over `back` earlier panes) sums of the sketches of successive panes."""
    w = Window.partitionBy("rep", "row").orderBy(order)
    w = w.rangeBetween(Window.unboundedPreceding if back is None else -back, Window.currentRow)
    return panes.withColumn("val", F.sum("val").over(w))


def as_of(left: DataFrame, right: DataFrame, time: str, value: str, key: str | None = None, pane: int = 86400) -> DataFrame:
    """`left` with the latest `value` of `right` at or before its time.  Time is cut into panes of `pane` seconds, so that
    no task orders a whole key's history: inside a pane a window looks back, before it the last value of the latest
    earlier pane that has one counts.  Those last values are one row per key and pane."""
    keys = [key] if key else []
    right = right.where(F.col(time).isNotNull())
    at = F.floor(F.unix_timestamp(time) / pane).alias("_pane")
    kind = right.schema[value].dataType
    both = left.select(*keys, time, at, F.struct(*left.columns).alias("row"), F.lit(None).cast(kind).alias(value), F.lit(1).alias("side"))
    both = both.unionByName(right.select(*keys, time, at, F.lit(None).cast(both.schema["row"].dataType).alias("row"), value, F.lit(0).alias("side")))
    lasts = right.where(F.col(value).isNotNull()).groupBy(*keys, at).agg(F.max_by(value, time).alias("_last"))
    panes = both.select(*keys, "_pane").distinct().join(lasts, [*keys, "_pane"], "left")
    earlier = Window.partitionBy(*keys).orderBy("_pane").rowsBetween(Window.unboundedPreceding, -1)
    before = panes.select(*keys, "_pane", F.last("_last", ignorenulls=True).over(earlier).alias("_before"))
    inside = Window.partitionBy(*keys, "_pane").orderBy(time, "side").rowsBetween(Window.unboundedPreceding, 0)
    got = both.withColumn(value, F.last(value, ignorenulls=True).over(inside)).where("side = 1").join(before, [*keys, "_pane"], "left")
    return got.select("row.*", F.coalesce(value, "_before").alias(value))


def in_window(events: DataFrame, windows: DataFrame, time: str, seconds: int) -> DataFrame:
    """Interval join: events to windows of fixed length [start, start + seconds); the bucketed start is an equi-key."""
    bucket = lambda c: F.floor(F.unix_timestamp(c) / seconds)
    spread = windows.withColumn("_b", F.explode(F.array(bucket("start"), bucket("start") + 1)))
    joined = events.withColumn("_b", bucket(time)).join(spread, "_b")
    return joined.where((F.col(time) >= F.col("start")) & (F.col(time) < F.col("start") + F.make_interval(secs=F.lit(seconds)))).drop("_b")


def drift(rows: DataFrame, period: str, spec: SketchSpec) -> DataFrame:
    """(period, rep, f2): squared norm of the difference between a period's sketch and the one before, by linearity: a
    period counts for itself and, negated, for the next, which keeps cells that one of the two lacks."""
    sketch = countsketch(rows, spec, by=(period,))
    both = F.inline(F.array(F.struct(F.col(period).alias("at"), F.lit(1).alias("s")), F.struct((F.col(period) + 1).alias("at"), F.lit(-1).alias("s"))))
    cells = sketch.select("rep", "row", "val", both).groupBy("at", "rep", "row").agg(F.sum(F.col("val") * F.col("s")).alias("val"))
    return cells.groupBy(F.col("at").alias(period), "rep").agg(F.sum((F.col("val") * F.col("val")).cast("decimal(38,0)")).cast("double").alias("f2"))


def restrict(vector: DataFrame, keys: DataFrame) -> DataFrame:
    return vector.join(keys.select("idx").distinct(), "idx", "left_semi")


def exclude(vector: DataFrame, keys: DataFrame) -> DataFrame:
    return vector.join(keys.select("idx").distinct(), "idx", "left_anti")
