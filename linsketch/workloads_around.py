"""Registered queries of comparators, surfaces, variants and surrounding operators."""

from __future__ import annotations

import uuid

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import surface
from .functions.hashing import SketchSpec, unit_sql
from .operators import heavy, maps, matrices, moments, norms, protocol
from .sources import sinks
from .sources import vectors as src
from .streaming import sketch_stream
from .workloads import _FEATURES, _FIT, _PAIRS_SQL, BASE, DRAWS, FAST, KEEP, SMALL, TOKEN, _vector, bounded, countsketch_text, found_text, heavy_text, norm_text, query, sample_text, slow, tensor_text
from .workloads_more import TINY, _ended, _updates

# --- variants of point queries and heavy keys ---
query("heavy_l2_tokens_polarised", found_text(BASE["tokens"], 0.2))(lambda s, d: slow(s, d, "tokens", 0.2, TOKEN, estimator="polar"))


@query("heavy_l1_5_tokens", found_text(BASE["tokens"], 0.25, 1.5).replace(", CAST(0 AS BIGINT) AS light", ""))
def heavy_l1_5_tokens(s: SparkSession, d: str) -> DataFrame:
    """Keys at 0.25 of the 1.5-norm, whose estimate comes from a stable sketch; no p-norm below 2 is under the 2-norm."""
    v = _vector(s, d, "tokens")
    found, _ = heavy.heavy_l2(v, heavy.eps_for_lp(0.25, 1.5, 1 << src.TOKEN_BITS), TOKEN, v)
    norm = norms.lp_norm_stable(v, 1.5, 300).first().estimate
    return heavy.checked_keys(found, v, 0.25, norm).drop("light")


_SIGNED_TOP = f"SELECT idx, val FROM ({heavy_text(BASE['signed'], 0.06)}) AS h WHERE val > 0"


@query("heavy_signed_upwards", _SIGNED_TOP)
def heavy_signed_upwards(s: SparkSession, d: str) -> DataFrame:
    """Only keys whose value is large and positive; the vector has large negative ones as well."""
    v = _vector(s, d, "signed")
    spec = SketchSpec.draw(17, 15, 9, seed=15)
    found, norm = heavy.heavy_l2(v, 0.06, spec, v, m2=1 << 15, signed=True, coarse=SketchSpec.draw(17, 14, 9, seed=16))
    return heavy.checked_keys(found, v, 0.06, norm).where("val > 0").select("idx", "val")


@query("measure_estimators", f"SELECT estimator, (SELECT count(DISTINCT idx) FROM ({BASE['tokens']}) AS t) AS keys, TRUE AS within_bound FROM (SELECT unnest(['inner', 'polar']) AS estimator) AS e")
def measure_estimators(s: SparkSession, d: str) -> DataFrame:
    """Largest additive error of both estimators over every key, against 0.15 of the norm."""
    v = _vector(s, d, "tokens")
    total = v.groupBy("idx").agg(F.sum("val").alias("val"))
    sketch, out = maps.countsketch(v, TOKEN), None
    for name in ("inner", "polar"):
        joined = total.join(heavy.point_query(sketch, total, TOKEN, estimator=name), "idx")
        one = joined.agg(F.count("*").alias("keys"), (F.max(F.abs(F.col("est") - F.col("val"))) <= 0.15 * F.sqrt(F.sum(F.col("val").cast("double") ** 2))).alias("within_bound"))
        one = one.select(F.lit(name).alias("estimator"), "keys", "within_bound")
        out = one if out is None else out.unionByName(one)
    return out


# --- comparators ---
@query("baseline_dyadic_on_keys", found_text(BASE["tokens"], 0.2))
def baseline_dyadic_on_keys(s: SparkSession, d: str) -> DataFrame:
    v = _vector(s, d, "tokens")
    found, norm = heavy.dyadic_heavy(v, 0.2, SketchSpec.draw(src.TOKEN_BITS, 11, 5, seed=22))
    return heavy.checked_keys(found, v, 0.2, norm)


query("baseline_coordinate_at_a_time", countsketch_text(BASE["signed"], SMALL).replace(" AS val FROM (SELECT CAST", ", count(*) AS updates FROM (SELECT CAST").replace("CAST(sum(v) AS BIGINT),", "CAST(sum(v) AS BIGINT) AS val,"))(
    lambda s, d: maps.coordinate_at_a_time(_vector(s, d, "signed"), SMALL)
)
_ROW_KEY = "CAST(l_orderkey * 8 + l_linenumber AS BIGINT)"
_SAMPLED = f"SELECT l_partkey AS idx, CAST(1 AS BIGINT) AS val FROM {{lineitem}} WHERE {unit_sql(_ROW_KEY, KEEP)} < 0.1"
query("baseline_row_sample_norm", f"SELECT round(10 * sqrt(sum(CAST(val AS DOUBLE) * val)), 3) AS norm FROM (SELECT idx, CAST(sum(val) AS BIGINT) AS val FROM ({src.plain(_SAMPLED)}) AS b GROUP BY idx) AS t")(
    lambda s, d: norms.exact_norm(src.sql(s, d, _SAMPLED)).select(F.round(F.col("norm") * 10, 3).alias("norm"))
)


@query("baseline_row_sample_lstsq", "SELECT count(*) AS n, TRUE AS sketch_within, TRUE AS sample_within FROM documents")
def baseline_row_sample_lstsq(s: SparkSession, d: str) -> DataFrame:
    """A fit on a tenth of the rows beside the sketched one: both errors on all rows against the optimum's."""
    m = src.sql(s, d, _FIT)
    g = matrices.gram(m, [*_FEATURES, "y"])
    best = matrices.residual(g, np.linalg.lstsq(g[:-1, :-1], g[:-1, -1], rcond=None)[0])
    x, _ = matrices.exact_lstsq(m.where(F.expr(unit_sql("row_id", KEEP)) < 0.1), _FEATURES, "y")
    got = matrices.sketched_lstsq(m, "row_id", _FEATURES, "y", SketchSpec.draw(40, 9, 5, seed=60), SketchSpec.draw(40, 7, 5, seed=61), 256).first()
    within = lambda x, most: F.lit(bool(best * (1 - 1e-6) <= matrices.residual(g, np.array(x)) <= best * most))
    return m.agg(F.count("*").alias("n"), within(got.coef, 1.25).alias("sketch_within"), within(x, 1.5).alias("sample_within"))


@query("baseline_row_sample_lowrank", "SELECT count(*) AS n, TRUE AS sketch_within, TRUE AS sample_within FROM embeddings")
def baseline_row_sample_lowrank(s: SparkSession, d: str) -> DataFrame:
    """A basis from a fifth of the vectors beside the sketched one: both costs against the optimum's."""
    e = src.load(s, d, "embeddings")
    _, basis = matrices.exact_lowrank(e.where(F.expr(unit_sql("vec_id", KEEP)) < 0.2), "embedding", 64, 5)
    sketched, _ = matrices.sketched_lowrank(e, "vec_id", "embedding", 64, 5, SketchSpec.draw(40, 8, 3, seed=70), 128)
    g, top = matrices.exact_lowrank(e, "embedding", 64, 5)
    best = matrices.left_over(g, top)
    within = lambda u: F.lit(bool(best * (1 - 1e-9) <= matrices.left_over(g, u) <= 1.15 * best))
    return e.agg(F.count("*").alias("n"), within(sketched).alias("sketch_within"), within(basis).alias("sample_within"))


@query("baseline_builtin_top_k", heavy_text(BASE["tokens"], 0.2))
def baseline_builtin_top_k(s: SparkSession, d: str) -> DataFrame:
    """The engine's own approximate top-k over the words themselves (it counts rows, so it can't take sums or signed values)."""
    v = src.tokens(src.load(s, d, "documents"))
    found = v.select(F.expr("approx_top_k(idx, 25, 10000)").alias("top")).select(F.explode("top").alias("t")).select(F.col("t.item").alias("idx"))
    total = _vector(s, d, "tokens")
    exact = total.join(F.broadcast(found), "idx").groupBy("idx").agg(F.sum("val").alias("val"))
    return exact.join(F.broadcast(norms.exact_norm(total))).where("abs(val) >= 0.2 * norm").select("idx", "val")


@query("baseline_builtin_distinct", f"SELECT count(DISTINCT idx) AS keys, TRUE AS within_bound FROM ({BASE['tokens']}) AS t")
def baseline_builtin_distinct(s: SparkSession, d: str) -> DataFrame:
    v = _vector(s, d, "tokens")
    exact = v.select("idx").distinct().agg(F.count("*").alias("keys"))
    return exact.join(F.broadcast(v.agg(F.approx_count_distinct("idx", 0.02).alias("est")))).select("keys", (F.abs(F.col("est") / F.col("keys") - 1) <= 0.08).alias("within_bound"))


for _how in ("median_stable", "geometric_mean"):
    query(f"lp_norm_users_{_how}", norm_text(BASE["users"], 1.2))(lambda s, d, how=_how: bounded(norms.lp_norm_stable((v := _vector(s, d, "users")), 1.2, estimator=how), v, 0.3, 1.2))

# --- tensors ---
_PARTS = "SELECT l_partkey AS i1, l_suppkey AS i2, CAST(1 AS BIGINT) AS val FROM {lineitem}"
FOLD = [SketchSpec.draw(17, 6, 3, seed=94), SketchSpec.draw(12, 6, 3, seed=95)]
_FOLDED = (
    f"SELECT rep, row % {FOLD[0].m} AS row, CAST(sum(val) AS BIGINT) AS val FROM (SELECT rep, row // {FOLD[1].m} + row % {FOLD[1].m} AS row, val FROM ({tensor_text(src.plain(_PARTS), FOLD)}) AS t) AS f GROUP BY 1, 2"
)
query("tensor_sketch_folded", _FOLDED)(lambda s, d: heavy.tensor_sketch(src.sql(s, d, _PARTS), FOLD))


def _worst_point(s: SparkSession, t: DataFrame, specs: list[SketchSpec], name: str) -> DataFrame:
    """Point estimates of every held cell, their largest error against 0.15 of the norm.  Cells are asked in tasks; only the
    sketch travels."""
    total = t.groupBy("i1", "i2").agg(F.sum("val").alias("val"))
    sent = s.sparkContext.broadcast(heavy.tensor_cells(heavy.tensor_countsketch(t, specs), specs))

    def run(batches):
        for b in batches:
            keys = b[["i1", "i2"]].to_numpy()
            yield b.assign(est=heavy.tensor_point(sent.value, specs, keys)) if len(b) else b.assign(est=0.0)

    asked = total.mapInPandas(run, "i1 long, i2 long, val long, est double")
    return asked.agg(F.count("*").alias(name), (F.max(F.abs(F.col("est") - F.col("val"))) <= 0.15 * F.sqrt(F.sum(F.col("val").cast("double") ** 2))).alias("within_bound"))


@query("tensor_point_parts", "SELECT count(*) AS pairs, TRUE AS within_bound FROM (SELECT DISTINCT l_partkey, l_suppkey FROM lineitem) AS p")
def tensor_point_parts(s: SparkSession, d: str) -> DataFrame:
    return _worst_point(s, src.sql(s, d, _PARTS), [SketchSpec.draw(17, 9, 5, seed=96), SketchSpec.draw(12, 8, 5, seed=97)], "pairs")


@query("tensor_point_bigrams", f"SELECT count(*) AS pairs, TRUE AS within_bound FROM (SELECT DISTINCT i1, i2 FROM ({_PAIRS_SQL}) AS p) AS q")
def tensor_point_bigrams(s: SparkSession, d: str) -> DataFrame:
    return _worst_point(s, src.bigrams(src.load(s, d, "documents")), [SketchSpec.draw(16, 8, 5, seed=10), SketchSpec.draw(16, 8, 5, seed=12)], "pairs")


_SEGMENT = "SELECT CAST(length(event_type) AS BIGINT) AS idx, CAST(1 AS BIGINT) AS val FROM {events} WHERE event_type IS NOT NULL"
_HOUR = "SELECT CAST(l_linenumber AS BIGINT) AS idx, CAST(1 AS BIGINT) AS val FROM {lineitem}"
_RANK_ONE = f"SELECT a.idx AS i1, b.idx AS i2, a.val * b.val AS val FROM (SELECT idx, CAST(sum(val) AS BIGINT) AS val FROM ({src.plain(_SEGMENT)}) AS x GROUP BY idx) AS a, (SELECT idx, CAST(sum(val) AS BIGINT) AS val FROM ({src.plain(_HOUR)}) AS y GROUP BY idx) AS b"


@query("tensor_heavy_rank_one", f"SELECT i1, i2, val FROM (SELECT i1, i2, val, sum(CAST(val AS DOUBLE) * val) OVER () AS f2 FROM ({_RANK_ONE}) AS t) AS w WHERE val >= 0.2 * sqrt(f2)")
def tensor_heavy_rank_one(s: SparkSession, d: str) -> DataFrame:
    """Heavy cells of an outer product that is never formed; each found cell's value is the product of its modes' values."""
    modes = [src.sql(s, d, _SEGMENT), src.sql(s, d, _HOUR)]
    found = heavy.tensor_decoded(s, heavy.rank_one_countsketch(modes, MODES_SMALL), MODES_SMALL, 0.2)
    totals = [m.groupBy("idx").agg(F.sum("val").alias("val")) for m in modes]
    norm = norms.exact_norm(modes[0]).select(F.col("norm").alias("na")).join(F.broadcast(norms.exact_norm(modes[1]).select(F.col("norm").alias("nb"))))
    for k, t in enumerate(totals):
        found = t.select(F.col("idx").alias(f"i{k + 1}"), F.col("val").alias(f"v{k}")).join(F.broadcast(found), f"i{k + 1}")
    exact = found.select("i1", "i2", (F.col("v0") * F.col("v1")).alias("val"))
    return exact.join(F.broadcast(norm)).where("val >= 0.2 * na * nb").select("i1", "i2", "val")


MODES_SMALL = [SketchSpec.draw(8, 6, 7, seed=98), SketchSpec.draw(8, 6, 7, seed=99)]

# --- samples and matrices ---
query("l3_sample_exact", sample_text(BASE["users"]).replace(", 0.5)", f", {1 / 3})"))(lambda s, d: moments.lp_sample_exact(_vector(s, d, "users"), DRAWS, 3.0))


@query("measure_sample_frequency", "SELECT CAST(16 AS BIGINT) AS samples, TRUE AS within_bound")
def measure_sample_frequency(s: SparkSession, d: str) -> DataFrame:
    """The sampled keys' estimated values against their exact ones: at least three quarters within a quarter."""
    v = _vector(s, d, "tokens")
    got = moments.lp_sample(v, SketchSpec.draw(src.TOKEN_BITS, 12, 5, seed=50), DRAWS, domain=v.select("idx").distinct())
    exact = v.join(F.broadcast(got.select("idx").distinct()), "idx").groupBy("idx").agg(F.sum("val").alias("val"))
    near = (F.abs(F.col("v_est") / F.col("val") - 1) <= 0.25).cast("double")
    return got.join(F.broadcast(exact), "idx", "left").agg(F.count("*").alias("samples"), (F.avg(F.coalesce(near, F.lit(0.0))) >= 0.75).alias("within_bound"))


_PRICE = (
    "SELECT CAST(l_orderkey * 8 + l_linenumber AS BIGINT) AS row_id, CAST(1 AS DOUBLE) AS one, l_quantity AS quantity, l_discount AS discount, l_tax AS tax, "
    "CAST(p_size AS DOUBLE) AS size, p_retailprice AS retail, l_extendedprice AS y FROM {lineitem} JOIN {part} ON l_partkey = p_partkey"
)
_PRICE_FEATURES = ["one", "quantity", "discount", "tax", "size", "retail"]
for _select in ("sketch", "exact"):

    @query(f"lstsq_prices_selected_by_{_select}", "SELECT count(*) AS n, TRUE AS within_bound FROM lineitem JOIN part ON l_partkey = p_partkey")
    def lstsq_prices(s: SparkSession, d: str, select: str = _select) -> DataFrame:
        """Prices on quantity, discount, tax, size and retail price, where hardly any signal is: ratio to the optimum."""
        m = src.sql(s, d, _PRICE)
        got = matrices.sketched_lstsq(m, "row_id", _PRICE_FEATURES, "y", SketchSpec.draw(40, 10, 3, seed=62), SketchSpec.draw(40, 9, 3, seed=63), 512, select=select).first()
        _, best = matrices.exact_lstsq(m, _PRICE_FEATURES, "y")
        ratio = matrices.residual(matrices.gram(m, [*_PRICE_FEATURES, "y"]), np.array(got.coef)) / best
        return m.agg(F.count("*").alias("n"), F.lit(bool(ratio <= 1.2)).alias("within_bound"))


@query("frobenius_embeddings", "SELECT round(sqrt(sum(x * x)), 3) AS norm, TRUE AS within_bound FROM (SELECT CAST(unnest(embedding) AS DOUBLE) AS x FROM embeddings) AS e")
def frobenius_embeddings(s: SparkSession, d: str) -> DataFrame:
    e = src.load(s, d, "embeddings")
    est = matrices.frobenius(e, "vec_id", "embedding", 64, SketchSpec.draw(40, 8, 5, seed=71))
    exact = e.select(F.explode("embedding").alias("x")).agg(F.sqrt(F.sum(F.col("x").cast("double") * F.col("x").cast("double"))).alias("norm"))
    return exact.select(F.round("norm", 3).alias("norm"), (F.abs(F.lit(est) / F.col("norm") - 1) <= 0.15).alias("within_bound"))


# --- surfaces ---
@query("surface_sql_functions", f"SELECT rep, row, val FROM ({countsketch_text(BASE['quantity'], TINY)}) AS c")
def surface_sql_functions(s: SparkSession, d: str) -> DataFrame:
    surface.register_hashes(s, TINY, "tiny")
    parts = [f"SELECT {r} AS rep, tiny_bucket_{r}(idx) AS row, tiny_sign_{r}(idx) * val AS v FROM ({src.VECTORS['quantity']})" for r in range(TINY.reps)]
    return src.sql(s, d, f"SELECT rep, row, sum(v) AS val FROM ({' UNION ALL '.join(parts)}) GROUP BY rep, row")


@query("surface_table_function", found_text(BASE["tokens"], 0.2))
def surface_table_function(s: SparkSession, d: str) -> DataFrame:
    v, view = _vector(s, d, "tokens"), f"sketch_{uuid.uuid4().hex}"
    maps.countsketch(v, FAST).createOrReplaceTempView(view)
    surface.register_heavy_hitters(s, FAST, "heavy_hitters")
    found = s.sql(f"SELECT idx, est FROM heavy_hitters(TABLE(SELECT rep, row, val FROM {view}) WITH SINGLE PARTITION, 0.2D)")
    return heavy.checked_keys(found, v, 0.2, heavy.coarse_norm(maps.countsketch(v, FAST), FAST))


_GROUPED = "SELECT c_nationkey AS nation, c_custkey AS idx, CAST(round(c_acctbal) AS BIGINT) AS val FROM {customer}"


@query("surface_aggregate", f"SELECT nation, rep, row, val FROM ({countsketch_text(src.plain(_GROUPED), TINY, by='nation, ')}) AS c WHERE val <> 0")
def surface_aggregate(s: SparkSession, d: str) -> DataFrame:
    made = src.sql(s, d, _GROUPED).groupBy("nation").agg(surface.linear_sketch_agg(TINY)("idx", "val").alias("cells"))
    cells = made.select("nation", F.posexplode("cells").alias("at", "val")).where("val <> 0")
    return cells.select("nation", F.floor(F.col("at") / TINY.m).cast("int").alias("rep"), (F.col("at") % TINY.m).cast("long").alias("row"), F.col("val").cast("long").alias("val"))


query("surface_scalar_function", f"SELECT idx, {SMALL.sign_sql(0)} AS sign FROM (SELECT p_partkey AS idx FROM part) AS p")(
    lambda s, d: src.load(s, d, "part").select(F.col("p_partkey").alias("idx"), surface.sign_wide(SMALL, 0)("p_partkey").alias("sign"))
)

# --- groups and time ---
_MARKETS = "SELECT n_regionkey AS region, c_mktsegment AS segment, c_custkey AS idx, CAST(round(c_acctbal) AS BIGINT) AS val FROM {customer} JOIN {nation} ON c_nationkey = n_nationkey"
query(
    "sketch_cube_markets",
    f"SELECT coalesce(region, -1) AS region, coalesce(segment, 'all') AS segment, CAST(2 - grouping(region) - grouping(segment) AS INTEGER) AS level, rep, row, CAST(sum(val) AS BIGINT) AS val FROM ({countsketch_text(src.plain(_MARKETS), TINY, by='region, segment, ')}) AS c "
    "GROUP BY GROUPING SETS ((region, segment, rep, row), (region, rep, row), (segment, rep, row), (rep, row))",
)(lambda s, d: protocol.sketch_rollup(src.sql(s, d, _MARKETS), ["region", "segment"], TINY, cube=True).withColumns({"region": F.coalesce("region", F.lit(-1)), "segment": F.coalesce("segment", F.lit("all"))}))
_YEARS = "SELECT CAST(year(l_shipdate) AS BIGINT) AS period, l_partkey AS idx, CAST(l_quantity AS BIGINT) AS val FROM {lineitem}"
_SHIFTED = f"SELECT period, idx, val FROM ({src.plain(_YEARS)}) AS a UNION ALL SELECT period + 1 AS period, idx, -val AS val FROM ({src.plain(_YEARS)}) AS b"
query("sketch_drift_years", f"SELECT period, rep, CAST(sum(CAST(val AS HUGEINT) * val) AS DOUBLE) AS f2 FROM ({countsketch_text(_SHIFTED, SMALL, by='period, ')}) AS c GROUP BY period, rep")(
    lambda s, d: protocol.drift(src.sql(s, d, _YEARS), "period", SMALL)
)
_DAYS = "SELECT CAST(floor(epoch(ts) / 86400) AS BIGINT) AS day, user_id AS idx, CAST(round(value * 100) AS BIGINT) AS val FROM events"


@query("sliding_three_days", f"SELECT day, rep, row, CAST(sum(val) OVER (PARTITION BY rep, row ORDER BY day RANGE BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS val FROM ({countsketch_text(_DAYS, TINY, by='day, ')}) AS c")
def sliding_three_days(s: SparkSession, d: str) -> DataFrame:
    e = src.load(s, d, "events").select(F.floor(F.unix_timestamp("ts") / 86400).alias("day"), F.col("user_id").alias("idx"), F.round(F.col("value") * 100).cast("long").alias("val"))
    return protocol.running_sketches(maps.countsketch(e, TINY, by=("day",)), "day", back=2)


# --- streams ---
_ALL_DAYS = "SELECT CAST(floor(epoch(ts) / 86400) AS BIGINT) AS day, event_id AS idx, CAST(round(value * 100) AS BIGINT) AS val FROM events WHERE ts IS NOT NULL"


@query("stream_late_corrected", countsketch_text(_ALL_DAYS, TINY, by="day, "))
def stream_late_corrected(s: SparkSession, d: str) -> DataFrame:
    """Every seventh event comes after its window closed; the sketch of those alone completes the windows."""
    stream = _ended(sketch_stream.stream_sketch(_updates(s, d).where("idx % 7 <> 0"), TINY, "1 day", watermark="2 hours"))
    late = src.load(s, d, "events").where("event_id % 7 = 0").select("ts", F.col("event_id").alias("idx"), F.round(F.col("value") * 100).cast("long").alias("val"))
    made = sketch_stream.late_correction(stream, late, TINY, "1 day")
    return made.select(F.floor(F.unix_timestamp("window.start") / 86400).alias("day"), "rep", "row", "val")


@query("stream_decoded_users", heavy_text(BASE["users"], 0.12))
def stream_decoded_users(s: SparkSession, d: str) -> DataFrame:
    """Heavy users decoded after every micro-batch; those of the last batch, confirmed."""
    spec = SketchSpec.draw(17, 10, 3, seed=100)
    updates = _updates(s, d).select("ts", F.col("user").alias("idx"), "val")
    found = sketch_stream.decode_each_batch(sketch_stream.stream_sketch(updates, spec), spec, 0.12, sinks.workspace(s))
    last = found.join(F.broadcast(found.agg(F.max("batch").alias("batch"))), "batch")
    v = _vector(s, d, "users")
    exact = v.join(F.broadcast(last.select("idx")), "idx").groupBy("idx").agg(F.sum("val").alias("val"))
    return exact.join(F.broadcast(norms.exact_norm(v))).where("abs(val) >= 0.12 * norm").select("idx", "val")


@query("stream_joined_segments", "SELECT c_mktsegment AS segment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY 1")
def stream_joined_segments(s: SparkSession, d: str) -> DataFrame:
    static = src.load(s, d, "customer").select(F.col("c_custkey").alias("user"), F.col("c_mktsegment").alias("segment"))
    return _ended(_updates(s, d).join(static, "user").groupBy("segment").agg(F.count("*").alias("n")))


@query("stream_deduplicated", countsketch_text("SELECT event_id AS idx, CAST(round(value * 100) AS BIGINT) AS val FROM events", TINY))
def stream_deduplicated(s: SparkSession, d: str) -> DataFrame:
    """Every event sent twice and kept once."""
    twice = _updates(s, d).withColumn("again", F.explode(F.array(F.lit(0), F.lit(1)))).drop("again")
    once = twice.withWatermark("ts", "2 hours").dropDuplicatesWithinWatermark(["idx"])
    return _ended(sketch_stream.stream_sketch(once, TINY))


# --- sources and sinks ---
@query("formats_round_trip", "SELECT fmt, (SELECT count(*) FROM nation) AS n, (SELECT CAST(sum(n_regionkey) AS BIGINT) FROM nation) AS regions, (SELECT max(n_name) FROM nation) AS last FROM (SELECT unnest(['csv', 'json', 'orc', 'parquet']) AS fmt) AS f")
def formats_round_trip(s: SparkSession, d: str) -> DataFrame:
    nation, folder, out = src.load(s, d, "nation"), sinks.workspace(s), None
    schema = "n_nationkey INT, n_name STRING, n_regionkey INT"
    for fmt in ("csv", "json", "orc", "parquet"):
        sinks.write_result(nation, f"{folder}/nation.{fmt}", fmt)
        one = src.load(s, folder, "nation", fmt, schema).agg(F.count("*").alias("n"), F.sum("n_regionkey").alias("regions"), F.max("n_name").alias("last"))
        one = one.select(F.lit(fmt).alias("fmt"), "n", "regions", "last")
        out = one if out is None else out.unionByName(one)
    return out


@query("sketch_stored_and_refreshed", countsketch_text(BASE["quantity"], SMALL))
def sketch_stored_and_refreshed(s: SparkSession, d: str) -> DataFrame:
    """The sketch of the older lines, stored and read again, with only the newer lines scanned afterwards."""
    rows = src.load(s, d, "lineitem").select(F.col("l_partkey").alias("idx"), F.col("l_quantity").cast("long").alias("val"), "l_shipdate")
    path, old = sinks.workspace(s), F.coalesce(F.year("l_shipdate") < 1996, F.lit(True))
    sinks.write_sketch(maps.countsketch(rows.where(old), SMALL), SMALL, path)
    sketch, spec = sinks.read_sketch(s, path, SMALL)
    return sinks.refresh(sketch, rows.where(~old), spec)
