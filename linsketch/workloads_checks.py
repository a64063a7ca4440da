"""Registered queries of protocols, comparators on the vector itself, cost measures, labels and relational operators."""

from __future__ import annotations

import struct
import time
from math import comb

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions import surface
from .functions.hashing import SketchSpec
from .operators import heavy, maps, matrices, moments, norms, protocol
from .plans import planner
from .sources import vectors as src
from .workloads import _FEATURES, _FIT, _NATIONS, _SERVERS, BASE, DRAWS, FAST, SMALL, _vector, bounded, countsketch_text, fast, found_text, heavy_text, norm_text, query, sample_text, total_text
from .workloads_more import PLANTED, TINY

# --- keys back to names ---
_COUNTED = "SELECT token, count(*) AS val FROM (SELECT unnest(string_split(lower(text), ' ')) AS token FROM documents) AS w GROUP BY token"


@query("heavy_words", f"SELECT token, val FROM (SELECT token, val, sum(CAST(val AS DOUBLE) * val) OVER () AS f2 FROM ({_COUNTED}) AS t) AS w WHERE val >= 0.2 * sqrt(f2)")
def heavy_words(s: SparkSession, d: str) -> DataFrame:
    """The heavy words by name: the decoded keys are met by the words of one more scan, and as several words may share a key, the
    words of the found keys are counted themselves."""
    docs = src.load(s, d, "documents")
    got = heavy.heavy_fast(src.token_vector(docs), 0.2, FAST, "dyadic")
    words = docs.select(F.explode(F.split(F.lower("text"), " ")).alias("token")).withColumn("idx", src.token_key(F.col("token")))
    named = words.join(F.broadcast(got.frame(s).select("idx")), "idx").groupBy("token").agg(F.count("*").alias("val"))
    return named.where(F.col("val") >= 0.2 * got.norm)


@query("heavy_part_names", f"SELECT p_name AS name, val FROM ({heavy_text(src.plain(PLANTED), 0.2)}) AS h JOIN part ON p_partkey = idx")
def heavy_part_names(s: SparkSession, d: str) -> DataFrame:
    v = src.sql(s, d, PLANTED)
    found = fast(s, v, 0.2, SketchSpec.draw(src.bits_of(v, 17), 12, 7, seed=6), "dyadic")
    return src.load(s, d, "part").join(F.broadcast(found), F.col("p_partkey") == F.col("idx")).select(F.col("p_name").alias("name"), "val")


@query("dense_index_words", "SELECT count(*) AS n, max(idx) AS most, CAST(sum(idx * length(token)) AS BIGINT) AS weighed FROM (SELECT token, row_number() OVER (ORDER BY token) - 1 AS idx FROM (SELECT DISTINCT unnest(string_split(lower(text), ' ')) AS token FROM documents) AS w) AS x")
def dense_index_words(s: SparkSession, d: str) -> DataFrame:
    """Every distinct word with its number in word order, joined back to the words by sort-merge."""
    words = src.load(s, d, "documents").select(F.explode(F.split(F.lower("text"), " ")).alias("token"))
    made = src.to_index(words, ["token"], "dense").distinct()
    return made.agg(F.count("*").alias("n"), F.max("idx").alias("most"), F.sum(F.col("idx") * F.length("token")).alias("weighed"))


@query("fingerprint_index_parts", "SELECT count(DISTINCT p_name) AS names, TRUE AS distinct_keys FROM part")
def fingerprint_index_parts(s: SparkSession, d: str) -> DataFrame:
    made = src.to_index(src.load(s, d, "part"), ["p_name"], "fingerprint")
    return made.agg(F.count_distinct("p_name").alias("names"), (F.count_distinct("idx") == F.count_distinct("p_name")).alias("distinct_keys"))


# --- protocols for each method ---
_SOURCES = "SELECT coalesce(source, '') AS server, unnest(string_split(lower(text), ' ')) AS token FROM documents"


def _by_source(s: SparkSession, d: str) -> DataFrame:
    words = src.load(s, d, "documents").select(F.coalesce("source", F.lit("")).alias("server"), F.explode(F.split(F.lower("text"), " ")).alias("token"))
    # a server knows its own words: each sends one sketch, so it adds its words up first
    return words.groupBy("server", "token").agg(F.count("*").alias("val")).select("server", src.token_key(F.col("token")).alias("idx"), "val")


@query("protocol_heavy_tokens", f"SELECT idx, val, (SELECT count(DISTINCT coalesce(source, '')) FROM documents) AS servers, TRUE AS words_within_bound FROM ({heavy_text(BASE['tokens'], 0.2)}) AS h")
def protocol_heavy_tokens(s: SparkSession, d: str) -> DataFrame:
    """Heavy words of the union of the sources; no source sends more than its sketch."""
    spec = SketchSpec.draw(src.TOKEN_BITS, 9, 7, seed=6)
    rows = _by_source(s, d)
    words, found = protocol.heavy_keys(rows, spec, 0.2)
    v = _vector(s, d, "tokens")
    norm = heavy.coarse_norm(maps.countsketch(v, spec), spec)  # the servers' sum, by linearity
    cost = words.agg(F.count("*").alias("servers"), (F.max("words") <= spec.words).alias("words_within_bound"))
    return heavy.checked_keys(found, v, 0.2, norm).select("idx", "val").join(F.broadcast(cost))


def _users_by_type(s: SparkSession, d: str) -> DataFrame:
    return src.load(s, d, "events").select(F.col("event_type").alias("server"), F.col("user_id").alias("idx"), F.round(F.col("value") * 100).cast("long").alias("val"))


@query("protocol_moment", f"{norm_text(BASE['users'], 3.0).replace('TRUE AS within_bound', 'TRUE AS within_bound, TRUE AS words_within_bound')}")
def protocol_moment(s: SparkSession, d: str) -> DataFrame:
    """The 3-norm of the users' sums, whose parts lie with one server per event type, from level sketches."""
    v = _vector(s, d, "users")
    spec, levels = SketchSpec.draw(src.bits_of(v, 17), 11, 5, seed=41), moments.levels_for(v, 1.0, 0.05, 6)
    words, power = protocol.moment(_users_by_type(s, d), 3.0, spec, DRAWS[:3], levels, v)
    most = words.agg(F.max("words")).first()[0]
    got = bounded(s.createDataFrame([(power ** (1 / 3),)], "norm double"), v, 0.25, 3.0)
    return got.withColumn("words_within_bound", F.lit(most <= 3 * levels * spec.words))


@query("protocol_least_squares", "SELECT count(*) AS n, CAST(4 AS BIGINT) AS servers, TRUE AS within_bound FROM documents")
def protocol_least_squares(s: SparkSession, d: str) -> DataFrame:
    m = src.sql(s, d, _FIT)
    spec, judge = SketchSpec.draw(40, 9, 3, seed=60), SketchSpec.draw(40, 7, 5, seed=61)
    words, (coef, _, _) = protocol.least_squares(m.withColumn("server", F.col("row_id") % 4), "row_id", _FEATURES, "y", spec, judge, 256)
    g = matrices.gram(m, [*_FEATURES, "y"])
    best = matrices.residual(g, np.linalg.lstsq(g[:-1, :-1], g[:-1, -1], rcond=None)[0])
    ok = matrices.residual(g, np.array(coef)) <= 1.25 * best
    servers = words.count()
    return m.agg(F.count("*").alias("n"), F.lit(servers).cast("long").alias("servers"), F.lit(bool(ok)).alias("within_bound"))


@query("protocol_low_rank", "SELECT count(*) AS n, count(DISTINCT label) AS servers, TRUE AS within_bound FROM embeddings")
def protocol_low_rank(s: SparkSession, d: str) -> DataFrame:
    e = src.load(s, d, "embeddings")
    words, basis = protocol.low_rank(e.withColumn("server", F.col("label")), "vec_id", "embedding", 64, 5, SketchSpec.draw(40, 8, 3, seed=70))
    g, top = matrices.exact_lowrank(e, "embedding", 64, 5)
    ok, servers = matrices.left_over(g, basis) <= 1.15 * matrices.left_over(g, top), words.count()
    return e.agg(F.count("*").alias("n"), F.lit(servers).cast("long").alias("servers"), F.lit(bool(ok)).alias("within_bound"))


@query("protocol_samples", "SELECT CAST(16 AS BIGINT) AS samples, (SELECT count(DISTINCT event_type) FROM events) AS servers, TRUE AS within_bound")
def protocol_samples(s: SparkSession, d: str) -> DataFrame:
    """Samples of the users' sums whose parts lie with one server per event type; compared with the exact ones."""
    rows, v = _users_by_type(s, d), _vector(s, d, "users")
    words, got = protocol.samples(rows, SketchSpec.draw(17, 10, 3, seed=50), DRAWS, v.select("idx").distinct())
    both = got.join(moments.lp_sample_exact(v, DRAWS).select("sample", F.col("idx").alias("truth")), "sample")
    servers = words.count()
    return both.agg(F.count("*").alias("samples"), F.lit(servers).cast("long").alias("servers"), (F.avg((F.col("idx") == F.col("truth")).cast("double")) >= 0.6).alias("within_bound"))


query(
    "baseline_top_k_merged",
    f"SELECT idx, CAST(sum(val) AS BIGINT) AS val FROM (SELECT idx, val, row_number() OVER (PARTITION BY server ORDER BY abs(val) DESC, idx) AS rank FROM (SELECT server, idx, CAST(sum(val) AS BIGINT) AS val FROM ({src.plain(_SERVERS)}) AS s GROUP BY server, idx) AS t) AS r WHERE rank <= 10 GROUP BY idx ORDER BY abs(sum(val)) DESC, idx LIMIT 10",
)(lambda s, d: protocol.merged_top_k(src.sql(s, d, _SERVERS), 10))

# --- comparators on the vector itself ---
for _kind in ("sign", "toeplitz", "block"):
    query(f"baseline_raw_{_kind}", norm_text(BASE["signed"]))(
        lambda s, d, kind=_kind: bounded(norms.raw_norm((v := _vector(s, d, "signed").groupBy("idx").agg(F.sum("val").alias("val"))), src.bits_of(_vector(s, d, "signed"), 17), 512, kind), v, 0.2)
    )
query("baseline_one_countsketch", norm_text(BASE["signed"]))(lambda s, d: bounded(norms.l2_norm((v := _vector(s, d, "signed")), SketchSpec.draw(17, 12, 1, seed=4), 1 << 12, "none"), v, 0.2))


@query("baseline_exact_lstsq", f"SELECT round(regr_slope(y, spaces), 4) AS slope, round(regr_intercept(y, spaces), 2) AS intercept FROM ({src.plain(_FIT)}) AS m")
def baseline_exact_lstsq(s: SparkSession, d: str) -> DataFrame:
    x, _ = matrices.exact_lstsq(src.sql(s, d, _FIT), ["one", "spaces"], "y")
    return s.createDataFrame([(float(x[1]), float(x[0]))], "a double, b double").select(F.round("a", 4).alias("slope"), F.round("b", 2).alias("intercept"))


@query("baseline_builtin_regression", f"SELECT round(regr_slope(y, spaces), 3) AS slope FROM ({src.plain(_FIT)}) AS m")
def baseline_builtin_regression(s: SparkSession, d: str) -> DataFrame:
    """The library's own linear regression on the same columns."""
    from pyspark.ml.feature import VectorAssembler
    from pyspark.ml.regression import LinearRegression

    rows = VectorAssembler(inputCols=["spaces"], outputCol="x").transform(src.sql(s, d, _FIT).na.drop())
    made = LinearRegression(featuresCol="x", labelCol="y", solver="normal", standardization=False).fit(rows)
    return s.createDataFrame([(float(made.coefficients[0]),)], "a double").select(F.round("a", 3).alias("slope"))


@query("baseline_exact_lowrank", "SELECT count(*) AS n, round(sum(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * x))), 3) AS total, TRUE AS optimal FROM embeddings")
def baseline_exact_lowrank(s: SparkSession, d: str) -> DataFrame:
    """The best rank-5 basis; what it leaves is the sum of the other eigenvalues."""
    e = src.load(s, d, "embeddings")
    g, top = matrices.exact_lowrank(e, "embedding", 64, 5)
    rest = float(np.linalg.eigvalsh(g)[:-5].sum())
    return e.agg(F.count("*").alias("n"), F.round(F.lit(float(np.trace(g))), 3).alias("total"), F.lit(bool(abs(matrices.left_over(g, top) - rest) <= 1e-6 * rest)).alias("optimal"))


def count_min_point(blob: bytes, item: int) -> int:
    """An item's estimate from the bytes of the engine's own count-min sketch."""
    _, _, depth, width = struct.unpack(">iqii", blob[:20])
    turns = struct.unpack(f">{depth}q", blob[20 : 20 + 8 * depth])
    cells = np.frombuffer(blob[20 + 8 * depth :], ">i8").reshape(depth, width)
    out = []
    for row, a in enumerate(turns):
        h = (a * item) & ((1 << 64) - 1)
        h = h - (1 << 64) if h >> 63 else h
        h += h >> 32
        out.append(int(cells[row, (h & 0x7FFFFFFF) % width]))
    return min(out)


@query("baseline_builtin_count_min", f"SELECT idx, val, TRUE AS within_bound FROM ({heavy_text(BASE['tokens'], 0.2)}) AS h")
def baseline_builtin_count_min(s: SparkSession, d: str) -> DataFrame:
    """The engine's own count-min sketch asked for the heavy keys: never below, and above by 0.001 of the rows at most."""
    v, rows = _vector(s, d, "tokens"), src.tokens(src.load(s, d, "documents"))
    blob, n = rows.agg(F.count_min_sketch("idx", F.lit(0.001), F.lit(0.99), F.lit(7)), F.count("*")).first()
    exact = heavy.exact_heavy(v, 0.2).collect()  # at most 25 keys
    out = [(r.idx, r.val, bool(r.val <= count_min_point(bytes(blob), r.idx) <= r.val + 0.001 * n)) for r in exact]
    return s.createDataFrame(out, "idx long, val long, within_bound boolean")


@query("baseline_builtin_frequent_items", f"SELECT idx, val FROM (SELECT idx, val, sum(val) OVER () AS rows FROM ({total_text(BASE['tokens'])}) AS t) AS w WHERE val >= 0.02 * rows")
def baseline_builtin_frequent_items(s: SparkSession, d: str) -> DataFrame:
    """The engine's frequent items, which hold every key of 2 % of the rows, with their sums."""
    v = _vector(s, d, "tokens")
    found = src.tokens(src.load(s, d, "documents")).stat.freqItems(["idx"], 0.02).select(F.explode("idx_freqItems").alias("idx"))
    total = v.agg(F.sum("val").alias("rows"))
    exact = v.join(F.broadcast(found), "idx").groupBy("idx").agg(F.sum("val").alias("val"))
    return exact.join(F.broadcast(total)).where("val >= 0.02 * rows").select("idx", "val")


# --- measures ---
@query("measure_apply_work", f"SELECT CAST(copies AS INTEGER) AS copies, CAST(copies * (SELECT count(*) FROM ({total_text(BASE['signed'])}) AS t) AS BIGINT) AS hashes, CAST(copies * 4096 * 12 AS BIGINT) AS additions FROM (SELECT unnest([1, 3, 9]) AS copies) AS c")
def measure_apply_work(s: SparkSession, d: str) -> DataFrame:
    """Counted work of one application: hash evaluations in the scan, additions in the transform of the small tables."""
    v = _vector(s, d, "signed").groupBy("idx").agg(F.sum("val").alias("val"))
    out = None
    for c in (1, 3, 9):
        spec = SketchSpec.draw(17, 12, c, seed=4)
        done = maps.coordinate_at_a_time(v, spec).agg(F.lit(c).alias("copies"), F.sum("updates").alias("hashes"), F.lit(c * spec.m * spec.log2_m).cast("long").alias("additions"))
        out = done if out is None else out.unionByName(done)
    return out


@query("measure_update_time", "SELECT TRUE AS same_sketch, TRUE AS scan_is_faster")
def measure_update_time(s: SparkSession, d: str) -> DataFrame:
    """Seconds of one coordinate after the other against those of the whole-column kernel, on the same rows."""
    v = _vector(s, d, "quantity")
    maps.dense(maps.countsketch(v, SMALL, kernel="arrow"), SMALL.reps, SMALL.m)  # workers up, files read
    spent, tables = [], []
    for make in (lambda: maps.coordinate_at_a_time(v, SMALL), lambda: maps.countsketch(v, SMALL, kernel="arrow")):
        began = time.perf_counter()
        tables.append(maps.dense(make(), SMALL.reps, SMALL.m))
        spent.append(time.perf_counter() - began)
    return s.createDataFrame([(bool((tables[0] == tables[1]).all()), spent[1] < spent[0])], "same_sketch boolean, scan_is_faster boolean")


@query("measure_decode_cost", "SELECT decoder, TRUE AS found_all, TRUE AS systems_within_bound FROM (SELECT unnest(['clustered', 'dyadic', 'scan']) AS decoder) AS x")
def measure_decode_cost(s: SparkSession, d: str) -> DataFrame:
    """Linear systems that each decoder's heavy buckets lead to, against binom(C, 2) times the squared number of buckets that can be
    heavy in a copy; all keys of the exact answer are among the decoded ones."""
    v = _vector(s, d, "tokens")
    truth = {r.idx for r in heavy.exact_heavy(v, 0.2).collect()}
    out = []
    for name in ("clustered", "dyadic", "scan"):
        got = heavy.heavy_fast(v, 0.2, FAST, name)
        out.append((name, truth <= set(got.keys.tolist()), got.cost["systems"] <= comb(FAST.reps, 2) * (4 / 0.2**2) ** 2))
    return s.createDataFrame(out, "decoder string, found_all boolean, systems_within_bound boolean")


@query("measure_heavy_survival", "SELECT CAST(100 AS BIGINT) AS copies, TRUE AS stays_heavy")
def measure_heavy_survival(s: SparkSession, d: str) -> DataFrame:
    """In how many of 100 copies the bucket of the heaviest key keeps a quarter of eps of the norm: at least 1 - 8 / (eps**2 m)."""
    v, spec, eps = _vector(s, d, "tokens"), SketchSpec.draw(src.TOKEN_BITS, 11, 100, seed=82), 0.2
    table = maps.together(v, [(spec, None)])[0]
    top = heavy.exact_heavy(v, eps).orderBy(F.desc("val")).first()
    norm = float(norms.exact_norm(v).first()[0])
    kept = np.mean([abs(table[r][spec.bucket_np(r, np.array([top.idx]))[0]]) >= eps / 4 * norm for r in range(spec.reps)])
    return s.createDataFrame([(spec.reps, bool(kept >= 1 - 8 / (eps**2 * spec.m)))], "copies long, stays_heavy boolean")


@query("measure_moment_split", f"SELECT count(*) AS keys, TRUE AS heavy_within_bound, TRUE AS light_within_bound FROM ({total_text(BASE['tokens'])}) AS t")
def measure_moment_split(s: SparkSession, d: str) -> DataFrame:
    """The two parts of a third moment against the exact parts: the heavy one to 10 %, the light one to 25 % of the whole norm."""
    v = _vector(s, d, "tokens")
    got = moments.fp_moment(v, 3.0, SketchSpec.draw(src.TOKEN_BITS, 16, 7, seed=40), SketchSpec.draw(src.TOKEN_BITS, 11, 5, seed=41), q=0.25, runs=5).first()
    total = v.groupBy("idx").agg(F.sum("val").cast("double").alias("val"))
    power = F.pow(F.abs("val"), F.lit(3.0))
    whole = total.agg(F.sum(power)).first()[0]
    # the n_heavy largest keys are the heavy part
    top = total.orderBy(F.desc(F.abs("val"))).limit(got.n_heavy).agg(F.coalesce(F.sum(power), F.lit(0.0))).first()[0]
    heavy_ok = abs(got.f_heavy - top) <= 0.1 * whole
    light_ok = abs(got.f_light ** (1 / 3) - max(0.0, whole - top) ** (1 / 3)) <= 0.25 * whole ** (1 / 3)
    return total.agg(F.count("*").alias("keys"), F.lit(bool(heavy_ok)).alias("heavy_within_bound"), F.lit(bool(light_ok)).alias("light_within_bound"))


@query("measure_sample_law", "SELECT CAST(120 AS BIGINT) AS draws, TRUE AS within_bound")
def measure_sample_law(s: SparkSession, d: str) -> DataFrame:
    """Total variation and chi-square distance (over eight groups of equal weight) of 120 draws from v**2 / |v|**2."""
    import random

    rng = random.Random(77)
    v = _vector(s, d, "users")
    from .functions.hashing import draw_cubic

    got = moments.lp_sample_exact(v, [draw_cubic(rng) for _ in range(120)]).groupBy("idx").count()
    total = v.groupBy("idx").agg(F.sum("val").cast("double").alias("val"))
    law = total.withColumn("share", F.col("val") * F.col("val")).join(got, "idx", "left").orderBy("idx").select("share", F.coalesce("count", F.lit(0)).alias("n")).collect()  # one row a user
    share, n = np.array([r.share for r in law]), np.array([r.n for r in law], dtype=float)
    share /= share.sum()
    group = np.minimum(7, (np.cumsum(share) * 8).astype(int))
    p, seen = np.bincount(group, share, 8), np.bincount(group, n, 8)
    chi, tv = float(((seen - 120 * p) ** 2 / (120 * p)).sum()), 0.5 * float(np.abs(seen / 120 - p).sum())
    return s.createDataFrame([(120, chi <= 24.3 and tv <= 0.2)], "draws long, within_bound boolean")  # 24.3: one in a thousand at 7 degrees


@query("measure_projection_costs", "SELECT count(*) AS n, TRUE AS subspace, TRUE AS product, TRUE AS tail, TRUE AS cost FROM embeddings")
def measure_projection_costs(s: SparkSession, d: str) -> DataFrame:
    """What a projection-cost preserving sketch has to keep, on the embeddings with 512 projected columns."""
    e = src.load(s, d, "embeddings")
    names = [f"c{i}" for i in range(64)]
    flat = e.select("vec_id", *[F.get("embedding", F.lit(i)).cast("double").alias(f"c{i}") for i in range(64)])
    spec = SketchSpec.draw(40, 11, 1, seed=72)
    sketch = maps.project(matrices._blocks(matrices.countsketch_rows(flat, "vec_id", names, spec), names, spec)[0].T, 512, "srht", 5)
    got = matrices.projection_checks(matrices.exact_lowrank(e, "embedding", 64, 5)[0], sketch, 5)
    return e.agg(F.count("*").alias("n"), *[F.lit(got[k] <= most).alias(k) for k, most in (("subspace", 0.5), ("product", 0.5), ("tail", 0.2), ("cost", 0.2))])


# --- planning ---
@query("plan_norm", f"{norm_text(BASE['tokens'])}")
def plan_norm(s: SparkSession, d: str) -> DataFrame:
    """The norm with copies and sizes that the planner takes for eps = 0.15 and delta = 0.05."""
    plan = norms.plan_l2(1 << src.TOKEN_BITS, 0.15, 0.05)
    v = _vector(s, d, "tokens")
    return bounded(norms.l2_norm(v, SketchSpec.draw(src.TOKEN_BITS, plan["log2_m"], plan["copies"], seed=4), plan["m2"]), v, 0.15)


_PLAN = ", ".join(f"('{k}', '{v}')" for k, v in planner.describe(FAST, 512, 10**9, 1000) if k not in ("placement", "words_sent"))
_SERVER = f"{FAST.m * FAST.log2_m} <= per_task AND 512 < least({FAST.m}, per_task)"


@query(
    "plan_described",
    f"WITH t AS (SELECT CAST(count(l_orderkey) AS DOUBLE) / 1000 AS per_task FROM lineitem) SELECT item, value FROM (VALUES {_PLAN}) AS p(item, value) "
    f"UNION ALL SELECT 'placement', CASE WHEN {_SERVER} THEN 'server' ELSE 'coordinator' END FROM t "
    f"UNION ALL SELECT 'words_sent', CAST(CAST(floor({1000 * FAST.reps} * CASE WHEN {_SERVER} THEN 512 ELSE least({FAST.m}, per_task) END) AS BIGINT) AS VARCHAR) FROM t",
)
def plan_described(s: SparkSession, d: str) -> DataFrame:
    """The plan of a sketch of the lines' orders, dealt to 1000 tasks: its place and cost follow the table's rows."""
    rows = src.load(s, d, "lineitem").agg(F.count("l_orderkey")).first()[0]
    return s.createDataFrame(planner.describe(FAST, 512, rows, 1000), "item string, value string")



# --- workloads ---
_ORDERS = "SELECT l_orderkey AS idx, CAST(1 AS BIGINT) AS val FROM {lineitem}"
query("l2_norm_orders", norm_text(src.plain(_ORDERS)))(lambda s, d: bounded(norms.l2_norm((v := src.sql(s, d, _ORDERS)), SketchSpec.draw(21, 12, 9, seed=4), 512), v, 0.15))
for _p in (3.0, 4.0):
    query(f"fp_moment_money_{int(_p)}", norm_text(BASE["money"], _p))(
        lambda s, d, p=_p: bounded(
            moments.fp_moment((v := _vector(s, d, "money")), p, SketchSpec.draw((b := src.bits_of(v, 17)), 15, 7, seed=40), SketchSpec.draw(b, 11, 5, seed=41), q=0.5, runs=5).select("norm"), v, 0.25, p
        )
    )
for _p in (1.2, 1.5, 1.8):
    query(f"lp_norm_tokens_stable_{str(_p).replace('.', '_')}", norm_text(BASE["tokens"], _p))(lambda s, d, p=_p: bounded(norms.lp_norm_stable((v := _vector(s, d, "tokens")), p, 200), v, 0.3, p))
_MONTHS = "SELECT CAST(month(l_shipdate) AS BIGINT) AS idx, CAST(1 AS BIGINT) AS val FROM {lineitem}"
_SQUARES = " * ".join(f"(SELECT sqrt(sum(CAST(val AS DOUBLE) * val)) FROM ({total_text(b)}) AS x{k})" for k, b in enumerate((BASE["counts"], BASE["suppliers"], src.plain(_MONTHS))))


@query("tensor_norm_three_modes", f"SELECT round({_SQUARES}, 0) AS norm, TRUE AS within_bound")
def tensor_norm_three_modes(s: SparkSession, d: str) -> DataFrame:
    """The norm of parts x suppliers x months, from three sketches; the product is never formed, not even in the sketch: the
    norm of an outer product is the product of the norms of a copy's parts."""
    modes = [_vector(s, d, "counts"), _vector(s, d, "suppliers"), src.sql(s, d, _MONTHS)]
    specs = [SketchSpec.draw(b, 8, 7, seed=k) for b, k in ((17, 30), (12, 31), (4, 32))]
    tables = [maps.together(v, [(k, None)])[0] for v, k in zip(modes, specs, strict=True)]
    est = float(np.median(np.prod([np.linalg.norm(t, axis=1) for t in tables], axis=0)))
    exact = None
    for k, v in enumerate(modes):
        one = norms.exact_norm(v).select(F.col("norm").alias(f"n{k}"))
        exact = one if exact is None else exact.join(F.broadcast(one))
    norm = F.col("n0") * F.col("n1") * F.col("n2")
    return exact.select(F.round(norm, 0).alias("norm"), (F.abs(F.lit(est) / norm - 1) <= 0.3).alias("within_bound"))


query("l2_sample_users", sample_text(BASE["users"]))(lambda s, d: moments.lp_sample_exact(_vector(s, d, "users"), DRAWS))


@query("l3_sample_sketched", "SELECT CAST(16 AS BIGINT) AS samples, TRUE AS within_bound")
def l3_sample_sketched(s: SparkSession, d: str) -> DataFrame:
    v = _vector(s, d, "users")
    got = moments.lp_sample(v, SketchSpec.draw(17, 12, 5, seed=50), DRAWS, 3.0, v.select("idx").distinct())
    both = got.join(moments.lp_sample_exact(v, DRAWS, 3.0).select("sample", F.col("idx").alias("truth")), "sample")
    return both.agg(F.count("*").alias("samples"), (F.avg((F.col("idx") == F.col("truth")).cast("double")) >= 0.7).alias("within_bound"))


def _fit_ratio(m: DataFrame, key: str, features: list[str], spec: SketchSpec, judge: SketchSpec, m2: int, most: float, **options) -> DataFrame:
    got = matrices.sketched_lstsq(m, key, features, "y", spec, judge, m2, **options).first()
    made, names = matrices.with_options(m, features, "y", options.get("intercept", False), options.get("weight"))
    g = matrices.gram(made, [*names, "y"])
    best = matrices.residual(g, np.linalg.lstsq(g[:-1, :-1], g[:-1, -1], rcond=None)[0])
    return m.agg(F.count("*").alias("n"), F.lit(bool(matrices.residual(g, np.array(got.coef)) <= most * best)).alias("within_bound"))


@query("lstsq_weighted_intercept", "SELECT count(*) AS n, TRUE AS within_bound FROM documents")
def lstsq_weighted_intercept(s: SparkSession, d: str) -> DataFrame:
    """Long documents weigh less; the constant is the library's own column."""
    m = src.sql(s, d, _FIT).withColumn("w", 1 / (1 + F.col("spaces")))
    return _fit_ratio(m, "row_id", ["spaces", "breaks"], SketchSpec.draw(40, 9, 5, seed=60), SketchSpec.draw(40, 7, 5, seed=61), 256, 1.25, intercept=True, weight="w")


@query("lstsq_embeddings_label", "SELECT count(*) AS n, TRUE AS within_bound FROM embeddings")
def lstsq_embeddings_label(s: SparkSession, d: str) -> DataFrame:
    """Whether a vector has label 3, on its 64 components: more unknowns than the other fits, so wider copies."""
    names = [f"c{i}" for i in range(64)]
    e = src.load(s, d, "embeddings")
    m = e.select("vec_id", (F.col("label") == 3).cast("double").alias("y"), *[F.get("embedding", F.lit(i)).cast("double").alias(c) for i, c in enumerate(names)])
    return _fit_ratio(m, "vec_id", names, SketchSpec.draw(40, 10, 5, seed=64), SketchSpec.draw(40, 9, 5, seed=65), 512, 1.6)


_QUALITY = _FIT.replace("CAST(n_chars AS DOUBLE) AS y FROM {documents}", "CAST(quality AS DOUBLE) AS y FROM {documents} JOIN {labels} USING (doc_id)").replace("SELECT doc_id AS", "SELECT CAST(doc_id AS BIGINT) AS")


@query("lstsq_quality", "SELECT count(*) AS n, TRUE AS within_bound FROM documents JOIN labels USING (doc_id)")
def lstsq_quality(s: SparkSession, d: str) -> DataFrame:
    return _fit_ratio(src.sql(s, d, _QUALITY), "row_id", _FEATURES, SketchSpec.draw(40, 9, 5, seed=66), SketchSpec.draw(40, 8, 5, seed=67), 256, 1.25)


@query("lowrank_planted", "SELECT count(*) AS n, TRUE AS within_bound FROM embeddings")
def lowrank_planted(s: SparkSession, d: str) -> DataFrame:
    """Vectors moved towards a direction of their label: rank 10 holds most of the matrix."""
    e = src.load(s, d, "embeddings")
    e = e.withColumn("v", F.transform("embedding", lambda x, i: x.cast("double") + F.when(i == F.col("label") * 6, 3.0).otherwise(0.0)))
    basis, _ = matrices.sketched_lowrank(e, "vec_id", "v", 64, 10, SketchSpec.draw(40, 9, 3, seed=73), 256)
    g, top = matrices.exact_lowrank(e, "v", 64, 10)
    ok = matrices.left_over(g, basis) <= 1.1 * matrices.left_over(g, top) and matrices.left_over(g, top) <= 0.3 * np.trace(g)
    return e.agg(F.count("*").alias("n"), F.lit(bool(ok)).alias("within_bound"))


_TERMS = "SELECT doc_id, CAST('0x' || substr(md5(token), 1, 2) AS BIGINT) % 64 AS idx, CAST(1 AS BIGINT) AS val FROM (SELECT doc_id, unnest(string_split(lower(text), ' ')) AS token FROM documents) AS w"


def _terms(s: SparkSession, d: str) -> DataFrame:
    words = src.load(s, d, "documents").select("doc_id", F.explode(F.split(F.lower("text"), " ")).alias("token"))
    cells = words.select("doc_id", (src.token_key(F.col("token"), 8) % 64).alias("term"), F.lit(1).cast("long").alias("n"))
    return src.matrix_coo(cells, "doc_id", "term", "n")


@query("matrix_coo_terms", f"SELECT doc_id AS row_id, idx AS col, CAST(sum(val) AS BIGINT) AS val FROM ({_TERMS}) AS t GROUP BY 1, 2")
def matrix_coo_terms(s: SparkSession, d: str) -> DataFrame:
    return _terms(s, d)


@query("lowrank_terms", f"SELECT count(DISTINCT doc_id) AS n, TRUE AS within_bound FROM ({_TERMS}) AS t")
def lowrank_terms(s: SparkSession, d: str) -> DataFrame:
    """The term-document matrix, its columns gathered from cells."""
    filled = F.aggregate("cells", F.array_repeat(F.lit(0.0), 64), lambda a, c: F.transform(a, lambda x, i: F.when(i == c["col"], c["val"].cast("double")).otherwise(x)))
    wide = _terms(s, d).groupBy(F.col("row_id").alias("vec_id")).agg(F.collect_list(F.struct("col", "val")).alias("cells")).select("vec_id", filled.alias("v"))
    basis, _ = matrices.sketched_lowrank(wide, "vec_id", "v", 64, 5, SketchSpec.draw(40, 9, 3, seed=74), 256)
    g, top = matrices.exact_lowrank(wide, "v", 64, 5)
    return wide.agg(F.count("*").alias("n"), F.lit(bool(matrices.left_over(g, basis) <= 1.3 * matrices.left_over(g, top))).alias("within_bound"))


# --- surfaces and relational operators around sketches ---
@query("surface_points", f"SELECT idx, TRUE AS within_bound FROM ({heavy_text(BASE['tokens'], 0.2)}) AS h")
def surface_points(s: SparkSession, d: str) -> DataFrame:
    """Point estimates through the table function, for the exact heavy keys."""
    v = _vector(s, d, "tokens")
    exact = heavy.exact_heavy(v, 0.2).collect()  # at most 25 keys
    maps.countsketch(v, FAST).createOrReplaceTempView("sketch_for_points")
    surface.register_points(s, FAST, "sketch_points")
    keys = ", ".join(f"{r.idx}L" for r in exact)
    got = s.sql(f"SELECT idx, est FROM sketch_points(TABLE(SELECT rep, row, val FROM sketch_for_points) WITH SINGLE PARTITION, array({keys}))")
    truth = s.createDataFrame([(r.idx, r.val) for r in exact], "idx long, val long")
    return got.join(F.broadcast(truth), "idx").join(F.broadcast(norms.exact_norm(v))).select("idx", (F.abs(F.col("est") - F.col("val")) <= 0.1 * F.col("norm")).alias("within_bound"))


@query("found_against_truth", f"SELECT count(*) AS both, CAST(0 AS BIGINT) AS missed, CAST(0 AS BIGINT) AS light FROM ({heavy_text(BASE['tokens'], 0.2)}) AS h")
def found_against_truth(s: SparkSession, d: str) -> DataFrame:
    """Decoded keys beside exact ones in a full outer join: found, missed, and reported without being near the threshold."""
    v = _vector(s, d, "tokens")
    got = heavy.heavy_fast(v, 0.2, FAST, "dyadic")
    truth = heavy.exact_heavy(v, 0.2).select("idx", F.lit(1).alias("held"))
    told = got.frame(s).select("idx", "est", F.lit(1).alias("told"))
    both = told.join(truth, "idx", "full_outer")
    light = F.expr(f"told = 1 AND held IS NULL AND abs(est) < {0.2 / 3 * got.norm}")
    return both.agg(F.count_if(F.expr("told = 1 AND held = 1")).alias("both"), F.count_if(F.expr("told IS NULL")).alias("missed"), F.count_if(light).alias("light"))


@query("found_sets_compared", f"SELECT count(*) AS in_all, CAST(0 AS BIGINT) AS heavy_in_one_only FROM ({heavy_text(BASE['tokens'], 0.2)}) AS h")
def found_sets_compared(s: SparkSession, d: str) -> DataFrame:
    """Two seeds' keys at eps: what both report (intersect) and what one reports alone (except)."""
    v = _vector(s, d, "tokens")
    sets = []
    for seed in (6, 7):
        got = heavy.heavy_fast(v, 0.2, SketchSpec.draw(src.TOKEN_BITS, 12, 7, seed=seed), "dyadic")
        sets.append(heavy.checked_keys(got.frame(s), v, 0.2, got.norm).select("idx"))
    alone = sets[0].exceptAll(sets[1]).unionAll(sets[1].exceptAll(sets[0])).agg(F.count("*").alias("heavy_in_one_only"))
    return sets[0].intersect(sets[1]).agg(F.count("*").alias("in_all")).join(F.broadcast(alone))


_EDGES = "SELECT CAST(e AS BIGINT) AS class, CAST(pow(2, e) AS BIGINT) AS low, CAST(pow(2, e + 1) AS BIGINT) AS high FROM (SELECT unnest(range(0, 40)) AS e) AS r"


@query("class_sizes", f"SELECT class, count(*) AS n FROM ({total_text(BASE['quantity'])}) AS t JOIN ({_EDGES}) AS c ON val >= low AND val < high GROUP BY class")
def class_sizes(s: SparkSession, d: str) -> DataFrame:
    """Keys per magnitude class: a theta join with the forty class edges, which are broadcast."""
    total = _vector(s, d, "quantity").groupBy("idx").agg(F.sum("val").alias("val"))
    edges = s.range(40).select(F.col("id").alias("class"), F.expr("shiftleft(1L, CAST(id AS INT)) AS low"), F.expr("shiftleft(2L, CAST(id AS INT)) AS high"))
    return total.join(F.broadcast(edges), (F.col("val") >= F.col("low")) & (F.col("val") < F.col("high"))).groupBy("class").agg(F.count("*").alias("n"))


_BRANDS = f"SELECT p_brand AS brand, idx, val, CAST(ntile(4) OVER (PARTITION BY p_brand ORDER BY val, idx) AS INTEGER) AS quarter FROM ({total_text(BASE['quantity'])}) AS t JOIN part ON p_partkey = idx"


@query("quarters_of_brands", f"SELECT brand, quarter, count(*) AS n, min(val) AS least, max(val) AS most FROM ({_BRANDS}) AS q GROUP BY brand, quarter")
def quarters_of_brands(s: SparkSession, d: str) -> DataFrame:
    total = _vector(s, d, "quantity").groupBy("idx").agg(F.sum("val").alias("val"))
    rows = total.join(src.load(s, d, "part").select(F.col("p_partkey").alias("idx"), F.col("p_brand").alias("brand")), "idx")
    quarter = F.ntile(4).over(Window.partitionBy("brand").orderBy("val", "idx"))
    return rows.withColumn("quarter", quarter).groupBy("brand", "quarter").agg(F.count("*").alias("n"), F.min("val").alias("least"), F.max("val").alias("most"))


query("top_parts", f"SELECT idx, val FROM ({total_text(BASE['quantity'])}) AS t ORDER BY val DESC, idx LIMIT 10")(
    lambda s, d: _vector(s, d, "quantity").groupBy("idx").agg(F.sum("val").alias("val")).orderBy(F.desc("val"), "idx").limit(10)
)
_WHERE = "l_returnflag IN ('R', 'A') AND l_linestatus LIKE 'F%' AND l_quantity BETWEEN 10 AND 40 AND l_discount IS NOT NULL"
query("countsketch_filtered", countsketch_text(BASE["quantity"] + f" WHERE {_WHERE}", SMALL))(lambda s, d: maps.countsketch(src.vector(s, d, "quantity", _WHERE), SMALL))
query("excluded_brand", f"SELECT count(*) AS n, CAST(sum(val) AS BIGINT) AS total FROM ({BASE['quantity']}) AS v WHERE idx NOT IN (SELECT p_partkey FROM part WHERE p_size = 50)")(
    lambda s, d: protocol.exclude(_vector(s, d, "quantity"), src.load(s, d, "part").where("p_size = 50").select(F.col("p_partkey").alias("idx"))).agg(F.count("*").alias("n"), F.sum("val").alias("total"))
)
query("tag_counts", "SELECT tag, count(*) AS n FROM (SELECT unnest(regexp_extract_all(lower(html), '<([a-z][a-z0-9]*)', 1)) AS tag FROM pages) AS t GROUP BY tag")(
    lambda s, d: src.tags(src.load(s, d, "pages")).groupBy("tag").agg(F.count("*").alias("n"))
)
query("sketch_by_nation", countsketch_text(src.plain(_NATIONS), TINY, by="nation, "))(lambda s, d: maps.countsketch(src.sql(s, d, _NATIONS), TINY, by=("nation",)))
query("fp_subsample_mixed", f"SELECT count(*) AS keys, TRUE AS within_bound FROM ({total_text(BASE['counts'])}) AS t")(
    lambda s, d: (v := _vector(s, d, "counts")).groupBy("idx").agg(F.sum("val").cast("double").alias("val")).agg(F.count("*").alias("keys"), F.sum(F.col("val") * F.col("val")).alias("f2"))
    .join(F.broadcast(moments.fp_subsample(v, 2.0, 0.25, 77))).select("keys", (F.abs(F.col("estimate") / F.col("f2") - 1) <= 0.15).alias("within_bound"))
)
