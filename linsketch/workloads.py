"""The registered queries: each method, comparator, measure and surrounding operator over whole tables, with SQL.

Exact sketches are compared bit by bit with SQL text made from the same spec.  Estimates are compared with the
exact value and a flag that says whether the estimate lies within the stated bound."""

from __future__ import annotations

import random
from collections.abc import Callable
from math import comb

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.hashing import P, SketchSpec, draw_cubic, exponential_sql, linear_bucket_sql, sign_sql, unit_sql
from .operators import heavy, maps, matrices, moments, norms, protocol
from .plans import planner
from .sources import sinks
from .sources import vectors as src
from .streaming import sketch_stream

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}

SMALL = SketchSpec.draw(17, 8, 3, seed=2)
SPARSE = SketchSpec.draw(28, 8, 3, seed=3)
TOKEN = SketchSpec.draw(src.TOKEN_BITS, 14, 9, seed=4)
FAST = SketchSpec.draw(src.TOKEN_BITS, 12, 7, seed=6)
MODES = [SketchSpec.draw(17, 5, 3, seed=8), SketchSpec.draw(12, 4, 3, seed=9)]
PAIRS = [SketchSpec.draw(16, 8, 5, seed=10), SketchSpec.draw(16, 8, 5, seed=12)]
_rng = random.Random(99)
COIN, KEEP, FLIPS = draw_cubic(_rng), draw_cubic(_rng), draw_cubic(_rng)
DRAWS = [draw_cubic(_rng) for _ in range(16)]
BASE = {k: src.plain(v) for k, v in src.VECTORS.items()} | {"tokens": src.TOKENS_SQL}


def query(name: str, oracle: str | None = None):
    def keep(function):
        QUERIES[name] = function
        if oracle:
            ORACLES[name] = oracle
        return function

    return keep


def _vector(spark: SparkSession, sf: str, name: str) -> DataFrame:
    return src.token_vector(src.load(spark, sf, "documents")) if name == "tokens" else src.vector(spark, sf, name)


def countsketch_text(base: str, spec: SketchSpec, by: str = "") -> str:
    parts = [f"SELECT {by}CAST({r} AS INTEGER) AS rep, {spec.bucket_sql(r)} AS row, {spec.sign_sql(r)} * val AS v FROM ({base}) AS base{r}" for r in range(spec.reps)]
    return f"SELECT {by}rep, CAST(row AS BIGINT) AS row, CAST(sum(v) AS BIGINT) AS val FROM ({' UNION ALL '.join(parts)}) AS u GROUP BY {by}rep, row"


def total_text(base: str) -> str:
    return f"SELECT idx, CAST(sum(val) AS BIGINT) AS val FROM ({base}) AS b GROUP BY idx"


def heavy_text(base: str, eps: float, p: float = 2.0) -> str:
    """One pass over the totals: the norm is a window over all of them, so nothing is referred to twice."""
    weighed = f"SELECT idx, val, sum(pow(abs(CAST(val AS DOUBLE)), {p})) OVER () AS power FROM ({total_text(base)}) AS t"
    return f"SELECT idx, val FROM ({weighed}) AS w WHERE abs(val) >= {eps} * pow(power, {1 / p})"


def found_text(base: str, eps: float, p: float = 2.0) -> str:
    """Exactly the keys at eps of the norm; estimates within the bound; no key reported under a third of eps."""
    return f"SELECT idx, val, TRUE AS within_bound, CAST(0 AS BIGINT) AS light FROM ({heavy_text(base, eps, p)}) AS h"


def norm_text(base: str, p: float = 2.0) -> str:
    return f"SELECT round(pow(sum(pow(abs(CAST(val AS DOUBLE)), {p})), {1 / p}), 3) AS norm, TRUE AS within_bound FROM ({total_text(base)}) AS t"


def bounded(estimate: DataFrame, vector: DataFrame, bound: float, p: float = 2.0) -> DataFrame:
    est = float(estimate.first()[0])
    exact = norms.exact_norm(vector, p)
    return exact.select(F.round("norm", 3).alias("norm"), (F.abs(F.lit(est) / F.col("norm") - 1) <= bound).alias("within_bound"))


# --- linear maps ---
for _name, _spec in (("counts", SMALL), ("signed", SMALL), ("money", SMALL), ("sparse", SPARSE), ("users", SMALL)):
    query(f"countsketch_{_name}", countsketch_text(BASE[_name], _spec))(lambda s, d, n=_name, k=_spec: maps.countsketch(_vector(s, d, n), k))
query("countsketch_tokens", countsketch_text(BASE["tokens"], SketchSpec.draw(src.TOKEN_BITS, 8, 3, seed=2)))(
    lambda s, d: maps.countsketch(src.tokens(src.load(s, d, "documents")), SketchSpec.draw(src.TOKEN_BITS, 8, 3, seed=2))
)
query("countsketch_tokens_kernel", countsketch_text(BASE["tokens"], SketchSpec.draw(src.TOKEN_BITS, 8, 3, seed=2)))(
    lambda s, d: maps.countsketch(_vector(s, d, "tokens"), SketchSpec.draw(src.TOKEN_BITS, 8, 3, seed=2))
)
query("countsketch_dense_kernel", f"SELECT * FROM ({countsketch_text(BASE['signed'], SMALL)}) AS c WHERE val <> 0")(
    lambda s, d: maps.countsketch(_vector(s, d, "signed"), SMALL, kernel="arrow").where("val <> 0")
)


@query("linear_hash_countsketch", f"SELECT {linear_bucket_sql('idx', 48271, 11, 64)} AS row, CAST(sum({sign_sql('idx', FLIPS)} * val) AS BIGINT) AS val FROM ({BASE['quantity']}) AS b GROUP BY 1")
def linear_hash_countsketch(s, d):
    v = _vector(s, d, "quantity").select(F.expr(linear_bucket_sql("idx", 48271, 11, 64)).alias("row"), (F.expr(sign_sql("idx", FLIPS)) * F.col("val")).alias("val"))
    return v.groupBy("row").agg(F.sum("val").alias("val"))


_ROWS = [3, 17, 40, 77, 101, 130, 200, 251]


@query(
    "hadamard_signed",
    f"WITH c AS ({countsketch_text(BASE['signed'], SMALL)}), r AS (SELECT unnest({_ROWS}) AS out) SELECT rep, CAST(out AS BIGINT) AS row, "
    f"CAST(sum(val * {sign_sql('row', FLIPS)} * (1 - 2 * (CAST(bit_count(row & out) AS BIGINT) % 2))) AS BIGINT) AS val FROM c, r GROUP BY rep, out",
)
def hadamard_signed(s, d):
    return maps.hadamard_sql(maps.countsketch(_vector(s, d, "signed"), SMALL), _ROWS, FLIPS)


@query("sketch_difference", countsketch_text(f"SELECT idx, val FROM ({BASE['signed']}) AS a UNION ALL SELECT idx, -val FROM ({BASE['quantity']}) AS b", SMALL))
def sketch_difference(s, d):
    return maps.subtract(maps.countsketch(_vector(s, d, "signed"), SMALL), maps.countsketch(_vector(s, d, "quantity"), SMALL))


# --- norms ---
query("square_sums_signed", f"SELECT rep, CAST(sum(CAST(val AS HUGEINT) * val) AS DOUBLE) AS f2 FROM ({countsketch_text(BASE['signed'], SMALL)}) AS c GROUP BY rep")(
    lambda s, d: norms.square_sums(maps.countsketch(_vector(s, d, "signed"), SMALL))
)
for _jl in ("srht", "sign", "toeplitz", "block", "none"):
    query(f"l2_norm_tokens_{_jl}", norm_text(BASE["tokens"]))(
        lambda s, d, jl=_jl: bounded(norms.l2_norm((v := _vector(s, d, "tokens")), SketchSpec.draw(src.TOKEN_BITS, 12, 9, seed=4), 512, jl), v, 0.15)
    )
for _how in ("mean", "single"):
    query(f"l2_norm_tokens_{_how}_copy", norm_text(BASE["tokens"]))(lambda s, d, how=_how: bounded(norms.l2_norm((v := _vector(s, d, "tokens")), TOKEN, 512, combine=how), v, 0.3))
for _name in ("counts", "signed", "money"):
    query(f"l2_norm_{_name}", norm_text(BASE[_name]))(lambda s, d, n=_name: bounded(norms.l2_norm((v := _vector(s, d, n)), SketchSpec.draw(17, 12, 9, seed=4), 512), v, 0.15))
SHAPE = norms.Reshape.plan(1.8)
query("lp_norm_reshaped_mixed", norm_text(BASE["tokens"], 1.8))(lambda s, d: bounded(norms.lp_norm_reshaped((v := _vector(s, d, "tokens")), SHAPE), v, 0.25, 1.8))
for _how in ("entrywise", "sketch"):

    @query(f"lp_norm_reshaped_{_how}", norm_text(BASE["tokens"], 1.8).replace("within_bound", "biased_upwards"))
    def lp_norm_reshaped_entrywise(s: SparkSession, d: str, how: str = _how) -> DataFrame:
        """One exponent throughout: above the norm by up to (columns)**(1/r - 1/p), here 256 columns."""
        v = _vector(s, d, "tokens")
        ratio = F.lit(float(norms.lp_norm_reshaped(v, SHAPE, how).first()[0])) / F.col("norm")
        most = 256 ** (1 / SHAPE.r - 1 / SHAPE.p)
        return norms.exact_norm(v, 1.8).select(F.round("norm", 3).alias("norm"), ((ratio > 1.1) & (ratio < 1.3 * most)).alias("biased_upwards"))


for _p in (1.2, 1.5):
    query(f"lp_norm_reshaped_signed_{str(_p).replace('.', '_')}", norm_text(BASE["signed"], _p))(
        lambda s, d, p=_p: bounded(norms.lp_norm_reshaped((v := _vector(s, d, "signed")), norms.Reshape(p, 1.1, 64, 5, 1024)), v, 0.3, p)
    )
query("baseline_unreshaped_embedding", norm_text(BASE["signed"], 1.8))(lambda s, d: bounded(norms.lp_norm_unreshaped((v := _vector(s, d, "signed")), 1.8), v, 0.3, 1.8))
query("lp_norm_stable", norm_text(BASE["users"], 1.5))(lambda s, d: bounded(norms.lp_norm_stable((v := _vector(s, d, "users")), 1.5), v, 0.3, 1.5))
for _p in (1.5, 2.0, 3.0):
    query(f"baseline_exact_norm_{str(_p).replace('.', '_')}", norm_text(BASE["money"], _p))(
        lambda s, d, p=_p: norms.exact_norm(_vector(s, d, "money"), p).select(F.round("norm", 3).alias("norm"), F.lit(True).alias("within_bound"))
    )

# --- heavy hitters: found by sketch; only the found keys are added up, for comparison ---
def slow(s: SparkSession, d: str, name: str, eps: float, spec: SketchSpec, whole: bool = False, **kw) -> DataFrame:
    v = _vector(s, d, name)
    found, norm = heavy.heavy_l2(v, eps, spec, None if whole else v, **kw)
    return heavy.checked_keys(found, v, eps, norm)


def fast(s: SparkSession, v: DataFrame, eps: float, spec: SketchSpec, *how: str) -> DataFrame:
    got = heavy.heavy_fast(v, eps, spec, *how)
    return heavy.checked_keys(got.frame(s), v, eps, got.norm)


query("heavy_l2_tokens", found_text(BASE["tokens"], 0.2))(lambda s, d: slow(s, d, "tokens", 0.2, TOKEN))
query("heavy_l2_whole_domain", found_text(BASE["tokens"], 0.2))(lambda s, d: slow(s, d, "tokens", 0.2, TOKEN, whole=True))
THREE = SketchSpec.draw(src.TOKEN_BITS, 12, 3, seed=6)
for _dec, _inv, _spec in (("scan", "progressive", FAST), ("dyadic", "progressive", FAST), ("scan", "subsets", THREE), ("scan", "forward", FAST)):
    query(f"heavy_fast_tokens_{_dec}_{_inv}", found_text(BASE["tokens"], 0.2))(lambda s, d, a=_dec, b=_inv, k=_spec: fast(s, _vector(s, d, "tokens"), 0.2, k, a, b))


@query("heavy_lp3_tokens", found_text(BASE["tokens"], 0.3, 3.0).replace(", CAST(0 AS BIGINT) AS light", ""))
def heavy_lp3_tokens(s: SparkSession, d: str) -> DataFrame:
    """Keys at 0.3 of the 3-norm: a norm-2 sketch at the smaller threshold, and the 3-norm from the moment sketch."""
    v = _vector(s, d, "tokens")
    eps = heavy.eps_for_lp(0.3, 3.0, 1 << src.TOKEN_BITS)
    found, _ = heavy.heavy_l2(v, eps, SketchSpec.draw(src.TOKEN_BITS, 17, 9, seed=5), v, m2=1 << 16)
    norm = moments.fp_moment(v, 3.0, SketchSpec.draw(src.TOKEN_BITS, 15, 7, seed=40), SketchSpec.draw(src.TOKEN_BITS, 11, 5, seed=41), q=0.25, runs=3).first().norm
    return heavy.checked_keys(found.where(F.abs("est") >= 0.15 * norm), v, 0.3, norm).drop("light")


@query("heavy_flat_negative_control", "SELECT CAST(0 AS BIGINT) AS reported, TRUE AS norm_within_bound")
def heavy_flat_negative_control(s: SparkSession, d: str) -> DataFrame:
    """A flat vector has no heavy key: every key that is reported at 3/4 of eps or more is an error."""
    v = _vector(s, d, "counts")
    got = heavy.heavy_fast(v, 0.2, SketchSpec.draw(17, 12, 7, seed=6), "dyadic")
    exact = norms.exact_norm(v)
    return exact.select(F.lit(int((np.abs(got.est) >= 0.15 * got.norm).sum())).cast("long").alias("reported"), (F.abs(F.lit(got.norm) / F.col("norm") - 1) <= 0.1).alias("norm_within_bound"))


query("baseline_countsketch_ensemble", found_text(BASE["tokens"], 0.2))(lambda s, d: slow(s, d, "tokens", 0.2, (k := SketchSpec.draw(src.TOKEN_BITS, 10, 15, seed=21)), m2=k.m))
query("baseline_exact_heavy", heavy_text(BASE["tokens"], 0.2))(lambda s, d: heavy.exact_heavy(_vector(s, d, "tokens"), 0.2))


@query("point_error", f"SELECT (SELECT count(*) FROM ({total_text(BASE['tokens'])}) AS t) AS keys, TRUE AS within_bound")
def point_error(s, d):
    v = _vector(s, d, "tokens")
    total = v.groupBy("idx").agg(F.sum("val").alias("val"))
    est = heavy.point_query(maps.countsketch(v, TOKEN), total, TOKEN)
    joined = total.join(est, "idx")
    return joined.agg(F.count("*").alias("keys"), (F.max(F.abs(F.col("est") - F.col("val"))) <= 0.15 * F.sqrt(F.sum(F.col("val").cast("double") ** 2))).alias("within_bound"))


# --- tensors ---
_T1 = "SELECT l_partkey AS i1, l_suppkey AS i2, CAST(1 AS BIGINT) AS val FROM {lineitem}"


def tensor_text(base: str, specs: list[SketchSpec]) -> str:
    parts = []
    for r in range(specs[0].reps):
        row, sign = "0", "1"
        for k, sp in enumerate(specs):
            row, sign = f"(({row}) * {sp.m} + {sp.bucket_sql(r, f'i{k + 1}')})", f"({sign}) * {sp.sign_sql(r, f'i{k + 1}')}"
        parts.append(f"SELECT CAST({r} AS INTEGER) AS rep, {row} AS row, {sign} * val AS v FROM ({base}) AS b{r}")
    return f"SELECT rep, CAST(row AS BIGINT) AS row, CAST(sum(v) AS BIGINT) AS val FROM ({' UNION ALL '.join(parts)}) AS u GROUP BY rep, row"


query("tensor_countsketch", tensor_text(src.plain(_T1), MODES))(lambda s, d: heavy.tensor_countsketch(src.sql(s, d, _T1), MODES))


@query("tensor_norm_rank_one", f"SELECT round(sqrt((SELECT sum(CAST(val AS DOUBLE) * val) FROM ({total_text(BASE['counts'])}) AS a) * (SELECT sum(CAST(val AS DOUBLE) * val) FROM ({total_text(BASE['suppliers'])}) AS b)), 1) AS norm, TRUE AS within_bound")
def tensor_norm_rank_one(s, d):
    modes = [_vector(s, d, "counts"), _vector(s, d, "suppliers")]
    specs = [SketchSpec.draw(17, 9, 7, seed=30), SketchSpec.draw(12, 9, 7, seed=31)]
    est = heavy.tensor_norm(heavy.rank_one_countsketch(modes, specs))
    exact = norms.exact_norm(modes[0]).select(F.col("norm").alias("a")).crossJoin(norms.exact_norm(modes[1]).select(F.col("norm").alias("b")))  # one row each
    return exact.select(F.round(F.col("a") * F.col("b"), 1).alias("norm"), (F.abs(F.lit(est) / (F.col("a") * F.col("b")) - 1) <= 0.25).alias("within_bound"))


_B16 = "CAST('0x' || substr(md5({}), 1, 4) AS BIGINT)"
_PAIRS_SQL = f"SELECT {_B16.format('a')} AS i1, {_B16.format('b')} AS i2 FROM (SELECT unnest(w[1:len(w) - 1]) AS a, unnest(w[2:len(w)]) AS b FROM (SELECT string_split(lower(text), ' ') AS w FROM documents) AS q WHERE len(w) > 1) AS z"


@query("tensor_heavy_bigrams", f"SELECT i1, i2, val FROM (SELECT i1, i2, val, sum(CAST(val AS DOUBLE) * val) OVER () AS f2 FROM (SELECT i1, i2, count(*) AS val FROM ({_PAIRS_SQL}) AS p GROUP BY i1, i2) AS t) AS w WHERE val >= 0.35 * sqrt(f2)")
def tensor_heavy_bigrams(s, d):
    t = src.bigrams(src.load(s, d, "documents"))
    cells = heavy.tensor_cells(heavy.tensor_countsketch(t, PAIRS), PAIRS)
    found, norm = heavy.tensor_decoded(s, cells, PAIRS, 0.35), heavy.tensor_norm(cells)
    exact = t.join(F.broadcast(found.select("i1", "i2")), ["i1", "i2"]).groupBy("i1", "i2").agg(F.sum("val").alias("val"))
    return exact.where(F.col("val") >= 0.35 * norm)


# --- moments and samples ---
query("fp_subsample_counts", f"SELECT round(coalesce(sum(pow(CAST(val AS DOUBLE), 2)), 0) / 0.25, 3) AS estimate FROM ({total_text(BASE['counts'])}) AS t WHERE {unit_sql('idx', KEEP)} < 0.25")(
    lambda s, d: moments.fp_subsample(_vector(s, d, "counts"), 2.0, 0.25, KEEP).select(F.round("estimate", 3).alias("estimate"))
)
_LV = f"SELECT idx, val, unnest(range(0, CAST(least(5, floor(-log2({unit_sql('idx', COIN)}))) AS BIGINT) + 1)) AS level FROM ({BASE['counts']}) AS b"
query("level_sketch_counts", f"SELECT CAST(level AS INTEGER) AS level, rep, row, val FROM ({countsketch_text(_LV, SMALL, by='level, ')}) AS l")(
    lambda s, d: moments.level_sketch(_vector(s, d, "counts"), SMALL, COIN, 6)
)
for _mode in ("sketch", "powers"):
    query(f"fp_moment_tokens_{_mode}", norm_text(BASE["tokens"], 3.0))(
        lambda s, d, m=_mode: bounded(
            moments.fp_moment((v := _vector(s, d, "tokens")), 3.0, SketchSpec.draw(src.TOKEN_BITS, 17, 7, seed=40), SketchSpec.draw(src.TOKEN_BITS, 11, 5, seed=41), q=0.25, runs=5, overlap=m, m2=1 << 16).select("norm"), v, 0.2, 3.0
        )
    )


query("baseline_levelset_only", norm_text(BASE["tokens"], 3.0))(
    lambda s, d: bounded(
        s.createDataFrame([(moments.fp_levelset((v := _vector(s, d, "tokens")), 3.0, SketchSpec.draw(src.TOKEN_BITS, 11, 5, seed=41), DRAWS[:5]) ** (1 / 3),)], "norm double"), v, 0.2, 3.0
    )
)


def sample_text(base: str) -> str:
    each = [f"SELECT {k} AS sample, idx, val, abs(val / pow({exponential_sql('idx', c)}, 0.5)) AS z FROM t" for k, c in enumerate(DRAWS)]
    return f"WITH t AS ({total_text(base)}), z AS ({' UNION ALL '.join(each)}) SELECT CAST(sample AS INTEGER) AS sample, idx, val FROM (SELECT *, row_number() OVER (PARTITION BY sample ORDER BY z DESC, idx DESC) AS r FROM z) AS q WHERE r = 1"


query("l2_sample_exact", sample_text(BASE["tokens"]))(lambda s, d: moments.lp_sample_exact(_vector(s, d, "tokens"), DRAWS))


@query("l2_sample_sketched", "SELECT CAST(16 AS BIGINT) AS samples, TRUE AS within_bound")
def l2_sample_sketched(s, d):
    v = _vector(s, d, "tokens")
    both = moments.lp_sample(v, SketchSpec.draw(src.TOKEN_BITS, 12, 5, seed=50), DRAWS, domain=v.select("idx").distinct()).join(moments.lp_sample_exact(v, DRAWS).select("sample", F.col("idx").alias("truth")), "sample")
    return both.agg(F.count("*").alias("samples"), (F.avg((F.col("idx") == F.col("truth")).cast("double")) >= 0.7).alias("within_bound"))


# --- matrices ---
_FIT = "SELECT doc_id AS row_id, CAST(1 AS DOUBLE) AS one, CAST(length(text) - length(replace(text, ' ', '')) AS DOUBLE) AS spaces, CAST(length(text) - length(replace(text, chr(10), '')) AS DOUBLE) AS breaks, CAST(n_chars AS DOUBLE) AS y FROM {documents}"
_FEATURES = ["one", "spaces", "breaks"]


def _ratio(s, d, spec, jl, m2=128):
    m = src.sql(s, d, _FIT)
    got = matrices.sketched_lstsq(m, "row_id", _FEATURES, "y", spec, SketchSpec.draw(40, 7, 5, seed=61), m2, jl).first()
    best, sse = matrices.exact_lstsq(m, _FEATURES, "y")
    ratio = matrices.residual(matrices.gram(m, [*_FEATURES, "y"]), np.array(got.coef)) / max(sse, 1e-9)
    return m.agg(F.count("*").alias("n"), F.lit(bool(ratio <= 1.5)).alias("within_bound"))


for _name, _reps, _jl in (("best_of_five", 5, "srht"), ("countsketch_only", 5, "none"), ("single_copy", 1, "srht")):
    query(f"lstsq_{_name}", "SELECT count(*) AS n, TRUE AS within_bound FROM documents")(lambda s, d, r=_reps, jl=_jl: _ratio(s, d, SketchSpec.draw(40, 9, r, seed=60), jl))


@query("baseline_exact_gram", f"SELECT count(*) AS n, sum(spaces) AS s1, sum(spaces * spaces) AS s2, sum(spaces * y) AS sy, sum(y * y) AS yy FROM ({src.plain(_FIT)}) AS m")
def baseline_exact_gram(s, d):
    return src.sql(s, d, _FIT).agg(F.count("*").alias("n"), F.sum("spaces").alias("s1"), F.sum(F.col("spaces") * F.col("spaces")).alias("s2"), F.sum(F.col("spaces") * F.col("y")).alias("sy"), F.sum(F.col("y") * F.col("y")).alias("yy"))


for _name, _reps in (("best_of_three", 3), ("single_copy", 1)):

    @query(f"lowrank_embeddings_{_name}", "SELECT count(*) AS n, TRUE AS within_bound FROM embeddings")
    def lowrank_embeddings(s, d, reps=_reps):
        e = src.load(s, d, "embeddings")
        basis, _ = matrices.sketched_lowrank(e, "vec_id", "embedding", 64, 5, SketchSpec.draw(40, 8, reps, seed=70), 128)
        g, best = matrices.exact_lowrank(e, "embedding", 64, 5)
        ok = matrices.left_over(g, basis) <= 1.2 * matrices.left_over(g, best)
        return e.agg(F.count("*").alias("n"), F.lit(bool(ok)).alias("within_bound"))


# --- protocols and surrounding operators ---
_SERVERS = "SELECT l_suppkey % 8 AS server, l_partkey AS idx, CAST(l_quantity AS BIGINT) AS val FROM {lineitem}"
query("protocol_server_sketches", countsketch_text(src.plain(_SERVERS), SMALL, by="server, "))(lambda s, d: protocol.server_sketches(src.sql(s, d, _SERVERS), SMALL))
query("protocol_merged", countsketch_text(BASE["quantity"], SMALL))(lambda s, d: protocol.merged(protocol.server_sketches(src.sql(s, d, _SERVERS), SMALL)))
query("measure_words_sent", f"SELECT server, count(*) AS words FROM ({countsketch_text(src.plain(_SERVERS), SMALL, by='server, ')}) AS c WHERE val <> 0 GROUP BY server")(
    lambda s, d: protocol.words_sent(protocol.server_sketches(src.sql(s, d, _SERVERS), SMALL))
)
query("baseline_everything_sent", f"SELECT server, count(DISTINCT idx) AS words FROM ({src.plain(_SERVERS)}) AS s GROUP BY server")(lambda s, d: protocol.everything_sent(src.sql(s, d, _SERVERS)))
query(
    "baseline_top_k_per_server",
    f"SELECT server, idx, val, rank FROM (SELECT *, CAST(row_number() OVER (PARTITION BY server ORDER BY abs(val) DESC, idx) AS INTEGER) AS rank FROM (SELECT server, idx, CAST(sum(val) AS BIGINT) AS val FROM ({src.plain(_SERVERS)}) AS s GROUP BY server, idx) AS t) AS r WHERE rank <= 10",
)(lambda s, d: protocol.top_k_per_server(src.sql(s, d, _SERVERS), 10))
_PARTY = "SELECT l_partkey AS idx, CAST(l_quantity AS BIGINT) AS val FROM {lineitem} WHERE l_linestatus = '%s'"
query("protocol_two_party", countsketch_text(BASE["quantity"], SMALL))(lambda s, d: maps.merge(*(maps.countsketch(src.sql(s, d, _PARTY % side), SMALL) for side in "FO")))
_NATIONS = "SELECT n_regionkey AS region, n_nationkey AS nation, c_custkey AS idx, CAST(round(c_acctbal) AS BIGINT) AS val FROM {customer} JOIN {nation} ON c_nationkey = n_nationkey"


@query(
    "sketch_rollup_nations",
    f"SELECT region, nation, CAST(2 - grouping(region) - grouping(nation) AS INTEGER) AS level, rep, row, CAST(sum(val) AS BIGINT) AS val FROM ({countsketch_text(src.plain(_NATIONS), SMALL, by='region, nation, ')}) AS c GROUP BY GROUPING SETS ((region, nation, rep, row), (region, rep, row), (rep, row))",
)
def sketch_rollup_nations(s, d):
    return protocol.sketch_rollup(src.sql(s, d, _NATIONS), ["region", "nation"], SMALL)


@query("stream_sketch_users", f"SELECT rep, row, val FROM ({countsketch_text(BASE['users'], SMALL)}) AS c")
def stream_sketch_users(s, d):
    schema = src.load(s, d, "events").schema
    # one file per table: the stream reads the folder of tables and takes the events file only
    stream = s.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(d)
    updates = stream.select("ts", F.col("user_id").alias("idx"), F.round(F.col("value") * 100).cast("long").alias("val"))
    return sketch_stream.run_to_end(sketch_stream.stream_sketch(updates, SMALL), sinks.workspace(s)).select("rep", "row", "val")


@query("daily_panes_running", "WITH p AS (SELECT CAST(date_trunc('day', ts) AS DATE) AS day, user_id AS idx, CAST(round(value * 100) AS BIGINT) AS val FROM events), " + f"c AS ({countsketch_text('SELECT day, idx, val FROM p', SMALL, by='day, ')}) SELECT day, rep, row, CAST(sum(val) OVER (PARTITION BY rep, row ORDER BY day) AS BIGINT) AS val FROM c")
def daily_panes_running(s, d):
    e = src.load(s, d, "events").select(F.to_date("ts").alias("day"), F.col("user_id").alias("idx"), F.round(F.col("value") * 100).cast("long").alias("val"))
    return protocol.running_sketches(maps.countsketch(e, SMALL, by=("day",)), "day")


@query("as_of_price", "SELECT o.o_orderkey AS o_orderkey, e.value AS value FROM orders o ASOF LEFT JOIN (SELECT ts, max(value) AS value FROM events WHERE event_type IS NOT NULL GROUP BY ts) e ON o.o_orderdate >= e.ts")
def as_of_price(s, d):
    right = src.load(s, d, "events").groupBy(F.col("ts").alias("t")).agg(F.max("value").alias("value"))
    left = src.load(s, d, "orders").select("o_orderkey", F.col("o_orderdate").alias("t"))
    return protocol.as_of(left, right, "t", "value").select("o_orderkey", "value")


query("restricted_to_brand", f"SELECT count(*) AS n, CAST(sum(val) AS BIGINT) AS total FROM ({BASE['quantity']}) AS v WHERE idx IN (SELECT p_partkey FROM part WHERE p_size = 50)")(
    lambda s, d: protocol.restrict(_vector(s, d, "quantity"), src.load(s, d, "part").where("p_size = 50").select(F.col("p_partkey").alias("idx"))).agg(F.count("*").alias("n"), F.sum("val").alias("total"))
)
query("vector_profile", f"SELECT count(*) AS keys, CAST(min(val) AS BIGINT) AS least, CAST(max(val) AS BIGINT) AS most, TRUE AS distinct_within_bound FROM ({total_text(BASE['signed'])}) AS t")(
    lambda s, d: _vector(s, d, "signed").groupBy("idx").agg(F.sum("val").alias("val")).agg(
        F.count("*").alias("keys"), F.min("val").alias("least"), F.max("val").alias("most"), (F.abs(F.approx_count_distinct("idx", 0.02) / F.count("*") - 1) <= 0.08).alias("distinct_within_bound")
    )
)
query("host_counts", "SELECT regexp_extract(url, '^[a-z]+://([^/:]+)', 1) AS host, count(*) AS n FROM pages GROUP BY 1")(lambda s, d: src.hosts(src.load(s, d, "pages")).groupBy("host").agg(F.count("*").alias("n")))
query("json_property_counts", "SELECT CAST(props->>'$.k' AS BIGINT) AS idx, count(*) AS n FROM events GROUP BY 1")(lambda s, d: src.json_key(src.load(s, d, "events")).groupBy("idx").agg(F.count("*").alias("n")))


# --- measures ---
@query("measure_failure_rate", "SELECT CAST(copies AS INTEGER) AS copies, CAST(100 AS INTEGER) AS seeds, TRUE AS under_tail, TRUE AS under_bound FROM (SELECT unnest([1, 3, 5, 9]) AS copies) AS c")
def measure_failure_rate(s, d):
    """Share of medians of C of 100 independent copies that are off by 1/4: under the binomial tail that single copies imply, and
    under (16 d1)**(C/2) with d1 the failure that Chebyshev's inequality gives a copy of this width."""
    v = _vector(s, d, "tokens")
    table = maps.together(v, [(SketchSpec.draw(src.TOKEN_BITS, 10, 100, seed=80), None)])[0]
    each = np.linalg.norm(table, axis=1) / float(norms.exact_norm(v).first()[0])
    single, draw, out = float((np.abs(each - 1) > 0.25).mean()), np.random.default_rng(0), []
    chebyshev = 2 / (0.25**2 * table.shape[1])
    for c in (1, 3, 5, 9):
        rate = np.mean([abs(np.median(draw.choice(each, c, replace=False)) - 1) > 0.25 for _ in range(2000)])
        tail = sum(comb(c, k) * single**k * (1 - single) ** (c - k) for k in range(c // 2 + 1, c + 1))
        out.append((c, len(each), bool(rate <= tail + 0.02), bool(rate <= (16 * chebyshev) ** (c / 2))))
    return s.createDataFrame(out, "copies int, seeds int, under_tail boolean, under_bound boolean")


@query("measure_bucket_energy", "SELECT CAST(3 AS BIGINT) AS copies, TRUE AS within_bound")
def measure_bucket_energy(s, d):
    """Mean squared bucket value against the squared norm over the number of buckets."""
    v = _vector(s, d, "counts")
    f2 = norms.square_sums(maps.countsketch(v, SMALL)).agg(F.count("*").alias("copies"), F.avg("f2").alias("f2"))
    return f2.join(F.broadcast(norms.exact_norm(v))).select("copies", (F.abs(F.col("f2") / F.pow("norm", F.lit(2)) - 1) < 0.3).alias("within_bound"))


# both sides of each rule of the planner, for the largest key plus one (d) and the entries (n) of a table
_SIDES = [("0.2", "pow(d, -0.4)"), ("0.2", "pow(d, -0.2)"), ("0.2", "pow(d, -0.25)"), ("0.2", "pow(d, -0.4)"), ("0.04", "pow(d, -0.4)"), ("n", "pow(10, 2.1) / 0.2"), ("n", "pow(10, 3) * ln(10 / 0.01) / 0.2"), ("d", "pow(192, 2 / 0.17)")]
_NAMES = [r for r, *_ in planner.regimes(d=2, eps=0.2)]
_RULES = " UNION ALL ".join(f"SELECT '{r}' AS rule, CAST({a} AS DOUBLE) AS lhs, CAST({b} AS DOUBLE) AS rhs FROM t" for r, (a, b) in zip(_NAMES, _SIDES, strict=True))


@query("plan_regimes", f"WITH t AS (SELECT CAST(max(l_partkey) + 1 AS DOUBLE) AS d, count(l_partkey) AS n FROM lineitem) SELECT rule, round(lhs, 6) AS lhs, round(log10(rhs), 6) AS log_rhs, lhs >= rhs AS holds FROM ({_RULES}) AS r")
def plan_regimes(s: SparkSession, d: str) -> DataFrame:
    """Which methods' linear time is claimed for the parts of the lines, by the table's own domain and entries."""
    keys, entries = src.load(s, d, "lineitem").agg(F.max("l_partkey") + 1, F.count("l_partkey")).first()
    made = planner.explain_plan(s, d=keys, eps=0.2, nnz=entries)
    return made.select("rule", F.round("lhs", 6).alias("lhs"), F.round(F.log10("rhs"), 6).alias("log_rhs"), "holds")


@query("events_in_windows", "SELECT w.start AS start, count(*) AS n FROM (SELECT DISTINCT date_trunc('hour', ts) + INTERVAL 30 MINUTE AS start FROM events) w JOIN events e ON e.ts >= w.start AND e.ts < w.start + INTERVAL 1 HOUR GROUP BY w.start")
def events_in_windows(s, d):
    e = src.load(s, d, "events").select("event_id", "ts")
    w = e.select((F.date_trunc("hour", "ts") + F.expr("INTERVAL 30 MINUTES")).alias("start")).distinct()
    return protocol.in_window(e, w, "ts", 3600).groupBy("start").agg(F.count("*").alias("n"))


assert P == (1 << 31) - 1
