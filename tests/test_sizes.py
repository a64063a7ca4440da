"""Findings on larger tables: keys beyond the domain that the small tables have, and vectors with more keys."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from linsketch import workloads, workloads_checks, workloads_more  # noqa: F401
from linsketch.operators import norms
from linsketch.sources import vectors as src

LINES = ["id AS l_orderkey", "id + 140000 AS l_partkey", "CAST(id % 40 + 1 AS DECIMAL(15, 2)) AS l_quantity", "IF(id % 3 = 0, 'R', 'N') AS l_returnflag"]


@pytest.fixture(scope="module")
def large_keys(spark, tmp_path_factory):
    """Parts and lines whose keys need 18 bits."""
    folder = str(tmp_path_factory.mktemp("keys"))
    spark.range(5000).selectExpr(*LINES).write.parquet(f"{folder}/lineitem.parquet")
    spark.range(5000).selectExpr("id + 140000 AS p_partkey", "concat('part ', id) AS p_name").write.parquet(f"{folder}/part.parquet")
    return folder


@pytest.mark.parametrize("kind", ["sign", "toeplitz", "block"])
def test_raw_projections_take_keys_beyond_17_bits(spark, large_keys, kind):
    got = workloads.QUERIES[f"baseline_raw_{kind}"](spark, large_keys).collect()
    assert len(got) == 1 and got[0].within_bound


def test_raw_toeplitz_holds_no_vector_of_the_domain(spark):
    v = spark.range(40_000).selectExpr("id * IF(id % 9 = 0, 1 << 33, 3) AS idx", "id % 13 - 4 AS val").groupBy("idx").agg(F.sum("val").alias("val"))
    estimate, norm = (f.first()[0] for f in (norms.raw_norm(v, 49, 512, "toeplitz"), norms.exact_norm(v, 2.0)))
    assert abs(estimate / norm - 1) < 0.2


def test_toeplitz_blocks_are_the_matrix_of_hashed_diagonals():
    x, rows = np.sort(np.random.default_rng(0).choice(norms.TOEPLITZ_BLOCK, 500, replace=False)) + 3 * norms.TOEPLITZ_BLOCK, 40
    v = np.arange(500.0)
    want = norms.toeplitz_signs(np.arange(rows)[:, None] - x, 3) @ (v * norms.toeplitz_signs(x, 4))
    assert np.allclose(norms.toeplitz_block(x, v, rows, 3), want)


def test_dense_index_numbers_every_key_once_where_bounds_are_sampled(spark):
    name = "spark.sql.adaptive.coalescePartitions.enabled"  # as with tables that fill several partitions
    spark.conf.set(name, "false")
    try:
        made = src.to_index(spark.range(60_000).selectExpr("md5(CAST(id AS STRING)) AS token"), ["token"], "dense").collect()
    finally:
        spark.conf.unset(name)
    assert [r.idx for r in sorted(made, key=lambda r: r.token)] == list(range(60_000))


def test_heavy_part_name_beyond_17_bits(spark, large_keys):
    assert [(r.name, r.val) for r in workloads.QUERIES["heavy_part_names"](spark, large_keys).collect()] == [("part 4999", 501)]


def test_heavy_planted_key_beyond_17_bits(spark, large_keys):
    assert [tuple(r) for r in workloads.QUERIES["heavy_planted_key"](spark, large_keys).collect()] == [(144_999, 501, True, 0)]


@pytest.fixture(scope="module")
def many_keys(spark, tmp_path_factory):
    """Orders of 90000 customers whose keys need 21 bits, and events of as many users, all about equal."""
    folder = str(tmp_path_factory.mktemp("many"))
    spark.range(90_000).selectExpr("id * 13 AS o_custkey", "CAST(1000 + id % 50 AS DECIMAL(15, 2)) AS o_totalprice").write.parquet(f"{folder}/orders.parquet")
    spark.range(90_000).selectExpr("id AS user_id", "concat('type ', id % 3) AS event_type", "CAST(20 + id % 5 AS DOUBLE) AS value").write.parquet(f"{folder}/events.parquet")
    return folder


@pytest.mark.parametrize("p", [3, 4])
def test_moments_of_many_equal_keys(spark, many_keys, p):
    assert workloads.QUERIES[f"fp_moment_money_{p}"](spark, many_keys).first().within_bound


def test_exact_norm_adds_up_many_keys_to_the_last_digits(spark):
    n = 1 << 20
    got = norms.exact_norm(spark.range(n).coalesce(1).selectExpr("id AS idx", "1000000000 + id * 7919 AS val"), 3.0).first().norm
    want = float(sum((10**9 + k * 7919) ** 3 for k in range(n))) ** (1 / 3)
    assert abs(got / want - 1) < 2.5e-15


def test_protocol_moment_of_many_equal_users(spark, many_keys):
    got = workloads.QUERIES["protocol_moment"](spark, many_keys).first()
    assert got.within_bound and got.words_within_bound


@pytest.mark.parametrize("p", [1.2, 1.5])
def test_reshaped_norm_of_many_columns_is_not_low(spark, p):
    v = spark.range(20_000).selectExpr("id AS idx", "IF(id % 3 = 0, -1, 1) * (5 + id % 7) AS val")
    got = norms.lp_norm_reshaped(v, norms.Reshape(p, 1.1, 64, 5, 1024)).first().estimate
    assert abs(got / norms.exact_norm(v, p).first().norm - 1) < 0.2


def test_plans_follow_the_table(spark, large_keys):
    small, large = ({r.item: r.value for r in workloads.QUERIES["plan_described"](spark, d).collect()} for d in ("/root/testdata/sf0.001", large_keys))
    assert int(large["words_sent"]) == 7 * 5000 and small["words_sent"] != large["words_sent"]


def test_regimes_follow_the_table(spark, large_keys):
    got = {r.rule: r.lhs for r in workloads.QUERIES["plan_regimes"](spark, large_keys).collect()}
    assert got["reshaping: d >= (m k)^(2c)"] == 145_000 and 5000 in got.values()
