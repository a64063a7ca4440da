import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from linsketch.functions.hashing import SketchSpec, draw_cubic, unit_column
from linsketch.operators import maps, matrices, moments, norms, protocol
from linsketch.sources import sinks
from linsketch.sources import vectors as src
from linsketch.streaming import sketch_stream

SF = "/root/testdata/sf0.001"
SPEC = SketchSpec.draw(12, 8, 5, seed=3)


def test_word_kernel_adds_up_what_the_plan_adds_up(spark):
    docs = spark.createDataFrame([("A b  a", 1), ("", 2), (None, 3), ("\u00c9t\u00e9 a", 4)], "text string, k int")
    for bits in (20, 60):
        slow = docs.select(F.explode(F.split(F.lower("text"), " ")).alias("t")).select(src.token_key(F.col("t"), bits).alias("idx")).groupBy("idx").count().collect()
        got = src.token_vector(docs, bits=bits).groupBy("idx").agg(F.sum("val").alias("n")).collect()
        assert {(r.idx, r["count"]) for r in slow} == {(r.idx, r.n) for r in got}
    pairs = src.bigrams(docs).agg(F.sum("val").alias("n"), F.countDistinct("i1", "i2").alias("d")).first()
    assert pairs.n == 4


def test_dense_index_numbers_keys_in_order(spark):
    rows = spark.createDataFrame([(f"k{i % 50:02d}", i) for i in range(200)] + [(None, 9)], "k string, i int")
    got = src.to_index(rows.repartition(5), ["k"], "dense").collect()
    assert len(got) == 200 and all(r.idx == int(r.k[1:]) for r in got)
    assert src.dictionary(rows.where("false"), ["k"]).count() == 0
    assert src.to_index(rows, ["i"], "identity").where("idx <> i").count() == 0
    with pytest.raises(ValueError):
        src.to_index(rows, ["k"], "other")


def test_sums_over_distinct_values_are_refused():
    with pytest.raises(ValueError, match="not a linear function"):
        src.distinct_sum()


def test_mixed_coins_are_uniform(spark):
    got = spark.range(20000).select(unit_column("id", 5).alias("u")).agg(F.min("u"), F.max("u"), F.avg("u")).first()
    assert 0 < got[0] < 0.01 and 0.99 < got[1] < 1 and abs(got[2] - 0.5) < 0.01


def test_stream_goes_on_behind_its_checkpoint(spark, tmp_path):
    """A restart reads only files that it hasn't seen; the sketch is that of all rows."""
    rows = spark.range(900).selectExpr("timestamp_seconds(id * 60) AS ts", "id % 40 AS idx", "id % 7 - 2 AS val")
    schema, folder = rows.schema, f"{tmp_path}/in"
    for k in range(3):
        rows.where(f"idx % 3 = {k}").coalesce(1).write.mode("append").parquet(folder)
        stream = spark.readStream.schema(schema).parquet(folder)
        progress = []
        got = sketch_stream.run_to_end(sketch_stream.stream_sketch(stream, SPEC), f"{tmp_path}/run", on_progress=progress.append)
        assert sum(p["numInputRows"] for p in progress) == rows.where(f"idx % 3 = {k}").count()
    want = {(r.rep, r.row, r.val) for r in maps.countsketch(rows, SPEC).collect()}
    assert {(r.rep, r.row, r.val) for r in got.collect()} == want


def test_rows_behind_the_watermark_are_counted(spark, tmp_path):
    rows = spark.range(200).selectExpr("timestamp_seconds(id * 3600) AS ts", "id AS idx", "CAST(1 AS BIGINT) AS val")
    folder, dropped = f"{tmp_path}/in", []
    for part in ("id >= 100", "id < 100"):
        rows.withColumn("id", F.col("idx")).where(part).drop("id").coalesce(1).write.mode("append").parquet(folder)
        stream = spark.readStream.schema(rows.schema).parquet(folder)
        made = sketch_stream.stream_sketch(stream, SketchSpec.draw(12, 3, 1, seed=1), "1 day", watermark="1 hour")
        sketch_stream.run_to_end(made, f"{tmp_path}/run", "append", lambda p: dropped.append(sketch_stream.rows_dropped(p)))
    assert sum(dropped) > 0


def test_rate_source_gives_updates(spark):
    stream = src.rate_updates(spark, 10, 5)
    assert stream.isStreaming and stream.columns == ["ts", "idx", "val"]


def test_servers_add_up_for_every_method(spark):
    rows = spark.range(3000).selectExpr("id % 3 AS server", "id % 700 AS idx", "CASE WHEN id % 700 = 5 THEN 900 ELSE id % 5 - 2 END AS val")
    whole = rows.select("idx", "val")
    words, found = protocol.heavy_keys(rows, SPEC, 0.5)
    assert [r.idx for r in found.collect()] == [5] and words.count() == 3
    rng = __import__("random").Random(3)
    coins = [draw_cubic(rng) for _ in range(3)]
    _, power = protocol.moment(rows, 3.0, SPEC, coins, 6, whole)
    assert abs(power ** (1 / 3) / norms.exact_norm(whole, 3.0).first()[0] - 1) < 0.25
    _, got = protocol.samples(rows, SPEC, coins, whole.select("idx").distinct())
    one = moments.lp_sample(whole, SPEC, coins, domain=whole.select("idx").distinct())
    assert {r["sample"]: r.idx for r in got.collect()} == {r["sample"]: r.idx for r in one.collect()}
    m = spark.range(400).selectExpr("id", "id % 4 AS server", "CAST(1 AS DOUBLE) AS one", "CAST(id % 13 AS DOUBLE) AS a", "CAST(5 - 3 * (id % 13) AS DOUBLE) AS y")
    words, (coef, sse, _) = protocol.least_squares(m, "id", ["one", "a"], "y", SketchSpec.draw(10, 7, 3), SketchSpec.draw(10, 6, 3, seed=9), 64)
    assert np.allclose(coef, [5, -3], atol=1e-6) and words.count() == 4


def test_regression_options(spark):
    m = spark.range(300).selectExpr("id", "CAST(id % 11 AS DOUBLE) AS a", "CAST(id % 11 AS DOUBLE) AS b", "IF(id % 2 = 0, 1.0D, 100.0D) AS w", "CAST(4 + 2 * (id % 11) + IF(id % 2 = 0, 30, 0) AS DOUBLE) AS y")
    spec, judge = SketchSpec.draw(10, 8, 3), SketchSpec.draw(10, 7, 3, seed=9)
    got = matrices.sketched_lstsq(m, "id", ["a"], "y", spec, judge, 256, intercept=True, weight="w").first().coef
    assert abs(got[0] - 4.3) < 0.5 and abs(got[1] - 2) < 0.1  # the light rows hardly count
    twice = matrices.sketched_lstsq(m, "id", ["a", "b"], "y", spec, judge, 256, intercept=True).first().coef
    assert abs(twice[1] - twice[2]) < 1e-6  # of all solutions the one of least norm
    shrunk = matrices.sketched_lstsq(m, "id", ["a"], "y", spec, judge, 256, ridge=1e9).first().coef
    assert abs(shrunk[0]) < 0.01


def test_projection_checks_see_a_bad_sketch():
    draw = np.random.default_rng(4)
    a = draw.standard_normal((20, 3)) @ draw.standard_normal((3, 500)) * 5 + draw.standard_normal((20, 500))
    good = maps.project(a, 256, "srht", 1)
    fine, poor = matrices.projection_checks(a @ a.T, good, 3), matrices.projection_checks(a @ a.T, a[:, :4], 3)
    assert max(fine.values()) < 0.5 and poor["cost"] > 0.9
    assert max(matrices.projection_checks(a @ a.T, a, 3).values()) < 1e-6


def test_raw_projections_and_planner(spark):
    v = spark.range(2000).selectExpr("id AS idx", "id % 9 - 4 AS val")
    exact = norms.exact_norm(v).first()[0]
    for kind in ("sign", "toeplitz", "block"):
        est = [norms.raw_norm(v.repartition(3), 11, 256, kind, seed).first()[0] for seed in (1, 2, 3)]
        assert abs(np.median(est) / exact - 1) < 0.15, kind
    plan = norms.plan_l2(1 << 20, 0.2, 0.01)
    assert plan["copies"] >= 3 and (16 * 2 * 0.01 ** (2 / plan["copies"]) / 32) ** (plan["copies"] / 2) <= 0.0101


def test_stable_variates_are_the_same_everywhere_and_stable():
    x = np.arange(200_000)
    for p in (1.2, 1.5, 1.8):
        z = norms.stable_at(p, 3, 7, x)
        assert np.array_equal(z[500:900], norms.stable_at(p, 3, 7, x[500:900]))
        want = np.median(np.abs(norms.stable(p, np.random.default_rng(0), (400_000,))))
        assert abs(np.median(np.abs(z)) / want - 1) < 0.02


def test_workspace_is_shared_or_local(spark):
    assert sinks.workspace(spark) != sinks.workspace(spark)


@pytest.mark.parametrize(
    "name",
    ["heavy_words", "heavy_part_names", "heavy_flat_negative_control", "found_against_truth", "found_sets_compared", "protocol_heavy_tokens", "class_sizes", "quarters_of_brands", "countsketch_filtered", "tag_counts",
     "matrix_coo_terms", "baseline_builtin_count_min", "baseline_builtin_frequent_items", "baseline_top_k_merged", "measure_apply_work", "dense_index_words", "surface_points", "plan_described"],
)
def test_checks_match_sql(spark, name):
    con = duckdb.connect()
    for t in ("region", "nation", "customer", "part", "lineitem", "events", "documents", "pages", "embeddings"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    got = entry.queries()[name](spark, SF).toPandas()
    want = con.execute(entry.oracle_sql()[name]).df()[list(got.columns)]
    assert sorted(map(tuple, got.astype(str).values.tolist())) == sorted(map(tuple, want.astype(str).values.tolist()))
