import duckdb
import numpy as np
import pytest

import __spark_entry__ as entry
from linsketch.functions.hashing import SketchSpec, draw_cubic
from linsketch.operators import heavy, maps, matrices, moments, protocol
from linsketch.streaming import sketch_stream

SF = "/root/testdata/sf0.001"
SPEC = SketchSpec.draw(12, 8, 5, seed=3)


@pytest.fixture(scope="module")
def vector(spark):
    rows = [(k, k % 5 - 2) for k in range(2000)] + [(77, 900), (1500, -700), (None, 5), (9, None)]
    return spark.createDataFrame(rows, "idx long, val long")


def test_as_of_over_panes_and_edges(spark):
    draw = np.random.default_rng(0)
    right = [(int(t), float(i) if i % 5 else None) for i, t in enumerate(draw.integers(0, 40 * 86400, 60))] + [(None, 9.0)]
    left = [(i, int(t)) for i, t in enumerate(draw.integers(-86400, 41 * 86400, 200))] + [(900, None)]
    r = spark.createDataFrame(right, "s long, value double").dropDuplicates(["s"]).selectExpr("timestamp_seconds(s) AS t", "value")
    got = {x.i: x.value for x in protocol.as_of(spark.createDataFrame(left, "i long, s long").selectExpr("i", "timestamp_seconds(s) AS t"), r, "t", "value").collect()}
    known = sorted((x.t.timestamp(), x.value) for x in r.where("t IS NOT NULL").collect() if x.value is not None)
    assert len(got) == len(left) and got[900] is None
    base = spark.sql("SELECT timestamp_seconds(0) AS t").first().t.timestamp()
    for i, s in left[:-1]:
        earlier = [v for t, v in known if t - base <= s]
        assert got[i] == (earlier[-1] if earlier else None)
    empty = protocol.as_of(spark.createDataFrame(left, "i long, s long").selectExpr("i", "timestamp_seconds(s) AS t"), r.where("false"), "t", "value")
    assert empty.count() == len(left) and empty.where("value IS NOT NULL").count() == 0


def test_estimators_and_decoders_agree(spark, vector):
    keys = spark.range(2000).withColumnRenamed("id", "idx")
    sketch = maps.countsketch(vector, SPEC)
    for name in ("inner", "polar"):
        est = {r.idx: r.est for r in heavy.point_query(sketch, keys, SPEC, 256, "none", name).collect()}
        assert abs(est[77] - 900) < 120 and abs(est[1500] + 700) < 120
    assert {r.idx for r in heavy.dyadic_heavy(vector, 0.4, SPEC)[0].collect()} == {77, 1500}
    assert heavy.dyadic_heavy(vector.where("false"), 0.4, SPEC)[0].where("est <> 0").count() == 0


def test_coordinate_at_a_time_equals_the_scan(vector):
    slow = {(r.rep, r.row): r.val for r in maps.coordinate_at_a_time(vector, SPEC).collect()}
    fast = {(r.rep, r.row): r.val for r in maps.countsketch(vector.where("val IS NOT NULL"), SPEC).collect()}
    assert slow == fast


def test_folded_tensor_is_the_convolution(spark):
    specs = [SketchSpec.draw(6, 4, 2, seed=1), SketchSpec.draw(6, 4, 2, seed=2)]
    a, b = np.arange(40) % 7, np.arange(30) % 5 - 2
    pairs = spark.createDataFrame([(i, j, int(a[i] * b[j])) for i in range(40) for j in range(30)], "i1 long, i2 long, val long")
    got = maps.dense(heavy.tensor_sketch(pairs, specs), 2, 16)
    for r in range(2):
        tables = [np.bincount(s.bucket_np(r, np.arange(len(v))), v * s.sign_np(r, np.arange(len(v))), 16) for s, v in zip(specs, (a, b), strict=True)]
        assert np.allclose(got[r], heavy.convolved(tables))


def test_samples_find_the_exact_ones(spark, vector):
    import random

    rng = random.Random(4)
    coins = [draw_cubic(rng) for _ in range(6)]
    spec = SketchSpec.draw(12, 11, 7, seed=9)
    got = {r["sample"]: r for r in moments.lp_sample(vector, spec, coins).collect()}
    want = {r["sample"]: r for r in moments.lp_sample_exact(vector.where("val IS NOT NULL"), coins).collect()}
    assert sum(got[k].idx == want[k].idx for k in want) >= 5
    assert all(abs(got[k].v_est / want[k].val - 1) < 0.3 for k in want if got[k].idx == want[k].idx)


def test_frobenius_and_exact_selection(spark):
    draw = np.random.default_rng(2)
    x = draw.standard_normal((400, 6))
    wide = spark.createDataFrame([(i, row.tolist()) for i, row in enumerate(x)], "id long, v array<double>")
    assert abs(matrices.frobenius(wide, "id", "v", 6, SketchSpec.draw(20, 7, 5, seed=5)) / np.linalg.norm(x) - 1) < 0.2
    tall = spark.createDataFrame([(i, *map(float, row)) for i, row in enumerate(x)], "id long, a double, b double, c double, d double, e double, y double")
    best = matrices.exact_lstsq(tall, list("abcde"), "y")[1]
    got = matrices.sketched_lstsq(tall, "id", list("abcde"), "y", SketchSpec.draw(20, 7, 3, seed=5), SPEC, 128, select="exact").first()
    assert best <= got.est_sse <= 1.6 * best


def test_late_rows_complete_their_windows(spark):
    rows = spark.range(500).selectExpr("timestamp_seconds(id * 977) AS ts", "id % 50 AS idx", "id % 9 - 4 AS val")
    spec = SketchSpec.draw(12, 3, 2, seed=1)
    empty = spark.createDataFrame([], "window struct<start:timestamp,end:timestamp>, rep int, row long, val long")
    whole = sketch_stream.late_correction(empty, rows, spec, "1 day")
    parts = sketch_stream.late_correction(sketch_stream.late_correction(empty, rows.where("idx % 3 = 0"), spec, "1 day"), rows.where("idx % 3 <> 0"), spec, "1 day")
    assert sorted(map(str, whole.collect())) == sorted(map(str, parts.collect()))


@pytest.mark.parametrize("name", ["surface_sql_functions", "surface_table_function", "surface_aggregate", "surface_scalar_function", "sketch_drift_years", "sketch_cube_markets", "sliding_three_days", "stream_late_corrected", "stream_deduplicated", "formats_round_trip", "sketch_stored_and_refreshed", "tensor_heavy_rank_one", "baseline_coordinate_at_a_time"])
def test_around_match_sql(spark, name):
    con = duckdb.connect()
    for t in ("nation", "customer", "part", "lineitem", "events", "documents"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    got = entry.queries()[name](spark, SF).toPandas()
    want = con.execute(entry.oracle_sql()[name]).df()[list(got.columns)]
    assert sorted(map(tuple, got.astype(str).values.tolist())) == sorted(map(tuple, want.astype(str).values.tolist()))
