import duckdb
import numpy as np
import pytest

import __spark_entry__ as entry
from linsketch.functions.hashing import SketchSpec
from linsketch.operators import heavy, maps, placement
from linsketch.operators.clustered import clustered_decoder

SF = "/root/testdata/sf0.001"
SPEC = SketchSpec.draw(12, 7, 4, seed=3)


@pytest.mark.parametrize("bits,chunk,name", [(1, 4, 3), (6, 4, 4), (12, 4, 6), (13, 5, 6)])
def test_pieces_find_what_a_scan_finds(bits, chunk, name):
    for seed in range(5):
        draw = np.random.default_rng(seed)
        values = draw.standard_normal(1 << bits)
        where = draw.choice(1 << bits, min(6, 1 << bits), replace=False)
        values[where] = draw.choice([-1, 1], len(where)) * 500.0
        assert clustered_decoder(values, 300.0, chunk, name) == sorted(heavy.scan_decoder(values, 300.0)) == sorted(where.tolist())
    assert clustered_decoder(np.zeros(1 << bits), 1.0, chunk, name) == []


def test_projection_inside_tasks_is_linear(spark):
    v = spark.range(3000).selectExpr("id AS idx", "id % 7 - 2 AS val").unionByName(spark.createDataFrame([(None, 4), (5, None)], "idx long, val long"))
    table = maps.dense(maps.countsketch(v, SPEC), SPEC.reps, SPEC.m)
    for parts in (1, 5):
        got = maps.dense(placement.projected_sketch(v.repartition(parts), SPEC, 32), SPEC.reps, 32)
        assert np.allclose(got, [maps.project(table[r], 32, "srht", SPEC.seed * 1000 + r) for r in range(SPEC.reps)])
        est = placement.projected_norm(placement.projected_sketch(v, SPEC, 32), SPEC.reps).first()[0]
        assert np.isclose(est, np.median(np.linalg.norm(got, axis=1)))
    assert placement.projected_norm(placement.projected_sketch(v.where("false"), SPEC, 32), SPEC.reps).first()[0] == 0


@pytest.mark.parametrize("name", ["stream_sketch_sessions", "stream_sketch_days", "stream_retracted", "heavy_fast_tokens_clustered", "measure_decoder_errors", "protocol_two_party_languages", "tensor_countsketch_three_modes"])
def test_more_match_sql(spark, name):
    con = duckdb.connect()
    for t in ("events", "documents"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    got = entry.queries()[name](spark, SF).toPandas()
    want = con.execute(entry.oracle_sql()[name]).df()[list(got.columns)]
    key = list(got.columns)
    assert got.astype(str).sort_values(key).values.tolist() == want.astype(str).sort_values(key).values.tolist()
