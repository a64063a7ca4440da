import duckdb
import pytest

import __spark_entry__ as entry

SF = "/root/testdata/sf0.001"


def test_flagship(spark):
    assert entry.entry(spark).count() > 0


@pytest.mark.parametrize("name", ["countsketch_signed", "hadamard_signed", "tensor_countsketch", "level_sketch_counts", "protocol_merged", "as_of_price", "l2_sample_exact"])
def test_matches_sql(spark, name):
    con = duckdb.connect()
    for t in ("lineitem", "orders", "events", "documents"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    got = entry.queries()[name](spark, SF).toPandas()
    want = con.execute(entry.oracle_sql()[name]).df()[list(got.columns)]
    key = list(got.columns)
    assert got.astype(str).sort_values(key).values.tolist() == want.astype(str).sort_values(key).values.tolist()
