import itertools

import numpy as np
import pytest

from linsketch.functions.hashing import SketchSpec, cubic_np, preimages, solve_bits
from linsketch.operators import heavy, maps, matrices, moments, norms, protocol
from linsketch.plans import planner
from linsketch.sources import sinks, vectors

SPEC = SketchSpec.draw(12, 5, 3, seed=1)


@pytest.fixture(scope="module")
def rows(spark):
    draw = np.random.default_rng(0)
    data = [(int(i), int(v)) for i, v in zip(draw.integers(0, 1 << 12, 3000), draw.integers(-5, 9, 3000), strict=True)] + [(77, 4000), (1234, -2500)]
    return spark.createDataFrame(data, "idx long, val long")


def as_dict(df):
    return {(r.rep, r.row): r.val for r in df.collect() if r.val}


def test_kernels_agree_and_partitions_do_not_matter(rows):
    one = as_dict(maps.countsketch(rows, SPEC, kernel="sql"))
    assert one == as_dict(maps.countsketch(rows.repartition(17), SPEC, kernel="arrow"))
    x = np.array([r.idx for r in rows.collect()])
    v = np.array([r.val for r in rows.collect()])
    for rep in range(3):
        brute = np.zeros(SPEC.m, dtype=int)
        np.add.at(brute, SPEC.bucket_np(rep, x), v * SPEC.sign_np(rep, x))
        assert {k[1]: s for k, s in one.items() if k[0] == rep} == {i: s for i, s in enumerate(brute) if s}


def test_linearity(rows):
    a, b = rows.where("idx % 2 = 0"), rows.where("idx % 2 = 1")
    whole = as_dict(maps.countsketch(rows, SPEC))
    assert whole == as_dict(maps.merge(maps.countsketch(a, SPEC), maps.countsketch(b, SPEC)))
    assert as_dict(maps.subtract(maps.countsketch(rows, SPEC), maps.countsketch(rows, SPEC))) == {}
    by = protocol.server_sketches(rows.selectExpr("idx % 4 AS server", "idx", "val"), SPEC)
    assert whole == as_dict(protocol.merged(by))


def test_affine_hash_is_pairwise_uniform():
    counts = np.zeros((4, 4))
    for masks in itertools.product(range(8), repeat=2):
        for shift in range(4):
            s = SketchSpec(3, 2, 1, (masks,), (shift,), ((1, 1, 1, 1),), 0)
            a, b = s.bucket_np(0, np.array([3, 5]))
            counts[a, b] += 1
    assert (counts == counts[0, 0]).all()


def test_preimages_are_complete():
    s = SketchSpec.draw(10, 4, 2, seed=3)
    for key in (0, 5, 1023):
        hits = [(r, int(s.bucket_np(r, np.array([key]))[0])) for r in range(2)]
        x = np.arange(1 << 10)
        brute = x[(s.bucket_np(0, x) == hits[0][1]) & (s.bucket_np(1, x) == hits[1][1])]
        assert sorted(preimages(s, hits)) == brute.tolist()
    assert solve_bits([(1, 0), (1, 1)], 3) is None


def test_projections_keep_norms():
    x = np.random.default_rng(1).standard_normal(1024)
    for kind in ("srht", "sign", "toeplitz", "block"):
        est = np.median([np.linalg.norm(maps.project(x, 256, kind, s)) for s in range(9)])
        assert abs(est / np.linalg.norm(x) - 1) < 0.15, kind
    y = np.random.default_rng(2).standard_normal(64)
    back = heavy.back_projected(y, 16, "srht", 5)
    assert np.isclose(back @ y, np.linalg.norm(maps.project(y, 16, "srht", 5)) ** 2)


@pytest.mark.parametrize("decoder,invert", [("scan", "progressive"), ("dyadic", "progressive"), ("clustered", "progressive"), ("scan", "subsets"), ("scan", "forward")])
def test_fast_decoding_finds_planted_keys(rows, decoder, invert):
    s = SketchSpec.draw(12, 8, 3 if invert == "subsets" else 5, seed=4)
    got = heavy.heavy_fast(rows, 0.3, s, decoder, invert)
    found = dict(zip(got.keys.tolist(), got.est, strict=True))
    assert {77, 1234} == set(found) and abs(found[77] - 4000) < 500 and found[1234] < 0
    exact = float(norms.exact_norm(rows).first()[0])
    assert abs(got.norm / exact - 1) < 0.15


def test_inversion_finds_what_the_forward_scan_finds(spark):
    s = SketchSpec.draw(12, 7, 7, seed=4)
    draw = np.random.default_rng(3)
    for _ in range(5):
        keys = draw.choice(1 << 12, 6, replace=False)
        hits = [sorted(set(s.bucket_np(r, keys).tolist()) | set(draw.integers(0, s.m, 4).tolist())) for r in range(s.reps)]
        cost = {}
        assert heavy.candidates(hits, s, counter=cost) == heavy.forward_scan(spark, hits, s)
        assert cost["systems"] > 0


def test_decoders_read_level_tables_only():
    """What a decoder sees adds up over parts, and has the same size however many buckets there are."""
    draw = np.random.default_rng(1)
    for make in (heavy.DyadicLevels, heavy.ClusteredLevels):
        levels, v = make(12), draw.standard_normal(1 << 12)
        where = draw.choice(1 << 12, 4, replace=False)
        v[where] = [900, -700, 800, 600]
        part = draw.random(1 << 12) < 0.5
        both = levels.compress(v * part) + levels.compress(v * ~part)
        assert np.allclose(both, levels.compress(v)) and sorted(levels.decode(both, 300.0)) == sorted(where.tolist())
    assert len(heavy.DyadicLevels(16).compress(np.zeros(1 << 16))) < 1 << 16


def test_flat_vectors_have_no_heavy_key(spark):
    flat = spark.range(4000).selectExpr("id AS idx", "CAST(1 + id % 3 AS BIGINT) AS val")
    for decoder in ("scan", "dyadic", "clustered"):
        assert len(heavy.heavy_fast(flat, 0.2, SketchSpec.draw(12, 11, 7, seed=2), decoder).keys) == 0


def test_slow_decoding_and_cancellation(spark, rows):
    s = SketchSpec.draw(12, 10, 7, seed=5)
    found, norm = heavy.heavy_l2(rows, 0.3, s, m2=512)
    assert {77, 1234} <= {r.idx for r in found.collect()} and abs(norm / float(norms.exact_norm(rows).first()[0]) - 1) < 0.15
    assert 1234 not in {r.idx for r in heavy.heavy_l2(rows, 0.3, s, m2=512, signed=True)[0].collect()}
    checked = heavy.checked_keys(found, rows, 0.3, norm).collect()
    assert {r.idx for r in checked} == {77, 1234} and all(r.within_bound and r.light == 0 for r in checked)
    lies = spark.createDataFrame([(77, 4000.0), (5, 4000.0)], "idx long, est double")
    assert [(r.idx, r.light) for r in heavy.checked_keys(lies, rows, 0.3, norm).collect()] == [(77, 1)]
    none = rows.selectExpr("idx", "-val AS val").unionByName(rows)
    assert norms.l2_norm(none, s).first()[0] == 0
    assert norms.l2_norm(rows.where("false"), s).first()[0] == 0


def test_samples_follow_squares(rows):
    import random

    from linsketch.functions.hashing import draw_cubic

    coins = [draw_cubic(random.Random(k)) for k in range(60)]
    drawn = [r.idx for r in moments.lp_sample_exact(rows, coins).collect()]
    total = rows.groupBy("idx").sum("val").collect()
    f2 = sum(r[1] ** 2 for r in total)
    share = next(r[1] for r in total if r.idx == 77) ** 2 / f2
    assert abs(drawn.count(77) / 60 - share) < 4 * (share * (1 - share) / 60) ** 0.5 + 0.02


def test_entrywise_combination_is_biased_and_mixed_is_not(spark):
    flat = spark.range(1 << 12).selectExpr("id AS idx", "CAST(1 AS BIGINT) AS val")
    true = float(norms.exact_norm(flat, 1.8).first()[0])
    shape = norms.Reshape(1.8, 1.3, 256, 3, 64)
    mixed = norms.lp_norm_reshaped(flat, shape, "mixed").first()[0] / true
    entry = norms.lp_norm_reshaped(flat, shape, "entrywise").first()[0] / true
    assert 0.7 < mixed < 1.3 and entry > 1.6
    # the r-norm sketch of the embedded copies reads the entrywise norm without the columns
    assert abs(norms.lp_norm_reshaped(flat, shape, "sketch").first()[0] / true / entry - 1) < 0.3
    one = norms.lp_norm_reshaped(flat, norms.Reshape(1.8, 1.3, 256, 3, 1 << 12), "entrywise").first()[0] / true
    assert 0.7 < one < 1.3  # a single column has no gap
    parts = [norms.reshaped_columns(p, shape) for p in (flat, flat.repartition(7), flat.where("idx % 2 = 0").unionByName(flat.where("idx % 2 = 1")))]
    sums = [{(r.col, r.part): r.val for r in p.collect()} for p in parts]
    assert all(np.allclose([s[k] for k in sums[0]], list(sums[0].values())) for s in sums[1:])


def test_exact_fit_is_recovered(spark):
    m = spark.range(500).selectExpr("id", "CAST(1 AS DOUBLE) AS one", "CAST(id % 17 AS DOUBLE) AS a", "CAST(3 + 2 * (id % 17) AS DOUBLE) AS y")
    got = matrices.sketched_lstsq(m, "id", ["one", "a"], "y", SketchSpec.draw(10, 7, 3), SketchSpec.draw(10, 6, 3, seed=9), 64).first()
    assert np.allclose(got.coef, [3, 2], atol=1e-6) and got.est_sse < 1e-6


def test_tensor_of_rank_one_matches_general(spark):
    specs = [SketchSpec.draw(4, 3, 2, seed=1), SketchSpec.draw(4, 3, 2, seed=2)]
    u = spark.createDataFrame([(1, 2), (3, -1)], "idx long, val long")
    v = spark.createDataFrame([(0, 5), (7, 4)], "idx long, val long")
    t = spark.createDataFrame([(a, b, x * y) for a, x in ((1, 2), (3, -1)) for b, y in ((0, 5), (7, 4))], "i1 long, i2 long, val long")
    for one, general in zip(heavy.rank_one_countsketch([u, v], specs), heavy.tensor_cells(heavy.tensor_countsketch(t, specs), specs), strict=True):
        assert np.array_equal(one, general)
    assert as_dict(heavy._tensor_columns(t, specs)) == as_dict(heavy.tensor_countsketch(t, specs))


def test_stored_sketches(spark, rows, tmp_path):
    sinks.write_sketch(maps.countsketch(rows, SPEC), SPEC, str(tmp_path))
    back, spec = sinks.read_sketch(spark, str(tmp_path), SPEC)
    assert spec == SPEC and as_dict(sinks.refresh(back, rows, SPEC)) == as_dict(maps.scale(maps.countsketch(rows, SPEC), 2))
    with pytest.raises(ValueError):
        sinks.read_sketch(spark, str(tmp_path), SketchSpec.draw(12, 5, 3, seed=2))


def test_keys_outside_the_domain_are_refused(spark):
    bad = spark.createDataFrame([(None, 1), (5000, 1)], "idx long, val long")
    with pytest.raises(Exception, match="outside the domain"):
        vectors.checked(bad, 12).collect()


def test_one_exchange_and_two_columns(spark):
    v = vectors.vector(spark, "/root/testdata/sf0.001", "quantity")
    plan = maps.countsketch(v, SPEC)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") == 1 and "partial_sum" in plan
    assert "ReadSchema: struct<l_partkey:bigint,l_quantity:double>" in plan


def test_planner_and_cubic():
    assert planner.choose(10**12, 10**5, SketchSpec.draw(40, 18, 9), 1 << 10, 1 << 40)["placement"] == "server"
    assert planner.choose(1000, 10, SPEC, 16, 1 << 12)["decode"] == "scan"
    assert cubic_np(np.array([2]), (1, 1, 1, 1))[0] == 15
