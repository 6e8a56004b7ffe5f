"""Methods against dense numpy on small tensors; engines and strategies against each other."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from factorweave.combine import baselines, blocks, factor_first, selection
from factorweave.decompose.als import cp_als, cp_als_batched
from factorweave.io.session import settle
from factorweave.joinpush.factor_join import composed, compressed, factor_join
from factorweave.linalg.products import mttkrp
from factorweave.measure.fit import fit, relative_drop
from factorweave.model.domain import encode
from factorweave.model.factors import absorb, hashed, normalize
from factorweave.model.tensor import CooTensor, density, occurrence_tensor, value_tensor
from factorweave.relational import ops
from factorweave.workloads.fixtures import mixed_rank, planted, random_pair


def coo(spark, a):
    rows = [(*map(int, i), float(a[tuple(i)])) for i in np.argwhere(a)]
    return CooTensor(spark.createDataFrame(rows, ", ".join(f"i{n} long" for n in range(a.ndim)) + ", v double"), tuple("abcd"[: a.ndim]))


def dense(model, shape):
    f = [np.zeros((s, model.rank)) for s in shape]
    for r in model.factors.collect():
        f[r["mode"]][r["idx"]] = r["row"]
    return np.einsum(",".join(f"{c}r" for c in "abcd"[: len(shape)]) + ",r->" + "abcd"[: len(shape)], *f, model.weights)


@pytest.fixture(scope="module")
def pair(spark):
    rng = np.random.default_rng(1)
    a = (rng.random((12, 6, 5)) < 0.35).astype(float)
    left, right = a.copy(), a.copy()
    left[9:], right[:4] = 0, 0
    left[:, :, 4], right[:, :, 0] = 0, 0
    return coo(spark, left), coo(spark, right), np.maximum(left, right)


def test_tensors_drop_nulls_and_repeats(spark):
    df = spark.createDataFrame([(1, 2, 5.0), (1, 2, 7.0), (None, 2, 1.0), (3, 4, None)], "a long, b long, x double")
    assert sorted(map(tuple, occurrence_tensor(df, ["a", "b"]).cells.collect())) == [(1, 2, 1.0), (3, 4, 1.0)]
    assert sorted(map(tuple, value_tensor(df, ["a", "b"], "x").cells.collect())) == [(1, 2, 12.0)]
    assert density(occurrence_tensor(df, ["a", "b"])) == 0.5
    assert density(occurrence_tensor(df.filter("a > 9"), ["a", "b"])) == 0.0


def test_ranks_are_dense_and_ordered(spark):
    d = encode(spark.range(1000).select((F.col("id") * 3 % 777).alias("k")), "k")
    rows = sorted(map(tuple, d.keys.collect()))
    assert d.size == len(rows) and [r[1] for r in rows] == list(range(d.size))


def test_set_operators(pair):
    left, right, whole = pair
    n = lambda t: t.cells.count()
    both = ops.intersect(left, right)
    assert n(ops.union(left, right)) == whole.sum() == n(left) + n(right) - n(both)
    assert n(ops.difference(left, right)) == n(left) - n(both)
    assert n(ops.union(left, left)) == n(left)
    with pytest.raises(ValueError):
        ops.cross(left, right, most_cells=10)


@pytest.mark.parametrize("strategy", ["auto", "broadcast", "shuffle", "fiber", "cells"])
def test_mttkrp(spark, pair, strategy):
    left, _, _ = pair
    a = np.zeros((12, 6, 5))
    for r in left.cells.collect():
        a[r.i0, r.i1, r.i2] = r.v
    h = lambda n, s: np.array([[((7919 * i + 104729 * k + 1299709 * n) % 10007) / 10007 for k in range(3)] for i in range(s)])
    factors = {n: spark.range(s).select(F.col("id").alias("idx"), *(hashed(F.col("id"), k, n, 0).alias(f"f{k}") for k in range(3))) for n, s in enumerate(a.shape)}
    want = np.einsum("abc,ar,cr->br", a, h(0, 12), h(2, 5))
    for r in mttkrp(left.cells, factors, 1, 3, 3, strategy=strategy, sizes={0: 12, 1: 6, 2: 10**9}).collect():
        assert np.allclose([r.p0, r.p1, r.p2], want[r.idx])


def test_als_recovers_a_planted_model(spark):
    t = planted(spark, (12, 8, 6), 2)
    m = cp_als(t, 2, 5, 0)
    assert m.fit > 0.999 and fit(t, m) > 0.999
    again = normalize(absorb(m))
    assert np.allclose(dense(again, (12, 8, 6)), dense(m, (12, 8, 6)))


def test_als_fit_is_the_dense_fit_and_batches_agree(spark, pair):
    left, right, _ = pair
    both = cp_als_batched({"l": left, "r": right}, 2, 2, 0)
    assert np.allclose(dense(both["l"], (12, 6, 5)), dense(cp_als(left, 2, 2, 0), (12, 6, 5)))
    a = np.zeros((12, 6, 5))
    for r in right.cells.collect():
        a[r.i0, r.i1, r.i2] = r.v
    assert abs(both["r"].fit - (1 - np.linalg.norm(a - dense(both["r"], a.shape)) / np.linalg.norm(a))) < 1e-9


def test_matrix_case_reaches_the_svd_residual(spark):
    a = np.random.default_rng(2).random((8, 6)) + 0.1
    m = cp_als(coo(spark, a), 1, 6, 0)
    s = np.linalg.svd(a, compute_uv=False)
    assert abs((1 - m.fit) - np.sqrt((s[1:] ** 2).sum() / (s**2).sum())) < 1e-5


@pytest.fixture(scope="module")
def models(pair):
    left, right, _ = pair
    m = cp_als_batched({"l": left, "r": right}, 2, 2, 0)
    return m["l"], m["r"]


@pytest.mark.parametrize("side", ["left", "right"])
def test_merge_engines_agree_and_descend(models, side):
    fast, merge = factor_first.merged(*models, side, "coefficients", 3, 0)
    slow, _ = factor_first.merged(*models, side, "enumerate", 3, 0)
    assert np.allclose(dense(fast, (12, 6, 5)), dense(slow, (12, 6, 5)), atol=1e-9)
    assert all(b <= a + 1e-9 for a, b in zip(merge.history, merge.history[1:]))


def test_merge_by_rows_agrees(models):
    fast, _ = factor_first.merged(*models, "left", "coefficients", 1, 0)
    rows, _ = factor_first.merged(*models, "left", "rows", 1, 0)
    assert np.allclose(dense(fast, (12, 6, 5)), dense(rows, (12, 6, 5)), atol=1e-9)


def test_merge_objective_is_the_dense_one(models):
    _, merge = factor_first.merged(*models, "left", "coefficients", 2, 0)
    p, q = (dense(absorb(m), (12, 6, 5)) for m in models)
    have = lambda m, n: {r.idx for r in m.of_mode(n).collect()}
    common = np.ones((12, 6, 5), bool)
    for n, s in enumerate((12, 6, 5)):
        c = have(models[0], n) & have(models[1], n)
        common &= np.isin(np.arange(s), list(c)).reshape([-1 if k == n else 1 for k in range(3)])
    y = p + np.where(common, 0, q)
    u = dense(factor_first.merged(*models, "left", "coefficients", 2, 0)[0], (12, 6, 5))
    assert abs(((y - u) ** 2).sum() - merge.history[-1]) < 1e-8


def test_same_source_twice_gives_its_model_back(pair):
    left, _, _ = pair
    m = cp_als(left, 2, 2, 0)
    out, _ = factor_first.merged(m, m, "left", max_sweeps=3)
    assert np.allclose(dense(out, (12, 6, 5)), dense(m, (12, 6, 5)), atol=1e-8)


def test_measures_and_empty_overlap(spark, pair, models):
    left, right, _ = pair
    for m in selection.MEASURES:
        choice, a, b = selection.choose_common(left, right, *models, m)
        assert choice == ("left" if a >= b else "right")
    far = right.with_cells(right.cells.withColumn("i0", F.col("i0") + 100))
    q = cp_als(far, 2, 1, 0)
    assert selection.choose_common(left, far, models[0], q, "overlap_fit")[1] == density(left)


def test_grid_covers_every_index(pair):
    left, right, whole = pair
    m = baselines.grid_blocks(left, right, 2, max_sweeps=2, tol=0, models=baselines.grid_models(left, right, 2, max_sweeps=1, tol=0))
    got = dense(m, whole.shape)
    assert np.isfinite(got).all() and m.factors.count() == sum((whole.sum(tuple(k for k in range(3) if k != n)) > 0).sum() for n in range(3))


def test_factor_join_is_exact_for_exact_inputs(spark):
    t = planted(spark, (6, 5, 4), 2)
    u = CooTensor(planted(spark, (6, 3, 1), 2, seed=5).cells.drop("i2"), ("a", "z"))
    a, b = cp_als(t, 2, 6, 0), cp_als(u, 2, 6, 0)
    m = composed(a, b, t, u, ["a"])
    j = ops.join(t, u, ["a"])
    assert fit(j, m) > 0.99
    assert relative_drop(fit(j, m), fit(j, compressed(m, 3, 20))) < 0.2
    assert factor_join(a, b, t, u, ["a"], "product").rank == 4


def test_disjoint_sources(spark, pair):
    left, _, _ = pair
    far = left.with_cells(left.cells.select(*((F.col(c) + 50).alias(c) for c in left.coords), "v"))
    m = factor_first.factor_first(left, far, 2, als_sweeps=1, als_tol=0, max_sweeps=2, chooser="left")
    assert {r[0] for r in blocks.block_map(left, far).select("block").distinct().collect()} == {"L", "R"}
    assert np.isfinite(fit(ops.union(left, far), m))


def test_split_permutation_and_random_pair(spark):
    assert spark.range(100).select(mixed_rank(F.col("id"), 100).alias("p")).distinct().count() == 100
    a, b = random_pair(spark, (200, 200, 5), 1e-2, 4.0, 0.04, 3)
    assert a.cells.count() > 2 * b.cells.count()
    t = ops.intersect(a, b)
    assert t.with_cells(settle(t.cells)).cells.count() > 0


def test_recompose_and_top_cells(spark):
    import numpy as np
    import pytest

    from factorweave.linalg.products import recompose, top_cells
    from factorweave.model.factors import hash_model

    m = hash_model([spark.range(n).withColumnRenamed("id", "idx") for n in (4, 3, 2)], 3)
    f = {(r.mode, r.idx): np.array(r.row) for r in m.factors.collect()}
    dense = np.array([[[(f[0, i] * f[1, j] * f[2, k]).sum() for k in range(2)] for j in range(3)] for i in range(4)])
    got = recompose(m.factors, m.weights, (4, 3, 2)).collect()
    assert len(got) == 24 and all(abs(r.x - dense[r.i0, r.i1, r.i2]) < 1e-12 for r in got)
    assert [round(r.x, 9) for r in top_cells(m.factors, m.weights, (4, 3, 2), 3).collect()] == sorted(dense.ravel().round(9), reverse=True)[:3]
    with pytest.raises(ValueError):
        recompose(m.factors, m.weights, (10**5, 10**5, 1))


def test_ratio_balance_and_counters(spark):
    from factorweave.measure.fit import balance, plan_counters, time_ratio
    from factorweave.model.tensor import CooTensor

    runs = spark.createDataFrame([("T", "factor_first", 1.0), ("T", "merge_first", 4.0), ("U", "merge_first", 1.0)], "tensor string, plan string, seconds double")
    assert {r.tensor: r.time_ratio for r in time_ratio(runs, ["tensor"]).collect()} == {"T": 0.25, "U": None}
    cells = spark.createDataFrame([(0, 0, 1.0), (1, 1, 1.0), (1, 0, 1.0)], "i0 long, i1 long, v double")
    assert balance(CooTensor(cells, ("a", "b")), CooTensor(cells.filter("i0 = 0"), ("a", "b"))) == 3
    assert plan_counters("grid_blocks", 3)["decompositions"] == 15 and plan_counters("grid_blocks", 4)["decompositions"] == 31
    assert plan_counters("factor_first", 3, nnz=(5, 6, 9), sweeps=2)["cells"] == 66 and plan_counters("merge_first", 3, nnz=(5, 6, 9))["cells"] == 27


def test_compression_is_a_model_of_the_product(spark):
    """compress at the product's own rank or above changes nothing; below it, the fit to the product is close for a product of low rank."""
    import numpy as np

    from factorweave.joinpush.factor_join import compressed
    from factorweave.model.factors import CpModel, hash_model

    m = hash_model([spark.range(n).withColumnRenamed("id", "idx") for n in (6, 5, 4)], 2)
    assert compressed(m, 2) is m
    doubled = CpModel(m.factors.selectExpr("mode", "idx", "concat(row, row) AS row"), np.ones(4), 3)  # rank 2 with every component twice
    small = compressed(doubled, 2, max_sweeps=200, tol=0)
    dense = lambda x: np.einsum("ir,jr,kr->ijk", *(np.array([r.row for r in x.of_mode(n).orderBy("idx").collect()]) for n in range(3)))
    assert np.linalg.norm(dense(small) - dense(doubled)) < 0.05 * np.linalg.norm(dense(doubled))


@pytest.mark.parametrize("name", ["success_rate", "w3_balance", "w3_overlap"])
def test_measures_of_runs_read_their_tables(spark, monkeypatch, name):
    from factorweave.queries import ORACLES, QUERIES
    from factorweave.workloads import experiments

    monkeypatch.setattr(experiments, "measure_rows", lambda label, tensor, o, a, b, *_: [(label, tensor, o, "", "", "", False, 0.0, float(a.cells.count()), b.cells.count())])
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        QUERIES[name](spark, "/nowhere").count()
    rows = QUERIES[name](spark, "/root/testdata/sf0.001").collect()
    if name == "success_rate":
        import duckdb

        c = duckdb.connect()
        c.execute("CREATE VIEW lineitem AS SELECT * FROM '/root/testdata/sf0.001/lineitem.parquet'")
        assert sorted(map(tuple, rows)) == sorted(c.execute(ORACLES[name]).fetchall())
    else:
        assert [r.fit > 0 and r.decompositions > 0 for r in rows] == [True, True]
        assert rows[0].decompositions > rows[1].decompositions if name == "w3_balance" else rows[0].fit < rows[1].fit
