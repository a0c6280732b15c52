"""Products, factorizations, scores and selection against NumPy on small matrices."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from tallspan.config import SvdOptions
from tallspan.functions.rng import gaussian_block, gaussian_column, rademacher_block, uniform
from tallspan.matrix import MatrixHandle, assert_finite, coordinates, dense, factor_frame
from tallspan.operators import baselines, cx, leverage, measures, products, regions, select, svd
from tallspan.operators.orthonormal import cholesky_qr, orthonormal_frame, tall_skinny_qr, thin_qr
from tallspan.plans import cost, telemetry, workloads
from tallspan.sources import tables


def handle(spark, m):
    rows = [(i, j, float(m[i, j])) for i in range(m.shape[0]) for j in range(m.shape[1]) if m[i, j]]
    every = spark.range(m.shape[0]).select(F.col("id").alias("row_id"))
    return MatrixHandle(coordinates(spark.createDataFrame(rows or [(0, 0, 0.0)], "row_id long, col_id long, value double")), None, m.shape[1], row_keys=every)


@pytest.fixture(scope="module")
def counts():
    return np.random.default_rng(3).poisson(0.7, (60, 12)).astype(float)


@pytest.fixture(scope="module")
def a(spark, counts):
    return handle(spark, counts)


@pytest.mark.parametrize("strategy", ["block", "chunked", "tree", "rowwise_mapreduce", "relational", "gram", "auto"])
def test_strategies_agree(a, counts, strategy):
    b = rademacher_block(12, 5)
    assert np.array_equal(products.gram_product(a, b, strategy, chunk_columns=4, cache_bytes=16 * 5 * 4), counts.T @ (counts @ b))


def test_right_products(a, counts):
    q = gaussian_block(12, 3)
    for s in ("auto", "relational"):
        got = np.array([r[1:] for r in sorted(products.right_product(a, q, s).collect())])
        want = counts[(counts != 0).any(axis=1)] @ q
        assert np.allclose(got, want, atol=1e-12)
    assert np.allclose(products.right_product_gram(a, q), (counts @ q).T @ (counts @ q))
    r = products.right_product_r(a, q)
    assert np.allclose(r.T @ r, (counts @ q).T @ (counts @ q))


def test_decompositions(a, counts):
    _, s, vt = np.linalg.svd(counts, full_matrices=False)
    assert np.allclose(svd.exact_svd(a, 4).sigma, s[:4])
    for cut in ("before", "after"):
        r = svd.randomized_svd(a, SvdOptions(3, 5, 30, truncate=cut))
        assert np.allclose(r.sigma, s[:3], rtol=1e-4 if cut == "before" else 1e-8)
        assert measures.orthogonality(r.V) < 1e-10
        u = np.array([x[1:] for x in sorted(r.left().collect())])
        assert np.abs(u.T @ u - np.eye(3)).max() < 1e-8
        assert measures.svd_residual(a, r.V) >= measures.optimal_residual(a, svd.exact_svd(a, 3)) - 1e-9
    q_only = svd.randomized_svd(a, SvdOptions(3, 5, 4, strategy="block"), want_sigma=False)
    full = svd.randomized_svd(a, SvdOptions(3, 5, 4, strategy="block"))
    assert np.allclose(leverage.leverage(q_only.Q), leverage.leverage(full.V), atol=1e-12)
    assert q_only.passes == full.passes - 1


def test_pca_centres_without_forming(a, counts):
    centred = counts - counts.mean(axis=0)
    s = np.linalg.svd(centred, compute_uv=False)
    exact = svd.pca(a, 3, "exact")
    assert np.allclose(exact.sigma, s[:3], rtol=1e-6)
    b = gaussian_block(12, 2)
    assert np.allclose(products.gram_product(a, b, "block", center=svd.column_means(a)), centred.T @ centred @ b)
    shares = svd.explained_variance(a, svd.pca(a, 12, "exact"))
    assert abs(shares.sum() - 1) < 1e-9 and svd.rank_for_energy(shares, 0.5) <= 12


def test_rows_without_a_nonzero_are_rows(spark):
    m = np.array([[4.0, 1, 0], [0, 0, 0], [3, 0, 2], [0, 0, 0], [0, 5, 1]])
    a, centred = handle(spark, m), m - m.mean(axis=0)
    s = np.linalg.svd(centred, compute_uv=False)
    assert a.stats().m == 5 and np.allclose(svd.column_means(a), m.mean(axis=0))
    r = svd.pca(a, 2, "exact")
    assert np.allclose(r.sigma, s[:2]) and np.allclose(svd.pca(a, 2, oversample=1, q=30).sigma, s[:2])
    u = np.array([x[1:] for x in sorted(r.left().collect())])
    assert u.shape == (5, 2) and np.allclose(np.abs(u), np.abs(np.linalg.svd(centred, full_matrices=False)[0][:, :2]))
    texts = spark.createDataFrame([(0, "ab ab cd"), (1, ""), (2, None), (3, "ab")], "doc_id long, text string")
    assert tables.from_text(texts, "doc_id", "text").stats().m == 4
    zeros = spark.createDataFrame([(0, "a", 1.0), (0, "a", -1.0), (1, None, 2.0), (2, "b", 3.0)], "r long, k string, v double")
    t = tables.from_table(zeros, "r", ["k"], "v")
    assert (t.stats().m, t.n, t.stats().nnz) == (3, 1, 1)


@pytest.mark.parametrize("bad", [float("nan"), float("inf"), float("-inf")])
def test_values_that_are_not_finite(spark, bad):
    df = spark.createDataFrame([(0, 0, 1.0), (1, 1, bad)], "row_id long, col_id long, value double")
    with pytest.raises(Exception, match="not finite"):
        svd.exact_svd(MatrixHandle(coordinates(df), None, 2), 1)
    with pytest.raises(Exception, match="not finite"):
        tables.from_table(df, "row_id", ["col_id"], "value")


def test_graded_directions(spark):
    block = np.linalg.qr(gaussian_block(50, 6))[0] * 10.0 ** -np.arange(6) @ np.linalg.qr(gaussian_block(6, 6, 3))[0]
    q, r, rank = orthonormal_frame(factor_frame(spark, block))
    got = np.array([x[1:] for x in sorted(q.collect())])
    assert rank == 6 and np.abs(got.T @ got - np.eye(6)).max() < 1e-12 and np.allclose(got @ r, block, atol=1e-12)
    m = np.linalg.qr(gaussian_block(30, 12, 5))[0] * 10.0 ** -np.arange(12) @ np.linalg.qr(gaussian_block(12, 12, 4))[0]
    a = handle(spark, m)
    frame = svd.randomized_basis_frame(a, SvdOptions(4, 2, 2))
    basis = np.array([x[1:] for x in sorted(frame.collect())])
    assert measures.subspace_gap(basis, svd.randomized_svd(a, SvdOptions(4, 2, 2, strategy="block"), want_sigma=False).Q) < 1e-6
    lost = np.ones((9, 2))
    assert orthonormal_frame(factor_frame(spark, lost))[2] == 1 == thin_qr(lost)[2]


@pytest.mark.parametrize("cache", [16 * 5 * 4, 16 * 5 * 5, 1 << 20])
def test_chunk_rounds_hold_one_chunk(a, counts, monkeypatch, cache):
    """As many rounds as chunks; no operand that is sent is over half the budget, and A Q comes the same way."""
    sent, b, sc = [], rademacher_block(12, 5), a.spark.sparkContext
    send = sc.broadcast
    monkeypatch.setattr(sc, "broadcast", lambda x: sent.append(x.nbytes) or send(x))
    assert np.array_equal(products.gram_product(a, b, "chunked", cache_bytes=cache), counts.T @ (counts @ b))
    width = products.chunk_width(12, 5, cache)
    assert len(sent) == cost.rounds(12, width) and max(sent) <= cache // 2
    got = np.array([r[1:] for r in sorted(products.right_product(a, b, "chunked", cache).collect())])
    assert np.array_equal(got, counts[(counts != 0).any(axis=1)] @ b)


def test_gram_by_pairs_and_dense(spark, monkeypatch):
    m = np.random.default_rng(8).poisson(0.05, (80, 40)).astype(float)
    m[:3] = np.arange(40)
    for limit in (1 << 20, 8 * 40 * 7):  # one pass, or several over rows of A'A
        monkeypatch.setattr(products.config, "GRAM_TASK_BYTES", limit)
        assert np.array_equal(products.gram_matrix(handle(spark, m)), m.T @ m)
    row, cols = np.nonzero(m)
    total = np.zeros((10, 40))
    products._pair_sums(total, row, cols, m[row, cols], 80, 20, 30, limit=64)
    assert np.array_equal(total, (m.T @ m)[20:30])


def test_dictionaries_over_ranges(spark, monkeypatch):
    from tallspan import matrix

    monkeypatch.setattr(matrix, "DRIVER_KEYS", 10)
    keys = [(f"k{i % 37:02d}", i % 3) for i in range(500)]
    df = spark.createDataFrame([(i, k, j, 1.0) for i, (k, j) in enumerate(keys)], "r long, a string, b int, v double").repartition(6)
    t = tables.from_table(df, "r", ["a", "b"], "v")
    assert {(x.a, x.b): x.col_id for x in t.columns.collect()} == {k: i for i, k in enumerate(sorted(set(keys)))}
    assert t.stats().nnz == 500


def test_scores_and_draws(a):
    r = svd.exact_svd(a, 4)
    lev = leverage.leverage(r.V)
    assert abs(lev.sum() - 4) < 1e-10 and lev.min() >= 0 and lev.max() <= 1 + 1e-12
    draws = select.sample_columns(lev, 2000)
    freq = np.bincount([j for _, _, j in draws], minlength=12) / 2000
    assert np.abs(freq - lev / 4).max() < 0.05
    assert select.sample_columns(lev, 50) == select.sample_columns(lev, 50)
    p = np.array([0, 0.5, 0, 0.5])
    assert {j for _, _, j in select.sample_columns(p, 100)} == {1, 3}
    assert select.draw_distinct(p, 2) == [1, 3]
    frame = leverage.score_frame(a.spark, lev)
    assert sorted((x.trial, x.col_id) for x in select.sample_frame(frame, 50).collect()) == [(i, j) for i, _, j in select.sample_columns(lev, 50)]
    assert abs(sum(x.leverage for x in leverage.row_leverage(r).collect()) - 4) < 1e-9


def test_columns_and_coefficients(a, counts):
    cols = [1, 4, 7]
    x = cx.cx_coefficients(a, cols)
    want = np.linalg.lstsq(counts[:, cols], counts, rcond=None)[0]
    assert np.allclose(x, want, atol=1e-8)
    assert math.isclose(measures.cx_residual(a, cols, x), np.linalg.norm(counts - counts[:, cols] @ want), rel_tol=1e-9)
    limited = cx.cx_coefficients(a, cols, rank=2)
    assert np.linalg.matrix_rank(limited, tol=1e-8) == 2
    assert measures.cx_residual(a, cols, limited) >= measures.cx_residual(a, cols, x) - 1e-9
    r = cx.cx_decompose(a, 3, 30, draw="iid", coefficients="optimal", scores="exact", q=3, oversample=4)
    assert r.residual <= np.linalg.norm(counts) and r.ratio is not None
    every = cx.cx_decompose(a, 3, 12, draw="top", coefficients="optimal", oversample=4)
    assert every.residual < 1e-5
    cur = cx.cur_decompose(a, 3, 12, 40, oversample=4)
    assert cur.residual < np.linalg.norm(counts)


def test_hand_made(spark):
    d = np.diag([5.0, 3, 1, 0.1])
    r = svd.exact_svd(handle(spark, d), 2)
    assert np.allclose(leverage.leverage(r.V), [1, 1, 0, 0], atol=1e-9)
    assert math.isclose(measures.svd_residual(handle(spark, d), r.V) ** 2, 1.01, rel_tol=1e-9)
    twin = np.array([[1.0, 1, 0], [2, 2, 1], [0, 0, 3]])
    lev = leverage.leverage(svd.exact_svd(handle(spark, twin), 2).V)
    assert math.isclose(lev[0], lev[1], rel_tol=1e-9)
    x = cx.cx_coefficients(handle(spark, twin), [0, 1])
    assert np.isfinite(x).all()
    rank1 = np.outer([1.0, 2, 3], [1.0, -1, 2])
    assert measures.cx_residual(handle(spark, rank1), [2], cx.cx_coefficients(handle(spark, rank1), [2])) < 1e-6


def test_arguments(a, spark):
    for bad in (SvdOptions(3, q=0), SvdOptions(0), SvdOptions(99), SvdOptions(5, 8), SvdOptions(3, truncate="x")):
        with pytest.raises(ValueError):
            svd.randomized_svd(a, bad)
    with pytest.raises(ValueError):
        cx.cx_decompose(a, 2, 0)
    with pytest.raises(ValueError):
        assert_finite(spark.createDataFrame([(0, 0, float("nan"))], "row_id long, col_id long, value double"))
    with pytest.raises(ValueError):
        svd.randomized_svd(a, SvdOptions(3, 2), start=np.ones((11, 5)))
    assert coordinates(spark.createDataFrame([(0, 0, 1.0), (0, 0, 2.0), (1, 0, None)], "row_id long, col_id long, value double")).collect()[0].value == 3.0


def test_orthonormal(spark):
    b = gaussian_block(40, 4)
    q, r, rank = thin_qr(b)
    assert rank == 4 and np.allclose(q @ r, b) and (np.diag(r) > 0).all()
    for way in (cholesky_qr, tall_skinny_qr):
        f, r2 = way(factor_frame(spark, b))[:2]
        got = np.array([x[1:] for x in sorted(f.collect())])
        assert np.allclose(got, q, atol=1e-9) and np.allclose(r2, r, atol=1e-9)
    assert thin_qr(np.ones((5, 2)))[2] == 1


def test_seeded_numbers(spark):
    got = {(r.i, r.t): r.x for r in spark.range(5).select(F.col("id").alias("i")).crossJoin(spark.range(3).select(F.col("id").alias("t"))).select("i", "t", gaussian_column(42, "i", "t").alias("x")).collect()}
    b = gaussian_block(5, 3)
    assert all(abs(got[i, t] - b[i, t]) < 1e-12 for i in range(5) for t in range(3))
    assert 0 < uniform(1, 2, 3) < 1


def test_regions(spark):
    s = spark.createDataFrame([(453.0983, 1.0), (439.0819, 0.9), (423.0832, 0.8), (471.1276, 0.7)], "coord double, probability double")
    found = sorted((r.coord_a, r.coord_b, r.shift) for r in regions.offset_pairs(s, [14.016, 30.011, 18.011], 0.02).collect())
    assert found == [(423.0832, 453.0983, 30.011), (439.0819, 453.0983, 14.016), (453.0983, 471.1276, 18.011)]
    m = spark.createDataFrame([(1.0, 0.2), (2.0, 0.3), (5.0, 0.1), (6.0, 0.01), (9.0, 0.39)], "coord double, mass double")
    assert [(r.lo, r.hi, round(r.mass, 6)) for r in regions.heavy_bands(m, 1.0, 0.05).orderBy("place").collect()] == [(1.0, 2.0, 0.5), (9.0, 9.0, 0.39), (5.0, 5.0, 0.1)]


def test_cost_and_tree():
    assert [cost.tree_fan_in(p)[-1] for p in (4800, 1654, 64)] == [68, 40, 8]
    assert cost.working_set_bytes(32768, 32) == 8 * 32 * 32768
    assert cost.rounds(10, 4) == 3 and cost.vector_operations(100, 32, 4) == 1600
    s = workloads and cost.MatrixStats(10**9, 10**7, 10**11, 1.0, 500)
    assert cost.plan_gram(s, 24, 5).strategy in ("chunked", "relational")
    assert cost.plan_gram(cost.MatrixStats(10**6, 100, 10**7, 1.0, 50), 24, 5).strategy == "gram"


def test_baselines(a, counts):
    rows = [np.flatnonzero(r).astype(int) for r in counts]
    vals = [r[r != 0] for r in counts]
    b = gaussian_block(12, 3)
    for level in ("rowloop", "shared", "chunked", "vectorised"):
        assert np.allclose(baselines.numpy_product(rows, vals, b, level, 5), counts.T @ counts @ b)
    s = np.linalg.svd(counts, compute_uv=False)
    assert np.allclose(baselines.library_svd(a, 3), s[:3], rtol=1e-6)
    assert len(set(baselines.pivoted_columns(a, 5))) == 5
    y, z, res = baselines.nmf(a, 3, 8)
    assert (z >= 0).all() and res < np.linalg.norm(counts) and y.where("y0 < 0").count() == 0


def test_telemetry(spark, tmp_path):
    line = '{"Event":"SparkListenerTaskEnd","Stage ID":%d,"Task Info":{"Task ID":%d,"Speculative":%s},"Task Metrics":{"Executor Run Time":%d,"Shuffle Read Metrics":{"Fetch Wait Time":%d,"Remote Blocks Fetched":%d,"Local Blocks Fetched":0},"Shuffle Write Metrics":{"Shuffle Bytes Written":%d}}}'
    (tmp_path / "log").write_text("\n".join([line % (0, i, "false", 10 + i, 0, 0, 100) for i in range(4)] + [line % (1, 9, "true", 50, 7, 3, 0)]))
    tasks = telemetry.read_event_log(spark, str(tmp_path))
    by = {r.kind: r for r in telemetry.task_summary(tasks).collect()}
    assert by["local"].tasks == 4 and by["local"].mean_run_ms == 11.5 and by["aggregation"].mean_wait_ms == 7 and by["aggregation"].speculated == 1
    runs = spark.createDataFrame([(240, 233.0), (480, 146.0), (960, 102.0)], "cores int, seconds double")
    t = {r.cores: r for r in telemetry.scaling_table(runs).collect()}
    assert round(t[480].step, 1) == 1.6 and round(t[960].step, 1) == 1.4 and round(t[960].speedup, 2) == 2.28
    box = telemetry.box_stats(spark.createDataFrame([("a", float(x)) for x in [*range(9), 100]], "k string, v double"), "k", "v").first()
    assert box.outliers == 1


def test_dense_reference(a, counts):
    s, v = baselines.dense_reference(a, 2)
    assert measures.subspace_gap(v, svd.exact_svd(a, 2).V) < 1e-6
    assert dense(a)[1].sum() == counts.sum()


def test_reconstruct_all_cells(a, counts):
    r = svd.exact_svd(a, 3)
    u, s, v = np.linalg.svd(counts, full_matrices=False)
    want = (u[:, :3] * s[:3]) @ v[:3]
    got = {(x.row_id, x.col_id): x.value for x in svd.reconstruct(r).collect()}
    assert set(got) == {(i, j) for i in range(counts.shape[0]) if counts[i].any() for j in range(counts.shape[1])}
    assert all(abs(x - want[k]) < 1e-8 for k, x in got.items())


def test_every_strategy_on_more_than_5000_rows(spark, monkeypatch):
    from tallspan.plans import catalogue

    m = spark.range(6000).select(F.col("id").alias("row_id"), (F.col("id") % 3).alias("col_id"), F.lit(2.0).alias("value"))
    monkeypatch.setattr(workloads, "part_supplier", lambda *_: MatrixHandle(m, None, 3))
    got = {r.strategy: r.largest for r in catalogue._strategies(spark, "").collect()}
    assert got == dict.fromkeys(("gram", "chunked", "tree", "rowwise_mapreduce", "relational"), 0.0)


def test_right_product_knows_its_strategies(a):
    with pytest.raises(ValueError):
        products.right_product(a, np.ones((12, 2)), "other")


def test_options_of_the_iteration(a, counts):
    """A start block, orthonormalisation every few iterations, and a stop once the basis holds still."""
    start = gaussian_block(12, 6, 9)
    far = svd.randomized_svd(a, SvdOptions(3, 3, 40, strategy="block"), start=start)
    want = np.linalg.svd(counts, compute_uv=False)[:3]
    assert np.allclose(far.sigma, want, rtol=1e-4)
    every = svd.randomized_svd(a, SvdOptions(3, 3, 6, strategy="block"))
    rare = svd.randomized_svd(a, SvdOptions(3, 3, 6, orth_every=3, strategy="block"))
    assert measures.subspace_gap(every.V, rare.V) < 1e-5
    early = svd.randomized_svd(a, SvdOptions(3, 3, 200, tol=1e-9, strategy="block"))
    assert early.passes < 150 and np.allclose(early.sigma, want, rtol=1e-3)


def test_library_decomposition_in_few_jobs(spark):
    """120 columns: one job for A'A, not one for each step of an iteration."""
    m = np.random.default_rng(4).poisson(0.3, (300, 120)).astype(float)
    a, tracker = handle(spark, m).persist(), spark.sparkContext.statusTracker()
    before = len(tracker.getJobIdsForGroup(None))
    got = baselines.library_svd(a, 5)
    assert len(tracker.getJobIdsForGroup(None)) - before <= 12
    assert np.allclose(got, np.linalg.svd(m, compute_uv=False)[:5], rtol=1e-8)


def test_gram_strategy_over_the_drivers_budget(a, counts, monkeypatch):
    """A'A that the driver may not hold is formed slab by slab; the result stays exact, and so does that of a matrix with empty rows."""
    monkeypatch.setattr(products.config, "GRAM_BYTES", 8)
    b = rademacher_block(12, 5)
    assert np.array_equal(products.gram_product(a, b, "gram"), counts.T @ (counts @ b))
    row, cols = np.nonzero(counts)
    total = np.zeros((12, 12))
    pieces = list(products._sparse_grams(row, cols, counts[row, cols], 60, 12, 64))
    for i, j, g in pieces:
        np.add.at(total, (i, j), g)
    assert len(pieces) > 1 and np.array_equal(total, counts.T @ counts)


def test_chunk_rounds_of_one_plan(spark):
    """300 rounds are no larger a plan than three, with a column that every row holds, and the frame equals the landed product."""
    m = (np.random.default_rng(5).random((200, 300)) < 0.03).astype(float)
    m[:, 7] = 1
    a, b = handle(spark, m), rademacher_block(300, 2)
    width = products.chunk_width(300, 2, 32)
    assert cost.rounds(300, width) == 300
    plan = products._chunked_right(a, b, width)._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("MapInArrow") == 1 and "Union" not in plan
    got = {(r.col_id, r.t): r.x for r in products.chunked_frame(a, b, 32).collect()}
    want = m.T @ (m @ b)
    assert got == {(j, t): want[j, t] for j in range(300) if m[:, j].any() for t in range(2)}
    assert np.array_equal(products.gram_product(a, b, "chunked", cache_bytes=32), want)
