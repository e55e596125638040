import numpy as np
import pytest
from pyspark.sql import functions as F

from growcp.operators import algebra, decompose, kernels, local, measures, snapshots, tensor
from growcp.operators.kernels import init_numpy
from growcp.sources import workloads
from growcp.sources.formats import FactorStore

SMALL = "/root/testdata/sf0.001"


def random_cells(seed=0, shape=(7, 5, 5), share=0.6, old=(5, 4, 3)):
    rng = np.random.default_rng(seed)
    cells = np.argwhere(rng.random(shape) < share)
    cells = cells[~(cells < np.array(old)).all(axis=1)]
    return cells, rng.standard_normal(len(cells)), [init_numpy(n + 1, 0, o, 3) for n, o in enumerate(old)]


def frame(spark, cells, v):
    rows = [(*map(int, c), float(x)) for c, x in zip(cells, v)]
    return spark.createDataFrame(rows, ", ".join(f"i{n + 1} long" for n in range(cells.shape[1])) + ", v double")


def products_of(factors, prev):
    out = algebra.Products()
    for n, (f, p) in enumerate(zip(factors, prev), 1):
        out.set_mode(n, f, p)
    return out


def test_loss_by_reuse_equals_definition_and_falls():
    cells, v, prev = random_cells()
    factors, history = local.decompose(cells, v, (7, 5, 5), prev, 3, max_iter=12, tol=0)
    assert abs(history[-1] - local.loss_by_definition(cells, v, factors, prev, 0.8)) < 1e-9 * max(1, history[-1])
    assert all(b <= a + 1e-9 * abs(a) for a, b in zip(history, history[1:]))


def test_squared_norm_is_sum_of_entries_not_frobenius():
    factors = [init_numpy(n, 0, s, 3) for n, s in ((1, 4), (2, 5), (3, 6))]
    had = factors[0].T @ factors[0] * (factors[1].T @ factors[1]) * (factors[2].T @ factors[2])
    true = (local.dense(factors) ** 2).sum()
    assert abs(had.sum() - true) < 1e-9 * true and abs((had**2).sum() - true) > 0.01 * true


def test_only_the_last_modes_kernel_may_be_reused():
    cells, v, prev = random_cells(3)
    factors, _ = local.decompose(cells, v, (7, 5, 5), prev, 3, max_iter=1)
    start = [np.concatenate([p, init_numpy(n + 1, len(p), s, 3)]) for n, (p, s) in enumerate(zip(prev, (7, 5, 5)))]
    inner = float((v * local.dense(factors)[tuple(cells.T)]).sum())
    stale = float((local.kernel(cells, v, start, 0) * factors[0]).sum())
    fresh = float((local.kernel(cells, v, factors, 2) * factors[2]).sum())
    assert abs(fresh - inner) < 1e-9 * max(1, abs(inner)) and abs(stale - inner) > 1e-3


def test_row_solution_is_stationary():
    cells, v, prev = random_cells(5)
    factors, _ = local.decompose(cells, v, (7, 5, 5), prev, 3, max_iter=2)
    for i, r in ((0, 0), (4, 2)):
        h, moved = 1e-5, []
        for sign in (1, -1):
            f = [x.copy() for x in factors]
            f[2][i, r] += sign * h
            moved.append(local.loss_by_definition(cells, v, f, prev, 0.8))
        assert abs(moved[0] - moved[1]) / (2 * h) < 1e-4


def test_third_order_form_equals_general_form():
    cells, v, prev = random_cells(7)
    shape, mu = (7, 5, 5), 0.8
    start = [np.concatenate([p, init_numpy(n + 1, len(p), s, 3)]) for n, (p, s) in enumerate(zip(prev, shape))]
    a, b, c = start
    b0, b1, c0, c1 = b[: len(prev[1])], b[len(prev[1]) :], c[: len(prev[2])], c[len(prev[2]) :]
    m = local.kernel(cells, v, start, 0)
    den = (c0.T @ c0 + c1.T @ c1) * (b0.T @ b0 + b1.T @ b1)
    old = (mu * prev[0] @ ((prev[2].T @ c0) * (prev[1].T @ b0)) + m[: len(prev[0])]) @ np.linalg.inv(den - (1 - mu) * (c0.T @ c0) * (b0.T @ b0))
    new = m[len(prev[0]) :] @ np.linalg.inv(den)
    products = products_of(start, prev)
    weigh, solve = products.retained_solver(1, mu)
    assert np.allclose((prev[0] @ weigh + m[: len(prev[0])]) @ solve, old) and np.allclose(m[len(prev[0]) :] @ products.fresh_solver(1), new)


@pytest.mark.parametrize("strategy, partitioner, parts", [("local", "greedy", 3), ("local", "maxmin", 2), ("broadcast", "maxmin", 2), ("cell", "greedy", 2), ("shuffle", "maxmin", 1)])
def test_distributed_equals_local(spark, strategy, partitioner, parts):
    cells, v, prev = random_cells(11)
    want, history = local.decompose(cells, v, (7, 5, 5), prev, 3, max_iter=2, tol=0)
    start = decompose.Model((5, 4, 3), 3, {n + 1: p for n, p in enumerate(prev)})
    algo = decompose.IncrementalCP(rank=3, max_iter=2, tol=0, strategy=strategy, partitioner=partitioner, parts=parts)
    model = algo.fit(frame(spark, cells, v), (7, 5, 5), start)
    assert np.allclose(model.history, history, rtol=1e-9)
    for n, f in enumerate(want, 1):
        got = model.frame(spark, n).orderBy("idx").toPandas()[kernels.names(3)].to_numpy()
        assert np.allclose(got, f, atol=1e-8)


@pytest.mark.parametrize("order, shape, old", [(2, (6, 5), (4, 4)), (4, (5, 4, 3, 3), (4, 3, 2, 2)), (3, (7, 5, 5), (7, 5, 3))])
def test_any_order_and_one_mode_growth(spark, order, shape, old):
    cells, v, prev = random_cells(13, shape, 0.7, old)
    want, history = local.decompose(cells, v, shape, prev, 3, max_iter=3, tol=0)
    model = decompose.IncrementalCP(rank=3, max_iter=3, tol=0, parts=2).fit(frame(spark, cells, v), shape, decompose.Model(old, 3, {n + 1: p for n, p in enumerate(prev)}))
    assert np.allclose(model.history, history) and all(np.allclose(model.factors[n + 1], f) for n, f in enumerate(want))


def test_nothing_arrived_keeps_the_factors(spark):
    prev = [init_numpy(n + 1, 0, s, 2) for n, s in enumerate((5, 4, 3))]
    empty = spark.createDataFrame([], "i1 long, i2 long, i3 long, v double")
    model = decompose.IncrementalCP(rank=2, max_iter=2, parts=1).fit(empty, (5, 4, 3), decompose.Model((5, 4, 3), 2, {n + 1: p for n, p in enumerate(prev)}))
    assert all(np.allclose(model.factors[n + 1], p) for n, p in enumerate(prev))


@pytest.mark.parametrize("mu", [0.0, 0.5, 1.0])
def test_mu_range_is_monotone(mu):
    cells, v, prev = random_cells(17)
    factors, history = local.decompose(cells, v, (7, 5, 5), prev, 3, mu=mu, max_iter=8, tol=0)
    assert all(np.isfinite(f).all() for f in factors) and all(b <= a + 1e-8 * abs(a) for a, b in zip(history, history[1:]))


def test_static_is_the_incremental_without_an_old_box(spark):
    cells, v, _ = random_cells(19)
    a = decompose.StaticCP(rank=2, max_iter=3, parts=2, tol=0).fit(frame(spark, cells, v), (7, 5, 5), decompose.Model((1, 1, 1), 2, {n: np.ones((1, 2)) for n in (1, 2, 3)}))
    want, history = local.decompose(cells, v, (7, 5, 5), [np.zeros((0, 2))] * 3, 2, max_iter=3, tol=0)
    assert np.allclose(a.history, history) and all(np.allclose(a.factors[n + 1], f) for n, f in enumerate(want))


def test_reuse_changes_nothing_but_work(spark):
    cells, v, prev = random_cells(23)
    start = decompose.Model((5, 4, 3), 3, {n + 1: p for n, p in enumerate(prev)})
    runs = [decompose.IncrementalCP(rank=3, max_iter=2, tol=0, parts=1, reuse=r).fit(frame(spark, cells, v), (7, 5, 5), start) for r in (True, False)]
    assert np.allclose(runs[0].history, runs[1].history, rtol=1e-9)


def test_planted_model_is_found_and_increment_follows(spark):
    shape, fractions = (20, 15, 10), (0.8, 1.0)
    coo = workloads.planted(spark, shape, 3).persist()
    static = decompose.StaticCP(rank=3, max_iter=60, tol=1e-9, parts=2).fit(coo, shape)
    assert measures.fit_of(coo, static) >= 0.99
    seq = snapshots.SnapshotSequence.by_box(coo, shape, fractions)
    first = decompose.StaticCP(rank=3, max_iter=60, tol=1e-9, parts=2).fit(seq.at(0), seq.shapes[0])
    second = decompose.IncrementalCP(rank=3, max_iter=20, parts=2).fit(seq.arrived(1), shape, first)
    assert measures.fit_of(coo, second) >= measures.fit_of(coo, static) - 0.05
    truth = [np.array([[float(workloads.planted_entry(i, r, n, 5)) for r in range(3)] for i in range(s)]) for n, s in enumerate(shape, 1)]
    assert measures.factor_match(list(static.factors.values()), truth) > 0.9


def test_sequence_reads_only_what_arrived(spark):
    coo = workloads.market(spark, SMALL).persist()
    seq = snapshots.SnapshotSequence.by_box(coo, (25, 25, 80))
    algo = decompose.IncrementalCP(rank=2, max_iter=1, parts=2)
    grown = decompose.run_sequence(seq, algo)
    static = decompose.run_sequence(seq, decompose.StaticCP(rank=2, max_iter=1, parts=2), static=True)
    assert [m.nnz_read for m in static] == [2260, 2762, 3562, 4018, 4482, 5135]
    assert [m.nnz_read for m in grown] == [2260, 502, 800, 456, 464, 653]


@pytest.mark.parametrize("build, sizes", [("purchase", [2673, 3175, 3732, 4377, 5111, 5933]), ("supply", [2690, 3067, 3901, 4332, 5370, 5878]), ("activity", [504, 534, 740, 816, 940, 994]), ("skewed", [3424, 3808, 4180, 4591, 4991, 5374])])
def test_snapshot_fixtures(spark, build, sizes):
    coo = getattr(workloads, build)(spark, SMALL)
    shape = tensor.shape_of(coo) if build != "skewed" else tensor.shape_of(workloads.purchase(spark, SMALL))
    seq = snapshots.by_box_fraction(coo, shape)
    counts = {r.snap: r.n for r in seq.groupBy("snap").agg(F.count(F.lit(1)).alias("n")).collect()}
    assert np.cumsum([counts.get(t, 0) for t in range(6)]).tolist() == sizes


def test_complement_identities(spark):
    old, new = (19, 19, 60), (20, 20, 64)
    x = workloads.market(spark, SMALL).where(tensor.inside(new)).persist()
    z = snapshots.relative_complement(x, old)
    keys = ["i1", "i2", "i3", "v"]
    assert z.select(keys).exceptAll(snapshots.complement_by_antijoin(x, x.where(tensor.inside(old))).select(keys)).count() == 0
    assert z.count() + x.where(tensor.inside(old)).count() == x.count()
    assert z.where("sub = 0").count() == 0


def test_store_commits_once(spark, tmp_path):
    cells, v, prev = random_cells(29)
    model = decompose.IncrementalCP(rank=3, max_iter=1, parts=1).fit(frame(spark, cells, v), (7, 5, 5), decompose.Model((5, 4, 3), 3, {n + 1: p for n, p in enumerate(prev)}))
    store = FactorStore(spark, str(tmp_path))
    assert not store.exists(0)
    store.commit(0, model)
    store.commit(0, decompose.Model((1, 1, 1), 3, {}))
    back = store.load(0)
    assert back.shape == (7, 5, 5) and all(np.allclose(back.factors[n], model.factors[n]) for n in model.factors)


def test_stream_equals_batch_sequence(spark):
    from growcp.plans import stream_queries, tensor_queries

    fractions = (0.75, 0.9, 1.0)
    seq = snapshots.SnapshotSequence.by_box(workloads.market(spark, SMALL).persist(), (25, 25, 80), fractions)
    want = decompose.run_sequence(seq, decompose.IncrementalCP(rank=3, max_iter=3, parts=3))[-1]
    got = stream_queries.stream_incremental_cp(spark, SMALL).orderBy("mode", "idx").toPandas()
    flat = np.concatenate([want.factors[n] for n in (1, 2, 3)])
    assert np.allclose(got[kernels.names(3)].to_numpy(), flat, atol=1e-7)
    assert tensor_queries.SHAPE == (25, 25, 80)


def test_late_policy(spark):
    from growcp.streaming import streams

    batch = spark.createDataFrame([(0, 0, 1.0), (9, 0, 2.0)], "i1 long, i2 long, v double")
    fresh, late = streams.split_late(batch, (5, 5))
    assert fresh.count() == 1 and late.count() == 1
    with pytest.raises(ValueError):
        streams.split_late(batch, (5, 5), "error")


def test_cost_terms():
    t = measures.time_terms(3, 1000, 10, 50, 5, "maxmin")
    assert t["kernel"] == 30000 and t["partition"] > measures.time_terms(3, 1000, 10, 50, 5, "greedy")["partition"]
    assert measures.memory_terms(3, 1000, 10, 50, 5, 4)["products"] == 1200
    assert measures.speed_up({3: 9.0, 9: 3.0}) == {3: 1.0, 9: 3.0}
