"""Forms for large inputs: where rows lie, what is numbered by ranges, what is broadcast."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from growcp.functions import expressions
from growcp.operators import blocks, decompose, dictionary, kernels, measures, partitioning, ranks, recommend, snapshots, tensor
from growcp.plans import checks, tensor_queries
from growcp.session import runtime_setting, stage
from growcp.sources import formats, workloads

SMALL = "/root/testdata/sf0.001"


@pytest.mark.parametrize("kind", ["greedy", "maxmin", "range", "hash"])
@pytest.mark.parametrize("p", [3, 8, 38])
def test_tasks_hold_what_the_partitioner_dealt(spark, kind, p):
    coo = workloads.skewed(spark, SMALL).persist()
    algo = decompose.IncrementalCP(rank=2, parts=p, partitioner=kind)
    cells, model = algo._partitioned(coo, tensor.shape_of(coo))
    cells = cells.persist()
    held = {r.task: r.n for r in cells.groupBy(F.spark_partition_id().alias("task")).agg(F.count(F.lit(1)).alias("n")).collect()}
    assert cells.rdd.getNumPartitions() == p and sum(held.values()) == coo.count()
    assert [held.get(k, 0) for k in range(p)] == model.task_loads.tolist()
    assert cells.select("block", F.spark_partition_id().alias("task")).distinct().count() == len(held)
    cells.unpersist()


def test_maxmin_tasks_are_more_even_than_greedy_and_controls(spark):
    coo = workloads.skewed(spark, SMALL).persist()
    spread = {}
    for kind in ("greedy", "maxmin", "range", "hash"):
        cells, model = decompose.IncrementalCP(rank=2, parts=8, partitioner=kind)._partitioned(coo, tensor.shape_of(coo))
        spread[kind] = partitioning.balance(model.task_loads)["std"]
    assert spread["maxmin"] <= spread["greedy"] <= spread["range"] and spread["maxmin"] <= spread["hash"]


def test_many_cells_are_dealt_by_hash(spark, monkeypatch):
    monkeypatch.setattr(partitioning, "DRIVER_CELLS", 20)
    coo = workloads.market(spark, SMALL)
    cells, model = decompose.IncrementalCP(rank=2, parts=4)._partitioned(coo, (25, 25, 80))
    assert model.task_loads is None and cells.count() == coo.count()
    assert np.isfinite(decompose.IncrementalCP(rank=2, parts=4, max_iter=1).fit(coo, (25, 25, 80)).history[0])


def test_long_maps_are_joined(spark, monkeypatch):
    coo = workloads.purchase(spark, SMALL).persist()
    shape = tensor.shape_of(coo)
    maps, nnz = partitioning.divide(coo, shape, 4, "maxmin")
    want = {tuple(r): r.cell for r in partitioning.assign_cells(coo, maps).collect()}
    monkeypatch.setattr(partitioning, "LOOKED_UP", 10)
    assert {tuple(r): r.cell for r in partitioning.assign_cells(coo, maps).collect()} == want
    _, loads = partitioning.place(partitioning.assign_cells(coo, maps), maps, 4, "maxmin")
    assert loads.sum() == nnz


def test_sweeps_neither_route_again_nor_broadcast_unchecked(spark, monkeypatch):
    coo = stage(workloads.market(spark, SMALL), "market")
    cells = decompose.IncrementalCP(rank=3, parts=4)._partitioned(coo, (25, 25, 80))[0].persist()
    cells.count()
    routing = {k: stage(r, f"route{k}") for k, r in kernels.routes(cells).items()}
    factors = {n: stage(f, "factor") for n, f in tensor_queries.integer_factors(spark, (25, 25, 80)).items()}
    with runtime_setting(spark, "spark.sql.requireAllClusterKeysForCoPartition", "false"), runtime_setting(spark, "spark.sql.autoBroadcastJoinThreshold", "-1"):
        m = kernels.mttkrp(cells, factors, 1, "cell", routing=routing)
        plan = checks.executed(m)
        assert plan.count("InMemoryTableScan") == 1  # the tensor is read once, its indices not again
        assert checks.exchanges_above_cache(m) == 0 and "BroadcastExchange" not in plan
        monkeypatch.setattr(kernels, "BROADCAST_BYTES", 100)
        for strategy in ("broadcast", "arrow", "auto"):
            assert checks.count(kernels.mttkrp(cells, factors, 1, strategy), "BroadcastExchange") == 0
        assert checks.count(kernels.predict(coo, factors), "BroadcastExchange") == 0
        assert m.count() == 25


def test_one_class_of_a_million_slices(spark):
    hist = stage(spark.range(1_000_000).select(F.col("id").alias("idx"), F.when(F.col("id") < 5, 7).otherwise(1).cast("long").alias("nnz")), "hist")
    loads = sorted(r.n for r in partitioning.maxmin_classes(hist, 7).groupBy("part").agg(F.sum("nnz").alias("n")).collect())
    assert sum(loads) == 999_995 + 35 and loads[-1] - loads[0] <= 1


def test_numbers_by_ranges(spark, monkeypatch):
    monkeypatch.setattr(ranks, "ORDERED_ROWS", 50)
    keys = spark.range(500).select(F.concat(F.lit("Customer#"), F.lpad(F.col("id").cast("string"), 6, "0")).alias("key"))
    known = dictionary.extend(dictionary.empty(spark), keys.where("key < 'Customer#000300'"), 0)
    grown = dictionary.extend(known, keys.union(spark.createDataFrame([("A",), (None,)], "key string")), 1)
    rows = {r.key: (r.idx, r.first_snap) for r in grown.collect()}
    assert [rows[f"Customer#{i:06d}"] for i in (0, 299, 300, 499)] == [(0, 0), (299, 0), (301, 1), (500, 1)] and rows["A"] == (300, 1)
    by = ranks.numbered(spark.range(400).select("id", (F.col("id") % 3).alias("k")), ["id"], ["k"]).collect()
    assert all(r["rank"] == r.id // 3 for r in by)


def test_recommendation_by_blocks(spark):
    rng = np.random.default_rng(4)
    users, items = rng.integers(-3, 4, (30, 3)).astype(float), rng.integers(-3, 4, (50, 3)).astype(float)
    frame = lambda a: spark.createDataFrame([(i, *map(float, r)) for i, r in enumerate(a)], "idx long, f0 double, f1 double, f2 double")
    seen = {(int(u), int(i)) for u, i in zip(rng.integers(0, 30, 300), rng.integers(0, 50, 300))}
    weight = np.array([1.0, -2.0, 0.5])
    context = spark.createDataFrame([tuple(map(float, weight))], "f0 double, f1 double, f2 double")
    scores = (users * weight) @ items.T
    want = {(u, i, r) for u in range(30) for r, i in enumerate(sorted((i for i in range(50) if (u, i) not in seen), key=lambda i: (-scores[u, i], i))[:4], 1)}
    pairs = spark.createDataFrame(list(seen) + list(seen)[:5], "user long, item long")
    for size in (1 << 20, 400):
        got = recommend.recommend(frame(users), frame(items), 4, pairs, context, block_bytes=size).collect()
        assert {(r.user, r.item, r["rank"]) for r in got} == want


def test_bucketed_store_needs_no_shuffle(spark, tmp_path):
    coo = workloads.market(spark, SMALL)
    cells, _ = decompose.IncrementalCP(rank=2, parts=4)._partitioned(coo, (25, 25, 80))
    formats.write_bucketed(cells, "growcp_blocks", str(tmp_path / "blocks"), 4)
    stored = spark.table("growcp_blocks")
    per = stored.groupBy("block").agg(F.count(F.lit(1)).alias("n"))
    assert checks.count(per, "Exchange") == 0 and per.agg(F.sum("n")).first()[0] == coo.count()
    spark.sql("DROP TABLE growcp_blocks")


def test_table_functions(spark):
    expressions.register(spark)
    grown = spark.sql("SELECT * FROM grow_modes(array(5L, 4L, 3L), array(7L, 4L, 5L))").collect()
    assert [tuple(r) for r in grown] == [(1, 5, 7), (3, 3, 5)]
    parts = spark.sql("SELECT * FROM greedy_ranges(array(5L, 1L, 1L, 1L, 9L, 2L, 2L, 3L), 3)").collect()
    assert [tuple(r) for r in parts] == [(0, 0, 4, 8), (1, 4, 5, 9), (2, 5, 8, 7)]


def test_steps_by_arrival(spark):
    rows = [(0, 0, 1.0, 5), (1, 0, 2.0, 7), (3, 2, 3.0, 9), (0, 4, 4.0, 30)]
    seq = snapshots.SnapshotSequence.by_arrival(spark.createDataFrame(rows, "i1 long, i2 long, v double, day int"), F.col("day"), [6, 9])
    assert seq.shapes == [(1, 1), (4, 3), (4, 5)] and [seq.arrived(t).count() for t in range(3)] == [1, 2, 1] and seq.at(1).count() == 3


def test_network_terms_bound_what_is_shuffled(spark):
    """Numbers that the model sends, eight bytes each and the rows' indices with them, against what Spark writes."""
    coo = workloads.purchase(spark, SMALL).persist()
    shape, nnz, rank, p = tensor.shape_of(coo), coo.count(), 4, 4
    cells = decompose.IncrementalCP(rank=rank, parts=p)._partitioned(coo, shape)[0].persist()
    before = measures.shuffled_bytes(spark)
    cells.count()
    dealt = measures.shuffled_bytes(spark) - before
    terms = measures.network_terms(3, nnz, rank, 0, sum(shape) // 3 + 1, p)
    assert 0 < dealt <= 8 * 6 * terms["dealt"]
    routing = {k: stage(r, f"route{k}") for k, r in kernels.routes(cells).items()}
    copies = sum(r.count() for r in routing.values()) / sum(shape)
    factors = {n: stage(f, "factor") for n, f in tensor_queries.integer_factors(spark, shape, rank).items()}
    with runtime_setting(spark, "spark.sql.requireAllClusterKeysForCoPartition", "false"), runtime_setting(spark, "spark.sql.autoBroadcastJoinThreshold", "-1"):
        before = measures.shuffled_bytes(spark)
        for n in (1, 2, 3):
            kernels.mttkrp(cells, factors, n, "cell", routing=routing).count()
        swept = measures.shuffled_bytes(spark) - before
    rows = terms["retained_rows"] + terms["fresh_rows"]
    assert 0 < swept <= 8 * 12 * copies * rows


def test_packed_blocks_give_the_same_sums(spark, monkeypatch):
    coo = workloads.purchase(spark, SMALL).persist()
    shape = tensor.shape_of(coo)
    factors = {n: kernels.init_numpy(n, 0, s, 3) for n, s in enumerate(shape, 1)}
    packed = kernels.packed(coo.repartition(3))
    assert abs(packed.agg(F.sum("norm")).first()[0] - tensor.norm_sq(coo).first()[0]) < 1e-6
    for n in (1, 2, 3):
        want = kernels.mttkrp_numpy(coo, factors, n)
        assert np.allclose(kernels.mttkrp_numpy(packed, factors, n, 3), want) and np.allclose(kernels.mttkrp_numpy(coo, factors, n, 3), want)
        monkeypatch.setattr(kernels, "PARTIAL_BYTES", 10)
        assert np.allclose(kernels.mttkrp_numpy(packed, factors, n, 3), want)
        monkeypatch.undo()


def test_factors_of_a_hundred_megabytes_stay_arrays(spark, monkeypatch):
    """60 times sf 0.1 has 168 MB of factors; as frames, the first of twelve steps took minutes there."""
    monkeypatch.setattr(decompose.IncrementalCP, "_sweep_frames", None)
    shape, rng = (600_000, 900_000, 80), np.random.default_rng(3)
    at = [rng.integers(0, s, 3000) for s in shape]
    rows = {tuple(int(x) for x in k): float(v) for *k, v in zip(*at, rng.integers(1, 9, 3000))}
    coo = spark.createDataFrame([(*k, v) for k, v in rows.items()], "i1 long, i2 long, i3 long, v double")
    model = decompose.IncrementalCP(rank=10, max_iter=1, parts=3).fit(coo, shape)
    keys, v = np.array(list(rows)).T, np.array(list(rows.values()))
    y = np.prod([model.factors[n][keys[n - 1]] for n in (1, 2, 3)], axis=0).sum(axis=1)
    loss = v @ v - 2 * v @ y + np.prod([f.T @ f for f in model.factors.values()], axis=0).sum()
    assert model.task_loads.sum() == len(rows) and abs(model.history[0] - loss) <= 1e-6 * loss


@pytest.mark.parametrize("kind", ["greedy", "maxmin"])
def test_packed_cells_lie_where_rows_do(spark, kind):
    coo = workloads.skewed(spark, SMALL).persist()
    shape, algo = tensor.shape_of(coo), decompose.IncrementalCP(rank=2, parts=5, partitioner=kind)
    want, one = algo._partitioned(coo, shape)
    got, other = algo._packed(coo, shape)
    assert one.task_loads.tolist() == other.task_loads.tolist() and one.nnz_read == other.nnz_read
    rows = {tuple(r[:4]): r[4] for r in want.select("i1", "i2", "i3", "v", F.spark_partition_id()).collect()}
    seen = 0
    for r in got.select("p1", "p2", "p3", "v", F.spark_partition_id().alias("task")).collect():
        cells = list(zip(*(np.frombuffer(r[c], np.int32).tolist() for c in ("p1", "p2", "p3")), np.frombuffer(r.v).tolist()))
        assert cells == sorted(cells) and all(rows[c] == r.task for c in cells)
        seen += len(cells)
    assert seen == len(rows)


def test_packed_cells_beyond_the_drivers_are_dealt_by_hash(spark, monkeypatch):
    coo = workloads.market(spark, SMALL).persist()
    algo = decompose.IncrementalCP(rank=2, parts=4)
    monkeypatch.setattr(partitioning, "DRIVER_CELLS", 20)
    cells, model = algo._packed(coo, (25, 25, 80))
    assert model.task_loads is None and abs(cells.agg(F.sum("norm")).first()[0] - tensor.norm_sq(coo).first()[0]) < 1e-3
    assert blocks.slice_counts(cells, (25, 25, 80))[3].tolist() == partitioning.histogram(coo, 3, 80).tolist()


def test_large_modes_are_summed_by_their_parts(spark, monkeypatch):
    """Copies whose tasks are a mode's parts give the grid's factors, and no task's sums are added to another's."""
    at = F.col("id")
    cells = spark.range(70_000).select((at * 3).alias("i1"), (at * 7 % 50).alias("i2"), (at % 7).alias("i3"), (at % 5 + F.when(at < 9, 0.1).otherwise(1)).alias("v"))
    coo, shape, algo = cells.persist(), (210_000, 60, 7), decompose.IncrementalCP(rank=2, parts=3, max_iter=2, tol=0)
    want = algo.fit(coo, shape)
    monkeypatch.setattr(kernels, "PARTIAL_BYTES", 10)
    held, model = algo._packed(coo, shape)
    row = held.first()
    assert sorted(algo._owned) == [1, 2, 3] and len(row.p1) == 2 * len(row.p2) == 2 * len(row.p3)
    monkeypatch.setattr(blocks, "slice_counts", lambda *a, whole=blocks.slice_counts(kernels.packed(coo), shape): whole)
    monkeypatch.setattr(kernels, "added_up", None)
    got = algo.fit(coo, shape)
    assert got.task_loads.sum() == 70_000 and got.nnz_read == 70_000 and np.allclose(got.history, want.history, rtol=1e-9)
    assert all(np.allclose(got.factors[n], want.factors[n]) for n in (1, 2, 3))


def test_packed_sequence_has_the_same_steps(spark):
    coo = workloads.skewed(spark, SMALL).persist()
    shape = tensor.shape_of(coo)
    seq = snapshots.SnapshotSequence.by_box(coo, shape)
    arrays = seq.packed()
    for step in (0, 3, 5):
        for rows, got in ((seq.at(step), arrays.at(step)), (seq.arrived(step), arrays.arrived(step))):
            counts = blocks.slice_counts(got, shape)
            assert all(counts[n].tolist() == partitioning.histogram(rows, n, shape[n - 1]).tolist() for n in (1, 2, 3))
            assert abs(got.agg(F.sum("norm")).first()[0] - tensor.norm_sq(rows).first()[0]) < 1e-3
    algo = decompose.IncrementalCP(rank=2, parts=2, max_iter=1)
    want, got = (algo.fit(s.arrived(0), seq.shapes[0]) for s in (seq, arrays))
    assert np.allclose(want.history, got.history) and want.nnz_read == got.nnz_read
    with pytest.raises(ValueError):
        decompose.IncrementalCP(rank=2, strategy="cell").fit(arrays.arrived(0), seq.shapes[0])


def test_purchase_sizes_are_those_of_its_cells(spark, tmp_path):
    assert workloads.purchase_sizes(spark, SMALL) == tensor.shape_of(workloads.purchase(spark, SMALL))[:2]
    spark.sql("SELECT id o_orderkey, id * 2000 o_custkey, timestamp'1995-03-01' o_orderdate FROM range(5)").write.parquet(f"{tmp_path}/orders.parquet")
    spark.sql("SELECT id l_orderkey, id * 5 l_partkey, id l_suppkey, if(id < 4, 1D, null) l_quantity FROM range(5)").write.parquet(f"{tmp_path}/lineitem.parquet")
    assert workloads.purchase_sizes(spark, str(tmp_path)) == (6001, 16)


def test_large_factors_pass_the_driver_by(spark, monkeypatch):
    """60 times sf 0.1 has 168 MB of factors, which the driver held for each of twelve steps."""
    from pyspark.sql.classic.dataframe import DataFrame

    coo = workloads.skewed(spark, SMALL).persist()
    shape, kind = tensor.shape_of(coo), {"rank": 10, "parts": 2, "max_iter": 2}
    seq = snapshots.SnapshotSequence.by_box(coo, shape, (0.9, 1.0)).packed()
    want = decompose.run_sequence(seq, decompose.IncrementalCP(**kind))
    monkeypatch.setattr(kernels, "PARTIAL_BYTES", 10)
    to_driver, fitted, fit, arrow = [], [], decompose.IncrementalCP.fit, DataFrame.toArrow
    monkeypatch.setattr(DataFrame, "toArrow", lambda self: to_driver.append(arrow(self)) or to_driver[-1])
    monkeypatch.setattr(decompose.IncrementalCP, "fit", lambda self, *a: fitted.append(fit(self, *a)) or fitted[-1])
    algo = decompose.IncrementalCP(**kind)
    algo.gather = False
    got = decompose.run_sequence(seq, algo)
    assert max(t.nbytes for t in to_driver) < min(shape) * 10 * 8 and not any(isinstance(f, np.ndarray) for m in fitted for f in m.factors.values())
    monkeypatch.undo()
    for a, b in zip(got, want):
        assert np.allclose(a.history, b.history, rtol=1e-9) and all(np.allclose(a.array(n), b.factors[n]) for n in (1, 2, 3))
        assert all(a.frame(spark, n).count() == a.shape[n - 1] for n in (1, 2, 3))
    paths = [f.inputFiles()[0] for m in got for f in m.factors.values()]
    monkeypatch.setattr(kernels, "PARTIAL_BYTES", 10)
    monkeypatch.setattr(kernels, "shared_folder", lambda _: None)  # Python has no access to the folder: rows are broadcast
    sent = decompose.run_sequence(seq, algo, keep=False)
    assert [m.history for m in sent] == [m.history for m in got] and not any(m.factors for m in sent) and len(paths) == 6
