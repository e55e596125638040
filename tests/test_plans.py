import numpy as np
from pyspark.sql import functions as F

from growcp.operators import decompose, kernels, partitioning, snapshots, tensor
from growcp.plans import checks, relational_queries, tensor_queries
from growcp.session import runtime_setting
from growcp.sources import formats, workloads

SMALL = "/root/testdata/sf0.001"


def test_scans_prune_and_push(spark):
    plan = relational_queries.scan_pruned(spark, SMALL)
    assert "LessThan(l_suppkey,5)" in checks.pushed_filters(plan)[0]
    assert "l_extendedprice" not in checks.read_columns(plan)[0]
    facts = workloads.purchase(spark, SMALL)
    assert all("o_totalprice" not in c and "l_tax" not in c for c in checks.read_columns(facts))


def test_snapshot_store_reads_one_step(spark, tmp_path):
    seq = snapshots.by_box_fraction(workloads.market(spark, SMALL), (25, 25, 80))
    formats.write_snapshots(seq, str(tmp_path / "s"))
    assert "snap" in checks.partition_filters(snapshots.arrived(formats.read_snapshots(spark, str(tmp_path / "s")), 2))[0]


def test_broadcast_kernel_moves_only_sums(spark):
    coo = tensor_queries.range_cells(spark, SMALL).persist()
    m = kernels.mttkrp(coo, tensor_queries.integer_factors(spark, (25, 25, 80)), 1, "broadcast")
    assert checks.count(m, "SortMergeJoin") == 0 and checks.count(m, "BroadcastHashJoin") >= 2


def test_cell_kernel_leaves_the_tensor_in_place(spark):
    coo = tensor_queries.range_cells(spark, SMALL).repartition(4, "cell").persist()
    coo.count()
    with runtime_setting(spark, "spark.sql.requireAllClusterKeysForCoPartition", "false"), runtime_setting(spark, "spark.sql.autoBroadcastJoinThreshold", "-1"):
        m = kernels.mttkrp(coo, tensor_queries.integer_factors(spark, (25, 25, 80)), 1, "cell")
        assert checks.exchanges_above_cache(m) == 0
        assert m.count() == 25


def test_strategy_choice():
    assert checks.choose_strategy(1000, 10) == "broadcast"
    assert checks.choose_strategy(10**9, 10) == "cell"
    assert checks.choose_strategy(10**9, 10, 10**11) == "shuffle"


def test_large_modes_take_the_distributed_forms(spark, monkeypatch):
    coo = workloads.purchase(spark, SMALL).persist()
    shape = tensor.shape_of(coo)
    want = {k: partitioning.divide(coo, shape, 5, k) for k in ("greedy", "maxmin")}
    monkeypatch.setattr(partitioning, "DRIVER_SLICES", 100)
    for kind, (parts, nnz) in want.items():
        got, n = partitioning.divide(coo, shape, 5, kind)
        assert n == nnz and all(sorted(a.loads) == sorted(b.loads) for a, b in zip(got, parts))
        cells = partitioning.assign_cells(coo, got)
        assert cells.count() == nnz and cells.select("cell").distinct().count() <= 125
    model = decompose.IncrementalCP(rank=2, max_iter=1, parts=5).fit(coo, shape)
    assert np.isfinite(model.history[-1])


def test_sinks_and_output_modes(spark):
    stream = spark.readStream.format("rate").option("rowsPerSecond", 50).load().groupBy((F.col("value") % 2).alias("k")).count()
    run = stream.writeStream.outputMode("update").format("memory").queryName("growcp_rate").trigger(processingTime="1 second").start()
    import time

    for _ in range(30):
        time.sleep(0.5)
        if spark.table("growcp_rate").count():
            break
    run.stop()
    assert spark.table("growcp_rate").count() > 0
    assert tensor.shape_of(workloads.uniform(spark, 100, (4, 5, 6))) <= (4, 5, 6)
