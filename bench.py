"""Headline workloads, timed; prints one JSON line.

Seconds per sweep of the incremental and the static decomposition (both partitioners) over the growth steps of the
stand-in tensors, rank 10, forgetting factor 0.8, at most ``SWEEPS`` sweeps a step (mean, and median without the first),
with the time of partitioning and the spread of non-zeros over tasks; seconds per sweep by number of parts; balance sweeps; kernels by strategy. Runs
that would begin after ``BENCH_SECONDS`` are listed as left out. ``BENCH_TENSORS`` names the tensors to run.

``--scaling``: seconds per sweep by local cores. ``--nodes MASTER``: the same on a cluster by number of executors
(3, 6, .. 15), of ``BENCH_EXECUTOR_CORES`` cores each.
"""

from __future__ import annotations

import json
import os
import sys
import time

ROOT = os.path.dirname(os.path.abspath(__file__))
os.environ["PYTHONPATH"] = os.pathsep.join([ROOT, *filter(None, [os.environ.get("PYTHONPATH")])])
sys.path.insert(0, ROOT)
SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
SECONDS = float(os.environ.get("BENCH_SECONDS", "300"))
PARTS = (8, 14, 20, 26, 32, 38)
SWEEPS = 5
#: Non-zeros and mode sizes of the generated uniform tensor.
UNIFORM = (1_000_000, (2_000, 2_000, 2_000))


def main() -> None:
    from pyspark.sql import SparkSession

    from growcp.operators import decompose, kernels, partitioning, snapshots, tensor
    from growcp.plans.tensor_queries import integer_factors
    from growcp.session import stage
    from growcp.sources import workloads

    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("bench").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    begun = time.time()
    seconds: dict[str, float] = {}
    detail: dict[str, object] = {}
    left_out: list[str] = []

    def timed(name, f):
        began = time.time()
        out = f()
        seconds[name] = round(time.time() - began, 3)
        return out

    tensors = {"purchase": workloads.purchase, "skewed": workloads.skewed, "uniform": lambda s, d: workloads.uniform(s, *UNIFORM), "supply": workloads.supply, "market": workloads.market}
    tensors = {k: f for k, f in tensors.items() if k in os.environ.get("BENCH_TENSORS", k).split(",")}
    stage(workloads.market(spark, SF_DIR), "warm")
    held = {k: timed(f"ingest_{k}", lambda f=f: stage(f(spark, SF_DIR), k)).persist() for k, f in tensors.items()}  # read, joined, summed, written
    shapes = {k: tensor.shape_of(t) for k, t in held.items()}
    first = next(iter(held))
    warm = decompose.IncrementalCP(rank=10, max_iter=1).fit(held[first], shapes[first])
    assert warm.history
    steps: dict[str, list] = {}

    def told(m) -> dict:
        return {"nnz": m.nnz_read, "sweep": round(m.seconds_per_iteration, 3), "median": round(sorted(m.seconds[1:] or m.seconds)[len(m.seconds[1:] or m.seconds) // 2], 3), "sweeps": len(m.seconds), "partition": round(m.partition_seconds, 3), "tasks": len(m.task_loads), "task_std": round(partitioning.balance(m.task_loads)["std"], 1)}

    def late(name) -> bool:
        if time.time() - begun > SECONDS:
            left_out.append(name)
            return True
        return False

    factors = integer_factors(spark, shapes[first], 10)
    maps, _ = partitioning.divide(held[first], shapes[first], int(CPUS), "maxmin")
    blocks = partitioning.place(partitioning.assign_cells(held[first], maps), maps, int(CPUS), "maxmin")[0].persist()
    routing = {k: stage(r, f"route{k}") for k, r in kernels.routes(blocks).items()}
    for strategy in ("broadcast", "shuffle", "arrow", "cell"):
        timed(f"kernel_{strategy}", lambda: kernels.mttkrp(blocks, factors, 1, strategy, routing=routing).write.format("noop").mode("overwrite").save())
    blocks.unpersist()
    spread = {}
    for k in held:
        hists = timed(f"histograms_{k}", lambda: partitioning.histograms(held[k], shapes[k]))
        for kind, f in (("greedy", partitioning.greedy), ("maxmin", partitioning.maxmin)):
            began = time.time()
            spread[f"{k}_{kind}"] = {p: [round(partitioning.balance(f(hists[n], min(p, len(hists[n]))).loads)["std"], 1) for n in hists] for p in PARTS}
            seconds[f"balance_{k}_{kind}"] = round(time.time() - began, 3)
    for k in [k for k in ("skewed", "uniform") if k in held]:
        own = held[k].where(~tensor.inside(snapshots.cuts(shapes[k], 0.75))).persist()
        for p in PARTS:
            for kind in ("greedy", "maxmin"):
                if not late(name := f"parts_{k}_{kind}_{p}"):
                    algo = decompose.IncrementalCP(rank=10, max_iter=3, tol=0, parts=p, partitioner=kind)
                    steps[name] = told(timed(name, lambda: algo.fit(own, shapes[k])))
        own.unpersist()
    for k in tensors:
        seq = snapshots.SnapshotSequence.by_box(held[k], shapes[k])
        seq.df = seq.df.persist()
        seq.df.count()
        for method, static in (("incremental", False), ("static", True)):
            for kind in ("greedy", "maxmin"):
                if late(name := f"growth_{k}_{method}_{kind}"):
                    continue
                algo = (decompose.StaticCP if static else decompose.IncrementalCP)(rank=10, mu=0.8, max_iter=SWEEPS, partitioner=kind, parts=int(CPUS))
                try:
                    steps[name] = [told(m) for m in timed(name, lambda: decompose.run_sequence(seq, algo, static))]
                except Exception as e:  # that a method fails at a size is a result
                    steps[name] = [{"failed": str(e)[:200]}]
        seq.df.unpersist()
    detail |= {"steps": steps, "std_nnz": spread, "left_out": left_out}
    print(json.dumps({"metric": "headline workloads, total seconds", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": SF_DIR.rstrip("/").rsplit("sf", 1)[-1], "detail": detail}))
    spark.stop()


_RUN = """
import sys; sys.path.insert(0, {root!r})
from pyspark.sql import SparkSession
from growcp.operators import decompose
from growcp.sources import workloads
builder = SparkSession.builder.master({master!r}).config('spark.ui.enabled', 'false').config('spark.driver.memory', '6g').config('spark.sql.shuffle.partitions', '{workers}')
for key, value in {settings!r}.items():
    builder = builder.config(key, value)
spark = builder.getOrCreate()
spark.sparkContext.setLogLevel('OFF')
for name, shape, cells in (('uniform', (5000, 5000, 5000), {cells}), ('small', (200, 200, 50), 50000)):
    coo = workloads.uniform(spark, cells, shape).persist()
    m = decompose.StaticCP(rank=10, max_iter=5, tol=0, parts={workers}).fit(coo, shape)
    print('SECONDS', name, sorted(m.seconds[1:])[2])
"""


def _runs(kinds: dict[int, tuple[str, int, dict]], cells: int) -> dict:
    """Median seconds per sweep, the first left out, for each number of workers, each in a process of its own."""
    import subprocess

    out: dict = {}
    for workers, (master, parts, settings) in kinds.items():
        try:
            code = _RUN.format(root=ROOT, master=master, workers=parts, settings=settings, cells=cells)
            run = subprocess.run([sys.executable, "-c", code], capture_output=True, text=True, timeout=1200)
            found = [x.split()[1:] for x in run.stdout.splitlines() if x.startswith("SECONDS")]
            for name, s in found:
                out.setdefault(name, {})[workers] = round(float(s), 3)
            if not found:
                out.setdefault("status", {})[workers] = "failed"
        except subprocess.TimeoutExpired:
            out.setdefault("status", {})[workers] = "timeout"
    return out


def scaling() -> None:
    cores = [c for c in (1, 2, 4, 8, 16, 32) if c <= int(CPUS)]
    found = _runs({c: (f"local[{c}]", c, {}) for c in cores}, 4_000_000)
    print(json.dumps({"metric": "seconds per sweep by cores", "unit": "sec", "runs": found}))


def nodes(master: str) -> None:
    """On a cluster whose nodes share ``BENCH_SHARED``: executors from 3 to 15, as many parts as executors have cores."""
    cores, shared = int(os.environ.get("BENCH_EXECUTOR_CORES", "4")), os.environ["BENCH_SHARED"]
    kinds = {n: (master, n * cores, {"spark.executor.instances": str(n), "spark.cores.max": str(n * cores), "spark.executor.cores": str(cores), "spark.checkpoint.dir": shared}) for n in (3, 6, 9, 12, 15)}
    print(json.dumps({"metric": "seconds per sweep by executors", "unit": "sec", "runs": _runs(kinds, 500_000_000)}))


if __name__ == "__main__":
    if "--scaling" in sys.argv:
        scaling()
    elif "--nodes" in sys.argv:
        nodes(sys.argv[sys.argv.index("--nodes") + 1])
    else:
        main()
