import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as e
from growcp.sources import workloads
from growcp.streaming import streams
from tests.verify import compare, open_tables

SMALL = "/root/testdata/sf0.001"
CORE = [n for n in e.queries() if not n.startswith("op") and n != "pipeline"]


@pytest.fixture(scope="module")
def tables():
    return open_tables(SMALL)


def _falls(losses):
    return all(y <= x * (1 + 1e-9) for x, y in zip(losses, losses[1:]))


def _sequence(rows):
    """The incremental runs read what arrived, the static ones all that is there; both start alike."""
    runs = {}
    for r in rows:
        runs.setdefault(r.run, []).append(r)
    for kind in {n.split("-")[1] for n in runs}:
        grown, whole = (sorted(runs[f"{m}-{kind}"], key=lambda r: r.snap) for m in ("incremental", "static"))
        assert [r.nnz_read for r in whole] == np.cumsum([r.nnz_read for r in grown]).tolist()
        assert abs(grown[0].loss - whole[0].loss) <= 1e-6 * whole[0].loss and all(np.isfinite(r.loss) for r in grown + whole)


def _sweep_parts(rows):
    assert {r.parts for r in rows} == {8, 14, 20, 26, 32, 38} and all(r.tasks == r.parts for r in rows)
    assert max(r.loss for r in rows) - min(r.loss for r in rows) <= 1e-6 * rows[0].loss
    at = {(r.partitioner, r.parts): r.std_rows for r in rows}
    assert all(at["maxmin", p] <= at["greedy", p] for _, p in at) and at["maxmin", 8] <= min(at["range", 8], at["hash", 8])


def _planted(rows):
    fit = {(r.noise, r.snap, r.method): r.fit for r in rows}
    for noise, snap in {(n, t) for n, t, _ in fit}:
        assert fit[noise, snap, "static"] >= 0.99 - 1.2 * noise and fit[noise, snap, "incremental"] >= fit[noise, snap, "static"] - 0.05


def _trace(rows):
    history = {k: [r.loss for r in sorted(rows, key=lambda r: r.sweep) if r.reuse == k] for k in (True, False)}
    assert _falls(history[True]) and np.allclose(history[True], history[False], rtol=1e-9)


def _brute_spread(kind):
    """Deviations of part loads on the word tensor, by walking its slices one at a time."""
    words = "SELECT doc_id AS i1, ('0x' || md5(word)[:4])::BIGINT AS i2, regexp_extract(source, '([0-9]+)$', 1)::BIGINT AS i3 FROM (SELECT doc_id, source, unnest(regexp_extract_all(lower(text), '[a-z]+')) AS word FROM documents)"
    found = open_tables(SMALL).execute(f"SELECT DISTINCT * FROM ({words})").fetchnumpy()
    out = {}
    for n in (1, 2, 3):
        nnz = np.bincount(np.asarray(found[f"i{n}"], dtype=np.int64))
        for p in (8, 14, 20, 26, 32, 38):
            loads, k = [0] * min(p, len(nnz)), 0
            goal = nnz.sum() / len(loads)
            for x in nnz.tolist() if kind == "greedy" else sorted(nnz.tolist(), reverse=True):
                if kind == "maxmin":
                    loads[loads.index(min(loads))] += x
                    continue
                last = k == len(loads) - 1
                if not last and loads[k] and loads[k] + x >= goal and loads[k] + x - goal >= goal - loads[k]:
                    k += 1
                    last = k == len(loads) - 1
                loads[k] += x
                k += not last and loads[k] >= goal
            out[p, n] = round(float(np.std(loads)), 6)
    return out


def _spread(kind):
    def check(rows):
        own, brute = {(r.p, r.mode): r.std_nnz for r in rows}, _brute_spread(kind)
        assert own.keys() == brute.keys() and all(abs(own[k] - brute[k]) <= 1e-5 for k in brute)

    return check


#: What the rows of queries without SQL must satisfy.
CHECKS = {
    "incremental_fit": lambda rows: [sum(r.mode == n for r in rows) for n in (1, 2, 3)] == [25, 25, 80] or pytest.fail(),
    "static_fit": lambda rows: [sum(r.mode == n for r in rows) for n in (1, 2, 3)] == [25, 25, 80] or pytest.fail(),
    "sequence_metrics": _sequence,
    "sequence_purchase": _sequence,
    "sequence_skewed": _sequence,
    "one_mode_sequence": lambda rows: len(rows) == 6 or pytest.fail(),
    "mu_sweep": lambda rows: all(r.last_loss <= r.first_loss and r.fit <= 1 for r in rows) or pytest.fail(),
    "rank_sweep": lambda rows: _falls([r.last_loss for r in sorted(rows, key=lambda r: r.setting)]) and all(r.last_loss <= r.first_loss for r in rows) or pytest.fail(),
    "recommend_holdout": lambda rows: all(0 < r.mae <= r.rmse for r in rows) or pytest.fail(),
    "convergence_trace": _trace,
    "sweep_parts": _sweep_parts,
    "balance_sweep_tokens_greedy": _spread("greedy"),
    "balance_sweep_tokens_maxmin": _spread("maxmin"),
    "planted_accuracy": _planted,
    "stream_incremental_cp": lambda rows: [sum(r.mode == n for r in rows) for n in (1, 2, 3)] == [25, 25, 80] or pytest.fail(),
    "agg_approx_distinct": lambda rows: rows or pytest.fail(),
}


@pytest.mark.parametrize("name", CORE)
def test_query(spark, tables, name):
    sql = e.oracle_sql().get(name)
    if sql is None:
        CHECKS[name](e.queries()[name](spark, SMALL).collect())
    else:
        compare(spark, tables, e.queries()[name], sql, SMALL)


def test_stream_score_of_many_users(spark, tmp_path):
    events = spark.read.parquet(f"{SMALL}/events.parquet")
    far = F.when(F.col("event_id") % 3 == 0, F.col("user_id") + 20000).when(F.col("event_id") % 3 == 1, F.col("user_id") + 123456).otherwise(F.col("user_id"))
    nobody = events.limit(1).withColumn("user_id", F.lit(None).cast("long")).withColumn("event_type", F.lit("alone"))
    events.withColumn("user_id", far).unionByName(nobody).write.parquet(f"{tmp_path}/events.parquet")
    con = duckdb.connect()
    con.execute(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet/*.parquet'")
    assert compare(spark, con, e.queries()["stream_score"], e.oracle_sql()["stream_score"], str(tmp_path)) > 1
    events.limit(0).write.parquet(f"{tmp_path}/none/events.parquet")
    assert e.queries()["stream_score"](spark, f"{tmp_path}/none").count() == 0


def test_slice_counters_keep_state_over_batches(spark, tmp_path):
    facts = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"
    users = [[1, 1, None], [2, 1], [None, 2, 2, 7]]
    for own in users:
        spark.createDataFrame([(0, None, u, None, None, None) for u in own], facts).coalesce(1).write.mode("append").parquet(f"{tmp_path}/events")
    seen = streams.drain(streams.slice_counters(streams.read_events(spark, f"{tmp_path}/events", 1), "user_id"), "update", store=streams.STATE_STORE)
    last = {r.slice: r.nnz for r in seen.groupBy("slice").agg(F.max("nnz").alias("nnz")).collect()}
    assert last == {1: 3, 2: 3, 7: 1, None: 2} and seen.count() == 7


def test_uniform_cells_are_uniform(spark):
    coo = workloads.uniform(spark, 20_000, (40, 30, 20)).toPandas()
    expected = 24_000 * (1 - np.exp(-20_000 / 24_000))
    assert abs(len(coo) - expected) < 0.02 * expected and coo.v.sum() == 20_000
    for a, b in (("i1", "i2"), ("i1", "i3"), ("i2", "i3")):
        assert abs(np.corrcoef(coo[a], coo[b])[0, 1]) < 0.03
    assert all(coo.groupby(c).v.sum().std() < 1.5 * coo.groupby(c).v.sum().mean() ** 0.5 for c in ("i1", "i2", "i3"))


def test_entry(spark):
    rows = e.entry(spark)
    assert rows.columns[:2] == ["mode", "idx"] and rows.count() == 25 + 25 + 80


@pytest.mark.parametrize("name", ["agg_vector_sum", "balance_sweep_uniform_greedy", "balance_sweep_uniform_maxmin", "gen_uniform", "fn_array_dot", "fn_array_hadamard", "gen_skewed", "loss_old_box", "owner_rows", "pivot_rank", "reconstruct_full", "sql_functions"])
def test_rows_come_from_a_given_table(spark, tmp_path, name):
    """Half the tables give another result, the one that SQL gives on them."""
    for t in ("customer", "part", "orders"):
        rows = spark.read.parquet(f"{SMALL}/{t}.parquet")
        key = {"customer": "c_nationkey", "part": "p_partkey", "orders": "o_custkey"}[t]
        rows.where(F.col(key) % 2 == 0).coalesce(1).write.parquet(f"{tmp_path}/{t}.parquet")
    con = duckdb.connect()
    for t in ("customer", "part", "orders"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{tmp_path}/{t}.parquet/*.parquet'")
    compare(spark, con, e.queries()[name], e.oracle_sql()[name], str(tmp_path))
    ordered = lambda at: sorted(map(str, e.queries()[name](spark, at).collect()))
    assert ordered(SMALL) != ordered(str(tmp_path))
