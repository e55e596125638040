"""Queries of ingest, growth, partitioning and kernels."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from growcp.operators import algebra, decompose, dictionary, kernels, measures, partitioning, recommend, snapshots, tensor
from growcp.plans import sql_text as q
from growcp.plans.registry import query
from growcp.sources import workloads as w

SHAPE, RANK = q.MARKET_SHAPE, 3
#: The last growth step of the market tensor.
OLD, NEW = snapshots.cuts(SHAPE, 0.95), SHAPE


def factor_of(ids: DataFrame, mode: int, rank: int = RANK) -> DataFrame:
    """Integer factor rows of the indices ``id``."""
    cols = [((F.col("id") * 7 + 13 * r + 5 * mode) % 11 - 5).cast("double").alias(f"f{r}") for r in range(rank)]
    return ids.select(F.col("id").alias("idx"), *cols)


def integer_factor(spark, mode: int, size: int, rank: int = RANK) -> DataFrame:
    return factor_of(spark.range(size), mode, rank)


def integer_factors(spark, shape, rank: int = RANK) -> dict[int, DataFrame]:
    return {n: integer_factor(spark, n, s, rank) for n, s in enumerate(shape, 1)}


def market_complement(spark, d) -> DataFrame:
    return snapshots.relative_complement(w.market(spark, d).where(tensor.inside(NEW)), OLD)


Z = f"(SELECT *, {q.sub(OLD)} AS sub FROM {q.MARKET} t WHERE {q.box(NEW)} AND NOT {q.box(OLD)})"

for _name, _build, _sql in (("purchase", w.purchase, q.PURCHASE), ("supply", w.supply, q.SUPPLY), ("market", w.market, q.MARKET), ("activity", w.activity, q.ACTIVITY), ("purchase4", w.purchase4, q.PURCHASE4)):
    query(f"coo_{_name}", f"SELECT * FROM {_sql}")(lambda spark, d, f=_build: f(spark, d))


@query(
    "dict_extend",
    """WITH a AS (SELECT DISTINCT o_orderpriority AS key FROM orders WHERE o_orderdate < TIMESTAMP '1995-02-01'), k AS (SELECT key, row_number() OVER (ORDER BY key) - 1 AS idx, 0 AS first_snap FROM a),
    b AS (SELECT DISTINCT p_brand AS key FROM part UNION SELECT key FROM a), n AS (SELECT key, (SELECT count(*) FROM k) + row_number() OVER (ORDER BY key) - 1 AS idx, 1 AS first_snap FROM b WHERE key NOT IN (SELECT key FROM a))
    SELECT key, CAST(idx AS BIGINT) AS idx, CAST(first_snap AS INTEGER) AS first_snap FROM k UNION ALL SELECT key, CAST(idx AS BIGINT), CAST(first_snap AS INTEGER) FROM n""",
)
def dict_extend(spark, d):
    first = w.table(spark, d, "orders").where("o_orderdate < '1995-02-01'").select(F.col("o_orderpriority").alias("key"))
    known = dictionary.extend(dictionary.empty(spark), first, 0)
    return dictionary.extend(known, w.table(spark, d, "part").select(F.col("p_brand").alias("key")).union(first), 1)


for _n in (1, 2, 3):
    _rest = [k for k in (1, 2, 3) if k != _n]
    query(f"unfold_mode{_n}", f"SELECT i{_n} AS row, i{_rest[0]} + i{_rest[1]} * {SHAPE[_rest[0] - 1]} AS col, v FROM {q.MARKET}")(lambda spark, d, n=_n: tensor.unfold(w.market(spark, d), n, SHAPE))


@query("norm_sq", f"SELECT sum(v * v) AS norm_sq FROM {q.PURCHASE}")
def norm_sq(spark, d):
    return tensor.norm_sq(w.purchase(spark, d))


_SHAPE_SQL = f"(SELECT max(i1) + 1 AS s1, max(i2) + 1 AS s2, max(i3) + 1 AS s3 FROM {q.PURCHASE})"
_CUT = " AND ".join(f"i{n} < ceil(round(f * s{n}, 9))" for n in (1, 2, 3))
_STEPS = "(SELECT unnest([0, 1, 2, 3, 4, 5]) AS snap, unnest([0.75, 0.80, 0.85, 0.90, 0.95, 1.0]) AS f)"


@query("snapshot_sizes", f"SELECT CAST(snap AS INTEGER) AS snap, count(*) AS nnz, sum(v) AS total FROM {q.PURCHASE} t, {_SHAPE_SQL} s, {_STEPS} g WHERE {_CUT} GROUP BY snap")
def snapshot_sizes(spark, d):
    coo = w.purchase(spark, d)
    seq = snapshots.by_box_fraction(coo, tensor.shape_of(coo))
    steps = spark.range(6).select(F.col("id").cast("int").alias("step"))
    new = seq.groupBy("snap").agg(F.count(F.lit(1)).alias("n"), F.sum("v").alias("t"))
    return F.broadcast(steps).join(new, F.col("snap") <= F.col("step")).groupBy(F.col("step").alias("snap")).agg(F.sum("n").alias("nnz"), F.sum("t").alias("total"))


@query("complement_sizes", f"SELECT CAST(snap AS INTEGER) AS snap, count(*) AS nnz FROM (SELECT min(g.snap) AS snap FROM {q.PURCHASE} t, {_SHAPE_SQL} s, {_STEPS} g WHERE {_CUT} GROUP BY i1, i2, i3) GROUP BY snap")
def complement_sizes(spark, d):
    coo = w.purchase(spark, d)
    return snapshots.by_box_fraction(coo, tensor.shape_of(coo)).groupBy("snap").agg(F.count(F.lit(1)).alias("nnz"))


@query("one_mode_complement", f"SELECT CAST(snap AS INTEGER) AS snap, count(*) AS nnz FROM (SELECT min(g.snap) AS snap FROM {q.PURCHASE} t, {_SHAPE_SQL} s, {_STEPS} g WHERE i3 < ceil(round(f * s3, 9)) GROUP BY i1, i2, i3) GROUP BY snap")
def one_mode_complement(spark, d):
    coo = w.purchase(spark, d)
    seq = snapshots.SnapshotSequence.by_time(coo, 3, tensor.shape_of(coo))
    return seq.df.groupBy("snap").agg(F.count(F.lit(1)).alias("nnz"))


@query("subtensor_counts", f"SELECT CAST({q.sub(OLD)} AS INTEGER) AS sub, count(*) AS nnz FROM {q.MARKET} GROUP BY 1")
def subtensor_counts(spark, d):
    return snapshots.label_subtensors(w.market(spark, d), OLD).groupBy("sub").agg(F.count(F.lit(1)).alias("nnz"))


@query("subtensor_counts_n2", f"SELECT CAST({q.sub((50, 3))} AS INTEGER) AS sub, count(*) AS nnz FROM {q.USER_TYPE} GROUP BY 1")
def subtensor_counts_n2(spark, d):
    return snapshots.label_subtensors(w.user_type(spark, d), (50, 3)).groupBy("sub").agg(F.count(F.lit(1)).alias("nnz"))


@query("subtensor_counts_n4", f"SELECT CAST({q.sub((100, 150, 8, 60))} AS INTEGER) AS sub, count(*) AS nnz FROM {q.PURCHASE4} GROUP BY 1")
def subtensor_counts_n4(spark, d):
    return snapshots.label_subtensors(w.purchase4(spark, d), (100, 150, 8, 60)).groupBy("sub").agg(F.count(F.lit(1)).alias("nnz"))


@query("complement_antijoin", f"SELECT i1, i2, i3, v FROM {Z}")
def complement_antijoin(spark, d):
    new = w.market(spark, d).where(tensor.inside(NEW))
    return snapshots.complement_by_antijoin(new, new.where(tensor.inside(OLD)))


@query("nested_violations", f"SELECT i1, i2, i3, v AS v_before, v + 1 AS v_after FROM {q.MARKET} WHERE {q.box(OLD)} AND (i1 + i2 + i3) % 17 = 0")
def nested_violations(spark, d):
    before = w.market(spark, d).where(tensor.inside(OLD))
    changed = w.market(spark, d).withColumn("v", F.when((F.col("i1") + F.col("i2") + F.col("i3")) % 17 == 0, F.col("v") + 1).otherwise(F.col("v")))
    return snapshots.check_nested(before, changed, OLD)


for _n in (1, 2, 3):
    query(f"slice_nnz_mode{_n}", f"SELECT i{_n} AS idx, count(*) AS nnz FROM {q.PURCHASE} GROUP BY 1")(lambda spark, d, n=_n: partitioning.slice_nnz(w.purchase(spark, d), n))

_ALL = " UNION ALL ".join(f"SELECT {n} AS mode, i{n} AS idx, count(*) AS nnz FROM {q.SUPPLY} GROUP BY 2" for n in (1, 2, 3))
query("slice_nnz_all", _ALL)(lambda spark, d: partitioning.slice_nnz_all(w.supply(spark, d)))
query("slice_nnz_grouping_sets", _ALL)(lambda spark, d: partitioning.slice_nnz_grouping_sets(w.supply(spark, d)))


def market_parts(spark, d, n: int, p: int, kind: str) -> partitioning.Parts:
    nnz = partitioning.histogram(w.market(spark, d), n, SHAPE[n - 1])
    return {"greedy": partitioning.greedy, "maxmin": partitioning.maxmin}[kind](nnz, min(p, SHAPE[n - 1]))


def _loads_frame(spark, parts: partitioning.Parts) -> DataFrame:
    return spark.createDataFrame([(k, int(x)) for k, x in enumerate(parts.loads.tolist())], "part int, load long")


P = 6
for _n in (1, 2, 3):
    for _kind, _walk in (("greedy", q.walk_greedy), ("maxmin", q.walk_maxmin)):
        _hist = f"(SELECT i{_n} AS idx, count(*) AS nnz FROM {q.MARKET} GROUP BY 1)"
        query(f"{_kind}_parts_mode{_n}", f"WITH RECURSIVE {_walk('w', _hist, P)} SELECT idx, CAST(part AS INTEGER) AS part FROM w")(
            lambda spark, d, n=_n, kind=_kind: market_parts(spark, d, n, P, kind).frame(spark, n).select("idx", "part")
        )
for _kind, _walk in (("greedy", q.walk_greedy), ("maxmin", q.walk_maxmin)):
    _hist = f"(SELECT i2 AS idx, count(*) AS nnz FROM {q.SUPPLY} GROUP BY 1)"
    _sql = f"WITH RECURSIVE {_walk('w', _hist, 8)} SELECT CAST(r.k AS INTEGER) AS part, CAST(coalesce(sum(nnz), 0) AS BIGINT) AS load FROM (SELECT unnest(range(8)) AS k) r LEFT JOIN w ON part = k GROUP BY 1"

    def _loads(spark, d, kind=_kind):
        coo = w.supply(spark, d)
        nnz = partitioning.histogram(coo, 2, tensor.shape_of(coo)[1])
        return _loads_frame(spark, {"greedy": partitioning.greedy, "maxmin": partitioning.maxmin}[kind](nnz, 8))

    query(f"{_kind}_loads", _sql)(_loads)

    _cells = f"""WITH RECURSIVE {', '.join(_walk(f'w{n}', f'(SELECT i{n} AS idx, count(*) AS nnz FROM {q.MARKET} GROUP BY 1)', 3) for n in (1, 2, 3))}
        SELECT CAST(w1.part + 3 * w2.part + 9 * w3.part AS BIGINT) AS cell, count(*) AS nnz FROM {q.MARKET} t JOIN w1 ON t.i1 = w1.idx JOIN w2 ON t.i2 = w2.idx JOIN w3 ON t.i3 = w3.idx GROUP BY 1"""

    def _grid(spark, d, kind=_kind):
        return partitioning.assign_cells(w.market(spark, d), [market_parts(spark, d, n, 3, kind) for n in (1, 2, 3)]).groupBy("cell").agg(F.count(F.lit(1)).alias("nnz"))

    query(f"grid_cell_counts_{_kind}", _cells)(_grid)


@query("greedy_ranges_large", f"WITH RECURSIVE {q.walk_greedy('w', f'(SELECT i2 AS idx, count(*) AS nnz FROM {q.SUPPLY} GROUP BY 1)', 8)} SELECT CAST(part AS INTEGER) AS part, CAST(sum(nnz) AS BIGINT) AS load FROM w GROUP BY 1")
def greedy_ranges_large(spark, d):
    hist = partitioning.slice_nnz(w.supply(spark, d), 2)
    ranges = partitioning.greedy_ranges_distributed(hist, 8, blocks=16)
    bounds = spark.createDataFrame([(k, lo, hi) for k, (lo, hi) in enumerate(ranges)], "part int, lo long, hi long")
    return hist.join(F.broadcast(bounds), (F.col("idx") >= F.col("lo")) & (F.col("idx") < F.col("hi"))).groupBy("part").agg(F.sum("nnz").alias("load"))


_H2 = f"(SELECT i2 AS idx, count(*) AS nnz FROM {q.SUPPLY} GROUP BY 1)"


@query("maxmin_classes_loads", f"WITH RECURSIVE {q.walk_maxmin('w', _H2, 8)} SELECT load, count(*) AS parts FROM (SELECT part, CAST(sum(nnz) AS BIGINT) AS load FROM w GROUP BY 1) GROUP BY 1")
def maxmin_classes_loads(spark, d):
    dealt = partitioning.maxmin_classes(partitioning.slice_nnz(w.supply(spark, d), 2), 8)
    return dealt.groupBy("part").agg(F.sum("nnz").alias("load")).groupBy("load").agg(F.count(F.lit(1)).alias("parts"))


@query("range_loads", f"SELECT CAST(i1 * 5 // 25 AS INTEGER) AS part, count(*) AS load FROM {q.MARKET} GROUP BY 1")
def range_loads(spark, d):
    part = partitioning.range_parts(25, 5)
    return w.market(spark, d).select(part.column("i1").alias("part")).groupBy("part").agg(F.count(F.lit(1)).alias("load"))


_HASH = lambda c, p: f"((({c}) % 2147483648 * 1103515245 + 12345) % 2147483648 * 48271 % 2147483647 % {p})"


@query("hash_loads", " UNION ALL ".join(f"SELECT {n} AS mode, CAST({_HASH(f'i{n}', 6)} AS INTEGER) AS part, count(*) AS load FROM {q.PURCHASE} GROUP BY 2" for n in (1, 2, 3)))
def hash_loads(spark, d):
    """The control that deals slices by a hash of their index."""
    coo = w.purchase(spark, d)
    parts, _ = partitioning.divide(coo, tensor.shape_of(coo), 6, "hash")
    return spark.createDataFrame([(n, k, int(x)) for n, m in enumerate(parts, 1) for k, x in enumerate(m.loads)], "mode int, part int, load long").where("load > 0")


for _kind, _walk in (("greedy", q.walk_greedy), ("maxmin", q.walk_maxmin)):
    _modes = ", ".join(_walk(f"w{n}", f"(SELECT i{n} AS idx, count(*) AS nnz FROM {q.MARKET} GROUP BY 1)", 5) for n in (1, 2, 3))
    _grid = f"(SELECT w1.part + 5 * w2.part + 25 * w3.part AS idx, count(*) AS nnz FROM {q.MARKET} t JOIN w1 ON t.i1 = w1.idx JOIN w2 ON t.i2 = w2.idx JOIN w3 ON t.i3 = w3.idx GROUP BY 1)"

    @query(f"placement_{_kind}", f"WITH RECURSIVE {_modes}, {_walk('b', _grid, 5)} SELECT CAST(part AS INTEGER) AS task, CAST(sum(nnz) AS BIGINT) AS rows FROM b GROUP BY 1")
    def _placement(spark, d, kind=_kind):
        """Non-zeros that each task holds, counted where they lie."""
        coo = w.market(spark, d)
        maps, _ = partitioning.divide(coo, SHAPE, 5, kind)
        dealt, _ = partitioning.place(partitioning.assign_cells(coo, maps), maps, 5, kind)
        return dealt.groupBy(F.spark_partition_id().alias("task")).agg(F.count(F.lit(1)).alias("rows"))


_RANGE_CELL = "CAST(i1 * 3 // 25 + 3 * (i2 * 3 // 25) + 9 * (i3 * 3 // 80) AS BIGINT)"


def range_cells(spark, d) -> DataFrame:
    return partitioning.assign_cells(w.market(spark, d), [partitioning.range_parts(s, 3) for s in SHAPE])


@query("row_routing_counts", f"SELECT mode, cell, count(*) AS n FROM (SELECT DISTINCT mode, cell, idx FROM (SELECT {_RANGE_CELL} AS cell, unnest([1, 2, 3]) AS mode, unnest([i1, i2, i3]) AS idx FROM {q.MARKET})) GROUP BY 1, 2")
def row_routing_counts(spark, d):
    return partitioning.row_routing(range_cells(spark, d)).groupBy("mode", "cell").agg(F.count(F.lit(1)).alias("n"))


@query("replication_factor", f"SELECT mode, round(count(*) * 1.0 / count(DISTINCT idx), 6) AS replication FROM (SELECT DISTINCT mode, cell, idx FROM (SELECT {_RANGE_CELL} AS cell, unnest([1, 2, 3]) AS mode, unnest([i1, i2, i3]) AS idx FROM {q.MARKET})) GROUP BY 1")
def replication_factor(spark, d):
    return partitioning.replication(partitioning.row_routing(range_cells(spark, d))).select("mode", F.round("replication", 6).alias("replication"))


@query("owner_rows", f"SELECT CAST(i * 3 // size AS INTEGER) AS part, count(*) AS n FROM {q.BUYERS}, (SELECT max(i) + 1 AS size FROM {q.BUYERS}) GROUP BY 1")
def owner_rows(spark, d):
    ids = w.buyers(spark, d)
    size = ids.agg(F.coalesce(F.max("id") + 1, F.lit(0))).first()[0]
    return factor_of(ids, 1).select(partitioning.factor_owner(partitioning.range_parts(size, 3)).alias("part")).groupBy("part").agg(F.count(F.lit(1)).alias("n"))


def _mttkrp(build, shape, n, strategy="broadcast"):
    def run(spark, d):
        coo = build(spark, d)
        return kernels.mttkrp(coo, integer_factors(spark, shape or tensor.shape_of(coo)), n, strategy)

    return run


for _n in (1, 2, 3):
    query(f"mttkrp_mode{_n}", q.kernel(q.PURCHASE, 3, _n, RANK))(_mttkrp(w.purchase, None, _n))
query("mttkrp_n2", q.kernel(q.USER_TYPE, 2, 1, RANK))(_mttkrp(w.user_type, None, 1))
query("mttkrp_n4", q.kernel(q.PURCHASE4, 4, 3, RANK))(_mttkrp(w.purchase4, None, 3))
for _s in ("shuffle", "hash", "arrow"):
    query(f"mttkrp_{_s}", q.kernel(q.PURCHASE, 3, 1, RANK))(_mttkrp(w.purchase, None, 1, _s))


@query("mttkrp_cell", q.kernel(q.MARKET, 3, 2, RANK))
def mttkrp_cell(spark, d):
    return kernels.mttkrp(range_cells(spark, d), integer_factors(spark, SHAPE), 2, "cell")


@query("mttkrp_local_factors", q.kernel(q.MARKET, 3, 3, RANK))
def mttkrp_local_factors(spark, d):
    factors = {n: np.array([[(7 * i + 13 * r + 5 * n) % 11 - 5 for r in range(RANK)] for i in range(s)], float) for n, s in enumerate(SHAPE, 1)}
    m = kernels.mttkrp_numpy(w.market(spark, d), factors, 3)
    return spark.createDataFrame([(i, *map(float, row)) for i, row in enumerate(m)], "idx long, m0 double, m1 double, m2 double")


@query("mttkrp_split", f"SELECT CAST(CASE WHEN idx < {OLD[0]} THEN 0 ELSE 1 END AS INTEGER) AS fresh, count(*) AS n, sum(m0) AS s0, sum(m1) AS s1 FROM ({q.kernel(Z, 3, 1, RANK)}) GROUP BY 1")
def mttkrp_split(spark, d):
    old, new = kernels.split_rows(kernels.mttkrp(market_complement(spark, d), integer_factors(spark, NEW), 1), OLD[0])
    both = old.withColumn("fresh", F.lit(0)).unionByName(new.withColumn("fresh", F.lit(1)))
    return both.groupBy("fresh").agg(F.count(F.lit(1)).alias("n"), F.sum("m0").alias("s0"), F.sum("m1").alias("s1"))


@query("mttkrp_by_sub", q.kernel(f"(SELECT i1, i2, i3, v, CAST(sub AS INTEGER) AS sub FROM {Z})", 3, 1, RANK, "sub"))
def mttkrp_by_sub(spark, d):
    return kernels.mttkrp(market_complement(spark, d), integer_factors(spark, NEW), 1, by_sub=True)


def _range_sql(n: int) -> str:
    return f"(SELECT unnest(range(CAST(size AS BIGINT))) AS i FROM (SELECT max(i{n}) + 1 AS size FROM {q.PURCHASE}))"


def _gram_sql(n: int, m: int) -> str:
    """Both factors over the indices of the shorter mode."""
    both = _range_sql(n) if n == m else f"(SELECT i FROM {_range_sql(n)} JOIN {_range_sql(m)} USING (i))"
    return " UNION ALL ".join(f"SELECT {r} AS r, {s} AS s, sum({q.factor('i', r, n)} * {q.factor('i', s, m)}) AS g FROM {both}" for r in range(RANK) for s in range(RANK))


def _size(spark, d, n: int) -> int:
    return tensor.shape_of(w.purchase(spark, d))[n - 1]


for _n in (1, 2, 3):
    query(f"gram_mode{_n}", _gram_sql(_n, _n))(lambda spark, d, n=_n: kernels.gram(integer_factor(spark, n, _size(spark, d, n))))
query("cross_gram", _gram_sql(1, 2))(lambda spark, d: kernels.cross_gram(integer_factor(spark, 1, _size(spark, d, 1)), integer_factor(spark, 2, _size(spark, d, 2))))


@query("init_rows", f"SELECT CAST(i AS BIGINT) AS idx, round({q.start('i', 0, 2, 7)}, 9) AS f0, round({q.start('i', 1, 2, 7)}, 9) AS f1 FROM {_range_sql(2)} WHERE i >= 100")
def init_rows(spark, d):
    return kernels.init_rows(spark, 2, 100, _size(spark, d, 2), 2, 7).select("idx", F.round("f0", 9).alias("f0"), F.round("f1", 9).alias("f1"))


def start_model(rank: int, shape) -> decompose.Model:
    """A previous model whose rows are the engine's start numbers."""
    return decompose.Model(tuple(shape), rank, {n: kernels.init_numpy(n, 0, s, rank) for n, s in enumerate(shape, 1)})


def _rounded_rows(spark, model: decompose.Model) -> DataFrame:
    cols = [F.round(f"f{r}", 6).alias(f"f{r}") for r in range(model.rank)]
    return model.rows(spark).select("mode", "idx", *cols)


def _sweep_sql(old, new, rank):
    cols = ", ".join(f"round(a{r}, 6) AS f{r}" for r in range(rank))
    return q.sweep(q.MARKET, old, new, rank, 0.8) + " " + " UNION ALL ".join(f"SELECT {n} AS mode, idx, {cols} FROM f{n}" for n in (1, 2, 3))


for _r in (1, 2):
    query(f"incremental_r{_r}_iter1", _sweep_sql(OLD, NEW, _r))(
        lambda spark, d, r=_r: _rounded_rows(spark, decompose.IncrementalCP(rank=r, max_iter=1, parts=3).fit(market_complement(spark, d).drop("sub"), NEW, start_model(r, OLD)))
    )
query("als_static_r1_iter1", _sweep_sql((0, 0, 0), NEW, 1))(lambda spark, d: _rounded_rows(spark, decompose.StaticCP(rank=1, max_iter=1, parts=3).fit(w.market(spark, d).where(tensor.inside(NEW)), NEW)))


def _first_update(spark, d, rank):
    z, prev = market_complement(spark, d), start_model(rank, OLD)
    products = algebra.Products()
    full = {n: kernels.init_numpy(n, 0, s, rank) for n, s in enumerate(NEW, 1)}
    for n in full:
        products.set_mode(n, full[n], prev.factors[n])
    m = kernels.mttkrp(z, decompose.Model(NEW, rank, full).frames(spark), 1)
    return products, prev.frame(spark, 1), m


for _r in (1, 2):
    _cols = ", ".join(f"round(a{r}, 6) AS f{r}" for r in range(_r))

    def _ret(spark, d, r=_r):
        products, prev, m = _first_update(spark, d, r)
        return algebra.update_retained(prev, m, products, 1, 0.8).select("idx", *(F.round(f"f{k}", 6).alias(f"f{k}") for k in range(r)))

    def _fresh(spark, d, r=_r):
        products, _, m = _first_update(spark, d, r)
        return algebra.update_fresh(spark.range(OLD[0], NEW[0]).select(F.col("id").alias("idx")), m, products, 1).select("idx", *(F.round(f"f{k}", 6).alias(f"f{k}") for k in range(r)))

    _base = q.sweep(q.MARKET, OLD, NEW, _r, 0.8, modes=1)
    query(f"update_retained_r{_r}", f"{_base} SELECT CAST(idx AS BIGINT) AS idx, {_cols} FROM f1 WHERE idx < {OLD[0]}")(_ret)
    query(f"update_fresh_r{_r}", f"{_base} SELECT CAST(idx AS BIGINT) AS idx, {_cols} FROM f1 WHERE idx >= {OLD[0]}")(_fresh)


def integer_products() -> algebra.Products:
    """Products of the integer factors, previous ones being those of the next mode number."""
    products = algebra.Products()
    entry = lambda i, r, n: (7 * i + 13 * r + 5 * n) % 11 - 5
    for n, (new, old) in enumerate(zip(NEW, OLD), 1):
        rows = np.array([[entry(i, r, n) for r in range(RANK)] for i in range(new)], float)
        products.set_mode(n, rows, np.array([[entry(i, r, n + 3) for r in range(RANK)] for i in range(old)], float))
    return products


def _model_sql(shape, shift=0) -> str:
    return "(" + " + ".join(" * ".join(q.factor(f"i{k}", r, k + shift) for k in (1, 2, 3)) for r in range(RANK)) + ")"


def _held_sql(shape=None) -> str:
    """All cells of the indices that the tables hold, inside a box if it is given."""
    return "(SELECT * FROM " + ", ".join(q.MARKET_INDICES) + (f" WHERE {q.box(shape)})" if shape else ")")


def _grid_sql(shape) -> str:
    return "(SELECT * FROM " + ", ".join(f"(SELECT unnest(range({s})) AS i{n})" for n, s in enumerate(shape, 1)) + ")"


@query("loss_old_box", f"SELECT round(0.8 * sum(({_model_sql(OLD, 3)} - {_model_sql(OLD)}) * ({_model_sql(OLD, 3)} - {_model_sql(OLD)})), 3) AS loss FROM {_held_sql(OLD)}")
def loss_old_box(spark, d):
    products = algebra.Products()
    for n, ids in w.market_indices(spark, d).items():
        held = ids.where(F.col("id") < OLD[n - 1])
        now, before = factor_of(held, n), factor_of(held, n + 3)
        products.retained[n], products.previous[n] = (kernels.matrix(kernels.gram(x), RANK) for x in (now, before))
        products.cross[n] = kernels.matrix(kernels.cross_gram(before, now), RANK)
    return spark.createDataFrame([(round(products.loss_old_box(0.8), 3),)], "loss double")


_DENSE = f"(SELECT g.i1, g.i2, g.i3, coalesce(z.v, 0) AS x, {_model_sql(NEW).replace('i1', 'g.i1').replace('i2', 'g.i2').replace('i3', 'g.i3')} AS y FROM {_grid_sql(NEW)} g LEFT JOIN {Z} z ON g.i1 = z.i1 AND g.i2 = z.i2 AND g.i3 = z.i3 WHERE NOT (g.i1 < {OLD[0]} AND g.i2 < {OLD[1]} AND g.i3 < {OLD[2]}))"


@query("loss_complement", f"SELECT sum((x - y) * (x - y)) AS loss FROM {_DENSE}")
def loss_complement(spark, d):
    z = market_complement(spark, d)
    factors = integer_factors(spark, NEW)
    inner = kernels.inner_by_reuse(kernels.mttkrp(z, factors, 3), factors[3])
    products = integer_products()
    return tensor.norm_sq(z).crossJoin(inner).select((F.col("norm_sq") + F.lit(products.had("all").sum() - products.had("retained").sum()) - 2 * F.col("inner")).alias("loss"))


@query("loss_by_sub", f"SELECT CAST({q.sub(OLD)} AS INTEGER) AS sub, sum((x - y) * (x - y)) AS loss FROM {_DENSE} GROUP BY 1")
def loss_by_sub(spark, d):
    z, factors = market_complement(spark, d), integer_factors(spark, NEW)
    products = integer_products()
    own = z.groupBy("sub").agg(F.sum(F.col("v") * F.col("v")).alias("norm_sq"))
    inner = kernels.predict(z.select("i1", "i2", "i3", "v", "sub"), factors).groupBy("sub").agg(F.sum(F.col("v") * F.col("y")).alias("inner"))
    norms = spark.createDataFrame([(s, products.model_norm_of_block(s)) for s in range(1, 8)], "sub int, model double")
    return norms.join(own, "sub", "left").join(inner, "sub", "left").select("sub", (F.coalesce("norm_sq", F.lit(0.0)) + F.col("model") - 2 * F.coalesce("inner", F.lit(0.0))).alias("loss"))


_INNER = f"SELECT sum(v * {_model_sql(NEW)}) AS inner_product FROM {Z}"


@query("inner_reuse", _INNER)
def inner_reuse(spark, d):
    factors = integer_factors(spark, NEW)
    return kernels.inner_by_reuse(kernels.mttkrp(market_complement(spark, d), factors, 3), factors[3]).withColumnRenamed("inner", "inner_product")


@query("inner_direct", _INNER)
def inner_direct(spark, d):
    return kernels.inner_direct(market_complement(spark, d).drop("sub"), integer_factors(spark, NEW)).withColumnRenamed("inner", "inner_product")


@query("predict_cells", f"SELECT i1, i2, i3, v, {_model_sql(SHAPE)} AS y FROM {q.PURCHASE}")
def predict_cells(spark, d):
    coo = w.purchase(spark, d)
    return kernels.predict(coo, integer_factors(spark, tensor.shape_of(coo)))


@query("reconstruct_full", f"SELECT i1, i2, i3, {_model_sql(SHAPE)} AS y FROM {_held_sql()}")
def reconstruct_full(spark, d):
    return kernels.reconstruct_full({n: factor_of(ids, n) for n, ids in w.market_indices(spark, d).items()})


_RANKED = "row_number() OVER (PARTITION BY i1 ORDER BY score DESC, i2)"


@query(
    "recommend_topk",
    f"""WITH n AS (SELECT max(i1) + 1 AS a, max(i2) + 1 AS b FROM {q.SUPPLY}), s AS (SELECT i1, i2, {' + '.join(q.factor('i1', r, 1) + ' * ' + q.factor('i2', r, 2) for r in range(RANK))} AS score FROM (SELECT unnest(range(a)) AS i1 FROM n), (SELECT unnest(range(b)) AS i2 FROM n)),
    seen AS (SELECT DISTINCT i1, i2 FROM {q.SUPPLY}), f AS (SELECT s.* FROM s ANTI JOIN seen ON s.i1 = seen.i1 AND s.i2 = seen.i2)
    SELECT i1 AS "user", i2 AS item, score, CAST(k AS INTEGER) AS rank FROM (SELECT *, {_RANKED} AS k FROM f) WHERE k <= 5""",
)
def recommend_topk(spark, d):
    coo = w.supply(spark, d)
    shape = tensor.shape_of(coo)
    seen = coo.select(F.col("i1").alias("user"), F.col("i2").alias("item")).distinct()
    return recommend.recommend(integer_factor(spark, 1, shape[0]), integer_factor(spark, 2, shape[1]), 5, seen)


PS = (8, 14, 20, 26, 32, 38)
#: Mode sizes of the uniform tensor that is drawn from the orders.
UNIFORM = (200, 150, 100)


def _x2(coo_sql: str, walk, sizes=None) -> str:
    """Spread of loads over the parts of each mode; sizes: of modes that may have fewer slices than parts."""
    parts, walks = [], []
    for p in PS:
        for n in (1, 2, 3):
            own = min(p, sizes[n - 1]) if sizes else p
            walks.append(walk(f"w{n}_{p}", f"(SELECT i{n} AS idx, count(*) AS nnz FROM t GROUP BY 1)", own))
            parts.append(f"SELECT {p} AS p, {n} AS mode, stddev_pop(load) AS sd FROM (SELECT k, coalesce(sum(nnz), 0) AS load FROM (SELECT unnest(range({own})) AS k) r LEFT JOIN w{n}_{p} ON part = k GROUP BY 1)")
    return f"WITH RECURSIVE t AS MATERIALIZED (SELECT i1, i2, i3 FROM {coo_sql}), {', '.join(walks)} SELECT p, mode, round(sd, 6) AS std_nnz FROM ({' UNION ALL '.join(parts)})"


def balance_sweep(spark, coo: DataFrame, shape, kind: str) -> DataFrame:
    """(p, mode, std_nnz) of a partitioner for every number of parts; a mode has no more parts than slices."""
    f = {"greedy": partitioning.greedy, "maxmin": partitioning.maxmin}[kind]
    hists = partitioning.histograms(coo, shape)
    rows = [(p, n, round(partitioning.balance(f(hists[n], min(p, len(hists[n]))).loads)["std"], 6)) for p in PS for n in hists]
    return spark.createDataFrame(rows, "p int, mode int, std_nnz double")


for _kind, _walk in (("greedy", q.walk_greedy), ("maxmin", q.walk_maxmin)):
    query(f"balance_sweep_{_kind}", _x2(q.MARKET, _walk, SHAPE))(lambda spark, d, kind=_kind: balance_sweep(spark, w.market(spark, d), SHAPE, kind))
    for _name, _source, _build in (
        ("purchase", q.PURCHASE, w.purchase),
        ("skewed", q.SKEWED, w.skewed),
        ("uniform", q.uniform(UNIFORM), lambda spark, d: w.uniform_of(w.orders_drawn(spark, d), UNIFORM)),
    ):
        query(f"balance_sweep_{_name}_{_kind}", _x2(_source, _walk))(
            lambda spark, d, kind=_kind, build=_build: balance_sweep(spark, coo := build(spark, d), tensor.shape_of(coo), kind)
        )
    query(f"balance_sweep_tokens_{_kind}")(lambda spark, d, kind=_kind: balance_sweep(spark, coo := w.tokens(spark, d), tensor.shape_of(coo), kind))


@query("cost_terms", f"SELECT CAST(3 * nnz * 10 AS DOUBLE) AS kernel, CAST(3 * 1000 AS DOUBLE) AS inverse, CAST(nnz + 15 * 3 * 100 + 3 * 20 * 10 + 3 * 4 * 10 AS DOUBLE) AS memory FROM (SELECT count(*) AS nnz FROM {Z})")
def cost_terms(spark, d):
    nnz = market_complement(spark, d).count()
    time = measures.time_terms(3, nnz, 10, 20, 4, "greedy")
    memory = measures.memory_terms(3, nnz, 10, 20, 4, 15)
    return spark.createDataFrame([(float(time["kernel"]), float(time["inverse"]), float(sum(memory.values())))], "kernel double, inverse double, memory double")


@query("fit_integer_model", f"SELECT round(1 - sqrt(sum((x - y) * (x - y))) / sqrt(sum(x * x)), 6) AS fit FROM {_DENSE}")
def fit_integer_model(spark, d):
    z, factors, products = market_complement(spark, d).drop("sub"), integer_factors(spark, NEW), integer_products()
    norm, inner = tensor.norm_sq(z).first()[0], kernels.inner_direct(z, factors).first()[0]
    value = measures.fit(norm, products.had("all").sum() - products.had("retained").sum(), inner)
    return spark.createDataFrame([(round(value, 6),)], "fit double")


@query("rmse_integer_model", f"SELECT round(sqrt(avg((v - y) * (v - y))), 6) AS rmse, round(avg(abs(v - y)), 6) AS mae FROM (SELECT v, {_model_sql(SHAPE)} AS y FROM {q.MARKET} WHERE (i1 * 31 + i2 * 17 + i3) % 10 = 0)")
def rmse_integer_model(spark, d):
    held = w.market(spark, d).where("(i1 * 31 + i2 * 17 + i3) % 10 = 0")
    e = measures.errors(kernels.predict(held, integer_factors(spark, SHAPE)))
    return e.select(F.round("rmse", 6).alias("rmse"), F.round("mae", 6).alias("mae"))


def _market_sequence(spark, d):
    return snapshots.SnapshotSequence.by_box(w.market(spark, d).persist(), SHAPE)


def _metrics(spark, run: str, models) -> list[tuple]:
    return [(run, t, m.nnz_read, len(m.history), float(m.history[-1])) for t, m in enumerate(models)]


_FORM = "run string, snap int, nnz_read long, iterations int, loss double"


@query("incremental_fit")
def incremental_fit(spark, d):
    return decompose.IncrementalCP(rank=4, max_iter=4, parts=4).fit(market_complement(spark, d).drop("sub"), NEW, start_model(4, OLD)).rows(spark)


@query("static_fit")
def static_fit(spark, d):
    return decompose.StaticCP(rank=4, max_iter=4, parts=4, partitioner="greedy").fit(w.market(spark, d).where(tensor.inside(NEW)), NEW).rows(spark)


@query("sequence_metrics")
def sequence_metrics(spark, d):
    rows = []
    for kind in ("greedy", "maxmin"):
        seq = _market_sequence(spark, d)
        rows += _metrics(spark, f"incremental-{kind}", decompose.run_sequence(seq, decompose.IncrementalCP(rank=4, max_iter=3, parts=4, partitioner=kind)))
        rows += _metrics(spark, f"static-{kind}", decompose.run_sequence(seq, decompose.StaticCP(rank=4, max_iter=3, parts=4, partitioner=kind), static=True))
    return spark.createDataFrame(rows, _FORM)


_SWEEP = "setting double, iterations int, first_loss double, last_loss double, fit double"


@query("mu_sweep")
def mu_sweep(spark, d):
    """The forgetting factor from 0 to 1: loss of the first and last sweep, and fit on the whole snapshot."""
    z, whole = market_complement(spark, d).drop("sub").persist(), w.market(spark, d).where(tensor.inside(NEW)).persist()
    rows = []
    for mu in (0.0, 0.2, 0.5, 0.8, 1.0):
        m = decompose.IncrementalCP(rank=3, mu=mu, max_iter=4, parts=2, tol=0).fit(z, NEW, start_model(3, OLD))
        rows.append((mu, len(m.history), m.history[0], m.history[-1], measures.fit_of(whole, m)))
    return spark.createDataFrame(rows, _SWEEP)


@query("rank_sweep")
def rank_sweep(spark, d):
    coo = w.market(spark, d).persist()
    rows = []
    for rank in (2, 5, 10, 20):
        m = decompose.StaticCP(rank=rank, max_iter=4, parts=2, tol=0).fit(coo, SHAPE)
        rows.append((float(rank), len(m.history), m.history[0], m.history[-1], measures.fit_of(coo, m)))
    return spark.createDataFrame(rows, _SWEEP)


@query("recommend_holdout")
def recommend_holdout(spark, d):
    """A tenth of the cells held out: error of the model on them beside that of the mean of the rest."""
    coo = w.market(spark, d)
    held = (F.col("i1") * 31 + F.col("i2") * 17 + F.col("i3")) % 10 == 0
    train, test = coo.where(~held).persist(), coo.where(held).persist()
    model = decompose.StaticCP(rank=4, max_iter=5, parts=2).fit(train, SHAPE)
    mean = train.agg(F.avg("v")).first()[0]
    own = measures.errors(kernels.predict(test, model.frames(spark))).first()
    base = measures.errors(test.withColumn("y", F.lit(mean))).first()
    return spark.createDataFrame([("model", own.rmse, own.mae), ("mean", base.rmse, base.mae)], "predictor string, rmse double, mae double")


@query("one_mode_sequence")
def one_mode_sequence(spark, d):
    """Growth along months alone: the setting of online methods."""
    seq = snapshots.SnapshotSequence.by_time(w.market(spark, d).persist(), 3, SHAPE)
    return spark.createDataFrame(_metrics(spark, "one-mode", decompose.run_sequence(seq, decompose.IncrementalCP(rank=4, max_iter=3, parts=4))), _FORM)


@query("convergence_trace")
def convergence_trace(spark, d):
    """Loss after each sweep, with and without reuse of the last kernel: equal, and never rising."""
    z = market_complement(spark, d).drop("sub").persist()
    rows = []
    for reuse in (True, False):
        m = decompose.IncrementalCP(rank=4, max_iter=6, parts=2, tol=0, reuse=reuse).fit(z, NEW, start_model(4, OLD))
        rows += [(reuse, k, float(x)) for k, x in enumerate(m.history)]
    return spark.createDataFrame(rows, "reuse boolean, sweep int, loss double")


@query("sweep_parts")
def sweep_parts(spark, d):
    """Partitions per mode from 8 to 38, one task a part: how even the tasks are, and the loss, which they do
    not change; the controls with 8."""
    coo, rows = w.skewed(spark, d).persist(), []
    shape = tensor.shape_of(coo)
    for kind in ("greedy", "maxmin", "range", "hash"):
        for p in PS if kind in ("greedy", "maxmin") else PS[:1]:
            m = decompose.IncrementalCP(rank=3, max_iter=1, parts=p, partitioner=kind).fit(coo, shape)
            spread = partitioning.balance(m.task_loads)
            rows.append((kind, p, len(m.task_loads), m.nnz_read, spread["std"], spread["imbalance"], m.history[-1]))
    return spark.createDataFrame(rows, "partitioner string, parts int, tasks int, nnz long, std_rows double, imbalance double, loss double")


def _whole_sequence(build):
    def run(spark, d):
        """Both methods over all growth steps, as in the experiments: rank 10, at most 10 sweeps a step."""
        coo, rows, start = build(spark, d).persist(), [], None
        shape = tensor.shape_of(coo)
        seq = snapshots.SnapshotSequence.by_box(coo, shape)
        if decompose.IncrementalCP(rank=10).takes_packed(shape):
            seq = seq.packed()
            coo.unpersist()
        for name, algo in (("incremental", decompose.IncrementalCP), ("static", decompose.StaticCP)):
            models = decompose.run_sequence(seq, algo(rank=10, gather=False), static=name == "static", start=start, keep=False)
            rows += _metrics(spark, f"{name}-maxmin", models)
            start = models[0]  # the first step of both is the same fit of the same cells
        seq.df.unpersist()
        return spark.createDataFrame(rows, _FORM)

    return run


for _name, _build in (("purchase", w.purchase), ("skewed", w.skewed)):
    query(f"sequence_{_name}")(_whole_sequence(_build))


@query("planted_accuracy")
def planted_accuracy(spark, d):
    """A planted model of rank 3 under growing noise, grown in one step: fit of both methods on the whole snapshot."""
    shape, rows = (20, 15, 10), []
    for noise in (0.0, 0.01, 0.1):
        seq = snapshots.SnapshotSequence.by_box(w.planted(spark, shape, 3, noise).persist(), shape, (0.8, 1.0))
        static = decompose.run_sequence(seq, decompose.StaticCP(rank=3, max_iter=40, tol=1e-7, parts=1), static=True)
        grown = decompose.IncrementalCP(rank=3, max_iter=10, tol=1e-6, parts=1).fit(seq.arrived(1), shape, static[0])
        rows += [(noise, 1, "static", measures.fit_of(seq.at(1), static[1])), (noise, 1, "incremental", measures.fit_of(seq.at(1), grown))]
    return spark.createDataFrame(rows, "noise double, snap int, method string, fit double")
