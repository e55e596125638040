"""Queries of the operators around the methods: scans, joins, aggregates, windows, sets, functions, UDFs and SQL."""

from __future__ import annotations

import uuid
from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from growcp.functions import expressions
from growcp.operators import kernels, partitioning, snapshots, tensor
from growcp.plans import sql_text as q
from growcp.plans.registry import query
from growcp.plans.tensor_queries import NEW, OLD, SHAPE, Z, factor_of, integer_factor, integer_factors, market_complement
from growcp.session import ship_package, staging_root
from growcp.sources import formats
from growcp.sources import workloads as w

def rows_():
    return F.count(F.lit(1))


@query("scan_pruned", "SELECT l_partkey, l_quantity FROM lineitem WHERE l_suppkey < 5")
def scan_pruned(spark, d):
    return w.table(spark, d, "lineitem").where("l_suppkey < 5").select("l_partkey", "l_quantity")


def _path(spark, name: str) -> str:
    return f"{staging_root(spark)}/growcp-{uuid.uuid4().hex}/{name}"


@query("roundtrip_coo_text", f"SELECT * FROM {q.MARKET}")
def roundtrip_coo_text(spark, d):
    formats.write_text(w.market(spark, d), path := _path(spark, "text"))
    return formats.read_text(spark, path, 3)


def _roundtrip(form):
    def run(spark, d):
        formats.write(w.market(spark, d), path := _path(spark, form), form)
        return formats.read(spark, path, form, 3)

    return run


for _form in ("csv", "json", "orc", "parquet"):
    query(f"roundtrip_{_form}", f"SELECT * FROM {q.MARKET}")(_roundtrip(_form))


@query("store_roundtrip", f"SELECT i1, i2, i3, v FROM {Z}")
def store_roundtrip(spark, d):
    seq = snapshots.by_box_fraction(w.market(spark, d), SHAPE)
    formats.write_snapshots(seq, path := _path(spark, "snapshots"))
    return snapshots.arrived(formats.read_snapshots(spark, path), 5)


@query("gen_uniform", q.uniform((40, 30, 20))[1:-1])
def gen_uniform(spark, d):
    return w.uniform_of(w.orders_drawn(spark, d), (40, 30, 20))


@query("gen_skewed", q.coo([f"({q.scatter('i', n, s)} * {q.scatter('i', n + 10, s)}) // {s}" for n, s in ((1, 40), (2, 30), (3, 20))], "count(*)", q.DRAWN)[1:-1])
def gen_skewed(spark, d):
    return w.generated_skew(w.orders_drawn(spark, d), (40, 30, 20))


@query("skewed_loads", "SELECT i2 AS idx, count(*) AS nnz FROM (SELECT (i1 * i1 * i1) // (a * a) AS i1, (i2 * i2 * i2) // (b * b) AS i2, i3 FROM " + q.PURCHASE + " t, (SELECT max(i1) + 1 AS a, max(i2) + 1 AS b FROM " + q.PURCHASE + ") GROUP BY 1, 2, 3) GROUP BY 1")
def skewed_loads(spark, d):
    return partitioning.slice_nnz(w.skewed(spark, d), 2)


@query("coo_user_type", f"SELECT * FROM {q.USER_TYPE}")
def coo_user_type(spark, d):
    return w.user_type(spark, d)


@query("coo_dense", "SELECT vec_id AS i1, CAST(p - 1 AS BIGINT) AS i2, CAST(embedding[p] AS DOUBLE) AS v FROM (SELECT vec_id, embedding, unnest(generate_series(1, len(embedding))) AS p FROM embeddings) WHERE embedding[p] <> 0")
def coo_dense(spark, d):
    return w.dense(spark, d)


@query("coo_chat", "SELECT conv_id AS i1, turn AS i2, CAST(list_position(['assistant', 'system', 'user'], role) - 1 AS BIGINT) AS i3, CAST(sum(length(text)) AS DOUBLE) AS v FROM conversations GROUP BY 1, 2, 3 HAVING sum(length(text)) <> 0")
def coo_chat(spark, d):
    return w.chat(spark, d)


@query("coo_tokens", q.coo(["doc_id", "CAST('0x' || substr(md5(word), 1, 4) AS BIGINT)", "regexp_extract(source, '([0-9]+)$', 1)"], "count(*)", "(SELECT doc_id, source, unnest(regexp_extract_all(lower(text), '[a-z]+')) AS word FROM documents)")[1:-1])
def coo_tokens(spark, d):
    return w.tokens(spark, d)


@query("coo_purchase_day", "SELECT o_custkey AS i1, l_partkey AS i2, date_diff('day', TIMESTAMP '1995-01-01', o_orderdate) AS i3, sum(l_quantity) AS v FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1, 2, 3")
def coo_purchase_day(spark, d):
    return w.purchase_by_day(spark, d)


@query("filter_box", f"SELECT * FROM {q.MARKET} WHERE {q.box(OLD)}")
def filter_box(spark, d):
    return w.market(spark, d).where(tensor.inside(OLD))


@query("filter_complement", f"SELECT i1, i2, i3, v, CAST(sub AS INTEGER) AS sub FROM {Z}")
def filter_complement(spark, d):
    return market_complement(spark, d)


@query("slice_extract", f"SELECT * FROM {q.MARKET} WHERE i2 = 7")
def slice_extract(spark, d):
    return tensor.slice_of(w.market(spark, d), 2, 7)


@query("fiber_extract", f'SELECT i3 AS "at", v FROM {q.MARKET} WHERE i1 = 3 AND i2 = 4')
def fiber_extract(spark, d):
    return tensor.fiber_of(w.market(spark, d), 3, {1: 3, 2: 4})


@query("holdout_split", f"SELECT (i1 * 31 + i2 * 17 + i3) % 10 = 0 AS held, count(*) AS n, sum(v) AS total FROM {q.PURCHASE} GROUP BY 1")
def holdout_split(spark, d):
    return w.purchase(spark, d).groupBy(((F.col("i1") * 31 + F.col("i2") * 17 + F.col("i3")) % 10 == 0).alias("held")).agg(rows_().alias("n"), F.sum("v").alias("total"))


@query("join_star", "SELECT n_name, p_brand, sum(l_quantity) AS qty FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN part ON l_partkey = p_partkey GROUP BY 1, 2")
def join_star(spark, d):
    facts = w.purchase_facts(spark, d).join(w.table(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(w.table(spark, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey"))
    return facts.join(w.table(spark, d, "part"), F.col("l_partkey") == F.col("p_partkey")).groupBy("n_name", "p_brand").agg(F.sum("l_quantity").alias("qty"))


def _joined(hint):
    def run(spark, d):
        rows = integer_factor(spark, 1, 25).withColumnRenamed("idx", "i1").hint(hint)
        return w.market(spark, d).join(rows, "i1").groupBy("i2").agg(F.sum(F.col("v") * F.col("f0")).alias("s"))

    return run


for _name, _hint in (("broadcast", "broadcast"), ("shuffle_hash", "shuffle_hash"), ("sort_merge", "merge")):
    query(f"join_{_name}", f"SELECT i2, sum(v * {q.factor('i1', 0, 1)}) AS s FROM {q.MARKET} GROUP BY 1")(_joined(_hint))


@query("join_range_partition", f"SELECT CAST(CASE WHEN i3 < 20 THEN 0 WHEN i3 < 45 THEN 1 ELSE 2 END AS INTEGER) AS part, count(*) AS n FROM {q.MARKET} GROUP BY 1")
def join_range_partition(spark, d):
    ranges = spark.createDataFrame([(0, 0, 20), (1, 20, 45), (2, 45, 80)], "part int, lo long, hi long")
    return w.market(spark, d).join(F.broadcast(ranges), (F.col("i3") >= F.col("lo")) & (F.col("i3") < F.col("hi"))).groupBy("part").agg(rows_().alias("n"))


@query("join_left_prev", f"SELECT i AS idx, coalesce(n, 0) AS new_cells FROM (SELECT unnest(range({OLD[0]})) AS i) LEFT JOIN (SELECT i1, count(*) AS n FROM {Z} GROUP BY 1) ON i = i1")
def join_left_prev(spark, d):
    new = market_complement(spark, d).groupBy(F.col("i1").alias("idx")).agg(rows_().alias("n"))
    return spark.range(OLD[0]).select(F.col("id").alias("idx")).join(new, "idx", "left").select("idx", F.coalesce("n", F.lit(0)).alias("new_cells"))


@query("join_full_outer", f"SELECT coalesce(a.i, b.i1) AS idx, a.i IS NOT NULL AS was, coalesce(n, 0) AS n FROM (SELECT unnest(range({OLD[0]})) AS i) a FULL JOIN (SELECT i1, count(*) AS n FROM {Z} GROUP BY 1) b ON a.i = b.i1")
def join_full_outer(spark, d):
    new = market_complement(spark, d).groupBy(F.col("i1").alias("idx")).agg(rows_().alias("n"))
    old = spark.range(OLD[0]).select(F.col("id").alias("idx"), F.lit(True).alias("had"))
    return old.join(new, "idx", "full_outer").select("idx", F.coalesce("had", F.lit(False)).alias("was"), F.coalesce("n", F.lit(0)).alias("n"))


@query("join_anti_new_keys", "SELECT DISTINCT o_custkey AS key FROM orders WHERE o_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_orderdate < TIMESTAMP '1996-01-01')")
def join_anti_new_keys(spark, d):
    orders = w.table(spark, d, "orders")
    known = orders.where("o_orderdate < '1996-01-01'").select("o_custkey")
    return orders.join(known, "o_custkey", "left_anti").select(F.col("o_custkey").alias("key")).distinct()


@query("join_semi", "SELECT p_partkey FROM part WHERE p_partkey IN (SELECT l_partkey FROM lineitem WHERE l_quantity = 50)")
def join_semi(spark, d):
    return w.table(spark, d, "part").join(w.table(spark, d, "lineitem").where("l_quantity = 50"), F.col("p_partkey") == F.col("l_partkey"), "left_semi").select("p_partkey")


_VERSIONS = "(SELECT g AS version, TIMESTAMP '2024-01-01' + g * INTERVAL 5 DAY AS made FROM (SELECT unnest(range(6)) AS g))"


def versions(spark) -> DataFrame:
    return spark.range(6).select(F.col("id").alias("version"), F.expr("timestamp'2024-01-01 00:00:00' + make_interval(0, 0, 0, int(id * 5))").alias("made"))


@query("join_asof_version", f"SELECT version, count(*) AS n FROM events ASOF JOIN {_VERSIONS} ON ts >= made GROUP BY 1")
def join_asof_version(spark, d):
    """The last version at each event's time: one ordered pass over the union, by day so that days are separate."""
    events = w.table(spark, d, "events").select(F.col("ts").alias("at"), F.lit(None).cast("long").alias("version"), F.lit(1).alias("is_event"))
    made = versions(spark).select(F.col("made").alias("at"), "version", F.lit(0).alias("is_event"))
    both = events.unionByName(made).withColumn("day", F.to_date("at"))
    inside = Window.partitionBy("day").orderBy("at", "is_event").rowsBetween(Window.unboundedPreceding, 0)
    seen = both.withColumn("own", F.last("version", ignorenulls=True).over(inside))
    days = both.groupBy("day").agg(F.max("version").alias("top"))
    carried = days.withColumn("before", F.last("top", ignorenulls=True).over(Window.orderBy("day").rowsBetween(Window.unboundedPreceding, -1))).select(F.col("day").alias("on"), "before")
    met = seen.where("is_event = 1").join(F.broadcast(carried), F.col("day") == F.col("on"))
    return met.groupBy(F.coalesce("own", "before").alias("version")).agg(rows_().alias("n"))


@query("join_interval", f"SELECT version, count(*) AS n FROM events JOIN {_VERSIONS} ON ts >= made AND ts < made + INTERVAL 5 DAY GROUP BY 1")
def join_interval(spark, d):
    v = versions(spark).withColumn("gone", F.expr("made + INTERVAL 5 DAYS"))
    return w.table(spark, d, "events").join(F.broadcast(v), (F.col("ts") >= F.col("made")) & (F.col("ts") < F.col("gone"))).groupBy("version").agg(rows_().alias("n"))


@query("agg_basic", f"SELECT i3, count(*) AS n, sum(v) AS s, min(v) AS lo, max(v) AS hi, round(avg(v), 6) AS mean FROM {q.PURCHASE} GROUP BY 1")
def agg_basic(spark, d):
    return w.purchase(spark, d).groupBy("i3").agg(rows_().alias("n"), F.sum("v").alias("s"), F.min("v").alias("lo"), F.max("v").alias("hi"), F.round(F.avg("v"), 6).alias("mean"))


@query("agg_distinct_modes", f"SELECT count(DISTINCT i1) AS s1, count(DISTINCT i2) AS s2, count(DISTINCT i3) AS s3 FROM {q.PURCHASE}")
def agg_distinct_modes(spark, d):
    return w.purchase(spark, d).agg(*(F.countDistinct(f"i{n}").alias(f"s{n}") for n in (1, 2, 3)))


@query("agg_approx_distinct")
def agg_approx_distinct(spark, d):
    return w.purchase(spark, d).agg(*(F.approx_count_distinct(f"i{n}", 0.02).alias(f"s{n}") for n in (1, 2, 3)))


@query("agg_cube_sub", f"SELECT i1 >= {OLD[0]} AS a, i2 >= {OLD[1]} AS b, i3 >= {OLD[2]} AS c, count(*) AS n FROM {q.MARKET} GROUP BY CUBE (1, 2, 3)")
def agg_cube_sub(spark, d):
    return w.market(spark, d).select(*((F.col(f"i{n}") >= size).alias(x) for n, (size, x) in enumerate(zip(OLD, "abc"), 1))).cube("a", "b", "c").agg(rows_().alias("n"))


@query("agg_rollup_geo", "SELECT r_name, n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
def agg_rollup_geo(spark, d):
    geo = F.broadcast(w.table(spark, d, "nation").join(F.broadcast(w.table(spark, d, "region")), F.col("n_regionkey") == F.col("r_regionkey")))
    return w.table(spark, d, "customer").join(geo, F.col("c_nationkey") == F.col("n_nationkey")).rollup("r_name", "n_name").agg(rows_().alias("n"))


@query("agg_stddev_loads", f"SELECT round(stddev_pop(coalesce(n, 0)), 6) AS std, max(coalesce(n, 0)) AS \"max\", min(coalesce(n, 0)) AS \"min\", round(avg(coalesce(n, 0)), 6) AS mean FROM (SELECT unnest(range(9)) AS k) LEFT JOIN (SELECT i3 * 7 // 80 AS part, count(*) AS n FROM {q.MARKET} GROUP BY 1) ON k = part")
def agg_stddev_loads(spark, d):
    loads = w.market(spark, d).groupBy(F.expr("i3 * 7 div 80").alias("part")).agg(rows_().alias("load"))
    s = partitioning.balance_stats(loads, 9)
    return s.select(F.round("std", 6).alias("std"), "max", "min", F.round("mean", 6).alias("mean"))


@query("agg_percentiles", f"SELECT quantile_cont(n, 0.5) AS p50, quantile_cont(n, 0.9) AS p90 FROM (SELECT count(*) AS n FROM {q.PURCHASE} GROUP BY i2)")
def agg_percentiles(spark, d):
    return partitioning.slice_nnz(w.purchase(spark, d), 2).agg(F.percentile("nnz", F.lit(0.5)).alias("p50"), F.percentile("nnz", F.lit(0.9)).alias("p90"))


@query("agg_vector_sum", " UNION ALL ".join(f"SELECT {r} AS pos, sum({q.factor('i', r, 1)}) AS s FROM {q.BUYERS}" for r in range(3)))
def agg_vector_sum(spark, d):
    rows = factor_of(w.buyers(spark, d), 1).select(expressions.vector(3).alias("row"))
    return rows.select(F.posexplode("row").alias("pos", "x")).groupBy("pos").agg(F.sum("x").alias("s"))


@query("pivot_rank", f"SELECT i AS idx, {', '.join(q.factor('i', r, 2) + f' AS r{r}' for r in range(3))} FROM {q.BUYERS}")
def pivot_rank(spark, d):
    long = factor_of(w.buyers(spark, d), 2).select("idx", F.posexplode(expressions.vector(3)).alias("r", "value"))
    wide = long.groupBy("idx").pivot("r", [0, 1, 2]).agg(F.first("value"))
    return wide.select("idx", *(F.col(str(r)).alias(f"r{r}") for r in range(3)))


@query("win_rank_slices", f"SELECT i3 AS idx, n AS nnz, CAST(rank() OVER (ORDER BY n DESC) AS INTEGER) AS rk, CAST(dense_rank() OVER (ORDER BY n DESC) AS INTEGER) AS dr, CAST(row_number() OVER (ORDER BY n DESC, i3) AS INTEGER) AS rn FROM (SELECT i3, count(*) AS n FROM {q.MARKET} GROUP BY 1)")
def win_rank_slices(spark, d):
    by = Window.orderBy(F.desc("nnz"))
    return partitioning.slice_nnz(w.market(spark, d), 3).select("idx", "nnz", F.rank().over(by).alias("rk"), F.dense_rank().over(by).alias("dr"), F.row_number().over(Window.orderBy(F.desc("nnz"), "idx")).alias("rn"))


@query("win_prefix_nnz", f"SELECT i3 AS idx, CAST(sum(n) OVER (ORDER BY i3) AS BIGINT) AS upto FROM (SELECT i3, count(*) AS n FROM {q.MARKET} GROUP BY 1)")
def win_prefix_nnz(spark, d):
    return partitioning.slice_nnz(w.market(spark, d), 3).select("idx", F.sum("nnz").over(Window.orderBy("idx").rowsBetween(Window.unboundedPreceding, 0)).alias("upto"))


@query("win_growth", "SELECT CAST(s AS BIGINT) AS snap, CAST(ceil(round(80 * f, 9)) AS BIGINT) AS size, CAST(ceil(round(80 * f, 9)) - coalesce(ceil(round(80 * lag(f) OVER (ORDER BY s), 9)), 0) AS BIGINT) AS grown FROM (SELECT unnest([0, 1, 2, 3, 4, 5]) AS s, unnest([0.75, 0.80, 0.85, 0.90, 0.95, 1.0]) AS f)")
def win_growth(spark, d):
    return snapshots.growth(spark.createDataFrame([(t, snapshots.cuts((80,), f)[0]) for t, f in enumerate(snapshots.STEPS)], "snap long, size long"))


@query("win_moving_avg", f"SELECT i3 AS idx, round(avg(n) OVER (ORDER BY i3 ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING), 6) AS mean FROM (SELECT i3, count(*) AS n FROM {q.MARKET} GROUP BY 1)")
def win_moving_avg(spark, d):
    return partitioning.slice_nnz(w.market(spark, d), 3).select("idx", F.round(F.avg("nnz").over(Window.orderBy("idx").rowsBetween(-2, 2)), 6).alias("mean"))


@query("win_range_frame", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch(date_trunc('second', ts))::BIGINT RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS n FROM events")
def win_range_frame(spark, d):
    last = Window.partitionBy("user_id").orderBy(F.unix_timestamp("ts")).rangeBetween(-3600, 0)
    return w.table(spark, d, "events").select("event_id", rows_().over(last).alias("n"))


@query("win_skew_profile", f"SELECT i3 AS idx, CAST(ntile(4) OVER (ORDER BY n, i3) AS INTEGER) AS quarter, round(percent_rank() OVER (ORDER BY n), 6) AS pr, round(cume_dist() OVER (ORDER BY n), 6) AS cd FROM (SELECT i3, count(*) AS n FROM {q.MARKET} GROUP BY 1)")
def win_skew_profile(spark, d):
    by = Window.orderBy("nnz")
    return partitioning.slice_nnz(w.market(spark, d), 3).select("idx", F.ntile(4).over(Window.orderBy("nnz", "idx")).alias("quarter"), F.round(F.percent_rank().over(by), 6).alias("pr"), F.round(F.cume_dist().over(by), 6).alias("cd"))


@query("topk_slices", f"SELECT i2 AS idx, count(*) AS nnz FROM {q.PURCHASE} GROUP BY 1 ORDER BY 2 DESC, 1 LIMIT 10")
def topk_slices(spark, d):
    return partitioning.slice_nnz(w.purchase(spark, d), 2).orderBy(F.desc("nnz"), "idx").limit(10)


@query("sort_limit_offset", f"SELECT i2 AS idx, count(*) AS nnz FROM {q.PURCHASE} GROUP BY 1 ORDER BY 2 DESC, 1 LIMIT 10 OFFSET 5")
def sort_limit_offset(spark, d):
    return partitioning.slice_nnz(w.purchase(spark, d), 2).orderBy(F.desc("nnz"), "idx").offset(5).limit(10)


@query("set_union_snapshots", f"SELECT * FROM {q.MARKET} WHERE {q.box(NEW)}")
def set_union_snapshots(spark, d):
    return w.market(spark, d).where(tensor.inside(OLD)).unionByName(market_complement(spark, d).drop("sub"))


@query("set_intersect_snapshots", f"SELECT * FROM {q.MARKET} WHERE {q.box(OLD)}")
def set_intersect_snapshots(spark, d):
    full = w.market(spark, d)
    return full.where(tensor.inside(NEW)).intersect(full.where(tensor.inside(OLD)))


@query("set_except_complement", f"SELECT i1, i2, i3, v FROM {Z}")
def set_except_complement(spark, d):
    full = w.market(spark, d)
    return full.where(tensor.inside(NEW)).exceptAll(full.where(tensor.inside(OLD)))


@query("fn_time_modes", "SELECT o_orderkey, (year(o_orderdate) - 1995) * 12 + month(o_orderdate) - 1 AS month_no, date_diff('day', TIMESTAMP '1995-01-01', o_orderdate) AS day_no, CAST(date_trunc('month', o_orderdate) AS TIMESTAMP) AS month_start FROM orders")
def fn_time_modes(spark, d):
    return w.table(spark, d, "orders").select("o_orderkey", w.month("o_orderdate").cast("long").alias("month_no"), F.datediff("o_orderdate", F.lit("1995-01-01").cast("date")).cast("long").alias("day_no"), F.date_trunc("month", "o_orderdate").alias("month_start"))


@query("fn_array_dot", f"SELECT i AS idx, {' + '.join(q.factor('i', r, 1) + ' * ' + q.factor('i', r, 2) for r in range(3))} AS s FROM {q.BUYERS}")
def fn_array_dot(spark, d):
    ids = w.buyers(spark, d)
    a = factor_of(ids, 1).select("idx", expressions.vector(3).alias("a"))
    return a.join(factor_of(ids, 2).select("idx", expressions.vector(3).alias("b")), "idx").select("idx", expressions.dot(F.col("a"), F.col("b")).alias("s"))


@query("fn_array_hadamard", " UNION ALL ".join(f"SELECT i AS idx, {r} AS pos, {q.factor('i', r, 1)} * {q.factor('i', r, 2)} AS x FROM {q.BUYERS}" for r in range(3)))
def fn_array_hadamard(spark, d):
    ids = w.buyers(spark, d)
    a = factor_of(ids, 1).select("idx", expressions.vector(3).alias("a"))
    both = a.join(factor_of(ids, 2).select("idx", expressions.vector(3).alias("b")), "idx")
    return both.select("idx", F.posexplode(expressions.hadamard(F.col("a"), F.col("b"))).alias("pos", "x"))


@query("fn_json_mode", "SELECT CAST(json_extract(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1")
def fn_json_mode(spark, d):
    return w.table(spark, d, "events").groupBy(F.from_json("props", "k long")["k"].alias("k")).agg(rows_().alias("n"))


@query("fn_map_sizes", "SELECT unnest(['customer', 'part']) AS mode, unnest([(SELECT max(o_custkey) + 1 FROM orders), (SELECT max(l_partkey) + 1 FROM lineitem)]) AS size")
def fn_map_sizes(spark, d):
    sizes = w.purchase(spark, d).agg(F.map_from_entries(F.array(F.struct(F.lit("customer"), F.max("i1") + 1), F.struct(F.lit("part"), F.max("i2") + 1), F.struct(F.lit("month"), F.max("i3") + 1))).alias("sizes"))
    return sizes.select(F.explode(F.map_filter("sizes", lambda k, v: k != "month")).alias("mode", "size"))


@query("fn_bit_sub", f"SELECT CAST(bit_count(CAST(sub AS INTEGER)) AS INTEGER) AS fresh_modes, count(*) AS n FROM {Z} GROUP BY 1")
def fn_bit_sub(spark, d):
    return market_complement(spark, d).groupBy(F.bit_count("sub").cast("int").alias("fresh_modes")).agg(rows_().alias("n"))


@query("fn_url_mode", "SELECT regexp_extract(url, '^https?://([^/:?#]+)', 1) AS host, count(*) AS n FROM pages GROUP BY 1")
def fn_url_mode(spark, d):
    return w.table(spark, d, "pages").groupBy(F.regexp_extract("url", "^https?://([^/:?#]+)", 1).alias("host")).agg(rows_().alias("n"))


@query("fn_token_mode", "SELECT source, CAST(sum(len(regexp_extract_all(lower(text), '[a-z]+'))) AS BIGINT) AS tokens FROM documents GROUP BY 1")
def fn_token_mode(spark, d):
    return w.table(spark, d, "documents").groupBy("source").agg(F.sum(F.size(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]+"), F.lit(0)))).alias("tokens"))


@query("udf_predict", f"SELECT i1, i2, i3, {' + '.join(' * '.join(q.factor(f'i{k}', r, k) for k in (1, 2, 3)) for r in range(3))} AS y FROM {q.MARKET}")
def udf_predict(spark, d):
    ship_package(spark)
    out = w.market(spark, d)
    for n, f in integer_factors(spark, SHAPE).items():
        out = out.join(F.broadcast(f.select(F.col("idx").alias(f"i{n}"), expressions.vector(3).alias(f"row{n}"))), f"i{n}")
    return out.select("i1", "i2", "i3", expressions.predict_udf()("row1", "row2", "row3").alias("y"))


@query("udaf_gram", " UNION ALL ".join(f"SELECT {r} AS r, {s} AS s, sum({q.factor('i', r, 1)} * {q.factor('i', s, 1)}) AS g FROM (SELECT unnest(range(1500)) AS i)" for r in range(3) for s in range(3)))
def udaf_gram(spark, d):
    ship_package(spark)
    partial = integer_factor(spark, 1, 1500).drop("idx").mapInPandas(expressions.gram_partials(3), "r int, s int, g double")
    return partial.groupBy("r", "s").agg(F.sum("g").alias("g"))


@query("udtf_unpack_factor", " UNION ALL ".join(f"SELECT i AS idx, {r} AS r, {q.factor('i', r, 1)} AS value FROM (SELECT unnest(range(30)) AS i)" for r in range(3)))
def udtf_unpack_factor(spark, d):
    expressions.register(spark)
    integer_factor(spark, 1, 30).select("idx", expressions.vector(3).alias("row")).createOrReplaceTempView("growcp_rows")
    return spark.sql("SELECT u.idx, u.r, u.value FROM growcp_rows t, LATERAL unpack_factor(t.idx, t.row) u")


@query("sql_mttkrp", f"SELECT i1 AS idx, sum(v * {q.factor('i2', 0, 2)} * {q.factor('i3', 0, 3)}) AS m0 FROM {q.MARKET} WHERE v > 10 GROUP BY 1")
def sql_mttkrp(spark, d):
    w.market(spark, d).createOrReplaceTempView("tensor_nnz")
    for n in (2, 3):
        integer_factor(spark, n, SHAPE[n - 1]).createOrReplaceTempView(f"factor_{n}")
    return spark.sql("SELECT t.i1 AS idx, sum(t.v * b.f0 * c.f0) AS m0 FROM tensor_nnz t JOIN factor_2 b ON t.i2 = b.idx JOIN factor_3 c ON t.i3 = c.idx WHERE t.v > :least GROUP BY t.i1", args={"least": 10})


@query("sql_functions", f"SELECT i AS idx, {' + '.join(q.factor('i', r, 1) + ' * ' + q.factor('i', r, 1) for r in range(3))} AS s FROM {q.BUYERS}")
def sql_functions(spark, d):
    expressions.register(spark)
    factor_of(w.buyers(spark, d), 1).select("idx", expressions.vector(3).alias("row")).createOrReplaceTempView("growcp_rows")
    return spark.sql("SELECT idx, vec_dot(row, row) AS s FROM growcp_rows")
