"""The experiment tensors on the given tables, and generated ones."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from growcp.operators.tensor import from_table, shape_of

FIRST_YEAR = 1995
EVENTS_FROM = "2024-01-01 00:00:00"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def month(column: str) -> Column:
    return (F.year(column) - FIRST_YEAR) * 12 + F.month(column) - 1


def purchase_facts(spark, sf_dir) -> DataFrame:
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_quantity")
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    return lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey"))


def purchase_of(facts: DataFrame) -> DataFrame:
    return from_table(facts, [F.col("o_custkey"), F.col("l_partkey"), month("o_orderdate")], F.col("l_quantity"))


def purchase(spark, sf_dir) -> DataFrame:
    """Customer x part x order month, quantity."""
    return purchase_of(purchase_facts(spark, sf_dir))


def purchase_by_day(spark, sf_dir) -> DataFrame:
    day = F.datediff("o_orderdate", F.lit(f"{FIRST_YEAR}-01-01").cast("date"))
    return from_table(purchase_facts(spark, sf_dir), [F.col("o_custkey"), F.col("l_partkey"), day], F.col("l_quantity"))


def purchase4(spark, sf_dir) -> DataFrame:
    """Customer x part x supplier x month."""
    return from_table(purchase_facts(spark, sf_dir), [F.col("o_custkey"), F.col("l_partkey"), F.col("l_suppkey"), month("o_orderdate")], F.col("l_quantity"))


def supply(spark, sf_dir) -> DataFrame:
    """Supplier x part x ship month, quantity."""
    lines = table(spark, sf_dir, "lineitem")
    return from_table(lines, [F.col("l_suppkey"), F.col("l_partkey"), month("l_shipdate")], F.col("l_quantity"))


def market(spark, sf_dir) -> DataFrame:
    """Nation x brand x order month, quantity; brands are numbered from 1."""
    parts = table(spark, sf_dir, "part").select("p_partkey", (F.regexp_extract("p_brand", "([0-9]+)$", 1).cast("int") - 1).alias("brand"))
    customers = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    facts = purchase_facts(spark, sf_dir).join(parts, F.col("l_partkey") == F.col("p_partkey")).join(customers, F.col("o_custkey") == F.col("c_custkey"))
    return from_table(facts, [F.col("c_nationkey"), F.col("brand"), month("o_orderdate")], F.col("l_quantity"))


def buyers(spark, sf_dir) -> DataFrame:
    """id: customers who ordered, the indices of ``purchase``'s first mode."""
    return table(spark, sf_dir, "orders").select(F.col("o_custkey").cast("long").alias("id")).where("id is not null").distinct()


def market_indices(spark, sf_dir) -> dict[int, DataFrame]:
    """id of each mode of ``market``: nations of customers, brands of parts, months of orders."""
    found = (
        table(spark, sf_dir, "customer").select(F.col("c_nationkey").cast("long").alias("id")),
        table(spark, sf_dir, "part").select((F.regexp_extract("p_brand", "([0-9]+)$", 1).cast("long") - 1).alias("id")),
        table(spark, sf_dir, "orders").select(month("o_orderdate").cast("long").alias("id")),
    )
    return {n: ids.where("id is not null").distinct() for n, ids in enumerate(found, 1)}


def event_types(spark, sf_dir) -> DataFrame:
    """(event_type, type_no): types in alphabetical order; a handful."""
    from pyspark.sql import Window

    kinds = table(spark, sf_dir, "events").select("event_type").distinct()
    return kinds.select("event_type", (F.row_number().over(Window.orderBy("event_type")) - 1).alias("type_no"))


def hour(column: str) -> Column:
    return F.floor((F.unix_timestamp(column) - F.unix_timestamp(F.lit(EVENTS_FROM))) / 3600)


def activity(spark, sf_dir) -> DataFrame:
    """User x event type x hour, count."""
    events = table(spark, sf_dir, "events").join(F.broadcast(event_types(spark, sf_dir)), "event_type")
    return from_table(events, [F.col("user_id"), F.col("type_no"), hour("ts")], F.lit(1), "count")


def user_type(spark, sf_dir) -> DataFrame:
    """User x event type: a matrix, the least order."""
    events = table(spark, sf_dir, "events").join(F.broadcast(event_types(spark, sf_dir)), "event_type")
    return from_table(events, [F.col("user_id"), F.col("type_no")], F.lit(1), "count")


#: Indices below the largest key of a table among which the largest one of a tensor is looked for first, and rows of the
#: table up to which those with such keys are broadcast.
TOP, SENT = 1000, 100_000


def purchase_sizes(spark, sf_dir) -> tuple[int, int]:
    """Sizes of the first two modes of ``purchase``: one past the largest index of a stored cell.

    It is looked for among the cells of the largest keys alone, and among all cells if those hold none.
    """
    sizes = []
    for column, name, key, other in (("i1", "orders", "o_custkey", "lineitem"), ("i2", "lineitem", "l_partkey", "orders")):
        rows = table(spark, sf_dir, name)
        top = rows.agg(F.max(key)).first()[0]
        near = rows.where(F.col(key) > F.lit(top) - TOP)
        near = F.broadcast(near) if near.count() <= SENT else near
        facts = near.join(table(spark, sf_dir, other), F.col("l_orderkey") == F.col("o_orderkey"))
        found = purchase_of(facts).agg(F.max(column)).first()[0]
        if found is None:
            return shape_of(purchase(spark, sf_dir))[:2]
        sizes.append(found + 1)
    return tuple(sizes)


def skewed(spark, sf_dir, sizes: tuple[int, int] | None = None) -> DataFrame:
    """``purchase`` with customer and part index x moved to x^3 div size^2, so that low slices fill up.

    Facts that would meet in a cell of ``purchase`` meet again here, so they are summed once.
    """
    a, b = sizes or purchase_sizes(spark, sf_dir)
    bend = lambda c, s: F.expr(f"({c} * {c} * {c}) div {s * s}L")
    return from_table(purchase_facts(spark, sf_dir), [bend("cast(o_custkey as bigint)", a), bend("cast(l_partkey as bigint)", b), month("o_orderdate")], F.col("l_quantity"))


def tokens(spark, sf_dir) -> DataFrame:
    """Document x word bucket x source bucket, count: a natural heavy tail."""
    docs = table(spark, sf_dir, "documents")
    words = docs.select("doc_id", "source", F.explode(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]+"), F.lit(0))).alias("word"))
    return from_table(words, [F.col("doc_id"), F.conv(F.substring(F.md5(F.col("word").cast("binary")), 1, 4), 16, 10), F.regexp_extract("source", "([0-9]+)$", 1)], F.lit(1), "count")


def dense(spark, sf_dir) -> DataFrame:
    """Vector x component, the component's value."""
    return from_table(table(spark, sf_dir, "embeddings").select("vec_id", F.posexplode("embedding")), [F.col("vec_id"), F.col("pos")], F.col("col"))


def chat(spark, sf_dir) -> DataFrame:
    """Conversation x turn x role, length of the text."""
    turns = table(spark, sf_dir, "conversations")
    role = F.array_position(F.array(F.lit("assistant"), F.lit("system"), F.lit("user")), F.col("role")) - 1
    return from_table(turns, [F.col("conv_id"), F.col("turn"), role], F.length("text"))


def scatter(column: Column, salt: int, size: int) -> Column:
    """Integer hash of an id into 0..size-1, the same in any engine; a multiplier for each salt and a square in between,
    so that hashes of one id under different salts have little to do with each other."""
    spread = (column * pow(48271, salt + 3, 2147483647) + 12345) % 2147483647
    return spread * spread % 2147483629 % size


def orders_drawn(spark, sf_dir) -> DataFrame:
    """id: a draw for each row of the orders."""
    return table(spark, sf_dir, "orders").select(F.col("o_orderkey").cast("long").alias("id"))


def uniform(spark, cells: int, shape: tuple[int, ...]) -> DataFrame:
    """Uniform non-zeros from a range of ids."""
    return uniform_of(spark.range(cells), shape)


def uniform_of(draws: DataFrame, shape: tuple[int, ...]) -> DataFrame:
    """Uniform non-zeros from the ids of a table."""
    return from_table(draws, [scatter(F.col("id"), n, s) for n, s in enumerate(shape, 1)], F.lit(1), "sum")


def generated_skew(draws: DataFrame, shape: tuple[int, ...]) -> DataFrame:
    """Non-zeros from the ids of a table, crowded in low slices."""
    keys = [F.floor(scatter(F.col("id"), n, s) * scatter(F.col("id"), n + 10, s) / s).cast("long") for n, s in enumerate(shape, 1)]
    return from_table(draws, keys, F.lit(1), "sum")


def planted(spark, shape: tuple[int, ...], rank: int, noise: float = 0.0, seed: int = 5) -> DataFrame:
    """All cells of a Kruskal model of known rank, with relative noise."""
    ids = spark.range(reduce(lambda a, b: a * b, shape))
    out, rest = ids, F.col("id")
    for n, s in enumerate(shape, 1):
        out = out.withColumn(f"i{n}", rest % s)
        rest = F.floor(rest / s).cast("long")
    y = reduce(lambda a, b: a + b, (reduce(lambda a, b: a * b, (planted_entry(F.col(f"i{n}"), r, n, seed) for n in range(1, len(shape) + 1))) for r in range(rank)))
    y = y * (1 + noise * F.randn(seed)) if noise else y
    return out.select(*(f"i{n}" for n in range(1, len(shape) + 1)), y.cast("double").alias("v"))


def planted_entry(i, r: int, mode: int, seed: int):
    """Entry of a planted factor: a number in [-0.5, 0.5) with little relation between columns."""
    return ((i * 7919 + i * i * 31 + r * 104729 * (i % 7 + 1) + mode * 1299709 + seed * 611953) % 10007) / 10007.0 - 0.5
