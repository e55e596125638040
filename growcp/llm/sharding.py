"""Sharding by a k-d tree over document metadata: weighted medians along the widest dimension.

A node holding k leaves is split where its first ``k // 2`` leaves' share of bytes ends, along the dimension
whose range is widest against the whole table's, until each leaf is one shard of about the target bytes. A
median is found without sorting: histograms of bytes over ever narrower ranges, one small aggregation a round
for all nodes of a level, first over the dimension's values, then, among equal values, over a hash of the row
and, among equal rows, over a hash of their place in the table. So a value, source or text that holds a third of
all rows is cut inside, and so is one row that is repeated.

The tree is held as arrays and walked by one expression whose size does not depend on the number of leaves. The
driver holds the tree (a few numbers a leaf) and at most ``ROUND_ROWS`` sums a round (or 8 a node, if more).

Defined results: a null text has no bytes and size 1; null ids stand with id -1, null sources and languages with
the empty string; ids that are not whole numbers stand by their hash; which of several equal rows goes to which
shard depends on how the table is split into tasks, how many go does not by more than one row a cut; an empty
table gives an empty table; other columns are not read.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import ByteType, IntegerType, LongType, ShortType

from growcp.session import stage

#: Ranges that a node is cut into a round, and sums of all nodes of a level together that come to the driver a round.
BINS, ROUND_ROWS = 2048, 1 << 20
#: A cut may miss its share by so much of a leaf's bytes.
TOLERANCE = 1e-3
#: Rows numbered by one task at a time.
NUMBERED = 16_384
DIMENSIONS = ("d0", "d1", "d2", "d3")
_TIE_BITS = 40


@dataclass
class Tree:
    """Nodes by number: the dimension of the cut (-1: a leaf), what a row is compared with, the left child (the right
    one follows it), how many leaves lie below and the first of them."""

    leaves: list[int]
    first: list[int] = field(default_factory=lambda: [0])
    dim: list[int] = field(default_factory=lambda: [-1])
    cut: list[tuple[int, int, int]] = field(default_factory=lambda: [(0, 0, 0)])
    left: list[int] = field(default_factory=lambda: [0])
    depth: int = 0

    def split(self, node: int, dim: int, cut: tuple[int, int, int]) -> list[int]:
        half, at = self.leaves[node] // 2, len(self.leaves)
        self.dim[node], self.cut[node], self.left[node] = dim, cut, at
        self.leaves += [half, self.leaves[node] - half]
        self.first += [self.first[node], self.first[node] + half]
        for held, empty in ((self.dim, -1), (self.cut, (0, 0, 0)), (self.left, 0)):
            held += [empty, empty]
        return [at, at + 1]

    def node(self) -> Column:
        """Number of the leaf that a row reaches."""
        if not self.depth:
            return F.lit(0)
        dims, lefts = _numbers(self.dim), _numbers(self.left)
        value, tie, twin = (_numbers([c[i] for c in self.cut]) for i in range(3))

        def step(at: Column, _: Column) -> Column:
            own = F.get(F.array(*DIMENSIONS), F.get(dims, at).cast("int"))
            before = _before([(own, F.get(value, at)), (F.col("tie"), F.get(tie, at)), (F.col("twin"), F.get(twin, at))])
            return F.when(F.get(dims, at) < 0, at).otherwise(F.get(lefts, at) + F.when(before, 0).otherwise(1)).cast("int")

        return F.aggregate(F.sequence(F.lit(1), F.lit(self.depth)), F.lit(0), step)


def _numbers(values: list[int]) -> Column:
    """An array literal of any length, written as one string that the optimizer folds."""
    return F.split(F.lit(",".join(map(str, values))), ",").cast("array<bigint>")


def _before(pairs: list[tuple[Column, Column]]) -> Column:
    (x, y), *rest = pairs
    return (x < y) | ((x == y) & _before(rest)) if rest else x < y


def metadata(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, size, text_crc32, the dimensions d0.. (long), a hash of the row and one of its place; no text beyond this point."""
    text = F.col(text_col).cast("string")
    source = F.col("source") if "source" in df.columns else F.lit(None)
    lang = F.col("lang") if "lang" in df.columns else F.lit(None)
    code = lambda c: F.crc32(F.coalesce(c.cast("string"), F.lit("")).cast("binary"))
    crc = F.crc32(F.coalesce(text, F.lit("")).cast("binary"))
    size = F.coalesce(F.octet_length(text), F.lit(0)).cast("long") + 1
    whole = isinstance(df.schema[id_col].dataType, ByteType | ShortType | IntegerType | LongType)
    number = F.col(id_col).cast("long") if whole else F.when(F.col(id_col).isNotNull(), F.pmod(F.xxhash64(id_col), F.lit(1 << 62)))
    spread = lambda *c: F.pmod(F.xxhash64(*c), F.lit(1 << _TIE_BITS))
    own = df.select(
        F.col(id_col).alias("doc_id"),
        size.alias("size"),
        crc.alias("text_crc32"),
        F.coalesce(number, F.lit(-1)).alias("d0"),
        size.alias("d1"),
        code(source).alias("d2"),
        code(lang).alias("d3"),
        spread(F.col(id_col), crc, size, code(source), code(lang)).alias("tie"),
        F.monotonically_increasing_id().alias("place"),
    )
    return own.withColumn("twin", spread(F.col("tie"), F.col("place"))).drop("place")


def _sums(meta: DataFrame, tree: Tree, open_: list[dict]) -> dict[int, list[tuple[int, int]]]:
    """Bytes by (open node, bin), ascending by bin, from one scan."""
    slot = [-1] * len(tree.leaves)
    for k, x in enumerate(open_):
        slot[x["node"]] = k
    at = lambda name: F.get(_numbers([x[name] for x in open_]), F.col("k"))
    rows = meta.select(F.get(_numbers(slot), tree.node()).cast("int").alias("k"), "size", "tie", "twin", F.array(*DIMENSIONS).alias("d")).where("k >= 0")
    own = rows.withColumn("own", F.get("d", at("dim").cast("int")))
    level = at("level")
    inside = ((level < 1) | (F.col("own") == at("value"))) & ((level < 2) | (F.col("tie") == at("tie")))
    key = F.when(level == 0, F.col("own")).when(level == 1, F.col("tie")).otherwise(F.col("twin"))
    found = own.select("k", "size", key.alias("key"), at("lo").alias("lo"), at("hi").alias("hi"), at("width").alias("width")).where(inside).where("key BETWEEN lo AND hi")
    far = "CAST(key AS DECIMAL(38,0)) - lo" if any(x["hi"] - x["lo"] >= 1 << 62 for x in open_) else "key - lo"
    out: dict[int, list[tuple[int, int]]] = {}
    for r in found.groupBy("k", F.expr(f"CAST(({far}) div width AS BIGINT)").alias("b")).agg(F.sum("size").alias("s")).collect():
        out.setdefault(r.k, []).append((r.b, r.s))
    return {k: sorted(v) for k, v in out.items()}


def _narrow(x: dict, found: list[tuple[int, int]], slack: float) -> None:
    """Settle the cut of a node, or narrow it to the bin where its share ends."""
    if "goal" not in x:
        x["goal"] = sum(s for _, s in found) * x["share"]
    if not found:
        x["done"] = (x["lo"], 0, 0)
        return
    cum = x["before"]
    for b, s in found:
        if cum + s >= x["goal"]:
            break
        cum += s
    lo = x["lo"] + b * x["width"]
    hi = min(x["hi"], lo + x["width"] - 1)
    near = abs(cum - x["goal"]) <= abs(cum + s - x["goal"])
    if min(abs(cum - x["goal"]), abs(cum + s - x["goal"])) <= slack or (x["width"] == 1 and x["level"] == 2):
        edge = lo if near else hi + 1
        x["done"] = [(edge, 0, 0), (x["value"], edge, 0), (x["value"], x["tie"], edge)][x["level"]]
    elif x["width"] == 1:
        x |= {["value", "tie"][x["level"]]: lo, "level": x["level"] + 1, "lo": 0, "hi": (1 << _TIE_BITS) - 1, "before": cum}
    else:
        x |= {"lo": lo, "hi": hi, "before": cum}


def grow(meta: DataFrame, shards: int) -> Tree:
    """The tree of ``shards`` leaves over ``meta`` (staged); leaves are numbered from 0, from left to right."""
    tree, level = Tree([shards]), [0]
    total = meta.agg(F.sum("size")).first()[0] or 0
    full: list[int] | None = None
    while level := [n for n in level if tree.leaves[n] > 1]:
        spans = meta.groupBy(tree.node().alias("node")).agg(*(f(c).alias(f"{c}_{f.__name__}") for c in DIMENSIONS for f in (F.min, F.max)))
        got = {r.node: [(r[f"{c}_min"], r[f"{c}_max"]) for c in DIMENSIONS] for r in spans.collect()}
        full = full or [hi - lo for lo, hi in got.get(0, [(0, 0)] * len(DIMENSIONS))]
        state = []
        for n in level:
            own = got.get(n, [(0, 0)] * len(DIMENSIONS))
            d = max(range(len(full)), key=lambda d: ((own[d][1] - own[d][0]) / max(full[d], 1), -d))
            state.append({"node": n, "dim": d, "level": 0, "value": 0, "tie": 0, "lo": own[d][0], "hi": own[d][1], "before": 0, "share": tree.leaves[n] // 2 / tree.leaves[n]})
        while open_ := [x for x in state if "done" not in x]:
            bins = max(8, min(BINS, ROUND_ROWS // len(open_)))
            for x in open_:
                x["width"] = -(-(x["hi"] - x["lo"] + 1) // bins)
            found = _sums(meta, tree, open_)
            for k, x in enumerate(open_):
                _narrow(x, found.get(k, []), TOLERANCE * total / shards)
        level = [child for x in state for child in tree.split(x["node"], x["dim"], x["done"])]
        tree.depth += 1
    return tree


def assign(meta: DataFrame, shards: int) -> DataFrame:
    """``meta`` (staged) with its shard."""
    tree = grow(meta, shards)
    return meta.withColumn("shard", F.get(_numbers(tree.first), tree.node()).cast("int"))


def numbered(placed: DataFrame) -> DataFrame:
    """Adds slot: 0, 1, .. without gaps in each shard, from hash buckets of bounded size and their running counts."""
    held = {r.shard: r.n for r in placed.groupBy("shard").agg(F.count(F.lit(1)).alias("n")).collect()}
    buckets = _numbers([max(1, -(-held.get(s, 0) // NUMBERED)) for s in range(max(held, default=0) + 1)])
    own = placed.withColumn("bucket", F.pmod(F.xxhash64("tie", "twin"), F.get(buckets, F.col("shard"))))
    counts = own.groupBy("shard", "bucket").agg(F.count(F.lit(1)).alias("n"))
    before = Window.partitionBy("shard").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select("shard", "bucket", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("skip"))
    inside = Window.partitionBy("shard", "bucket").orderBy("tie", "doc_id", "size", "text_crc32", "twin")
    ranked = own.withColumn("rank", F.row_number().over(inside))
    return ranked.join(offsets, ["shard", "bucket"]).withColumn("slot", F.col("skip") + F.col("rank") - 1).drop("skip", "rank", "bucket")


def shard_documents(df: DataFrame, shards: int = 0, target_bytes: int = 0, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, size, text_crc32, shard, slot; give the number of shards, or the bytes that a shard should reach."""
    meta = stage(metadata(df, id_col, text_col), "meta")
    if not shards:
        shards = max(1, round((meta.agg(F.sum("size")).first()[0] or 0) / target_bytes))
    return numbered(assign(meta, shards)).select("doc_id", "size", "text_crc32", "shard", F.col("slot").cast("long").alias("slot"))
