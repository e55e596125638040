"""Near-duplicate embeddings by Euclidean p-stable hashing with exact cosine checks.

Vectors of equal label are normalised and projected on Gaussian directions; each projection, shifted and cut
into cells of width ``WIDTH``, gives an integer, and ``k`` integers a bucket in each of several tables. In a
bucket all cosines are computed in double precision. A pair counts in the first table where it meets, so link
counts need no list of pairs: tasks return counts per vector and links along components.

``k`` grows with the logarithm of the number of vectors of a label, which keeps what a bucket holds by chance
near ``OCCUPANCY``, and the number of tables follows from ``RECALL``, the chance to meet at the threshold
itself. A bucket beyond ``BLOCK`` vectors is cut into chunks, and pairs of chunks go to tasks. Equal vectors
are one, with a multiplicity.

Defined results: rows whose vector is null, zero or holds null or non-finite numbers, and rows with a null
label or a null id, link with nothing and stand alone; rows of equal id, label and vector count as separate
vectors; ids are whole numbers, labels of another type stand by their 64-bit hash; vectors of different length never link; an empty table gives an empty table; other columns are not read.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ByteType, IntegerType, LongType, ShortType

from growcp.llm.arrow_rows import trimmed
from growcp.llm.components import components, merge_labels
from growcp.llm.joins import spread_join
from growcp.session import ship_package, stage

THRESHOLD = 0.93
WIDTH, OCCUPANCY, RECALL = 1.0, 32, 0.995
BLOCK, TASK_BYTES = 512, 16 << 20
#: Cut buckets that are sent to every task; more are joined by shuffle.
BROADCAST_BUCKETS = 200_000


def meet_chance(distance: float) -> float:
    """Chance that two vectors so far apart share a cell of one projection."""
    r = WIDTH / distance
    below = 0.5 * math.erfc(r / math.sqrt(2))
    return 1 - 2 * below - 2 / (math.sqrt(2 * math.pi) * r) * (1 - math.exp(-r * r / 2))


def plan(most_of_label: int, threshold: float = THRESHOLD) -> tuple[int, int]:
    """Projections in a bucket, and tables."""
    near, far = meet_chance(math.sqrt(2 - 2 * threshold)), meet_chance(math.sqrt(2))
    k = max(3, math.ceil(math.log(max(most_of_label, 2) / OCCUPANCY) / -math.log(far)))
    return k, max(1, math.ceil(math.log(1 - RECALL) / math.log(1 - near**k)))


def _matrix(column: pa.Array) -> np.ndarray:
    flat = column.flatten().to_numpy(zero_copy_only=False).astype(np.float64)
    return flat.reshape(len(column), -1)


def _signatures(vectors: np.ndarray, k: int, tables: int, seed: int) -> np.ndarray:
    """32-bit bucket numbers, one row a vector, one column a table."""
    rng = np.random.default_rng(seed)
    lines = rng.standard_normal((vectors.shape[1], tables * k))
    shift = rng.random(tables * k) * WIDTH
    mixer = rng.integers(1, 1 << 62, size=(tables, k), dtype=np.uint64) | np.uint64(1)
    unit = vectors / np.linalg.norm(vectors, axis=1, keepdims=True)
    cells = np.floor((unit @ lines + shift) / WIDTH).astype(np.int64).view(np.uint64).reshape(len(vectors), tables, k)
    with np.errstate(over="ignore"):
        return ((cells * mixer).sum(axis=2) >> np.uint64(32)).astype(np.uint32)


def _bucket_rows(k: int, tables: int, seed: int, whole: bool):
    def run(batches):
        for batch in batches:
            for start in range(0, batch.num_rows, 2000):
                b = batch.slice(start, 2000)
                sizes = np.array([len(v) for v in b.column(3)])
                for dim in np.unique(sizes):
                    part = b.filter(pa.array(sizes == dim))
                    m = _matrix(part.column(3))
                    sig = _signatures(m, k, tables, seed)
                    n = len(m)
                    t = pa.array(np.repeat(np.arange(tables, dtype=np.int32), n))
                    bucket = pa.array(sig.T.astype(np.int64).ravel())
                    label = pa.concat_arrays([part.column(2)] * tables)
                    if not whole:
                        yield pa.RecordBatch.from_arrays([label, t, bucket], names=["label", "t", "bucket"])
                        continue
                    blob = [r.tobytes() for r in m.astype(np.float32 if (m.astype(np.float32) == m).all() else np.float64)]
                    signs = [r.tobytes() for r in sig]
                    yield pa.RecordBatch.from_arrays(
                        [label, t, bucket, pa.concat_arrays([part.column(0)] * tables), pa.concat_arrays([part.column(1)] * tables), pa.array(blob * tables, pa.binary()), pa.array([int(dim)] * (n * tables), pa.int32()), pa.array(signs * tables, pa.binary())],
                        names=["label", "t", "bucket", "rep", "mult", "vector", "dim", "signs"],
                    )

    return run


def _compare(threshold: float):
    def run(batches):
        held = [b for b in batches if b.num_rows]
        if not held:
            return
        table = pa.Table.from_batches(held)
        group = np.stack([table.column(c).to_numpy().astype(np.int64) for c in ("label", "t", "bucket", "a", "b")])
        chunk, rep, mult = (table.column(c).to_numpy() for c in ("chunk", "rep", "mult"))
        dim = table.column("dim").to_numpy()
        order = np.lexsort((rep, *group[::-1]))
        cut = np.flatnonzero(np.r_[True, (np.diff(group[:, order], axis=1) != 0).any(axis=0), True])
        vectors, signs = table.column("vector").to_pylist(), table.column("signs").to_pylist()
        links: dict[int, int] = {}
        left, right = [], []
        for s, e in zip(cut[:-1], cut[1:]):
            if e - s < 2:
                continue
            idx = order[s:e]
            t, a, b = (int(group[i, idx[0]]) for i in (1, 3, 4))
            for d in np.unique(dim[idx]):
                own = idx[dim[idx] == d]
                m = np.stack([np.frombuffer(vectors[i], dtype=np.float32 if len(vectors[i]) == 4 * d else np.float64).astype(np.float64) for i in own])
                norm = np.sqrt((m * m).sum(axis=1))
                close = (m @ m.T) / (norm[:, None] * norm[None, :]) >= threshold
                close &= np.triu(np.ones(close.shape, dtype=bool), 1)
                if a != b:
                    close &= chunk[own][:, None] != chunk[own][None, :]
                i, j = np.nonzero(close)
                if not len(i):
                    continue
                left.append(rep[own[i]])
                right.append(rep[own[j]])
                sig = np.stack([np.frombuffer(signs[x], dtype=np.uint32) for x in own])[:, :t]
                if t:
                    new = np.ones(len(i), dtype=bool)
                    for at in range(0, len(i), 100_000):
                        new[at : at + 100_000] = ~(sig[i[at : at + 100_000]] == sig[j[at : at + 100_000]]).any(axis=1)
                    i, j = i[new], j[new]
                n = np.bincount(i, weights=mult[own[j]], minlength=len(own)) + np.bincount(j, weights=mult[own[i]], minlength=len(own))
                for x in np.flatnonzero(n):
                    links[rep[own[x]]] = links.get(rep[own[x]], 0) + int(n[x])
        if not left:
            return
        a, b = np.concatenate(left), np.concatenate(right)
        keys, index = np.unique(np.concatenate([a, b]), return_inverse=True)
        root = keys[merge_labels(len(keys), index[: len(a)], index[len(a) :])]
        yield pa.RecordBatch.from_arrays([pa.array(keys), pa.array(root), pa.array([links.get(x, 0) for x in keys.tolist()], pa.int64())], names=["a", "b", "n"])

    return run


def near_duplicates(df: DataFrame, threshold: float = THRESHOLD, seed: int = 11, id_col: str = "vec_id", vector_col: str = "embedding", label_col: str = "label") -> DataFrame:
    """vec_id, n_links, component_id, kept: direct links to other vectors; smallest id reachable; whether it is its own."""
    spark = df.sparkSession
    ship_package(spark)
    whole = isinstance(df.schema[label_col].dataType, ByteType | ShortType | IntegerType | LongType)
    label = F.col(label_col).cast("long") if whole else F.when(F.col(label_col).isNotNull(), F.xxhash64(F.col(label_col)))
    rows = df.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vector_col).cast("array<double>").alias("v"), label.alias("label"))
    finite = F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    usable = F.coalesce(F.col("vec_id").isNotNull() & F.col("label").isNotNull() & F.col("v").isNotNull() & finite & F.exists("v", lambda x: x != 0), F.lit(False))
    keyed = rows.select("vec_id", "label", "v", usable.alias("usable"), F.xxhash64("label", "v").alias("h1"), F.xxhash64(F.lit(5), "v", "label").alias("h2"))
    classes = stage(
        keyed.where("usable").groupBy("h1", "h2").agg(F.min("vec_id").alias("rep"), F.count(F.lit(1)).alias("mult"), F.first("label").alias("label"), F.first("v").alias("v")), "classes"
    )
    most = classes.groupBy("label").count().agg(F.max("count")).first()[0] or 0
    k, tables = plan(most, threshold)
    source = classes.select(F.col("h1").alias("rep"), "mult", "label", "v")
    light = source.mapInArrow(trimmed(_bucket_rows(k, tables, seed, False)), "label long, t int, bucket long")
    cut = stage(light.groupBy("label", "t", "bucket").count().where(F.col("count") > BLOCK).select("label", "t", "bucket", F.ceil(F.col("count") / BLOCK).cast("int").alias("chunks")), "cut")
    n_cut = cut.count()
    full = source.mapInArrow(trimmed(_bucket_rows(k, tables, seed, True)), "label long, t int, bucket long, rep long, mult long, vector binary, dim int, signs binary")
    met = full.join(F.broadcast(cut) if n_cut <= BROADCAST_BUCKETS else cut, ["label", "t", "bucket"], "left").withColumn("chunks", F.coalesce("chunks", F.lit(1)))
    met = met.withColumn("chunk", F.pmod(F.xxhash64("rep"), "chunks").cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("chunks") - 1)))
    dealt = met.select("label", "t", "bucket", F.least("chunk", "other").alias("a"), F.greatest("chunk", "other").alias("b"), "chunk", "rep", "mult", "vector", "dim", "signs")
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), classes.count() * tables * 500 // TASK_BYTES)
    found = stage(dealt.repartition(parts, "label", "t", "bucket", "a", "b").mapInArrow(trimmed(_compare(threshold)), "a long, b long, n long"), "found")
    degree = found.groupBy(F.col("a").alias("h1")).agg(F.sum("n").alias("n"))
    roots = components(found.select("a", "b"))
    total = classes.agg(F.coalesce(F.sum("mult"), F.lit(0))).first()[0]
    named = classes.select("h1", "h2", "rep", "mult").join(degree, "h1", "left").join(roots.withColumnRenamed("node", "h1"), "h1", "left")
    named = stage(named.select("h1", "h2", "rep", "mult", "root", (F.coalesce("n", F.lit(0)) + F.col("mult") - 1).alias("n_links")), "named")
    low = stage(named.where("root is not null").groupBy("root").agg(F.min("rep").alias("low"), F.count(F.lit(1)).alias("members")), "low")
    met = spread_join(named.where("root is not null"), low, "root", "members", total).select("h1", "h2", "mult", "n_links", F.col("low").alias("component_id"))
    final = met.unionByName(named.where("root is null").select("h1", "h2", "mult", "n_links", F.col("rep").alias("component_id")))
    final = stage(final.select(F.struct("h1", "h2").alias("class"), "mult", "n_links", "component_id"), "final")
    own = keyed.where("usable").select("vec_id", F.struct("h1", "h2").alias("class"))
    linked = spread_join(own, final, "class", "mult", total).select("vec_id", "n_links", "component_id")
    alone = keyed.where("not usable").select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    return linked.unionByName(alone).withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(True)))
