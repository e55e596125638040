"""Mixing sources to target weights by pivotal dependent rounding.

Each source gets a target of words and so a rate of copies for its documents. A document takes the whole part
of the rate for certain; the fractions are rounded together: two documents meet, words move from one to the
other, at random but fair to both, until one of the two fractions is 0 or 1, and the sum of words stays as it
was. Every bucket of a source is worked through like this and leaves at most one open fraction; open fractions
of buckets meet in a tree until a source has one, which is rounded alone. A source's words thus differ from
its target by less than one document.

Random numbers are hashes of a seed, the row and, among rows of equal id, size and source, its number, so reruns
agree and such rows, however many, are dealt to all buckets. Their numbers come from their count: they are not
brought together. The driver holds a row a source. Defined results: a null text has size 0; a null source is a
source of its own, the last; rows of size 0 are rounded alone and take no words; repeated rows are separate
documents; an empty table gives an empty table; other columns are not read.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from growcp.llm.columns import WORD
from growcp.session import ship_package, stage

WEIGHTS = (5.0, 2.0, 1.0)
#: Rows of a bucket, and buckets that meet in a node of the tree.
BUCKET_ROWS, FAN_IN = 2048, 256
CEILING = 3.0
#: Repeated rows that are numbered at a time.
REPEATED = 65_536
#: Sources whose rates are sent to every task; more are joined by shuffle.
BROADCAST_SOURCES = 100_000


def targets(sizes: dict, weights=WEIGHTS, share: float = 1.0, ceiling: float = CEILING) -> dict:
    """Words for each source: shares by weight, none above ``ceiling`` times its size, the rest reshared."""
    order = sorted((s for s in sizes if s is not None)) + [s for s in sizes if s is None]
    weight = {s: weights[i % len(weights)] for i, s in enumerate(order)}
    left, total, found = set(order), share * sum(sizes.values()), {}
    while left:
        unit = (total - sum(found.values())) / sum(weight[s] for s in left)
        full = {s for s in left if unit * weight[s] > ceiling * sizes[s]}
        if not full:
            return found | {s: unit * weight[s] for s in left}
        found |= {s: ceiling * sizes[s] for s in full}
        left -= full
    return found


def _uniform(seed: np.ndarray, salt: int) -> np.ndarray:
    """Numbers in [0, 1) from 64-bit hashes."""
    x = seed.astype(np.uint64) ^ np.uint64((salt * 0x9E3779B97F4A7C15) % (1 << 64))
    for shift, factor in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
        x = (x ^ (x >> np.uint64(shift))) * np.uint64(factor)
    return (x ^ (x >> np.uint64(31))) / 2.0**64


def pivot(size: np.ndarray, part: np.ndarray, draw: np.ndarray) -> np.ndarray:
    """Fractions after the pivotal walk over rows in order: all 0 or 1 but for one at most."""
    part = part.copy()
    held = -1
    for i in range(len(part)):
        if not 0.0 < part[i] < 1.0:
            continue
        if held < 0:
            held = i
            continue
        a, b = held, i
        up = min((1.0 - part[a]) * size[a], part[b] * size[b])
        down = min(part[a] * size[a], (1.0 - part[b]) * size[b])
        if draw[i] * (up + down) < down:
            a_full = (1.0 - part[a]) * size[a] <= part[b] * size[b]
            if a_full:
                part[a], part[b] = 1.0, part[b] - up / size[b]
            else:
                part[a], part[b] = part[a] + up / size[a], 0.0
        else:
            a_empty = part[a] * size[a] <= (1.0 - part[b]) * size[b]
            if a_empty:
                part[a], part[b] = 0.0, part[b] + down / size[b]
            else:
                part[a], part[b] = part[a] - down / size[a], 1.0
        part[[a, b]] = [p if 1e-12 < p < 1 - 1e-12 else round(p) for p in part[[a, b]]]
        held = a if 0.0 < part[a] < 1.0 else b if 0.0 < part[b] < 1.0 else -1
    return part


def _settler(salt: int, last: bool):
    def settle(rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values(["seed", "size"], kind="stable").reset_index(drop=True)
        size, part = rows["size"].to_numpy(float), rows["part"].to_numpy(float)
        draw = _uniform(rows["seed"].to_numpy(), salt)
        alone = size <= 0
        part = np.where(alone, (draw < part).astype(float), part)
        part = pivot(size, part, draw)
        if last:
            part = np.where((part > 0) & (part < 1), (_uniform(rows["seed"].to_numpy(), salt + 1) < part).astype(float), part)
        return rows.assign(part=part)

    return settle


def _numbered(rows: DataFrame) -> DataFrame:
    """``rows`` with the number ``nth`` of each among equal ones, from 0: each distinct row once for its count."""
    counted = rows.groupBy(*rows.columns).agg(F.count(F.lit(1)).alias("rows"))
    last = F.col("rows") - 1
    runs = counted.select(*rows.columns, "rows", F.explode(F.sequence(F.lit(0), F.floor(last / REPEATED))).alias("run"))
    nth = F.sequence(F.col("run") * REPEATED, F.least(last, F.col("run") * REPEATED + REPEATED - 1))
    return runs.select(*rows.columns, F.explode(nth).alias("nth"))


def mix(df: DataFrame, weights=WEIGHTS, share: float = 1.0, seed: int = 7, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """doc_id, source, size, source_size, target, copies (long): how often the mix takes each document."""
    spark = df.sparkSession
    ship_package(spark)
    size = F.coalesce(F.regexp_count(F.col(text_col).cast("string"), F.lit(WORD)), F.lit(0)).cast("long")
    docs = stage(_numbered(df.select(F.col(id_col).alias("doc_id"), F.col(source_col).cast("string").alias("source"), size.alias("size"))), "sizes")
    counts = docs.groupBy("source").agg(F.sum("size").alias("words"), F.count(F.lit(1)).alias("docs")).collect()
    sizes = {r.source: r.words for r in counts}
    goal = targets(sizes, weights, share)
    rows = [(r.source, r.words, float(goal[r.source]), goal[r.source] / r.words if r.words else 0.0, -(-r.docs // BUCKET_ROWS)) for r in counts]
    rates = spark.createDataFrame(rows, "source string, source_size long, target double, rate double, buckets long").withColumnRenamed("source", "own")
    rates = F.broadcast(rates) if len(rows) <= BROADCAST_SOURCES else rates
    mixed = F.xxhash64(F.lit(seed), F.col("doc_id"), F.col("size"), F.col("source"), F.col("nth"))
    whole = F.floor(F.col("rate") + 1e-12)
    open_ = docs.join(rates, docs["source"].eqNullSafe(rates["own"])).select(
        "doc_id", "source", "size", "source_size", "target", whole.cast("long").alias("whole"),
        F.greatest(F.lit(0.0), F.col("rate") - whole).alias("part"), mixed.alias("seed"), F.pmod(F.shiftrightunsigned(mixed, 20), "buckets").alias("bucket"), "buckets",
    )
    most, settled, level = max((r[4] for r in rows), default=1), [], 0
    fraction = (F.col("part") > 0) & (F.col("part") < 1)
    while True:
        last = most <= 1
        salt = 1000 * (level + 1) + seed
        done = stage(open_.groupBy("source", "bucket").applyInPandas(_settler(salt, last), open_.schema), f"level{level}")
        settled.append(done.where(~fraction))
        if last:
            break
        open_ = done.where(fraction).withColumn("bucket", F.floor(F.col("bucket") / FAN_IN).cast("long"))
        most, level = -(-most // FAN_IN), level + 1
    out = settled[0]
    for more in settled[1:]:
        out = out.unionByName(more)
    return out.select("doc_id", "source", "size", "source_size", "target", (F.col("whole") + F.col("part").cast("long")).alias("copies"))
