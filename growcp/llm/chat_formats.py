"""Chat formatting by perspective rotation: every participant's view of a dialogue.

For each participant of a conversation the dialogue is rendered with that speaker as the assistant and the
others as named users, and the mask marks what the assistant says (its text and end mark). A view is whole: its
parts of ``PART_TURNS`` turns, put one after another, are the rendered dialogue, and masks count code points from the
start of the view; ``start`` is where a part begins. So a conversation of any length is never one row, and one of
at most ``PART_TURNS`` turns is one row a view. Turns get their place in the conversation from sorted blocks and
running counts; parts meet speakers by a join, so neither turns nor speakers of a conversation are gathered.

A role or text that holds the marks of a turn cannot fake one: a backslash is put inside ``<|`` and ``|>``, and one
more where backslashes stand there already, so taking one away gives back what was written. Line breaks in a role
become spaces.

Defined results: rows with a null conversation are a conversation of their own; a null turn comes first; a
null role is the speaker ``unknown``; a null text is empty; turns of equal number go by role, then text;
repeated rows stay, as turns; an empty table gives an empty table; other columns are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from growcp.session import stage

PART_TURNS = 256
#: Rows that a task puts in order.
ORDERED_ROWS = 16_384
NOBODY = "unknown"
OPEN, MIDDLE, CLOSE = "<|", "|>\n", "<|end|>\n"
ASSISTANT, USER = f"{OPEN}assistant{MIDDLE}", f"{OPEN}user name="


def _escaped(text: Column) -> Column:
    return F.regexp_replace(F.regexp_replace(text, r"<(\\*)\|", r"<$1\\|"), r"\|(\\*)>", r"|$1\\>")


def _placed(turns: DataFrame) -> DataFrame:
    """Adds place: 0, 1, .. in each conversation, in the order of turn, role, text.

    Rows are dealt out by ranges of the whole order, kept, and numbered within (range, conversation); what the
    ranges before hold of a conversation is added from their counts.
    """
    order = ["conv_id", "turn", "role", "text", "twin"]
    tied = turns.withColumn("twin", F.monotonically_increasing_id())
    rows = tied.count()
    dealt = tied.repartitionByRange(max(1, -(-rows // ORDERED_ROWS)), *order).withColumn("range", F.spark_partition_id())
    kept = stage(dealt, "ordered")
    held = kept.groupBy("conv_id", "range").agg(F.count(F.lit(1)).alias("n"))
    before = Window.partitionBy("conv_id").orderBy("range").rowsBetween(Window.unboundedPreceding, -1)
    skip = held.select(F.col("conv_id").alias("c"), F.col("range").alias("r"), F.coalesce(F.sum("n").over(before), F.lit(0)).alias("skip"))
    inside = Window.partitionBy("conv_id", "range").orderBy("turn", "role", "text", "twin")
    ranked = kept.withColumn("rank", F.row_number().over(inside) - 1)
    met = ranked.join(skip, F.col("conv_id").eqNullSafe(F.col("c")) & (F.col("range") == F.col("r")))
    part = F.expr(f"(skip + rank) div {PART_TURNS}").alias("part")
    return met.select("conv_id", part, (F.col("skip") + F.col("rank")).alias("place"), _escaped(F.regexp_replace("role", "[\\r\\n]+", " ")).alias("role"), _escaped(F.col("text")).alias("text"))


def _views(placed: DataFrame) -> DataFrame:
    """(c, p, perspective, start) of every part of every speaker's view, from the lengths of turns."""
    named = F.length(F.concat(F.lit(USER), F.col("role"), F.lit(MIDDLE))).cast("long")
    body = F.sum((F.length("text") + len(CLOSE)).cast("long"))
    own = stage(placed.groupBy("conv_id", "part", "role").agg((body + F.count(F.lit(1)) * named).alias("length"), (F.count(F.lit(1)) * (len(ASSISTANT) - named)).alias("turned")), "lengths")
    parts = own.groupBy(F.col("conv_id").alias("c"), F.col("part").alias("p")).agg(F.sum("length").alias("length"))
    speakers = own.select("conv_id", F.col("role").alias("perspective")).distinct()
    grid = speakers.join(parts, F.col("conv_id").eqNullSafe(F.col("c"))).select("c", "p", "perspective", "length")
    turned = own.select("conv_id", "part", "role", "turned")
    met = grid.join(turned, F.col("c").eqNullSafe(F.col("conv_id")) & (F.col("p") == F.col("part")) & (F.col("perspective") == F.col("role")), "left")
    before = Window.partitionBy("c", "perspective").orderBy("p").rowsBetween(Window.unboundedPreceding, -1)
    return met.select("c", "p", "perspective", F.coalesce(F.sum(F.col("length") + F.coalesce("turned", F.lit(0))).over(before), F.lit(0)).alias("start"))


def rotate(df: DataFrame, conv_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", text_col: str = "text") -> DataFrame:
    """conv_id, perspective, part, start, n_turns, rendered, mask (array of start, end in code points of the view), n_masked."""
    turns = df.select(
        F.col(conv_col).alias("conv_id"), F.col(turn_col).alias("turn"), F.coalesce(F.col(role_col).cast("string"), F.lit(NOBODY)).alias("role"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text")
    )
    placed = stage(_placed(turns), "placed")
    block = placed.groupBy("conv_id", "part").agg(F.sort_array(F.collect_list(F.struct("place", "role", "text"))).alias("turns"))
    views = block.join(_views(placed), F.col("conv_id").eqNullSafe(F.col("c")) & (F.col("part") == F.col("p")))

    head = lambda x: F.when(x["role"] == F.col("perspective"), F.lit(ASSISTANT)).otherwise(F.concat(F.lit(USER), x["role"], F.lit(MIDDLE)))
    pieces = F.transform("turns", lambda x: F.struct(head(x).alias("head"), F.concat(x["text"], F.lit(CLOSE)).alias("body"), (x["role"] == F.col("perspective")).alias("own")))
    cut = views.select("conv_id", "perspective", "part", "start", pieces.alias("pieces"))
    zero = F.struct(F.col("start").alias("at"), F.array().cast("array<struct<start:bigint,end:bigint>>").alias("mask"))

    def step(acc, x):
        start = acc["at"] + F.length(x["head"])
        end = start + F.length(x["body"])
        return F.struct(end.alias("at"), F.when(x["own"], F.array_append(acc["mask"], F.struct(start.alias("start"), end.alias("end")))).otherwise(acc["mask"]).alias("mask"))

    mask = F.aggregate("pieces", zero, step, lambda acc: acc["mask"])
    out = cut.select("conv_id", "perspective", "part", "start", F.size("pieces").alias("n_turns"), F.array_join(F.transform("pieces", lambda x: F.concat(x["head"], x["body"])), "").alias("rendered"), mask.alias("mask"))
    return out.withColumn("n_masked", F.aggregate("mask", F.lit(0).cast("long"), lambda a, m: a + m["end"] - m["start"]))
