"""Quality rules: a decision list learnt by sequential covering, applied as one conditional expression.

Statistics of a text are DataFrame expressions. From labelled documents a list of rules is learnt: a rule is a
conjunction of thresholds on statistics, grown condition by condition by information gain on one part of the
labelled rows, pruned on the other, and kept only if it stays precise; the documents that it covers leave, and
the next rule is learnt from the rest. The list becomes ``CASE WHEN .. THEN rule ..`` over the statistics.

Defined results: a null or wordless text has no words and fails the base rules; rows with a null label teach
nothing; an id is labelled bad if one of its labels is; without labels there are no learnt rules; repeated rows are judged alike, each; an empty table gives
an empty table; other columns are not read.
"""

from __future__ import annotations

from dataclasses import dataclass
from math import log2

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from growcp.llm.columns import chars_of, let, words

#: Labelled documents that rules are learnt from, about; also the most label rows that are sent to tasks.
FIT_ROWS = 8_000
SYMBOLS = "#*$%&|<>"
FEATURES = ("word_length", "symbol_share", "dup_line_share", "repeat_share", "upper_share", "exclaim_share", "distinct_share")


@dataclass(frozen=True)
class Condition:
    feature: str
    above: bool
    threshold: float

    def holds(self, table: dict[str, np.ndarray]) -> np.ndarray:
        x = table[self.feature]
        return x >= self.threshold if self.above else x <= self.threshold

    def column(self) -> Column:
        return F.col(self.feature) >= self.threshold if self.above else F.col(self.feature) <= self.threshold


def _repeat_words(ws: Column) -> Column:
    """Words inside three-word windows that occur twice or more: windows as hashes, equal ones brought together by sorting."""

    def of(h: Column) -> Column:
        def covered(pairs: Column) -> Column:
            same = lambda x, i: F.coalesce(F.get(pairs, i - 1)["h"] == x["h"], F.lit(False)) | F.coalesce(F.get(pairs, i + 1)["h"] == x["h"], F.lit(False))
            starts = F.sort_array(F.transform(F.filter(pairs, same), lambda x: x["i"]))
            zero = F.struct(F.lit(0).alias("n"), F.lit(0).alias("end"))
            step = lambda acc, p: F.struct((acc["n"] + p + 3 - F.greatest(p, acc["end"])).alias("n"), (p + 3).alias("end"))
            return F.aggregate(starts, zero, step, lambda acc: acc["n"])

        heavy = let(F.sort_array(F.transform(h, lambda x, i: F.struct(x.alias("h"), i.alias("i")))), covered)
        return F.when(F.size(F.array_distinct(h)) == F.size(h), F.lit(0)).otherwise(heavy)

    windows = F.transform(F.sequence(F.lit(2), F.size(ws) - 1), lambda i: F.xxhash64(F.get(ws, i - 2), F.get(ws, i - 1), F.get(ws, i)))
    return F.when(F.size(ws) < 4, F.lit(0)).otherwise(let(windows, of))


def statistics(df: DataFrame, text_col: str = "text", keep: list[Column] | None = None) -> DataFrame:
    """``keep`` plus n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words (long) and the shares in ``FEATURES``."""
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    lines = F.filter(F.split(text, "\n", -1), lambda x: x.rlike("[^\\x20\\x09-\\x0D]"))

    def counts(ws: Column) -> Column:
        return F.struct(
            F.size(ws).cast("long").alias("n_words"),
            F.length(F.array_join(ws, "")).cast("long").alias("word_chars"),
            _repeat_words(ws).cast("long").alias("n_repeat_words"),
            F.size(F.array_distinct(ws)).cast("long").alias("n_distinct"),
        )

    line = let(lines, lambda x: F.struct(F.size(x).cast("long").alias("n"), (F.size(x) - F.size(F.array_distinct(x))).cast("long").alias("dup")))
    raw = df.select(
        *(keep or []),
        let(words(text), counts).alias("w"),
        line.alias("l"),
        chars_of(text, SYMBOLS).cast("long").alias("n_symbols"),
        chars_of(text, "\\p{Lu}").alias("n_upper"),
        chars_of(text, "!").alias("n_exclaim"),
    )
    share = lambda a, b: a / F.greatest(b, F.lit(1))
    names = raw.columns[: -5]
    return raw.select(
        *names,
        "w.n_words", "w.word_chars", "n_symbols", F.col("l.dup").alias("n_dup_lines"), "w.n_repeat_words",
        share(F.col("w.word_chars"), F.col("w.n_words")).alias("word_length"),
        share(F.col("n_symbols"), F.col("w.word_chars")).alias("symbol_share"),
        share(F.col("l.dup"), F.col("l.n")).alias("dup_line_share"),
        share(F.col("w.n_repeat_words"), F.col("w.n_words")).alias("repeat_share"),
        share(F.col("n_upper"), F.col("w.word_chars")).alias("upper_share"),
        share(F.col("n_exclaim"), F.col("w.word_chars")).alias("exclaim_share"),
        share(F.col("w.n_distinct"), F.col("w.n_words")).alias("distinct_share"),
    )


def _grow(table, bad, rows, cuts, most: int = 3) -> list[Condition]:
    rule: list[Condition] = []
    inside = rows.copy()
    while len(rule) < most and (inside & ~bad).any():
        p0, n0 = (inside & bad).sum(), (inside & ~bad).sum()
        best, gain = None, 0.0
        for name, values in cuts.items():
            for v in values:
                for above in (True, False):
                    c = Condition(name, above, v)
                    got = inside & c.holds(table)
                    p, n = (got & bad).sum(), (got & ~bad).sum()
                    if p and (g := p * (log2(p / (p + n)) - log2(p0 / (p0 + n0)))) > gain:
                        best, gain = c, g
        if best is None:
            break
        rule.append(best)
        inside &= best.holds(table)
    return rule


def _covers(rule, table, rows):
    got = rows.copy()
    for c in rule:
        got &= c.holds(table)
    return got


def learn(table: dict[str, np.ndarray], bad: np.ndarray, fold: np.ndarray, precision: float = 0.97, most_rules: int = 12, least: int = 4) -> list[list[Condition]]:
    """Ordered rules that tell bad rows; ``fold`` is True for the rows that grow rules, the others prune them."""
    rules: list[list[Condition]] = []
    rows = np.ones(len(bad), dtype=bool)
    while len(rules) < most_rules and (rows & bad & fold).sum() >= least:
        here = rows & fold
        cuts = {f: np.unique(np.concatenate([np.quantile(x[here], np.linspace(0, 1, 33)), np.quantile(x[here & bad], np.linspace(0, 1, 17))])).tolist() for f, x in table.items()}
        rule = _grow(table, bad, here, cuts)
        test = rows & ~fold
        worth = lambda r: ((p := (g := _covers(r, table, test))[bad].sum()) - (n := g[~bad].sum())) / max(p + n, 1)
        while len(rule) > 1 and worth(rule[:-1]) >= worth(rule):
            rule = rule[:-1]
        got = _covers(rule, table, rows) if rule else np.zeros_like(rows)
        hit = (got & bad).sum()
        if not rule or hit < least or hit < precision * got.sum():
            break
        rules.append(rule)
        rows &= ~got
    return rules


def fit(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality") -> list[list[Condition]]:
    """Rules from about ``FIT_ROWS`` labelled documents, chosen by a hash of their ids; the bound holds for the broadcast too.

    Where more rows share ids than that, those that come first in the order of the hash are taken, so reruns agree.
    """
    known = labels.where(F.col(label_col).isNotNull() & F.col(id_col).isNotNull()).groupBy(F.col(id_col).alias("label_id")).agg(F.max(F.col(label_col) == 0).alias("bad"))
    order = lambda *salt: F.xxhash64("label_id", *salt)
    share = int((1 << 20) * min(1.0, FIT_ROWS / max(known.count(), 1)))
    chosen = known.where(F.pmod(order(), F.lit(1 << 20)) < share).orderBy(order(), "label_id").limit(2 * FIT_ROWS)
    rows = docs.select(F.col(id_col).alias("label_id"), F.col(text_col).alias("body")).join(F.broadcast(chosen), "label_id")
    own = statistics(rows, "body", [F.col("bad"), (F.pmod(order(F.lit(1)), F.lit(3)) > 0).alias("fold"), F.col("label_id")]).select("bad", "fold", "label_id", *FEATURES)
    got = own.orderBy(order(), "label_id", *FEATURES).limit(8 * FIT_ROWS).collect()
    if not got:
        return []
    got.sort(key=lambda r: tuple(r))
    table = {f: np.array([r[f] for r in got], dtype=float) for f in FEATURES}
    return learn(table, np.array([r.bad for r in got]), np.array([r.fold for r in got]))


def verdict(rules: list[list[Condition]]) -> Column:
    """Number of the first rule that holds, from 1; 0 if none does."""
    out = F.lit(0)
    for k in reversed(range(len(rules))):
        cond = rules[k][0].column()
        for c in rules[k][1:]:
            cond &= c.column()
        out = F.when(cond, F.lit(k + 1)).otherwise(out)
    return out


def base_failed() -> Column:
    return (F.col("n_words") < 50) | (F.col("n_repeat_words") * 100 > F.col("n_words") * 50)


def judge(docs: DataFrame, rules: list[list[Condition]], keep: list[Column], text_col: str = "text") -> DataFrame:
    """``keep``, the statistics, base_failed, rule (the learnt rule that rejects, or 0) and kept."""
    judged = statistics(docs, text_col, keep).withColumn("base_failed", base_failed()).withColumn("rule", verdict(rules))
    return judged.withColumn("kept", ~F.col("base_failed") & (F.col("rule") == 0))
