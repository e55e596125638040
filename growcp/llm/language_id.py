"""Language identification: scripts narrow the candidates, word scores and a Viterbi path label the spans.

A word's letters name its script; languages that are not written in it are out. The others are scored by
hashed character n-grams under naive Bayes. Over a text's words the best path of languages is found, where a
change costs ``SWITCH``; so a foreign word alone does not break a span, and a foreign passage does. The text's
language is the one whose spans hold most letters.

Defined results: a null text, or one without a letter, is ``und`` with score 0 and no spans; rows with null
text or language teach nothing; with nothing learnt every text is ``und``; repeated rows are labelled alike,
each; an empty table gives an empty table; other columns are not read.
"""

from __future__ import annotations

import hashlib
import math
import pickle
import re
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, DoubleType, IntegerType, StringType, StructField, StructType

from growcp.llm import arrow_rows
from growcp.session import ship_package

#: Labelled texts of one language that are learnt from, about; chosen by a hash of their ids.
FIT_TEXTS = 3_000
BUCKETS, GRAMS = 1 << 16, (1, 2, 3, 4)
SMOOTH, FLOOR, SWITCH = 0.5, -6.0, 8.0
#: Score of a word for a language that is not written in its script, lower than two changes of language.
OUT = -64.0
#: Share of a language's letters from which a script counts as one of its own.
OWN_SCRIPT = 0.005
CACHE_WORDS = 500_000
UNKNOWN = "und"
#: First and last code points of scripts (fixed values).
SCRIPTS = {
    "latin": ((0x41, 0x5A), (0x61, 0x7A), (0xAA, 0xAA), (0xBA, 0xBA), (0xC0, 0x24F), (0x1E00, 0x1EFF)),
    "greek": ((0x370, 0x3FF), (0x1F00, 0x1FFF)),
    "cyrillic": ((0x400, 0x52F),),
    "armenian": ((0x531, 0x58F),),
    "hebrew": ((0x590, 0x5FF),),
    "arabic": ((0x600, 0x6FF), (0x750, 0x77F)),
    "devanagari": ((0x900, 0x97F),),
    "bengali": ((0x980, 0x9FF),),
    "tamil": ((0xB80, 0xBFF),),
    "thai": ((0xE00, 0xE7F),),
    "georgian": ((0x10A0, 0x10FF),),
    "hangul": ((0x1100, 0x11FF), (0xAC00, 0xD7AF)),
    "kana": ((0x3040, 0x30FF),),
    "han": ((0x3400, 0x4DBF), (0x4E00, 0x9FFF)),
}
_LETTERS = re.compile(r"[^\W\d_]+")
_RANGES = sorted((lo, hi, k) for k, name in enumerate(SCRIPTS) for lo, hi in SCRIPTS[name])
_OPEN: dict[str, "Labeller"] = {}


def script_of(word: str) -> int:
    """Number of the script of the word's first letter that has one; one past the last for none."""
    if "a" <= word[0] <= "z":
        return 0
    for c in map(ord, word):
        for lo, hi, k in _RANGES:
            if lo <= c <= hi:
                return k
    return len(SCRIPTS)


def grams_of(words: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Hashed byte n-grams of words with their ends marked by spaces, for all words at once: (bucket, word number)."""
    data = np.frombuffer((" " + " ".join(words) + " ").lower().encode(), dtype=np.uint8)
    space = data == 32
    owner = np.cumsum(space) - 1
    wide = data.astype(np.uint64)
    buckets, owners = [], []
    for n in GRAMS:
        count = len(data) - n + 1
        if count < 1:
            continue
        code = np.full(count, n, dtype=np.uint64)
        apart = ~space[:count] if n == 1 else np.ones(count, dtype=bool)
        for k in range(n):
            code = (code << np.uint64(8)) | wide[k : k + count]
            if 0 < k < n - 1:
                apart &= ~space[k : k + count]
        at = np.flatnonzero(apart)
        buckets.append(((code[at] * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(48)).astype(np.int64) % BUCKETS)
        owners.append(owner[at])
    return np.concatenate(buckets), np.concatenate(owners)


def _count(langs: list[str]):
    def run(batches):
        grams = np.zeros((len(langs), BUCKETS), dtype=np.int64)
        scripts = np.zeros((len(langs), len(SCRIPTS) + 1), dtype=np.int64)
        number = {name: k for k, name in enumerate(langs)}
        for batch in batches:
            for lang, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                words = _LETTERS.findall(text)
                if words:
                    grams[number[lang]] += np.bincount(grams_of(words)[0], minlength=BUCKETS)
                    for word in words:
                        scripts[number[lang], script_of(word)] += len(word)
        full = np.flatnonzero(grams.any(axis=1))
        packed = [zlib.compress(np.concatenate([grams[k], scripts[k]]).tobytes(), 1) for k in full]
        yield pa.RecordBatch.from_arrays([pa.array(full, pa.int32()), pa.array(packed, pa.binary())], names=["lang", "counts"])

    return run


def _sum(batches):
    sums: dict[int, np.ndarray] = {}
    for b in batches:
        for k, c in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
            sums[k] = sums.get(k, 0) + np.frombuffer(zlib.decompress(c), dtype=np.int64)
    for k, x in sums.items():
        yield pa.RecordBatch.from_arrays([pa.array([k], pa.int32()), pa.array([zlib.compress(x.tobytes(), 1)], pa.binary())], names=["lang", "counts"])


def fit(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> dict:
    """Languages, n-gram log-probabilities and scripts; a table of fixed size for each language."""
    spark = df.sparkSession
    ship_package(spark)
    rows = df.where(F.col(text_col).isNotNull() & F.col(lang_col).isNotNull()).select(F.col(id_col).alias("i"), F.col(lang_col).cast("string").alias("l"), F.col(text_col).cast("string").alias("t"))
    held = {r.l: r.n for r in rows.groupBy("l").agg(F.count(F.lit(1)).alias("n")).collect()}
    langs = sorted(held)
    if not langs:
        return {"langs": []}
    chance = F.create_map(*(x for k in langs for x in (F.lit(k), F.lit(int((1 << 20) * min(1.0, FIT_TEXTS / held[k]))))))
    chosen = rows.where(F.pmod(F.xxhash64("i"), F.lit(1 << 20)) < F.element_at(chance, F.col("l"))).select("l", "t")
    form = "lang int, counts binary"
    tables = np.zeros((len(langs), BUCKETS + len(SCRIPTS) + 1))
    for r in chosen.mapInArrow(_count(langs), form).repartition(len(langs), "lang").mapInArrow(_sum, form).collect():
        tables[r.lang] = np.frombuffer(zlib.decompress(r.counts), dtype=np.int64)
    grams, scripts = tables[:, :BUCKETS] + SMOOTH, tables[:, BUCKETS:]
    own = scripts >= OWN_SCRIPT * np.maximum(scripts.sum(axis=1, keepdims=True), 1)
    return {"langs": langs, "logp": np.log(grams / grams.sum(axis=1, keepdims=True)).astype(np.float32), "own": own}


class Labeller:
    """Word scores and paths of one learnt model."""

    def __init__(self, model: dict):
        self.langs, self.logp, self.own = model["langs"], model.get("logp"), model.get("own")
        self.scores: dict[str, bytes] = {}

    def learn_words(self, words: list[list[str]]) -> None:
        """Put the score of each new word (log-probability of each language given the word) into ``scores``."""
        fresh = {w for own in words for w in own if w not in self.scores}
        if not fresh:
            return
        if len(self.scores) + len(fresh) > CACHE_WORDS:
            self.scores.clear()
            fresh = set().union(*words)
        new = list(fresh)
        bucket, owner = grams_of(new)
        s = np.stack([np.bincount(owner, weights=row[bucket], minlength=len(new)) for row in self.logp], axis=1) * (2 / len(GRAMS))
        able = self.own[:, [script_of(w) for w in new]].T  # words in a script of no language tell nothing
        s = np.where(able.any(axis=1, keepdims=True), np.where(able, s, -np.inf), 0.0)
        s -= s.max(axis=1, keepdims=True)
        s -= np.log(np.exp(s).sum(axis=1, keepdims=True))
        s = np.where(able | ~able.any(axis=1, keepdims=True), np.maximum(s, FLOOR), OUT)
        data, width = s.astype(np.float32).tobytes(), 4 * len(self.langs)
        self.scores.update((w, data[i * width : (i + 1) * width]) for i, w in enumerate(new))

    def path_of(self, words: list[list[str]]) -> np.ndarray:
        """Language number of each word, texts one after another.

        A text keeps one language k throughout if no run of words gains ``SWITCH`` by any others over k, as each
        departure costs that at least; the path is searched for in the other texts.
        """
        self.learn_words(words)
        states = len(self.langs)
        out, hard, at = [], [], 0
        for i, own in enumerate(words):
            s = np.frombuffer(b"".join(map(self.scores.__getitem__, own)), dtype=np.float32).reshape(len(own), states)
            if len(own) and states > 1:
                k = int(s.sum(axis=0).argmax())
                gain = np.delete(s, k, axis=1).max(axis=1) - s[:, k]
                run = np.concatenate([[0.0], np.cumsum(gain, dtype=np.float64)])
                if (run - np.minimum.accumulate(run)).max() >= SWITCH:
                    hard.append((i, at))
                out.append(np.full(len(own), k))
            else:
                out.append(np.zeros(len(own), dtype=np.int64))
            at += len(own)
        path = np.concatenate(out) if out else np.zeros(0, dtype=np.int64)
        if hard:
            found, start = self.paths([words[i] for i, _ in hard]), 0
            for i, at in hard:
                path[at : at + len(words[i])] = found[start : start + len(words[i])]
                start += len(words[i])
        return path

    def paths(self, words: list[list[str]]) -> np.ndarray:
        """Language number of each word, texts one after another: Viterbi over all texts at once, a step a word.

        A change of language costs the same whichever it is, so the best predecessor is the language itself or
        the best of all less that cost.
        """
        size = np.array([len(w) for w in words], dtype=np.int64)
        order = np.argsort(-size, kind="stable")
        start = (np.cumsum(size) - size)[order]
        count, states = int(size.sum()), len(self.langs)
        scores = np.frombuffer(b"".join(b"".join(map(self.scores.__getitem__, w)) for w in words), dtype=np.float32).reshape(count, states)
        steps = size[order]
        live = np.searchsorted(-steps, -np.arange(int(steps[0]) if len(steps) else 0), side="left")
        moved = np.zeros((count, states), dtype=bool)
        best = np.zeros(count, dtype=np.uint8 if states < 256 else np.uint16)
        value = np.zeros((len(words), states), dtype=np.float64)
        for t, n in enumerate(live.tolist()):
            at = start[:n] + t
            v = value[:n]
            top = v.argmax(axis=1)
            most = v[np.arange(n), top] - SWITCH
            best[at] = top
            moved[at] = v < most[:, None]
            value[:n] = np.maximum(v, most[:, None]) + scores[at]
        path = np.zeros(count, dtype=np.int64)
        state = np.zeros(len(words), dtype=np.int64)
        ends = value.argmax(axis=1)
        for t in range(len(live) - 1, -1, -1):
            n = live[t]
            at = start[:n] + t
            last = steps[:n] == t + 1
            state[:n] = np.where(last, ends[:n], state[:n])
            path[at] = state[:n]
            state[:n] = np.where(moved[at, state[:n]], best[at], state[:n])
        return path

    def label(self, texts: list[str]) -> tuple[list, list, list]:
        """Language, score and spans (start, end, lang) of each text; positions in code points."""
        words = [_LETTERS.findall(t) for t in texts]
        if not self.langs:
            return [UNKNOWN] * len(texts), [0.0] * len(texts), [[]] * len(texts)
        path = self.path_of(words)
        names, shares, spans, at = [], [], [], 0
        for text, own in zip(texts, words):
            here = path[at : at + len(own)]
            at += len(own)
            if not own:
                names.append(UNKNOWN)
                shares.append(0.0)
                spans.append([])
                continue
            letters = np.bincount(here, weights=np.fromiter(map(len, own), dtype=float, count=len(own)), minlength=len(self.langs))
            k = int(letters.argmax())
            names.append(self.langs[k])
            shares.append(float(letters[k] / letters.sum()))
            turns = np.flatnonzero(np.diff(here)) + 1
            if not len(turns):
                spans.append([(0, len(text), self.langs[k])])
                continue
            begins = [m.start() for m in _LETTERS.finditer(text)]
            edges = [0, *(begins[i] for i in turns.tolist()), len(text)]
            spans.append([(a, b, self.langs[int(here[i])]) for a, b, i in zip(edges, edges[1:], [0, *turns.tolist()])])
        return names, shares, spans


def identify(df: DataFrame, model: dict, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, lang_pred, score (share of letters in spans of that language), spans."""
    shared = df.sparkSession.sparkContext.broadcast(model)
    key = hashlib.blake2b(pickle.dumps(model), digest_size=16).hexdigest()

    def make():
        if key not in _OPEN:
            _OPEN.clear()
            _OPEN[key] = Labeller(shared.value)
            arrow_rows.remembers(Labeller.__module__, _OPEN.clear)
        labeller = _OPEN[key]

        def each(ids, texts):
            names, shares, spans = labeller.label([t or "" for t in texts.to_pylist()])
            return ids, names, shares, [[{"start": a, "end": b, "lang": x} for a, b, x in s] for s in spans]

        return each

    span = StructType([StructField("start", IntegerType()), StructField("end", IntegerType()), StructField("lang", StringType())])
    schema = StructType([df.schema[id_col], StructField("lang_pred", StringType()), StructField("score", DoubleType()), StructField("spans", ArrayType(span))])
    return arrow_rows.map_texts(df, id_col, text_col, make, schema, 12 << 20)
