"""Token counts at every prefix of a text, by dynamic programming over its characters.

A piece model's merges never cross the start of a space-led word, so a text is cut there. Inside a word, the
encoding of a prefix ends in the one piece that is compatible with the encoding of what stands before it: a
table over positions holds the last piece and the count, and each position looks back at most one piece
length. The counts at all prefixes answer truncation and budget questions without another encoding.

Defined results: a null text is the empty text with no tokens; repeated rows and null ids pass through; an
empty table gives an empty table; other columns are not read.
"""

from __future__ import annotations

import hashlib
import re

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import BinaryType, LongType, StructField, StructType

from growcp.llm.arrow_rows import Memo, map_texts, remembers

#: Distinct words and piece pairs that a worker remembers; beyond it the cache starts anew.
CACHE_WORDS = 500_000
CACHE_PAIRS = 1_000_000
#: Characters of a word whose table is shared, and how many such tables are remembered.
HEAD, CACHE_HEADS = 6, 100_000
_SPACE = "▁"
_CUT = re.compile(f"{_SPACE}+[^{_SPACE}]*")
_OPEN: dict[str, "PrefixCounter"] = {}


class PrefixCounter:
    """Prefix counts under one sentence-piece BPE model (identity normalisation, spaces escaped)."""

    def __init__(self, model: bytes):
        import sentencepiece
        from sentencepiece import sentencepiece_model_pb2 as pb

        proto = pb.ModelProto()
        proto.ParseFromString(model)
        norm = proto.normalizer_spec
        plain = [p.piece for p in proto.pieces if p.type == pb.ModelProto.SentencePiece.NORMAL]
        special = [p.piece for p in proto.pieces if p.type == pb.ModelProto.SentencePiece.USER_DEFINED]
        if norm.precompiled_charsmap or norm.remove_extra_whitespaces or not norm.escape_whitespaces or special or not proto.trainer_spec.byte_fallback:
            raise ValueError("the model needs identity normalisation, escaped spaces, byte fallback and no user-defined pieces")
        if any(re.search(f"[^{_SPACE}]{_SPACE}|{_SPACE}{_SPACE}[^{_SPACE}]", p) for p in plain):
            raise ValueError("a piece crosses the start of a word")
        self.prefix = _SPACE if norm.add_dummy_prefix else ""
        norm.add_dummy_prefix = False
        self.raw = sentencepiece.SentencePieceProcessor(model_proto=proto.SerializeToString())
        self.longest = max(map(len, plain))
        self.plain = set(plain)
        self.pieces = [p for p, found in zip(plain, self.raw.encode(plain, out_type=str)) if found == [p]]
        self.valid = {p: k for k, p in enumerate(self.pieces)}
        self.reach: dict[str, int] = {}
        for p in self.pieces:
            self.reach[p[-3:]] = max(len(p), self.reach.get(p[-3:], 0))
        self.pairs: dict[int, bool] = {}
        self.runs = [0, *(len(self.raw.encode(_SPACE * j)) for j in range(1, 97))]
        self.period = max(n for n in range(1, 17) if _SPACE * n in self.plain)
        if any(self.runs[j] != self.runs[j - self.period] + 1 for j in range(self.period + 1, 97)):
            raise ValueError("runs of spaces do not merge with the expected period")
        self.known = Memo(self._chunk, CACHE_WORDS // 4)
        self.spaced = Memo(lambda word: self._chunk(_SPACE + word), CACHE_WORDS)
        self.heads = Memo(self._head, CACHE_HEADS)

    @classmethod
    def opened(cls, model: bytes) -> "PrefixCounter":
        key = hashlib.blake2b(model, digest_size=16).hexdigest()
        if key not in _OPEN:
            _OPEN[key] = cls(model)
            remembers(cls.__module__, _OPEN.clear)
        return _OPEN[key]

    def _run(self, n: int) -> int:
        """Tokens of n spaces in a row."""
        if n < len(self.runs):
            return self.runs[n]
        over = -(-(n - len(self.runs) + 1) // self.period)
        return self.runs[n - over * self.period] + over

    def _fits(self, code: int) -> bool:
        """Whether two pieces (numbers in one code) stay apart when what they spell is encoded."""
        pair = [self.pieces[k] for k in divmod(code, len(self.pieces))]
        if len(self.pairs) > CACHE_PAIRS:
            self.pairs.clear()
        ok = self.pairs[code] = self.raw.encode("".join(pair), out_type=str) == pair
        return ok

    def _extend(self, word: str, counts: list[int], last: list[int], back: list[int]) -> None:
        """Fill the table on to the end of the word: per prefix its count, its last piece (-1: none, bytes) and
        where that piece starts."""
        find, pairs, reach, size = self.valid.get, self.pairs, self.reach.get, len(self.pieces)
        for end in range(len(counts), len(word) + 1):
            start = end - reach(word[end - 3 : end], 2) if end > 2 else 0
            for start in range(start if start > 0 else 0, end):
                piece = find(word[start:end])
                if piece is not None:
                    before = last[start]
                    if before >= 0:
                        code = before * size + piece
                        if not (pairs[code] if code in pairs else self._fits(code)):
                            continue
                    counts.append(counts[start] + 1)
                    last.append(piece)
                    back.append(start)
                    break
            else:
                counts.append(counts[end - 1] + len(word[end - 1].encode()))
                last.append(-1)
                back.append(end - 1)

    def _head(self, head: str) -> tuple[list[int], list[int], list[int]]:
        table = [0], [-1], [0]
        self._extend(head, *table)
        return table

    def _word(self, word: str) -> tuple[list[int], list[int]]:
        """Counts at the prefixes 0..n of a space-led word, and where the last piece of each starts. Words share
        the tables of their first characters."""
        if len(word) <= HEAD:
            counts, _, back = self._head(word)
            return counts, back
        counts, last, back = (x.copy() for x in self.heads[word[:HEAD]])
        self._extend(word, counts, last, back)
        return counts, back

    def _chunk(self, chunk: str, first: bool = False) -> bytes:
        """Changes of the count at each character of a chunk, one signed byte each."""
        word = chunk.lstrip(_SPACE)
        spaces = len(chunk) - len(word)
        if spaces == 1 and not first:
            counts = self._word(chunk)[0]
            return bytes([(b - a) & 0xFF for a, b in zip(counts, counts[1:])])
        counts = [self._run(j) for j in range(1, spaces + 1)]
        if word:
            led = (_SPACE if spaces else "") + word
            inner, back = self._word(led)
            alone = [False] * len(inner)  # whether the space is the first piece, by itself
            for end in range(1, len(inner)):
                alone[end] = alone[back[end]] if back[end] else led[:end] == _SPACE
            for c, a in zip(inner[1 + bool(spaces) :], alone[1 + bool(spaces) :]):
                counts.append(c if not spaces else c - 1 + self._run(spaces) if a else c + self._run(spaces - 1))
        if first and self.prefix:
            counts = counts[1:]
        return bytes([(b - a) & 0xFF for a, b in zip([0, *counts], counts)])

    def changes(self, text: str) -> tuple[bytes, int]:
        """Per code point of ``text`` the change of the count of the prefix ending there; the whole count."""
        if not text:
            return b"", 0
        if self.prefix and text[0] != " " and "  " not in text and _SPACE not in text:
            first, *rest = text.split(" ")
            found = self._chunk(_SPACE + first, True) + b"".join(map(self.spaced.__getitem__, rest))
            return found, int(np.frombuffer(found, dtype=np.int8).sum(dtype=np.int64))
        normal = self.prefix + text.replace(" ", _SPACE)
        head = "" if normal[0] == _SPACE else re.match(f"[^{_SPACE}]*", normal)[0]
        chunks = _CUT.findall(normal, len(head))
        start = self._chunk(head) if head else self._chunk(chunks.pop(0), True)
        found = start + b"".join(map(self.known.__getitem__, chunks))
        return found, int(np.frombuffer(found, dtype=np.int8).sum(dtype=np.int64))


def prefix_counts(df: DataFrame, model_path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, n_bytes (UTF-8), n_tokens, prefix_changes (binary: per code point a signed byte, summing to the
    count of the prefix that ends there)."""
    with open(model_path, "rb") as f:
        model = df.sparkSession.sparkContext.broadcast(f.read())

    def make():
        counter = PrefixCounter.opened(model.value)

        def each(ids, texts):
            found = [counter.changes(t) if t else (b"", 0) for t in texts.to_pylist()]
            n_bytes = pc.fill_null(pc.binary_length(texts), 0).cast(pa.int64())
            return ids, n_bytes, [n for _, n in found], [x for x, _ in found]

        return each

    schema = StructType([df.schema[id_col], StructField("n_bytes", LongType()), StructField("n_tokens", LongType()), StructField("prefix_changes", BinaryType())])
    return map_texts(df, id_col, text_col, make, schema)


def count_at(changes: bytes, length: int) -> int:
    """Tokens of the prefix of ``length`` code points."""
    return int(np.frombuffer(changes, dtype=np.int8)[:length].astype(np.int64).sum())


def longest_prefix(changes: bytes, budget: int) -> int:
    """Code points of the longest prefix that has at most ``budget`` tokens."""
    within = np.flatnonzero(np.cumsum(np.frombuffer(changes, dtype=np.int8).astype(np.int64)) <= budget)
    return int(within[-1]) + 1 if len(within) else 0


def truncated(df: DataFrame, budget: int, id_col: str = "doc_id") -> DataFrame:
    """id, keep_chars: code points of the longest prefix within the budget, from stored prefix counts."""
    schema = StructType([df.schema[id_col], StructField("keep_chars", LongType())])

    def run(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([longest_prefix(x or b"", budget) for x in b.column(1).to_pylist()], type=pa.int64())], names=[id_col, "keep_chars"])

    return df.select(id_col, "prefix_changes").mapInArrow(run, schema)


def over(limit: int) -> Column:
    """Whether a text has more tokens than ``limit``."""
    return F.col("n_tokens") > limit
