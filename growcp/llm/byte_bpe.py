"""Byte-level BPE encoding and decoding through a piece model that is serialised from a rank file.

The rank file's byte strings become pieces of a sentence-piece BPE model: every byte is written as one
printable character, a piece's score is its negative rank, and normalisation is the identity, so merging by
best score is merging by lowest rank. Pre-tokens are cut by the tokenizer's pattern, mapped and encoded;
ids are decoded by mapping each piece's characters back to bytes.

Defined results: a null text is the empty text (no ids, no bytes); null ids and repeated rows pass through
row by row; an empty table gives an empty table; other columns are not read.
"""

from __future__ import annotations

import base64
import hashlib
import re

import numpy as np
from growcp import _tokenizer_assets
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql.types import BinaryType, BooleanType, LongType, StructField, StructType

from growcp.llm.arrow_rows import Memo, map_texts, remembers

#: Distinct space-led words whose ids a worker keeps; beyond it the cache starts anew.
CACHE_WORDS = 160_000
#: Unicode white space, as Rust's regular expressions have it (fixed values).
WHITE = "\\t\\n\\x0b\\x0c\\r \\x85\\xa0\\u1680\\u2000-\\u200a\\u2028\\u2029\\u202f\\u205f\\u3000"
_WORDS = re.compile(f" ?[^{WHITE}]+|[{WHITE}]+(?![^{WHITE}])|[{WHITE}]+")
_OPEN: dict[str, "ByteBpe"] = {}


def byte_alphabet() -> list[str]:
    """A printable character for each byte: itself where Latin-1 has one, else the next from U+0100 on."""
    own = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    spare = iter(range(0x100, 0x200))
    return [chr(b if b in own else next(spare)) for b in range(256)]


def read_ranks(path: str) -> list[bytes]:
    """Byte strings of a rank file in the order of their ranks, which must run from 0 without gaps."""
    with open(path, "rb") as f:
        ranked = {int(rank): base64.b64decode(token) for token, rank in map(bytes.split, filter(bytes.strip, f))}
    if set(ranked) != set(range(len(ranked))):
        raise ValueError(f"ranks in {path} have gaps")
    return [ranked[i] for i in range(len(ranked))]


def piece_model(tokens: list[bytes]) -> bytes:
    """The serialised piece model: id = rank, score = -rank, one unknown piece after the last rank."""
    from sentencepiece import sentencepiece_model_pb2 as pb

    letters = byte_alphabet()
    model = pb.ModelProto()
    for rank, token in enumerate(tokens):
        model.pieces.add(piece="".join(letters[b] for b in token), score=float(-rank), type=pb.ModelProto.SentencePiece.NORMAL)
    model.pieces.add(piece="<unk>", score=float(-len(tokens)), type=pb.ModelProto.SentencePiece.UNKNOWN)
    spec, norm = model.trainer_spec, model.normalizer_spec
    spec.model_type, spec.vocab_size = pb.TrainerSpec.BPE, len(tokens) + 1
    spec.unk_id, spec.bos_id, spec.eos_id, spec.pad_id = len(tokens), -1, -1, -1
    norm.name = "identity"
    norm.add_dummy_prefix = norm.remove_extra_whitespaces = norm.escape_whitespaces = False
    return model.SerializeToString()


class ByteBpe:
    """Encoder and decoder of one piece model; a worker holds one per model."""

    def __init__(self, model: bytes, pattern: str):
        import regex
        import sentencepiece

        self.pieces = sentencepiece.SentencePieceProcessor(model_proto=model)
        self.split = regex.compile(pattern).findall
        self.words = _WORDS.findall if pattern == _tokenizer_assets.PATTERN else self.split
        self.letters = {b: c for b, c in enumerate(byte_alphabet())}
        back = {ord(c): b for b, c in self.letters.items()}
        size = self.pieces.get_piece_size() - 1
        texts = [self.pieces.id_to_piece(i) for i in range(size)]
        self.whole = {t: i for i, t in enumerate(texts)}
        self.bytes_of = [t.translate(back).encode("latin-1") for t in texts]
        self.known = Memo(self._encode_word, CACHE_WORDS)

    @classmethod
    def opened(cls, model: bytes, pattern: str) -> "ByteBpe":
        key = hashlib.blake2b(model + pattern.encode(), digest_size=16).hexdigest()
        if key not in _OPEN:
            _OPEN[key] = cls(model, pattern)
            remembers(cls.__module__, _OPEN.clear)
        return _OPEN[key]

    def _encode_word(self, word: str) -> bytes:
        ids: list[int] = []
        for pre in self.split(word):
            mapped = pre.encode().decode("latin-1").translate(self.letters)
            one = self.whole.get(mapped)
            if one is not None:
                ids.append(one)
            else:
                ids += self.pieces.encode(mapped)
        return np.array(ids, dtype="<u4").tobytes()

    def encode(self, text: str) -> bytes:
        """Ids of ``text`` as little-endian unsigned 32-bit integers.

        The public pattern never joins a white-space run's end (but for one space) with what stands before it, so
        words led by at most one space are encoded apart and remembered; of another pattern, each match.
        """
        return b"".join(map(self.known.__getitem__, self.words(text)))

    def decode(self, ids: bytes) -> bytes:
        return b"".join(map(self.bytes_of.__getitem__, np.frombuffer(ids, dtype="<u4").tolist()))


def transcode(df: DataFrame, ranks_path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text", back: bool = True) -> DataFrame:
    """Encode every text and decode its ids: id, n_tokens, ids (binary, as ``ByteBpe.encode``) and, if ``back``,
    decoded (binary) and exact: whether that is the text.

    The model (a few MB, the size of the vocabulary) is built on the driver and broadcast.
    """
    spark = df.sparkSession
    model = spark.sparkContext.broadcast(piece_model(read_ranks(ranks_path)))

    def make():
        bpe = ByteBpe.opened(model.value, pattern)

        def each(ids, texts):
            whole = [t or "" for t in texts.to_pylist()]
            codes = [bpe.encode(t) if t else b"" for t in whole]
            out = ids, [len(c) // 4 for c in codes], codes
            if not back:
                return out
            decoded = [bpe.decode(c) for c in codes]
            return *out, decoded, [d == t.encode() for d, t in zip(decoded, whole)]

        return each

    fields = [df.schema[id_col], StructField("n_tokens", LongType()), StructField("ids", BinaryType())]
    schema = StructType([*fields, StructField("decoded", BinaryType()), StructField("exact", BooleanType())] if back else fields)
    return map_texts(df, id_col, text_col, make, schema)


def decode(df: DataFrame, ranks_path: str, pattern: str, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """Bytes of stored ids: id, decoded (binary); null ids give empty bytes."""
    from pyspark.sql import functions as F

    spark = df.sparkSession
    model = spark.sparkContext.broadcast(piece_model(read_ranks(ranks_path)))
    schema = StructType([df.schema[id_col], StructField("decoded", BinaryType())])

    def run(batches):
        bpe = ByteBpe.opened(model.value, pattern)
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([bpe.decode(x or b"") for x in b.column(1).to_pylist()], type=pa.binary())], names=[id_col, "decoded"])

    return df.select(F.col(id_col), F.col(ids_col)).mapInArrow(run, schema)
