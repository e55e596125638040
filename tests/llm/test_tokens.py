import base64
import random

from growcp import _tokenizer_assets as P
import pytest
import sentencepiece
import tiktoken

from growcp.llm import byte_bpe, entries, token_counts

SMALL = "/root/testdata/sf0.001"
ODD = ["", None, " ", "  a  b", "\n\n x\r\n", "don't we'll I'M", "日本語 テキスト", "á \U0001f600", "x" * 9000, " " * 300 + "word", "▁▁a", "<s> </s> <0x0A>", "tab\tnbsp\xa0x", "12345 ²½", "\x00\x1f"]


@pytest.fixture(scope="module")
def reference():
    with open(P.path("byte_bpe_50k.tiktoken"), "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    return tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})


def odd_frame(spark):
    return spark.createDataFrame([(i if i != 3 else None, t, "clash", 1) for i, t in enumerate(ODD)], "doc_id long, text string, ids string, n_tokens int")


def test_encoding_equals_library(spark, reference):
    rows = byte_bpe.transcode(odd_frame(spark), P.path("byte_bpe_50k.tiktoken"), P.PATTERN).collect()
    assert len(rows) == len(ODD)
    bpe = byte_bpe.ByteBpe.opened(byte_bpe.piece_model(byte_bpe.read_ranks(P.path("byte_bpe_50k.tiktoken"))), P.PATTERN)
    texts = [t or "" for t in ODD] + [r.text for r in spark.read.parquet(f"{SMALL}/documents.parquet").collect()]
    for t in texts:
        ids = bpe.encode(t)
        assert [int.from_bytes(ids[i : i + 4], "little") for i in range(0, len(ids), 4)] == reference.encode_ordinary(t)
        assert bpe.decode(ids) == t.encode()


def test_round_trip_and_empty(spark):
    path = P.path("byte_bpe_50k.tiktoken")
    coded = byte_bpe.transcode(odd_frame(spark), path, P.PATTERN)
    back = byte_bpe.decode(coded, path, P.PATTERN).collect()
    assert sorted(bytes(r.decoded) for r in back) == sorted((t or "").encode() for t in ODD)
    assert byte_bpe.transcode(odd_frame(spark).limit(0), path, P.PATTERN).count() == 0


def test_prefix_counts(spark):
    with open(P.path("piece_bpe_32k.model"), "rb") as f:
        counter = token_counts.PrefixCounter.opened(f.read())
    plain = sentencepiece.SentencePieceProcessor(model_file=P.path("piece_bpe_32k.model"))
    rng = random.Random(1)
    texts = [r.text for r in spark.read.parquet(f"{SMALL}/documents.parquet").collect()]
    texts += ["".join(rng.choice("ab  the ing\n▁é😀") for _ in range(rng.randrange(40))) for _ in range(300)]
    for t in [t or "" for t in ODD] + texts:
        changes, total = counter.changes(t)
        assert total == len(plain.encode(t)), t[:60]
        assert len(changes) == len(t)
        for cut in sorted({rng.randrange(len(t) + 1) for _ in range(6)}):
            assert token_counts.count_at(changes, cut) == len(plain.encode(t[:cut])), (t[:60], cut)


def test_count_query(spark):
    plain = sentencepiece.SentencePieceProcessor(model_file=P.path("piece_bpe_32k.model"))
    rows = entries.op7_token_counts(spark, SMALL).collect()
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{SMALL}/documents.parquet").collect()}
    assert len(rows) == len(texts)
    for r in rows:
        n = len(plain.encode(texts[r.doc_id]))
        assert (r.n_tokens, r.n_bytes, r.over_limit) == (n, len(texts[r.doc_id].encode()), n > 4096)
    counted = token_counts.prefix_counts(odd_frame(spark), P.path("piece_bpe_32k.model"))
    assert counted.count() == len(ODD)
    kept = token_counts.truncated(counted, 3).collect()
    assert len(kept) == len(ODD)


def test_query_equals_library(spark, reference):
    import hashlib
    import struct

    texts = {r.doc_id: r.text or "" for r in spark.read.parquet(f"{SMALL}/documents.parquet").collect()}
    rows = entries.op1_byte_bpe(spark, SMALL).collect()
    assert len(rows) == len(texts)
    for r in rows:
        ids = reference.encode_ordinary(texts[r.doc_id])
        assert (r.n_tokens, r.exact) == (len(ids), True)
        assert r.ids_sha256 == hashlib.sha256(struct.pack(f"<{len(ids)}I", *ids)).hexdigest()
        assert r.decoded_sha256 == hashlib.sha256(texts[r.doc_id].encode()).hexdigest()


def test_other_patterns_and_very_long_texts(spark, reference):
    model = byte_bpe.piece_model(byte_bpe.read_ranks(P.path("byte_bpe_50k.tiktoken")))
    pattern = r"\s+\w+|\S"  # joins white space, line ends too, with the word after it
    own = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=reference._mergeable_ranks, special_tokens={})
    text = " \n\n the  end\r\n of it"
    ids = byte_bpe.ByteBpe.opened(model, pattern).encode(text)
    assert [int.from_bytes(ids[i : i + 4], "little") for i in range(0, len(ids), 4)] == own.encode_ordinary(text)
    long_ = [" ".join(f"word{i % 997} né" for i in range(200_000)), "ab" * 200_000]
    docs = spark.createDataFrame([(1, long_[0]), (1, long_[0]), (2, long_[1])], "doc_id long, text string")
    got = sorted((r.doc_id, r.n_tokens, r.exact) for r in byte_bpe.transcode(docs, P.path("byte_bpe_50k.tiktoken"), P.PATTERN).select("doc_id", "n_tokens", "exact").collect())
    assert got == sorted((d, len(reference.encode_ordinary(t)), True) for d, t in ((1, long_[0]), (1, long_[0]), (2, long_[1])))
