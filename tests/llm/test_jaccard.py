import random
import re

import numpy as np
import pytest

from growcp.llm import components, entries, jaccard_join, joins

SF = "/root/testdata/sf0.01"


def sets_of(t):
    ws = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    return {tuple(ws[i : i + 5]) for i in range(len(ws) - 4)} if len(ws) >= 5 else ({tuple(ws)} if ws else set())


def brute(rows):
    """doc_id -> (size, component), comparing all sets that share a shingle."""
    sets = [(d, sets_of(t)) for d, t in rows]
    where, root = {}, list(range(len(sets)))

    def find(i):
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i

    for i, (_, s) in enumerate(sets):
        from collections import Counter

        shared = Counter(j for x in s for j in where.get(x, ()))
        for j, n in shared.items():
            if 100 * n >= 75 * (len(s) + len(sets[j][1]) - n):
                root[find(i)] = find(j)
        for x in s:
            where.setdefault(x, []).append(i)
    low = {}
    for i, (d, _) in enumerate(sets):
        r = find(i)
        low[r] = min(low.get(r, d), d)
    return sorted((d, len(s), low[find(i)]) for i, (d, s) in enumerate(sets))


def family(rng, n, base_len, edits):
    base = [f"W{rng.randrange(10**6)}" for _ in range(base_len)]
    out = []
    for _ in range(n):
        ws = list(base)
        for _ in range(rng.randrange(edits + 1)):
            ws[rng.randrange(len(ws))] = f"v{rng.randrange(10**6)}"
        out.append(" ".join(ws))
    return out


@pytest.mark.parametrize("one_task", [1_000_000, 0])
def test_components_of_chains_and_stars(spark, monkeypatch, one_task):
    monkeypatch.setattr(components, "ONE_TASK", one_task)
    rng = random.Random(2)
    links = [(i, i + 1) for i in range(200)] + [(1000, 1000 + i) for i in range(1, 300)] + [(5, 5), (7, 6)]
    rng.shuffle(links)
    got = {r.node: r.root for r in components.components(spark.createDataFrame(links, "a long, b long")).collect()}
    assert all(got[i] == 0 for i in range(201)) and all(got[1000 + i] == 1000 for i in range(300))
    assert components.components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_local_join_is_exact():
    rng = random.Random(4)
    texts = [t for _ in range(8) for t in family(rng, 25, 60, 4)] + ["one two", "one two", "a b c d e"]
    sets = [np.array(sorted(hash(x) % (1 << 63) for x in sets_of(t)), dtype=np.uint64) for t in texts]
    label = jaccard_join.joined(sets)
    want = brute(list(enumerate(texts)))
    mine = {}
    for i, x in enumerate(label):
        mine.setdefault(x, []).append(i)
    assert sorted(map(tuple, mine.values())) == sorted(tuple(d for d, _, c in want if c == r) for r in {c for _, _, c in want})


@pytest.mark.parametrize("block, hot", [(1024, 1 << 20), (8, 1 << 20), (1024, 3), (8, 3)])
def test_join_equals_brute_force(spark, monkeypatch, block, hot):
    monkeypatch.setattr(jaccard_join, "HOT_POSTINGS", hot)
    monkeypatch.setattr(jaccard_join, "GROUPS", 512 if hot > 3 else 7)
    monkeypatch.setattr(joins, "HOT_ROWS", 256 if hot > 3 else 2)
    for name in ("LARGE", "BLOCK", "ACROSS"):
        monkeypatch.setattr(jaccard_join, name, block)
    monkeypatch.setattr(components, "ONE_TASK", 1_000_000 if block > 100 else 50)
    rng = random.Random(9)
    texts = [None, "", " \n", "A b", "a B", "x " * 3000, "same words here now again and again"] * 2
    texts += family(rng, 60, 40, 3) + family(rng, 40, 40, 6) + [t for _ in range(10) for t in family(rng, 6, 80, 5)]
    rows = list(enumerate(texts))
    df = spark.createDataFrame([(d, t, "c", 1) for d, t in rows], "doc_id long, text string, k string, n int").repartition(5)
    got = sorted(map(tuple, jaccard_join.jaccard_components(df).collect()))
    assert got == brute(rows)


def test_query_equals_brute_force(spark):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{SF}/documents.parquet").collect()]
    assert sorted(map(tuple, entries.op10_jaccard_join(spark, SF).collect())) == brute(rows)


def test_empty_and_null_ids(spark):
    empty = spark.createDataFrame([], "doc_id long, text string")
    assert jaccard_join.jaccard_components(empty).count() == 0
    odd = spark.createDataFrame([(None, "a b c d e f"), (4, "a b c d e f"), (4, "a b c d e f"), (None, None)], "doc_id long, text string")
    assert sorted(map(str, map(tuple, jaccard_join.jaccard_components(odd).collect()))) == sorted(map(str, [(None, 2, 4), (4, 2, 4), (4, 2, 4), (None, 0, None)]))


def test_texts_without_an_id_link_others(spark):
    ws = [f"w{i}" for i in range(100)]
    far = lambda k: " ".join(ws[k : k + 60])
    left, bridge, right, lone = far(0), far(7), far(14), "n o t h i n g else"
    assert not any(brute([(1, left), (2, right)])[i][2] != i + 1 for i in range(2))
    rows = [(5, left), (None, bridge), (None, bridge), (9, right), (None, lone), (None, far(39)), (12, far(38))]
    got = jaccard_join.jaccard_components(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sorted((r.doc_id or 0, r.n_shingles, r.component_id or 0) for r in got) == [(0, 4, 0), (0, 56, 5), (0, 56, 5), (0, 56, 12), (5, 56, 5), (9, 56, 5), (12, 56, 12)]


def test_a_shingle_in_a_third_of_all_texts(spark, monkeypatch):
    """A passage that a third of the texts end with, alone or as most of a text: links are those of brute force."""
    monkeypatch.setattr(jaccard_join, "HOT_POSTINGS", 10)
    monkeypatch.setattr(jaccard_join, "LARGE", 32)
    rng = random.Random(12)
    passage = " ".join(f"p{i}" for i in range(30))
    own = lambda n: " ".join(f"w{rng.randrange(10**6)}" for _ in range(n))
    texts = [f"{own(rng.randrange(3, 12))} {passage}" for _ in range(150)] + [own(40) for _ in range(300)] + [passage] * 40 + [f"{passage} {own(1)}" for _ in range(30)]
    rng.shuffle(texts)
    rows = list(enumerate(texts))
    got = sorted(map(tuple, jaccard_join.jaccard_components(spark.createDataFrame(rows, "doc_id long, text string").repartition(6)).collect()))
    assert got == brute(rows)


def test_split_lists_chain_across_parts(spark):
    spreads = jaccard_join._spreads(0)
    assert spreads[0] == 1 and spreads[255] == np.ceil((2.0 ** (255 / 8) - 1) / jaccard_join.HOT_POSTINGS)
    assert jaccard_join._spreads(1 << 60)[255] == 1  # counters that all shingles share say nothing of one


def test_heap_merge_equals_counting():
    rng = random.Random(3)
    for _ in range(200):
        lists = [sorted(rng.sample(range(40), rng.randrange(1, 20))) for _ in range(rng.randrange(1, 12))]
        weight, need = [rng.randrange(1, 4) for _ in lists], rng.randrange(1, 9)
        docs = [x for one in lists for x in one]
        end = np.cumsum([len(one) for one in lists]).tolist()
        begin = [b - len(one) for b, one in zip(end, lists)]
        want = {d: n for d in range(40) if (n := sum(w for one, w in zip(lists, weight) if d in one)) >= need}
        found, got = jaccard_join._merged(docs, begin, end, weight, need)
        assert dict(zip(found.tolist(), got.tolist())) == want


def test_linked_sets_send_an_equal_part():
    """Of sets that link, however they differ, some part is sent by both."""
    rng = np.random.default_rng(3)
    for trial in range(3000):
        size = int(rng.integers(2, 60)) if trial % 2 else int(np.exp(rng.uniform(1, 8)))
        pool = rng.permutation(np.unique(rng.integers(0, 1 << 63, 2 * size).astype(np.uint64) << np.uint64(1)))
        gone = int(rng.integers(0, size // 4 + 1))
        come = int(rng.integers(0, max(1, (size - gone) * 4 // 3 - size + 1)))
        one, two = np.sort(pool[:size]), np.sort(pool[gone : size + come])
        if gone + come == 0 or 100 * (size - gone) < 75 * (size + come):
            continue
        hashes, ends = np.concatenate([one, two]), np.array([0, len(one), len(one) + len(two)])
        level = (hashes >> np.uint64(61)).astype(np.uint8)
        sent = (set(), set())
        for role in jaccard_join._roles(np.diff(ends)):
            sign, who, _ = jaccard_join._signed(hashes, ends, level, role)
            for i in (0, 1):
                sent[i].update(sign[who == i].tolist())
        assert sent[0] & sent[1], (len(one), len(two))


def test_texts_that_share_one_shingle_in_a_crowded_table_do_not_meet(spark, monkeypatch):
    """With as few counters as a large table leaves, a shingle in common does not chain texts into one cluster."""
    rng = random.Random(21)
    phrases = [" ".join(f"c{rng.randrange(10**6)}" for _ in range(5)) for _ in range(400)]
    texts = [" ".join(rng.choice(phrases) if k % 75 == 0 else f"w{rng.randrange(10**7)}" for k in range(300)) for _ in range(600)]
    texts += [t + " more" for t in texts[:5]]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(4)
    level = np.full(jaccard_join.COUNTERS, 60, dtype=np.uint8)
    with jaccard_join.runtime_setting(spark, "spark.sql.execution.arrow.maxRecordsPerBatch", "1000"):
        met = jaccard_join._chained(df.select("text"), level, 250_000, 0).groupBy("root").count().agg({"count": "max"}).first()[0]
    assert met < 200
    rows = list(enumerate(texts))
    assert sorted(map(tuple, jaccard_join.jaccard_components(df).collect())) == brute(rows)


def test_a_group_that_meets_in_many_tasks_is_told_about_once(spark, monkeypatch):
    """Near copies meet in nearly every task; the links that tasks tell do not grow with their number."""
    rng = random.Random(31)
    texts = family(rng, 400, 120, 3)
    told = []
    whole = jaccard_join.components
    monkeypatch.setattr(jaccard_join, "components", lambda links: told.append(links.count()) or whole(links))
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(4)
    level = np.full(jaccard_join.COUNTERS, 60, dtype=np.uint8)
    with jaccard_join.runtime_setting(spark, "spark.sql.shuffle.partitions", "40"):
        found = jaccard_join._chained(df.select("text"), level, 40_000, 0)
        assert found.count() == len(set(texts))
    assert max(told) < 10 * len(set(texts))


def test_waves_send_each_posting_once():
    import pyarrow as pa
    from types import SimpleNamespace

    rng = random.Random(6)
    texts = [t for n in (3, 9, 40, 300, 2000) for t in family(rng, 4, n, 3)]
    batch = pa.RecordBatch.from_arrays([pa.array(texts), pa.array([7] * len(texts))], names=["text", "cluster"])
    level = SimpleNamespace(value=np.full(jaccard_join.COUNTERS, 60, dtype=np.uint8).tobytes())

    def sent(again, *waves):
        out = []
        for b in jaccard_join._postings(level, np.ones(256, np.int32), 16, again, *waves)([batch]):
            for part, posts in zip(b.column(0).to_pylist(), b.column(3).to_pylist()):
                out += [(part, *p) for p in np.frombuffer(posts, dtype=jaccard_join._POSTING).tolist()]
        return out

    for again, scans in ((0, jaccard_join.SCANS), (1, jaccard_join.SCANS_AGAIN)):
        got, after = [], None
        for waves in scans:
            mine = sent(again, waves, after)
            assert {part // 16 for part, *_ in mine} <= set(range(len(waves)))
            got += [(part % 16, *rest) for part, *rest in mine]
            after = waves[-1]
        assert sorted(got) == sorted(sent(again))


def test_links_folded_a_few_at_a_time():
    import pyarrow as pa

    rng = random.Random(8)
    links = [(i, i + 1) for i in range(100)] + [(500, 500 + i) for i in range(1, 60)]
    rng.shuffle(links)
    batches = [pa.RecordBatch.from_arrays([pa.array(x) for x in zip(*links[i : i + 7])], names=["a", "b"]) for i in range(0, len(links), 7)]
    for most in (0, 10, 1000):
        (out,) = components._stars(iter(batches), most)
        assert dict(zip(*(c.to_pylist() for c in out.columns))) == {**dict.fromkeys(range(101), 0), **dict.fromkeys(range(500, 560), 500)}
    assert not list(components._stars(iter([]), 10))


def test_staging_leaves_no_shuffle_files(spark):
    import time

    files = spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().getAllFiles
    shuffles = lambda: files().mkString("|").count("/shuffle_")  # noqa: E731  one call, as files come and go
    before = shuffles()
    jaccard_join.stage(spark.range(1000).repartition(3, "id"), "few")
    until = time.time() + 20
    while shuffles() > before and time.time() < until:
        time.sleep(0.2)
    assert shuffles() <= before
