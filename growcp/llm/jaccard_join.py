"""Exact n-gram Jaccard join by T-occurrence search over inverted lists (divide and skip).

Two texts link when their shingle sets have a Jaccard similarity of 0.75 or more. Texts of one set form a
class, and classes are joined:

1. one pass over the texts gives each its set size and class key, and counts hashed shingles in a table of
   fixed size, which only orders shingles from rare to common;
2. the range of hashes is cut into parts, of two shingles or so each, as many for all sets of like sizes. Linked
   sets differ in fewer parts than there are, so they have equal ones among as many of each as may differ and one
   more, chosen in an order that holds for all: parts of several shingles first, then those with the rarest one.
   These go, packed, to the task of their content. Classes that meet there, with sizes that allow a link, are
   chained into clusters: every link lies inside a cluster, and texts that share a shingle by chance do not meet.
   Lists are worked through in waves, a few a text first; a task is told what the waves before have chained and
   tells only what joins clusters, so a group whose texts meet in many tasks is not told by each of them;
3. the texts of clusters are read again and brought together, and each block is joined exactly: the query's
   shortest inverted lists are merged by a heap that skips what cannot reach the threshold, the longest, as many
   as their length makes worth it, are probed by binary search for the candidates that remain, and those that
   reach the overlap link. Classes that are connected already are not compared. Large clusters are first joined in
   random blocks, twice; what then lies outside a cluster's largest component is joined with all blocks. Before
   that, large clusters are clustered anew by themselves, with other parts and a table that counts only their
   shingles, which takes apart what met by chance.

Nothing is dropped or capped. Postings are dealt by as many groups as their bytes ask for. The list of a part whose
shingles very many texts hold (told from the table of counters) is split by class, each piece is chained by
itself and leaves one class of each size, and what is left is chained in a tree, so a task holds at most
``HOT_POSTINGS`` of a list, about, or one class of each size from ``FAN_IN`` parts. Copies of a text are one class, and
the rows of a class that has very many are not brought together. What grows faster than the input: the members of a
large cluster outside its largest component are compared with all its members, so texts that share most of
their rare shingles without linking cost the product of the two.

Defined results: null or wordless texts have size 0 and stand alone; rows with a null id link through their
text, but have no name to give to a component; repeated rows are equal texts; an empty table gives an empty
table; other columns are not read. Ids are whole numbers.
"""

from __future__ import annotations

import heapq
import zlib
from bisect import bisect_left
from functools import partial

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc  # noqa: F401  loads pa.compute
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from growcp.llm.arrow_rows import slices, trimmed
from growcp.llm.components import components, merge_labels
from growcp.llm.joins import spread_join
from growcp.llm.shingle_sets import mix, set_keys, shingle_sets
from growcp.session import drop_staged, runtime_setting, ship_package, stage

#: A link needs 100 * intersection >= SHARE * union.
SHARE = 75
#: Hashed counters of shingles (fixed, whatever the input), and counters in a row of the table.
COUNTER_BITS = 23
COUNTERS, STRIP = 1 << COUNTER_BITS, 1 << 18
#: Shingles gathered before they are counted at once.
COUNTED = 1 << 20
#: Largest size of each group of sizes: what links with a set of one group lies in it or in a group beside it.
TOPS = [1]
while TOPS[-1] < 1 << 31:
    TOPS.append(max(TOPS[-1] + 1, 100 * TOPS[-1] // SHARE))
TOPS = np.array(TOPS, dtype=np.int64)
#: Shingles a part at the top of two groups of sizes; sizes up to which every shingle is a part; parts then.
PART, ALL_APART, EVERY = 2.4, 64, 1 << 32
#: Scans of the texts, each with the waves of lists that it sends: up to so many lists of a text of most shingles in its
#: family of sizes, about, and at least that share of all lists; and those by which large clusters are clustered anew.
SCANS = (((2, 0.0), (8, 0.0)), ((8, 0.5),), ((8, 1.0),))
SCANS_AGAIN = (((2, 0.0), (8, 0.0)), ((8, 1.0),))
#: Classes whose clusters tasks are told (16 bytes each); the links of others may be told by several tasks.
TOLD = 1 << 21
#: Postings of a task that are packed together.
PACKED = 1 << 19
#: Groups of postings that travel together, at least, and groups a task.
GROUPS, GROUPS_A_TASK = 512, 8
#: Bytes of packed postings that a task should get; postings of a shingle beyond which its list is split.
POSTING_BYTES, HOT_POSTINGS = 16 << 20, 1 << 20
#: Parts of a split list that are chained together a level of the tree.
FAN_IN = 32
#: A cluster with more classes or shingles is large and joined in random blocks of at most so many.
LARGE, LARGE_SHINGLES = 512, 1 << 19
BLOCK, BLOCK_SHINGLES = 128, 1 << 18
#: Classes of a block where blocks are joined with each other; shingles of blocks that are joined at a time.
ACROSS, JOINED = 512, 1 << 20
#: Bytes of text whose shingles are hashed at once, which takes some sixty times that.
SLICE = 1_000_000
#: Texts in an Arrow batch, of which executor and worker hold a few.
ARROW_ROWS = 1000
#: Classes next to the query in size that it is compared with first; each further window is so many times as wide.
WINDOW, WIDER = 16, 16
#: Weight of a binary probe against the merging of a list's entry, which sets how many lists are long.
PROBE_WEIGHT = 0.0085
#: Times that large clusters are clustered anew among themselves, with counters of their own.
REFINED = 2
#: Rows (of three longs) up to which the members of clusters are broadcast to the scan of texts.
BROADCAST_ROWS = 400_000
_CHAINED = "a long, b long, part long, salt int, spread int, posts binary"
_DRAW = 0xA0761D6478BD642F
_POSTING = np.dtype([("t", "<u4"), ("k", "<i8"), ("n", "<u4")])


def least_overlap(sizes):
    """Smallest intersection that links two sets whose sizes sum to ``sizes``."""
    return -(-SHARE * sizes // (100 + SHARE))


def _texts(df: DataFrame, id_col: str, text_col: str) -> DataFrame:
    text = F.col(text_col).cast("string")
    own = df.select(F.col(id_col).cast("long").alias("doc_id"), text.alias("text"), F.xxhash64(text).alias("text_hash"))
    return own.withColumn("at", F.coalesce("doc_id", "text_hash"))


def _add(counts: np.ndarray, held: list[np.ndarray]) -> None:
    at, n = np.unique(np.concatenate(held), return_counts=True)
    counts[at] += n.astype(counts.dtype)


def _measure(batches):
    """Rows (doc_id, text_hash, n, k) of texts, then rows (strip, counts) of the counters that this task has filled."""
    counts = np.zeros(COUNTERS, dtype=np.int32)
    names = ["doc_id", "text_hash", "n", "k", "strip", "counts"]
    types = [pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.binary()]
    held, waiting = [], 0
    for batch in batches:
        for part in slices(batch, 1, SLICE):
            hashes, ends = shingle_sets(part.column(1))
            n = np.diff(ends)
            held.append((hashes >> np.uint64(64 - COUNTER_BITS)).astype(np.int32))
            waiting += len(hashes)
            if waiting > COUNTED:
                _add(counts, held)
                held, waiting = [], 0
            keys = pa.array(set_keys(hashes, ends), mask=n == 0)
            none = [pa.nulls(len(n), t) for t in types[4:]]
            yield pa.RecordBatch.from_arrays([part.column(0), part.column(2), pa.array(n), keys, *none], names=names)
    if held:
        _add(counts, held)
    for s in range(COUNTERS // STRIP):
        strip = counts[s * STRIP : (s + 1) * STRIP]
        if strip.any():
            packed = zlib.compress(np.minimum(strip, 65535).astype("<u2").tobytes(), 1)
            yield pa.RecordBatch.from_arrays([pa.nulls(1, t) for t in types[:4]] + [pa.array([s], pa.int32()), pa.array([packed], pa.binary())], names=names)


def _add_strips(batches):
    sums: dict[int, np.ndarray] = {}
    for b in batches:
        for s, c in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
            got = np.frombuffer(zlib.decompress(c), dtype="<u2").astype(np.int64)
            sums[s] = sums[s] + got if s in sums else got
    for s, x in sums.items():
        level = np.minimum(255, 8 * np.log2(x + 1)).astype(np.uint8)
        yield pa.RecordBatch.from_arrays([pa.array([s], pa.int32()), pa.array([level.tobytes()], pa.binary())], names=["strip", "counts"])


def _packed(part: np.ndarray, salt: np.ndarray, spread: np.ndarray, post: np.ndarray) -> list[pa.Array]:
    """part, salt, spread and posts: postings of one group, and of one part of a split list, as one value each."""
    order = np.lexsort((spread, salt, part)) if (spread > 1).any() else np.argsort(part, kind="stable")
    part, salt, spread, post = part[order], salt[order], spread[order], post[order]
    cut = np.flatnonzero((np.diff(part) != 0) | (np.diff(salt) != 0) | (np.diff(spread) != 0)) + 1
    starts, ends = np.concatenate([[0], cut]), np.concatenate([cut, [len(part)]])
    return [pa.array(part[starts], pa.int64()), pa.array(salt[starts], pa.int32()), pa.array(spread[starts], pa.int32()), pa.array([post[a:b].tobytes() for a, b in zip(starts, ends)], pa.binary())]


def _roles(n: np.ndarray):
    """The two families of sizes that sets of ``n`` shingles take part in, each as (family, parts, most parts in which
    linked sets of it differ): as the lower of its two groups of sizes, and as the upper, which there meets the lower
    one alone. Sets that link with no other of a family differ in 0."""
    group = np.searchsorted(TOPS, n)
    for family, partner in ((group, np.minimum(TOPS[group + 1], 100 * n // SHARE)), (group - 1, TOPS[np.maximum(group - 1, 0)])):
        apart = (100 - SHARE) * (n + partner) // (100 + SHARE)
        top = TOPS[np.maximum(family, 0) + 1]
        parts = np.where(top <= ALL_APART, EVERY, np.ceil(top / PART)).astype(np.int64)
        yield family, parts, np.where((family >= 0) & (100 * partner >= SHARE * n), apart, 0)


def _signed(hashes: np.ndarray, ends: np.ndarray, level: np.ndarray, role) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(signature, set, level of its rarest shingle) of the parts that each set sends in one role; hashes ascend in a
    set, of which ``level`` has one each. A part without a shingle is sent only where a set has too few others."""
    family, parts, apart = role
    n = np.diff(ends)
    sends = (n > 0) & (apart > 0)
    taken = np.repeat(sends, n)
    h, level, who = hashes[taken], level[taken], np.repeat(np.arange(len(n)), n)[taken]
    if not len(h):
        return np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.uint8)
    part = ((h >> np.uint64(32)) * parts[who].astype(np.uint64)) >> np.uint64(32)
    starts = np.flatnonzero(np.r_[True, (who[1:] != who[:-1]) | (part[1:] != part[:-1])])
    sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(mix(h))])
    stops = np.r_[starts[1:], len(h)]
    owner, held, low = who[starts], part[starts], np.minimum.reduceat(level, starts)
    kind = family.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    sign = mix((sums[stops] - sums[starts]) ^ kind[owner])
    order = np.lexsort((sign, low, stops - starts < 2, owner))
    have = np.bincount(owner, minlength=len(n))
    at = np.arange(len(order)) - np.repeat(np.cumsum(have) - have, have)
    order = order[at <= apart[owner]]
    sign, low, chosen = sign[order], low[order], owner[order]
    for i in np.flatnonzero(sends & (have <= apart)):
        none = np.setdiff1d(np.arange(parts[i], dtype=np.uint64), held[owner == i])
        more = np.sort(mix(mix(none + np.uint64(1)) ^ mix(kind[i : i + 1])))[: apart[i] + 1 - have[i]]
        sign, low, chosen = np.r_[sign, more], np.r_[low, np.full(len(more), 255, np.uint8)], np.r_[chosen, np.full(len(more), i)]
    return sign, chosen, low


def _until(family: np.ndarray, wave: tuple[int, float]) -> np.ndarray:
    """Draws of lists below which a wave goes in families of sizes; a draw is a list's own, so it lies in one wave whole."""
    share = 4 * wave[0] / (TOPS[np.maximum(family, 0) + 1] + 4)
    return (np.maximum(np.minimum(share, 1.0), wave[1]) * 2.0**32).astype(np.uint64)


def _postings(level, spreads: np.ndarray, groups: int, again: int, waves=((0, 1.0),), after: tuple[int, float] | None = None):
    """Packed postings of the parts that each text sends, by group; if ``again``, apart by cluster, and other parts.

    ``spreads``: for each level of a counter, in how many parts the lists of its shingles are split. Of ``waves``, the
    first after the wave ``after`` has the groups 0 to ``groups`` - 1, the next one those that follow, and so on.
    """

    def run(batches):
        rank = np.frombuffer(level.value, dtype=np.uint8)
        sent: set[tuple[int, int]] = set()
        held, waiting = [], 0

        def flush():
            packed = _packed(*(np.concatenate(x) for x in zip(*held)))
            return pa.RecordBatch.from_arrays(packed, names=["part", "salt", "spread", "posts"])

        for batch in batches:
            for piece in slices(batch, 0, SLICE):
                hashes, ends = shingle_sets(piece.column(0))
                n, keys = np.diff(ends), set_keys(hashes, ends)
                clusters = piece.column(1).to_numpy() if again else np.zeros(len(n), dtype=np.int64)
                new = np.zeros(len(n), dtype=bool)
                for i in np.flatnonzero(n):
                    if (key := (int(keys[i]), int(clusters[i]))) in sent:
                        continue
                    if len(sent) < 2_000_000:
                        sent.add(key)
                    new[i] = True
                levels = rank[(hashes >> np.uint64(64 - COUNTER_BITS)).astype(np.int64)]
                if again:
                    hashes = mix(hashes ^ mix(np.array([again], dtype=np.uint64)))
                    order = np.lexsort((hashes, np.repeat(np.arange(len(n)), n)))
                    hashes, levels = hashes[order], levels[order]
                for family, parts, apart in _roles(n):
                    h, who, low = _signed(hashes, ends, levels, (family, parts, np.where(new, apart, 0)))
                    drawn = mix(h ^ np.uint64(_DRAW)) >> np.uint64(32)
                    bounds = [_until(family[who], w) for w in waves]
                    mine = drawn < bounds[-1]
                    if after is not None:
                        mine &= drawn >= _until(family[who], after)
                    step = sum((drawn >= x).astype(np.int64) for x in bounds)[mine]
                    h, who, low = h[mine], who[mine], low[mine]
                    if not len(h):
                        continue
                    spread = spreads[low]
                    salt = np.where(spread > 1, mix(keys[who].view(np.uint64)) % spread.astype(np.uint64), 0).astype(np.int64)
                    if again:
                        h = mix(h ^ mix(clusters[who].view(np.uint64)))
                    post = np.empty(len(h), dtype=_POSTING)
                    post["t"], post["k"], post["n"] = h >> np.uint64(32), keys[who], n[who]
                    held.append(((mix(h) % np.uint64(groups)).astype(np.int64) + groups * step, salt, spread, post))
                    waiting += len(h)
                if waiting > PACKED:
                    yield flush()
                    held, waiting = [], 0
        if held:
            yield flush()

    return run


def _links_of(keys: np.ndarray, label: np.ndarray) -> pa.RecordBatch:
    root = np.full(len(keys), np.iinfo(np.int64).max)
    np.minimum.at(root, label, keys)
    root = root[label]
    apart = keys != root
    return pa.RecordBatch.from_arrays([pa.array(keys[apart]), pa.array(root[apart])], names=["a", "b"])


def _chain(batches, told=None):
    """Links between classes that meet in a shingle's list next to each other in size, near enough to link, and are not
    in one cluster of those ``told``, by whose roots they go; then, of each list that other tasks hold parts of, one
    class of each size, on its way to the part that they meet in."""
    held = []
    for b in batches:
        for g, salt, spread, x in zip(*(b.column(i).to_pylist() for i in range(4))):
            p = np.frombuffer(x, dtype=_POSTING)
            held.append((p, np.full(len(p), g, dtype=np.uint64), np.full(len(p), salt), np.full(len(p), spread)))
    if not held:
        return
    p, part, salt, spread = (np.concatenate(x) for x in zip(*held))
    names = [f.split()[0] for f in _CHAINED.split(", ")]
    token = (part << np.uint64(32)) | p["t"]
    order = np.argsort(token, kind="stable")
    s = token[order]
    same = s[1:] == s[:-1]
    meet = spread[order] > 1
    meet[1:] |= same
    meet[:-1] |= same
    order = order[meet]
    if not len(order):
        return
    order = order[np.lexsort((p["k"][order], p["n"][order], token[order]))]
    t, k, n = token[order], p["k"][order], p["n"][order].astype(np.int64)
    near = (t[1:] == t[:-1]) & (k[1:] != k[:-1]) & (100 * n[:-1] >= SHARE * n[1:])
    keys, index = np.unique(k, return_inverse=True)
    if told is not None:
        node, root = np.frombuffer(told.value, dtype=np.int64).reshape(2, -1)
        at = np.minimum(np.searchsorted(node, keys), node.size - 1)
        keys, rooted = np.unique(np.where(node[at] == keys, root[at], keys), return_inverse=True)
        index = rooted[index]
        near &= index[1:] != index[:-1]
    links = _links_of(keys, merge_labels(len(keys), index[:-1][near], index[1:][near]))
    types = [pa.int64(), pa.int32(), pa.int32(), pa.binary()]
    yield pa.RecordBatch.from_arrays([*links.columns, *(pa.nulls(links.num_rows, x) for x in types)], names=names)
    first = np.r_[True, (t[1:] != t[:-1]) | (n[1:] != n[:-1])] & (spread[order] > 1)
    if first.any():
        at = order[first]
        left = _packed(part[at].astype(np.int64), salt[at] // FAN_IN, -(-spread[at] // FAN_IN), p[at])
        yield pa.RecordBatch.from_arrays([pa.nulls(len(left[0]), pa.int64())] * 2 + left, names=names)


def _merged(docs: list[int], begin: list[int], end: list[int], weight: list[int], need: int) -> tuple[np.ndarray, np.ndarray]:
    """Entries that lists of a summed weight of ``need`` or more hold, and that weight; lists are sorted ranges of ``docs``.

    A heap holds the lists' heads. If those at its top do not reach ``need``, neither does any entry before the head
    at which the lists taken off could first reach it: these are moved there by binary search.
    """
    heap = [(docs[a], j) for j, a in enumerate(begin)]
    heapq.heapify(heap)
    at, found, weights = list(begin), [], []
    while heap:
        doc, n, out = heap[0][0], 0, []
        while heap and heap[0][0] == doc:
            out.append(heapq.heappop(heap)[1])
            n += weight[out[-1]]
        if n >= need:
            found.append(doc)
            weights.append(n)
            for j in out:
                at[j] += 1
        else:
            while heap and n + weight[heap[0][1]] < need:
                out.append(heapq.heappop(heap)[1])
                n += weight[out[-1]]
            if not heap:
                break
            for j in out:
                at[j] = bisect_left(docs, heap[0][0], at[j], end[j])
        for j in out:
            if at[j] < end[j]:
                heapq.heappush(heap, (docs[at[j]], j))
    return np.array(found, dtype=np.int64), np.array(weights, dtype=np.int64)


def joined(sets: list[np.ndarray], known: list[int] | None = None) -> np.ndarray:
    """Component labels of sets under Jaccard links (and under equal ``known`` labels), by T-occurrence search.

    Sets are queries in order of size; a partner is no larger, and not much smaller. Partners are searched in
    windows of sizes, the nearest first, and those in the query's component are taken out of its lists. Equal
    lists become one with a weight. The longest lists are set aside, as many as need / (weight of a probe *
    log2(longest) + 1), which leaves a positive threshold for the rest; the short ones are merged by a heap, and
    candidates that reach the rest of the threshold are probed for in the long ones by binary search.
    """
    count = len(sets)
    label = np.arange(count)
    order = sorted(range(count), key=lambda i: len(sets[i]))
    size = np.array([len(sets[i]) for i in order], dtype=np.int64)
    total = np.concatenate([sets[i] for i in order]) if count else np.zeros(0, np.uint64)
    _, token = np.unique(total, return_inverse=True)
    token = token.astype(np.int64)
    place = np.argsort(token, kind="stable")
    inverted = np.repeat(np.arange(count), size)[place]
    probe = token[place] * count + inverted
    mixed = mix(np.arange(1, count + 1, dtype=np.uint64))
    own = np.concatenate([[0], np.cumsum(size)])
    root = np.arange(count)
    if known is not None:
        _, first, at = np.unique([known[i] for i in order], return_index=True, return_inverse=True)
        root = first[at]
    low = np.searchsorted(size, -(-SHARE * size // 100))
    for q in range(count):
        tokens = token[own[q] : own[q + 1]]
        high, width = q, WINDOW
        while len(tokens) and high > low[q]:
            lo = max(int(low[q]), high - width)
            width *= WIDER
            need = int(least_overlap(size[q] + size[lo]))
            begin, end = (np.searchsorted(probe, tokens * count + x) for x in (lo, high))
            high, length = lo, end - begin
            if np.count_nonzero(length) < need:
                continue
            end = np.cumsum(length)
            docs = inverted[np.arange(end[-1]) + np.repeat(begin - (end - length), length)]
            apart = root[docs] != root[q]
            length = np.bincount(np.repeat(np.arange(len(tokens)), length)[apart], minlength=len(tokens))
            docs, held = docs[apart], np.flatnonzero(length)
            if len(held) < need:
                continue
            end = np.cumsum(length[held])
            begin = end - length[held]
            sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(mixed[docs])])
            _, one, weight = np.unique(sums[end] - sums[begin], return_index=True, return_counts=True)
            by = np.argsort((end - begin)[one], kind="stable")
            one, weight = one[by], weight[by]
            longest = int((end - begin)[one[-1]])
            aside = min(int(need / (PROBE_WEIGHT * np.log2(max(longest, 2)) + 1)), need - 1)
            short = len(one) - int(np.searchsorted(np.cumsum(weight[::-1]), aside, side="right"))
            able, seen = _merged(docs.tolist(), begin[one[:short]].tolist(), end[one[:short]].tolist(), weight[:short].tolist(), need - int(weight[short:].sum()))
            if len(able) and short < len(one):
                wanted = tokens[held[one[short:]]][:, None] * count + able[None, :]
                at = np.minimum(np.searchsorted(probe, wanted), len(probe) - 1)
                seen += (weight[short:, None] * (probe[at] == wanted)).sum(axis=0)
            for y in able[seen >= least_overlap(size[q] + size[able])] if len(able) else ():
                if root[y] != root[q]:
                    less, more = sorted((root[y], root[q]))
                    root[root == more] = less
    label[order] = np.array(order)[root]
    return label


def _verify(batches):
    """Links inside each (cluster, block), whose rows come one after another; small ones are joined together."""
    sets: dict[int, np.ndarray] = {}
    roots: dict[int, int] = {}
    held, last = 0, None

    def flush():
        keys = np.array(sorted(sets), dtype=np.int64)
        return _links_of(keys, joined([sets[k] for k in keys.tolist()], [roots[k] for k in keys.tolist()]))

    for b in batches:
        for part in slices(b, 1, SLICE):
            hashes, ends = shingle_sets(part.column(1))
            wanted, at = part.column(0).to_pylist(), list(zip(part.column(2).to_pylist(), part.column(3).to_pylist()))
            got, root = set_keys(hashes, ends), part.column(4).to_pylist()
            for i, k in enumerate(wanted):
                if at[i] != last and held > JOINED:
                    yield flush()
                    sets, roots, held = {}, {}, 0
                last = at[i]
                if ends[i + 1] > ends[i] and int(got[i]) == k and k not in sets:
                    sets[k], roots[k] = hashes[ends[i] : ends[i + 1]].copy(), root[i]
                    held += len(sets[k])
    if sets:
        yield flush()


def _near(members: DataFrame, docs: DataFrame) -> DataFrame:
    """Texts of members (at, k, ..), which are broadcast only up to a bound; at: an id or, without one, a text's hash."""
    known = members.withColumnRenamed("at", "member")
    few = members.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS
    return docs.join(F.broadcast(known) if few else known, F.col("at") == F.col("member"))


def _join_blocks(members: DataFrame, docs: DataFrame) -> DataFrame:
    """Verified links (a, b) between classes of one (cluster, block); members: at, k, cluster, block, and root, which
    those that are connected already share."""
    parts = max(int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")), members.count() // 2048)
    dealt = _near(members, docs).select("k", "text", "cluster", "block", "root").repartition(parts, "cluster", "block").sortWithinPartitions("cluster", "block")
    return stage(dealt.mapInArrow(trimmed(_verify, "shingles"), "a long, b long"), "links")


def _table(seen: DataFrame) -> np.ndarray:
    """Levels of the counters, from the strips that tasks have filled; of fixed size."""
    strips = seen.where("strip is not null").select("strip", "counts").repartition(COUNTERS // STRIP, "strip").mapInArrow(trimmed(_add_strips), "strip int, counts binary").collect()
    level = np.zeros(COUNTERS, dtype=np.uint8)
    for r in strips:
        level[r.strip * STRIP : (r.strip + 1) * STRIP] = np.frombuffer(r.counts, dtype=np.uint8)
    return level


def _spreads(shingles: int) -> np.ndarray:
    """For each level of a counter, in how many parts the lists of its shingles are split: counts above the table's
    average (which grows with the input, as shingles share counters) by ``HOT_POSTINGS`` or more."""
    over = 2.0 ** (np.arange(256) / 8) - 1 - shingles / COUNTERS
    return np.maximum(1, np.ceil(over / HOT_POSTINGS)).astype(np.int32)


def _told(found: DataFrame):
    """Clusters so far for the tasks of a wave: classes in order and their roots, up to ``TOLD`` of them."""
    spark = found.sparkSession
    apart = found.where("node <> root")
    count = apart.count()
    if count > TOLD:
        apart = apart.where(F.pmod(F.xxhash64("node", F.lit(5)), F.lit(count)) < int(0.99 * TOLD))
    table = apart.toArrow()
    node, root = (table.column(i).to_numpy() for i in (0, 1))
    order = np.argsort(node)
    return spark.sparkContext.broadcast(np.concatenate([node[order], root[order]]).tobytes()) if len(order) else None


def _chained(texts: DataFrame, level: np.ndarray, shingles: int, again: int) -> DataFrame:
    """(node, root) of clusters of classes that meet in lists of parts; texts: text and, if clustered ``again``, cluster."""
    spark = texts.sparkSession
    shared, spreads = spark.sparkContext.broadcast(level.tobytes()), _spreads(shingles)
    split = spreads[level].max(initial=1) > 1
    found, after = None, None
    for waves in SCANS_AGAIN if again else SCANS:
        share = max(waves[-1][1] - (after[1] if after else 0.0), 0.1)
        parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), int(shingles * 5 // 8 * _POSTING.itemsize * share) // POSTING_BYTES)
        groups = max(GROUPS, GROUPS_A_TASK * parts)
        run = _postings(shared, spreads, groups, again, waves, after)
        posts = texts.mapInArrow(trimmed(run, "shingles"), "part long, salt int, spread int, posts binary")
        if len(waves) > 1:
            posts = stage(posts, "posts")
        for step in range(len(waves)):
            told = _told(found) if found else None
            mine = posts.where((F.col("part") >= groups * step) & (F.col("part") < groups * (step + 1))) if len(waves) > 1 else posts
            links = _links_in(mine, parts, told, split)
            found = components(links.union(found.select("node", "root")) if found else links)
            if told is not None:
                told.unpersist()
        if len(waves) > 1:
            drop_staged(posts)
        after = waves[-1]
    return found


def _links_in(posts: DataFrame, parts: int, told, split: bool) -> DataFrame:
    """Links (a, b) between classes, or clusters that are ``told``, that meet in the lists of postings."""
    chain = lambda x: x.repartition(parts, "part", "salt").mapInArrow(trimmed(partial(_chain, told=told)), _CHAINED)
    found = stage(chain(posts), "chained")
    links = found.where("a is not null").select("a", "b")
    if not split:
        return links
    while (left := found.where("posts is not null").select("part", "salt", "spread", "posts")).limit(1).count():
        found = stage(chain(left), "chained")
        links = links.union(found.where("a is not null").select("a", "b"))
    return links


def _sized(placed: DataFrame, total: int) -> DataFrame:
    placed = stage(placed, "placed")
    sizes = stage(placed.groupBy("cluster").agg(F.count(F.lit(1)).alias("size"), F.sum("n").alias("weight")).where("size > 1"), "sizes")
    return spread_join(placed, sizes, "cluster", "size", total)


_IS_LARGE = "size > {} or weight > {}"


def jaccard_components(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", keyed: bool = False) -> DataFrame:
    """doc_id, n_shingles, component_id: the smallest id reachable by links, a row's own if it has none.

    If ``keyed``, also text_hash (``xxhash64`` of the text) and component, which tells components of one smallest
    id apart and is null without words.
    """
    ship_package(df.sparkSession)
    with runtime_setting(df.sparkSession, "spark.sql.execution.arrow.maxRecordsPerBatch", str(ARROW_ROWS)):
        found = _jaccard_components(df, id_col, text_col)
        return found if keyed else found.select("doc_id", "n_shingles", "component_id")


def _jaccard_components(df: DataFrame, id_col: str, text_col: str) -> DataFrame:
    spark = df.sparkSession
    docs = _texts(df, id_col, text_col)
    form = "doc_id long, text_hash long, n long, k long, strip int, counts binary"
    seen = stage(docs.select("doc_id", "text", "text_hash").mapInArrow(trimmed(_measure, "shingles"), form), "sets")
    own = seen.where("strip is null").select("doc_id", "text_hash", "n", "k")
    total, rows = own.agg(F.coalesce(F.sum("n"), F.lit(0)), F.count(F.lit(1))).first()
    clusters = _chained(docs.select("text"), _table(seen), total, 0)

    classes = stage(own.where("k is not null").groupBy("k").agg(F.min("doc_id").alias("first"), F.coalesce(F.min("doc_id"), F.min("text_hash")).alias("at"), F.min("n").alias("n"), F.count(F.lit(1)).alias("rows")), "classes")
    place = lambda found: found.withColumnRenamed("node", "k").join(classes, "k").select("at", "k", "n", F.col("root").alias("cluster"))
    sized = stage(_sized(place(clusters), rows), "placed0")
    is_large = _IS_LARGE.format(LARGE, LARGE_SHINGLES)
    for again in range(REFINED):
        large = sized.where(is_large)
        held = large.agg(F.count(F.lit(1)), F.sum("n")).first()
        if not held[0]:
            break
        members = stage(large.select("at", "k", "cluster"), "members")
        texts = _near(members, docs)
        strips = stage(texts.select("doc_id", "text", "text_hash").mapInArrow(trimmed(_measure, "shingles"), form).where("strip is not null"), "strips")
        finer = place(_chained(texts.select("text", "cluster"), _table(strips), held[1], again + 1))
        sized = stage(sized.where(f"not ({is_large})").unionByName(_sized(finer, rows)), f"placed{again + 1}")
        if sized.where(is_large).count() > 0.7 * held[0]:
            break
    blocks = lambda salt: F.pmod(F.xxhash64(F.col("k"), F.lit(salt)), _blocks(BLOCK))
    one = F.array(F.lit(0).cast("long"))
    dealt = sized.select("at", "k", "cluster", F.col("k").alias("root"), F.explode(F.when(F.expr(is_large), F.array(blocks(1), _blocks(BLOCK) + blocks(2))).otherwise(one)).alias("block"))
    links = _join_blocks(stage(dealt, "dealt"), docs)

    large = stage(sized.where(is_large), "large")
    if large.limit(1).count():
        links = links.union(_across(large, links, docs))
    whole = components(links).withColumnRenamed("node", "k")
    lowest = stage(whole.join(classes, "k").groupBy("root").agg(F.min("first").alias("low"), F.count(F.lit(1)).alias("members")), "lowest")
    renamed = spread_join(whole, lowest, "root", "members", rows).select("k", "low", "root")
    named = stage(classes.join(renamed, "k", "left").select("k", "rows", F.coalesce("low", "first").alias("low"), F.coalesce("root", "k").alias("component")), "named")
    linked = spread_join(own.where("k is not null"), named, "k", "rows", rows).select("doc_id", F.col("n").alias("n_shingles"), F.col("low").alias("component_id"), "text_hash", "component")
    return linked.unionByName(own.where("k is null").select("doc_id", F.col("n").alias("n_shingles"), F.col("doc_id").alias("component_id"), "text_hash", F.lit(None).cast("long").alias("component")))


def _blocks(rows: int):
    return F.greatest(F.ceil(F.col("size") / rows), F.ceil(F.col("weight") / BLOCK_SHINGLES)).cast("long")


def _across(large: DataFrame, links: DataFrame, docs: DataFrame) -> DataFrame:
    """Links between blocks of large clusters: members outside a cluster's largest component against all members."""
    so_far = components(links).withColumnRenamed("node", "k")
    named = stage(large.join(so_far, "k", "left").select("at", "k", "n", "cluster", "size", "weight", F.coalesce("root", "k").alias("root")), "members")
    held = named.groupBy("cluster", "root").agg(F.count(F.lit(1)).alias("held"), F.sum("n").alias("weight"))
    main = held.groupBy("cluster").agg(F.max_by("root", F.struct("held", "root")).alias("main"), (F.sum("held") - F.max("held")).alias("open"), (F.sum("weight") - F.max_by("weight", F.struct("held", "root"))).alias("open_weight"), F.sum("held").alias("members")).where("open > 0")
    left = spread_join(named, stage(main, "main"), "cluster", "members", named.count())
    chunks = F.greatest(F.ceil(F.col("open") / ACROSS), F.ceil(F.col("open_weight") / BLOCK_SHINGLES)).cast("long")
    whole = _blocks(ACROSS)
    chunk = F.pmod(F.xxhash64("k", F.lit(3)), chunks)
    block = F.pmod(F.xxhash64("k", F.lit(4)), whole)
    zero = F.lit(0).cast("long")
    asks = left.where("root <> main").select("at", "k", "cluster", "root", (chunk * whole).alias("from"), F.explode(F.sequence(zero, whole - 1)).alias("b")).select("at", "k", "cluster", "root", (F.col("from") + F.col("b")).alias("block"))
    answers = left.select("at", "k", "cluster", "root", block.alias("b"), whole.alias("n"), F.explode(F.sequence(zero, chunks - 1)).alias("c")).select("at", "k", "cluster", "root", (F.col("c") * F.col("n") + F.col("b")).alias("block"))
    return _join_blocks(stage(asks.union(answers).distinct(), "across"), docs)
