"""SimHash near-duplicates over a Gray-ordered hierarchical index (operator 6).

A text's fingerprint has a bit set where over half of its shingles' hashes have it. Equal fingerprints are one
node. Two fingerprints that differ in at most d bits agree on one of d+1 blocks of their bits, so each is filed once
under every block's value. A file is sorted by Gray rank; groups of neighbours form the index's nodes, which hold the
bits that all below share, and upper nodes factor what their children share in turn. The index is joined with itself
from the top: a pair of groups goes when the shared bits alone differ in over d places, when the files differ, or when
both already lie in one component, so a dense group of near copies is joined along a spanning tree, never in all pairs.

A file of over `most` fingerprints is filed again by d+1 blocks of the bits not yet used, which stays exact.

Null and empty texts have fingerprint zero and are linked like any other; repeated rows share their component;
an empty table gives no rows. Rows with a null id link others like any row; their component is null only if no row in it
has an id.

The pipeline's stage (keep_one) has terms of its own: five-word shingles and a Jaccard similarity of 0.8 or more. Such
pairs differ in some 15 of 100 bits, so its fingerprints have 1,024 bits. They are filed under 32 blocks of eight bits, each
file is joined with itself over the same kind of index, whose nodes hold the range of sizes too, and the pairs within the
distance are verified by their exact similarity.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import LOWER_BYTES, blocks, components, map_arrow, materialise

SEED, SHINGLE, BITS, DIFFER = 42, 4, 64, 4
ONE = np.uint64(1)


def hashes(text: str | None, shingle: int = SHINGLE, limit: int = 1 << 16) -> Iterator[np.ndarray]:
    """XXH64 of all shingles, in parts."""
    ws = (text or "").encode("utf-8", "surrogatepass").translate(LOWER_BYTES).translate(_SPACES).split(b" ")
    ws = [w for w in ws if w]
    if not ws:
        return
    whole = b" ".join(ws)
    n = max(1, len(ws) - shingle + 1)
    ends = np.cumsum([len(w) + 1 for w in ws]) - 1
    starts = np.r_[0, ends[:-1] + 1][:n]
    ends = ends[min(shingle, len(ws)) - 1 :]
    digest = xxhash.xxh64_intdigest
    for lo in range(0, n, limit):
        s, e = starts[lo : lo + limit].tolist(), ends[lo : lo + limit].tolist()
        yield np.array([digest(whole[a:b], SEED) for a, b in zip(s, e, strict=True)], np.uint64)


#: The white space that parts words: blank and 9 to 13.
_SPACES = bytes(32 if 9 <= c <= 13 else c for c in range(256))


def fingerprint(text: str | None, shingle: int = SHINGLE) -> int:
    ones, n = np.zeros(BITS, np.int64), 0
    for h in hashes(text, shingle):
        ones += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
        n += len(h)
    return int(np.packbits(ones * 2 > n, bitorder="little").view(np.uint64)[0])


def fingerprints(docs: DataFrame, shingle: int = SHINGLE) -> DataFrame:
    """doc_id, fp: the fingerprint's 64 bits as a signed long."""

    def rows(cols: dict) -> Iterator[dict]:
        fp = np.array([fingerprint(t, shingle) for t in cols["text"]], np.uint64)
        yield {"doc_id": cols["doc_id"], "fp": fp.view(np.int64)}

    return map_arrow(docs.select("doc_id", "text"), rows, "doc_id long, fp long")


def gray_rank(x: np.ndarray) -> np.ndarray:
    """The place of each code in the Gray sequence."""
    r = x.copy()
    for s in (1, 2, 4, 8, 16, 32):
        r ^= r >> np.uint64(s)
    return r


class Roots:
    """Union-find over numbers."""

    def __init__(self, n: int):
        self.up = np.arange(n)

    def find(self, x: int) -> int:
        while self.up[x] != x:
            self.up[x] = self.up[self.up[x]]
            x = int(self.up[x])
        return x

    def join(self, pairs: np.ndarray) -> bool:
        new = False
        for a, b in pairs.tolist():
            a, b = self.find(a), self.find(b)
            if a != b:
                self.up[max(a, b)] = min(a, b)
                new = True
        return new

    def flat(self) -> np.ndarray:
        while not np.array_equal(up := self.up[self.up], self.up):
            self.up = up
        return self.up


def link(codes: np.ndarray, file: np.ndarray, differ: int = DIFFER, fan: int = 8, block: int = 1 << 15) -> np.ndarray:
    """Component of each code among those of its file, as the smallest place in the Gray order; `codes` must be sorted
    by file and Gray rank, with no code twice in a file."""
    n = len(codes)
    roots = Roots(n)
    close = (file[1:] == file[:-1]) & (np.bitwise_count(codes[1:] ^ codes[:-1]) <= differ)
    roots.up = np.maximum.accumulate(np.where(np.r_[True, ~close], np.arange(n), 0))
    # levels of nodes: shared bits, their mask, first and last file
    shared, mask, first, last = [codes], [np.full(n, ~np.uint64(0))], [file], [file]
    while len(shared[-1]) > 1:
        at = np.arange(0, len(shared[-1]), fan)
        both = np.bitwise_and.reduceat(mask[-1], at)
        ones, zeros = np.bitwise_and.reduceat(shared[-1] | ~mask[-1], at), np.bitwise_or.reduceat(shared[-1] & mask[-1], at)
        agreed = both & ~(ones ^ zeros)
        mask.append(agreed)
        shared.append(zeros & agreed)
        first.append(np.minimum.reduceat(first[-1], at))
        last.append(np.maximum.reduceat(last[-1], at))

    def bounds() -> tuple[list[np.ndarray], list[np.ndarray]]:
        lo, hi = [roots.flat()], [roots.up]
        for k in range(1, len(shared)):
            at = np.arange(0, len(lo[-1]), fan)
            lo.append(np.minimum.reduceat(lo[-1], at))
            hi.append(np.maximum.reduceat(hi[-1], at))
        return lo, hi

    low, high = bounds()
    child = np.arange(fan)
    stack = [(len(shared) - 1, np.zeros(1, np.int64), np.zeros(1, np.int64))]
    while stack:
        k, a, b = stack.pop()
        if len(a) > block:
            for i in range(0, len(a), block):
                stack.append((k, a[i : i + block], b[i : i + block]))
            continue
        differs = np.bitwise_count((shared[k][a] ^ shared[k][b]) & mask[k][a] & mask[k][b])
        one = (low[k][a] == high[k][a]) & (low[k][b] == high[k][b]) & (low[k][a] == low[k][b])
        keep = (differs <= differ) & (first[k][b] <= last[k][a]) & ~one
        a, b = a[keep], b[keep]
        if not len(a):
            continue
        if k == 0:
            keep = (file[a] == file[b]) & (a != b)
            pairs = np.unique(np.stack([roots.up[a[keep]], roots.up[b[keep]]], 1), axis=0)
            if roots.join(pairs):
                low, high = bounds()
            continue
        size = len(shared[k - 1])
        ca = (a[:, None, None] * fan + child[None, :, None]).repeat(fan, 2).ravel()
        cb = (b[:, None, None] * fan + child[None, None, :]).repeat(fan, 1).ravel()
        keep = (ca <= cb) & (ca < size) & (cb < size)
        stack.append((k - 1, ca[keep], cb[keep]))
    return roots.flat()


def spread(bits: int, parts: int) -> list[int]:
    """Masks of `parts` blocks of the bits that are set in `bits`, nearly alike in size."""
    at = [i for i in range(BITS) if bits >> i & 1]
    return [sum(1 << i for i in at[len(at) * k // parts : len(at) * (k + 1) // parts]) for k in range(parts)]


def signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def files(nodes: DataFrame, differ: int, most: int) -> DataFrame:
    """(mask, value, fp, rep): each fingerprint under the blocks that find all its neighbours; crowded files are filed anew."""
    spark = nodes.sparkSession
    full = (1 << BITS) - 1

    def filed(df: DataFrame, masks: list[int]) -> DataFrame:
        return df.withColumn("mask", F.explode(F.array(*[F.lit(signed(m)).cast("long") for m in masks]))).withColumn("value", F.col("fp").bitwiseAND(F.col("mask")))

    todo, done = filed(nodes, spread(full, differ + 1)), None
    while True:
        crowded = todo.groupBy("mask", "value").agg(F.count("*").alias("n")).where(F.col("n") > most)
        crowded = materialise(crowded.select("mask", "value"), "crowded")
        masks = sorted(r["mask"] for r in crowded.select("mask").distinct().collect())  # at most (differ + 1) to the depth
        splits = [(m, [signed(m % (1 << 64) | x) for x in spread(full & ~(m % (1 << 64)), differ + 1) if x]) for m in masks]
        splits = [(m, s) for m, s in splits if len(s) == differ + 1]
        if not splits:
            return todo if done is None else done.unionByName(todo)
        crowded = crowded.where(F.col("mask").isin([m for m, _ in splits]))
        fine = todo.join(crowded, ["mask", "value"], "left_anti")
        again = todo.join(crowded, ["mask", "value"], "left_semi")
        deeper = spark.createDataFrame([(m, x) for m, s in splits for x in s], "mask long, next long")
        done = fine if done is None else done.unionByName(fine)
        todo = again.join(F.broadcast(deeper), "mask").select("fp", "rep", F.col("next").alias("mask"), F.col("fp").bitwiseAND(F.col("next")).alias("value"))
        todo = materialise(todo.distinct(), "filed")


def links(nodes: DataFrame, differ: int = DIFFER, most: int = 200_000) -> DataFrame:
    """Spanning links (u, v) between the representatives of linked fingerprints (fp, rep), file by file."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, ...]] = []

        def emit(cols: tuple[np.ndarray, ...]) -> Iterator[pa.RecordBatch]:
            mask, value, fp, rep = cols
            new = np.r_[True, (mask[1:] != mask[:-1]) | (value[1:] != value[:-1])]
            file = np.cumsum(new)
            codes = fp.view(np.uint64)
            order = np.lexsort((gray_rank(codes), file))
            codes, file, rep = codes[order], file[order], rep[order]
            comp = link(codes, file, differ)
            least = np.full(len(comp), np.iinfo(np.int64).max)
            np.minimum.at(least, comp, rep)
            u, v = rep, least[comp]
            out = u != v
            yield pa.RecordBatch.from_arrays([pa.array(u[out]), pa.array(v[out])], names=["u", "v"])

        for b in batches:
            cols = tuple(np.asarray(b.column(i)) for i in range(4))
            held.append(cols)
            if sum(len(x[0]) for x in held) < 100_000:
                continue
            cols = tuple(np.concatenate(x) for x in zip(*held, strict=True))
            change = np.flatnonzero((cols[0][1:] != cols[0][:-1]) | (cols[1][1:] != cols[1][:-1]))
            held = [cols]
            if len(change):  # the last file may go on in the next batch
                at = int(change[-1]) + 1
                yield from emit(tuple(c[:at] for c in cols))
                held = [tuple(c[at:] for c in cols)]
        if held and sum(len(x[0]) for x in held):
            yield from emit(tuple(np.concatenate(x) for x in zip(*held, strict=True)))

    dealt = files(nodes, differ, most).select("mask", "value", "fp", "rep").repartition("mask", "value").sortWithinPartitions("mask", "value")
    return dealt.mapInArrow(run, "u long, v long")


def near_duplicates(docs: DataFrame, shingle: int = SHINGLE, differ: int = DIFFER, most: int = 200_000) -> DataFrame:
    """Per document: doc_id, fingerprint (16 hex digits), component_id (the smallest id reachable over links)."""
    prints = materialise(fingerprints(docs, shingle), "fingerprints")
    nodes = materialise(prints.groupBy("fp").agg(F.min("doc_id").alias("id")), "nodes")
    # fingerprints stand for themselves in the links, so those of rows without an id link others too
    comp = components(links(nodes.select("fp", F.col("fp").alias("rep")), differ, most))
    root = nodes.join(comp, nodes["fp"] == comp["node"], "left").select("fp", "id", F.coalesce("component", "fp").alias("root"))
    least = root.groupBy("root").agg(F.min("id").alias("component_id"))
    label = root.join(least, "root").select("fp", "component_id")
    # one fingerprint may be on a third of all rows: a join that adaptive execution splits
    return prints.join(label, "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


#: The stage's own terms: words of a shingle, least Jaccard similarity.
WORDS, ALIKE = 5, 0.8
#: Its fingerprints: 64-bit words of each, and blocks of eight bits under which one is filed. Of a pair at just 0.8 a bit
#: differs with probability acos(0.8 / 0.9) / pi = 0.151, so it shares no block with probability (1 - 0.849**8)**32 = 5e-5. Sets
#: of up to SMALL shingles may differ in 0.19 of their bits (4 of 5) and are filed three times as often: 2e-9.
WIDE, BLOCKS, SMALL = 16, 32, 6
#: Differing bits at most, in all (of such a pair 155 with deviation 11.5) and in the last two words (19.4 with deviation 4.1),
#: of small sets (192 and 12.5; 24 and 4.4); and in all where similarity is certain but for a few.
APART, APART_LAST, APART_SMALL, APART_SMALL_LAST, SURE = 205, 38, 245, 46, 110
#: Bytes of a row under one block, without hashes, and what a pass may exchange however small the texts are.
FILED, ROOM = 176, 1 << 27
_TURN = np.random.default_rng(SEED).integers(0, 1 << 64, WIDE, np.uint64) | np.uint64(1)
_MIX = np.uint64(0x9E3779B97F4A7C15)


def shingle_set(text: str | None, shingle: int = WORDS) -> np.ndarray:
    """Sorted distinct hashes of the shingles; a text of fewer words is one shingle."""
    return np.unique(np.concatenate([np.zeros(0, np.uint64), *hashes(text, shingle)]))


def set_key(own: np.ndarray) -> int:
    return signed(xxhash.xxh3_64_intdigest(own.tobytes(), SEED))


def wide_print(own: np.ndarray) -> bytes:
    """The fingerprint of a set of hashes: a bit is set where over half of them, turned for each word, have it."""
    ones = np.zeros(64 * WIDE, np.int64)
    for lo in range(0, len(own), 255):  # so many ones fit in a byte
        x = own[lo : lo + 255, None] * _TURN
        x ^= x >> np.uint64(32)
        x *= _MIX
        x ^= x >> np.uint64(29)
        ones += np.add.reduce(np.unpackbits(x.view(np.uint8), axis=1, bitorder="little"), axis=0, dtype=np.uint8)
    return np.packbits(ones * 2 > len(own), bitorder="little").tobytes()


def marks(docs: DataFrame, shingle: int = WORDS) -> DataFrame:
    """doc_id, key (of the set of shingles), n (how many), fp (1,024 bits)."""

    def rows(cols: dict) -> Iterator[dict]:
        for lo, hi in blocks(cols["text"], 1 << 20):
            sets = [shingle_set(t, shingle) for t in cols["text"][lo:hi]]
            yield {"doc_id": cols["doc_id"][lo:hi], "key": [set_key(s) for s in sets], "n": [len(s) for s in sets], "fp": [wide_print(s) for s in sets]}

    return map_arrow(docs.select("doc_id", "text"), rows, "doc_id long, key long, n long, fp binary")


def nearest(q: np.ndarray, t: np.ndarray, dist: np.ndarray, most: int) -> tuple[np.ndarray, ...]:
    """Of pairs (q, t) the `most` least distant of each q, in order."""
    order = np.lexsort((t, dist, q))
    q, t, dist = q[order], t[order], dist[order]
    start = np.flatnonzero(np.r_[True, q[1:] != q[:-1]]) if len(q) else np.zeros(0, np.int64)
    place = np.arange(len(q)) - np.repeat(start, np.diff(np.r_[start, len(q)]))
    keep = place < most
    return q[keep], t[keep], dist[keep]


def near(codes: np.ndarray, file: np.ndarray, size: np.ndarray, rank: np.ndarray, ask: np.ndarray, most: int, sure: int, least: float = ALIKE, pick: Callable | None = None, leaf: int = 32, fan: int = 8) -> tuple[np.ndarray, ...]:
    """(q, t, dist, certain, met): for each code that asks, up to `most` + 1 of the nearest codes of its file that are before it by rank
    and near enough in bits and size. `codes` must be sorted by file, then by size, then by Gray rank. A code with one
    before it within `sure` asks no more: certain tells which did so, met which codes were near one that asked. `pick` tells
    which of the pairs (q, t) count."""
    n = len(codes)
    tail, small = codes[:, -2:], size <= SMALL
    up = lambda f, x, by: f.reduceat(x, np.arange(0, len(x), by))
    # levels of nodes over leaves of neighbours: shared bits of the last two words, their mask, file and size ranges
    levels, by = [(tail, np.full((n, 2), ~np.uint64(0)), file, file, size, size)], leaf
    while len(levels) == 1 or len(levels[-1][0]) > 1:
        shared, mask, first, last, low, high = levels[-1]
        ones, zeros = up(np.bitwise_and, shared | ~mask, by), up(np.bitwise_or, shared & mask, by)
        agreed = up(np.bitwise_and, mask, by) & ~(ones ^ zeros)
        levels.append((zeros & agreed, agreed, up(np.minimum, first, by), up(np.maximum, last, by), up(np.minimum, low, by), up(np.maximum, high, by)))
        by = fan
    still = ask.copy()

    def asking() -> list[np.ndarray]:
        out, by = [still], leaf
        for _ in levels[1:]:
            out.append(up(np.logical_or, out[-1], by))
            by = fan
        return out

    over = -n % leaf
    pad = lambda x, v: np.concatenate([x, np.full((over, *x.shape[1:]), v, x.dtype)]).reshape(-1, leaf, *x.shape[1:])
    p0, p1, f, sm = pad(tail[:, 0], 0), pad(tail[:, 1], 0), pad(file, -1), pad(small, False)
    found: list[tuple[np.ndarray, ...]] = []
    held, certain, met, opened = 0, np.zeros(n, bool), np.zeros(n, bool), asking()
    stack, child = [(len(levels) - 1, np.zeros(1, np.int64), np.zeros(1, np.int64))], np.arange(fan)
    while stack:
        k, a, b = stack.pop()
        shared, mask, first, last, low, high = levels[k]
        bound = np.where(np.minimum(low[a], low[b]) <= SMALL, APART_SMALL_LAST, APART_LAST)
        differs = np.bitwise_count((shared[a] ^ shared[b]) & mask[a] & mask[b]).sum(1)
        alike_sizes = (low[b] * least <= high[a] + 1e-9) & (low[a] * least <= high[b] + 1e-9)
        keep = (differs <= bound) & (first[b] <= last[a]) & alike_sizes & (opened[k][a] | opened[k][b])
        a, b = a[keep], b[keep]
        if not len(a):
            continue
        if k > 1:
            ca, cb = (a[:, None, None] * fan + child[None, :, None]).repeat(fan, 2).ravel(), (b[:, None, None] * fan + child[None, None, :]).repeat(fan, 1).ravel()
            keep = (ca <= cb) & (cb < len(levels[k - 1][0]))
            ca, cb = ca[keep], cb[keep]
            order = np.argsort(ca - cb, kind="stable")  # neighbours are on top of the stack
            cut = 256 if k == 2 else 1 << 15
            stack += [(k - 1, ca[order[i : i + cut]], cb[order[i : i + cut]]) for i in range(0, len(ca), cut)]
            continue
        differs = np.bitwise_count(p0[a][:, :, None] ^ p0[b][:, None, :]) + np.bitwise_count(p1[a][:, :, None] ^ p1[b][:, None, :])
        bound = np.where(sm[a][:, :, None] | sm[b][:, None, :], APART_SMALL_LAST, APART_LAST)
        m, i, j = np.nonzero((differs <= bound) & (f[a][:, :, None] == f[b][:, None, :]))
        i, j = a[m] * leaf + i, b[m] * leaf + j
        keep = i < j
        i, j = i[keep], j[keep]
        keep = (j < n) & (i < n)
        i, j = i[keep], j[keep]
        later = rank[i] > rank[j]
        q, t = np.where(later, i, j), np.where(later, j, i)
        keep = still[q] & (np.minimum(size[q], size[t]) + 1e-9 >= least * np.maximum(size[q], size[t]))
        q, t = q[keep], t[keep]
        dist = np.bitwise_count(codes[q] ^ codes[t]).sum(1, dtype=np.int64)
        keep = dist <= np.where(small[q] | small[t], APART_SMALL, APART)
        q, t, dist = q[keep], t[keep], dist[keep]
        if pick is not None:
            keep = pick(q, t)
            q, t, dist = q[keep], t[keep], dist[keep]
        met[t] = True
        found.append((q, t, dist))
        held += len(q)
        if held > 1 << 20:
            found = [nearest(*map(np.concatenate, zip(*found, strict=True)), most + 1)]
            held = len(found[0][0])
        done = q[dist <= sure]
        if len(done):
            certain[done] = True
            still[done] = False
            opened = asking()
    none = np.zeros(0, np.int64)
    q, t, dist = nearest(*map(np.concatenate, zip((none, none, none), *found, strict=True)), most + 1)
    return q, t, dist, certain, met


def common(own: list[np.ndarray], size: np.ndarray, q: np.ndarray, t: np.ndarray, least: float = ALIKE) -> np.ndarray:
    """Which pairs may be alike, by 32 bits of each hash: sets whose hashes fall together are taken for nearer than they are."""
    out = np.zeros(len(q), bool)
    order = np.argsort(q, kind="stable")
    edges = np.flatnonzero(np.r_[True, q[order][1:] != q[order][:-1], True]) if len(q) else np.zeros(1, np.int64)
    for lo, hi in zip(edges[:-1].tolist(), edges[1:].tolist(), strict=True):
        for part in np.array_split(order[lo:hi], -(-(hi - lo) // 1000)):
            mine, others = own[q[part[0]]], [own[x] for x in t[part].tolist()]
            n = np.array([len(x) for x in others])
            cat = np.concatenate(others)
            hit = mine[np.minimum(np.searchsorted(mine, cat), len(mine) - 1)] == cat
            a, b = size[q[part[0]]], size[t[part]]
            both = np.add.reduceat(hit, np.cumsum(n) - n, dtype=np.int64) + (a - len(mine)) + (b - n)
            out[part] = both + 1e-9 >= least * (a + b - both)
    return out


def filings(nodes: DataFrame, words: int) -> int:
    """In how many passes the blocks of nodes (n, own) are filed: each exchanges some two bytes for each of the `words` shingles of
    all nodes, a third of their text or so, or ROOM."""
    times = F.when(F.col("n") <= SMALL, 3 * BLOCKS).otherwise(BLOCKS)
    whole = nodes.agg(F.sum(times * (FILED + F.coalesce(F.octet_length("own"), F.lit(0))))).first()[0] or 0
    return min(BLOCKS, max(1, -(-whole // max(ROOM, 2 * words))))


def neighbours(nodes: DataFrame, most: int, sure: int, least: float = ALIKE, passes: int = 1) -> DataFrame:
    """(key, firsts, dists, certain, more): for nodes (key, rep, n, fp, ask, own) that ask, file by file, up to `most` of the nearest
    nodes before them, and whether there are others; nodes near one that asks have a row without any. Where own is not
    null (32 bits of each hash) a pair is compared by it too, in the first file that has both. The blocks are filed in passes,
    one after the other, and written, so that only one pass's files lie on disk at a time."""

    def file_them(batches: Iterator[pa.RecordBatch], now: int) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            step = 2000 if whole.column(5).null_count else 50  # each row is written many times, with its hashes
            for lo in range(0, whole.num_rows, step):
                b = whole.slice(lo, step)
                fp = np.frombuffer(b"".join(b.column(3).to_pylist()), np.uint8).reshape(-1, 8 * WIDE)
                times = np.where(np.asarray(b.column(2)) <= SMALL, 3 * BLOCKS, BLOCKS)
                row = np.repeat(np.arange(b.num_rows), times)
                block = np.arange(len(row)) - np.repeat(np.cumsum(times) - times, times)
                row, block = row[block % passes == now], block[block % passes == now]
                out = b.take(pa.array(row))
                yield pa.RecordBatch.from_arrays([pa.array(block * 256 + fp[row, block], pa.int64()), *out.columns], names=["file", *b.schema.names])

    def join(cols: tuple[np.ndarray, ...]) -> pa.RecordBatch:
        file, key, rep, n, codes, ask, own = cols
        order = np.lexsort((gray_rank(codes[:, -2]), np.floor(np.log(n) * 8), file))
        file, key, rep, n, codes, ask, own = (x[order] for x in (file, key, rep, n, codes, ask, own))
        rank = np.empty(len(rep), np.int64)
        rank[np.lexsort((key, rep))] = np.arange(len(rep))
        octets = codes.view(np.uint8)

        def pick(q: np.ndarray, t: np.ndarray) -> np.ndarray:
            same = octets[q, : 3 * BLOCKS] == octets[t, : 3 * BLOCKS]
            out = same.argmax(1) == file[q] // 256  # blocks beyond the first are shared only by small sets
            out[out] = common(own, n, q[out], t[out], least)
            return out

        # a key lies in many files of a batch: nodes of one file only are compared, so places tell them apart
        q, t, dist, certain, met = near(codes, file, n, rank, ask, most, sure, least, pick if len(own) and own[0] is not None else None)
        start = np.flatnonzero(np.r_[True, q[1:] != q[:-1]]) if len(q) else np.zeros(0, np.int64)
        place = np.arange(len(q)) - np.repeat(start, np.diff(np.r_[start, len(q)]))
        keep, whose, found = place < most, q[start], np.diff(np.r_[start, len(q)])
        met[whose] = False
        alone = np.unique(key[met])
        ends = np.r_[0, np.cumsum(np.minimum(found, most)), np.full(len(alone), int(keep.sum()))].astype(np.int32)
        lists = [pa.ListArray.from_arrays(pa.array(ends), pa.array(x[keep])) for x in (key[t], dist)]
        flags = [pa.array(np.r_[x, np.zeros(len(alone), bool)]) for x in (certain[whose], found > most)]
        return pa.RecordBatch.from_arrays([pa.array(np.r_[key[whose], alone]), *lists, *flags], names=["key", "firsts", "dists", "certain", "more"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, ...]] = []
        for b in batches:
            codes = np.frombuffer(b"".join(b.column(4).to_pylist()), np.uint64).reshape(-1, WIDE)
            own = np.empty(len(codes), object)
            own[:] = [None if x is None else np.frombuffer(x, np.uint32) for x in b.column(6).to_pylist()]
            held.append((*(np.asarray(b.column(i)) for i in range(4)), codes, b.column(5).to_numpy(zero_copy_only=False), own))
            if sum(len(x[0]) for x in held) < 50_000 and sum(x.nbytes for h in held for x in h[6] if x is not None) < 1 << 26:
                continue
            cols = tuple(np.concatenate(x) for x in zip(*held, strict=True))
            change = np.flatnonzero(cols[0][1:] != cols[0][:-1])
            held = [cols]
            if len(change):  # the last file may go on in the next batch
                at = int(change[-1]) + 1
                yield join(tuple(c[:at] for c in cols))
                held = [tuple(c[at:] for c in cols)]
        if held and sum(len(x[0]) for x in held):
            yield join(tuple(np.concatenate(x) for x in zip(*held, strict=True)))

    def one(now: int) -> DataFrame:
        filed = nodes.select("key", "rep", "n", "fp", "ask", "own").mapInArrow(lambda batches: file_them(batches, now), "file long, key long, rep long, n long, fp binary, ask boolean, own binary")
        joined = filed.repartition("file").sortWithinPartitions("file").mapInArrow(run, "key long, firsts array<long>, dists array<long>, certain boolean, more boolean")
        return materialise(joined, "near")

    return reduce(DataFrame.unionByName, [one(now) for now in range(passes)])


def alike(pairs: DataFrame, sets: DataFrame, least: float = ALIKE) -> DataFrame:
    """The keys of pairs (key, first) whose sets' exact Jaccard similarity is `least` or more."""

    def rows(cols: dict) -> Iterator[dict]:
        out = []
        for k, a, b in zip(cols["key"], cols["own"], cols["other"], strict=True):
            a, b = np.frombuffer(a, np.uint64), np.frombuffer(b, np.uint64)
            if min(len(a), len(b)) + 1e-9 < least * max(len(a), len(b)):
                continue
            both = len(np.intersect1d(a, b, assume_unique=True))
            if both + 1e-9 >= least * (len(a) + len(b) - both):
                out.append(k)
        yield {"key": out}

    own, other = sets.select("key", F.col("hashes").alias("own")), sets.select(F.col("key").alias("first"), F.col("hashes").alias("other"))
    # the first of a large group is on many pairs: the last join, which adaptive execution splits
    return map_arrow(pairs.join(own, "key").join(other, "first").select("key", "own", "other"), rows, "key long")


def sets_of(docs: DataFrame, some: DataFrame, shingle: int = WORDS) -> DataFrame:
    """(key, hashes): the sets of the nodes (key, rep)."""

    def rows(cols: dict) -> Iterator[dict]:
        for lo, hi in blocks(cols["text"], 1 << 20):
            own = [shingle_set(t, shingle) for t in cols["text"][lo:hi]]
            yield {"rep": cols["doc_id"][lo:hi], "key": [set_key(s) for s in own], "hashes": [s.tobytes() for s in own]}

    texts = docs.select("doc_id", "text").join(some.select(F.col("rep").alias("doc_id")), "doc_id", "left_semi").select("doc_id", "text")
    sets = materialise(map_arrow(texts, rows, "rep long, key long, hashes binary").join(some, ["key", "rep"], "left_semi").select("key", "hashes"), "sets")
    if sets.count() > some.count():  # rows with equal ids and texts
        sets = materialise(sets.dropDuplicates(["key"]), "sets")
    return sets


def later_copies(docs: DataFrame, nodes: DataFrame, shingle: int = WORDS, least: float = ALIKE) -> DataFrame:
    """(key): nodes (key, rep, n, fp) that have a near copy before them.

    Each node asks its files for nodes before it within the distance, and its nearest one is verified: a group of near copies
    takes as many comparisons as it has members. Those not alike to that one ask again, among the nodes that were near any,
    which bring their hashes along; the files compare them in place, so a crowd of variants that are not alike makes
    no rows of pairs."""
    pool = nodes.where("rep is not null and n > 0").select("key", "rep", "n", "fp")
    words = nodes.agg(F.sum("n")).first()[0] or 0
    first = pool.withColumns({"ask": F.lit(True), "own": F.lit(None).cast("binary")})
    near_any = neighbours(first, 1, SURE, least, filings(first, words))
    found = near_any.where("size(firsts) > 0")

    def known(play: DataFrame) -> DataFrame:
        return sets_of(docs, materialise(play.select("key", "rep"), "candidates"), shingle)

    def one_each(found: DataFrame) -> DataFrame:
        least_far = F.min(F.struct(F.col("dists")[0].alias("dist"), F.col("firsts")[0].alias("first")))
        return materialise(found.groupBy("key").agg(least_far.alias("x")).select("key", "x.first"), "nearest")

    play = pool.join(near_any.select("key").distinct(), "key", "left_semi")
    sets = known(play)
    gone = materialise(alike(one_each(found), sets, least), "alike")
    asking = found.join(gone, "key", "left_anti")
    if asking.where("certain").limit(1).count():  # it stopped asking, so not all that are near it are known
        play, sets = pool, known(pool)

    def short(cols: dict) -> Iterator[dict]:
        yield {"key": cols["key"], "own": [np.unique(np.frombuffer(h, np.uint64).astype(np.uint32)).tobytes() for h in cols["hashes"]]}

    asking, most = materialise(asking.select("key").distinct().withColumn("ask", F.lit(True)), "asking"), 1
    while asking.limit(1).count():
        asked = play.join(asking, "key", "left").withColumn("ask", F.coalesce("ask", F.lit(False)))
        asked = materialise(asked.join(map_arrow(sets, short, "key long, own binary"), "key"), "asked")
        found = neighbours(asked, most, -1, least, filings(asked, words)).where("size(firsts) > 0")
        pairs = one_each(found) if most == 1 else found.select("key", F.explode("firsts").alias("first")).distinct()
        also = materialise(alike(pairs, sets, least), "alike")
        gone = gone.unionByName(also)
        # others may be left where more than so many seemed alike by 32 bits of each hash and none was, or files differed
        rest = found.join(also, "key", "left_anti").where(F.lit(most == 1) | F.col("more"))
        asking, most = materialise(rest.select("key").distinct().withColumn("ask", F.lit(True)), "asking"), most * 16
    return gone.distinct()


def keep_one(docs: DataFrame, shingle: int = WORDS, least: float = ALIKE) -> DataFrame:
    """The documents without a near copy before them (by id; Jaccard similarity of the shingles `least` or more), with all columns
    of docs. Of rows with equal ids those with different shingles are documents of their own; of equal ones the first text
    stays. Rows without an id stay: nothing tells which of them is first."""
    found = materialise(marks(docs, shingle), "marks")
    nodes = materialise(found.groupBy("key").agg(F.min("doc_id").alias("rep"), F.first("n").alias("n"), F.first("fp").alias("fp")), "nodes")
    stay = nodes.join(later_copies(docs, nodes, shingle, least), "key", "left_anti").where("rep is not null").select(F.col("rep").alias("doc_id"), "key")
    stay = materialise(stay, "stay")
    many = found.where("doc_id is not null").groupBy("doc_id").agg(F.count("*").alias("n")).where("n > 1").select("doc_id")
    shared = materialise(many, "shared")
    cols = docs.columns
    if not shared.limit(1).count():
        return docs.join(stay.select("doc_id").distinct(), "doc_id", "left_semi").select(*cols).unionByName(docs.where("doc_id is null"))
    once = stay.select("doc_id").distinct().join(shared, "doc_id", "left_anti")
    out = docs.join(once, "doc_id", "left_semi").select(*cols)

    @F.pandas_udf("long")
    def key_of(text: pd.Series) -> pd.Series:
        return pd.Series([set_key(shingle_set(t, shingle)) for t in text], dtype="int64")

    clash = docs.join(shared, "doc_id", "left_semi").select(F.struct(*cols).alias("__row"), F.col("doc_id").alias("__id"), F.col("text").alias("__text"), key_of("text").alias("__key"))
    clash = clash.join(stay.select(F.col("doc_id").alias("__id"), F.col("key").alias("__key")), ["__id", "__key"], "left_semi")
    first = clash.groupBy("__id", "__key").agg(F.min_by("__row", F.coalesce("__text", F.lit(""))).alias("__row")).select("__row.*")
    return out.unionByName(first).unionByName(docs.where("doc_id is null"))
