"""Benchmark decontamination by suffix arrays over the training text (operator 8).

Every batch of documents is a shard: its words become ids of the benchmark's vocabulary (0: a word that no item
has, or the end of a document). A suffix that starts with a 0 matches nothing, and one whose first words together
occur nowhere in the benchmark can't hold a window; the shard's suffix array is built over the others, ordered by
their first words. Every suffix of every item is then binary-searched in it, which gives the interval of training
suffixes with that window, their places and, along the diagonals, the longest verbatim matches.

Documents are whole in a shard, so nothing is shuffled. The benchmark is a query set: it is read in blocks of at
most `block_words` words, each block a bounded broadcast searched against all documents.

Null and empty texts have no words: no hit as a document, no window as an item. Repeated documents are searched
each for itself; repeated items each count. An empty benchmark leaves every document clean.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import map_arrow

#: Bytes of words: digits and letters in lower case, and all beyond ASCII; any other byte parts words.
WORD_BYTES = bytes(c + 32 if 65 <= c <= 90 else c if 48 <= c <= 57 or 97 <= c <= 122 or c > 127 else 32 for c in range(256))
SCHEMA = "doc_id long, n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean, longest_match long"


def words(text: str | None) -> list[bytes]:
    return (text or "").encode("utf-8", "surrogatepass").translate(WORD_BYTES).split()


class TestSuffixes:
    """The suffixes of a block of items, as sorted keys of their first words."""

    __test__ = False

    def __init__(self, items: list[tuple[str, list[bytes]]], window: int):
        self.window, self.items = window, items
        self.vocabulary: dict[bytes, int] = {}
        rows, self.owner, self.place, sizes, whole = [], [], [], [], []
        for i, (_, ws) in enumerate(items):
            ids = [self.vocabulary.setdefault(w, len(self.vocabulary) + 1) for w in ws]
            size = min(window, len(ids))
            whole.append(len(ids))
            for p in range(len(ids) - size + 1 if ids else 0):
                rows.append(ids[p : p + size] + [0] * (window - size))
                self.owner.append(i)
                self.place.append(p)
                sizes.append(size)
        self.keys = np.array(rows, ">u4").reshape(-1, window)
        self.sizes, self.owner, self.place = np.array(sizes, np.int64), np.array(self.owner, np.int64), np.array(self.place, np.int64)
        self.short = int(self.sizes.min()) if rows else 0
        depth = min(3, self.short)
        self.depth = depth
        self.starts = np.unique(self._mix(self.keys.astype(np.uint64), depth)) if rows else np.zeros(0, np.uint64)

    @staticmethod
    def _mix(cols: np.ndarray, depth: int) -> np.ndarray:
        h = np.zeros(len(cols), np.uint64)
        for j in range(depth):
            h = (h ^ cols[:, j]) * np.uint64(0x9E3779B97F4A7C15)
            h ^= h >> np.uint64(29)
        return h

    def search(self, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Pairs (training position, test suffix) whose window is verbatim there, in a shard of ids that ends with zeros."""
        none = np.zeros(0, np.int64)
        at = np.flatnonzero(ids[: len(ids) - self.window] > 0)
        if not len(at) or not len(self.starts):
            return none, none
        lead = np.stack([ids[at + j] for j in range(self.depth)], 1)
        at = at[(lead > 0).all(1)]
        got = self._mix(np.stack([ids[at + j] for j in range(self.depth)], 1).astype(np.uint64), self.depth)
        k = np.searchsorted(self.starts, got)
        at = at[(k < len(self.starts)) & (self.starts[np.minimum(k, len(self.starts) - 1)] == got)]
        if not len(at):
            return none, none
        cols = ids[at[:, None] + np.arange(self.window)]
        # nothing after a word that no item has can take part in a match
        cols = np.where(np.cumprod(cols > 0, axis=1) > 0, cols, 0).astype(">u4")
        suffixes = np.ascontiguousarray(cols).view(f"V{4 * self.window}").ravel()
        order = np.argsort(suffixes, kind="stable")
        array, at = suffixes[order], at[order]
        low, high = self.keys, self.keys.copy()
        high[np.arange(self.window)[None, :] >= self.sizes[:, None]] = 0xFFFFFFFF
        as_void = lambda m: np.ascontiguousarray(m).view(f"V{4 * self.window}").ravel()
        lo, hi = np.searchsorted(array, as_void(low), "left"), np.searchsorted(array, as_void(high), "right")
        n = hi - lo
        test = np.repeat(np.arange(len(n)), n)
        inside = np.arange(len(test)) - np.repeat(np.cumsum(n) - n, n)
        return at[np.repeat(lo, n) + inside], test


def longest(position: np.ndarray, test: np.ndarray, tests: TestSuffixes) -> np.ndarray:
    """For each pair, the length of the verbatim match of its item that starts or goes on there: windows that follow each
    other on a diagonal are one match."""
    item = tests.owner[test]
    order = np.lexsort((position, position - tests.place[test], item))
    p, i, d = position[order], item[order], (position - tests.place[test])[order]
    new = np.r_[True, (i[1:] != i[:-1]) | (d[1:] != d[:-1]) | (p[1:] != p[:-1] + 1)]
    first = np.flatnonzero(new)
    length = np.diff(np.r_[first, len(p)]) - 1 + tests.sizes[test[order]][first]
    out = np.empty(len(p), np.int64)
    out[order] = np.repeat(length, np.diff(np.r_[first, len(p)]))
    return out


def found_in(texts: list, tests: TestSuffixes, shard_words: int) -> Iterator[tuple[int, int, list[int], list[list[int]]]]:
    """Shard by shard, for each text: its number of words, the longest match, the hit words' places, the items found."""
    get, lo = tests.vocabulary.get, 0
    while lo < len(texts):
        parts, sizes, total, hi = [], [], 0, lo
        while hi < len(texts) and (hi == lo or total < shard_words):
            ws = words(texts[hi])
            ids = np.zeros(len(ws) + 1, np.int64)
            ids[: len(ws)] = [x or 0 for x in map(get, ws)]
            parts.append(ids)
            sizes.append(len(ws))
            total += len(ids)
            hi += 1
        ids = np.concatenate([*parts, np.zeros(tests.window + 1, np.int64)])
        starts = np.cumsum([0, *(s + 1 for s in sizes)])
        p, test = tests.search(ids)
        hit: list[list[int]] = [[] for _ in sizes]
        found: list[list[int]] = [[] for _ in sizes]
        best = np.zeros(len(sizes), np.int64)
        if len(p):
            doc = np.searchsorted(starts, p, "right") - 1
            np.maximum.at(best, doc, longest(p, test, tests))
            edge = np.zeros(len(ids) + tests.window + 1, np.int64)  # +1 where a window starts, -1 where it ends
            np.add.at(edge, p, 1)
            np.add.at(edge, p + tests.sizes[test], -1)
            covered = np.flatnonzero(np.cumsum(edge) > 0)
            by = np.searchsorted(starts, covered, "right") - 1
            cut = np.searchsorted(by, np.arange(len(sizes) + 1))
            for k in np.unique(by).tolist():
                hit[k] = (covered[cut[k] : cut[k + 1]] - starts[k]).tolist()
            for k, i in np.unique(np.stack([doc, tests.owner[test]], 1), axis=0).tolist():
                found[k].append(i)
        yield from zip(sizes, best.tolist(), hit, found, strict=True)
        lo = hi


def item_blocks(benchmark: DataFrame, block_words: int) -> Iterator[list[tuple[str, list[bytes]]]]:
    """The items with words, in blocks: the driver reads one block at a time."""
    block, n = [], 0
    for r in benchmark.select(F.col("item_id").cast("string").alias("item_id"), "text").toLocalIterator():
        if ws := words(r["text"]):
            block.append((r["item_id"] or "", ws))
            n += len(ws)
        if n >= block_words:
            yield block
            block, n = [], 0
    if block:
        yield block


def search_block(docs: DataFrame, items: list, window: int, last: bool, shard_words: int = 2_000_000) -> DataFrame:
    """Adds a block's hits to those of the blocks before; the last block gives the rows of SCHEMA."""
    held: dict = {}

    def rows(cols: dict) -> Iterator[dict]:
        if "tests" not in held:
            held["tests"] = TestSuffixes(items, window)
        n_words, best, hit, names = [], [], [], []
        for (n, b, h, f), h0, i0, b0 in zip(found_in(cols["text"], held["tests"], shard_words), cols["hit"], cols["items"], cols["longest_match"], strict=True):
            n_words.append(n)
            best.append(max(b, b0))
            hit.append(sorted({*h, *h0}) if h0 else h)
            names.append([*i0, *(items[k][0] for k in f)])
        if not last:
            yield {"doc_id": cols["doc_id"], "text": cols["text"], "hit": hit, "items": names, "longest_match": best}
            return
        yield {
            "doc_id": cols["doc_id"], "n_words": n_words, "n_hit": [len(h) for h in hit], "n_items": [len(x) for x in names],
            "items_sha256": [hashlib.sha256(",".join(sorted(x)).encode()).hexdigest() for x in names],
            "contaminated": [len(h) > 0 for h in hit], "longest_match": best,
        }

    return map_arrow(docs, rows, SCHEMA if last else CARRIED)


CARRIED = "doc_id long, text string, hit array<int>, items array<string>, longest_match long"


def decontaminate(docs: DataFrame, benchmark: DataFrame, window: int = 10, block_words: int = 1_000_000) -> DataFrame:
    """One row for each document (see SCHEMA): the hit words, the items with an occurring window, the longest match."""
    state = docs.select("doc_id", "text", F.array().cast("array<int>").alias("hit"), F.array().cast("array<string>").alias("items"), F.lit(0).cast("long").alias("longest_match"))
    before = None
    for block in item_blocks(benchmark, block_words):
        if before is not None:
            state = search_block(state, before, window, last=False)
        before = block
    return search_block(state, before or [], window, last=True)


def clean(docs: DataFrame, benchmark: DataFrame, window: int = 10, block_words: int = 1_000_000) -> DataFrame:
    """The documents without any hit, with all their columns; each row is judged by its own text."""
    out = docs
    for block in item_blocks(benchmark, block_words):
        out = _without(out, block, window)
    return out


def _without(docs: DataFrame, items: list, window: int, shard_words: int = 2_000_000) -> DataFrame:
    held: dict = {}

    def run(batches):
        import pyarrow as pa

        if "tests" not in held:
            held["tests"] = TestSuffixes(items, window)
        for b in batches:
            for lo in range(0, b.num_rows, 2000):
                part = b.slice(lo, 2000)
                keep = [not h for _, _, h, _ in found_in(part.column(part.schema.get_field_index("text")).to_pylist(), held["tests"], shard_words)]
                yield part.filter(pa.array(keep, pa.bool_()))

    return docs.mapInArrow(run, docs.schema)
