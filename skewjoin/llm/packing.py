"""Best-fit packing of token sequences by exact complements (operator 9).

Documents become id lists with an end id; those longer than a sequence are cut into full pieces (the first
may be shorter). Only the histogram of piece lengths reaches the driver (at most `size` numbers, whatever the
corpus). There, gaps are filled exactly from sums of one, two or three available lengths, in bulk; what no exact
combination takes is placed best fit, longest first. The plan says which ranks of which length go where, and
pieces find their place from their rank, so no piece is collected.

Null text is empty (one end id); repeated rows are packed each for itself; an empty table gives no rows.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import map_arrow, materialise

PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long, pid long, rank long"
SIZE, END = 2048, 0

_ENCODERS: dict[str, object] = {}


def encoder(path: str):
    """text -> uint32 ids of the byte-level BPE file: its ranks run in the quicker tiktoken engine, which gives the same
    ids; a text with a special token's string goes through the tokenizers library itself."""
    if path in _ENCODERS:
        return _ENCODERS[path]
    import json

    from skewjoin import _tokenizer_assets
    import tiktoken
    from tokenizers import Tokenizer

    spec = json.load(open(path, encoding="utf-8"))
    shown = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or 174 <= b <= 255]
    hidden = [b for b in range(256) if b not in shown]
    to_byte = {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(hidden)}
    special = {t["content"] for t in spec.get("added_tokens", [])}
    ranks = {bytes(to_byte[c] for c in token): i for token, i in spec["model"]["vocab"].items() if token not in special}
    quick = tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    whole: list = []

    def encode(text: str) -> np.ndarray:
        if any(s in text for s in special):
            if not whole:
                whole.append(Tokenizer.from_file(path))
            return np.array(whole[0].encode(text, add_special_tokens=False).ids, np.uint32)
        return np.array(quick.encode_ordinary(text), np.uint32)

    return _ENCODERS.setdefault(path, encode)


def tokenizer_path(path: str | None = None) -> str:
    if path:
        return path
    from skewjoin import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def cuts(n: int, size: int = SIZE) -> list[tuple[int, int]]:
    """(start, length) of the pieces of n ids: full ones at the end, the rest first."""
    head = n % size or min(n, size)
    return [(0, head)] + [(s, size) for s in range(head, n, size)]


def pieces(docs: DataFrame, path: str | None = None, size: int = SIZE, end: int = END) -> DataFrame:
    """A row for each piece, with a rank among the pieces of its length in its task."""

    def rows(cols: dict) -> Iterator[dict]:
        encode, pid = encoder(tokenizer_path(path)), TaskContext.get().partitionId()
        out: dict[str, list] = {k: [] for k in ("doc_id", "piece", "start", "length", "ids_crc32", "pid", "rank")}
        if state.get("task") != (key := (TaskContext.get().stageId(), pid, TaskContext.get().taskAttemptId())):
            state.clear()
            state.update(task=key, seen=[0] * (size + 1))
        seen = state["seen"]
        for doc, text in zip(cols["doc_id"], cols["text"], strict=True):
            ids = np.append(encode(text or ""), np.uint32(end)).astype("<u4")
            for i, (s, n) in enumerate(cuts(len(ids), size)):
                for k, v in zip(out, (doc, i, s, n, zlib.crc32(ids[s : s + n].tobytes()), pid, seen[n]), strict=True):
                    out[k].append(v)
                seen[n] += 1
        yield out

    state: dict = {}
    return map_arrow(docs.select("doc_id", "text"), rows, PIECES)


class _Counts:
    """Available lengths, and an index of the sums of two of them."""

    def __init__(self, counts: dict[int, int], size: int):
        self.n = np.zeros(size + 1, np.int64)
        for k, v in counts.items():
            self.n[k] = v
        self.pairs: np.ndarray | None = None

    def take(self, parts: list[int], most: int) -> int:
        """How often all parts can be taken together; takes them."""
        lengths, uses = np.unique(parts, return_counts=True)
        times = int(min(most, (self.n[lengths] // uses).min()))
        if times > 0:
            self.n[lengths] -= times * uses
            if (self.n[lengths] < 2).any():
                self.pairs = None
        return max(times, 0)

    def pair(self, total: int) -> list[int] | None:
        if total < 2:
            return None
        a = np.arange(1, total // 2 + 1)
        ok = (self.n[a] > 0) & (self.n[total - a] > 0) & ((2 * a != total) | (self.n[a] > 1))
        found = np.flatnonzero(ok)
        return [int(a[found[0]]), int(total - a[found[0]])] if len(found) else None

    def triple(self, total: int) -> list[int] | None:
        if total < 3:
            return None
        if self.pairs is None:
            there = (self.n > 0).astype(np.float32)
            sums = np.convolve(there, there)
            sums[np.flatnonzero(self.n == 1) * 2] -= 1  # one piece isn't a pair
            self.pairs = sums > 0.5
        a = np.arange(1, total - 1)
        for x in a[(self.n[a] > 0) & self.pairs[total - a]][::-1]:
            self.n[x] -= 1
            rest = self.pair(int(total - x))
            self.n[x] += 1
            if rest:
                return [int(x), *rest]
        return None


def plan(counts: dict[int, int], size: int = SIZE) -> list[tuple[list[int], int]]:
    """Sequences as (lengths in it, how many such sequences): exact complements first, then best fit."""
    c, out = _Counts(counts, size), []
    out += [([size], int(c.n[size]))] if c.n[size] else []
    c.n[size] = 0
    for longest in range(size - 1, 0, -1):
        for find in (lambda g: [g] if c.n[g] > 0 else None, c.pair, c.triple):
            while c.n[longest] > 0:
                c.n[longest] -= 1
                rest = find(size - longest)
                c.n[longest] += 1
                if not rest or not (times := c.take([longest, *rest], int(c.n[longest]))):
                    break
                out.append(([longest, *rest], times))
    open_: dict[int, list[tuple[list[int], int]]] = {}
    for length in range(size - 1, 0, -1):
        left = int(c.n[length])
        while left:
            gap = min((g for g in open_ if g >= length), default=None)
            if gap is None:
                each = size // length
                full, rest = divmod(left, each)
                for parts, times in (([length] * each, full), ([length] * rest, 1)):
                    if times and parts:
                        open_.setdefault(size - sum(parts), []).append((parts, times))
                left = 0
                continue
            parts, times = open_[gap].pop()
            used = min(times, left)
            if times > used:
                open_[gap].append((parts, times - used))
            if not open_[gap]:
                del open_[gap]
            open_.setdefault(gap - length, []).append(([*parts, length], used))
            left -= used
    return out + [x for group in open_.values() for x in group]


def places(patterns: list[tuple[list[int], int]], size: int = SIZE) -> dict[int, np.ndarray]:
    """For each length rows (first rank, first sequence, offset), by first rank; full pieces are left out."""
    used: dict[int, int] = {}
    out: dict[int, list] = {}
    sequence = 0
    for parts, times in patterns:
        if parts == [size]:
            continue
        offset = 0
        for length in parts:
            rank = used.get(length, 0)
            out.setdefault(length, []).append((rank, sequence, offset))
            used[length] = rank + times
            offset += length
        sequence += times
    return {k: np.array(v, np.int64) for k, v in out.items()}


def pack(docs: DataFrame, path: str | None = None, size: int = SIZE, end: int = END) -> DataFrame:
    """One row for each piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset.

    A full piece is a sequence of its own (a negative id made from its task and rank); others get ids from 0.
    """
    p = materialise(pieces(docs, path, size, end), "pieces")
    by_task = p.where(F.col("length") < size).groupBy("pid", "length").agg(F.count("*").alias("n"))
    by_task = materialise(by_task, "lengths")
    counts = {r["length"]: r["n"] for r in by_task.groupBy("length").agg(F.sum("n").alias("n")).collect()}  # below `size` rows
    where = places(plan(counts, size), size)
    # tasks x lengths rows: grows with the corpus, so it meets the pieces by an exchange
    before = by_task.select("pid", "length", (F.sum("n").over(Window.partitionBy("length").orderBy("pid")) - F.col("n")).alias("before"))

    def rows(cols: dict) -> Iterator[dict]:
        length, rank = np.array(cols["length"], np.int64), np.array(cols["rank"], np.int64) + np.array(cols["before"], np.int64)
        sequence, offset = np.zeros(len(rank), np.int64), np.zeros(len(rank), np.int64)
        for n in np.unique(length):
            at = np.flatnonzero(length == n)
            rows_ = where[int(n)]
            k = np.searchsorted(rows_[:, 0], rank[at], side="right") - 1
            sequence[at] = rows_[k, 1] + rank[at] - rows_[k, 0]
            offset[at] = rows_[k, 2]
        yield {k: cols[k] for k in ("doc_id", "piece", "start", "length", "ids_crc32")} | {"sequence_id": sequence, "offset": offset}

    schema = "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long"
    placed = map_arrow(p.where(F.col("length") < size).join(before.hint("merge"), ["pid", "length"]), rows, schema)
    full = p.where(F.col("length") == size).select("doc_id", "piece", "start", "length", "ids_crc32", (-F.lit(1) - F.shiftleft("pid", 32) - F.col("rank")).alias("sequence_id"), F.lit(0).cast("long").alias("offset"))
    return placed.unionByName(full)
