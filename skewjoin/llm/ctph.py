"""Context-triggered piecewise hashing (operator 7).

A rolling hash over seven bytes ends a piece where it hits a value modulo the block size; each piece gives one of 64
signature characters. A text's block size is the smallest (3 times a power of two) that keeps the signature within 64
pieces; the fingerprint holds the signatures at that block size and at twice it. Two fingerprints are compared at equal
block sizes, or where one's is twice the other's: insertions and deletions turn one signature into the other, and their
number against both lengths gives a likeness from 0 to 1. Signatures without a common run of seven characters have
likeness 0. Both hashes are computed with whole-array arithmetic, and the edit distances of many pairs at once, a bit for
each character of a signature.

Documents are compared with an edited text made with the next document's start. Rows are dealt into ranges of ids with a
copy of each range's first document in the range before, so a neighbour is always at hand; only the ranges' first
ids reach the driver.

Null text is empty; an empty text has an empty signature, and equal fingerprints have likeness 1. Rows with equal ids
follow each other in the order of their texts; a null id comes first. The last document's next is the first; a single
document is its own next. An empty table gives no rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

ALPHABET = b"ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/"
WINDOW, LEAST, LENGTH, RUN = 7, 3, 64, 7
ONE = np.uint64(1)
_ODD = np.uint64(0x9E3779B97F4A7C15)
_LETTERS = np.frombuffer(ALPHABET, np.uint8)
#: Ranges of ids, each one task's rows in order, which it takes as a stream.
MOST_RANGES = 5000
SCHEMA = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def rolling(b: np.ndarray) -> np.ndarray:
    """At each byte, a 32-bit hash of the last seven bytes (fewer at the start)."""
    h = np.zeros(len(b), np.uint32)
    wide = b.astype(np.uint32) + np.uint32(1)
    for j in range(min(WINDOW, len(b))):
        h[j:] += wide[: len(b) - j] * np.uint32(pow(0x01000193, j + 1, 1 << 32))
    h ^= h >> np.uint32(15)
    h *= np.uint32(0x2C1B3C6D)
    h ^= h >> np.uint32(13)
    return h


#: Pieces are hashed in parts of this many bytes, with powers of an odd number and of its inverse.
_PART = 1 << 16
_POWERS = np.cumprod(np.r_[np.uint64(1), np.full(_PART, _ODD)])
_BACK = np.cumprod(np.r_[np.uint64(1), np.full(_PART, np.uint64(pow(int(_ODD), -1, 1 << 64)))])


def pieces(b: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A 6-bit hash of each piece, for ascending exclusive ends."""
    starts = np.r_[0, ends[:-1]]
    out = np.zeros(len(ends), np.uint64)
    for lo in range(0, len(b), _PART):
        x = b[lo : lo + _PART].astype(np.uint64) + ONE
        sums = np.r_[np.uint64(0), np.cumsum(x * _POWERS[: len(x)])]
        a, z = np.searchsorted(ends, lo, "right"), np.searchsorted(starts, lo + len(x), "left")
        s, e = np.maximum(starts[a:z], lo) - lo, np.minimum(ends[a:z], lo + len(x)) - lo
        here = (sums[e] - sums[s]) * _BACK[s]
        if z > a and starts[a] < lo:  # the piece began in an earlier part
            here[:1] *= np.uint64(pow(int(_ODD), lo - int(starts[a]), 1 << 64))
        out[a:z] += here
    out ^= out >> np.uint64(31)
    out *= np.uint64(0xBF58476D1CE4E5B9)
    return (out >> np.uint64(58)).astype(np.int64)


def signature(text: str) -> tuple[int, bytes, bytes]:
    """(block size, signature at it, signature at twice it)."""
    b = np.frombuffer(text.encode("utf-8", "surrogatepass"), np.uint8)
    if not len(b):
        return LEAST, b"", b""
    h = rolling(b)
    k = max(0, int(np.ceil(np.log2(max(1.0, len(b) / (LEAST * LENGTH))))))
    # triggers at twice a block size are triggers at the block size
    cut = {j: np.flatnonzero(h % np.uint32(LEAST << j) == (LEAST << j) - 1) + 1 for j in (k, k + 1)}
    while k and len(cut[k]) < LENGTH // 2:
        k -= 1
        cut[k] = np.flatnonzero(h % np.uint32(LEAST << k) == (LEAST << k) - 1) + 1
    while len(cut[k]) >= LENGTH:
        k += 1
        if k + 1 not in cut:
            cut[k + 1] = np.flatnonzero(h % np.uint32(LEAST << (k + 1)) == (LEAST << (k + 1)) - 1) + 1
    out = []
    for j in (k, k + 1):
        ends = cut[j][: LENGTH - 1] if len(cut[j]) >= LENGTH else cut[j]
        ends = ends if len(ends) and ends[-1] == len(b) else np.r_[ends, len(b)]
        out.append(_LETTERS[pieces(b, ends)].tobytes())
    return LEAST << k, out[0], out[1]


def show(s: tuple[int, bytes, bytes]) -> str:
    return f"{s[0]}:{s[1].decode()}:{s[2].decode()}"


def runs(s: bytes) -> set[bytes]:
    return {s[i : i + RUN] for i in range(len(s) - RUN + 1)}


def padded(signatures: list[bytes]) -> np.ndarray:
    out = np.zeros((len(signatures), max((len(s) for s in signatures), default=0)), np.uint8)
    for i, s in enumerate(signatures):
        out[i, : len(s)] = np.frombuffer(s, np.uint8)
    return out


def common(a: list[bytes], b: list[bytes]) -> np.ndarray:
    """Length of the longest common subsequence of each pair of signatures (at most 64 characters each)."""
    n = len(a)
    match, every = np.zeros((n, 256), np.uint64), np.arange(n)
    first, text = padded(a), padded(b)
    for j in range(first.shape[1]):
        match[every, first[:, j]] |= ONE << np.uint64(j)
    match[:, 0] = 0  # the padding
    v, at = np.full(n, ~np.uint64(0)), np.arange(n)
    for j in range(text.shape[1]):
        u = v & match[at, text[:, j]]
        v = (v + u) | (v - u)
    keep = np.array([(1 << len(s)) - 1 for s in a], np.uint64)
    return np.bitwise_count(~v & keep).astype(np.int64)


def likeness(pairs: list[tuple[tuple[int, bytes, bytes], tuple[int, bytes, bytes]]]) -> np.ndarray:
    """Of each pair of fingerprints, from 0 to 1."""
    best = np.zeros(len(pairs))
    at, a, b = [], [], []
    for i, (x, y) in enumerate(pairs):
        if x == y:
            best[i] = 1.0
            continue
        tries = [(x[1], y[1]), (x[2], y[2])] if x[0] == y[0] else [(x[2], y[1])] if 2 * x[0] == y[0] else [(x[1], y[2])] if x[0] == 2 * y[0] else []
        for s, t in tries:
            if s and t and not runs(s).isdisjoint(runs(t)):
                at.append(i)
                a.append(s)
                b.append(t)
    if at:
        total = np.array([len(s) + len(t) for s, t in zip(a, b, strict=True)])
        np.maximum.at(best, np.array(at), 1 - (total - 2 * common(a, b)) / total)
    return best


def edited(text: str, following: str) -> str:
    """The last half of the text's code points replaced by the first as many (or all) of the next text."""
    half = len(text) // 2
    return text[: len(text) - half] + following[:half]


def compare(rows: list[tuple[int | None, str]], last_next: str | None) -> dict:
    """Output columns for rows in order; the last one's next is `last_next` (None: it has no row of its own)."""
    texts = [t for _, t in rows]
    after = texts[1:] + ([last_next] if last_next is not None else [])
    own = [signature(t) for t in texts] + ([signature(last_next)] if last_next is not None else [])
    n = len(after)
    changed = [edited(t, f) for t, f in zip(texts, after, strict=False)]
    new = [signature(t) for t in changed]
    return {
        "doc_id": [rows[i][0] for i in range(n)], "n_chars": [len(t) for t in texts[:n]],
        "edited_sha256": [hashlib.sha256(t.encode("utf-8", "surrogatepass")).hexdigest() for t in changed],
        "fingerprint": [show(s) for s in own[:n]], "edited_fingerprint": [show(s) for s in new],
        "near_edited": likeness(list(zip(own[:n], new, strict=True))), "near_next": likeness(list(zip(own[:n], own[1 : n + 1], strict=True))),
    }


def fingerprint_neighbours(docs: DataFrame, rows_per_range: int = 2000, chunk: int = 400) -> DataFrame:
    """One row for each document (see SCHEMA)."""
    spark = docs.sparkSession
    d = docs.select("doc_id", F.coalesce("doc_id", F.lit(-(1 << 63))).alias("k"), F.coalesce("text", F.lit("")).alias("text"))
    n = d.count()
    if not n:
        return spark.createDataFrame([], SCHEMA)
    ranges = min(MOST_RANGES, -(-n // rows_per_range))
    cuts = d.approxQuantile("k", [i / ranges for i in range(1, ranges)], max(0.2 / ranges, 1e-4)) if ranges > 1 else []
    low, high = -(1 << 63), (1 << 63) - 1  # the numbers come as doubles, which may be rounded beyond
    marks = np.array(sorted({min(high, max(low, int(x))) for x in cuts}), np.int64)  # at most one number a range

    @F.pandas_udf("int")
    def part(k: pd.Series) -> pd.Series:
        return pd.Series(np.searchsorted(marks, k.to_numpy(), "right").astype(np.int32))

    first = sorted((r["part"], r["k"]) for r in d.select("k").groupBy(part("k").alias("part")).agg(F.min("k").alias("k")).collect())
    keys = np.array([k for _, k in first], np.int64)  # each range's first id
    parts = np.array([p for p, _ in first], np.int32)

    @F.pandas_udf("int")
    def range_before(k: pd.Series) -> pd.Series:
        at = np.searchsorted(keys, k.to_numpy(), "right") - 1
        return pd.Series(np.where(keys[at] == k.to_numpy(), parts[at - 1], -1).astype(np.int32))  # the first's is the last: a circle

    dealt = d.withColumns({"part": part("k"), "prior": range_before("k")})
    copy = F.array(F.struct(F.col("part").alias("part"), F.lit(0).alias("copy")), F.struct(F.col("prior").alias("part"), F.lit(1).alias("copy")))
    dealt = dealt.select("doc_id", "k", "text", F.explode(F.filter(copy, lambda x: x["part"] >= 0)).alias("to")).select("to.part", "to.copy", "k", "doc_id", "text")

    arrow = to_arrow_schema(T.StructType.fromDDL(SCHEMA))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows: list[tuple[int | None, str]] = []
        now, closed = None, True

        def out(last_next: str | None) -> pa.RecordBatch:
            got = compare(rows, last_next)
            return pa.RecordBatch.from_arrays([pa.array(got[f.name], f.type) for f in arrow], schema=arrow)

        for b in batches:
            cols = [b.column(i).to_pylist() for i in (0, 1, 3, 4)]
            for p, is_copy, doc, text in zip(*cols, strict=True):
                if p != now:
                    rows, now, closed = [], p, False
                if closed:
                    continue  # further rows with the next range's first id
                if is_copy:
                    yield out(text)
                    closed = True
                    continue
                rows.append((doc, text))
                if len(rows) > chunk:
                    yield out(None)
                    rows = rows[-1:]

    return dealt.repartition("part").sortWithinPartitions("part", "copy", "k", "text").mapInArrow(run, SCHEMA)
