"""Removal of long repeated byte strings by induced suffix sorting (operator 10).

A byte goes if a string of `length` bytes over it starts anywhere else too. Suffixes are sorted by induction from a
sample: from each start, the `core`-byte string with the least hash in the window is the start's anchor (the leftmost
of equals), so equal windows have equal anchors at equal places, and about two in `length` bytes are anchors. Only
anchors whose core occurs twice are followed. Their suffixes are the sampled ones: they are sorted externally (Spark's
exchange sorts and merges runs from disk, a partition being far smaller than a shard), with common-prefix values to
the right and, by the bytes before them, to the left. Every other suffix takes its order and its common prefixes from
its anchor's: the one `a` bytes before is told apart by the class of its first `a` bytes and the class of the
`length - a` bytes from the anchor on, both read off the sample's common-prefix values.

A core that over `hot` places share isn't gathered into one task: its windows are counted one by one under a hash of all
their bytes, with partial sums on the map side.

Beside that, passages of more than 50 words that another document has too are counted, however short their words: the same
search over a text's words, two bytes of hash each, told apart by document. Rows with equal ids and texts count as one
document there.

Null text is empty. Repeated rows count as documents of their own. Matches never cross documents. Very long texts are
scanned in overlapping parts. An empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, map_arrow, materialise

LENGTH, CORE = 400, 50
#: Words of a passage and of its core; each word is two bytes in the search.
PASSAGE, WORD_CORE, UNIT = 51, 8, 2
SCHEMA = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, n_passage_words long"
_PART = 1 << 19
_ODD = 0x9E3779B97F4A7C15
_POS = np.uint64(20)  # bits of a place in a part


def _powers(base: int, n: int) -> np.ndarray:
    return np.cumprod(np.r_[np.uint64(1), np.full(n, np.uint64(base))])


_TABLES: dict[int, np.ndarray] = {}


def core_hashes(b: np.ndarray, core: int) -> np.ndarray:
    """A 64-bit hash of the `core` bytes from each place on."""
    if not _TABLES:
        _TABLES[0], _TABLES[1] = _powers(_ODD, 1 << 20), _powers(pow(_ODD, -1, 1 << 64), 1 << 20)
    n = len(b)
    sums = np.zeros(n + 1, np.uint64)
    np.cumsum((b.astype(np.uint64) + np.uint64(1)) * _TABLES[0][:n], out=sums[1:])
    h = (sums[core:] - sums[: n - core + 1]) * _TABLES[1][: n - core + 1]
    h ^= h >> np.uint64(32)
    h *= np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(29)
    return h


def least(v: np.ndarray, width: int) -> np.ndarray:
    """Minimum of each `width` values in a row."""
    n = len(v) - width + 1
    pad = -len(v) % width
    blocks = np.r_[v, np.full(pad, ~np.uint64(0))].reshape(-1, width)
    ahead = np.minimum.accumulate(blocks, axis=1).ravel()
    back = np.minimum.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(back[:n], ahead[width - 1 : width - 1 + n])


def anchors(data: bytes, length: int = LENGTH, core: int = CORE, unit: int = 1) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(core hash, anchor, first start, last start) for each run of starts with one anchor; all at multiples of `unit`."""
    found = []
    step = _PART - length + unit
    for lo in range(0, len(data) - length + 1, step):
        b = np.frombuffer(data, np.uint8, min(_PART, len(data) - lo), lo)
        h = core_hashes(b, core)[::unit]
        at = least((h >> _POS << _POS) | np.arange(len(h), dtype=np.uint64), (length - core) // unit + 1) & np.uint64((1 << 20) - 1)
        at = at.astype(np.int64)
        first = np.flatnonzero(np.r_[True, at[1:] != at[:-1]])
        last = np.r_[first[1:], len(at)] - 1
        found.append((h[at[first]], at[first] * unit + lo, first * unit + lo, last * unit + lo))
    if not found:
        return np.zeros(0, np.uint64), *(np.zeros(0, np.int64) for _ in range(3))
    return tuple(np.concatenate(x) for x in zip(*found, strict=True))


def word_codes(data: bytes) -> bytes:
    """Two bytes of hash for each word of a text."""
    return np.array([zlib.crc32(w) for w in data.split()], np.uint32).astype("<u2").tobytes()


def keyed(docs: DataFrame) -> DataFrame:
    """Rows with a key of 128 bits from id and text: equal keys are equal rows."""
    d = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    return d.select(F.xxhash64("doc_id", "text").alias("k1"), F.xxhash64("text", F.length("text"), "doc_id").alias("k2"), "doc_id", "text")


def _flat(cols: dict, fields: tuple[str, ...]) -> Iterator[tuple]:
    for *key, text in zip(*(cols[k] for k in fields), cols["text"], strict=True):
        yield *key, text.encode("utf-8", "surrogatepass")


def _searched(data: bytes, length: int, core: int, passage: int) -> Iterator[tuple[bool, bytes, int, int, int]]:
    """(by words, what is searched, length, core, unit): the bytes, and the words' codes."""
    if len(data) >= length:
        yield False, data, length, core, 1
    if passage and len(data) >= 2 * passage - 1:
        yield True, word_codes(data), passage * UNIT, min(WORD_CORE, passage) * UNIT, UNIT


def _least_bytes(length: int, passage: int) -> int:
    return min(length, 2 * passage - 1) if passage else length


def _cores(docs: DataFrame, length: int, core: int, passage: int) -> DataFrame:
    """(words, h, n, k1, k2): how often each core is an anchor in each document."""

    def rows(cols: dict) -> Iterator[dict]:
        out: dict[str, list] = {k: [] for k in ("words", "h", "n", "k1", "k2")}
        for a, b, data in _flat(cols, ("k1", "k2")):
            for kind, x, *terms in _searched(data, length, core, passage):
                value, times = np.unique(anchors(x, *terms)[0], return_counts=True)
                n = len(value)
                for k, v in zip(out, (np.full(n, kind), value.view(np.int64), times, np.full(n, a, np.int64), np.full(n, b, np.int64)), strict=True):
                    out[k].append(v)
        if out["h"]:
            yield {k: np.concatenate(v) for k, v in out.items()}

    return map_arrow(docs.where(F.octet_length("text") >= _least_bytes(length, passage)).select("k1", "k2", "text"), rows, "words boolean, h long, n long, k1 long, k2 long")


PLACES = "words boolean, h long, k1 long, k2 long, anchors array<long>, low int, high int, bytes binary"


def _places(docs: DataFrame, length: int, core: int, passage: int) -> DataFrame:
    """The surroundings of each repeated anchor: starts from `high` to `low` bytes before it, and their bytes. Places of
    one document with equal surroundings share a row."""

    def rows(cols: dict) -> Iterator[dict]:
        out: dict[str, list] = {k: [] for k in ("words", "h", "k1", "k2", "anchors", "low", "high", "bytes")}
        for a, b, wanted, data in _flat(cols, ("k1", "k2", "wanted")):
            wanted = np.array(wanted, np.int64)
            for kind, text, *terms in _searched(data, length, core, passage):
                h, x, first, last = anchors(text, *terms)
                h = h.view(np.int64)
                seen: dict[tuple, list[int]] = {}
                for i in np.flatnonzero(np.isin(h, wanted)).tolist():
                    p, q, at = int(first[i]), int(last[i]), int(x[i])
                    seen.setdefault((int(h[i]), at - q, at - p, text[p : q + terms[0]]), []).append(at)
                for (v, low, high, part), at in seen.items():
                    for k, y in zip(out, (kind, v, a, b, at, low, high, part), strict=True):
                        out[k].append(y)
        yield out

    return map_arrow(docs.select("k1", "k2", "wanted", "text"), rows, PLACES)


def classes(strings: list[bytes], group: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Order of the strings within their groups, and common-prefix values with the one before (-1: another group)."""
    n = len(strings)
    m = np.frombuffer(b"".join(s[:width].ljust(width, b"\0") for s in strings), np.uint8).reshape(n, width)
    rank = np.argsort(m.view(f"V{width}").ravel(), kind="stable")
    order = rank[np.argsort(group[rank], kind="stable")]
    s = m[order]
    differ = s[1:] != s[:-1]
    lcp = np.where(differ.any(1), differ.argmax(1), width)
    lcp = np.r_[-1, np.where(group[order][1:] == group[order][:-1], lcp, -1)]
    return order, lcp


def repeated_starts(group: np.ndarray, low: np.ndarray, high: np.ndarray, many: np.ndarray, parts: list[bytes], length: int, core: int, unit: int = 1, doc: np.ndarray | None = None) -> Iterator[tuple[int, int, int]]:
    """(row, from, to): starts so many bytes before the row's anchor whose window occurs again (if `doc` is given, in another
    document), as runs."""
    n = len(parts)
    anchor_at = high  # bytes before the anchor in a part
    right, r_lcp = classes([p[k:] for p, k in zip(parts, anchor_at.tolist(), strict=True)], group, length)
    left, l_lcp = classes([p[:k][::-1] for p, k in zip(parts, anchor_at.tolist(), strict=True)], group, length - core)
    r_class, l_class = np.empty(n, np.int64), np.empty(n, np.int64)
    hit = np.zeros((n, (length - core) // unit + 2), bool)
    # what a row has in common with its neighbours in either order bounds the starts that may repeat
    neighbour = lambda order, lcp: np.maximum(lcp, np.r_[lcp[1:], -1])[np.argsort(order)]
    r_most, l_most = neighbour(right, r_lcp), neighbour(left, l_lcp)
    for a in range(int(low.min()), int(high.max()) + 1, unit):
        there = (low <= a) & (a <= high)
        at = a // unit
        hit[there & many, at] = True
        on = np.flatnonzero(there & (r_most >= length - a) & (l_most >= a))
        if len(on) < 2:
            continue
        r_class[right] = np.cumsum(r_lcp < length - a)
        l_class[left] = np.cumsum(l_lcp < a)
        key = l_class[on] * (n + 1) + r_class[on]
        if doc is None:
            order = np.argsort(key, kind="stable")
            same = np.r_[False, key[order][1:] == key[order][:-1]]
            hit[on[order[same | np.r_[same[1:], False]]], at] = True
        else:
            order = np.lexsort((doc[on], key))
            first = np.flatnonzero(np.r_[True, key[order][1:] != key[order][:-1]])
            size = np.diff(np.r_[first, len(order)])
            d = doc[on][order]
            hit[on[order[np.repeat(d[first] != d[first + size - 1], size)]], at] = True
    edge = np.diff(np.pad(hit, ((0, 0), (1, 1))).astype(np.int8), axis=1)
    row, begin = np.nonzero(edge == 1)
    yield from zip(row.tolist(), (begin * unit).tolist(), ((np.nonzero(edge == -1)[1] - 1) * unit).tolist(), strict=True)


SPANS = "words boolean, k1 long, k2 long, start long, stop long"


def _spans(places: DataFrame, length: int, core: int, passage: int, at_once: int = 20_000) -> DataFrame:
    """Repeated ranges of documents, from places sorted by core."""
    schema = pa.schema([("words", pa.bool_()), *((c, pa.int64()) for c in ("k1", "k2", "start", "stop"))])

    def solve(words, h, k1, k2, xs, low, high, parts) -> Iterator[pa.RecordBatch]:
        words, h, low, high = np.array(words, bool), np.array(h, np.int64), np.array(low, np.int64), np.array(high, np.int64)
        many = np.array([len(x) > 1 for x in xs])
        _, doc = np.unique(np.stack([k1, k2], 1), axis=0, return_inverse=True)
        for kind in (False, True):
            rows = np.flatnonzero(words == kind)
            if not len(rows):
                continue
            group = np.cumsum(np.r_[True, h[rows][1:] != h[rows][:-1]])
            text = [parts[i] for i in rows.tolist()]
            if kind:
                found = repeated_starts(group, low[rows], high[rows], np.zeros(len(rows), bool), text, passage * UNIT, min(WORD_CORE, passage) * UNIT, UNIT, doc.ravel()[rows])
            else:
                found = repeated_starts(group, low[rows], high[rows], many[rows], text, length, core)
            size = passage * UNIT if kind else length
            out = [(kind, k1[r], k2[r], x - b, x - a + size) for i, a, b in found for r in (int(rows[i]),) for x in xs[r]]
            cols = list(zip(*out, strict=True)) or [()] * 5
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, schema, strict=True)], schema=schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[list] = [[] for _ in range(8)]
        for b in batches:
            for lo in range(0, b.num_rows, at_once):
                for c, i in zip(held, range(8), strict=True):
                    c += b.column(i).slice(lo, at_once).to_pylist()
                if len(held[0]) < at_once:
                    continue
                cut = len(held[0]) - 1
                while cut and held[1][cut - 1] == held[1][cut]:
                    cut -= 1
                if cut:  # the last core may go on
                    yield from solve(*(c[:cut] for c in held))
                    held = [c[cut:] for c in held]
        if held[0]:
            yield from solve(*held)

    return places.repartition("h").sortWithinPartitions("h", "words").mapInArrow(run, SPANS)


def _hot_spans(places: DataFrame, length: int, passage: int) -> DataFrame:
    """The same for places of crowded cores: each window under a hash of its bytes."""

    def rows(cols: dict) -> Iterator[dict]:
        out: dict[str, list] = {k: [] for k in ("words", "w1", "w2", "n", "k1", "k2", "starts")}
        for kind, a, b, xs, high, part in zip(*(cols[k] for k in ("words", "k1", "k2", "anchors", "high", "bytes")), strict=True):
            size, unit = (passage * UNIT, UNIT) if kind else (length, 1)
            for i in range(0, len(part) - size + 1, unit):
                d = xxhash.xxh3_128_intdigest(part[i : i + size])
                values = (kind, (d >> 64) - (1 << 63), (d & (1 << 64) - 1) - (1 << 63), len(xs), a, b, [x - high + i for x in xs])
                for k, v in zip(out, values, strict=True):
                    out[k].append(v)
        yield out

    windows = map_arrow(places, rows, "words boolean, w1 long, w2 long, n long, k1 long, k2 long, starts array<long>")
    doc = F.struct("k1", "k2")
    again = windows.groupBy("words", "w1", "w2").agg(F.sum("n").alias("n"), F.min(doc).alias("lo"), F.max(doc).alias("hi"))
    again = again.where((~F.col("words") & (F.col("n") > 1)) | (F.col("words") & (F.col("lo") != F.col("hi")))).select("words", "w1", "w2")
    at = windows.join(again, ["words", "w1", "w2"]).select("words", "k1", "k2", F.explode("starts").alias("start"))
    return at.select("words", "k1", "k2", "start", (F.col("start") + F.when(F.col("words"), passage * UNIT).otherwise(length)).alias("stop"))


def spans(docs: DataFrame, length: int = LENGTH, core: int = CORE, hot: int = 50_000, passage: int = 0) -> DataFrame:
    """(words, k1, k2, start, stop): ranges of keyed documents that occur again, in bytes; and, with `passage` words or more,
    ranges of word codes that another document has."""
    cores = materialise(_cores(docs, length, core, passage), "cores")
    counted = cores.groupBy("words", "h").agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("docs"))
    again = materialise(counted.where(F.when(F.col("words"), F.col("docs")).otherwise(F.col("n")) > 1), "repeated")
    # a common core may be on a third of the rows: a join that adaptive execution splits
    wanted = materialise(cores.join(again, ["words", "h"]).groupBy("k1", "k2").agg(F.collect_set("h").alias("wanted")), "wanted")
    discard(cores)
    places = _places(docs.join(wanted, ["k1", "k2"]), length, core, passage)
    crowded = again.where(F.col("n") > hot).select("words", "h")  # at most the number of anchors over `hot`
    if not crowded.limit(1).count():
        return _spans(places, length, core, passage)
    places = materialise(places, "places")
    common = places.join(F.broadcast(crowded), ["words", "h"], "left_semi")
    rest = places.join(F.broadcast(crowded), ["words", "h"], "left_anti").select(*places.columns)
    return _spans(rest, length, core, passage).unionByName(_hot_spans(common, length, passage))


def merged(ranges: list, n: int) -> list[tuple[int, int]]:
    out: list[list[int]] = []
    for r in sorted((r["start"], r["stop"]) for r in ranges or []):
        if out and r[0] <= out[-1][1]:
            out[-1][1] = max(out[-1][1], r[1])
        else:
            out.append([r[0], min(r[1], n)])
    return [(a, b) for a, b in out]


def remove(docs: DataFrame, length: int = LENGTH, core: int = CORE, hot: int = 50_000, with_text: bool = False, passage: int = PASSAGE) -> DataFrame:
    """One row for each document (see SCHEMA); with_text adds the bytes that stay."""
    d = keyed(docs)
    ranges = spans(d, length, core, hot, passage).groupBy("k1", "k2").agg(F.collect_set(F.struct("words", "start", "stop")).alias("ranges"))
    # written, so that the exchanged texts and surroundings are gone before the texts are exchanged again
    found = materialise(ranges, "ranges")

    def rows(cols: dict) -> Iterator[dict]:
        out: dict[str, list] = {k: [] for k in ("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "n_passage_words", *["kept"] * with_text)}
        for doc, ranges, text in zip(cols["doc_id"], cols["ranges"], cols["text"], strict=True):
            data = text.encode("utf-8", "surrogatepass")
            gone = merged([r for r in ranges or [] if not r["words"]], len(data))
            shared = sum(b - a for a, b in merged([r for r in ranges or [] if r["words"]], 1 << 62)) // UNIT
            kept, at = [], 0
            for a, b in gone:
                kept.append(data[at:a])
                at = b
            kept = b"".join([*kept, data[at:]])
            values = (doc, len(data), len(data) - len(kept), len(gone), hashlib.sha256(kept).hexdigest(), shared, *[kept] * with_text)
            for k, v in zip(out, values, strict=True):
                out[k].append(v)
        yield out

    joined = d.join(found, ["k1", "k2"], "left").select("doc_id", "ranges", "text")
    return map_arrow(joined, rows, SCHEMA + (", kept binary" if with_text else ""))
