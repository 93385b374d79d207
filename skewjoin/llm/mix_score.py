"""Language-model scores by logistic context mixing over hashed bit predictors (operator 3).

A text is a sequence of bytes and an end symbol, a byte a sequence of eight bits. For each of several context lengths, a
table of hashed slots holds how often a bit was 0 and 1 after the last bytes and the byte's bits so far. A mixer turns
the predictors' log odds into one, with a set of weights chosen by a gate (the bit's place and how well the longer
contexts are known). An adaptive map refines the mixed probability by the byte's bits so far, and each text weighs
three gains of the log odds (bolder, as learnt, more cautious) against each other as it goes on: after every symbol a
gain's weight is its prior times the probability it gave the text so far. The product of those predictions is the prior
mean of the gains' own products, so the online refinement needs only their sums. All bits' log probabilities together score
the text.

Everything is learnt from all training texts, whole. Each task counts its distinct windows (a symbol and the bytes before
it); counts are merged by a hash of the window, and each part adds its windows to the tables (64-bit sums). The mixer
then learns online over every window, each part by itself and each place judged without its own count; the parts' weights
are averaged by what each has seen of a gate, and a second pass gathers the map. The tables' sizes are a parameter of
the method (`ORDERS`, some 50 MB a worker): contexts beyond them share slots.

Beside it stands a base: add-one word probabilities from exact counts over all training texts. The counts of the
most frequent words (at most `frequent`, of up to 64 bytes) are broadcast; each other word meets its count in a join.

Null text is empty: an end symbol and an end token. Rows with a null id are training rows. Repeated rows each count and
get the same score. Without training rows all counts are 0 and every word has base probability 1. An empty table gives
no rows.
"""

from __future__ import annotations

import math
import zlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import LOWER_BYTES, blocks, discard, held_out, lean_memory, map_arrow, materialise, size_of, small_batches

#: (bytes of context, slots as a power of two) of the predictors.
ORDERS = ((1, 18), (2, 20), (3, 21), (4, 22), (5, 23), (6, 23))
LONGEST, BLOCK_BITS, GROUP = 6, 16, 64
PRIOR, SPAN = 0.1, 13.0
#: Gains of the log odds that a text weighs, and their weights before its first symbol.
GAINS, WEIGHTS = (0.7, 1.0, 1.4), (0.25, 0.5, 0.25)
#: The mixed log odds are looked up in steps, and log10 probabilities held in units of 1e-7.
STEPS, EDGE, UNIT = 16, 15, 1e-7
LEVELS = 2 * EDGE * STEPS + 1
#: Places for windows whose logs a worker keeps, as a power of two.
REMEMBERED = 21
_SPACES = bytes(32 if 9 <= c <= 13 else c for c in range(256))


def words(data: bytes) -> list[bytes]:
    """Words between blanks and 9 to 13, A-Z in lower case."""
    return [w for w in data.translate(LOWER_BYTES).translate(_SPACES).split(b" ") if w]


def windows(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """For each symbol of the texts (bytes and an end each) the last bytes and the symbol itself as one number; the number
    of symbols of each text."""
    sizes = np.array([len(t) + 1 for t in texts], np.int64)
    pad = bytes(LONGEST)
    b = np.frombuffer(b"".join(x for t in texts for x in (pad, t, b"\xff")), np.uint8)
    k = np.zeros(len(b) - LONGEST, np.uint64)
    for j in range(LONGEST + 1):
        k <<= np.uint64(8)
        k |= b[j : len(b) - LONGEST + j]
    keep = np.ones(len(k), bool)
    starts = np.cumsum(sizes + LONGEST)[:-1] - LONGEST  # windows that end in the next text's padding
    keep[(starts[:, None] + np.arange(LONGEST)).ravel()] = False
    return k[keep], sizes


def summed(k: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct numbers, and the sums of their counts."""
    if not len(k):
        return k, n
    order = np.argsort(k, kind="stable")
    k, n = k[order], n[order]
    first = np.flatnonzero(np.r_[True, k[1:] != k[:-1]])
    return k[first], np.add.reduceat(n, first)


def merged(keys: list[np.ndarray], times: list[np.ndarray], at_once: int = 1 << 18) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct numbers of all arrays, each sorted and distinct, and the sums of their counts: range by range, so that
    little more memory is taken than for the arrays and the result."""
    if len(keys) == 1:
        return keys[0], times[0]
    total = sum(map(len, keys))
    if not total:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    longest, ranges = max(keys, key=len), total // at_once + 1
    bounds = longest[np.arange(1, ranges) * len(longest) // ranges]
    cuts = [[0, *np.searchsorted(k, bounds).tolist(), len(k)] for k in keys]
    out_k, out_n, filled = np.empty(total, np.uint64), np.empty(total, np.int64), 0
    for r in range(ranges):
        own = [slice(c[r], c[r + 1]) for c in cuts]
        k, n = summed(np.concatenate([k[at] for k, at in zip(keys, own, strict=True)]), np.concatenate([n[at] for n, at in zip(times, own, strict=True)]))
        out_k[filled : filled + len(k)], out_n[filled : filled + len(k)] = k, n
        filled += len(k)
    return out_k[:filled], out_n[:filled]


def context(keys: np.ndarray, order: int, bits: int) -> np.ndarray:
    """Where the `order` bytes before each window's symbol begin in a table: the byte's bits so far then choose among the 256
    slots around, so that a symbol's eight slots lie close to each other."""
    h = ((keys >> np.uint64(8)) & np.uint64((1 << 8 * order) - 1)) + np.uint64(order)
    h *= np.uint64(0x9E3779B97F4A7C15)
    h ^= h >> np.uint64(29)
    h *= np.uint64(0xBF58476D1CE4E5B9)
    return (h >> np.uint64(64 - bits)).astype(np.intp)


def count_blocks(keys: np.ndarray, times: np.ndarray, order: int, bits: int, at_once: int = 1 << 17) -> Iterator[tuple[int, np.ndarray]]:
    """(block, its slot counts) of the blocks of a context length's table that distinct windows fill, one at a time. A
    symbol's slots lie in one block, so each block needs its own windows only."""
    n_blocks = 1 << bits - BLOCK_BITS
    where = np.empty(len(keys), np.uint8 if n_blocks <= 256 else np.uint16)
    for lo in range(0, len(keys), at_once):
        where[lo : lo + at_once] = context(keys[lo : lo + at_once], order, bits) >> BLOCK_BITS
    by, ends = np.argsort(where, kind="stable"), np.cumsum(np.bincount(where, minlength=n_blocks))
    for i, (lo, hi) in enumerate(zip(np.r_[0, ends[:-1]].tolist(), ends.tolist(), strict=True)):
        if lo == hi:
            continue
        k, n = keys[by[lo:hi]], times[by[lo:hi]]
        if order < LONGEST:
            k, n = summed(k & np.uint64((1 << 8 * (order + 1)) - 1), n)
        out = np.zeros(2 << BLOCK_BITS, np.int64)
        h, symbol, node = context(k, order, bits) & (1 << BLOCK_BITS) - 1, (k & np.uint64(0xFF)).astype(np.intp), np.ones(len(k), np.intp)
        for j in range(8):
            bit = (symbol >> 7 - j) & 1
            np.add.at(out, 2 * (h ^ node) + bit, n)
            node = 2 * node + bit
        yield i, out


def counts(keys: np.ndarray, times: np.ndarray, order: int, bits: int) -> np.ndarray:
    """Slot counts (slots, 2) of bits 0 and 1 after contexts of one length."""
    out = np.zeros(2 << bits, np.int32 if times.sum() < 1 << 31 else np.int64)
    for i, block in count_blocks(keys, times, order, bits):
        out[i * (2 << BLOCK_BITS) : (i + 1) * (2 << BLOCK_BITS)] = block
    return out


def planes(a: np.ndarray) -> bytes:
    """An array of 64-bit numbers byte by byte, lowest bytes first: deflates well where most are small."""
    return np.ascontiguousarray(a.view(np.uint8).reshape(-1, 8).T).tobytes()


def pack_windows(keys: np.ndarray, times: np.ndarray) -> bytes:
    """Sorted windows as differences, and their counts."""
    return zlib.compress(planes(np.diff(keys, prepend=np.uint64(0))) + planes(times), 1)


def unpack_windows(data: bytes) -> tuple[np.ndarray, np.ndarray]:
    b = np.frombuffer(zlib.decompress(data), np.uint8).reshape(16, -1)
    return np.cumsum(np.ascontiguousarray(b[:8].T).view(np.uint64).ravel(), dtype=np.uint64), np.ascontiguousarray(b[8:].T).view(np.int64).ravel()


def squeeze(n: np.ndarray) -> bytes:
    """Counts as bytes, those over 254 beside them, deflated."""
    over = np.flatnonzero(n > 254)
    return zlib.compress(b"".join([len(over).to_bytes(4, "little"), over.astype("<u4").tobytes(), n[over].astype("<i8").tobytes(), np.minimum(n, 255).astype(np.uint8).tobytes()]), 1)


def unsqueeze(data: bytes) -> np.ndarray:
    raw = zlib.decompress(data)
    k = int.from_bytes(raw[:4], "little")
    n = np.frombuffer(raw, np.uint8, offset=4 + 12 * k).astype(np.int64)
    n[np.frombuffer(raw, "<u4", k, 4)] = np.frombuffer(raw, "<i8", k, 4 + 4 * k)
    return n


def coded(n: np.ndarray) -> np.ndarray:
    """Counts as 16-bit logarithms, in steps of 1/1024 of an octave: all 64-bit counts keep their ratios."""
    return np.rint(np.log2(n + 1.0) * 1024).astype(np.uint16)


COUNT = np.exp2(np.arange(1 << 16) / 1024) - 1
COUNT = np.where(COUNT < 1024, np.rint(COUNT), COUNT).astype(np.float32)

GATHERED = "word binary, n long, part int, payload binary"


def gather(train: DataFrame, parts: int, flush: int = 300_000, most: int = 1_500_000, hold: int = 1 << 19) -> DataFrame:
    """Rows of two kinds from the training texts: (word, n), and (part, payload), windows with their counts."""
    arrow = pa.schema([("word", pa.binary()), ("n", pa.int64()), ("part", pa.int32()), ("payload", pa.binary())])

    def out(rows: int, **cols: list) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(cols.get(f.name, [None] * rows), f.type) for f in arrow], schema=arrow)

    def send(keys: np.ndarray, times: np.ndarray) -> Iterator[pa.RecordBatch]:
        to = ((keys * np.uint64(0xD6E8FEB86659FD93) >> np.uint64(32)) * np.uint64(parts) >> np.uint64(32)).astype(np.int32)
        order = np.argsort(to, kind="stable")
        ends = np.searchsorted(to[order], np.arange(parts + 1))
        for p in np.flatnonzero(np.diff(ends)).tolist():
            at = order[ends[p] : ends[p + 1]]
            yield out(1, part=[p], payload=[pack_windows(keys[at], times[at])])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lean_memory()
        seen: Counter = Counter()
        keys, times = [np.zeros(0, np.uint64)], [np.zeros(0, np.int64)]
        for b in batches:
            pages = (b.column(0).slice(at, 1000).to_pylist() for at in range(0, b.num_rows, 1000))
            for texts, lo, hi in ((p, lo, hi) for p in pages for lo, hi in blocks(p, 1 << 19)):
                data = [(t or "").encode("utf-8", "surrogatepass") for t in texts[lo:hi]]
                for t in data:
                    seen.update(words(t))
                seen[b""] += len(data)  # the end
                if len(seen) > flush:
                    yield out(len(seen), word=list(seen), n=list(seen.values()))
                    seen.clear()
                k, n = np.unique(windows(data)[0], return_counts=True)
                keys.append(k)
                times.append(n)
                if sum(map(len, keys[1:])) > hold:
                    keys, times = ([x] for x in merged(keys, times))
                if len(keys[0]) > most:
                    yield from send(*merged(keys, times))
                    keys, times = [keys[0][:0].copy()], [times[0][:0].copy()]
        if seen:
            yield out(len(seen), word=list(seen), n=list(seen.values()))
        yield from send(*merged(keys, times))

    return train.select("text").mapInArrow(run, GATHERED)


PARTS = "ord int, block int, part int, payload binary"


def _rows(ord: list, block: list, part: list, payload: list) -> pa.RecordBatch:
    ints = [pa.array(x, pa.int32()) for x in (ord, block, part)]
    return pa.RecordBatch.from_arrays([*ints, pa.array(payload, pa.binary())], names=["ord", "block", "part", "payload"])


def merge(gathered: DataFrame, chunk: int = 1 << 16, hold: int = 1_000_000) -> DataFrame:
    """Per part of the windows: its merged windows in chunks (ord 0), and blocks of its slot counts of each order."""

    def settled(part: int, keys: list, times: list) -> Iterator[pa.RecordBatch]:
        k, n = merged(keys, times)
        keys.clear()
        times.clear()
        mixed = np.random.default_rng(part).permutation(len(k))  # a chunk is no range of windows
        for lo in range(0, len(k), chunk):
            at = np.sort(mixed[lo : lo + chunk])
            yield _rows([0], [lo // chunk], [part], [pack_windows(k[at], n[at])])
        for o, bits in ORDERS:
            for i, block in count_blocks(k, n, o, bits):
                yield _rows([o], [i], [part], [squeeze(block)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lean_memory()
        now, keys, times = None, [], []
        for b in batches:
            for i, part in enumerate(b.column(0).to_pylist()):
                if part != now:
                    if keys:
                        yield from settled(now, keys, times)
                    now, keys, times = part, [], []
                k, n = unpack_windows(b.column(1)[i].as_py())
                keys.append(k)
                times.append(n)
                if sum(map(len, keys[1:])) > max(hold, len(keys[0])):
                    keys, times = ([x] for x in merged(keys, times))
        if keys:
            yield from settled(now, keys, times)

    dealt = gathered.where("payload is not null").select("part", "payload").repartition("part").sortWithinPartitions("part")
    return dealt.mapInArrow(run, PARTS)


class Tables:
    """Counts of each order as two 16-bit logarithms a slot; travels as deflated blocks, opened once a worker. A block is
    freed as soon as it is read: a worker never holds the counts twice."""

    def __init__(self, packed: list[tuple[int, int, bytes]]):
        self.packed, self.opened = packed, None

    def unpacked(self) -> Iterator[tuple[int, slice, np.ndarray]]:
        while self.packed:
            o, block, payload = self.packed.pop()
            yield o, slice(block << BLOCK_BITS, (block + 1) << BLOCK_BITS), np.frombuffer(zlib.decompress(payload), np.uint32)

    def open(self) -> dict[int, np.ndarray]:
        if self.opened is None:
            self.opened = {o: np.zeros(1 << b, np.uint32) for o, b in ORDERS}
            for o, at, v in self.unpacked():
                self.opened[o][at] = v
            lean_memory()
        return self.opened

    def drain(self) -> Iterator[tuple[int, slice, np.ndarray]]:
        """(order, its slots, their counts) block by block; afterwards nothing is left here."""
        yield from self.unpacked()
        while self.opened:
            o, v = self.opened.popitem()
            for lo in range(0, len(v), 1 << BLOCK_BITS):
                at = slice(lo, lo + (1 << BLOCK_BITS))
                yield o, at, v[at]


def tables(parts: DataFrame, n_parts: int) -> Tables:
    """Summed counts. Blocks of many parts are summed in two steps; what is collected is the tables' fixed size."""

    def added(df: DataFrame, last: bool) -> DataFrame:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            key, total = None, None

            def out() -> pa.RecordBatch:
                return _rows(*([x] for x in key), [zlib.compress(coded(total).tobytes(), 1) if last else squeeze(total)])

            for b in batches:
                for i, k in enumerate(zip(*(b.column(c).to_pylist() for c in range(3)), strict=True)):
                    if k != key:
                        if key is not None:
                            yield out()
                        key, total = k, np.zeros(2 << BLOCK_BITS, np.int64)
                    total += unsqueeze(b.column(3)[i].as_py())
            if key is not None:
                yield out()

        return df.repartition("ord", "block", "part").sortWithinPartitions("ord", "block", "part").mapInArrow(run, PARTS)

    zero = F.lit(0).alias("part")
    df = parts.where("ord > 0")
    if n_parts > GROUP:
        df = added(df.select("ord", "block", F.floor(F.col("part") / GROUP).cast("int").alias("part"), "payload"), last=False)
    got = added(df.select("ord", "block", zero, "payload"), last=True).toLocalIterator()
    return Tables([(r["ord"], r["block"], bytes(r["payload"])) for r in got])


def known(n: np.ndarray) -> np.ndarray:
    """How well a context is known: 0, 1, 2 or 3, and over 3."""
    return (n > 0).astype(np.uint8) + (n > 1) + (n > 3)


def gate(level: list[np.ndarray], i: int) -> np.ndarray:
    """The set of weights for the bit's place and the levels of the three longest contexts."""
    return ((level[-1].astype(np.intp) * 4 + level[-2]) * 4 + level[-3]) * 8 + i


class Mixer:
    """Log odds of the predictors -> one probability, by gated weights and an adaptive map."""

    GATES = 4 * 4 * 4 * 8

    def __init__(self) -> None:
        self.w = np.full((len(ORDERS) + 1, self.GATES), 0.3, np.float32)
        self.w[-1] = 0
        self.slopes = np.full(self.w.shape, 1e-3)
        self.seen = np.zeros(self.GATES)
        self.n, self.ones = np.zeros((256, 33)), np.zeros((256, 33))

    def odds(self, x: list[np.ndarray], g: np.ndarray) -> np.ndarray:
        d = self.w[-1][g]
        for w, s in zip(self.w, x, strict=False):
            d = d + w[g] * s
        return np.clip(d, -EDGE, EDGE)

    def learn(self, cases: Iterator[tuple], rate: float = 0.3, step: int = 2048) -> None:
        """Online over (log odds, gate, node, bit, times)."""
        for x, g, _, bit, times in cases:
            for lo in range(0, len(bit), step):
                part = slice(lo, lo + step)
                at, xs, m = g[part], [v[part] for v in x], times[part]
                error = (1 / (1 + np.exp(-self.odds(xs, at))) - bit[part]) * m
                mass = np.bincount(at, m, self.GATES)
                self.seen += mass
                share = 1 / np.maximum(mass, 1)
                for k in range(len(self.w)):
                    slope = np.bincount(at, error * xs[k] if k < len(xs) else error, self.GATES) * share
                    self.slopes[k] += slope * slope
                    self.w[k] -= (rate * slope / np.sqrt(self.slopes[k])).astype(np.float32)

    def gather(self, cases: Iterator[tuple]) -> None:
        """How often the bit was 1, by the bits so far and the mixed log odds: the map's counts."""
        for x, g, node, bit, times in cases:
            at = np.rint(self.odds(x, g) * 2 + 16).clip(0, 32).astype(np.intp) + node * 33
            self.n += np.bincount(at, times, 256 * 33).reshape(256, 33)
            self.ones += np.bincount(at, times * bit, 256 * 33).reshape(256, 33)

    def refined(self) -> np.ndarray:
        """log10 probabilities in units, (node, step of the log odds, bit) x gain."""
        d = np.arange(LEVELS) / STEPS - EDGE
        centre = 1 / (1 + np.exp(-(np.arange(33) - 16) / 2))
        row = (self.ones + 8 * centre) / (self.n + 8)
        at = np.clip(d * 2 + 16, 0, 31.999)
        lo = at.astype(np.intp)
        adapted = row[:, lo] * (1 - (at - lo)) + row[:, lo + 1] * (at - lo)
        p = np.clip((1 / (1 + np.exp(-d)) + adapted) / 2, 1e-6, 1 - 1e-6)
        odds = np.log(p / (1 - p))[..., None] * np.array(GAINS)
        p = 1 / (1 + np.exp(-odds))
        return np.rint(np.log10(np.stack([1 - p, p], 2)) / UNIT).astype(np.int32).reshape(-1, len(GAINS))


def cases(keys: np.ndarray, times: np.ndarray, table: dict[int, np.ndarray]) -> Iterator[tuple]:
    """Training cases of windows, each without its own count, bit by bit."""
    hashes = [context(keys, o, b) for o, b in ORDERS]
    symbol, node, m = (keys & np.uint64(0xFF)).astype(np.intp), np.ones(len(keys), np.intp), times.astype(np.float64)
    for i in range(8):
        x, level, bit = [], [], ((symbol >> 7 - i) & 1).astype(np.float32)
        for (o, _), h in zip(ORDERS, hashes, strict=True):
            v = table[o][h ^ node]
            n0, n1 = np.maximum(COUNT[v & 0xFFFF] - (1 - bit), 0), np.maximum(COUNT[v >> 16] - bit, 0)
            x.append(np.log((n1 + np.float32(PRIOR)) / (n0 + np.float32(PRIOR))))
            level.append(known(n0 + n1))
        yield x, gate(level, i), node, bit, m
        node = node * 2 + bit.astype(np.intp)


def pass_over(parts: DataFrame, table, mixer: Mixer, what: str) -> Mixer:
    """One pass of the mixer over all windows ("weights" or "map"): each task starts from `mixer`, and what it has learnt
    comes back as one row; rows are added in two steps."""
    shared, spark = table, parts.sparkSession
    fields = ("w", "seen") if what == "weights" else ("n", "ones")
    shapes = {"w": mixer.w.shape, "seen": mixer.seen.shape, "n": mixer.n.shape, "ones": mixer.ones.shape}
    start = mixer.w

    def learn(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lean_memory()
        own, any_ = Mixer(), False
        own.w = start.copy()
        for b in batches:
            for i, (part, chunk) in enumerate(zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True)):
                any_ = True
                k, n = unpack_windows(b.column(2)[i].as_py())
                order = np.random.default_rng((part, chunk)).permutation(len(k))
                for lo in range(0, len(k), 1 << 15):
                    at = order[lo : lo + (1 << 15)]
                    (own.learn if what == "weights" else own.gather)(cases(k[at], n[at], shared.value.open()))
        if any_:
            # weights come as sums over what was seen of their gates
            got = (own.w * own.seen, own.seen) if what == "weights" else (own.n, own.ones)
            yield _state(TaskContext.get().partitionId() % 32, got)

    def _state(group: int, got: tuple) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array([group], pa.int32()), *(pa.array([np.asarray(x, np.float64).tobytes()], pa.binary()) for x in got)], names=["g", "a", "b"])

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = None
        for b in batches:
            for a, c in zip(b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
                got = [np.frombuffer(a), np.frombuffer(c)]
                total = got if total is None else [x + y for x, y in zip(total, got, strict=True)]
        if total is not None:
            yield _state(0, tuple(total))

    rows = parts.where("ord = 0").select("part", "block", "payload").mapInArrow(learn, "g int, a binary, b binary")
    out = Mixer()
    out.w = start.copy()
    total = None
    for r in rows.repartition(32, "g").mapInArrow(add, "g int, a binary, b binary").toLocalIterator():  # 32 rows at most
        got = [np.frombuffer(r["a"]), np.frombuffer(r["b"])]
        total = got if total is None else [x + y for x, y in zip(total, got, strict=True)]
    if total is not None:
        a, b = (x.reshape(shapes[f]) for x, f in zip(total, fields, strict=True))
        if what == "weights":
            out.w = np.where(b > 0, a / np.maximum(b, 1e-9), start).astype(np.float32)
        else:
            out.n, out.ones = a, b
    return out


class Model:
    """Predictors as log odds and levels of knowledge in 16 bits, a mixer, and a scoring loop."""

    def __init__(self, table: Tables, mixer: Mixer):
        scale = 2 * SPAN / 16383
        self.state = {o: np.full(1 << b, np.rint(SPAN / scale), np.uint16) for o, b in ORDERS}  # nothing seen
        for o, at, v in table.drain():
            n0, n1 = COUNT[v & 0xFFFF], COUNT[v >> 16]
            odds = np.clip(np.log((n1 + PRIOR) / (n0 + PRIOR)), -SPAN, SPAN)
            self.state[o][at] = np.rint((odds + SPAN) / scale).astype(np.uint16) | known(n0 + n1).astype(np.uint16) << 14
        # the weights apply to the 14 bits as they stand; steps instead of log odds
        self.w = (mixer.w[:-1] * np.float32(scale * STEPS)).astype(np.float32)
        self.bias = ((mixer.w[-1] - SPAN * mixer.w[:-1].sum(0) + EDGE) * STEPS).astype(np.float32)
        self.logs_of = mixer.refined()
        self.met, self.met_logs = np.full(1 << REMEMBERED, ~np.uint64(0)), np.zeros((1 << REMEMBERED, len(GAINS)), np.int32)  # no window is so large

    def remembered(self, keys: np.ndarray, out: np.ndarray) -> None:
        """Puts logs() of windows in any order into out. A worker keeps those it has met by a hash, the latest of a place, so
        that common windows are seldom evaluated again and its memory stays the same."""
        at = self.place(keys)
        np.take(self.met_logs, at, axis=0, out=out, mode="clip")
        new = np.flatnonzero(self.met[at] != keys)
        if not len(new):
            return
        s, back = np.unique(keys[new], return_inverse=True)
        logs, at = self.logs(s), self.place(s)
        out[new] = logs[back]
        self.met[at] = s
        stays = self.met[at] == s  # of windows of one place one stays
        self.met_logs[at[stays]] = logs[stays]

    def place(self, keys: np.ndarray) -> np.ndarray:
        return (keys * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(64 - REMEMBERED)).astype(np.intp)

    def logs(self, keys: np.ndarray, at_once: int = 1 << 14) -> np.ndarray:
        """log10 probability of each window's symbol under each gain, in units."""
        out = np.empty((len(keys), len(GAINS)), np.int32)
        for lo in range(0, len(keys), at_once):
            part = keys[lo : lo + at_once]
            hashes = [context(part, o, b) for o, b in ORDERS]
            symbol, node = (part & np.uint64(0xFF)).astype(np.intp), np.ones(len(part), np.intp)
            total = np.zeros((len(part), len(GAINS)), np.int32)
            for i in range(8):
                v = [self.state[o].take(h ^ node) for (o, _), h in zip(ORDERS, hashes, strict=True)]
                g = gate([x >> 14 for x in v[-3:]], i)
                d = self.bias.take(g)
                for w, x in zip(self.w, v, strict=True):
                    weighed = w.take(g)
                    weighed *= x & np.uint16(0x3FFF)
                    d += weighed
                bit = (symbol >> 7 - i) & 1
                np.rint(np.clip(d, 0, LEVELS - 1, out=d), out=d)
                at = d.astype(np.intp)
                at += node * LEVELS
                at *= 2
                at += bit
                total += self.logs_of.take(at, axis=0)
                node = node * 2 + bit
            out[lo : lo + at_once] = total
        return out

    def scores(self, texts: list[bytes], limit: int = 1 << 19) -> list[float]:
        """Log10 probability of each text, block by block."""
        out = np.zeros((len(texts), len(GAINS)), np.int64)
        jobs = []  # (text, its part, whether it ends the text): very long texts in parts with their context before
        for i, t in enumerate(texts):
            for lo in range(0, max(1, len(t)), limit):
                jobs.append((i, lo, min(len(t), lo + limit)))
        for a, z in blocks([range(j[2] - j[1]) for j in jobs], limit):
            part = jobs[a:z]
            k, sizes = windows([texts[i][max(0, lo - LONGEST) : hi] for i, lo, hi in part])
            value = np.zeros((len(k) + 1, len(GAINS)), np.int32)
            self.remembered(k, value[:-1])
            ends = np.cumsum(sizes)
            begin = ends - sizes + [min(lo, LONGEST) for _, lo, _ in part]  # past the context that the part before has scored
            stop = ends - [hi < len(texts[i]) for i, _, hi in part]  # an end symbol that isn't the text's
            edges = np.stack([begin, stop], 1).ravel()
            sums = np.add.reduceat(value, edges, axis=0, dtype=np.int64)[::2]
            np.add.at(out, [i for i, _, _ in part], np.where((stop > begin)[:, None], sums, 0))
        logs = out * UNIT
        most = logs.max(1, keepdims=True, initial=-np.inf) if len(texts) else logs
        return (most[:, 0] + np.log10((np.array(WEIGHTS) * 10 ** (logs - most)).sum(1))).tolist() if len(texts) else []


def fit(gathered: DataFrame, n_parts: int) -> tuple:
    """(tables as a broadcast of their fixed size, mixer), each from all training windows."""
    parts = materialise(merge(gathered), "parts")
    discard(gathered)  # its words are counted, its windows merged
    shared = gathered.sparkSession.sparkContext.broadcast(tables(parts, n_parts))
    mixer = pass_over(parts, shared, Mixer(), "weights")
    mixer = pass_over(parts, shared, mixer, "map")
    discard(parts)
    return shared, mixer


SCORED = "rid long, doc_id long, held_out boolean, n_tokens long, n_bytes long, part_known long, part_sum double, score double, rare array<binary>, times array<long>"


def score(docs: DataFrame, fold: int = 7, frequent: int = 1 << 18, part_bytes: int = 16 << 20) -> DataFrame:
    """Per document: doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score, bits_per_byte."""
    with small_batches(docs.sparkSession):  # all Python stages end inside
        return _score(docs, fold, frequent, part_bytes)


def _score(docs: DataFrame, fold: int, frequent: int, part_bytes: int) -> DataFrame:
    spark = docs.sparkSession
    d = docs.select("doc_id", "text", held_out("doc_id", fold).alias("held_out"))
    train = d.where("not held_out")
    n_parts = max(2, min(1 << 15, size_of(docs) // part_bytes))
    gathered = materialise(gather(train, n_parts), "gathered")
    totals = materialise(gathered.where("word is not null").groupBy("word").agg(F.sum("n").alias("c")), "words")
    n, v = totals.agg(F.sum("c"), F.count("*")).first()
    n, v = n or 0, v or 0
    # the most frequent words by counts in eighths of an octave: whole classes as long as they fit
    octave = F.floor(F.log2("c") * 8)
    room, least = frequent, None
    short = totals.where(F.octet_length("word") <= 64)
    for r in short.groupBy(octave.alias("o")).count().orderBy(F.desc("o")).collect():  # below 512 rows
        room -= r["count"]
        if room < 0:
            break
        least = r["o"]
    top = {bytes(r["word"]): r["c"] for r in short.where(octave >= least).toLocalIterator()} if least is not None else {}
    table, mixer = fit(gathered, n_parts)
    shared = spark.sparkContext.broadcast({"mixer": mixer, "top": top})

    def rows(cols: dict) -> Iterator[dict]:
        if "model" not in shared.value:  # once a worker
            lean_memory()
            shared.value["model"] = Model(table.value, shared.value["mixer"])
            lean_memory()
        model, count = shared.value["model"], shared.value["top"]
        task = TaskContext.get().partitionId()
        key = (TaskContext.get().taskAttemptId(), task)
        if state.get("task") != key:
            state.update(task=key, row=0)
        out: dict[str, list] = {k: [] for k in ("rid", "doc_id", "held_out", "n_tokens", "n_bytes", "part_known", "part_sum", "rare", "times")}
        texts = [(t or "").encode("utf-8", "surrogatepass") for t in cols["text"]]
        for doc, held, t in zip(cols["doc_id"], cols["held_out"], texts, strict=True):
            ws = words(t)
            own = Counter(ws)
            own[b""] += 1
            common = [(m, count[w]) for w, m in own.items() if w in count]
            rare = [w for w in own if w not in count]
            values = (
                (task << 40) + state["row"], doc, held, len(ws) + 1, len(t), sum(m for m, _ in common),
                float(sum(m * math.log10(c + 1) for m, c in common)), rare, [own[w] for w in rare],
            )
            state["row"] += 1
            for c, x in zip(out.values(), values, strict=True):
                c.append(x)
        yield out | {"score": model.scores(texts)}

    state: dict = {}
    scored = materialise(map_arrow(d, rows, SCORED), "scored")
    rare = scored.select("rid", F.inline(F.arrays_zip("rare", "times")).alias("word", "n")).join(totals, "word")
    more = rare.groupBy("rid").agg(F.sum("n").alias("more_known"), F.sum(F.col("n") * F.log10(F.col("c") + 1)).alias("more_sum"))
    base = F.col("part_sum") + F.coalesce("more_sum", F.lit(0.0)) - F.col("n_tokens") * F.log10(F.lit(float(n + v + 1)))
    return scored.join(more, "rid", "left").select(
        "doc_id", "held_out", "n_tokens", (F.col("part_known") + F.coalesce("more_known", F.lit(0))).alias("n_known"), F.lit(n).cast("long").alias("train_tokens"),
        base.alias("base_score"), "score", (-F.col("score") * F.lit(float(np.log2(10))) / F.greatest(F.col("n_bytes"), F.lit(1))).alias("bits_per_byte"),
    )

