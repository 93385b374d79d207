"""Language identification by a byte convolutional network (operator 1).

Bytes are embedded; filters of several widths run over fixed-length windows, are max-pooled over the window and
feed a softmax over the languages. All of it is numpy: the training (Adam, gradients through the pooled places
only) and the prediction, which takes whole texts as batches of overlapping windows and averages the windows'
probabilities, weighted by the bytes each window adds.

The network is fitted on a bounded sample of the labelled rows: about `per_language` documents of each language,
three passages of each, and of at most `most_languages` languages, the commonest. Every document is predicted, over its whole text.

Null text or no letter (Unicode category L): `und` with score 0. Without any labelled text nothing is learned and all is `und`.
Repeated rows get the same answer each; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import held_out, map_arrow

WINDOW, WIDTHS, FILTERS, EMBED = 256, (2, 3, 4, 5), 16, 8
STEP = WINDOW - max(WIDTHS) + 1
LETTER = regex.compile(r"\p{L}")


class ByteNet:
    """embedding -> filters of several widths -> relu -> max over the window -> softmax."""

    def __init__(self, languages: list[str], seed: int = 7):
        self.languages, rng = languages, np.random.default_rng(seed)
        span = max(WIDTHS)
        self.mask = np.zeros((span * EMBED, FILTERS * len(WIDTHS)), np.float32)  # a narrow filter sees its own width only
        for i, w in enumerate(WIDTHS):
            self.mask[: w * EMBED, i * FILTERS : (i + 1) * FILTERS] = 1
        k = self.mask.shape[1]
        self.p = {
            "embed": rng.normal(0, 0.5, (256, EMBED)).astype(np.float32), "conv": rng.normal(0, 0.3, self.mask.shape).astype(np.float32) * self.mask,
            "shift": np.zeros(k, np.float32), "out": rng.normal(0, 0.2, (k, len(languages))).astype(np.float32), "bias": np.zeros(len(languages), np.float32),
        }

    def _pooled(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Windows of bytes -> patches of embedded bytes, filter responses."""
        e = self.p["embed"][x].reshape(len(x), -1)
        patches = np.lib.stride_tricks.sliding_window_view(e, max(WIDTHS) * EMBED, axis=1)[:, ::EMBED]
        patches = np.ascontiguousarray(patches)
        return patches, patches @ self.p["conv"] + self.p["shift"]

    def probabilities(self, x: np.ndarray, batch: int = 64) -> np.ndarray:
        out = np.empty((len(x), len(self.languages)), np.float32)
        for lo in range(0, len(x), batch):
            _, r = self._pooled(x[lo : lo + batch])
            z = np.maximum(r.max(1), 0) @ self.p["out"] + self.p["bias"]
            z = np.exp(z - z.max(1, keepdims=True))
            out[lo : lo + batch] = z / z.sum(1, keepdims=True)
        return out

    def gradients(self, x: np.ndarray, y: np.ndarray) -> tuple[float, dict[str, np.ndarray]]:
        patches, r = self._pooled(x)
        at = r.argmax(1)
        pooled = np.take_along_axis(r, at[:, None, :], 1)[:, 0]
        h = np.maximum(pooled, 0)
        z = h @ self.p["out"] + self.p["bias"]
        z = np.exp(z - z.max(1, keepdims=True))
        q = z / z.sum(1, keepdims=True)
        n = len(x)
        loss = -float(np.log(np.maximum(q[np.arange(n), y], 1e-30)).mean())
        q[np.arange(n), y] -= 1
        q /= n
        g = (q @ self.p["out"].T) * (pooled > 0)
        picked = patches[np.arange(n)[:, None], at]  # window, filter, patch
        d_patch = g[:, :, None] * self.p["conv"].T[None] * self.mask.T[None]
        d_embed = np.zeros_like(self.p["embed"])
        span = max(WIDTHS)
        bytes_ = x[np.arange(n)[:, None, None], at[:, :, None] + np.arange(span)]
        np.add.at(d_embed, bytes_.ravel(), d_patch.reshape(-1, EMBED))
        return loss, {"embed": d_embed, "conv": np.einsum("nf,nfp->pf", g, picked) * self.mask, "shift": g.sum(0), "out": h.T @ q, "bias": q.sum(0)}

    def fit(self, x: np.ndarray, y: np.ndarray, steps: int, batch: int = 64, rate: float = 0.01, seed: int = 7) -> None:
        rng = np.random.default_rng(seed)
        m = {k: np.zeros_like(v) for k, v in self.p.items()}
        s = {k: np.zeros_like(v) for k, v in self.p.items()}
        by = [np.flatnonzero(y == k) for k in range(len(self.languages))]
        for t in range(1, steps + 1):
            pick = np.array([rng.choice(by[k]) for k in rng.integers(0, len(by), batch)])  # languages alike
            _, g = self.gradients(x[pick], y[pick])
            lr = rate * min(1.0, 2 * (1 - t / (steps + 1)))
            for k, v in g.items():
                m[k] = 0.9 * m[k] + 0.1 * v
                s[k] = 0.99 * s[k] + 0.01 * v * v
                self.p[k] -= lr * (m[k] / (1 - 0.9**t)) / (np.sqrt(s[k] / (1 - 0.99**t)) + 1e-6)


def windows(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """All windows of the texts: bytes padded with zeros, the text each belongs to, its weight in bytes."""
    sizes = np.array([len(t) for t in texts], np.int64)
    n = np.maximum(1, -(-np.maximum(sizes - (WINDOW - STEP), 1) // STEP))
    starts = np.cumsum(np.r_[0, sizes + WINDOW])[:-1]
    buffer = np.frombuffer(b"".join(t + bytes(WINDOW) for t in texts), np.uint8)
    owner = np.repeat(np.arange(len(texts)), n)
    k = np.arange(len(owner)) - np.repeat(np.cumsum(n) - n, n)
    at = starts[owner] + k * STEP
    return buffer[at[:, None] + np.arange(WINDOW)], owner, np.minimum(sizes[owner] - k * STEP, WINDOW).astype(np.float32)


def predict(net: ByteNet | None, texts: list, limit: int = 1 << 20) -> Iterator[tuple[str, float]]:
    """(language, score) of each whole text; long texts are taken in parts of `limit` bytes that overlap like windows."""
    pending: list[bytes] = []
    order: list[int] = []
    sums = np.zeros((len(texts), len(net.languages) if net else 1), np.float64)
    size = 0

    def flush() -> None:
        nonlocal size
        if pending:
            x, owner, weight = windows(pending)
            np.add.at(sums, np.array(order)[owner], net.probabilities(x) * weight[:, None])
            pending.clear()
            order.clear()
            size = 0

    known = []
    for i, t in enumerate(texts):
        known.append(bool(net and t and LETTER.search(t)))
        if not known[-1]:
            continue
        b = t.lower().encode("utf-8", "surrogatepass")
        for lo in range(0, max(1, len(b) - (WINDOW - STEP)), limit // STEP * STEP):
            pending.append(b[lo : lo + limit // STEP * STEP + WINDOW - STEP])
            order.append(i)
            size += len(pending[-1])
            if size >= limit:
                flush()
    flush()
    for i, ok in enumerate(known):
        if not ok:
            yield "und", 0.0
            continue
        p = sums[i] / sums[i].sum()
        k = int(p.argmax())
        yield net.languages[k], float(min(1.0, p[k]))


def fit(docs: DataFrame, per_language: int = 400, passage: int = 600, steps: int = 500, most_languages: int = 1000) -> ByteNet | None:
    """A network for the languages of `docs` (text, lang): about `per_language` documents of each, chosen by a hash of the row and
    its place, so that rows that share an id or a text are not chosen together."""
    known = docs.where("lang is not null and text is not null").select("doc_id", "lang", "text")
    counts = {r["lang"]: r["n"] for r in known.groupBy("lang").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "lang").limit(most_languages).collect()}
    if not counts:
        return None
    rate = F.create_map(*[F.lit(x) for k, n in sorted(counts.items()) for x in (k, min(1.0, per_language / n))])
    chosen = known.where(F.pmod(F.xxhash64("doc_id", "text", F.monotonically_increasing_id()), F.lit(1_000_000)) < F.try_element_at(rate, F.col("lang")) * 1_000_000)
    n = F.length("text")
    rows = chosen.select("doc_id", "lang", F.array(*[F.substring(F.col("text"), at, F.lit(passage)) for at in (F.lit(1), F.greatest(F.lit(1), (n / 2).cast("int")), F.greatest(F.lit(1), n - passage))]).alias("parts")).collect()
    rows.sort(key=lambda r: (str(r["lang"]), r["doc_id"] is None, r["doc_id"] or 0, r["parts"]))
    languages = sorted({r["lang"] for r in rows if any(LETTER.search(t) for t in r["parts"])})
    if not languages:
        return None
    texts, labels = [], []
    for r in rows:
        for t in dict.fromkeys(r["parts"]):
            if LETTER.search(t):
                texts.append(t.lower().encode("utf-8", "surrogatepass"))
                labels.append(languages.index(r["lang"]))
    x, owner, _ = windows(texts)
    net = ByteNet(languages)
    net.fit(x, np.array(labels)[owner], steps)
    return net


def identify(docs: DataFrame, learn_from: DataFrame | None = None, **options) -> DataFrame:
    """Per document: doc_id, lang_pred, score. `learn_from` (all of docs if None) gives the labelled rows."""
    net = fit(docs if learn_from is None else learn_from, **options)

    def rows(cols: dict) -> Iterator[dict]:
        got = list(predict(net, cols["text"]))
        yield {"doc_id": cols["doc_id"], "held_out": cols["held_out"], "lang_pred": [g[0] for g in got], "score": [g[1] for g in got]}

    flagged = docs.select("doc_id", "text", held_out("doc_id", 4).alias("held_out"))
    return map_arrow(flagged, rows, "doc_id long, held_out boolean, lang_pred string, score double")


def keep_identified(docs: DataFrame, learn_from: DataFrame | None = None, over_chance: float = 1.2, **options) -> DataFrame:
    """The documents that have a language. Those without a letter go, and those of which the network can't tell: whose best
    language gets less than `over_chance` times the even share. With nothing to learn from, a letter is enough."""
    net = fit(docs if learn_from is None else learn_from, **options)

    def run(batches):
        import pyarrow as pa

        for b in batches:
            for lo in range(0, b.num_rows, 2000):
                part = b.slice(lo, 2000)
                texts = part.column(part.schema.get_field_index("text")).to_pylist()
                if net is None:
                    keep = [bool(t and LETTER.search(t)) for t in texts]
                else:
                    least = min(1.0, over_chance / len(net.languages)) if len(net.languages) > 1 else 0.0
                    keep = [lang != "und" and score >= least for lang, score in predict(net, texts)]
                yield part.filter(pa.array(keep, pa.bool_()))

    return docs.mapInArrow(run, docs.schema)
