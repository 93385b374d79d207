"""Operators that judge a text alone, against plain versions."""

import hashlib
import math
import re
import tracemalloc
import unicodedata
import zlib
from pathlib import Path

import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from skewjoin.llm import lang_cnn, mix_score, packing, pii, token_trie
from skewjoin.llm.common import materialise


def by_id(df):
    return {r["doc_id"]: r.asDict() for r in df.collect()}


# 1: language
def test_gradients_match_differences():
    net, rng = lang_cnn.ByteNet(["a", "b", "c"]), np.random.default_rng(0)
    x, y = rng.integers(0, 256, (3, lang_cnn.WINDOW)).astype(np.uint8), np.array([0, 2, 1])
    for k in net.p:
        net.p[k] = net.p[k].astype(np.float64)
    _, g = net.gradients(x, y)
    for name in ("conv", "out", "shift", "bias", "embed"):
        at = np.unravel_index(np.abs(g[name]).argmax(), g[name].shape)
        old = net.p[name][at]
        loss = []
        for d in (1e-5, -1e-5):
            net.p[name][at] = old + d
            loss.append(net.gradients(x, y)[0])
        net.p[name][at] = old
        assert g[name][at] == pytest.approx((loss[0] - loss[1]) / 2e-5, rel=1e-3)


def test_language_accuracy_and_whole_texts(spark, make, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    got = by_id(lang_cnn.identify(docs, docs.where(~lang_cnn.held_out("doc_id", 4))))
    want = {r["doc_id"]: r["lang"] for r in docs.collect()}
    held = [k for k, v in got.items() if v["held_out"]]
    assert len(held) > 20 and sum(got[k]["lang_pred"] == want[k] for k in held) >= 0.95 * len(held)
    assert all(0 <= v["score"] <= 1 for v in got.values())


def test_language_odd_cases(make, odd):
    docs = make(odd)
    got = by_id(lang_cnn.identify(docs, per_language=5, steps=5))
    assert len(got) == len(odd)
    for i, t in enumerate(odd):
        assert (got[i]["lang_pred"] == "und") == (not t or not any(unicodedata.category(c)[0] == "L" for c in t))
    assert lang_cnn.identify(docs.limit(0), docs.limit(0)).count() == 0
    assert {r["lang_pred"] for r in lang_cnn.identify(docs, docs.where("lang = 'none'")).collect()} == {"und"}
    kept = lang_cnn.keep_identified(docs, per_language=5, steps=5)
    assert kept.columns == docs.columns and kept.count() == sum(v["lang_pred"] != "und" for v in got.values())
    assert {r["lang_pred"] for r in lang_cnn.identify(make(["² ½ 12", "Ⅷ ①", "_"]), docs, per_language=5, steps=5).collect()} == {"und"}
    alone = lang_cnn.keep_identified(docs, docs.where("lang = 'none'"))  # nothing to learn from
    assert alone.count() == kept.count()


def test_long_texts_in_parts_predict_alike():
    net = lang_cnn.ByteNet(["a", "b"])
    t = "lorem ipsum dolor " * 300
    whole, parts = list(lang_cnn.predict(net, [t]))[0], list(lang_cnn.predict(net, [t], limit=1000))[0]
    assert whole[0] == parts[0] and whole[1] == pytest.approx(parts[1], abs=0.02)


# 2: token counts
def brute_tokens(text, vocabulary):
    """Every segmentation of every pre-token, by recursion from the end."""
    def best(w):
        memo = {0: (0.0, 0)}
        for d in range(1, len(w) + 1):
            options = []
            for s in range(d):
                if w[s:d] in vocabulary.log:
                    options.append((memo[s][0] + vocabulary.log[w[s:d]], -(memo[s][1] + 1)))
            if w[d - 1] not in vocabulary.log:
                n = len(w[d - 1].encode())
                options.append((memo[d - 1][0] + vocabulary.byte * n, -(memo[d - 1][1] + n)))
            top = max(options)
            memo[d] = (top[0], -top[1])
        return memo[len(w)]

    parts = [best(p.replace(" ", "▁")) for p in re.findall(r"\x20?[^\x20\x09-\x0D]+|[\x20\x09-\x0D]", text)]
    return len(parts), sum(p[1] for p in parts), sum(p[0] for p in parts)


def test_token_counts(make, odd):
    vocabulary = token_trie.pieces()
    got = by_id(token_trie.count_tokens(make(odd), nodes=300))
    for i, t in enumerate(odd):
        n, tokens, score = brute_tokens(t or "", vocabulary)
        assert (got[i]["n_pretokens"], got[i]["n_tokens"]) == (n, tokens)
        assert got[i]["score"] == pytest.approx(score)


@settings(max_examples=60, deadline=None)
@given(st.text(alphabet="abc ▁é漢\n", max_size=30))
def test_trie_equals_recurrence(text):
    vocabulary = token_trie.Pieces(["a", "b", "ab", "▁a", "bca", "▁", "cab", "abc"])
    trie = token_trie.Trie(vocabulary, nodes=8, long=6)
    for _ in range(2):
        got = [trie.get(p) for p in token_trie.pretokens(text)]
        n, tokens, score = brute_tokens(text, vocabulary)
        assert (len(got), sum(g[1] for g in got)) == (n, tokens) and sum(g[0] for g in got) == pytest.approx(score)


# 3: scores
def brute_base(docs, held):
    counts = {}
    tokens = lambda t: [w for w in re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))] + [None]
    for t, h in zip(docs, held, strict=True):
        for w in [] if h else tokens(t):
            counts[w] = counts.get(w, 0) + 1
    n, v = sum(counts.values()), len(counts)
    return n, [(len(tokens(t)), sum(w in counts for w in tokens(t)), sum(math.log10((counts.get(w, 0) + 1) / (n + v + 1)) for w in tokens(t))) for t in docs]


def test_scores(make, odd):
    df = mix_score.score(make(odd), frequent=5)
    got = by_id(df)
    n, want = brute_base(odd, [got[i]["held_out"] for i in range(len(odd))])
    for i, (tokens, known, base) in enumerate(want):
        g = got[i]
        assert (g["n_tokens"], g["n_known"], g["train_tokens"]) == (tokens, known, n)
        assert g["base_score"] == pytest.approx(base) and g["score"] < 0
    assert got[0]["score"] == got[29]["score"] == got[30]["score"]
    assert mix_score.score(make(odd).limit(0)).count() == 0


def learnt(texts):
    """Mixer and model of some texts, without Spark."""
    k, n = np.unique(mix_score.windows(texts)[0], return_counts=True)
    packed, size = [], 2 << mix_score.BLOCK_BITS
    for o, b in mix_score.ORDERS:
        c = mix_score.coded(mix_score.counts(k, n, o, b))
        packed += [(o, i, zlib.compress(c[i * size : (i + 1) * size].tobytes(), 1)) for i in range(len(c) // size)]
    table, mixer = mix_score.Tables(packed), mix_score.Mixer()
    mixer.learn(mix_score.cases(k, n, table.open()))
    mixer.gather(mix_score.cases(k, n, table.open()))
    return mixer, mix_score.Model(table, mixer)


def test_model_is_a_distribution_and_learns():
    texts = [b"the cat sat on the mat. " * 20, b"the dog sat on the log. " * 20]
    _, model = learnt(texts)
    context = mix_score.windows([b"the ca"])[0][-1] >> np.uint64(8) << np.uint64(8)
    logs = model.logs(np.array([context | np.uint64(b) for b in range(256)], np.uint64))
    assert np.sum(10 ** (logs * mix_score.UNIT), axis=0) == pytest.approx(np.ones(len(mix_score.GAINS)), abs=1e-4)
    like, unlike = model.scores([b"the cat sat on the log.", b"qzv xkw jjq pp zzx qqvv"])
    assert like > unlike / 2
    text = texts[0] * 50
    assert model.scores([text])[0] == pytest.approx(model.scores([text], limit=3000)[0], abs=1e-5)


def test_scoring_memory_and_crowded_places(monkeypatch):
    rng = np.random.default_rng(0)
    texts = [rng.integers(97, 123, 4000).astype(np.uint8).tobytes() for _ in range(600)]
    _, model = learnt(texts[:3])
    tracemalloc.start()
    want = model.scores(texts)
    peak = tracemalloc.get_traced_memory()[1] + model.met.nbytes + model.met_logs.nbytes
    tracemalloc.stop()
    assert peak < 110e6  # 2.4 million windows, nearly all distinct
    monkeypatch.setattr(mix_score, "REMEMBERED", 3)  # eight places for all windows
    _, small = learnt(texts[:3])
    assert small.scores(texts[:5] + texts[:5]) == want[:5] * 2 and len(small.met) == 8


class Plan:
    """Stands for a table: hands back the function that its rows would go through."""

    def __getattr__(self, name):
        return (lambda run, schema: run) if name == "mapInArrow" else lambda *a: self


def peak_of(batches):
    """Rows of all batches, and the most MB that making them took."""
    tracemalloc.start()
    got = [r for b in batches for r in b.to_pylist()]
    peak = tracemalloc.get_traced_memory()[1] / 1e6
    tracemalloc.stop()
    return got, peak


def test_gathering_and_merging_memory():
    """1.4 million windows, nearly all distinct, gathered by a task and merged as one part."""
    rng = np.random.default_rng(1)
    texts = [rng.integers(97, 123, 7000).astype(np.uint8).tobytes() for _ in range(200)]
    rows, peak = peak_of(mix_score.gather(Plan(), 3)(iter([pa.record_batch([pa.array([t.decode() for t in texts])], ["text"])])))
    assert peak < 100
    sent = [r for r in rows if r["payload"]] * 2
    sent = [pa.record_batch([pa.array([0], pa.int32()), pa.array([r["payload"]])], ["part", "payload"]) for r in sent]
    rows, peak = peak_of(mix_score.merge(Plan())(iter(sent)))
    assert peak < 125
    k, n = np.unique(mix_score.windows(texts)[0], return_counts=True)
    got = [mix_score.unpack_windows(r["payload"]) for r in rows if r["ord"] == 0]
    at = np.argsort(np.concatenate([g[0] for g in got]))
    assert (np.concatenate([g[0] for g in got])[at] == k).all() and (np.concatenate([g[1] for g in got])[at] == 2 * n).all()
    for o, bits in mix_score.ORDERS[::5]:
        table, node = np.zeros(2 << bits, np.int64), np.ones(len(k), np.intp)
        for i in range(8):
            bit = (k >> np.uint64(7 - i) & np.uint64(1)).astype(np.intp)
            np.add.at(table, 2 * (mix_score.context(k, o, bits) ^ node) + bit, 2 * n)
            node = 2 * node + bit
        for r in rows:
            if r["ord"] == o:
                own = slice(r["block"] * (2 << mix_score.BLOCK_BITS), (r["block"] + 1) * (2 << mix_score.BLOCK_BITS))
                assert (mix_score.unsqueeze(r["payload"]) == table[own]).all()
                table[own] = 0
        assert not table.any()


def test_scoring_sends_small_batches(make, odd, spark, monkeypatch):
    """Rows of a few hundred KB travel some MB at a time, not by Spark's 64; its setting stays as it was."""
    name, sizes = "spark.sql.execution.arrow.maxBytesPerBatch", []
    before = spark.conf.get(name)
    monkeypatch.setattr(mix_score, "materialise", lambda df, to: sizes.append(int(spark.conf.get(name).rstrip("b"))) or materialise(df, to))
    assert mix_score.score(make(odd)).count() == len(odd)
    assert len(sizes) == 4 and max(sizes) <= 4 << 20 and spark.conf.get(name) == before


def test_counts_are_not_held_twice():
    """A worker's packed counts go while it opens them, the opened ones while its model is made; the model is the same."""
    texts = [b"the cat sat on the mat. " * 30]
    k, n = np.unique(mix_score.windows(texts)[0], return_counts=True)
    o, bits = mix_score.ORDERS[-1]
    c = mix_score.coded(mix_score.counts(k, n, o, bits))
    packed = [(o, i, zlib.compress(c[i * (2 << mix_score.BLOCK_BITS) : (i + 1) * (2 << mix_score.BLOCK_BITS)].tobytes(), 1)) for i in range(1 << bits - mix_score.BLOCK_BITS)]
    closed, opened = mix_score.Tables(list(packed)), mix_score.Tables(list(packed))
    assert opened.open()[o].any() and not opened.packed
    a, b = (mix_score.Model(t, mix_score.Mixer()) for t in (closed, opened))
    assert all((a.state[o] == b.state[o]).all() for o, _ in mix_score.ORDERS) and a.state[o].std() > 0
    assert not closed.packed and not opened.opened


def test_scoring_leaves_no_windows_behind(make, odd, monkeypatch):
    written = []
    monkeypatch.setattr(mix_score, "materialise", lambda df, name: written.append((name, materialise(df, name))) or written[-1][1])
    assert mix_score.score(make(odd), frequent=5).count() == len(odd)
    left = {name: Path(df._written_at.removeprefix("file:")).exists() for name, df in written}
    assert not left["gathered"] and not left["parts"] and left["scored"]


def brute_model(texts, mixer, data):
    """log10 probability of `data`, bit by bit from dictionaries of hashed contexts, with the weights of the gains kept online."""
    seen = {}

    def place(before, o):
        return int(mix_score.context(np.array([int.from_bytes(before + b"\0", "big")], np.uint64), o, dict(mix_score.ORDERS)[o])[0])

    for t in texts:
        t += b"\xff"
        for i, c in enumerate(t):
            before = (bytes(mix_score.LONGEST) + t[:i])[-mix_score.LONGEST :]
            for o, _ in mix_score.ORDERS:
                for j in range(8):
                    n = seen.setdefault((o, place(before, o) ^ (c | 256) >> 8 - j), [0, 0])
                    n[c >> 7 - j & 1] += 1
    weights, total = list(mix_score.WEIGHTS), 0.0
    data += b"\xff"
    for i, c in enumerate(data):
        before = (bytes(mix_score.LONGEST) + data[:i])[-mix_score.LONGEST :]
        p_symbol = [1.0] * len(weights)
        for j in range(8):
            node, bit = (c | 256) >> 8 - j, c >> 7 - j & 1
            ns = [seen.get((o, place(before, o) ^ node), [0, 0]) for o, _ in mix_score.ORDERS]
            level = [min(3, (sum(n) > 0) + (sum(n) > 1) + (sum(n) > 3)) for n in ns]
            g = ((level[-1] * 4 + level[-2]) * 4 + level[-3]) * 8 + j
            d = float(mixer.w[-1][g]) + sum(float(mixer.w[k][g]) * math.log((n[1] + 0.1) / (n[0] + 0.1)) for k, n in enumerate(ns))
            d = min(15.0, max(-15.0, d))
            at = min(31.999, max(0.0, 2 * d + 16))
            row = [(mixer.ones[node][x] + 8 / (1 + math.exp((16 - x) / 2))) / (mixer.n[node][x] + 8) for x in (int(at), int(at) + 1)]
            p = (1 / (1 + math.exp(-d)) + row[0] * (1 - at % 1) + row[1] * (at % 1)) / 2
            p = min(1 - 1e-6, max(1e-6, p))
            for k, gain in enumerate(mix_score.GAINS):
                one = 1 / (1 + ((1 - p) / p) ** gain)
                p_symbol[k] *= one if bit else 1 - one
        both = sum(w * p for w, p in zip(weights, p_symbol))
        total += math.log10(both)
        weights = [w * p / both for w, p in zip(weights, p_symbol)]
    return total


def test_score_equals_brute_force():
    texts = [b"the cat sat on the mat. " * 30, b"the dog sat on the log; the end." * 9, "große Bären tränken".encode() * 7]
    mixer, model = learnt(texts)
    for data in (b"the cat sat on the dog.", b"", "Bären tränken the mat".encode(), b"zzz unknown Words 123"):
        assert model.scores([data])[0] == pytest.approx(brute_model(texts, mixer, data), rel=0.01, abs=0.05)


def test_counts_beyond_16_bits(make):
    """Two symbols after one context, each far more often than 60,000 times, keep their ratio."""
    texts = ["ab" * 60_000 + "aa" * 30_000] * 4
    docs = make(texts)
    parts = mix_score.merge(mix_score.gather(docs, 2))
    table = mix_score.tables(parts, 2).open()
    k = np.array([int.from_bytes(b"\0\0\0\0\0aa", "big")], np.uint64)
    node = 1
    for b in range(6):  # the bits that a and b share
        node = node * 2 + (ord("a") >> 7 - b & 1)
    v = table[1][mix_score.context(k, 1, 18) ^ node]
    n0, n1 = float(mix_score.COUNT[v & 0xFFFF][0]), float(mix_score.COUNT[v >> 16][0])
    assert n0 == pytest.approx(4 * 59_999, rel=1e-3) and n1 == pytest.approx(4 * 60_000, rel=1e-3)


def test_packed_counts_and_windows_return():
    n = np.array([0, 1, 254, 255, 70_000, 5, 0, 0, 2**33, 3])
    assert (mix_score.unsqueeze(mix_score.squeeze(n)) == n).all()
    k = np.array([0, 3, 255, 2**40, 2**55 + 1], np.uint64)
    for a, b in zip(mix_score.unpack_windows(mix_score.pack_windows(k, n[:5])), (k, n[:5]), strict=True):
        assert (a == b).all()


# 4: personal data
def brute_base_spans(text):
    out = {}
    for kind, p in (("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"), ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"), ("card", r"[0-9]([\x20-]?[0-9])+"), ("phone", r"\+[0-9][\x20().0-9-]+[0-9]")):
        out[kind] = []
        for m in re.finditer(p, text):
            digits = re.sub("[^0-9]", "", m[0])
            ok = kind == "email" or kind == "ip" and all(int(x) <= 255 for x in m[0].split(".")) or kind == "phone" and 8 <= len(digits) <= 15
            if kind == "card" and 16 <= len(digits) <= 19:
                d = [int(c) for c in digits[::-1]]
                ok = sum(x if i % 2 == 0 else sum(divmod(2 * x, 10)) for i, x in enumerate(d)) % 10 == 0
            if ok:
                out[kind].append(m.span())
    return out


@settings(max_examples=300, deadline=None)
@given(st.lists(st.sampled_from(["a.b@c.de", "@", "x@", "1.2.3.4", "256.1.1.1", "4111 1111 1111 1111", "4111-1111-1111-1111", "+1 (743) 555-3824", "+", "12", " ", ".", "é", "5", "a@b.c@d.e", "0.0.0.0.0", "-", "()"]), max_size=14))
def test_plain_spans(parts):
    assert pii.plain("".join(parts)) == brute_base_spans("".join(parts))


HIDDEN = [
    ("mail jane.doe [at] mail5 [dot] example [dot] com now", "email", "jane.doe [at] mail5 [dot] example [dot] com"), ("write to jane at example dot com today", "email", "jane at example dot com"),
    ("jаne＠exаmple.com", "email", "jаne＠exаmple.com"), ("call plus one five five five two one three zero one four six", "phone", "plus one five five five two one three zero one four six"),
    ("host 192[.]168[.]1[.]20 up", "ip", "192[.]168[.]1[.]20"), ("card four one one one one one one one one one one one one one one one", "card", "four one one one one one one one one one one one one one one one"),
    ("+１ (743) 555-3824", "phone", "+１ (743) 555-3824"),
]


@pytest.mark.parametrize("text, kind, span", HIDDEN)
def test_hidden_spans(text, kind, span):
    assert [text[s:e] for s, e in pii.detect(text)[1][kind]] == [span]


@pytest.mark.parametrize("text", ["see you at example.com", "he sat at home. point taken at noon.", "one two three four", "Привет, мир. Это текст.", "at the dot", "fünf Punkt drei", "naïve café"])
def test_clean_text_stays(text):
    assert not any(pii.detect(text)[1].values())


def test_personal_data_rows(make, odd):
    texts = [*odd, "a@b.cd and 1.2.3.4"]
    got = by_id(pii.find(make(texts)))
    assert len(got) == len(texts) and got[len(odd)]["n_email"] == got[len(odd)]["n_ip"] == 1
    assert got[len(odd)]["spans"] == "email:0:6,ip:11:18"
    assert got[len(odd)]["base_sha256"] == hashlib.sha256(b"email:0:6,ip:11:18").hexdigest()
    assert pii.redact("to a@b.cd now") == "to <email> now"


@pytest.mark.parametrize("junk", ["a" * 50_000, "1" * 50_000, "1." * 30_000, "a@" * 30_000, "one " * 15_000, "(at)" * 15_000, "a dot " * 10_000])
def test_long_junk_is_linear(junk):
    pii.detect(junk)


# 9: packing
def test_pieces_and_packing(make, odd, spark):
    import zlib

    from tokenizers import Tokenizer

    texts = [*odd, "hello <|endoftext|> there"]
    tk = Tokenizer.from_file(packing.tokenizer_path())
    got = packing.pack(make(texts), size=64).collect()
    by = {}
    for r in got:
        by.setdefault(r["doc_id"], []).append(r)
    for i, t in enumerate(texts):
        ids = np.array([*tk.encode(t or "", add_special_tokens=False).ids, 0], "<u4")
        at = 0
        for j, r in enumerate(sorted(by[i], key=lambda r: r["piece"])):
            assert (r["piece"], r["start"]) == (j, at) and 0 < r["length"] <= 64 and (j == 0 or r["length"] == 64)
            assert r["ids_crc32"] == zlib.crc32(ids[at : at + r["length"]].tobytes())
            at += r["length"]
        assert at == len(ids) and (len(by[i]) == 1) == (len(ids) <= 64)
    full = {}
    for r in got:
        full.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for parts in full.values():
        at = 0
        for offset, n in sorted(parts):
            assert offset == at
            at += n
        assert at <= 64
    assert packing.pack(make(texts).limit(0)).count() == 0


@settings(max_examples=80, deadline=None)
@given(st.dictionaries(st.integers(1, 20), st.integers(1, 30), min_size=1))
def test_plan_uses_all_pieces_once(counts):
    plan = packing.plan(dict(counts), 20)
    used, bins = {}, 0
    for parts, times in plan:
        assert sum(parts) <= 20
        bins += times
        for p in parts:
            used[p] = used.get(p, 0) + times
    total = sum(k * v for k, v in counts.items())
    assert used == counts and bins <= 2 * -(-total // 20)


def test_exact_complements_fill():
    plan = packing.plan({12: 5, 8: 2, 5: 2, 3: 2, 4: 1, 2: 2}, 20)
    assert sum(t for p, t in plan if sum(p) == 20) == 5 and sum(t for _, t in plan) == 5


def test_large_counts_keep_their_odds(spark):
    pairs = [(100_000, 1_000_000), (3_000_000_000, 70_000), (5_000_000_000, 5_000_000_000), (0, 90_000), (7, 3), (1023, 1), (0, 0)]
    order, bits = mix_score.ORDERS[0]
    n = np.zeros((1 << mix_score.BLOCK_BITS, 2), np.int64)
    n[: len(pairs)] = pairs
    half = n // 2
    rows = [(order, 0, 0, mix_score.squeeze(half.ravel())), (order, 0, 99, mix_score.squeeze((n - half).ravel()))]
    model = mix_score.Model(mix_score.tables(spark.createDataFrame(rows, mix_score.PARTS), 100), mix_score.Mixer())
    state = model.state[order][: len(pairs)]
    odds = (state & 0x3FFF) * (2 * mix_score.SPAN / 16383) - mix_score.SPAN
    want = np.log((n[:, 1] + mix_score.PRIOR) / (n[:, 0] + mix_score.PRIOR))[: len(pairs)].clip(-mix_score.SPAN, mix_score.SPAN)
    assert np.abs(odds - want).max() < 0.01 and (state >> 14).tolist() == [3, 3, 3, 3, 3, 3, 0]
