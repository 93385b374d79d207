"""Operators that compare texts, against brute force."""

import collections
import hashlib
import random
import re

import numpy as np
import pytest
import xxhash

from skewjoin.llm import common, ctph, gray_simhash, line_chunks, repeats, suffix_match


def by_id(df):
    return {r["doc_id"]: r.asDict() for r in df.collect()}


def low(t):
    return re.sub("[A-Z]", lambda m: m[0].lower(), t or "")


# components
def test_components(spark):
    rnd = random.Random(2)
    edges = [(rnd.randrange(300), rnd.randrange(300)) for _ in range(220)] + [(i, i + 1) for i in range(400, 460)] + [(500, i) for i in range(501, 600)]
    up = list(range(600))

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in edges:
        a, b = find(a), find(b)
        up[max(a, b)] = min(a, b)
    got = {r["node"]: r["component"] for r in common.components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert got == {x: find(x) for e in edges for x in e if find(x) != x}
    assert common.components(spark.createDataFrame([], "u long, v long")).count() == 0


# 5: line chunks
def brute_lines(ids, texts, window=2, divisor=3):
    owner, out = {}, []
    found = [list(line_chunks.candidates(t, window, divisor)) if t else [] for t in texts]
    times = collections.Counter(c[2] for f in found for c in f)
    for i, f in zip(ids, found, strict=True):
        for c in f:
            owner[c[2]] = min(owner.get(c[2], i), i)
    for i, t, f in zip(ids, texts, found, strict=True):
        drop, seen = set(), set()
        for a, b, part, *_ in f:
            if times[part] > 1 and (owner[part] != i or part in seen):
                drop |= set(range(a, b))
            seen.add(part)
        out.append("\n".join(x for j, x in enumerate(t.split("\n")) if j not in drop) if t is not None else None)
    return out


def test_line_dedup(make):
    rnd = random.Random(6)
    pool = [f"line {i} of the pool" for i in range(30)] + [""]
    blocks = ["\n".join(rnd.choice(pool) for _ in range(9)) for _ in range(6)]
    texts = ["\n".join(rnd.choice([rnd.choice(blocks), rnd.choice(pool), "own " + str(rnd.random())]) for _ in range(rnd.randint(1, 6))) for _ in range(60)] + [None, "", "\n\n\n", blocks[0]]
    docs = make(texts)
    out = line_chunks.dedup(docs)
    got = by_id(out)
    want = brute_lines(range(len(texts)), texts)
    assert [got[i]["text"] for i in range(len(texts))] == want
    assert out.columns[: len(docs.columns)] == docs.columns and sum(w != t for w, t in zip(want, texts, strict=True)) > 10
    assert got[0]["k"] == 7 and got[0]["gone"] == "g" and got[0]["n_lines"] == "x"
    assert line_chunks.dedup(docs.limit(0)).count() == 0


def test_short_repeated_passages_go(make):
    rnd = random.Random(7)
    passages = [[f"passage {p} line {i}" for i in range(n)] for p, n in enumerate([2, 2, 2, 3, 3, 5, 21])]
    passages[1].insert(1, "")
    own = lambda: [f"own {rnd.random()}" for _ in range(rnd.randint(0, 4))]
    parts = [(own(), p, own()) for _ in range(12) for p in passages]
    got = by_id(line_chunks.dedup(make(["\n".join(sum(x, [])) for x in parts])))
    for i, (before, p, after) in enumerate(parts):
        assert got[i]["text"] == "\n".join(before + (p if i < len(passages) else []) + after)


def test_equal_lines_keep_their_first_copy():
    for n, left in ((2, 2), (3, 3), (4, 2), (5, 2), (6, 2)):
        gone = [{"h1": h1, "h2": h2, "check": line_chunks.check(part), "keeper": 1} for _, _, part, h1, h2 in line_chunks.candidates("\n".join("x" * n))]
        assert line_chunks.cut("\n".join("x" * n), 1, gone, 2, 3)[0] == "\n".join("x" * left), n


def test_line_boundaries_resist_shifts():
    lines = [f"l{i * i % 97}" for i in range(200)]
    a = {"\n".join(lines[s:e]) for s, e in line_chunks.ranges(lines, 2, 3)}
    new = ["inserted", *lines]
    b = {"\n".join(new[s:e]) for s, e in line_chunks.ranges(new, 2, 3)}
    assert len(a - b) <= 2


def test_chunks_are_content_defined_and_pairs_take_the_rest(make):
    """Each chunk between the rolling hash's boundaries is a candidate; no pair within a chunk that goes is compared."""
    rnd = random.Random(9)
    lines = [f"line {rnd.random()}" for _ in range(60)]
    wide = {(a, b) for a, b in line_chunks.ranges(lines, 2, 3) if b - a > 2}
    assert wide and wide <= {c[:2] for c in line_chunks.candidates("\n".join(lines))}
    docs = make(["\n".join([f"own {i}", *lines, f"end {i}"]) for i in range(4)]).select("doc_id", "text")
    found = line_chunks.parts(docs)
    again = line_chunks.repeated(found.where("coarse"))
    rest = collections.Counter(r["id"] for r in line_chunks.left(found.where("not coarse"), again).collect())
    inner = sum(b - a - 1 for a, b in line_chunks.ranges(lines, 2, 3)[1:-1])
    assert rest[0] == 61 and all(rest[i] <= 61 - inner for i in (1, 2, 3))
    got = by_id(line_chunks.dedup(docs))
    assert [got[i]["text"] for i in (1, 2, 3)] == [f"own {i}\nend {i}" for i in (1, 2, 3)] and got[0]["n_removed"] == 0


# 6: SimHash
def brute_print(t):
    w = re.findall(r"[^\x20\x09-\x0D]+", low(t))
    if not w:
        return 0
    h = [xxhash.xxh64_intdigest(" ".join(w[i : i + 4]).encode(), 42) for i in range(max(1, len(w) - 3))]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


@pytest.mark.parametrize("most", (200_000, 4))
def test_near_duplicates(make, odd, most):
    rnd = random.Random(8)
    long = [" ".join(rnd.choice("alpha beta gamma delta eps zeta eta theta iota".split()) for _ in range(300)) for _ in range(8)]
    texts = [*odd, *long]
    for t in long:
        for _ in range(5):
            w = t.split()
            w[rnd.randrange(300)] = "other"
            texts.append(" ".join(w))
    got = by_id(gray_simhash.near_duplicates(make(texts), most=most))
    prints = [brute_print(t) for t in texts]
    assert [int(got[i]["fingerprint"], 16) for i in range(len(texts))] == prints
    label = list(range(len(texts)))
    for _ in range(12):
        label = [min(label[j] for j in range(len(texts)) if bin(prints[i] ^ prints[j]).count("1") <= 4) for i in range(len(texts))]
    assert [got[i]["component_id"] for i in range(len(texts))] == label
    assert len(set(label)) < len(set(prints))


def test_index_join_against_all_pairs():
    rng = np.random.default_rng(1)
    for trial in range(12):
        n = int(rng.integers(1, 300))
        base = rng.integers(0, 2**63, max(1, n // 20)).astype(np.uint64)
        c = base[rng.integers(0, len(base), n)]
        for _ in range(int(rng.integers(1, 7))):
            c = c ^ (np.uint64(1) << rng.integers(0, 64, n).astype(np.uint64))
        c = np.unique(c)
        f = (c >> np.uint64(60)).astype(np.int64) * (trial % 2)
        o = np.lexsort((gray_simhash.gray_rank(c), f))
        c, f = c[o], f[o]
        near = (np.bitwise_count(c[:, None] ^ c[None, :]) <= 4) & (f[:, None] == f[None, :])
        label = np.arange(len(c))
        while not np.array_equal(new := np.where(near, label[None, :], len(c)).min(1), label):
            label = new
        assert (gray_simhash.link(c, f, 4, block=64) == label).all()


def test_keep_one(spark, make):
    texts = ["one two three four five six"] * 4 + ["quite another text than those before it"] * 2 + [None]
    docs = make(texts, ids=[5, 3, 3, None, 9, 8, None])
    kept = gray_simhash.keep_one(docs)
    assert kept.columns == docs.columns
    assert sorted((r["doc_id"] if r["doc_id"] is not None else -1) for r in kept.collect()) == [-1, -1, 3, 8]


def test_keep_one_just_above_the_similarity(make):
    rnd = random.Random(3)

    def share(a, b):
        a, b = ({tuple(w[i : i + 5]) for i in range(len(w) - 4)} for w in (a.split(), b.split()))
        return len(a & b) / len(a | b)

    texts = [" ".join(f"w{rnd.randrange(5000)}" for _ in range(200)) for _ in range(40)]
    for t in texts[:40]:
        for lines in (4, 5):  # one word changes five shingles
            w = t.split()
            for at in range(lines):
                w[20 + 40 * at if at < 4 else 199] = "other"
            texts.append(" ".join(w))
    near = [(i, j) for i in range(len(texts)) for j in range(i) if share(texts[i], texts[j]) >= 0.8]
    assert sum(0.8 <= share(texts[i], texts[j]) < 0.83 for i, j in near) >= 40
    assert sum(bin(brute_print(texts[i]) ^ brute_print(texts[j])).count("1") > 4 for i, j in near) >= 40
    kept = {r["doc_id"] for r in gray_simhash.keep_one(make(texts)).collect()}
    assert not [p for p in near if kept.issuperset(p)]
    assert all(any(i == a and b < a for a, b in near) for i in set(range(len(texts))) - kept)


def test_keep_one_asks_the_index(monkeypatch, make):
    """The stage's candidates come from fingerprints in the Gray-ordered index: without them nothing is alike."""
    base = " ".join(f"w{i}" for i in range(300))
    docs = make([base, base + " more", "quite another text of seven words"])
    assert sorted(r["doc_id"] for r in gray_simhash.keep_one(docs).collect()) == [0, 2]
    empty = lambda nodes, *_, **__: nodes.sparkSession.createDataFrame([], "key long, firsts array<long>, dists array<long>, certain boolean, more boolean")
    monkeypatch.setattr(gray_simhash, "neighbours", empty)
    assert sorted(r["doc_id"] for r in gray_simhash.keep_one(docs).collect()) == [0, 1, 2]


def test_files_in_passes_find_the_same(monkeypatch, make):
    rnd, base = random.Random(12), [f"w{i}" for i in range(120)]
    texts = [" ".join(x if rnd.random() > 0.03 else f"z{rnd.random()}" for x in base) for _ in range(60)]
    sets = [{tuple(w[i : i + 5]) for i in range(len(w) - 4)} for w in (t.split() for t in texts)]
    gone = {i for i in range(60) for j in range(i) if len(sets[i] & sets[j]) / len(sets[i] | sets[j]) >= 0.8}
    written, write = [], gray_simhash.materialise
    monkeypatch.setattr(gray_simhash, "ROOM", 120_000)  # 60 nodes under 32 blocks take 338 kB
    monkeypatch.setattr(gray_simhash, "materialise", lambda df, name: written.append(name) or write(df, name))
    kept = {r["doc_id"] for r in gray_simhash.keep_one(make(texts)).collect()}
    assert kept == set(range(60)) - gone and 5 < len(gone) < 55
    assert written.count("near") >= 3


def test_wide_index_against_all_pairs():
    rng = np.random.default_rng(5)
    for _ in range(6):
        n = int(rng.integers(1, 500))
        c = rng.integers(0, 1 << 64, (max(1, n // 15), 16), np.uint64)[rng.integers(0, max(1, n // 15), n)]
        for i in range(n):
            at, times = np.unique(rng.integers(0, 1024, rng.integers(0, 150)), return_counts=True)
            np.bitwise_xor.at(c[i], at // 64, np.uint64(1) << (at % 64).astype(np.uint64))
        file, size, rank, ask = np.sort(rng.integers(0, 3, n)), rng.integers(1, 40, n), rng.permutation(n), rng.random(n) < 0.7
        o = np.lexsort((gray_simhash.gray_rank(c[:, -2]), size, file))
        c, file, size = c[o], file[o], size[o]
        q, t, dist, *_ = gray_simhash.near(c, file, size, rank, ask, n, -1)
        d, tail = np.bitwise_count(c[:, None] ^ c[None]).sum(2), np.bitwise_count(c[:, None, -2:] ^ c[None, :, -2:]).sum(2)
        small = (size[:, None] <= 6) | (size[None] <= 6)
        want = (d <= np.where(small, 245, 205)) & (tail <= np.where(small, 46, 38)) & (file[:, None] == file[None]) & (rank[:, None] > rank[None]) & ask[:, None]
        want &= np.minimum(size[:, None], size[None]) + 1e-9 >= 0.8 * np.maximum(size[:, None], size[None])
        assert set(zip(q.tolist(), t.tolist(), strict=True)) == set(zip(*(x.tolist() for x in np.nonzero(want)), strict=True))
        assert (d[q, t] == dist).all()


def test_hashes_in_brief_lose_no_pair():
    rng = np.random.default_rng(6)
    full = [np.unique(np.r_[np.arange(k % 40, 60), rng.integers(0, 1 << 64, 3, np.uint64)].astype(np.uint64)) for k in range(60)]
    full[7] = np.unique(np.r_[full[7], full[7][:9] + np.uint64(1 << 40)])  # equal in 32 bits
    size, own = np.array([len(x) for x in full]), [np.unique(x.astype(np.uint32)) for x in full]
    q, t = (x.ravel() for x in np.indices((60, 60)))
    got = gray_simhash.common(own, size, q, t)
    share = np.array([len(np.intersect1d(full[a], full[b])) / len(np.union1d(full[a], full[b])) for a, b in zip(q, t, strict=True)])
    assert got[share >= 0.8].all() and not got[(share < 0.8) & (q != 7) & (t != 7)].any()


def test_groups_of_copies_take_few_comparisons(monkeypatch, make):
    """A large group of near copies, and one of variants of which few are alike, make two rows of pairs a member at most."""
    rnd = random.Random(10)
    base = [f"w{i}" for i in range(120)]

    def variant(words):
        w = list(base)
        for at in rnd.sample(range(120), words):
            w[at] = f"v{rnd.random()}"
        return " ".join(w)

    far = [f"u{i}" for i in range(120)]
    texts = [variant(1) for _ in range(150)] + [" ".join(x if rnd.random() > 0.12 else f"z{rnd.random()}" for x in far) for _ in range(150)]
    share = lambda a, b: len(a & b) / len(a | b)
    sets = [{tuple(w[i : i + 5]) for i in range(len(w) - 4)} for w in (t.split() for t in texts)]
    near = {(i, j) for i in range(300) for j in range(i) if share(sets[i], sets[j]) >= 0.8}
    pairs, before = [], gray_simhash.alike
    monkeypatch.setattr(gray_simhash, "alike", lambda p, *a: pairs.append(p.count()) or before(p, *a))
    kept = {r["doc_id"] for r in gray_simhash.keep_one(make(texts)).collect()}
    assert len(near) > 2000 and sum(pairs) <= 600
    assert not [p for p in near if kept.issuperset(p)] and all(any(i == a for a, _ in near) for i in set(range(300)) - kept)


# 7: piecewise hashes
def test_fingerprints_of_neighbours(make, odd):
    docs = make(odd)
    for rows_per_range in (2000, 6):
        got = by_id(ctph.fingerprint_neighbours(docs, rows_per_range, chunk=4))
        assert len(got) == len(odd)
        for i, t in enumerate(odd):
            t, nxt = t or "", odd[(i + 1) % len(odd)] or ""
            half = len(t) // 2
            e = t[: len(t) - half] + nxt[:half]
            assert (got[i]["n_chars"], got[i]["edited_sha256"]) == (len(t), hashlib.sha256(e.encode()).hexdigest())
            assert got[i]["fingerprint"] == ctph.show(ctph.signature(t)) and got[i]["edited_fingerprint"] == ctph.show(ctph.signature(e))
            assert 0 <= got[i]["near_edited"] <= 1
            same = got[i]["fingerprint"] == got[(i + 1) % len(odd)]["fingerprint"]
            assert (got[i]["near_next"] == 1) == same
    assert ctph.fingerprint_neighbours(docs.limit(0)).count() == 0
    assert ctph.fingerprint_neighbours(docs.where("doc_id = 2")).count() == 1


def test_piece_hashes_ignore_their_place(monkeypatch):
    rng = np.random.default_rng(3)
    b = rng.integers(0, 256, 5000).astype(np.uint8)
    ends = np.array([700, 2100, 5000])
    want = ctph.pieces(b, ends)
    monkeypatch.setattr(ctph, "_PART", 512)
    assert (ctph.pieces(b, ends) == want).all()
    assert ctph.pieces(b[700:2100], np.array([1400]))[0] == want[1]


def test_common_subsequences():
    rnd = random.Random(1)
    a = ["".join(rnd.choice("abcd") for _ in range(rnd.randint(1, 64))).encode() for _ in range(40)]
    b = a[1:] + a[:1]

    def lcs(x, y):
        row = [0] * (len(y) + 1)
        for c in x:
            new = [0]
            for j, d in enumerate(y):
                new.append(row[j] + 1 if c == d else max(new[-1], row[j + 1]))
            row = new
        return row[-1]

    assert ctph.common(a, b).tolist() == [lcs(x, y) for x, y in zip(a, b, strict=True)]


# 8: decontamination
def brute_hits(texts, items, window=10):
    ws = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", low(t))
    out = []
    for t in texts:
        d, hit, found = ws(t), set(), set()
        for name, item in items:
            w = ws(item)
            m = min(window, len(w))
            tests = {tuple(w[i : i + m]) for i in range(len(w) - m + 1)} if w else set()
            for i in range(len(d) - m + 1 if w else 0):
                if tuple(d[i : i + m]) in tests:
                    hit |= set(range(i, i + m))
                    found.add(name)
        out.append((len(d), len(hit), len(found), hashlib.sha256(",".join(sorted(map(str, found))).encode()).hexdigest(), bool(hit)))
    return out


@pytest.mark.parametrize("block_words", (10**6, 20))
def test_decontamination(spark, make, odd, block_words):
    rnd = random.Random(9)
    items = [" ".join(rnd.choice("aa bb cc dd Ee é1".split()) for _ in range(n)) for n in (30, 12, 10, 4, 2, 0, 25)] + [None, "the OF"]
    texts = [*odd] + ["x " + items[rnd.choice([0, 1, 2, 6])][rnd.randint(0, 40) :] + ", y. " + items[3] for _ in range(20)] + [items[0].replace(" ", "--"), items[1][:20]]
    bench = spark.createDataFrame([(100 + i, t) for i, t in enumerate(items)], "item_id long, text string")
    got = by_id(suffix_match.decontaminate(make(texts), bench, block_words=block_words))
    want = brute_hits(texts, [(100 + i, t) for i, t in enumerate(items)])
    keys = ("n_words", "n_hit", "n_items", "items_sha256", "contaminated")
    for i in range(len(texts)):
        assert tuple(got[i][k] for k in keys) == want[i], texts[i]
    clean = suffix_match.clean(make(texts), bench, block_words=block_words)
    assert {r["doc_id"] for r in clean.collect()} == {i for i, w in enumerate(want) if not w[4]}
    assert suffix_match.decontaminate(make(texts), bench.limit(0)).where("contaminated").count() == 0
    assert suffix_match.decontaminate(make(texts).limit(0), bench).count() == 0


def test_longest_match(spark, make):
    item = " ".join(f"w{i}" for i in range(40))
    bench = spark.createDataFrame([(1, item)], "item_id long, text string")
    got = by_id(suffix_match.decontaminate(make([item, "a " + " ".join(item.split()[5:30]) + " b", "w1 w2"]), bench))
    assert [got[i]["longest_match"] for i in range(3)] == [40, 25, 0]


# 10: repeated strings
def brute_repeats(texts, length):
    data, seen = [(t or "").encode() for t in texts], collections.Counter()
    for d in data:
        seen.update(d[i : i + length] for i in range(len(d) - length + 1))
    out = []
    for d in data:
        gone = bytearray(len(d))
        for i in range(len(d) - length + 1):
            if seen[d[i : i + length]] > 1:
                gone[i : i + length] = b"\1" * length
        kept = bytes(c for c, g in zip(d, gone, strict=True) if not g)
        out.append((len(d), sum(gone), sum(1 for i, g in enumerate(gone) if g and (i == 0 or not gone[i - 1])), hashlib.sha256(kept).hexdigest()))
    return out


@pytest.mark.parametrize("length, core, hot, part", [(40, 8, 50_000, 1 << 19), (30, 10, 3, 128)])
def test_repeats(make, odd, monkeypatch, length, core, hot, part):
    monkeypatch.setattr(repeats, "_PART", part)
    rnd = random.Random(5)
    base = ["".join(rnd.choice("abcdefgh é") for _ in range(rnd.randint(0, 150))) for _ in range(12)]
    pick = lambda: rnd.choice([rnd.choice(base), rnd.choice(base)[rnd.randint(0, 50) : rnd.randint(50, 150)], "".join(rnd.choice("abc") for _ in range(30)), "a" * rnd.randint(0, 90), "xyz" * rnd.randint(0, 30)])
    texts = ["".join(pick() for _ in range(rnd.randint(0, 4))) for _ in range(70)] + odd[:30]
    texts += [texts[3], texts[3]]
    ids = [*range(len(texts) - 1), len(texts) - 2]
    got = sorted(tuple(r)[:5] for r in repeats.remove(make(texts, ids), length, core, hot).collect())
    assert got == sorted((i, *b) for i, b in zip(ids, brute_repeats(texts, length), strict=True))


def test_parts_have_the_same_anchors(monkeypatch):
    data = bytes(np.random.default_rng(2).integers(97, 100, 5000).astype(np.uint8))
    one = repeats.anchors(data, 60, 12)
    monkeypatch.setattr(repeats, "_PART", 300)
    many = repeats.anchors(data, 60, 12)
    start = lambda a: {p: int(x) for _, x, f, l in zip(*a, strict=True) for p in range(int(f), int(l) + 1)}  # noqa: E731, E741
    assert start(one) == start(many)
    assert repeats.remove is not None


# cases of ids: null, repeated, extreme
def test_null_ids_link_others(make):
    base = " ".join(f"w{i}" for i in range(400))
    step = lambda n: base + "".join(f" v{i}" for i in range(n))
    texts = [step(n) for n in range(0, 60, 4)]
    prints = [gray_simhash.fingerprint(t) for t in texts]
    far = next((i, k) for i in range(len(texts)) for k in range(i + 2, len(texts)) for j in range(i + 1, k)
               if bin(prints[i] ^ prints[k]).count("1") > 4 and bin(prints[i] ^ prints[j]).count("1") <= 4 and bin(prints[j] ^ prints[k]).count("1") <= 4)
    i, k = far
    j = next(j for j in range(i + 1, k) if bin(prints[i] ^ prints[j]).count("1") <= 4 and bin(prints[j] ^ prints[k]).count("1") <= 4)
    got = gray_simhash.near_duplicates(make([texts[i], texts[j], texts[k]], ids=[1, None, 3])).collect()
    assert [r["component_id"] for r in got] == [1, 1, 1]


def test_clashing_ids_keep_their_texts(make):
    a, b = " ".join(f"a{i}" for i in range(50)), " ".join(f"b{i}" for i in range(50))
    got = sorted(r["text"] for r in gray_simhash.keep_one(make([a, b, a, b + " c", "solo"], ids=[1, 1, 1, 2, None])).collect())
    assert got == sorted([a, b, "solo"])


def test_extreme_ids_have_neighbours(make):
    ids = [-(1 << 63), -5, 0, 7, 1 << 62, (1 << 63) - 2, (1 << 63) - 1, None]
    docs = make([f"text {i} of many words" for i in range(len(ids))], ids=ids)
    got = ctph.fingerprint_neighbours(docs, rows_per_range=2).collect()
    assert sorted(str(r["doc_id"]) for r in got) == sorted(map(str, ids))


def test_lines_of_null_and_repeated_ids(make):
    """Each row's verdicts are its own; rows without an id come after all others."""
    shared = "one line here\nanother line there"
    texts = [f"{shared}\nrow {i} alone" for i in range(6)]
    got = {r["text"] for r in line_chunks.dedup(make(texts, ids=[4, None, None, 5, 5, 9]).select("doc_id", "text")).collect()}
    assert sum(shared in t for t in got) == 1 and texts[0] in got
    v = line_chunks.verdicts(make(texts, ids=[None] * 6).select("doc_id", "text"))
    assert v.count() == 6 and all(len(r["gone"]) <= 2 for r in v.collect())


def test_rows_that_share_an_id_are_deduplicated(make):
    """Of rows without an id, or with one id, one keeps a repeated run of lines, also where the rows are equal."""
    shared = "one line here\nanother line there\na third one"
    texts = [f"{shared}\nrow {i} alone" for i in range(4)]
    for ids in ([None] * 4, [5] * 4, [None, 5, None, 5]):
        got = [r["text"] for r in line_chunks.dedup(make(texts, ids=ids).select("doc_id", "text")).collect()]
        assert sum(shared in t for t in got) == 1 and sorted(len(t.split("\n")) for t in got) == [1, 1, 1, 4]
    for ids in ([None] * 3, [5] * 3):
        got = line_chunks.dedup(make([shared] * 3, ids=ids).select("doc_id", "text")).collect()
        assert sorted(r["text"] for r in got) == ["", "", shared] and sum(r["n_removed"] for r in got) == 6


def test_three_equal_lines_go_whole(make):
    got = by_id(line_chunks.dedup(make(["x\nx\nx", "own\nx\nx\nx\nend", "x\n\nx\n\nx", "a\nx\n\nx\n\nx\nb"]).select("doc_id", "text")))
    assert [got[i]["text"] for i in range(4)] == ["x\nx\nx", "own\nend", "x\n\nx\n\nx", "a\nb"]


def brute_passages(texts, n):
    """Words of each text that lie in a run of n words found in another text too."""
    where = {}
    ws = [t.split() if t else [] for t in texts]
    for d, w in enumerate(ws):
        for i in range(len(w) - n + 1):
            where.setdefault(tuple(w[i : i + n]), set()).add(d)
    out = []
    for w in ws:
        hit = {j for i in range(len(w) - n + 1) if len(where[tuple(w[i : i + n])]) > 1 for j in range(i, i + n)}
        out.append(len(hit))
    return out


@pytest.mark.parametrize("passage, hot", [(51, 50_000), (12, 50_000), (12, 2)])
def test_passages_of_other_documents(make, odd, passage, hot):
    rnd = random.Random(6)
    word = lambda: "".join(rnd.choice("abcdefghij") for _ in range(rnd.randint(1, 6)))
    some = [[word() for _ in range(n)] for n in (51, 50, 60, 13, 12, 11)]
    texts = [" ".join([word() for _ in range(rnd.randint(0, 40))] + rnd.choice(some) + [word() for _ in range(rnd.randint(0, 40))]) for _ in range(40)]
    texts += ["la " * 300, "na " * 300, " ".join(some[0] + some[2] + some[0]), None, "", *odd[:6], odd[3]]
    got = {r["doc_id"]: r["n_passage_words"] for r in repeats.remove(make(texts), hot=hot, passage=passage).collect()}
    assert [got[i] for i in range(len(texts))] == brute_passages(texts, passage)
