"""The pipeline against its stages' brute-force versions."""

import random
import re

import numpy as np
from tokenizers import Tokenizer

import corpus_pipeline
from skewjoin.llm import packing

from .test_across_texts import brute_hits, brute_lines, brute_print


def brute(docs, items):
    """Final texts by id."""
    docs = {i: t for i, t in docs.items() if t and re.search(r"[^\W\d_]", t)}
    ids = sorted(docs)
    docs = dict(zip(ids, brute_lines(ids, [docs[i] for i in ids]), strict=True))
    prints, label = {i: brute_print(t) for i, t in docs.items()}, {i: i for i in docs}
    for _ in range(10):
        label = {i: min(label[j] for j in docs if bin(prints[i] ^ prints[j]).count("1") <= 4) for i in docs}
    docs = {i: t for i, t in docs.items() if label[i] == i}
    hits = brute_hits(list(docs.values()), items)
    return {i: t for (i, t), h in zip(docs.items(), hits, strict=True) if not h[4]}


def test_pipeline(spark, make, tmp_path):
    rnd = random.Random(12)
    words = "alpha beta gamma delta epsilon zeta eta theta iota kappa".split()
    line = lambda: " ".join(rnd.choice(words) for _ in range(rnd.randint(4, 12)))
    shared = "\n".join(line() for _ in range(8))
    items = [(i, " ".join(f"q{rnd.randrange(50)}" for _ in range(15))) for i in range(4)]
    texts = ["\n".join(line() for _ in range(rnd.randint(1, 8))) for _ in range(40)]
    texts += [texts[0], texts[1] + "\n" + shared, shared + "\n" + texts[2], None, "", "123 456", texts[5] + " " + items[2][1], "x" * 3000]
    docs = dict(enumerate(texts))
    sf = str(tmp_path / "sf")
    make(texts).select("doc_id", "text", "lang", "source", "n_chars").write.parquet(f"{sf}/documents.parquet")
    spark.createDataFrame(items, "item_id long, text string").write.parquet(f"{sf}/benchmark.parquet")
    got = corpus_pipeline.run(spark, sf).collect()
    want = brute(docs, items)
    assert {r["doc_id"] for r in got} == set(want) and 20 < len(want) < len(texts) - 3
    tk = Tokenizer.from_file(packing.tokenizer_path())
    for i, t in want.items():
        assert sum(r["length"] for r in got if r["doc_id"] == i) == len(tk.encode(t, add_special_tokens=False).ids) + 1
    by = {}
    for r in got:
        by.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for parts in by.values():
        ends = np.cumsum([n for _, n in sorted(parts)])
        assert [o for o, _ in sorted(parts)] == [0, *ends[:-1]] and ends[-1] <= packing.SIZE


def test_stages_keep_the_columns(spark, make, tmp_path):
    docs = make(["one two three\nfour five", "six seven eight nine ten", None]).select("doc_id", "text", "lang", "source", "n_chars")
    spark.createDataFrame([(1, "none of it")], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    assert len(corpus_pipeline.STAGES) == 5
    for _, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, str(tmp_path))
        assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"] and docs.count() >= 2
