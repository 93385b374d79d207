"""Token counts of a unigram segmentation, by dynamic programming over a trie (operator 2).

A text is cut into pre-tokens (a word with the blank before it, or a single white space). The distinct pre-tokens of a task
are inserted in a trie; a node holds the best score of any segmentation of its prefix into pieces and that
segmentation's number of tokens, computed once for all pre-tokens that share the prefix. A pre-token's terminal node
thus stores its count, and a document's count is the sum over its pre-tokens.

Pieces are those of a public vocabulary file, ordered by rank; as it has no probabilities, a piece of rank r gets those of
Zipf's law, log p = -log(r + shift) less a constant. A character without a piece costs one token for each UTF-8 byte,
each as dear as `byte_cost` below the rarest piece. Of equal scores the one with fewer tokens counts.

Null and empty texts have 0 tokens and score 0. Pre-tokens over `long` characters are segmented beside the trie by the same
recurrence; the trie is dropped and begun anew beyond `nodes` nodes, so memory stays bounded and results do
not depend on it. Repeated rows are counted each; nothing is shuffled.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator

from pyspark.sql import DataFrame

from .common import map_arrow

SCHEMA = "doc_id long, n_pretokens long, n_tokens long, score double"
PRETOKEN = re.compile(r"\x20?[^\x20\x09-\x0D]+|[\x20\x09-\x0D]")
_BYTE_PIECE = re.compile(r"<0x[0-9A-F]{2}>")


class Pieces:
    """Log probabilities of pieces by rank."""

    def __init__(self, ranked: list[str], shift: float = 2.7, byte_cost: float = 2.0):
        norm = math.log(sum(1 / (r + shift) for r in range(len(ranked)))) if ranked else 0.0
        self.log = {p: -math.log(r + shift) - norm for r, p in enumerate(ranked)}
        # every ending of a piece: its log probability, or None where only longer pieces end so
        self.endings: dict[str, float | None] = dict.fromkeys(p[i:] for p in ranked for i in range(len(p)))
        self.endings |= self.log
        self.byte = (min(self.log.values()) if ranked else 0.0) - byte_cost

    def single(self, c: str) -> tuple[float, int]:
        """Score and tokens of one character."""
        if (s := self.log.get(c)) is not None:
            return s, 1
        n = len(c.encode("utf-8", "surrogatepass"))
        return self.byte * n, n


_LOADED: dict[str, Pieces] = {}


def pieces(path: str | None = None) -> Pieces:
    """The vocabulary of a sentencepiece file, without its special and byte pieces."""
    from skewjoin import _tokenizer_assets
    import sentencepiece

    path = path or _tokenizer_assets.path("piece_bpe_32k.model")
    if path not in _LOADED:
        sp = sentencepiece.SentencePieceProcessor(model_file=path)
        known = [sp.id_to_piece(i) for i in range(sp.get_piece_size()) if not (sp.is_control(i) or sp.is_unknown(i) or sp.is_byte(i))]
        _LOADED[path] = Pieces([p for p in known if not _BYTE_PIECE.fullmatch(p)])
    return _LOADED[path]


def pretokens(text: str) -> list[str]:
    return PRETOKEN.findall(text)


def step(word: str, d: int, before: list[tuple[float, int]], vocabulary: Pieces) -> tuple[float, int]:
    """Best (score, tokens) of word[:d], given those of its shorter prefixes."""
    s, n = vocabulary.single(word[d - 1])
    best = (before[d - 1][0] + s, before[d - 1][1] + n)
    endings = vocabulary.endings
    for s in range(d - 2, -1, -1):
        p = endings.get(word[s:d], 0)
        if p == 0:
            break  # no piece ends like this
        if p is not None:
            b = before[s]
            if (score := b[0] + p) > best[0] or score == best[0] and b[1] + 1 < best[1]:
                best = (score, b[1] + 1)
    return best


def alone(word: str, vocabulary: Pieces) -> tuple[float, int]:
    """The same without a trie."""
    states = [(0.0, 0)]
    for d in range(1, len(word) + 1):
        states.append(step(word, d, states, vocabulary))
    return states[-1]


class Trie:
    """Prefixes with their best (score, tokens)."""

    def __init__(self, vocabulary: Pieces, nodes: int = 400_000, long: int = 1000):
        self.vocabulary, self.most, self.long = vocabulary, nodes, long
        self.terminal: dict[str, tuple[float, int]] = {}
        self.clear()

    def clear(self) -> None:
        """A new trie; terminals met since the last one are kept aside, so that common pre-tokens needn't be inserted again."""
        self.child: dict[tuple[int, str], int] = {}
        self.state: list[tuple[float, int]] = [(0.0, 0)]
        self.earlier, self.terminal = self.terminal, {}

    def get(self, pretoken: str) -> tuple[float, int]:
        if (found := self.terminal.get(pretoken)) is not None:
            return found
        if (found := self.earlier.get(pretoken)) is not None:
            self.terminal[pretoken] = found
            return found
        word = pretoken.replace(" ", "▁")
        if len(word) > self.long:
            return alone(word, self.vocabulary)
        if len(self.state) > self.most or len(self.terminal) > self.most:
            self.clear()
        node, path = 0, [self.state[0]]
        for d, c in enumerate(word, 1):
            below = self.child.get((node, c))
            if below is None:
                below = self.child[node, c] = len(self.state)
                self.state.append(step(word, d, path, self.vocabulary))
            node = below
            path.append(self.state[node])
        self.terminal[pretoken] = self.state[node]
        return self.state[node]


def count_tokens(docs: DataFrame, path: str | None = None, nodes: int = 400_000) -> DataFrame:
    """One row for each document (see SCHEMA)."""
    held: dict[str, Trie] = {}

    def rows(cols: dict) -> Iterator[dict]:
        if "trie" not in held:
            held["trie"] = Trie(pieces(path), nodes)
        get = held["trie"].get
        out: dict[str, list] = {k: [] for k in ("doc_id", "n_pretokens", "n_tokens", "score")}
        for doc, text in zip(cols["doc_id"], cols["text"], strict=True):
            own = Counter(pretokens(text or ""))
            tokens, parts = 0, []
            for w, m in own.items():
                s, n = get(w)
                tokens += m * n
                parts.append(m * s)
            for c, v in zip(out.values(), (doc, sum(own.values()), tokens, math.fsum(parts)), strict=True):
                c.append(v)
        yield out

    return map_arrow(docs.select("doc_id", "text"), rows, SCHEMA)
