"""Personal data with offset-preserving deobfuscation (operator 4).

Plain identifiers are found by their patterns. Disguised ones are found by the same patterns in a normalised text:
transducers map look-alike characters to ASCII and drop invisible ones, spelled digits to digits, and at/dot disguises to
their signs, while every normalised character keeps the source range it came from; a span found there is mapped back
to the source. Transducers on words only act inside a whole disguised identifier, so ordinary prose stays as it is.

Plain spans always stay; a disguised one is added unless a plain span of its kind covers it. Null text is empty.
Patterns are matched in linear time, so very long texts are scanned whole. Repeated rows are judged alike.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame

from .common import map_arrow

KINDS = ("email", "ip", "card", "phone")
SCHEMA = "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_added long"

# The patterns of plain identifiers. Possessive runs and look-behinds only spare retries that would fail alike.
_LOCAL = "A-Za-z0-9._%+-"
_DOMAIN = re.compile(r"[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++")
_IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])++")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")

Span = tuple[int, int]


def emails(text: str) -> Iterator[Span]:
    """From each @, back over the run of local characters, on over the domain."""
    end, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > end and text[start - 1] in _LOCAL_SET:
            start -= 1
        if start < at and (m := _DOMAIN.match(text, at + 1)):
            yield start, m.end()
            end = m.end()
            at = text.find("@", end)
        else:
            at = text.find("@", at + 1)


_LOCAL_SET = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")


def luhn(digits: str) -> bool:
    d = [int(c) for c in reversed(digits)]
    return (sum(d[::2]) + sum(x * 2 - 9 * (x > 4) for x in d[1::2])) % 10 == 0


def ips(text: str) -> Iterator[Span]:
    for m in _IP.finditer(text):
        if all(len(p := x.lstrip("0")) <= 3 and int(p or "0") <= 255 for x in m[0].split(".")):
            yield m.span()


def cards(text: str) -> Iterator[Span]:
    for m in _CARD.finditer(text):
        if m.end() - m.start() >= 16 and 16 <= len(d := m[0].replace(" ", "").replace("-", "")) <= 19 and luhn(d):
            yield m.span()


def phones(text: str) -> Iterator[Span]:
    if "+" in text:
        for m in _PHONE.finditer(text):
            if 8 <= sum(c.isdigit() for c in m[0]) <= 15:
                yield m.span()


FINDERS: dict[str, Callable[[str], Iterator[Span]]] = {"email": emails, "ip": ips, "card": cards, "phone": phones}


def plain(text: str) -> dict[str, list[Span]]:
    return {k: list(f(text)) for k, f in FINDERS.items()}


# Look-alikes of ASCII letters in Cyrillic and Greek, dots and at signs, digits' words, disguises.
_ALIKE = dict(zip("аеорсухіјѕԁһкмтвнАВЕКМНОРСТУХІЈЅαοενικρτυΑΒΕΖΗΙΚΜΝΟΡΤΥΧ", "aeopcyxijsdhkmtbhABEKMHOPCTYXIJSaoevikptuABEZHIKMNOPTYX", strict=True))
_ALIKE |= {"。": ".", "․": ".", "﹫": "@", "‐": "-", "‑": "-", "–": "-", "−": "-", " ": " "}
_ALIKE |= {chr(c + 0xFEE0): chr(c) for c in range(0x21, 0x7F)}  # full width
_ALIKE |= {chr(start + d): str(d) for start in (0x660, 0x6F0, 0x966, 0x1D7CE, 0x1D7D8, 0x1D7E2, 0x1D7EC, 0x1D7F6) for d in range(10)}
_ALIKE |= {chr(c): chr((97 if (c - 0x1D400) % 52 >= 26 else 65) + (c - 0x1D400) % 26) for c in range(0x1D400, 0x1D6A4)}  # mathematical letters
_INVISIBLE = "​‌‍⁠﻿­"
_WORDS = {
    "0": "zero oh null zéro cero", "1": "one eins un uno", "2": "two zwei deux dos", "3": "three drei trois tres", "4": "four vier quatre cuatro",
    "5": "five fünf cinq cinco", "6": "six sechs seis", "7": "seven sieben sept siete", "8": "eight acht huit ocho", "9": "nine neun neuf nueve",
}
_DIGIT = {w: d for d, ws in _WORDS.items() for w in ws.split()}
_AT, _DOT, _PLUS = "at|arroba|arobase", "dot|punto|punkt|point", "plus|más|mas"

_FAR = re.compile("[\u00a0\u00ad\u0370-\U0010ffff]")  # all of the above lie there
_W = "|".join(sorted(_DIGIT, key=len, reverse=True))
_OPEN, _SHUT = r"[\[({<]\s{0,2}", r"\s{0,2}[\])}>]"
_AT_SIGN = rf"(?:\s{{0,2}}{_OPEN}(?:{_AT}|@){_SHUT}\s{{0,2}}|\s{{1,2}}(?:{_AT})\s{{1,2}}|\s?@\s?|[-_]at[-_])"
_DOT_SIGN = rf"(?:\s{{0,2}}{_OPEN}(?:{_DOT}|\.){_SHUT}\s{{0,2}}|\s{{1,2}}(?:{_DOT})\s{{1,2}}|\.|[-_]dot[-_])"
_TRIGGER = re.compile(rf"(?i)(?<![a-z])(?:{_DOT})(?![a-z])|{_OPEN}(?:{_AT}|@|\.){_SHUT}")
_HIDDEN_EMAIL = re.compile(rf"(?i)(?<![{_LOCAL}])(?:[A-Za-z0-9_%+]{{1,64}}+(?:\s{{0,2}}{_OPEN}(?:{_DOT}|\.){_SHUT}\s{{0,2}}|\s{{1,2}}(?:{_DOT})\s{{1,2}}))?([A-Za-z0-9_%+](?:[{_LOCAL}]{{0,63}}[A-Za-z0-9_%+])?)({_AT_SIGN})([A-Za-z0-9-]{{1,63}}(?:{_DOT_SIGN}[A-Za-z0-9-]{{1,63}}){{0,8}}{_DOT_SIGN}[A-Za-z]{{2,24}})(?![A-Za-z0-9])")
_OCTET = rf"(?:[0-9]{{1,3}}|(?:{_W})(?:[\s-](?:{_W})){{0,2}})"
_HIDDEN_IP = re.compile(rf"(?i)(?<![A-Za-z0-9.]){_OCTET}(?:{_DOT_SIGN}{_OCTET}){{3}}(?![A-Za-z0-9])")
_SPELLED = re.compile(rf"(?i)(?<![A-Za-z0-9])(?:(?:{_PLUS})[\s-]{{1,2}}|\+\s?)?(?:{_W}|[0-9]{{1,4}})(?:[\s,.()-]{{1,3}}(?:{_W}|[0-9]{{1,4}}))++(?![A-Za-z0-9])")
_THREE_WORDS = re.compile(rf"(?i)(?<![a-z])(?:{_W})(?:[\s,.()-]{{1,3}}(?:{_W}|[0-9]{{1,4}})){{2}}")
_EITHER = re.compile(rf"(?i)(?:{_W})(?![^\W\d_])|(?:{_PLUS})(?![^\W\d_])|[0-9]|\+")


class Mapped:
    """A normalised text whose characters know their source ranges."""

    def __init__(self, text: str):
        self.text, self.start, self.end = text, range(len(text)), range(1, len(text) + 1)

    def replace(self, edits: list[tuple[int, int, str]]) -> None:
        """Replaces ranges (in order) by strings; each new character stands for the whole range."""
        text, start, end, at = [], [], [], 0
        for s, e, new in edits:
            text += [self.text[at:s], new]
            start += [*self.start[at:s], *[self.start[s]] * len(new)]
            end += [*self.end[at:s], *[self.end[e - 1]] * len(new)]
            at = e
        self.text = "".join([*text, self.text[at:]])
        self.start, self.end = [*start, *self.start[at:]], [*end, *self.end[at:]]

    def source(self, s: int, e: int) -> Span:
        return self.start[s], self.end[e - 1]


def characters(m: Mapped) -> None:
    m.replace([(x.start(), x.end(), _ALIKE.get(x[0], "")) for x in _FAR.finditer(m.text) if x[0] in _ALIKE or x[0] in _INVISIBLE])


def signs(m: Mapped, lo: int, hi: int, pattern: str, sign: str) -> list[tuple[int, int, str]]:
    return [(x.start(), x.end(), sign) for x in re.compile(f"(?i){pattern}").finditer(m.text, lo, hi) if x[0] != sign]


def hidden_emails(m: Mapped) -> None:
    edits = []
    for x in _HIDDEN_EMAIL.finditer(m.text):
        at = x[2]
        dots = re.findall(f"(?i){_DOT_SIGN}", x[3])
        if at == "@" and all(d == "." for d in dots) and x.start() == x.start(1):
            continue  # nothing hidden
        bare = at.strip().isalpha()
        if (bare or at != "@" and at.strip() == "@") and all(d == "." for d in dots):
            continue  # "see you at example.com" is prose
        if x.start(1) > x.start():
            edits += signs(m, x.start(), x.start(1), _DOT_SIGN, ".")
        if at != "@":
            edits.append((x.start(2), x.end(2), "@"))
        edits += signs(m, x.start(3), x.end(3), _DOT_SIGN, ".")
    m.replace(edits)


def hidden_ips(m: Mapped) -> None:
    edits = []
    for x in _HIDDEN_IP.finditer(m.text):
        if x[0].count(".") >= 3 and not any(c.isalpha() for c in x[0]) and not re.search(r"[\[({<]", x[0]):
            continue
        here = signs(m, x.start(), x.end(), _DOT_SIGN, ".")
        here += [(y.start(), y.end(), _DIGIT[y[0].lower()]) for y in re.compile(rf"(?i)(?<![a-z])(?:{_W})(?![a-z])").finditer(m.text, x.start(), x.end())]
        taken = sorted(here)
        gaps = [(y.start(), y.end(), "") for y in re.compile(r"[\s-]").finditer(m.text, x.start(), x.end()) if not any(s <= y.start() < e for s, e, _ in taken)]
        edits += sorted(taken + gaps)
    m.replace(edits)


def spelled_digits(m: Mapped) -> None:
    edits = []
    for x in _SPELLED.finditer(m.text):
        parts = [(y.start(), y.end(), y[0]) for y in _EITHER.finditer(m.text, x.start(), x.end())]
        words = sum(p.lower() in _DIGIT for _, _, p in parts)
        n = sum(p.lower() in _DIGIT or p.isdigit() for _, _, p in parts)
        if words < 3 or n < 8:
            continue
        signed = not (parts[0][2].lower() in _DIGIT or parts[0][2].isdigit())
        at = x.start()
        for i, (s, e, p) in enumerate(parts):
            new = _DIGIT.get(p.lower(), p if p.isdigit() else "+")
            if i == 0 and not signed and words == n and 10 <= n <= 15:
                new = "+" + new  # a number in words only is a phone number without its sign
            edits += ([(at, s, "")] if s > at else []) + [(s, e, new)]
            at = e
    m.replace(edits)


def disguised(text: str) -> dict[str, list[Span]]:
    """Spans in the source of identifiers that only show in the normalised text."""
    odd, signed, spelled = not text.isascii() and _FAR.search(text), _TRIGGER.search(text), _THREE_WORDS.search(text)
    if not (odd or signed or spelled):
        return {k: [] for k in KINDS}
    m = Mapped(text)
    if odd:
        characters(m)
        signed, spelled = _TRIGGER.search(m.text), _THREE_WORDS.search(m.text)
    if signed:
        hidden_ips(m)
        hidden_emails(m)
    if spelled:
        spelled_digits(m)
    return {k: [m.source(s, e) for s, e in found] for k, found in plain(m.text).items()}


def detect(text: str | None) -> tuple[dict[str, list[Span]], dict[str, list[Span]]]:
    """(plain spans, all spans) by kind, in code points."""
    text = text or ""
    base = plain(text)
    more = disguised(text)
    every = {k: sorted({*v, *(s for s in more[k] if not any(a <= s[0] and s[1] <= b for a, b in v))}) for k, v in base.items()}
    return base, every


def joined(spans: dict[str, list[Span]]) -> str:
    return ",".join(f"{k}:{s}:{e}" for k in KINDS for s, e in spans[k])


def find(docs: DataFrame) -> DataFrame:
    """One row for each document (see SCHEMA): plain counts and digest, and all spans."""

    def rows(cols: dict) -> Iterator[dict]:
        out: dict[str, list] = {k: [] for k in ("doc_id", *(f"n_{k}" for k in KINDS), "base_sha256", "spans", "n_added")}
        for doc, text in zip(cols["doc_id"], cols["text"], strict=True):
            base, every = detect(text)
            n = [len(base[k]) for k in KINDS]
            row = (doc, *n, hashlib.sha256(joined(base).encode()).hexdigest(), joined(every), sum(map(len, every.values())) - sum(n))
            for k, v in zip(out, row, strict=True):
                out[k].append(v)
        yield out

    return map_arrow(docs.select("doc_id", "text"), rows, SCHEMA)


def redact(text: str | None, mark: str = "<{}>") -> str | None:
    """The text with every span replaced by its kind; overlapping spans become one, named by the first."""
    if not text:
        return text
    spans = sorted((s, e, k) for k, v in detect(text)[1].items() for s, e in v)
    out, at = [], 0
    for s, e, k in spans:
        if s < at:
            at = max(at, e)
            continue
        out += [text[at:s], mark.format(k)]
        at = e
    return "".join([*out, text[at:]])
