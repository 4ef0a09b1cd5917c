"""Personal data: base patterns on the raw text, and the same patterns on a normalised text whose spans are mapped back.

Normalising is done by a chain of transducers. Each reads the text from left to right, rewrites what its rules match
(the longest rule first) and copies the rest, and keeps for every piece of its output the span of its input, so that a chain
maps any span of the last output to code points of the source:

0. character references: "&#64;", "&commat;" and the like;
1. look-alikes: full-width and mathematical forms, Cyrillic and Greek letters that look Latin, other scripts' digits, dashes and blanks;
2. spelled digits: runs of digit words ("four two", "dos tres") become digits; after a plus sign a single word does, too;
3. at and dot disguises: "(at)", "[dot]", " at ... dot ", " at mail.com" and " @ mail.com" become "@" and "."; outside brackets only before a top-level domain of a list, as prose has "at";
4. letters that look like digits, inside numbers.

A span found this way is added unless it lies inside a span of its kind that is already there, or only partly overlaps one; a wider one is added beside the base span that it
covers. Base spans always stay. Credentials (key ids, private keys, values after "password=" and the like) are counted apart, in columns of their own.
Null texts count as empty. Offsets are code points, ends exclusive. Extra columns are ignored; repeated rows give repeated results.
"""

from __future__ import annotations

import hashlib
import html
import re
import unicodedata
from bisect import bisect_right
from functools import cache

from pyspark.sql import DataFrame

from .common import map_rows

KINDS = ("email", "ip", "card", "phone")
_AT = re.compile("@")
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
# a run of digits that a match doesn't start with can't start one further on, hence the look-behind and possessive runs
_IP = re.compile(r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_NOT_DIGITS = re.compile(r"[^0-9]+")


def luhn(digits: str) -> bool:
    odd = sum(map(int, digits[-1::-2]))
    return (odd + sum(sum(divmod(2 * int(d), 10)) for d in digits[-2::-2])) % 10 == 0


def emails(text: str) -> list[tuple[int, int]]:
    """From each @ outwards: linear even where a long run of name characters has no @."""
    out, free = [], 0
    for m in _AT.finditer(text):
        at = m.start()
        if at < free:
            continue
        i = at
        while i > free and text[i - 1] in _LOCAL:
            i -= 1
        if i < at and (d := _DOMAIN.match(text, at + 1)):
            out.append((i, d.end()))
            free = d.end()
    return out


def detect(text: str) -> dict[str, list[tuple[int, int]]]:
    """Spans of each kind, leftmost first and without overlap; what fails its kind's test is left out."""
    found = {"email": emails(text) if "@" in text else [], "ip": [], "card": [], "phone": []}
    for m in _IP.finditer(text):
        if all(len(x := p.lstrip("0")) < 3 or len(x) == 3 and x <= "255" for p in m[0].split(".")):
            found["ip"].append(m.span())
    for m in _CARD.finditer(text):
        if m.end() - m.start() >= 13 and 13 <= len(d := _NOT_DIGITS.sub("", m[0])) <= 19 and luhn(d):
            found["card"].append(m.span())
    if "+" in text:
        for m in _PHONE.finditer(text):
            if 9 <= len(_NOT_DIGITS.sub("", m[0])) <= 15:
                found["phone"].append(m.span())
    return found


class Rewritten:
    """A text with, for each piece of it, the span of the text before."""

    def __init__(self, text: str, pieces: list[tuple[int, int, int, int]]):
        self.text, self.pieces = text, pieces  # (start, end, source start, source end)
        self.starts = [p[0] for p in pieces]

    def source(self, start: int, end: int) -> tuple[int, int]:
        a, b = self.pieces[bisect_right(self.starts, start) - 1], self.pieces[bisect_right(self.starts, end - 1) - 1]
        same = lambda p: p[1] - p[0] == p[3] - p[2]  # noqa: E731  copied, so offsets inside it hold
        return a[2] + (start - a[0] if same(a) else 0), b[2] + (end - b[0]) if same(b) else b[3]


def rewrite(text: str, rule: re.Pattern, put) -> Rewritten | None:
    """None if no rule applies."""
    parts, pieces, at, n = [], [], 0, 0
    for m in rule.finditer(text):
        new = put(m)
        if new is None:
            continue
        s, e = m.span()
        if s > at:
            parts.append(text[at:s])
            pieces.append((n, n + s - at, at, s))
            n += s - at
        parts.append(new)
        pieces.append((n, n + len(new), s, e))
        n += len(new)
        at = e
    if not pieces:
        return None
    if at < len(text):
        parts.append(text[at:])
        pieces.append((n, n + len(text) - at, at, len(text)))
    return Rewritten("".join(parts), [p for p in pieces if p[1] > p[0]])


#: Letters of other scripts that look like Latin ones.
LOOK_ALIKES = {"а": "a", "е": "e", "о": "o", "р": "p", "с": "c", "у": "y", "х": "x", "і": "i", "ј": "j", "ѕ": "s", "һ": "h", "ԁ": "d", "ԛ": "q", "ԝ": "w", "к": "k", "м": "m", "т": "t", "в": "b", "н": "h", "А": "A", "В": "B", "Е": "E", "К": "K", "М": "M", "Н": "H", "О": "O", "Р": "P", "С": "C", "Т": "T", "Х": "X", "У": "Y", "І": "I", "Ј": "J", "Ѕ": "S", "α": "a", "ο": "o", "ν": "v", "ι": "i", "κ": "k", "ρ": "p", "τ": "t", "υ": "u", "χ": "x", "Α": "A", "Β": "B", "Ε": "E", "Η": "H", "Ι": "I", "Κ": "K", "Μ": "M", "Ν": "N", "Ο": "O", "Ρ": "P", "Τ": "T", "Χ": "X", "Υ": "Y", "Ζ": "Z", "ı": "i", "ɡ": "g", "ɑ": "a"}
#: Digit words of the languages of the corpus.
DIGITS = {"zero": "0", "oh": "0", "one": "1", "two": "2", "three": "3", "four": "4", "five": "5", "six": "6", "seven": "7", "eight": "8", "nine": "9", "null": "0", "eins": "1", "zwei": "2", "drei": "3", "vier": "4", "fünf": "5", "sechs": "6", "sieben": "7", "acht": "8", "neun": "9", "zéro": "0", "un": "1", "une": "1", "deux": "2", "trois": "3", "quatre": "4", "cinq": "5", "sept": "7", "huit": "8", "neuf": "9", "cero": "0", "uno": "1", "dos": "2", "tres": "3", "cuatro": "4", "cinco": "5", "seis": "6", "siete": "7", "ocho": "8", "nueve": "9"}
#: Words that stand for the sign before them.
SIGNS = {"+": ("plus", "más"), ".": ("dot", "point", "punkt", "punto"), "@": ("at", "arroba")}


@cache
def alike(c: str) -> str | None:
    """One ASCII character for ``c``, if it looks like one."""
    if c in LOOK_ALIKES:
        return LOOK_ALIKES[c]
    if unicodedata.category(c) == "Nd":
        return str(unicodedata.digit(c))
    if unicodedata.category(c) == "Pd":
        return "-"
    if unicodedata.category(c) == "Zs":
        return " "
    if unicodedata.category(c) == "Cf":
        return ""  # joiners and the like hide inside words
    plain = unicodedata.normalize("NFKC", c)
    return plain if len(plain) == 1 and plain.isascii() and plain.isprintable() else None


_OTHER = re.compile(r"[^\x00-\x7F]")
_SPELLED_WORD = "|".join(sorted([*DIGITS, *SIGNS["+"], *SIGNS["."], "double", "triple"], key=len, reverse=True))
_SPELLED = re.compile(rf"(?<!\w)(?:{_SPELLED_WORD}|[0-9]+)(?:[ ,;._/-]{{1,3}}(?:{_SPELLED_WORD}|[0-9]+)(?!\w))+", re.I)
_ONE_WORD = re.compile(r"[^\W\d_]+|[0-9]+|[._-]", re.I)
_SOME_SPELLED = re.compile(rf"(?<!\w)(?:{'|'.join(DIGITS)})[ ,;._/-]{{1,3}}(?:{'|'.join(DIGITS)}|double|triple)(?!\w)|\+(?:{'|'.join(DIGITS)})(?!\w)", re.I)
_REFERENCE = re.compile(r"&(?:#[0-9]{1,7}|#[xX][0-9a-fA-F]{1,6}|commat|period|plus|nbsp|hyphen|num|lowbar);")
#: Top-level domains that make words in prose an address.
_TOP = "com|org|net|edu|gov|mil|int|info|biz|example|test|io|ai|app|dev|me|eu|uk|us|ca|au|in|de|at|ch|fr|be|es|mx|ar|co|it|nl|pt|br|pl|ru|jp|cn"
_AT_WORD, _DOT_WORD = "|".join(SIGNS["@"]), "|".join(SIGNS["."])
_AT_SIGN = rf"\s{{0,3}}[\[({{<]\s{{0,3}}(?:{_AT_WORD}|@)\s{{0,3}}[\])}}>]\s{{0,3}}"
_DOT_SIGN = rf"\s{{0,3}}[\[({{<]\s{{0,3}}(?:{_DOT_WORD}|\.)\s{{0,3}}[\])}}>]\s{{0,3}}"
_BRACKETED = re.compile(rf"(?P<at>{_AT_SIGN})|{_DOT_SIGN}", re.I)
_PLAIN = re.compile(rf"(?<![\w.])[A-Za-z0-9][A-Za-z0-9._%+-]{{0,63}}(?:[\s_-]{{1,3}}(?:{_DOT_WORD})[\s_-]{{1,3}}[A-Za-z0-9_+-]{{1,63}}){{0,2}}(?P<at>[\s_-]{{1,3}}(?:{_AT_WORD})[\s_-]{{1,3}}|\s{{0,3}}@\s{{0,3}})[A-Za-z0-9-]{{1,63}}(?:(?:[\s_-]{{1,3}}(?:{_DOT_WORD})[\s_-]{{1,3}}|\.|\s{{1,3}}\.\s{{1,3}})[A-Za-z0-9-]{{1,63}}){{0,5}}(?:[\s_-]{{1,3}}(?:{_DOT_WORD})[\s_-]{{1,3}}|\.|\s{{1,3}}\.\s{{1,3}})(?:{_TOP})(?!\w)", re.I)
_PLAIN_AT = re.compile(rf"[\s_-]+(?:{_AT_WORD})[\s_-]+|\s*@\s*", re.I)
_PLAIN_DOT = re.compile(rf"[\s_-]+(?:{_DOT_WORD})[\s_-]+|\s+\.\s+", re.I)
_DOTTED = re.compile(rf"(?<![\w.])[0-9]{{1,3}}(?:\s{{1,3}}(?:{_DOT_WORD}|\.)\s{{1,3}}[0-9]{{1,3}}){{3}}(?!\w)", re.I)
_LIKE_DIGITS = re.compile(r"(?<![A-Za-z0-9])\+?[0-9OoIl](?:[ ().-]{0,3}[0-9OoIl]){8,}(?![A-Za-z0-9])")
_LETTER_DIGITS = str.maketrans("OoIl", "0011")
_HINT = re.compile(rf"[\[({{<]\s{{0,3}}(?:{_AT_WORD}|{_DOT_WORD}|@|\.)\s{{0,3}}[\])}}>]|[\s_-](?:{_DOT_WORD})[\s_-]|(?:[\s_-](?:{_AT_WORD})[\s_-]{{1,3}}|\s@\s{{0,3}}|@\s{{1,3}})[A-Za-z0-9-]{{1,63}}(?:\.|\s{{1,3}}\.\s{{1,3}})[A-Za-z0-9]|[0-9]\s{{1,3}}\.\s{{1,3}}[0-9]", re.I)
#: What credentials look like. A value after a name is taken up to white space.
_SECRET = re.compile(r"AKIA[0-9A-Z]{16}|gh[pousr]_[A-Za-z0-9]{36,}|-----BEGIN [A-Z ]{0,20}PRIVATE KEY-----|eyJ[A-Za-z0-9_-]{10,}\.[A-Za-z0-9_-]{10,}\.[A-Za-z0-9_-]{10,}|(?i:password|passwd|pwd|secret|api[_-]?key|access[_-]?key|token)[\"']?[=:][\"']?[^\s\"']{8,}")


def _digits(m: re.Match) -> str | None:
    words = _ONE_WORD.findall(m[0])
    spelled = sum(w.lower() in DIGITS for w in words)
    if spelled < (1 if m.string[m.start() - 1 : m.start()] == "+" else 3) or all(w.lower() in ("un", "une", ".", "_", "-") for w in words):
        return None  # French articles alone are prose; as digits they would be all ones, which no card is
    out, times = [], 1
    for w in words:
        w = w.lower()
        if w in ("double", "triple"):
            times = 2 if w == "double" else 3
        elif w in SIGNS["+"]:
            out.append("+")
        elif w in SIGNS["."]:
            out.append(".")
        elif w not in "_-":
            out.append(DIGITS.get(w, w) * times)
            times = 1
    return "".join(out)


def _letters_too(m: re.Match) -> str | None:
    """Letters that stand for digits, in a number that has twice as many digits at least."""
    letters = sum(c in "OoIl" for c in m[0])
    return m[0].translate(_LETTER_DIGITS) if letters and sum(c.isdigit() for c in m[0]) >= 2 * letters else None


def _address(m: re.Match) -> str:
    at = _PLAIN_AT.search(m[0], m.start("at") - m.start())
    return _PLAIN_DOT.sub(".", m[0][: at.start()]) + "@" + _PLAIN_DOT.sub(".", m[0][at.end() :])


def normalise(text: str) -> list[Rewritten]:
    """The transducers that changed something, in order."""
    chain: list[Rewritten] = []

    def step(rule: re.Pattern, put) -> None:
        if new := rewrite(chain[-1].text if chain else text, rule, put):
            chain.append(new)

    if "&" in text:
        step(_REFERENCE, lambda m: html.unescape(m[0]))
    if not (chain[-1].text if chain else text).isascii():
        step(_OTHER, lambda m: alike(m[0]))
    now = chain[-1].text if chain else text
    if _SOME_SPELLED.search(now):
        step(_SPELLED, _digits)
        now = chain[-1].text if chain else text
    if _HINT.search(now):
        step(_BRACKETED, lambda m: "@" if m["at"] else ".")
        step(_PLAIN, _address)
        step(_DOTTED, lambda m: _PLAIN_DOT.sub(".", m[0]))
        now = chain[-1].text if chain else text
    if _LIKE_DIGITS.search(now):
        step(_LIKE_DIGITS, _letters_too)
    return chain


def find(text: str | None) -> tuple[dict[str, list], dict[str, list]]:
    """Base spans and all spans of each kind, in order."""
    text = text or ""
    base = detect(text)
    chain = normalise(text)
    if not chain:
        return base, base
    spans = {}
    for kind, found in detect(chain[-1].text).items():
        kept = list(base[kind])
        for s, e in found:
            for t in reversed(chain):
                s, e = t.source(s, e)
            if all(e <= a or b <= s or (s <= a and b <= e and (s, e) != (a, b)) for a, b in kept):
                kept.append((s, e))
        spans[kind] = sorted(kept)
    return base, spans


def secrets(text: str | None) -> list[tuple[int, int]]:
    """Spans of credentials in the raw text."""
    return [m.span() for m in _SECRET.finditer(text)] if text else []


def joined(spans: dict[str, list]) -> str:
    return ",".join(f"{k}:{s}:{e}" for k in KINDS for s, e in spans[k])


def find_personal_data(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """One row for each row of ``docs``: counts of all spans, digest of the base spans, all spans, counts of the base spans; then credentials, and n_found, everything together."""

    def run(cols: dict[str, list]) -> dict[str, list]:
        found = [find(t) for t in cols["text"]]
        hidden = [secrets(t) for t in cols["text"]]
        out = {"key": cols["key"], "base_sha256": [hashlib.sha256(joined(b).encode()).hexdigest() for b, _ in found], "spans": [joined(a) for _, a in found]}
        out |= {"n_secret": [len(h) for h in hidden], "secret_spans": [",".join(f"secret:{a}:{b}" for a, b in h) for h in hidden], "n_found": [len(h) + sum(map(len, a.values())) for h, (_, a) in zip(hidden, found, strict=True)]}
        return out | {f"n_{k}": [len(a[k]) for _, a in found] for k in KINDS} | {f"n_base_{k}": [len(b[k]) for b, _ in found] for k in KINDS}

    kind = docs.schema[key].dataType.simpleString()
    out = map_rows(docs.select(docs[key].alias("key"), docs[text].alias("text")), run, f"key {kind}, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_base_email long, n_base_ip long, n_base_card long, n_base_phone long, n_secret long, secret_spans string, n_found long")
    return out.withColumnRenamed("key", key)


def masked(text: str | None, mask: str = "[{}]") -> str | None:
    """``text`` with each span replaced, credentials, too; where spans overlap, the one that starts first counts, and of these the longest."""
    if not text:
        return text
    out, at = [], 0
    every = [(s, e, k) for k, v in find(text)[1].items() for s, e in v] + [(s, e, "secret") for s, e in secrets(text)]
    for s, e, k in sorted(every, key=lambda x: (x[0], -x[1], x[2])):
        if s >= at:
            out += [text[at:s], mask.format(k)]
            at = e
    return "".join([*out, text[at:]])


def mask_personal_data(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Key and masked text. Null texts stay null, empty ones empty; repeated rows give repeated results; extra columns are ignored."""
    kind = docs.schema[key].dataType.simpleString()
    out = map_rows(docs.select(docs[key].alias("key"), docs[text].alias("text")), lambda c: {"key": c["key"], "text": [masked(t) for t in c["text"]]}, f"key {kind}, text string")
    return out.withColumnRenamed("key", key)
