"""Licence scan: an Aho-Corasick machine finds identifier tags and notice phrases, a shunting-yard parser reads licence expressions.

Null texts count as empty. A text without any word has no places, no labels and score 0. Repeated rows give repeated results.
Extra columns of the input are ignored.
"""

from __future__ import annotations

import re
from collections.abc import Callable
from functools import cache

import ahocorasick
from pyspark.sql import DataFrame

from .common import map_rows

#: Phrases that the base scan looks for, with their labels.
BASE = {"cc by": "cc-by", "general public license": "gpl", "all rights reserved": "reserved"}
#: Notice phrases of well-known licences, as words, with their SPDX-like labels and how sure each makes us.
NOTICES = {
    "permission is hereby granted free of charge to any person obtaining a copy": ("mit", 0.9),
    "mit license": ("mit", 0.8),
    "apache license version 2 0": ("apache-2.0", 0.95),
    "licensed under the apache license": ("apache-2.0", 0.85),
    "redistribution and use in source and binary forms": ("bsd", 0.9),
    "mozilla public license": ("mpl", 0.9),
    "eclipse public license": ("epl", 0.9),
    "lesser general public license": ("lgpl", 0.95),
    "affero general public license": ("agpl", 0.95),
    "general public license version 2": ("gpl-2.0", 0.95),
    "general public license version 3": ("gpl-3.0", 0.95),
    "creative commons attribution": ("cc-by", 0.85),
    "cc by nc": ("cc-by-nc", 0.9),
    "cc by sa": ("cc-by-sa", 0.9),
    "cc by nd": ("cc-by-nd", 0.9),
    "creative commons zero": ("cc0-1.0", 0.9),
    "public domain": ("public-domain", 0.5),
    "boost software license": ("bsl-1.0", 0.9),
    "isc license": ("isc", 0.9),
    "unlicense": ("unlicense", 0.7),
}
#: Licences that let the text be used with no more than a notice, unless the caller names others.
PERMISSIVE = frozenset("0bsd apache-2.0 bsd-2-clause bsd-3-clause bsl-1.0 cc-by-3.0 cc-by-4.0 cc0-1.0 isc mit unlicense zlib".split())
TAG = "spdx license identifier"
_WORD = re.compile(rb"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
_TAG = re.compile(r"spdx-license-identifier:[ \t]*([^\r\n]*)")
_TOKEN = re.compile(r"[()]|[a-z0-9][a-z0-9.+:-]*")
_BINDS = {"or": 1, "and": 2, "with": 3}


@cache
def machine() -> ahocorasick.Automaton:
    a = ahocorasick.Automaton()
    by_phrase: dict[str, list] = {}
    for phrase, label in BASE.items():
        by_phrase.setdefault(phrase, []).append(("base", label, 0.9))
    for phrase, (label, sure) in NOTICES.items():
        by_phrase.setdefault(phrase, []).append(("notice", label, sure))
    by_phrase.setdefault(TAG, []).append(("tag", "", 1.0))
    for phrase, what in by_phrase.items():
        a.add_word(f" {phrase} ", (len(phrase) + 2, tuple(what)))
    a.make_automaton()
    return a


def postfix(expression: str) -> list[str]:
    """Licence ids and operators of the longest well-formed start of ``expression``, operators after their operands; [] if there is none.

    ``with`` binds closest, then ``and``, then ``or``. Parentheses group.
    """
    tokens, best = _TOKEN.findall(expression.lower()), 0
    depth, want = 0, True  # want: an operand has to come
    for i, t in enumerate(tokens):
        if want and t == "(":
            depth += 1
        elif want and t not in _BINDS and t != ")":
            want = False
        elif not want and t in _BINDS:
            want = True
        elif not want and t == ")" and depth:
            depth -= 1
        else:
            break
        if not want and not depth:
            best = i + 1
    out: list[str] = []
    held: list[str] = []
    for t in tokens[:best]:
        if t == "(":
            held.append(t)
        elif t == ")":
            while held[-1] != "(":
                out.append(held.pop())
            held.pop()
        elif t in _BINDS:
            while held and held[-1] != "(" and _BINDS[held[-1]] >= _BINDS[t]:
                out.append(held.pop())
            held.append(t)
        else:
            out.append(t)
    return out + held[::-1]


def evaluate(expression: str, allowed: Callable[[str], bool]) -> bool | None:
    """Whether a user who may use the ``allowed`` licences may use what bears ``expression``; None if it has no licence.

    ``a with b`` is asked for as the one id ``a with b``.
    """
    stack: list = []
    for t in postfix(expression):
        if t not in _BINDS:
            stack.append(t)
            continue
        b, a = stack.pop(), stack.pop()
        if t == "with":
            stack.append(f"{a} with {b}")
        else:
            a, b = ((x if isinstance(x, bool) else allowed(x)) for x in (a, b))
            stack.append(a and b if t == "and" else a or b)
    return None if not stack else stack[0] if isinstance(stack[0], bool) else allowed(stack[0])


def licences(expression: str) -> set[str]:
    """The ids that ``evaluate`` may ask for."""
    asked: set[str] = set()
    evaluate(expression, lambda x: bool(asked.add(x)))
    return asked


def scan(text: str | None, allowed: frozenset[str] = PERMISSIVE) -> dict:
    """Places and labels of one text; and the value of its licence expressions for who may use the ``allowed`` licences."""
    low = (text or "").encode("utf-8", "surrogatepass").lower()  # bytes: only A-Z change
    words = _WORD.findall(low)
    # every word between two blanks of its own, so that phrases that share a word are both found
    joined = " " + b" ".join(words).decode("latin-1") + " "
    starts: list[int] = []
    base, more, doubt, tagged, at, n = set(), set(), 1.0, False, 0, 0
    for end, (length, what) in machine().iter(joined):
        start = end - length + 1
        back = start if start < at else at  # a longer phrase can start before the last one did
        n += joined.count(" ", back, start) if start >= at else -joined.count(" ", start, at)
        at = start
        for kind, label, sure in what:
            if kind == "base":
                starts.append(n)
                base.add(label)
            elif kind == "notice":
                more.add(label)
            else:
                tagged = True
                continue
            doubt *= 1 - sure
    expressions, values = [], []
    if tagged:
        for m in _TAG.finditer(low.decode("utf-8", "surrogatepass")):
            if found := licences(m[1]):
                more |= {x.replace(",", " ") for x in found}
                expressions.append(" ".join(postfix(m[1])))
                # "a with b": an exception only adds rights
                values.append(evaluate(m[1], lambda x: x.split(" with ")[0] in allowed))
                doubt *= 0.01
    return {"n_words": len(words), "n_base": len(starts), "first_word": min(starts, default=None), "last_word": max(starts, default=None), "base_labels": ",".join(sorted(base)), "labels": ",".join(sorted(base | more)), "score": 1 - doubt, "expressions": ";".join(expressions), "permitted": all(values) if values else None}


def scan_licences(docs: DataFrame, key: str = "doc_id", text: str = "text", allowed: frozenset[str] = PERMISSIVE) -> DataFrame:
    """One row for each row of ``docs``: places and labels of licence notices; licence expressions, operators after their operands, and whether all of them let who may use the
    ``allowed`` licences use the text (null without an expression)."""
    names = ("n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score", "expressions", "permitted")

    def run(cols: dict[str, list]) -> dict[str, list]:
        found = [scan(t, allowed) for t in cols["text"]]
        return {"key": cols["key"]} | {n: [x[n] for x in found] for n in names}

    kind = docs.schema[key].dataType.simpleString()
    out = map_rows(docs.select(docs[key].alias("key"), docs[text].alias("text")), run, f"key {kind}, n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double, expressions string, permitted boolean")
    return out.withColumnRenamed("key", key)
