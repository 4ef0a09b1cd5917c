"""BPE encoding and decoding by a tokenization automaton.

The automaton accepts the token sequences that the merges produce, and no others; its state is the token read last, and its arcs are labelled with tokens. It starts as
one state with an arc for each byte. Then the merges are worked in one after another, each by a gadget: the gadget of a merge (a, b) finds the b arc of the state that a
leads to, gives the new token an arc wherever a has one, gives it a copy of the state that b leads to, and takes the b arc away from the state of a.

``compile`` does this in merge order. For the first ``DENSE`` tokens the transition table is there as a table, a row for each state and a column for each token, and a gadget is a copy
of a row, a copy of a column and one entry cleared. For all 50,000 tokens that table would take 2.5 GB, so for later ones a gadget is kept as a reference: from
which state and from which arcs the new ones were copied, and when. An arc of such a pair is read off these references when it is first met, and kept.

Of the many ways to cut a word into tokens the automaton accepts one, and the same holds for each prefix of the word. ``encode_word`` walks over the bytes once: at each place
it has the longest token that ends there, by a table over tokens and bytes, and takes the first of it and its shorter ends to which the state before that token has
an arc. Nothing is taken back; the path is read from the last place.
"""

from __future__ import annotations

import hashlib
import json
from collections.abc import Iterable
from functools import lru_cache

import numpy as np
import regex
from pyspark.sql import DataFrame

from .common import FORGET, map_rows

#: Fixed value: the pattern that pre-splits texts for byte-level vocabularies.
WORDS = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
KEPT_WORDS = 200_000
KEPT_ARCS = 250_000
_FAR = 1 << 60


def byte_letters() -> dict[str, int]:
    """The letters by which byte-level vocabularies write the 256 bytes: printable Latin-1 for itself, the others from U+0100 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


#: Tokens whose transitions are a table.
DENSE = 3072


class Automaton:
    def __init__(self, vocabulary: bytes):
        model = json.loads(vocabulary)
        letters = byte_letters()
        ids = model["model"]["vocab"]
        self.label: dict[int, bytes] = {i: bytes(letters[c] for c in token) for token, i in ids.items()}
        self.special = {t["content"]: t["id"] for t in model.get("added_tokens", [])}
        self.label |= {i: s.encode() for s, i in self.special.items()}
        self.cut = regex.compile("|".join(regex.escape(s) for s in sorted(self.special, key=len, reverse=True))) if self.special else None
        special = set(self.special.values())
        merges = [tuple(pair.split(" ")) if isinstance(pair, str) else tuple(pair) for pair in model["model"]["merges"]]
        self.compile([i for i, b in sorted(self.label.items()) if len(b) == 1 and i not in special], [(ids[a], ids[b], ids[a + b]) for a, b in merges])
        self.suffixes({i: b for i, b in self.label.items() if i not in special})
        self.known = Words(self)
        self.words = regex.compile(WORDS).findall

    def compile(self, single: list[int], merges: list[tuple[int, int, int]]) -> None:
        """Works the gadgets in, in merge order. A token's number is its place in the order in which tokens are made."""
        self.number = {t: n for n, t in enumerate(single)}
        self.made_by: dict[int, tuple[int, int, int]] = {}  # token: (a, b, when)
        self.cleared: dict[int, int] = {}  # state and token: when its arc was taken away
        self.table: dict[int, bool] = {}
        self.edges: tuple[dict, dict] = ({}, {})
        dense = np.zeros((DENSE, DENSE), bool)
        n = len(single)
        dense[:n, :n] = True
        number = self.number
        for when, (a, b, new) in enumerate(merges):
            i, j = number[a], number[b]
            self.cleared.setdefault(a << 32 | b, when)
            if new not in number:  # else an earlier merge has made the token, and its arcs are there
                k = number[new] = len(number)
                self.made_by[new] = (a, b, when)
                if k < DENSE:
                    dense[k, : k + 1] = dense[j, : k + 1]
            if i < DENSE and j < DENSE:
                dense[i, j] = False
            if (k := number[new]) < DENSE and self.made_by[new][2] == when:
                dense[: k + 1, k] = dense[: k + 1, i]
        self.dense = dense.tobytes()
        self.dense_number = {t: k for t, k in number.items() if k < DENSE}

    def suffixes(self, label: dict[int, bytes]) -> None:
        """Tables of the longest token that ends at a place: states are the beginnings of tokens, ``goto`` leads on by a byte, ``ends`` are the tokens that end in a state, longest first, with their bytes and their column."""
        step: list[dict[int, int]] = [{}]
        own: list[int] = [-1]
        for t, b in sorted(label.items()):
            at = 0
            for x in b:
                if x not in step[at]:
                    step[at][x] = len(step)
                    step.append({})
                    own.append(-1)
                at = step[at][x]
            own[at] = t
        self.step, self.fall, self.ends = step, [0] * len(step), [()] * len(step)
        waiting = [0]
        for at in waiting:  # by length
            for x, to in step[at].items():
                if at:
                    back = self.fall[at]
                    while back and x not in step[back]:
                        back = self.fall[back]
                    self.fall[to] = step[back].get(x, 0)
                shorter = self.ends[self.fall[to]]
                self.ends[to] = ((own[to], len(label[own[to]]), self.dense_number.get(own[to], -1)), *shorter) if own[to] >= 0 else shorter
                waiting.append(to)

    def edge(self, token: int, side: int) -> list[tuple[int, int]]:
        """The states (side 1), or arcs (side 0), that those of ``token`` were copied from, one from another, each with when it was copied."""
        known = self.edges[side].get(token)
        if known is None:
            known, at, copied = [(token, _FAR)], token, _FAR
            while at in self.made_by:
                copied = self.made_by[at][2]
                at = self.made_by[at][side]
                known.append((at, copied))
            self.edges[side][token] = known
        return known

    def arc(self, state: int, token: int) -> bool:
        """Whether the state has the arc: it hasn't if a gadget cleared it, or cleared what it was copied from before the copy was made."""
        i, j = self.dense_number.get(state, -1), self.dense_number.get(token, -1)
        if i >= 0 and j >= 0:
            return self.dense[i * DENSE + j] == 1
        key = state << 32 | token
        kept = self.table.get(key)
        if kept is None:
            if len(self.table) >= KEPT_ARCS:
                self.table.clear()
            kept = self.derived(state, token)
            self.table[key] = kept
        return kept

    def derived(self, state: int, token: int) -> bool:
        left, cleared = self.edge(token, 0), self.cleared
        for a, copied in self.edge(state, 1):
            for b, taken in left:
                when = cleared.get(a << 32 | b)
                # of equal merges the pair further left goes first, so an arc that was copied by the clearing gadget itself is cleared, too
                if when is not None and when < copied and when <= taken:
                    return False
        return True

    def encode_word(self, word: bytes) -> list[int]:
        """The accepted path: for each place the last token of the one cut of the bytes before it."""
        step, fall, ends, dense, table, at = self.step, self.fall, self.ends, self.dense, self.table, 0
        last, row, size = [-1], [-1], [0]  # of each place: the last token, where its state's row starts in the table, and the token's bytes
        for place, x in enumerate(word, 1):
            to = step[at].get(x)
            while to is None:
                if not at:
                    raise ValueError("a byte that no token has")
                at = fall[at]
                to = step[at].get(x)
            at = to
            for t, n, column in ends[at]:
                if n == place:
                    break
                i = row[place - n]
                if i >= 0 and column >= 0:
                    if dense[i + column]:
                        break
                    continue
                before = last[place - n]
                kept = table.get(before << 32 | t)
                if kept or (kept is None and self.arc(before, t)):
                    break
            last.append(t)
            size.append(n)
            row.append(column * DENSE)  # negative if the token has no row
        path, place = [], len(word)
        while place:
            path.append(last[place])
            place -= size[place]
        return path[::-1]

    def pack(self, text: str | None) -> bytes:
        """The ids of a text as little-endian unsigned 32-bit numbers."""
        if not text:
            return b""
        known, parts, at = self.known.__getitem__, [], 0
        for m in [*(self.cut.finditer(text) if self.cut else ()), None]:
            parts += map(known, self.words(text[at : m.start()] if m else text[at:]))
            if m:
                parts.append(self.special[m[0]].to_bytes(4, "little"))
                at = m.end()
        return b"".join(parts)

    def encode(self, text: str | None) -> list[int]:
        return np.frombuffer(self.pack(text), "<u4").tolist()

    def decode(self, ids: Iterable[int]) -> str:
        return b"".join(map(self.label.__getitem__, ids)).decode("utf-8", "replace")


class Words(dict):
    """Packed ids of each pre-split word, remembered; emptied when it holds ``KEPT_WORDS`` words. Long words aren't kept."""

    def __init__(self, automaton: Automaton):
        self.automaton = automaton

    def __missing__(self, word: str) -> bytes:
        ids = np.array(self.automaton.encode_word(word.encode("utf-8", "surrogatepass")), "<u4").tobytes()
        if len(word) <= 64:
            if len(self) >= KEPT_WORDS:
                self.clear()
            self[word] = ids
        return ids


@lru_cache(maxsize=1)
def automaton(vocabulary: bytes) -> Automaton:
    """The automaton of the process; it is compiled once, for about a second, and stays between tasks at some 70 MB."""
    _alive[:] = [Automaton(vocabulary)]
    return _alive[0]


_alive: list[Automaton] = []


def forget() -> None:
    """What comes with the data goes at the end of a task: words and derived arcs."""
    for a in _alive:
        a.known.clear()
        a.table.clear()


FORGET.append(forget)


def encode_documents(docs: DataFrame, vocabulary: str, key: str = "doc_id", text: str = "text", keep_ids: bool = False) -> DataFrame:
    """One row for each row of ``docs``: token count, digests of the ids and of the text that they decode to, and the ids themselves on request.

    ``vocabulary``: path of a byte-level BPE file on the driver. Its size doesn't depend on the data; it goes to the executors as one broadcast.
    Null texts count as empty: no tokens. Texts of any length are encoded whole. Extra columns are ignored.
    """
    with open(vocabulary, "rb") as f:
        sent = docs.sparkSession.sparkContext.broadcast(f.read())

    def run(cols: dict[str, list]) -> dict[str, list]:
        a = automaton(sent.value)
        packed = [a.pack(t) for t in cols["text"]]
        return {
            "key": cols["key"],
            "n_tokens": [len(x) // 4 for x in packed],
            "ids_sha256": [hashlib.sha256(x).hexdigest() for x in packed],
            "decoded_sha256": [hashlib.sha256(a.decode(np.frombuffer(x, "<u4").tolist()).encode("utf-8", "surrogatepass")).hexdigest() for x in packed],
            "ids": [np.frombuffer(x, "<u4").astype(np.int32) for x in packed] if keep_ids else None,
        }

    kind = docs.schema[key].dataType.simpleString()
    out = map_rows(docs.select(docs[key].alias("key"), docs[text].alias("text")), run, f"key {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids array<int>" * keep_ids)
    return out.withColumnRenamed("key", key)


def decode_documents(tokens: DataFrame, vocabulary: str, key: str = "doc_id", ids: str = "ids") -> DataFrame:
    """Texts of rows of token ids, by the labels of their arcs. Null and empty ids give an empty text; repeated rows give repeated texts; extra columns are ignored."""
    with open(vocabulary, "rb") as f:
        sent = tokens.sparkSession.sparkContext.broadcast(f.read())

    def run(cols: dict[str, list]) -> dict[str, list]:
        a = automaton(sent.value)
        return {"key": cols["key"], "text": [a.decode(x or ()) for x in cols["ids"]]}

    kind = tokens.schema[key].dataType.simpleString()
    return map_rows(tokens.select(tokens[key].alias("key"), tokens[ids].alias("ids")), run, f"key {kind}, text string").withColumnRenamed("key", key)
