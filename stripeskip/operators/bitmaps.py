"""Codecs of the global bitmap: the bitmaps of all slots, end to end.

dense: runs and literals. A token of one byte is a flag and a length of up to 127; the bits stand in a stream of their own, one for a run, all for a literal.
sparse: the set positions, each in as few bits as the bitmap's length needs. containers and aligned: the schemes that these are compared with.
All are built from the sorted set positions, never from the bits, and give back any slice without decoding the rest.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

import numpy as np

from ..functions.bits import from_bytes, pack, to_bytes, unpack_at

LONGEST = 127
RUN = 128
#: Shorter runs are cheaper as part of a literal: a token is eight bits, and breaking a literal costs another.
LEAST_RUN = 18


@dataclass
class Encoded:
    scheme: str
    nbits: int
    tokens: bytes = b""
    payload: bytes = b""
    covered: np.ndarray = field(default_factory=lambda: np.empty(0, np.int64))
    consumed: np.ndarray = field(default_factory=lambda: np.empty(0, np.int64))
    count: int = 0
    stream_bits: int = 0
    ends: np.ndarray | None = field(default=None, repr=False, compare=False)  # kept by slices, no part of what is stored

    def size_bits(self) -> int:
        """Without skip offsets."""
        return 8 * len(self.tokens) + self.stream_bits

    def skip_bits(self) -> int:
        return 64 * len(self.covered)


def pieces(positions: np.ndarray, nbits: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(start, length, kind) of long runs and of the literals between them; kind: 0 or 1 for runs of that bit, 2 for literals."""
    p = np.asarray(positions, np.int64)
    if nbits == 0:
        return (np.empty(0, np.int64),) * 3
    if not len(p):
        starts, lengths, bit = np.array([0]), np.array([nbits]), np.array([0])
    else:
        edge = np.flatnonzero(np.diff(p) > 1)
        first, last = p[np.concatenate([[0], edge + 1])], p[np.concatenate([edge, [len(p) - 1]])] + 1
        bounds = np.empty(2 * len(first) + 2, np.int64)
        bounds[0], bounds[-1], bounds[1:-1:2], bounds[2:-1:2] = 0, nbits, first, last
        starts, lengths = bounds[:-1], np.diff(bounds)
        bit = np.arange(len(starts)) % 2
        some = lengths > 0
        starts, lengths, bit = starts[some], lengths[some], bit[some]
    long = lengths >= LEAST_RUN
    new = np.concatenate([[True], long[1:] | long[:-1]])
    at = np.flatnonzero(new)
    return starts[at], np.add.reduceat(lengths, at), np.where(long[at], bit[at], 2)


def encode_dense(positions: np.ndarray, nbits: int, skips: bool = True) -> Encoded:
    start, length, kind = pieces(positions, nbits)
    parts = -(-length // LONGEST)
    nth = np.arange(parts.sum()) - np.repeat(np.cumsum(parts) - parts, parts)
    size = np.minimum(np.repeat(length, parts) - nth * LONGEST, LONGEST)
    begin = np.repeat(start, parts) + nth * LONGEST
    kind = np.repeat(kind, parts)
    used = np.where(kind == 2, size, 1)
    place = np.cumsum(used) - used
    total = int(used.sum())
    stream = np.zeros(total, bool)
    stream[place[kind == 1]] = True
    p = np.asarray(positions, np.int64)
    if len(p):
        token = np.searchsorted(begin, p, "right") - 1
        literal = kind[token] == 2
        stream[place[token[literal]] + p[literal] - begin[token[literal]]] = True
    tokens = (size + np.where(kind == 2, 0, RUN)).astype(np.uint8).tobytes()
    out = Encoded("dense", nbits, tokens, to_bytes(stream), count=len(p), stream_bits=total)
    if skips:
        out.covered, out.consumed = skip_offsets(out)
    return out


def _lengths(tokens: bytes) -> tuple[np.ndarray, np.ndarray]:
    t = np.frombuffer(tokens, np.uint8).astype(np.int64)
    size = t & 127
    return size, np.where(t & RUN, 1, size)


def skip_offsets(e: Encoded) -> tuple[np.ndarray, np.ndarray]:
    """Bits covered and bits consumed by each stretch of about the square root of all tokens."""
    size, used = _lengths(e.tokens)
    if not len(size):
        return np.empty(0, np.int64), np.empty(0, np.int64)
    at = np.arange(0, len(size), stretch(len(size)))
    return np.add.reduceat(size, at), np.add.reduceat(used, at)


def stretch(tokens: int) -> int:
    """Tokens of a stretch, so that there are as many stretches as the rounded-up root of the tokens, or fewer by the rounding."""
    return max(1, math.isqrt(tokens - 1) + 1) if tokens else 1


def fence_pointers(e: Encoded, every: int = 4096) -> np.ndarray:
    """For each multiple of ``every`` bits: the token that covers it and the bits covered and consumed before that token. Found at once, but as many as the bitmap is long."""
    size, used = _lengths(e.tokens)
    end = np.cumsum(size)
    token = np.searchsorted(end, np.arange(0, e.nbits, every), "right")
    return np.stack([token, end[token] - size[token], np.cumsum(used)[token] - used[token]], 1)


def _decode(e: Encoded, size: np.ndarray, used: np.ndarray, flags: np.ndarray, consumed: int) -> np.ndarray:
    place = consumed + np.cumsum(used) - used
    first, last = consumed, consumed + int(used.sum())
    stream = from_bytes(e.payload[first // 8 : -(-last // 8)], last - first // 8 * 8)[first % 8 :]
    run = np.repeat(flags, size)
    offset = np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size)
    return stream[np.repeat(place - consumed, size) + np.where(run, 0, offset)]


def slice_dense(e: Encoded, lo: int, n: int, pointers: np.ndarray | None = None, every: int = 4096) -> np.ndarray:
    """Bits lo to lo + n: skip stretches, then tokens, then decode what is left."""
    if n <= 0:
        return np.zeros(0, bool)
    total = len(e.tokens)
    if pointers is not None:
        token, covered, consumed = (int(x) for x in pointers[lo // every])
    elif len(e.covered):
        ends = np.cumsum(e.covered)
        s = int(np.searchsorted(ends, lo, "right"))
        token = s * stretch(total)
        covered, consumed = int(ends[s] - e.covered[s]), int(np.cumsum(e.consumed)[s] - e.consumed[s])
    else:
        token = covered = consumed = 0
    out: list[np.ndarray] = []
    step = max(64, stretch(total))
    at, need_to = covered, lo + n
    while at < need_to and token < total:
        raw = e.tokens[token : token + step]
        size, used = _lengths(raw)
        ends = at + np.cumsum(size)
        a = int(np.searchsorted(ends, lo, "right"))
        b = min(len(size), int(np.searchsorted(ends, need_to, "left")) + 1)
        if a < b:
            flags = (np.frombuffer(raw, np.uint8)[a:b] & RUN) > 0
            bits = _decode(e, size[a:b], used[a:b], flags, consumed + int(used[:a].sum()))
            begin = int(ends[a] - size[a])
            out.append(bits[max(0, lo - begin) : need_to - begin])
        at, consumed, token = int(ends[-1]), consumed + int(used.sum()), token + len(size)
    return np.concatenate(out) if out else np.zeros(0, bool)


def positions_dense(e: Encoded) -> np.ndarray:
    """All set positions, from the tokens and the stream; the runs of empty bits are never laid out."""
    size, used = _lengths(e.tokens)
    begin, place = np.cumsum(size) - size, np.cumsum(used) - used
    run = (np.frombuffer(e.tokens, np.uint8) & RUN) > 0
    at = np.flatnonzero(from_bytes(e.payload, e.stream_bits))
    token = np.searchsorted(place, at, "right") - 1
    length = np.where(run[token], size[token], 1)
    first = begin[token] + np.where(run[token], 0, at - place[token])
    return np.repeat(first - (np.cumsum(length) - length), length) + np.arange(length.sum())


def position_bits(nbits: int) -> int:
    return max(1, (nbits - 1).bit_length()) if nbits else 1


def encode_sparse(positions: np.ndarray, nbits: int) -> Encoded:
    w = position_bits(nbits)
    return Encoded("sparse", nbits, b"", pack(np.asarray(positions), w), count=len(positions), stream_bits=w * len(positions))


def slice_sparse(e: Encoded, lo: int, n: int) -> np.ndarray:
    w = position_bits(e.nbits)

    mask = (1 << w) - 1

    def first_at_least(x: int) -> int:
        a, b = 0, e.count
        while a < b:
            m = (a + b) // 2
            if (int.from_bytes(e.payload[m * w >> 3 : (m * w >> 3) + 9], "little") >> (m * w & 7)) & mask < x:
                a = m + 1
            else:
                b = m
        return a

    out = np.zeros(n, bool)
    a, b = first_at_least(lo), first_at_least(lo + n)
    out[unpack_at(e.payload, w, np.arange(a, b)).astype(np.int64) - lo] = True
    return out


def dense_bits(positions: np.ndarray, nbits: int) -> int:
    """Bits of ``encode_dense`` with its skip offsets, without making its tokens."""
    _, length, kind = pieces(positions, nbits)
    parts = -(-length // LONGEST)
    tokens = int(parts.sum())
    return 8 * tokens + int(np.where(kind == 2, length, parts).sum()) + 64 * (-(-tokens // stretch(tokens)) if tokens else 0)


def encode_auto(positions: np.ndarray, nbits: int) -> Encoded:
    """Whichever of dense and sparse is smaller, skip offsets counted."""
    return encode_dense(positions, nbits) if dense_bits(positions, nbits) <= position_bits(nbits) * len(positions) else encode_sparse(positions, nbits)


CHUNK = 1 << 16


def encode_containers(positions: np.ndarray, nbits: int) -> Encoded:
    """Chunks of 2**16 bits, each the smallest of an array of 16-bit positions, a bitset, and a list of 16-bit runs; with an 8-byte entry each in a directory."""
    p = np.asarray(positions, np.int64)
    chunk = p // CHUNK
    keys, at = np.unique(chunk, return_index=True)
    head, body, at_byte = [], [], 0
    for k, own in zip(keys.tolist(), np.split(p, at[1:]), strict=True) if len(keys) else ():
        low = (own % CHUNK).astype("<u2")
        edge = np.flatnonzero(np.diff(low.astype(np.int64)) != 1)
        begin, end = low[np.concatenate([[0], edge + 1])], low[np.concatenate([edge, [len(low) - 1]])]
        kinds = {0: 2 * len(low), 1: CHUNK // 8, 2: 2 + 4 * len(begin)}
        kind = min(kinds, key=kinds.get)
        if kind == 0:
            data = low.tobytes()
        elif kind == 1:
            bits = np.zeros(CHUNK, bool)
            bits[low] = True
            data = to_bytes(bits)
        else:
            data = np.array([len(begin)], "<u2").tobytes() + np.stack([begin, end - begin], 1).astype("<u2").tobytes()
        head.append((k, kind, len(low) - 1, at_byte))
        body.append(data)
        at_byte += len(data)
    table = np.array(head, "<u4").reshape(-1, 4)
    payload = b"".join(body)
    return Encoded("containers", nbits, table.tobytes(), payload, count=len(p), stream_bits=8 * len(payload) - 64 * len(head))  # the entry as stored elsewhere is 8 bytes


def slice_containers(e: Encoded, lo: int, n: int) -> np.ndarray:
    table = np.frombuffer(e.tokens, "<u4").reshape(-1, 4)
    out = np.zeros(n, bool)
    for k in range(np.searchsorted(table[:, 0], lo // CHUNK), np.searchsorted(table[:, 0], (lo + n - 1) // CHUNK, "right")) if n else ():
        key, kind, last, offset = table[k].tolist()
        if kind == 0:
            p = np.frombuffer(e.payload, "<u2", last + 1, offset).astype(np.int64)
        elif kind == 1:
            p = np.flatnonzero(from_bytes(e.payload[offset : offset + CHUNK // 8], CHUNK))
        else:
            m = int(np.frombuffer(e.payload, "<u2", 1, offset)[0])
            runs = np.frombuffer(e.payload, "<u2", 2 * m, offset + 2).reshape(-1, 2).astype(np.int64)
            p = np.repeat(runs[:, 0], runs[:, 1] + 1) + np.arange((runs[:, 1] + 1).sum()) - np.repeat(np.cumsum(runs[:, 1] + 1) - runs[:, 1] - 1, runs[:, 1] + 1)
        p = p + key * CHUNK - lo
        out[p[(p >= 0) & (p < n)]] = True
    return out


def encode_aligned(positions: np.ndarray, nbits: int, word: int = 32) -> Encoded:
    """Words of ``word`` bits: a literal of one bit less, or a count of equal full or empty literals.

    Made from the literals that have a set bit, so memory goes by these and by the words that come out, not by the bitmap's length.
    """
    group = word - 1
    words = -(-nbits // group)
    p = np.asarray(positions, np.int64)
    at, begin, count = np.unique(p // group, return_index=True, return_counts=True)
    literal = np.bitwise_or.reduceat(np.uint64(1) << (p % group).astype(np.uint64), begin) if len(p) else np.zeros(0, np.uint64)
    full = count == group
    # runs: of full literals that stand side by side, each other literal by itself, and the empty ones between them
    lead = np.concatenate([[True], ~(full[1:] & full[:-1] & (np.diff(at) == 1))]) if len(at) else np.zeros(0, bool)
    first = np.flatnonzero(lead)
    start, size, kind = at[first], np.diff(np.append(first, len(at))), np.where(full[first], 1, 2)
    end = np.concatenate([[0], start + size])
    gap = np.append(start, words) - end
    # a gap before each run and one at the end
    n = 2 * len(start) + 1
    runs, kinds, content = np.empty(n, np.int64), np.zeros(n, np.int8), np.zeros(n, np.uint64)
    runs[0::2], runs[1::2], kinds[1::2], content[1::2] = gap, size, kind, literal[first]
    some = runs > 0
    runs, kinds, content = runs[some], kinds[some], content[some]
    most = (1 << (word - 2)) - 1
    parts = np.where(kinds == 2, 1, -(-runs // most))
    nth = np.arange(parts.sum()) - np.repeat(np.cumsum(parts) - parts, parts)
    kinds, content = np.repeat(kinds, parts), np.repeat(content, parts)
    lengths = np.minimum(np.repeat(runs, parts) - nth * most, most)
    value = np.where(kinds == 2, content, np.uint64(1 << (word - 1)) | (kinds == 1).astype(np.uint64) << np.uint64(word - 2) | lengths.astype(np.uint64))
    return Encoded(f"aligned{word}", nbits, b"", value.astype(f"<u{word // 8}").tobytes(), count=len(p), stream_bits=word * len(value))


#: Words of a stretch whose place is kept once an aligned bitmap is sliced.
STRETCH = 1024


def _aligned_lengths(v: np.ndarray, word: int) -> np.ndarray:
    return np.where(v >> (word - 1) > 0, v & ((1 << (word - 2)) - 1), 1)


def slice_aligned(e: Encoded, lo: int, n: int) -> np.ndarray:
    """Stretches are skipped by the literals that they cover, which are summed up at the first slice; then as many words are read as the slice needs."""
    word = int(e.scheme[7:])
    group = word - 1
    v = np.frombuffer(e.payload, f"<u{word // 8}")
    out = np.zeros(n, bool)
    if n <= 0 or not len(v):
        return out
    if e.ends is None:
        blocks = (_aligned_lengths(v[i : i + (STRETCH << 6)].astype(np.int64), word) for i in range(0, len(v), STRETCH << 6))
        e.ends = np.cumsum(np.concatenate([np.add.reduceat(x, np.arange(0, len(x), STRETCH)) for x in blocks]))
    a, b = lo // group, (lo + n - 1) // group
    s, t = (int(x) for x in np.searchsorted(e.ends, [a, b], "right"))
    v = v[s * STRETCH : (t + 1) * STRETCH].astype(np.int64)
    ends = np.cumsum(_aligned_lengths(v, word)) + (int(e.ends[s - 1]) if s else 0)
    at = np.searchsorted(ends, np.arange(a, b + 1), "right")
    run = v[at] >> (word - 1) > 0
    content = np.where(run, np.where((v[at] >> (word - 2)) & 1 > 0, (1 << group) - 1, 0), v[at])
    bits = ((content[:, None] >> np.arange(group)) & 1).astype(bool).ravel()
    return bits[lo - a * group :][:n]


def encode_raw(positions: np.ndarray, nbits: int) -> Encoded:
    """All bits as they are."""
    p = np.asarray(positions, np.int64)
    data = np.zeros(-(-nbits // 8), np.uint8)
    if len(p):
        at, begin = np.unique(p >> 3, return_index=True)
        data[at] = np.bitwise_or.reduceat(np.uint8(1) << (p & 7).astype(np.uint8), begin)
    return Encoded("raw", nbits, b"", data.tobytes(), count=len(p), stream_bits=nbits)


def distinct_bits(positions: np.ndarray, nbits: int, each: int) -> tuple[int, int]:
    """(bits, distinct bitmaps) of ``encode_dedup``."""
    e = encode_dedup(positions, nbits, each)
    return e.size_bits(), e.stream_bits // each if each else 0


def encode_dedup(positions: np.ndarray, nbits: int, each: int) -> Encoded:
    """Each distinct bitmap of ``each`` bits once, and its number for every slot. ``count`` is the bits of a slot."""
    p = np.asarray(positions, np.int64)
    slots = nbits // each if each else 0
    number, kinds = np.zeros(slots, np.int64), {b"": 0}
    for g in np.split(p, np.flatnonzero(np.diff(p // each)) + 1) if len(p) else ():
        number[g[0] // each] = kinds.setdefault((g % each).tobytes(), len(kinds))
    stored = list(kinds)
    if len(p) and number.all():  # no slot is empty
        stored, number = stored[1:], number - 1
    bits = np.zeros(len(stored) * each, bool)
    for i, g in enumerate(stored):
        bits[i * each + np.frombuffer(g, np.int64)] = True
    width = max(1, (len(stored) - 1).bit_length())
    return Encoded("dedup", nbits, pack(number.astype(np.uint64), width), to_bytes(bits), count=each, stream_bits=len(bits))


def slice_dedup(e: Encoded, lo: int, n: int) -> np.ndarray:
    each = e.count
    if not n:
        return np.zeros(0, bool)
    width = max(1, (e.stream_bits // each - 1).bit_length())
    slots = np.arange(lo // each, (lo + n - 1) // each + 1)
    parts = []
    for k in unpack_at(e.tokens, width, slots).astype(np.int64).tolist():
        first = k * each // 8
        parts.append(from_bytes(e.payload[first : -(-(k + 1) * each // 8)], (k + 1) * each - 8 * first)[k * each - 8 * first :])
    return np.concatenate(parts)[lo - int(slots[0]) * each :][:n]


def slice_bits(e: Encoded, lo: int, n: int) -> np.ndarray:
    if e.scheme == "dense":
        return slice_dense(e, lo, n)
    if e.scheme == "sparse":
        return slice_sparse(e, lo, n)
    if e.scheme == "dedup":
        return slice_dedup(e, lo, n)
    if e.scheme == "raw":
        first = lo // 8
        return from_bytes(e.payload[first : -(-(lo + n) // 8)], lo + n - 8 * first)[lo - 8 * first :]
    return slice_containers(e, lo, n) if e.scheme == "containers" else slice_aligned(e, lo, n)


def spans(first: np.ndarray, length: np.ndarray) -> np.ndarray:
    """The numbers of all spans, one span after the other."""
    return np.repeat(first - (np.cumsum(length) - length), length) + np.arange(length.sum())


def bits_at(data: np.ndarray) -> np.ndarray:
    """Places of the set bits of bytes; only bytes that have one are laid out."""
    at = np.flatnonzero(data)
    return (8 * at[:, None] + np.arange(8)).ravel()[np.unpackbits(data[at], bitorder="little").astype(bool)]


def positions_containers(e: Encoded) -> np.ndarray:
    out = [np.empty(0, np.int64)]
    for key, kind, last, offset in np.frombuffer(e.tokens, "<u4").reshape(-1, 4).tolist():
        if kind == 0:
            p = np.frombuffer(e.payload, "<u2", last + 1, offset).astype(np.int64)
        elif kind == 1:
            p = bits_at(np.frombuffer(e.payload, np.uint8, CHUNK // 8, offset))
        else:
            m = int(np.frombuffer(e.payload, "<u2", 1, offset)[0])
            runs = np.frombuffer(e.payload, "<u2", 2 * m, offset + 2).reshape(-1, 2).astype(np.int64)
            p = spans(runs[:, 0], runs[:, 1] + 1)
        out.append(p + key * CHUNK)
    return np.concatenate(out)


def positions_aligned(e: Encoded) -> np.ndarray:
    """By blocks of words, as literals are laid out bit by bit."""
    word = int(e.scheme[7:])
    group, before, out = word - 1, 0, [np.empty(0, np.int64)]
    v = np.frombuffer(e.payload, f"<u{word // 8}")
    for i in range(0, len(v), STRETCH << 6):
        x = v[i : i + (STRETCH << 6)].astype(np.int64)
        length = _aligned_lengths(x, word)
        first = (before + np.cumsum(length) - length) * group
        before += int(length.sum())
        run = x >> (word - 1) > 0
        some, full = np.flatnonzero(~run & (x > 0)), run & ((x >> (word - 2)) & 1 > 0)
        own = (first[some][:, None] + np.arange(group))[((x[some][:, None] >> np.arange(group)) & 1).astype(bool)]
        out.append(np.sort(np.concatenate([own, spans(first[full], length[full] * group)])) if full.any() else own)
    p = np.concatenate(out)
    return p[p < e.nbits]


def positions_dedup(e: Encoded) -> np.ndarray:
    each = e.count
    if not e.stream_bits:
        return np.empty(0, np.int64)
    kinds = e.stream_bits // each
    number = unpack_at(e.tokens, max(1, (kinds - 1).bit_length()), np.arange(e.nbits // each)).astype(np.int64)
    p = bits_at(np.frombuffer(e.payload, np.uint8))
    begin = np.searchsorted(p, np.arange(kinds + 1) * each)
    length = np.diff(begin)[number]
    return p[spans(begin[number], length)] + np.repeat((np.arange(len(number)) - number) * each, length)


def positions_of(e: Encoded) -> np.ndarray:
    """All set positions, sorted; memory goes by these and by what is stored. Cheaper than slices where many slots are asked for."""
    if e.scheme == "dense":
        return positions_dense(e)
    if e.scheme == "sparse":
        return unpack_at(e.payload, position_bits(e.nbits), np.arange(e.count)).astype(np.int64)
    if e.scheme == "raw":
        return bits_at(np.frombuffer(e.payload, np.uint8))
    if e.scheme == "dedup":
        return positions_dedup(e)
    return positions_containers(e) if e.scheme == "containers" else positions_aligned(e)


def encode(positions: np.ndarray, nbits: int, scheme: str = "auto", each: int = 1) -> Encoded:
    """``each``: the bits of a slot, for the scheme that stores distinct bitmaps."""
    if scheme == "dedup":
        return encode_dedup(positions, nbits, each)
    if scheme in ("aligned8", "aligned32"):
        return encode_aligned(positions, nbits, int(scheme[7:]))
    return {"auto": encode_auto, "dense": encode_dense, "sparse": encode_sparse, "raw": encode_raw, "containers": encode_containers}[scheme](positions, nbits)
