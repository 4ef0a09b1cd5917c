"""Assignment of keys to the buckets of a two-choice table.

Each key has a primary and a secondary bucket with ``slots`` places each. The more keys stay in their primary bucket, the fewer bits the
fingerprints need. Functions here work on the arrays of one segment and column: the two buckets of each key, in a fixed order of the keys,
and give the bucket of each key and whether it is its primary one.
"""

from __future__ import annotations

import heapq
import math
from dataclasses import dataclass

import numpy as np

#: Highest load factor by slots of a bucket; the one for 8 is a published bound and not among the measured ones.
LOAD_FACTORS = {1: 0.49, 2: 0.84, 4: 0.95, 8: 0.98}
MAX_KICKS = 50_000


class TableFull(Exception):
    """No place was found within the allowed kicks; the table needs more buckets."""


@dataclass
class Assignment:
    bucket: np.ndarray
    primary: np.ndarray
    buckets: int
    slots: int
    kicks: int = 0
    attempts: int = 1

    @property
    def primary_ratio(self) -> float:
        return float(self.primary.mean()) if len(self.primary) else 1.0

    def slot(self) -> np.ndarray:
        """Place of each key in its bucket, in the order of the keys."""
        order = np.argsort(self.bucket, kind="stable")
        b = self.bucket[order]
        first = np.flatnonzero(np.concatenate([[True], b[1:] != b[:-1]])) if len(b) else np.empty(0, int)
        place = np.arange(len(b)) - np.repeat(first, np.diff(np.append(first, len(b))))
        out = np.empty(len(b), np.int64)
        out[order] = place
        return out


def num_buckets(keys: int, slots: int, load_factor: float) -> int:
    return max(1, math.ceil(keys / (slots * load_factor)))


def place_first(h1: np.ndarray, slots: int) -> np.ndarray:
    """True for the keys that are among the first ``slots`` of their primary bucket: they can be placed all at once."""
    order = np.argsort(h1, kind="stable")
    b = h1[order]
    first = np.flatnonzero(np.concatenate([[True], b[1:] != b[:-1]])) if len(b) else np.empty(0, int)
    place = np.arange(len(b)) - np.repeat(first, np.diff(np.append(first, len(b))))
    out = np.zeros(len(b), bool)
    out[order] = place < slots
    return out


def _held(h1: np.ndarray, placed: np.ndarray, buckets: int) -> list[list[int]]:
    held: list[list[int]] = [[] for _ in range(buckets)]
    for k in np.flatnonzero(placed).tolist():
        held[h1[k]].append(k)
    return held


def _result(held: list[list[int]], h1: np.ndarray, slots: int, kicks: int) -> Assignment:
    bucket = np.full(len(h1), -1, np.int64)
    for b, ks in enumerate(held):
        bucket[ks] = b
    return Assignment(bucket, bucket == h1, len(held), slots, kicks)


def kicking(h1: np.ndarray, h2: np.ndarray, buckets: int, slots: int, rng: np.random.Generator, max_kicks: int = MAX_KICKS) -> Assignment:
    """A key without a free place in either bucket throws out a random resident, which goes to its other bucket."""
    h1l, h2l, held, kicks = h1.tolist(), h2.tolist(), [[] for _ in range(buckets)], 0
    draws = iter(rng.random(1024).tolist())
    for key in range(len(h1l)):
        k, at = key, h1l[key]
        if len(held[at]) >= slots:
            at = h2l[key]
        for _ in range(max_kicks + 1):
            if len(held[at]) < slots:
                held[at].append(k)
                break
            u = next(draws, None)
            if u is None:
                draws = iter(rng.random(1024).tolist())
                u = next(draws)
            i = int(u * slots)
            k, held[at][i] = held[at][i], k
            at = h2l[k] if at == h1l[k] else h1l[k]
            kicks += 1
        else:
            raise TableFull
    return _result(held, h1, slots, kicks)


def biased(h1: np.ndarray, h2: np.ndarray, buckets: int, slots: int, rng: np.random.Generator, max_kicks: int = MAX_KICKS, primary_kick_prob: float = 0.02) -> Assignment:
    """Throws out secondary residents where there are any, so that most keys end in their primary bucket.

    A key looks for a free place in its primary, then in its secondary bucket; else for a secondary resident in either, never in the bucket that it was just thrown out
    of; else, or by a small chance, it throws out any resident of a bucket other than that.
    """
    placed = place_first(h1, slots)
    held = _held(h1, placed, buckets)
    h1l, h2l, kicks = h1.tolist(), h2.tolist(), 0
    draws = iter(rng.random(4096).tolist())

    def draw() -> float:
        nonlocal draws
        u = next(draws, None)
        if u is None:
            draws = iter(rng.random(4096).tolist())
            u = next(draws)
        return u

    for key in np.flatnonzero(~placed).tolist():
        k, left = key, -1
        for _ in range(max_kicks + 1):
            p, s = h1l[k], h2l[k]
            if len(held[p]) < slots:
                held[p].append(k)
                break
            if len(held[s]) < slots:
                held[s].append(k)
                break
            at, i = -1, -1
            choices = [b for b in ((p, s) if p != s else (p,)) if b != left] or [p]
            if draw() >= primary_kick_prob:
                for b in choices:
                    for j, x in enumerate(held[b]):
                        if h1l[x] != b:
                            at, i = b, j
                            break
                    if at >= 0:
                        break
            if at < 0:
                at = choices[int(draw() * len(choices))]
                i = int(draw() * slots)
            k, held[at][i] = held[at][i], k
            left = at
            kicks += 1
        else:
            raise TableFull
    return _result(held, h1, slots, kicks)


def optimal(h1: np.ndarray, h2: np.ndarray, buckets: int, slots: int, rng: np.random.Generator | None = None, max_keys: int = 1_000_000) -> Assignment:
    """The most keys in their primary bucket that any full placement has: a matching of least cost, a secondary place costing one more than a primary.

    Keys are added one by one along the cheapest way to a free place. Moving a resident to its other bucket costs one if it leaves its primary bucket and
    saves one if it returns, so ways are searched with bucket potentials that keep all costs at zero or more.
    """
    if len(h1) > max_keys:
        raise ValueError(f"{len(h1)} keys; the limit of the optimal assignment is {max_keys}")
    h1l, h2l = h1.tolist(), h2.tolist()
    held = _held(h1, place_first(h1, slots), buckets)
    potential = [0] * buckets
    for key in np.flatnonzero(~place_first(h1, slots)).tolist():
        dist: dict[int, int] = {}
        via: dict[int, tuple[int, int]] = {}  # bucket: (bucket before, resident that moves here)
        heap: list[tuple[int, int, int, int]] = []
        for b, cost in ((h1l[key], 0), (h2l[key], 1)):
            heapq.heappush(heap, (cost - potential[b], b, -1, key))
        final: dict[int, int] = {}
        end = -1
        while heap:
            d, b, before, moved = heapq.heappop(heap)
            if b in final:
                continue
            final[b] = d
            via[b] = (before, moved)
            if len(held[b]) < slots:
                end = b
                break
            for x in held[b]:
                other = h2l[x] if b == h1l[x] else h1l[x]
                if other not in final:
                    cost = 1 if b == h1l[x] else -1
                    if other == b:
                        continue
                    nd = d + cost + potential[b] - potential[other]
                    if nd < dist.get(other, 1 << 60):
                        dist[other] = nd
                        heapq.heappush(heap, (nd, other, b, x))
        if end < 0:
            raise TableFull
        for b, d in final.items():
            potential[b] += d - final[end]
        b = end
        while b >= 0:
            before, moved = via[b]
            if before >= 0:
                held[before].remove(moved)
            held[b].append(moved)
            b = before
    return _result(held, h1, slots, 0)


def brute_force_ratio(h1: list[int], h2: list[int], buckets: int, slots: int) -> float:
    """Best primary ratio of all placements; for a handful of keys."""
    best, load, n = -1, [0] * buckets, len(h1)

    def go(k: int, primary: int) -> None:
        nonlocal best
        if k == n:
            best = max(best, primary)
            return
        for b, gain in {(h1[k], 1), (h2[k], int(h1[k] == h2[k]))}:
            if load[b] < slots:
                load[b] += 1
                go(k + 1, primary + gain)
                load[b] -= 1

    go(0, 0)
    return best / n if best >= 0 else -1.0


def primary_bound(h1: np.ndarray, buckets: int, slots: int) -> float:
    """No placement has more: a bucket can hold so many of its own keys."""
    return float(np.minimum(np.bincount(h1, minlength=buckets), slots).sum() / max(1, len(h1)))


def partial_key_bucket(fingerprint: np.ndarray, bucket: np.ndarray, buckets: int) -> np.ndarray:
    """The other bucket where only the fingerprint is at hand, as in filters that grow online; ``buckets`` is a power of two. Its own inverse."""
    if buckets & (buckets - 1):
        raise ValueError("a power of two of buckets")
    h = fingerprint.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    return ((h ^ (h >> np.uint64(32))) & np.uint64(buckets - 1)).astype(np.int64) ^ bucket


METHODS = {"kicking": kicking, "biased": biased, "optimal": optimal}


def with_retry(method: str, h1: np.ndarray, h2: np.ndarray, slots: int, load_factor: float, seed: int, growth: float = 1.05, most: int = 60, **options) -> Assignment:
    """Hashes to an assignment; a table that can't be filled gets ``growth`` times the buckets."""
    buckets = num_buckets(len(h1), slots, load_factor)
    for attempt in range(1, most + 1):
        try:
            u1, u2 = (h.astype(np.uint64) for h in (h1.view(np.uint64) if h1.dtype == np.int64 else h1, h2.view(np.uint64) if h2.dtype == np.int64 else h2))
            # a remainder as Spark's pmod gives it for signed hashes
            b1, b2 = (np.mod(u.view(np.int64), buckets) for u in (u1, u2))
            out = METHODS[method](b1, b2, buckets, slots, np.random.default_rng((seed, attempt)), **options)
            out.attempts = attempt
            return out
        except TableFull:
            buckets = max(buckets + 1, math.ceil(buckets * growth))
    raise TableFull(f"{len(h1)} keys found no place in {most} attempts")


