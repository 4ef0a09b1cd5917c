"""Storage of fingerprints of many widths.

Fingerprints of one width stand bit-packed in one block, in the order of their slots. Which slots a block holds is told by its bitmap; the empty slots have a bitmap, too,
without a block. A slot is in one bitmap only, so each bitmap leaves out the slots of those before it; the fullest come first.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

from ..functions.bits import RANK_BITS, pack, rank, rank_index, to_bytes, unpack_at

EMPTY = -1
HEADER_BITS = 64


@dataclass
class Block:
    width: int
    count: int
    active: bool
    payload: bytes


@dataclass
class BlockBitmap:
    nbits: int
    bits: bytes
    ranks: np.ndarray
    padded: np.ndarray = field(init=False, repr=False)

    def __post_init__(self):
        whole = -(-max(1, self.nbits) // RANK_BITS) * RANK_BITS // 8
        self.padded = np.frombuffer(self.bits + bytes(whole - len(self.bits)), np.uint8)

    def get(self, at: np.ndarray) -> np.ndarray:
        return ((self.padded[at >> 3] >> (at & 7).astype(np.uint8)) & 1).astype(bool)

    def rank(self, at: np.ndarray) -> np.ndarray:
        return rank(self.padded, self.ranks, at)


def block_bitmaps(widths: np.ndarray) -> list[tuple[int, np.ndarray]]:
    """(width, slots) of each block and of the empty slots, the fullest first."""
    kinds, counts = np.unique(widths, return_counts=True)
    order = np.lexsort((kinds, -counts))
    return [(int(kinds[i]), widths == kinds[i]) for i in order]


def compact(bitmaps: list[np.ndarray]) -> list[np.ndarray]:
    """Each bitmap without the places that are set in one before it."""
    out, left = [], np.ones(len(bitmaps[0]), bool) if bitmaps else None
    for b in bitmaps:
        out.append(b[left])
        left = left & ~b
    return out


def pack_blocks(widths: np.ndarray, fingerprints: np.ndarray) -> tuple[list[Block], list[BlockBitmap]]:
    """``widths``: bits of the fingerprint in each slot, or EMPTY."""
    kinds = block_bitmaps(widths)
    blocks = [Block(w, int(b.sum()), w != EMPTY, pack(fingerprints[b], w) if w > 0 else b"") for w, b in kinds]
    return blocks, [BlockBitmap(len(c), to_bytes(c), rank_index(c)) for c in compact([b for _, b in kinds])]


def fingerprint_at(blocks: list[Block], bitmaps: list[BlockBitmap], slots: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(width, fingerprint) at each slot; width EMPTY where there is none.

    A slot's number is carried from one bitmap to the next by taking off the set bits before it; where its bit is set, these set bits are its place in the block.
    """
    slots = np.asarray(slots, np.int64)
    width, value = np.full(len(slots), EMPTY, np.int64), np.zeros(len(slots), np.uint64)
    left, at = np.arange(len(slots)), slots.copy()
    for block, bitmap in zip(blocks, bitmaps, strict=True):
        if not len(left):
            break
        hit = bitmap.get(at)
        before = bitmap.rank(at)
        if block.active and hit.any():
            width[left[hit]] = block.width
            value[left[hit]] = unpack_at(block.payload, block.width, before[hit])
        left, at = left[~hit], (at - before)[~hit]
    return width, value


def size_bits(blocks: list[Block], bitmaps: list[BlockBitmap]) -> dict[str, int]:
    return {
        "blocks": sum(HEADER_BITS + b.width * b.count for b in blocks if b.active),
        "block_bitmaps": sum(b.nbits for b in bitmaps),
        "ranks": sum(32 * len(b.ranks) for b in bitmaps),
    }
