"""Bit arrays in NumPy: packing of fixed-width numbers, ranks, bit reversal."""

from __future__ import annotations

import numpy as np

ONE = np.uint64(1)


def low_mask(bits: np.ndarray | int) -> np.ndarray:
    """Numbers whose ``bits`` lowest bits are set; 0 to 64 bits."""
    b = np.asarray(bits, np.uint64)
    return np.where(b >= 64, ~np.uint64(0), (ONE << np.minimum(b, np.uint64(63))) - ONE)


def reverse64(x: np.ndarray) -> np.ndarray:
    x = x.astype(np.uint64)
    for shift, mask in ((1, 0x5555555555555555), (2, 0x3333333333333333), (4, 0x0F0F0F0F0F0F0F0F), (8, 0x00FF00FF00FF00FF), (16, 0x0000FFFF0000FFFF)):
        m, s = np.uint64(mask), np.uint64(shift)
        x = ((x >> s) & m) | ((x & m) << s)
    return (x >> np.uint64(32)) | (x << np.uint64(32))


def trailing_zeros(x: np.ndarray) -> np.ndarray:
    """64 for zero."""
    x = x.astype(np.uint64)
    return np.bitwise_count((x & (~x + ONE)) - ONE).astype(np.int64)


def to_bytes(bits: np.ndarray) -> bytes:
    """Bit i of the array becomes bit i % 8, from the lowest, of byte i // 8."""
    return np.packbits(bits.astype(bool), bitorder="little").tobytes()


def from_bytes(data: bytes, nbits: int) -> np.ndarray:
    return np.unpackbits(np.frombuffer(data, np.uint8), bitorder="little", count=nbits).astype(bool) if nbits else np.zeros(0, bool)


def pack(values: np.ndarray, width: int) -> bytes:
    """Numbers of ``width`` bits each, one after the other."""
    if width == 0 or not len(values):
        return b""
    v = values.astype(np.uint64)
    return to_bytes(((v[:, None] >> np.arange(width, dtype=np.uint64)) & ONE).astype(bool).ravel())


def unpack_at(data: bytes, width: int, index: np.ndarray) -> np.ndarray:
    """The numbers at some places of packed numbers."""
    index = np.asarray(index, np.int64)
    if width == 0 or not len(index):
        return np.zeros(len(index), np.uint64)
    start = index * width
    first = int(start.min()) >> 3
    raw = np.frombuffer(data[first : (int(start.max()) >> 3) + 9] + bytes(9), np.uint8)  # no copy of all the data for a few places
    byte, shift = (start >> 3) - first, (start & 7).astype(np.uint64)
    low = np.zeros(len(index), np.uint64)
    for k in range(8):
        low |= raw[byte + k].astype(np.uint64) << np.uint64(8 * k)
    low >>= shift
    high = raw[byte + 8].astype(np.uint64)
    low |= np.where(shift > 0, high << (np.uint64(64) - np.maximum(shift, ONE)), np.uint64(0))
    return low & low_mask(width)


RANK_BITS = 512


def rank_index(bits: np.ndarray) -> np.ndarray:
    """Set bits before each block of 512 bits, as 32-bit numbers."""
    per = np.add.reduceat(bits, np.arange(0, len(bits), RANK_BITS), dtype=np.int64) if len(bits) else np.empty(0, np.int64)
    return np.concatenate([[0], np.cumsum(per)[:-1]]).astype(np.uint32) if len(bits) else np.empty(0, np.uint32)


def rank(data: np.ndarray, ranks: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Set bits before each place: the block's from the table, the rest by counting bytes. ``data``: the bit bytes, padded to whole blocks."""
    at = np.asarray(at, np.int64)
    block = at // RANK_BITS
    rows = data.reshape(-1, RANK_BITS // 8)[block]
    within = at % RANK_BITS
    counts = np.bitwise_count(rows).astype(np.int64)
    whole = np.arange(RANK_BITS // 8)[None] < (within // 8)[:, None]
    last = rows[np.arange(len(at)), within // 8] & ((1 << (within % 8)) - 1).astype(np.uint8)
    return ranks[block].astype(np.int64) + (counts * whole).sum(1) + np.bitwise_count(last).astype(np.int64)
