"""Arrays: worked examples, exactness, bounds. No Spark."""

import math

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from stripeskip.functions import bits as U
from stripeskip.operators import assign, baselines, bitmaps, fingerprint, metrics, packing


@settings(max_examples=150, deadline=None)
@given(st.integers(0, 3000), st.sampled_from([0, 0.001, 0.02, 0.1, 0.5, 0.95, 1]), st.booleans(), st.integers(0, 10**6))
def test_codecs_give_back_every_slice(n, density, runs, seed):
    rng = np.random.default_rng(seed)
    truth = np.repeat(rng.random(n // 60 + 1) < density, 60)[:n] if runs else rng.random(n) < density
    positions = np.flatnonzero(truth)
    for codec in ("dense", "sparse", "auto", "raw", "containers", "aligned8", "aligned32"):
        e = bitmaps.encode(positions, n, codec)
        assert (bitmaps.slice_bits(e, 0, n) == truth).all()
        if n:
            lo = int(rng.integers(0, n))
            m = int(rng.integers(0, n - lo + 1))
            assert (bitmaps.slice_bits(e, lo, m) == truth[lo : lo + m]).all()
            if codec == "dense" and m:
                assert (bitmaps.slice_dense(e, lo, m, bitmaps.fence_pointers(e, 256), 256) == truth[lo : lo + m]).all()


@pytest.mark.parametrize("n", [1, 17, 18, 126, 127, 128, 254, 255, 70_000])
def test_run_borders(n):
    for fill in (np.zeros(n, bool), np.ones(n, bool), np.concatenate([np.ones(n, bool), np.zeros(n, bool)])):
        e = bitmaps.encode_dense(np.flatnonzero(fill), len(fill))
        assert (bitmaps.slice_bits(e, 0, len(fill)) == fill).all()


def test_skip_offsets_are_about_the_root():
    rng = np.random.default_rng(0)
    for n in (10, 1000, 50_000):
        e = bitmaps.encode_dense(np.flatnonzero(rng.random(n) < 0.02), n)
        root = math.ceil(math.sqrt(len(e.tokens)))
        assert root - 1 <= len(e.covered) <= root and e.covered.sum() == n and e.consumed.sum() == e.stream_bits
    assert len(bitmaps.fence_pointers(e, 64)) > len(e.covered)


def test_runs_are_smaller_unaligned():
    rng = np.random.default_rng(1)
    bits = np.repeat(rng.random(2000) < 0.5, rng.integers(1, 40, 2000))
    p = np.flatnonzero(bits)
    assert bitmaps.encode_dense(p, len(bits)).size_bits() < bitmaps.encode_aligned(p, len(bits), 32).size_bits()


@pytest.mark.parametrize("empty", [True, False])
def test_slices_of_distinct_bitmaps(empty):
    rng = np.random.default_rng(2)
    kinds = rng.random((4, 21)) < 0.3
    kinds[:, 0] = True
    if empty:
        kinds[2] = False
    bits = kinds[rng.integers(0, 4, 50)].ravel()
    e = bitmaps.encode(np.flatnonzero(bits), len(bits), "dedup", 21)
    for lo, n in ((0, 21), (21 * 17, 21), (5, 40), (0, len(bits)), (len(bits) - 3, 3), (9, 0)):
        assert bitmaps.slice_bits(e, lo, n).tolist() == bits[lo : lo + n].tolist()
    assert e.stream_bits == 4 * 21


def test_distinct_bitmaps_are_stored_once():
    # slots of four bits: 0011, empty, 0011, 1000
    assert bitmaps.distinct_bits(np.array([0, 1, 8, 9, 15]), 16, 4) == (3 * 4 + 4 * 2, 3)


def test_six_fingerprints_in_three_widths():
    widths = np.array([1, packing.EMPTY, 3, 1, 2, packing.EMPTY, 1, 2, packing.EMPTY, packing.EMPTY])
    fps = np.array([1, 0, 5, 0, 2, 0, 1, 3, 0, 0], np.uint64)
    blocks, maps = packing.pack_blocks(widths, fps)
    counts = [b.count for b in blocks]
    assert counts == sorted(counts, reverse=True) == [4, 3, 2, 1] and not blocks[0].active
    assert [m.nbits for m in maps] == [10, 6, 3, 1]
    got_width, got = packing.fingerprint_at(blocks, maps, np.arange(10))
    assert (got_width == widths).all() and (got[widths >= 0] == fps[widths >= 0]).all()


def test_rank_directory_costs_a_sixteenth():
    bits = np.ones(512 * 64, bool)
    assert 32 * len(U.rank_index(bits)) / len(bits) == 0.0625


def test_packing_of_wide_numbers():
    rng = np.random.default_rng(2)
    for w in (1, 7, 31, 33, 63, 64):
        v = rng.integers(0, 2**63, 100).astype(np.uint64) & U.low_mask(w)
        assert (U.unpack_at(U.pack(v, w), w, np.arange(100)) == v).all()
    assert (U.reverse64(U.reverse64(v)) == v).all() and U.trailing_zeros(np.array([8, 1, 0], np.uint64)).tolist() == [3, 0, 64]


@pytest.mark.parametrize("slots", [1, 2, 4, 8])
def test_assignments(slots):
    rng = np.random.default_rng(slots)
    h1, h2 = rng.integers(-(2**63), 2**63, (2, 8000))
    ratio = {}
    for method in assign.METHODS:
        a = assign.with_retry(method, h1, h2, slots, assign.LOAD_FACTORS[slots], 3)
        first, second = np.mod(h1, a.buckets), np.mod(h2, a.buckets)
        assert ((a.bucket == first) | (a.bucket == second)).all() and np.bincount(a.bucket).max() <= slots
        assert len(set(zip(a.bucket.tolist(), a.slot().tolist(), strict=True))) == 8000 and a.slot().max() < slots
        ratio[method] = a.primary_ratio
        assert a.primary_ratio <= assign.primary_bound(first, a.buckets, slots)
    assert ratio["optimal"] >= ratio["biased"] > ratio["kicking"] and ratio["optimal"] - ratio["biased"] < 0.06


def test_optimal_equals_brute_force():
    rng = np.random.default_rng(5)
    for _ in range(120):
        k, m, b = int(rng.integers(1, 9)), int(rng.integers(2, 9)), int(rng.integers(1, 3))
        h1, h2 = rng.integers(0, m, k), rng.integers(0, m, k)
        best = assign.brute_force_ratio(h1.tolist(), h2.tolist(), m, b)
        try:
            got = assign.optimal(h1, h2, m, b).primary_ratio
        except assign.TableFull:
            got = -1.0
        assert got == pytest.approx(best)


def test_too_full_a_table_grows():
    h1, h2 = np.random.default_rng(0).integers(-(2**63), 2**63, (2, 500))
    a = assign.with_retry("biased", h1, h2, 1, 0.9, 0, max_kicks=200)
    assert a.attempts > 1 and a.buckets > assign.num_buckets(500, 1, 0.9)


def test_partial_key_bucket_is_its_own_inverse():
    fp, b = np.arange(1, 200), np.arange(199) % 64
    assert (assign.partial_key_bucket(fp, assign.partial_key_bucket(fp, b, 64), 64) == b).all()
    with pytest.raises(ValueError):
        assign.partial_key_bucket(fp, b, 63)


def test_displaced_key_counts_for_its_primary_bucket():
    """Three keys of bucket 0, one of them stored elsewhere: one bit tells the two residents apart, but not the third."""
    a, b, c = 0b00, 0b01, 0b10
    residents = fingerprint.min_distinct_bits(np.array([a, b]))
    every = fingerprint.collision_free_bits(np.array([a, b, c]), np.array([0, 0, 0]), np.array([0, 0, 1]), 2)
    assert residents == 1 and every.tolist() == [2, 0]


@given(st.lists(st.integers(0, 2**20), min_size=0, max_size=30, unique=True))
def test_bits_are_the_least(hashes):
    h = np.array(hashes, np.int64)
    n = fingerprint.min_distinct_bits(h)
    assert len({x & ((1 << n) - 1) for x in hashes}) == len(hashes)
    assert n == 0 or len({x & ((1 << (n - 1)) - 1) for x in hashes}) < len(hashes)


@given(st.integers(0, 6), st.lists(st.floats(0.001, 1), min_size=1, max_size=8), st.floats(0.01, 1), st.sampled_from([0.001, 0.01, 0.1]))
def test_bits_meet_the_target_and_no_more(least, densities, table, target):
    for total in (sum(densities), sum(densities) / len(densities)):
        bits = int(fingerprint.bits_for_scan_rate(np.array([least]), np.array([total]), table, target)[0])
        rate = lambda n, total=total: 2.0**-n * total * table * 2
        assert bits >= least and rate(bits) <= target * (1 + 1e-9)
        assert bits == least or rate(bits - 1) > target * (1 - 1e-9)


def test_equal_hashes_are_refused():
    with pytest.raises(ValueError):
        fingerprint.min_distinct_bits(np.array([5, 5]))


def test_filters_and_their_rates():
    rng = np.random.default_rng(9)
    h_fp, h1, h2 = rng.integers(-(2**63), 2**63, (3, 5000))
    n_fp, n1, n2 = rng.integers(-(2**63), 2**63, (3, 40_000))
    bits, k = 50_000, baselines.bloom_probes(10)
    p = baselines.bloom_payload(h1, h2, bits, k)
    assert baselines.bloom_test(p, h1, h2, bits, k).all() and 0.005 < baselines.bloom_test(p, n1, n2, bits, k).mean() < 0.012
    p, third, seed = baselines.xor_payload(h_fp, 8)
    assert baselines.xor_test(p, h_fp, third, 8, seed).all() and baselines.xor_test(p, n_fp, third, 8, seed).mean() == pytest.approx(1 / 256, abs=0.0013)
    assert 3 * third * 8 / 5000 < 10.2
    p, buckets = baselines.two_choice_payload(h_fp, h1, 8, 4)
    assert baselines.two_choice_test(p, h_fp, h1, 8, 4, buckets).all() and baselines.two_choice_test(p, n_fp, n1, 8, 4, buckets).mean() < 0.035
    for n in (0, 1, 2):
        baselines.xor_payload(h_fp[:n], 8)


def test_printed_numbers():
    assert (20 * 10, 10 + 20) == (200, 30)  # a key in 20 stripes
    assert 128 * 0.01 == pytest.approx(1.28)  # overflow of whole keys
    rows = {3_538_744: (431, 215, 107, 53), 11_429_681: (1395, 697, 348, 174)}
    for n, want in rows.items():
        for i, full in enumerate(want):
            every, whole = metrics.stripe_counts(n, 2 ** (13 + i))
            assert whole == full and every == full + 1
    assert metrics.expected_scan_rate(7, [1.0], 0.49) <= 0.01 < metrics.expected_scan_rate(6, [1.0], 0.49)


@pytest.mark.parametrize("word", [8, 32])
def test_aligned_words_of_a_very_long_bitmap(word):
    """Memory and time go by the set bits and the words that come out; a length of 2**29 was refused."""
    n, p = 1 << 29, np.array([0, 5, (1 << 28) + 3, (1 << 29) - 1])
    e = bitmaps.encode(p, n, f"aligned{word}")
    for at in p.tolist():
        lo = max(0, at - 100)
        assert (np.flatnonzero(bitmaps.slice_bits(e, lo, min(200, n - lo))) + lo).tolist() == [x for x in p.tolist() if lo <= x < lo + 200]
    assert bitmaps.encode(p, n, "raw").stream_bits == n and bitmaps.encode(p, n, "auto").scheme == "sparse"


@pytest.mark.parametrize("codec", ["dense", "sparse", "raw", "dedup", "containers", "aligned8", "aligned32"])
def test_a_bitmap_decoded_at_once_has_what_its_slices_have(codec):
    rng = np.random.default_rng(4)
    for each, slots, share in ((1, 1, 1), (7, 1, 0), (40, 300, 0.02), (40, 300, 0.97), (1000, 200, 0.001), (64, 9, 1)):
        n = each * slots
        p = np.flatnonzero(rng.random(n) < share)
        p = np.unique(np.concatenate([p, np.arange(n // 3, n // 2)])) if share == 0.02 else p  # a long run, too
        e = bitmaps.encode(p, n, codec, each)
        assert bitmaps.positions_of(e).tolist() == p.tolist()
        assert np.flatnonzero(bitmaps.slice_bits(e, 0, n)).tolist() == p.tolist()
