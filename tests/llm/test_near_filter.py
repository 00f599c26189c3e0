"""What the sketches of a crowd of near copies pass on to be confirmed."""

import numpy as np

from gridjoin.llm.near_dedup import _cross_links, _may_link, _sketch


def crowd(rng, size, others, count):
    """Sets that share all but ``others`` of their ``size`` members."""
    core = rng.integers(0, 1 << 63, size - others, dtype=np.uint64)
    return [np.sort(np.concatenate([core, rng.integers(0, 1 << 63, others, dtype=np.uint64)])) * np.uint64(2) for _ in range(count)]


def sketched(sets):
    n = np.array([len(x) for x in sets])
    return _sketch(np.concatenate([np.sort(x) for x in sets]), n), n.astype(np.float64)


def test_short_near_copies_below_the_threshold_are_not_confirmed_pair_by_pair():
    sig, sizes = sketched(crowd(np.random.default_rng(1), 60, 9, 60))  # 51 of 69: similarity 0.74
    assert len(_may_link(sig, sizes, 85)[0]) < 0.05 * 60 * 59 / 2
    assert len(_cross_links(sig, sizes, np.arange(60), 85)[0]) < 0.05 * 60 * 59 / 2


def test_linked_pairs_pass_at_every_size():
    rng = np.random.default_rng(2)
    for size, others in ((7, 0), (20, 1), (60, 4), (200, 16), (1000, 81), (8000, 648)):  # at the threshold or just above it
        sig, sizes = sketched(crowd(rng, size, others, 40))
        assert len(_may_link(sig, sizes, 85)[0]) >= 0.998 * 40 * 39 / 2
        assert len(_cross_links(sig, sizes, np.arange(40), 85)[0]) >= 0.998 * 40 * 39 / 2


def test_sets_of_too_different_sizes_are_not_confirmed():
    rng = np.random.default_rng(3)
    whole = np.sort(rng.integers(0, 1 << 63, 4000, dtype=np.uint64)) * np.uint64(2)
    sig, sizes = sketched([whole, np.sort(rng.permutation(whole)[:3320])])  # contained: similarity 0.83
    assert len(_may_link(sig, sizes, 85)[0]) == 0
