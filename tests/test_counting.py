import numpy as np
import pytest

from tallysieve import lab
from tallysieve.functions import counting
from tallysieve.functions.families import hash_numpy
from tallysieve.functions.seeds import HashSpec

FAMILIES = [
    ("permtab", {}), ("permtab", {"permuted": "low"}), ("permtab", {"permuted": "mix"}), ("mixedtab", {}), ("simpletab", {}),
    ("mulmodprime", {}), ("mulshift", {"variant": "w32"}), ("mulshift", {"variant": "w64"}), ("fastmix", {}), ("poly", {"degree": 3}),
]


def key_sets():
    draw = np.random.default_rng(4)
    return {
        "consecutive": np.arange(37, 40_000),
        "holes": np.unique(draw.integers(0, 1 << 17, 50_000)),
        "pairs": np.unique((draw.integers(0, 900, 25_000) << 20) + draw.integers(0, 60_000, 25_000)),
        "dense values": np.unique(draw.integers(1 << 50, (1 << 50) + (1 << 34), 40_000)),
        "wide values": np.unique(draw.integers(0, 1 << 61, 30_000)),
        "both signs": np.arange(-20_000, 20_001),
        "repeated": np.repeat(np.arange(300), 3),
        "ends": np.array([-(1 << 63), -1, 0, (1 << 61) - 2, (1 << 61) - 1, (1 << 63) - 1]),
        "one": np.array([5]),
    }


@pytest.mark.parametrize("name", list(key_sets()))
def test_counts_and_windows_are_those_of_full_hashes(name):
    keys = key_sets()[name]
    block = counting.Block(keys)
    for family, options in FAMILIES:
        specs = [HashSpec.of(family, seed, **options) for seed in (1, 2)]
        hashes = [hash_numpy(s, keys) for s in specs]
        cuts = [(0.0, 0.0), (0.3, 0.3), (0.1, 0.11), (0.64, 0.64), (0.999, 1.0), (1.0, 1.0)]
        pairs = [[(s.threshold(a), s.threshold(b)) for s in specs] for a, b in cuts]
        for at in (0, len(keys) // 2, len(keys) - 1):  # cuts at a value and right behind it
            values = [int(np.sort(h)[at]) for h in hashes]
            pairs += [[(v, v) for v in values], [(v, min(v + 1, s.range)) for s, v in zip(specs, values, strict=True)]]
        for both in pairs:
            for h, (low, high), (below, inside) in zip(hashes, both, counting.windows(specs, block, both), strict=True):
                assert below == int((h < low).sum())
                assert np.sort(inside).tolist() == np.sort(h[(h >= low) & (h < high)]).tolist()


def test_only_keys_too_near_to_the_cut_are_hashed_in_full(monkeypatch):
    hashed = []

    def counted(spec, keys, parts=None):
        hashed.append(len(keys))
        return hash_numpy(spec, keys, parts)

    monkeypatch.setattr(counting, "hash_numpy", counted)
    monkeypatch.setattr(lab, "hash_numpy", counted)
    sets = key_sets()
    for name, keys in (("consecutive", sets["consecutive"]), ("pairs", sets["pairs"]), ("dense values", sets["dense values"])):
        for s in lab.REPEATED:
            lab.trial_row(s, [1, 2, 3], keys, "threshold", 0.64)
            assert sum(hashed) <= 0.002 * 3 * s.r * len(keys), (name, s)
            hashed.clear()


def test_functions_that_are_filled_together_are_those_filled_alone():
    from tallysieve.functions.families import many_parts, tabulation_parts

    for family, options in (("permtab", {}), ("permtab", {"permuted": "mix"}), ("mixedtab", {}), ("simpletab", {}), ("permtab", {"c": 4})):
        specs = [HashSpec.of(family, seed, **options) for seed in (3, 1 << 40)]
        for spec, made in zip(specs, many_parts(specs), strict=True):
            want = tabulation_parts(spec)
            assert made.keys() == want.keys() and all(np.array_equal(made[k], want[k]) for k in want)
    assert many_parts([HashSpec.of("mulshift", 1)]) == [None]


def test_small_and_large_cuts_are_told_apart_as_well():
    """Words are compared as doubles: also where these are subnormal, or next to two."""
    keys = np.unique(np.random.default_rng(6).integers(0, 1 << 36, 100_000))
    for family, options in (("mulmodprime", {}), ("mulshift", {"variant": "w64"}), ("fastmix", {})):
        spec = HashSpec.of(family, 9, **options)
        h = np.sort(hash_numpy(spec, keys))
        cuts = [0, 1, *(int(v) + d for v in (*h[:3], *h[20:22], *h[-3:]) for d in (0, 1)), spec.range // 2000, spec.range - 1]
        assert counting.counts_below([spec] * len(cuts), counting.Block(keys), cuts) == [int((h < c).sum()) for c in cuts]


def test_windows_on_rows_hash_only_keys_with_their_upper_byte(monkeypatch):
    hashed = []

    def counted(spec, keys, parts=None):
        hashed.append(len(keys))
        return hash_numpy(spec, keys, parts)

    keys = np.arange(1000, 301_000)
    block = counting.Block(keys)
    for family in ("permtab", "mixedtab", "simpletab", "fastmix"):
        specs = [HashSpec.of(family, seed) for seed in (1, 2)]
        cuts = [(s.threshold(0.0485), s.threshold(0.0495)) for s in specs]
        want = [hash_numpy(s, keys) for s in specs]
        with monkeypatch.context() as m:
            m.setattr(counting, "hash_numpy", counted)
            made = counting.windows(specs, block, cuts, counting.many_parts(specs))
        for h, (low, high), (below, inside) in zip(want, cuts, made, strict=True):
            assert below == int((h < low).sum()) and np.sort(inside).tolist() == np.sort(h[(h >= low) & (h < high)]).tolist()
        assert sum(hashed) <= (0 if family in ("permtab", "fastmix") else 2 * len(keys) / 128)
        hashed.clear()
