"""Fillings of any number of pieces, and that no undominated one is missed."""

import itertools

import numpy as np
import pytest

from ptree_spark.llm import packing


def test_optimum_of_five_pieces_a_sequence():
    counts = np.bincount([532, 450, 450, 328, 288] * 2, minlength=2049)
    assert sum(t for _, t in packing.best_fit_decreasing(counts, 2048)) == 3
    plan = packing.complete_bins(counts, 2048)
    assert sum(t for _, t in plan) == 2 and all(len(f) == 5 and sum(f) <= 2048 for f, _ in plan)


def dominated(f, pieces, rest):
    """By brute force: one piece left over can replace none, one or more shorter ones of the filling."""
    spare = list(pieces)
    for x in f:
        spare.remove(x)
    parts = [p for k in range(len(f) + 1) for p in itertools.combinations(f, k)]
    return any(sum(p) <= x <= sum(p) + rest - sum(f) and p != (x,) for x in set(spare) for p in parts)


@pytest.mark.parametrize("seed", range(30))
def test_fillings_are_the_undominated_ones(seed):
    r = np.random.Generator(np.random.PCG64(seed))
    pieces, rest = sorted(r.integers(1, 15, int(r.integers(1, 10))).tolist()), int(r.integers(5, 40))
    counts = np.bincount([*pieces, 50], minlength=51 + rest)
    every = {tuple(sorted(p)) for k in range(len(pieces) + 1) for p in itertools.combinations(pieces, k) if sum(p) <= rest}
    got = [f for f in packing.fillings(counts, 50, 50 + rest) if f is not None]
    assert [sum(f) for f in got] == sorted((sum(f) for f in got), reverse=True) and len(set(got)) == len(got)
    assert {tuple(sorted(f)) for f in got} == {f for f in every if not dominated(f, pieces, rest)}


@pytest.mark.parametrize("seed", range(10))
def test_filled_sequences_are_found_again(seed):
    """Sequences cut into six pieces each, so that the optimum is known."""
    r = np.random.Generator(np.random.PCG64(seed))
    cuts = [np.sort(r.choice(np.arange(1, 100), 5, replace=False)) for _ in range(4)]
    counts = np.bincount(np.concatenate([np.diff([0, *c, 100]) for c in cuts]), minlength=101)
    assert sum(t for _, t in packing.complete_bins(counts, 100)) == 4


def optimum(pieces, room):
    """By trying every place for every piece, long ones first."""
    pieces, best = sorted(pieces, reverse=True), len(pieces)

    def go(i, left):
        nonlocal best
        if len(left) >= best:
            return
        if i == len(pieces):
            best = len(left)
            return
        for r in {x for x in left if x >= pieces[i]}:
            j = left.index(r)
            go(i + 1, [*left[:j], r - pieces[i], *left[j + 1 :]])
        go(i + 1, [*left, room - pieces[i]])

    go(0, [])
    return best


@pytest.mark.parametrize("seed", range(40))
def test_waste_bound_and_search_against_the_optimum(seed):
    r = np.random.Generator(np.random.PCG64(seed))
    room = int(r.integers(8, 30))
    pieces = r.integers(1, room + 1, int(r.integers(1, 10))).tolist()
    counts = np.bincount(pieces, minlength=room + 1)
    least, best = packing.waste_bound(counts, room), optimum(pieces, room)
    assert -(-sum(pieces) // room) <= least <= best
    assert sum(t for _, t in packing.complete_bins(counts, room)) == best


def test_waste_bound_ends_the_search_where_volume_cannot(monkeypatch):
    """Long pieces leave 900 each and the pieces of half the room do not fit there: 1,000 sequences and 500 for the pairs, where volume says 1,061."""
    counts = np.bincount([1148] * 1000 + [1024] * 1000 + [1], minlength=2049)
    assert packing.waste_bound(counts, 2048) == 1500 and -(-2_172_001 // 2048) == 1061
    monkeypatch.setattr(packing, "fillings", lambda *_: pytest.fail("nothing to search for"))
    assert sum(t for _, t in packing.complete_bins(counts, 2048)) == 1500
