"""Hand fixtures and invariants of the decisions over a directory."""

from __future__ import annotations

from collections import Counter

from hypothesis import given
from hypothesis import strategies as st

from ballast.operators import assign, combine, placement

SIZES = dict(enumerate([7, 5, 4, 3, 3, 2]))
HELD = {0: (4, 2, 1), 1: (1, 3, 1), 2: (2, 1, 1), 3: (0, 0, 3), 4: (1, 1, 1), 5: (2, 0, 0)}
HELD = {b: {n: float(x) for n, x in enumerate(xs) if x} for b, xs in HELD.items()}


def loads(sizes, dest, nodes):
    out = [0.0] * nodes
    for b, s in sizes.items():
        out[dest[b]] += s
    return out


def test_largest_first_and_deals():
    assert assign.largest_first(SIZES, 3) == {0: 0, 1: 1, 2: 2, 3: 2, 4: 1, 5: 0}
    assert loads(SIZES, assign.sorted_deal(SIZES, 3), 3) == [10, 8, 6]
    assert loads(SIZES, assign.sorted_deal(SIZES, 3, snake=True), 3) == [9, 8, 7]


def test_retain_and_relocate():
    home = {0: 0, 1: 0, 2: 0, 3: 1, 4: 1, 5: 2}
    kept, excess = assign.retain(SIZES, home, 3)
    assert excess == {1, 2}
    dest, _ = assign.relocate(SIZES, home, 3)
    assert loads(SIZES, dest, 3) == [7, 10, 7]
    assert (dest[1], dest[2]) == (2, 1)


def test_prefer_local():
    dest, left = assign.prefer_local(SIZES, HELD, 3)
    assert loads(SIZES, dest, 3) == [9, 8, 7] and left == {5}
    assert sum(SIZES[b] - HELD[b].get(n, 0) for b, n in dest.items()) == 10
    dest, left = assign.prefer_local(SIZES, HELD, 3, "accept_then_close")
    assert loads(SIZES, dest, 3) == [11, 7, 6] and left == {5}
    assert sum(SIZES[b] - HELD[b].get(n, 0) for b, n in dest.items()) == 11


def test_combine():
    sizes = dict(enumerate([5, 4, 3, 2, 2]))
    ffd = combine.first_fit_decreasing(sizes, 6)
    assert [sorted(sizes[b] for b in u) for u in ffd] == [[5], [2, 4], [2, 3]]
    assert len(combine.sequential(sizes, 6, [0, 1, 2, 3, 4])) == 4


@given(st.lists(st.integers(0, 50), min_size=1, max_size=40), st.integers(1, 7), st.data())
def test_bounds(sizes, nodes, data):
    sizes = {b: float(s) for b, s in enumerate(sizes)}
    mean, biggest = sum(sizes.values()) / nodes, max(sizes.values())
    held = {b: {n: s / nodes for n in range(nodes)} for b, s in sizes.items()}
    home = {b: data.draw(st.integers(0, nodes - 1)) for b in sizes}
    for dest in (assign.largest_first(sizes, nodes), assign.prefer_local(sizes, held, nodes)[0], assign.relocate(sizes, home, nodes)[0]):
        assert set(dest) == set(sizes) and all(0 <= n < nodes for n in dest.values())
        peak = max(loads(sizes, dest, nodes))
        assert max(mean, biggest) - 1e-9 <= peak <= mean + biggest + 1e-9
    kept, excess = assign.retain(sizes, home, nodes)
    assert kept | excess == set(sizes) and not kept & excess
    for n in range(nodes):
        mine = [b for b in kept if home[b] == n]
        whole = sum(sizes[b] for b in sizes if home[b] == n)
        assert sum(sizes[b] for b in mine) <= max(mean, 0) + 1e-9 or whole <= mean + 1e-9


@given(st.dictionaries(st.integers(0, 30), st.integers(1, 20), min_size=1), st.integers(1, 25))
def test_packing_holds_memory(sizes, memory):
    for units in (combine.first_fit_decreasing(sizes, memory), combine.sequential(sizes, memory)):
        assert Counter(b for u in units for b in u) == Counter(sizes.keys())
        assert all(len(u) == 1 or sum(sizes[b] for b in u) <= memory for u in units)


def test_hot_map_share():
    home = placement.static_homes(1024, 64, "hot", 0.8)
    assert Counter(home.values())[0] == 75
