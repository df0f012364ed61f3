from itertools import combinations

import pytest

from boxpath.functions import boxes, intervals
from boxpath.queries import _GRID

SPANS = list(combinations(range(7), 2))


def test_thirteen_relations_are_exhaustive_and_invert():
    seen = {intervals.classify(*a, *b) for a in SPANS for b in SPANS}
    assert seen == set(range(13))
    for a in SPANS:
        for b in SPANS:
            assert intervals.INVERSE[intervals.classify(*a, *b)] == intervals.classify(*b, *a)
    assert all(intervals.INVERSE[intervals.INVERSE[k]] == k for k in range(13))


def test_composition_holds_on_a_larger_range():
    e = intervals.CODE
    assert intervals.compose(e["b"], e["b"]) == {e["b"]}
    assert intervals.compose(e["e"], e["o"]) == {e["o"]}
    for a, b, c in [((0, 3), (2, 6), (1, 4)), ((1, 2), (2, 5), (0, 6))]:
        assert intervals.classify(*a, *c) in intervals.compose(intervals.classify(*a, *b), intervals.classify(*b, *c))


def test_36_tile_relations_partition_the_169():
    parts = [boxes.mu(n) for n in boxes.BASIC]
    assert len(parts) == 36 and sum(map(len, parts)) == 169 and frozenset().union(*parts) == boxes.mu("U")
    assert set(boxes.BASIC) == {n for row in _GRID.values() for n in row.split()}


def test_topology():
    assert len(boxes.mu("CD")) == 15 and boxes.mu("B") == boxes.mu("CD") | boxes.mu("EQ")
    assert boxes.mu_inverse("CD") == boxes.mu("CR")
    assert not any(boxes.mu("CR") == boxes.mu(n) for n in boxes.BASIC)
    back = {boxes.tile_name(c) for c in boxes.mu_inverse("W")}
    assert back == {"E", "NE:E", "E:SE", "NE:E:SE"}


def test_names():
    assert boxes.canonical("NE:N") == "N:NE"
    with pytest.raises(ValueError):
        boxes.canonical("N:S:E")
