"""The thirteen relations of two intervals with distinct end points, as codes 0..12."""

from __future__ import annotations

from functools import cache
from itertools import combinations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Relation symbols in code order (before, meets, overlaps, starts, during, finishes, equals, and inverses).
SYMBOLS = ("b", "m", "o", "s", "d", "f", "e", "fi", "di", "si", "oi", "mi", "bi")
CODE = {s: k for k, s in enumerate(SYMBOLS)}
INVERSE = tuple(CODE[{"e": "e"}.get(s) or (s[:-1] if s.endswith("i") else s + "i")] for s in SYMBOLS)


def classify(a0: int, a1: int, b0: int, b1: int) -> int:
    """Code of the relation of interval a to interval b."""
    sign = lambda x, y: (x > y) - (x < y)
    return _BY_SIGNS[sign(a0, b0), sign(a1, b1), sign(a1, b0), sign(a0, b1)]


def _by_signs() -> dict[tuple[int, int, int, int], int]:
    """Signs of the four end-point comparisons -> code; each relation by one witness against [2, 5]."""
    witness = {"b": (0, 1), "m": (0, 2), "o": (0, 3), "s": (2, 3), "d": (3, 4), "f": (3, 5), "e": (2, 5), "fi": (0, 5), "di": (0, 7), "si": (2, 7), "oi": (3, 7), "mi": (5, 7), "bi": (6, 7)}
    sign = lambda x, y: (x > y) - (x < y)
    return {(sign(a0, 2), sign(a1, 5), sign(a1, 2), sign(a0, 5)): CODE[s] for s, (a0, a1) in witness.items()}


_BY_SIGNS = _by_signs()


def relation(a0: Column, a1: Column, b0: Column, b1: Column) -> Column:
    """Code of the relation of [a0, a1] to [b0, b1]; null if an end is null."""
    c = lambda s: F.lit(CODE[s])
    return (
        F.when(a1 < b0, c("b"))
        .when(a1 == b0, c("m"))
        .when(a0 > b1, c("bi"))
        .when(a0 == b1, c("mi"))
        .when(a0 == b0, F.when(a1 < b1, c("s")).when(a1 > b1, c("si")).when(a1 == b1, c("e")))
        .when(a1 == b1, F.when(a0 > b0, c("f")).otherwise(c("fi")))
        .when(a0 < b0, F.when(a1 > b1, c("di")).when(a1 < b1, c("o")))
        .when(a0 > b0, F.when(a1 < b1, c("d")).when(a1 > b1, c("oi")))
        .cast("int")
    )


def inverse(code: Column) -> Column:
    return F.element_at(F.array(*[F.lit(k) for k in INVERSE]), code + 1)


def symbol(code: Column) -> Column:
    return F.element_at(F.array(*[F.lit(s) for s in SYMBOLS]), code + 1)


@cache
def _compositions() -> dict[tuple[int, int], frozenset[int]]:
    """All results of two chained relations, by enumeration of intervals over six points (enough for three intervals)."""
    spans = list(combinations(range(6), 2))
    out: dict[tuple[int, int], set[int]] = {}
    for a in spans:
        for b in spans:
            first = classify(*a, *b)
            for c in spans:
                out.setdefault((first, classify(*b, *c)), set()).add(classify(*a, *c))
    return {k: frozenset(v) for k, v in out.items()}


def compose(first: int, second: int) -> frozenset[int]:
    """Codes that a to c can have when a to b is first and b to c is second."""
    return _compositions()[first, second]
