"""Relations of boxes: 169 rectangle relations, the nine tiles around a box, topology, and the mapping of axis names.

Boxes are pixels with y down. The vertical relation is taken with y up, so that
"after" means "above". A relation is read as: where the first box (the result)
stands to the second one (the context).
"""

from __future__ import annotations

from collections.abc import Iterable
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import intervals

#: The nine tiles in canonical order.
TILES = ("B", "N", "NE", "E", "SE", "S", "SW", "W", "NW")
TOPOLOGY = ("CD", "CR", "EQ")
UNIVERSAL = "U"
#: Which thirds of an axis (low, centre, high) each interval relation occupies.
_CLASSES = {
    "b": "L", "m": "L", "o": "LC", "fi": "LC", "s": "C", "d": "C", "f": "C", "e": "C", "di": "LCH", "si": "CH", "oi": "CH", "mi": "H", "bi": "H",
}
_PLACE = {"LH": "NW", "CH": "N", "HH": "NE", "LC": "W", "CC": "B", "HC": "E", "LL": "SW", "CL": "S", "HL": "SE"}  # x third, y third (up)


def _name(x_class: str, y_class: str) -> str:
    """Tiles occupied for the classes of both axes, joined in canonical order."""
    own = {_PLACE[x + y] for x in x_class for y in y_class}
    return ":".join(t for t in TILES if t in own)


CLASS_NAMES = ("L", "LC", "C", "LCH", "CH", "H")
BASIC = {_name(x, y): (x, y) for x in CLASS_NAMES for y in CLASS_NAMES}


def canonical(name: str) -> str:
    """Canonical spelling of a basic tile relation; ValueError if the tiles are none of the 36."""
    own = set(name.split(":"))
    if not own <= set(TILES):
        raise ValueError(f"unknown tile in {name!r}")
    found = ":".join(t for t in TILES if t in own)
    if found not in BASIC:
        raise ValueError(f"{name!r} is none of the 36 basic tile relations")
    return found


def code(x: int, y: int) -> int:
    return 13 * x + y


def mu(name: str) -> frozenset[int]:
    """Rectangle relations (13 * x + y) that an axis name stands for; unions are joined by a bar."""
    if "|" in name:
        return frozenset().union(*map(mu, name.split("|")))
    i = intervals.CODE
    if name == UNIVERSAL:
        return frozenset(range(169))
    if name == "EQ":
        return frozenset({code(i["e"], i["e"])})
    if name in ("CD", "CR"):
        inside = [i[s] for s in (("s", "d", "f", "e") if name == "CD" else ("si", "di", "fi", "e"))]
        return frozenset(code(x, y) for x in inside for y in inside) - mu("EQ")
    xc, yc = BASIC[canonical(name)]
    return frozenset(code(i[x], i[y]) for x, cx in _CLASSES.items() if cx == xc for y, cy in _CLASSES.items() if cy == yc)


def inverse_code(c: int) -> int:
    return code(intervals.INVERSE[c // 13], intervals.INVERSE[c % 13])


def mu_inverse(name: str) -> frozenset[int]:
    return frozenset(map(inverse_code, mu(name)))


def tile_name(c: int) -> str:
    s = intervals.SYMBOLS
    return _name(_CLASSES[s[c // 13]], _CLASSES[s[c % 13]])


def mapping_table(spark: SparkSession) -> DataFrame:
    """The 169 rectangle relations with their tile relation and topology."""
    rows = []
    for c in range(169):
        topo = next((t for t in TOPOLOGY if c in mu(t)), None)
        rows.append((c, intervals.SYMBOLS[c // 13], intervals.SYMBOLS[c % 13], tile_name(c), topo, inverse_code(c)))
    return spark.createDataFrame(rows, "code int, x string, y string, tile string, topology string, inverse int")


def box(prefix: str) -> tuple[Column, Column, Column, Column]:
    """x0, x1, y0, y1 under a column prefix."""
    return tuple(F.col(f"{prefix}{c}") for c in ("x0", "x1", "y0", "y1"))


def relation(w: str, u: str) -> Column:
    """Rectangle relation code of box w to box u (column prefixes)."""
    wx0, wx1, wy0, wy1 = box(w)
    ux0, ux1, uy0, uy1 = box(u)
    return intervals.relation(wx0, wx1, ux0, ux1) * 13 + intervals.relation(-wy1, -wy0, -uy1, -uy0)


def _axis_class(kind: str, w0, w1, u0, u1) -> Column:
    return {
        "L": w1 <= u0,
        "LC": (w0 < u0) & (w1 > u0) & (w1 <= u1),
        "C": (w0 >= u0) & (w1 <= u1),
        "LCH": (w0 < u0) & (w1 > u1),
        "CH": (w0 >= u0) & (w0 < u1) & (w1 > u1),
        "H": w0 >= u1,
    }[kind]


def _classes_of(w0, w1, u0, u1) -> Column:
    out = F.when(_axis_class("L", w0, w1, u0, u1), "L")
    for kind in CLASS_NAMES[1:]:
        out = out.when(_axis_class(kind, w0, w1, u0, u1), kind)
    return out


def occupied(w: str, u: str) -> Column:
    """Canonical name of the tiles that box w occupies around box u."""
    wx0, wx1, wy0, wy1 = box(w)
    ux0, ux1, uy0, uy1 = box(u)
    x, y = _classes_of(wx0, wx1, ux0, ux1), _classes_of(-wy1, -wy0, -uy1, -uy0)
    names = F.create_map(*[F.lit(v) for name, (a, b) in BASIC.items() for v in (f"{a}/{b}", name)])
    return F.element_at(names, F.concat_ws("/", x, y))


def stands(name: str, w: str, u: str) -> Column:
    """Whether box w stands in the named relation to box u: a handful of comparisons, false or null for missing boxes."""
    wx0, wx1, wy0, wy1 = box(w)
    ux0, ux1, uy0, uy1 = box(u)
    if name == UNIVERSAL:
        return wx0.isNotNull() & ux0.isNotNull()
    if name == "EQ":
        return (wx0 == ux0) & (wx1 == ux1) & (wy0 == uy0) & (wy1 == uy1)
    if name in ("CD", "CR"):
        inner, outer = ((wx0, wx1, wy0, wy1), (ux0, ux1, uy0, uy1)) if name == "CD" else ((ux0, ux1, uy0, uy1), (wx0, wx1, wy0, wy1))
        within = (inner[0] >= outer[0]) & (inner[1] <= outer[1]) & (inner[2] >= outer[2]) & (inner[3] <= outer[3])
        return within & ~stands("EQ", w, u)
    if "|" in name:
        return reduce(lambda a, b: a | b, (stands(n, w, u) for n in name.split("|")))
    xc, yc = BASIC[canonical(name)]
    return _axis_class(xc, wx0, wx1, ux0, ux1) & _axis_class(yc, -wy1, -wy0, -uy1, -uy0)


def in_relations(codes: Iterable[int], w: str, u: str) -> Column:
    """Whether the rectangle relation is one of a set: the general form, used for inverses."""
    return relation(w, u).isin(sorted(codes))
