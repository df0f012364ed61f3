"""Values and functions of the path language as Columns: doubles with NaN and infinities, strings, Booleans."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

MIRROR = {"=": "=", "!=": "!=", "<": ">", "<=": ">=", ">": "<", ">=": "<="}
def _nan() -> Column:
    return F.lit(float("nan"))


BLANKS = r"[ \t\r\n]+"


def number(v: Column, kind: str) -> Column:
    if kind == "number":
        return v.cast("double")
    if kind == "boolean":
        return v.cast("int").cast("double")
    s = F.regexp_replace(F.regexp_replace(v, rf"^{BLANKS}", ""), rf"{BLANKS}$", "")
    return F.when(s.rlike(r"^-?(\d+(\.\d*)?|\.\d+)$"), s.try_cast("double")).otherwise(_nan())


def string(v: Column, kind: str) -> Column:
    if kind == "string":
        return v
    if kind == "boolean":
        return F.when(v, "true").otherwise("false")
    plain = F.when(F.abs(v) < 1e15, v.cast("string").try_cast("decimal(38,22)")).otherwise(None).cast("string")  # the shortest digits, without exponent
    plain = F.regexp_replace(F.regexp_replace(plain, r"(\.\d*?)0+$", "$1"), r"\.$", "")
    large = v.cast("string").try_cast("decimal(38,0)").cast("string")
    out = F.when((v == F.rint(v)) & (F.abs(v) >= 1e15), large).otherwise(plain)
    return F.when(F.isnan(v), "NaN").when(v == float("inf"), "Infinity").when(v == float("-inf"), "-Infinity").when(v == 0, "0").otherwise(F.coalesce(out, v.cast("string")))


def boolean(v: Column, kind: str) -> Column:
    if kind in ("boolean", "nodes"):
        return v
    return (v != "") if kind == "string" else (v != 0) & ~F.isnan(v)


def compare(op: str, a: Column, b: Column, kind: str) -> Column:
    out = {"=": a == b, "!=": a != b, "<": a < b, "<=": a <= b, ">": a > b, ">=": a >= b}[op]
    if kind != "number":
        return out
    odd = F.isnan(a) | F.isnan(b)  # Spark orders NaN; the language does not
    return (odd | out) if op == "!=" else (~odd & out)


def _divide(a: Column, b: Column) -> Column:
    by_zero = F.when((a == 0) | F.isnan(a), _nan()).when(a > 0, float("inf")).otherwise(float("-inf"))
    return F.when(b == 0, by_zero).otherwise(F.try_divide(a, b))


def _modulo(a: Column, b: Column) -> Column:
    """The remainder of division towards zero; nothing goes into an infinite divisor."""
    return F.when((b == 0) | F.isnan(b) | F.isnan(a) | (F.abs(a) == float("inf")), _nan()).otherwise(F.try_mod(a, b))


ARITHMETIC = {"+": lambda a, b: a + b, "-": lambda a, b: a - b, "*": lambda a, b: a * b, "div": _divide, "mod": _modulo}


def _to_whole(f):
    """floor and its kin give whole numbers of another type; NaN, infinities and what is whole by its size stay."""
    return lambda v: F.when(F.isnan(v) | (F.abs(v) >= float(1 << 53)), v).otherwise(f(v).cast("double"))


rounded = _to_whole(lambda v: F.floor(v + 0.5))


def _substring(s: Column, start: Column, length: Column | None = None) -> Column:
    """Characters at positions p with p >= round(start) and, if given, p < round(start) + round(length)."""
    first = rounded(start)
    end = F.lit(float("inf")) if length is None else first + rounded(length)
    size = F.char_length(s).cast("double")
    low, high = F.greatest(first, F.lit(1.0)), F.least(end, size + 1)
    ok = ~F.isnan(first) & ~F.isnan(end) & (high > low)
    return F.when(ok, F.substr(s, F.when(ok, low).otherwise(1.0).cast("int"), F.when(ok, high - low).otherwise(0.0).cast("int"))).otherwise("")


def _before(s: Column, t: Column) -> Column:
    at = F.position(t, s)
    return F.when(at > 0, F.substr(s, F.lit(1), at - 1)).otherwise("")


def _after(s: Column, t: Column) -> Column:
    at = F.position(t, s)
    return F.when(at > 0, F.substr(s, at + F.char_length(t))).otherwise("")


ARGUMENTS = {"substring": ("string", "number", "number"), "floor": ("number",), "ceiling": ("number",), "round": ("number",)}
LIBRARY = {
    "concat": lambda *v: F.concat(*v),
    "starts-with": F.startswith,
    "contains": F.contains,
    "substring-before": _before,
    "substring-after": _after,
    "substring": _substring,
    "string-length": lambda v: F.char_length(v).cast("double"),
    "normalize-space": lambda v: F.trim(F.regexp_replace(v, BLANKS, " ")),
    "translate": lambda s, a, b: _translate(s, a, b),
    "floor": _to_whole(F.floor),
    "ceiling": _to_whole(F.ceil),
    "round": rounded,
}


def _translate(s: Column, a: Column, b: Column) -> Column:
    """Each character of s that stands in a becomes the one at the same place in b, or goes; its first place in a counts."""
    place = lambda c: F.position(c, a)
    change = lambda c: F.when(place(c) == 0, c).when(place(c) <= F.char_length(b), F.substr(b, place(c), F.lit(1))).otherwise("")
    return F.array_join(F.transform(F.split(s, ""), change), "")
