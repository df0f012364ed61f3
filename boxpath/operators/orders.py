"""Positions and sizes of the nodes of a step relative to one context node, added only where they are asked for."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .axes import together

#: Leading edge of each side, as an ascending sort key.
_EDGES = {"N": "y0", "S": "-y1", "W": "x0", "E": "-x1"}


def add(rows: DataFrame, asked: Iterable[str], context: list[str], reverse: bool = False, layering: str = "edge") -> DataFrame:
    """rows with a column for every asked function name; rows of one context share the `context` columns.

    Directional positions are layers: nodes with the same leading edge share one ("edge"), or, under "chain", a new
    layer only begins where a node starts beyond the end of all before it. Undrawn nodes have no layer. Nesting
    counts the boxes of the same set that hold a box, plus one (outermost first; for boxes that nest or are apart).
    """
    asked = set(asked)
    order = F.col("node_id").desc() if reverse else F.col("node_id").asc()
    whole = Window.partitionBy(*context)
    if "position" in asked:
        rows = rows.withColumn("position", F.row_number().over(whole.orderBy(order)))
    if "last" in asked:
        rows = rows.withColumn("last", F.count("*").over(whole))
    for side, edge in _EDGES.items():
        if asked & {f"posFrom{side}", f"lastFrom{side}"}:
            if layering == "edge":
                drawn = F.when(F.col("x0").isNotNull(), F.dense_rank().over(whole.orderBy(F.expr(edge).asc_nulls_last())))
            else:
                end = {"N": "y1", "S": "-y0", "W": "x1", "E": "-x0"}[side]
                by = whole.orderBy(F.expr(edge).asc_nulls_last(), "node_id")
                reach = F.max(F.expr(end)).over(by.rowsBetween(Window.unboundedPreceding, -1))
                rows = rows.withColumn("_new", F.when(F.col("x0").isNotNull(), F.when(reach.isNull() | (F.expr(edge) >= reach), 1).otherwise(0)))
                drawn = F.when(F.col("x0").isNotNull(), F.sum("_new").over(by.rowsBetween(Window.unboundedPreceding, 0)))
            rows = rows.withColumn(f"posFrom{side}", drawn)
            if f"lastFrom{side}" in asked:
                rows = rows.withColumn(f"lastFrom{side}", F.max(f"posFrom{side}").over(whole))
            rows = rows.drop("_new")
    if "posSpatialNesting" in asked:
        outer = rows.select(*context, *[F.col(c).alias(f"o_{c}") for c in ("node_id", "x0", "x1", "y0", "y1")]).where("o_x0 is not null")
        holds = F.expr("o_x0 <= x0 and o_x1 >= x1 and o_y0 <= y0 and o_y1 >= y1 and not (o_x0 = x0 and o_x1 = x1 and o_y0 = y0 and o_y1 = y1)")
        depth = together(rows, outer, context).where(holds).groupBy(*context, "node_id").agg(F.count("*").alias("_depth"))
        rows = together(rows, depth, [*context, "node_id"], "left").withColumn("posSpatialNesting", F.when(F.col("x0").isNotNull(), F.coalesce("_depth", F.lit(0)) + 1)).drop("_depth")
    return rows
