"""For/return loops: one record per node that a path binds, with fields from relative paths."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans import grammar as G
from ..plans.engine import Engine
from .axes import together


class Each:
    """Records over the nodes of a path; `at` names a column for their index in document order."""

    def __init__(self, engine: Engine, path: str, at: str | None = None):
        self.engine = engine
        bound = engine.paths(G.optimize(G.parse(path)), engine.roots(), at_root=True).dropDuplicates(["doc_id", "node_id"])
        self.bound = bound.select(*engine.nodes.columns).persist()  # bound once, read by every field
        self.rows = self.bound.select("doc_id", "node_id")
        if at:
            self.rows = self.rows.withColumn(at, F.row_number().over(Window.partitionBy("doc_id").orderBy("node_id")))

    def field(self, name: str, path: str, many: bool = False) -> "Each":
        """String value of what a relative path finds first in document order (null if nothing), or all of it as an array."""
        tree = G.optimize(G.parse(path))
        found = self.engine.with_strings(self.engine.reaching(tree, self.bound), tree) if tree.steps else self.bound.select("doc_id", "node_id", F.col("node_id").alias("t_node_id"), F.element_at("attrs", tree.attribute).alias("s"))
        value = F.transform(F.sort_array(F.collect_list(F.struct("t_node_id", "s"))), lambda x: x["s"]) if many else F.min_by("s", "t_node_id")
        self.rows = together(self.rows, found.groupBy("doc_id", "node_id").agg(value.alias(name)), ["doc_id", "node_id"], "left")
        return self

    def nested(self, name: str, other: "Each") -> "Each":
        """All records of another loop over the same document, as an array of structs."""
        inner = other.rows.groupBy("doc_id").agg(F.sort_array(F.collect_list(F.struct(*[c for c in other.rows.columns if c != "doc_id"]))).alias(name))
        self.rows = together(self.rows, inner, "doc_id", "left")
        return self

    def records(self) -> DataFrame:
        return self.rows
