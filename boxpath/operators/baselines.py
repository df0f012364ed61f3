"""What the path language is compared with: DOM paths (also by the built-in XPath over markup), runs of similar siblings, paths
induced from samples, productions of a visual grammar, and an algebra over stored relations."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans import grammar as G
from ..plans.engine import Engine
from ..functions import boxes
from .axes import contexts, pairs, together


def dom(engine: Engine, path: str) -> DataFrame:
    """A path over tree axes alone; spatial axes are refused."""
    for t in G.walk(G.parse(path)):
        if isinstance(t, G.Step) and t.axis not in G.TREE_AXES:
            raise G.PathError(f"{t.axis} is no tree axis")
    return engine.query(path)


def sibling_runs(nodes: DataFrame, min_run: int = 2) -> DataFrame:
    """(doc_id, parent, first, length) of runs of consecutive siblings whose subtrees have the same labels in the same order."""
    element = nodes.where("kind <> 'root'").select("doc_id", "node_id", "post", "parent", "sib_pos")
    below = nodes.select("doc_id", F.col("node_id").alias("d"), F.col("post").alias("d_post"), "label")
    inside = element.join(below, "doc_id").where("d >= node_id and d_post <= post")
    signs = inside.groupBy("doc_id", "node_id", "parent", "sib_pos").agg(F.array_join(F.transform(F.sort_array(F.collect_list(F.struct("d", "label"))), lambda x: x["label"]), "/").alias("sign"))
    w = Window.partitionBy("doc_id", "parent").orderBy("sib_pos")
    marked = signs.withColumn("new", F.coalesce((F.lag("sign").over(w) != F.col("sign")).cast("int"), F.lit(1)))
    run = marked.withColumn("run", F.sum("new").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return run.groupBy("doc_id", "parent", "run").agg(F.min("node_id").alias("first"), F.count("*").alias("length")).where(F.col("length") >= min_run).drop("run")


def label_paths(nodes: DataFrame) -> DataFrame:
    """(doc_id, node_id, path): labels with sibling positions from the root to every node."""
    up = nodes.select("doc_id", F.col("node_id").alias("a"), F.col("post").alias("a_post"), "level", "label", "sib_pos", "kind").where("kind <> 'root'")
    own = nodes.where("kind <> 'root'").select("doc_id", "node_id", "post")
    joined = own.join(up, "doc_id").where("a <= node_id and a_post >= post")
    step = F.struct("level", F.col("label").alias("label"), F.col("sib_pos").alias("sib_pos"))
    return joined.groupBy("doc_id", "node_id").agg(F.sort_array(F.collect_list(step)).alias("path"))


def induce(nodes: DataFrame, samples: DataFrame) -> DataFrame:
    """(doc_id, path): for each document the tag path that its sample nodes (doc_id, node_id) share, without positions where they differ.

    Null where the samples' labels differ or their depths do.
    """
    paths = label_paths(nodes).join(samples, ["doc_id", "node_id"])
    steps = paths.select("doc_id", "node_id", F.posexplode("path").alias("depth", "s"), F.size("path").alias("n"))
    by = steps.groupBy("doc_id", "depth").agg(F.count_distinct("s.label").alias("labels"), F.count_distinct("n").alias("lengths"), F.min("s.label").alias("label"))
    step = F.struct("depth", F.when((F.col("labels") == 1) & (F.col("lengths") == 1), F.col("label")).alias("label"))
    whole = by.groupBy("doc_id").agg(F.sort_array(F.collect_list(step)).alias("p"))
    names = F.transform("p", lambda x: x["label"])
    return whole.select("doc_id", F.when(~F.exists(names, lambda x: x.isNull()), F.concat(F.lit("/"), F.array_join(names, "/"))).alias("path"))


def production(nodes: DataFrame, first: str, relation: str, second: str) -> DataFrame:
    """A two-dimensional grammar's production of two parts: (doc_id, first node, second node) with second in relation to first."""
    return pairs(contexts(nodes.where(F.col("label") == first)), nodes.where(F.col("label") == second), relation).select("doc_id", F.col("c_node_id").alias("first"), F.col("node_id").alias("second"))


def relation_pairs(nodes: DataFrame, most: int) -> DataFrame:
    """(doc_id, node_id, c_node_id, code): every pair of drawn nodes with its relation, for documents of at most `most` drawn nodes.

    What a presentation database stores. It grows with the square of a document, hence the bound on what is stored.
    """
    drawn = nodes.where("visible")
    few = drawn.groupBy("doc_id").agg(F.count("*").alias("m")).where(F.col("m") <= most).select("doc_id")
    drawn = together(drawn, few, "doc_id", "left_semi")
    return pairs(contexts(drawn), drawn, "U").select("doc_id", "node_id", "c_node_id", boxes.relation("", "c_").alias("code"))


class Algebra:
    """Selections, projections and joins over stored relations: the form of a presentation algebra."""

    def __init__(self, stored: DataFrame, nodes: DataFrame):
        self.stored, self.nodes = stored, nodes

    def select(self, label: str) -> DataFrame:
        return self.nodes.where(F.col("label") == label).select("doc_id", "node_id")

    def join(self, left: DataFrame, relation: str, right: DataFrame) -> DataFrame:
        """(doc_id, first, second): second of right stands in a relation (an axis name) to first of left."""
        held = self.stored.where(F.col("code").isin(sorted(boxes.mu(relation))))
        first = left.select("doc_id", F.col("node_id").alias("c_node_id"))
        return together(together(held, first, ["doc_id", "c_node_id"]), right, ["doc_id", "node_id"]).select("doc_id", F.col("c_node_id").alias("first"), F.col("node_id").alias("second"))

    @staticmethod
    def project(pairs_: DataFrame, side: str) -> DataFrame:
        return pairs_.select("doc_id", F.col(side).alias("node_id")).distinct()


def markup(nodes: DataFrame) -> DataFrame:
    """(doc_id, xml): elements and texts of a node table as well-formed markup, one string a document; no attribute but id."""
    clean = lambda c: F.replace(F.replace(F.coalesce(c, F.lit("")), F.lit("&"), F.lit("&amp;")), F.lit("<"), F.lit("&lt;"))
    ident = F.element_at("attrs", "id")
    opening = F.when(F.col("kind") == "text", clean(F.col("text"))).otherwise(F.concat(F.lit("<"), F.col("label"), F.when(ident.isNotNull(), F.concat(F.lit(' id="'), clean(ident), F.lit('"'))).otherwise(""), F.lit(">")))
    first = nodes.select("doc_id", F.struct(F.col("node_id").alias("a"), F.lit(0).alias("b"), opening.alias("t")).alias("e"), "post", "kind", "label", "level", "node_id")
    # an element closes after the last node below it: at node_id + size below, the innermost first
    last = F.col("post") + F.col("level")  # preorder number of the last node below
    closing = nodes.where("kind in ('element', 'root')").select("doc_id", F.struct(last.alias("a"), (1_000_000 - F.col("level")).alias("b"), F.concat(F.lit("</"), F.col("label"), F.lit(">")).alias("t")).alias("e"))
    parts = first.select("doc_id", "e").unionByName(closing.select("doc_id", F.struct(F.col("e.a").cast("int").alias("a"), F.col("e.b").cast("int").alias("b"), F.col("e.t").alias("t")).alias("e")))
    return parts.groupBy("doc_id").agg(F.array_join(F.transform(F.sort_array(F.collect_list("e")), lambda x: x["t"]), "").alias("xml"))


def builtin(xml: DataFrame, path: str) -> DataFrame:
    """(doc_id, values): what Spark's own XPath finds in markup. It needs well-formed markup and knows tree axes only."""
    return xml.select("doc_id", F.xpath("xml", F.lit(path)).alias("values"))
