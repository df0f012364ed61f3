"""Axes between nodes of one document: tree axes by preorder and postorder numbers, spatial axes by box comparisons."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import boxes
from ..plans.grammar import TREE_AXES

#: What a context node has to bring along, under the prefix c_.
CONTEXT = ("node_id", "post", "parent", "sib_pos", "x0", "x1", "y0", "y1")
TREE = ("post", "parent", "sib_pos")
BOX = ("x0", "x1", "y0", "y1")


def condition(axis: str, w: str = "", u: str = "c_") -> Column:
    """Whether a node (columns under prefix w) is in the axis of a context node (prefix u) of the same document."""
    pre, post, up = F.col(f"{w}node_id"), F.col(f"{w}post"), F.col(f"{w}parent")
    c_pre, c_post, c_up = F.col(f"{u}node_id"), F.col(f"{u}post"), F.col(f"{u}parent")
    below, above = (pre > c_pre) & (post < c_post), (pre < c_pre) & (post > c_post)
    beside = up == c_up
    place, c_place = F.col(f"{w}sib_pos"), F.col(f"{u}sib_pos")
    tree = {
        "self": pre == c_pre,
        "child": up == c_pre,
        "parent": pre == c_up,
        "descendant": below,
        "descendant-or-self": (pre >= c_pre) & (post <= c_post),
        "ancestor": above,
        "ancestor-or-self": (pre <= c_pre) & (post >= c_post),
        "following": (pre > c_pre) & (post > c_post),
        "preceding": (pre < c_pre) & (post < c_post),
        "following-sibling": beside & (place > c_place),
        "preceding-sibling": beside & (place < c_place),
    }
    return tree[axis] if axis in tree else boxes.stands(axis, w, u)


def contexts(nodes: DataFrame, origin: bool = False) -> DataFrame:
    """Node rows as context rows: doc_id, c_ columns, and origin (the node a relative path started from) if asked for."""
    columns = ["doc_id", *[F.col(c).alias(f"c_{c}") for c in CONTEXT]]
    return nodes.select(*columns, *(["origin"] if origin else []))


def together(left: DataFrame, right: DataFrame, on, how: str = "inner") -> DataFrame:
    """A join of rows of one document. Tables of nodes grow with the data, so neither side is ever broadcast."""
    return left.join(right.hint("merge"), on, how)


def pairs(context: DataFrame, candidates: DataFrame, axis: str) -> DataFrame:
    """Context rows joined with the candidate nodes in their axis. Spatial axes relate drawn nodes only: missing boxes join nothing."""
    if axis not in TREE_AXES:
        candidates = candidates.where("visible")
        context = context.where("c_x0 is not null")
    return together(context, candidates, ["doc_id"]).where(condition(axis))


def having(rows: DataFrame, candidates: DataFrame, axis: str, some: bool = True) -> DataFrame:
    """rows with some (or no) candidate in their axis: one semi- or anti-join, no pairs are made."""
    if axis not in TREE_AXES:
        candidates = candidates.where("visible")
    names = [*dict.fromkeys(["node_id", *TREE, *BOX])]
    other = candidates.select(F.col("doc_id").alias("w_doc_id"), *[F.col(c).alias(f"w_{c}") for c in names])
    return together(rows, other, (F.col("doc_id") == F.col("w_doc_id")) & condition(axis, "w_", ""), "left_semi" if some else "left_anti")


def image(nodes: DataFrame, candidates: DataFrame, axis: str) -> DataFrame:
    """(doc_id, node_id): the union of the axis images of a set of nodes."""
    return pairs(contexts(nodes), candidates, axis).select("doc_id", "node_id").dropDuplicates(["doc_id", "node_id"])


def inverse_pairs(context: DataFrame, candidates: DataFrame, axis: str) -> DataFrame:
    """Pairs of the inverse of a spatial axis, by the inverted rectangle relations."""
    return together(context.where("c_x0 is not null"), candidates.where("visible"), "doc_id").where(boxes.in_relations(boxes.mu_inverse(axis), "", "c_"))
