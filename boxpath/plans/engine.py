"""Path queries as DataFrame plans.

A step is one join on doc_id with the axis as join condition. Predicates that
ask for positions work on pairs (context node, node) with windows partitioned
by document and context node; all others work on the node set. Every
subexpression is evaluated once for all nodes it is asked about: paths inside
predicates become semi- or anti-joins, or columns joined to their node.

All joins and windows are local to a document. On a node table dealt by doc_id (`local`) no step shuffles, as long as
Spark lets a partitioning by doc_id stand for one by more columns; the engine turns that setting of the session on.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import xpath as X
from ..operators import axes, orders, sweeps
from . import grammar as G


@dataclass(frozen=True)
class Options:
    """Choices where the language leaves room: star also selects text on spatial axes; layers by edge or chain; self left out of EQ and B.

    sweep: plain tests and nearest nodes to the four sides are found by sweeps, for documents of very many nodes.
    """

    star_selects_text: bool = True
    layering: str = "edge"
    exclude_self: bool = False
    sweep: bool = False


STEPS_A_STAGE = 3


def local(nodes: DataFrame) -> DataFrame:
    """nodes dealt by document: the one exchange that queries over them need."""
    spark = nodes.sparkSession
    spark.conf.set("spark.sql.requireAllClusterKeysForCoPartition", "false")
    return nodes.repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), "doc_id")


def _plain_test(tree) -> G.Step | None:
    """The one step of a relative path without predicates; tests joined by "or" that differ in their spatial axis are one step along both."""
    if isinstance(tree, G.Binary) and tree.op == "or":
        a, b = _plain_test(tree.left), _plain_test(tree.right)
        if a and b and a.test == b.test and not {a.axis, b.axis} & set(G.TREE_AXES):
            return G.Step(f"{a.axis}|{b.axis}", a.test)
        return None
    if isinstance(tree, G.Path) and not tree.absolute and not tree.attribute and len(tree.steps) == 1 and not tree.steps[0].predicates:
        return tree.steps[0]
    return None


def _nearest(axis: str):
    """The predicate that keeps the nearest layer of a side; None for other axes."""
    return G.Binary("=", G.Call(f"posFrom{sweeps.FACING[axis]}"), G.Number(1.0)) if axis in sweeps.SIDES else None


class Engine:
    """Queries over one node table (columns of sources.drawn.COLUMNS), best given as local() deals it."""

    def __init__(self, nodes: DataFrame, options: Options = Options()):
        self.nodes, self.options = nodes, options
        self._strings: DataFrame | None = None
        nodes.sparkSession.conf.set("spark.sql.requireAllClusterKeysForCoPartition", "false")

    # ------------------------------------------------------------ entry points

    def query(self, text: str) -> DataFrame:
        """(doc_id, node_id) of the nodes that a path selects, each once."""
        tree = G.optimize(G.parse(text))
        if G.kind_of(tree) != "nodes":
            raise G.PathError("not a path; use value()")
        found = self.paths(tree, self.roots(), at_root=True)
        return found.select("doc_id", "node_id").dropDuplicates(["doc_id", "node_id"])

    def value(self, text: str) -> DataFrame:
        """(doc_id, value) of an expression at the root of every document."""
        tree = G.optimize(G.parse(text))
        rows = self.roots().select("doc_id", *[c for c in self.nodes.columns if c != "doc_id"])
        rows = orders.add(rows, G.needs(tree), ["doc_id", "node_id"], layering=self.options.layering)
        rows, column = self.expression(tree, rows, ["doc_id", "node_id"])
        if G.kind_of(tree) == "nodes":
            rows, column = self.string_of(tree, rows)
        return rows.select("doc_id", column.alias("value"))

    def roots(self) -> DataFrame:
        return self.nodes.where("kind = 'root'").withColumn("origin", F.col("node_id"))

    @staticmethod
    def explain_path(text: str) -> str:
        tree = G.optimize(G.parse(text))
        asked = sorted(set().union(*(G.needs(p) for t in G.walk(tree) if isinstance(t, G.Step) for p in t.predicates)) or ())
        return f"fragment: {G.fragment(tree)}\nsteps: {G.steps(tree)}\npositions: {', '.join(asked) or 'none'}\ntree: {tree}"

    # ------------------------------------------------------------ paths

    def paths(self, tree, start: DataFrame, at_root: bool = False) -> DataFrame:
        """Full rows of the selected nodes, with the origin each was reached from; start has node columns and origin (at_root: it is roots())."""
        if isinstance(tree, G.Union):
            parts = [self.paths(p, start, at_root) for p in tree.paths]
            return reduce(DataFrame.unionByName, parts).dropDuplicates(["doc_id", "origin", "node_id"])
        if isinstance(tree, G.Call) and tree.name == "id":
            wanted = tree.args[0]
            if not isinstance(wanted, G.String):
                raise G.PathError("id() takes a literal")
            hits = self.nodes.where(F.element_at("attrs", "id").isin(wanted.value.split()))
            return axes.together(start.select("doc_id", "origin"), hits, "doc_id")
        steps = tree.steps
        if isinstance(tree, G.Filter):  # positions count in document order over the whole set
            start = self.paths(tree.base, start, at_root).dropDuplicates(["doc_id", "origin", "node_id"])
            for p in tree.predicates:
                start = self.keep(p, start, ["doc_id", "origin"], "self")
            at_root = False
        if tree.absolute and not at_root:
            start = axes.together(start.select("doc_id", "origin"), self.nodes.where("kind = 'root'"), "doc_id")
        elif at_root and steps and steps[0].axis == "descendant" and not any(map(G.positional, steps[0].predicates)):
            start = self.candidates(steps[0]).where("kind <> 'root'").withColumn("origin", F.lit(0))  # every node but the root, whose preorder number is 0
            for p in steps[0].predicates:
                start = self.keep(p, start, ["doc_id", "origin"], "descendant")
            steps = steps[1:]
        for k, step in enumerate(steps):
            if k and k % STEPS_A_STAGE == 0:
                start = local(start)  # the sorts of all steps in one stage would share a task's memory
            start = self.step(step, start)
        if tree.attribute:  # an attribute goes by its element: only elements that have it
            start = start.where(F.map_contains_key("attrs", F.lit(tree.attribute)))
        return start

    def candidates(self, step: G.Step) -> DataFrame:
        kind, label = F.col("kind"), F.col("label")
        spatial = step.axis not in G.TREE_AXES
        if step.test == "node()":
            test = F.lit(True)
        elif step.test in ("text()", "text"):
            test = kind == "text"
        elif step.test == "comment()":
            test = kind == "comment"
        elif step.test == "*":
            test = kind.isin("element", "text") if spatial and self.options.star_selects_text else kind == "element"
        else:
            test = (label == step.test) & (kind == "element")
        return self.nodes.where(test)

    def step(self, step: G.Step, start: DataFrame) -> DataFrame:
        context = axes.contexts(start, origin=True)
        asks = any(G.positional(p) for p in step.predicates)
        if not asks:  # one set for all contexts of an origin
            found = axes.pairs(context, self.candidates(step), step.axis)
            if self.options.exclude_self and step.axis in ("EQ", "B"):
                found = found.where("node_id <> c_node_id")
            rows = found.select(*self.nodes.columns, "origin").dropDuplicates(["doc_id", "origin", "node_id"])
            for p in step.predicates:
                rows = self.keep(p, rows, ["doc_id", "origin"], step.axis)
            return rows
        context = context.dropDuplicates(["doc_id", "c_node_id", "origin"])
        predicates = step.predicates
        if self.options.sweep and self.options.layering == "edge" and predicates[0] == _nearest(step.axis):
            once = context.select("doc_id", *[F.col(f"c_{c}").alias(c) for c in ("node_id", *axes.BOX)]).dropDuplicates(["doc_id", "node_id"])
            found = axes.together(context.select("doc_id", "c_node_id", "origin"), sweeps.nearest(once, self.candidates(step), step.axis), ["doc_id", "c_node_id"])
            rows, predicates = axes.together(found, self.candidates(step), ["doc_id", "node_id"]).select(*self.nodes.columns, "origin", "c_node_id"), predicates[1:]
        else:
            rows = axes.pairs(context, self.candidates(step), step.axis).select(*self.nodes.columns, "origin", "c_node_id")
        if self.options.exclude_self and step.axis in ("EQ", "B"):
            rows = rows.where("node_id <> c_node_id")
        for p in predicates:  # each sees the survivors of the one before
            rows = self.keep(p, rows, ["doc_id", "origin", "c_node_id"], step.axis)
        return rows.select(*self.nodes.columns, "origin").dropDuplicates(["doc_id", "origin", "node_id"])

    # ------------------------------------------------------------ predicates

    def keep(self, p, rows: DataFrame, context: list[str], axis: str) -> DataFrame:
        """rows for which a predicate holds."""
        if isinstance(p, G.Binary) and p.op == "and" and not G.needs(p):
            return self.keep(p.right, self.keep(p.left, rows, context, axis), context, axis)
        inner, how = (p.args[0], "left_anti") if isinstance(p, G.Call) and p.name == "not" else (p, "left_semi")
        if isinstance(inner, G.Path) and inner.attribute and not inner.steps and not inner.absolute:
            has = F.map_contains_key("attrs", F.lit(inner.attribute))
            return rows.where(has if how == "left_semi" else ~has)
        if step := _plain_test(inner):  # no pairs, no duplicates
            if not (self.options.exclude_self and {"EQ", "B"} & set(step.axis.split("|"))):
                swept = self.options.sweep and set(step.axis.split("|")) <= set(sweeps.SIDES)
                return (sweeps if swept else axes).having(rows, self.candidates(step), step.axis, how == "left_semi")
        if G.kind_of(inner) == "nodes":
            return axes.together(rows, self.reaching(inner, rows).select("doc_id", "node_id").distinct(), ["doc_id", "node_id"], how)
        columns = rows.columns
        rows = orders.add(rows, G.needs(p), context, axis in G.REVERSE_AXES, self.options.layering)
        rows, column = self.expression(p, rows, context)
        if G.kind_of(p) == "number":
            if "position" not in rows.columns:
                rows = orders.add(rows, {"position"}, context, axis in G.REVERSE_AXES)
            column = F.col("position") == column
        else:
            column = X.boolean(column, G.kind_of(p))
        return rows.where(column).select(*columns)

    def reaching(self, tree, rows: DataFrame) -> DataFrame:
        """(doc_id, node_id, target columns as t_...): what a relative path finds from each distinct node of rows."""
        start = rows.select(*self.nodes.columns).dropDuplicates(["doc_id", "node_id"]).withColumn("origin", F.col("node_id"))
        found = self.paths(tree, start)
        return found.select("doc_id", F.col("origin").alias("node_id"), *[F.col(c).alias(f"t_{c}") for c in ("node_id", "label", "attrs", "text", "kind", "post")])

    # ------------------------------------------------------------ expressions

    def expression(self, tree, rows: DataFrame, context: list[str]) -> tuple[DataFrame, Column]:
        """rows, widened where a subexpression needs a join, and the value as a column (null never stands for a value)."""
        if isinstance(tree, G.Number):
            return rows, F.lit(float(tree.value))
        if isinstance(tree, G.String):
            return rows, F.lit(tree.value)
        if isinstance(tree, G.Negative):
            rows, v = self.of_kind(tree.value, "number", rows, context)
            return rows, -v
        if isinstance(tree, G.Path) and tree.attribute and not tree.steps:
            return rows, F.coalesce(F.element_at("attrs", tree.attribute), F.lit(""))
        if isinstance(tree, (G.Path, G.Union)):
            return self.flag(tree, rows)
        if isinstance(tree, G.Binary):
            return self.binary(tree, rows, context)
        return self.call(tree, rows, context)

    def joined(self, rows: DataFrame, values: DataFrame, default) -> tuple[DataFrame, Column]:
        """rows with a value per (doc_id, node_id) under a fresh name."""
        name = f"v{len(rows.columns)}"
        rows = axes.together(rows, values.select("doc_id", "node_id", F.col("value").alias(name)), ["doc_id", "node_id"], "left")
        return rows, F.coalesce(F.col(name), F.lit(default))

    def flag(self, tree, rows: DataFrame) -> tuple[DataFrame, Column]:
        found = self.reaching(tree, rows).select("doc_id", "node_id").distinct().withColumn("value", F.lit(True))
        return self.joined(rows, found, False)

    def with_strings(self, found: DataFrame, tree=None) -> DataFrame:
        """found (of reaching tree) with the string value of each target as `s`; texts below are only gathered for elements."""
        if getattr(tree, "attribute", None):
            return found.withColumn("s", F.element_at("t_attrs", tree.attribute)).where("s is not null")
        if isinstance(tree, G.Path) and tree.steps and tree.steps[-1].test in ("text", "text()", "comment()"):
            return found.withColumn("s", F.coalesce("t_text", F.lit("")))
        return axes.together(found, self.strings().select("doc_id", F.col("node_id").alias("t_node_id"), "s"), ["doc_id", "t_node_id"])

    def strings(self) -> DataFrame:
        """String value of every node: its own text, or the texts below it in document order."""
        if self._strings is None:
            inner = self.nodes.where("kind in ('element', 'root')").select("doc_id", "node_id", F.col("post").alias("e_post"))
            text = self.nodes.where("kind = 'text'").select("doc_id", F.col("node_id").alias("t"), "post", "text")
            below = axes.together(inner, text, "doc_id").where("t > node_id and post < e_post").groupBy("doc_id", "node_id").agg(F.sort_array(F.collect_list(F.struct("t", "text"))).alias("l"))
            whole = below.select("doc_id", "node_id", F.array_join(F.transform("l", lambda x: F.coalesce(x["text"], F.lit(""))), "").alias("s"))
            own = self.nodes.where("kind in ('text', 'comment')").select("doc_id", "node_id", F.coalesce("text", F.lit("")).alias("s"))
            bare = axes.together(inner, whole, ["doc_id", "node_id"], "left").select("doc_id", "node_id", F.coalesce("s", F.lit("")).alias("s"))
            self._strings = own.unionByName(bare)
        return self._strings

    def string_of(self, tree, rows: DataFrame) -> tuple[DataFrame, Column]:
        """String value of the first node of a path, in document order; empty where there is none."""
        found = self.with_strings(self.reaching(tree, rows), tree)
        return self.joined(rows, found.groupBy("doc_id", "node_id").agg(F.min_by("s", "t_node_id").alias("value")), "")

    def of_kind(self, tree, kind: str, rows: DataFrame, context: list[str]) -> tuple[DataFrame, Column]:
        own = G.kind_of(tree)
        if own == "nodes":
            if kind == "boolean":
                return self.flag(tree, rows)
            rows, v = self.string_of(tree, rows)
            return rows, v if kind == "string" else X.number(v, "string")
        rows, v = self.expression(tree, rows, context)
        return rows, {"number": X.number, "string": X.string, "boolean": X.boolean}[kind](v, own)

    def binary(self, tree: G.Binary, rows: DataFrame, context: list[str]) -> tuple[DataFrame, Column]:
        op, left, right = tree.op, tree.left, tree.right
        if op in ("and", "or"):
            rows, a = self.of_kind(left, "boolean", rows, context)
            rows, b = self.of_kind(right, "boolean", rows, context)
            return rows, (a & b) if op == "and" else (a | b)
        if op in X.ARITHMETIC:
            rows, a = self.of_kind(left, "number", rows, context)
            rows, b = self.of_kind(right, "number", rows, context)
            return rows, X.ARITHMETIC[op](a, b)
        kinds = {G.kind_of(left), G.kind_of(right)}
        if "nodes" not in kinds or "boolean" in kinds:
            kind = "boolean" if op in ("=", "!=") and "boolean" in kinds else "string" if op in ("=", "!=") and kinds == {"string"} else "number"
            rows, a = self.of_kind(left, kind, rows, context)
            rows, b = self.of_kind(right, kind, rows, context)
            return rows, X.compare(op, a, b, kind)
        # existential: true if some node of the set compares
        if G.kind_of(left) == "nodes" and G.kind_of(right) == "nodes":
            a = self.with_strings(self.reaching(left, rows), left).select("doc_id", "node_id", F.col("s").alias("a"))
            b = self.with_strings(self.reaching(right, rows), right).select("doc_id", "node_id", F.col("s").alias("b"))
            kind = "string" if op in ("=", "!=") else "number"
            both = axes.together(a, b, ["doc_id", "node_id"])
            test = X.compare(op, F.col("a"), F.col("b"), kind) if kind == "string" else X.compare(op, X.number(F.col("a"), "string"), X.number(F.col("b"), "string"), kind)
            return self.joined(rows, both.where(test).select("doc_id", "node_id").distinct().withColumn("value", F.lit(True)), False)
        if G.kind_of(right) == "nodes":
            left, right, op = right, left, X.MIRROR[op]
        if G.needs(right):
            raise G.PathError("a position cannot be compared with a node set")
        kind = "string" if G.kind_of(right) == "string" and op in ("=", "!=") else "number"
        found = self.with_strings(self.reaching(left, rows), left)
        rows, b = self.of_kind(right, kind, rows, context)
        values = rows.select("doc_id", "node_id", b.alias("b")).dropDuplicates(["doc_id", "node_id"])
        a = F.col("s") if kind == "string" else X.number(F.col("s"), "string")
        hit = axes.together(found, values, ["doc_id", "node_id"]).where(X.compare(op, a, F.col("b"), kind))
        return self.joined(rows, hit.select("doc_id", "node_id").distinct().withColumn("value", F.lit(True)), False)

    def call(self, tree: G.Call, rows: DataFrame, context: list[str]) -> tuple[DataFrame, Column]:
        name, args = tree.name, tree.args
        if name in G._MIDDLE and name != "not":
            return rows, F.col(name).cast("double")
        if name in ("true", "false"):
            return rows, F.lit(name == "true")
        if name == "id":
            return self.flag(tree, rows)
        if name in ("boolean", "not"):
            rows, v = self.of_kind(args[0], "boolean", rows, context)
            return rows, ~v if name == "not" else v
        if name in ("count", "sum"):
            found = self.reaching(args[0], rows)
            if name == "count":
                found = found.groupBy("doc_id", "node_id").agg(F.count_distinct("t_node_id").cast("double").alias("value"))
            else:
                found = self.with_strings(found.dropDuplicates(["doc_id", "node_id", "t_node_id"]), args[0]).groupBy("doc_id", "node_id").agg(F.sum(X.number(F.col("s"), "string")).alias("value"))
            return self.joined(rows, found, 0.0)
        if name in ("local-name", "name", "namespace-uri"):
            if args:
                found = self.reaching(args[0], rows).groupBy("doc_id", "node_id").agg(F.min_by(F.when(F.col("t_kind") == "element", F.col("t_label")).otherwise(""), "t_node_id").alias("value"))
                rows, v = self.joined(rows, found, "")
            else:
                v = F.when(F.col("kind") == "element", F.col("label")).otherwise("")
            return rows, F.lit("") if name == "namespace-uri" else F.substring_index(v, ":", -1) if name == "local-name" else v
        if name == "lang":
            rows, wanted = self.of_kind(args[0], "string", rows, context)
            near = self.reaching(G.Path(False, (G.Step("ancestor-or-self", "node()"),)), rows).where("t_attrs['lang'] is not null")
            rows, have = self.joined(rows, near.groupBy("doc_id", "node_id").agg(F.max_by(F.expr("t_attrs['lang']"), "t_node_id").alias("value")), "")
            return rows, (F.lower(have) == F.lower(wanted)) | F.startswith(F.lower(have), F.concat(F.lower(wanted), F.lit("-")))
        if not args:  # string-length(), normalize-space(), string(), number() of the context node
            args = (G.Path(False, (G.Step("self", "node()"),)),)
        kinds = X.ARGUMENTS.get(name, ("string",) * len(args))
        if name in ("string", "number"):
            return self.of_kind(args[0], name, rows, context)
        values = []
        for arg, kind in zip(args, kinds):
            rows, v = self.of_kind(arg, kind, rows, context)
            values.append(v)
        return rows, X.LIBRARY[name](*values)
