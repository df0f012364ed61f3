"""Further experiments: changed structure, split records, baselines over markup and stored relations, growth with data and query, other kinds of documents."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .functions import boxes
from .operators import axes, baselines, measures
from .operators.records import Each
from .plans.engine import Engine, local
from .queries import _COUPLES, C_NODES, C_ROWS, TILE_SQL, contacts, kept, query, table
from .sources import drawn

COUPLES = "//img[N|S|E|W::img]"


def _couples(e: Engine) -> DataFrame:
    return Each(e, COUPLES).field("photo", "@id").field("name", "S::text[N,1]").records().drop("node_id")


@query("wl_structure_change", f"""WITH {C_ROWS}, t AS (SELECT count(*) FILTER (WHERE n > 1) AS couples, count(*) AS photos, count(*) FILTER (WHERE i % 3 <> 0) AS unwrapped FROM r)
    SELECT 'spatial' AS method, couples AS before, couples AS after, couples AS same FROM t UNION ALL SELECT 'dom', photos, unwrapped, unwrapped FROM t""")
def wl_structure_change(spark, sf_dir):
    """Answers before and after every third contact is wrapped in one more element: the boxes stay, so the spatial path's do; an absolute DOM path's do not."""
    customer = table(spark, sf_dir, "customer")
    before, after = Engine(contacts(spark, sf_dir)), Engine(kept(drawn.wrapped_galleries(customer)))
    dom = lambda e: Each(e, "/div/img").field("photo", "@id").records().select("doc_id", "photo")
    spatial = lambda e: _couples(e).select("doc_id", "photo")

    def compared(method: str, a: DataFrame, b: DataFrame) -> DataFrame:
        both = a.withColumn("a", F.lit(1)).join(b.withColumn("b", F.lit(1)), ["doc_id", "photo"], "full")
        return both.agg(F.count("a").alias("before"), F.count("b").alias("after"), F.count(F.when(F.col("a").isNotNull() & F.col("b").isNotNull(), 1)).alias("same")).select(F.lit(method).alias("method"), "before", "after", "same")

    return compared("spatial", spatial(before), spatial(after)).unionByName(compared("dom", dom(before), dom(after)))


_SPLIT = """seg AS (SELECT c_mktsegment, dense_rank() OVER (ORDER BY c_mktsegment) AS s FROM (SELECT DISTINCT c_mktsegment FROM customer)),
    r0 AS (SELECT c.*, s, row_number() OVER (PARTITION BY c.c_mktsegment ORDER BY c_custkey) - 1 AS k FROM customer c JOIN seg USING (c_mktsegment)),
    r AS (SELECT *, CAST(s * 1000000 + k // 40 AS BIGINT) AS doc_id, k % 40 AS i, count(*) OVER (PARTITION BY s, k // 40) AS n FROM r0)"""


@query("wl_split_records", f"WITH {_SPLIT} SELECT doc_id, CAST(c_custkey AS VARCHAR) AS photo, c_name AS name FROM r WHERE n > 1")
def wl_split_records(spark, sf_dir):
    """The couples of galleries whose markup keeps photos and names in different rows: the path of the plain galleries, unchanged."""
    return _couples(Engine(kept(drawn.split_galleries(table(spark, sf_dir, "customer")))))


@query("bl_split_siblings", f"WITH {_SPLIT}, l AS (SELECT doc_id, i // 4 AS line, count(*) AS m FROM r GROUP BY ALL) SELECT doc_id, CAST(sum(m) AS BIGINT) AS siblings_in_runs, CAST(0 AS BIGINT) AS records FROM (SELECT doc_id, m * 2 AS m FROM l WHERE m > 1) GROUP BY doc_id")
def bl_split_siblings(spark, sf_dir):
    """What runs of similar siblings make of the same galleries: rows of photos and rows of names, but no record that holds both."""
    nodes = kept(drawn.split_galleries(table(spark, sf_dir, "customer")))
    runs = baselines.sibling_runs(nodes).where("parent > 0")
    return runs.groupBy("doc_id").agg(F.sum("length").alias("siblings_in_runs"), F.lit(0).cast("long").alias("records"))


@query("bl_builtin_xpath", f"WITH {C_ROWS} SELECT doc_id, CAST(c_custkey AS VARCHAR) AS id, c_name AS name FROM r")
def bl_builtin_xpath(spark, sf_dir):
    """Photos and names by Spark's own XPath over the galleries written as markup: equal to the engine's tree axes, and blind to boxes."""
    xml = baselines.markup(contacts(spark, sf_dir))
    found = baselines.builtin(xml, "/page/div/img/@id").select("doc_id", F.col("values").alias("ids"))
    names = baselines.builtin(xml, "/page/div/text()[1]").select("doc_id", F.col("values").alias("names"))
    return found.join(names, "doc_id").select("doc_id", F.explode(F.arrays_zip("ids", "names")).alias("z")).select("doc_id", F.col("z.ids").alias("id"), F.regexp_extract("z.names", r"^(Customer#\d{9})", 1).alias("name"))


@query("bl_presentation_algebra", f"WITH {C_NODES}, few AS (SELECT doc_id FROM node GROUP BY doc_id HAVING count(*) <= 100) SELECT u.doc_id, CAST(u.node_id AS INT) AS first, CAST(w.node_id AS INT) AS second FROM few JOIN node u USING (doc_id) JOIN node w ON u.doc_id = w.doc_id AND {TILE_SQL['S']} WHERE u.label = 'img' AND w.label = 'text'")
def bl_presentation_algebra(spark, sf_dir):
    """Photos and the texts south of them, by selections and a join over stored relations (of small documents: they grow with the square)."""
    nodes = contacts(spark, sf_dir)
    a = baselines.Algebra(baselines.relation_pairs(nodes, 100), nodes)
    return a.join(a.select("img"), "S", a.select("text"))


# ---------------------------------------------------------------- growth with data and query

#: One query of each fragment.
FRAGMENT_PATHS = {"core": "//text[E::text and S::text]", "middle": "//text/S::text[N,1]", "full": "//text[count(S::text) > 2 and string-length() > 4]"}


def merged_sheets(lineitem: DataFrame, lines: int) -> DataFrame:
    """Order lines stacked on sheets of `lines` lines: lines of consecutive order keys share a sheet, so documents have about 6 * lines nodes."""
    each = F.floor(F.col("l_orderkey") * 4 / lines)  # about four lines an order
    return drawn.order_sheets(lineitem.withColumn("l_orderkey", each.cast("long")))


def timed(work) -> float:
    began = time.perf_counter()
    work()
    return time.perf_counter() - began


def data_scaling(lineitem: DataFrame, log2_lines=range(3, 9)) -> DataFrame:
    """(fragment, d, q, seconds, pairs): one document of each size, a query of each fragment; d counts its nodes, pairs its related pairs."""
    spark, rows = lineitem.sparkSession, []
    for k in log2_lines:
        one = lineitem.orderBy("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber").limit(1 << k).withColumn("l_orderkey", F.lit(1).cast("long"))
        nodes = local(drawn.order_sheets(one)).persist()
        d = nodes.count()
        for name, path in FRAGMENT_PATHS.items():
            q = Engine(nodes).query(path)
            rows.append((name, d, path.count("::") + 1, timed(lambda: q.write.format("noop").mode("overwrite").save()), d * d))  # noqa: B023
        nodes.unpersist()
    return spark.createDataFrame(rows, "fragment string, d long, q int, seconds double, pairs long")


def query_scaling(lineitem: DataFrame, most: int = 5) -> DataFrame:
    """(kind, q, seconds): queries of 1..most steps, and of 1..most predicates, over the same documents."""
    spark, rows = lineitem.sparkSession, []
    nodes = local(drawn.order_sheets(lineitem)).persist()
    nodes.count()
    for q in range(1, most + 1):
        for kind, path in (("steps", "//text" + "/S::text[N,1]" * (q - 1)), ("predicates", "//text" + "[E::text or S::text]" * q)):
            run = Engine(nodes).query(path)
            rows.append((kind, q, timed(lambda: run.write.format("noop").mode("overwrite").save())))  # noqa: B023
    nodes.unpersist()
    return spark.createDataFrame(rows, "kind string, q int, seconds double")


@query("wl_data_scaling")
def wl_data_scaling(spark, sf_dir):
    """Seconds against document size; ms_time_vs_data has the exponents."""
    return data_scaling(table(spark, sf_dir, "lineitem"), range(3, 7))


@query("ms_time_vs_data")
def ms_time_vs_data(spark, sf_dir):
    """Exponent of growth with document size, and the worst-case one of each fragment."""
    grown = measures.growth(data_scaling(table(spark, sf_dir, "lineitem"), range(3, 7)), "d", ["fragment"])
    worst = spark.createDataFrame([("core", 2.0), ("middle", 3.0), ("full", 4.0)], "fragment string, worst double")
    return grown.join(worst, "fragment")


@query("wl_query_scaling")
def wl_query_scaling(spark, sf_dir):
    """Seconds against the number of steps and predicates."""
    return query_scaling(table(spark, sf_dir, "lineitem").where("l_orderkey < 400"), 4)


@query("ms_time_vs_query")
def ms_time_vs_query(spark, sf_dir):
    """Exponent of growth with the number of steps and predicates."""
    return measures.growth(query_scaling(table(spark, sf_dir, "lineitem").where("l_orderkey < 400"), 4), "q", ["kind"])


@query("ms_space", f"WITH {C_NODES}, p AS (SELECT u.doc_id, count(*) AS pairs FROM node u JOIN node w ON u.doc_id = w.doc_id AND {TILE_SQL['E']} WHERE u.label = 'img' AND w.label = 'img' GROUP BY u.doc_id), n AS (SELECT doc_id, count(*) AS nodes FROM node GROUP BY doc_id) SELECT n.doc_id, nodes, nodes * nodes AS bound, CAST(coalesce(pairs, 0) AS BIGINT) AS pairs FROM n LEFT JOIN p USING (doc_id)")
def ms_space(spark, sf_dir):
    """Rows that one spatial step keeps at a time (photos east of photos), beside the bound of its fragment, per document."""
    nodes = contacts(spark, sf_dir)
    photos = nodes.where("label = 'img'")
    pairs = axes.pairs(axes.contexts(photos), photos, "E").groupBy("doc_id").agg(F.count("*").alias("pairs"))
    size = nodes.groupBy("doc_id").agg(F.count("*").alias("nodes"))
    return axes.together(size, pairs, "doc_id", "left").select("doc_id", "nodes", (F.col("nodes") * F.col("nodes")).alias("bound"), F.coalesce("pairs", F.lit(0)).cast("long").alias("pairs"))


# ---------------------------------------------------------------- other kinds of documents

_POINTS = """v AS (SELECT vec_id, label, CAST(floor(embedding[1] * 1000) AS INT) AS x0, CAST(floor(embedding[2] * 1000) AS INT) AS y0 FROM embeddings WHERE embedding IS NOT NULL AND label IS NOT NULL),
    b AS (SELECT vec_id, label, x0, x0 + 10 AS x1, y0, y0 + 10 AS y1 FROM v)"""


@query("wl_points", f"WITH {_POINTS}, c AS (SELECT label, arg_min(vec_id, struct_pack(d := d, i := vec_id)) AS vec_id FROM (SELECT label, vec_id, abs(x0 - mx) + abs(y0 - my) AS d FROM b JOIN (SELECT label, CAST(floor(avg(x0)) AS INT) AS mx, CAST(floor(avg(y0)) AS INT) AS my FROM b GROUP BY label) USING (label)) GROUP BY label), p AS (SELECT u.label, CASE {' '.join(f'WHEN {t} THEN {n!r}' for n, t in TILE_SQL.items())} END AS tile FROM c JOIN b u USING (vec_id) JOIN b w ON w.label = u.label) SELECT CAST(label AS INT) AS label, tile, count(*) AS n FROM p GROUP BY ALL")
def wl_points(spark, sf_dir):
    """Vectors as small boxes in a plane, a document for each label: how many stand on each side of the one nearest the centre."""
    v = table(spark, sf_dir, "embeddings").where("embedding is not null and label is not null")
    at = lambda k: F.floor(F.element_at("embedding", k).cast("double") * 1000).cast("int")
    b = v.select("vec_id", F.col("label").cast("int").alias("label"), at(1).alias("x0"), at(2).alias("y0")).withColumns({"x1": F.col("x0") + 10, "y1": F.col("y0") + 10})
    mid = b.groupBy("label").agg(F.floor(F.avg("x0")).cast("int").alias("mx"), F.floor(F.avg("y0")).cast("int").alias("my"))
    off = F.abs(F.col("x0") - F.col("mx")) + F.abs(F.col("y0") - F.col("my"))
    centre = b.join(mid, "label").groupBy("label").agg(F.min_by(F.struct("x0", "x1", "y0", "y1"), F.struct(off, "vec_id")).alias("c"))
    both = b.join(centre.select("label", *[F.col(f"c.{c}").alias(f"c_{c}") for c in ("x0", "x1", "y0", "y1")]), "label")
    return both.groupBy("label", boxes.occupied("", "c_").alias("tile")).agg(F.count("*").alias("n"))


def text_sheets(docs: DataFrame) -> DataFrame:
    """Lines of plain texts as boxes (16 high, 8 a character), cells between tabs, bars, commas or runs of two blanks and more, side by side in a line."""
    lines = docs.where("text is not null").select("doc_id", F.posexplode(F.split("text", "\n")).alias("line", "t"))
    cells = lines.select("doc_id", "line", F.posexplode(F.split("t", r"\t|\||,| {2,}")).alias("cell", "text"))
    w = Window.partitionBy("doc_id", "line").orderBy("cell")
    x0 = 8 * F.coalesce(F.sum(F.char_length("text") + 1).over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return cells.withColumns({"x0": x0, "y0": 16 * F.col("line")}).withColumns({"x1": F.col("x0") + 8 * F.greatest(F.char_length("text"), F.lit(1)), "y1": F.col("y0") + 16})


@query("wl_text_tables", """WITH l AS (SELECT doc_id, unnest(string_split(text, chr(10))) AS t FROM documents JOIN (SELECT DISTINCT doc_id FROM labels WHERE quality = 1) USING (doc_id) WHERE text IS NOT NULL),
    c AS (SELECT doc_id, len(string_split_regex(t, '\\t|\\||,| {2,}')) AS n FROM l)
    SELECT doc_id, count(*) AS lines, CAST(sum(n) AS BIGINT) AS cells, CAST(count(*) FILTER (WHERE n > 1) AS BIGINT) AS rows_with_cells FROM c GROUP BY doc_id""")
def wl_text_tables(spark, sf_dir):
    """Good documents read as tables: lines from the top, cells from the left; a line has cells if some box stands east of its first."""
    good = table(spark, sf_dir, "labels").where("quality = 1").select("doc_id").distinct()
    b = text_sheets(table(spark, sf_dir, "documents").join(good, "doc_id", "left_semi"))
    east = b.groupBy("doc_id", "y0").agg(F.count("*").alias("cells"), F.max("x0").alias("last"), F.min("x1").alias("first_end"))
    return east.groupBy("doc_id").agg(F.count("*").alias("lines"), F.sum("cells").alias("cells"), F.count(F.when(F.col("last") >= F.col("first_end"), 1)).alias("rows_with_cells"))
