"""Operations that users of drawn documents need around the path engine, on node tables: geometry, joins, aggregates, windows, sets, functions, streams."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F

from .experiments import _couples
from .functions import boxes
from .operators import axes
from .plans.engine import Engine
from .queries import _COUPLES, _LINES, AXIS_SQL, C_NODES, C_ROWS, L_NODES, TILE_SQL, _TILE_CASE, _RECT_CASE, contacts, query, sheets, table, triples
from .sources import html
from .streaming import streams
from .surround import pages, scratch

_INT = "CAST({0} AS INT) AS {0}"


# ---------------------------------------------------------------- sinks, projections


@query("snk_bucketed_nodes", f"WITH {C_NODES} SELECT label, count(*) AS n FROM node GROUP BY label")
def snk_bucketed_nodes(spark, sf_dir):
    """Nodes written in buckets of doc_id: queries over that table need no exchange at all."""
    name = f"nodes_{uuid.uuid4().hex}"
    contacts(spark, sf_dir).write.bucketBy(8, "doc_id").sortBy("doc_id", "node_id").option("path", f"{scratch(spark)}/nodes").saveAsTable(name)
    return spark.table(name).groupBy("label").agg(F.count("*").alias("n"))


@query("pr_box_geometry", f"WITH {C_NODES} SELECT doc_id, {_INT.format('node_id')}, CAST(x1 - x0 AS INT) AS width, CAST(y1 - y0 AS INT) AS height, CAST((x1 - x0) * (y1 - y0) AS BIGINT) AS area, (x0 + x1) / 2.0 AS mid_x, (y0 + y1) / 2.0 AS mid_y FROM node")
def pr_box_geometry(spark, sf_dir):
    w, h = F.col("x1") - F.col("x0"), F.col("y1") - F.col("y0")
    return contacts(spark, sf_dir).where("visible").select("doc_id", "node_id", w.alias("width"), h.alias("height"), (w.cast("long") * h).alias("area"), ((F.col("x0") + F.col("x1")) / 2).alias("mid_x"), ((F.col("y0") + F.col("y1")) / 2).alias("mid_y"))


# ---------------------------------------------------------------- joins


@query("jn_loop_relations", f"WITH {L_NODES}, m AS (SELECT DISTINCT {_RECT_CASE} AS code, {_TILE_CASE} AS tile FROM node u JOIN node w ON u.doc_id = w.doc_id) SELECT a.tile, count(*) AS pairs FROM m a JOIN m b ON a.tile = b.tile AND a.code < b.code GROUP BY a.tile")
def jn_loop_relations(spark, sf_dir):
    """Relations that one tile relation does not tell apart: a loop join of the 169-row table with itself."""
    m = boxes.mapping_table(spark).select("code", "tile")
    other = F.broadcast(m.select(F.col("code").alias("b"), F.col("tile").alias("b_tile")))  # 169 rows
    return m.join(other, (F.col("code") < F.col("b")) & ~(F.col("tile") < F.col("b_tile")) & ~(F.col("tile") > F.col("b_tile"))).groupBy("tile").agg(F.count("*").alias("pairs"))


@query("jn_left_caption", f"WITH {C_NODES} SELECT u.doc_id, {_INT.format('node_id').replace('CAST(', 'CAST(u.')}, w.text AS caption FROM node u LEFT JOIN node w ON u.doc_id = w.doc_id AND w.parent = u.parent AND w.label = 'text' AND {AXIS_SQL['S']} AND coalesce(try_cast(w.text AS DOUBLE), 0) > 5000 WHERE u.label = 'img'")
def jn_left_caption(spark, sf_dir):
    """Every photo, with the balance below it where that is over 5000."""
    n = contacts(spark, sf_dir)
    text = n.where("kind = 'text' and try_cast(text as double) > 5000").select("doc_id", "parent", F.col("text").alias("caption"), *[F.col(c).alias(f"t_{c}") for c in ("x0", "x1", "y0", "y1")])
    photo = n.where("label = 'img'")
    return axes.together(photo, text, (photo["doc_id"] == text["doc_id"]) & (photo["parent"] == text["parent"]) & boxes.stands("S", "t_", ""), "left").select(photo["doc_id"], "node_id", "caption")


@query("jn_full_truth", f"WITH {C_ROWS}, f AS (SELECT CAST(c_custkey AS VARCHAR) AS id FROM r WHERE n > 1), t AS (SELECT CAST(c_custkey AS VARCHAR) AS id FROM customer WHERE c_custkey % 7 <> 0) SELECT f.id IS NOT NULL AS found, t.id IS NOT NULL AS wanted, count(*) AS n FROM f FULL JOIN t ON f.id = t.id GROUP BY ALL")
def jn_full_truth(spark, sf_dir):
    """Couples found against a list of wanted customers: both, found only, wanted only."""
    found = _couples(Engine(contacts(spark, sf_dir))).select(F.col("photo").alias("f"))
    wanted = table(spark, sf_dir, "customer").where("c_custkey % 7 <> 0").select(F.col("c_custkey").cast("string").alias("t"))
    return found.join(wanted, F.col("f") == F.col("t"), "full").groupBy(F.col("f").isNotNull().alias("found"), F.col("t").isNotNull().alias("wanted")).agg(F.count("*").alias("n"))


@query("jn_theta_larger", f"WITH {C_NODES} SELECT u.doc_id, count(*) AS pairs FROM node u JOIN node w ON u.doc_id = w.doc_id AND (w.x1 - w.x0) * (w.y1 - w.y0) > (u.x1 - u.x0) * (u.y1 - u.y0) GROUP BY u.doc_id")
def jn_theta_larger(spark, sf_dir):
    n = contacts(spark, sf_dir).where("visible").select("doc_id", ((F.col("x1") - F.col("x0")) * (F.col("y1") - F.col("y0"))).alias("area"))
    return axes.together(n, n.withColumnRenamed("area", "other"), "doc_id").where("other > area").groupBy("doc_id").agg(F.count("*").alias("pairs"))


@query("jn_cross_small", "SELECT n_name, r_name, n_regionkey = r_regionkey AS own FROM nation, region")
def jn_cross_small(spark, sf_dir):
    """25 nations by 5 regions: a cross join of two tables of fixed size."""
    return table(spark, sf_dir, "nation").crossJoin(F.broadcast(table(spark, sf_dir, "region"))).select("n_name", "r_name", (F.col("n_regionkey") == F.col("r_regionkey")).alias("own"))


@query("jn_lateral_nodes", f"WITH {C_NODES} SELECT doc_id, {_INT.format('node_id')}, side, place FROM node, LATERAL (VALUES ('left', x0), ('right', x1)) s(side, place) WHERE label = 'img'")
def jn_lateral_nodes(spark, sf_dir):
    n = contacts(spark, sf_dir).where("label = 'img'")
    return spark.sql("SELECT doc_id, node_id, side, place FROM {n}, LATERAL (SELECT 'left' AS side, x0 AS place UNION ALL SELECT 'right', x1)", n=n)


# ---------------------------------------------------------------- aggregates


@query("ag_boxes_per_label", f"WITH {C_NODES} SELECT doc_id, label, count(*) AS n, CAST(sum(x1 - x0) AS BIGINT) AS width FROM node GROUP BY doc_id, label")
def ag_boxes_per_label(spark, sf_dir):
    return contacts(spark, sf_dir).groupBy("doc_id", "label").agg(F.count("x0").alias("n"), F.sum(F.col("x1") - F.col("x0")).alias("width"))


@query("ag_approx_labels")
def ag_approx_labels(spark, sf_dir):
    return table(spark, sf_dir, "part").agg(F.approx_count_distinct("p_type").alias("types"), F.approx_count_distinct("p_brand").alias("brands"))


@query("ag_pivot_relation", f"WITH {C_NODES}, p AS (SELECT u.doc_id, {_TILE_CASE} AS tile FROM node u JOIN node w ON u.doc_id = w.doc_id WHERE u.label = 'img' AND w.label = 'img') SELECT doc_id, {', '.join(f'count(*) FILTER (WHERE tile = {t!r}) AS {t.lower()}' for t in ('N', 'S', 'E', 'W', 'B'))} FROM p GROUP BY doc_id")
def ag_pivot_relation(spark, sf_dir):
    """How the photos of a page stand to each other: a column for each basic side."""
    photos = contacts(spark, sf_dir).where("label = 'img'")
    both = axes.pairs(axes.contexts(photos), photos, "U").select("doc_id", boxes.occupied("", "c_").alias("tile"))
    counts = both.groupBy("doc_id").pivot("tile", ["N", "S", "E", "W", "B"]).agg(F.count("doc_id"))
    return counts.select("doc_id", *[F.coalesce(F.col(t), F.lit(0)).alias(t.lower()) for t in ("N", "S", "E", "W", "B")])


@query("ag_collect_records", _COUPLES.replace("SELECT doc_id, CAST(c_custkey AS VARCHAR) AS photo, c_name AS name FROM r WHERE n > 1", "SELECT doc_id, string_agg(c_name, ', ' ORDER BY c_name) AS names, count(*) AS n FROM r WHERE n > 1 GROUP BY doc_id"))
def ag_collect_records(spark, sf_dir):
    return _couples(Engine(contacts(spark, sf_dir))).groupBy("doc_id").agg(F.array_join(F.sort_array(F.collect_list("name")), ", ").alias("names"), F.count("*").alias("n"))


@query("ag_percentile_height", f"WITH {C_NODES} SELECT label, quantile_cont(y1 - y0, 0.5) AS middle, quantile_cont(y1 - y0, 0.9) AS high FROM node GROUP BY label")
def ag_percentile_height(spark, sf_dir):
    h = F.col("y1") - F.col("y0")
    return contacts(spark, sf_dir).groupBy("label").agg(F.percentile(h, 0.5).alias("middle"), F.percentile(h, 0.9).alias("high"))


# ---------------------------------------------------------------- windows, order, sets

_TEXTS = f"WITH {C_NODES} SELECT doc_id, {_INT.format('node_id')}"


@query("wn_row_number_slot", f"{_TEXTS}, row_number() OVER (PARTITION BY doc_id, x0 ORDER BY y0, node_id) AS slot FROM node WHERE label = 'text'")
def wn_row_number_slot(spark, sf_dir):
    return contacts(spark, sf_dir).where("kind = 'text'").select("doc_id", "node_id", F.row_number().over(Window.partitionBy("doc_id", "x0").orderBy("y0", "node_id")).cast("long").alias("slot"))


@query("wn_dense_rank_layer", f"{_TEXTS}, dense_rank() OVER (PARTITION BY doc_id ORDER BY y0) AS layer, dense_rank() OVER (PARTITION BY doc_id ORDER BY x0) AS col FROM node WHERE label = 'text'")
def wn_dense_rank_layer(spark, sf_dir):
    rank = lambda c: F.dense_rank().over(Window.partitionBy("doc_id").orderBy(c)).cast("long")
    return contacts(spark, sf_dir).where("kind = 'text'").select("doc_id", "node_id", rank("y0").alias("layer"), rank("x0").alias("col"))


@query("wn_share_of_page", f"{_TEXTS}, round((x1 - x0) * (y1 - y0) / CAST(max((x1 - x0) * (y1 - y0)) OVER (PARTITION BY doc_id) AS DOUBLE), 9) AS share FROM node")
def wn_share_of_page(spark, sf_dir):
    area = (F.col("x1") - F.col("x0")) * (F.col("y1") - F.col("y0"))
    return contacts(spark, sf_dir).where("visible").select("doc_id", "node_id", F.round(area / F.max(area).over(Window.partitionBy("doc_id")), 9).alias("share"))


@query("lm_first_boxes", f"WITH {C_NODES} SELECT doc_id, {_INT.format('node_id')}, label FROM node ORDER BY y0, x0, doc_id, node_id LIMIT 25")
def lm_first_boxes(spark, sf_dir):
    return contacts(spark, sf_dir).where("visible").orderBy("y0", "x0", "doc_id", "node_id").limit(25).select("doc_id", "node_id", "label")


def _image(axis: str) -> str:
    return f"SELECT w.doc_id, CAST(w.node_id AS INT) AS node_id FROM node u JOIN node w ON u.doc_id = w.doc_id AND {AXIS_SQL[axis]} WHERE u.label = 'img'"


@query("st_intersect_axes", f"WITH {C_NODES} {_image('S')} INTERSECT {_image('N')}")
def st_intersect_axes(spark, sf_dir):
    n = contacts(spark, sf_dir)
    return axes.image(n.where("label = 'img'"), n, "S").intersect(axes.image(n.where("label = 'img'"), n, "N"))


@query("st_except_axes", f"WITH {C_NODES} {_image('S')} EXCEPT {_image('E')}")
def st_except_axes(spark, sf_dir):
    n = contacts(spark, sf_dir)
    return axes.image(n.where("label = 'img'"), n, "S").exceptAll(axes.image(n.where("label = 'img'"), n, "E"))


# ---------------------------------------------------------------- functions


@query("sf_regexp_price", "SELECT p_partkey, regexp_extract(CAST(p_retailprice AS VARCHAR), '^(\\d+)', 1) AS whole, regexp_matches(p_name, '[0-9]') AS digits FROM part")
def sf_regexp_price(spark, sf_dir):
    return table(spark, sf_dir, "part").select("p_partkey", F.regexp_extract(F.col("p_retailprice").cast("decimal(18,2)").cast("string"), r"^(\d+)", 1).alias("whole"), F.col("p_name").rlike("[0-9]").alias("digits"))


@query("sf_array_tokens", "SELECT doc_id, CAST(len(string_split(text, ' ')) AS BIGINT) AS words, CAST(len(list_filter(string_split(text, ' '), lambda x: length(x) > 6)) AS BIGINT) AS long_words FROM documents WHERE text IS NOT NULL")
def sf_array_tokens(spark, sf_dir):
    w = F.split("text", " ")
    return table(spark, sf_dir, "documents").where("text is not null").select("doc_id", F.size(w).cast("long").alias("words"), F.size(F.filter(w, lambda x: F.char_length(x) > 6)).cast("long").alias("long_words"))


@query("sf_map_attr_keys", "SELECT page_id AS doc_id, len(regexp_extract_all(html, '<a href=')) AS href, len(regexp_extract_all(html, '<div class=')) AS class FROM pages")
def sf_map_attr_keys(spark, sf_dir):
    has = lambda label, key: F.count(F.when((F.col("label") == label) & F.array_contains(F.map_keys("attrs"), key), 1))
    return pages(spark, sf_dir).groupBy("doc_id").agg(has("a", "href").alias("href"), has("div", "class").alias("class"))


@query("ud_arrow_unescape", "SELECT page_id, replace(replace(replace(replace(url, '&lt;', '<'), '&gt;', '>'), '&quot;', '\"'), '&amp;', '&') AS url FROM pages")
def ud_arrow_unescape(spark, sf_dir):
    """Entities of a column decoded batch by batch, in Arrow."""

    @F.arrow_udf("string")
    def unescape(v):
        from html import unescape as one

        import pyarrow as pa

        return pa.array([None if x is None else one(x) for x in v.to_pylist()], pa.string())

    return table(spark, sf_dir, "pages").select("page_id", unescape("url").alias("url"))


@query("ud_pandas_layout_summary", f"WITH {C_NODES} SELECT doc_id, round(avg(x1 - x0), 6) AS mean_width, round(median(y1 - y0), 6) AS middle_height FROM node GROUP BY doc_id")
def ud_pandas_layout_summary(spark, sf_dir):
    @F.pandas_udf("double")
    def middle(v: pd.Series) -> float:
        return float(v.median())

    n = contacts(spark, sf_dir).where("visible")
    return n.groupBy("doc_id").agg(F.round(middle((F.col("y1") - F.col("y0")).cast("double")), 6).alias("middle_height")).join(n.groupBy("doc_id").agg(F.round(F.avg(F.col("x1") - F.col("x0")), 6).alias("mean_width")), "doc_id")


@query("ud_local_layers", f"{_TEXTS}, dense_rank() OVER (PARTITION BY doc_id ORDER BY y0) AS layer FROM node WHERE label = 'text'")
def ud_local_layers(spark, sf_dir):
    """Layers from the north computed a document at a time: the other way, where a document fits a worker."""

    def layers(frame):
        frame["layer"] = frame["y0"].rank(method="dense").astype("int64")
        return frame[["doc_id", "node_id", "layer"]]

    return contacts(spark, sf_dir).where("kind = 'text' and visible").select("doc_id", "node_id", "y0").groupBy("doc_id").applyInPandas(layers, "doc_id long, node_id int, layer long")


@query("ud_udtf_nodes", "SELECT page_id AS doc_id, len(regexp_extract_all(html, '<li>')) AS items FROM pages WHERE html LIKE '%<li>%'")
def ud_udtf_nodes(spark, sf_dir):
    """A table function from markup to nodes, called sideways for every page."""

    @F.udtf(returnType="node_id int, label string, x0 int, y0 int")
    class Nodes:
        def eval(self, page: str):
            root = html.parse(page)
            html._place(root, 0, 0, html.WIDTH)
            for r in html.rows(root):
                yield r[0], r[6], r[9] and r[9][0], r[9] and r[9][2]

    name = "spatial_nodes"
    spark.udtf.register(name, Nodes)
    return spark.sql("SELECT p.page_id AS doc_id, count(*) AS items FROM {p} p, LATERAL spatial_nodes(p.html) n WHERE n.label = 'li' GROUP BY p.page_id", p=table(spark, sf_dir, "pages").where("html is not null"))


@query("sq_tile_of", f"WITH {C_NODES}, p AS (SELECT {_TILE_CASE} AS tile FROM node u JOIN node w ON u.doc_id = w.doc_id WHERE u.label = 'img' AND w.label = 'text') SELECT tile, count(*) AS n FROM p GROUP BY tile")
def sq_tile_of(spark, sf_dir):
    """The tile relation as a SQL function of eight numbers, which Spark inlines."""
    case = " ".join(f"WHEN {sql.replace('w.', 'w').replace('u.', 'u')} THEN '{name}'" for name, sql in TILE_SQL.items())
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION tile_of(wx0 INT, wx1 INT, wy0 INT, wy1 INT, ux0 INT, ux1 INT, uy0 INT, uy1 INT) RETURNS STRING RETURN CASE {case} END")
    n = contacts(spark, sf_dir).where("visible")
    return spark.sql("SELECT tile_of(w.x0, w.x1, w.y0, w.y1, u.x0, u.x1, u.y0, u.y1) AS tile, count(*) AS n FROM {n} u JOIN {n} w ON u.doc_id = w.doc_id WHERE u.label = 'img' AND w.label = 'text' GROUP BY 1", n=n)


@query("sq_view_triples", f"WITH {_LINES} SELECT m AS column_header, count(*) AS n, round(sum(value), 2) AS total FROM v GROUP BY m")
def sq_view_triples(spark, sf_dir):
    """The triples of all tables as a relation for SQL."""
    t = triples(Engine(sheets(spark, sf_dir)))
    return spark.sql("SELECT column_header, count(*) AS n, round(sum(CAST(value AS DOUBLE)), 2) AS total FROM {t} GROUP BY column_header", t=t)


# ---------------------------------------------------------------- streams


@query("sm_sliding_hour", "WITH e AS (SELECT date_trunc('hour', ts) + to_minutes(CAST(30 * (minute(ts) // 30) AS INT)) AS half FROM events WHERE ts IS NOT NULL), w AS (SELECT half AS start FROM e UNION ALL SELECT half - INTERVAL 30 MINUTE FROM e) SELECT start, count(*) AS n FROM w GROUP BY start")
def sm_sliding_hour(spark, sf_dir):
    """Events of every hour that begins on the half hour."""
    e = streams.source(spark, sf_dir, "events").where("ts is not null").withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "2 days")
    found = e.groupBy(F.window("ts", "1 hour", "30 minutes").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")
    return streams.run(found, scratch(spark), "complete").select(F.col("start").cast("timestamp_ntz").alias("start"), "n")


@query("sm_session_gap", """WITH s0 AS (SELECT *, CASE WHEN ts - lag(ts) OVER w < INTERVAL 1 HOUR THEN 0 ELSE 1 END AS new FROM events WHERE ts IS NOT NULL WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
    s1 AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS s FROM s0) SELECT user_id, min(ts) AS start, count(*) AS n FROM s1 GROUP BY user_id, s""")
def sm_session_gap(spark, sf_dir):
    """Sessions of a user that an hour without events ends, as session windows of a stream."""
    e = streams.source(spark, sf_dir, "events").where("ts is not null").withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "2 days")
    found = e.groupBy("user_id", F.session_window("ts", "1 hour").alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")
    return streams.run(found, scratch(spark), "complete").select("user_id", F.col("start").cast("timestamp_ntz").alias("start"), "n")


@query("sm_static_site_join", "SELECT u.event_type, count(*) AS n FROM events u JOIN customer ON user_id = c_custkey GROUP BY u.event_type")
def sm_static_site_join(spark, sf_dir):
    """A stream of events joined with a table that stands still."""
    customer = table(spark, sf_dir, "customer").select("c_custkey")
    e = streams.source(spark, sf_dir, "events").join(customer, F.col("user_id") == F.col("c_custkey"))
    return streams.run(e.groupBy("event_type").agg(F.count("*").alias("n")), scratch(spark), "complete")


@query("sm_foreach_triples", "SELECT l_orderkey AS doc_id, count(*) * 4 AS triples FROM lineitem WHERE l_orderkey % 10 = 0 GROUP BY l_orderkey")
def sm_foreach_triples(spark, sf_dir):
    """Tables read as their lines arrive, all lines of a table in one file: triples of every batch are written under its number."""
    at = scratch(spark)
    lines = table(spark, sf_dir, "lineitem").where("l_orderkey % 10 = 0")
    lines.repartition(1).write.parquet(f"{at}/lineitem.parquet")
    arriving = streams.source(spark, at, "lineitem")

    def read(batch):
        from .sources import drawn

        return triples(Engine(drawn.order_sheets(batch.persist()))).groupBy("doc_id").agg(F.count("*").alias("triples"))

    return streams.each_batch(arriving, read, scratch(spark), "doc_id long, triples long")
