"""Queries around the path engine: pages, transcripts, sources and sinks, joins, aggregations, windows, sets, scalars, streams."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .functions import boxes
from .operators import axes
from .operators.records import Each
from .plans.engine import Engine
from .queries import AXIS_SQL, C_NODES, C_ROWS, _LINES, contacts, kept, query, sheets, table
from .sources import html
from .streaming import streams


#: All tile relations above, and below, a box: the half-planes.
NORTH = "N|NE|NW|N:NE|N:NW|N:NE:NW"
SOUTH = "S|SE|SW|SE:S|S:SW|SE:S:SW"


def scratch(spark) -> str:
    """A fresh folder below spark.checkpoint.dir; a local one where that is unset and Spark runs in one process (tests)."""
    import tempfile

    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.split("[")[0] == "local":
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        base = tempfile.gettempdir()
    return f"{base.rstrip('/')}/boxpath-{uuid.uuid4().hex}"


def pages(spark, sf_dir):
    return kept(html.pages(table(spark, sf_dir, "pages")))


# ---------------------------------------------------------------- web pages

_DECODE = "regexp_replace(replace(replace(replace({0}, '&lt;', '<'), '&gt;', '>'), '&quot;', '\"'), '&amp;?', '&', 'g')"


@query("wl_pages_title", f"SELECT page_id AS doc_id, {_DECODE.format(chr(114) + 'egexp_extract(html, ' + chr(39) + '(?s)(?s)<h1>(.*?)</h1>' + chr(39) + ', 1)')} AS heading FROM pages")
def wl_pages_title(spark, sf_dir):
    """The topmost heading inside the article."""
    return Each(Engine(pages(spark, sf_dir)), "//article/h1[N,1]").field("heading", "self::node()").records().select("doc_id", "heading")


@query("wl_pages_nav", "SELECT page_id AS doc_id, array_to_string(regexp_extract_all(regexp_extract(html, '(?s)<nav>(.*?)</nav>', 1), '<a href=\"([^\"]*)\"', 1), ' ') AS links FROM pages")
def wl_pages_nav(spark, sf_dir):
    """Links that stand above the article, in reading order."""
    links = Engine(pages(spark, sf_dir))
    found = axes.together(links.query(f"//article/{NORTH}::a"), links.nodes, ["doc_id", "node_id"])
    return found.groupBy("doc_id").agg(F.array_join(F.transform(F.sort_array(F.collect_list(F.struct("y0", "x0", "node_id", F.element_at("attrs", "href").alias("h")))), lambda x: x["h"]), " ").alias("links"))


@query("wl_pages_ads", f"SELECT page_id AS doc_id, {_DECODE.format(chr(114) + 'egexp_extract(html, ' + chr(39) + '(?s)<div class=.ad.>(.*?)</div>' + chr(39) + ', 1)')} AS ad FROM pages")
def wl_pages_ads(spark, sf_dir):
    """What stands between the navigation and the article: below the one, with the other below it."""
    return Each(Engine(pages(spark, sf_dir)), f"//nav/{SOUTH}::div[{SOUTH}::article]").field("ad", "self::node()").records().select("doc_id", "ad")


@query("wl_pages_paragraphs")
def wl_pages_paragraphs(spark, sf_dir):
    """Paragraphs drawn below the heading in the article, with their number."""
    return Each(Engine(pages(spark, sf_dir)), f"//article/CD::h1/{SOUTH}::p", at="number").field("text", "self::node()").records().select("doc_id", "number", "text")


@query("src_html_labels", "SELECT page_id AS doc_id, len(regexp_extract_all(html, '<p>')) AS p, len(regexp_extract_all(html, '<li>')) AS li, len(regexp_extract_all(html, '<a href')) AS a, len(regexp_extract_all(html, '<h1>')) AS h1 FROM pages")
def src_html_labels(spark, sf_dir):
    n = pages(spark, sf_dir).where("kind = 'element'")
    return n.groupBy("doc_id").agg(*[F.count(F.when(F.col("label") == x, 1)).alias(x) for x in ("p", "li", "a", "h1")])


@query("fl_attr_href", "SELECT page_id AS doc_id, len(regexp_extract_all(html, '<a href=\"/t')) AS links FROM pages WHERE html LIKE '%<a href=\"/t%'")
def fl_attr_href(spark, sf_dir):
    return pages(spark, sf_dir).where((F.col("label") == "a") & F.startswith(F.element_at("attrs", "href"), F.lit("/t"))).groupBy("doc_id").agg(F.count("*").alias("links"))


@query("jn_range_prepost", "SELECT page_id AS doc_id, len(regexp_extract_all(html, '<li>')) AS pairs FROM pages WHERE html LIKE '%<li>%'")
def jn_range_prepost(spark, sf_dir):
    """Pairs of a list and an item below it, by preorder and postorder ranges."""
    n = pages(spark, sf_dir)
    return axes.pairs(axes.contexts(n.where("label = 'ul'")), n.where("label = 'li'"), "descendant").groupBy("doc_id").agg(F.count("*").alias("pairs"))


@query("wl_transcript_pairs", """WITH t AS (SELECT *, lead(role) OVER w AS next_role, lead(text) OVER w AS reply, lead(turn) OVER w AS next_turn FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn, role, text))
    SELECT conv_id AS doc_id, turn, text AS question, reply FROM t WHERE role = 'user' AND next_role = 'assistant'""")
def wl_transcript_pairs(spark, sf_dir):
    """A left-hand box whose next box below stands on the right: a question and its reply."""
    w = Window.partitionBy("conv_id").orderBy("turn", "role", "text")
    t = table(spark, sf_dir, "conversations").withColumn("slot", F.row_number().over(w))
    x0 = F.when(F.col("role") == "user", 0).when(F.col("role") == "assistant", 400).otherwise(0)
    x1 = F.when(F.col("role") == "user", 400).otherwise(800)
    drawn_ = t.withColumns({"x0": x0, "x1": x1, "y0": 20 * F.col("slot"), "y1": 20 * F.col("slot") + 16})
    nxt = w
    below = drawn_.withColumns({"n_x0": F.lead("x0").over(nxt), "n_x1": F.lead("x1").over(nxt), "n_y0": F.lead("y0").over(nxt), "n_y1": F.lead("y1").over(nxt), "reply": F.lead("text").over(nxt)})
    return below.where(boxes.stands("SE", "n_", "")).where("x0 = 0 and x1 = 400").select(F.col("conv_id").alias("doc_id"), "turn", F.col("text").alias("question"), "reply")


# ---------------------------------------------------------------- sources and sinks


def _round_trip(name: str, source: str, fmt: str, options: dict) -> None:
    @query(name, f"SELECT * FROM {source}")
    def run(spark, sf_dir):
        df, at = table(spark, sf_dir, source), scratch(spark)
        df.write.format(fmt).options(**options).save(at)
        return spark.read.format(fmt).schema(df.schema).options(**options).load(at)


_round_trip("src_parquet_scan", "customer", "parquet", {})
_round_trip("src_csv_roundtrip", "customer", "csv", {"header": True})
_round_trip("src_json_roundtrip", "customer", "json", {})
_round_trip("src_orc_roundtrip", "customer", "orc", {})


@query("src_text_lines", "SELECT doc_id, len(string_split(text, chr(10))) AS lines FROM documents WHERE text IS NOT NULL")
def src_text_lines(spark, sf_dir):
    return table(spark, sf_dir, "documents").where("text is not null").select("doc_id", F.size(F.split("text", "\n")).cast("long").alias("lines"))


@query("snk_partitioned_source", "SELECT lang, count(*) AS n FROM documents WHERE lang = 'fr' GROUP BY lang")
def snk_partitioned_source(spark, sf_dir):
    at = scratch(spark)
    table(spark, sf_dir, "documents").select("doc_id", "lang").write.partitionBy("lang").parquet(at)
    return spark.read.schema("doc_id long, lang string").parquet(at).where("lang = 'fr'").groupBy("lang").agg(F.count("*").alias("n"))


# ---------------------------------------------------------------- joins


def _join(name: str, hint: str | None) -> None:
    @query(name, "SELECT p_brand, count(*) AS n, round(sum(l_quantity), 2) AS quantity FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY p_brand")
    def run(spark, sf_dir):
        part = table(spark, sf_dir, "part").select("p_partkey", "p_brand")
        line = table(spark, sf_dir, "lineitem").select("l_partkey", "l_quantity")
        return line.join(part.hint(hint) if hint else part, F.col("l_partkey") == F.col("p_partkey")).groupBy("p_brand").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity"))


_join("jn_hash_part_line", "shuffle_hash")
_join("jn_sort_merge_part_line", "merge")


@query("jn_broadcast_nation", "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name")
def jn_broadcast_nation(spark, sf_dir):
    nation = F.broadcast(table(spark, sf_dir, "nation"))  # 25 rows
    return table(spark, sf_dir, "customer").join(nation, F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("n"))


@query("jn_asof_nearest_east", f"WITH {C_NODES} SELECT u.doc_id, CAST(u.node_id AS INT) AS ctx, min(w.x0 - u.x1) AS gap, CAST(arg_min(w.node_id, w.x0 * 100000 + w.node_id) AS INT) AS nearest FROM node u JOIN node w ON u.doc_id = w.doc_id AND {AXIS_SQL['E']} WHERE u.label = 'img' AND w.label = 'img' GROUP BY ALL")
def jn_asof_nearest_east(spark, sf_dir):
    n = contacts(spark, sf_dir).where("label = 'img'")
    found = axes.pairs(axes.contexts(n), n, "E")
    return found.groupBy("doc_id", F.col("c_node_id").alias("ctx")).agg(F.min(F.col("x0") - F.col("c_x1")).alias("gap"), F.min_by("node_id", F.struct("x0", "node_id")).alias("nearest"))


@query("jn_semi_has_neighbour", f"WITH {C_NODES} SELECT doc_id, CAST(node_id AS INT) AS node_id FROM node u WHERE label = 'img' AND EXISTS (SELECT 1 FROM node w WHERE u.doc_id = w.doc_id AND w.label = 'img' AND {AXIS_SQL['E']})")
def jn_semi_has_neighbour(spark, sf_dir):
    return Engine(contacts(spark, sf_dir)).query("//img[E::img]")


@query("jn_anti_first_column", f"WITH {C_NODES} SELECT doc_id, CAST(node_id AS INT) AS node_id FROM node u WHERE label = 'img' AND NOT EXISTS (SELECT 1 FROM node w WHERE u.doc_id = w.doc_id AND w.label = 'img' AND {AXIS_SQL['W']})")
def jn_anti_first_column(spark, sf_dir):
    return Engine(contacts(spark, sf_dir)).query("//img[not(W::img)]")


# ---------------------------------------------------------------- aggregation


def _sql(name: str, sql: str, oracle: str | None = None) -> None:
    """A query that both engines can read; tables are bound as views of this session."""

    @query(name, oracle or sql)
    def run(spark, sf_dir):
        words = set(sql.replace("(", " ").replace(")", " ").replace(",", " ").split())
        bound = {t: table(spark, sf_dir, t) for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "pages", "labels", "conversations", "benchmark") if t in words}
        text = " ".join("{" + w + "}" if w in bound else w for w in sql.replace("(", " ( ").replace(")", " ) ").replace(",", " , ").split())
        return spark.sql(text, **bound)


_sql("ag_rollup_brand_type", "SELECT p_brand, p_size, count(*) AS n FROM part GROUP BY ROLLUP (p_brand, p_size)")
_sql("ag_cube_flag_status", "SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_quantity) AS q FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
_sql("ag_grouping_sets_segment", "SELECT c_mktsegment, c_nationkey, count(*) AS n FROM customer GROUP BY GROUPING SETS ((c_mktsegment), (c_nationkey), ())")
_sql("ag_distinct_labels", "SELECT count(DISTINCT p_brand) AS brands, count(DISTINCT p_type) AS types FROM part")
_sql("ag_stddev", "SELECT c_mktsegment, round(stddev_pop(c_acctbal), 6) AS sd FROM customer GROUP BY c_mktsegment")
_sql("ag_slope", "SELECT round(regr_slope(p_retailprice, p_size), 9) AS slope FROM part")
_sql("wn_rank_price", "SELECT p_partkey, rank() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC) AS place FROM part")
_sql("wn_ntile_score", "SELECT c_custkey, ntile(7) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey) - 4 AS score FROM customer")
_sql("wn_lag_gap", "SELECT event_id, value - lag(value) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS gap FROM events")
_sql("wn_running_total", "SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING), 2) AS total FROM orders")
_sql("wn_range_price_band", "SELECT p_partkey, count(*) OVER (PARTITION BY p_brand ORDER BY p_size RANGE BETWEEN 5 PRECEDING AND CURRENT ROW) AS near FROM part")
_sql("wn_first_last_cell", "SELECT c_custkey, first_value(c_custkey) OVER w AS first_key, last_value(c_custkey) OVER w AS last_key FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_custkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
_sql("tk_top_prices", "SELECT p_partkey, p_retailprice FROM part ORDER BY p_retailprice DESC, p_partkey LIMIT 10")
_sql("lm_offset_page", "SELECT c_custkey, c_name FROM customer ORDER BY c_custkey LIMIT 20 OFFSET 40")
_sql("tk_top_per_site", "SELECT p_brand, p_partkey, p_retailprice FROM ( SELECT *, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) AS k FROM part ) x WHERE k <= 3", None)
_sql("st_intersect_all", "SELECT c_nationkey AS k FROM customer INTERSECT ALL SELECT s_nationkey FROM supplier")
_sql("st_except_all", "SELECT c_nationkey AS k FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier")
_sql("st_union_all", "SELECT c_nationkey AS k FROM customer UNION ALL SELECT s_nationkey FROM supplier")
_sql("sf_date_order_month", "SELECT date_trunc('month', o_orderdate) AS month, count(*) AS n FROM orders GROUP BY date_trunc('month', o_orderdate)")
_sql("sf_string_name_parts", "SELECT p_partkey, upper(trim(p_name)) AS name, length(p_name) AS size, split_part(p_name, ' ', 1) AS head FROM part")
_sql("sf_math_log_size", "SELECT p_partkey, round(ln(p_size + 1), 9) AS size, greatest(p_size, 10) AS big FROM part")


@query("st_union_axes", f"WITH {C_NODES} SELECT DISTINCT w.doc_id, CAST(w.node_id AS INT) AS node_id FROM node u JOIN node w ON u.doc_id = w.doc_id AND (({AXIS_SQL['N']}) OR ({AXIS_SQL['S']})) WHERE u.label = 'img'")
def st_union_axes(spark, sf_dir):
    n = contacts(spark, sf_dir)
    return axes.image(n.where("label = 'img'"), n, "N").union(axes.image(n.where("label = 'img'"), n, "S")).distinct()


@query("ag_page_extent", f"WITH {C_NODES} SELECT doc_id, min(x0) AS x0, max(x1) AS x1, min(y0) AS y0, max(y1) AS y1 FROM node WHERE label <> 'page' GROUP BY doc_id")
def ag_page_extent(spark, sf_dir):
    """The box around all nodes of a document but its root."""
    return contacts(spark, sf_dir).where("kind <> 'root'").groupBy("doc_id").agg(F.min("x0").alias("x0"), F.max("x1").alias("x1"), F.min("y0").alias("y0"), F.max("y1").alias("y1"))


@query("ag_unpivot_measures", f"WITH {_LINES} SELECT m AS measure, count(*) AS n, round(sum(value), 2) AS total FROM v GROUP BY m")
def ag_unpivot_measures(spark, sf_dir):
    from .sources.drawn import MEASURES

    long_ = table(spark, sf_dir, "lineitem").unpivot([], list(MEASURES), "measure", "value")
    return long_.groupBy("measure").agg(F.count("*").alias("n"), F.round(F.sum("value"), 2).alias("total"))


@query("so_reading_order", f"WITH {C_NODES} SELECT doc_id, CAST(node_id AS INT) AS node_id, row_number() OVER (PARTITION BY doc_id ORDER BY y0, x0, node_id) AS place FROM node")
def so_reading_order(spark, sf_dir):
    return contacts(spark, sf_dir).select("doc_id", "node_id", F.row_number().over(Window.partitionBy("doc_id").orderBy("y0", "x0", "node_id")).alias("place"))


@query("fl_region", f"WITH {C_NODES} SELECT doc_id, CAST(node_id AS INT) AS node_id FROM node WHERE x0 >= 0 AND x1 <= 250 AND y0 >= 0 AND y1 <= 320")
def fl_region(spark, sf_dir):
    return contacts(spark, sf_dir).where("visible and x0 >= 0 and x1 <= 250 and y0 >= 0 and y1 <= 320").select("doc_id", "node_id")


@query("sq_is_north", f"WITH {C_NODES} SELECT u.doc_id, count(*) AS pairs FROM node u JOIN node w ON u.doc_id = w.doc_id AND {AXIS_SQL['N']} WHERE u.label = 'img' AND w.label = 'img' GROUP BY u.doc_id")
def sq_is_north(spark, sf_dir):
    """The north test as a SQL function, which Spark inlines into the plan."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION stands_north(wx0 INT, wx1 INT, wy1 INT, ux0 INT, ux1 INT, uy0 INT) RETURNS BOOLEAN RETURN wy1 <= uy0 AND wx0 >= ux0 AND wx1 <= ux1")
    n = contacts(spark, sf_dir).where("label = 'img'")
    return spark.sql("SELECT u.doc_id, count(*) AS pairs FROM {n} u JOIN {n} w ON u.doc_id = w.doc_id AND stands_north(w.x0, w.x1, w.y1, u.x0, u.x1, u.y0) GROUP BY u.doc_id", n=n)


@query("sf_json_props", "SELECT event_id, json_extract_string(props, '$.' || json_keys(props)[1]) AS first_value FROM events WHERE props IS NOT NULL")
def sf_json_props(spark, sf_dir):
    e = table(spark, sf_dir, "events").where("props is not null")
    keys = F.json_object_keys("props")
    return e.select("event_id", F.element_at(F.from_json("props", "map<string,string>"), F.get(keys, 0)).alias("first_value"))


@query("sf_url_host", "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/:]+)', 1) AS host FROM pages")
def sf_url_host(spark, sf_dir):
    return table(spark, sf_dir, "pages").select("page_id", F.coalesce(F.try_parse_url("url", F.lit("HOST")), F.lit("")).alias("host"))


# ---------------------------------------------------------------- streams (file source, all that is available, then stop)

_HOUR = "SELECT date_trunc('hour', ts) AS start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events WHERE ts IS NOT NULL GROUP BY ALL"


@query("sm_tumbling_hour", _HOUR)
def sm_tumbling_hour(spark, sf_dir):
    return streams.run(streams.tumbling(streams.source(spark, sf_dir, "events")), scratch(spark), "complete").select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "n", F.round("total", 4).alias("total"))


@query("sm_dedup_events", "SELECT DISTINCT event_id, user_id FROM events")
def sm_dedup_events(spark, sf_dir):
    return streams.run(streams.source(spark, sf_dir, "events").select("event_id", "user_id").dropDuplicates(["event_id", "user_id"]), scratch(spark), "append")


@query("sm_pages_titles", f"SELECT page_id AS doc_id, {_DECODE.format(chr(114) + 'egexp_extract(html, ' + chr(39) + '(?s)(?s)<h1>(.*?)</h1>' + chr(39) + ', 1)')} AS heading FROM pages")
def sm_pages_titles(spark, sf_dir):
    """Pages parsed as they arrive; every page is its own document, so no state is kept."""
    nodes = html.pages(streams.source(spark, sf_dir, "pages"))
    return streams.each_batch(nodes, lambda batch: Each(Engine(batch.persist()), "//article/h1").field("heading", "self::node()").records().select("doc_id", "heading"), scratch(spark), "doc_id long, heading string")
