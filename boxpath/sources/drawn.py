"""Documents drawn from tables: boxes by integer arithmetic on keys and row numbers, as a visual node table.

Columns: doc_id, node_id (preorder), post, level, parent, sib_pos, kind, label,
attrs, text, visible, x0, x1, y0, y1; boxes are null where a node is not drawn.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

COLUMNS = ["doc_id", "node_id", "post", "level", "parent", "sib_pos", "kind", "label", "attrs", "text", "visible", "x0", "x1", "y0", "y1"]
MEASURES = ("l_quantity", "l_extendedprice", "l_discount", "l_tax")
CONTACTS_A_PAGE = 40
RECORDS_A_SITE = 40


def node(node_id, level: int, below, parent, sib_pos, kind: str, label: str, text=None, box=None, attrs=None) -> Column:
    """One node as a struct; below is the number of nodes under it, which fixes its postorder number."""
    lit = lambda v, t: (v if isinstance(v, Column) else F.lit(v)).cast(t)
    x0, x1, y0, y1 = box or (None, None, None, None)
    pairs = [v for k, w in (attrs or {}).items() for v in (F.lit(k), lit(w, "string"))]
    return F.struct(
        lit(node_id, "int").alias("node_id"), (lit(node_id, "int") + lit(below, "int") - level).alias("post"), lit(level, "int").alias("level"),
        lit(parent, "int").alias("parent"), lit(sib_pos, "int").alias("sib_pos"), F.lit(kind).alias("kind"), F.lit(label).alias("label"),
        (F.create_map(*pairs) if pairs else F.create_map().cast("map<string,string>")).alias("attrs"), lit(text, "string").alias("text"), F.lit(box is not None).alias("visible"),
        lit(x0, "int").alias("x0"), lit(x1, "int").alias("x1"), lit(y0, "int").alias("y0"), lit(y1, "int").alias("y1"),
    )


def unfold(rows: DataFrame, nodes: Column) -> DataFrame:
    """One row per struct of the array `nodes`."""
    return rows.select("doc_id", F.explode(nodes).alias("n")).select("doc_id", "n.*")


def order_sheets(lineitem: DataFrame) -> DataFrame:
    """A grid for each order: corner, four column headers, a row header and four values a line.

    Cell (r, k) stands at x 100k..100k+90, y 20r..20r+16. Nodes: page 0, table 1, row r at 2 + 6r, its cells after it.
    """
    total = [F.col(c) for c in lineitem.columns]
    lines = lineitem.withColumn("doc_id", F.col("l_orderkey")).withColumn("slot", F.row_number().over(Window.partitionBy("doc_id").orderBy(*total)))
    lines = lines.withColumn("n", F.count("*").over(Window.partitionBy("doc_id")))
    cell = lambda r, k, text: node(2 + 6 * r + 1 + k, 3, 0, 2 + 6 * r, k + 1, "text", "text", text, (100 * k, 100 * k + 90, 20 * r, 20 * r + 16))
    row = lambda r: node(2 + 6 * r, 2, 5, 1, r + 1, "element", "tr", None, (F.lit(0), F.lit(490), 20 * r, 20 * r + 16))
    s = F.col("slot")
    body = F.array(row(s), cell(s, 0, F.concat(F.lit("line "), s.cast("string"))), *[cell(s, k + 1, F.col(m).cast("string")) for k, m in enumerate(MEASURES)])
    n, high = F.col("n"), 20 * F.col("n") + 16
    zero = F.lit(0)
    page = (F.lit(0), F.lit(490), zero, high)
    top = F.array(
        node(0, 0, 6 * n + 7, None, 1, "root", "page", None, page),
        node(1, 1, 6 * n + 6, 0, 1, "element", "table", None, page),
        row(zero), cell(zero, 0, F.lit("corner")), *[cell(zero, k + 1, F.lit(m)) for k, m in enumerate(MEASURES)],
    )
    return unfold(lines, F.when(s == 1, F.concat(top, body)).otherwise(body))


RANK_WIDTH = 100_000


def ranked(rows: DataFrame, by: list[str], key: str, width: int = RANK_WIDTH) -> DataFrame:
    """rows with k, the number (from 0) of each in the order of an integer key among those of equal `by`.

    There may be few groups, however many rows; so stretches of the key are numbered on their own, and each begins
    with the count of the stretches before it.
    """
    rows = rows.withColumn("_b", F.floor(F.col(key) / width))
    counts = rows.groupBy(*by, "_b").agg(F.count("*").alias("_n"))
    before = counts.withColumn("_before", F.coalesce(F.sum("_n").over(Window.partitionBy(*by).orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).drop("_n")
    own = rows.withColumn("k", F.row_number().over(Window.partitionBy(*by, "_b").orderBy(key)) - 1)
    return own.join(before, [*by, "_b"]).withColumn("k", (F.col("k") + F.col("_before")).cast("int")).drop("_b", "_before")


def _paged(rows: DataFrame, most: int | None) -> tuple[DataFrame, Column]:
    """rows with i, the place on the page of record k, and the page's number; one page holds all where most is None."""
    k = F.col("k")
    return rows.withColumn("i", (k if most is None else k % most).cast("int")), F.lit(0) if most is None else F.floor(k / most)


def contact_pages(customer: DataFrame, most: int | None = CONTACTS_A_PAGE) -> DataFrame:
    """Galleries of photo, name and balance, in three arrangements (grid of 4, column, strip), `most` to a page (None: whole galleries).

    doc_id = 3 * (segment rank * 1e6 + page) + arrangement. The photo (100 x 100) has its name and balance south of it
    and narrower than itself. Nodes: page 0, then for contact i a div at 4i + 1, photo, name, balance.
    """
    segments = customer.select("c_mktsegment").distinct().withColumn("s", F.dense_rank().over(Window.orderBy("c_mktsegment")))  # a handful of rows
    kind = F.pmod(F.col("c_custkey"), F.lit(3))
    rows = ranked(customer.join(F.broadcast(segments), "c_mktsegment").withColumn("kind", kind), ["c_mktsegment", "kind"], "c_custkey")
    rows, page = _paged(rows, most)
    rows = rows.withColumn("doc_id", (3 * (F.col("s") * 1_000_000 + page) + F.col("kind")).cast("long"))
    rows = rows.withColumn("n", F.count("*").over(Window.partitionBy("doc_id")))
    i = F.col("i")
    col = F.when(F.col("kind") == 0, i % 4).when(F.col("kind") == 1, 0).otherwise(i)
    line = F.when(F.col("kind") == 0, F.floor(i / 4)).when(F.col("kind") == 1, i).otherwise(0)
    x, y, at = (120 * col + 10).cast("int"), (150 * line + 10).cast("int"), 4 * i + 1
    body = F.array(
        node(at, 1, 3, 0, i + 1, "element", "div", None, (x, x + 100, y, y + 140)),
        node(at + 1, 2, 0, at, 1, "element", "img", None, (x, x + 100, y, y + 100), {"id": F.col("c_custkey")}),
        node(at + 2, 2, 0, at, 2, "text", "text", F.col("c_name"), (x + 5, x + 85, y + 102, y + 118)),
        node(at + 3, 2, 0, at, 3, "text", "text", F.col("c_acctbal"), (x + 5, x + 65, y + 120, y + 136)),
    )
    n = F.col("n")
    wide = F.when(F.col("kind") == 0, 490).when(F.col("kind") == 1, 130).otherwise(120 * n + 10)
    high = F.when(F.col("kind") == 0, 150 * F.ceil(n / 4) + 10).when(F.col("kind") == 1, 150 * n + 10).otherwise(160)
    top = F.array(node(0, 0, 4 * n, None, 1, "root", "page", None, (F.lit(0), wide.cast("int"), F.lit(0), high.cast("int"))))
    return unfold(rows, F.when(i == 0, F.concat(top, body)).otherwise(body))


def profile_lists(customer: DataFrame, most: int | None = RECORDS_A_SITE) -> DataFrame:
    """Profiles one below the other, `most` to a page (None: whole lists): a photo, and east of it name, balance and segment.

    doc_id = nation * 1e6 + page; record i: photo at x 10..110, y 150i+10..150i+110; texts at x 130, 20 apart.
    Nodes: page 0, then photo 4i + 1 and three texts, all children of the page.
    """
    rows = ranked(customer, ["c_nationkey"], "c_custkey")
    rows, page = _paged(rows, most)
    rows = rows.withColumn("doc_id", (F.col("c_nationkey") * 1_000_000 + page).cast("long"))
    rows = rows.withColumn("n", F.count("*").over(Window.partitionBy("doc_id")))
    i = F.col("i")
    y, at = 150 * i + 10, 4 * i + 1
    texts = [node(at + 1 + j, 1, 0, 0, 4 * i + 2 + j, "text", "text", F.col(c), (F.lit(130), F.lit(330), y + 20 * j, y + 20 * j + 16)) for j, c in enumerate(("c_name", "c_acctbal", "c_mktsegment"))]
    body = F.array(node(at, 1, 0, 0, 4 * i + 1, "element", "img", None, (F.lit(10), F.lit(110), y, y + 100), {"id": F.col("c_custkey")}), *texts)
    n = F.col("n")
    top = F.array(node(0, 0, 4 * n, None, 1, "root", "page", None, (F.lit(0), F.lit(400), F.lit(0), 150 * n + 10)))
    return unfold(rows, F.when(i == 0, F.concat(top, body)).otherwise(body))


def product_sites(part: DataFrame, most: int | None = RECORDS_A_SITE) -> DataFrame:
    """Shop pages by brand, `most` products each (None: whole sites): photo, name east of it, price below the name; sponsor boxes at the left.

    doc_id = brand number * 1e6 + page. Three DOM encodings (brand number mod 3): flat; name and price under a div;
    price before name in document order. Every fifth product has a sponsor (photo and text) beside it that shares the
    tags of a product, which paths over tags alone pick up.
    """
    number = F.regexp_extract("p_brand", r"(\d+)", 1).cast("int")
    rows = ranked(part.withColumn("brand", number), ["brand"], "p_partkey")
    rows, page = _paged(rows, most)
    rows = rows.withColumn("doc_id", (F.col("brand") * 1_000_000 + page).cast("long"))
    rows = rows.withColumn("n", F.count("*").over(Window.partitionBy("doc_id"))).withColumn("form", F.col("brand") % 3)
    i, form = F.col("i"), F.col("form")
    y, at = 130 * i + 10, 7 * i + 1
    name_first = form != 2
    name_at, price_at = F.when(name_first, at + 3).otherwise(at + 4), F.when(name_first, at + 4).otherwise(at + 3)
    photo = node(at + 1, 2, 0, at, 1, "element", "img", None, (F.lit(200), F.lit(300), y, y + 100), {"id": F.col("p_partkey")})
    info = node(at + 2, 2, 2, at, 2, "element", "div", None, (F.lit(320), F.lit(620), y, y + 100))
    name = node(name_at, 3, 0, at + 2, F.when(name_first, 1).otherwise(2), "text", "text", F.col("p_name"), (F.lit(320), F.lit(620), y, y + 16))
    price = node(price_at, 3, 0, at + 2, F.when(name_first, 2).otherwise(1), "text", "text", F.col("p_retailprice"), (F.lit(320), F.lit(420), y + 30, y + 46))
    holder = node(at, 1, 6, 0, i + 1, "element", "div", None, (F.lit(10), F.lit(620), y, y + 100))
    seen = F.col("i") % 5 == 0
    sponsor = node(at + 5, 2, 0, at, 3, "element", "img", None, (F.lit(20), F.lit(60), y + 10, y + 50), {"id": F.lit("sponsor")})
    note = node(at + 6, 2, 0, at, 4, "text", "text", F.lit("sponsored"), (F.lit(70), F.lit(190), y + 10, y + 26))
    hidden = [s.withField("visible", F.lit(False)).withField("x0", F.lit(None).cast("int")).withField("x1", F.lit(None).cast("int")).withField("y0", F.lit(None).cast("int")).withField("y1", F.lit(None).cast("int")) for s in (sponsor, note)]
    body = F.array(holder, photo, info, name, price, F.when(seen, sponsor).otherwise(hidden[0]), F.when(seen, note).otherwise(hidden[1]))
    n = F.col("n")
    top = F.array(node(0, 0, 7 * n, None, 1, "root", "page", None, (F.lit(0), F.lit(640), F.lit(0), 130 * n + 10)))
    return unfold(rows, F.when(i == 0, F.concat(top, body)).otherwise(body))


def lattice(spark, most: int = 6) -> DataFrame:
    """One document with a box for every pair of intervals over 0..most: all relations of boxes occur in it. Numbers follow x0, x1, y0, y1."""
    ends = [(a, b) for a in range(most + 1) for b in range(a + 1, most + 1)]
    n = len(ends) ** 2
    k = F.col("id").cast("int")
    side = lambda j, at: F.element_at(F.array(*[F.lit(e[j]) for e in ends]), at + 1)
    x, y = (k / len(ends)).cast("int"), k % len(ends)
    page = node(0, 0, n, None, 1, "root", "page", None, (F.lit(0), F.lit(most), F.lit(0), F.lit(most)))
    box_ = node(k + 1, 1, 0, 0, k + 1, "element", "box", None, (side(0, x), side(1, x), side(0, y), side(1, y)))
    rows = spark.range(n).withColumn("doc_id", F.lit(0).cast("long"))
    return unfold(rows, F.when(k == 0, F.array(page, box_)).otherwise(F.array(box_)))


SCATTER_WIDTH = 7


def scattered_boxes(customer: DataFrame) -> DataFrame:
    """A box for every customer on the pages of contact_pages, where its balance puts it: small boxes on a small page, so that all tile relations occur.

    c = |balance| in cents: x0 = c mod 7, y0 = c / 7 mod 7; 1 + nation mod 4 wide, 1 + key mod 4 high. Nodes: page 0, then box i + 1.
    """
    segments = customer.select("c_mktsegment").distinct().withColumn("s", F.dense_rank().over(Window.orderBy("c_mktsegment")))  # a handful of rows
    kind = F.pmod(F.col("c_custkey"), F.lit(3))
    rows = ranked(customer.join(F.broadcast(segments), "c_mktsegment").withColumn("kind", kind), ["c_mktsegment", "kind"], "c_custkey")
    rows, page = _paged(rows, CONTACTS_A_PAGE)
    rows = rows.withColumn("doc_id", (3 * (F.col("s") * 1_000_000 + page) + F.col("kind")).cast("long"))
    rows = rows.withColumn("n", F.count("*").over(Window.partitionBy("doc_id"))).withColumn("cents", F.abs(F.round(F.col("c_acctbal") * 100).cast("long")))
    i, n, cents, most = F.col("i"), F.col("n"), F.col("cents"), SCATTER_WIDTH
    x, y = cents % most, F.floor(cents / most) % most
    page = node(0, 0, n, None, 1, "root", "page", None, (F.lit(0), F.lit(most + 3), F.lit(0), F.lit(most + 3)))
    box_ = node(i + 1, 1, 0, 0, i + 1, "element", "box", None, (x, x + 1 + F.col("c_nationkey") % 4, y, y + 1 + F.col("c_custkey") % 4))
    return unfold(rows, F.when(i == 0, F.array(page, box_)).otherwise(F.array(box_)))


def wrapped_galleries(customer: DataFrame, every: int = 3) -> DataFrame:
    """contact_pages with an undrawn element wrapped around every third contact of a page (the first, the fourth, ...): other trees, the same boxes."""
    nodes = contact_pages(customer)
    contact = F.floor((F.col("node_id") - 1) / 4)  # of the nodes below the page
    before = F.floor((contact + every - 1) / every)  # wrappers before this contact
    inside = contact % every == 0
    shift = F.when(F.col("kind") == "root", 0).otherwise(before + F.when(inside, 1).otherwise(0)).cast("int")
    at = F.col("node_id") + shift
    n = F.count("*").over(Window.partitionBy("doc_id")) - 1
    below = F.when(F.col("kind") == "root", n + F.ceil(n / 4 / every)).when(F.col("label") == "div", 3).otherwise(0)
    level = F.col("level") + F.when((F.col("kind") != "root") & inside, 1).otherwise(0)
    up = F.when(F.col("kind") == "root", F.lit(None)).when(F.col("label") == "div", F.when(inside, at - 1).otherwise(0)).otherwise(F.col("parent") + shift)
    place = F.when((F.col("label") == "div") & inside, 1).otherwise(F.col("sib_pos"))
    own = nodes.withColumns({"at": at, "below": below, "lv": level, "up": up.cast("int"), "place": place.cast("int"), "wrap": inside & (F.col("label") == "div")})
    moved = own.select("doc_id", F.col("at").alias("node_id"), (F.col("at") + F.col("below") - F.col("lv")).cast("int").alias("post"), F.col("lv").cast("int").alias("level"), F.col("up").alias("parent"), F.col("place").alias("sib_pos"), *[c for c in COLUMNS if c not in ("doc_id", "node_id", "post", "level", "parent", "sib_pos")])
    wraps = own.where("wrap").select(
        "doc_id", (F.col("at") - 1).alias("node_id"), (F.col("at") - 1 + 4 - 1).cast("int").alias("post"), F.lit(1).alias("level"), F.lit(0).alias("parent"), F.col("sib_pos"),
        F.lit("element").alias("kind"), F.lit("section").alias("label"), F.create_map().cast("map<string,string>").alias("attrs"), F.lit(None).cast("string").alias("text"), F.lit(False).alias("visible"),
        *[F.lit(None).cast("int").alias(c) for c in ("x0", "x1", "y0", "y1")],
    )
    return moved.unionByName(wraps)


def split_galleries(customer: DataFrame) -> DataFrame:
    """Grid galleries whose markup has the photos of a line in one row element and the names in the next: a record is split over two subtrees.

    doc_id = segment rank * 1e6 + page of 40; line L has up to four contacts; rows are at 10 L + 1 and after its photos.
    """
    segments = customer.select("c_mktsegment").distinct().withColumn("s", F.dense_rank().over(Window.orderBy("c_mktsegment")))  # a handful of rows
    rows = ranked(customer.join(F.broadcast(segments), "c_mktsegment"), ["c_mktsegment"], "c_custkey")
    rows, page = _paged(rows, CONTACTS_A_PAGE)
    rows = rows.withColumn("doc_id", (F.col("s") * 1_000_000 + page).cast("long")).withColumn("n", F.count("*").over(Window.partitionBy("doc_id")))
    i, n = F.col("i"), F.col("n")
    line, col = F.floor(i / 4).cast("int"), i % 4
    m = F.least(F.lit(4), n - 4 * line)
    x, y, base = (120 * col + 10).cast("int"), (150 * line + 10).cast("int"), 10 * line + 1
    photos, names = base, base + m + 1
    band = lambda at, place, y0, y1: node(at, 1, m, 0, place, "element", "tr", None, (F.lit(10), (120 * m).cast("int"), y0, y1))
    body = F.array(
        node(photos + 1 + col, 2, 0, photos, col + 1, "element", "img", None, (x, x + 100, y, y + 100), {"id": F.col("c_custkey")}),
        node(names + 1 + col, 2, 0, names, col + 1, "text", "text", F.col("c_name"), (x + 5, x + 85, y + 102, y + 118)),
    )
    bands = F.array(band(photos, 2 * line + 1, y, y + 100), band(names, 2 * line + 2, y + 102, y + 118))
    total = 2 * n + 2 * F.ceil(n / 4)
    top = F.array(node(0, 0, total, None, 1, "root", "page", None, (F.lit(0), F.lit(490), F.lit(0), (150 * F.ceil(n / 4) + 10).cast("int"))))
    return unfold(rows, F.when(i == 0, F.concat(top, bands, body)).when(col == 0, F.concat(bands, body)).otherwise(body))


def sessions(events: DataFrame, gap_seconds: int = 3600) -> DataFrame:
    """Sessions of a user as boxes: x = seconds (nearest), y = value range in cents (both ends included, so a single event has width 1)."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    t = F.bround(F.unix_micros(F.col("ts").cast("timestamp")) / 1e6).cast("long")
    rows = events.where("ts is not null").withColumn("t", t).withColumn("new", F.coalesce((F.col("t") - F.lag("t").over(w) > gap_seconds).cast("int"), F.lit(1)))
    rows = rows.withColumn("session", F.sum("new").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    cents = F.round(F.col("value") * 100).cast("long")
    return rows.groupBy("user_id", "session").agg(F.min("t").alias("x0"), (F.max("t") + 1).alias("x1"), F.min(cents).alias("y0"), (F.max(cents) + 1).alias("y1"))
