from boxpath.sources import html


def labels(text):
    return [(r[6], r[2]) for r in html.rows(html.parse(text)) if r[5] != "root"]


def test_malformed_html():
    assert labels("<p>a<b>c<p>d") == [("p", 1), ("text", 2), ("b", 2), ("text", 3), ("p", 1), ("text", 2)]
    assert labels("<ul><li>a<li>b</ul>") == [("ul", 1), ("li", 2), ("text", 3), ("li", 2), ("text", 3)]
    assert labels('<script>var t="</p>";</script>') == [("script", 1), ("text", 2)]
    assert labels("</i>x<!-- c -->") == [("text", 1), ("comment", 1)]
    assert labels(None) == [] and labels("") == []


def test_numbers_and_boxes():
    root = html.parse("<div><p>one</p><p>two</p></div>")
    html._place(root, 0, 0, html.WIDTH)
    flat = html.rows(root)
    assert all(r[1] == r[0] + sum(1 for w in flat if w[0] > r[0] and w[1] < r[1]) - r[2] for r in flat)
    p = [r[9] for r in flat if r[6] == "p"]
    assert p[0][3] <= p[1][2]


def test_pages(spark):
    rows = spark.createDataFrame([(1, None, 5), (2, "<h1>a &amp; b</h1>", 6), (None, "", 7)], "page_id long, html string, node_id int")
    out = html.pages(rows).collect()
    assert [r["text"] for r in out if r["kind"] == "text"] == ["a & b"] and sum(r["kind"] == "root" for r in out) == 3
    assert html.pages(rows.limit(0)).collect() == []


def test_deep_pages_are_drawn_whole():
    deep = html.parse("<article><h1>Title</h1>" + "<b>x" * 3000 + "</article>")
    html._place(deep, 0, 0, html.WIDTH)
    drawn = [r for r in html.rows(deep) if r[9]]
    assert max(r[2] for r in drawn) > 3000 and next(r for r in drawn if r[6] == "h1")[9] == (0, 40, 0, 16)


def test_nested_lists_are_not_laid_out_twice_at_every_level():
    page = html.parse("<ul>" + ("<li>" + "y" * 60 + "<li>" + "y" * 60 + "<ul>") * 60)
    html._place(page, 0, 0, html.WIDTH)
    assert all(r[9] for r in html.rows(page) if r[5] == "text")
