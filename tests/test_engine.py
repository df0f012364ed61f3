import pytest
from brute import paths

from boxpath.plans import grammar as G
from boxpath.plans.engine import Engine, local
from boxpath.sources import drawn

PATHS = [
    "//img", "/CD::img[N|S::img]", "//div[not(E::div)]", "//img/S::text[N,1]", "//text[position() mod 2 = 1]", "/descendant::text[posFromN() = lastFromN()][last()]",
    "//img[E::img and not(W::img)] | //text[S,1]", "//text/ancestor::div/preceding-sibling::div[1]", "//div[count(E::div) > 1]", "//img/NE:E::text", "//div/EQ::node()", "//text/CR::*",
]


@pytest.fixture(scope="module")
def pages(spark, sf):
    nodes = drawn.contact_pages(spark.read.parquet(f"{sf}/customer.parquet").where("c_custkey < 60")).persist()
    docs = {}
    for r in nodes.collect():
        docs.setdefault(r["doc_id"], []).append(r.asDict())
    return Engine(nodes), {k: sorted(v, key=lambda n: n["node_id"]) for k, v in docs.items()}


@pytest.mark.parametrize("path", PATHS)
def test_paths_equal_plain_evaluation(pages, path):
    engine, docs = pages
    found = sorted((r["doc_id"], r["node_id"]) for r in engine.query(path).collect())
    assert found == sorted((d, i) for d, nodes in docs.items() for i in paths(nodes, G.parse(path), [0]))


def test_fragments_and_steps():
    assert G.fragment(G.parse("//a[not(b) and N::c]")) == "core"
    assert G.fragment(G.parse("//a[N|S::b]")) == "middle"
    assert G.fragment(G.parse("//a[contains(b, 'x')]")) == "full"
    assert G.steps(G.parse("/a/b[c]")) == 3
    assert G.optimize(G.parse("//a[b]")).steps[0].axis == "descendant"
    assert len(G.optimize(G.parse("//a[1]")).steps) == 2


@pytest.mark.parametrize("text", ["//N:E:S::a", "//a[", "foo(1)", "//a b", "count()", "//nowhere::a"])
def test_errors_name_the_column(text):
    with pytest.raises(G.PathError, match="column"):
        G.parse(text)


@pytest.mark.parametrize("path,scans", [("//img[E::img]", 2), ("//div[E::div and S::div]", 3), ("//img/S::text[N,1]", 2), ("//div[count(E::div) > 1]", 3), ("//text[not(W::*)][N::*]", 3)])
def test_plans_shuffle_once_by_document(spark, sf, tmp_path, path, scans):
    """Each read of the node table is dealt by document (once, where the table is kept so), and no other exchange is made."""
    stored = str(tmp_path / "nodes")
    drawn.contact_pages(spark.read.parquet(f"{sf}/customer.parquet")).write.parquet(stored)
    plan = Engine(local(spark.read.parquet(stored))).query(path)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange ") == plan.count("Exchange hashpartitioning(doc_id") == plan.count("FileScan") == scans
    assert not any(x in plan for x in ("Broadcast", "CartesianProduct", "NestedLoop"))


def test_attributes_are_nodes_where_they_exist(spark):
    from boxpath.sources import html

    page = '<html><body><div><a href="x">l</a></div><div><a>l</a></div><div class="">e</div></body></html>'
    e = Engine(html.pages(spark.createDataFrame([(1, "u", page)], "page_id long, url string, html string")).persist())
    n = lambda path: e.query(path).count()
    one = lambda x: e.value(x).first()["value"]
    assert n("//div[a/@href]") == 1 and n("//a/@href") == 1 and n("//div[@class]") == 1 and n("//div[not(@class)]") == 2
    assert one("count(//a/@href)") == 1 and one("boolean(//a/@nope)") is False and one("string(//a/@href)") == "x"


def test_sets_in_brackets_have_positions_of_their_own(pages):
    engine, docs = pages
    for path, want in (("(//img)[2]", lambda n: [x["node_id"] for x in n if x["label"] == "img"][1:2]), ("(//div/text)[last()]", lambda n: [x["node_id"] for x in n if x["label"] == "text"][-1:]), ("(//img)[1]/..", lambda n: [1])):
        got = sorted((r["doc_id"], r["node_id"]) for r in engine.query(path).collect())
        assert got == sorted((d, i) for d, nodes in docs.items() for i in want(nodes))
    with pytest.raises(G.PathError, match="column"):
        G.parse("(1 + 2)[1]")


def test_numbers_are_written_and_rounded_at_any_size(pages):
    engine, _ = pages
    one = lambda e: engine.value(e).first()["value"]
    assert one("string(0.00001)") == "0.00001" and one("string(100000000000000000000)") == "100000000000000000000"
    assert one("string(0.1 + 0.2)") == "0.30000000000000004" and one("string(-2.50)") == "-2.5" and one("string(7)") == "7" and one("string(-0.0)") == "0"
    assert one("floor(100000000000000000000)") == 1e20 and one("ceiling(1.2)") == 2 and one("5 mod (1 div 0)") == 5 and one("-5 mod 3") == -2
    assert one("position()") == 1 and one("last()") == 1


def test_values(pages):
    engine, _ = pages
    one = lambda e: engine.value(e).first()["value"]
    assert one("substring('12345', 1.5, 2.6)") == "234"
    assert one("translate('bar', 'abc', 'AB')") == "BAr"
    assert one("1 div 0") == float("inf") and one("-5 mod 3") == -2
    assert one("number('1e3') = number('1e3')") is False
    assert one("substring-before('abc', 'x')") == ""
    assert one("round(2.5)") == 3 and one("floor(-1.5)") == -2


def test_sweeps_select_what_joins_select(spark):
    import random

    from boxpath.plans.engine import Engine, Options
    from boxpath.sources import drawn

    rng = random.Random(5)
    rows = []
    for doc, side, count in ((1, 8, 60), (2, 40, 150), (3, 9, 1), (4, 5, 33)):
        rows.append((doc, 0, count, 0, None, 1, "root", "page", {}, None, True, 0, side, 0, side))
        for k in range(1, count + 1):
            x, y = rng.randrange(side), rng.randrange(side)
            box = (None,) * 4 if k % 11 == 0 else (x, x + rng.randint(0 if doc == 4 else 1, side), y, y + rng.randint(1, 4))
            text = rng.random() < 0.5
            rows.append((doc, k, k - 1, 1, 0, k, "text" if text else "element", "text" if text else "img", {}, f"t{k}", box[0] is not None, *box))
    schema = "doc_id long, node_id int, post int, level int, parent int, sib_pos int, kind string, label string, attrs map<string,string>, text string, visible boolean, x0 int, x1 int, y0 int, y1 int"
    nodes = spark.createDataFrame(rows, schema).select(*drawn.COLUMNS).persist()
    get = lambda path, sweep: sorted(tuple(r) for r in Engine(nodes, Options(sweep=sweep)).query(path).collect())
    for path in ("//img[N|S|E|W::img]", "//img[not(S|E::text)]", "//img/S::text[N,1]", "//img/N::text[S,1]", "//img/E::*[W,1]", "//text/W::img[E,1][N,1]"):
        assert get(path, True) == get(path, False) != [], path
    for a, b in ((Engine(nodes, Options(sweep=s)).reaching(tree, nodes.where("label = 'img'")) for s in (True, False)) for tree in [Engine_tree("S::text[N,1]")]):
        pairs = lambda df: sorted((r["doc_id"], r["node_id"], r["t_node_id"]) for r in df.collect())
        assert pairs(a) == pairs(b) != []


def Engine_tree(path):
    from boxpath.plans import grammar as G

    return G.optimize(G.parse(path))


def test_a_whole_gallery_makes_no_pairs(spark, tmp_path):
    """Before, the join of one column of 4000 photos with its texts made some 16 million pairs."""
    from boxpath import queries

    spark.range(3, 12_001, 3).selectExpr("id as c_custkey", "concat('c', id) as c_name", "1 as c_nationkey", "1.5 as c_acctbal", "'BUILDING' as c_mktsegment").write.parquet(str(tmp_path / "customer.parquet"))
    found = queries.QUERIES["wl_contacts_whole"](spark, str(tmp_path))
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert "FlatMapCoGroupsInArrow" in plan and found.where("name = concat('c', photo)").count() == 4000
