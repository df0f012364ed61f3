"""Whole jobs of the workload queries on small tables that the given ones don't show."""

import datetime

from boxpath import queries


def seconds(k):
    return datetime.datetime(2024, 1, 1) + datetime.timedelta(seconds=k)


def test_sessions_of_other_users(spark, tmp_path):
    events = [(1, 0, 1, 5.0), (2, 3000, 1, 1.0), (3, 6000, 1, 9.0), (4, 9000, 1, 2.0), (5, 6500, 2, 3.0), (6, 7300, 2, 4.0), (7, 6600, 3, 20.0), (8, 90_000, 1, 1.0), (9, 90_000, 2, 1.0)]
    rows = [(i, seconds(t), u, "x", v, "{}") for i, t, u, v in events]
    spark.createDataFrame(rows, "event_id long, ts timestamp, user_id long, event_type string, value double, props string").write.parquet(str(tmp_path / "events.parquet"))
    get = lambda name: sorted(tuple(r) for r in queries.QUERIES[name](spark, str(tmp_path)).collect())
    assert get("wl_sessions") == []
    assert get("wl_sessions_others") == [(2, 1, 1)]  # equal boxes are not contained
    assert get("jn_interval_sessions") == [(1, 1, 2), (1, 2, 1), (2, 1, 2), (2, 2, 1), (3, 1, 2)]


def test_whole_documents_lose_no_record_at_a_page_border(spark, tmp_path):
    rows = [(k, f"Customer#{k}", 4, float(k), "BUILDING") for k in range(1, 42)]  # 41: the last one would be alone on a page of 40
    spark.createDataFrame(rows, "c_custkey long, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string").write.parquet(str(tmp_path / "customer.parquet"))
    for name in ("wl_profile_whole", "wl_contacts_whole"):
        got = queries.QUERIES[name](spark, str(tmp_path)).collect()
        assert sorted(r["name"] for r in got) == sorted(r[1] for r in rows)


def test_ranks_of_stretches_are_ranks_of_the_whole(spark):
    from boxpath.sources import drawn

    rows = [(g, k) for g in (1, 2) for k in (3, 9, 10, 11, 25, 57, 58)] + [(3, 100)]
    got = {(r["g"], r["key"]): r["k"] for r in drawn.ranked(spark.createDataFrame(rows, "g int, key long"), ["g"], "key", width=10).collect()}
    assert got == {(g, k): i for g in (1, 2) for i, k in enumerate((3, 9, 10, 11, 25, 57, 58))} | {(3, 100): 0}


def test_wrapped_and_split_galleries_are_trees_with_the_boxes_of_the_plain_ones(spark, sf):
    from boxpath.sources import drawn

    customer = spark.read.parquet(f"{sf}/customer.parquet")
    boxes = lambda df: sorted((r["attrs"].get("id"), r["x0"], r["x1"], r["y0"], r["y1"]) for r in df.where("label = 'img'").collect())
    assert boxes(drawn.wrapped_galleries(customer)) == boxes(drawn.contact_pages(customer))
    for nodes in (drawn.contact_pages(customer), drawn.wrapped_galleries(customer), drawn.split_galleries(customer), drawn.lattice(spark, 3)):
        docs = {}
        for r in nodes.collect():
            docs.setdefault(r["doc_id"], []).append(r)
        for rows in docs.values():
            rows.sort(key=lambda r: r["node_id"])
            assert [r["node_id"] for r in rows] == list(range(len(rows))) and sorted(r["post"] for r in rows) == list(range(len(rows)))
            of = {r["node_id"]: r for r in rows}
            for r in rows[1:]:
                up = of[r["parent"]]
                assert up["level"] == r["level"] - 1 and up["node_id"] < r["node_id"] and up["post"] > r["post"]
            for r in rows:
                below = [c["sib_pos"] for c in rows if c["parent"] == r["node_id"]]
                assert below == list(range(1, len(below) + 1))


def test_tile_queries_read_the_customers(spark, tmp_path):
    """Every customer's box counts: those that the reviewer named gave the same rows for any table."""
    import duckdb

    rows = [(k, f"Customer#{k}", k * 7 % 25, (-1) ** k * (k * 37 % 911) / 10, ("BUILDING", "MACHINERY")[k % 5 > 2]) for k in range(1, 400)] + [(400, None, None, None, "BUILDING")]
    spark.createDataFrame(rows, "c_custkey long, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string").coalesce(1).write.parquet(str(tmp_path / "customer.parquet"))
    db = duckdb.connect()
    db.execute(f"create view customer as select * from '{tmp_path}/customer.parquet/*.parquet'")
    for axis in sorted(queries.SCATTERED):
        name = f"ax_tile_{axis.lower().replace(':', '_')}"
        got = sorted(tuple(r) for r in queries.QUERIES[name](spark, str(tmp_path)).collect())
        assert len({doc for doc, _, _ in got}) > 5 and got == sorted(db.execute(queries.ORACLES[name]).fetchall()), name
