"""Queries against their SQL on tables whose rows the examples' constants don't fit."""

import shutil

import duckdb
import pyarrow as pa
import pyarrow.compute as pc
import pyarrow.parquet as pq
import pytest

import __spark_entry__ as entry

SMALL = "/root/testdata/sf0.001"


def same(spark, d, name):
    """The rows of a query, which are those of its SQL."""
    df = entry.queries()[name](spark, d)
    con = duckdb.connect()
    for t in ("part", "orders", "lineitem", "customer", "supplier", "region", "nation", "events"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{d}/{t}.parquet'")
    cur = con.execute(entry.oracle_sql()[name])
    cols = [c[0] for c in cur.description]
    rows = [tuple(r[c] for c in cols) for r in df.collect()]
    assert sorted(map(repr, rows)) == sorted(map(repr, cur.fetchall()))
    return rows


def tables(tmp_path, **changed):
    """The small tables, some of them by others."""
    d = tmp_path / "tables"
    shutil.copytree(SMALL, d)
    for name, make in changed.items():
        old = pq.read_table(f"{SMALL}/{name}.parquet")
        (d / f"{name}.parquet").chmod(0o644)
        pq.write_table(make(old), d / f"{name}.parquet")
    return str(d)


@pytest.mark.parametrize("name", ["maint_insert_m", "maint_insert_effect", "maint_heights", "insert_semantics", "insert_new_root_dv", "insert_dr", "maint_insert_topo_valid"])
def test_insertion_under_a_course_that_the_department_lacks(spark, name):
    assert same(spark, SMALL, name)


def test_insertion_is_done_in_the_department_that_has_the_course(spark):
    from dagview import queries as Q
    from dagview.relational import deletions, insertions

    dept, s, p, out = Q._placed(spark, SMALL)
    assert dept != Q.DEPT and p.result.r.join(s.edges.selectExpr("cid AS node_id"), "node_id", "left_semi").count() == 1
    assert p.nodes.join(s.nodes, "node_id", "left_semi").count() == 0
    assert deletions.verify(s, p.dv, insertions.apply_inserts(s.base, out.frames), p.nodes) == 0


@pytest.mark.parametrize("name", ["insert_dr", "insert_semantics"])
def test_insertion_without_a_target_is_no_result(spark, tmp_path, name):
    from dagview.update.plan import Rejected

    d = tables(tmp_path, part=lambda part: part.filter(pc.field("p_partkey") != 11))
    with pytest.raises(Rejected, match="course 11"):
        entry.queries()[name](spark, d)


@pytest.mark.parametrize("name", ["insert_dr", "insert_semantics"])
def test_insertion_that_is_not_translated_is_no_result(spark, monkeypatch, name):
    from dagview import queries as Q
    from dagview.relational import insertions
    from dagview.update.plan import Rejected

    monkeypatch.setattr(insertions, "translate_inserts", lambda *a, **k: insertions.InsertOutcome("unknown"))
    monkeypatch.setattr(Q, "_KEPT", {k: v for k, v in Q._KEPT.items() if k[2:] != ("placed",)})
    with pytest.raises(Rejected, match="unknown"):
        entry.queries()[name](spark, SMALL)


def test_subtree_of_a_course_that_the_department_lacks(spark):
    assert same(spark, SMALL, "subtree_edges") == []


def test_existing_root_in_another_department(spark, tmp_path):
    def more(part):
        row = part.slice(0, 1).to_pylist()[0] | {"p_partkey": 1783}
        return pa.concat_tables([part, pa.Table.from_pylist([row], part.schema)])

    assert same(spark, tables(tmp_path, part=more), "insert_existing_root_dv")


def test_single_deletion_where_f_does_not_agree(spark, tmp_path):
    def other(orders):
        rows = [r | ({"o_custkey": 6} if r["o_orderkey"] in (159, 162) else {}) for r in orders.to_pylist()]
        return pa.Table.from_pylist([r for r in rows if r["o_custkey"] != 6 or r["o_orderkey"] in (159, 162)], orders.schema)

    assert same(spark, tables(tmp_path, orders=other), "delete_dr_single") == [("H", "159|162")]


def test_insert_sweep_counts_edges_and_pairs(spark):
    assert [r[3] for r in same(spark, SMALL, "w6_insert_sweep")][-1] == 1


def test_naive_evaluation_has_no_bound_of_its_own():
    from dagview.baselines.naive import Naive

    assert Naive(None).most is None


@pytest.mark.parametrize("name", ["closure_sql_cte", "xpath_sql_cte"])
def test_recursive_sql_beyond_sparks_row_limit(spark, name):
    limit = "spark.sql.cteRecursionRowLimit"
    before = spark.conf.get(limit)
    spark.conf.set(limit, "100")
    try:
        same(spark, SMALL, name)
        assert spark.conf.get(limit) == "100"
    finally:
        spark.conf.set(limit, before)


def test_unfolded_tree_is_written_once(spark):
    from dagview import queries as Q
    from dagview.baselines.tree_eval import tree_store

    tree = tree_store(Q.store(spark, SMALL, "order"))
    assert tree.nodes._settled and tree.edges._settled


def test_long_disjunction_is_one_bit(spark, monkeypatch):
    from dagview import queries as Q
    from dagview.xpath import evaluate as X

    sizes, run = [], X.FilterBits.run
    monkeypatch.setattr(X.FilterBits, "run", lambda self, levels: sizes.append(len(self.entries)) or run(self, levels))
    path = "//c[" + " or ".join(f"c1='{k}'" for k in range(200)) + "]/sub/c"
    st = Q.store(spark, SMALL, "order")
    wide, joins = (X.evaluate(st, path, how=how, levels=Q.levels(spark, SMALL, "order")).r for how in ("levels", "joins"))
    assert wide.exceptAll(joins).count() == joins.exceptAll(wide).count() == 0 and max(sizes) < 10


def test_stream_into_a_course_that_the_department_lacks(spark):
    assert same(spark, SMALL, "stream_engine")


@pytest.mark.parametrize("name", ["dtd_recursive_types"])
def test_recursive_types_are_those_of_given_rows(spark, name):
    assert [r for r in same(spark, SMALL, name) if r[0] == "course" and r[1] > 0]


def test_proposed_updates_come_from_events(spark):
    assert sum(r[2] for r in same(spark, SMALL, "dtd_rejects")) > 0


def test_lost_keys_are_counted_over_the_lines(spark):
    (row,) = same(spark, SMALL, "non_key_preserving")
    assert row[3] >= row[4] > 0


def test_steps_of_a_path_for_every_part(spark):
    assert len(same(spark, SMALL, "udtf_steps")) == 4 * pq.read_table(f"{SMALL}/part.parquet").num_rows


def test_paths_are_parsed_for_every_part(spark):
    rows = entry.queries()["xpath_parse"](spark, SMALL).collect()
    assert len(rows) == pq.read_table(f"{SMALL}/part.parquet").num_rows
    one = next(r for r in rows if r["p_partkey"] == 6)
    assert (one["path"], one["n_filters"]) == ("course[cno='6']//student", 1)


def test_deep_pages_are_published_in_few_rounds(spark):
    from dagview import publish as pub
    from dagview import worlds as W
    from dagview.measure import measured
    from dagview.viewdef import prepared

    pages = prepared(W.crawl_base(spark, SMALL))
    want, rounds = measured(spark, lambda: pub.publish(W.crawl_view(), pages))
    got, few = measured(spark, lambda: pub.publish(W.crawl_view(), pages, "peeled"))
    for a, b in ((want.nodes, got.nodes.select(*want.nodes.columns)), (want.edges, got.edges.select(*want.edges.columns))):
        assert a.exceptAll(b).count() == b.exceptAll(a).count() == 0
    assert few.jobs * 3 < rounds.jobs


def test_stream_results_are_no_rows_of_the_driver(spark):
    for name in ("stream_session", "stream_state"):
        assert same(spark, SMALL, name)
        assert entry.queries()[name](spark, SMALL).inputFiles()


def test_a_drained_stream_of_several_batches(spark, tmp_path):
    from pyspark.sql import functions as F

    from dagview.session import shared_dir
    from dagview.streaming import updates

    for i in range(3):
        spark.createDataFrame([(i, "a"), (i, "b")], "n long, k string").coalesce(1).write.parquet(f"{tmp_path}/in/{i}")
    events = spark.readStream.schema("n long, k string").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(f"{tmp_path}/in")
    count = events.groupBy("k").agg(F.count("*").alias("c"))
    assert shared_dir(spark)
    assert sorted(map(tuple, updates.drain(count, "drain_all").collect())) == [("a", 3), ("b", 3)]
    assert sorted(map(tuple, updates.drain(count, "drain_each", "update").collect())) == [(k, c) for k in "ab" for c in (1, 2, 3)]
    assert updates.drain(events.where("n > 5"), "drain_none", "append").count() == 0


def test_pages_of_one_row_group_are_parsed_by_all_cores(spark):
    from pyspark.sql import functions as F

    from dagview import publish as pub
    from dagview import worlds as W
    from dagview.session import dealt, table
    from dagview.sources.stored_view import dom_nodes
    from dagview.viewdef import prepared

    pages, cores = table(spark, SMALL, "pages"), spark.sparkContext.defaultParallelism
    assert pq.ParquetFile(f"{SMALL}/pages.parquet").num_row_groups == 1 < cores
    dom = dom_nodes(pages)
    assert dom.select(F.spark_partition_id()).distinct().count() >= cores
    assert dom.select("page_id").distinct().count() == pages.where("html LIKE '%<%'").count()
    many = pages.repartition(2 * cores, "page_id")
    assert dealt(many, "page_id") is many and dom_nodes(pages.limit(0)).count() == 0
    # Edges that no rule gives twice are the same rows without grouping them; where one may, they are grouped.
    view, base = W.crawl_view(), prepared(W.crawl_base(spark, SMALL))
    assert all(view.edges_once(a, b, base) for a, b in view.rules)
    got = pub.publish(view, base, "peeled")
    grouped = pub.merge_edges(got.edges)
    assert got.edges.count() == grouped.count() and got.edges.exceptAll(grouped.select(*got.edges.columns)).count() == 0
    order, more = W.registrar_view("CS"), W.registrar_base(spark, SMALL)
    assert not all(order.edges_once(a, b, more) for a, b in order.rules)


def test_peeled_nodes_are_written_once(spark, monkeypatch):
    """Whole rows are grouped where an id comes twice, and only there."""
    from dagview import publish as pub
    from dagview import worlds as W
    from dagview.viewdef import prepared

    whole, frame = [], type(spark.range(1))
    plain = frame.dropDuplicates
    monkeypatch.setattr(frame, "dropDuplicates", lambda self, *a: whole.append(1) or plain(self, *a))
    order = W.order_view(), prepared(W.order_base(spark, SMALL))
    got = pub.publish(*order, "peeled").nodes
    assert whole and got.count() == got.select("node_id").distinct().count()
    want = pub.publish(*order).nodes
    assert got.select(*want.columns).exceptAll(want).count() == want.exceptAll(got.select(*want.columns)).count() == 0
    pages = prepared(W.crawl_base(spark, SMALL))
    whole.clear()
    got = pub.publish(W.crawl_view(), pages, "peeled").nodes
    assert not whole and got.count() == got.select("node_id").distinct().count()
