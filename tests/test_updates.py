"""Updates held against brute force: maintenance, base translation, list orders, groups, versions, baselines."""

import os
import random
from itertools import combinations, product

import pytest
from pyspark.sql import functions as F

from dagview import publish as pub
from dagview import reach as R
from dagview import topo, worlds
from dagview.delta import Kept
from dagview.engine import Engine
from dagview.maintain import maintain
from dagview.relational import deletions, insertions
from dagview.schema import Dtd
from dagview.store import EDGE, ViewStore
from dagview.update.plan import Rejected, parse_update, plan_batch, plan_delete, plan_insert
from dagview.viewdef import BaseTable, SpjRule, ViewDef, extend_keys, prepared
from dagview.xpath.evaluate import evaluate, explain_cost
from dagview.xpath.parser import parse_xpath


#: Minutes in all on a slow machine, so these run on request: DAGVIEW_SLOW=1.
slow = pytest.mark.skipif(not os.environ.get("DAGVIEW_SLOW"), reason="set DAGVIEW_SLOW=1")


def rows(spark, schema, *data):
    return spark.createDataFrame(list(data), schema).coalesce(1)


def courses(spark, seed=1, n=7):
    """A small registrar: prerequisites are random pairs a < b, so no cycle."""
    rng = random.Random(seed)
    pre = sorted({tuple(sorted(rng.sample(range(1, n + 1), 2))) for _ in range(2 * n)})
    enr = sorted({(100 + rng.randrange(4), rng.randint(1, n)) for _ in range(2 * n)})
    return {
        "course": BaseTable(rows(spark, "cno bigint, title string, dept int", *[(i, f"t{i}", 1 if i % 3 == 1 else 2) for i in range(1, n + 1)]), ("cno",)),
        "student": BaseTable(rows(spark, "ssn bigint, name string", *[(100 + i, f"s{i}") for i in range(4)]), ("ssn",)),
        "enroll": BaseTable(rows(spark, "ssn bigint, cno bigint", *enr), ("ssn", "cno")),
        "prereq": BaseTable(rows(spark, "cno1 bigint, cno2 bigint", *pre), ("cno1", "cno2")),
    }


@pytest.fixture(scope="module")
def order(spark):
    """The order world at the smallest size: (store, levels, reach)."""
    s = pub.publish(worlds.order_view(), prepared(worlds.order_base(spark, "/root/testdata/sf0.001")))
    levels = topo.heights(s.nodes, s.edges)
    return s, levels, R.closure_by_levels(s.edges, levels)


def pairs(df):
    return {tuple(r) for r in df.collect()}


# maintenance
@slow
def test_random_updates_keep_the_view_and_its_indexes_right(spark):
    e = Engine(worlds.registrar_view(1), courses(spark))
    rng, seen = random.Random(4), set()
    for step in range(4):
        if step % 2:
            c = rng.randint(1, 7)
            u = rng.choice([f"delete //course[cno='{c}']/prereq/course", f"delete //course[cno='{c}']/takenBy/student", f"delete //prereq/course[cno='{c}']"])
        else:
            a, b = sorted(rng.sample(range(1, 8), 2))
            u = rng.choice([f"insert (course, cno={b}, title=t{b}) into //course[cno='{a}']/prereq", f"insert (course, cno={20 + step}, title=new) into //course[cno='{a}']/prereq", f"insert (student, ssn={100 + rng.randrange(6)}, name=nobody) into //course[cno='{a}']/takenBy"])
        r = e.update(u, background=step == 3)
        seen.add(r.status)
        if step % 2:
            assert e.verified(), (u, r)
    assert "applied" in seen


def test_both_plans_of_maintenance_agree(order):
    s, levels, m = order
    key = s.view.node_key
    link = s.edge("sub", "c").select(key(F.col("pid")).alias("k"), key(F.col("cid")).alias("j")).orderBy("k", "j").limit(3).collect()
    for r in link[:2]:
        cut = plan_delete(s, parse_update(f"delete //c[c1='{r['k']}']/sub/c"), m).dv
        a, b = (maintain.on_delete(s, m, levels, cut, how) for how in ("few", "rounds"))
        assert pairs(a.lost) == pairs(b.lost) and pairs(a.removed) == pairs(b.removed) and pairs(a.orphan_edges) == pairs(b.orphan_edges)
        assert pairs(maintain.new_ancestors(m, cut, a)) >= {(p, c) for p, c in pairs(maintain.surviving_parents(s, cut, a.removed).select("pid", "cid")) if c in {x for _, x in pairs(a.lost)}}
    low = link[0]["k"]
    top = s.gen("c").agg(F.max("c1")).first()[0]
    for t in (link[1]["k"], top):
        if t == low:
            continue
        p = plan_insert(s, parse_update(f"insert (c, c1={t}) into c[c1='{low}']/sub"), m)
        a, b = (maintain.on_insert(s, m, levels, p, p.dv, how) for how in ("few", "rounds"))
        assert pairs(a.gain) == pairs(b.gain) and pairs(a.levels) == pairs(b.levels)


def test_closures_without_the_root_and_without_leaves(order):
    s, levels, m = order
    root = s.root().first()["node_id"]
    assert pairs(R.build(s, levels, "elided")) == {p for p in pairs(m) if p[0] != root}
    assert R.build(s, levels, "none") is None and pairs(R.closure_semi_naive(s.edges)) == pairs(m)
    part = R.closure_by_levels(s.edges.where("ctype <> 'sub'"), levels, skip=s.root().select("node_id"))
    up = R.leaf_ancestors(s, R.build(s, levels, "elided"), s.nodes.where("etype = 'c'").select("node_id").limit(40))
    want = {p for p in pairs(m) if p[0] != root}
    assert pairs(up) <= want and part.count() <= len(want)


def test_list_orders_stay_valid_on_random_graphs():
    rng = random.Random(8)
    met = 0
    for _ in range(300):
        n = rng.randint(4, 14)
        edges = {(b, a) for b in range(n) for a in range(b) if rng.random() < 0.25}
        below = maintain._closure(set(range(n)), sorted(edges))
        order = sorted(range(n), key=lambda x: (len(below[x]), rng.random()))
        # A new subtree: its root above some stored nodes and new ones of its own.
        shared = {x for x in rng.sample(range(n), rng.randint(0, n // 2))}
        shared |= {d for x in shared for d in below[x]}
        new = list(range(100, 100 + rng.randint(1, 4)))
        tree = {(p, c) for p, c in edges if p in shared}
        for i, x in enumerate(new):
            tree |= {(x, c) for c in shared if rng.random() < 0.5} | {(x, y) for y in new[:i] if rng.random() < 0.6 or x == new[-1]}
        if new[-1:]:
            tree |= {(new[-1], x) for x in shared if rng.random() < 0.5}
        nodes = shared | set(new)
        closed = maintain._closure(nodes, sorted(tree))
        root = new[-1]
        nodes = {root} | closed[root]
        tree = {(p, c) for p, c in tree if p in nodes}
        closed = maintain._closure(nodes, sorted(tree))
        targets = [x for x in range(n) if x not in nodes and not (below[x] >= nodes) and not any(x in below[d] for d in nodes if d < 100)][:3]
        tree_order = sorted(nodes, key=lambda x: (len(closed[x]), rng.random()))
        out, swaps = maintain.merge_orders(order, tree_order, closed, targets, root)
        common = nodes & set(range(n))
        met += bool(common) and bool(targets)
        at = {x: i for i, x in enumerate(out)}
        assert sorted(out) == sorted(set(range(n)) | nodes)
        assert all(at[c] < at[p] for p, c in edges | tree | {(t, root) for t in targets})
        assert swaps <= 2 * len(common) + len(targets)
    assert met > 100


def test_positions_are_dense_and_follow_heights(order):
    s, levels, _ = order
    pos = topo.positions(levels)
    got = [r["node_id"] for r in pos.orderBy("pos").collect()]
    assert got == [r["node_id"] for r in levels.orderBy("height", "node_id").collect()]
    assert pos.agg(F.min("pos"), F.max("pos")).first() == (0, len(got) - 1)
    plan = pos._jdf.queryExecution().toString()
    assert "row_number" not in plan


def test_kept_relations_merge_changes_when_read(spark):
    k = Kept.of(rows(spark, "a long, b long", (1, 1), (2, 2), (3, 3)), "a")
    k2 = k.change(add=rows(spark, "a long, b long", (4, 4))).change(drop=rows(spark, "a long", (1,), (4,))).change(add=rows(spark, "a long, b long", (1, 9)))
    assert pairs(k2.now()) == {(1, 9), (2, 2), (3, 3)} == pairs(k2.compacted().now()) and pairs(k.now()) == {(1, 1), (2, 2), (3, 3)}
    plan = k2.now()._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan and "SortMergeJoin" not in plan


# versions
@slow
def test_readers_keep_their_version_and_failures_are_repaired(spark, monkeypatch):
    e = Engine(worlds.registrar_view(1), courses(spark))
    old, held = e.version, e.store.edges.count()
    e.update("delete //takenBy/student[ssn='101']", background=True)
    assert old.store.edges.count() == held  # while L and M follow
    assert e.plan("delete //takenBy/student[ssn='102']").dv.count() >= 0
    e.wait()
    assert e.store.edges.count() < held and e.verified()

    def broken(*a, **k):
        raise RuntimeError("lost")

    monkeypatch.setattr(maintain, "on_delete", broken)
    r = e.update("delete //takenBy/student[ssn='102']")
    assert r.status == "applied" and "computed anew" in r.reason and e.verified()
    monkeypatch.undo()
    e.vacuum()
    assert e.verified() and {x["relation"] for x in e.changes().collect()} == {"nodes", "edges", "levels", "reach"}


@slow
def test_dry_runs_change_nothing(spark):
    e = Engine(worlds.registrar_view(1), courses(spark), reach=False)
    before = e.version
    d = e.dry_run("delete //takenBy/student[ssn='101']")
    assert d["status"] == "applied" and d["dr"].count() == d["totals"]["ep"] == d["dv"].count() and d["steps"].count() == d["totals"]["steps"]
    assert e.dry_run("delete //title")["status"] == "rejected"
    assert e.dry_run("insert (course, cno=77, title='x, (y)') into course[cno='1']/prereq")["status"] == "applied"
    assert e.version is before
    e.update("delete //takenBy/student[ssn='101']")
    assert e.verified()


@slow
def test_groups_are_applied_together(spark):
    e = Engine(worlds.registrar_view(1), courses(spark))
    r = e.delete_group([f"delete //takenBy/student[ssn='{i}']" for i in (100, 101, 999)])
    assert r.status == "applied" and r.dv == r.dr > 0 and e.verified()
    r = e.insert_group([f"insert (student, ssn={i}, name={n}) into course[cno='1']/takenBy" for i, n in ((100, "s0"), (500, "new"), (501, "newer"))])
    assert (r.status, r.targets, r.dv) == ("applied", 1, 3) and e.verified()
    assert e.delete_group(["delete //title"]).status == "rejected"
    with pytest.raises(Rejected):
        plan_batch(e.store, [parse_update("delete //student"), parse_update("insert (student, ssn=1, name=a) into //takenBy")])


def test_shared_evaluation_of_a_group_equals_one_by_one(order):
    s, _, m = order
    keys = [r["c1"] for r in s.gen("c").orderBy("c1").limit(12).collect()]
    texts = [f"delete //c[c1='{k}']//c[c1='{j}']" for k in keys[:4] for j in keys[4:6]] + [f"delete c[c1='{k}']/sub/c" for k in keys] + ["delete c/sub/c[c4='1996']", "delete c[sub/c[c3='1']]/sub/c"]
    ups = [parse_update(t) for t in texts]
    want = {(i, *e) for i, u in enumerate(ups) for e in pairs(evaluate(s, u.steps, m).ep.select(*EDGE))}
    assert pairs(plan_batch(s, ups, m).select("update_id", *EDGE)) == want


def test_values_with_commas_and_quotes():
    u = parse_update("insert (student, ssn=7, name='O''Neil, (Ann)') into //takenBy")
    assert dict(u.values) == {"ssn": "7", "name": "O'Neil, (Ann)"}
    assert dict(parse_update('insert (a, b="x)", c=plain text) into d').values) == {"b": "x)", "c": "plain text"}
    with pytest.raises(ValueError):
        parse_update("insert (a, b='x) into c")


def test_bad_keys_and_loose_rules_are_refused(spark):
    base = courses(spark)
    twice = base | {"student": BaseTable(rows(spark, "ssn bigint, name string", (100, "a"), (100, "b")), ("ssn",))}
    null = base | {"student": BaseTable(rows(spark, "ssn bigint, name string", (None, "a"), (100, "b")), ("ssn",))}
    for b in (twice, null):
        with pytest.raises(ValueError, match="keys"):
            Engine(worlds.registrar_view(1), b)
    dtd = Dtd.parse("db -> a*\na -> b*")
    base = {"t": BaseTable(rows(spark, "k bigint, x bigint", (1, 7), (2, 7)), ("k",)), "u": BaseTable(rows(spark, "k bigint, x bigint, y bigint", (1, 7, 5), (2, 7, 5)), ("k",))}
    view = ViewDef(dtd, {"db": {}, "a": {"x": "bigint"}, "b": {"y": "bigint"}}, {("db", "a"): SpjRule((("t", "t"),), (), (), {"x": "t.x"}), ("a", "b"): SpjRule((("u", "u"),), (("u.x", "p.x"),), (), {"y": "u.y"})})
    with pytest.raises(ValueError, match="extend_keys"):
        Engine(view, base)
    more = extend_keys(view, base, deletions.non_key_preserving(view, base))
    assert not deletions.non_key_preserving(more, base)
    e = Engine(more, base)
    assert e.store.gen("a").count() == 2 and e.store.gen("b").count() == 2 and e.verified()


@slow
def test_snapshots_with_indexes(spark, order):
    s, levels, m = order
    from dagview.session import shared_dir

    path = f"{shared_dir(spark)}/snap-{random.random()}"
    first = s.save(path)
    s.with_edges(s.nodes, s.edges.limit(5)).save(path, levels, m)
    assert ViewStore.load(spark, path, s.view, s.base).edges.count() == 5 and ViewStore.load(spark, path, s.view, s.base, first).edges.count() == s.edges.count()
    lv, re_ = ViewStore.load_indexes(spark, path)
    assert pairs(re_) == pairs(m) and lv.count() == levels.count() and ViewStore.load_indexes(spark, path, first) == (None, None)
    plan = ViewStore.load(spark, path, s.view, s.base, first).edge("sub", "c")._jdf.queryExecution().toString()
    assert "PartitionFilters: [isnotnull(ptype" in plan


# base deletions
@slow
def test_deletions_are_accepted_exactly_when_some_base_deletion_does_it(spark):
    """All subsets of at most twelve base tuples against the translation."""
    dtd = Dtd.parse("db -> a*\na -> b*\nb -> #empty")
    view = ViewDef(dtd, {"db": {}, "a": {"x": "bigint"}, "b": {"y": "bigint"}}, {("db", "a"): SpjRule((("r", "r"),), (), (), {"x": "r.x"}), ("a", "b"): SpjRule((("l", "l"), ("s", "s")), (("l.x", "p.x"), ("s.y", "l.y")), (), {"y": "s.y"})})
    data = {"r": [(1,), (2,), (3,)], "s": [(1,), (2,)], "l": [(1, 1), (1, 2), (2, 1), (3, 2)]}
    base = {"r": BaseTable(rows(spark, "x bigint", *data["r"]), ("x",)), "s": BaseTable(rows(spark, "y bigint", *data["s"]), ("y",)), "l": BaseTable(rows(spark, "x bigint, y bigint", *data["l"]), ("x", "y"))}
    s = pub.publish(view, base)
    tuples = [(t, r) for t, rs in data.items() for r in rs]

    def edges(gone):
        live = {t: {r for r in rs if (t, r) not in gone} for t, rs in data.items()}
        out = {("db", x) for (x,) in live["r"]}
        return out | {("a", x, y) for x, y in live["l"] if (y,) in live["s"]}

    full = edges(set())
    possible = set()
    for k in range(len(tuples) + 1):
        for gone in combinations(tuples, k):
            possible.add(frozenset(full - edges(set(gone))))
    key = s.view.node_key
    frame = s.edges.withColumns({"pk": key(F.col("pid")), "ck": key(F.col("cid")), "op": F.lit("delete")})
    names = {("db", r["ck"]) if r["ptype"] == "db" else ("a", r["pk"], r["ck"]): (r["ptype"], r["pk"], r["ck"]) for r in frame.collect()}
    asked = [frozenset(c) for k in (1, 2) for c in combinations(sorted(names, key=str), k)]
    for want in random.Random(2).sample(asked, 8):
        picked = [names[w] for w in want]
        dv = frame.where(" OR ".join(f"(ptype = '{p}' AND pk = {a} AND ck = {b})" for p, a, b in picked))
        # Deleting a node's only link leaves edges below it that no longer show; those stay in the edge relation.
        try:
            dr = {(r["tbl"], tuple(int(v) for v in r["key"].split("|"))) for r in deletions.translate_deletes(s, dv).dr.collect()}
            assert full - edges(dr) == want and want in possible
        except Rejected:
            assert want not in possible


def test_greedy_choice_takes_few_tuples(spark):
    cand = rows(spark, "ptype string, pid bigint, ctype string, cid bigint, tbl string, key string", *[("a", i, "b", i, "own", str(i)) for i in range(6)], *[("a", i, "b", i, "wide", "w") for i in range(5)])
    assert pairs(deletions.choose(cand, "greedy", [])) == {("wide", "w"), ("own", "5")}
    assert len(pairs(deletions.choose(cand, "all", []))) == 7 and len(pairs(deletions.choose(cand, "priority", ["own"]))) == 6


# base insertions
@slow
def test_fresh_values_have_their_column_s_type(spark):
    for dtype, one, two in (("int", 1, 2), ("date", "2024-01-01", "2024-01-02"), ("double", 1.0, 2.0)):
        base = courses(spark)
        dept = F.when(F.col("dept") == 1, F.lit(one)).otherwise(F.lit(two)).cast(dtype)
        base["course"] = BaseTable(base["course"].df.withColumn("dept", dept), ("cno",))
        e = Engine(worlds.registrar_view(one), base, reach=False)
        r = e.update("insert (course, cno=77, title=x) into course[cno='1']/prereq")
        assert (r.status, r.dr, r.outcome.clauses) == ("applied", 2, 3), (dtype, r)
        assert e.store.base["course"].df.where("cno = 77").first()["dept"] is not None and e.verified()


def joined_view(sel=()):
    """b under a where l(x, y) is there and the two tuples agree on columns that the view doesn't show."""
    dtd = Dtd.parse("db -> a*\na -> b*\nb -> #empty")
    rules = {("db", "a"): SpjRule((("r", "r"),), (), (), {"x": "r.x"}), ("a", "b"): SpjRule((("l", "l"), ("q", "r"), ("s", "s")), (("l.x", "p.x"), ("q.x", "l.x"), ("s.y", "l.y"), ("q.u", "s.v")), sel, {"y": "s.y"})}
    return ViewDef(dtd, {"db": {}, "a": {"x": "bigint"}, "b": {"y": "bigint"}}, rules)


def joined_base(spark, r, s, links):
    return {"r": BaseTable(rows(spark, "x bigint, u int", *r), ("x",)), "s": BaseTable(rows(spark, "y bigint, v int", *s), ("y",)), "l": BaseTable(rows(spark, "x bigint, y bigint", *links), ("x", "y"))}


def test_unknowns_that_must_be_equal_get_one_value(spark):
    view = joined_view()
    # s(8) is missing; r(1) is stored: the value follows. l(1, 9) dangles: a new s(9) must not agree with r(1).
    e = Engine(view, joined_base(spark, [(1, 5), (2, 6)], [(7, 5)], [(1, 7), (1, 9), (2, 9)]), reach=False)
    r = e.update("insert (b, y=8) into a[x='1']")
    assert r.status == "nothing" or e.verified()
    nodes = view.attrs["b"]
    assert nodes == {"y": "bigint"}
    s = e.store
    key = s.gen("a").where("x = 1").first()["node_id"]
    new = s.spark.createDataFrame([("b", 9)], "etype string, y bigint").withColumn("x", F.lit(None).cast("bigint"))
    new = new.withColumn("node_id", view.node_id("b")).select(*s.nodes.columns)
    dv = new.select(F.lit("a").alias("ptype"), F.lit(key).alias("pid"), F.lit("b").alias("ctype"), F.col("node_id").alias("cid"), F.lit("insert").alias("op"))
    out = insertions.translate_inserts(s, dv, new)
    assert out.status == "done" and out.dr["s"] == [{"y": "9", "v": "5"}] and "l" not in out.dr


def brute_insert(r, s, links, new_r, new_s, new_l, wanted, domain):
    """Whether some values of the open columns of new tuples give exactly the wanted a-b edges."""
    for us in product(domain, repeat=len(new_r)):
        for vs in product(domain, repeat=len(new_s)):
            rr, ss = dict(r) | dict(zip(new_r, us)), dict(s) | dict(zip(new_s, vs))
            if {(x, y) for x, y in {*links, *new_l} if x in rr and y in ss and rr[x] == ss[y]} == wanted:
                return True
    return False


@slow
def test_insertions_equal_brute_force_on_small_domains(spark):
    """Several new tuples with open columns, closed domain: translated if and only if some choice of values works."""
    rng, seen = random.Random(11), {}
    view = joined_view()
    for _ in range(4):
        r, s = [(1, rng.randint(0, 1)), (2, rng.randint(0, 1))], [(1, rng.randint(0, 1)), (2, rng.randint(0, 1))]
        links = sorted({(rng.randint(1, 4), rng.randint(1, 5)) for _ in range(7)})
        store = pub.publish(view, joined_base(spark, r, s, links))
        have = {(x, y) for x, y in links if x <= 2 and y <= 2 and dict(r)[x] == dict(s)[y]}
        # New edges from stored parents to new children, and from a new parent (its tuple wanted under the root) to some child.
        more = {(rng.randint(1, 2), rng.randint(3, 5)) for _ in range(2)} | ({(3, rng.randint(1, 5))} if rng.random() < 0.7 else set())
        new_r, new_s = sorted({x for x, _ in more if x > 2}), sorted({y for _, y in more if y > 2})
        wanted = have | more
        # Children that no stored edge shows are no nodes yet either.
        kinds = [("a", x, None) for x in new_r] + [("b", None, y) for y in sorted({y for _, y in more} - {y for _, y in have})]
        nodes = store.spark.createDataFrame(kinds or [("b", None, 99)], "etype string, x bigint, y bigint")
        nodes = nodes.withColumn("node_id", F.when(F.col("etype") == "a", view.node_id("a")).otherwise(view.node_id("b"))).select(*store.nodes.columns)
        ends = lambda t, k: (view.code(t) << 56) + k
        dv = [("db", ends("db", 0), "a", ends("a", x), "insert") for x in new_r] + [("a", ends("a", x), "b", ends("b", y), "insert") for x, y in sorted(more)]
        dv = store.spark.createDataFrame(dv, "ptype string, pid bigint, ctype string, cid bigint, op string")
        live = {(x, y) for x, y in links if True}
        possible = brute_insert(r, s, live, new_r, new_s, more, wanted, (0, 1))
        try:
            out = insertions.translate_inserts(store, dv, nodes, {("r", "u"): [0, 1], ("s", "v"): [0, 1]})
            got = out.status == "done"
            if got:
                base = insertions.apply_inserts(store.base, out.frames)
                key = view.node_key
                again = pub.publish(view, base).edge("a", "b").select(key(F.col("pid")), key(F.col("cid")))
                assert pairs(again) == wanted
        except Rejected:
            got = False
        seen[got] = seen.get(got, 0) + 1
        assert got == possible, (r, s, links, more)


@slow
def test_comparisons_by_size_are_met(spark):
    view = joined_view((("s.v", ">", 3), ("q.u", "<>", 9)))
    e = Engine(view, joined_base(spark, [(1, 5)], [(7, 5)], [(1, 7)]), reach=False)
    s = e.store
    new = s.spark.createDataFrame([("a", 2, None), ("b", None, 8)], "etype string, x bigint, y bigint")
    new = new.withColumn("node_id", F.when(F.col("etype") == "a", view.node_id("a")).otherwise(view.node_id("b"))).select(*s.nodes.columns)
    ends = lambda t, k: (view.code(t) << 56) + k
    dv = s.spark.createDataFrame([("db", ends("db", 0), "a", ends("a", 2), "insert"), ("a", ends("a", 2), "b", ends("b", 8), "insert")], "ptype string, pid bigint, ctype string, cid bigint, op string")
    out = insertions.translate_inserts(s, dv, new)
    assert out.status == "done"
    u, v = int(out.dr["r"][0]["u"]), int(out.dr["s"][0]["v"])
    assert u == v > 3 and u != 9
    assert insertions.translate_inserts(s, dv, new, {("r", "u"): [1, 2, 9], ("s", "v"): [1, 2, 9]}).status == "unsatisfiable"


def formula_view(terms):
    """A view that shows a tuple's child `w` always, and a child `d<i>` where the i-th conjunction holds of its flags."""
    kids = [f"d{i}" for i in range(len(terms))]
    dtd = Dtd.parse("db -> w*\n" + "\n".join(f"{k}s -> {k}*" for k in kids) + "\nw -> #empty")
    attrs = {"db": {}, "w": {"k": "bigint"}, **{f"{k}s": {"one": "bigint"} for k in kids}, **{k: {"k": "bigint"} for k in kids}}
    rules = {("db", "w"): SpjRule((("v", "v"),), (), (), {"k": "v.k"})}
    for k, term in zip(kids, terms, strict=True):
        rules[f"{k}s", k] = SpjRule((("v", "v"),), (("v.one", "p.one"),), tuple((f"v.f{abs(x)}", "=", x > 0) for x in term), {"k": "v.k"})
    return ViewDef(dtd, attrs, rules)


@slow
def test_insertion_decides_whether_a_formula_is_a_tautology(spark):
    """Disjunctions of conjunctions as view rules: a tuple can be inserted without showing elsewhere iff some flags break them all."""
    rng, seen = random.Random(5), set()
    n = 3
    cases = [[tuple(rng.choice((1, -1)) * v for v in rng.sample(range(1, n + 1), rng.randint(1, 2))) for _ in range(rng.randint(2, 6))] for _ in range(2)] + [[(1, 2), (-1,), (-2,)]]
    for terms in cases:
        view = formula_view(terms)
        flags = ", ".join(f"f{i} boolean" for i in range(1, n + 1))
        base = {"v": BaseTable(rows(spark, f"k bigint, one bigint, {flags}", (0, 0, *[None] * n)), ("k",))}
        root = pub.root_frame(spark, view).select("etype", "node_id", "k", "one")
        tops = [spark.range(1).select(F.lit(f"d{i}s").alias("etype"), F.lit(1).cast("bigint").alias("one"), F.lit(None).cast("bigint").alias("k")).withColumn("node_id", view.node_id(f"d{i}s")).select("etype", "node_id", "k", "one") for i in range(len(terms))]
        nodes = root
        for t in tops:
            nodes = nodes.unionByName(t)
        empty = spark.createDataFrame([], "ptype string, pid bigint, ctype string, cid bigint, src array<struct<tbl:string,key:string>>")
        store = ViewStore(view, nodes, empty, base)
        new = spark.range(1).select(F.lit("w").alias("etype"), F.lit(7).cast("bigint").alias("k"), F.lit(None).cast("bigint").alias("one")).withColumn("node_id", view.node_id("w")).select("etype", "node_id", "k", "one")
        dv = new.select(F.lit("db").alias("ptype"), F.lit(view.code("db") << 56).alias("pid"), F.lit("w").alias("ctype"), F.col("node_id").alias("cid"), F.lit("insert").alias("op"))
        out = insertions.translate_inserts(store, dv, new, {("v", "one"): [1]})
        taut = all(any(all(bits[abs(x) - 1] == (x > 0) for x in t) for t in terms) for bits in product((False, True), repeat=n))
        seen.add(taut)
        assert (out.status == "unsatisfiable") == taut and out.status in ("done", "unsatisfiable")
        spent = insertions.translate_inserts(store, dv, new, {("v", "one"): [1]}, budget=1)
        assert spent.status in ("unknown", "unsatisfiable")
    assert seen == {True, False}


# baselines and semantics
@slow
def test_baselines_find_the_same_targets(spark, order):
    from dagview.baselines.naive import TooMany, naive_targets
    from dagview.baselines.sql_paths import sql_targets
    from dagview.baselines.tree_eval import tree_targets

    s, levels, m = order
    for path in ("//c[c3='1']//c[c4='1998']", "c[sub/c[c3='1'] and c4='1997']/sub/c", "c[not(sub/c)]", "//c[.//c[c3='2'] or c4='1996']/sub", "*/*[label()=sub]"):
        want = pairs(evaluate(s, path, m).r.select("etype", "node_id"))
        assert want == pairs(evaluate(s, path, None, "levels", levels).r.select("etype", "node_id")) == pairs(evaluate(s, path).r.select("etype", "node_id"))
        assert want == pairs(naive_targets(s, path)[0]) == pairs(tree_targets(s, path)) == pairs(sql_targets(s, path)), path
    with pytest.raises(TooMany):
        naive_targets(s, "//c//c", 100)


@slow
def test_more_filters_than_one_word_of_bits(order):
    s, levels, m = order
    keys = [r["c1"] for r in s.gen("c").orderBy("c1").limit(70).collect()]
    path = "c[" + " or ".join(f"sub/c[c1='{k}']" for k in keys) + "]"
    a, b = (pairs(evaluate(s, path, m, how, levels).r.select("node_id")) for how in ("joins", "levels"))
    assert a == b and a
    wide = "c[" + " or ".join(f"c1='{k}'" for k in keys) + "]"
    assert len(pairs(evaluate(s, wide, m, "levels", levels).r.select("node_id"))) == 70


def test_a_path_from_the_root_reads_neither_m_nor_contexts(order):
    s, _, m = order
    key = s.gen("c").agg(F.min("c1")).first()[0]
    res = evaluate(s, f"//c[c1='{key}']/sub/c", m)
    assert res.whole[1] == {"db", "c", "sub"} and res.whole[2] == {"c"} and res.whole[3] is None
    cost = {r["step"]: r["read"] for r in explain_cost(res).collect()}
    assert cost[1] == cost[2] == "types" and cost[4] == "edges"
    assert explain_cost(res).agg(F.sum("edges_into")).first()[0] <= len(res.steps) * s.edges.count()


def unfolded(store):
    names = {r["node_id"]: (r["etype"], r["node_id"]) for r in store.nodes.collect()}
    kids = {}
    for r in store.edges.collect():
        kids.setdefault(r["pid"], []).append(r["cid"])

    def build(n):
        return (names[n], frozenset(build(c) for c in kids.get(n, [])))

    return build(store.root().first()["node_id"])


def edit(tree, hit, change):
    """The tree with change applied to every subtree whose root equals one that was hit: equal subtrees change alike."""
    name, kids = tree
    kids = frozenset(edit(k, hit, change) for k in kids)
    return (name, change(kids) if name in hit else kids)


@slow
def test_updates_mean_the_same_on_the_tree(spark):
    """Insertion under every occurrence equal to a target, deletion from every occurrence of a parent it is taken from."""
    e = Engine(worlds.registrar_view("CS", "digest", True, "string"), worlds.mini_base(spark, True))
    before = unfolded(e.store)
    path = "course[cno=CS650]//course[cno=CS320]/prereq"
    hit = {(r["etype"], r["node_id"]) for r in evaluate(e.store, path, e.reach).r.collect()}
    e.update(f"insert (course, cno=CS240, title=T240) into {path}")
    node = next(n for n in e.store.nodes.collect() if n["etype"] == "course" and n["cno"] == "CS240")

    def find(tree):
        return tree if tree[0][1] == node["node_id"] else next((x for x in map(find, tree[1]) if x), None)

    after = unfolded(e.store)
    assert after == edit(before, hit, lambda kids: kids | {find(after)})
    path = "//course[cno=CS320]//student[ssn=S02]"
    ep = evaluate(e.store, path, e.reach).ep.collect()
    want = after
    for r in ep:
        want = edit(want, {(r["ptype"], r["pid"])}, lambda kids, c=r["cid"]: frozenset(k for k in kids if k[0][1] != c))
    e.update(f"delete {path}")
    assert unfolded(e.store) == want


@slow
def test_crawl_is_a_tree_with_side_effect_free_updates(spark):
    s = pub.publish(worlds.crawl_view(), prepared(worlds.crawl_base(spark, "/root/testdata/sf0.001")))
    assert s.edges.groupBy("cid").count().where("count > 1").count() == 0
    from dagview.sources.stored_view import dom_nodes
    from dagview.session import table

    dom = dom_nodes(table(spark, "/root/testdata/sf0.001", "pages"))
    assert s.edge("el", "el").count() == dom.where("parent IS NOT NULL").count() and s.edge("page", "el").count() == dom.where("parent IS NULL").count()
    levels = topo.heights(s.nodes, s.edges)
    m = R.closure_by_levels(s.edges, levels)
    p = dom.where("tag = 'p'").count()
    assert evaluate(s, "//el[tag='p']", m).r.count() == p
    from dagview.xpath.evaluate import side_effects

    assert side_effects(evaluate(s, "//el[tag='p']", m), "delete").count() == 0


# streams
@slow
def test_a_stream_drives_an_engine(spark, tmp_path):
    import datetime as dt

    from dagview.streaming import updates as U

    at = lambda m: dt.datetime(2024, 1, 1) + dt.timedelta(minutes=m)
    schema = "event_id long, ts timestamp, user_id long, kind string"
    batches = [[(1, at(0), 100, "delete"), (1, at(0), 100, "delete"), (2, at(1), 700, "insert")], [(3, at(600), 101, "delete"), (2, at(1), 700, "insert"), (4, at(601), 101, "insert")], [(5, at(2), 102, "delete"), (6, at(900), 103, "delete")], [(7, at(5), 100, "insert")]]
    e = Engine(worlds.registrar_view(1), courses(spark))
    for i, b in enumerate(batches):
        spark.createDataFrame(b, schema).coalesce(1).write.parquet(str(tmp_path / "in" / f"b={i}"))
    stream = spark.readStream.schema(schema + ", b int").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in")).withWatermark("ts", "10 minutes")
    made = lambda ids: [f"insert (student, ssn={i}, name={'s%d' % (i - 100) if i < 104 else 'new'}) into course[cno='1']/takenBy" for i in ids]
    rep = U.run_engine(stream, e, lambda ids: [f"delete //takenBy/student[ssn='{i}']" for i in ids], made, f"t{random.random()}")
    under = {r["k"] for r in e.store.edge("takenBy", "student").where(e.store.view.node_key(F.col("pid")) == 1).select(e.store.view.node_key(F.col("cid")).alias("k")).collect()}
    assert rep.rejected == 0 and rep.applied >= 3 and rep.late >= 1 and {700, 101} <= under and not {100, 103} & under
    assert e.verified()
