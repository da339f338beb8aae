"""Worked examples on the small registrar, and brute force on its unfolded tree."""

from itertools import product

import pytest

from dagview import publish as pub
from dagview import topo, worlds
from dagview.engine import Engine
from dagview.maintain.maintain import merge_orders, swap
from dagview.relational import sat
from dagview.schema import Dtd
from dagview.session import settle
from dagview.update.plan import Rejected, parse_update, validate
from dagview.xpath.evaluate import evaluate, side_effects
from dagview.xpath.parser import Desc, Has, IsLabel, Label, Not, Or, And, PathError, Self, Wild, parse_xpath, show

PATHS = ["//course[cno=CS320]//student[ssn=S02]", "course[not(prereq/course)]", "*/*[label()=prereq]", "course//.", "//course[takenBy/student[ssn='S02'] and not(prereq/course)]/prereq", "//*[cno='CS650' or ssn=S01]"]


@pytest.fixture(scope="module")
def view():
    return worlds.registrar_view("CS", "digest", True, "string")


@pytest.fixture(scope="module")
def engine(spark, view):
    return Engine(view, worlds.mini_base(spark))


def name_of(store):
    return {r["node_id"]: (r["etype"], r["cno"] or r["ssn"] or r["value"] or "") for r in store.nodes.collect()}


class Tree:
    """The unfolded tree in Python, and the textbook meaning of paths on it."""

    def __init__(self, store):
        rows = pub.unfold(store).collect()
        names = {r["node_id"]: r for r in store.nodes.collect()}
        self.nodes = {tuple(r["path"]): names[r["node_id"]] for r in rows}

    def children(self, p):
        return [q for q in self.nodes if q[:-1] == p and q != p]

    def below(self, p):
        return [q for q in self.nodes if q[: len(p)] == p]

    def run(self, at, steps):
        here = {at}
        for s in steps:
            if isinstance(s, Label):
                here = {c for p in here for c in self.children(p) if self.nodes[c]["etype"] == s.name}
            elif isinstance(s, Wild):
                here = {c for p in here for c in self.children(p)}
            elif isinstance(s, Desc):
                here = {c for p in here for c in self.below(p)}
            else:
                here = {p for p in here if self.test(p, s.test)}
        return here

    def test(self, p, f):
        if isinstance(f, IsLabel):
            return self.nodes[p]["etype"] == f.name
        if isinstance(f, And):
            return all(self.test(p, x) for x in f.parts)
        if isinstance(f, Or):
            return any(self.test(p, x) for x in f.parts)
        if isinstance(f, Not):
            return not self.test(p, f.part)
        assert isinstance(f, Has)
        got = self.run(p, f.steps)
        return any(f.text is None or self.nodes[q]["value"] == f.text for q in got)

    def root(self):
        return next(p for p in self.nodes if len(p) == 1)


def test_sizes_of_the_small_view(spark, engine):
    s = engine.store
    assert (s.nodes.count(), s.edges.count(), engine.reach.count(), pub.unfold(s).count()) == (17, 18, 59, 28)
    assert topo.violations(topo.positions(engine.levels), s.edges).count() == 0
    assert pub.publish(s.view, s.base, "edges_first").edges.count() == 18
    assert "<course>" in pub.serialize(s)


@pytest.mark.parametrize("path", PATHS)
def test_paths_and_entering_edges_equal_brute_force(engine, path):
    tree = Tree(engine.store)
    want = tree.run(tree.root(), parse_xpath(path))
    res = evaluate(engine.store, path, engine.reach)
    assert {r["node_id"] for r in res.r.collect()} == {p[-1] for p in want}
    assert {(r["pid"], r["cid"]) for r in res.ep.collect()} == {p[-2:] for p in want if len(p) > 1}
    other = evaluate(engine.store, path, engine.reach, "levels", engine.levels)
    assert {r["node_id"] for r in other.r.collect()} == {p[-1] for p in want}
    # A side effect is an occurrence of a target that the path misses.
    missed = {p[-1] for p in tree.nodes if p[-1] in {x[-1] for x in want} and p not in want}
    exact = {r["node_id"] for r in side_effects(res, "exact").collect()}
    assert exact == missed
    if missed:
        assert side_effects(res, "insert").count() > 0


def test_insert_and_delete_round_trip(spark, view):
    e = Engine(view, worlds.mini_base(spark))
    r = e.update("insert (course, cno=CS240, title=T240) into course[cno=CS650]//course[cno=CS320]/prereq")
    assert (r.status, r.side_effects, r.dv, r.dr) == ("applied", 1, 5, 2)
    assert r.outcome.dr["course"][0]["dept"] != "CS"
    assert e.reach.count() == 59 + 29 and e.verified()
    r = e.update("delete //course[cno=CS320]//student[ssn=S02]", background=True)
    e.wait()
    assert (r.status, r.side_effects, r.dv, r.dr) == ("applied", 0, 1, 1)
    assert e.reach.count() == 59 + 29 - 9 and e.verified()


def test_deleting_the_last_link_removes_the_node(spark, view):
    e = Engine(view, worlds.mini_base(spark))
    r = e.update("delete course[cno=CS650]/takenBy/student[ssn=S01]")
    assert (r.status, r.dv, r.dr) == ("applied", 1, 1)
    assert e.store.nodes.count() == 14 and e.reach.count() == 59 - 11 and e.verified()


def test_rejections_leave_everything_as_it_was(engine):
    before = (engine.store.edges.count(), engine.reach.count())
    for u in ("insert (course, cno=CS650, title=T650) into //course[cno=CS320]/prereq", "delete //cno", "insert (student, ssn=S01, name=Ann) into //prereq"):
        assert engine.update(u).status == "rejected"
    bounded = engine.update("insert (course, cno=CS240, title=T240) into course[cno=CS650]//course[cno=CS320]/prereq", domains={("course", "dept"): ["CS"]})
    assert (bounded.status, bounded.reason) == ("rejected", "unsatisfiable")
    aborted = engine.update("insert (course, cno=CS111, title=T111) into //course[cno=CS650]//course[cno=CS320]/prereq", on_side_effects="abort")
    assert (aborted.status, aborted.reason) == ("rejected", "the update has side effects")
    assert before == (engine.store.edges.count(), engine.reach.count())
    assert engine.update("delete course[cno=NONE]/prereq/course").status == "nothing"


def test_validation(engine):
    with pytest.raises(Rejected):
        validate(engine.store, parse_update("delete //takenBy"))
    validate(engine.store, parse_update("delete //student"))


def test_parser():
    assert show(parse_xpath("course[ cno = 'a' ][prereq]////x")) == "course[(cno='a') and (prereq)]//x"
    assert isinstance(parse_xpath("//a")[0], Desc) and isinstance(parse_xpath(".[a]")[0], Self)
    for bad in ("a[", "a]", "", "a[not(b]", "=a", "//"):
        with pytest.raises(PathError):
            parse_xpath(bad)


def test_dtd():
    d = Dtd.parse(worlds.REGISTRAR_DTD)
    assert d.recursive_types() == ["course", "prereq"] and d.is_text("cno") and d.child_types("prereq") == ("course",)
    assert not Dtd.parse(worlds.GEO_DTD).is_recursive() and Dtd.parse(worlds.STATUS_DTD).rules["order"].kind == "choice"


def test_swap_moves_a_node_with_its_descendants():
    order = ["du", "u", "au1", "a1", "dv1", "au2", "v"]
    assert swap(order, {"v": {"dv1"}}, "u", "v") == ["du", "dv1", "v", "u", "au1", "a1", "au2"]


def test_merging_orders_with_a_new_root():
    order, _ = merge_orders([3, 6, 0], [6, 4], {0: {3, 6}, 4: {6}}, [3, 0], 4)
    for parent, child in ((0, 3), (0, 6), (4, 6), (3, 4), (0, 4)):
        assert order.index(child) < order.index(parent)


def test_cycles_are_an_error(spark):
    n = spark.createDataFrame([(1,), (2,)], "node_id long")
    e = spark.createDataFrame([("a", 1, "a", 2), ("a", 2, "a", 1)], "ptype string, pid long, ctype string, cid long")
    with pytest.raises(topo.CycleError):
        topo.heights(n, settle(e))


def test_solvers_agree_with_truth_tables():
    import random

    rng = random.Random(3)
    for _ in range(60):
        n = rng.randint(2, 6)
        cs = [tuple(rng.choice((1, -1)) * v for v in rng.sample(range(1, n + 1), rng.randint(1, min(3, n)))) for _ in range(rng.randint(1, 16))]
        true = lambda bits, cs=cs: all(any(bits[abs(x) - 1] == (x > 0) for x in c) for c in cs)
        possible = any(true(b) for b in product((False, True), repeat=n))
        got = sat.dpll(cs)
        assert (got is not None) == possible
        if got:
            assert all(any(got[abs(x)] == (x > 0) for x in c) for c in cs)
        walked = sat.walk(cs, 1, 3, 200)
        assert walked is None or (possible and all(any(walked[abs(x)] == (x > 0) for x in c) for c in cs))
    assert len(sat.components([(1, 2), (-2,), (3,)])) == 2


def test_hard_instances_exhaust_the_budget():
    """A formula true under every assignment, negated: each branch has to be closed."""
    n = 6
    cs = [tuple((v + 1) * (1 if m >> v & 1 else -1) for v in range(n)) for m in range(1 << n)]
    assert sat.dpll(cs) is None
    with pytest.raises(sat.OutOfBudget):
        sat.dpll(cs, 5)
