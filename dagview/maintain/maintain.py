"""Keeping L and M current: after deletions and insertions of edges, from the affected part only.

Both directions have two physical plans with the same results. `few` fetches the affected part in three or four scans
and works it out in one place; it is taken while that part has at most FEW rows, which holds for single updates however
large the view is. `rounds` keeps everything distributed, one round a height.
"""

from __future__ import annotations

from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dagview import reach as reach_mod
from dagview.reach import closure_by_levels
from dagview.session import is_empty, settle
from dagview.store import EDGE, ViewStore
from dagview.topo import heights

#: The largest affected part, in rows of M, that is worked out in one place.
FEW = 200_000


@dataclass
class DeleteEffect:
    """lost: pairs that leave M; removed: nodes that leave L; orphan_edges: their outgoing edges."""

    lost: DataFrame
    removed: DataFrame
    orphan_edges: DataFrame


@dataclass
class InsertEffect:
    """gain: pairs new in M; levels: (node_id, height) of new nodes and of nodes whose height rose."""

    gain: DataFrame
    levels: DataFrame


def _fetch(df: DataFrame, most: int) -> list[tuple] | None:
    """The rows of df, or None if there are more than `most`."""
    got = df.limit(most + 1).toArrow()
    return None if got.num_rows > most else list(zip(*[got.column(c).to_pylist() for c in got.column_names], strict=True)) if got.num_rows else []


def _frame(like: DataFrame, rows: list[tuple], schema: str) -> DataFrame:
    """A frame of literal rows; `id` in the schema stands for the type of node ids."""
    kind = dict(like.dtypes)
    schema = schema.replace(" id", " " + kind.get("node_id", kind.get("anc", kind.get("pid"))))
    empty = like.sparkSession.createDataFrame([], schema)
    if not rows:
        return _counted(empty, 0)
    cols = list(zip(*rows, strict=True))
    types = {"bigint": pa.int64(), "string": pa.string(), "int": pa.int32()}
    table = pa.table({n: pa.array(c, types[t]) for (n, t), c in zip(empty.dtypes, cols, strict=True)})
    return _counted(like.sparkSession.createDataFrame(table, empty.schema), len(rows))


def _counted(df: DataFrame, n: int) -> DataFrame:
    df._rows = n
    return df


# deletions
def on_delete(store: ViewStore, reach: DataFrame, levels: DataFrame, cut: DataFrame, how: str = "auto", most: int = FEW) -> DeleteEffect:
    """Nodes at or below the cut edges' children, highest first: a node stays while a parent that stays still has it,
    and its ancestors are those of its remaining parents. Parents outside the affected part stay with what they had."""
    if how != "rounds" and (out := _delete_few(store, reach, cut, most)) is not None:
        return out
    if how == "few":
        raise ValueError("the affected part is too large to be worked out in one place")
    return _delete_rounds(store, reach, levels, cut)


def _delete_few(store: ViewStore, reach: DataFrame, cut: DataFrame, most: int) -> DeleteEffect | None:
    rows = _fetch(cut.select(*EDGE), most)
    if rows is None:
        return None
    gone = {(p, c) for _, p, _, c in rows}
    start = _frame(reach, [(c,) for c in {c for _, c in gone}], "node_id id")
    below = _fetch(reach.join(start.withColumnRenamed("node_id", "anc"), "anc", "left_semi").select("desc").distinct(), most)
    if below is None:
        return None
    inside = {c for _, c in gone} | {x for (x,) in below}
    into = _fetch(store.edge().join(_frame(reach, [(x,) for x in inside], "cid id"), "cid", "left_semi").select(*EDGE), most)
    if into is None:
        return None
    parents: dict = {x: [] for x in inside}
    kids: dict = {x: [] for x in inside}
    waiting = dict.fromkeys(inside, 0)
    for _, p, _, c in into:
        if (p, c) not in gone:
            parents[c].append(p)
        if p in inside:
            kids[p].append(c)
            waiting[c] += 1
    outside = {p for ps in parents.values() for p in ps if p not in inside}
    pairs = _fetch(reach.join(_frame(reach, [(x,) for x in inside | outside], "desc id"), "desc", "left_semi").select("anc", "desc"), most)
    if pairs is None:
        return None
    had: dict = {}
    for a, d in pairs:
        had.setdefault(d, set()).add(a)
    has: dict = {x: had.get(x, set()) for x in outside}
    lost, removed = [], []
    ready = [x for x, n in waiting.items() if not n]
    while ready:
        x = ready.pop()
        live = [p for p in parents[x] if p in has]
        now = set(live).union(*(has[p] for p in live))
        lost += [(a, x) for a in had.get(x, set()) - now]
        if live:
            has[x] = now
        else:
            removed.append((x,))
        for c in kids[x]:
            waiting[c] -= 1
            if not waiting[c]:
                ready.append(c)
    dead = {x for (x,) in removed}
    edges = _frame(reach, [e for e in into if e[1] in dead], "ptype string, pid id, ctype string, cid id")
    return DeleteEffect(_frame(reach, lost, "anc id, desc id"), _frame(reach, removed, "node_id id"), edges)


def _delete_rounds(store: ViewStore, reach: DataFrame, levels: DataFrame, cut: DataFrame) -> DeleteEffect:
    affected = settle(reach_mod.descendants(reach, cut.select(F.col("cid").alias("node_id")).distinct(), or_self=True).join(levels, "node_id"), "aff")
    into = store.edge().join(affected.select(F.col("node_id").alias("cid")), "cid", "left_semi").join(cut.select(*EDGE), EDGE, "left_anti").select("pid", "cid")
    into = settle(into.join(affected.select(F.col("node_id").alias("pid"), F.lit(True).alias("inside")), "pid", "left").join(affected.toDF("cid", "height"), "cid"), "into")
    rows = affected.select("height").distinct().orderBy(F.desc("height")).collect()
    outside = into.where("inside IS NULL").select("pid", "cid")
    # One written part a height: what is known is read as their union and never written again.
    anc = settle(outside.select(F.col("pid").alias("anc"), F.col("cid").alias("desc")).unionByName(outside.join(reach.withColumnRenamed("desc", "pid"), "pid").select("anc", F.col("cid").alias("desc"))).distinct(), "anc")
    kept = settle(outside.select(F.col("cid").alias("node_id")).distinct(), "kept")
    for r in rows[1:]:
        here = into.where((F.col("height") == r["height"]) & F.col("inside"))
        live = settle(here.join(kept.select(F.col("node_id").alias("pid")).distinct(), "pid", "left_semi").select("pid", "cid"), "live")
        above = anc.join(live.select(F.col("pid").alias("desc")).distinct(), "desc", "left_semi").distinct()
        add = live.select(F.col("pid").alias("anc"), F.col("cid").alias("desc")).unionByName(live.join(above.withColumnRenamed("desc", "pid"), "pid").select("anc", F.col("cid").alias("desc")))
        anc = anc.unionByName(settle(add.distinct(), "anc"))
        kept = kept.unionByName(live.select(F.col("cid").alias("node_id")))
    old = reach.join(affected.select(F.col("node_id").alias("desc")), "desc", "left_semi").select("anc", "desc")
    removed = settle(affected.select("node_id").join(kept, "node_id", "left_anti"), "removed")
    live_anc = anc.join(removed.select(F.col("node_id").alias("anc")), "anc", "left_anti").join(removed.select(F.col("node_id").alias("desc")), "desc", "left_anti")
    return DeleteEffect(settle(old.join(live_anc, ["anc", "desc"], "left_anti"), "lost"), removed, store.edge().join(removed.withColumnRenamed("node_id", "pid"), "pid", "left_semi").select(*EDGE))


def surviving_parents(store: ViewStore, cut: DataFrame, removed: DataFrame) -> DataFrame:
    """Parent edges that remain: neither cut nor from a removed node."""
    return store.edge().join(cut.select(*EDGE), EDGE, "left_anti").join(removed.select(F.col("node_id").alias("pid")), "pid", "left_anti")


def new_ancestors(reach: DataFrame, cut: DataFrame, effect: DeleteEffect) -> DataFrame:
    """(anc, desc) that nodes at or below the cut edges' children still have."""
    ids = reach_mod.descendants(reach, cut.select(F.col("cid").alias("node_id")).distinct(), or_self=True)
    return reach.join(ids.withColumnRenamed("node_id", "desc"), "desc", "left_semi").select("anc", "desc").join(effect.lost, ["anc", "desc"], "left_anti")


# insertions
def on_insert(store: ViewStore, reach: DataFrame, levels: DataFrame, plan, new_edges: DataFrame, how: str = "auto", most: int = FEW) -> InsertEffect:
    """What an insertion plan adds to M and changes in L; store, reach and levels are those before it."""
    if how != "rounds" and (out := _insert_few(store, reach, levels, plan, new_edges, most)) is not None:
        return out
    if how == "few":
        raise ValueError("the affected part is too large to be worked out in one place")
    gain = reach_on_insert(reach, plan.tree_nodes, plan.tree_edges, plan.result.r)
    return InsertEffect(gain, height_changes(levels, store.edges, new_edges, plan.nodes))


def _insert_few(store: ViewStore, reach: DataFrame, levels: DataFrame, plan, new_edges: DataFrame, most: int) -> InsertEffect | None:
    tree, edges, targets = (_fetch(x, most) for x in (plan.tree_nodes.select("node_id"), plan.tree_edges.select("pid", "cid"), plan.result.r.select("node_id")))
    fresh = _fetch(new_edges.select("pid", "cid"), most)
    if tree is None or edges is None or targets is None or fresh is None:
        return None
    tree, goals = {x for (x,) in tree}, {x for (x,) in targets}
    pairs = _fetch(reach.join(_frame(reach, [(x,) for x in tree | goals], "desc id"), "desc", "left_semi").select("anc", "desc"), most)
    if pairs is None:
        return None
    had: dict = {}
    for a, d in pairs:
        had.setdefault(d, set()).add(a)
    above = goals.union(*(had.get(t, set()) for t in goals))
    below = _closure(tree, edges)
    if len(above) * len(tree) > most:
        return None
    gain = [(a, d) for d in tree for a in above if a not in had.get(d, ())]
    gain += [(a, d) for a, ds in below.items() for d in ds if a not in had.get(d, ()) and a not in above]
    known = _fetch(levels.join(_frame(reach, [(x,) for x in tree | above], "node_id id"), "node_id", "left_semi").select("node_id", "height"), most)
    if known is None:
        return None
    height = dict(known)
    new: dict = {x: 0 for x in goals if x not in height and x not in tree}
    height |= new
    kids: dict = {}
    for p, c in edges:
        kids.setdefault(p, []).append(c)
    for x in sorted(tree, key=lambda x: len(below[x])):
        if x not in height:
            new[x] = height[x] = 1 + max((height[c] for c in kids.get(x, [])), default=-1)
    up: dict | None = None
    todo = list(fresh)
    while todo:
        p, c = todo.pop()
        if height[c] + 1 > height[p]:
            new[p] = height[p] = height[c] + 1
            if up is None:
                into = _fetch(store.edge().join(_frame(reach, [(x,) for x in above], "cid id"), "cid", "left_semi").select("pid", "cid"), most)
                if into is None:
                    return None
                up = {}
                for q, x in into:
                    if q not in height:
                        return None  # M without the root's row doesn't name all ancestors
                    up.setdefault(x, []).append(q)
            todo += [(q, p) for q in up.get(p, [])]
    return InsertEffect(_frame(reach, gain, "anc id, desc id"), _frame(reach, list(new.items()), "node_id id, height int"))


def _closure(nodes: set, edges: list[tuple]) -> dict:
    """node -> all nodes below it, children before parents."""
    kids: dict = {x: [] for x in nodes}
    into: dict = {x: [] for x in nodes}
    for p, c in edges:
        kids[p].append(c)
        into[c].append(p)
    left = {x: len(k) for x, k in kids.items()}
    out: dict = {}
    ready = [x for x, n in left.items() if not n]
    while ready:
        x = ready.pop()
        out[x] = set(kids[x]).union(*(out[c] for c in kids[x]))
        for p in into[x]:
            left[p] -= 1
            if not left[p]:
                ready.append(p)
    return out


def reach_on_insert(reach: DataFrame, tree_nodes: DataFrame, tree_edges: DataFrame, targets: DataFrame) -> DataFrame:
    """New pairs: those inside the subtree, and every target and ancestor of one with every node of the subtree."""
    inner = closure_by_levels(tree_edges, heights(tree_nodes, tree_edges)) if not is_empty(tree_edges) else reach.limit(0)
    above = reach_mod.ancestors(reach, targets, or_self=True).withColumnRenamed("node_id", "anc")
    outer = above.crossJoin(tree_nodes.select(F.col("node_id").alias("desc")))
    return settle(inner.select("anc", "desc").unionByName(outer.select("anc", "desc")).distinct().join(reach, ["anc", "desc"], "left_anti"), "gain")


def height_changes(levels: DataFrame, edges: DataFrame, new_edges: DataFrame, new_nodes: DataFrame) -> DataFrame:
    """(node_id, height) of new nodes and of nodes raised by an insertion, upwards from the new edges until nothing
    changes; (height, id) stays a valid L. Only what has changed is written in a round."""
    done = settle(new_nodes.select("node_id", F.lit(0).alias("height")), "h")
    every = edges.select("pid", "cid").unionByName(new_edges.select("pid", "cid"))
    touched = new_edges.select("pid", "cid").distinct()
    while True:
        now = levels.join(done.select("node_id"), "node_id", "left_anti").select("node_id", "height").unionByName(done)
        want = touched.join(now.withColumnRenamed("node_id", "cid"), "cid").groupBy(F.col("pid").alias("node_id")).agg((F.max("height") + 1).alias("want"))
        raised = settle(want.join(now, "node_id").where("want > height").select("node_id", F.col("want").cast("int").alias("height")), "raise")
        if is_empty(raised):
            return done
        done = settle(done.join(raised.select("node_id"), "node_id", "left_anti").unionByName(raised), "h")
        touched = every.join(raised.select(F.col("node_id").alias("cid")), "cid", "left_semi").distinct()


def heights_on_insert(levels: DataFrame, edges: DataFrame, new_edges: DataFrame, new_nodes: DataFrame) -> DataFrame:
    """All heights after an insertion."""
    changed = height_changes(levels, edges, new_edges, new_nodes)
    return levels.join(changed.select("node_id"), "node_id", "left_anti").select("node_id", "height").unionByName(changed)


# the list form of L
class ListOrder:
    """L as one list with the place of every node; `swaps` counts the moves.

    base: for a list of some nodes of a longer one, the place in that one where each stands; equal ones in list order.
    """

    def __init__(self, items: list, base: dict | None = None):
        self.items, self.base = list(items), base
        self.at = {x: i for i, x in enumerate(self.items)}
        self.swaps = 0

    def before(self, u, v) -> bool:
        return self.at[u] < self.at[v]

    def swap(self, u, v, below) -> None:
        """Move v, and what of its descendants stands between, right before u; all others keep their order."""
        i, j = self.at[u], self.at[v]
        part = self.items[i : j + 1]
        moved = [x for x in part if x == v or x in below]
        rest = [x for x in part if not (x == v or x in below)]
        self.items[i : j + 1] = moved + rest
        for k in range(i, j + 1):
            self.at[self.items[k]] = k
        if self.base is not None:
            self.base.update(dict.fromkeys(moved, self.base[u]))
        self.swaps += 1


def swap(order: list, below: dict, u, v) -> list:
    """The list after v has been moved before u with its descendants between the two; unchanged if it stands there."""
    out = ListOrder(order)
    if out.before(u, v):
        out.swap(u, v, below.get(v, ()))
    return out.items


def merge_orders(order: list, tree_order: list, below: dict, targets: list, root, base: dict | None = None) -> tuple[list, int]:
    """The list of the whole after a subtree has been inserted under the targets, and the number of swaps.

    order is L, tree_order a list of the subtree, below each node's descendants in either of them. The common nodes get
    one order of their own, in which both lists are aligned from the right to the left, so that an aligned node is never
    moved again. The new nodes then go into L in front of the common nodes that they precede in the subtree's list,
    those behind the last one right after it. At last the subtree's root goes before each target it stands behind, as
    for any new edge. At most 2 * (common nodes) + (targets) swaps. Targets that L lacks come last.

    base: where order holds only the common nodes and the targets of a longer L, their places in it; the places of the
    other nodes are added, None for the end.
    """
    stored, mine = ListOrder(order, base), ListOrder(tree_order)
    common = [x for x in tree_order if x in stored.at]
    inside = set(common)
    # What lies below a node has fewer common descendants than the node itself.
    pivots = sorted(common, key=lambda x: (len(inside & set(below.get(x, ()))), stored.at[x]))
    for k in range(len(pivots) - 1, 0, -1):
        u, v = pivots[k], pivots[k - 1]
        for one in (mine, stored):
            if one.before(u, v):
                one.swap(u, v, below.get(v, ()))
    ahead: dict = {}
    run: list = []
    for x in mine.items:
        if x in inside:
            ahead[x], run = run, []
        else:
            run.append(x)
    merged: list = []
    put = (lambda new, x: base.update(dict.fromkeys(new, base[x]))) if base is not None else lambda new, x: None
    for x in stored.items:
        merged += [*ahead.get(x, ()), x]
        put(ahead.get(x, ()), x)
        if pivots and x == pivots[-1]:
            merged += run
            put(run, x)
    late = [t for t in targets if t not in stored.at and t not in mine.at]
    if base is not None:
        base |= dict.fromkeys(late if pivots else [*run, *late])
    if not pivots:
        first = min((stored.at[t] for t in targets if t in stored.at), default=len(merged))
        if first < len(merged):
            put(run, merged[first])
        merged[first:first] = run
    merged += late
    out = ListOrder(merged, base)
    if root is not None:
        for u in targets:
            if out.before(u, root):
                out.swap(u, root, below.get(root, ()))
    return out.items, stored.swaps + mine.swaps + out.swaps


def topo_on_insert(topo: DataFrame, reach: DataFrame, tree_nodes: DataFrame, tree_edges: DataFrame, targets: DataFrame, most: int = 100_000) -> tuple[list, int]:
    """The list variant, in one place: for lists of at most `most` entries. Longer ones are kept as heights
    (height_changes), whose order (height, id) is a valid L at any size."""
    rows = topo.orderBy("pos").limit(most + 1).collect()
    if len(rows) > most:
        raise ValueError("list too long to be kept in one place; keep heights instead")
    tree = [r["node_id"] for r in heights(tree_nodes, tree_edges).orderBy("height", "node_id").collect()]
    edges = [(r["pid"], r["cid"]) for r in tree_edges.select("pid", "cid").collect()]
    below = _closure(set(tree), edges)
    goals = [r["node_id"] for r in targets.select("node_id").collect()]
    return merge_orders([r["node_id"] for r in rows], tree, below, goals, tree[-1] if tree else None)


def topo_places_on_insert(topo: DataFrame, tree_nodes: DataFrame, tree_edges: DataFrame, targets: DataFrame) -> tuple[DataFrame, int]:
    """The same list at any length, as (node_id, pos) with pos a pair (place, turn), and the number of swaps.

    Only the subtree's nodes and the targets move or are moved in front of, so these alone are merged in one place; all
    others keep their places, and what is moved takes the place of the node in front of which it goes.
    """
    tree = [r["node_id"] for r in heights(tree_nodes, tree_edges).orderBy("height", "node_id").collect()]
    goals = [r["node_id"] for r in targets.select("node_id").collect()]
    mine = _frame(topo, [(x,) for x in {*tree, *goals}], "node_id id")
    base = {r["node_id"]: r["pos"] for r in topo.join(mine, "node_id", "left_semi").select("node_id", "pos").collect()}
    below = _closure(set(tree), [(r["pid"], r["cid"]) for r in tree_edges.select("pid", "cid").collect()])
    merged, swaps = merge_orders(sorted(base, key=base.get), tree, below, goals, tree[-1] if tree else None, base)
    end = (topo.agg(F.max("pos")).first()[0] or 0) + 1
    rows = [(x, end if base[x] is None else base[x], i) for i, x in enumerate(merged)]
    moved = _frame(topo, rows, "node_id id, place bigint, turn bigint")
    rest = topo.join(mine, "node_id", "left_anti").select("node_id", F.col("pos").cast("bigint").alias("place"), F.lit(0).cast("bigint").alias("turn"))
    return rest.unionByName(moved).select("node_id", F.struct("place", "turn").alias("pos")), swaps


def recompute(store: ViewStore) -> tuple[DataFrame, DataFrame]:
    """The baseline: heights and M from nothing."""
    levels = heights(store.nodes, store.edges)
    return levels, closure_by_levels(store.edges, levels)
