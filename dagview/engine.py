"""The update pipeline: validate, evaluate, report side effects, translate, apply; L and M follow in the background."""

from __future__ import annotations

import time
from concurrent.futures import Future, ThreadPoolExecutor
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dagview.delta import Kept, count_changes
from dagview.maintain import maintain
from dagview.publish import publish
from dagview.reach import closure_by_levels
from dagview.relational import deletions, insertions
from dagview.session import forget, is_empty, scratch, size_of
from dagview.store import EDGE, ViewStore
from dagview.topo import heights
from dagview.update.plan import EdgePlan, Rejected, Update, parse_update, plan_batch, plan_delete, plan_insert, plan_insert_group, totals, validate
from dagview.viewdef import BaseTable, ViewDef, prepared
from dagview.xpath.evaluate import explain_cost, side_effects


@dataclass
class UpdateReport:
    """What an update did: status (applied, rejected, nothing), why, sizes, and milliseconds of the parts."""

    status: str
    reason: str = ""
    side_effects: int = 0
    ep: int = 0
    targets: int = 0
    dv: int = 0
    dr: int = 0
    ms: dict[str, float] = field(default_factory=dict)
    outcome: insertions.InsertOutcome | None = None


@dataclass(frozen=True)
class Version:
    """One state of a view: the base, nodes and edges, and L and M; these are None while they are being brought up to date."""

    number: int
    view: ViewDef
    base: dict[str, BaseTable]
    nodes: Kept
    edges: Kept
    levels: Kept | None
    reach: Kept | None
    linked: bool = True

    @property
    def store(self) -> ViewStore:
        return ViewStore(self.view, self.nodes.now(), self.edges.now(), self.base, self.linked)

    def parts(self) -> dict[str, Kept]:
        named = {"nodes": self.nodes, "edges": self.edges, "levels": self.levels, "reach": self.reach}
        return {n: k for n, k in named.items() if k is not None}

    def tables(self) -> list[DataFrame | None]:
        return [t for k in self.parts().values() for t in k.tables()] + [x for b in self.base.values() for x in (b.df, b.origin, b.gone, b.added)]


class Engine:
    """A view kept over base tables.

    All relations are written once and then kept as changes beside what was written, so an update costs what it changes.
    A version is one object that takes the place of the one before at once: readers that hold one are never disturbed.
    `wait()` joins the background maintenance. reach=False keeps no M; `//` is then a search by frontiers.
    """

    def __init__(self, view: ViewDef, base: dict[str, BaseTable], reach: bool = True):
        base = prepared(base)
        if loose := deletions.non_key_preserving(view, base):
            raise ValueError(f"rules that don't keep the keys of their tables (see extend_keys): {loose}")
        store = publish(view, base)
        self.keep_reach = reach
        self.version = Version(0, view, base, Kept.of(store.nodes, "node_id"), Kept.of(store.edges, *EDGE), None, None)
        self.version = self._indexed(self.version)
        self._pool = ThreadPoolExecutor(1, "dagview-maintenance")
        self._busy: Future | None = None
        self._held: list = []
        self._old: list[DataFrame | None] = []

    @property
    def store(self) -> ViewStore:
        return self.version.store

    @property
    def levels(self) -> DataFrame | None:
        v = self.version
        return v.levels and v.levels.now()

    @property
    def reach(self) -> DataFrame | None:
        v = self.version
        return v.reach and v.reach.now()

    def _indexed(self, v: Version) -> Version:
        """The version with L and M computed from nothing."""
        s = v.store
        levels = heights(s.nodes, s.edges)
        m = Kept.of(closure_by_levels(s.edges, levels), "anc", "desc", clustered="desc") if self.keep_reach else None
        return replace(v, levels=Kept.of(levels, "node_id"), reach=m)

    def wait(self) -> None:
        if self._busy:
            busy, self._busy = self._busy, None
            busy.result()

    def plan(self, dx: str | Update) -> EdgePlan:
        """A dry run as far as the edge updates, on one version."""
        return self._plan(self.version, parse_update(dx) if isinstance(dx, str) else dx)

    def _plan(self, v: Version, dx: Update) -> EdgePlan:
        store = v.store
        validate(store, dx)
        return (plan_delete if dx.kind == "delete" else plan_insert)(store, dx, v.reach and v.reach.now())

    def dry_run(self, dx: str | Update, **how) -> dict:
        """What an update would do and cost, with nothing changed: status, edge and base updates, side effects, sizes, steps."""
        dx, v = parse_update(dx) if isinstance(dx, str) else dx, self.version
        out: dict = {"status": "applied"}
        try:
            plan = self._plan(v, dx)
            out |= {"dv": plan.dv, "side_effects": side_effects(plan.result, dx.kind), "totals": totals(plan), "steps": explain_cost(plan.result)}
            if dx.kind == "delete":
                out["dr"] = deletions.translate_deletes(v.store, plan.dv, **how).dr
            else:
                got = insertions.translate_inserts(v.store, plan.dv, plan.nodes, **how)
                out |= {"outcome": got, "dr": got.frames}
                out["status"] = "applied" if got.status == "done" else got.status
        except Rejected as e:
            out |= {"status": "rejected", "reason": str(e)}
        return out

    def update(self, dx: str | Update, on_side_effects: str = "continue", background: bool = False, choose: str = "priority", mode: str = "strict", domains: dict | None = None, budget: int = 1_000_000) -> UpdateReport:
        self.wait()
        dx = parse_update(dx) if isinstance(dx, str) else dx
        rep, at = UpdateReport("applied"), time.perf_counter()
        before = self.version

        def lap(name: str) -> None:
            nonlocal at
            now = time.perf_counter()
            rep.ms[name] = round((now - at) * 1000, 1)
            at = now

        self._held = []
        with scratch(lambda: self.version.tables() + self._held):
            try:
                plan = self._plan(before, dx)
                rep.targets = size_of(plan.result.r)
                if not rep.targets:
                    return UpdateReport("nothing", "the path selects no node", ms=rep.ms)
                rep.ep = size_of(plan.result.ep)
                rep.side_effects = side_effects(plan.result, dx.kind).count()
                lap("xpath")
                if rep.side_effects and on_side_effects == "abort":
                    raise Rejected("the update has side effects")
                store = before.store
                rep.dv = size_of(plan.dv)
                if dx.kind == "delete":
                    got = deletions.translate_deletes(store, plan.dv, choose, mode=mode)
                    rep.dr = size_of(got.dr)
                    base = deletions.apply_deletes(before.base, got.dr)
                else:
                    rep.outcome = insertions.translate_inserts(store, plan.dv, plan.nodes, domains, budget=budget)
                    if rep.outcome.status != "done":
                        raise Rejected(rep.outcome.status)
                    rep.dr = rep.outcome.size()
                    base = insertions.apply_inserts(before.base, rep.outcome.frames)
                lap("translate")
                add, drop, nodes = store.changes(plan.dv, plan.nodes)
                self.version = replace(
                    before, number=before.number + 1, base=base, nodes=before.nodes.change(nodes) if nodes is not None else before.nodes,
                    edges=before.edges.change(None if is_empty(add) else add, None if is_empty(drop) else drop), levels=None, reach=None, linked=dx.kind == "insert" and before.linked,
                )
                lap("execute")
            except Rejected as e:
                return UpdateReport("rejected", str(e), rep.side_effects, rep.ep, rep.targets, rep.dv, 0, rep.ms, rep.outcome)
            if background:
                # The plan's tables are read by the maintenance, which outlives this call.
                self._held = [plan.dv, plan.nodes, plan.tree_nodes, plan.tree_edges, plan.result.r, *plan.result.contexts]
        if background:
            self._busy = self._pool.submit(self._follow, before, dx, plan, rep)
        else:
            self._follow(before, dx, plan, rep)
        return rep

    def insert_group(self, updates: list[str | Update], domains: dict | None = None, budget: int = 1_000_000) -> UpdateReport:
        """Insertions of one type by one path as one update of the view: one evaluation, one formula, applied or refused together."""
        self.wait()
        began = time.perf_counter()
        dxs = [parse_update(u) if isinstance(u, str) else u for u in updates]
        before, rep = self.version, UpdateReport("applied")
        store = before.store
        try:
            validate(store, dxs[0])
            plan = plan_insert_group(store, dxs, before.reach and before.reach.now())
            rep.targets, rep.dv = size_of(plan.result.r), size_of(plan.dv)
            if not rep.targets:
                return UpdateReport("nothing", "the path selects no node")
            rep.outcome = insertions.translate_inserts(store, plan.dv, plan.nodes, domains, budget=budget)
            if rep.outcome.status != "done":
                raise Rejected(rep.outcome.status)
        except Rejected as e:
            return UpdateReport("rejected", str(e), outcome=rep.outcome)
        rep.dr = rep.outcome.size()
        add, _, nodes = store.changes(plan.dv, plan.nodes)
        self.version = replace(
            before, number=before.number + 1, base=insertions.apply_inserts(before.base, rep.outcome.frames), nodes=before.nodes.change(nodes),
            edges=before.edges if is_empty(add) else before.edges.change(add), levels=None, reach=None,
        )
        rep.ms["translate"] = round((time.perf_counter() - began) * 1000, 1)
        self._follow(before, dxs[0], plan, rep)
        return rep

    def vacuum(self) -> None:
        """Delete the tables of versions before this one; no reader may hold one any more."""
        self.wait()
        now = {getattr(t, "_settled", None) for t in self.version.tables()}
        forget(*[t for t in self._old if t is not None and getattr(t, "_settled", None) not in now])
        self._old = []

    def _follow(self, before: Version, dx: Update, plan: EdgePlan, rep: UpdateReport) -> None:
        """Bring L and M up to date and put the finished version in place; should that fail, they are computed anew."""
        spark, began, now = before.nodes.base.sparkSession, time.perf_counter(), self.version
        spark.sparkContext.setLocalProperty("spark.scheduler.pool", "dagview-maintenance")
        with scratch(lambda: self.version.tables()):
            try:
                done = self._maintained(before, now, dx, plan)
            except Exception as e:  # noqa: BLE001  reported, and repaired by the slow way
                rep.reason = f"maintenance failed ({type(e).__name__}), L and M computed anew"
                done = self._indexed(replace(now, linked=True) if now.linked else self._swept(now))
            self._old += before.tables() + now.tables() + self._held
            self.version = done
        rep.ms["maintain"] = round((time.perf_counter() - began) * 1000, 1)

    @staticmethod
    def _swept(v: Version) -> Version:
        gone = v.store.unlinked().select("node_id")
        edges = v.edges.now().join(gone.withColumnRenamed("node_id", "pid"), "pid", "left_semi").select(*EDGE)
        return replace(v, nodes=v.nodes.change(drop=gone), edges=v.edges.change(drop=edges), linked=True)

    def _maintained(self, before: Version, now: Version, dx: Update, plan: EdgePlan) -> Version:
        if before.reach is None or before.levels is None:
            return self._indexed(now if dx.kind == "insert" else self._swept(now))
        m, levels, store = before.reach.now(), before.levels.now(), before.store
        nodes, edges = now.nodes, now.edges
        if dx.kind == "delete":
            eff = maintain.on_delete(store, m, levels, plan.dv)
            reach, lv = before.reach, before.levels
            if not is_empty(eff.lost):
                reach = reach.change(drop=eff.lost)
            if not is_empty(eff.removed):
                lv, nodes = lv.change(drop=eff.removed), nodes.change(drop=eff.removed)
                if not is_empty(eff.orphan_edges):
                    edges = edges.change(drop=eff.orphan_edges)
        else:
            eff = maintain.on_insert(store, m, levels, plan, plan.dv)
            reach = before.reach if is_empty(eff.gain) else before.reach.change(add=eff.gain)
            lv = before.levels if is_empty(eff.levels) else before.levels.change(add=eff.levels, drop=eff.levels)
        out = replace(now, nodes=nodes, edges=edges, levels=lv, reach=reach, linked=True)
        return self.compacted(out, only_stale=True)

    @staticmethod
    def compacted(v: Version, only_stale: bool = False) -> Version:
        """The version with its changes merged into new bases: all of them, or those that have grown too large a part."""
        fresh = {n: k.compacted("desc" if n == "reach" else None) for n, k in v.parts().items() if k.stale or not only_stale}
        return replace(v, **fresh) if fresh else v

    def changes(self) -> DataFrame:
        """(relation, base_rows, added, gone): what lies beside the written relations."""
        return count_changes(self.version.parts())

    def update_batch(self, updates: list[str | Update], **how) -> list[UpdateReport]:
        """Updates one after the other, each seeing the ones before."""
        return [self.update(u, **how) for u in updates]

    def delete_group(self, paths: list[str | Update], choose: str = "priority", mode: str = "strict") -> UpdateReport:
        """All deletions as one update of the view: evaluated together on one version, translated as one group, or refused as one."""
        self.wait()
        began = time.perf_counter()
        dxs = [parse_update(p) if isinstance(p, str) else p for p in paths]
        before, rep = self.version, UpdateReport("applied")
        store = before.store
        try:
            for dx in dxs:
                validate(store, dx)
            each = plan_batch(store, dxs, before.reach and before.reach.now())
            dv = store.edges.join(each.select(*EDGE).distinct(), EDGE, "left_semi").withColumn("op", F.lit("delete"))
            got = deletions.translate_deletes(store, dv, choose, mode=mode)
        except Rejected as e:
            return UpdateReport("rejected", str(e))
        add, drop, _ = store.changes(dv)
        rep.dv, rep.dr = size_of(drop), size_of(got.dr)
        if not rep.dv:
            return UpdateReport("nothing", "the paths select no node")
        self.version = replace(before, number=before.number + 1, base=deletions.apply_deletes(before.base, got.dr), edges=before.edges.change(drop=drop), levels=None, reach=None, linked=False)
        rep.ms["translate"] = round((time.perf_counter() - began) * 1000, 1)
        self._follow(before, dxs[0], EdgePlan("delete", drop, None), rep)
        return rep

    def verified(self) -> bool:
        """Whether publishing the base tables again gives exactly the kept view, and M and L are right."""
        self.wait()
        v = self.version
        again = publish(v.view, v.base)
        mine = v.store if v.linked else v.store.collected()
        cols = ["ptype", "pid", "ctype", "cid"]
        a, b = again.edges.select(cols), mine.edges.select(cols)
        levels = v.levels.now()
        up = mine.edges.select("pid", "cid").join(levels.toDF("pid", "hp"), "pid").join(levels.toDF("cid", "hc"), "cid")
        same = is_empty(a.exceptAll(b)) and is_empty(b.exceptAll(a)) and is_empty(up.where(F.col("hc") >= F.col("hp")))
        listed = levels.select("node_id")
        same = same and is_empty(again.nodes.select("node_id").exceptAll(listed)) and is_empty(listed.exceptAll(again.nodes.select("node_id")))
        if not same or v.reach is None:
            return same
        m, mine_m = closure_by_levels(again.edges, heights(again.nodes, again.edges)), v.reach.now().select("anc", "desc")
        return is_empty(m.exceptAll(mine_m)) and is_empty(mine_m.exceptAll(m))
