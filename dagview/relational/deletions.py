"""Edge deletions to base deletions through the sources that key preservation keeps with every view tuple."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from dagview.session import is_empty, small
from dagview.store import EDGE, ViewStore
from dagview.update.plan import Rejected
from dagview.viewdef import BaseTable, ViewDef


def non_key_preserving(view: ViewDef, base: dict[str, BaseTable]) -> list[tuple[str, str, str]]:
    """(parent, child, table alias) of rules whose parent and child attributes don't fix the key of a table.

    A key column is fixed if it is selected, or equal through the rule's equalities to a selected or parent column.
    """
    out = []
    for (a, b), rule in view.rules.items():
        known = set(rule.select.values()) | {f"p.{c}" for c in view.attrs[a]} | {c for c, o, _ in rule.sel if o == "="}
        grown = True
        while grown:
            more = {y for x, y in rule.eqs if x in known} | {x for x, y in rule.eqs if y in known}
            grown = not more <= known
            known |= more
            for alias, name in rule.tables:
                if all(f"{alias}.{k}" in known for k in base[name].key):
                    own = {f"{alias}.{c}" for c in base[name].df.columns}
                    grown |= not own <= known
                    known |= own
        out += [(a, b, alias) for alias, name in rule.tables if not all(f"{alias}.{k}" in known for k in base[name].key)]
    return out


def sources(edges: DataFrame) -> DataFrame:
    """(ptype, pid, ctype, cid, tbl, key): the base tuples behind each edge."""
    return edges.select(*EDGE, F.explode("src").alias("s")).select(*EDGE, "s.tbl", "s.key")


@dataclass
class DeletePlan:
    """candidates: base tuples that only the deleted edges use; dr(tbl, key): those chosen."""

    candidates: DataFrame
    dr: DataFrame


def candidates(store: ViewStore, dv: DataFrame, mode: str = "strict", kept: DataFrame | None = None) -> DataFrame:
    """Sources of the deleted edges minus those of any edge that stays.

    The retained side is first cut to the few base tuples in question, so it is scanned once and not shuffled as a
    whole. `reachable` lets edges that are about to be collected go unprotected: kept gives the edges that stay linked.
    """
    mine = sources(dv)
    asked = mine.select("tbl", "key").distinct()
    stay = (store.edges if kept is None else kept).join(dv.select(*EDGE), EDGE, "left_anti")
    blocked = sources(stay).select("tbl", "key").join(asked, ["tbl", "key"], "left_semi").distinct()
    return mine.join(blocked, ["tbl", "key"], "left_anti").select(*EDGE, "tbl", "key")


def choose(cand: DataFrame, how: str, priority: list[str]) -> DataFrame:
    """(tbl, key). all: every candidate; priority: for each edge the first table of the list, then the least key;
    greedy: repeatedly tuples that serve most edges still without one."""
    if how == "all":
        return cand.select("tbl", "key").distinct()
    rank = F.coalesce(F.array_position(F.array(*map(F.lit, priority)), F.col("tbl")), F.lit(0))
    rank = F.when(rank == 0, F.lit(len(priority) + 1)).otherwise(rank)
    if how == "priority":
        first = Window.partitionBy(*EDGE).orderBy(rank, "tbl", "key")
        return cand.withColumn("r", F.row_number().over(first)).where("r = 1").select("tbl", "key").distinct()
    left, taken = small(cand.distinct(), "greedy"), None
    while not is_empty(left):
        # A tuple is taken when no tuple of an edge it serves comes before it; so the rounds don't grow with the tuples taken.
        n = left.groupBy("tbl", "key").agg(F.count("*").alias("n"))
        order = F.struct((-F.col("n")).alias("n"), rank.alias("r"), "tbl", "key")
        ranked = left.join(n, ["tbl", "key"]).withColumn("o", order)
        first = ranked.groupBy(*EDGE).agg(F.min("o").alias("first"))
        beaten = ranked.join(first, EDGE).where("first < o").select("tbl", "key").distinct()
        best = small(n.select("tbl", "key").join(beaten, ["tbl", "key"], "left_anti"), "best")
        taken = best if taken is None else small(taken.unionByName(best), "taken")
        left = small(left.join(left.join(best, ["tbl", "key"], "left_semi").select(*EDGE).distinct(), EDGE, "left_anti"), "greedy")
    return cand.select("tbl", "key").limit(0) if taken is None else taken


def translate_deletes(store: ViewStore, dv: DataFrame, how: str = "priority", priority: list[str] | None = None, mode: str = "strict") -> DeletePlan:
    """Base deletions that remove exactly dv, or Rejected if an edge has no source of its own."""
    dv = small(dv.select(*EDGE, "src"), "dv")
    kept = None
    if mode == "reachable":
        after = store.with_edges(store.nodes, store.edges.join(dv.select(*EDGE), EDGE, "left_anti"))
        kept = after.collected().edges
    cand = small(candidates(store, dv, mode, kept), "cand")
    bare = small(dv.join(cand.select(*EDGE).distinct(), EDGE, "left_anti"), "bare")
    if not is_empty(bare):
        raise Rejected("no source of its own: " + str([tuple(r) for r in bare.select("ptype", "ctype").distinct().collect()]))
    return DeletePlan(cand, small(choose(cand, how, priority or ["prereq", "enroll", "H", "supplies"]), "dr"))


def apply_deletes(base: dict[str, BaseTable], dr: DataFrame) -> dict[str, BaseTable]:
    """Base tables without the deleted tuples, as overlays; tables that lose nothing stay the same objects."""
    touched = [r["tbl"] for r in dr.select("tbl").distinct().collect()]
    return base | {n: base[n].without(dr.where(F.col("tbl") == n).select("key")) for n in touched}


def verify(store: ViewStore, dv: DataFrame, base_after: dict[str, BaseTable], nodes: DataFrame | None = None) -> int:
    """How many edges differ between publishing the changed base and applying dv to the view (0: the same)."""
    from dagview.publish import publish

    again = publish(store.view, base_after).edges.select(*EDGE)
    mine = store.apply(dv, nodes).collected().edges.select(*EDGE)
    return again.exceptAll(mine).count() + mine.exceptAll(again).count()
