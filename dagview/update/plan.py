"""From updates on the document to edge updates: validation against the document type, insertion and deletion plans."""

from __future__ import annotations

import re
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dagview import publish as pub
from dagview import reach as reach_mod
from dagview.session import is_empty, size_of, small
from dagview.store import EDGE, ViewStore
from dagview.xpath.evaluate import PathResult, evaluate, types_after
from dagview.xpath.parser import Label, Self, Step, Wild, parse_xpath


@dataclass(frozen=True)
class Update:
    """`delete p`, or `insert (A, t) into p` with t as attribute values."""

    kind: str
    steps: tuple[Step, ...]
    etype: str | None = None
    values: tuple[tuple[str, object], ...] = ()


class Rejected(ValueError):
    """The update is refused; nothing has been changed."""


_VALUE = r"""\w+\s*=\s*(?:'(?:[^']|'')*'|"(?:[^"]|"")*"|[^,)'"][^,)]*|)"""


def parse_update(text: str) -> Update:
    """`delete <path>` or `insert (type, attr=value, ...) into <path>`.

    A value with a comma, a parenthesis or quotes stands in quotes, these doubled inside: `name='O''Neil, (Ann)'`.
    """
    m = re.fullmatch(r"\s*delete\s+(.+)", text, re.S)
    if m:
        return Update("delete", parse_xpath(m[1]))
    m = re.fullmatch(rf"\s*insert\s*\(\s*(\w+)\s*((?:,\s*{_VALUE}\s*)*)\)\s*into\s+(.+)", text, re.S)
    if not m:
        raise ValueError(f"no update: {text!r}")
    pairs = []
    for one in re.findall(rf",\s*({_VALUE})", m[2]):
        name, _, value = one.partition("=")
        value = value.strip()
        if value[:1] in ("'", '"'):
            value = value[1:-1].replace(value[0] * 2, value[0])
        pairs.append((name.strip(), value))
    return Update("insert", parse_xpath(m[3]), m[1], tuple(pairs))


def validate(store: ViewStore, dx: Update) -> None:
    """Type the path over the document type: an insertion needs starred targets of its type, a deletion starred children."""
    dtd = store.view.dtd
    types = types_after(store, dx.steps, {store.root_type})
    texts = {label for _, label in store.view.texts}
    if dx.steps and isinstance(dx.steps[-1], Label) and dx.steps[-1].name in texts:
        raise Rejected("a text element is no member of a starred production")
    if not types[-1]:
        raise Rejected("the document type has no such path")
    star = lambda a, b: dtd.rules[a].kind == "star" and dtd.child_types(a) == (b,)
    if dx.kind == "insert":
        for t in types[-1]:
            if not star(t, dx.etype):
                raise Rejected(f"{t} takes no further {dx.etype}")
        return
    i = len(dx.steps)
    while i and isinstance(dx.steps[i - 1], Self):
        i -= 1
    if not i:
        raise Rejected("the root can't be deleted")
    parents = types[i - 1] if isinstance(dx.steps[i - 1], Label | Wild) else types[i]
    for a in parents:
        for b in types[-1] & set(dtd.child_types(a)):
            if not star(a, b):
                raise Rejected(f"{b} is a required child of {a}")


def acyclic(store: ViewStore, root: DataFrame, targets: DataFrame, reach: DataFrame | None) -> None:
    """The inserted subtree must not hold a target."""
    below = reach_mod.search(store.edges, root) if reach is None else reach_mod.descendants(reach, root, or_self=True)
    if not is_empty(below.join(targets.select("node_id"), "node_id", "left_semi")):
        raise Rejected("the inserted subtree reaches a target")


@dataclass
class EdgePlan:
    """Edge updates dv(ptype, pid, ctype, cid, op, src), new nodes, and what they came from."""

    kind: str
    dv: DataFrame
    result: PathResult
    nodes: DataFrame | None = None
    tree_nodes: DataFrame | None = None
    tree_edges: DataFrame | None = None
    tree_root: DataFrame | None = None


def plan_delete(store: ViewStore, dx: Update, reach: DataFrame | None = None, res: PathResult | None = None, **how) -> EdgePlan:
    """One edge deletion for each way a target is entered. res: the path's evaluation, if there is one already."""
    res = res or evaluate(store, dx.steps, reach, **how)
    dv = small(store.edges.join(res.ep, EDGE, "left_semi").withColumn("op", F.lit("delete")), "dv")
    return EdgePlan("delete", dv, res)


def plan_insert(store: ViewStore, dx: Update, reach: DataFrame | None = None, res: PathResult | None = None, **how) -> EdgePlan:
    """Edges of the inserted subtree and one from each target to its root, without those already stored."""
    return plan_insert_group(store, [dx], reach, res, **how)


def plan_insert_group(store: ViewStore, dxs: list[Update], reach: DataFrame | None = None, res: PathResult | None = None, **how) -> EdgePlan:
    """The same for several tuples of one type inserted by one path."""
    first = dxs[0]
    if any(dx.steps != first.steps or dx.etype != first.etype for dx in dxs):
        raise Rejected("a group of insertions has one path and one type")
    res = res or evaluate(store, first.steps, reach, **how)
    nodes, edges, root = pub.subtree(store, first.etype, [dict(dx.values) for dx in dxs], reach)
    names = sorted({a for dx in dxs for a, v in dx.values if v is not None and a in store.nodes.columns})
    if names:
        kinds = dict(store.nodes.dtypes)
        text = store.spark.createDataFrame([[None if dict(dx.values).get(a) is None else str(dict(dx.values)[a]) for a in names] for dx in dxs], ", ".join(f"`{a}` string" for a in names))
        asked = text.select(*[F.col(a).cast(kinds[a]).alias(a) for a in names]).withColumn("node_id", store.view.node_id(first.etype)) if set(store.view.attrs[first.etype]) <= set(names) or store.view.ids == "packed" else None
        if asked is not None:
            asked = small(asked.select("node_id", *[F.col(a).alias(f"new__{a}") for a in names]), "asked")
            differs = [F.col(f"new__{a}").isNotNull() & ~F.col(a).eqNullSafe(F.col(f"new__{a}")) for a in names]
            if not is_empty(store.nodes.join(asked, "node_id").where(reduce(lambda x, y: x | y, differs))):
                raise Rejected("the subtree's root is stored with other values")
    acyclic(store, root, res.r, reach)
    link = res.r.select(F.col("etype").alias("ptype"), F.col("node_id").alias("pid")).crossJoin(root.select(F.col("etype").alias("ctype"), F.col("node_id").alias("cid")))
    link = link.select(*EDGE, F.lit(None).cast("array<struct<tbl:string,key:string>>").alias("src"))
    every = edges.select(*EDGE, "src").unionByName(link).dropDuplicates(EDGE)
    dv = small(every.join(store.edges.select(*EDGE), EDGE, "left_anti").withColumn("op", F.lit("insert")), "dv")
    fresh = small(nodes.join(store.nodes.select("node_id"), "node_id", "left_anti"), "new")
    return EdgePlan("insert", dv, res, fresh, nodes, edges, root)


def totals(plan: EdgePlan) -> dict[str, int]:
    """Sizes that the cost of a translation is bounded by: edges changed are at most `bound` (subtree edges and targets
    of an insertion, entering edges of a deletion), beside the evaluation of the path."""
    out = {"steps": len(plan.result.steps), "targets": size_of(plan.result.r), "dv": size_of(plan.dv)}
    if plan.kind == "delete":
        return out | {"ep": size_of(plan.result.ep), "bound": size_of(plan.result.ep)}
    return out | {"tree_edges": size_of(plan.tree_edges), "bound": size_of(plan.tree_edges) + out["targets"]}


def plan_batch(store: ViewStore, updates: list[Update], reach: DataFrame | None = None) -> DataFrame:
    """Edge updates of many updates of one kind, by update number; each edge once a number.

    Deletions whose paths differ in the constants of their filters only are one family: its path is evaluated once for
    all of them, with the members' numbers carried through the steps, so that the jobs grow with the families.
    """
    kinds = {u.kind for u in updates}
    if len(kinds) != 1:
        raise Rejected("a group holds insertions or deletions, not both")
    if kinds == {"delete"}:
        from dagview.update.batch import family_edges

        return family_edges(store, [u.steps for u in updates], reach)
    out = None
    for i, u in enumerate(updates):
        one = plan_insert(store, u, reach).dv.select(F.lit(i).alias("update_id"), *EDGE, "op")
        out = one if out is None else out.unionByName(one)
    return out
