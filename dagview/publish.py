"""Publication: from base tables and a view definition to the DAG, set at a time, each distinct subtree once."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dagview.session import is_empty, lean, settle, small, split, values
from dagview.store import EDGE, ViewStore
from dagview.viewdef import BaseTable, ViewDef


def all_attrs(view: ViewDef) -> dict[str, str]:
    out: dict[str, str] = {}
    for attrs in view.attrs.values():
        for c, t in attrs.items():
            if out.setdefault(c, t) != t:
                raise ValueError(f"attribute {c} has two types")
    return out


def root_frame(spark, view: ViewDef) -> DataFrame:
    cols = [F.lit(None).cast(t).alias(c) for c, t in all_attrs(view).items()]
    return spark.range(1).select(F.lit(view.dtd.root).alias("etype"), view.node_id(view.dtd.root).alias("node_id"), *cols)


def expand_all(view: ViewDef, base: dict[str, BaseTable], frontier: DataFrame, present: set[str]) -> DataFrame | None:
    """Edges below a frontier of nodes, with the children's attributes: one join tree a rule, none a node."""
    attrs = all_attrs(view)
    parts = []
    for (a, b), rule in view.rules.items():
        if a not in present:
            continue
        rows = rule.expand(frontier.where(F.col("etype") == a), base)
        own = view.attrs[b]
        rows = rows.select(
            F.lit(a).alias("ptype"), "pid", F.lit(b).alias("ctype"), "src", *[(F.col(c) if c in own else F.lit(None)).cast(t).alias(c) for c, t in attrs.items()]
        )
        parts.append(rows.withColumn("cid", view.node_id(b)))
    return reduce(DataFrame.unionByName, parts) if parts else None


def publish(view: ViewDef, base: dict[str, BaseTable], mode: str = "frontier") -> ViewStore:
    """The whole view. `frontier` expands from the root and stops at nodes already known; `edges_first` builds every
    type's tuples and every edge view by one query each and keeps what the root reaches; `peeled` does the same for data
    without cycles by removing what has no parent, in rounds that follow the depth of what is removed, not of the view."""
    spark = next(iter(base.values())).df.sparkSession
    cols = list(all_attrs(view))
    if mode in ("edges_first", "peeled"):
        return _edges_first(view, base, spark, mode == "peeled")
    known = small(root_frame(spark, view), "nodes")
    frontier, present, edges = known, {view.dtd.root}, []
    while True:
        step = expand_all(view, base, frontier, present)
        if step is None:
            break
        step = lean(step, "expand", frontier)
        edges.append(step.select(*EDGE, "src"))
        fresh = step.select(F.col("ctype").alias("etype"), F.col("cid").alias("node_id"), *cols).dropDuplicates(["node_id"])
        fresh = lean(fresh.join(known.select("node_id"), "node_id", "left_anti"), "fresh", step)
        present = values(fresh, "etype")
        if not present:
            break
        known, frontier = known.unionByName(fresh.select(*known.columns)), fresh
    known = settle(known, "nodes")
    empty = spark.createDataFrame([], f"ptype string, pid {view.id_type()}, ctype string, cid {view.id_type()}, src array<struct<tbl:string,key:string>>")
    return ViewStore(view, known, merge_edges(reduce(DataFrame.unionByName, edges, empty)), base)


def merge_edges(edges: DataFrame) -> DataFrame:
    """Each edge once; its sources are those of one derivation (key-preserving rules have only one)."""
    return settle(edges.groupBy(*EDGE).agg(F.min("src").alias("src")), "edges")


def _edges_first(view: ViewDef, base: dict[str, BaseTable], spark, peeled: bool = False) -> ViewStore:
    attrs = all_attrs(view)
    gens: dict[str, list[DataFrame]] = {t: [] for t in view.types}
    gens[view.dtd.root] = [root_frame(spark, view)]

    def wide(rows: DataFrame, t: str) -> DataFrame:
        own = view.attrs[t]
        rows = rows.select(F.lit(t).alias("etype"), *[(F.col(c) if c in own else F.lit(None)).cast(k).alias(c) for c, k in attrs.items()])
        return rows.withColumn("node_id", view.node_id(t))

    for (_, b), rule in view.rules.items():
        if rule.tables:
            alias, name = rule.tables[-1]
            side = base[name].df.alias(alias)
            for c, h in zip(rule.sel, rule.holds(), strict=True):
                if c[0].split(".")[0] == alias:
                    side = side.where(h)
            gens[b].append(wide(side.select(*[F.col(e).alias(x) for x, e in rule.select.items()]), b))
    todo = {k: r for k, r in view.rules.items() if not r.tables}
    while todo:
        (a, b), rule = next(((k, r) for k, r in todo.items() if not any(x[1] == k[0] for x in todo if x != k)), next(iter(todo.items())))
        del todo[a, b]
        for g in gens[a]:
            rows = rule.expand(g, base)
            gens[b].append(wide(rows, b))
    nodes = reduce(DataFrame.unionByName, [g.select("etype", "node_id", *attrs) for gs in gens.values() for g in gs])
    # Ids alone are grouped cheaply; whole rows only where some id comes twice.
    twice = nodes.groupBy("node_id").count().where("count > 1")
    nodes = settle(nodes if peeled and is_empty(twice) else nodes.dropDuplicates(["node_id"]), "gens")
    edges = expand_all(view, base, nodes, set(view.types)).select(*EDGE, "src")
    if peeled:
        once = all(view.edges_once(a, b, base) for a, b in view.rules)
        return ViewStore(view, nodes, settle(edges, "edges") if once else merge_edges(edges), base).collected()
    edges = settle(edges, "edges")
    live = settle(nodes.where(F.col("etype") == view.dtd.root).select("node_id"), "live")
    frontier = live
    while True:
        frontier = edges.join(frontier.withColumnRenamed("node_id", "pid"), "pid").select(F.col("cid").alias("node_id")).distinct().join(live, "node_id", "left_anti")
        frontier = settle(frontier, "front")
        if is_empty(frontier):
            break
        live = live.unionByName(frontier)
    live = settle(live, "live")
    return ViewStore(view, nodes.join(live, "node_id", "left_semi"), merge_edges(edges.join(live.withColumnRenamed("node_id", "pid"), "pid", "left_semi")), base)


def subtree(store: ViewStore, etype: str, tuples: dict | list[dict], reach: DataFrame | None = None) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(nodes, edges, roots) of the DAG below one tuple, or several of one type, stored already or not.

    Tuples that aren't stored are expanded by the rules, set at a time; below stored nodes the store is read, through M
    where there is one.
    """
    view, spark, attrs = store.view, store.spark, all_attrs(store.view)
    cols = list(attrs)
    given = [tuples] if isinstance(tuples, dict) else tuples
    rows = spark.createDataFrame([[None if x.get(c) is None else str(x[c]) for c in attrs] for x in given], ", ".join(f"`{c}` string" for c in attrs))
    rows = rows.select(F.lit(etype).alias("etype"), *[F.col(c).cast(t).alias(c) for c, t in attrs.items()])
    start = small(rows.withColumn("node_id", view.node_id(etype)).select("etype", "node_id", *attrs).dropDuplicates(["node_id"]), "st")
    stored = store.nodes.select("node_id")
    flagged = start.join(stored.withColumn("there", F.lit(True)), "node_id", "left").withColumn("there", F.coalesce("there", F.lit(False)))
    have, fresh = split(small(flagged.select(*start.columns, "there"), "st"), "there")
    old, found = have.select("node_id"), not is_empty(have)
    made_nodes, made_edges, present = fresh, None, {etype}
    while not is_empty(fresh):
        step = expand_all(view, store.base, fresh, present)
        if step is None:
            break
        step = small(step.select(*EDGE, "src", *cols), "st")
        made_edges = step.select(*EDGE, "src") if made_edges is None else made_edges.unionByName(step.select(*EDGE, "src"))
        kids = step.select(F.col("ctype").alias("etype"), F.col("cid").alias("node_id"), *cols).dropDuplicates(["node_id"])
        kids = kids.join(made_nodes.select("node_id"), "node_id", "left_anti").join(stored.withColumn("there", F.lit(True)), "node_id", "left")
        have, fresh = split(small(kids.withColumn("there", F.coalesce("there", F.lit(False))), "st"), "there")
        old = old.unionByName(have.select("node_id"))
        found = found or not is_empty(have)
        present = values(fresh, "etype")
        made_nodes = made_nodes.unionByName(fresh.select(*made_nodes.columns))
    nodes, edges = made_nodes.select("etype", "node_id", *cols), made_edges
    if found:
        old = old.distinct()
        from dagview import reach as reach_mod

        ids = small(reach_mod.search(store.edges, old) if reach is None else reach_mod.descendants(reach, old, or_self=True), "st")
        nodes = nodes.unionByName(store.nodes.join(ids, "node_id", "left_semi").select("etype", "node_id", *cols))
        below = store.edges.join(ids.select(F.col("node_id").alias("pid")), "pid", "left_semi").select(*EDGE, "src")
        edges = below if edges is None else edges.unionByName(below)
    if edges is None:
        edges = store.edges.select(*EDGE, "src").limit(0)
    return small(nodes, "st"), small(edges.groupBy(*EDGE).agg(F.min("src").alias("src")), "st"), start.select("etype", "node_id")


def path_counts(store: ViewStore, levels: DataFrame) -> DataFrame:
    """(node_id, paths): occurrences of each node in the unfolded tree, summed over parents by decreasing height."""
    top = levels.agg(F.max("height")).first()[0]
    counts = settle(store.root().select("node_id", F.lit(1).cast("decimal(38,0)").alias("paths")), "paths")
    for h in range(top - 1, -1, -1):
        here = store.edges.join(levels.where(F.col("height") == h).select(F.col("node_id").alias("cid")), "cid")
        summed = here.join(counts.withColumnRenamed("node_id", "pid"), "pid").groupBy(F.col("cid").alias("node_id")).agg(F.sum("paths").cast("decimal(38,0)").alias("paths"))
        counts = counts.unionByName(settle(summed, "paths"))
    return counts


def compression_stats(store: ViewStore, levels: DataFrame) -> DataFrame:
    """One row: DAG nodes and edges, tree nodes, nodes with several parents."""
    shared = store.edges.groupBy("cid").count().where("count > 1").count()
    tree = path_counts(store, levels).agg(F.sum("paths").cast("decimal(38,0)").alias("t")).first()["t"]
    return store.spark.createDataFrame([(store.nodes.count(), store.edges.count(), int(tree), shared)], "nodes long, edges long, tree_nodes long, shared_nodes long")


def shared_fraction(store: ViewStore, etype: str, besides: str) -> DataFrame:
    """How many nodes of a type have a parent of another type than `besides`, and their share."""
    inner = store.edge(None, etype).where(F.col("ptype") != besides).select("cid").distinct()
    n = store.gen(etype).agg(F.count("*").alias("n"))
    return inner.agg(F.count("*").alias("shared")).crossJoin(n).withColumn("percent", F.round(100.0 * F.col("shared") / F.col("n"), 1))


def unfold(store: ViewStore, max_rows: int | None = 100_000) -> DataFrame:
    """(path, etype, node_id): the tree, one row an occurrence. Trees beyond max_rows are refused; None unfolds any."""
    out = store.root().select(F.array("node_id").alias("path"), "etype", "node_id")
    out = settle(out, "tree")
    level, total = out, 1
    while True:
        level = settle(level.join(store.edges.select(F.col("pid").alias("node_id"), "ctype", "cid"), "node_id").select(F.concat("path", F.array("cid")).alias("path"), F.col("ctype").alias("etype"), F.col("cid").alias("node_id")), "tree")
        n = level.count()
        if not n:
            return out
        total += n
        if max_rows is not None and total > max_rows:
            raise ValueError(f"the tree has more than {max_rows} nodes")
        out = out.unionByName(level)


def serialize(store: ViewStore, max_rows: int = 10_000) -> str:
    """XML text of a small view; children are ordered by their ids, an element's text columns come first."""
    rows = unfold(store, max_rows).join(store.nodes.drop("etype"), "node_id").collect()
    by_path = {tuple(r["path"]): r for r in rows}
    kids: dict[tuple, list[tuple]] = {}
    for p in sorted(by_path):
        kids.setdefault(p[:-1], []).append(p)
    from xml.sax.saxutils import escape

    def write(p: tuple) -> str:
        r = by_path[p]
        if store.view.dtd.is_text(r["etype"]):
            inner = escape(str(r["value"] or ""))
        else:
            inner = "".join(f"<{label}>{escape(str(r[c]))}</{label}>" for (t, label), c in store.view.texts.items() if t == r["etype"])
            inner += "".join(write(k) for k in kids.get(p, []))
        return f"<{r['etype']}>{inner}</{r['etype']}>"

    return write(min(by_path, key=len))
