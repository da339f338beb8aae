"""Path evaluation on the DAG: filters bottom-up, contexts top-down, the in-edges of the targets, side effects.

Filters have two physical plans: `joins` keeps the node set of each sub-filter and needs one join a step (M for `//`),
`levels` keeps all sub-filters as bits of as many integers as they need and folds them over the children, one shuffle a
height. Contexts that hold all nodes of some types, as those after a leading `//`, are known by these types alone: they
are neither written nor joined with, and the root's row of M, the longest, is never read.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dagview import reach as reach_mod
from dagview.session import is_empty, settle, size_of, small
from dagview.store import EDGE, ViewStore
from dagview.xpath.parser import And, Desc, Filter, Has, IsLabel, Label, Not, Or, Self, Step, Wild, by_values, parse_xpath


def types_after(store: ViewStore, steps: tuple[Step, ...], start: set[str]) -> list[set[str]]:
    """Element types that can stand at each position of a path, from the document type alone."""
    dtd, out = store.view.dtd, [start]
    known = set(store.view.types)
    for s in steps:
        now = out[-1]
        if isinstance(s, Label):
            now = {c for t in now for c in dtd.child_types(t) if c == s.name} & known
        elif isinstance(s, Wild):
            now = {c for t in now for c in dtd.child_types(t)} & known
        elif isinstance(s, Desc):
            now = now | ({c for t in now for c in dtd.below(t)} & known)
        elif isinstance(s.test, IsLabel):
            now = now & {s.test.name}
        out.append(now)
    return out


@dataclass
class PathResult:
    """contexts[i]: nodes after i steps; r: the targets; ep: edges by which they are reached.

    whole[i]: the types all of whose nodes make up a context, else None.
    """

    store: ViewStore
    steps: tuple[Step, ...]
    contexts: list[DataFrame]
    sat: dict[Filter, DataFrame]
    reach: DataFrame | None
    whole: list[set[str] | None]
    _ep: DataFrame | None = field(default=None, repr=False)

    @property
    def r(self) -> DataFrame:
        return self.contexts[-1]

    @property
    def ep(self) -> DataFrame:
        if self._ep is None:
            self._ep = small(in_edges(self, len(self.steps), self.r).distinct(), "ep")
        return self._ep

    def among(self, df: DataFrame, side: str, i: int) -> DataFrame:
        """Edges (or nodes, for side `node`) of df whose parent (p) or child (c) is in context i."""
        if (types := self.whole[i]) is not None:
            return df.where(F.col("etype" if side == "node" else f"{side}type").isin(sorted(types)))
        col = "node_id" if side == "node" else f"{side}id"
        return df.join(self.contexts[i].select(F.col("node_id").alias(col)), col, "left_semi").select(*df.columns)

    def outside(self, df: DataFrame, side: str, i: int) -> DataFrame:
        """Edges of df whose parent (p) or child (c) isn't in context i."""
        if (types := self.whole[i]) is not None:
            return df.where(~F.col(f"{side}type").isin(sorted(types)))
        return df.join(self.contexts[i].select(F.col("node_id").alias(f"{side}id")), f"{side}id", "left_anti").select(*df.columns)


def _is_one(col: str, texts: tuple[str, ...]) -> Column:
    return F.col(col).cast("string").isin(list(texts))


class FilterJoins:
    """Node sets of sub-filters by semi-joins; without M, `//` is a search up from the nodes found."""

    def __init__(self, store: ViewStore, reach: DataFrame | None):
        self.store, self.reach = store, reach
        self.all = store.nodes.select("etype", "node_id")
        self.sat: dict[Filter, DataFrame] = {}

    def of(self, f: Filter) -> DataFrame:
        if f not in self.sat:
            self.sat[f] = self._make(f)
        return self.sat[f]

    def _make(self, f: Filter) -> DataFrame:
        if isinstance(f, IsLabel):
            return self.all.where(F.col("etype") == f.name).select("node_id")
        if isinstance(f, And):
            return reduce(lambda a, b: a.join(b, "node_id", "left_semi"), [self.of(p) for p in f.parts])
        if isinstance(f, Or):
            values, rest = by_values(f)
            found = [self.path(steps, texts) for steps, texts in values.items()] + [self.of(p) for p in rest]
            return reduce(DataFrame.unionByName, found).distinct()
        if isinstance(f, Not):
            return self.all.select("node_id").join(self.of(f.part), "node_id", "left_anti")
        return self.path(f.steps, None if f.text is None else (f.text,))

    def path(self, steps: tuple[Step, ...], texts: tuple[str, ...] | None) -> DataFrame:
        """Nodes from which the steps lead somewhere, and to one of the texts if there are any."""
        view, nodes = self.store.view, self.store.nodes
        last = steps[-1] if steps else None
        cols = [(t, c) for (t, label), c in view.texts.items() if isinstance(last, Label) and label == last.name]
        if cols:
            test = lambda c: F.col(c).isNotNull() if texts is None else _is_one(c, texts)
            found = reduce(DataFrame.unionByName, [nodes.where((F.col("etype") == t) & test(c)).select("node_id") for t, c in cols])
            return self.back(steps[:-1], found)
        found = self.all.select("node_id")
        if texts is not None:
            if "value" not in nodes.columns:
                return self.all.select("node_id").limit(0)
            found = nodes.where(_is_one("value", texts)).select("node_id")
        return self.back(steps, found)

    def back(self, steps: tuple[Step, ...], found: DataFrame) -> DataFrame:
        for s in reversed(steps):
            if isinstance(s, Self):
                found = found.join(self.of(s.test), "node_id", "left_semi")
            elif isinstance(s, Desc):
                if self.reach is None:
                    found = reach_mod.search(self.store.edges, found, up=True)
                else:
                    found = reach_mod.ancestors(self.reach, found, or_self=True)
            else:
                e = self.store.edge(child=s.name if isinstance(s, Label) else None)
                found = e.join(found.withColumnRenamed("node_id", "cid"), "cid", "left_semi").select(F.col("pid").alias("node_id")).distinct()
        return found


WORD = 62


class FilterBits:
    """All sub-filters at once: entry i of a path's suffixes is bit i % WORD of `val_<i // WORD>`, and its
    descendant-or-self form that of `below_<i // WORD>`."""

    def __init__(self, store: ViewStore, filters: list[Filter]):
        self.store, self.entries, self.index = store, [], {}
        for f in filters:
            self._add(f)

    def _entry(self, key: tuple) -> int:
        if key not in self.index:
            self.index[key] = len(self.entries)
            self.entries.append(key)
        return self.index[key]

    def _add(self, f: Filter) -> int:
        if isinstance(f, Has):
            return self._suffix(f.steps, None if f.text is None else (f.text,))
        if isinstance(f, And):
            return self._entry(("and", tuple(self._add(p) for p in f.parts)))
        if isinstance(f, Or):
            values, rest = by_values(f)
            return self._entry(("or", (*(self._suffix(s, t) for s, t in values.items()), *(self._add(p) for p in rest))))
        if isinstance(f, Not):
            return self._entry(("not", self._add(f.part)))
        return self._entry(("label", f.name))

    def _suffix(self, steps: tuple[Step, ...], text: tuple[str, ...] | None) -> int:
        if not steps:
            return self._entry(("end", text))
        s = steps[0]
        cols = tuple((t, c) for (t, label), c in self.store.view.texts.items() if isinstance(s, Label) and label == s.name)
        if cols and len(steps) == 1:
            return self._entry(("column", cols, text))
        rest = self._suffix(steps[1:], text)
        if isinstance(s, Self):
            return self._entry(("and", (self._add(s.test), rest)))
        if isinstance(s, Label):
            return self._entry(("child", s.name, rest))
        return self._entry(("child", None, rest) if isinstance(s, Wild) else ("below", rest))

    def _truth(self, i: int, have: dict[int, Column]) -> Column:
        e = self.entries[i]
        bit = lambda c, j: F.coalesce(F.col(f"{c}_{j // WORD}"), F.lit(0)).bitwiseAND(F.lit(1 << j % WORD)) != 0
        if e[0] == "end":
            return F.lit(True) if e[1] is None else (_is_one("value", e[1]) if "value" in self.store.nodes.columns else F.lit(False))
        if e[0] == "column":
            test = lambda c: F.col(c).isNotNull() if e[2] is None else _is_one(c, e[2])
            return reduce(lambda a, b: a | b, [(F.col("etype") == t) & test(c) for t, c in e[1]])
        if e[0] == "label":
            return F.col("etype") == e[1]
        if e[0] == "not":
            return ~have[e[1]]
        if e[0] in ("and", "or"):
            return reduce((lambda a, b: a & b) if e[0] == "and" else (lambda a, b: a | b), [have[j] for j in e[1]])
        if e[0] == "child":
            return bit("kids_any" if e[1] is None else f"kids_{e[1]}", e[2])
        return have[e[1]] | bit("kids_below", e[1])

    def run(self, levels: DataFrame) -> DataFrame:
        """(node_id, val_*, below_*), heights upward: each level reads its children's bits, 16 bytes a word, and no more."""
        labels = sorted({e[1] for e in self.entries if e[0] == "child" and e[1]})
        words = range(-(-len(self.entries) // WORD))
        nodes = self.store.nodes.join(levels, "node_id")
        zero = F.lit(0).cast("bigint")
        out = None
        for h in [r["height"] for r in levels.select("height").distinct().orderBy("height").collect()]:
            here = nodes.where(F.col("height") == h)
            if h:
                kids = self.store.edge().join(here.select(F.col("node_id").alias("pid")), "pid", "left_semi").join(out.withColumnRenamed("node_id", "cid"), "cid")
                folds = [F.bit_or(f"{c}_{w}").alias(f"kids_{n}_{w}") for w in words for c, n in (("val", "any"), ("below", "below"))]
                folds += [F.bit_or(F.when(F.col("ctype") == t, F.col(f"val_{w}")).otherwise(zero)).alias(f"kids_{t}_{w}") for w in words for t in labels]
                here = here.join(kids.groupBy(F.col("pid").alias("node_id")).agg(*folds), "node_id", "left")
            else:
                here = here.withColumns({f"kids_{t}_{w}": zero for t in ["any", "below", *labels] for w in words})
            # Entries follow those they are made of; each becomes a column, so that long disjunctions don't nest.
            step, done = here, {}
            for w in words:
                own = range(w * WORD, min(len(self.entries), (w + 1) * WORD))
                for i in own:
                    done[i] = F.coalesce(self._truth(i, done), F.lit(False))
                val = reduce(lambda a, b: a.bitwiseOR(b), [F.when(done[i], F.lit(1 << i % WORD)).otherwise(F.lit(0)).cast("bigint") for i in own], zero)
                step = step.withColumn(f"val_{w}", val)
                done |= {i: F.col(f"val_{w}").bitwiseAND(F.lit(1 << i % WORD)) != 0 for i in own}
            step = step.select("node_id", *[f"val_{w}" for w in words], *[F.col(f"val_{w}").bitwiseOR(F.coalesce(f"kids_below_{w}", zero)).alias(f"below_{w}") for w in words])
            step = settle(step, "bits")
            out = step if out is None else out.unionByName(step)
        return settle(out, "bits")

    def of(self, bits: DataFrame, f: Filter) -> DataFrame:
        i = self._add(f)
        return bits.where(F.col(f"val_{i // WORD}").bitwiseAND(F.lit(1 << i % WORD)) != 0).select("node_id")


def evaluate(store: ViewStore, path: str | tuple[Step, ...], reach: DataFrame | None = None, how: str = "joins", levels: DataFrame | None = None) -> PathResult:
    """Contexts C0..Cm of a path, each a small written table that later steps and reports read; how is `joins` or `levels` for filters; without reach, `//` is a frontier search."""
    steps = parse_xpath(path) if isinstance(path, str) else path
    tests = [s.test for s in steps if isinstance(s, Self)]
    if how == "levels" and tests:
        fb = FilterBits(store, tests)
        bits = fb.run(levels)
        sat = {f: fb.of(bits, f) for f in tests}
    else:
        fj = FilterJoins(store, reach)
        sat = {f: fj.of(f) for f in tests}
    sat = {f: small(d.distinct(), "sat") for f, d in sat.items()}
    types = types_after(store, steps, {store.root_type})
    res = PathResult(store, steps, [store.root()], sat, reach, [{store.root_type}])
    dtd = store.view.dtd
    for i, (s, possible) in enumerate(zip(steps, types[1:], strict=True)):
        ctx, all_of = res.contexts[-1], res.whole[-1]
        now: set[str] | None = None
        if not possible:
            out, now = ctx.limit(0), set()
        elif isinstance(s, Self):
            if s.test is None:
                out, now = ctx, all_of
            else:
                out = small(ctx.join(sat[s.test], "node_id", "left_semi").select("etype", "node_id"), "ctx")
        elif isinstance(s, Desc):
            if all_of == {store.root_type} and store.linked:
                out, now = store.nodes.where(F.col("etype").isin(sorted(possible))).select("etype", "node_id"), possible
            else:
                ids = reach_mod.search(store.edges, ctx) if reach is None else reach_mod.descendants(reach, ctx, or_self=True)
                out = small(store.nodes.where(F.col("etype").isin(sorted(possible))).select("etype", "node_id").join(ids, "node_id", "left_semi"), "ctx")
        else:
            e = res.among(store.edge().where(F.col("ctype").isin(sorted(possible))), "p", i)
            entered = all_of is not None and all(a in all_of for a in dtd.rules if {*dtd.child_types(a)} & possible and a in store.view.types)
            if entered and store.linked:
                # Every parent that these types can have is in the context, so every one of their nodes is entered.
                out, now = store.nodes.where(F.col("etype").isin(sorted(possible))).select("etype", "node_id"), possible
            else:
                out = small(e.select(F.col("ctype").alias("etype"), F.col("cid").alias("node_id")).distinct(), "ctx")
        res.contexts.append(out)
        res.whole.append(now)
    return res


def in_edges(res: PathResult, i: int, targets: DataFrame, all_of: set[str] | None = None) -> DataFrame:
    """Edges through which matches of the first i steps enter the targets (nodes of context i)."""
    e, steps = res.store.edge(), res.steps
    if targets is res.contexts[i]:
        all_of = res.whole[i]
    while i and isinstance(steps[i - 1], Self):
        i -= 1
    if not i:
        return e.limit(0)
    if all_of is not None:
        enter = e.where(F.col("ctype").isin(sorted(all_of)))
    else:
        enter = e.join(targets.select(F.col("node_id").alias("cid")), "cid", "left_semi").select(*EDGE)
    if isinstance(steps[i - 1], Desc):
        inside = res.among(enter, "p", i)
        before = res.among(targets, "node", i - 1)
        both = all_of & res.whole[i - 1] if all_of is not None and res.whole[i - 1] is not None else None
        return inside.unionByName(in_edges(res, i - 1, before, both)).distinct()
    return res.among(enter, "p", i - 1)


def useful_sets(res: PathResult, mode: str) -> list[DataFrame]:
    """Members of each context that lie on a match to the targets, or for deletions to the parents they are cut from."""
    store, steps, ctx = res.store, res.steps, res.contexts
    e, m = store.edge(), len(steps)
    empty = ctx[0].limit(0)
    useful = [empty for _ in range(m + 1)]
    if mode == "delete":
        cut, i = res.ep, m
        parents = cut.select(F.col("ptype").alias("etype"), F.col("pid").alias("node_id")).distinct()
        while i:
            s = steps[i - 1]
            if isinstance(s, Desc):
                useful[i] = res.among(parents, "node", i)
            elif not isinstance(s, Self):
                useful[i - 1] = res.among(parents, "node", i - 1)
                break
            i -= 1
    else:
        useful[m] = ctx[m]
    for i in range(m, 0, -1):
        s, u = steps[i - 1], useful[i].distinct()
        if isinstance(s, Desc):
            ids = u.select("node_id")
            closed = reach_mod.ancestors(res.reach, ids, or_self=True) if res.reach is not None else reach_mod.search(store.edges, ids, up=True)
            useful[i] = small(res.among(store.nodes.select("etype", "node_id").join(closed, "node_id", "left_semi"), "node", i), "useful")
            before = useful[i]
        elif isinstance(s, Self):
            before = u
        else:
            before = e.join(u.select(F.col("node_id").alias("cid")), "cid", "left_semi").select(F.col("ptype").alias("etype"), F.col("pid").alias("node_id")).distinct()
        useful[i - 1] = small(useful[i - 1].unionByName(res.among(before, "node", i - 1)).distinct(), "useful")
    return useful


def side_effects(res: PathResult, mode: str = "insert") -> DataFrame:
    """(node_id, parent_id, step): parents by which useful nodes are reached outside the path's contexts.

    `insert` judges the targets, `delete` the parents they are removed from, `literal` every context node, `exact`
    follows the sets of matched positions down the DAG and reports (node_id, null, null) of targets missed somewhere.
    """
    store, steps, ctx = res.store, res.steps, res.contexts
    if mode.startswith("exact"):
        return exact_side_effects(res, mode.partition("-")[2] or "insert")
    useful = ctx if mode == "literal" else useful_sets(res, mode)
    out = []
    for i, s in enumerate(steps, 1):
        if isinstance(s, Self):
            continue
        hit = store.edge().join(useful[i].select(F.col("node_id").alias("cid")).distinct(), "cid", "left_semi").select(*EDGE)
        if isinstance(s, Desc):
            hit = res.outside(res.outside(hit, "c", i - 1), "p", i)
        else:
            hit = res.outside(hit, "p", i - 1)
        out.append(hit.select(F.col("cid").alias("node_id"), F.col("pid").alias("parent_id"), F.lit(i).alias("step")))
    if not out:
        return store.edge().select(F.col("cid").alias("node_id"), F.col("pid").alias("parent_id"), F.lit(0).alias("step")).limit(0)
    return reduce(DataFrame.unionByName, out).distinct()


def exact_side_effects(res: PathResult, mode: str) -> DataFrame:
    """Position sets as bits: bit i is set when an occurrence of the node matches the first i steps."""
    store, steps = res.store, res.steps
    m = len(steps)
    truth = store.nodes.select("etype", "node_id")
    for i, s in enumerate(steps):
        if isinstance(s, Self):
            truth = truth.join(res.sat[s.test].distinct().withColumn(f"t{i}", F.lit(True)), "node_id", "left")
    truth = settle(truth, "truth")

    def moved(p: Column) -> Column:
        """Positions of a child from its parent's, then closed over filters and empty matches of `//`."""
        q = F.lit(0).cast("bigint")
        for i, s in enumerate(steps):
            here = p.bitwiseAND(F.lit(1 << i)) != 0
            if isinstance(s, Label):
                q = q.bitwiseOR(F.when(here & (F.col("etype") == s.name), F.lit(1 << (i + 1))).otherwise(F.lit(0)).cast("bigint"))
            elif isinstance(s, Wild):
                q = q.bitwiseOR(F.when(here, F.lit(1 << (i + 1))).otherwise(F.lit(0)).cast("bigint"))
            elif isinstance(s, Desc):
                inside = p.bitwiseAND(F.lit(1 << (i + 1))) != 0
                q = q.bitwiseOR(F.when(here | inside, F.lit(1 << (i + 1))).otherwise(F.lit(0)).cast("bigint"))
        return q

    def closed(df: DataFrame) -> DataFrame:
        for i, s in enumerate(steps):
            ok = F.lit(True) if isinstance(s, Desc) else F.col(f"t{i}") if isinstance(s, Self) else None
            if ok is not None:
                df = df.withColumn("p", F.when((F.col("p").bitwiseAND(F.lit(1 << i)) != 0) & ok, F.col("p").bitwiseOR(F.lit(1 << (i + 1)))).otherwise(F.col("p")))
        return df

    seen = settle(closed(store.root().withColumn("p", F.lit(1).cast("bigint")).join(truth.drop("etype"), "node_id")).select("node_id", "p"), "pos")
    front = seen
    while True:
        kids = store.edge().join(front.withColumnRenamed("node_id", "pid"), "pid").select(F.col("cid").alias("node_id"), F.col("p").alias("pp"))
        step = closed(kids.join(truth, "node_id").withColumn("p", moved(F.col("pp")))).select("node_id", "p").distinct()
        front = small(step.join(seen, ["node_id", "p"], "left_anti"), "pos")
        if is_empty(front):
            break
        seen = seen.unionByName(front)
    final = F.lit(1 << m)
    if mode == "insert":
        missed = seen.join(res.r.select("node_id"), "node_id", "left_semi").where(F.col("p").bitwiseAND(final) == 0).select("node_id")
    else:
        at = res.ep.join(seen.toDF("pid", "pp"), "pid").select("pid", F.col("cid").alias("node_id"), "pp").join(truth, "node_id").withColumn("p", moved(F.col("pp")))
        missed = closed(at).where(F.col("p").bitwiseAND(final) == 0).select(F.col("pid").alias("node_id"))
    return missed.distinct().select("node_id", F.lit(None).cast(dict(store.nodes.dtypes)["node_id"]).alias("parent_id"), F.lit(None).cast("int").alias("step"))


def explain_cost(res: PathResult) -> DataFrame:
    """(step, form, context_nodes, edges_into, read): what each step of an evaluation works on, and how.

    read tells what the step needs: nothing (all nodes of some types, or a filter's node set), edges, or M. The sum of
    edges_into over the steps stays below steps * edges, the bound of evaluation by one pass a step.
    """
    store, rows = res.store, []
    for i, s in enumerate(res.steps, 1):
        form = "filter" if isinstance(s, Self) else "descendants" if isinstance(s, Desc) else "children"
        how = "types" if res.whole[i] is not None else "nodes" if form == "filter" else "edges" if form == "children" else "M" if res.reach is not None else "frontier"
        into = 0 if form == "filter" else res.among(store.edge(), "c", i).count()
        rows.append((i, form, size_of(res.contexts[i]), into, how))
    return store.spark.createDataFrame(rows, "step int, form string, context_nodes long, edges_into long, read string")
