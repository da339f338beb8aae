"""Edge insertions to base insertions: templates with known keys, unwanted combinations, and a satisfiability encoding.

Everything starts from the new tuples: stored ones are looked up by their keys and through the rules' equalities, one
lookup at a time, so that no query joins whole tables. Where all columns that rules look at are known the insertion is
forced and no formula is built, however many tuples there are.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field
from datetime import date, datetime, timedelta
from decimal import Decimal
from functools import reduce
from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dagview.publish import all_attrs
from dagview.relational import sat
from dagview.session import is_empty, size_of, small
from dagview.store import EDGE, ViewStore
from dagview.update.plan import Rejected
from dagview.viewdef import BaseTable, SpjRule

FRESH = "★fresh"
#: Templates and unwanted combinations that a formula on the driver may be built of.
MOST = 100_000
#: An unknown: a column of a new tuple, by table, key and column.
Unknown = tuple[str, str, str]
OPS = {"=": lambda a, b: a == b, "<": lambda a, b: a < b, ">": lambda a, b: a > b, "<=": lambda a, b: a <= b, ">=": lambda a, b: a >= b, "<>": lambda a, b: a != b}


@dataclass
class InsertOutcome:
    """status: done, unsatisfiable or unknown; frames: the new tuples of each table; ms: time of coding and of solving."""

    status: str
    frames: dict[str, DataFrame] = field(default_factory=dict)
    clauses: int = 0
    variables: int = 0
    queries: int = 0
    fast: bool = False
    ms: dict[str, float] = field(default_factory=dict)

    @property
    def dr(self) -> dict[str, list[dict]]:
        """The new tuples as texts, for reports on small updates."""
        return {t: [{c: None if v is None else str(v) for c, v in r.asDict().items()} for r in df.collect()] for t, df in sorted(self.frames.items())}

    def size(self) -> int:
        return sum(map(size_of, self.frames.values()))


def templates(store: ViewStore, dv: DataFrame, nodes: DataFrame) -> DataFrame:
    """(ptype, pid, ctype, cid, tbl, key, is_new, conflict, cols, ties, tests): the base tuples each new edge needs.

    Columns follow from the parent's and child's attributes through the rule's equalities and constants; a tuple whose
    key exists keeps its stored values, which must agree; a missing one has nulls where nothing is known. ties are pairs
    of unknowns that the edge needs to be equal, tests are comparisons that unknowns have to pass. nodes: those of the
    view and of the insertion.
    """
    view, attrs, out = store.view, list(all_attrs(store.view)), []
    unknown = "struct<tbl:string,key:string,col:string>"
    for (a, b), rule in view.rules.items():
        if not rule.tables:
            continue
        rows = dv.where((F.col("ptype") == a) & (F.col("ctype") == b)).select(*EDGE)
        for side, t, node in (("up", a, "pid"), ("kid", b, "cid")):
            cols = [F.col(x).alias(f"{side}__{x}") for x in attrs if x in view.attrs[t]]
            ends = nodes.where(F.col("etype") == t).select(F.col("node_id").alias(node), F.lit(True).alias(f"{side}__is"), *cols)
            rows = rows.join(ends, node, "left")
        rows = small(rows, "ends")
        if is_empty(rows):
            continue
        names = dict(rule.tables)
        known = {f"p.{x}": F.col(f"up__{x}") for x in view.attrs[a]} | {e: F.col(f"kid__{x}") for x, e in rule.select.items()}
        known |= {c: F.lit(v) for c, o, v in rule.sel if o == "=" and c not in known}
        # An edge between nodes that aren't there can't be made.
        wait, bad, sure = list(rule.tables), F.col("up__is").isNull() | F.col("kid__is").isNull(), set(known)
        both_ways = [*rule.eqs, *[(y, x) for x, y in rule.eqs]]
        while True:
            grown = True
            while grown:
                grown = False
                for x, y in both_ways:
                    if x in sure and y not in known:
                        known[y] = known[x]
                        sure.add(y)
                        grown = True
            ready = next(((al, n) for al, n in wait if all(f"{al}.{k}" in known for k in store.base[n].key)), None)
            if ready is None:
                # Keys that only another stored tuple's column tells.
                told = next(((x, y) for x, y in both_ways if x in known and y not in known and y.split(".")[0] in {al for al, _ in wait}), None)
                if told is None:
                    break
                known[told[1]] = known[told[0]]
                continue
            wait.remove(ready)
            al, name = ready
            base = store.base[name]
            stored = base.df.select(*[F.col(c).alias(f"{al}__{c}") for c in base.df.columns], F.lit(True).alias(f"{al}__there"))
            on = reduce(lambda x, y: x & y, [F.col(f"{al}__asked_{k}") == F.col(f"{al}__{k}") for k in base.key])
            rows = rows.withColumns({f"{al}__asked_{k}": known[f"{al}.{k}"] for k in base.key})
            # The stored side is cut to the asked keys first, so that the outer join has few rows on both sides.
            asked = rows.select(*[f"{al}__asked_{k}" for k in base.key]).distinct()
            found = small(stored.join(F.broadcast(asked) if size_of(rows) <= MOST else asked, on).select(*stored.columns), "found")
            rows = small(rows.join(found, on, "left"), "rows")
            for c in base.df.columns:
                have = known.get(f"{al}.{c}")
                if have is not None:
                    bad = bad | (F.col(f"{al}__there").isNotNull() & ~F.col(f"{al}__{c}").eqNullSafe(have))
                known[f"{al}.{c}"] = F.col(f"{al}__{c}") if have is None else F.coalesce(F.col(f"{al}__{c}"), have)
        if wait:
            raise Rejected(f"edge view {a}-{b} doesn't keep the keys of {[n for _, n in wait]}")
        for members in _classes(rule.eqs):
            # What one side of an equality is known to be, the open columns of the other side are too.
            told = [known[t] for t in members if t in known]
            for t in members:
                if t in known and t.split(".")[0] in names:
                    al = t.split(".")[0]
                    known[t] = F.when(F.col(f"{al}__there").isNull(), F.coalesce(known[t], *told)).otherwise(known[t])

        def named(term: str, known=known, names=names) -> Column:
            al, col = term.split(".")
            key = F.concat_ws("|", *[known[f"{al}.{k}"].cast("string") for k in store.base[names[al]].key])
            return F.struct(F.lit(names[al]).alias("tbl"), key.alias("key"), F.lit(col).alias("col"))

        def open_(term: str, known=known, names=names) -> Column:
            """The term is a column of a new tuple of which nothing is known."""
            al = term.split(".")[0]
            return known[term].isNull() & F.col(f"{al}__there").isNull() if al in names else F.lit(False)

        ties, tests = [], []
        for x, y in rule.eqs:
            both = known[x].isNull() | known[y].isNull()
            if x.split(".")[0] in names and y.split(".")[0] in names:
                ties.append(F.when(open_(x) & open_(y), F.struct(named(x).alias("x"), named(y).alias("y"))))
            # Known values that differ, and a null that is stored, break an equality; what isn't known yet is tied.
            bad = bad | F.coalesce(known[x] != known[y], F.lit(False)) | (both & ~(open_(x) & open_(y)))
        for c, o, v in rule.sel:
            if c.split(".")[0] in names:
                tests.append(F.when(open_(c), F.struct(named(c).alias("x"), F.lit(o).alias("op"), F.lit(str(v)).alias("val"))))
            bad = bad | (~open_(c) & ~F.coalesce(rule_test(known[c], o, v), F.lit(False)))
        none = lambda t: F.array().cast(f"array<{t}>")
        tie_col = F.filter(F.array(*ties), lambda t: t.isNotNull()) if ties else none(f"struct<x:{unknown},y:{unknown}>")
        test_col = F.filter(F.array(*tests), lambda t: t.isNotNull()) if tests else none(f"struct<x:{unknown},op:string,val:string>")
        for al, name in rule.tables:
            base = store.base[name]
            cols = F.create_map(*[x for c in base.df.columns for x in (F.lit(c), known[f"{al}.{c}"].cast("string"))])
            key = F.concat_ws("|", *[known[f"{al}.{k}"].cast("string") for k in base.key])
            out.append(rows.select(*EDGE, F.lit(name).alias("tbl"), key.alias("key"), F.col(f"{al}__there").isNull().alias("is_new"), bad.alias("conflict"), cols.alias("cols"), tie_col.alias("ties"), test_col.alias("tests")))
    if not out:
        schema = f"ptype string, pid {view.id_type()}, ctype string, cid {view.id_type()}, tbl string, key string, is_new boolean, conflict boolean, cols map<string,string>, ties array<struct<x:{unknown},y:{unknown}>>, tests array<struct<x:{unknown},op:string,val:string>>"
        return store.spark.createDataFrame([], schema)
    return reduce(DataFrame.unionByName, out)


def _classes(eqs: tuple) -> list[list[str]]:
    """Terms that equalities link, directly or through others."""
    out: list[set[str]] = []
    for x, y in eqs:
        hit = [c for c in out if x in c or y in c]
        out = [c for c in out if c not in hit] + [set().union({x, y}, *hit)]
    return [sorted(c) for c in out]


def merged(store: ViewStore, rows: DataFrame) -> dict[str, DataFrame]:
    """The new tuples of each table, typed, with `__key`: one a key. Two edges that need different values of one column are a conflict."""
    clash = rows.select("tbl", "key", F.explode("cols").alias("col", "val")).where("val IS NOT NULL").groupBy("tbl", "key", "col").agg(F.min("val").alias("a"), F.max("val").alias("b")).where("a <> b")
    if (first := clash.first()) is not None:
        raise Rejected(f"{first['tbl']} {first['key']} would need two values of {first['col']}")
    out = {}
    for tbl in [r["tbl"] for r in rows.select("tbl").distinct().orderBy("tbl").collect()]:
        base = store.base[tbl].df
        each = rows.where(F.col("tbl") == tbl).groupBy("key").agg(*[F.first(F.col("cols")[c], ignorenulls=True).alias(c) for c in base.columns])
        out[tbl] = small(each.select(*[F.col(c).cast(t).alias(c) for c, t in base.dtypes], F.col("key").alias("__key")), "new")
    return out


def conditions_on(store: ViewStore) -> set[tuple[str, str]]:
    """(table, column) pairs that some rule selects on, joins on or shows."""
    out = set()
    for rule in store.view.rules.values():
        names = dict(rule.tables)
        terms = [t for e in rule.eqs for t in e] + [c for c, _, _ in rule.sel] + list(rule.select.values())
        out |= {(names[t.split(".")[0]], t.split(".")[1]) for t in terms if t.split(".")[0] in names}
    return out


def unknown_columns(store: ViewStore, frames: dict[str, DataFrame]) -> dict[str, set[str]]:
    """Columns of each table that rules look at and that some new tuple leaves open."""
    used, out = conditions_on(store), {}
    for t, df in frames.items():
        cols = [c for c in store.base[t].df.columns if (t, c) in used]
        row = df.agg(*[F.max(F.col(c).isNull()).alias(c) for c in cols]).first() if cols else {}
        out[t] = {c for c in cols if row[c]}
    return out


ATOM = "array<struct<tbl:string,key:string,col:string,op:string,val:string,tbl2:string,key2:string,col2:string>>"


def unwanted(store: ViewStore, frames: dict[str, DataFrame], open_: dict[str, set[str]], nodes: DataFrame, wanted: DataFrame) -> tuple[DataFrame, int]:
    """((atoms), number of queries): conjunctions under which an edge outside `wanted` appears, each once.

    One query for each rule and each choice of its tables to be new ones, however many tuples there are. An atom
    compares an unknown with a value, or with another unknown; a conjunction without atoms can't be avoided.
    """
    out, asked = None, 0
    for (a, b), rule in store.view.rules.items():
        aliases = [al for al, n in rule.tables if n in frames]
        for k in range(1, len(aliases) + 1):
            for chosen in combinations(aliases, k):
                asked += 1
                rows = _combinations(store, frames, open_, nodes, rule, a, chosen)
                if rows is None:
                    continue
                rows, atoms = rows
                names = dict(rule.tables)
                col = lambda t: F.col(t.replace(".", "__"))
                kinds = dict(nodes.dtypes)
                child = rows.select(
                    F.lit(a).alias("ptype"), "pid", F.lit(b).alias("ctype"), *[col(e).cast(kinds[x]).alias(x) for x, e in rule.select.items()],
                    F.filter(F.array(*[_atom(*x, chosen, names, col) for x in atoms]).cast(ATOM), lambda z: z.isNotNull()).alias("atoms"),
                )
                child = child.withColumn("cid", store.view.node_id(b))
                rest = small(child.join(wanted.select(*EDGE), EDGE, "left_anti").select("atoms").distinct(), "unwanted")
                if not is_empty(rest):
                    out = rest if out is None else out.unionByName(rest)
    return store.spark.createDataFrame([], f"atoms {ATOM}") if out is None else small(out.distinct(), "unwanted"), asked


def _combinations(store: ViewStore, frames: dict, open_: dict, nodes: DataFrame, rule: SpjRule, parent: str, chosen: tuple) -> tuple[DataFrame, list] | None:
    """Rows of a rule's tables, those of `chosen` being new tuples, and the comparisons left to unknowns; None if there are none.

    The new tuples come first; each other table is looked up from the few rows there are, through an equality that is
    known where there is one.
    """
    names = dict(rule.tables)
    unsure = lambda t: t.split(".")[0] in chosen and t.split(".")[1] in open_[names[t.split(".")[0]]]
    col = lambda t: F.col(t.replace(".", "__"))

    def side(al: str) -> DataFrame:
        if al == "p":
            return nodes.where(F.col("etype") == parent).select(F.col("node_id").alias("pid"), *[F.col(c).alias(f"p__{c}") for c in store.view.attrs[parent]])
        df = frames[names[al]] if al in chosen else store.base[names[al]].df
        # Of a stored table only what the rule looks at is read.
        terms = {t for e in rule.eqs for t in e} | {c for c, _, _ in rule.sel} | set(rule.select.values())
        take = [c for c in df.columns if al in chosen or f"{al}.{c}" in terms]
        return df.select(*[F.col(c).alias(f"{al}__{c}") for c in take])

    left, seen, rows, atoms = ["p", *[al for al, _ in rule.tables]], set(), None, []
    while left:
        sure = lambda al: any({x.split(".")[0], y.split(".")[0]} <= seen | {al} and al in (x.split(".")[0], y.split(".")[0]) and not unsure(x) and not unsure(y) for x, y in rule.eqs)
        nxt = min(left, key=lambda al: (bool(seen) and not sure(al), al not in chosen, left.index(al)))
        left.remove(nxt)
        seen.add(nxt)
        one = side(nxt)
        tests = [(x, y) for x, y in rule.eqs if {x.split(".")[0], y.split(".")[0]} <= seen and nxt in (x.split(".")[0], y.split(".")[0])]
        plain = [col(x) == col(y) for x, y in tests if not unsure(x) and not unsure(y)]
        loose = [(x, "=", y, True) for x, y in tests if unsure(x) or unsure(y)]
        for c, o, v in rule.sel:
            if c.split(".")[0] == nxt:
                if unsure(c):
                    one = one.where(col(c).isNull() | rule_test(col(c), o, v))
                    atoms.append((c, o, v, False))
                else:
                    one = one.where(rule_test(col(c), o, v))
        atoms += loose
        maybe = [_may_equal(x, y, chosen, col) for x, _, y, _ in loose]
        if rows is None:
            rows = one
            for t in [*plain, *maybe]:
                rows = rows.where(t)
        elif plain or maybe:
            rows = rows.join(one, reduce(lambda x, y: x & y, [*plain, *maybe]))
        else:
            rows = rows.crossJoin(one)
        rows = small(rows, "combos")
        if is_empty(rows):
            return None
    return rows, atoms


def rule_test(c: Column, o: str, v: object) -> Column:
    return OPS[o](c, F.lit(v))


def _free(term: str, chosen: tuple, col) -> Column:
    """The term is a column of a new tuple, and open there. A stored null is no unknown: it equals nothing."""
    return col(term).isNull() if term.split(".")[0] in chosen else F.lit(False)


def _may_equal(x: str, y: str, chosen: tuple, col) -> Column:
    fx, fy = _free(x, chosen, col), _free(y, chosen, col)
    return (fx & (fy | col(y).isNotNull())) | (fy & col(x).isNotNull()) | F.coalesce(col(x) == col(y), F.lit(False))


def _atom(x: str, o: str, y: object, is_term: bool, chosen: tuple, names: dict, col) -> Column:
    """A comparison as an atom, null where both sides are known (it holds then, or the row wouldn't be there)."""
    none = F.lit(None).cast("string")

    def own(t: str) -> tuple:
        return F.lit(names[t.split(".")[0]]), col(f"{t.split('.')[0]}.__key"), F.lit(t.split(".")[1])

    def made(t: str, val: Column, other: tuple = (none, none, none)) -> Column:
        fields = zip(("tbl", "key", "col", "op", "val", "tbl2", "key2", "col2"), (*own(t), F.lit(o), val, *other), strict=True)
        return F.struct(*[c.cast("string").alias(n) for n, c in fields])

    if not is_term:
        return F.when(_free(x, chosen, col), made(x, F.lit(str(y))))
    has = [t for t in (x, y) if t.split(".")[0] in chosen]
    cases = [F.when(_free(x, chosen, col) & _free(y, chosen, col), made(x, none, own(y)))] if len(has) == 2 else []
    cases += [F.when(_free(t, chosen, col), made(t, col(u).cast("string"))) for t, u in ((x, y), (y, x)) if t in has]
    return F.coalesce(*cases) if len(cases) > 1 else cases[0]


# the formula
class Unknowns:
    """Unknowns joined where wanted edges tie them, with the values they may take."""

    def __init__(self, store: ViewStore, ties: list[tuple[Unknown, Unknown]], domains: dict[tuple[str, str], list]):
        self.store, self.domains, self.boss = store, domains, {}
        for x, y in ties:
            self.boss[self.find(x)] = self.find(y)
        self.members: dict[Unknown, set[Unknown]] = {}
        for x in list(self.boss):
            self.members.setdefault(self.find(x), set()).add(x)

    def find(self, x: Unknown) -> Unknown:
        while self.boss.setdefault(x, x) != x:
            x = self.boss[x]
        return x

    def kind(self, x: Unknown) -> str:
        return dict(self.store.base[x[0]].df.dtypes)[x[2]]

    def value(self, x: Unknown, text: str):
        """A value's text in the unknown's type, so that 7 and 7.0 or two spellings of a date compare as Spark compares them."""
        kind = self.kind(x)
        if kind in ("tinyint", "smallint", "int", "bigint"):
            return int(float(text)) if "." in text else int(text)
        if kind in ("float", "double") or kind.startswith("decimal"):
            return float(text)
        if kind == "boolean":
            return text.lower() == "true"
        if kind == "date":
            return date.fromisoformat(text[:10])
        if kind.startswith("timestamp"):
            return datetime.fromisoformat(text)
        return text

    def domain(self, x: Unknown) -> list | None:
        """The closed domain of the class of x, if some member has one: booleans, or what the caller states."""
        out = None
        for m in self.members.get(self.find(x), {x}) | {x}:
            own = [False, True] if self.kind(m) == "boolean" else None
            if (given := self.domains.get((m[0], m[2]))) is not None:
                own = [self.value(m, str(v)) for v in given]
            if own is not None:
                out = own if out is None else [v for v in out if v in own]
        return out


def fresh_values(store: ViewStore, x: Unknown, kind: str, avoid: set, n: int, tag: str) -> list:
    """n values of a type that no stored tuple has in any column that rules compare with this one."""
    if kind == "string":
        return [f"{FRESH}-{tag}-{i}" for i in range(n)]
    tops = [v for v in avoid if v is not None]
    for t, c in _compared(store, (x[0], x[2])):
        df = store.base[t].df
        if dict(df.dtypes)[c] == kind and (top := df.agg(F.max(c)).first()[0]) is not None:
            tops.append(top)
    if kind == "date":
        top = max(tops, default=date(2000, 1, 1))
        return [top + timedelta(days=i + 1) for i in range(n)]
    if kind.startswith("timestamp"):
        top = max(tops, default=datetime(2000, 1, 1))
        return [top + timedelta(days=i + 1) for i in range(n)]
    top = max(map(float if kind in ("float", "double") or kind.startswith("decimal") else int, tops), default=0)
    return [top + i + 1 for i in range(n)]


def _compared(store: ViewStore, start: tuple[str, str]) -> set[tuple[str, str]]:
    """(table, column) pairs linked to a column by the rules' equalities."""
    out, grown = {start}, True
    while grown:
        grown = False
        for rule in store.view.rules.values():
            names = dict(rule.tables)
            pair = [tuple((names[t.split(".")[0]], t.split(".")[1]) if t.split(".")[0] in names else None for t in e) for e in rule.eqs]
            for x, y in pair:
                for u, v in ((x, y), (y, x)):
                    if u in out and v is not None and v not in out:
                        out.add(v)
                        grown = True
    return out


@dataclass
class Formula:
    """Clauses over "unknown has value" and comparisons; `values` lists the choices of each class of unknowns."""

    clauses: list[sat.Clause]
    ids: dict
    values: dict[Unknown, list]


def encode(bad: list[list[tuple]], known: Unknowns, tests: list[tuple[Unknown, str, str]] = ()) -> Formula:
    """Exactly one value for each unknown, wanted comparisons hold, no unwanted conjunction does.

    The values of an unknown are those it is compared with, for comparisons by size a value on each side as well, and
    fresh ones: one, or as many as there are unknowns that it may have to differ from. So equality of two unknowns is
    that of their values, and is transitive of itself.
    """
    store, seen = known.store, {}
    near: dict[Unknown, set[Unknown]] = {}
    for x, op, text in [(known.find(x), op, v) for x, op, v in tests] + [(known.find(a[0]), a[1], a[2]) for conj in bad for a in conj if a[3] is None]:
        seen.setdefault(x, []).append((op, known.value(x, text)))
    for conj in bad:
        for x, _, _, y in conj:
            seen.setdefault(known.find(x), [])
            if y is not None:
                u, w = known.find(x), known.find(y)
                seen.setdefault(w, [])
                near.setdefault(u, set()).add(w)
                near.setdefault(w, set()).add(u)
    values: dict[Unknown, list] = {}
    for group in _groups(seen, near):
        kind = known.kind(group[0])
        pool = {v for x in group for _, v in seen[x]}
        if kind not in ("string", "boolean"):
            step = timedelta(days=1) if kind == "date" or kind.startswith("timestamp") else 1
            pool |= {w for x in group for op, v in seen[x] if op not in ("=", "<>") for w in (v - step, v + step)}
        elif kind == "string":
            pool |= {w for x in group for op, v in seen[x] if op not in ("=", "<>") for w in ("", v + "~")}
        closed = {x: known.domain(x) for x in group}
        opened = [x for x in group if closed[x] is None]
        extra = fresh_values(store, group[0], kind, pool, len(opened), group[0][1]) if opened and kind != "boolean" else []
        for x in group:
            values[x] = sorted(set(closed[x]), key=str) if closed[x] is not None else [*sorted(pool, key=str), *extra]
    ids: dict = {}
    clauses: list[sat.Clause] = []
    var = lambda *k: ids.setdefault(k, len(ids) + 1)
    for x, vs in sorted(values.items()):
        own = [var(x, v) for v in vs]
        clauses.append(tuple(own))
        clauses += [(-p, -q) for p, q in combinations(own, 2)]

    def atom(x: Unknown, op: str, text: str | None, y: Unknown | None) -> int | None:
        """The literal of a comparison; None if it holds always."""
        x = known.find(x)
        if y is None:
            v = known.value(x, text)
            if op == "=":
                # A value outside the domain can't be taken: a variable that is false.
                if (x, v) not in ids:
                    clauses.append((-var(x, v),))
                return var(x, v)
            key = ("test", x, op, v)
            if key not in ids:
                lit = var(*key)
                clauses.extend((-ids[x, w], lit if OPS[op](w, v) else -lit) for w in values[x])
            return ids[key]
        y = known.find(y)
        if x == y:
            return None
        x, y = sorted((x, y))
        key = ("same", x, y)
        if key not in ids:
            lit = var(*key)
            for v in values[x]:
                clauses.extend((-ids[x, v], -ids[y, w], lit if v == w else -lit) for w in values[y])
        return ids[key]

    for x, op, text in tests:
        clauses.append((atom(x, op, text, None),))
    for conj in bad:
        lits = [atom(*a) for a in conj]
        clauses.append(tuple(sorted({-x for x in lits if x is not None})))
    return Formula(clauses, ids, values)


def _groups(seen: dict, near: dict) -> list[list[Unknown]]:
    """Unknowns that comparisons link, directly or through others."""
    left, out = set(seen), []
    while left:
        todo, group = [min(left)], []
        left.discard(todo[0])
        while todo:
            x = todo.pop()
            group.append(x)
            for y in near.get(x, set()) & left:
                left.discard(y)
                todo.append(y)
        out.append(sorted(group))
    return out


def translate_inserts(store: ViewStore, dv: DataFrame, new_nodes: DataFrame, domains: dict | None = None, solver: str = "dpll", budget: int = 1_000_000, seed: int = 0) -> InsertOutcome:
    """Base insertions that add exactly dv. Rejected where stored tuples disagree or an unwanted edge is unavoidable.

    Forced insertions stay distributed whatever their size. A formula of more than MOST combinations, or one on which
    the solver's budget ends, has the outcome `unknown`.
    """
    at, ms = time.perf_counter(), {}

    def lap(name: str) -> None:
        nonlocal at
        now = time.perf_counter()
        ms[name], at = round((now - at) * 1000, 1), now

    nodes = store.nodes.unionByName(new_nodes, allowMissingColumns=True)
    rows = small(templates(store, dv, nodes).where("is_new OR conflict"), "templates")
    if is_empty(rows):
        return InsertOutcome("done", fast=True, ms=ms)
    if not is_empty(rows.where("conflict")):
        raise Rejected("a stored tuple has other values than the new edges need")
    frames = merged(store, rows)
    open_ = unknown_columns(store, frames)
    fast = not any(open_.values())
    wanted = store.edges.select(*EDGE).unionByName(dv.select(*EDGE))
    combos, asked = unwanted(store, frames, open_, nodes, wanted)
    if not is_empty(combos.where("size(atoms) = 0")):
        raise Rejected("the new tuples bring edges that weren't asked for")
    plain = {t: df.drop("__key") for t, df in frames.items()}
    for t, df in plain.items():
        df._rows = getattr(frames[t], "_rows", None)
    if fast:
        lap("code")
        return InsertOutcome("done", plain, queries=asked, fast=True, ms=ms)
    if size_of(combos) > MOST or size_of(rows) > MOST:
        return InsertOutcome("unknown", queries=asked, ms=ms)
    one = lambda s: (s["tbl"], s["key"], s["col"])
    got = rows.select("ties", "tests").collect()
    ties = sorted({(one(t["x"]), one(t["y"])) for r in got for t in r["ties"]})
    tests = sorted({(one(t["x"]), t["op"], t["val"]) for r in got for t in r["tests"]})
    bad = [[((a["tbl"], a["key"], a["col"]), a["op"], a["val"], (a["tbl2"], a["key2"], a["col2"]) if a["tbl2"] else None) for a in r["atoms"]] for r in combos.collect()]
    ties, tests = _settled(frames, ties, tests)
    known = Unknowns(store, ties, domains or {})
    formula = encode(bad, known, tests)
    lap("code")
    size = {"clauses": len(formula.clauses), "variables": len(formula.ids), "queries": asked, "ms": ms}
    have = sat.solve(formula.clauses, solver, budget, seed, store.spark)
    lap("solve")
    if isinstance(have, str):
        return InsertOutcome(have, **size)
    chosen = {x: v for x, vs in formula.values.items() for v in vs if have.get(formula.ids[x, v])}
    return InsertOutcome("done", _filled(store, frames, known, chosen), **size)


def _settled(frames: dict[str, DataFrame], ties: list, tests: list) -> tuple[list, list]:
    """Ties and tests of what is still open: a column that another edge has told is no unknown any more."""
    cells = {(t, d["__key"], c): v for t, df in frames.items() for d in map(lambda r: r.asDict(), df.collect()) for c, v in d.items()} if ties or tests else {}
    left, more = [], []
    for x, y in ties:
        u, v = cells.get(x), cells.get(y)
        if u is None and v is None:
            left.append((x, y))
        elif u is None or v is None:
            more.append((x if u is None else y, "=", str(v if u is None else u)))
        elif u != v:
            raise Rejected(f"{x} and {y} would have to be equal")
    for x, op, text in tests:
        v = cells.get(x)
        if v is None:
            more.append((x, op, text))
        elif not OPS[op](v, type(v)(text) if not isinstance(v, bool) else text.lower() == "true"):
            raise Rejected(f"{x} would have to be {op} {text}")
    return left, sorted(set(more))


def _filled(store: ViewStore, frames: dict[str, DataFrame], known: Unknowns, chosen: dict[Unknown, object]) -> dict[str, DataFrame]:
    """The new tuples with the chosen values in place; unknowns that only ties mention share a value of their own."""
    for boss, members in known.members.items():
        if boss not in chosen:
            dom = known.domain(boss)
            chosen[boss] = dom[0] if dom else fresh_values(store, boss, known.kind(boss), set(), 1, boss[1])[0]
    put: dict[str, dict[tuple[str, str], object]] = {}
    for x in {*chosen, *(m for ms in known.members.values() for m in ms)}:
        put.setdefault(x[0], {})[x[1], x[2]] = chosen[known.find(x)]
    out = {}
    for t, df in frames.items():
        rows = []
        for r in df.collect():
            d = r.asDict()
            rows.append([_typed(put.get(t, {}).get((d["__key"], c)), k) if d[c] is None else d[c] for c, k in store.base[t].df.dtypes])
        made = df.sparkSession.createDataFrame(rows, store.base[t].df.schema, verifySchema=False)
        made._rows = len(rows)
        out[t] = made
    return out


def _typed(v, kind: str):
    return Decimal(str(v)) if v is not None and kind.startswith("decimal") else v


def apply_inserts(base: dict[str, BaseTable], frames: dict[str, DataFrame]) -> dict[str, BaseTable]:
    """Base tables with the new tuples, as overlays; tables that gain nothing stay the same objects."""
    return base | {name: base[name].plus(rows) for name, rows in frames.items()}
