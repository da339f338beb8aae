"""View definitions: a document type, the attributes of each element type, and an SPJ rule for each child."""

from __future__ import annotations

from dataclasses import dataclass, field, replace
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dagview.schema import Dtd
from dagview.session import settle, small

CODE_SHIFT = 56


@dataclass(frozen=True)
class BaseTable:
    """A base relation; its key columns hold no nulls. Changes are overlays: `without` and `plus` keep the tuples that
    have gone and come beside the relation as it was, so that an update costs its own size."""

    df: DataFrame
    key: tuple[str, ...]
    origin: DataFrame | None = None
    gone: DataFrame | None = None
    added: DataFrame | None = None

    def duplicate_keys(self) -> DataFrame:
        return self.df.groupBy(*self.key).count().where("count > 1")

    def check(self, name: str) -> None:
        """Refuse null and repeated keys: a tuple is named by its key throughout."""
        null = reduce(lambda a, b: a | b, [F.col(k).isNull() for k in self.key])
        bad = self.df.groupBy(*self.key).count().where(null | (F.col("count") > 1)).first()
        if bad is not None:
            raise ValueError(f"{name} has null or repeated keys: {[bad[k] for k in self.key]}")

    def key_text(self) -> Column:
        return F.concat_ws("|", *[F.col(k).cast("string") for k in self.key])

    def _overlay(self, gone: DataFrame | None, added: DataFrame | None) -> BaseTable:
        origin = self.df if self.origin is None else self.origin
        df = origin
        if gone is not None:
            df = origin.withColumn("__key", self.key_text()).join(gone, "__key", "left_anti").drop("__key")
        return BaseTable(df if added is None else df.unionByName(added), self.key, origin, gone, added)

    def without(self, keys: DataFrame) -> BaseTable:
        """keys(key): texts of the keys that go."""
        keys = keys.select(F.col("key").alias("__key"))
        added = self.added
        if added is not None:
            added = small(added.withColumn("__key", self.key_text()).join(keys, "__key", "left_anti").drop("__key"), "added")
        return self._overlay(small((keys if self.gone is None else self.gone.unionByName(keys)).distinct(), "gone"), added)

    def plus(self, rows: DataFrame) -> BaseTable:
        """rows: tuples whose keys aren't there."""
        rows = rows.select(*self.df.columns)
        return self._overlay(self.gone, small(rows if self.added is None else self.added.unionByName(rows), "added"))


def prepared(base: dict[str, BaseTable], check: bool = True) -> dict[str, BaseTable]:
    """Base relations as written tables, made once and not again in each plan that reads them, their keys checked."""
    out = {n: BaseTable(settle(t.df, f"base-{n}"), t.key) for n, t in base.items()}
    if check:
        for n, t in out.items():
            t.check(n)
    return out


@dataclass(frozen=True)
class SpjRule:
    """Children of a parent tuple `p`: tables joined by equalities, selections, and the child's attributes.

    tables: (alias, table); eqs: pairs of `alias.column` (alias p is the parent); sel: (alias.column, operator, value);
    select: attribute -> `alias.column`. Without tables the child is made from the parent's own tuple.
    """

    tables: tuple[tuple[str, str], ...] = ()
    eqs: tuple[tuple[str, str], ...] = ()
    sel: tuple[tuple[str, str, object], ...] = ()
    select: dict[str, str] = field(default_factory=dict)

    def holds(self) -> list[Column]:
        ops = {"=": "eqNullSafe", "<": "__lt__", ">": "__gt__", "<=": "__le__", ">=": "__ge__", "<>": "__ne__"}
        return [getattr(F.col(c), ops[o])(F.lit(v)) for c, o, v in self.sel]

    def expand(self, parents: DataFrame, base: dict[str, BaseTable]) -> DataFrame:
        """One join for a whole set of parents: (pid, child attributes, src); src lists the base tuples by table and key."""
        out = parents.alias("p")
        seen = {"p"}
        left = list(self.eqs)
        preds = list(zip([c.split(".")[0] for c, _, _ in self.sel], self.holds(), strict=True))
        for alias, name in self.tables:
            seen.add(alias)
            now = [(a, b) for a, b in left if a.split(".")[0] in seen and b.split(".")[0] in seen]
            left = [e for e in left if e not in now]
            mine = [c for a, c in preds if a == alias]
            side = base[name].df.alias(alias)
            for c in mine:
                side = side.where(c)
            on = reduce(lambda x, y: x & y, [F.col(a) == F.col(b) for a, b in now]) if now else F.lit(True)
            out = out.join(side, on) if now else out.crossJoin(side)
        for a, c in preds:
            if a == "p":
                out = out.where(c)
        src = F.array(*[F.struct(F.lit(n).alias("tbl"), F.concat_ws("|", *[F.col(f"{a}.{k}").cast("string") for k in base[n].key]).alias("key")) for a, n in self.tables])
        return out.select(F.col("p.node_id").alias("pid"), *[F.col(e).alias(a) for a, e in self.select.items()], src.cast("array<struct<tbl:string,key:string>>").alias("src"))


@dataclass(frozen=True)
class ViewDef:
    """dtd; attrs: identity columns of each type (name -> Spark type); rules by (parent, child); texts: text children kept as a parent's columns."""

    dtd: Dtd
    attrs: dict[str, dict[str, str]]
    rules: dict[tuple[str, str], SpjRule]
    texts: dict[tuple[str, str], str] = field(default_factory=dict)
    ids: str = "packed"
    key: dict[str, str] = field(default_factory=dict)

    @property
    def types(self) -> list[str]:
        return list(self.attrs)

    def code(self, etype: str) -> int:
        return self.types.index(etype) + 1

    def edge_views(self) -> list[tuple[str, str]]:
        """One edge view a pair of types, however deep the documents are."""
        return list(self.rules)

    def node_id(self, etype: str) -> Column:
        """packed: type code above the single integer key; digest: md5 of type and all attributes."""
        cols = list(self.attrs[etype])
        if self.ids == "packed":
            return gen_id_packed(self.code(etype), F.col(self.key.get(etype, cols[0])) if cols else F.lit(0))
        return gen_id_digest(etype, [F.col(c) for c in cols])

    def edges_once(self, parent: str, child: str, base: dict[str, BaseTable]) -> bool:
        """Whether a rule can't give an edge twice: it takes each child from one tuple, whose key is in the child's id."""
        rule, cols = self.rules[parent, child], list(self.attrs[child])
        if len(rule.tables) != 1:
            return False
        (alias, name), own = rule.tables[0], cols
        if self.ids == "packed":
            own = [self.key.get(child, cols[0])] if cols else []
        return {f"{alias}.{k}" for k in base[name].key} <= {rule.select[c] for c in own}

    def node_key(self, node_id: Column) -> Column:
        return node_id.bitwiseAND(F.lit((1 << CODE_SHIFT) - 1))

    def id_type(self) -> str:
        return "bigint" if self.ids == "packed" else "string"


def gen_id_packed(code: int, key: Column) -> Column:
    return (F.lit(code << CODE_SHIFT) + key.cast("bigint")).cast("bigint")


def gen_id_digest(etype: str, cols: list[Column]) -> Column:
    """Lengths keep different attribute lists apart."""
    parts = [F.coalesce(F.concat(F.length(c.cast("string")).cast("string"), F.lit(":"), c.cast("string")), F.lit("-")) for c in cols]
    return F.md5(F.concat_ws("|", F.lit(etype), *parts))


def gen_id_registry(tuples: DataFrame, known: DataFrame, cols: list[str]) -> DataFrame:
    """Dense ids kept in a table: new tuples are numbered after the largest id, by ranges and offsets instead of one window."""
    fresh = tuples.select(*cols).distinct().join(known, cols, "left_anti")
    start = known.agg(F.coalesce(F.max("node_id") + 1, F.lit(0)).alias("m")).first()["m"]
    parts = fresh.repartitionByRange(8, *cols).sortWithinPartitions(*cols).withColumn("part", F.spark_partition_id())
    parts = settle(parts.withColumn("place", F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1))), "registry")
    sizes = parts.groupBy("part").agg(F.max("place").alias("top"))
    offsets = sizes.alias("a").join(sizes.alias("b"), F.col("b.part") < F.col("a.part"), "left").groupBy("a.part").agg(F.coalesce(F.sum(F.col("b.top") + 1), F.lit(0)).alias("off"))
    numbered = parts.join(offsets, "part").select(*cols, (F.col("place") + F.col("off") + start).cast("bigint").alias("node_id"))
    return known.select(*cols, "node_id").unionByName(numbered)


def extend_keys(view: ViewDef, base: dict[str, BaseTable], missing: list[tuple[str, str, str]]) -> ViewDef:
    """The view with the keys of `missing` (parent, child, table alias) shown by the child, which makes its rules key
    preserving. Ids become digests, since what was one child may now be several."""
    attrs = {t: dict(c) for t, c in view.attrs.items()}
    rules = dict(view.rules)
    for a, b, alias in missing:
        name = dict(rules[a, b].tables)[alias]
        kinds = dict(base[name].df.dtypes)
        for k in base[name].key:
            col = f"{alias}_{k}"
            attrs[b][col] = kinds[k]
            for (p, c), rule in list(rules.items()):
                if c == b:
                    shown = f"{alias}.{k}" if (p, c) == (a, b) else None
                    if shown is None:
                        raise ValueError(f"{b} is made by several rules; show the key of {name} in each of them")
                    rules[p, c] = replace(rule, select=rule.select | {col: shown})
    return replace(view, attrs=attrs, rules=rules, ids="digest")
