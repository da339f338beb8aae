"""Baseline: path evaluation node by node. Every occurrence that a path reaches is followed on its own, and a filter is
evaluated anew for each occurrence that it is asked of, so the rows grow with the paths of the tree and not its nodes."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dagview.session import settle
from dagview.store import ViewStore
from dagview.xpath.parser import And, Desc, Filter, Has, IsLabel, Label, Not, Or, Self, Step, parse_xpath


class TooMany(RuntimeError):
    """The evaluation has followed more occurrences than it may."""


@dataclass
class Naive:
    store: ViewStore
    most: int | None = None
    rows: int = 0

    def _spend(self, df: DataFrame) -> DataFrame:
        out = settle(df, "naive")
        self.rows += out.count()
        if self.most is not None and self.rows > self.most:
            raise TooMany(f"more than {self.most} occurrences")
        return out

    def run(self, at: DataFrame, steps: tuple[Step, ...]) -> DataFrame:
        """at(rid, etype, node_id): starting occurrences -> the occurrences that the steps lead to, with the start's rid."""
        kids = self.store.edge().select(F.col("pid").alias("node_id"), "ctype", "cid")
        down = lambda df: df.join(kids, "node_id").select("rid", F.col("ctype").alias("etype"), F.col("cid").alias("node_id"))
        for s in steps:
            if isinstance(s, Self):
                if s.test is not None:
                    rows = self._spend(at.withColumn("own", F.monotonically_increasing_id()))
                    ok = self.test(rows.select(F.col("own").alias("rid"), "etype", "node_id"), s.test)
                    at = rows.join(ok.withColumnRenamed("rid", "own"), "own", "left_semi").select("rid", "etype", "node_id")
            elif isinstance(s, Desc):
                out = level = at
                while (level := self._spend(down(level))).limit(1).count():
                    out = out.unionByName(level)
                at = out
            else:
                at = down(at)
                at = self._spend(at.where(F.col("etype") == s.name) if isinstance(s, Label) else at)
        return at

    def test(self, rows: DataFrame, f: Filter) -> DataFrame:
        """(rid) of the rows at which a filter holds; each row has a rid of its own."""
        if isinstance(f, IsLabel):
            return rows.where(F.col("etype") == f.name).select("rid")
        if isinstance(f, And):
            for p in f.parts:
                rows = rows.join(self.test(rows, p), "rid", "left_semi")
            return rows.select("rid")
        if isinstance(f, Or):
            out = self.test(rows, f.parts[0])
            for p in f.parts[1:]:
                out = out.unionByName(self.test(rows, p))
            return out.distinct()
        if isinstance(f, Not):
            return rows.select("rid").join(self.test(rows, f.part), "rid", "left_anti")
        assert isinstance(f, Has)
        texts, steps = self.store.view.texts, f.steps
        last = steps[-1] if steps else None
        cols = [(t, c) for (t, label), c in texts.items() if isinstance(last, Label) and label == last.name]
        if cols:
            found = self.run(rows, steps[:-1])
            own = None
            for t, c in cols:
                hit = self.store.nodes.where((F.col("etype") == t) & (F.col(c).isNotNull() if f.text is None else F.col(c).cast("string") == f.text)).select("node_id")
                own = hit if own is None else own.unionByName(hit)
            return found.join(own, "node_id", "left_semi").select("rid").distinct()
        found = self.run(rows, steps)
        if f.text is not None:
            if "value" not in self.store.nodes.columns:
                return rows.select("rid").limit(0)
            found = found.join(self.store.nodes.where(F.col("value") == f.text).select("node_id"), "node_id", "left_semi")
        return found.select("rid").distinct()


def naive_targets(store: ViewStore, path: str, most: int | None = None) -> tuple[DataFrame, int]:
    """((etype, node_id) of the targets, occurrences followed)."""
    n = Naive(store, most)
    out = n.run(store.root().select(F.lit(0).cast("bigint").alias("rid"), "etype", "node_id"), parse_xpath(path))
    return out.select("etype", "node_id").distinct(), n.rows


def maintenance_bounds(n: int, v: int, pairs: int, ep: int, tree_nodes: int, tree_edges: int, targets: int) -> list[tuple[str, str, int]]:
    """(index, operation, bound): work that published bounds allow an update of L or M, for a view of n nodes and v edges."""
    return [
        ("spanning-tree reachability index", "node insertion", n * v), ("ordered list", "edge insertion", v), ("L and M from nothing", "any", v + n * v),
        ("this, deletion", "deletion", n * v), ("this, insertion", "insertion", tree_edges + targets * n + tree_nodes * tree_edges + tree_nodes * n), ("M itself", "size", pairs), ("entering edges", "size", ep),
    ]
