"""Baselines: evaluation on the unfolded tree, and removal of every occurrence of a node."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dagview.publish import unfold
from dagview.session import settle
from dagview.store import EDGE, ViewStore
from dagview.xpath.evaluate import evaluate


def tree_store(store: ViewStore, max_rows: int | None = None) -> ViewStore:
    """The tree as a view whose node ids are root paths, so that no node is shared; it may be far larger than the DAG."""
    rows = unfold(store, max_rows).withColumn("occ", F.concat_ws("/", F.transform("path", lambda x: x.cast("string"))))
    parent = F.concat_ws("/", F.transform(F.slice("path", 1, F.greatest(F.size("path") - 1, F.lit(1))), lambda x: x.cast("string")))
    attrs = [c for c in store.nodes.columns if c not in ("etype", "node_id")]
    nodes = rows.select("etype", "node_id", "occ").join(store.nodes.drop("etype"), "node_id").select("etype", F.col("occ").alias("node_id"), F.col("node_id").alias("shared_id"), *attrs)
    below = rows.where(F.size("path") > 1).select(parent.alias("pid"), F.col("etype").alias("ctype"), F.col("occ").alias("cid"))
    edges = below.join(rows.select(F.col("occ").alias("pid"), F.col("etype").alias("ptype")), "pid").select(*EDGE)
    return _Tree(store.view, settle(nodes, "tree-nodes"), settle(edges, "tree-edges"), store.base)


class _Tree(ViewStore):
    def root(self) -> DataFrame:
        return self.nodes.where(F.col("etype") == self.root_type).select("etype", "node_id")


def tree_targets(store: ViewStore, path: str) -> DataFrame:
    """(etype, node_id) of the DAG nodes whose occurrences the path selects."""
    tree = tree_store(store)
    res = evaluate(tree, path)
    return res.r.join(tree.nodes.select("node_id", "shared_id"), "node_id").select("etype", F.col("shared_id").alias("node_id")).distinct()


def physical_delete(store: ViewStore, nodes: DataFrame) -> DataFrame:
    """Every edge into the nodes, whichever path it lies on."""
    return store.edge().join(nodes.select(F.col("node_id").alias("cid")), "cid", "left_semi").select(*EDGE)
