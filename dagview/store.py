"""A published view as a DAG: nodes once per (type, attributes), edges, and the base tuples behind each edge."""

from __future__ import annotations

import time
import uuid
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dagview.session import is_empty, settle, small
from dagview.viewdef import BaseTable, ViewDef

EDGE = ["ptype", "pid", "ctype", "cid"]


@dataclass
class ViewStore:
    """nodes(etype, node_id, attributes...); edges(ptype, pid, ctype, cid, src).

    linked: the root reaches every node, as after publication; then the descendants of the root need no M.
    """

    view: ViewDef
    nodes: DataFrame
    edges: DataFrame
    base: dict[str, BaseTable]
    linked: bool = True

    @property
    def spark(self) -> SparkSession:
        return self.nodes.sparkSession

    @property
    def root_type(self) -> str:
        return self.view.dtd.root

    def root(self) -> DataFrame:
        return self.spark.range(1).select(F.lit(self.root_type).alias("etype"), self.view.node_id(self.root_type).alias("node_id"))

    def gen(self, etype: str) -> DataFrame:
        return self.nodes.where(F.col("etype") == etype).select("node_id", *self.view.attrs[etype])

    def edge(self, parent: str | None = None, child: str | None = None) -> DataFrame:
        """Edges of a type pair; literals on ptype and ctype prune partitions of a saved store."""
        out = self.edges
        if parent:
            out = out.where(F.col("ptype") == parent)
        if child:
            out = out.where(F.col("ctype") == child)
        return out.select(*EDGE)

    def keyed(self, df: DataFrame, etype: str = "etype", node: str = "node_id") -> DataFrame:
        """df with the integer key behind a packed id, as `k`."""
        return df.withColumn("k", self.view.node_key(F.col(node)))

    def pairs(self) -> DataFrame:
        """Edges by natural keys: ptype, pk, ctype, ck."""
        key = self.view.node_key
        return self.edges.select("ptype", key(F.col("pid")).alias("pk"), "ctype", key(F.col("cid")).alias("ck"))

    def with_edges(self, nodes: DataFrame, edges: DataFrame) -> ViewStore:
        return replace(self, nodes=nodes, edges=edges, linked=False)

    def save(self, path: str, levels: DataFrame | None = None, reach: DataFrame | None = None) -> str:
        """Write a new version beside earlier ones, with L and M if given. The version counts once its row has been
        appended to the pointer table, which is one file's commit: readers see the old version or the whole new one."""
        version = uuid.uuid4().hex
        self.nodes.write.partitionBy("etype").parquet(f"{path}/{version}/nodes")
        self.edges.write.partitionBy("ptype", "ctype").parquet(f"{path}/{version}/edges")
        if levels is not None:
            levels.write.parquet(f"{path}/{version}/levels")
        if reach is not None:
            reach.repartitionByRange("desc").sortWithinPartitions("desc").write.parquet(f"{path}/{version}/reach")
        row = [(time.time_ns(), version, levels is not None, reach is not None)]
        self.spark.createDataFrame(row, "seq long, version string, levels boolean, reach boolean").coalesce(1).write.mode("append").parquet(f"{path}/current")
        return version

    @staticmethod
    def _pointer(spark: SparkSession, path: str, version: str | None):
        rows = spark.read.parquet(f"{path}/current")
        rows = rows if version is None else rows.where(F.col("version") == version)
        return rows.orderBy(F.desc("seq")).first()

    @classmethod
    def load(cls, spark: SparkSession, path: str, view: ViewDef, base: dict[str, BaseTable], version: str | None = None) -> ViewStore:
        version = cls._pointer(spark, path, version)["version"]
        return cls(view, spark.read.parquet(f"{path}/{version}/nodes"), spark.read.parquet(f"{path}/{version}/edges"), base)

    @classmethod
    def load_indexes(cls, spark: SparkSession, path: str, version: str | None = None) -> tuple[DataFrame | None, DataFrame | None]:
        """(levels, reach) saved with a version; None for what wasn't."""
        row = cls._pointer(spark, path, version)
        return tuple(spark.read.parquet(f"{path}/{row['version']}/{n}") if row[n] else None for n in ("levels", "reach"))

    def register_views(self, prefix: str = "") -> list[str]:
        """gen_<type>, edge_<parent>_<child> as SQL views."""
        names = []
        for t in self.view.types:
            self.gen(t).createOrReplaceTempView(f"{prefix}gen_{t}")
            names.append(f"{prefix}gen_{t}")
        for a, b in self.view.edge_views():
            self.edge(a, b).select("pid", "cid").createOrReplaceTempView(f"{prefix}edge_{a}_{b}")
            names.append(f"{prefix}edge_{a}_{b}")
        return names

    def register_indexes(self, levels: DataFrame, reach: DataFrame, prefix: str = "") -> list[str]:
        """topo(node_id, height, pos) and reach(anc, desc) as SQL views."""
        from dagview.topo import positions

        positions(levels).createOrReplaceTempView(f"{prefix}topo")
        reach.select("anc", "desc").createOrReplaceTempView(f"{prefix}reach")
        return [f"{prefix}topo", f"{prefix}reach"]

    def duplicate_edges(self) -> DataFrame:
        return self.edges.groupBy(*EDGE).count().where("count > 1")

    def unlinked(self) -> DataFrame:
        """Nodes the root doesn't reach, found from the nodes without parents downwards."""
        live = self.edges
        gone = self.nodes.select("etype", "node_id").join(self.root(), ["etype", "node_id"], "left_anti").join(live.select(F.col("cid").alias("node_id")), "node_id", "left_anti")
        gone = settle(gone, "gc")
        fresh = gone
        while not is_empty(fresh):
            live = live.join(fresh.select(F.col("node_id").alias("pid")), "pid", "left_anti")
            down = self.edges.join(fresh.select(F.col("node_id").alias("pid")), "pid").select(F.col("ctype").alias("etype"), F.col("cid").alias("node_id")).distinct()
            fresh = settle(down.join(live.select(F.col("cid").alias("node_id")), "node_id", "left_anti").join(gone.select("node_id"), "node_id", "left_anti"), "gc")
            gone = settle(gone.unionByName(fresh), "gc")
        return gone

    def collected(self) -> ViewStore:
        """The store without unlinked nodes and their edges."""
        gone = self.unlinked().select("node_id")
        if is_empty(gone):
            return replace(self, linked=True)
        nodes = self.nodes.join(gone, "node_id", "left_anti")
        return replace(self, nodes=nodes, edges=self.edges.join(gone.withColumnRenamed("node_id", "pid"), "pid", "left_anti"), linked=True)

    def changes(self, dv: DataFrame, nodes: DataFrame | None = None) -> tuple[DataFrame, DataFrame, DataFrame | None]:
        """(edges to add, edges to drop, nodes to add) of dv(ptype, pid, ctype, cid, op[, src]), each once and only what isn't there."""
        drop = small(dv.where("op = 'delete'").select(*EDGE).distinct(), "drop")
        add = dv.where("op = 'insert'")
        add = add.select(*EDGE, F.col("src") if "src" in dv.columns else F.array().cast("array<struct<tbl:string,key:string>>").alias("src"))
        add = small(add.dropDuplicates(EDGE).join(self.edges.select(*EDGE), EDGE, "left_anti"), "add")
        if nodes is not None:
            fresh = nodes.dropDuplicates(["node_id"]).join(self.nodes.select("node_id"), "node_id", "left_anti")
            have = {*fresh.columns}
            nodes = small(fresh.select(*[F.col(c) if c in have else F.lit(None).cast(t).alias(c) for c, t in self.nodes.dtypes]), "nodes")
        return add, drop, nodes

    def apply(self, dv: DataFrame, nodes: DataFrame | None = None) -> ViewStore:
        """Insertions are added once, deletions drop the edge and never a node. What was stored is read, not written again."""
        add, drop, nodes = self.changes(dv, nodes)
        edges = self.edges.join(drop, EDGE, "left_anti").select(*self.edges.columns).unionByName(add, allowMissingColumns=True)
        return replace(self, nodes=self.nodes if nodes is None else self.nodes.unionByName(nodes), edges=edges, linked=False)
