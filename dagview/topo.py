"""Topological order: heights by peeling levels off from the leaves; (height, id) ascending puts descendants first."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from dagview.session import forget, is_empty, lean, settle
from dagview.store import ViewStore


class CycleError(ValueError):
    pass


def heights(nodes: DataFrame, edges: DataFrame) -> DataFrame:
    """(node_id, height): 0 at leaves, else one more than the highest child. One round a level; a cycle is an error."""
    left = lean(edges.select("pid", "cid"), "topo", edges)
    fresh = lean(nodes.select("node_id").join(left.select(F.col("pid").alias("node_id")), "node_id", "left_anti").distinct().withColumn("height", F.lit(0)), "topo", left, nodes)
    parts, h = [fresh], 0
    while not is_empty(left):
        h += 1
        rest = lean(left.join(fresh.select(F.col("node_id").alias("cid")), "cid", "left_anti"), "topo", left)
        up = left.select(F.col("pid").alias("node_id")).distinct().join(rest.select(F.col("pid").alias("node_id")), "node_id", "left_anti")
        fresh = lean(up.withColumn("height", F.lit(h)), "topo", left)
        if is_empty(fresh):
            raise CycleError("nodes on or above a cycle: " + str([r["pid"] for r in rest.select("pid").distinct().limit(5).collect()]))
        parts.append(fresh)
        forget(left)
        left = rest
    out = settle(reduce(DataFrame.unionByName, parts), "topo")
    forget(*parts)
    return out


def positions(levels: DataFrame) -> DataFrame:
    """(node_id, height, pos): dense positions of (height, id), by ranges of that order and the sizes of lower ranges.

    No window holds a height: leaves, which are most nodes, are spread over as many ranges as all others.
    """
    parts = levels.select("node_id", "height").repartitionByRange("height", "node_id").sortWithinPartitions("height", "node_id")
    placed = settle(parts.withColumn("place", F.monotonically_increasing_id()), "places")
    mine = F.col("place").bitwiseAND(F.lit((1 << 33) - 1))
    sizes = placed.groupBy(F.shiftright("place", 33).alias("part")).agg(F.count("*").alias("n"))
    # One row a partition of the range sort, however many nodes there are.
    below = sizes.select("part", (F.sum("n").over(Window.orderBy("part")) - F.col("n")).alias("before"))
    return placed.withColumn("part", F.shiftright("place", 33)).join(F.broadcast(below), "part").select("node_id", "height", (F.col("before") + mine).alias("pos"))


def topological_order(store: ViewStore) -> DataFrame:
    return positions(heights(store.nodes, store.edges))


def violations(topo: DataFrame, edges: DataFrame) -> DataFrame:
    """Edges whose child doesn't come before its parent."""
    pos = topo.select("node_id", "pos")
    e = edges.select("pid", "cid").join(pos.toDF("pid", "pp"), "pid").join(pos.toDF("cid", "cp"), "cid")
    return e.where("cp >= pp").select("pid", "cid")
