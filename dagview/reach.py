"""Reachability M(anc, desc), strict: by levels, semi-naive, by squaring; and forms of it that stay small."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dagview.session import forget, is_empty, lean, settle, small, unbounded_recursion, values
from dagview.store import ViewStore


def closure_by_levels(edges: DataFrame, levels: DataFrame, skip: DataFrame | None = None) -> DataFrame:
    """Ancestors are complete before their descendants are looked at, so every pair is derived in one level only.

    A node's row is read at the levels of its children and then no more: what a round joins with are the rows of nodes
    that still have children below, not all of M so far. skip(node_id): ancestors whose rows are left out, as the root's.
    """
    e = edges.select(F.col("pid").alias("anc"), F.col("cid").alias("desc"))
    # Each edge with the height of its child, and each node with that of its lowest child: when its row is last read.
    deep = lean(e.join(levels.withColumnRenamed("node_id", "desc"), "desc").select("anc", "desc", "height"), "lvl", edges)
    last = lean(deep.groupBy(F.col("anc").alias("node_id")).agg(F.min("height").alias("last")), "last", deep)
    hs = sorted(values(deep, "height"), reverse=True)
    parts, open_ = [], None
    for h in hs:
        here = deep.where(F.col("height") == h).select("anc", "desc")
        own = here if skip is None else here.join(skip.withColumnRenamed("node_id", "anc"), "anc", "left_anti").select("anc", "desc")
        rows = own
        if open_ is not None:
            via = here.select(F.col("anc").alias("mid"), "desc").join(open_.select("anc", F.col("desc").alias("mid")), "mid").select("anc", "desc")
            rows = own.unionByName(via)
        new = lean(rows.distinct(), "reach", deep, *([] if open_ is None else [open_]))
        parts.append(new)
        if h != hs[-1]:
            fresh = new.join(last.where(F.col("last") < h).withColumnRenamed("node_id", "desc"), "desc").select("anc", "desc", "last")
            old = None if open_ is None else open_.where(F.col("last") < h)
            was = open_
            open_ = lean(fresh if old is None else fresh.unionByName(old), "open", new, deep)
            forget(was)
    forget(open_, deep, last)
    if not parts:
        return settle(e.limit(0), "reach")
    out = settle(reduce(DataFrame.unionByName, parts), "reach")
    forget(*parts)
    return out


def closure_semi_naive(edges: DataFrame) -> DataFrame:
    e = settle(edges.select(F.col("pid").alias("anc"), F.col("cid").alias("desc")).distinct(), "e")
    out = delta = e
    while True:
        step = delta.select("anc", F.col("desc").alias("mid")).join(e.select(F.col("anc").alias("mid"), "desc"), "mid").select("anc", "desc").distinct()
        delta = settle(step.join(out, ["anc", "desc"], "left_anti"), "delta")
        if is_empty(delta):
            return out
        out = settle(out.unionByName(delta), "reach")


def closure_squaring(edges: DataFrame) -> DataFrame:
    """Doubling path lengths: logarithmically many rounds, each joining all pairs with all pairs."""
    out = settle(edges.select(F.col("pid").alias("anc"), F.col("cid").alias("desc")).distinct(), "reach")
    n = out.count()
    while True:
        two = out.select("anc", F.col("desc").alias("mid")).join(out.select(F.col("anc").alias("mid"), "desc"), "mid").select("anc", "desc")
        out = settle(out.unionByName(two).distinct(), "reach")
        m = out.count()
        if m == n:
            return out
        n = m


def closure_sql_cte(edges: DataFrame) -> DataFrame:
    """Spark's own recursive CTE: UNION ALL of all paths, so its rows grow with the paths and not with the pairs."""
    spark = edges.sparkSession
    edges.select(F.col("pid").alias("anc"), F.col("cid").alias("desc")).createOrReplaceTempView("closure_edges")
    with unbounded_recursion(spark):
        return settle(
            spark.sql("WITH RECURSIVE r(anc, desc) AS (SELECT anc, desc FROM closure_edges UNION ALL SELECT r.anc, e.desc FROM r JOIN closure_edges e ON r.desc = e.anc) SELECT DISTINCT anc, desc FROM r"), "closure"
        )


def elided(reach: DataFrame, store: ViewStore) -> DataFrame:
    """Pairs without the root's: it reaches everything, and its row is the largest and the skew key of every join."""
    return reach.join(store.root().select(F.col("node_id").alias("anc")), "anc", "left_anti")


def build(store: ViewStore, levels: DataFrame, policy: str = "pairs") -> DataFrame | None:
    """M in one of its forms: pairs (all), elided (without the root's row), leaves (elided, and without pairs whose
    lower node is a text leaf; `leaf_ancestors` gives these back), none (no M; paths then search by frontiers)."""
    if policy == "none":
        return None
    root = store.root().select("node_id")
    if policy == "pairs":
        return closure_by_levels(store.edges, levels)
    edges = store.edges
    if policy == "leaves":
        texts = [t for t in store.view.types if store.view.dtd.is_text(t)]
        edges = edges.where(~F.col("ctype").isin(texts)) if texts else edges
    elif policy != "elided":
        raise ValueError(f"no such form of M: {policy}")
    return closure_by_levels(edges, levels, skip=root)


def leaf_ancestors(store: ViewStore, reach: DataFrame, leaves: DataFrame) -> DataFrame:
    """Ancestors of text leaves from an M without them: the parents and what is above these; the root is left out."""
    up = store.edges.select("pid", "cid").join(leaves.select(F.col("node_id").alias("cid")).distinct(), "cid").select(F.col("pid").alias("node_id"), F.col("cid").alias("desc"))
    up = up.join(store.root().select("node_id"), "node_id", "left_anti")
    above = up.join(reach.withColumnRenamed("desc", "node_id"), "node_id").select("anc", "desc")
    return up.select(F.col("node_id").alias("anc"), "desc").unionByName(above).distinct()


def bitmaps(reach: DataFrame, topo: DataFrame) -> DataFrame:
    """(anc, bucket, bits): descendants' positions as bitmaps of Spark's bucket size."""
    p = reach.join(topo.select(F.col("node_id").alias("desc"), "pos"), "desc")
    return p.groupBy("anc", F.expr("bitmap_bucket_number(pos + 1)").alias("bucket")).agg(F.expr("bitmap_construct_agg(bitmap_bit_position(pos + 1))").alias("bits"))


def ancestors(reach: DataFrame, ids: DataFrame, or_self: bool = False) -> DataFrame:
    out = reach.join(ids.select(F.col("node_id").alias("desc")), "desc").select(F.col("anc").alias("node_id"))
    return (out.unionByName(ids.select("node_id")) if or_self else out).distinct()


def descendants(reach: DataFrame, ids: DataFrame, or_self: bool = False) -> DataFrame:
    out = reach.join(ids.select(F.col("node_id").alias("anc")), "anc").select(F.col("desc").alias("node_id"))
    return (out.unionByName(ids.select("node_id")) if or_self else out).distinct()


def search(edges: DataFrame, ids: DataFrame, up: bool = False) -> DataFrame:
    """Nodes below (or above) ids, themselves included, by a frontier with a visited set: no M needed."""
    a, b = ("cid", "pid") if up else ("pid", "cid")
    seen = front = small(ids.select("node_id").distinct(), "bfs")
    while True:
        step = edges.select(F.col(a).alias("node_id"), b).join(front, "node_id").select(F.col(b).alias("node_id")).distinct()
        front = lean(step.join(seen, "node_id", "left_anti"), "bfs", front)
        if is_empty(front):
            return seen
        seen = seen.unionByName(front)


def aux_stats(store: ViewStore, reach: DataFrame) -> DataFrame:
    """Sizes: n, edges, M, and the share of n*n pairs that M holds, in millionths."""
    n, v, m = store.nodes.count(), store.edges.count(), reach.count()
    return store.spark.createDataFrame([(n, v, m, m * 1_000_000 // (n * n))], "n long, n_edges long, n_reach long, ppm long")


def estimate_pairs(spark: SparkSession, edges: DataFrame, levels: DataFrame, rsd: float = 0.05) -> int:
    """About how many pairs M would have, before it is built: distinct ancestors are counted by sketches, level by level."""
    top = levels.agg(F.max("height")).first()[0] or 0
    e = edges.select("pid", "cid").join(levels.withColumnRenamed("node_id", "cid"), "cid")
    sk = settle(levels.where(F.col("height") == top).select("node_id", F.lit(None).cast("binary").alias("s")), "hll")
    for h in range(top - 1, -1, -1):
        here = e.where(F.col("height") == h).join(sk.toDF("pid", "s"), "pid")
        own = here.groupBy("cid").agg(F.hll_sketch_agg("pid").alias("a"), F.hll_union_agg("s").alias("b"))
        sk = sk.unionByName(settle(own.select(F.col("cid").alias("node_id"), F.when(F.col("b").isNull(), F.col("a")).otherwise(F.hll_union("a", "b")).alias("s")), "hll"))
    return int(sk.where("s IS NOT NULL").agg(F.sum(F.hll_sketch_estimate("s"))).first()[0] or 0)
