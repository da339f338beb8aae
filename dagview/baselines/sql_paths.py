"""Baseline: a path as one recursive SQL text that Spark itself runs over the view's relations.

Spark's recursion knows UNION ALL only, so the closure lists every path and not every pair. Its bounds on rounds and
rows are lifted while the text is run.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dagview.baselines.xpath_sql import PathSql
from dagview.session import settle, unbounded_recursion
from dagview.store import ViewStore

CLOSURE = "R0(ut, uk, dt, dk) AS (SELECT pt, pk, ct, ck FROM {p}E UNION ALL SELECT r.ut, r.uk, e.ct, e.ck FROM R0 r JOIN {p}E e ON r.dt = e.pt AND r.dk = e.pk), R AS (SELECT DISTINCT * FROM R0)"


def sql_targets(store: ViewStore, path: str) -> DataFrame:
    """(etype, node_id) that the path selects, by its SQL alone."""
    pre = "dagview_sql_"
    store.edges.select(F.col("ptype").alias("pt"), F.col("pid").alias("pk"), F.col("ctype").alias("ct"), F.col("cid").alias("ck")).createOrReplaceTempView(f"{pre}E")
    store.nodes.select(F.col("etype").alias("t"), F.col("node_id").alias("k")).createOrReplaceTempView(f"{pre}N")
    texts = store.view.texts
    attrs = [f"SELECT etype AS t, node_id AS k, '{label}' AS label, CAST({c} AS string) AS v FROM {pre}nodes WHERE etype = '{t}'" for (t, label), c in texts.items()]
    store.nodes.createOrReplaceTempView(f"{pre}nodes")
    root = store.root().first()["node_id"]
    p = PathSql(path, {label for _, label in texts})
    relations = [f"E AS (SELECT * FROM {pre}E)", f"N AS (SELECT * FROM {pre}N)"] + ([f"A AS ({' UNION ALL '.join(attrs)})"] if attrs else [])
    body = p.text().replace("SELECT 'db' AS t, CAST(0 AS BIGINT) AS k", f"SELECT '{store.root_type}' AS t, {root if isinstance(root, int) else repr(root)} AS k")
    body = body.replace("SEMI JOIN", "LEFT SEMI JOIN").replace("ANTI JOIN", "LEFT ANTI JOIN")
    closure = f"{CLOSURE.format(p=pre)}, " if " R " in body or "R." in body else ""
    sql = f"WITH RECURSIVE {closure}{', '.join(relations)}, {body} SELECT DISTINCT t AS etype, k AS node_id FROM {p.ctx[-1]}"
    with unbounded_recursion(store.spark):
        return settle(store.spark.sql(sql), "sql")
