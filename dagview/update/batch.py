"""Many deletions at once: paths that differ in their constants only share one evaluation."""

from __future__ import annotations

from functools import reduce

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dagview.session import small
from dagview.store import EDGE, ViewStore
from dagview.update.plan import Rejected
from dagview.xpath.evaluate import evaluate, types_after
from dagview.xpath.parser import Desc, Has, Label, Self, Step


def shape(steps: tuple[Step, ...]) -> tuple[tuple, tuple[str, ...]]:
    """The path with the constants of `label = 'text'` filters taken out, and these constants."""
    form, texts = [], []
    for s in steps:
        if isinstance(s, Self) and isinstance(s.test, Has) and s.test.text is not None and len(s.test.steps) == 1 and isinstance(s.test.steps[0], Label):
            form.append(("value", s.test.steps[0].name))
            texts.append(s.test.text)
        else:
            form.append(s)
    return tuple(form), tuple(texts)


def family_edges(store: ViewStore, paths: list[tuple[Step, ...]], reach: DataFrame | None) -> DataFrame:
    """(update_id, ptype, pid, ctype, cid, op) of all paths; families of two or more are evaluated together."""
    families: dict[tuple, list[tuple[int, tuple[str, ...]]]] = {}
    for i, p in enumerate(paths):
        form, texts = shape(p)
        families.setdefault(form, []).append((i, texts))
    parts = []
    for form, members in families.items():
        if len(members) > 1 and reach is not None and _shared(store, form):
            parts.append(_together(store, form, members, reach))
        else:
            parts += [evaluate(store, paths[i], reach).ep.select(F.lit(i).alias("update_id"), *EDGE) for i, _ in members]
    return reduce(DataFrame.unionByName, parts).withColumn("op", F.lit("delete"))


def _shared(store: ViewStore, form: tuple) -> bool:
    """Steps that can be carried with update numbers: labels, `//`, value filters on text columns; the last step enters by a label."""
    texts = {label for _, label in store.view.texts}
    plain = [s for s in form if not (isinstance(s, tuple) and s[1] in texts)]
    valued = len(plain) < len(form)
    while form and isinstance(form[-1], tuple):
        form = form[:-1]
    return valued and all(isinstance(s, Label | Desc) for s in plain) and bool(form) and isinstance(form[-1], Label)


def _together(store: ViewStore, form: tuple, members: list, reach: DataFrame) -> DataFrame:
    """Contexts (update_id, node_id) of a family, narrowed by each member's own constants as soon as they stand.

    Before the first value filter all members have the same context, which is evaluated once without numbers.
    """
    spark, view = store.spark, store.view
    first = next(i for i, s in enumerate(form) if isinstance(s, tuple))
    head = evaluate(store, form[:first], reach)
    ctx: DataFrame | None = None
    entered: DataFrame | None = None
    place = 0
    all_types = {view.dtd.root}
    for s in form[:first]:
        all_types = types_after(store, (s,), all_types)[-1]
    for i in range(first, len(form)):
        s = form[i]
        if isinstance(s, tuple):
            label = s[1]
            cols = [(t, c) for (t, x), c in view.texts.items() if x == label and t in all_types]
            if not cols:
                raise Rejected("the document type has no such path")
            want = spark.createDataFrame(pa.table({"update_id": pa.array([m for m, _ in members], pa.int32()), "text": pa.array([x[place] for _, x in members])}))
            hits = reduce(DataFrame.unionByName, [store.nodes.where(F.col("etype") == t).select("etype", "node_id", F.col(c).cast("string").alias("text")) for t, c in cols])
            hits = hits.join(F.broadcast(want), "text").select("update_id", "etype", "node_id")
            if ctx is None:
                ctx = small(head.among(hits, "node", first), "ctx")
            else:
                ctx = small(ctx.join(hits, ["update_id", "etype", "node_id"], "left_semi"), "ctx")
            place += 1
        elif isinstance(s, Desc):
            down = ctx.join(reach.withColumnRenamed("anc", "node_id"), "node_id").select("update_id", F.col("desc").alias("node_id"))
            ids = down.unionByName(ctx.select("update_id", "node_id")).distinct()
            ctx = small(ids.join(store.nodes.select("etype", "node_id"), "node_id").select("update_id", "etype", "node_id"), "ctx")
            all_types = types_after(store, (s,), all_types)[-1]
        else:
            e = store.edge(child=s.name).join(ctx.select("update_id", F.col("node_id").alias("pid")), "pid").select("update_id", *EDGE)
            entered = small(e.distinct(), "ep")
            ctx = entered.select("update_id", F.col("ctype").alias("etype"), F.col("cid").alias("node_id")).distinct()
            all_types = types_after(store, (s,), all_types)[-1]
    if entered is None:
        # The family's last label stands before its first filter.
        e = head.among(store.edge(child=form[first - 1].name), "p", first - 1)
        return e.join(ctx.select("update_id", F.col("node_id").alias("cid")), "cid").select("update_id", *EDGE).distinct()
    return entered.join(ctx.select("update_id", F.col("node_id").alias("cid")), ["update_id", "cid"]).select("update_id", *EDGE).distinct()
