"""Streams of updates: events become deletions and insertions, taken in micro-batches of one kind."""

from __future__ import annotations

import json
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from dagview.session import shared_dir


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """events as a stream with a proper timestamp and a watermark of one hour."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    raw = spark.readStream.schema(schema).option("pathGlobFilter", "events*.parquet").parquet(sf_dir)
    return raw.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "1 hour")


def as_updates(events: DataFrame) -> DataFrame:
    """signup inserts, error deletes; the rest are reads and fall away."""
    kind = F.when(F.col("event_type") == "signup", "insert").when(F.col("event_type") == "error", "delete")
    return events.withColumn("kind", kind).where("kind IS NOT NULL").select("event_id", "ts", "user_id", "kind")


def windowed(events: DataFrame, length: str, step: str | None = None) -> DataFrame:
    w = F.window("ts", length, step) if step else F.window("ts", length)
    return events.groupBy(w, "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str) -> DataFrame:
    return events.groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n")).select(F.col("session_window.start").alias("start"), "user_id", "n")


def drain(stream: DataFrame, name: str, mode: str = "complete") -> DataFrame:
    """Run a stream over what there is, to its end, and return the result table: the last batch's rows in complete mode,
    else the rows of all batches. Batches are tables in the shared folder, so no result has to fit the driver."""
    spark = stream.sparkSession
    path = f"{shared_dir(spark)}/st-{name}"
    batches: list[str] = []

    def one(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/{number}")
        batches.append(f"{path}/{number}")

    q = stream.writeStream.outputMode(mode).queryName(name).foreachBatch(one).option("checkpointLocation", f"{shared_dir(spark)}/cp-{name}").trigger(availableNow=True).start()
    q.awaitTermination()
    if not batches:
        return spark.createDataFrame([], stream.schema)
    return spark.read.schema(stream.schema).parquet(*(batches[-1:] if mode == "complete" else dict.fromkeys(batches)))


def run_batches(stream: DataFrame, handle: Callable[[str, DataFrame, int], None], name: str) -> None:
    """Each micro-batch split by kind, deletions first: handle(kind, rows, batch number)."""

    def one(batch: DataFrame, number: int) -> None:
        for kind in ("delete", "insert"):
            rows = batch.where(F.col("kind") == kind)
            if rows.limit(1).count():
                handle(kind, rows, number)

    path = f"{shared_dir(stream.sparkSession)}/cp-{name}"
    stream.writeStream.foreachBatch(one).option("checkpointLocation", path).trigger(availableNow=True).start().awaitTermination()


@dataclass
class StreamReport:
    """What a stream of updates did to an engine; late: rows behind the watermark, which de-duplication drops."""

    batches: int = 0
    applied: int = 0
    rejected: int = 0
    nothing: int = 0
    rows: int = 0
    late: int = 0
    reasons: list[str] = field(default_factory=list)


def last_by_target(rows: DataFrame, target: str = "user_id") -> DataFrame:
    """The last update of each target in a micro-batch: earlier ones of the same target have no effect left."""
    return rows.groupBy(target).agg(F.max_by("kind", F.struct("ts", "event_id")).alias("kind"))


def run_engine(
    stream: DataFrame, engine, to_delete: Callable[[list], list[str]], to_insert: Callable[[list], list], name: str, target: str = "user_id", key: str = "event_id"
) -> StreamReport:
    """Drive an engine by a stream: each micro-batch, without repeated events, is one group of deletions and one of insertions.

    to_delete and to_insert make updates of the targets of a micro-batch, which its trigger bounds; a group is applied
    or refused as a whole. Events behind the watermark are dropped by the de-duplication and counted as late.
    """
    report = StreamReport()

    def note(rep) -> None:
        setattr(report, rep.status, getattr(report, rep.status) + 1)
        if rep.reason:
            report.reasons.append(rep.reason)

    def one(batch: DataFrame, number: int) -> None:
        report.batches += 1
        rows = last_by_target(batch, target).collect()
        report.rows += len(rows)
        gone, come = ([r[target] for r in rows if r["kind"] == k] for k in ("delete", "insert"))
        if gone and (updates := to_delete(sorted(gone))):
            note(engine.delete_group(updates))
        if come and (updates := to_insert(sorted(come))):
            note(engine.insert_group(updates))

    path = f"{shared_dir(stream.sparkSession)}/cp-{name}"
    q = stream.dropDuplicatesWithinWatermark([key]).writeStream.foreachBatch(one).option("checkpointLocation", path).trigger(availableNow=True).start()
    q.awaitTermination()
    report.late = sum(int(s.get("numRowsDroppedByWatermark", 0)) for p in q.recentProgress for s in (p if isinstance(p, dict) else json.loads(p.json)).get("stateOperators", []))
    return report


def latest_state(stream: DataFrame, target: str = "user_id") -> DataFrame:
    """(target, kind, n) of every target's last operation and how many it has had, kept in the state store across batches."""

    def step(key: tuple, pdfs: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        at, event, kind, n = state.get if state.exists else (pd.Timestamp(0), -1, "", 0)
        for pdf in pdfs:
            n += len(pdf)
            row = pdf.sort_values(["ts", "event_id"]).iloc[-1]
            if (row["ts"], row["event_id"]) > (pd.Timestamp(at), event):
                at, event, kind = row["ts"], int(row["event_id"]), row["kind"]
        state.update((pd.Timestamp(at).to_pydatetime(), event, kind, n))
        yield pd.DataFrame({target: [key[0]], "kind": [kind], "n": [n]})

    kind = dict(stream.dtypes)[target]
    grouped = stream.select(target, "ts", "event_id", "kind").groupBy(target)
    return grouped.applyInPandasWithState(step, f"{target} {kind}, kind string, n long", "at timestamp, event long, kind string, n long", "update", GroupStateTimeout.NoTimeout)
