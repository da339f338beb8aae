"""Helpers shared by the training-data operators: input shaping, scratch tables, label samples, components."""

from __future__ import annotations

import ctypes
import gc
import os
import re
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

_LOCAL: dict[str, str] = {}


def shared_dir(spark: SparkSession) -> str:
    """The folder named by spark.checkpoint.dir; where it is unset a temporary one, but in local mode only."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        app = spark.sparkContext.applicationId
        base = _LOCAL.setdefault(app, tempfile.mkdtemp(prefix="dagview-"))
    return f"{base.rstrip('/')}/{spark.sparkContext.applicationId}"


def scratch_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def materialize(df: DataFrame, name: str) -> DataFrame:
    """Write df as a table in the shared folder and read it back: lineage ends there and lost executors lose nothing."""
    path = scratch_path(df.sparkSession, name)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._scratch = path
    return out


def drop_scratch(df: DataFrame) -> None:
    """Delete a table made by materialize() that no later plan reads."""
    if path := getattr(df, "_scratch", None):
        jvm = df.sparkSession._jvm
        p = jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(p, True)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def map_texts(
    df: DataFrame, fn: Callable[[pa.RecordBatch], pa.RecordBatch | None], schema: str
) -> DataFrame:
    """df.mapInArrow with fn called on slices of bounded bytes, so that very long texts never pile up in a worker."""
    from pyspark.sql.types import StructType

    if not isinstance(schema, str):
        assert isinstance(schema, StructType)

    owner = fn.__module__.rpartition(".")[2]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        claim(owner)
        for batch in batches:
            for piece in slices(batch):
                out = fn(piece)
                if out is not None and out.num_rows:
                    yield out
        trim()

    return df.mapInArrow(run, schema)


def slices(batch: pa.RecordBatch, max_rows: int = 2048, max_bytes: int = 3 << 20) -> Iterator[pa.RecordBatch]:
    """Cuts of a batch of at most max_rows rows and, where one row is not longer itself, about max_bytes bytes."""
    n = batch.num_rows
    if n == 0:
        return
    step = max(1, min(max_rows, n * max_bytes // max(1, batch.nbytes)))
    for at in range(0, n, step):
        yield batch.slice(at, step)


def column_bytes(batch: pa.RecordBatch, name: str) -> list[bytes]:
    """The UTF-8 bytes of a string column; null counts as empty."""
    col = batch.column(name)
    if not pa.types.is_binary(col.type) and not pa.types.is_large_binary(col.type):
        col = col.cast(pa.large_binary() if pa.types.is_large_string(col.type) else pa.binary())
    return [b or b"" for b in col.to_pylist()]


def column_texts(batch: pa.RecordBatch, name: str = "text") -> list[str]:
    return [t or "" for t in batch.column(name).to_pylist()]


def fold(doc_id: Column | str, modulus: int) -> Column:
    """crc32 of the decimal text of an id, modulo a number of folds."""
    c = F.col(doc_id) if isinstance(doc_id, str) else doc_id
    return F.crc32(c.cast("string").cast("binary")) % modulus


def hash_sample(df: DataFrame, key: str, n: int) -> DataFrame:
    """A reproducible sample of at most n rows (a stated bound for fitting models): the n smallest hashes of key."""
    return df.orderBy(F.xxhash64(F.col(key).cast("string"), F.lit("fit")), F.col(key)).limit(n)


def with_row_key(docs: DataFrame, id_col: str = "doc_id") -> tuple[DataFrame, str]:
    """(docs, name of a column that tells every row from all others).

    That is the id itself where each row has one of its own. Where ids are missing or repeated, docs are written once
    with a numbering that then stays as it is, whichever executors are lost; its name is one that docs don't have.
    """
    odd = docs.groupBy(id_col).agg(F.count("*").alias("n")).where(F.col(id_col).isNull() | (F.col("n") > 1))
    if dict(docs.dtypes)[id_col] == "bigint" and not odd.limit(1).count():
        return docs, id_col
    name = "row_key"
    while name in docs.columns:
        name += "_"
    return materialize(docs.withColumn(name, F.monotonically_increasing_id()), "keyed"), name


#: A key that holds more than this part of all rows, and more than LEAST_HOT of them, is joined by broadcast.
HOT_PART, LEAST_HOT = 1000, 1000


def lookup(rows: DataFrame, key: str, found: DataFrame, n: str, total: int, how: str = "inner") -> DataFrame:
    """rows joined on key with found, which has each key once; n is a column of found: how many rows have that key.

    The few keys with more than total / HOT_PART rows (fewer than HOT_PART keys, whatever the input) are broadcast to
    where their rows lie, so that no task gets all rows of a frequent key; the others are shuffled. n is dropped.
    """
    hot = F.col(n) > max(LEAST_HOT, total // HOT_PART)
    few = found.where(hot)
    if is_empty(few):
        return rows.join(found.drop(n), key, how)
    keys = F.broadcast(few.select(key))
    cold = rows.join(keys, key, "left_anti").join(found.where(~hot).drop(n), key, how)
    return rows.join(F.broadcast(few.drop(n)), key).unionByName(cold)


def is_empty(df: DataFrame) -> bool:
    return df.limit(1).count() == 0


def components(edges: DataFrame) -> DataFrame:
    """Connected components of (a, b) id pairs -> (id, component), component being the smallest id reachable.

    Contraction: each node is merged into the least of itself and its neighbours, and the edges are drawn anew between
    what is left, until none is. Least is by id in the first two rounds, which settles stars about their smallest
    member, then by a hash that changes with the round: at least a quarter of the nodes is expected to go in each such
    round whatever the graph, so rounds grow with the logarithm of its size. The merges are then followed backwards.
    Tables shrink from round to round, all are written ones, none is collected, and hubs are looked up by broadcast.
    Empty edges give no rows; repeated pairs and self-pairs change nothing; nulls are dropped.
    """
    e = edges.select(F.least("a", "b").cast("long").alias("a"), F.greatest("a", "b").cast("long").alias("b")).dropna()
    e = materialize(e.where("a <> b").distinct(), "cc-edges")
    merges: list[DataFrame] = []
    while total := e.count():
        rank = lambda c, k=len(merges): F.struct((F.lit(0) if k < 2 else F.xxhash64(c, F.lit(k))).alias("h"), F.col(c).alias("x"))
        both = e.unionByName(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
        near = both.groupBy("a").agg(F.min(rank("b")).alias("m"), F.count("*").alias("n"))
        merged = materialize(near.select("a", F.least("m", rank("a"))["x"].alias("to"), "n"), "cc-merge")
        left = lookup(e, "a", merged, "n", total).select(F.col("to").alias("x"), "b")
        ends = lookup(left, "b", merged.select(F.col("a").alias("b"), "to", "n"), "n", total).select("x", F.col("to").alias("y"))
        fewer = materialize(ends.where("x <> y").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct(), "cc-edges")
        drop_scratch(e)
        merges.append(merged)
        e = fewer
    if not merges:
        return e.select(F.col("a").alias("id"), F.col("b").alias("component"))
    drop_scratch(e)
    end = merges.pop().select(F.col("a").alias("id"), "to")
    while merges:
        step = merges.pop()
        sizes = step.groupBy("to").agg(F.count("*").alias("n"))
        onward = end.select(F.col("id").alias("to"), F.col("to").alias("end")).join(sizes, "to")
        end = lookup(step.select(F.col("a").alias("id"), "to"), "to", onward, "n", step.count(), "left").select("id", F.coalesce("end", "to").alias("to"))
        end = materialize(end, "cc-end")
    least = materialize(end.groupBy("to").agg(F.min("id").alias("component"), F.count("*").alias("n")), "cc-least")
    return materialize(lookup(end, "to", least, "n", end.count()).select("id", "component"), "cc")


_CACHES: dict[str, Callable[[], None] | None] = {}


def claim(name: str, clear: Callable[[], None] | None = None) -> None:
    """Caches of Python workers outlive a stage; the operator (module) that works now empties those of the others."""
    if name not in _CACHES:
        held = bool(_CACHES)
        for drop in _CACHES.values():
            if drop:
                drop()
        _CACHES.clear()
        _CACHES[name] = None
        if held:
            give_back()
    if clear:
        _CACHES[name] = clear


def give_back() -> None:
    """Hand freed memory back to the system; without this a worker keeps the peaks of all operators it has run."""
    gc.collect()
    trim()


def trim() -> None:
    """The same for what is free already; Arrow's own pool keeps its peaks, so workers use the C library's."""
    pa.default_memory_pool().release_unused()
    if pa.default_memory_pool().backend_name != "system":
        pa.set_memory_pool(pa.system_memory_pool())
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):
        pass  # another C library, which has no such call


def env_path(name: str) -> str:
    """A public tokenizer's file by name; the caller may pass a full path instead."""
    if os.path.sep in name:
        return name
    from dagview import _tokenizer_assets

    return _tokenizer_assets.path(name)
