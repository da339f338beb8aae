"""Session helpers: the shared scratch folder, and tables that cut a loop's lineage."""

from __future__ import annotations

import re
import tempfile
import threading
import uuid
from collections.abc import Callable, Iterable
from contextlib import contextmanager

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_LOCAL: dict[str, str] = {}
_MADE = threading.local()


def local_session(app: str = "dagview", cores: int | str = "*") -> SparkSession:
    """A session for tests and small runs; on a cluster the caller brings its own."""
    return (
        SparkSession.builder.master(f"local[{cores}]").appName(app)
        .config("spark.sql.shuffle.partitions", "8").config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.driver.memory", "8g")
        .getOrCreate()
    )


def shared_dir(spark: SparkSession) -> str:
    """The folder named by spark.checkpoint.dir; where it is unset a temporary one, but in local mode only."""
    app = spark.sparkContext.applicationId
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        base = _LOCAL.setdefault(app, tempfile.mkdtemp(prefix="dagview-"))
    return f"{base.rstrip('/')}/{app}"


def settle(df: DataFrame, name: str = "t") -> DataFrame:
    """df as a table in the shared folder: no lineage behind it, nothing lost with an executor."""
    path = f"{shared_dir(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._settled = path
    if open_ := getattr(_MADE, "open", None):
        open_[-1].append(out)
    return out


def forget(*tables: DataFrame | None) -> None:
    """Delete tables made by settle() that no later plan reads; other frames are left alone."""
    for t in tables:
        if path := getattr(t, "_settled", None):
            jvm, conf = t.sparkSession._jvm, t.sparkSession._jsc.hadoopConfiguration()
            p = jvm.org.apache.hadoop.fs.Path(path)
            p.getFileSystem(conf).delete(p, True)
            t._settled = None


@contextmanager
def unbounded_recursion(spark: SparkSession):
    """Recursive SQL that is run inside may have any number of rounds and rows; Spark ends it at a hundred and a million."""
    names = ("spark.sql.cteRecursionLevelLimit", "spark.sql.cteRecursionRowLimit")
    before = [spark.conf.get(n) for n in names]
    for n in names:
        spark.conf.set(n, "-1")
    try:
        yield
    finally:
        for n, v in zip(names, before, strict=True):
            spark.conf.set(n, v)


@contextmanager
def scratch(*spared: Callable[[], Iterable[DataFrame | None]]):
    """Tables settled inside are deleted at the end, but for those that the callables name then."""
    if not hasattr(_MADE, "open"):
        _MADE.open = []
    _MADE.open.append([])
    try:
        yield
    finally:
        made = _MADE.open.pop()
        keep = {getattr(t, "_settled", None) for f in spared for t in f()}
        forget(*[t for t in made if t._settled not in keep])
        if _MADE.open:
            _MADE.open[-1].extend(t for t in made if t._settled)


#: A result of at most so many rows is kept in the plan itself instead of a table.
FEW = 20_000


def small(df: DataFrame, name: str = "t", most: int | None = None) -> DataFrame:
    """df computed once: as literal rows of later plans if it has at most `most` (FEW) rows, else as a settled table.

    Spark knows the size of both, so that joins with few rows need no shuffle. `_rows` is the number of rows, if few.
    """
    most = FEW if most is None else most
    got = df.limit(most + 1).toArrow()
    if got.num_rows > most:
        out = settle(df, name)
        out._rows = None
        return out
    return literal(df, got)


def literal(like: DataFrame, got: pa.Table) -> DataFrame:
    """Rows that the driver has as a frame with the columns of another."""
    out = like.sparkSession.createDataFrame(got, like.schema)
    out._rows, out._table = got.num_rows, got
    return out


def split(df: DataFrame, flag: str) -> tuple[DataFrame, DataFrame]:
    """(rows where a Boolean column holds, the others), both without it; no job for rows that the driver has."""
    if (got := getattr(df, "_table", None)) is None:
        return tuple(df.where(c).drop(flag) for c in (F.col(flag), ~F.col(flag)))
    like = df.drop(flag)
    return tuple(literal(like, got.filter(m).drop_columns([flag])) for m in (got.column(flag), pc.invert(got.column(flag))))


def values(df: DataFrame, col: str) -> set:
    """The distinct values of a column that has few."""
    if (got := getattr(df, "_table", None)) is not None:
        return set(got.column(col).to_pylist())
    return {r[0] for r in df.select(col).distinct().collect()}


def lean(df: DataFrame, name: str, *before: DataFrame) -> DataFrame:
    """small() where what df is made of was small, else settle(): a round of a loop costs a job less while rounds are
    small, and large rounds aren't computed twice but where they grow large for the first time."""
    if all(getattr(b, "_rows", None) is not None for b in before):
        return small(df, name)
    out = settle(df, name)
    n = out.limit(FEW + 1).count()
    out._rows = n if n <= FEW else None
    return out


def size_of(df: DataFrame) -> int:
    """The number of rows; no job for what small() has counted."""
    n = getattr(df, "_rows", None)
    return df.count() if n is None else n


def dealt(df: DataFrame, key: str) -> DataFrame:
    """df for costly work on its rows: dealt anew by a key where fewer of its partitions have rows than there are cores,
    since a file of one row group, however large, is read by one task."""
    cores = df.sparkSession.sparkContext.defaultParallelism
    held = df.select(F.spark_partition_id().alias("p")).distinct().limit(cores).count()
    return df if held >= cores else df.repartition(4 * cores, key)


def is_empty(df: DataFrame) -> bool:
    n = getattr(df, "_rows", None)
    return df.limit(1).count() == 0 if n is None else n == 0


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
