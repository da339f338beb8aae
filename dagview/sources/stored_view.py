"""format("dagview"): a saved view read as one table of edges; and files that views are made from."""

from __future__ import annotations

import re
from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from dagview.session import dealt


class _Part(InputPartition):
    def __init__(self, file: str):
        self.file = file


class StoredView(DataSource):
    """Options: path, a saved store in any file system that Arrow opens (a plain path, file://, hdfs://, s3://, gs://).

    Spark's own file systems serve the same tables through ViewStore.load; this source is for SQL users who want the
    edges of the version that is current when they ask, under one name.
    """

    @classmethod
    def name(cls) -> str:
        return "dagview"

    def schema(self) -> str:
        return "ptype string, pid bigint, ctype string, cid bigint"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options["path"])


class _Reader(DataSourceReader):
    def __init__(self, path: str):
        self.path = re.sub(r"^file:/+", "/", path)

    def partitions(self) -> list[InputPartition]:
        import pyarrow.parquet as pq

        system, root = fs.FileSystem.from_uri(self.path) if "://" in self.path else (fs.LocalFileSystem(), self.path)
        found = lambda p: sorted(f.path for f in system.get_file_info(fs.FileSelector(p, recursive=True)) if f.path.endswith(".parquet"))
        rows = [r for f in found(f"{root}/current") for r in pq.read_table(f, filesystem=system).select(["seq", "version"]).to_pylist()]
        version = max(rows, key=lambda r: r["seq"])["version"]
        return [_Part(f) for f in found(f"{root}/{version}/edges")]

    def read(self, partition: _Part) -> Iterator[pa.RecordBatch]:
        import pyarrow.parquet as pq

        system = fs.FileSystem.from_uri(self.path)[0] if "://" in self.path else fs.LocalFileSystem()
        keys = dict(p.split("=", 1) for p in partition.file.split("/") if "=" in p)
        with system.open_input_file(partition.file) as f:
            for b in pq.ParquetFile(f).iter_batches(columns=["pid", "cid"]):
                names = [pa.array([keys[c]] * b.num_rows, pa.string()) for c in ("ptype", "ctype")]
                yield pa.RecordBatch.from_arrays([names[0], b.column("pid"), names[1], b.column("cid")], ["ptype", "pid", "ctype", "cid"])


def register(spark: SparkSession) -> None:
    spark.dataSource.register(StoredView)


def dom_nodes(pages: DataFrame) -> DataFrame:
    """(page_id, node, parent, tag, text): elements of tolerant HTML, numbered in document order; a tree a page."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from html.parser import HTMLParser

        void = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "source", "track", "wbr"}

        class P(HTMLParser):
            def __init__(self):
                super().__init__(convert_charrefs=True)
                self.rows, self.open = [], []

            def handle_starttag(self, tag, attrs):
                self.rows.append([len(self.rows), self.open[-1] if self.open else None, tag, ""])
                if tag not in void:
                    self.open.append(len(self.rows) - 1)

            def handle_endtag(self, tag):
                for i in range(len(self.open) - 1, -1, -1):
                    if self.rows[self.open[i]][2] == tag:
                        del self.open[i:]
                        return

            def handle_data(self, data):
                if self.open and data.strip():
                    self.rows[self.open[-1]][3] += data

        for pdf in batches:
            out = []
            for page, html in zip(pdf["page_id"], pdf["html"], strict=True):
                p = P()
                p.feed(html or "")
                out += [(page, *r) for r in p.rows]
            yield pd.DataFrame(out, columns=["page_id", "node", "parent", "tag", "text"]).astype({"page_id": "int64", "node": "int64", "parent": "Int64"})

    return dealt(pages.select("page_id", "html"), "page_id").mapInPandas(run, "page_id bigint, node bigint, parent bigint, tag string, text string")


def write_changes(dr: DataFrame, path: str, op: str) -> None:
    """Base changes as rows (op, tbl, key), one folder a table."""
    dr.select(F.lit(op).alias("op"), "tbl", "key").write.mode("append").partitionBy("tbl").json(path)


def read_changes(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema("op string, key string, tbl string").json(path).select("op", "tbl", "key")


def read_records(spark: SparkSession, path: str, fmt: str, schema: str, row_tag: str = "row") -> DataFrame:
    """A base relation from CSV (with a header), JSON lines, XML or Parquet; rows that don't fit the schema are an error."""
    reader = spark.read.schema(schema)
    if fmt == "parquet":
        return reader.parquet(path)
    if fmt not in ("csv", "json", "xml"):
        raise ValueError(f"no such format: {fmt}")
    reader = reader.option("mode", "FAILFAST")
    if fmt == "csv":
        reader = reader.option("header", "true").option("multiLine", "true").option("escape", '"')
    if fmt == "xml":
        reader = reader.option("rowTag", row_tag)
    return reader.format(fmt).load(path)


def write_records(df: DataFrame, path: str, fmt: str, row_tag: str = "row") -> None:
    writer = df.write.format(fmt)
    if fmt == "csv":
        writer = writer.option("header", "true").option("escape", '"')
    if fmt == "xml":
        writer = writer.option("rowTag", row_tag)
    writer.save(path)
