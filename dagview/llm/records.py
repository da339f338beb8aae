"""Token ids as length-delimited binary records with a separate offset index.

A shard is a run of frames, each `length u64 | masked crc32(length) u32 | payload | masked crc32(payload) u32 | 0x0A`
(little-endian), the payload being `doc_id i64 | id width u8 | ids`; a set top bit of the width says that there is no doc_id. Spark's own text sink writes the frames as raw
bytes, one frame a row, so any file system Spark knows serves, with Spark's commit protocol behind it; the sink's line
end is the frame's closing byte. Shards ascend by doc_id. The index is Parquet: doc_id, shard, offset, length, ...
"""

from __future__ import annotations

import gc
import os
import re
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from dagview.llm.bpe import byte_chars
from dagview.llm._common import claim, column_texts, env_path, map_texts, scratch_path, table

MASK = 0xA282EAD8
NO_ID = 0x80
HEAD, CRC, PAYLOAD = struct.Struct("<Q"), struct.Struct("<I"), struct.Struct("<qB")
#: In a text of only these characters white space means blank, tab, carriage return and line feed, to every library.
UNUSUAL = re.compile("[^\t\n\r\x20-\x7e\xa1-ɏ]")
#: The library's own splitting pattern, for texts of those characters.
PIECES = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+")
SPELLING = {b: c for b, c in byte_chars().items() if chr(b) != c}
CHUNKS = re.compile(r" ?[^ \t\n\r]+|[ \t\n\r]+(?![^ \t\n\r])|[ \t\n\r]+")


def masked(data: bytes) -> int:
    """A crc rotated by 15 bits and shifted by a constant, so that a crc over data that holds crcs stays useful."""
    c = zlib.crc32(data)
    return (((c >> 15) | (c << 17)) + MASK) & 0xFFFFFFFF


def frame(doc_id: int | None, ids: bytes, width: int) -> bytes:
    body = (PAYLOAD.pack(0, width | NO_ID) if doc_id is None else PAYLOAD.pack(doc_id, width)) + ids
    head = HEAD.pack(len(body))
    return b"".join((head, CRC.pack(masked(head)), body, CRC.pack(masked(body))))


def frames(data: bytes, at: int = 0, end: int | None = None) -> Iterator[tuple[int, int, int | None, np.ndarray]]:
    """(offset, length with framing, doc_id, ids) of every frame; a broken length, checksum or closing byte is an error."""
    end = len(data) if end is None else end
    while at < end:
        head = data[at : at + 8]
        if len(head) < 8 or CRC.unpack_from(data, at + 8)[0] != masked(head):
            raise ValueError(f"broken length at byte {at}")
        n = HEAD.unpack(head)[0]
        body = data[at + 12 : at + 12 + n]
        if len(body) < n or CRC.unpack_from(data, at + 12 + n)[0] != masked(body) or data[at + 16 + n : at + 17 + n] != b"\n":
            raise ValueError(f"broken record at byte {at}")
        doc_id, width = PAYLOAD.unpack_from(body)
        yield at, n + 17, None if width & NO_ID else doc_id, np.frombuffer(body, f"<u{width & ~NO_ID}", offset=PAYLOAD.size)
        at += n + 17


class ChunkIds(dict):
    """chunk -> its ids as bytes, made by the library's merges on first use and kept within a bounded room."""

    def __init__(self, model, code: str):
        super().__init__()
        self.tokenize, self.code = model.tokenize, code
        self.points = {p: self.pack([t.id for t in model.tokenize(p)]) for p in ",."}

    def pack(self, ids: list[int]) -> bytes:
        return struct.pack(f"<{len(ids)}{self.code}", *ids)

    def __missing__(self, chunk: str) -> bytes:
        if chunk[0] == " " and chunk.isascii():
            # A blank and letters are one piece, and a comma or full stop after them another.
            point = self.points.get(chunk[-1])
            word = chunk[1:] if point is None else chunk[1:-1]
            if word.isalpha():
                if point is None:
                    out = self[chunk] = self.pack([t.id for t in self.tokenize("\u0120" + word)])
                else:
                    out = self[chunk] = self[" " + word] + point
                return out
        ids = [t.id for p in PIECES.findall(chunk) for t in self.tokenize(p.encode().decode("latin-1").translate(SPELLING))]
        out = self[chunk] = self.pack(ids)
        return out


class ChunkEncoder:
    """The tokenizers library over distinct chunks: merges never cross them, so a bounded cache keeps each one's ids."""

    def __init__(self, name: str, width: int, room: int = 600_000, lasting: int = 9):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        import tokenizers

        # Nothing here makes cycles, and collections would walk the cache again and again.
        gc.disable()
        self.lib = tokenizers.Tokenizer.from_file(env_path(name))
        self.lib.no_truncation()
        self.lib.no_padding()
        self.special = [t.content for t in self.lib.get_added_tokens_decoder().values()]
        self.room, self.lasting, self.width = room, lasting, width
        self.ids = ChunkIds(self.lib.model, "H" if width == 2 else "I")

    def whole(self, text: str) -> bytes:
        return np.array(self.lib.encode(text, add_special_tokens=False).ids, f"<u{self.width}").tobytes()

    def make_room(self) -> None:
        """Short chunks come again most; long ones go first."""
        if len(self.ids) > self.room:
            for limit in (self.lasting, self.lasting // 2):
                if len(self.ids) > self.room // 2:
                    for c in [c for c in self.ids if len(c) > limit]:
                        del self.ids[c]

    def encode(self, texts: list[str]) -> list[bytes]:
        """Ids of each text as the library gives them for the whole text, as bytes."""
        get, out = self.ids.__getitem__, []
        for t in texts:
            if UNUSUAL.search(t) or any(s in t for s in self.special):
                out.append(self.whole(t))
            else:
                self.make_room()
                out.append(b"".join(map(get, CHUNKS.findall(t))))
        return out


_ENCODERS: dict[tuple[str, int], ChunkEncoder] = {}


def encoder(name: str, width: int) -> ChunkEncoder:
    claim("records", _ENCODERS.clear)
    if (name, width) not in _ENCODERS:
        _ENCODERS[name, width] = ChunkEncoder(name, width)
    return _ENCODERS[name, width]


def encoded_frames(docs: DataFrame, vocab: str, end_id: int = 0, width: int = 2) -> DataFrame:
    """(frame) per document, in the order of the rows; width 2 serves vocabularies of up to 65,536 ids, else 4."""
    end = end_id.to_bytes(width, "little")

    def fn(batch: pa.RecordBatch) -> pa.RecordBatch:
        ids = encoder(vocab, width).encode(column_texts(batch))
        out = [frame(d, i + end, width) for d, i in zip(batch.column("doc_id").to_pylist(), ids, strict=True)]
        return pa.RecordBatch.from_arrays([pa.array(out, pa.binary())], ["frame"])

    return map_texts(docs.select("doc_id", "text"), fn, "frame binary")


def write_records(docs: DataFrame, path: str, vocab: str = "byte_bpe_50k.json", end_id: int = 0, shard_bytes: int = 16 << 20) -> None:
    """Write all documents, ascending by doc_id, as shards of about shard_bytes bytes of text each.

    Texts are dealt by ranges of doc_id and sorted inside them, before they are encoded, so ids are made once only.
    Null texts are empty (their record holds the end id alone); rows without a doc_id come first and are marked so;
    equal doc_ids, and rows without one, are dealt and stand in the order of a hash of their texts; an empty table
    leaves no record. Extra columns are ignored.
    """
    size = text_bytes(docs)
    shards = max(1, -(-size // shard_bytes))
    width = 2 if _vocab_size(vocab) <= 1 << 16 else 4
    ready = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.xxhash64("text").alias("h"))
    ordered = ready.repartitionByRange(shards, "doc_id", "h").sortWithinPartitions("doc_id", "h", "text")
    encoded_frames(ordered, vocab, end_id, width).select(F.col("frame").cast("string").alias("value")).write.option("compression", "none").text(path)


def text_bytes(docs: DataFrame) -> int:
    """About how many bytes of text there are: from the sizes of the files where Spark knows them, else by a scan."""
    known = docs._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()
    # Plans whose size Spark doesn't know carry a share of its default, some exabytes.
    if (known := int(str(known))) < 1 << 50:
        return 2 * known
    return docs.agg(F.sum(F.octet_length("text")).alias("b")).first()["b"] or 0


def _vocab_size(vocab: str) -> int:
    import tokenizers

    return tokenizers.Tokenizer.from_file(env_path(vocab)).get_vocab_size(with_added_tokens=True)


def shard_files(spark: SparkSession, path: str) -> DataFrame:
    """(shard, content) of each shard file; shards are numbered in the order of doc_id."""
    files = spark.read.format("binaryFile").option("pathGlobFilter", "part-*").load(path)
    return files.where("length > 0").select(F.regexp_extract("path", r"part-(\d+)", 1).cast("int").alias("shard"), "content")


def scan_index(spark: SparkSession, path: str) -> DataFrame:
    """Read the files back, check every frame, and give its place: what the offset index holds.

    shard, offset, length, doc_id, n_tokens, before (ids ahead of it in its shard), ids_crc32.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for shard, data in zip(batch.column("shard").to_pylist(), batch.column("content"), strict=True):
                rows, before = [], 0
                for at, length, doc_id, ids in frames(data.as_py()):
                    rows.append((shard, at, length, doc_id, len(ids), before, zlib.crc32(ids.astype("<u4").tobytes())))
                    before += len(ids)
                cols = list(zip(*rows, strict=True)) or [[]] * 7
                yield pa.RecordBatch.from_arrays(
                    [pa.array(c, t) for c, t in zip(cols, (pa.int32(), *[pa.int64()] * 6), strict=True)],
                    ["shard", "offset", "length", "doc_id", "n_tokens", "before", "ids_crc32"],
                )

    return shard_files(spark, path).mapInArrow(run, "shard int, offset long, length long, doc_id long, n_tokens long, before long, ids_crc32 long")


def shard_starts(index: DataFrame, block: int = 1024) -> DataFrame:
    """(shard, base): ids in all earlier shards, by running sums over blocks of shards and then over the blocks."""
    per = index.groupBy("shard").agg(F.sum("n_tokens").alias("n")).withColumn("blk", F.expr(f"shard div {block}"))
    blocks = per.groupBy("blk").agg(F.sum("n").alias("bn"))
    blocks = blocks.select("blk", (F.sum("bn").over(Window.orderBy("blk")) - F.col("bn")).alias("b0"))
    inside = per.select("shard", "blk", (F.sum("n").over(Window.partitionBy("blk").orderBy("shard")) - F.col("n")).alias("s0"))
    return inside.join(blocks, "blk").select("shard", (F.col("s0") + F.col("b0")).cast("long").alias("base"))


def write_index(spark: SparkSession, records: str, path: str) -> None:
    scan_index(spark, records).write.parquet(path)


def read_shuffled(spark: SparkSession, records: str, index: str, seed: int, parts: int = 8) -> DataFrame:
    """(position, doc_id, ids) in an order drawn from seed: each shard's frames are cut out at their indexed offsets."""
    places = spark.read.parquet(index).select("shard", "offset", "length", F.xxhash64(F.lit(seed), "doc_id", "offset").alias("position"))
    wanted = places.groupBy("shard").agg(F.collect_list(F.struct("offset", "length", "position")).alias("wanted"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for data, wanted in zip(batch.column("content"), batch.column("wanted").to_pylist(), strict=True):
                raw, rows = data.as_py(), []
                for w in wanted:
                    _, _, doc_id, ids = next(frames(raw, w["offset"], w["offset"] + w["length"]))
                    rows.append((w["position"], doc_id, ids.tolist()))
                p, d, i = zip(*rows, strict=True)
                yield pa.RecordBatch.from_arrays([pa.array(p, pa.int64()), pa.array(d, pa.int64()), pa.array(i, pa.list_(pa.int64()))], ["position", "doc_id", "ids"])

    cut = shard_files(spark, records).join(wanted, "shard").select("content", "wanted")
    return cut.mapInArrow(run, "position long, doc_id long, ids array<long>").repartitionByRange(parts, "position").sortWithinPartitions("position")


def op8_token_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    records, index = scratch_path(spark, "records"), scratch_path(spark, "record-index")
    write_records(table(spark, sf_dir, "documents"), records)
    write_index(spark, records, index)
    rows = spark.read.parquet(index)
    return rows.join(shard_starts(rows), "shard").select(
        "doc_id", (F.col("base") + F.col("before")).alias("start"), "n_tokens", "ids_crc32", "shard", "offset", "length"
    )
