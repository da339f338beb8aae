"""Rule-based quality: line and word repetition counts, and the divergence of a document from its language's references.

References are counted over all documents of a declared language: shares of character classes, and of that language's
most frequent words against everything else. A document is judged by Jensen-Shannon distances to them, if it is long enough to be judged.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from dagview.llm._common import claim, column_bytes, map_texts, materialize, slices, table

CLASSES = ("lower", "upper", "digit", "space", "point", "symbol", "control", "other")
_SPACE = [9, 10, 11, 12, 13, 32]
_SYMBOLS = [*b"#*$%&|<>"]
_CLASS = np.full(256, 7)
_CLASS[97:123], _CLASS[65:91], _CLASS[48:58] = 0, 1, 2
_CLASS[_SPACE] = 3
_CLASS[[*b".,;:!?'\"()-"]] = 4
_CLASS[[c for c in range(33, 127) if _CLASS[c] == 7]] = 5
_CLASS[[c for c in range(32) if c not in _SPACE] + [127]] = 6
WINDOW = 8


class _Words(dict):
    def __missing__(self, w: bytes) -> bytes:
        h = self[w] = xxhash.xxh3_64_digest(w)
        return h


_HASHES = _Words()


def repeated_words(words: list[bytes], window: int = WINDOW) -> int:
    """How many words lie in windows that the text holds at least twice. Hash matches are confirmed on the words."""
    n = len(words) - window + 1
    if n < 2:
        return 0
    if len(_HASHES) > 400_000:
        _HASHES.clear()
    h = np.frombuffer(b"".join(map(_HASHES.__getitem__, words)), np.uint64)
    acc = np.zeros(n, np.uint64)
    for i in range(window):
        acc = (acc ^ (acc >> np.uint64(29))) * np.uint64(0x9E3779B97F4A7C15) + h[i : i + n]
    srt = np.sort(acc)
    if not (srt[1:] == srt[:-1]).any():
        return 0
    seen = Counter(tuple(words[i : i + window]) for i in range(n))
    mark = np.zeros(len(words) + 1, np.int64)
    for i in range(n):
        if seen[tuple(words[i : i + window])] > 1:
            mark[i] += 1
            mark[i + window if i + window < len(mark) else -1] -= 1
    return int((np.cumsum(mark[:-1]) > 0).sum())


def measure(text: bytes) -> tuple[list[int], np.ndarray, list[bytes]]:
    """([n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words], character classes, words) of a text."""
    hist = np.bincount(np.frombuffer(text, np.uint8), minlength=256)
    points = int(hist[:128].sum() + hist[192:].sum())
    words = text.split()
    lines = [x for x in text.split(b"\n") if x.strip()]
    cls = np.bincount(_CLASS[:128], hist[:128], minlength=8).astype(np.int64)
    cls[7] += hist[192:].sum()
    own = [len(words), points - int(hist[_SPACE].sum()), int(hist[_SYMBOLS].sum()), len(lines) - len(set(lines)), repeated_words(words)]
    return own, cls, words


def common_words(docs: DataFrame, per_lang: int, room: int = 1 << 18) -> dict[str, list[bytes]]:
    """The per_lang most frequent words of every language, counted over all rows; a worker holds at most about `room` counts at once.

    per_lang words of each declared language reach the driver, whatever the number of rows.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: dict[str, Counter] = {}

        def drain() -> Iterator[pa.RecordBatch]:
            for g, c in seen.items():
                if c:
                    yield pa.RecordBatch.from_arrays([pa.array([g] * len(c)), pa.array(list(c), pa.binary()), pa.array(list(c.values()), pa.int64())], ["lang", "word", "n"])
            seen.clear()

        for b in batches:
            for piece in slices(b):
                for lang, text in zip(piece.column("lang").to_pylist(), column_bytes(piece, "text"), strict=True):
                    seen.setdefault(lang or "", Counter()).update(text.lower().split())
                if sum(map(len, seen.values())) > room:
                    yield from drain()
        yield from drain()

    counted = docs.select("lang", "text").mapInArrow(run, "lang string, word binary, n long").groupBy("lang", "word").agg(F.sum("n").alias("n"))
    rank = F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), F.desc("word")))
    top: dict[str, list[tuple[int, bytes]]] = {}
    for r in counted.withColumn("r", rank).where(F.col("r") <= per_lang).collect():
        top.setdefault(r["lang"], []).append((r["r"], bytes(r["word"])))
    return {g: [w for _, w in sorted(ws)] for g, ws in top.items()}


def distance(p: np.ndarray, q: np.ndarray) -> float:
    """Jensen-Shannon distance (root of the divergence in bits) of two count vectors; 1 if one of them is empty."""
    if p.sum() == 0 or q.sum() == 0:
        return 1.0
    p, q = p / p.sum(), q / q.sum()
    m = (p + q) / 2

    def half(a: np.ndarray) -> float:
        live = a > 0
        return float((a[live] * np.log2(a[live] / m[live])).sum())

    return float(np.sqrt(max(0.0, (half(p) + half(q)) / 2)))


def judge(
    docs: DataFrame, per_lang: int = 100, min_words: int = 50, min_chars: int = 200, max_class: float = 0.28, max_word: float = 0.5
) -> DataFrame:
    """One row per document: its counts, base_failed, both distances, kept.

    Null and empty texts have no words and fail the base rules; texts below min_words or min_chars are kept if they
    pass those; every declared language has a reference of its own, and so has a null one. Repeated rows count as often as they come; an empty table
    gives an empty result; extra columns are ignored.
    """
    docs = docs.select("doc_id", "text", F.coalesce("lang", F.lit("")).alias("lang"))
    vocab = common_words(docs, per_lang)
    place = {g: {w: i for i, w in enumerate(ws)} for g, ws in vocab.items()}
    shared = docs.sparkSession.sparkContext.broadcast(place)

    def fn(batch: pa.RecordBatch) -> pa.RecordBatch:
        claim("quality_rules", _HASHES.clear)
        rows, cls, wc = [], [], []
        for lang, text in zip(batch.column("lang").to_pylist(), column_bytes(batch, "text"), strict=True):
            own, c, words = measure(text)
            known = shared.value.get(lang, {})
            h = np.zeros(per_lang + 1, np.int32)
            for w, n in Counter(text.lower().split()).items():
                h[known.get(w, per_lang)] += n
            rows.append(own)
            cls.append(c.tolist())
            wc.append(h.tobytes())
        cols = [pa.array(x, pa.int64()) for x in zip(*rows, strict=True)]
        return pa.RecordBatch.from_arrays(
            [batch.column("doc_id"), batch.column("lang"), *cols, pa.array(cls, pa.list_(pa.int64())), pa.array(wc, pa.binary())],
            ["doc_id", "lang", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "classes", "common"],
        )

    kind = dict(docs.dtypes)["doc_id"]
    base = f"doc_id {kind}, lang string, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long"
    measured = materialize(map_texts(docs, fn, f"{base}, classes array<long>, common binary"), "qr-measured")

    def total(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[str, np.ndarray] = {}
        for b in batches:
            for g, c, w in zip(b.column("lang").to_pylist(), b.column("classes").to_pylist(), b.column("common").to_pylist(), strict=True):
                v = np.concatenate([np.array(c, np.int64), np.frombuffer(w, np.int32)])
                sums[g] = sums[g] + v if g in sums else v
        for g, v in sums.items():
            yield pa.RecordBatch.from_arrays([pa.array([g] * len(v)), pa.array(range(len(v)), pa.int32()), pa.array(v)], ["lang", "i", "n"])

    sums = measured.select("lang", "classes", "common").mapInArrow(total, "lang string, i int, n long").groupBy("lang", "i").agg(F.sum("n").alias("n"))
    refs: dict[str, np.ndarray] = {}
    for r in sums.collect():
        refs.setdefault(r["lang"], np.zeros(8 + per_lang + 1))[r["i"]] = r["n"]
    ref = docs.sparkSession.sparkContext.broadcast(refs)

    def score(batch: pa.RecordBatch) -> pa.RecordBatch:
        dc, dw = [], []
        for g, c, w in zip(batch.column("lang").to_pylist(), batch.column("classes").to_pylist(), batch.column("common").to_pylist(), strict=True):
            r = ref.value[g]
            dc.append(distance(np.array(c, float), r[:8]))
            dw.append(distance(np.frombuffer(w, np.int32).astype(float), r[8:]))
        keep = batch.schema.names[:7]
        return pa.RecordBatch.from_arrays([*[batch.column(x) for x in keep], pa.array(dc), pa.array(dw)], [*keep, "class_distance", "word_distance"])

    scored = map_texts(measured, score, f"{base}, class_distance double, word_distance double")
    failed = (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words"))
    long_enough = (F.col("n_words") >= min_words) & (F.col("word_chars") >= min_chars)
    odd = long_enough & ((F.col("class_distance") > max_class) | (F.col("word_distance") > max_word))
    return scored.withColumn("base_failed", failed).withColumn("kept", ~failed & ~odd).select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "class_distance", "word_distance"
    )


def op6_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(table(spark, sf_dir, "documents"))
