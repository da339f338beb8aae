"""Near-duplicate documents by a multi-index Hamming join over b-bit MinHash signatures, links confirmed on full sets.

A set's signature has CHUNKS chunks of CHUNK symbols of 16 bits. Two signatures at distance D share, by pigeonhole, a
chunk with at most D // CHUNKS errors; with one error allowed, each chunk is indexed CHUNK times, leaving one symbol
out. Every pair at a distance up to 2 * CHUNKS - 1 (19 of 50 symbols) therefore meets in some bucket, and a pair of
similarity 0.8 meets with probability 1 - 2e-6 anyway.

Documents with equal sets are one class from the start, so groups of copies weigh as one row. Buckets are not expanded
into pairs. First each member is tried against two leaders of its bucket; links are confirmed on the full sets and
components built. Buckets whose members all ended in one component are done. The members of the others are compared
across components: exactly, by the prefixes of their sets in one order of the shingles, frequent ones last, so that a
passage which a great many documents share brings no two of them together.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dagview.llm._common import claim, column_bytes, components, drop_scratch, lookup, map_texts, materialize, slices, table, with_row_key

CHUNKS, CHUNK = 10, 5
SYMBOLS = CHUNKS * CHUNK
#: Leaders are tried up to this distance; pairs further apart are left to the exact second pass.
LEADER_DISTANCE = 15
#: Counters of the shingle order, whatever the size of the input.
ORDER_BITS = 20

_RNG = np.random.default_rng(20240517)
_FACTORS = _RNG.integers(1, 1 << 63, SYMBOLS, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_SHIFTS = _RNG.integers(1, 1 << 63, SYMBOLS, dtype=np.uint64)
_WORD_MIX = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93], np.uint64)


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class WordHashes(dict):
    """word -> 8 bytes of hash; emptied when it has grown beyond its room."""

    def __missing__(self, word: bytes) -> bytes:
        h = self[word] = xxhash.xxh3_64_digest(word)
        return h


_WORDS = WordHashes()


def shingles(text: bytes, size: int) -> np.ndarray:
    """Sorted distinct hashes of the word windows of a text (A-Z lowered; fewer words than size: one window)."""
    words = text.lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    if len(_WORDS) > 500_000:
        _WORDS.clear()
    h = np.frombuffer(b"".join(map(_WORDS.__getitem__, words)), np.uint64)
    n = max(1, len(words) - size + 1)
    acc = np.full(n, np.uint64(min(size, len(words))), np.uint64)
    for i in range(min(size, len(words))):
        acc = _mix(acc * _WORD_MIX[i % 4] + h[i : i + n] + np.uint64(i))
    return np.unique(acc)


def signature(hashes: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """Symbols (uint16) of the sets laid end to end in hashes, each beginning at its start; none may be empty."""
    out = np.empty((len(starts), SYMBOLS), np.uint16)
    for k in range(SYMBOLS):
        v = hashes * _FACTORS[k]
        v ^= v >> np.uint64(29)
        v *= _SHIFTS[k] | np.uint64(1)
        out[:, k] = (np.minimum.reduceat(v, starts) >> np.uint64(13)).astype(np.uint16)
    return out


def chunk_keys(sig: np.ndarray) -> np.ndarray:
    """One key for each chunk and each symbol left out of it: (rows, CHUNKS * CHUNK) int64."""
    s = sig.reshape(len(sig), CHUNKS, CHUNK).astype(np.uint64)
    out = np.empty((len(sig), CHUNKS, CHUNK), np.uint64)
    for left_out in range(CHUNK):
        keep = [i for i in range(CHUNK) if i != left_out]
        packed = s[:, :, keep[0]]
        for i in keep[1:]:
            packed = (packed << np.uint64(16)) | s[:, :, i]
        tag = np.arange(CHUNKS, dtype=np.uint64) * np.uint64(CHUNK) + np.uint64(left_out + 1)
        out[:, :, left_out] = _mix(packed + _mix(tag)[None, :])
    return out.reshape(len(sig), -1).view(np.int64)


def sketch(docs: DataFrame, size: int) -> DataFrame:
    """(doc_id, n_shingles, digest binary, sig binary); digest and sig null for an empty set."""

    def fn(batch: pa.RecordBatch) -> pa.RecordBatch:
        claim("neardup", _WORDS.clear)
        sets = [shingles(t, size) for t in column_bytes(batch, "text")]
        lens = np.array([len(s) for s in sets], np.int64)
        full = np.flatnonzero(lens)
        sigs: list = [None] * len(sets)
        if len(full):
            sig = signature(np.concatenate([sets[i] for i in full]), np.concatenate([[0], np.cumsum(lens[full])[:-1]]))
            for j, i in enumerate(full.tolist()):
                sigs[i] = sig[j].tobytes()
        digest = [hashlib.blake2b(s.tobytes(), digest_size=16).digest() if len(s) else None for s in sets]
        return pa.RecordBatch.from_arrays(
            [batch.column("doc_id"), pa.array(lens), pa.array(digest, pa.binary()), pa.array(sigs, pa.binary())],
            ["doc_id", "n_shingles", "digest", "sig"],
        )

    return map_texts(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), fn, "doc_id long, n_shingles long, digest binary, sig binary")


def bucket_rows(reps: DataFrame) -> DataFrame:
    """(key, rep) for every indexed chunk pattern of every representative."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for at in range(0, b.num_rows, 1024):
                part = b.slice(at, 1024)
                sig = np.frombuffer(b"".join(part.column("sig").to_pylist()), np.uint16).reshape(-1, SYMBOLS)
                k = chunk_keys(sig).ravel()
                yield pa.RecordBatch.from_arrays([pa.array(k), pa.array(np.repeat(part.column("rep").to_numpy(zero_copy_only=False), SYMBOLS))], ["key", "rep"])

    return reps.select("rep", "sig").mapInArrow(run, "key long, rep long")


def near_filter(pairs: DataFrame) -> DataFrame:
    """Pairs (a, b, sig_a, sig_b) whose signatures are within LEADER_DISTANCE."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if not b.num_rows:
                continue
            x, y = (np.frombuffer(b"".join(b.column(c).to_pylist()), np.uint16).reshape(-1, SYMBOLS) for c in ("sig_a", "sig_b"))
            yield b.filter(pa.array((x != y).sum(1) <= LEADER_DISTANCE)).select(["a", "b"])

    return pairs.mapInArrow(run, "a long, b long")


def with_signatures(pairs: DataFrame, reps: DataFrame) -> DataFrame:
    sig = reps.select("rep", "sig")
    return pairs.join(sig.toDF("a", "sig_a"), "a").join(sig.toDF("b", "sig_b"), "b").select("a", "b", "sig_a", "sig_b")


def full_sets(docs: DataFrame, ids: DataFrame, size: int) -> DataFrame:
    """(doc_id, s): the full sets of the documents in ids(doc_id), rebuilt from their whole texts."""

    def fn(batch: pa.RecordBatch) -> pa.RecordBatch:
        sets = [shingles(t, size).tobytes() for t in column_bytes(batch, "text")]
        return pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(sets, pa.binary())], ["doc_id", "s"])

    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(ids, "doc_id", "left_semi")
    return map_texts(own, fn, "doc_id long, s binary")


def confirm(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs whose full sets satisfy 100 * |A & B| >= percent * |A | B|."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            keep = []
            for x, y in zip(b.column("sa"), b.column("sb"), strict=True):
                x, y = (np.frombuffer(v.as_py(), np.uint64) for v in (x, y))
                small, big = (x, y) if len(x) <= len(y) else (y, x)
                at = np.minimum(np.searchsorted(big, small), len(big) - 1)
                both = int((big[at] == small).sum())
                keep.append(100 * both >= percent * (len(x) + len(y) - both))
            yield b.filter(pa.array(keep, pa.bool_())).select(["a", "b"])

    joined = pairs.join(sets.toDF("a", "sa"), "a").join(sets.toDF("b", "sb"), "b").select("a", "b", "sa", "sb")
    return joined.mapInArrow(run, "a long, b long")


def shingle_order(sets: DataFrame) -> np.ndarray:
    """Counts of shingles by the low bits of their hashes: a fixed number of counters that rank the shingles."""
    mask = np.uint64((1 << ORDER_BITS) - 1)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(1 << ORDER_BITS, np.int64)
        for b in batches:
            for piece in slices(b):
                low = np.frombuffer(b"".join(piece.column("s").to_pylist()), np.uint64) & mask
                total += np.bincount(low.astype(np.int64), minlength=len(total))
        yield pa.RecordBatch.from_arrays([pa.array(np.flatnonzero(total)), pa.array(total[total > 0])], ["i", "c"])

    per = sets.select("s").mapInArrow(run, "i long, c long").groupBy("i").agg(F.sum("c").alias("c"))
    total = np.zeros(1 << ORDER_BITS, np.int64)
    got = per.toArrow()
    total[got.column("i").to_numpy()] = got.column("c").to_numpy()
    return total


def prefixes(members: DataFrame, order: np.ndarray, percent: int) -> DataFrame:
    """(shingle, rep, component, pos, n): the first shingles of each set, of which two sets that link share one."""
    shared = members.sparkSession.sparkContext.broadcast(order)
    mask = np.uint64((1 << ORDER_BITS) - 1)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rank = shared.value
        for b in batches:
            for s, rep, comp in zip(b.column("s"), b.column("rep").to_pylist(), b.column("component").to_pylist(), strict=True):
                h = np.frombuffer(s.as_py(), np.uint64)
                n = len(h)
                k = n - -(-percent * n // 100) + 1
                first = h[np.lexsort((h, rank[(h & mask).astype(np.int64)]))[:k]]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(first.view(np.int64)), *[pa.array(np.full(k, v, np.int64)) for v in (rep, comp)], pa.array(np.arange(k)), pa.array(np.full(k, n, np.int64))],
                    ["shingle", "rep", "component", "pos", "n"],
                )

    return members.mapInArrow(run, "shingle long, rep long, component long, pos long, n long")


def cross_pairs(posts: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b) of different components that may link, by a shared prefix shingle and the room left behind it.

    The component with most members at a shingle stands on one side only, so a large group isn't paired with itself.
    """
    at = posts.groupBy("shingle", "component").agg(F.count("*").alias("m"))
    at = at.groupBy("shingle").agg(F.count("*").alias("c"), F.max_by("component", F.struct("m", "component")).alias("main")).where("c > 1")
    rows = materialize(posts.join(at.select("shingle", "main"), "shingle"), "nd-posts")
    left = rows.select("shingle", *[F.col(c).alias(f"{c}_a") for c in ("rep", "component", "pos", "n")])
    right = rows.where("component <> main").select("shingle", "main", *[F.col(c).alias(f"{c}_b") for c in ("rep", "component", "pos", "n")])
    room = F.least(F.col("n_a") - F.col("pos_a"), F.col("n_b") - F.col("pos_b"))
    may = (100 + percent) * room >= percent * (F.col("n_a") + F.col("n_b"))
    once = (F.col("component_a") == F.col("main")) | (F.col("rep_a") < F.col("rep_b"))
    met = left.join(right, (left["shingle"] == right["shingle"]) & (F.col("component_a") != F.col("component_b")) & once & may)
    return met.select(F.least("rep_a", "rep_b").alias("a"), F.greatest("rep_a", "rep_b").alias("b")).distinct()


def link_classes(docs: DataFrame, reps: DataFrame, size: int, percent: int) -> DataFrame:
    """(id, component) of representatives that have a link to another class."""
    rows = bucket_rows(reps)
    met = materialize(rows.join(rows.groupBy("key").agg(F.count("*").alias("m")).where("m > 1").select("key"), "key", "left_semi"), "nd-met")
    lead = materialize(met.groupBy("key").agg(F.min("rep").alias("lead"), F.min_by("rep", F.xxhash64("rep")).alias("lead2"), F.count("*").alias("m")), "nd-lead")
    star = (
        lookup(met, "key", lead, "m", met.count())
        .select(F.explode(F.array("lead", "lead2")).alias("x"), "rep")
        .where("x <> rep")
        .select(F.least("x", "rep").alias("a"), F.greatest("x", "rep").alias("b"))
        .distinct()
    )
    near = materialize(near_filter(with_signatures(star, reps)), "nd-star")
    ends = near.select(F.explode(F.array("a", "b")).alias("doc_id")).distinct()
    sets = materialize(full_sets(docs, ends, size), "nd-sets")
    first = materialize(confirm(near, sets, percent), "nd-links")
    drop_scratch(sets)
    comp = components(first)
    named = lambda df: df.join(comp.withColumnRenamed("id", "rep"), "rep", "left").withColumn("component", F.coalesce("component", "rep"))
    labelled = named(met)
    mixed = labelled.groupBy("key").agg(F.min("component").alias("lo"), F.max("component").alias("hi")).where("lo < hi").select("key")
    rest = met.join(mixed, "key", "left_semi").select("rep").distinct()
    sets = materialize(full_sets(docs, rest.withColumnRenamed("rep", "doc_id"), size), "nd-sets")
    posts = prefixes(named(sets.withColumnRenamed("doc_id", "rep")), shingle_order(sets), percent)
    pairs = cross_pairs(posts, percent).join(near, ["a", "b"], "left_anti")
    links = materialize(first.unionByName(confirm(pairs, sets, percent)), "nd-links")
    out = components(links)
    for x in (met, lead, near, first, sets):
        drop_scratch(x)
    return out


def classes(docs: DataFrame, size: int, percent: int) -> DataFrame:
    """docs(doc_id, text), each row with a doc_id of its own -> (doc_id, n_shingles, component_id)."""
    sketched = materialize(sketch(docs, size), "nd-sketch")
    reps = sketched.where("digest IS NOT NULL").groupBy("digest").agg(F.min("doc_id").alias("rep"), F.count("*").alias("n"), F.first("sig").alias("sig"))
    reps = materialize(reps, "nd-reps")
    comp = link_classes(docs, reps, size, percent)
    named = reps.select("digest", "rep", "n").join(comp, F.col("rep") == F.col("id"), "left")
    named = materialize(named.where("n > 1 OR component IS NOT NULL").select("digest", F.coalesce("component", "rep").alias("cls"), "n"), "nd-named")
    out = lookup(sketched.select("doc_id", "n_shingles", "digest"), "digest", named, "n", sketched.count(), "left")
    return out.select("doc_id", "n_shingles", F.coalesce("cls", "doc_id").alias("component_id"))


def grouped(docs: DataFrame, key: str, size: int, percent: int) -> DataFrame:
    """(key, doc_id, n_shingles, component_id, kept) by rows that `key` tells apart."""
    out = classes(docs.select(F.col(key).alias("doc_id"), "text"), size, percent)
    if key == "doc_id":
        return out.withColumn("kept", F.col("doc_id") == F.col("component_id"))
    own = docs.select(F.col(key).alias("key"), F.col("doc_id").cast("long").alias("doc_id"))
    rows = materialize(out.withColumnRenamed("doc_id", "key").join(own, "key"), "nd-rows")
    first = rows.groupBy("component_id").agg(
        F.min("doc_id").alias("least"), F.min_by("key", F.struct(F.col("doc_id").isNull(), "doc_id", "key")).alias("first"), F.count("*").alias("n")
    )
    named = lookup(rows, "component_id", materialize(first, "nd-first"), "n", rows.count())
    return named.select(F.col("key").alias(key), "doc_id", "n_shingles", F.col("least").alias("component_id"), (F.col("key") == F.col("first")).alias("kept"))


def near_duplicates(docs: DataFrame, size: int = 5, percent: int = 80) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept) for every row of docs(doc_id, text).

    Null and empty texts have an empty set and stand alone; rows with equal sets are one class. Rows without a doc_id or
    with a repeated one are told apart by a row key: they are linked by their texts like all others, component_id is
    the smallest doc_id of the group (null if it has none) and the first row that has it is the one kept. An empty table
    gives an empty result. Other columns are ignored.
    """
    return grouped(*with_row_key(docs), size, percent).select("doc_id", "n_shingles", "component_id", "kept")


def op10_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"), size=4, percent=80)
