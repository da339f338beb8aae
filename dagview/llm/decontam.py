"""Benchmark decontamination by template canonicalisation: re-parameterised questions share a template, not their values.

Numbers, units after numbers and names inside sentences become typed placeholders; windows of a template are hashed and
joined with the benchmark's; windows without any literal word are hashed as they are written. On each alignment of a
document with an item the placeholders' values are compared: a leak must replace every value of the item by one and the
same value throughout, and have enough literal words or kept values to be told from chance.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from dagview.llm._common import claim, column_bytes, slices, table

WINDOW = 8
#: An alignment has at least so many words that are literal or placeholders that kept their value.
LITERAL = 5
#: For an item with fewer literal words their number will do, but at least so many.
FEW = 3
#: Benchmark windows joined in one pass over the documents; a larger benchmark takes several passes.
BLOCK = 1 << 21
#: Units of measure and money that become a placeholder after a number (fixed values).
UNITS = frozenset(
    b"mm cm m km inch inches foot feet yard yards mile miles mg g kg gram grams kilogram kilograms ounce ounces pound pounds lb lbs ton tons ml l liter liters litre litres gallon gallons "
    b"second seconds sec minute minutes min hour hours h day days week weeks month months year years percent % degree degrees c f k mph kmh w kw v a hz dollar dollars euro euros cent cents usd eur gbp "
    b"kilometer kilometers kilometre kilometres meter meters metre metres".split()
)
WORD, NUMBER, UNIT, NAME = 0, 1, 2, 3
_NUMBER = re.compile(rb"[+-]?[$\x80-\xff]{0,3}[0-9][0-9.,:/]*[0-9]?[$%\x80-\xff]{0,3}")
_EDGE = bytes(c for c in range(33, 127) if not chr(c).isalnum() and c not in b"$%")
_P = np.uint64(0x9E3779B97F4A7C15)


class WordForms(dict):
    """word bytes -> 16 bytes: hash of the bare word, and flags (1 kept, 2 number, 4 unit, 8 capital, 16 ends a sentence)."""

    def __missing__(self, word: bytes) -> bytes:
        bare = word.strip(_EDGE)
        flags = 0
        if bare:
            low = bare.lower()
            flags = 1 | 2 * bool(_NUMBER.fullmatch(bare)) | 4 * (low in UNITS)
            first = bare[:2].decode(errors="ignore")[:1]
            flags |= 8 * (first.isupper() and not bare.decode(errors="ignore").isupper())
        flags |= 16 * (word.rstrip(b"\"')]}|*&%$#!? .")[-1:] in (b".", b"") or word[-1:] in b".!?:|")
        out = self[word] = xxhash.xxh3_64_digest(bare.lower()) + flags.to_bytes(8, "little")
        return out


_FORMS = WordForms()
_CODES = np.array([0, 0xA0761D6478BD642F, 0xE7037ED1A0B428DB, 0x8EBC6AF09C88C6E3], np.uint64)


def template(text: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray, list[bytes]]:
    """(token hashes with placeholders in place, hashes of the words themselves, kinds, words) of a text, words of punctuation alone left out."""
    words = text.split()
    if len(_FORMS) > 300_000:
        for w in [w for w in _FORMS if len(w) > 9]:
            del _FORMS[w]
        if len(_FORMS) > 200_000:
            _FORMS.clear()
    raw = np.frombuffer(b"".join(map(_FORMS.__getitem__, words)), np.uint64).reshape(-1, 2)
    h, f = raw[:, 0], raw[:, 1]
    ended = np.concatenate([[True], (f[:-1] & np.uint64(16)) > 0]) if len(f) else np.zeros(0, bool)
    keep = (f & np.uint64(1)) > 0
    number = (f & np.uint64(2)) > 0
    unit = ((f & np.uint64(4)) > 0) & np.concatenate([[False], number[:-1]])[: len(f)]
    name = ((f & np.uint64(8)) > 0) & ~ended & ~number
    kind = np.where(number, NUMBER, np.where(unit, UNIT, np.where(name, NAME, WORD))).astype(np.int8)
    tokens = np.where(kind == WORD, h, _CODES[kind])
    at = np.flatnonzero(keep)
    return tokens[at], h[at], kind[at], [words[i] for i in at] if len(at) < len(words) else words


def _rolled(tokens: np.ndarray, size: int, seed: int) -> np.ndarray:
    n = len(tokens) - size + 1
    acc = np.full(n, np.uint64(seed), np.uint64)
    for i in range(size):
        acc = (acc ^ (acc >> np.uint64(31))) * _P + tokens[i : i + n]
    return acc


def window_hashes(tokens: np.ndarray, own: np.ndarray, kind: np.ndarray, size: int = WINDOW) -> np.ndarray:
    """Hash of every window: of its template, or of its words where all of them are placeholders; a text shorter than a window is one window."""
    size = min(size, len(tokens))
    if size == 0:
        return np.zeros(0, np.uint64)
    acc = _rolled(tokens, size, size)
    words = np.concatenate([[0], np.cumsum(kind == WORD)])
    bare = words[size:] == words[:-size]
    return np.where(bare, _rolled(own, size, size + 1000), acc) if bare.any() else acc


def slots(kind: np.ndarray, words: list[bytes], at: int, size: int = WINDOW) -> list[str]:
    """`place=value` of the placeholders in a window, places counted from the window's first word."""
    return [f"{i}={words[at + i].strip(_EDGE).lower().decode(errors='replace')}" for i in range(min(size, len(words) - at)) if kind[at + i] != WORD]


WINDOW_SCHEMA = "hash long, at long, slots array<string>"


def benchmark_windows(items: DataFrame) -> DataFrame:
    """(hash, item_id, at, n, literal, slots): every window of every item; n is the item's length in words, literal how many are no placeholders.

    An item's first word may be read as the start of a sentence or as a name inside one, so its window has both forms.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for item, text in zip(b.column("item_id").to_pylist(), column_bytes(b, "text"), strict=True):
                kinds = template(text)[2]
                n, literal = len(kinds), int((kinds == WORD).sum())
                for lead in (b"", b"x "):
                    tokens, own, kind, words = template(lead + text)
                    if lead:
                        tokens, own, kind, words = (x[1 : WINDOW + 1] for x in (tokens, own, kind, words))
                    for at, h in enumerate(window_hashes(tokens, own, kind).view(np.int64).tolist()):
                        yield pa.RecordBatch.from_arrays(
                            [pa.array([h]), pa.array([item], b.column("item_id").type), pa.array([at]), pa.array([n]), pa.array([literal]), pa.array([slots(kind, words, at)], pa.list_(pa.string()))],
                            ["hash", "item_id", "at", "n", "literal", "slots"],
                        )

    kind = dict(items.dtypes)["item_id"]
    return items.select("item_id", "text").where("text IS NOT NULL").mapInArrow(run, f"hash long, item_id {kind}, at long, n long, literal long, slots array<string>").distinct()


def matching_windows(docs: DataFrame, wanted: np.ndarray, short: list[int]) -> DataFrame:
    """(doc_id, hash, at, slots) of the documents' windows whose hash is among wanted (sorted, of bounded size).

    short: lengths below WINDOW that some item has; windows of those lengths are looked at too.
    """
    shared = docs.sparkSession.sparkContext.broadcast(wanted)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        claim("decontam", _FORMS.clear)
        known = shared.value
        filled = np.zeros(1 << 20, bool)
        filled[(known >> np.uint64(44)).astype(np.int64)] = True
        for b in batches:
            for piece in slices(b):
                rows = []
                for doc_id, text in zip(piece.column("doc_id").to_pylist(), column_bytes(piece, "text"), strict=True):
                    tokens, own, kind, words = template(text)
                    for size in (WINDOW, *short):
                        if len(tokens) < size:
                            continue
                        h = window_hashes(tokens, own, kind, size)
                        maybe = np.flatnonzero(filled[(h >> np.uint64(44)).astype(np.int64)])
                        hit = maybe[known[np.minimum(np.searchsorted(known, h[maybe]), len(known) - 1)] == h[maybe]]
                        rows += [(doc_id, int(h[i].view(np.int64)), i, slots(kind, words, i, size)) for i in hit.tolist()]
                if rows:
                    d, h, at, s = zip(*rows, strict=True)
                    yield pa.RecordBatch.from_arrays([pa.array(d, piece.column("doc_id").type), pa.array(h), pa.array(at), pa.array(s, pa.list_(pa.string()))], ["doc_id", "hash", "at", "slots"])

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {dict(docs.dtypes)['doc_id']}, {WINDOW_SCHEMA}")


def contaminated(docs: DataFrame, items: DataFrame, least_words: int = 13, least_share: float = 0.8) -> DataFrame:
    """(doc_id, item_id, kind, n_words, item_words): documents that carry least_words words, or least_share, of an item.

    kind is `verbatim` where all placeholder values agree and `reparameterised` where they are replaced consistently;
    alignments with contradictory replacements are no leak. n_words counts the words of the item that the alignment's
    windows cover. Covered literal words and placeholders that kept their value must be LITERAL together, or as many as
    an item with fewer literal words has of these, though at least FEW: what is less can't be told from chance. A window of
    placeholders alone counts only where it is copied word for word. One row per document and item, the longest
    alignment.
    Null and empty texts match nothing; repeated items count each; items of less than five words are too short to be
    told from chance and match nothing; empty tables give an empty result; extra columns are ignored. A null doc_id is
    reported as null; of rows that share a doc_id the longest alignment is reported. A caller that wants a verdict for
    each row gives them keys of their own first.
    """
    spark = docs.sparkSession
    bench = benchmark_windows(items).cache()
    total = bench.count()
    passes = max(1, -(-total // BLOCK))
    found = None
    for k in range(passes):
        part = bench if passes == 1 else bench.where(F.pmod("hash", F.lit(passes)) == k)
        seen = part.select("hash", F.col("n")).distinct().toArrow()
        wanted = np.unique(seen.column("hash").to_numpy().view(np.uint64)) if seen.num_rows else np.zeros(1, np.uint64)
        short = sorted({n for n in seen.column("n").to_pylist() if n < WINDOW}) if seen.num_rows else []
        one = matching_windows(docs, wanted, short)
        found = one if found is None else found.unionByName(one)
    met = found.withColumnRenamed("slots", "mine").join(
        bench.select("hash", "item_id", F.col("at").alias("item_at"), "n", "literal", F.col("slots").alias("theirs")), "hash"
    )
    value = lambda s: F.regexp_replace(s, "^[0-9]+=", "")
    place = lambda s: F.substring_index(s, "=", 1).cast("long")
    pairs = F.transform(F.arrays_zip("theirs", "mine"), lambda z: F.struct((F.col("item_at") + place(z["theirs"])).alias("at"), value(z["theirs"]).alias("t"), value(z["mine"]).alias("m")))
    lined = met.withColumn("shift", F.col("at") - F.col("item_at")).groupBy("doc_id", "item_id", "shift").agg(
        F.max("n").alias("item_words"), F.max("literal").alias("literal"), F.sort_array(F.collect_set("item_at")).alias("starts"), F.array_distinct(F.flatten(F.collect_set(pairs))).alias("pairs"),
    )
    width = F.least(F.col("item_words"), F.lit(WINDOW).cast("long"))
    steps = F.transform(F.sequence(F.lit(1), F.size("starts") - 1), lambda i: F.least(width, F.get("starts", i) - F.get("starts", i - 1)))
    lined = lined.withColumn("n_words", F.when(F.size("starts") > 1, F.aggregate(steps, width, lambda a, x: a + x)).otherwise(width))
    changes = F.array_distinct(F.transform("pairs", lambda p: F.struct(p["t"], p["m"])))
    consistent = F.size(F.array_distinct(F.transform("pairs", lambda p: p["t"]))) == F.size(changes)
    same = ~F.exists("pairs", lambda p: p["t"] != p["m"])
    told = F.col("n_words") - F.size(F.filter("pairs", lambda p: p["t"] != p["m"]))
    enough = told >= F.least(F.lit(LITERAL), F.greatest(F.lit(FEW), F.col("literal")))
    leak = lined.where(consistent & enough & (F.col("item_words") >= LITERAL) & ((F.col("n_words") >= least_words) | (F.col("n_words") >= least_share * F.col("item_words"))))
    best = Window.partitionBy("doc_id", "item_id").orderBy(F.desc("n_words"), "shift")
    ranked = leak.withColumn("kind", F.when(same, "verbatim").otherwise("reparameterised")).withColumn("r", F.row_number().over(best))
    return ranked.where("r = 1").select("doc_id", "item_id", "kind", "n_words", "item_words")


def op9_benchmark_leaks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row for each contaminated document and item; clean documents have none."""
    return contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
