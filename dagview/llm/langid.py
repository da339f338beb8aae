"""Language identification by Bayesian evidence fusion.

Text likelihoods come from byte trigrams (hashed to a fixed table, trained on a bounded sample of rows of each declared
language). The other evidence is counted over all rows from the text posteriors: how often each declared language and
each address suffix comes with each language, and each host's languages, smoothed towards its suffix and that towards
the whole corpus.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from dagview.llm._common import claim, column_bytes, map_texts, materialize, table

TABLE_BITS = 16
#: Trigrams overlap, so a text counts as at most so many independent ones, each for a part of itself.
MOST, PART = 80, 0.5
_LOWER = bytes(c + 32 if 65 <= c <= 90 else 32 if c < 65 or 91 <= c <= 96 or 123 <= c < 128 else c for c in range(256))


def trigrams(text: bytes) -> np.ndarray:
    """Hashed byte trigrams of a text, A-Z lowered, everything in ASCII that isn't a letter taken as a blank."""
    b = np.frombuffer(b" " + text.translate(_LOWER) + b" ", np.uint8).astype(np.uint32)
    codes = (b[:-2] << 16 | b[1:-1] << 8 | b[2:]) * np.uint32(2654435761)
    return codes[(b[1:-1] != 32)] >> np.uint32(32 - TABLE_BITS)


@dataclass
class TextModel:
    langs: list[str]
    weights: np.ndarray

    def evidence(self, text: bytes) -> tuple[np.ndarray, int]:
        """(log likelihood of each language, scaled to independent evidence; number of trigrams)."""
        codes = trigrams(text)
        if not len(codes):
            return np.zeros(len(self.langs)), 0
        return self.weights[codes].mean(0) * min(len(codes), MOST) * PART, len(codes)


def _train(declared: DataFrame, place: dict[str, int], shares: dict[str, int]) -> tuple[np.ndarray, np.ndarray]:
    """(trigram counts, rows) by language, over the rows whose hash is below their language's share of 2^30."""
    spark = declared.sparkSession
    limits = spark.createDataFrame([(g, place[g], n) for g, n in shares.items()], "declared string, at int, share long")
    part = F.pmod(F.xxhash64(F.col("id").cast("string"), "text", F.lit("fit")), F.lit(1 << 30))
    drawn = declared.join(F.broadcast(limits), "declared").where(part < F.col("share")).select("at", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        claim("langid")
        sums: dict[int, np.ndarray] = {}
        rows: dict[int, int] = {}
        for b in batches:
            for g, t in zip(b.column("at").to_pylist(), column_bytes(b, "text"), strict=True):
                v = sums.setdefault(g, np.zeros(1 << TABLE_BITS, np.int64))
                v += np.bincount(trigrams(t), minlength=len(v))
                rows[g] = rows.get(g, 0) + 1
        for g, v in sums.items():
            at = np.flatnonzero(v).astype(np.int32)
            n = np.append(v[at], rows[g])
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(n), g, np.int32)), pa.array(np.append(at, np.int32(-1))), pa.array(n)], ["lang", "i", "n"])

    total = drawn.mapInArrow(run, "lang int, i int, n long").groupBy("lang", "i").agg(F.sum("n").alias("n")).toArrow()
    g, i, n = (total.column(c).to_numpy() for c in ("lang", "i", "n"))
    counts, rows = np.zeros((1 << TABLE_BITS, len(place)), np.float32), np.zeros(len(place), np.int64)
    counts[i[i >= 0], g[i >= 0]] = n[i >= 0]
    rows[g[i < 0]] = n[i < 0]
    return counts, rows


def fit(docs: DataFrame, sample: int = 4000, least: int = 10) -> TextModel:
    """Train on about `sample` rows of each language; languages declared by fewer than `least` of all rows are left out.

    The model takes 256 KB a language in the driver and each worker, whatever the number of rows.
    """
    declared = docs.where(F.col("declared") != "").select("id", "declared", "text")
    known = {r["declared"]: r["count"] for r in declared.groupBy("declared").count().where(F.col("count") >= least).collect()}
    langs = sorted(known)
    if not langs:
        return TextModel([], np.zeros((1 << TABLE_BITS, 0), np.float32))
    place = {g: j for j, g in enumerate(langs)}
    counts, rows = _train(declared, place, {g: (1 << 30) if n <= sample else max(1, (sample << 30) // n) for g, n in known.items()})
    # Copies of one row share its hash and may all have stayed out; such a language is trained on all its rows.
    if scarce := [g for g in langs if rows[place[g]] < min(known[g], sample) // 2]:
        again, _ = _train(declared, place, dict.fromkeys(scarce, 1 << 30))
        at = [place[g] for g in scarce]
        counts[:, at] = again[:, at]
    counts += np.float32(0.05)
    counts /= counts.sum(0, dtype=np.float64).astype(np.float32)
    return TextModel(langs, np.log(counts, out=counts))


def softmax(x: np.ndarray) -> np.ndarray:
    e = np.exp(x - x.max())
    return e / e.sum()


def fused(docs: DataFrame, model: TextModel, host_weight: float = 20.0, suffix_weight: float = 50.0) -> DataFrame:
    """docs(id, text, declared, suffix, host) -> (id, lang, confidence, text_lang, n_trigrams).

    Posteriors of the text alone are kept as a small table; declared languages, suffixes and hosts are counted from it
    by grouped sums and joined back by Spark, which broadcasts a side only under its own size limit.
    """
    langs = model.langs
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def fn(batch: pa.RecordBatch) -> pa.RecordBatch:
        got = [shared.value.evidence(t) for t in column_bytes(batch, "text")]
        keep = [c for c in batch.schema.names if c != "text"]
        return pa.RecordBatch.from_arrays(
            [*[batch.column(c) for c in keep], pa.array([e.tolist() for e, _ in got], pa.list_(pa.float64())), pa.array([n for _, n in got], pa.int64())],
            [*keep, "evidence", "n_trigrams"],
        )

    kind = dict(docs.dtypes)["id"]
    seen = map_texts(docs.select("id", "declared", "suffix", "host", "text"), fn, f"id {kind}, declared string, suffix string, host string, evidence array<double>, n_trigrams long")
    seen = materialize(seen, "lang-text")
    top = F.array_max("evidence")
    likely = F.transform("evidence", lambda e: F.exp(e - top))
    norm = F.aggregate(likely, F.lit(0.0), lambda a, x: a + x)
    share = [F.when(F.col("n_trigrams") > 0, likely[i] / norm).otherwise(0.0) for i in range(len(langs))]

    def counted(by: list[str]) -> DataFrame:
        return seen.select(*by, *[s.alias(f"p{i}") for i, s in enumerate(share)]).groupBy(*by).agg(F.array(*[F.sum(f"p{i}") for i in range(len(langs))]).alias("c"))

    hosts = materialize(counted(["declared", "suffix", "host"]), "lang-hosts")
    summed = F.array(*[F.sum(F.col("c")[i]) for i in range(len(langs))]).alias("c")
    everywhere = np.array(hosts.agg(summed).first()["c"] or [1.0] * len(langs), float) + 1.0
    prior = everywhere / everywhere.sum()
    log = lambda c, i, g: F.log((c[i] + g * float(prior[i])) / F.lit(1.0))
    # log P(tag | language) up to a constant of the tag: log of the tag's smoothed language share over the prior.
    tags = hosts.groupBy("declared").agg(summed).select("declared", F.array(*[log(F.col("c"), i, 5.0) - float(np.log(prior[i])) for i in range(len(langs))]).alias("tag"))
    ends = hosts.groupBy("suffix").agg(summed).select("suffix", F.col("c").alias("sc"), F.aggregate("c", F.lit(0.0), lambda a, x: a + x).alias("sn"))
    suffix_share = [(F.col("sc")[i] + suffix_weight * float(prior[i])) / (F.col("sn") + suffix_weight) for i in range(len(langs))]
    per_host = hosts.groupBy("suffix", "host").agg(summed).join(ends, "suffix")
    n = F.aggregate("c", F.lit(0.0), lambda a, x: a + x)
    per_host = per_host.select("suffix", "host", F.array(*[F.log((F.col("c")[i] + host_weight * suffix_share[i]) / (n + host_weight)) for i in range(len(langs))]).alias("hp"))
    tags, per_host = materialize(tags, "lang-tags"), materialize(per_host, "lang-priors")
    joined = seen.join(tags, "declared", "left").join(per_host, ["suffix", "host"], "left")

    def decide(batch: pa.RecordBatch) -> pa.RecordBatch:
        out = []
        for e, t, h, declared, m in zip(*[batch.column(c).to_pylist() for c in ("evidence", "tag", "hp", "declared", "n_trigrams")], strict=True):
            e = np.array(e)
            x = e + np.array(h if h else np.log(prior))
            if t and declared:
                x = x + np.array(t)
            p = softmax(x)
            best = int(p.argmax())
            out.append((langs[best], float(p[best]), langs[int(e.argmax())] if m else None, m))
        cols = list(zip(*out, strict=True))
        return pa.RecordBatch.from_arrays(
            [batch.column("id"), *[pa.array(c, t) for c, t in zip(cols, (pa.string(), pa.float64(), pa.string(), pa.int64()), strict=True)]],
            ["id", "lang", "confidence", "text_lang", "n_trigrams"],
        )

    slim = joined.select("id", "evidence", "tag", "hp", "declared", "n_trigrams")
    return map_texts(slim, decide, f"id {kind}, lang string, confidence double, text_lang string, n_trigrams long")


def _tidy(c: Column) -> Column:
    return F.coalesce(F.lower(F.regexp_extract(c, r"^\s*([A-Za-z]+)", 1)), F.lit(""))


def identify(docs: DataFrame, id_col: str, text: Column, declared: Column, suffix: Column, host: Column, least_confidence: float = 0.5) -> DataFrame:
    """(id_col, lang, confidence, text_lang, kept) for every row.

    A row is rejected when its text has no letters at all or no language reaches least_confidence. Null and empty texts
    are decided by the other evidence and rejected; null declared languages, suffixes and hosts count as unknown;
    repeated rows come back as often as they are; an empty table, or one in which no language is declared often
    enough to train on, gives no language (null, rejected). Other columns are ignored.
    """
    rows = docs.select(F.col(id_col).alias("id"), text.alias("text"), _tidy(declared).alias("declared"), F.coalesce(suffix, F.lit("")).alias("suffix"), F.coalesce(host, F.lit("")).alias("host"))
    model = fit(rows)
    if not model.langs:
        empty = rows.select("id", F.lit(None).cast("string").alias("lang"), F.lit(0.0).alias("confidence"), F.lit(None).cast("string").alias("text_lang"), F.lit(False).alias("kept"))
        return empty.withColumnRenamed("id", id_col)
    out = fused(rows, model).withColumn("kept", (F.col("n_trigrams") > 0) & (F.col("confidence") >= least_confidence))
    return out.select(F.col("id").alias(id_col), "lang", "confidence", "text_lang", "kept")


def identify_documents(docs: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """documents: `lang` is what their mark-up declares, `source` their host; a host's last label is its suffix."""
    return identify(docs, id_col, F.col("text"), F.col("lang"), F.regexp_extract("source", r"\.([A-Za-z]+)$", 1), F.col("source"))


def identify_pages(pages: DataFrame) -> DataFrame:
    """pages: text without mark-up, the html element's lang attribute, the address's host and top-level domain."""
    visible = F.regexp_replace(F.regexp_replace("html", r"(?is)<(script|style|nav)\b.*?</\1>|<!--.*?-->", " "), r"<[^>]*>", " ")
    host = F.lower(F.regexp_extract("url", r"^[a-z]+://([^/?#:]+)", 1))
    return identify(pages, "page_id", visible, F.regexp_extract("html", r"(?i)<html[^>]*\blang=[\"']?([A-Za-z-]+)", 1), F.regexp_extract(host, r"\.([a-z]+)$", 1), host)


def op7_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return identify_documents(table(spark, sf_dir, "documents"))


def langid_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return identify_pages(table(spark, sf_dir, "pages"))
