"""Toxicity by non-negative positive-unlabelled learning: numpy logistic classifiers on presence of words and word beginnings.

Confirmed toxic documents are the positives, everything else is unlabelled. The risk of the negative class is estimated
as unlabelled risk minus prior times positive risk and never let below zero: where its estimate is negative, the
step goes uphill on it instead; at the end the bias is set so that the unlabelled scores average to the prior. The prior is the share of toxic ones among all labelled rows of the learning folds.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dagview.llm._common import column_bytes, fold, hash_sample, map_texts, slices, table

_EDGES = re.compile(rb"[^a-z0-9\x80-\xff]+")


def words_of(text: bytes) -> set[bytes]:
    """Distinct words: A-Z lowered, split wherever no ASCII letter, digit or non-ASCII byte stands."""
    return set(text.lower().translate(_TO_BLANK).split())


_TO_BLANK = bytes(c if _EDGES.sub(b"", bytes([c])) or 65 <= c <= 90 else 32 for c in range(256))


def features_of(text: bytes) -> set[str]:
    """Whole words (`word`), beginnings of words (`^begin`), and beginnings that several distinct words have (`*begin`)."""
    words = [w.decode(errors="replace") for w in words_of(text)]
    out = set(words)
    for n in BEGINNINGS:
        begun = [w[:n] for w in words if len(w) > n]
        once = set(begun)
        out.update(["^" + b for b in once])
        if len(once) < len(begun):
            seen: set[str] = set()
            out.update(["*" + b for b in begun if b in seen or seen.add(b)])
    return out


#: Lengths of the word beginnings that are looked at.
BEGINNINGS = (4, 5, 6, 7)


@dataclass
class PuModel:
    """Weights of chosen features, a bias, and the logistic link."""

    weights: dict[str, float]
    bias: float

    def score(self, text: bytes) -> float:
        s = self.bias
        if self.weights:
            s += sum(map(self.weights.__getitem__, self.weights.keys() & features_of(text)))
        return float(1 / (1 + np.exp(-np.clip(s, -30, 30))))


def nnpu(xp: np.ndarray, xu: np.ndarray, prior: float, steps: int = 800, rate: float = 0.1, l2: float = 1e-5) -> tuple[np.ndarray, float]:
    """Weights and bias that minimise the non-negative risk with the logistic loss, by Adam on all rows of the sample."""
    d = xp.shape[1]
    theta, m, v = np.zeros(d + 1), np.zeros(d + 1), np.zeros(d + 1)
    theta[-1] = np.log(prior / (1 - prior))

    def side(x: np.ndarray, z: np.ndarray, y: int) -> tuple[float, np.ndarray]:
        g = 1 / (1 + np.exp(-np.clip(z, -30, 30))) - (y > 0)
        return float(np.logaddexp(0, -y * z).mean()), np.append(x.T @ g, g.sum()) / len(x)

    for t in range(1, steps + 1):
        zp, zu = xp @ theta[:-1] + theta[-1], xu @ theta[:-1] + theta[-1]
        _, gp = side(xp, zp, 1)
        rp, gn = side(xp, zp, -1)
        ru, gu = side(xu, zu, -1)
        negative = ru - prior * rp
        grad = prior * gp + (gu - prior * gn) if negative >= 0 else -(gu - prior * gn)
        grad[:-1] += l2 * theta[:-1]
        m, v = 0.9 * m + 0.1 * grad, 0.999 * v + 0.001 * grad**2
        theta -= rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
    return theta[:-1], level(xu @ theta[:-1], prior)


def level(z: np.ndarray, prior: float) -> float:
    """The bias under which the unlabelled rows' mean score is the class prior."""
    low, high = -30.0, 30.0
    for _ in range(60):
        mid = (low + high) / 2
        low, high = (mid, high) if (1 / (1 + np.exp(-np.clip(z + mid, -30, 30)))).mean() < prior else (low, mid)
    return (low + high) / 2


def _key(feature: str) -> int:
    return xxhash.xxh3_64_intdigest(feature) - (1 << 63)


def feature_counts(drawn: DataFrame) -> DataFrame:
    """(key, p, u): in how many positive and unlabelled sample documents each feature stands."""

    def run(batches):
        for batch in batches:
            for piece in slices(batch, 256):
                sides: dict[int, list[int]] = {0: [], 1: []}
                for label, t in zip(piece.column("positive").to_pylist(), column_bytes(piece, "text"), strict=True):
                    sides[label] += [_key(f) for f in features_of(t)]
                for label, keys in sides.items():
                    k, c = np.unique(np.array(keys, np.int64), return_counts=True)
                    p, u = (c, np.zeros_like(c)) if label else (np.zeros_like(c), c)
                    yield pa.RecordBatch.from_arrays([pa.array(k), pa.array(p), pa.array(u)], ["key", "p", "u"])

    each = drawn.select("positive", "text").mapInArrow(run, "key long, p long, u long")
    return each.groupBy("key").agg(F.sum("p").alias("p"), F.sum("u").alias("u"))


def presence(drawn: DataFrame, keys: list[int]) -> tuple[np.ndarray, np.ndarray, dict[int, str]]:
    """Labels and 0/1 rows of the sample over the chosen features, and the features' texts."""
    place = {k: i for i, k in enumerate(keys)}

    def fn(batch: pa.RecordBatch) -> pa.RecordBatch:
        rows = [[f for f in features_of(t) if _key(f) in place] for t in column_bytes(batch, "text")]
        return pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("positive"), pa.array(rows, pa.list_(pa.string()))], ["doc_id", "positive", "f"])

    got = sorted(map_texts(drawn.select("doc_id", "positive", "text"), fn, "doc_id long, positive int, f array<string>").collect(), key=lambda r: (r["positive"], r["doc_id"]))
    x, names = np.zeros((len(got), len(keys))), {}
    for i, r in enumerate(got):
        for f in r["f"]:
            j = place[_key(f)]
            x[i, j], names[j] = 1, f
    return np.array([r["positive"] for r in got], int), x, names


def fit(docs: DataFrame, labels: DataFrame, learn, positives: int = 2000, unlabelled: int = 4000, features: int = 400, z: float = 4.0) -> PuModel:
    """Fit on at most `positives` toxic and `unlabelled` other documents, drawn by hash from the rows where learn holds.

    Features are words and beginnings whose share among the positives exceeds that among the unlabelled by z standard errors. Without
    a positive, the model says the prior everywhere.
    """
    known = labels.where(learn & F.col("toxic").isNotNull()).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    total = known.agg(F.count("*").alias("n"), F.sum("toxic").alias("p")).first()
    prior = min(0.5, max(1e-3, (total["p"] or 0) / max(1, total["n"])))
    pos = hash_sample(known.where("toxic = 1").select("doc_id"), "doc_id", positives).withColumn("positive", F.lit(1))
    unl = hash_sample(docs.where(learn & F.col("doc_id").isNotNull()).select("doc_id"), "doc_id", unlabelled).withColumn("positive", F.lit(0))
    ids = docs.sparkSession.createDataFrame(pos.unionByName(unl).collect(), "doc_id long, positive int")
    drawn = docs.select("doc_id", "text").join(F.broadcast(ids), "doc_id")
    n = {r["positive"]: r["count"] for r in ids.groupBy("positive").count().collect()}
    a, b = n.get(1, 0), n.get(0, 0)
    if not a or not b:
        return PuModel({}, float(np.log(prior / (1 - prior))))
    pool = (F.col("p") + F.col("u") + 1) / (a + b + 2)
    lift = (F.col("p") / a - F.col("u") / b) / F.sqrt(pool * (1 - pool) * (1 / a + 1 / b))
    counted = feature_counts(drawn).where("p >= 3").withColumn("lift", lift).where(f"lift >= {z} AND p / {a} >= 2 * (u + 1) / {b}")
    keys = [r["key"] for r in counted.orderBy(F.desc("lift"), "key").limit(features).collect()]
    y, x, names = presence(drawn, keys)
    w, bias = nnpu(x[y == 1], x[y == 0], prior)
    return PuModel({names[j]: float(w[j]) for j in sorted(names)}, bias)


def score(docs: DataFrame, model: PuModel, column: str = "score") -> DataFrame:
    """(doc_id, score) of every whole text; null and empty texts score by the bias alone. No shuffle."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def fn(batch: pa.RecordBatch) -> pa.RecordBatch:
        m = shared.value
        return pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array([m.score(t) for t in column_bytes(batch, "text")], pa.float64())], ["doc_id", column])

    return map_texts(docs.select("doc_id", "text"), fn, f"doc_id {dict(docs.dtypes)['doc_id']}, {column} double")


def classify(docs: DataFrame, labels: DataFrame, threshold: float = 0.5) -> DataFrame:
    """doc_id, held_out, score, predicted for every row of docs.

    Repeated and tied rows are scored alike; a null doc_id is never learnt from and counts as held out = null; empty
    tables give empty results (or, for empty labels, the smallest prior); extra columns are ignored.
    """
    held = fold("doc_id", 5) == 0
    scored = score(docs, fit(docs, labels, ~held))
    return scored.select("doc_id", held.alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def op2_pu_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
