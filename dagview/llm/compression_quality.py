"""Quality by compression: two zstandard dictionaries, of good and of bad text; which one helps more is the score.

Texts are compressed in blocks, each on its own with either dictionary, so that a dictionary counts for as much at the
end of a long text as at its start. The normalised size difference of the whole text and that of its worst block,
with the sizes per byte, go through a logistic calibration, fitted on labelled documents that the dictionaries haven't seen.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dagview.llm._common import column_bytes, fold, hash_sample, map_texts, table

BLOCK = 1024
LEVEL = 3
#: Numbers a text gives the calibration.
N = 4


@dataclass
class CompressionModel:
    good: bytes
    bad: bytes
    weights: list[float]
    centre: list[float]
    spread: list[float]
    _coders: tuple | None = field(default=None, repr=False, compare=False)

    def __getstate__(self) -> dict:
        return self.__dict__ | {"_coders": None}

    def coders(self):
        if self._coders is None:
            self._coders = tuple(
                zstandard.ZstdCompressor(level=LEVEL, dict_data=_dictionary(d), write_content_size=False, write_dict_id=False) for d in (self.good, self.bad)
            )
        return self._coders

    def features(self, text: bytes) -> list[float]:
        """[difference over the text, worst block's difference, log sizes per byte of the text and of its densest block].

        Differences are (bad - good) / (bad + good) sizes; the sizes tell text that only repeats itself.
        """
        good, bad = self.coders()
        g, b, worst, dense = 0, 0, 1.0, 9.0
        for at in range(0, max(1, len(text)), BLOCK):
            cut = text[at : at + BLOCK]
            x, y = len(good.compress(cut)), len(bad.compress(cut))
            g, b = g + x, b + y
            if len(cut) >= BLOCK // 2 or at == 0:
                worst = min(worst, (y - x) / (y + x))
                dense = min(dense, (x + y) / (2 * len(cut) + 40))
        return [(b - g) / (b + g), worst, float(np.log((g + b) / (2 * len(text) + 40))), float(np.log(dense))]

    def score(self, text: bytes) -> float:
        x = (np.array(self.features(text)) - self.centre) / self.spread
        z = self.weights[0] + float(x @ self.weights[1:])
        return float(1 / (1 + np.exp(-np.clip(z, -30, 30))))


def _dictionary(data: bytes) -> zstandard.ZstdCompressionDict:
    d = zstandard.ZstdCompressionDict(data) if data[:4] == b"\x37\xa4\x30\xec" else zstandard.ZstdCompressionDict(data or b" ", zstandard.DICT_TYPE_RAWCONTENT)
    d.precompute_compress(LEVEL)
    return d


def train_dictionary(samples: list[bytes], size: int = 64 << 10) -> bytes:
    """A trained dictionary, or the samples themselves where they are too few to train one."""
    try:
        return zstandard.train_dictionary(size, samples).as_bytes()
    except zstandard.ZstdError:
        return b"".join(samples)[-size:]


def calibrate(x: np.ndarray, y: np.ndarray, l2: float = 1e-2) -> tuple[list[float], list[float], list[float]]:
    """Logistic regression by Newton's method on standardised features: weights, centres, spreads."""
    centre, spread = x.mean(0), x.std(0) + 1e-9
    a = np.c_[np.ones(len(x)), (x - centre) / spread]
    w = np.zeros(a.shape[1])
    for _ in range(60):
        p = 1 / (1 + np.exp(-np.clip(a @ w, -30, 30)))
        h = (a * (p * (1 - p))[:, None]).T @ a + l2 * np.eye(len(w))
        step = np.linalg.solve(h, a.T @ (p - y) + l2 * w)
        w -= np.clip(step, -4, 4)
        if np.abs(step).max() < 1e-9:
            break
    return w.tolist(), centre.tolist(), spread.tolist()


def fit(docs: DataFrame, labels: DataFrame, learn, per_class: int = 1500, blocks: int = 8) -> CompressionModel:
    """Fit on at most per_class good and per_class bad documents, drawn by hash from the labelled rows where learn holds.

    Half of them give the dictionaries up to `blocks` evenly spread blocks each; whole texts of the other half calibrate,
    weighted back to the classes' shares among all labelled rows. With one class only, the score is that class's share.
    """
    known = labels.where(learn & F.col("quality").isNotNull()).groupBy("doc_id").agg(F.max("quality").alias("quality"))
    counts = {r["quality"]: r["count"] for r in known.groupBy("quality").count().collect()}
    drawn = [hash_sample(known.where(F.col("quality") == q), "doc_id", per_class) for q in (0, 1)]
    ids = docs.sparkSession.createDataFrame(drawn[0].unionByName(drawn[1]).collect(), "doc_id long, quality int")
    own = docs.select("doc_id", "text").join(F.broadcast(ids), "doc_id").withColumn("half", F.pmod(F.xxhash64("doc_id", F.lit("half")), F.lit(2)))

    def cut(batch: pa.RecordBatch) -> pa.RecordBatch:
        q, out = [], []
        for label, t in zip(batch.column("quality").to_pylist(), column_bytes(batch, "text"), strict=True):
            n = max(1, len(t) // BLOCK)
            for k in sorted({i * n // blocks for i in range(blocks)}):
                q.append(label)
                out.append(t[k * BLOCK : (k + 1) * BLOCK])
        return pa.RecordBatch.from_arrays([pa.array(q, pa.int32()), pa.array(out, pa.binary())], ["quality", "block"])

    parts = map_texts(own.where("half = 0").select("quality", "text"), cut, "quality int, block binary").collect()
    samples = {q: sorted(bytes(r["block"]) for r in parts if r["quality"] == q and r["block"]) for q in (0, 1)}
    share = counts.get(1, 0) / max(1, sum(counts.values()))
    if not samples[0] or not samples[1]:
        p = min(0.999, max(0.001, share if counts else 0.5))
        return CompressionModel(b" ", b" ", [float(np.log(p / (1 - p))), *[0.0] * N], [0.0] * N, [1.0] * N)
    model = CompressionModel(train_dictionary(samples[1]), train_dictionary(samples[0]), [0.0] * (N + 1), [0.0] * N, [1.0] * N)

    def feats(batch: pa.RecordBatch) -> pa.RecordBatch:
        x = [model.features(t) for t in column_bytes(batch, "text")]
        return pa.RecordBatch.from_arrays([batch.column("quality"), pa.array(x, pa.list_(pa.float64()))], ["quality", "x"])

    rows = map_texts(own.where("half = 1").select("quality", "text"), feats, "quality int, x array<double>").collect()
    rows = sorted((r["quality"], *r["x"]) for r in rows)
    y = np.array([r[0] for r in rows], float)
    if 0 < y.sum() < len(y):
        w, model.centre, model.spread = calibrate(np.array([r[1:] for r in rows]), y)
        drawn_odds = y.sum() / (len(y) - y.sum())
        w[0] += float(np.log(share / (1 - share) / drawn_odds))
        model.weights = w
    return model


def score(docs: DataFrame, model: CompressionModel) -> DataFrame:
    """(doc_id, score) of every whole text. No shuffle; the model is two dictionaries of bounded size."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def fn(batch: pa.RecordBatch) -> pa.RecordBatch:
        m = shared.value
        return pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array([m.score(t) for t in column_bytes(batch, "text")], pa.float64())], ["doc_id", "score"])

    return map_texts(docs.select("doc_id", "text"), fn, f"doc_id {dict(docs.dtypes)['doc_id']}, score double")


def classify(docs: DataFrame, labels: DataFrame, threshold: float = 0.7) -> DataFrame:
    """doc_id, held_out, score, predicted for every row of docs.

    Null texts count as empty and are scored like any other; repeated rows score alike; rows without doc_id are never
    learnt from; an empty table gives an empty result, empty labels a constant 0.5; extra columns are ignored.
    """
    held = fold("doc_id", 4) == 2
    scored = score(docs, fit(docs, labels, ~held))
    return scored.select("doc_id", held.alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def op4_compression_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
