"""Language identification with a blended-spectrum string kernel.

A text is the set of its byte n-grams (n = 1 to 4, A-Z and other letters lowered), hashed to WIDTH presence bits; the
kernel of two texts is the cosine of their presence vectors.  A Nystroem map over LANDMARKS training texts and
one-versus-rest kernel ridge regression are fitted on a bounded sample (at most SAMPLE texts in all, dealt evenly over the
languages, chosen by hash of doc_id); every text is scored whole, in batched matrix products.

A text that is null or has no letter gets `und` and score 0.  Rows without a lang or text, and held-out rows, teach nothing;
lang, source and doc_id are never inputs of a prediction.  Without any training row all predictions are `und`.  Repeated
rows get equal answers; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StringType, StructField, StructType

from coreforest.llm import tokens, vec

WIDTH = 8192
GRAMS = (1, 2, 3, 4)
LANDMARKS = 256
SAMPLE = 2400
RIDGE = 1e-2
FOLDS, HELD = 4, 2
UND = "und"


def presence(texts: pa.Array, width: int = WIDTH) -> np.ndarray:
    """A bool row of n-gram bits for each text."""
    raw, off = vec.text_bytes(pc.utf8_lower(texts.fill_null("") if texts.null_count else texts))
    n = len(off) - 1
    out = np.zeros((n, width), dtype=bool)
    owner = np.repeat(np.arange(n, dtype=np.int64) * width, np.diff(off))
    code = np.zeros(len(raw), np.uint32)
    for k in range(1, max(GRAMS) + 1):
        m = len(raw) - k + 1
        if m <= 0:
            break
        code = code[:m] * np.uint32(257) + raw[k - 1 :].astype(np.uint32) + np.uint32(1)
        if k in GRAMS:
            inside = owner[:m] == owner[k - 1 :]
            h = code * np.uint32(2654435761)
            h ^= h >> np.uint32(15)
            h = h * np.uint32(2246822519)
            out.reshape(-1)[(owner[:m] + (h >> np.uint32(16)) % np.uint32(width))[inside]] = True
    return out


@dataclass
class Model:
    classes: list[str]
    landmarks: bytes  # packed bits, a row each
    weights: np.ndarray  # landmarks x classes
    width: int = WIDTH

    def scorer(self):
        """A function from presence rows to class scores; the landmark matrix is unpacked once."""
        marks = np.unpackbits(np.frombuffer(self.landmarks, np.uint8).reshape(len(self.weights), -1), axis=1).astype(np.float32)
        scale = 1 / np.sqrt(np.maximum(marks.sum(axis=1), 1))
        right, weights = np.ascontiguousarray((marks * scale[:, None]).T), self.weights.astype(np.float32)

        def score(bits: np.ndarray) -> np.ndarray:
            x = bits.astype(np.float32)
            return (x @ right) / np.sqrt(np.maximum(x.sum(axis=1), 1))[:, None] @ weights

        return score


def fit(bits: np.ndarray, labels: list[str], landmarks: int = LANDMARKS, ridge: float = RIDGE) -> Model:
    """Nystroem features over evenly spread landmarks, then ridge regression for each class against the rest."""
    classes = sorted(set(labels))
    y = np.array([[float(label == c) for c in classes] for label in labels])
    order = np.argsort([labels[: i + 1].count(labels[i]) for i in range(len(labels))], kind="stable")  # round robin over classes
    marks = order[:landmarks]
    x = bits.astype(np.float64)
    x /= np.sqrt(np.maximum(x.sum(axis=1, keepdims=True), 1))
    cross = x @ x[marks].T
    values, vectors = np.linalg.eigh(cross[marks])
    keep = values > 1e-8 * values.max()
    root = vectors[:, keep] / np.sqrt(values[keep])
    z = cross @ root
    w = np.linalg.solve(z.T @ z + ridge * len(z) / 100 * np.eye(z.shape[1]), z.T @ y)
    return Model(classes, np.packbits(bits[marks], axis=1).tobytes(), root @ w, bits.shape[1])


def held_out() -> Column:
    return F.coalesce(F.crc32(F.encode(F.col("doc_id").cast("string"), "UTF-8")) % FOLDS == HELD, F.lit(False))


def train(docs: DataFrame, sample: int = SAMPLE) -> Model | None:
    """The model from labelled rows that are not held out; more than `sample` languages raise."""
    able = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & F.col("doc_id").isNotNull() & ~held_out())
    found = able.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).limit(sample + 1).collect()
    if len(found) > sample:
        raise ValueError(f"more than {sample} languages")
    # an Arrow table: rows of Python would start a second set of Python workers on the executors, which stays
    quota = {"lang": pa.array([r["lang"] for r in found], pa.string()), "n": pa.array([r["n"] for r in found], pa.int64()), "each": pa.array([sample // len(found) for _ in found], pa.int64())}
    counts = docs.sparkSession.createDataFrame(pa.table(quota))
    draw = F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30))
    drawn = able.select("doc_id", "lang", "text").join(F.broadcast(counts), "lang").where(draw < (1.3 * F.col("each") + 20) / F.col("n") * (1 << 30))

    def features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokens.forget()
        for batch in batches:
            for part in vec.slices(batch, "text"):
                bits = np.packbits(presence(part.column("text")), axis=1)
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("lang"), part.column("each"), pa.array([b.tobytes() for b in bits], pa.binary())], names=["doc_id", "lang", "each", "bits"])

    rows = drawn.select("doc_id", "lang", "each", "text").mapInArrow(vec.lean(features), "doc_id long, lang string, each long, bits binary")
    rank = F.row_number().over(Window.partitionBy("lang").orderBy(F.xxhash64("doc_id"), "doc_id", "bits"))
    got = rows.withColumn("rank", rank).where("rank <= each").select("lang", "bits", "rank").collect()  # at most `sample` rows of WIDTH bits
    if not got:
        return None
    got.sort(key=lambda r: (r["rank"], r["lang"]))
    bits = np.unpackbits(np.frombuffer(b"".join(bytes(r["bits"]) for r in got), np.uint8).reshape(len(got), -1), axis=1).astype(bool)
    return fit(bits, [r["lang"] for r in got])


def predict_column(texts: pa.Array, model: Model | None, score, chunk: int = 256) -> tuple[list[str], np.ndarray]:
    """Predicted language and score (0 to 1) of each text."""
    n = len(texts)
    names, best = [UND] * n, np.zeros(n)
    if model is None:
        return names, best
    for at in range(0, n, chunk):
        part = texts.slice(at, chunk)
        out = score(presence(part, model.width))
        top = out.argmax(axis=1)
        for i, text in enumerate(part.to_pylist()):
            if text and any(c.isalpha() for c in text):
                names[at + i] = model.classes[top[i]]
                best[at + i] = min(1.0, max(0.0, float(out[i, top[i]])))
    return names, best


def with_language(docs: DataFrame, model: Model | None) -> DataFrame:
    """Every row and column of `docs` plus lang_pred and lang_score (columns of these names are replaced)."""
    spark = docs.sparkSession
    shared = spark.sparkContext.broadcast(model)
    docs = docs.drop("lang_pred", "lang_score")

    def predict(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokens.forget()
        model = shared.value
        score = model.scorer() if model else None
        for batch in batches:
            for part in vec.slices(batch, "text"):
                names, best = predict_column(part.column("text"), model, score)
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(names, pa.string()), pa.array(best, pa.float64())], names=[*part.schema.names, "lang_pred", "lang_score"])

    return docs.mapInArrow(vec.lean(predict), StructType([*docs.schema.fields, StructField("lang_pred", StringType()), StructField("lang_score", DoubleType())]))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    model = train(docs)
    out = with_language(docs.select("doc_id", "text", held_out().alias("held_out")), model)
    return out.select("doc_id", "held_out", "lang_pred", F.col("lang_score").alias("score"))
