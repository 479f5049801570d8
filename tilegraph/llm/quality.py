"""Quality classifier: cumulative-link regression on graded ratings.

A document has grade 0 (toxic), 1 (poor) or 2 (good). One weight vector over
hashed words and text shapes gives a score; ordered thresholds t0 < t1 cut the
score into grades by P(grade > k) = sigmoid(score - t_k). The expected grade
is the sum of these tails, and a document is selected by its top tail.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

BITS = 18
FIT_ROWS = 12_000
_TOKEN = re.compile(r"\w+|[^\w\s]+")


def features(text: str | None, memory: dict[str, int], bits: int = BITS) -> np.ndarray:
    """Distinct hashed word and symbol forms plus coarse shapes, as sorted bucket numbers.

    The whole text counts; null and empty texts have the shape buckets only.
    """
    tokens = _TOKEN.findall(text) if text else []
    forms = set(map(str.lower, set(tokens)))
    if len(memory) > 500_000:
        memory.clear()
    mask, out = (1 << bits) - 1, set()
    for f in forms:
        b = memory.get(f)
        if b is None:
            b = memory[f] = zlib.crc32(f.encode("utf-8", "surrogatepass")) & mask
        out.add(b)
    n = max(1, len(tokens))
    words = text.split() if text else []
    shapes = (
        f"\x00types:{len(forms) * 8 // n}", f"\x00length:{len(tokens).bit_length()}",
        f"\x00capitals:{sum(w.isupper() and len(w) > 1 for w in words) * 4 // max(1, len(words))}",
        f"\x00symbols:{sum(not w[-1].isalnum() for w in words) * 4 // max(1, len(words))}",
    )
    out.update(zlib.crc32(s.encode()) & mask for s in shapes)
    return np.array(sorted(out), np.uint32)


@dataclass
class OrdinalModel:
    """``weights`` by bucket and ordered ``cuts``; ``cuts`` is empty for a model that selects all."""

    weights: np.ndarray
    cuts: np.ndarray

    def tails(self, score: np.ndarray) -> np.ndarray:
        """P(grade > k) for each cut, one row per score."""
        return 1 / (1 + np.exp(np.clip(self.cuts[None, :] - np.asarray(score)[:, None], -40, 40)))


def fit(rows: list[np.ndarray], grades: np.ndarray, bits: int = BITS, passes: int = 60, rate: float = 0.2, decay: float = 1e-5, least_z: float = 5.0) -> OrdinalModel:
    """Maximum likelihood of the cumulative-link model by adaptive gradients.

    Only buckets whose presence shifts some tail share by ``least_z`` standard
    errors get a weight, so that rare words are not learnt by heart. Without
    rows, or with one grade only, the model has no cut. The order of the rows
    fixes the result.
    """
    grades = np.asarray(grades, np.int64)
    if len(rows) == 0 or grades.min() == grades.max():
        return OrdinalModel(np.zeros(1 << bits, np.float32), np.zeros(0))
    levels = int(grades.max())
    docs_of = np.bincount(np.concatenate(rows), minlength=1 << bits)
    telling = np.zeros(1 << bits, bool)
    for k in range(levels):
        above = np.bincount(np.concatenate([r for r, g in zip(rows, grades, strict=True) if g > k] or [np.zeros(0, np.int64)]), minlength=1 << bits)
        p = (grades > k).mean()
        telling |= np.abs(above - docs_of * p) >= least_z * np.sqrt(np.maximum(docs_of, 1) * p * (1 - p)) + 1e-9
    rows = [r[telling[r]] for r in rows]
    w, g2 = np.zeros(1 << bits), np.full(1 << bits, 1e-8)
    share = np.array([(grades > k).mean() for k in range(levels)]).clip(1e-3, 1 - 1e-3)
    theta, t2 = -np.log(share / (1 - share)), np.full(levels, 1e-8)
    order, rng = np.arange(len(rows)), np.random.default_rng(0)
    for _ in range(passes):
        rng.shuffle(order)
        for lo in range(0, len(order), 128):
            pick = order[lo : lo + 128]
            at = np.concatenate([rows[i] for i in pick]).astype(np.int64)
            who = np.repeat(np.arange(len(pick)), [len(rows[i]) for i in pick])
            scale = 1 / np.sqrt(np.maximum(1, np.bincount(who, minlength=len(pick))))
            score = np.bincount(who, weights=w[at], minlength=len(pick)) * scale
            y = grades[pick]
            upper = np.where(y == levels, 1.0, _sigmoid(np.r_[theta, 0][np.minimum(y, levels - 1)] - score))
            lower = np.where(y == 0, 0.0, _sigmoid(theta[np.maximum(y - 1, 0)] - score))
            p = np.maximum(upper - lower, 1e-9)
            du, dl = np.where(y == levels, 0, upper * (1 - upper)), np.where(y == 0, 0, lower * (1 - lower))
            back = (du - dl) / p  # d(-log p) / d(score)
            uniq, where = np.unique(at, return_inverse=True)
            grad = np.bincount(where, weights=(back * scale)[who]) / len(pick) + decay * w[uniq]
            g2[uniq] += grad * grad
            w[uniq] -= rate * grad / np.sqrt(g2[uniq])
            tg = np.zeros(levels)
            np.add.at(tg, np.minimum(y, levels - 1), np.where(y == levels, 0, -du / p))
            np.add.at(tg, np.maximum(y - 1, 0), np.where(y == 0, 0, dl / p))
            tg /= len(pick)
            t2 += tg * tg
            theta = np.maximum.accumulate(theta - 0.1 * tg / np.sqrt(t2) + np.arange(levels) * 1e-9)
    return OrdinalModel(w.astype(np.float32), theta)


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(np.clip(-x, -40, 40)))


def score_of(model: OrdinalModel, at: np.ndarray) -> float:
    """Root-scaled sum of the weights a document's buckets have."""
    w = model.weights[at]
    used = np.count_nonzero(w)
    return float(w.sum(dtype=np.float64) / np.sqrt(max(1, used)))


def grade_column():
    """Grade of a labelled row: 0 toxic, 1 poor, 2 good; null without labels."""
    return F.when(F.col("toxic") == 1, 0).when(F.col("quality") == 0, 1).when(F.col("quality") == 1, 2)


def train(docs: DataFrame, labels: DataFrame, fit_rows: int = FIT_ROWS, bits: int = BITS) -> OrdinalModel:
    """Fit on at most ``fit_rows`` labelled rows, those with the smallest hash of doc_id.

    Only their bucket numbers come to the driver. Labels without a doc_id, a
    rating or a document are left out.
    """
    graded = labels.select(F.col("doc_id").cast("long").alias("__id"), grade_column().alias("grade")).dropna()
    picked = graded.groupBy("__id").agg(F.min("grade").alias("grade")).orderBy(F.xxhash64("__id"), "__id").limit(fit_rows)

    def bucket(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        memory: dict[str, int] = {}
        for b in batches:
            packed = [features(t, memory, bits).tobytes() for t in b.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(packed, pa.binary())], names=["id", "grade", "at"])

    base = docs.select(F.col("doc_id").cast("long").alias("id"), "text")
    rows = base.join(F.broadcast(picked), base.id == picked["__id"]).select("id", "grade", "text")
    got = sorted(rows.mapInArrow(bucket, "id long, grade int, at binary").collect(), key=lambda r: (r["id"], bytes(r["at"])))
    return fit([np.frombuffer(bytes(r["at"]), np.uint32) for r in got], np.array([r["grade"] for r in got], np.int64), bits)


def _scorer(weights: bytes, cuts: bytes, bits: int, keep_at: float):
    model = OrdinalModel(np.frombuffer(weights, np.float32), np.frombuffer(cuts, np.float64))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        memory: dict[str, int] = {}
        for b in batches:
            score = np.array([score_of(model, features(t, memory, bits)) for t in b.column(b.num_columns - 1).to_pylist()])
            tails = model.tails(score)
            top = tails[:, -1] if tails.shape[1] else np.ones(len(score))
            new = [pa.array(score), pa.array(tails.sum(axis=1)), pa.array(top), pa.array(top >= keep_at)]
            yield pa.RecordBatch.from_arrays([*b.columns[:-1], *new], names=[*b.schema.names[:-1], "score", "expected_grade", "top_tail", "selected"])

    return run


def rated(docs: DataFrame, labels: DataFrame, keep_at: float = 0.5, fit_rows: int = FIT_ROWS, bits: int = BITS) -> DataFrame:
    """(doc_id, score, expected_grade, top_tail, selected) of every row of ``docs``.

    ``selected`` is top_tail >= keep_at, the probability of the best grade. Null
    and empty texts are scored by their shape alone. Without usable labels every
    row is selected with tail 1. Repeated rows are rated each; further columns
    are ignored; an empty table gives an empty result.
    """
    model = train(docs, labels, fit_rows, bits)
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(
        _scorer(model.weights.tobytes(), model.cuts.tobytes(), bits, keep_at),
        "doc_id long, score double, expected_grade double, top_tail double, selected boolean",
    )


def keep_rated(docs: DataFrame, labels: DataFrame, keep_at: float = 0.5, fit_rows: int = FIT_ROWS, bits: int = BITS) -> DataFrame:
    """The rows of ``docs`` that ``rated`` selects, all their columns as they were."""
    from pyspark.sql import types as T

    model = train(docs, labels, fit_rows, bits)
    rate = _scorer(model.weights.tobytes(), model.cuts.tobytes(), bits, keep_at)

    def run(batches):
        for b in batches:
            flagged = next(iter(rate(iter([pa.RecordBatch.from_arrays([b.column(b.schema.get_field_index("text"))], names=["text"])]))))
            yield b.filter(flagged.column(flagged.num_columns - 1))

    return docs.mapInArrow(run, T.StructType(docs.schema.fields))


def op2_quality_classifier(spark, sf_dir: str) -> DataFrame:
    docs, labels = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("documents", "labels"))
    return rated(docs, labels).withColumnRenamed("selected", "kept")
