"""Ordinal cumulative-link regression on graded ratings, over hashed text features.

One weight vector scores a document; ordered thresholds turn the score s into P(grade <= j) = 1 / (1 + exp(s - t_j)).
Features are the hashes of a document's distinct words (ASCII letters lower-cased, ASCII punctuation as space) and of a
few bucketed shape measures (upper-case share, symbol share, share of different words, length). The fit reads at
most SAMPLE rated documents (of the smallest hashes of their ids) and SAMPLE_BYTES of features, and is a proximal
gradient method with an L1 penalty in one task, from which only the model comes to the driver; scoring covers every
document in its partition, without a shuffle.

Defined results: null and empty texts have shape features only; ratings with a null id or grade are ignored; equal
ratings of equal documents count once, and a rated id whose rows differ counts once for each; without any rating every
grade is as likely; repeated rows get equal scores; an empty table gives no rows; other columns are ignored, or pass
through whatever their names.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import pairwise

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, DoubleType, StructField, StructType

from mixscan.llm.common import released, stage, text_of, unstage, whole_row
from mixscan.llm.sketches import distinct

#: Rated documents, and bytes of their features, that a fit reads at most.
SAMPLE, SAMPLE_BYTES = 20_000, 64 << 20
BITS = 20
ROUNDS = 400
PENALTY = 2e-4
#: Features of a smaller share of the rated documents, or of fewer than three, have no weight.
SUPPORT = 1 / 400
#: Features that a step of the fit looks at together, so that what it holds besides them is small.
BLOCK = 1 << 16

_UPPER = bytes(range(65, 91))
_SYMBOL = bytes(b for b in range(33, 127) if not chr(b).isalnum())
_SPACED = bytes(32 if b in _SYMBOL else b for b in range(256))
_WORDY = bytes(b for b in range(256) if b not in _SYMBOL and b not in b" \t\n\r\x0b\x0c")


def features(text: str, bits: int = BITS) -> np.ndarray:
    """Sorted distinct feature numbers."""
    raw = text.encode()
    words = raw.lower().translate(_SPACED).split()
    own = set(words)
    runs = {b"\x02" + r for r in raw.translate(None, _WORDY).split() if len(r) < 8}
    n = max(1, len(raw))
    shape = [
        b"\x01upper%d" % (10 * (len(raw) - len(raw.translate(None, _UPPER))) // n),
        b"\x01symbol%d" % (20 * (len(raw) - len(raw.translate(None, _SYMBOL))) // n),
        b"\x01fresh%d" % (10 * len(own) // max(1, len(words)) if len(words) < 2000 else 99),
        b"\x01length%d" % len(words).bit_length(),
    ]
    return distinct(np.fromiter(map(zlib.crc32, [*own, *runs, *shape]), np.uint32, len(own) + len(runs) + len(shape)) >> np.uint32(32 - bits))


@dataclass
class OrdinalModel:
    weights: np.ndarray
    thresholds: np.ndarray

    def tails(self, scores: np.ndarray) -> np.ndarray:
        """P(grade >= j) for j = 1.. of each score."""
        return 1 / (1 + np.exp(np.clip(self.thresholds[None, :] - scores[:, None], -60, 60)))


def fit_ordinal(rows: list[np.ndarray], grades: np.ndarray, n_grades: int, bits: int = BITS, rounds: int = ROUNDS, penalty: float = PENALTY) -> OrdinalModel:
    """Accelerated proximal gradient steps with per-feature scale; classes weigh by the root of their size."""
    width = 1 << bits
    if not rows:
        return OrdinalModel(np.zeros(width, np.float32), -np.log(np.arange(n_grades - 1, 0, -1) / np.arange(1, n_grades)))
    seen = np.zeros(width, np.int64)
    for r in rows:
        np.add.at(seen, r, 1)
    use = seen >= max(3, SUPPORT * len(rows))
    number = (np.cumsum(use) - 1).astype(np.int32)
    kept = [number[r[use[r]]] for r in rows]
    problem = _Problem(kept, grades, n_grades)
    del kept
    share = np.bincount(grades, minlength=n_grades) / len(grades)
    w = np.zeros(int(use.sum()))
    below = np.clip(np.cumsum(share)[:-1], 1e-3, 1 - 1e-3)
    t = np.maximum.accumulate(np.log(below / (1 - below)) + 1e-3 * np.arange(n_grades - 1))
    sw, st = np.full_like(w, 1e-8), np.full_like(t, 1e-8)
    for _ in range(rounds):
        _, gw, gt = problem.loss(w, t)
        sw += gw * gw
        st += gt * gt
        step = 0.3 / np.sqrt(sw)
        w -= step * gw
        w = np.sign(w) * np.maximum(np.abs(w) - step * penalty, 0)
        t = np.maximum.accumulate(t - 0.3 / np.sqrt(st) * gt + 1e-6 * np.arange(len(t)))
    full = np.zeros(width, np.float32)
    full[use] = w
    return OrdinalModel(full, t)


class _Problem:
    """The rated rows of a fit; classes weigh by the root of their size."""

    def __init__(self, kept: list[np.ndarray], grades: np.ndarray, n_grades: int) -> None:
        self.grades, self.n_grades = grades, n_grades
        self.flat = np.concatenate(kept)
        self.sizes = np.array([len(k) for k in kept])
        self.at = np.concatenate([[0], np.cumsum(self.sizes)])
        self.edges = np.unique([0, *np.searchsorted(self.at, np.arange(BLOCK, len(self.flat), BLOCK)), len(kept)]).tolist()
        share = np.bincount(grades, minlength=n_grades) / len(grades)
        weight = 1 / np.sqrt(np.maximum(share, 1e-9))[grades]
        self.weight = weight / weight.sum()

    def loss(self, w: np.ndarray, t: np.ndarray) -> tuple[float, np.ndarray, np.ndarray]:
        """The weighted negative log-likelihood, and its gradients by the weights and by the thresholds."""
        sig = lambda x: 1 / (1 + np.exp(-np.clip(x, -60, 60)))
        edges = np.concatenate([[-1e3], t, [1e3]])
        score, gw = np.zeros(len(self.grades)), np.zeros(len(w))
        for a, b in pairwise(self.edges):
            score[a:b] = np.bincount(np.repeat(np.arange(b - a), self.sizes[a:b]), w[self.flat[self.at[a] : self.at[b]]], b - a)
        high, low = sig(edges[self.grades + 1] - score), sig(edges[self.grades] - score)
        p = np.maximum(high - low, 1e-12)
        dh, dl = high * (1 - high) / p * self.weight, low * (1 - low) / p * self.weight
        for a, b in pairwise(self.edges):
            np.add.at(gw, self.flat[self.at[a] : self.at[b]], np.repeat((dh - dl)[a:b], self.sizes[a:b]))
        gt = np.array([dl[self.grades == j + 1].sum() - dh[self.grades == j].sum() for j in range(self.n_grades - 1)])
        return float(-(self.weight * np.log(p)).sum()), gw, gt


def _sample(docs: DataFrame, ratings: DataFrame, most: int, most_bytes: int, id_col: str, text_col: str) -> DataFrame:
    """id, grade and found (features) of rated documents, at most ``most`` and of at most ``most_bytes``; unstage it."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found = [features(t.as_py()).astype("<i4").tobytes() for t in b.column(2)]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(found, pa.binary())], names=["id", "grade", "found"])

    rated = ratings.select(F.col(id_col).cast("long").alias("id"), F.col("grade").cast("int").alias("grade")).dropna().distinct()
    rated = rated.orderBy(F.xxhash64("id"), "id", "grade").limit(most)
    texts = docs.select(F.col(id_col).cast("long").alias("id"), text_of(text_col).alias("text"))
    met = texts.join(F.broadcast(rated), "id").select("id", "grade", "text").mapInArrow(kernel, "id long, grade int, found binary")
    met = stage(met.withColumn("place", F.xxhash64("id", "grade", "found")), "quality-features")
    # sizes first, so that the sample is bounded in bytes; equal rows have one place
    sizes = met.groupBy("place").agg(F.max(F.octet_length("found")).alias("size")).orderBy("place").limit(most).toArrow()
    fit = int(np.searchsorted(np.cumsum(sizes["size"].to_numpy()), most_bytes, side="right"))
    last = sizes["place"][fit - 1].as_py() if fit else None
    sample = met.filter(F.col("place") <= F.lit(last)).dropDuplicates(["place"]).drop("place") if fit else met.drop("place").limit(0)
    sample.staged_path = met.staged_path
    return sample


def rated_features(docs: DataFrame, ratings: DataFrame, most: int = SAMPLE, most_bytes: int = SAMPLE_BYTES, id_col: str = "doc_id", text_col: str = "text") -> tuple[list[np.ndarray], np.ndarray]:
    """The features and grades that a fit reads, on the driver. ratings: doc id and grade."""
    sample = _sample(docs, ratings, most, most_bytes, id_col, text_col)
    rows = sorted((r["id"], r["grade"], bytes(r["found"])) for r in sample.collect())
    unstage(sample)
    return [np.frombuffer(f, "<i4") for _, _, f in rows], np.array([g for _, g, _ in rows], np.int64)


def fit_rated(docs: DataFrame, ratings: DataFrame, n_grades: int, most: int = SAMPLE, most_bytes: int = SAMPLE_BYTES, id_col: str = "doc_id", text_col: str = "text") -> OrdinalModel:
    """``fit_ordinal`` over ``rated_features``, in one task: the driver gets thresholds and weights other than 0."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows, grades = [], []
        for b in batches:
            rows += [np.frombuffer(f.as_buffer(), "<i4") for f in b.column(2)]
            grades.append(b.column(1).to_numpy())
        if rows:
            model = fit_ordinal(rows, np.concatenate(grades).astype(np.int64), n_grades)
            used = np.flatnonzero(model.weights)
            parts = used.astype("<i4").tobytes(), model.weights[used].astype("<f4").tobytes(), model.thresholds.astype("<f8").tobytes()
            yield pa.RecordBatch.from_arrays([pa.array([x], pa.binary()) for x in parts], names=["used", "weights", "thresholds"])

    sample = _sample(docs, ratings, most, most_bytes, id_col, text_col)
    whole = sample.repartition(1).sortWithinPartitions("id", "grade", "found")
    made = stage(whole.mapInArrow(released(kernel), "used binary, weights binary, thresholds binary"), "quality-model")
    found = made.first()
    unstage(sample, made)
    model = fit_ordinal([], np.zeros(0, np.int64), n_grades)
    if found:
        model.weights[np.frombuffer(found["used"], "<i4")] = np.frombuffer(found["weights"], "<f4")
        model.thresholds = np.frombuffer(found["thresholds"], "<f8")
    return model


def _scored(docs: DataFrame, model: OrdinalModel, kept: list[str], text_col: str) -> DataFrame:
    """own (a struct of the columns ``kept``, the text among them), grade (expected) and tails."""
    rows = docs.select(*(F.col("`" + c.replace("`", "``") + "`") for c in kept))
    rows = rows.select(whole_row(rows).alias("own"))
    place = kept.index(text_col)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, whole.num_rows, 1024):
                own = whole.column(0).slice(at, 1024)
                scores = np.array([float(model.weights[features(t.as_py() or "")].sum(dtype=np.float64)) for t in own.field(place)])
                tails = model.tails(scores)
                yield pa.RecordBatch.from_arrays([own, pa.array(tails.sum(axis=1)), pa.array(list(tails), pa.list_(pa.float64()))], names=["own", "grade", "tails"])

    return rows.mapInArrow(released(kernel), StructType([rows.schema["own"], StructField("grade", DoubleType()), StructField("tails", ArrayType(DoubleType()))]))


def score_documents(docs: DataFrame, model: OrdinalModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The id with expected_grade and tails array<double>: P(grade >= 1), P(grade >= 2), ..."""
    return _scored(docs, model, [id_col, text_col], text_col).select(F.col("own").getField(id_col).alias(id_col), F.col("grade").alias("expected_grade"), "tails")


#: Grades of the ``labels`` table: 0 junk, 1 toxic, 2 good.
GRADES = 3
#: A document is selected if its probability of the best grade reaches this.
SELECT_AT = 0.5


def graded(labels: DataFrame) -> DataFrame:
    grade = F.when(F.col("quality") == 0, 0).when(F.col("toxic") == 1, 1).when((F.col("quality") == 1) & (F.col("toxic") == 0), 2)
    return labels.select("doc_id", grade.alias("grade"))


def fit(docs: DataFrame, labels: DataFrame, most: int = SAMPLE) -> OrdinalModel:
    return fit_rated(docs, graded(labels), GRADES, most)


def rate(docs: DataFrame, labels: DataFrame) -> DataFrame:
    tails = score_documents(docs, fit(docs, labels))
    return tails.select("doc_id", "expected_grade", F.col("tails")[0].alias("p_clean_or_toxic"), F.col("tails")[1].alias("p_clean"), (F.col("tails")[1] >= SELECT_AT).alias("kept"))


def select_documents(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The rows of ``docs`` that the model selects."""
    found = _scored(docs, fit(docs, labels), docs.columns, "text").filter(F.col("tails")[GRADES - 2] >= SELECT_AT)
    return found.select("own.*")
