"""Quality grades by ordinal cumulative-link regression on hashed text.

Ratings are grades 0 < 1 < ... < K - 1.  One weight vector w over hashed features is shared by
all grades, and ordered thresholds t_1 < ... < t_{K-1} cut its score:
P(grade >= k) = sigmoid(w x - t_k).  Their sum over k is the expected grade, and the last is the
tail probability by which documents are selected.

Features of a text: presence of each hashed run of ``GRAM`` characters in its lower-cased words, ends
marked, which catches words and families of words in any language; share of each word shape
(runs of capitals, small letters, digits and other signs); shares of words that repeat
the one before them, and of distinct words among all.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator
from dataclasses import dataclass
from operator import eq

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import lean, position_of, ship_package, written

#: Hashed features: runs of characters in the lower part, shapes in the upper.
DIMS = 1 << 18
GRAM = 5
#: Value of a run that is present.
PRESENT = 0.75
SHAPES = 1 << 10
EXTRA = 24
#: Rated documents that are learned from at most, about; chosen by a hash of doc_id.
MAX_RATED = 8_000
#: Features seen in fewer rated documents than this keep the weight zero.
MIN_DOCS = 4
#: Features of rated documents, in all, that are learned from at most, about; beyond, a share of the documents is taken.
MAX_CELLS = 12_000_000
#: Features that one step of the learner takes at once.
PART = 1 << 20
ROUNDS = 150
RIDGE = 1e-3
MAX_KEPT = 300_000
GRADES = 3
#: Probability of the top grade from which a document is selected.
MIN_TAIL = 0.6
_WORD = re.compile(r"[^\W_]+")
_DIGITS, _REPEAT = re.compile(r"\d+"), re.compile(r"(.)\1+")


def shape_of(word: str) -> str:
    """Runs of capitals, small letters and digits as one sign each; other signs stand for themselves, once."""
    if word.isalpha():
        return "x" if word.islower() else "X" if word.isupper() else "Xx"
    letters = _WORD.sub(lambda m: "9" if m[0].isdigit() else "X" if m[0].isupper() else "x" if m[0].islower() else "Xx", word)
    return _REPEAT.sub(r"\1", letters)


def gram_numbers(words: list[str]) -> np.ndarray:
    """Feature numbers of the distinct runs of GRAM characters of marked words, in order."""
    marked = "".join([f"\x02{w}\x03" for w in words])
    points = np.frombuffer(marked.encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
    if len(points) < GRAM:
        return np.zeros(0, np.int64)
    h = np.full(len(points) - GRAM + 1, 7, np.uint64)
    # a run must not go on beyond a word: an end mark is its last character or none of it
    end = np.concatenate(([0], np.cumsum(points == 3)))
    inside = end[GRAM - 1 : -1] == end[: len(points) - GRAM + 1]
    with np.errstate(over="ignore"):
        for i in range(GRAM):
            h = (h ^ points[i : len(points) - GRAM + 1 + i]) * np.uint64(0x9E3779B97F4A7C15)
            h ^= h >> np.uint64(29)
    return np.unique((h[inside] % np.uint64(DIMS)).astype(np.int64))


class Features(dict):
    """Text to (feature numbers, values); the shapes of words met are kept."""

    def __missing__(self, word: str) -> int:
        if len(self) >= MAX_KEPT:
            self.clear()
        found = self[word] = DIMS + zlib.crc32(shape_of(word).encode("utf-8", "surrogatepass")) % SHAPES
        return found

    def of(self, text: str | None) -> tuple[np.ndarray, np.ndarray]:
        text = text or ""
        words = text.split()
        n = len(words)
        if not n:
            return np.zeros(0, np.int32), np.zeros(0, np.float32)
        low = gram_numbers(list(set(_WORD.findall(text.lower()))))
        shape, count = np.unique(np.fromiter(map(self.__getitem__, words), np.int64, n), return_counts=True)
        lines = [x for x in text.split("\n") if x.strip()]
        more = np.zeros(EXTRA)
        more[0] = sum(map(eq, words, words[1:])) / n
        more[1] = 1 - len(set(lines)) / max(len(lines), 1)
        more[2 + min(int(10 * len(set(words)) / n), 10) if n >= 30 else 13] = 0.25
        more[14] = min(len(text) / n / 20, 1)
        extra = np.nonzero(more)[0]
        return np.concatenate([low, shape, DIMS + SHAPES + extra]).astype(np.int32), np.concatenate([np.full(len(low), PRESENT), 24 * count / n, 24 * more[extra]]).astype(np.float32)


def _sigmoid(z: np.ndarray) -> np.ndarray:
    return 0.5 * (1 + np.tanh(0.5 * z))


@dataclass
class OrdinalModel:
    weights: np.ndarray
    thresholds: np.ndarray

    def tails(self, score: np.ndarray) -> np.ndarray:
        """P(grade >= k) for k = 1 .. K - 1, a column each."""
        return _sigmoid(score[:, None] - self.thresholds[None])


def fit_arrays(rows: np.ndarray, cols: np.ndarray, values: np.ndarray, grades: np.ndarray, n_grades: int, rounds: int = ROUNDS, ridge: float = RIDGE) -> OrdinalModel:
    """Maximum likelihood with a ridge, by full-batch Adam; sparse design in coordinates.

    Thresholds are the first one plus exponentials, hence ordered.
    """
    n, dims = len(grades), DIMS + SHAPES + EXTRA
    share = np.array([(grades >= k).mean() for k in range(1, n_grades)]).clip(0.01, 0.99)
    cut = np.log((1 - share) / share)
    steps = np.log(np.maximum(np.diff(cut), 0.1))
    theta = np.concatenate([np.zeros(dims), cut[:1], steps])
    m, v = np.zeros_like(theta), np.zeros_like(theta)
    picked = np.arange(n)
    parts = [slice(low, low + PART) for low in range(0, len(rows), PART)]  # what a step makes besides the data is of this size

    def thresholds(x: np.ndarray) -> np.ndarray:
        return np.cumsum(np.concatenate([x[dims : dims + 1], np.exp(x[dims + 1 :])]))

    for step in range(1, rounds + 1):
        t = thresholds(theta)
        w = theta[:dims].astype(values.dtype)
        score = sum((np.bincount(rows[at], weights=values[at] * w[cols[at]], minlength=n) for at in parts), np.zeros(n))
        above = np.concatenate([np.ones((n, 1)), _sigmoid(score[:, None] - t[None]), np.zeros((n, 1))], axis=1)
        hi, lo = above[picked, grades], above[picked, grades + 1]
        p = np.maximum(hi - lo, 1e-9)
        d_hi, d_lo = hi * (1 - hi) / p, lo * (1 - lo) / p
        d_score = (d_hi - d_lo) / n
        grad = np.zeros_like(theta)
        back_to = d_score.astype(values.dtype)
        for at in parts:
            grad[:dims] += np.bincount(cols[at], weights=values[at] * back_to[rows[at]], minlength=dims)
        grad[:dims] -= ridge * theta[:dims]
        d_t = np.array([(-d_hi[grades == k].sum() + d_lo[grades == k - 1].sum()) / n for k in range(1, n_grades)])
        back = np.cumsum(d_t[::-1])[::-1]
        grad[dims] = back[0]
        grad[dims + 1 :] = back[1:] * np.exp(theta[dims + 1 :])
        m = 0.9 * m + 0.1 * grad
        v = 0.99 * v + 0.01 * grad**2
        theta += 0.1 * (1 - step / (rounds + 1)) * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.99**step)) + 1e-8)
    return OrdinalModel(theta[:dims].astype(np.float32), thresholds(theta))


def grade_of(quality: Column, toxic: Column) -> Column:
    """0 toxic, 1 poor, 2 good; null if either rating is."""
    return F.when(quality.isNull() | toxic.isNull(), None).when(toxic > 0, 0).when(quality > 0, 2).otherwise(1)


def rated(labels: DataFrame) -> DataFrame:
    """(doc_id, grade): one row per rated document, the lowest of its grades."""
    return labels.select("doc_id", grade_of(F.col("quality"), F.col("toxic")).alias("grade")).where("doc_id IS NOT NULL AND grade IS NOT NULL").groupBy("doc_id").agg(F.min("grade").alias("grade"))


def fit(docs: DataFrame, labels: DataFrame, max_rated: int = MAX_RATED) -> OrdinalModel | None:
    """Learn from about ``max_rated`` rated documents of ``MAX_CELLS`` features together; None without ratings of two grades.

    The sample's features are written and counted where they are; those of ``MIN_DOCS`` documents or more come to the driver.  So
    the sample, its broadcast ids and what the driver holds are bounded in rows and bytes, however long the texts are.
    """
    spark = docs.sparkSession
    ship_package(spark)
    ratings = rated(labels)
    total = ratings.count()
    if not total:
        return None
    draw = F.pmod(F.xxhash64("doc_id", F.lit(29)), F.lit(1 << 30)) / float(1 << 30)
    chosen = ratings.where(draw < min(1.0, max_rated / total))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        features = Features()
        for batch in batches:
            made = [features.of(t.as_py()) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([x[0] for x in made], pa.list_(pa.int32())), pa.array([x[1] for x in made], pa.list_(pa.float32()))], names=["grade", "cols", "vals"])

    pairs = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id").select("grade", "text")
    made = written(pairs.mapInArrow(lean(run), "grade int, cols array<int>, vals array<float>"), "features")
    held = made.agg(F.count("*").alias("n"), F.count_distinct("grade").alias("grades"), F.sum(F.size("cols")).alias("cells")).first()
    if held["grades"] < 2:
        return None
    if held["cells"] > MAX_CELLS:
        made = written(made.where(F.pmod(F.xxhash64("grade", "cols"), F.lit(1 << 30)) < int((1 << 30) * MAX_CELLS / held["cells"])), "features")
    least = MIN_DOCS if held["n"] >= 200 else 1
    common = made.select(F.explode("cols").alias("c")).groupBy("c").agg(F.count("*").alias("n")).where(F.col("n") >= least).select("c").toArrow().column("c").to_numpy()  # at most one row a feature
    mask = np.zeros(DIMS + SHAPES + EXTRA, bool)
    mask[common] = True
    shared = spark.sparkContext.broadcast(np.packbits(mask))

    def thin(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keep_ = np.unpackbits(shared.value).astype(bool)
        for batch in batches:
            cols, vals = (batch.column(i).flatten().to_numpy() for i in (1, 2))
            keep = keep_[cols]
            ends = np.concatenate(([0], np.cumsum(keep)))[batch.column(1).offsets.to_numpy() - batch.column(1).offsets[0].as_py()].astype(np.int32)
            lists = [pa.ListArray.from_arrays(pa.array(ends), pa.array(x[keep])) for x in (cols, vals)]
            yield pa.RecordBatch.from_arrays([batch.column(0), *lists], names=["grade", "cols", "vals"])

    data = made.mapInArrow(thin, "grade int, cols array<int>, vals array<float>").toArrow()
    grades = data.column(0).to_numpy().astype(np.int64)
    if len(np.unique(grades)) < 2:
        return None
    lists = data.column(1).combine_chunks()
    cols, values = lists.flatten().to_numpy(), data.column(2).combine_chunks().flatten().to_numpy()
    rows = np.repeat(np.arange(len(grades), dtype=np.int32), np.diff(lists.offsets.to_numpy()))
    del data, lists
    return fit_arrays(rows, cols, values, grades, GRADES)


def _scorer(model: OrdinalModel):
    features = Features()

    def score(texts: list[str | None]) -> np.ndarray:
        """Tail probabilities; zero for a text without a word."""
        out = np.zeros((len(texts), len(model.thresholds)))
        for i, t in enumerate(texts):
            cols, values = features.of(t)
            if len(cols):
                out[i] = model.tails(np.array([model.weights[cols] @ values]))[0]
        return out

    return score


def grade(docs: DataFrame, model: OrdinalModel | None) -> DataFrame:
    """(doc_id, expected_grade, p_not_toxic, p_good) of every whole text.

    Null texts and texts without a word have grade 0 and probabilities 0.  Without a model all three
    are null.  One row per row of ``docs``; other columns don't matter.
    """
    base = docs.select(F.col("doc_id").cast("bigint"), "text")
    if model is None:
        none = F.lit(None).cast("double")
        return base.select("doc_id", none.alias("expected_grade"), none.alias("p_not_toxic"), none.alias("p_good"))
    spark = docs.sparkSession
    ship_package(spark)
    shared = spark.sparkContext.broadcast((model.weights, model.thresholds))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        score = _scorer(OrdinalModel(*shared.value))
        for batch in batches:
            p = score(batch.column(1).to_pylist())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(p.sum(axis=1)), pa.array(p[:, 0]), pa.array(p[:, -1])], names=["doc_id", "expected_grade", "p_not_toxic", "p_good"])

    return base.mapInArrow(lean(run), "doc_id bigint, expected_grade double, p_not_toxic double, p_good double")


def select_good(docs: DataFrame, model: OrdinalModel | None, min_tail: float = MIN_TAIL) -> DataFrame:
    """``docs`` whose probability of the top grade is at least ``min_tail``; columns as in ``docs``.  Without a model all stay."""
    if model is None:
        return docs
    spark = docs.sparkSession
    ship_package(spark)
    shared = spark.sparkContext.broadcast((model.weights, model.thresholds))
    at = position_of(docs, "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        score = _scorer(OrdinalModel(*shared.value))
        for batch in batches:
            yield batch.filter(pa.array(score(batch.column(at).to_pylist())[:, -1] >= min_tail, pa.bool_()))

    return docs.mapInArrow(lean(run), docs.schema)
