"""Language identification with language bitmasks in a bit-sliced Bloom filter.

For each of ``POSITIONS`` hash positions the filter holds one bit per language.  An n-gram's masks at
its positions, and-ed, name all languages that contain it (and a few falsely).  Over
a text, bits are summed per language; the sum expected by chance, from how full that language's
slice is, is taken off; the largest rest decides.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import lean, position_of, ship_package

POSITIONS = 1 << 20
HASHES = 4
GRAMS = (3, 4)
#: Documents of one language that are learned from at most, about; chosen by a hash of doc_id.
SAMPLE_DOCS = 3000
#: An n-gram belongs to a language if this share of its sampled documents, and two of them, have it.
MIN_SHARE = 0.004
#: Bits of a word of a mask; a filter has as many words a position as its languages take, 8 MB each.
WORD = 64
#: Languages from which a column of languages is taken for something else: an error.
MAX_LANGUAGES = 4096
UNKNOWN = "und"
#: Counts of words that a worker keeps, in numbers; then it starts anew.
MAX_KEPT = 3_000_000
#: Letters, and with them signs for numbers such as one half; ``words_of`` cuts those out.
LETTERS = re.compile(r"[^\W\d_]+")


def words_of(runs: list[str]) -> list[list[str]]:
    """The words of letters alone in each run."""
    return [[r] if r.isalpha() else "".join(c if c.isalpha() else " " for c in r).split() for r in runs]


def gram_hashes(words: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all n-grams of the lower-cased words with a mark at both ends, and how many each word has."""
    marked = [f"\x02{w}\x03" for w in words]
    points = np.frombuffer("".join(marked).encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
    lengths = np.array([len(m) for m in marked], np.int64)
    number = np.repeat(np.arange(len(words)), lengths)
    left = np.repeat(np.cumsum(lengths), lengths) - np.arange(len(points))
    found, of = [], []
    with np.errstate(over="ignore"):
        for n in GRAMS:
            if len(points) < n:
                continue
            h = np.full(len(points) - n + 1, n, np.uint64)
            for i in range(n):
                h = (h ^ points[i : len(points) - n + 1 + i]) * np.uint64(0x9E3779B97F4A7C15)
                h ^= h >> np.uint64(29)
            inside = left[: len(h)] >= n
            found.append(h[inside])
            of.append(number[: len(h)][inside])
    if not found:
        return np.zeros(0, np.uint64), np.zeros(len(words), np.int64)
    h, of_word = np.concatenate(found), np.concatenate(of)
    order = np.argsort(of_word, kind="stable")
    return h[order], np.bincount(of_word, minlength=len(words))


def positions(h: np.ndarray) -> np.ndarray:
    """HASHES positions of each hash, by double hashing."""
    a, b = h >> np.uint64(32), (h & np.uint64(0xFFFFFFFF)) | np.uint64(1)
    return np.stack([(a + np.uint64(i) * b) % np.uint64(POSITIONS) for i in range(HASHES)]).astype(np.int64)


@dataclass
class LanguageFilter:
    languages: list[str]
    masks: np.ndarray
    """A row of ``POSITIONS`` words for each 64 languages."""

    def __post_init__(self) -> None:
        bits = np.array([((self.masks[i // WORD] >> np.uint64(i % WORD)) & np.uint64(1)).mean() for i in range(len(self.languages))])
        self.false_rate = bits**HASHES

    def containing(self, h: np.ndarray) -> np.ndarray:
        """Masks of the languages of each n-gram, a row for each 64 languages."""
        at = positions(h)
        return np.stack([np.bitwise_and.reduce(word[at], axis=0) for word in self.masks])

    def word_counts(self, runs: list[str]) -> np.ndarray:
        """Per run of letters: its number of n-grams, then of those each language contains."""
        each = words_of(runs)
        h, n = gram_hashes([w for words in each for w in words])
        n = np.bincount(np.repeat(np.arange(len(runs)), [len(words) for words in each]), weights=n, minlength=len(runs)).astype(np.int64)
        found = self.containing(h) if len(h) else np.zeros((len(self.masks), 0), np.uint64)
        of = np.repeat(np.arange(len(runs)), n)
        out = np.zeros((len(runs), 1 + len(self.languages)), np.int32)
        out[:, 0] = n
        for i in range(len(self.languages)):
            out[:, 1 + i] = np.bincount(of, weights=((found[i // WORD] >> np.uint64(i % WORD)) & np.uint64(1)).astype(float), minlength=len(runs))
        return out

    def decide(self, sums: np.ndarray) -> tuple[str, float]:
        """Language and corrected share of n-grams that it contains; ties go to the language first in order."""
        if not self.languages or sums[0] == 0:
            return UNKNOWN, 0.0
        rest = (sums[1:] - sums[0] * self.false_rate) / np.maximum(1 - self.false_rate, 1e-9)
        best = int(np.argmax(rest))
        return self.languages[best], float(min(max(rest[best] / sums[0], 0.0), 1.0))


def _is_training():
    return F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 != 2, F.lit(False))


def held_out():
    return F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 == 2, F.lit(False))


def fit(docs: DataFrame, sample_docs: int = SAMPLE_DOCS) -> LanguageFilter:
    """Learn from rows with text and lang whose crc32(doc_id) mod 4 is not 2.

    The sample has about ``sample_docs`` documents a language.  To the driver come one row per
    language and at most ``POSITIONS`` masks for each 64 languages.  More than ``MAX_LANGUAGES`` languages are an error.
    """
    spark = docs.sparkSession
    ship_package(spark)
    usable = docs.select("doc_id", "text", "lang").where(_is_training() & F.col("lang").isNotNull() & F.col("text").isNotNull())
    counted = sorted((r["lang"], r["count"]) for r in usable.groupBy("lang").count().orderBy("lang").limit(MAX_LANGUAGES + 1).collect())
    if len(counted) > MAX_LANGUAGES:
        raise ValueError(f"more than {MAX_LANGUAGES} languages")
    if not counted:
        return LanguageFilter([], np.zeros((1, POSITIONS), np.uint64))
    languages = [name for name, _ in counted]
    number = spark.createDataFrame([(name, i, min(1.0, sample_docs / n), min(n, sample_docs)) for i, (name, n) in enumerate(counted)], "lang string, number int, share double, docs long")
    draw = F.pmod(F.xxhash64("doc_id", F.lit(17)), F.lit(1 << 30)) / float(1 << 30)
    chosen = usable.join(F.broadcast(number), "lang").where(draw < F.col("share")).select("number", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sums: dict[int, list[np.ndarray]] = {}
            for number_, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                words = list({w for part in words_of(LETTERS.findall(text.as_py().lower())) for w in part})
                sums.setdefault(number_, []).append(np.unique(gram_hashes(words)[0]) if words else np.zeros(0, np.uint64))
            for number_, each in sums.items():
                h, n = np.unique(np.concatenate(each), return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(h), number_, np.int32)), pa.array(h.view(np.int64)), pa.array(n.astype(np.int64))], names=["number", "h", "n"])

    grams = chosen.mapInArrow(run, "number int, h bigint, n bigint").groupBy("number", "h").agg(F.sum("n").alias("n"))
    kept = grams.join(F.broadcast(number.select("number", "docs")), "number").where(F.col("n") >= F.greatest(F.lit(2.0), F.col("docs") * MIN_SHARE))
    # tiny training sets: an n-gram of a language with fewer than ten documents counts at once
    kept = kept.unionByName(grams.join(F.broadcast(number.select("number", "docs")), "number").where("docs < 10 AND n < 2"))

    def spread(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            number_ = batch.column(1).to_numpy()
            at = positions(batch.column(0).to_numpy().view(np.uint64)) + POSITIONS * (number_ // WORD)
            masks = np.tile(np.uint64(1) << (number_ % WORD).astype(np.uint64), HASHES)
            yield pa.RecordBatch.from_arrays([pa.array(at.reshape(-1)), pa.array(masks.view(np.int64))], names=["at", "mask"])

    slices = kept.select("h", "number").mapInArrow(spread, "at bigint, mask bigint").groupBy("at").agg(F.bit_or("mask").alias("mask")).toPandas()
    masks = np.zeros((-(-len(languages) // WORD), POSITIONS), np.uint64)
    masks.reshape(-1)[slices["at"].to_numpy(np.int64)] = slices["mask"].to_numpy(np.int64).view(np.uint64)
    return LanguageFilter(languages, masks)


class _Words(dict):
    """Row of the table of counts of each word met."""

    def __init__(self, own: LanguageFilter) -> None:
        self.own, self.table = own, np.zeros((1024, 1 + len(own.languages)), np.int32)

    def sums(self, text: str) -> np.ndarray:
        words = LETTERS.findall(text.lower())
        if not words:
            return np.zeros(self.table.shape[1], np.int64)
        if new := [w for w in set(words) if w not in self]:
            if (len(self) + len(new)) * self.table.shape[1] > MAX_KEPT:
                self.clear()
                new = list(set(words))
            low = len(self)
            while low + len(new) > len(self.table):
                self.table = np.concatenate([self.table, np.zeros_like(self.table)])
            self.table[low : low + len(new)] = self.own.word_counts(new)
            self.update(zip(new, range(low, low + len(new)), strict=True))
        rows = np.fromiter(map(self.__getitem__, words), np.int64, len(words))
        return self.table[rows].sum(axis=0, dtype=np.int64)


def predict(docs: DataFrame, model: LanguageFilter) -> DataFrame:
    """(doc_id, lang_pred, score) of every whole text, from the text alone.

    ``und`` with score 0 if the text is null, has no letter, or nothing was learned.
    """
    spark = docs.sparkSession
    ship_package(spark)
    shared = spark.sparkContext.broadcast((model.languages, model.masks))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = LanguageFilter(*shared.value)
        words = _Words(own)
        for batch in batches:
            found = [own.decide(words.sums(t.as_py() or "")) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([f[0] for f in found], pa.string()), pa.array([f[1] for f in found], pa.float64())], names=["doc_id", "lang_pred", "score"])

    return docs.select(F.col("doc_id").cast("bigint"), "text").mapInArrow(lean(run), "doc_id bigint, lang_pred string, score double")


def identify(docs: DataFrame, sample_docs: int = SAMPLE_DOCS) -> DataFrame:
    """Fit and predict: doc_id, held_out, lang_pred, score; one row per row of ``docs``."""
    return predict(docs, fit(docs, sample_docs)).select("doc_id", held_out().alias("held_out"), "lang_pred", "score")


def keep_identified(docs: DataFrame, min_score: float = 0.5, sample_docs: int = SAMPLE_DOCS) -> DataFrame:
    """``docs`` whose language is found with at least ``min_score``; columns as in ``docs``."""
    spark = docs.sparkSession
    model = fit(docs, sample_docs)
    ship_package(spark)
    shared = spark.sparkContext.broadcast((model.languages, model.masks))
    at = position_of(docs, "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = LanguageFilter(*shared.value)
        words = _Words(own)
        for batch in batches:
            keep = []
            for t in batch.column(at):
                name, score = own.decide(words.sums(t.as_py() or ""))
                keep.append(name != UNKNOWN and score >= min_score)
            yield batch.filter(pa.array(keep, pa.bool_()))

    return docs.mapInArrow(lean(run), docs.schema)
