"""Scores of whole documents, many a batch (E01-E07): key and response are made and meet where a document's sentences do.

The same measures as in ``metrics``, for queries whose response is made from the text alone: neither mentions nor cells are
shuffled, and however many measures are wanted, the text is read once.  Tests hold each measure against ``metrics``.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import metrics
from .mentions import BASE
from .whole import Chunks, batches_of, dealt

#: Precision's and recall's numerators and denominators.
Parts = tuple[float, float, float, float]
#: (document, mention, entity) of one side, entities as numbers, -1 null.
Side = tuple[np.ndarray, np.ndarray, np.ndarray]


class Sides:
    """Cells of key and response: entities of a batch are numbered, those of the key in k, those of the response in r, n mentions in both."""

    def __init__(self, key: Side, response: Side) -> None:
        (kd, km, ke), (rd, rm, re) = key, response
        met = metrics.numbers(np.concatenate((kd, rd)), np.concatenate((km, rm)))
        km, rm = met[: len(kd)], met[len(kd) :]
        if np.bincount(km).max(initial=0) > 1 or np.bincount(rm).max(initial=0) > 1:
            raise ValueError("a mention stands in more than one entity of a side")
        k, r = metrics.numbers(kd, ke), metrics.numbers(rd, re)
        self.size_k, self.size_r = np.bincount(k), np.bincount(r)
        self.null_k, self.null_r = np.zeros(len(self.size_k), bool), np.zeros(len(self.size_r), bool)
        self.null_k[k[ke < 0]] = True
        self.null_r[r[re < 0]] = True
        twin = np.full(len(met), -1)
        twin[rm] = r
        other = twin[km]
        cell, self.n = np.unique(k[other >= 0] * max(len(self.size_r), 1) + other[other >= 0], return_counts=True)
        self.k, self.r = cell // max(len(self.size_r), 1), cell % max(len(self.size_r), 1)
        self.true_k = np.bincount(self.k, self.n, len(self.size_k)).astype(np.int64)
        self.true_r = np.bincount(self.r, self.n, len(self.size_r)).astype(np.int64)
        self.missed, self.lone = self.size_k - self.true_k, self.size_r - self.true_r

    @cached_property
    def linked(self) -> np.ndarray:
        """Twinless mentions of each entity of the response that has another mention."""
        return np.where(self.size_r > 1, self.lone, 0)

    def views(self, variant: str) -> tuple[tuple[np.ndarray, ...], tuple[np.ndarray, ...]]:
        """Of ``metrics.cells``, for precision and for recall: sizes of the entities in k and in r, and the twinless mentions in k and in r that are singletons of the other side."""
        if variant not in metrics.VARIANTS:
            raise ValueError(variant)
        size_k = self.true_k if variant == "drop" else self.size_k
        no_k, no_r = np.zeros_like(self.missed), np.zeros_like(self.lone)
        lone = {"all": self.lone, "sys": self.linked}.get(variant, no_r)
        p = size_k, self.true_r if variant in ("zero", "drop") else self.size_r, self.missed if variant == "sys" else no_k, lone
        c = size_k, self.size_r if variant == "none" else self.true_r, self.missed if variant in ("all", "sys") else no_k, no_r
        return p, c

    def mentions(self, variant: str) -> tuple[int, int]:
        """Mentions of the response in precision's view, of the key in recall's."""
        twins = int(self.n.sum())
        more = {"none": self.lone.sum(), "all": self.lone.sum(), "sys": self.missed.sum() + self.linked.sum()}.get(variant, 0)
        return twins + int(more), twins + (0 if variant == "drop" else int(self.missed.sum()))


def b3(s: Sides, variant: str = "none") -> Parts:
    """E02-E05."""
    (_, p_r, p_missed, p_lone), (c_k, _, c_missed, _) = s.views(variant)
    nn = (s.n * s.n).astype(float)
    p_num = (nn / p_r[s.r]).sum() + p_missed.sum() + (p_lone / np.maximum(p_r, 1)).sum()
    r_num = (nn / c_k[s.k]).sum() + (c_missed / np.maximum(c_k, 1)).sum()
    p_den, r_den = s.mentions(variant)
    return float(p_num), float(p_den), float(r_num), float(r_den)


def muc(s: Sides) -> Parts:
    """E01."""

    def side(size: np.ndarray, twinless: np.ndarray, null: np.ndarray) -> tuple[float, float]:
        parts = int(np.where(null, s.n, 1).sum()) + int(twinless.sum())
        return float(size.sum() - parts), float(size.sum() - len(size))

    return *side(s.size_r, s.lone, s.null_k[s.k]), *side(s.size_k, s.missed, s.null_r[s.r])


def ceaf(s: Sides, phi: str = "phi3", variant: str = "none") -> Parts:
    """E06, E06a, E07."""

    def best(size_k: np.ndarray, size_r: np.ndarray, missed: np.ndarray, lone: np.ndarray) -> float:
        # an entity's singletons on the other side stand as one, a number beyond those of that side
        of_k, of_r = np.nonzero(missed)[0], np.nonzero(lone)[0]
        k = np.concatenate((s.k, of_k, len(size_k) + of_r))
        r = np.concatenate((s.r, len(size_r) + of_k, of_r))
        n = np.concatenate((s.n, np.ones(len(of_k) + len(of_r), np.int64)))
        if phi == "phi3":
            value = n.astype(float)
        else:
            value = 2 * n / (np.concatenate((size_k[s.k], size_k[of_k], np.ones(len(of_r)))) + np.concatenate((size_r[s.r], np.ones(len(of_k)), size_r[of_r])))
        return float(metrics.align(k, r, value)[1].sum())

    p, c = s.views(variant)
    if phi == "phi3":
        p_den, r_den = s.mentions(variant)
    else:
        inside = {"zero": s.true_r, "drop": s.true_r, "sys": s.true_r + s.linked}.get(variant, s.size_r)
        p_den = int((inside > 0).sum()) + (int(s.missed.sum()) if variant == "sys" else 0)
        r_den = int(((s.true_k if variant == "drop" else s.size_k) > 0).sum())
    return best(*p), float(p_den), best(*c), float(r_den)


class Keyed(Chunks):
    """Chunks with the key's mentions as they are, met or not."""

    def __init__(self, rows: pa.Table) -> None:
        super().__init__(rows)
        entity, tok = rows.column("entity").combine_chunks(), rows.column("tok").combine_chunks()
        n = entity.value_lengths().fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
        row = np.repeat(np.arange(len(n)), n)
        code = entity.flatten().dictionary_encode().indices.fill_null(-1).to_numpy(zero_copy_only=False).astype(np.int64)
        self.key: Side = self.row_d[row], self.row_sent[row] * BASE + tok.flatten().to_numpy(zero_copy_only=False).astype(np.int64), code


def head_system(rows: DataFrame, measures: dict[str, Callable[[Sides], Parts]], kept: Callable[[np.ndarray, np.ndarray], np.ndarray] | None = None) -> DataFrame:
    """(measure, recall, precision, f1) of the response of equal heads (B13) to keyed sentences (doc_id, sent_id, text, key).

    ``kept`` tells from document and mention ids which of the system's mentions are in the response; all, if not given.  A row per
    measure and batch is all that is shuffled.
    """

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for x in batches_of(parts, kind=Keyed):
            own = slice(None) if kept is None else kept(x.doc, x.id)
            sides = Sides(x.key, (x.d[own], x.id[own], x.head[own]))
            made = [(name, *measure(sides)) for name, measure in measures.items()]
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in zip(*made, strict=True)], names=["measure", *sums])

    sums = ["p_num", "p_den", "r_num", "r_den"]
    per = dealt(rows).mapInArrow(run, "measure string, " + ", ".join(f"{c} double" for c in sums))
    # a measure without a document has a row too
    none = rows.sparkSession.range(1).select(F.explode(F.array(*map(F.lit, measures))).alias("measure"), *[F.lit(0.0).alias(c) for c in sums])
    return metrics._ratio(per.unionByName(none), ["measure"])
