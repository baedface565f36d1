"""Scores (E01-E16) from contingency cells, never from pairs of mentions.

key and response are (doc_id, entity_id, mention_id).  A mention without a twin on the other
side is twinless.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def _plain(c: DataFrame) -> DataFrame:
    return c.select("doc_id", "entity_id", "mention_id")


def twins(key: DataFrame, response: DataFrame) -> DataFrame:
    """(doc_id, mention_id, k, in_k, r, in_r): entity on each side and whether it is there.

    By a union, which leaves sides that are dealt out by doc_id where they are; a join on both columns would shuffle them.
    """
    side = lambda df, mine, no: _plain(df).select("doc_id", "mention_id", F.col("entity_id").alias(mine), F.lit(None).cast("string").alias(no), F.lit(mine == "k").alias("in_k"))
    rows = side(key, "k", "r").unionByName(side(response, "r", "k"))
    n_k, n_r = F.count_if("in_k"), F.count_if(~F.col("in_k"))
    twice = F.raise_error(F.lit("a mention stands in more than one entity of a side"))
    met = rows.groupBy("doc_id", "mention_id").agg(F.max("k").alias("k"), n_k.alias("n_k"), F.max("r").alias("r"), n_r.alias("n_r"))
    once = lambda n: F.when(F.col(n) > 1, twice.cast("boolean")).otherwise(F.col(n) == 1)
    return met.select("doc_id", "mention_id", "k", once("n_k").alias("in_k"), "r", once("n_r").alias("in_r"))


VARIANTS = ("none", "zero", "drop", "all", "sys")


def cells(key: DataFrame, response: DataFrame, variant: str = "none") -> DataFrame:
    """Cells of both sides of a variant: (doc_id, k, r, n, m, p, p_size_k, p_size_r, p_den, c, c_size_k, c_size_r, c_den).

    n mentions shared by k and r, m times over (mentions that are singletons on one side are counted, as m); p and c: the cell counts for
    precision, for recall; the sizes are those of its entities in that view, p_den and c_den the mentions it adds to the response of
    the one and the key of the other.

    none: both sides as they are; zero: twinless system mentions go; drop: all twinless go; all: each side
    leaves out the other's twinless; sys: precision has twinless key mentions in the response as
    singletons, twinless system singletons gone, and linked twinless system mentions in the key as
    singletons; recall has the key as it is, twinless system mentions gone and twinless key mentions as
    singletons.
    """
    if variant not in VARIANTS:
        raise ValueError(variant)
    counted = twins(key, response).groupBy("doc_id", "in_k", "k", "in_r", "r").agg(F.count("*").alias("n"))
    both, missed, lone = F.col("in_k") & F.col("in_r"), ~F.col("in_r"), ~F.col("in_k")
    of_k, of_r = Window.partitionBy("doc_id", "in_k", "k"), Window.partitionBy("doc_id", "in_r", "r")
    twin = F.when(both, F.col("n")).otherwise(0)
    sized = counted.withColumns({"size_k": F.sum("n").over(of_k), "true_k": F.sum(twin).over(of_k)}).withColumns({"size_r": F.sum("n").over(of_r), "true_r": F.sum(twin).over(of_r)})
    one, n, no = F.lit(1).cast("bigint"), F.col("n"), F.lit(False)
    linked = lone & (F.col("size_r") > 1)
    # (key, response) of precision, of recall: whether missed and lone mentions are cells, the sizes of the twins' entities, and the mentions in the denominator
    p_cell = {"none": both, "zero": both, "drop": both, "all": both | lone, "sys": both | missed | linked}[variant]
    c_cell = both | (missed if variant in ("all", "sys") else no)
    p_in = {"none": F.col("in_r"), "zero": both, "drop": both, "all": F.col("in_r"), "sys": both | missed | linked}[variant]
    c_in = both if variant == "drop" else F.col("in_k")
    p_size_k, p_size_r = F.col("true_k" if variant == "drop" else "size_k"), F.col("true_r" if variant in ("zero", "drop") else "size_r")
    c_size_k, c_size_r = p_size_k, F.col("size_r" if variant == "none" else "true_r")
    own = lambda size, single: F.when(single, one).otherwise(size)
    return sized.select(
        "doc_id", F.when(lone, F.concat(F.lit("t#r:"), F.coalesce("r", F.lit("")))).otherwise(F.col("k")).alias("k"), F.when(missed, F.concat(F.lit("t#k:"), F.coalesce("k", F.lit("")))).otherwise(F.col("r")).alias("r"),
        own(n, ~both).alias("n"), F.when(both, one).otherwise(n).alias("m"), "in_k", "in_r",
        p_cell.alias("p"), own(p_size_k, lone).alias("p_size_k"), own(p_size_r, missed).alias("p_size_r"), F.when(p_in, n).otherwise(0).alias("p_den"),
        c_cell.alias("c"), own(c_size_k, lone).alias("c_size_k"), own(c_size_r, missed).alias("c_size_r"), F.when(c_in, n).otherwise(0).alias("c_den"),
    )


def _f1(p: str = "precision", r: str = "recall"):
    """E08."""
    total = F.col(p) + F.col(r)
    return F.when(total > 0, 2 * F.col(p) * F.col(r) / total).otherwise(0.0)


def _ratio(parts: DataFrame, by: list[str]) -> DataFrame:
    """Sums (p_num, p_den, r_num, r_den) to recall, precision, f1 per group; all in one row if ``by`` is empty."""
    summed = parts.groupBy(*by).agg(*[F.coalesce(F.sum(c), F.lit(0.0)).alias(c) for c in ("p_num", "p_den", "r_num", "r_den")])
    # twelve digits: what the order of the sums leaves behind them must not decide a tie later
    share = lambda num, den: F.round(F.coalesce(F.try_divide(num, den), F.lit(0.0)), 12)
    scored = summed.select(*by, share("r_num", "r_den").alias("recall"), share("p_num", "p_den").alias("precision"))
    return scored.withColumn("f1", _f1())


def b3(key: DataFrame, response: DataFrame, variant: str = "none", by: tuple[str, ...] = ()) -> DataFrame:
    """Recall, precision, f1; per document with by=('doc_id',)."""
    nn = (F.col("n") * F.col("n") * F.col("m")).cast("double")
    share = lambda on, size: F.when(F.col(on), nn / F.col(size)).otherwise(0.0)
    parts = cells(key, response, variant).select("doc_id", share("p", "p_size_r").alias("p_num"), F.col("p_den").cast("double").alias("p_den"), share("c", "c_size_k").alias("r_num"), F.col("c_den").cast("double").alias("r_den"))
    return _ratio(parts, list(by))


def muc(key: DataFrame, response: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """An entity's missing mentions are parts of their own."""
    counted = cells(key, response)

    def side(on: str, entity: str, other: str, num: str, den: str) -> DataFrame:
        split = F.when(F.col(on) & F.col("in_k") & F.col("in_r") & F.col(other).isNotNull(), 1).otherwise(F.col("n") * F.col("m"))
        per = counted.where(on).groupBy("doc_id", entity).agg(F.sum(F.col("n") * F.col("m")).alias("size"), F.sum(split).alias("parts"))
        zero = {c: F.lit(0.0) for c in ("p_num", "p_den", "r_num", "r_den")}
        own = zero | {num: (F.col("size") - F.col("parts")).cast("double"), den: (F.col("size") - 1).cast("double")}
        return per.select("doc_id", *[v.alias(c) for c, v in own.items()])

    return _ratio(side("in_k", "k", "r", "r_num", "r_den").unionByName(side("in_r", "r", "k", "p_num", "p_den")), list(by))


def hungarian(profit: np.ndarray) -> float:
    """Largest total of a one-to-one choice, by shortest augmenting paths."""
    n, m = profit.shape
    if n > m:
        return hungarian(profit.T)
    cost = -profit
    u, v, match = np.zeros(n + 1), np.zeros(m + 1), np.zeros(m + 1, int)
    for i in range(1, n + 1):
        match[0], j0 = i, 0
        low, used, way = np.full(m + 1, np.inf), np.zeros(m + 1, bool), np.zeros(m + 1, int)
        while True:
            used[j0] = True
            i0 = match[j0]
            free = ~used[1:]
            gap = cost[i0 - 1] - u[i0] - v[1:]
            better = free & (gap < low[1:])
            low[1:][better] = gap[better]
            way[1:][better] = j0
            j1 = int(np.argmin(np.where(free, low[1:], np.inf))) + 1
            step = low[j1]
            u[match[used]] += step
            v[used] -= step
            low[1:][free] -= step
            j0 = j1
            if match[j0] == 0:
                break
        while j0:
            match[j0] = match[way[j0]]
            j0 = way[j0]
    return float(sum(profit[match[j] - 1, j - 1] for j in range(1, m + 1) if match[j]))


#: Entities of a component's smaller side up to which components are aligned together, over sets of these entities.
SETS = 8


def numbers(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """A number for each distinct (a, b), in their order."""
    by = np.lexsort((b, a))
    x, y = a[by], b[by]
    new = np.zeros(len(by), np.int64)
    new[1:] = (x[1:] != x[:-1]) | (y[1:] != y[:-1])
    out = np.empty(len(by), np.int64)
    out[by] = np.cumsum(new)
    return out


def _over_sets(grid: np.ndarray, width: np.ndarray) -> np.ndarray:
    """Best totals of grids (row, column, grid), the widest first: the best of each set of rows, column after column."""
    n = len(grid)
    sets = np.arange(1 << n)
    having = [sets[sets >> i & 1 == 1] for i in range(n)]
    best = np.zeros((len(sets), grid.shape[2]))
    for j, live in enumerate(np.searchsorted(-width, -np.arange(grid.shape[1])).tolist()):
        before = best[:, :live].copy()
        for i, own in enumerate(having):
            best[own, :live] = np.maximum(best[own, :live], before[own ^ (1 << i)] + grid[i, j, :live])
    return best[-1]


def align(k: np.ndarray, r: np.ndarray, value: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(cell, total): one cell of each overlap component, and the largest total of a one-to-one choice in it.

    A row is a cell of value > 0; k and r are numbers of entities, another for each document's.  Components with few entities on a
    side are aligned together, many at once, the others one by one.
    """
    at = np.arange(len(k))
    for mine, other in ((k, r), (r, k)):
        # of an entity's cells with entities that overlap no other, the largest is enough
        leaf = np.bincount(other[at])[other[at]] == 1
        own = at[leaf]
        own = own[np.lexsort((value[own], mine[own]))]
        last = np.ones(len(own), bool)
        last[:-1] = mine[own[1:]] != mine[own[:-1]]
        at = np.concatenate((at[~leaf], own[last]))
    alone = (np.bincount(k[at])[k[at]] == 1) & (np.bincount(r[at])[r[at]] == 1)
    settled, at = at[alone], at[~alone]
    if not len(at):
        return settled, value[settled]
    k, ki = np.unique(k[at], return_inverse=True)
    r, ri = np.unique(r[at], return_inverse=True)
    part = np.arange(len(k) + len(r))
    while True:
        low = np.minimum(part[ki], part[len(k) + ri])
        new = part.copy()
        np.minimum.at(new, ki, low)
        np.minimum.at(new, len(k) + ri, low)
        new = new[new]
        if (new == part).all():
            break
        part = new
    _, part = np.unique(part, return_inverse=True)
    size, place = [], []
    for own in (part[: len(k)], part[len(k) :]):
        n = np.bincount(own, minlength=part.max() + 1)
        order = np.argsort(own, kind="stable")
        ranked = np.empty(len(own), np.int64)
        ranked[order] = np.arange(len(own)) - np.repeat(np.cumsum(n) - n, n)
        size.append(n)
        place.append(ranked)
    c, gain = part[ki], value[at]
    turned = (size[0] > size[1])[c]
    row, col = np.where(turned, place[1][ri], place[0][ki]), np.where(turned, place[0][ki], place[1][ri])
    n, width = np.minimum(*size), np.maximum(*size)
    total, number = np.zeros(len(n)), np.empty(len(n), np.int64)
    for m in np.unique(n).tolist():
        own = np.nonzero(n == m)[0]
        own = own[np.argsort(-width[own], kind="stable")]
        low = 0
        while low < len(own):
            most = int(width[own[low]])
            some = own[low : low + (max(1, 4_000_000 // (m * most + (1 << m))) if m <= SETS else 1)]
            low += len(some)
            number[:] = -1
            number[some] = np.arange(len(some))
            cell = np.nonzero(number[c] >= 0)[0]
            grid = np.zeros((m, most, len(some)))
            grid[row[cell], col[cell], number[c[cell]]] = gain[cell]
            total[some] = _over_sets(grid, width[some]) if m <= SETS else hungarian(grid[:, :, 0])
    return np.concatenate((settled, at[np.unique(c, return_index=True)[1]])), np.concatenate((value[settled], total))


def _aligned(c: DataFrame, phi: str) -> DataFrame:
    """(doc_id, total): value of the best alignment of each document, in parts.

    An overlap component with one entity on a side is settled by the largest of its cells, without Python; what is left is
    a list of cells a document, aligned many documents a batch.
    """
    near_k, near_r = Window.partitionBy("doc_id", "k"), Window.partitionBy("doc_id", "r")
    value = F.col("n").cast("double") if phi == "phi3" else 2 * F.col("n") / (F.col("size_k") + F.col("size_r"))
    deg = c.select("doc_id", "k", "r", value.alias("value")).withColumn("of_k", F.count("*").over(near_k)).withColumn("of_r", F.count("*").over(near_r))
    star = deg.withColumn("star_r", F.max("of_k").over(near_r) == 1).withColumn("star_k", F.max("of_r").over(near_k) == 1)
    by_r = star.where("star_r").groupBy("doc_id", "r").agg(F.max("value").alias("total")).select("doc_id", "total")
    by_k = star.where("star_k AND NOT star_r").groupBy("doc_id", "k").agg(F.max("value").alias("total")).select("doc_id", "total")
    left = star.where("NOT star_k AND NOT star_r").select("doc_id", F.xxhash64("k").alias("k"), F.xxhash64("r").alias("r"), "value")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cell, n = batch.column(1).flatten(), batch.column(1).value_lengths().to_numpy()
            k, r, value = (x.to_numpy() for x in cell.flatten())
            doc = np.repeat(np.arange(len(n)), n)
            at, total = align(numbers(doc, k), numbers(doc, r), value)
            totals = np.bincount(doc[at], total, minlength=len(n))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(totals, pa.float64())], names=["doc_id", "total"])

    hard = left.groupBy("doc_id").agg(F.collect_list(F.struct("k", "r", "value")).alias("cells")).mapInArrow(run, "doc_id bigint, total double")
    return by_r.unionByName(by_k).unionByName(hard)


def ceaf(key: DataFrame, response: DataFrame, phi: str = "phi3", variant: str = "none", by: tuple[str, ...] = ()) -> DataFrame:
    """E06, E06a, E07.  phi3: shared mentions; phi4: their share of both sizes.

    Of an entity's mentions that are singletons on the other side one at most is aligned with it, so one cell stands for them.
    """
    counted = cells(key, response, variant)
    zero = {c: F.lit(0.0) for c in ("p_num", "p_den", "r_num", "r_den")}
    row = lambda df, **own: df.select("doc_id", *[v.alias(c) for c, v in (zero | own).items()])
    view = lambda on: counted.where(on).select("doc_id", "k", "r", "n", F.col(f"{on}_size_k").alias("size_k"), F.col(f"{on}_size_r").alias("size_r"))

    def size(entity: str, den: str, single) -> DataFrame:
        inside = counted.where(F.col(den) > 0)
        if phi == "phi3":
            return inside.groupBy("doc_id").agg(F.sum(den).cast("double").alias("c"))
        per = inside.groupBy("doc_id", entity).agg(F.max(F.when(single, F.col(den)).otherwise(1)).alias("e"))
        return per.groupBy("doc_id").agg(F.sum("e").cast("double").alias("c"))

    parts = row(_aligned(view("p"), phi), p_num=F.col("total")).unionByName(row(_aligned(view("c"), phi), r_num=F.col("total")))
    return _ratio(parts.unionByName(row(size("r", "p_den", ~F.col("in_r")), p_den=F.col("c"))).unionByName(row(size("k", "c_den", F.lit(False)), r_den=F.col("c"))), list(by))


def shift(a: DataFrame, b: DataFrame) -> DataFrame:
    """How recall and precision of system a stand to those of b: (d_recall, d_precision)."""
    return a.select(F.col("recall").alias("ra"), F.col("precision").alias("pa")).crossJoin(F.broadcast(b.select("recall", "precision"))).select((F.col("ra") - F.col("recall")).alias("d_recall"), (F.col("pa") - F.col("precision")).alias("d_precision"))


def macro(per_doc: DataFrame) -> DataFrame:
    """Mean of per-document scores."""
    return per_doc.agg(F.avg("recall").alias("recall"), F.avg("precision").alias("precision"), F.avg("f1").alias("f1"))


def paired_t(a: DataFrame, b: DataFrame, column: str = "f1") -> DataFrame:
    """(n, mean_diff, t, p) of the per-document differences a - b; p two-sided."""
    both = a.select("doc_id", F.col(column).alias("x")).join(b.select("doc_id", F.col(column).alias("y")), "doc_id").withColumn("d", F.col("x") - F.col("y"))
    stats = both.agg(F.count("d").alias("n"), F.avg("d").alias("mean_diff"), F.stddev_samp("d").alias("sd"))
    t = F.try_divide(F.col("mean_diff"), F.col("sd") / F.sqrt(F.col("n").cast("double")))

    @F.pandas_udf("double")
    def p_value(t_: pd.Series, n: pd.Series) -> pd.Series:
        return pd.Series([t_two_sided(x, m - 1) if x == x and m > 1 else float("nan") for x, m in zip(t_, n, strict=True)])

    return stats.select("n", "mean_diff", t.alias("t")).withColumn("p", p_value(F.col("t"), F.col("n")))


def t_two_sided(t: float, df: int) -> float:
    """Two-sided p of Student's t by the incomplete beta function's continued fraction."""
    x = df / (df + t * t)
    return incomplete_beta(df / 2, 0.5, x)


def incomplete_beta(a: float, b: float, x: float) -> float:
    if x <= 0 or x >= 1:
        return float(x >= 1)
    front = math.exp(math.lgamma(a + b) - math.lgamma(a) - math.lgamma(b) + a * math.log(x) + b * math.log1p(-x))
    if x > (a + 1) / (a + b + 2):
        return 1 - incomplete_beta(b, a, 1 - x)
    # modified Lentz evaluation
    tiny = 1e-300
    c, d = 1.0, 1 - (a + b) * x / (a + 1)
    d = 1 / (d if abs(d) > tiny else tiny)
    h = d
    for m in range(1, 300):
        for num in (m * (b - m) * x / ((a + 2 * m - 1) * (a + 2 * m)), -(a + m) * (a + b + m) * x / ((a + 2 * m) * (a + 2 * m + 1))):
            d = 1 + num * d
            d = 1 / (d if abs(d) > tiny else tiny)
            c = 1 + num / (c if abs(c) > tiny else tiny)
            h *= d * c
        if abs(d * c - 1) < 1e-14:
            break
    return front * h / a
