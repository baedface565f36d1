"""Pairs of near vectors, in cells of all queries and a part of the rows."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Parts the rows are dealt to, each once, and each query to all of them; rows and queries compared at a time.
PARTS, ROWS, QUERIES = 16, 1024, 4096


def near_pairs(rows: DataFrame, queries: DataFrame, radius: float) -> DataFrame:
    """(a, b, dist, met): every query a with every other row b nearer than ``radius``, and whether they have a bucket of some table in common.

    Both sides are (id, embedding, buckets).  A task holds the queries and streams its rows, so a pair is made once, where it is kept.
    """
    dealt = queries.select(F.explode(F.sequence(F.lit(0), F.lit(PARTS - 1))).alias("part"), F.lit(0).alias("side"), "id", "embedding", "buckets")
    dealt = dealt.unionByName(rows.select(F.pmod(F.xxhash64("id"), F.lit(PARTS)).cast("int").alias("part"), F.lit(1).alias("side"), "id", "embedding", "buckets"))

    def read(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        wide = lambda c, t: c.flatten().to_numpy(zero_copy_only=False).astype(t).reshape(len(c), -1)
        return batch.column(2).to_numpy(), wide(batch.column(3), np.float64), wide(batch.column(4), np.int64)

    def compare(rows: tuple, queries: tuple) -> Iterator[pa.RecordBatch]:
        (b, y, k), (a, x, h) = rows, queries
        square = (x * x).sum(1)[:, None] + (y * y).sum(1)[None, :] - 2 * (x @ y.T)
        i, j = np.nonzero(square < radius * radius * (1 + 1e-9) + 1e-9)
        for low in range(0, len(i), 100_000):
            p, q = i[low : low + 100_000], j[low : low + 100_000]
            dist = np.sqrt(((x[p] - y[q]) ** 2).sum(1))
            ok = (dist < radius) & (a[p] != b[q])
            p, q = p[ok], q[ok]
            yield pa.RecordBatch.from_arrays([pa.array(a[p]), pa.array(b[q]), pa.array(dist[ok]), pa.array((h[p] == k[q]).any(1))], names=["a", "b", "dist", "met"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, held = None, []
        for batch in batches:
            ends = np.nonzero(np.diff(batch.column(0).to_numpy() * 2 + batch.column(1).to_numpy()))[0] + 1
            for low, high in zip([0, *ends.tolist()], [*ends.tolist(), len(batch)], strict=True):
                some = batch.slice(low, high - low)
                if not len(some):
                    continue
                if (now := some.column(0)[0].as_py()) != part:
                    part, held = now, []
                if some.column(1)[0].as_py() == 0:
                    held += [read(some.slice(k, QUERIES)) for k in range(0, len(some), QUERIES)]
                    continue
                for k in range(0, len(some), ROWS):
                    own = read(some.slice(k, ROWS))
                    for queries_ in held:
                        yield from compare(own, queries_)

    return dealt.repartition(PARTS, "part").sortWithinPartitions("part", "side").mapInArrow(run, "a bigint, b bigint, dist double, met boolean")
