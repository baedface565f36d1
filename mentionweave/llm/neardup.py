"""Near-duplicates by the Jaccard likeness of word shingles: SimHash trie join, exact check, exact completion.

A text is the set of hashes of its runs of ``SHINGLE`` words.  Texts of likeness ``NUM / DEN`` or more are linked;
of each component one row stays.

* Equal sets are one node, with a SimHash of 64 bits over the same shingles.  The binary trie self-join of ``simhash`` gives the
  pairs of nodes within ``MAX_BITS`` differing bits; those whose sets are alike enough are linked.
* Every pair, however it was proposed, is first compared by ``sketch_bits``, whose differing bits are never more than the sets' differing
  shingles.  A sketch is a small part of its set, so that sets are dealt out for pairs alone that are most likely alike.
* That finds close copies alone: a likeness of 0.8 differs in about ten bits.  For the rest, in any common order of the
  shingles two sets that are alike enough share one among the first n - ceil(n NUM / DEN) + 1 of each.  So only those are dealt out, and no
  pair is lost.  The order puts what is frequent in a sample of documents last; it decides how many pairs are met, never which are found.
* Each node is compared with one other node of every shingle it shares, and links are joined.  Then only shingles
  whose nodes lie in different components are left.  A shingle of many nodes never gives all its pairs as rows:
  the nodes are dealt out in cells of bounded size and compared there, first to the closest one each where there would be too many pairs, and,
  once those are joined, to all of other components.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import simhash
from .common import SLICE, lean, ship_package, written

SHINGLE = 5
#: Likeness from which texts are linked, as a fraction.
NUM, DEN = 4, 5
#: Differing bits of the SimHash up to which the trie join proposes a pair.
MAX_BITS = 4
#: Documents, about, in which frequent shingles are counted, and the count above which one is put last.
SAMPLE, FREQUENT = 20_000, 4
#: Nodes of one shingle up to which its pairs are put down, and nodes of a more frequent one that a cell compares with as many others.
FEW, CELL = 8, 1024


def shingle_set(text: str | None, shingle: int = SHINGLE) -> np.ndarray:
    """Distinct hashes of the word shingles, ascending; a shorter text is one shingle, one without a word has none."""
    return np.unique(simhash.shingle_hashes(text, shingle))


def first_places(n: int) -> int:
    """How many of n shingles have to be looked at."""
    return n - (n * NUM + DEN - 1) // DEN + 1 if n else 0


def sketch_bits(s: np.ndarray) -> bytes:
    """Parities of the shingles by a part of their hash, one to two bits a shingle: a power of two of bytes.

    Where two sketches differ, the sets differ; halves of a sketch xor-ed are the sketch of half the length.
    """
    size = max(16, 1 << (len(s) // 8).bit_length())
    odd = np.bincount((s >> np.uint64(20)).astype(np.int64) & (8 * size - 1), minlength=8 * size) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").tobytes()


def _number(s: np.ndarray) -> int:
    """A signed 64-bit hash of a shingle set."""
    import xxhash

    value = xxhash.xxh64_intdigest(s.tobytes(), 42)
    return value - (1 << 64) if value >> 63 else value


def nodes_of(docs: DataFrame, shingle: int = SHINGLE) -> DataFrame:
    """(doc_id, key, fp, sim, n, bits): fp a hash of the shingle set, key one of the text, sim the set's SimHash, n its size, bits its sketch.

    The sets themselves are never written: they are made anew from the texts where they are needed.
    """
    ship_package(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            made = []
            for t in batch.column(1):
                s = shingle_set(t.as_py(), shingle)
                made.append((_number(s), simhash.majority(s), len(s), sketch_bits(s)))
            sims = np.array([m[1] for m in made], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array([m[0] for m in made], pa.int64()), pa.array(sims), pa.array([m[2] for m in made], pa.int64()), pa.array([m[3] for m in made], pa.binary())], names=["doc_id", "key", "fp", "sim", "n", "bits"])

    return docs.select(F.col("doc_id").cast("bigint"), "text", F.xxhash64("text").alias("key")).mapInArrow(lean(run), "doc_id bigint, key bigint, fp bigint, sim bigint, n bigint, bits binary")


def _frequent(docs: DataFrame, n: int, shingle: int) -> tuple[np.ndarray, np.ndarray]:
    """Frequent shingles, ascending, and the place of each in the order of counts.  At most SAMPLE / FREQUENT times a text's shingles."""
    part = max(-(-n // SAMPLE), 1)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            h, count = np.unique(np.concatenate([shingle_set(t.as_py(), shingle) for t in batch.column(0)] or [np.zeros(0, np.uint64)]), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array(count.astype(np.int64))], names=["h", "n"])

    some = docs.where(F.pmod(F.xxhash64("doc_id", "text"), F.lit(part)) == 0).select("text").mapInArrow(lean(run), "h bigint, n bigint")
    rows = some.groupBy("h").agg(F.sum("n").alias("n")).where(F.col("n") > FREQUENT).toArrow()
    h, count = rows.column("h").to_numpy(), rows.column("n").to_numpy()
    place = np.empty(len(h), np.int64)
    place[np.lexsort((h, count))] = np.arange(len(h))
    by = np.argsort(h)
    return h[by], place[by]


def _dealt(docs: DataFrame, frequent: tuple[np.ndarray, np.ndarray], shingle: int) -> DataFrame:
    """(h, fp, at): the shingles of each node that have to be looked at, as 32 bits of their hash, with their place from 1 and the set's size; rows may repeat.

    Shingles of the same 32 bits are looked at together, which adds pairs but never loses one.
    """
    sent = docs.sparkSession.sparkContext.broadcast(frequent)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, place = sent.value
        seen: set[int] = set()  # equal sets are dealt out once a task; others of them go further on
        for batch in batches:
            for low in range(0, len(batch), 256):
                hs, fps, ats = [], [], []
                for t in batch.column(0).slice(low, 256):
                    s = shingle_set(t.as_py(), shingle)
                    n, fp = len(s), _number(s)
                    if not n or fp in seen:
                        continue
                    if len(seen) >= 100_000:
                        seen.clear()
                    seen.add(fp)
                    h = s.view(np.int64)
                    if len(known):
                        at = np.minimum(np.searchsorted(known, h), len(known) - 1)
                        h = h[np.lexsort((h, np.where(known[at] == h, place[at], -1)))]
                    p = first_places(n)
                    hs.append((h[:p] >> 32).astype(np.int32))
                    fps.append(np.full(p, fp))
                    ats.append((n << 32) + np.arange(1, p + 1, dtype=np.int64))
                if hs:
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(hs)), pa.array(np.concatenate(fps).astype(np.int64)), pa.array(np.concatenate(ats))], names=["h", "fp", "at"])

    return docs.select("text").mapInArrow(lean(run), "h int, fp bigint, at bigint")


def _may_reach(n, pos, m, at, least=F.least):
    """The shingle at these places and all after it, were they shared, would be enough; those before may be shared too."""
    most = least(pos, at) + least(n - pos, m - at)
    return (DEN + NUM) * least(most, least(n, m)) >= NUM * (n + m)


def _sent(df: DataFrame) -> DataFrame:
    """``df``, broadcast while it is of no more than ``SENT`` rows."""
    return F.broadcast(df) if df.count() <= simhash.SENT else df


def _alike(pairs: DataFrame, made: DataFrame, docs: DataFrame, shingle: int) -> DataFrame:
    """Those (a, b) whose sets are alike enough.  Only one text of each node that stands in a pair is read into a set.

    Sets are never written: each side makes them from the texts.
    """
    pairs = written(pairs.select("a", "b"), "pairs")
    fps = written(pairs.select(F.col("a").alias("fp")).union(pairs.select("b")).distinct(), "wanted")
    one = made.join(_sent(fps), "fp", "left_semi").groupBy("fp").agg(F.min(F.struct("key", "doc_id")).alias("of")).select("of.key", F.col("of.doc_id").alias("id"))
    keys = written(one, "keys")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[int] = set()
        for batch in batches:
            for low in range(0, len(batch), 256):
                found = []
                for t in batch.column(0).slice(low, 256):
                    s = shingle_set(t.as_py(), shingle)
                    if (fp := _number(s)) not in seen:
                        seen.add(fp)
                        found.append((fp, s.view(np.int64)))
                yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in found], pa.int64()), pa.array([x[1] for x in found], pa.list_(pa.int64()))], names=["fp", "s"])

    texts = docs.select("text", F.xxhash64("text").alias("key"), F.col("doc_id").cast("bigint").alias("own"))
    texts = texts.join(_sent(keys), (texts["key"] == keys["key"]) & texts["own"].eqNullSafe(keys["id"]), "left_semi").select("text")
    held = texts.mapInArrow(lean(run), "fp bigint, s array<bigint>")  # a row a node, but for rows that are repeated with their doc_id
    side = lambda c: held.select(F.col("fp").alias(c), F.col("s").alias(f"s_{c}"))
    both = pairs.join(side("a"), "a").join(side("b"), "b")
    shared = F.size(F.array_intersect("s_a", "s_b"))
    return both.where((DEN + NUM) * shared >= NUM * (F.size("s_a") + F.size("s_b"))).select("a", "b").distinct()


def _ordered(a: Column | str, b: Column | str) -> list[Column]:
    return [F.least(a, b).alias("a"), F.greatest(a, b).alias("b")]


def close_pairs(made: DataFrame, max_bits: int = MAX_BITS) -> DataFrame:
    """(a, b): pairs of nodes that the trie join of their SimHashes proposes: nodes of one SimHash with its first, and the first ones within ``max_bits``."""
    nodes = written(made.select("fp", "sim").distinct(), "nodes")
    first = nodes.groupBy("sim").agg(F.min("fp").alias("first"))
    same = nodes.join(first, "sim").where("fp != first").select(*_ordered("fp", "first"))
    near = simhash.links(first.select(F.col("sim").alias("fp")), max_bits)
    of = lambda c: first.select(F.col("sim").alias(c), F.col("first").alias(f"first_{c}"))
    return same.unionByName(near.join(of("a"), "a").join(of("b"), "b").select(*_ordered("first_a", "first_b"))).distinct()


def _differ(x: bytes, y: bytes) -> int:
    """Bits in which two sketches differ, the longer one folded to the length of the other."""
    p, q = len(x), len(y)
    a, b = int.from_bytes(x, "little"), int.from_bytes(y, "little")
    while p > q:
        p //= 2
        a = (a >> 8 * p) ^ (a & ((1 << 8 * p) - 1))
    while q > p:
        q //= 2
        b = (b >> 8 * q) ^ (b & ((1 << 8 * q) - 1))
    return (a ^ b).bit_count()


def _few(rest: DataFrame) -> DataFrame:
    """(a, b): pairs of different components that meet in a shingle of at most ``FEW`` nodes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last: list[np.ndarray] = []
        for batch in batches:
            rows = [c.to_numpy(zero_copy_only=False).astype(np.int64) for c in batch.columns]
            rows = [np.concatenate(x) for x in zip(last, rows, strict=True)] if last else rows
            h, fp, n, pos, root = rows
            new = np.concatenate(([True], np.diff(h) != 0)).cumsum()
            a, b = [], []
            for k in range(1, FEW):
                ok = (new[k:] == new[:-k]) & (root[k:] != root[:-k])
                ok &= _may_reach(n[k:], pos[k:], n[:-k], pos[:-k], np.minimum)
                i = np.nonzero(ok)[0]
                a.append(fp[i])
                b.append(fp[i + k])
            x, y = np.concatenate(a), np.concatenate(b)
            yield pa.RecordBatch.from_arrays([pa.array(np.minimum(x, y)), pa.array(np.maximum(x, y))], names=["a", "b"])
            last = [c[-FEW:] for c in rows]  # a shingle may go on in the next batch; pairs may repeat

    return rest.select("h", "fp", "n", "pos", "root").repartition("h").sortWithinPartitions("h").mapInArrow(lean(run, 8 * SLICE), "a bigint, b bigint").distinct()


def _by_sketch(pairs: DataFrame, bits: DataFrame) -> DataFrame:
    """Those (a, b) whose sketches don't rule them out."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n, x, y = (batch.column(i).to_pylist() for i in (2, 3, 4))
            keep = [(DEN + NUM) * _differ(p, q) <= (DEN - NUM) * m for m, p, q in zip(n, x, y, strict=True)]
            yield batch.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    side = lambda c: bits.select(F.col("fp").alias(c), F.col("n").alias(f"n_{c}"), F.col("bits").alias(f"bits_{c}"))
    return pairs.join(side("a"), "a").join(side("b"), "b").select("a", "b", F.col("n_a") + F.col("n_b"), "bits_a", "bits_b").mapInArrow(lean(run), "a bigint, b bigint")


def _cells(rest: DataFrame, bits: DataFrame, whole: bool) -> DataFrame:
    """(a, b, cut): pairs of different components that meet in a shingle of more nodes and whose sketches don't rule them out.

    A shingle's nodes are dealt to blocks of about ``CELL``, and each pair of blocks is a cell: no task holds more than two blocks at a time.
    Unless ``whole``, a cell of more pairs than twice its nodes gives for each node the closest other alone, and a row of nulls with its shingle as ``cut``.
    """
    sized = rest.withColumn("blocks", F.ceil(F.col("g") / CELL).cast("int")).withColumn("own", F.pmod(F.xxhash64("fp"), F.col("blocks")).cast("int"))
    dealt = sized.select("h", "fp", "n", "pos", "root", "own", F.explode(F.transform(F.sequence(F.lit(0), F.col("blocks") - 1), lambda j: F.struct(F.least(j, F.col("own")).alias("low"), F.greatest(j, F.col("own")).alias("high")))).alias("c"))
    dealt = dealt.select("h", "c.low", "c.high", "fp", "n", "pos", "root", "own").join(bits.select("fp", "bits"), "fp").select("h", "low", "high", "fp", "n", "pos", "root", "own", "bits")

    def compare(rows: list[tuple]) -> Iterator[tuple]:
        fp, n, pos, root, own = (np.array([r[i] for r in rows], np.int64) for i in (3, 4, 5, 6, 7))
        across = rows[0][1] != rows[0][2]
        near: dict[int, tuple[int, int]] = {}
        met: list[tuple[int, int]] = []
        short = False
        for i in range(len(rows) - 1):
            j = slice(i + 1, None)
            ok = (root[j] != root[i]) & _may_reach(n[j], pos[j], n[i], pos[i], np.minimum)
            if across:
                ok &= own[j] != own[i]
            for k in (np.nonzero(ok)[0] + i + 1).tolist():
                over = (DEN + NUM) * _differ(rows[i][8], rows[k][8]) - (DEN - NUM) * int(n[i] + n[k])
                if over > 0:
                    continue
                if not whole:
                    near[i] = min(near.get(i, (over, k)), (over, k))
                    near[k] = min(near.get(k, (over, i)), (over, i))
                    short = short or len(met) >= 2 * len(rows)
                if not short:
                    met.append((i, k))
            if whole and len(met) > 10_000:
                yield from ((min(fp[x], fp[y]), max(fp[x], fp[y]), None) for x, y in met)
                met = []
        if short:
            met = [(x, y) for x, (_, y) in near.items()]
            yield None, None, rows[0][0]
        yield from ((min(fp[x], fp[y]), max(fp[x], fp[y]), None) for x, y in met)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        found: set[tuple] = set()
        pack = lambda rows: pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate((pa.int64(), pa.int64(), pa.int32()))], names=["a", "b", "cut"])

        def add(last: bool) -> Iterator[pa.RecordBatch]:
            for row in compare(held) if held else ():
                found.add(row)
                if len(found) > 100_000:
                    yield pack(found)
                    found.clear()
            if last and found:
                yield pack(found)

        for batch in batches:
            for row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if held and row[:3] != held[0][:3]:
                    yield from add(False)
                    held = []
                held.append(row)
        yield from add(True)

    return dealt.repartition("h", "low", "high").sortWithinPartitions("h", "low", "high").mapInArrow(lean(run), "a bigint, b bigint, cut int").distinct()


def links(made: DataFrame, docs: DataFrame, n: int, shingle: int = SHINGLE) -> DataFrame:
    """(a, b): pairs of nodes that are alike and join all that are, transitively."""
    close = written(close_pairs(made), "close")
    of = Window.partitionBy("h")
    marked = _dealt(docs, _frequent(docs, n, shingle), shingle).withColumns({"lead": F.min(F.struct("fp", "at")).over(of), "high": F.max("fp").over(of)})
    size, place = lambda at: F.shiftright(at, 32), lambda at: F.col(at).bitwiseAND(F.lit((1 << 32) - 1))
    met = written(marked.where("lead.fp < high").select("h", "fp", "at", F.col("lead.fp").alias("lead"), F.col("lead.at").alias("lead_at")).distinct(), "met")
    near = _may_reach(size("at"), place("at"), size("lead_at"), place("lead_at"))
    star = met.where((F.col("fp") != F.col("lead")) & near).select(*_ordered("fp", "lead"))
    tried = written(close.union(star).distinct(), "tried")
    bits = written(made.select("fp", "n", "bits").dropDuplicates(["fp"]), "bits")
    first = written(_alike(_by_sketch(tried, bits), made, docs, shingle), "alike")
    nodes = made.select("fp", F.col("fp").alias("least")).distinct()
    rest = met.select("h", "fp", size("at").alias("n"), place("at").alias("pos"))
    rest = _apart(rest, first, nodes)
    few = written(_few(rest.where(F.col("g") <= FEW)), "few")
    many = rest.where(F.col("g") > FEW)
    found = written(_cells(many, bits, False), "cells")
    left = _by_sketch(few, bits).unionByName(found.where("cut IS NULL").select("a", "b")).distinct().join(tried, ["a", "b"], "left_anti")
    joined = written(first.unionByName(_alike(left, made, docs, shingle)), "joined")
    cut = found.where("cut IS NOT NULL").select(F.col("cut").alias("h")).distinct()
    if cut.isEmpty():
        return joined
    # shingles of more pairs than could be put down: most of their nodes are now in one component, and all pairs of the others are
    rest = _apart(many.select("h", "fp", "n", "pos").join(cut, "h", "left_semi"), joined, nodes)
    left = _cells(rest, bits, True).select("a", "b").join(tried, ["a", "b"], "left_anti")
    return joined.unionByName(_alike(left, made, docs, shingle))


def _apart(rest: DataFrame, joined: DataFrame, nodes: DataFrame) -> DataFrame:
    """Rows (h, fp, n, pos) whose shingle has nodes of more than one component of the links ``joined``, with root and the shingle's number of nodes g."""
    of = Window.partitionBy("h")
    root = simhash.min_labels(joined, nodes).select("fp", "root")
    rows = rest.join(root, "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    rows = rows.withColumns({"low": F.min("root").over(of), "high": F.max("root").over(of), "g": F.count("*").over(of)}).where("low < high")
    return written(rows.drop("low", "high"), "apart")


def keep_one(docs: DataFrame, shingle: int = SHINGLE) -> DataFrame:
    """``docs`` with one row of each component: that of the smallest doc_id (null last); columns as in ``docs``.

    Null, empty and wordless texts are one group.  Of repeated rows one stays.  An empty table gives an empty one.
    ``docs`` is read several times, so it should be a table rather than a long plan.
    """
    made = written(nodes_of(docs, shingle), "shingles")
    nodes = made.select("fp", F.col("fp").alias("least")).distinct()
    root = simhash.min_labels(links(made, docs, made.count(), shingle), nodes).select("fp", "root")
    rows = made.select("doc_id", "fp", "key").join(root, "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    return simhash.first_rows(docs, rows)
