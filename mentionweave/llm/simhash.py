"""SimHash near-duplicates by a binary trie self-join.

Fingerprints within ``max_bits`` differing bits are linked; a document's component is the
smallest doc_id that it reaches.

* Texts become 64-bit fingerprints in Arrow batches, and equal fingerprints become one node.
* max_bits errors cannot touch all of max_bits + 1 blocks of a fingerprint.  So each
  block in turn is put in front, and a trie over the turned fingerprints is joined
  with itself where the front block admits no error: its sub-tries are independent and are
  dealt out by (turn, front block).  A sub-trie of too many nodes is dealt out once more in the
  same way by a second exact block of what remains, so all pairs are still met.
* In a sub-trie pairs of nodes are walked together.  Each level adds the
  bit in which they differ; over the budget, the pair is dropped.  Two
  nodes whose leaves are all linked to each other already are dropped too, and each sub-trie gives a
  forest of links, never all pairs.
* The forests are joined by rounds of minimum labels over DataFrames.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import SLICE, fresh, lean, ship_package, written

BITS = 64
#: Nodes of a sub-trie above which it is dealt out again.
SPLIT_ABOVE = 50_000
#: Rows of 16 bytes that are broadcast at most, 32 MB; with more, a join is shuffled.
SENT = 2_000_000
#: Leaf pairs compared at once instead of walking further.
DENSE = 4096
_LOWER = bytes(c + 32 if 65 <= c <= 90 else c for c in range(256))


def shingle_hashes(text: str | None, shingle: int) -> np.ndarray:
    """64-bit hashes of the word shingles in order; a text of no more words is one, a text without a word has none."""
    import xxhash

    words = (text or "").encode("utf-8", "surrogatepass").translate(_LOWER).split()
    if not words:
        return np.zeros(0, np.uint64)
    joined = b" ".join(words)
    if len(words) <= shingle:
        return np.array([xxhash.xxh64_intdigest(joined, 42)], np.uint64)
    lengths = np.fromiter(map(len, words), np.int64, len(words)) + 1
    ends = np.cumsum(lengths) - 1
    starts = np.concatenate(([0], ends[:-1] + 1))
    digest = xxhash.xxh64_intdigest
    return np.fromiter((digest(joined[a:b], 42) for a, b in zip(starts[: len(words) - shingle + 1].tolist(), ends[shingle - 1 :].tolist(), strict=True)), np.uint64, len(words) - shingle + 1)


def majority(hashes: np.ndarray) -> int:
    """64 bits: bit i is set if it is in over half of the hashes."""
    counts = np.zeros(BITS, np.int64)
    for i in range(0, len(hashes), 65536):
        counts += np.unpackbits(hashes[i : i + 65536].astype(">u8").view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    return int(np.packbits(counts * 2 > len(hashes)).view(">u8")[0])


def fingerprint(text: str | None, shingle: int = 4) -> int:
    """The majority bits of the hashes of the word shingles, repeats included."""
    return majority(shingle_hashes(text, shingle))


def fingerprints(docs: DataFrame, shingle: int = 4) -> DataFrame:
    """(doc_id, fp, key): fp as a signed 64-bit integer, key a hash of the text; a null text has no words."""
    ship_package(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fps = np.array([fingerprint(t.as_py(), shingle) for t in batch.column(1)], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(fps), batch.column(2)], names=["doc_id", "fp", "key"])

    return docs.select(F.col("doc_id").cast("bigint"), "text", F.xxhash64("text").alias("key")).mapInArrow(lean(run), "doc_id bigint, fp bigint, key bigint")


def _blocks(max_bits: int, bits: int = BITS) -> list[tuple[int, int]]:
    """(shift, width) of max_bits + 1 blocks."""
    m = max_bits + 1
    edges = [bits * i // m for i in range(m + 1)]
    return [(edges[i], edges[i + 1] - edges[i]) for i in range(m)]


class _Forest:
    """Union-find whose root is the smallest member."""

    def __init__(self, n: int) -> None:
        self.up = list(range(n))

    def find(self, a: int) -> int:
        up = self.up
        while up[a] != a:
            up[a] = up[up[a]]
            a = up[a]
        return a

    def link(self, a: int, b: int) -> bool:
        """Whether the two were apart."""
        a, b = self.find(a), self.find(b)
        if a != b:
            self.up[max(a, b)] = min(a, b)
        return a != b


def trie_links(values: np.ndarray, max_bits: int) -> tuple[np.ndarray, list[tuple[int, int]]]:
    """For distinct uint64 values in ascending order: the number of the first value each is linked to, directly or over others, and the pairs that join them.

    Every pair is within ``max_bits``, and there are as many as a forest has edges.
    The trie is implicit: a node is a range of the sorted values, its depth the bits they share.
    """
    n = len(values)
    forest = _Forest(n)
    joined: list[tuple[int, int]] = []
    whole: dict[tuple[int, int], bool] = {}

    def met(a: int, b: int, c: int, d: int, same: bool) -> None:
        near = np.bitwise_count(values[a:b, None] ^ values[None, c:d]) <= max_bits
        for i, j in zip(*np.nonzero(np.triu(near, 1) if same else near), strict=True):
            if forest.link(x := a + int(i), y := c + int(j)):
                joined.append((x, y))

    def one(a: int, b: int) -> bool:
        """All leaves of the node are in one component; once true it stays so."""
        if not whole.get((a, b)):
            root = forest.find(a)
            whole[a, b] = all(forest.find(i) == root for i in range(a + 1, b))
        return whole[a, b]

    def cut(a: int, b: int, depth: int) -> int:
        bit = np.uint64(1 << (BITS - 1 - depth))
        prefix = (values[a] >> np.uint64(BITS - depth)) << np.uint64(BITS - depth) if depth else np.uint64(0)
        return a + int(np.searchsorted(values[a:b], prefix | bit))

    # explicit stack; what is pushed last is walked first: both halves before what lies across
    stack = [(0, n, 0, n, 0, 0)]
    while stack:
        a, b, c, d, depth, errors = stack.pop()
        same = a == c and b == d
        if same and b - a < 2:
            continue
        if (b - a) * (d - c) <= DENSE or depth >= BITS - 1:
            met(a, b, c, d, same)
            continue
        if not same and forest.find(a) == forest.find(c) and one(a, b) and one(c, d):
            continue
        x = cut(a, b, depth)
        if same:
            if x > a and x < b and errors < max_bits:
                stack.append((a, x, x, b, depth + 1, errors + 1))
            stack += [(p, q, p, q, depth + 1, errors) for p, q in ((a, x), (x, b)) if q > p]
            continue
        y = cut(c, d, depth)
        for p, q, i, j, more in ((a, x, y, d, 1), (x, b, c, y, 1), (a, x, c, y, 0), (x, b, y, d, 0)):
            if q > p and j > i and errors + more <= max_bits:
                stack.append((p, q, i, j, depth + 1, errors + more))
    return np.fromiter((forest.find(i) for i in range(n)), np.int64, n), joined


def _turned(max_bits: int):
    """Columns of each turn: number, front block."""
    return F.array(*[F.struct(F.lit(k).cast("bigint").alias("turn"), F.shiftrightunsigned("fp", shift).bitwiseAND(F.lit((1 << width) - 1)).alias("front")) for k, (shift, width) in enumerate(_blocks(max_bits))])


def _second(turn, max_bits: int):
    """The second exact block: the bits outside the turn's block are again cut in max_bits + 1."""
    choices = None
    for k, (shift, width) in enumerate(_blocks(max_bits)):
        rest = F.col("fp").bitwiseAND(F.lit((1 << shift) - 1)).bitwiseOR(F.shiftleft(F.shiftrightunsigned("fp", min(shift + width, 63)) if shift + width < BITS else F.lit(0).cast("bigint"), shift))
        subs = F.array(*[F.struct((F.lit(1000 * (k + 1) + i)).cast("bigint").alias("turn"), F.shiftrightunsigned(rest, s).bitwiseAND(F.lit((1 << w) - 1)).alias("more")) for i, (s, w) in enumerate(_blocks(max_bits, BITS - width))])
        choices = F.when(turn == k, subs) if choices is None else choices.when(turn == k, subs)
    return choices


def links(nodes: DataFrame, max_bits: int = 4, split_above: int = SPLIT_ABOVE) -> DataFrame:
    """(a, b): pairs within max_bits that join all fingerprints of ``nodes`` (distinct ``fp``) which are, transitively.

    A sub-trie gives a forest; the number of pairs is at most that of nodes times turns.
    """
    ship_package(nodes.sparkSession)
    dealt = nodes.select("fp", F.explode(_turned(max_bits)).alias("t")).select("fp", "t.turn", "t.front")
    large = dealt.groupBy("turn", "front").agg(F.count("*").alias("n")).where(F.col("n") > split_above).select("turn", "front", F.lit(True).alias("large"))
    marked = dealt.join(large, ["turn", "front"], "left")
    again = F.when(F.col("large"), F.transform(_second(F.col("turn"), max_bits), lambda s: F.struct(s["turn"], (F.col("front") * 65536 * 64 + s["more"]).alias("front")))).otherwise(F.array(F.struct("turn", "front")))
    dealt = marked.select("fp", F.explode(again).alias("t")).select("fp", "t.turn", "t.front")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []
        key = None

        def walk() -> tuple[np.ndarray, np.ndarray]:
            values = np.sort(np.concatenate(held).view(np.uint64))
            if len(values) < 2:
                return values[:0], values[:0]
            pairs = np.array(trie_links(values, max_bits)[1], np.int64).reshape(-1, 2)
            return values[pairs[:, 0]], values[pairs[:, 1]]

        def flushed(found: list) -> pa.RecordBatch:
            a, b = (np.concatenate([f[i] for f in found]).view(np.int64) for i in (0, 1))
            return pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], names=["a", "b"])

        found: list = []
        for batch in batches:
            fps, turns, fronts = (batch.column(i).to_numpy(zero_copy_only=False) for i in range(3))
            edges = np.nonzero((np.diff(turns) != 0) | (np.diff(fronts) != 0))[0] + 1
            for part in np.split(np.arange(len(fps)), edges):
                if not len(part):
                    continue
                now = (turns[part[0]], fronts[part[0]])
                if key is not None and now != key:
                    found.append(walk())
                    held = []
                key = now
                held.append(fps[part])
            if sum(len(f[0]) for f in found) > 100_000:
                yield flushed(found)
                found = []
        if held:
            found.append(walk())
        if found:
            yield flushed(found)

    return dealt.repartition("turn", "front").sortWithinPartitions("turn", "front").mapInArrow(lean(run, 8 * SLICE), "a bigint, b bigint").distinct()


def min_labels(edges: DataFrame, label: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(fp, least, root): for each node of ``edges`` the least ``label`` and the first node of its component.

    edges: (a, b); label: (fp, least).  Rounds of two steps: every node points to the
    smallest node around it, and then to where that one points.  The tables of a round
    are written; only a count comes to the driver.
    """
    edges = written(edges.where("a != b").select(F.col("a"), F.col("b")), "links")
    if edges.isEmpty():
        return label.select("fp", "least", F.col("fp").alias("root")).limit(0)
    both = edges.union(edges.select("b", "a")).toDF("a", "b")
    # contract to stars: (v, r) with r the smallest known node of v
    star = written(both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("r")).withColumnRenamed("a", "v"), "stars")
    for _ in range(max_rounds):
        near = both.join(star.select(F.col("v").alias("b"), F.col("r")), "b").groupBy(F.col("a").alias("v")).agg(F.min("r").alias("m"))
        low = star.join(near, "v").select("v", "r", F.least("r", "m").alias("m"))
        # a root takes over what any of its members has seen
        root = low.groupBy("r").agg(F.min("m").alias("to"))
        moved = low.join(root, "r").select("v", "r", F.least("m", "to").alias("m"))
        jump = moved.select(F.col("v").alias("m"), F.col("m").alias("to"))
        new = written(moved.join(jump, "m", "left").select("v", F.col("r").alias("old"), F.least("m", "to").alias("r")), "stars")
        changed = new.where("old != r").limit(1).count()
        star = new.select("v", "r")
        if not changed:
            break
    else:
        raise RuntimeError("labels still change; raise max_rounds")
    by = star.join(label.withColumnRenamed("fp", "v"), "v")
    return by.join(by.groupBy("r").agg(F.min("least").alias("all")), "r").select(F.col("v").alias("fp"), F.col("all").alias("least"), F.col("r").alias("root"))


def _grouped(docs: DataFrame, max_bits: int, shingle: int, split_above: int) -> DataFrame:
    """(doc_id, fp, key, component_id, root) of every row."""
    fps = written(fingerprints(docs, shingle), "fingerprints")
    nodes = written(fps.groupBy("fp").agg(F.min("doc_id").alias("least")), "nodes")
    better = min_labels(links(nodes.select("fp"), max_bits, split_above), nodes).withColumnRenamed("least", "linked")
    final = nodes.join(better, "fp", "left").select("fp", F.coalesce("linked", "least").alias("component_id"), F.coalesce("root", "fp").alias("root"))
    return fps.join(final, "fp")


def near_duplicates(docs: DataFrame, max_bits: int = 4, shingle: int = 4, split_above: int = SPLIT_ABOVE) -> DataFrame:
    """One row per row of ``docs``: doc_id, fingerprint (16 hex digits), component_id.

    Null and empty texts have the fingerprint zero and are linked like others.  Rows of null doc_id
    keep their links but never name a component; if all of one are null, so is
    component_id.  Repeated rows are kept.  An empty table gives an empty result.
    """
    return _grouped(docs, max_bits, shingle, split_above).select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def keep_one(docs: DataFrame, max_bits: int = 4, shingle: int = 4, split_above: int = SPLIT_ABOVE) -> DataFrame:
    """``docs`` with one row of each component: that of the smallest doc_id (null last); columns as in ``docs``.

    Of repeated rows one stays.
    """
    return first_rows(docs, _grouped(docs, max_bits, shingle, split_above))


def first_rows(docs: DataFrame, grouped: DataFrame) -> DataFrame:
    """The rows of ``docs`` that stand first in their group; ``grouped``: doc_id, key (hash of the text) and root of each row."""
    place = F.struct(F.col("doc_id").isNull(), "doc_id", "key")
    # counts per row first, then the first row of each component: both combine before their shuffles
    rows = written(grouped.groupBy("root", "doc_id", "key").agg(F.count("*").alias("n")), "rows")
    own_id, own_key, text_key = fresh(docs, "__id", "__key", "__text")
    best = rows.groupBy("root").agg(F.min(place).alias("first"), F.min_by("n", place).alias("n"))
    best = best.select("root", F.col("first.doc_id").alias("first_id"), F.col("first.key").alias("first_key"), "n")
    stays = F.col("doc_id").eqNullSafe(F.col("first_id")) & F.col("key").eqNullSafe(F.col("first_key"))
    named = [F.col("doc_id").alias(own_id), F.col("key").alias(own_key)]
    judged = written(rows.drop("n").join(best, "root").select(*named, stays.alias("stays"), F.col("n") > 1), "judged").toDF(own_id, own_key, "stays", "many")
    on = F.col("doc_id").eqNullSafe(F.col(own_id)) & F.col(text_key).eqNullSafe(F.col(own_key))
    keyed = docs.withColumn(text_key, F.xxhash64("text"))
    sent = lambda df: (F.broadcast if df.count() <= SENT else lambda x: x)(df.select(own_id, own_key))
    kept = keyed.join(sent(judged.where("NOT stays")), on, "left_anti")
    repeated = judged.where("stays AND many")
    if repeated.isEmpty():
        return kept.drop(text_key)
    repeated = sent(repeated)
    once = kept.join(repeated, on, "left_semi").dropDuplicates(["doc_id", text_key])
    return kept.join(repeated, on, "left_anti").unionByName(once).drop(text_key)
