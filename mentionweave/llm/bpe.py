"""Byte-level BPE by recursive SQL in each partition.

A text is cut by the tokenizer's pattern.  The pieces that a worker hasn't met yet become rows
(piece, position, token) of a DuckDB table; a recursive query joins neighbours with the
merge table, contracts in every piece the leftmost pair of the least rank, and ends when no piece
has a pair.  Decoding looks each id of a row's list up in the vocabulary's list, in order, and joins what it finds.

The recursion keeps the rows of its rounds, so a query takes pieces whose bytes times bytes are within ``BUDGET``.  Work
grows with the square of a piece, so one of over ``LONG_PIECE`` bytes is contracted with a heap, to the same result.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
import itertools
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import kept, lean, position_of, ship_package

LONG_PIECE = 2048
#: Sum of squares of the bytes of a query's pieces, no less than LONG_PIECE squared: twice the rows that its rounds hold at most, 16 bytes each.
BUDGET = 6_000_000
#: Pieces that a worker keeps in each of two generations; the older one goes when the younger is full.
MAX_KEPT = 300_000
#: Pieces that one recursive query takes at most.
QUERY_PIECES = 20_000
#: Ids that one decoding query takes; a text of more is decoded in slices.
DECODE_IDS = 250_000
#: Characters of texts that are cut together, and pieces of a longer text that are encoded at once.
TEXT_CHARS, TEXT_PIECES = 1_200_000, 250_000


def load_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}


# A row's key is piece * 65536 + position; a round keeps the pieces that still have a pair.
_ENCODE = """
WITH RECURSIVE walk(round, k, tok) AS (
    SELECT 0, k, tok FROM start
  UNION ALL
    (WITH pairs AS (
        SELECT k, tok, lead(k) OVER line AS next_k, lead(tok) OVER line AS next_tok FROM walk WINDOW line AS (ORDER BY k)),
     hit AS (
        SELECT p.k >> 16 AS piece, min((m.made::BIGINT << 32) + ((p.k & 65535) << 16) + (p.next_k & 65535)) AS h
        FROM pairs p JOIN merges m ON m.pair = p.tok::BIGINT * 65536 + p.next_tok
        WHERE p.k >> 16 = p.next_k >> 16 GROUP BY ALL)
     SELECT w.round + 1, w.k, CASE WHEN w.k & 65535 = (h.h >> 16) & 65535 THEN (h.h >> 32)::INTEGER ELSE w.tok END
     FROM walk w JOIN hit h ON h.piece = w.k >> 16 WHERE w.k & 65535 <> h.h & 65535)
), ends AS (SELECT k >> 16 AS piece, max(round) AS last FROM walk GROUP BY ALL)
SELECT piece, list(tok::INTEGER ORDER BY k) FROM walk JOIN ends ON piece = k >> 16 AND round = last GROUP BY piece
"""


class Codec:
    """Encoder and decoder of one rank file, for one worker."""

    def __init__(self, path: str, pattern: str, memory_mb: int = 256) -> None:
        import duckdb
        import numpy as np
        import regex

        self.ranks = load_ranks(path)
        self.cut = regex.compile(pattern)
        self.by_id = {i: b for b, i in self.ranks.items()}
        self.db = duckdb.connect(":memory:", config={"threads": 1, "memory_limit": f"{memory_mb}MB", "temp_directory": "", "allocator_flush_threshold": "1MB", "allocator_bulk_deallocation_flush_threshold": "1MB"})
        pair, made = [], []
        for token, rank in self.ranks.items():
            for i in range(1, len(token)):
                left, right = self.ranks.get(token[:i]), self.ranks.get(token[i:])
                if left is not None and right is not None:
                    pair.append(left * 65536 + right)
                    made.append(rank)
        merge_rows = pa.table({"pair": pa.array(pair, pa.int64()), "made": pa.array(made, pa.int32())})
        # a byte is a character of the same number, so that tokens that are no UTF-8 by themselves are text to the database
        words = [x.decode("latin-1") if (x := self.by_id.get(i)) is not None else None for i in range(max(self.by_id, default=-1) + 1)]
        self.has = np.array([w is not None for w in words], bool)
        vocab_rows = pa.table({"words": pa.array([words], pa.list_(pa.string()))})
        self.db.register("merge_rows", merge_rows)
        self.db.register("vocab_rows", vocab_rows)
        self.db.execute("CREATE TABLE merges AS FROM merge_rows")
        self.db.execute("CREATE TABLE vocab AS FROM vocab_rows")
        self.db.unregister("merge_rows")
        self.db.unregister("vocab_rows")
        if max(self.ranks.values(), default=0) >= 65536 or any(bytes([i]) not in self.ranks for i in range(256)):
            raise ValueError("ids below 65536 and all single bytes are needed")
        self.single = np.array([self.ranks[bytes([i])] for i in range(256)], np.int32)
        self.kept: dict[str, bytes] = {}
        self.older: dict[str, bytes] = {}

    def _heap(self, piece: bytes) -> list[int]:
        """The leftmost pair of the least rank, again and again, in n log n."""
        toks: list[bytes] = [piece[i : i + 1] for i in range(len(piece))]
        n = len(toks)
        before, after = list(range(-1, n - 1)), list(range(1, n + 1))
        rank = self.ranks.get
        heap = [(r, i, toks[i] + toks[i + 1]) for i in range(n - 1) if (r := rank(toks[i] + toks[i + 1])) is not None]
        heapq.heapify(heap)
        alive = [True] * n
        while heap:
            _, i, made = heapq.heappop(heap)
            if not alive[i] or (j := after[i]) >= n or toks[i] + toks[j] != made:
                continue
            toks[i], alive[j], after[i] = made, False, after[j]
            if after[j] < n:
                before[after[j]] = i
            for left in (before[i], i):
                if left >= 0 and (right := after[left]) < n and (r := rank(toks[left] + toks[right])) is not None:
                    heapq.heappush(heap, (r, left, toks[left] + toks[right]))
        return [self.ranks[t] for t, ok in zip(toks, alive, strict=True) if ok]

    def _learn(self, pieces: list[str]) -> None:
        """Encode pieces that aren't kept yet."""
        import numpy as np

        short: list[tuple[str, bytes]] = []
        for piece in pieces:
            data = piece.encode("utf-8", "surrogatepass")
            if (whole := self.ranks.get(data)) is not None:
                self.kept[piece] = whole.to_bytes(4, "little")
            elif len(data) > LONG_PIECE:
                self.kept[piece] = np.array(self._heap(data), "<u4").tobytes()
            else:
                short.append((piece, data))
        short.sort(key=lambda x: len(x[1]), reverse=True)
        while short:
            some, area = [], 0
            while short and len(some) < QUERY_PIECES and area + len(short[-1][1]) ** 2 <= BUDGET:
                some.append(short.pop())
                area += len(some[-1][1]) ** 2
            joined = np.frombuffer(b"".join(d for _, d in some), np.uint8)
            lengths = np.array([len(d) for _, d in some])
            first = np.repeat(np.cumsum(lengths) - lengths, lengths)
            key = (np.repeat(np.arange(len(some), dtype=np.int64), lengths) << 16) + np.arange(len(joined)) - first
            self.db.register("start", pa.table({"k": key, "tok": self.single[joined]}))
            got = self.db.sql(_ENCODE).to_arrow_table()
            self.db.unregister("start")
            lists = got.column(1).combine_chunks()
            flat, ends = lists.flatten().to_numpy().astype("<u4").tobytes(), lists.offsets.to_numpy()
            ends = (4 * (ends - ends[0])).tolist()
            for k, number in enumerate(got.column(0).to_pylist()):
                self.kept[some[number][0]] = flat[ends[k] : ends[k + 1]]

    def _known(self, cut_texts: list[list[str]]) -> list[bytes]:
        met = {p for pieces in cut_texts for p in pieces}
        unknown = {p for p in met if p not in self.kept}
        if len(self.kept) + len(unknown) > MAX_KEPT:
            self.older, self.kept = self.kept, {}
            unknown = met
        known = {p for p in unknown if p in self.older}
        self.kept.update((p, self.older[p]) for p in known)
        if unknown := unknown - known:
            self._learn(list(unknown))
        kept = self.kept.__getitem__
        return [b"".join(map(kept, pieces)) for pieces in cut_texts]

    def encode_bytes(self, texts: list[str]) -> list[bytes]:
        """Ids of each text as little-endian unsigned 32-bit integers."""
        if len(texts) > 1 and sum(map(len, texts)) <= TEXT_CHARS:
            return self._known([self.cut.findall(t) for t in texts])
        out = []
        for text in texts:
            found, parts = self.cut.finditer(text), []
            while some := [m[0] for m in itertools.islice(found, TEXT_PIECES)]:
                parts += self._known([some])
            out.append(b"".join(parts))
        return out

    def _decoded(self, rows: list[bytes]) -> list[bytes]:
        import numpy as np

        lengths = np.array([len(r) // 4 for r in rows])
        ids = np.frombuffer(b"".join(rows), "<u4").astype(np.int64)
        if not len(ids):
            return [b""] * len(rows)
        if ids.max() >= len(self.has) or not self.has[ids].all():
            raise ValueError("an id is not in the vocabulary")
        cuts = np.concatenate(([0], np.cumsum(lengths))).astype(np.int32)
        self.db.register("toks", pa.table({"row": pa.array(np.arange(len(rows))), "ids": pa.ListArray.from_arrays(pa.array(cuts), pa.array(ids + 1))}))
        got = self.db.execute("SELECT row, array_to_string(list_transform(ids, lambda i: list_extract(words, i)), '') FROM toks, vocab").fetchall()
        self.db.unregister("toks")
        out: list[bytes] = [b""] * len(rows)
        for row, text in got:
            out[row] = text.encode("latin-1")
        return out

    def decode_many(self, rows: list[bytes]) -> list[bytes]:
        """Bytes of each row of ids."""
        out: list[bytes] = []
        at = 0
        while at < len(rows):
            end, total = at, 0
            while end < len(rows) and total + len(rows[end]) // 4 <= DECODE_IDS:
                total += len(rows[end]) // 4
                end += 1
            if end == at:  # one long text, in slices
                step = 4 * DECODE_IDS
                out.append(b"".join(self._decoded([rows[at][i : i + step]])[0] for i in range(0, len(rows[at]), step)))
                at += 1
                continue
            out += self._decoded(rows[at:end])
            at = end
        return out


_CODECS: dict[tuple[str, str], Codec] = kept({})


def codec(path: str, pattern: str) -> Codec:
    """The worker's codec, made once."""
    if (path, pattern) not in _CODECS:
        _CODECS[path, pattern] = Codec(path, pattern)
    return _CODECS[path, pattern]


def _groups(texts: list[str], most: int = TEXT_CHARS) -> Iterator[list[str]]:
    group, size = [], 0
    for t in texts:
        if group and size + len(t) > most:
            yield group
            group, size = [], 0
        group.append(t)
        size += len(t)
    if group:
        yield group


def encode(docs: DataFrame, path: str, pattern: str, text_col: str = "text", out_col: str = "ids") -> DataFrame:
    """``docs`` with ``out_col``: array of token ids of the whole text (null: empty).  A column of that name is replaced."""
    ship_package(docs.sparkSession)
    base = docs.drop(out_col)
    schema = base.withColumn(out_col, F.lit(None).cast("array<int>")).schema
    at = position_of(base, text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import numpy as np

        own = codec(path, pattern)
        for batch in batches:
            rows = [x for g in _groups([t or "" for t in batch.column(at).to_pylist()]) for x in own.encode_bytes(g)]
            values = np.frombuffer(b"".join(rows), "<u4").astype(np.int32)
            cuts = np.concatenate(([0], np.cumsum([len(r) // 4 for r in rows]))).astype(np.int32)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.ListArray.from_arrays(pa.array(cuts), pa.array(values))], names=[*batch.schema.names, out_col])

    return base.mapInArrow(lean(run, keeps=True), schema)


def decode(rows: DataFrame, path: str, pattern: str, ids_col: str = "ids", out_col: str = "decoded") -> DataFrame:
    """``rows`` with ``out_col``: the bytes of the ids (null: empty).  An id outside the vocabulary is an error."""
    ship_package(rows.sparkSession)
    base = rows.drop(out_col)
    schema = base.withColumn(out_col, F.lit(None).cast("binary")).schema
    at = position_of(base, ids_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import numpy as np

        own = codec(path, pattern)
        for batch in batches:
            data = [np.array(x or [], "<u4").tobytes() for x in batch.column(at).to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(own.decode_many(data), pa.binary())], names=[*batch.schema.names, out_col])

    return base.mapInArrow(lean(run, keeps=True), schema)


def digests(docs: DataFrame, path: str, pattern: str) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256) of every whole text, encoded and decoded again.

    One row per row of ``docs``, repeated rows included; null and empty texts have no tokens; other columns don't matter.
    """
    ship_package(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = codec(path, pattern)
        for batch in batches:
            n, ids_hash, text_hash = [], [], []
            for group in _groups([t or "" for t in batch.column(1).to_pylist()]):
                ids = own.encode_bytes(group)
                for a, b in zip(ids, own.decode_many(ids), strict=True):
                    n.append(len(a) // 4)
                    ids_hash.append(hashlib.sha256(a).hexdigest())
                    text_hash.append(hashlib.sha256(b).hexdigest())
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array(n, pa.int64()), pa.array(ids_hash, pa.string()), pa.array(text_hash, pa.string())], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return docs.select(F.col("doc_id").cast("bigint"), "text").mapInArrow(lean(run, keeps=True), "doc_id bigint, n_tokens bigint, ids_sha256 string, decoded_sha256 string")
