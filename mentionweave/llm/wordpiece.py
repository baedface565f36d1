"""Token counts by a linear longest-match automaton.

The greedy word-piece length of a word is counted without building pieces.  A trie
holds the word-initial and the continuing entries of a vocabulary under two roots.  Each node v has a
failure link f(v), the node reached after the longest entries at the front of v's string
are taken off, and the number of entries taken off on the way, worked out once.  Reading a
word then goes from character to character; where the trie ends, the links give the count
and the place to go on from.  Each character is read once.
"""

from __future__ import annotations

import re
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ship_package

#: Words whose counts a worker keeps; then it starts anew.
MAX_KEPT = 500_000
#: A word is a run of letters and digits, or one other visible character.
WORD = re.compile(r"[^\W_]+|[^\w\s]|_")


def sentencepiece_vocabulary(path: str) -> tuple[list[str], list[str]]:
    """Word-initial and continuing entries of a SentencePiece model: those with and without the space mark."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path)
    plain = [model.id_to_piece(i) for i in range(model.get_piece_size()) if not (model.is_control(i) or model.is_unknown(i) or model.is_byte(i))]
    return [p[1:] for p in plain if len(p) > 1 and p[0] == "▁"], [p for p in plain if p[0] != "▁"]


class Automaton:
    """Counts the pieces of words; ``None`` for a word that the vocabulary cannot cover."""

    def __init__(self, initial: Iterable[str], continuing: Iterable[str]) -> None:
        self.next: list[dict[str, int]] = [{}, {}]
        self.fail: list[int | None] = [None, None]
        self.pops: list[int] = [0, 0]
        ends: list[bool] = [False, False]
        start: list[int] = [0, 1]
        for root, words in ((0, initial), (1, continuing)):
            for word in words:
                at = root
                for c in word:
                    if (to := self.next[at].get(c)) is None:
                        to = self.next[at][c] = len(self.next)
                        self.next.append({})
                        self.fail.append(None)
                        self.pops.append(0)
                        ends.append(False)
                        start.append(root)
                    at = to
                if word:
                    ends[at] = True
        level = [0, 1]
        while level:
            below = []
            for v in level:
                for c, u in self.next[v].items():
                    below.append(u)
                    if ends[u]:
                        self.fail[u], self.pops[u] = 1, 1
                        continue
                    at, taken = self.fail[v], self.pops[v]
                    while at is not None and c not in self.next[at]:
                        taken += self.pops[at]
                        at = self.fail[at]
                    if at is not None:
                        self.fail[u], self.pops[u] = self.next[at][c], taken
            level = below

    def count(self, word: str) -> int | None:
        nexts, fails, pops = self.next, self.fail, self.pops
        at, n = 0, 0
        for c in word:
            while (to := nexts[at].get(c)) is None:
                link = fails[at]
                if link is None:
                    return None
                n += pops[at]
                at = link
            at = to
        while at != 1:
            link = fails[at]
            if link is None:
                return n if at == 0 else None
            n += pops[at]
            at = link
        return n


_AUTOMATA: dict[str, Automaton] = {}


def automaton(path: str) -> Automaton:
    if path not in _AUTOMATA:
        _AUTOMATA[path] = Automaton(*sentencepiece_vocabulary(path))
    return _AUTOMATA[path]


class _Counts(dict):
    def __init__(self, own: Automaton) -> None:
        self.own = own

    def __missing__(self, word: str) -> int:
        if len(self) >= MAX_KEPT:
            self.clear()
        n = self.own.count(word)
        found = self[word] = -1 if n is None else n
        return found


def token_counts(docs: DataFrame, path: str, unknown_tokens: int = 1, lower: bool = False) -> DataFrame:
    """(doc_id, n_words, n_tokens, n_unknown) of every whole text.

    An uncovered word counts as ``unknown_tokens`` tokens.  Null and empty texts have no
    words.  One row per row of ``docs``; other columns don't matter.
    """
    ship_package(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = _Counts(automaton(path))
        for batch in batches:
            words_n, tokens_n, unknown_n = [], [], []
            for value in batch.column(1):
                text = value.as_py() or ""
                each = list(map(counts.__getitem__, WORD.findall(text.lower() if lower else text)))
                bad = each.count(-1)
                words_n.append(len(each))
                unknown_n.append(bad)
                tokens_n.append(sum(each) + bad * (1 + unknown_tokens))
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), *(pa.array(x, pa.int64()) for x in (words_n, tokens_n, unknown_n))], names=["doc_id", "n_words", "n_tokens", "n_unknown"])

    return docs.select(F.col("doc_id").cast("bigint"), "text").mapInArrow(run, "doc_id bigint, n_words bigint, n_tokens bigint, n_unknown bigint")
