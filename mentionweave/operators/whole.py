"""Features and counts of whole documents, many a batch, on arrays of tokens.

The same relations as in ``features``, for queries that need every relation of every document at once: a sentence
comes as one row, so neither tokens nor mentions nor edges are ever shuffled or written.  Tests hold each relation against its builder.
"""

from __future__ import annotations

import re
import unicodedata
from collections.abc import Iterator
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import lexicons as lex
from . import spectral
from .features import REGISTRY
from .mentions import BASE, TOKEN

#: Sentences, about, of a batch.
BATCH = 30_000
WORD, DETERMINER, PRONOUN, RELATIVE, SIGN = range(5)
_ALIAS = re.compile("([a-z]+)[#_ ]0*([0-9]+)")
_CLASSES = sorted(set(lex.CONTRASTS.values()))
_BITS = {w: 1 << i for i, w in enumerate(lex.CONTRASTS)}
Members = tuple[np.ndarray, np.ndarray]
#: Stands for a document without an id.
_NULL = -(1 << 63)


def _class(form: str, low: str) -> int:
    for cls, words in ((DETERMINER, lex.DETERMINERS), (PRONOUN, lex.PRONOUNS), (RELATIVE, lex.RELATIVES), (SIGN, lex.FUNCTION_WORDS)):
        if low in words:
            return cls
    return WORD if len(form) > 1 or unicodedata.category(form)[0] in "LN" or form in "#_" else SIGN


def _codes(values: list) -> tuple[np.ndarray, list]:
    """A number for each value, -1 for None, and the values in the order of their numbers."""
    made = pa.array(values, pa.string()).dictionary_encode()
    return made.indices.fill_null(-1).to_numpy(zero_copy_only=False).astype(np.int64), made.dictionary.to_pylist()


def _runs(n: np.ndarray) -> np.ndarray:
    """0, 1, .. n - 1 for each n."""
    return np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)


class Chunks:
    """Where the mentions of a table (doc_id, sent_id, w, entity, tok) of whole documents stand, in the order of document and mention id, as arrays."""

    def __init__(self, rows: pa.Table) -> None:
        part = lambda name: rows.column(name).combine_chunks()
        doc, sent = part("doc_id").to_numpy(), part("sent_id").to_numpy()
        d = np.concatenate(([0], np.cumsum(np.diff(doc) != 0))) if len(doc) else np.zeros(0, np.int64)
        w = part("w")
        lengths = w.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)
        forms = w.flatten().dictionary_encode()
        code, known = forms.indices.to_numpy().astype(np.int64), forms.dictionary.to_pylist()
        low_known = [x.lower() for x in known]
        self.low, self.words = _codes(low_known)
        self.low = self.low[code]
        self.forms, self.form = known, code
        cls = np.array([_class(x, y) for x, y in zip(known, low_known, strict=True)], np.int8)[code]
        row = np.repeat(np.arange(len(lengths)), lengths)
        at = _runs(lengths)
        first = at == 0
        last = np.append(first[1:], True) if len(first) else first
        word = cls == WORD
        before = np.append(False, word[:-1])[: len(word)] & ~first
        after = np.append(word[1:], False)[: len(word)] & ~last
        alone = (cls == PRONOUN) | ((cls == RELATIVE) & before)
        opens, ends = np.nonzero(alone | (word & ~before))[0], np.nonzero(alone | (word & ~after))[0]
        by = np.lexsort((sent[row[opens]] * BASE + at[ends], d[row[opens]]))
        opens, ends = opens[by], ends[by]
        self.opens, self.ends, self.row, self.at, self.cls = opens, ends, row, at, cls
        self.led = word[opens] & ~first[opens] & (cls[opens - 1] == DETERMINER)
        self.d, self.doc, self.sent = d[row[opens]], doc[row[opens]], sent[row[opens]]
        self.start, self.end = at[opens] + 1 - self.led, at[ends] + 1
        self.id = self.sent * BASE + self.end
        self.n = len(opens)
        self.row_d, self.row_doc, self.row_sent = d, doc, sent

    @cached_property
    def head(self) -> np.ndarray:
        return self.low[self.ends]


class Documents(Chunks):
    """Mentions with their attributes and entities of the key."""

    def __init__(self, rows: pa.Table) -> None:
        super().__init__(rows)
        opens, ends, cls = self.opens, self.ends, self.cls
        text = np.array(self.words, object)[self.low].tolist() if len(self.low) else []
        self.norm, self.norms = _codes([text[a] if a == b else " ".join(text[a : b + 1]) for a, b in zip(opens.tolist(), ends.tolist(), strict=True)])
        capital = np.array(["A" <= x[0] <= "Z" for x in self.forms], bool)[self.form][opens] if self.n else np.zeros(0, bool)
        self.pron, self.rel = cls[opens] == PRONOUN, cls[opens] == RELATIVE
        self.name = ~self.pron & ~self.rel & ~self.led & capital
        self.plain = ~self.pron & ~self.rel
        self._attributes()
        self._key(rows, self.row_d, self.row_sent)

    def _attributes(self) -> None:
        typed, sem, number, alias = [], [], [], []
        said = []
        for x in self.norms:
            head = x.rsplit(" ", 1)[-1]
            org, place = x.startswith(("customer", "supplier")) or head == "buyer", x.startswith(("nation_", "region_"))
            thing = head in lex.THING_HEADS
            typed.append("ORG" if org else "LOC" if place else "OBJ" if thing else None)
            sem.append("org" if org else "place" if place else "thing" if thing else None)
            number.append("plural" if re.search("[a-z]s$", head) else "singular")
            said.append(lex.PRONOUNS.get(x, (None,) * 3))
            alias.append(f"{m[1]} {m[2]}" if (m := _ALIAS.fullmatch(x)) else None)
        names = {x: i for i, x in enumerate(sorted({y for v in lex.PRONOUNS.values() for y in v if y} | {"ORG", "LOC", "OBJ", "org", "place", "thing", "plural", "singular", "neuter"}))}
        of = lambda values: np.array([names.get(x, -1) for x in values], np.int64)[self.norm] if self.n else np.zeros(0, np.int64)
        self.e_type = of(typed)
        self.sem = np.where(self.pron, of([s[2] for s in said]), of(sem))
        self.gender = np.where(self.pron, of([s[0] for s in said]), np.where(self.sem >= 0, names["neuter"], -1))
        self.number = np.where(self.pron, of([s[1] for s in said]), of(number))
        whole = _codes(alias)[0]
        self.alias = np.where(self.name, whole[self.norm] if self.n else 0, -1)
        self.agree = np.where((self.gender >= 0) & (self.number >= 0) & (self.sem >= 0), (self.gender * 64 + self.number) * 64 + self.sem, -1)

    def _key(self, rows: pa.Table, d: np.ndarray, sent: np.ndarray) -> None:
        """``entity``: a number, the mention's own where the key has none; ``keyed``: whether the key has the mention."""
        entity, tok = rows.column("entity").combine_chunks(), rows.column("tok").combine_chunks()
        n = entity.value_lengths().fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
        row = np.repeat(np.arange(len(n)), n)
        made, _ = _codes(entity.flatten().to_pylist())
        where = np.lexsort((ids := sent[row] * BASE + tok.flatten().to_numpy(zero_copy_only=False).astype(np.int64), d[row]))
        mine = {k: e for k, e in zip(zip(d[row][where].tolist(), ids[where].tolist(), strict=True), made[where].tolist(), strict=True)} if self.n < 64 else None
        most = max(int(ids.max(initial=0)), int(self.id.max(initial=0))) + 1
        if mine is None and most < (1 << 62) // (int(d[-1]) + 1):
            packed = d[row][where] * most + ids[where]
            own = self.d * most + self.id
            i = np.minimum(np.searchsorted(packed, own), max(len(packed) - 1, 0))
            self.keyed = packed[i] == own if len(packed) else np.zeros(self.n, bool)
            found = np.where(self.keyed, made[where][i] if len(packed) else -1, -1)
        else:
            mine = mine if mine is not None else dict(zip(zip(d[row].tolist(), ids.tolist(), strict=True), made.tolist(), strict=True))
            got = [mine.get(k) for k in zip(self.d.tolist(), self.id.tolist(), strict=True)]
            self.keyed = np.array([x is not None for x in got], bool)
            found = np.array([-1 if x is None else x for x in got], np.int64)
        self.entity = np.where(found >= 0, found, np.arange(self.n) + len(made))

    @cached_property
    def tokens(self) -> Members:
        """(mention, word): the distinct words of each mention."""
        n = self.ends - self.opens + 1
        m = np.repeat(np.arange(self.n), n)
        both = np.unique(m * max(len(self.words), 1) + self.low[np.repeat(self.opens, n) + _runs(n)])
        return both // max(len(self.words), 1), both % max(len(self.words), 1)

    def _listed(self, words) -> np.ndarray:
        """Which numbers of words are listed."""
        return np.array([x in words for x in self.words], bool)

    def by_key(self, m: np.ndarray, key: np.ndarray) -> Members:
        """(edge, mention): mentions ``m`` of one document with one key that isn't -1 are one edge, if two or more."""
        m, key = m[key >= 0], key[key >= 0]
        _, edge, n = np.unique(self.d[m] * (key.max(initial=0) + 1) + key, return_inverse=True, return_counts=True)
        keep = n[edge] >= 2
        edge, m = edge[keep], m[keep]
        by = np.lexsort((m, edge))
        return edge[by], m[by]

    def _same(self, key: np.ndarray, keep: np.ndarray) -> Members:
        m = np.nonzero(keep)[0]
        return self.by_key(m, key[m])

    def _pairs(self, group: np.ndarray) -> Members:
        """All (a, b), a before b, of mentions with one number in ``group``, -1 none."""
        m = np.nonzero(group >= 0)[0]
        m = m[np.lexsort((m, group[m]))]
        g = group[m]
        _, first, n = np.unique(g, return_index=True, return_counts=True)
        left = np.repeat(first + n, n) - np.arange(len(m)) - 1
        return np.repeat(m, left), m[np.repeat(np.arange(len(m)), left) + 1 + _runs(left)]

    def synonym(self) -> Members:
        sets = sorted(set(lex.SYNSETS.values()))
        return self._same(np.array([sets.index(lex.SYNSETS[x]) if x in lex.SYNSETS else -1 for x in self.words], np.int64)[self.head], self.plain)

    def all_speak(self) -> Members:
        verbs = np.nonzero(self._listed(lex.SPEECH)[self.low])[0] if len(self.low) else np.zeros(0, np.int64)
        hits = []
        for side, places, steps in ((0, self.ends, (-2, -1)), (1, self.opens - self.led, (1, 2))):
            standing = np.full(len(self.low), -1)
            standing[places] = np.arange(self.n)
            for step in steps:
                p = verbs + step
                ok = (p >= 0) & (p < len(self.low))
                ok[ok] = self.row[p[ok]] == self.row[verbs[ok]]
                found = standing[p[ok]]
                hits.append(found[found >= 0] * 2 + side)
        both = np.unique(np.concatenate(hits))
        return self.by_key(both // 2, both % 2)

    def partial_match(self) -> Members:
        m, word = self.tokens
        keep = self.plain[m] & ~self._listed(lex.STOP_WORDS)[word] if len(word) else np.zeros(0, bool)
        return self.by_key(m[keep], word[keep])

    def _before(self, back: int = 1) -> np.ndarray:
        """The mention before in the sentence, -1 none."""
        p = np.arange(self.n) - back
        ok = (p >= 0) & (self.row[self.opens[p]] == self.row[self.opens])
        return np.where(ok, p, -1)

    def apposition(self) -> Members:
        p1, p2 = self._before(), self._before(2)
        begin = self.opens - self.led
        comma, of = self._listed((",",)), self._listed(("of",))
        inside = (self.ends + 1 < len(self.low)) & (begin >= 1)
        nxt, prv = np.minimum(self.ends + 1, len(self.low) - 1), np.maximum(begin - 1, 0)
        ok = self.led & (p1 >= 0) & (self.ends[p1] == begin - 2) & inside & comma[self.low[nxt]] & comma[self.low[prv]] & (self.row[nxt] == self.row[self.ends]) & (self.row[prv] == self.row[self.ends])
        b = np.nonzero(ok)[0]
        p1, p2 = p1[b], p2[b]
        start = begin[p1]
        further = (p2 >= 0) & (self.ends[p2] == start - 2) & (start >= 1) & of[self.low[start - 1]] & (self.row[start - 1] == self.row[start])
        return np.where(further, p2, p1), b

    def relative_pronoun(self) -> Members:
        p = self._before()
        b = np.nonzero(self.rel & (p >= 0) & (self.ends[p] == self.opens - 1))[0]
        return p[b], b

    def head_mod_match(self) -> Members:
        a, b = self._pairs(np.where(self.plain, self.d * max(len(self.words), 1) + self.head, -1))
        bit = np.array([_BITS.get(x, 0) for x in self.words], np.int64)
        own = np.zeros(self.n, np.int64)
        n = self.ends - self.opens
        np.bitwise_or.at(own, np.repeat(np.arange(self.n), n), bit[self.low[np.repeat(self.opens, n) + _runs(n)]])
        keep = np.ones(len(a), bool)
        for c in _CLASSES:
            mask = sum(_BITS[w] for w, k in lex.CONTRASTS.items() if k == c)
            x, y = own[a] & mask, own[b] & mask
            keep &= (x == 0) | (y == 0) | ((x == y) & (x & (x - 1) == 0))
        return a[keep], b[keep]

    def substring(self) -> Members:
        size = max(len(self.words), 1)
        long, word = self.tokens
        long, word = long[self.plain[long]], word[self.plain[long]]
        packed = self.d[long] * size + word
        by = np.argsort(packed, kind="stable")
        packed, long = packed[by], long[by]
        short = np.nonzero(self.plain)[0]
        wanted = self.d[short] * size + self.low[self.opens[short]]
        low, high = np.searchsorted(packed, wanted), np.searchsorted(packed, wanted, "right")
        s = np.repeat(short, high - low)
        t = long[np.repeat(low, high - low) + _runs(high - low)]
        keep = self.norm[s] != self.norm[t]
        s, t = s[keep], t[keep]
        both, which = np.unique(self.norm[s] * max(len(self.norms), 1) + self.norm[t], return_inverse=True)
        inside = np.array([f" {self.norms[x % len(self.norms)]} ".find(f" {self.norms[x // len(self.norms)]} ") >= 0 for x in both.tolist()], bool)
        s, t = s[inside[which]], t[inside[which]]
        pairs = np.unique(np.minimum(s, t) * max(self.n, 1) + np.maximum(s, t))
        return pairs // max(self.n, 1), pairs % max(self.n, 1)

    def dist_agree(self, nearest: int = 3) -> Members:
        m = np.nonzero(self.agree >= 0)[0]
        group = self.d[m] * 64**3 + self.agree[m]
        by = np.lexsort((m, group))
        m, group = m[by], group[by]
        found = [(m[:-k][same], m[k:][same]) for k in range(1, nearest + 1) for same in [group[k:] == group[:-k]]]
        return np.concatenate([x for x, _ in found]), np.concatenate([y for _, y in found])

    def instances(self, etype: str) -> Members:
        """(edge, mention) of one relation of ``features.REGISTRY``; an edge of the same members as another of its type has the number of that."""
        if etype in MERGEABLE:
            edge, m = MERGEABLE[etype](self)
            _, first, edge, n = np.unique(edge, return_index=True, return_inverse=True, return_counts=True)
            same: dict[tuple, int] = {}
            if etype in REPEATED and len(m):
                ends = first + n
                number = np.array([same.setdefault(m[i:j].tobytes(), k) for k, (i, j) in enumerate(zip(first.tolist(), ends.tolist(), strict=True))])
                edge = number[edge]
            return edge, m
        a, b = PAIRWISE[etype](self)
        return np.tile(np.arange(len(a)), 2), np.concatenate((a, b))


#: Relations as in ``features.REGISTRY``.
MERGEABLE = {
    "str_match_nonpron": lambda x: x._same(x.norm, x.plain), "str_match_typed": lambda x: x._same(x.norm, x.plain & (x.e_type >= 0)), "str_match_pron": lambda x: x._same(x.norm, x.pron),
    "alias": lambda x: x._same(x.alias, x.name), "synonym": Documents.synonym, "all_speak": Documents.all_speak, "agreement": lambda x: x._same(x.agree, x.agree >= 0),
    "partial_match": Documents.partial_match, "pron_agree": lambda x: x._same(x.gender * 64 + x.number, x.pron & (x.gender >= 0) & (x.number >= 0)),
}
PAIRWISE = {"apposition": Documents.apposition, "relative_pronoun": Documents.relative_pronoun, "head_mod_match": Documents.head_mod_match, "substring": Documents.substring, "dist_agree": Documents.dist_agree}
#: Relations in which a mention has several keys, so that two edges may have the same members.
REPEATED = ("partial_match", "all_speak")


def batches_of(parts: Iterator[pa.RecordBatch], least: int = BATCH, *, kind: type[Chunks] = Documents) -> Iterator[Chunks]:
    """Whole documents of sentence rows in which those of a document follow one another."""
    held: list[pa.RecordBatch] = []
    n = 0
    for part in parts:
        held.append(part)
        n += len(part)
        if n >= least:
            rows = pa.Table.from_batches(held).combine_chunks()
            doc = rows.column("doc_id").to_numpy()
            other = np.nonzero(doc != doc[-1])[0]
            cut = int(other[-1]) + 1 if len(other) else 0
            if cut:
                yield kind(rows.slice(0, cut).combine_chunks())
            held = rows.slice(cut).to_batches()
            n = len(rows) - cut
    if n:
        yield kind(pa.Table.from_batches(held).combine_chunks())


def dealt(rows: DataFrame) -> DataFrame:
    """Sentences (doc_id, sent_id, text, key) with their tokens, those of a document together; rows that are dealt out by doc_id and sorted so are neither shuffled nor sorted."""
    together = rows.withColumn("of", F.count("*").over(Window.partitionBy("doc_id")))
    return together.select(F.col("doc_id").cast("bigint"), F.col("sent_id").cast("bigint"), F.coalesce(F.regexp_extract_all("text", F.lit(TOKEN), F.lit(0)), F.array().cast("array<string>")).alias("w"), F.col("key.entity_id").alias("entity"), F.col("key.tok").alias("tok"), "of")


def counts(docs: Documents, etype: str, twinless: str = "distinct") -> tuple[int, int, float, float, float]:
    """Of one relation: instances of two members or more, those of one entity, coreferent pairs, pairs, and the sum of the instances' shares."""
    edge, m = docs.instances(etype)
    if twinless == "skip":
        edge, m = edge[docs.keyed[m]], m[docs.keyed[m]]
    if not len(m):
        return 0, 0, 0.0, 0.0, 0.0
    cell, n = np.unique(edge * (docs.entity.max() + 1) + docs.entity[m], return_counts=True)
    _, first, of = np.unique(cell // (docs.entity.max() + 1), return_index=True, return_inverse=True)
    card, most, hits = np.bincount(of, n), np.maximum.reduceat(n, first), np.bincount(of, n * (n - 1) / 2)
    keep = card >= 2
    card, most, hits = card[keep], most[keep], hits[keep]
    total = card * (card - 1) / 2
    return len(card), int((most == card).sum()), float(hits.sum()), float(total.sum()), float((hits / total).sum())


def learn_weights(rows: DataFrame, names: tuple[str, ...], mode: str = "pair", twinless: str = "distinct", prior: tuple[float, float] = (0.0, 0.0)) -> DataFrame:
    """M10 as ``hypergraph.learn_weights`` has it, from keyed sentences: a row per relation and batch is all that is shuffled."""

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for docs in batches_of(parts):
            made = [(x, *counts(docs, x, twinless)) for x in names]
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in zip(*made, strict=True)], names=["etype", "support", "all", "hits", "pairs", "share"])

    per = dealt(rows).mapInArrow(run, "etype string, support bigint, all bigint, hits double, pairs double, share double")
    hit, of = {"all": ("all", "support"), "pair": ("hits", "pairs"), "mean": ("share", "support")}[mode]
    weight = F.try_divide(F.sum(hit).cast("double") + prior[0], F.sum(of).cast("double") + prior[1])
    return per.groupBy("etype").agg(weight.alias("weight"), F.sum("support").alias("support")).where("support > 0")


def training_features(rows: DataFrame) -> DataFrame:
    """``baselines.pair_features`` of ``baselines.training_pairs``, from keyed sentences: nothing is shuffled."""
    columns = ("dist", "ana_pron", "ante_pron", "str_match", "definite", "demonstrative", "number_agree", "sem_agree", "gender_agree", "both_names", "alias", "apposition")

    def pairs(x: Documents, low: int, high: int, ana: np.ndarray, closest: np.ndarray) -> pa.RecordBatch:
        gap = (ana - closest)[low:high]
        j = np.repeat(ana[low:high], gap)
        i = np.repeat(closest[low:high], gap) + _runs(gap)
        same = lambda c: (c[i] == c[j]) & (c[i] >= 0)
        made = [
            x.sent[j] - x.sent[i], x.pron[j], x.pron[i], (x.norm[i] == x.norm[j]) & ~x.pron[i] & ~x.pron[j], x.led[j], x.rel[j],
            same(x.number), same(x.sem), same(x.gender), x.name[i] & x.name[j], same(x.alias), x.led[j] & (x.sent[i] == x.sent[j]) & (x.start[j] - x.end[i] <= 4) & same(x.sem),
        ]
        label = (i == np.repeat(closest[low:high], gap)).astype(np.int32)
        return pa.RecordBatch.from_arrays([pa.array(x.doc[j]), pa.array(x.id[i]), pa.array(x.id[j]), pa.array(label), *[pa.array(c.astype(np.float64)) for c in made]], names=["doc_id", "ante_id", "ana_id", "label", *columns])

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for x in batches_of(parts):
            m = np.nonzero(x.keyed)[0]
            m = m[np.lexsort((m, x.entity[m], x.d[m]))]
            same = (x.entity[m][1:] == x.entity[m][:-1]) & (x.d[m][1:] == x.d[m][:-1])
            closest, ana = m[:-1][same], m[1:][same]
            # a few thousand anaphors a batch, fewer where the gaps are long
            step = np.cumsum(ana - closest) // 50_000
            cuts = [0, *(np.nonzero(np.diff(step))[0] + 1).tolist(), len(ana)]
            for low, high in zip(cuts[:-1], cuts[1:], strict=True):
                if high > low:
                    yield pairs(x, low, high, ana, closest)

    return dealt(rows).mapInArrow(run, "doc_id bigint, ante_id bigint, ana_id bigint, label int, " + ", ".join(f"{c} double" for c in columns))


def _graph(x: Documents, names: tuple[str, ...]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Edges of all documents with inverse damping of pairwise ones: (edge, mention) of each incidence, weight and type of each edge; equal edges are one."""
    es, ms, ws, types = [], [], [], []
    n = 0
    for t, name in enumerate(names):
        edge, m = x.instances(name)
        _, edge = np.unique(edge, return_inverse=True)
        both = np.unique(edge * max(x.n, 1) + m)
        edge, m = both // max(x.n, 1), both % max(x.n, 1)
        size = int(edge.max(initial=-1)) + 1
        w = np.ones(size)
        if not REGISTRY[name][0]:
            low, high = np.full(size, np.iinfo(np.int64).max), np.zeros(size, np.int64)
            np.minimum.at(low, edge, x.sent[m])
            np.maximum.at(high, edge, x.sent[m])
            w = 1.0 / (1 + (high - low))
        es.append(edge + n)
        ms.append(m)
        ws.append(w)
        types.append(np.full(size, t))
        n += size
    return tuple(np.concatenate(c) for c in (es, ms, ws, types))


def _settled(component: np.ndarray, size: np.ndarray, w: np.ndarray, e: np.ndarray, v: np.ndarray, n: np.ndarray, place: np.ndarray, alpha: float) -> np.ndarray:
    """Whether a component's second eigenvalue is surely at or over ``alpha``, so that it is a leaf without a sweep.

    Where an edge of weight w holds a whole component, the eigenvalue is at least w over the largest degree.  The others' eigenvalues are
    computed, many blocks of one size at once; those within 1e-9 of alpha or under it are not settled.
    """
    degree = np.bincount(v, weights=w[e], minlength=len(component))
    most, full = np.zeros(len(n)), np.zeros(len(n))
    np.maximum.at(most, component, degree)
    of = component[v[np.unique(e, return_index=True)[1]]]  # the component of each edge
    np.maximum.at(full, of, np.where(size == n[of], w, 0.0))
    sure = full >= (alpha + 1e-9) * most
    for k in np.unique(n[~sure & (n <= spectral.DENSE_BELOW)]).tolist():
        blocks = np.nonzero(~sure & (n == k))[0]
        step = max(1, 4_000_000 // (k * k))
        for low in range(0, len(blocks), step):
            some = blocks[low : low + step]
            number = np.full(len(n), -1)
            number[some] = np.arange(len(some))
            own = number[of[e]] >= 0
            i, c = e[own], v[own]
            first = np.concatenate(([True], i[1:] != i[:-1])).nonzero()[0]
            many = np.diff(np.append(first, len(i)))
            each = np.repeat(many, many)
            left = np.repeat(np.arange(len(i)), each)
            right = np.repeat(np.repeat(first, many), each) + _runs(each)
            cell = (number[component[c[left]]] * k + place[c[left]]) * k + place[c[right]]
            scale = 1 / np.sqrt(degree[c])
            a = np.bincount(cell, weights=w[i[left]] / size[i[left]] * scale[left] * scale[right], minlength=len(some) * k * k)
            sure[some] = np.linalg.eigvalsh(np.eye(k) - a.reshape(len(some), k, k))[:, 1] >= alpha + 1e-9
    return sure


def cut_work(x: Documents, names: tuple[str, ...], alpha: float) -> tuple[np.ndarray, ...]:
    """Of each document with an edge: its number, vertices, eigenvectors, those that ended a block early, and entities, as ``partition.r2`` has them."""
    e, m, w, kind = _graph(x, names)
    held, v = np.unique(m, return_inverse=True)
    by = np.lexsort((v, e))
    e, v = e[by], v[by]
    size = np.bincount(e, minlength=len(w))
    whole = spectral.Block(len(held), e, v, w)
    _, component = np.unique(whole.parts(), return_inverse=True)
    n = np.bincount(component)
    order = np.argsort(component, kind="stable")
    place = np.empty(len(held), np.int64)
    place[order] = _runs(n)
    first = order[np.cumsum(n) - n] if len(n) else np.zeros(0, np.int64)
    doc = x.d[held[first]]  # of each component
    eigen, early, leaves = (np.ones(len(n), np.int64) for _ in range(3))
    sure = _settled(component, size, w, e, v, n, place, alpha)
    of = component[v]
    by = np.argsort(of, kind="stable")
    ends = np.cumsum(np.bincount(of, minlength=len(n)))
    for c in np.nonzero(~sure)[0].tolist():
        own = by[ends[c - 1] if c else 0 : ends[c]]
        edges, i = np.unique(e[own], return_inverse=True)
        ids = x.id[held[v[own]]]
        cuts = np.nonzero(np.diff(i))[0] + 1
        named = [f"{names[kind[k]]}|{','.join(map(str, part.tolist()))}" for k, part in zip(edges.tolist(), np.split(ids, cuts), strict=True)]
        rank = np.empty(len(edges), np.int64)  # edges in the order of their ids, as partition.block_of has them
        rank[sorted(range(len(edges)), key=named.__getitem__)] = np.arange(len(edges))
        weight = np.empty(len(edges))
        weight[rank] = w[edges]
        work = spectral.Counters()
        leaves[c] = len(spectral.r2(spectral.Block(int(n[c]), rank[i], place[v[own]], weight), alpha, counters=work))
        eigen[c], early[c] = work.eigen, work.early
    docs, number = np.unique(doc, return_inverse=True)
    total = lambda c: np.bincount(number, weights=c, minlength=len(docs)).astype(np.int64)
    return docs, total(n), total(eigen), total(early), total(leaves)


def files(rows: DataFrame, names: tuple[str, ...], alpha: float) -> DataFrame:
    """(doc_id, n_vertices, n_eigen, n_early, n_entities) of each document with an edge.

    rows: sentences (doc_id, sent_id, text), those of a document one after another in a partition; they stay where they are.
    """
    none = F.lit(None).cast("array<string>").alias("entity"), F.lit(None).cast("array<bigint>").alias("tok")
    # a null document is one of its own
    own = F.coalesce(F.col("doc_id").cast("bigint"), F.lit(_NULL)).alias("doc_id")
    words = rows.where("text IS NOT NULL").select(own, F.col("sent_id").cast("bigint"), F.regexp_extract_all("text", F.lit(TOKEN), F.lit(0)).alias("w"), *none)

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for x in batches_of(parts):
            docs, n, eigen, early, leaves = cut_work(x, names, alpha)
            number = np.full(int(x.d.max(initial=-1)) + 1, 0)
            number[x.d] = x.doc
            yield pa.RecordBatch.from_arrays([pa.array(number[docs]), pa.array(n.astype(np.int32)), pa.array(eigen.astype(np.int32)), pa.array(early.astype(np.int32)), pa.array(leaves)], names=["doc_id", "n_vertices", "n_eigen", "n_early", "n_entities"])

    made = words.mapInArrow(run, "doc_id bigint, n_vertices int, n_eigen int, n_early int, n_entities bigint")
    return made.withColumn("doc_id", F.when(F.col("doc_id") != _NULL, F.col("doc_id")))
