"""Pairwise baselines and variants.

Pairs stay inside a document.  All mentions before one are its candidates; ``reach`` limits them to the nearest, if given.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.ml.classification import DecisionTreeClassifier, LinearSVC, LogisticRegression
from pyspark.ml.feature import VectorAssembler
from pyspark.ml.functions import vector_to_array
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import features, hypergraph, partition, spectral

#: Nodes of a branch and bound, a component.
NODES = 20_000
PLAIN = ("dist", "ana_pron", "ante_pron", "str_match", "definite", "demonstrative", "number_agree", "sem_agree", "gender_agree", "both_names", "alias", "apposition")
RICH = (*PLAIN, "head_match", "mods_agree", "substring", "relative", "partial", "dist_far", "pron_pair", "same_sentence")


def candidate_pairs(m: DataFrame, reach: int | None = None) -> DataFrame:
    """(doc_id, ante_id, ana_id): every mention with all before it, or the ``reach`` nearest."""
    if reach is None:
        ante = m.select("doc_id", F.col("mention_id").alias("ante_id"))
        return m.select("doc_id", F.col("mention_id").alias("ana_id")).join(ante, "doc_id").where("ante_id < ana_id").select("doc_id", "ante_id", "ana_id")
    order = Window.partitionBy("doc_id").orderBy("mention_id").rowsBetween(-reach, -1)
    return m.select("doc_id", F.col("mention_id").alias("ana_id"), F.collect_list("mention_id").over(order).alias("before")).select("doc_id", F.explode("before").alias("ante_id"), "ana_id")


def training_pairs(m: DataFrame, key: DataFrame, reach: int | None = None) -> DataFrame:
    """(doc_id, ante_id, ana_id, label): the closest mention before of the same entity is positive, those between are negative.

    As many rows as the gaps are long: places are dealt out from the closest to the anaphor.
    """
    placed = m.select("doc_id", "mention_id", F.row_number().over(Window.partitionBy("doc_id").orderBy("mention_id")).alias("place"))
    known = placed.join(key.select("doc_id", "mention_id", "entity_id"), ["doc_id", "mention_id"])
    before = Window.partitionBy("doc_id", "entity_id").orderBy("mention_id")
    linked = known.where("entity_id IS NOT NULL").select("doc_id", F.col("mention_id").alias("ana_id"), "place", F.lag("mention_id").over(before).alias("closest"), F.lag("place").over(before).alias("low")).where("closest IS NOT NULL")
    first = F.col("low") if reach is None else F.greatest("low", F.col("place") - reach)
    gaps = linked.where(first < F.col("place")).select("doc_id", "ana_id", "closest", F.explode(F.sequence(first, F.col("place") - 1)).alias("place"))
    ante = placed.select("doc_id", "place", F.col("mention_id").alias("ante_id"))
    return gaps.join(ante, ["doc_id", "place"]).select("doc_id", "ante_id", "ana_id", F.when(F.col("ante_id") == F.col("closest"), 1).otherwise(0).alias("label"))


def pair_features(pairs: DataFrame, m: DataFrame, tokens: DataFrame | None = None, rich: bool = False) -> DataFrame:
    """The twelve features of PLAIN, or those of RICH, as doubles."""
    left, right = _sides(m)
    return _featured(pairs.join(left, ["doc_id", "ante_id"]).join(right, ["doc_id", "ana_id"]), pairs.columns, rich)


def candidate_features(m: DataFrame, rich: bool = False) -> DataFrame:
    """The features of all candidate pairs, made where a document's mentions meet: mentions that are dealt out by doc_id are not shuffled, nor is a pair."""
    left, right = _sides(m)
    return _featured(left.join(right, "doc_id").where("ante_id < ana_id"), ["doc_id", "ante_id", "ana_id"], rich)


def _sides(m: DataFrame) -> tuple[DataFrame, DataFrame]:
    cols = ["mention_id", "sent_id", "start_tok", "end_tok", "norm_text", "head", "mods", "m_type", "led", "gender", "number", "sem_class"]
    left = m.select("doc_id", *[F.col(c).alias(f"i_{c}") for c in cols], features.alias_key().alias("i_alias")).withColumnRenamed("i_mention_id", "ante_id")
    right = m.select("doc_id", *[F.col(c).alias(f"j_{c}") for c in cols], features.alias_key().alias("j_alias")).withColumnRenamed("j_mention_id", "ana_id")
    return left, right


def _featured(both: DataFrame, columns: list[str], rich: bool) -> DataFrame:
    num = lambda c: F.coalesce(c.cast("double"), F.lit(0.0))
    agree = lambda c: num(F.col(f"i_{c}") == F.col(f"j_{c}"))
    pron = lambda side: F.col(f"{side}_m_type") == "pronoun"
    names = (F.col("i_m_type") == "name") & (F.col("j_m_type") == "name")
    i_words, j_words = F.split("i_norm_text", " "), F.split("j_norm_text", " ")
    made = {
        "dist": num(F.col("j_sent_id") - F.col("i_sent_id")), "ana_pron": num(pron("j")), "ante_pron": num(pron("i")),
        "str_match": num((F.col("i_norm_text") == F.col("j_norm_text")) & ~pron("i") & ~pron("j")), "definite": num(F.col("j_led")), "demonstrative": num(F.col("j_m_type") == "relative"),
        "number_agree": agree("number"), "sem_agree": agree("sem_class"), "gender_agree": agree("gender"), "both_names": num(names), "alias": num(F.col("i_alias") == F.col("j_alias")),
        "apposition": num(F.col("j_led") & (F.col("i_sent_id") == F.col("j_sent_id")) & (F.col("j_start_tok") - F.col("i_end_tok") <= 4) & (F.col("j_sem_class") == F.col("i_sem_class"))),
    }
    if rich:
        made |= {
            "head_match": num((F.col("i_head") == F.col("j_head")) & ~pron("i") & ~pron("j")), "mods_agree": num(~features.contradict(features._classes("i_mods"), features._classes("j_mods"))),
            "substring": num(F.col("i_norm_text").contains(F.col("j_norm_text")) | F.col("j_norm_text").contains(F.col("i_norm_text"))), "relative": num((F.col("j_m_type") == "relative") & (F.col("i_end_tok") == F.col("j_start_tok") - 1) & (F.col("i_sent_id") == F.col("j_sent_id"))),
            "partial": num(F.arrays_overlap(i_words, j_words)), "dist_far": num(F.col("j_sent_id") - F.col("i_sent_id") > 2), "pron_pair": num(pron("i") & pron("j")), "same_sentence": num(F.col("j_sent_id") == F.col("i_sent_id")),
        }
    return both.select(*columns, *[v.alias(k) for k, v in made.items()])


class PairwiseClassifier:
    """Tree, maxent or svm over pair features; ``score`` gives conf in 0..1."""

    def __init__(self, learner: str = "tree", columns: tuple[str, ...] = PLAIN) -> None:
        self.learner, self.columns, self.model = learner, columns, None

    def fit(self, labelled: DataFrame) -> PairwiseClassifier:
        made = {"tree": DecisionTreeClassifier(labelCol="label", featuresCol="x", maxDepth=6, seed=7), "maxent": LogisticRegression(labelCol="label", featuresCol="x", regParam=1e-3, maxIter=50), "svm": LinearSVC(labelCol="label", featuresCol="x", regParam=1e-3, maxIter=30)}[self.learner]
        self.model = made.fit(self._vectors(labelled))
        return self

    def _vectors(self, df: DataFrame) -> DataFrame:
        return VectorAssembler(inputCols=list(self.columns), outputCol="x").transform(df)

    def score(self, pairs: DataFrame) -> DataFrame:
        out = self.model.transform(self._vectors(pairs))
        conf = 1 / (1 + F.exp(-vector_to_array("rawPrediction")[1])) if self.learner == "svm" else vector_to_array("probability")[1]
        return out.select("doc_id", "ante_id", "ana_id", conf.alias("conf"))


def decode_closest(scored: DataFrame, tau: float = 0.5) -> DataFrame:
    """The nearest antecedent over the threshold."""
    return scored.where(F.col("conf") > tau).groupBy("doc_id", "ana_id").agg(F.max("ante_id").alias("ante_id"))


def decode_best(scored: DataFrame, tau: float = 0.5) -> DataFrame:
    """The most confident antecedent over the threshold; of equals the nearest."""
    return scored.where(F.col("conf") > tau).groupBy("doc_id", "ana_id").agg(F.max_by("ante_id", F.struct("conf", "ante_id")).alias("ante_id"))


def close_links(links: DataFrame, m: DataFrame) -> DataFrame:
    """Transitive closure of links inside documents, by union-find: (doc_id, entity_id, mention_id).

    A document's mentions and links are lists in one row, so many documents go to Python in a batch, and what is dealt out by doc_id is not shuffled.
    """

    def roots(mentions: list[int], ante: list[int], ana: list[int]) -> list[int]:
        up: dict[int, int] = {}

        def find(x: int) -> int:
            while up.setdefault(x, x) != x:
                up[x] = up[up[x]]
                x = up[x]
            return x

        for a, b in zip(ante, ana, strict=True):
            ra, rb = find(a), find(b)
            up[max(ra, rb)] = min(ra, rb)
        return [find(x) for x in mentions]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            docs, entities, found = [], [], []
            for doc, mine, ante, ana in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                own = sorted(set(mine))
                docs += [doc] * len(own)
                entities += [f"e{r}" for r in roots(own, ante, ana)]
                found += own
            yield pa.RecordBatch.from_arrays([pa.array(docs, pa.int64()), pa.array(entities, pa.string()), pa.array(found, pa.int64())], names=["doc_id", "entity_id", "mention_id"])

    none = F.lit(None).cast("bigint")
    rows = m.select("doc_id", "mention_id", none.alias("ante_id"), none.alias("ana_id")).unionByName(links.select("doc_id", none.alias("mention_id"), "ante_id", "ana_id"))
    link = F.when(F.col("ante_id").isNotNull(), F.struct("ante_id", "ana_id"))
    listed = rows.groupBy("doc_id").agg(F.collect_list("mention_id").alias("own"), F.collect_list(link).alias("l")).select("doc_id", "own", "l.ante_id", "l.ana_id")
    return listed.mapInArrow(run, "doc_id bigint, entity_id string, mention_id bigint")


def closure(scored: DataFrame, m: DataFrame, tau: float = 0.5) -> DataFrame:
    """All pairs over the threshold, closed."""
    return close_links(scored.where(F.col("conf") > tau), m)


class ClosestFirst:
    """B01 (CF): tree over twelve features, closest-first."""

    learner, columns, decode = "tree", PLAIN, staticmethod(decode_closest)

    def __init__(self, reach: int | None = None) -> None:
        self.reach, self.classifier = reach, PairwiseClassifier(self.learner, self.columns)

    def _made(self, pairs: DataFrame, m: DataFrame) -> DataFrame:
        return pair_features(pairs, m, rich=self.columns is RICH)

    def fit(self, m: DataFrame, key: DataFrame) -> ClosestFirst:
        self.classifier.fit(self._made(training_pairs(m, key, self.reach), m).cache())
        return self

    def scored(self, m: DataFrame) -> DataFrame:
        return self.classifier.score(self._made(candidate_pairs(m, self.reach), m))

    def transform(self, m: DataFrame) -> DataFrame:
        return close_links(self.decode(self.scored(m)), m)


class RichPairwise(ClosestFirst):
    """B02 (RF): linear model over the rich features, best-first."""

    learner, columns, decode = "maxent", RICH, staticmethod(decode_best)


def rule_score(pairs: DataFrame) -> DataFrame:
    """A fixed scoring rule over PLAIN features, for checks without a learned model."""
    conf = (2 * F.col("str_match") + 2 * F.col("alias") + F.col("apposition") + 0.5 * F.col("number_agree") + 0.5 * F.col("sem_agree") + 0.5 * F.col("gender_agree") * F.col("ana_pron")) / (4 + F.col("dist"))
    return pairs.select("doc_id", "ante_id", "ana_id", conf.alias("conf"))


def pair_graph_cut(scored: DataFrame, m: DataFrame, alpha: float, floor: float = 0.3) -> DataFrame:
    """The pair graph cut by the same kernel, all edges of degree two."""
    edges = scored.where(F.col("conf") > floor).select("doc_id", F.lit("pair").alias("etype"), F.array("ante_id", "ana_id").alias("members"), F.col("conf").alias("w"))
    return partition.to_response(partition.r2(edges, alpha), m)


def _by_document(scored: DataFrame, m: DataFrame, solve) -> DataFrame:
    """One group per document: solve(ids, conf matrix) gives a label per mention."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        ids = np.unique(np.concatenate([pdf["ante_id"], pdf["ana_id"]]))
        conf = np.zeros((len(ids), len(ids)))
        a, b = np.searchsorted(ids, pdf["ante_id"]), np.searchsorted(ids, pdf["ana_id"])
        conf[a, b] = conf[b, a] = pdf["conf"]
        return pd.DataFrame({"doc_id": pdf["doc_id"].iloc[0], "mention_id": ids, "part": [str(x) for x in solve(ids, conf)]})

    parts = scored.groupBy("doc_id").applyInPandas(run, "doc_id bigint, mention_id bigint, part string")
    return partition.to_response(parts, m, "part")


def beam_tree(scored: DataFrame, m: DataFrame, width: int = 8, policy=None) -> DataFrame:
    """Mentions in order start an entity or join one; the ``width`` best partial partitions go on.  policy(conf of members) scores a step."""
    step = policy or (lambda c: float(np.log(max(np.max(c), 1e-6)) - np.log(0.5)))

    def solve(ids: np.ndarray, conf: np.ndarray) -> list[int]:
        beam: list[tuple[float, list[int], int]] = [(0.0, [], 0)]
        for i in range(len(ids)):
            grown = []
            for score, labels, k in beam:
                grown.append((score, [*labels, k], k + 1))
                for e in range(k):
                    grown.append((score + step(conf[i, [j for j in range(i) if labels[j] == e]]), [*labels, e], k))
            beam = sorted(grown, key=lambda x: (-x[0], x[1]))[:width]
        return beam[0][1]

    return _by_document(scored, m, solve)


def best_partition(gain: np.ndarray, budget: int = NODES) -> tuple[list[int], bool]:
    """The partition of the largest total gain inside its sets, and whether it is proved to be that.

    Depth-first branch and bound from the closure of the pairs that gain.  What a vertex still open can add is bound by its
    best set among those begun and its gains with the others open.  After ``budget`` nodes the best one met is given, unproved.
    """
    n = len(gain)
    open_gain = np.zeros((n + 1, n))  # at depth i: gains of each t >= i with i..t-1
    for i in range(n - 1, -1, -1):
        open_gain[i] = open_gain[i + 1]
        open_gain[i, i + 1 :] += np.maximum(gain[i + 1 :, i], 0)
    total_of = lambda labels: float(sum(gain[i, j] for i in range(n) for j in range(i) if labels[i] == labels[j]))
    best = [0] * n
    most, nodes = total_of(best), 0
    stack: list = [([], np.zeros((n, 0)), 0.0)]
    while stack:
        labels, to, total = stack.pop()
        i = len(labels)
        rest = float((np.maximum(to[i:].max(axis=1, initial=0.0), 0) + open_gain[i, i:]).sum())
        if total + rest <= most + 1e-12:
            continue
        if i == n:
            most, best = total, labels
            continue
        nodes += 1
        if nodes > budget:
            return best, False
        k = to.shape[1]
        ways = sorted([(float(to[i, e]), e) for e in range(k)] + [(0.0, k)])  # the last is walked first
        for add, e in ways:
            grown = np.concatenate([to, np.zeros((n, 1))], axis=1) if e == k else to.copy()
            grown[:, e] += gain[:, i]
            stack.append(([*labels, e], grown, total + add))
    return best, True


def exact_small(scored: DataFrame, m: DataFrame, tau: float = 0.5, budget: int = NODES) -> DataFrame:
    """The partition of the largest total of (conf - tau) inside entities: (doc_id, entity_id, mention_id, exact).

    Solved by components of the pairs that gain, of any size: no best entity spans two.  A component that is not proved best
    in ``budget`` nodes keeps the best partition met, which is at least as good as its closure (B04), and its mentions are not ``exact``.
    """

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        ids = np.unique(np.concatenate([pdf["ante_id"], pdf["ana_id"]]))
        gain = np.full((len(ids), len(ids)), -tau)
        a, b = np.searchsorted(ids, pdf["ante_id"]), np.searchsorted(ids, pdf["ana_id"])
        gain[a, b] = gain[b, a] = pdf["conf"] - tau
        np.fill_diagonal(gain, 0)
        up = np.arange(len(ids))
        for i, j in zip(*np.nonzero(np.triu(gain > 0)), strict=True):
            if up[i] != up[j]:
                up[np.isin(up, (up[i], up[j]))] = min(up[i], up[j])
        part, exact = up.copy(), np.ones(len(ids), bool)
        for r in np.unique(up):
            own = np.nonzero(up == r)[0]
            labels, exact[own] = best_partition(gain[np.ix_(own, own)], budget)
            first = {}
            part[own] = [first.setdefault(x, v) for x, v in zip(labels, own, strict=True)]
        return pd.DataFrame({"doc_id": pdf["doc_id"].iloc[0], "mention_id": ids, "part": ids[part], "exact": exact})

    parts = scored.groupBy("doc_id").applyInPandas(run, "doc_id bigint, mention_id bigint, part bigint, exact boolean")
    both = m.select("doc_id", "mention_id").distinct().join(parts, ["doc_id", "mention_id"], "left")
    return both.select("doc_id", F.concat(F.lit("e"), F.coalesce("part", "mention_id")).alias("entity_id"), "mention_id", F.coalesce("exact", F.lit(True)).alias("exact"))


def set_scoring(scored: DataFrame, m: DataFrame, floor: float = 0.5) -> DataFrame:
    """Greedy agglomeration under a score of whole sets, the mean confidence across two sets."""

    def solve(ids: np.ndarray, conf: np.ndarray) -> list[int]:
        sets = [[i] for i in range(len(ids))]
        while len(sets) > 1:
            pairs = [(float(conf[np.ix_(a, b)].mean()), -i, -j) for (i, a), (j, b) in itertools.combinations(enumerate(sets), 2)]
            top = max(pairs)
            if top[0] <= floor:
                break
            i, j = -top[1], -top[2]
            sets[i] = sorted(sets[i] + sets[j])
            del sets[j]
        label = [0] * len(ids)
        for s in sets:
            for i in s:
                label[i] = s[0]
        return label

    return _by_document(scored, m, solve)


def tournament(scored: DataFrame, nearest: int = 5, tau: float = 0.3) -> DataFrame:
    """Round robin among each anaphor's ``nearest`` candidates; of two, the more confident wins, of equals the nearer.  Most wins, then nearest."""
    order = Window.partitionBy("doc_id", "ana_id").orderBy(F.col("ante_id").desc())
    top = scored.where(F.col("conf") > tau).withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= nearest)
    rival = top.select("doc_id", "ana_id", F.col("ante_id").alias("rival"), F.col("conf").alias("rival_conf"))
    win = (F.col("conf") > F.col("rival_conf")) | ((F.col("conf") == F.col("rival_conf")) & (F.col("ante_id") > F.col("rival")))
    wins = top.join(rival, ["doc_id", "ana_id"]).groupBy("doc_id", "ana_id", "ante_id").agg(F.count_if(win).alias("wins"))
    return wins.groupBy("doc_id", "ana_id").agg(F.max_by("ante_id", F.struct("wins", "ante_id")).alias("ante_id"), F.max("wins").alias("wins"))


def min_cut(edges: DataFrame, alpha: float) -> DataFrame:
    """Recursion on the plain minimum cut."""
    return partition.r2(edges, alpha, objective="cut", early_stop=False)


def kmeans_rows(edges: DataFrame, k: int = 3) -> DataFrame:
    """K-means on each document's rows of H instead of the spectrum: (doc_id, mention_id, part)."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        b, ids = partition.block_of(pdf)
        h = np.zeros((b.n, len(b.w)))
        h[b.v, b.e] = np.sqrt(b.w[b.e])
        kk = min(k, b.n)
        centres = [h[0]]
        for _ in range(1, kk):
            centres.append(h[int(np.argmax(np.round(np.min([((h - c) ** 2).sum(axis=1) for c in centres], axis=0), 9)))])
        c, label = np.array(centres), np.full(b.n, -1)
        for _ in range(100):
            new = np.argmin(np.round(((h[:, None] - c[None]) ** 2).sum(axis=2), 9), axis=1)
            if (new == label).all():
                break
            label = new
            for i in range(kk):
                if (label == i).any():
                    c[i] = h[label == i].mean(axis=0)
        return pd.DataFrame({"doc_id": pdf["doc_id"].iloc[0], "mention_id": ids, "part": label})

    return hypergraph.incidence(edges).select("doc_id", "edge_id", "w", "mention_id").groupBy("doc_id").applyInPandas(run, "doc_id bigint, mention_id bigint, part int")


def trivial(m: DataFrame, kind: str) -> DataFrame:
    """Singletons, one cluster per document, or equal heads."""
    own = {"singletons": F.concat(F.lit("e"), F.col("mention_id")), "one": F.lit("all"), "head": F.coalesce("head", F.lit(""))}[kind]
    return m.select("doc_id", own.alias("entity_id"), "mention_id")


def constrained(edges: DataFrame, m: DataFrame, must: DataFrame, cannot: DataFrame, alpha: float) -> DataFrame:
    """Must-link pairs (doc_id, a, b) become one vertex first; a leaf with a cannot-link pair is cut on until none is left."""
    from ..plans.storage import written

    merged = hypergraph.components(must)
    inc = hypergraph.incidence(edges).join(merged, ["doc_id", "mention_id"], "left").withColumn("vertex", F.coalesce("comp", "mention_id"))
    inc = inc.groupBy("doc_id", "edge_id", "w", "vertex").agg(F.lit(1).alias("one")).select("doc_id", "edge_id", "w", F.col("vertex").alias("mention_id"))
    cannot = written(cannot, "cannot")
    name = lambda side: merged.select("doc_id", F.col("mention_id").alias(side), F.col("comp").alias(f"c_{side}"))
    pairs = cannot.join(name("a"), ["doc_id", "a"], "left").join(name("b"), ["doc_id", "b"], "left").select("doc_id", F.coalesce("c_a", "a").alias("a"), F.coalesce("c_b", "b").alias("b"))
    inc, pairs = written(inc, "incidence"), written(pairs, "cannot")

    def run(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        if left.empty:
            return pd.DataFrame(columns=["doc_id", "mention_id", "part"])
        b, ids = partition.block_of(left)
        bad = set(zip(right["a"], right["b"], strict=True))
        todo, done = [x.vertices for x in spectral.r2(b, alpha)], []
        while todo:
            own = todo.pop()
            inside = set(ids[own])
            if len(own) < 2 or not any(p in inside and q in inside and p != q for p, q in bad):
                done.append(own)
                continue
            sub = b.restrict(own)
            part = sub.parts()
            if len(np.unique(part)) > 1:
                todo += [own[part == r] for r in np.unique(part)]
                continue
            cut = spectral.best_cut(sub, spectral.fiedler(sub)[1])
            side = np.zeros(len(own), bool)
            side[cut.left if cut is not None else [0]] = True
            todo += [own[side], own[~side]]
        rows = [(ids[v], str(min(ids[own]))) for own in done for v in own]
        return pd.DataFrame(rows, columns=["mention_id", "part"]).assign(doc_id=left["doc_id"].iloc[0])[["doc_id", "mention_id", "part"]]

    parts = inc.groupBy("doc_id").cogroup(pairs.groupBy("doc_id")).applyInPandas(run, "doc_id bigint, mention_id bigint, part string")
    spread = m.select("doc_id", "mention_id").join(merged, ["doc_id", "mention_id"], "left").withColumn("v", F.coalesce("comp", "mention_id"))
    full = spread.join(parts.withColumnRenamed("mention_id", "v"), ["doc_id", "v"], "left").select("doc_id", "mention_id", F.coalesce("part", F.concat(F.lit("v"), F.col("v"))).alias("part"))
    return partition.to_response(full, m, "part")
