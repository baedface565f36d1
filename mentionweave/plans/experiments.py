"""Experiment workloads (W5-W22): tuned on development documents, run once on test."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators import baselines, features, hypergraph, mentions, metrics, partition, whole
from ..sources.tables import table
from . import corpora
from .storage import written

ALPHAS = [*(i / 100 for i in range(1, 11)), *(i / 10 for i in range(2, 10))]
BETAS = [*(i / 100 for i in range(6)), *(i / 10 for i in range(1, 10))]
GRID = 1 << 40


class Slice:
    """Sentences, mentions, edges and key of one corpus, cut to its split and written once."""

    def __init__(self, spark: SparkSession, d: str, corpus: str, names: tuple[str, ...], gold_mentions: bool = False) -> None:
        role = corpora.corpus_splits(spark, d).where(F.col("corpus") == corpus).select("doc_id", "role")
        sents = corpora.notes_sentences(spark, d).join(F.broadcast(role), "doc_id")
        self.sents = written(sents, "sents")
        self.role = written(role, "role")
        self.key = written(corpora.notes_key(spark, d).join(F.broadcast(role), "doc_id"), "key")
        if corpus in ("W1", "W2"):  # singletons aren't annotated
            n = F.count("*").over(Window.partitionBy("doc_id", "entity_id"))
            self.key = written(self.key.withColumn("n", n).where("n > 1").drop("n"), "key")
        sents = self.sents.select("doc_id", "sent_id", "text")
        tokens, found = mentions.tokenize(sents), mentions.tag(sents)
        if gold_mentions:
            found = found.join(self.key.select("doc_id", "mention_id"), ["doc_id", "mention_id"], "left_semi")
        self.mentions = written(found.join(self.role, "doc_id"), "mentions")
        self.edges = written(features.build(tokens, self.mentions.drop("role"), names).join(self.role, "doc_id"), "edges")

    def of(self, what: str, role: str) -> DataFrame:
        return getattr(self, what).where(F.col("role") == role).drop("role")

    def weights(self) -> DataFrame:
        return written(hypergraph.learn_weights(self.of("edges", "train"), self.of("key", "train")), "weights")


SCORES = {
    "MUC": lambda k, r, by=(): metrics.muc(k, r, by),
    "B3_sys": lambda k, r, by=(): metrics.b3(k, r, "sys", by),
    "CEAF_sys": lambda k, r, by=(): metrics.ceaf(k, r, variant="sys", by=by),
}


def dev_responses(s: Slice, weights: DataFrame, alphas=ALPHAS, betas=BETAS) -> DataFrame:
    """Responses for the whole grid from one tree per beta; doc_id carries the grid point's number."""
    edges = hypergraph.weigh(s.of("edges", "dev"), weights)
    found = s.of("mentions", "dev").select("doc_id", "mention_id")
    out = None
    for j, beta in enumerate(betas):
        strong, _ = hypergraph.drop_weak(edges, found, beta)
        cut = partition.cut_tree(partition.split_tree(strong, max(alphas)), alphas)
        at = None
        for i, alpha in enumerate(alphas):
            at = F.when(F.col("alpha") == alpha, i) if at is None else at.when(F.col("alpha") == alpha, i)
        lone = found.withColumn("i", F.explode(F.sequence(F.lit(0), F.lit(len(alphas) - 1))))
        both = lone.join(cut.select("doc_id", "mention_id", "block", at.alias("i")), ["doc_id", "mention_id", "i"], "left")
        one = both.select((F.col("doc_id") + (F.col("i") + j * len(alphas)) * F.lit(GRID)).alias("doc_id"), F.coalesce("block", F.concat(F.lit("s"), "mention_id")).alias("entity_id"), "mention_id")
        out = one if out is None else out.unionByName(one)
    return out


def tune(s: Slice, weights: DataFrame, measures=("B3_sys",), alphas=ALPHAS, betas=BETAS) -> dict[str, tuple[float, float]]:
    """Best (alpha, beta) of each measure on development documents; of equals the smallest alpha, then beta."""
    points = len(alphas) * len(betas)
    responses = written(dev_responses(s, weights, alphas, betas), "grid")
    key = s.of("key", "dev").withColumn("g", F.explode(F.sequence(F.lit(0), F.lit(points - 1)))).select((F.col("doc_id") + F.col("g") * F.lit(GRID)).alias("doc_id"), "entity_id", "mention_id")
    key = written(key, "gridkey")
    best = {}
    for m in measures:
        scored = SCORES[m](key, responses, ("doc_id",)).groupBy(F.floor(F.col("doc_id") / GRID).alias("g")).agg(F.avg("f1").alias("f1")).collect()  # a row per grid point
        top = max(scored, key=lambda r: (round(r["f1"], 9), -r["g"]))["g"]
        best[m] = (alphas[top % len(alphas)], betas[top // len(alphas)])
    return best


def test_response(s: Slice, weights: DataFrame, alpha: float, beta: float, **options) -> DataFrame:
    found = s.of("mentions", "test")
    edges = hypergraph.weigh(s.of("edges", "test"), weights)
    return partition.resolve(edges, found, replace(partition.ResolverConfig(alpha=alpha, beta=beta), **options))


def _row(scored: DataFrame, **names) -> DataFrame:
    return scored.select(*[F.lit(v).alias(k) for k, v in names.items()], *[F.round(c, 6).alias(c) for c in ("recall", "precision", "f1")])


def _union(rows: list[DataFrame]) -> DataFrame:
    out = rows[0]
    for r in rows[1:]:
        out = out.unionByName(r)
    return out


def resolve_split(spark: SparkSession, d: str, corpus: str) -> DataFrame:
    s = Slice(spark, d, corpus, features.FULL)
    weights = s.weights()
    alpha, beta = tune(s, weights)["B3_sys"]
    return test_response(s, weights, alpha, beta)


def chain_cf(spark: SparkSession, d: str) -> DataFrame:
    """What is timed on W4 for CF: text front end, training, decoding of the test documents."""
    s = Slice(spark, d, "W4", features.CF_COMPAT)
    return baselines.ClosestFirst().fit(s.of("mentions", "train"), s.of("key", "train")).transform(s.of("mentions", "test"))


def chain_r2(spark: SparkSession, d: str) -> DataFrame:
    """The same chain for the resolver with CF's features at its default thresholds; tuning isn't part of it."""
    s = Slice(spark, d, "W4", features.CF_COMPAT)
    standard = partition.ResolverConfig()
    return test_response(s, s.weights(), standard.alpha, standard.beta)


def table3(spark: SparkSession, d: str, names=("W1", "W2", "W3", "W4")) -> DataFrame:
    """Resolver against CF with CF's features: recall, precision, F, tuned alpha and beta, and the t-test of F per document."""
    rows = []
    for corpus in names:
        s = Slice(spark, d, corpus, features.CF_COMPAT)
        weights = s.weights()
        best = tune(s, weights, tuple(SCORES))
        cf = written(baselines.ClosestFirst().fit(s.of("mentions", "train"), s.of("key", "train")).transform(s.of("mentions", "test")), "cf")
        key = s.of("key", "test")
        for m, score in SCORES.items():
            alpha, beta = best[m]
            response = written(test_response(s, weights, alpha, beta), "r2")
            t = metrics.paired_t(score(key, response, ("doc_id",)), score(key, cf, ("doc_id",))).select(F.round("t", 4).alias("t"), F.round("p", 4).alias("p"))
            for system, r, a, b in (("CF", cf, None, None), ("R2", response, alpha, beta)):
                one = _row(score(key, r), corpus=corpus, metric=m, system=system).withColumns({"alpha": F.lit(a).cast("double"), "beta": F.lit(b).cast("double")})
                rows.append(one.crossJoin(F.broadcast(t)) if system == "R2" else one.withColumns({"t": F.lit(None).cast("double"), "p": F.lit(None).cast("double")}))
    return _union(rows)


def table2(spark: SparkSession, d: str) -> DataFrame:
    """CF against RF on W4, B3_sys."""
    s = Slice(spark, d, "W4", features.CF_COMPAT)
    key, train = s.of("key", "test"), (s.of("mentions", "train"), s.of("key", "train"))
    return _union([_row(metrics.b3(key, made().fit(*train).transform(s.of("mentions", "test")), "sys"), system=name) for name, made in (("CF", baselines.ClosestFirst), ("RF", baselines.RichPairwise))])


def table4(spark: SparkSession, d: str) -> DataFrame:
    """Resolver against RF with RF's features, on W3 and W4; alpha and beta from W4's development part alone."""
    w4 = Slice(spark, d, "W4", features.RF_COMPAT)
    alpha, beta = tune(w4, w4.weights())["B3_sys"]
    rows = []
    for corpus, s in (("W3", Slice(spark, d, "W3", features.RF_COMPAT)), ("W4", w4)):
        key = s.of("key", "test")
        rf = baselines.RichPairwise().fit(w4.of("mentions", "train"), w4.of("key", "train")).transform(s.of("mentions", "test"))
        for system, r in (("RF", rf), ("R2", test_response(s, s.weights(), alpha, beta))):
            rows.append(_row(metrics.b3(key, r, "sys"), corpus=corpus, system=system, alpha=alpha, beta=beta))
    return _union(rows)


def flat_k_vs_r2(spark: SparkSession, d: str) -> DataFrame:
    s = Slice(spark, d, "W4", features.FULL)
    weights = s.weights()
    alpha, beta = tune(s, weights)["B3_sys"]
    edges, found, key = hypergraph.weigh(s.of("edges", "test"), weights), s.of("mentions", "test"), s.of("key", "test")
    flat = partition.to_response(partition.flat_k(edges), found, "part")
    kmeans = partition.to_response(baselines.kmeans_rows(edges), found, "part")
    return _union([_row(metrics.b3(key, r, "sys"), system=n) for n, r in (("R2", test_response(s, weights, alpha, beta)), ("flat_k", flat), ("kmeans", kmeans))])


def min_cut_vs_ncut(spark: SparkSession, d: str) -> DataFrame:
    """Mean size of the smaller side of each document's first cut."""
    s = Slice(spark, d, "W4", features.FULL)
    edges = hypergraph.weigh(s.of("edges", "test"), s.weights())
    rows = []
    for objective in ("ncut", "cut"):
        parts = partition.r2(edges, 1e9, objective=objective, early_stop=False, presplit=False).where("path != ''")
        side = parts.groupBy("doc_id").agg(F.count_if(F.col("path").startswith("0.")).alias("a"), F.count("*").alias("n"))
        rows.append(side.agg(F.round(F.avg(F.least("a", F.col("n") - F.col("a")) / F.col("n")), 6).alias("smaller_share"), F.count("*").alias("n_docs")).select(F.lit(objective).alias("objective"), "smaller_share", "n_docs"))
    return _union(rows)


def ablation(spark: SparkSession, d: str) -> DataFrame:
    """Each relation left out in turn, and the variants of damping, scaling and restriction, on W4 test at one setting."""
    s = Slice(spark, d, "W4", features.FULL)
    weights, key = s.weights(), s.of("key", "test")
    alpha, beta = tune(s, weights)["B3_sys"]
    rows = [_row(metrics.b3(key, test_response(s, weights.where(F.col("etype") != n), alpha, beta), "sys"), variant=f"without {n}") for n in features.FULL]
    rows += [_row(metrics.b3(key, test_response(s, weights, alpha, beta, **o), "sys"), variant=v) for v, o in (("full", {}), ("rw", {"scaling": "rw"}), ("restrict drop", {"restrict": "drop"}))]
    return _union(rows)


def parameter_curve(spark: SparkSession, d: str) -> DataFrame:
    """How recall and precision (B3_sys) move with alpha and beta on W4's development part."""
    s = Slice(spark, d, "W4", features.FULL)
    responses = written(dev_responses(s, s.weights()), "grid")
    points = len(ALPHAS) * len(BETAS)
    key = s.of("key", "dev").withColumn("g", F.explode(F.sequence(F.lit(0), F.lit(points - 1)))).select((F.col("doc_id") + F.col("g") * F.lit(GRID)).alias("doc_id"), "entity_id", "mention_id")
    per = metrics.b3(key, responses, "sys", ("doc_id",)).groupBy(F.floor(F.col("doc_id") / GRID).cast("int").alias("g")).agg(*[F.round(F.avg(c), 6).alias(c) for c in ("recall", "precision", "f1")])
    pick = lambda values, i: F.element_at(F.array(*[F.lit(float(v)) for v in values]), (i + 1).cast("int"))
    return per.select(pick(ALPHAS, F.col("g") % len(ALPHAS)).alias("alpha"), pick(BETAS, F.floor(F.col("g") / len(ALPHAS))).alias("beta"), "recall", "precision", "f1")


def twinless_behaviour(spark: SparkSession, d: str) -> DataFrame:
    """Every variant of B3 and CEAF on W4 test when 24 % of key mentions are missed and spurious ones stay."""
    s = Slice(spark, d, "W4", features.FULL)
    key = s.of("key", "test")
    drop = (F.col("doc_id") * 7919 + F.col("mention_id") * 104729) % 1000 < 240
    response = baselines.trivial(s.of("mentions", "test").where(~drop), "head")
    rows = [_row(metrics.b3(key, response, v), measure=f"B3_{v}") for v in ("none", "zero", "drop", "all", "sys")]
    rows += [_row(metrics.ceaf(key, response, p, v), measure=f"CEAF_{v}_{p}") for v, p in (("none", "phi3"), ("sys", "phi3"), ("none", "phi4"))]
    return _union([*rows, _row(metrics.muc(key, response), measure="MUC")])


def gold_mentions(spark: SparkSession, d: str) -> DataFrame:
    """Key mentions as input against system mentions, B3_sys on W4 test."""
    rows = []
    for name, gold in (("system", False), ("gold", True)):
        s = Slice(spark, d, "W4", features.FULL, gold)
        weights = s.weights()
        alpha, beta = tune(s, weights)["B3_sys"]
        rows.append(_row(metrics.b3(s.of("key", "test"), test_response(s, weights, alpha, beta), "sys"), mentions=name))
    return _union(rows)


def tagger_by_corpus(spark: SparkSession, d: str) -> DataFrame:
    """Rule chunks, and a tree that learns on W4's training part which chunks are mentions."""
    from pyspark.ml.classification import DecisionTreeClassifier
    from pyspark.ml.feature import VectorAssembler

    s = Slice(spark, d, "W4", ("str_match_nonpron",))
    flags = {"pron": F.col("m_type") == "pronoun", "rel": F.col("m_type") == "relative", "name": F.col("m_type") == "name", "led": F.col("led"), "known": F.col("sem_class").isNotNull(), "mods": F.col("mods") != ""}
    made = s.mentions.select("doc_id", "mention_id", "role", *[F.coalesce(c.cast("double"), F.lit(0.0)).alias(n) for n, c in flags.items()])
    labelled = made.join(s.key.select("doc_id", "mention_id", F.lit(1.0).alias("label")), ["doc_id", "mention_id"], "left").fillna({"label": 0.0})
    vec = VectorAssembler(inputCols=list(flags), outputCol="x")
    model = DecisionTreeClassifier(labelCol="label", featuresCol="x", maxDepth=4, seed=7).fit(vec.transform(labelled.where("role = 'train'")))
    kept = model.transform(vec.transform(labelled.where("role = 'test'"))).where("prediction = 1")
    key = s.of("key", "test")
    return mentions.tagger_score(s.of("mentions", "test"), key).withColumn("tagger", F.lit("rule")).unionByName(mentions.tagger_score(kept, key).withColumn("tagger", F.lit("learned")))


def customer_files(spark: SparkSession, d: str) -> DataFrame:
    """The notes of one customer as one document; sizes and work of the partitioner."""
    return whole.files(corpora.file_sentences(spark, d), ("str_match_nonpron", "alias", "apposition"), 0.3)


def raw_text(spark: SparkSession, d: str) -> DataFrame:
    """Chunks and equal-string entities of the conversations; a conversation is a document."""
    talk = table(spark, d, "conversations").groupBy(F.col("conv_id").alias("doc_id")).agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("turn", "text"))), lambda x: x["text"]), "\n").alias("text"))
    found = mentions.tag(mentions.sentences(talk))
    edges = features.str_match_nonpron(found).withColumn("w", F.lit(1.0))
    return partition.r2(edges, 0.5).groupBy("doc_id").agg(F.count("*").alias("n_linked"), F.count_distinct("path").alias("n_entities"))


def worked_example(spark: SparkSession) -> tuple[DataFrame, DataFrame]:
    """Six mentions, five edges (FIXTURES §1)."""
    rows = [("partial_match", [1, 2, 6], 0.4), ("partial_match", [1, 3], 0.4), ("pron_agree", [4, 5], 0.2), ("all_speak", [2, 4], 0.8), ("all_speak", [3, 5], 0.8)]
    edges = spark.createDataFrame([(0, t, m, w) for t, m, w in rows], "doc_id bigint, etype string, members array<bigint>, w double")
    return edges, spark.createDataFrame([(0, i) for i in range(1, 7)], "doc_id bigint, mention_id bigint")


def worked_examples(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    """The worked example once for each supplier, as its document."""
    docs = table(spark, d, "supplier").select(F.col("s_suppkey").alias("doc_id"))
    edges, found = worked_example(spark)
    return docs.crossJoin(F.broadcast(edges.drop("doc_id"))), docs.crossJoin(F.broadcast(found.drop("doc_id")))


def worked_example_result(spark: SparkSession, d: str) -> DataFrame:
    edges, found = worked_examples(spark, d)
    return partition.resolve(edges, found, partition.ResolverConfig(alpha=0.46))


def _system(name: str):
    def run(spark: SparkSession, d: str) -> DataFrame:
        s = Slice(spark, d, "W3", features.CF_COMPAT)
        train, found, key = (s.of("mentions", "train"), s.of("key", "train")), s.of("mentions", "test"), s.of("key", "test")
        learner = {"svm_closest": "svm", "maxent_closest": "maxent"}.get(name)
        if learner:
            made = baselines.ClosestFirst()
            made.classifier = baselines.PairwiseClassifier(learner)
            made.fit(*train)
            response = made.transform(found)
        else:
            made = (baselines.RichPairwise if name in ("rf_notes",) else baselines.ClosestFirst)().fit(*train)
            scored = made.scored(found)
            response = {
                "cf_notes": lambda: made.transform(found), "rf_notes": lambda: made.transform(found), "closure_notes": lambda: baselines.closure(scored, found),
                "pair_graph_cut": lambda: baselines.pair_graph_cut(scored, found, 0.3), "beam_tree_notes": lambda: baselines.beam_tree(scored, found),
                "exact_small_notes": lambda: written(baselines.exact_small(scored, found), "exact"), "set_scoring_notes": lambda: baselines.set_scoring(scored, found), "tournament_notes": lambda: baselines.close_links(baselines.tournament(scored), found),
            }[name]()
        row = _row(metrics.b3(key, response.select("doc_id", "entity_id", "mention_id"), "sys"), system=name)
        if "exact" in response.columns:  # how many documents were not solved to the end
            per = response.groupBy("doc_id").agg(F.min("exact").alias("exact"))
            row = row.crossJoin(F.broadcast(per.agg(F.count("*").alias("n_docs"), F.count_if(~F.col("exact")).alias("n_not_exact"))))
        return row

    return run


BASELINE_QUERIES = {n: _system(n) for n in ("cf_notes", "rf_notes", "svm_closest", "maxent_closest", "closure_notes", "pair_graph_cut", "beam_tree_notes", "exact_small_notes", "set_scoring_notes", "tournament_notes")}
WORKLOADS = {
    "chain_cf_w4": chain_cf, "chain_r2_w4": chain_r2, "table2_cf_vs_rf": table2, "table3_resolver_vs_cf": table3, "table4_resolver_vs_rf": table4, "ablation_w4": ablation, "parameter_curve": parameter_curve, "twinless_behaviour": twinless_behaviour,
    "gold_vs_system_mentions": gold_mentions, "tagger_learned": tagger_by_corpus, "customer_files": customer_files, "raw_text_conversations": raw_text, "worked_example": worked_example_result,
}
