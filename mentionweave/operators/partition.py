"""From weighed edges to entities (M19-M35): one document is one group of rows; no Spark job per level."""

from __future__ import annotations

from dataclasses import dataclass, replace

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import features, hypergraph, mentions, spectral

PART = "doc_id bigint, path string, mention_id bigint, depth int, lambda2 double, ncut double, reason string, n int, eigen int, sweeps int, early int"


def block_of(pdf: pd.DataFrame) -> tuple[spectral.Block, np.ndarray]:
    """Incidence rows of one document to a block and its mention ids in order."""
    ids, v = np.unique(pdf["mention_id"].to_numpy(), return_inverse=True)
    _, first, e = np.unique(pdf["edge_id"].to_numpy().astype(str), return_index=True, return_inverse=True)
    return spectral.Block(len(ids), e, v, pdf["w"].to_numpy()[first]), ids


def _grouped(edges: DataFrame):
    return hypergraph.incidence(edges).select("doc_id", "edge_id", "w", "mention_id").groupBy("doc_id")


def r2(edges: DataFrame, alpha: float, **options) -> DataFrame:
    """M19 for all documents: leaves with their path, eigenvalue, Ncut, reason and work counters."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        b, ids = block_of(pdf)
        work = spectral.Counters()
        leaves = spectral.r2(b, alpha, counters=work, **options)
        rows = [(x.path, ids[v], x.depth, x.lambda2, x.ncut, x.reason) for x in leaves for v in x.vertices]
        out = pd.DataFrame(rows, columns=["path", "mention_id", "depth", "lambda2", "ncut", "reason"])
        return out.assign(doc_id=pdf["doc_id"].iloc[0], n=b.n, eigen=work.eigen, sweeps=work.sweeps, early=work.early)[["doc_id", "path", "mention_id", "depth", "lambda2", "ncut", "reason", "n", "eigen", "sweeps", "early"]]

    return _grouped(edges).applyInPandas(run, PART)


def split_tree(edges: DataFrame, alpha: float = 1.0, **options) -> DataFrame:
    """(doc_id, path, ncut, mention_id) of every node of the tree cut to the largest alpha of a grid."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        b, ids = block_of(pdf)
        tree: list = []
        spectral.r2(b, alpha, tree=tree, early_stop=False, **options)
        rows = [(path, ncut, ids[v]) for path, ncut, own in tree for v in own]
        return pd.DataFrame(rows, columns=["path", "ncut", "mention_id"]).assign(doc_id=pdf["doc_id"].iloc[0])[["doc_id", "path", "ncut", "mention_id"]]

    return _grouped(edges).applyInPandas(run, "doc_id bigint, path string, ncut double, mention_id bigint")


def cut_tree(tree: DataFrame, alphas: list[float]) -> DataFrame:
    """(alpha, doc_id, mention_id, block): a node is split if it and all above it are under alpha; a mention's block is its first unsplit node."""
    from_root = Window.partitionBy("doc_id", "mention_id").orderBy(F.length("path")).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    high = tree.withColumn("high", F.max("ncut").over(from_root))
    grid = high.select("*", F.explode(F.array(*[F.lit(a) for a in alphas])).alias("alpha"))
    stop = grid.groupBy("alpha", "doc_id", "mention_id").agg(F.min_by("path", F.when(F.col("high") >= F.col("alpha"), F.length("path"))).alias("stop"), F.max_by("path", F.length("path")).alias("deepest"), F.max("high").alias("top"))
    leaf = F.concat(F.col("deepest"), F.lit("leaf:"), F.col("mention_id"))
    return stop.select("alpha", "doc_id", "mention_id", F.when(F.col("top") >= F.col("alpha"), F.col("stop")).otherwise(leaf).alias("block"))


def flat_k(edges: DataFrame, k: int | None = None) -> DataFrame:
    """(doc_id, mention_id, part)."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        b, ids = block_of(pdf)
        return pd.DataFrame({"doc_id": pdf["doc_id"].iloc[0], "mention_id": ids, "part": spectral.flat_k(b, k)})

    return _grouped(edges).applyInPandas(run, "doc_id bigint, mention_id bigint, part int")


def to_response(parts: DataFrame, mentions_: DataFrame, part: str = "path") -> DataFrame:
    """(doc_id, entity_id, mention_id): leaves and singletons; an entity's id is its smallest mention."""
    all_m = mentions_.select("doc_id", "mention_id").distinct().join(parts.select("doc_id", "mention_id", F.col(part).cast("string").alias("p")), ["doc_id", "mention_id"], "left")
    own = F.coalesce("p", F.concat(F.lit("s#"), F.col("mention_id")))
    low = F.min("mention_id").over(Window.partitionBy("doc_id", "own"))
    return all_m.withColumn("own", own).select("doc_id", F.concat(F.lit("e"), low).alias("entity_id"), "mention_id")


def fiedler_distributed(edges: DataFrame, rounds: int = 500, tolerance: float = 1e-6) -> DataFrame:
    """Second vector of blocks beyond one task: (doc_id, mention_id, x, residual, rounds).

    On I - L without its top vector, the best combination of a document's vector x, its residual and its last step is
    taken in each round: two group-bys a product, a 3 x 3 problem a document, two written tables a round, one scalar per round to the driver.
    It ends when every document's own residual, the length of (I - L) x less its part along x, is at most ``tolerance``;
    documents that are there stay as they are.  Where ``rounds`` ran out, ``residual`` says so.
    """
    from ..plans.storage import written

    inc = written(hypergraph.incidence(edges).select("doc_id", "edge_id", "mention_id", "w", "card"), "incidence")
    deg = inc.groupBy("doc_id", "mention_id").agg(F.sum("w").alias("deg"))
    top = F.sqrt(F.col("deg") / F.sum("deg").over(Window.partitionBy("doc_id")))
    noise = F.pmod(F.xxhash64("mention_id"), F.lit(100003)) / 100003.0 - 0.5

    def times(v: DataFrame, name: str) -> DataFrame:
        """``v`` with (I - L) of its column ``name`` as ``image``."""
        y = inc.join(v.select("doc_id", "mention_id", (F.col(name) / F.col("sd")).alias("z")), ["doc_id", "mention_id"]).groupBy("doc_id", "edge_id").agg(F.sum("z").alias("y"))
        z = inc.join(y, ["doc_id", "edge_id"]).groupBy("doc_id", "mention_id").agg(F.sum(F.col("w") / F.col("card") * F.col("y")).alias("z"))
        return v.join(z, ["doc_id", "mention_id"]).withColumn("image", F.col("z") / F.col("sd")).drop("z")

    start = _normal(deg.select("doc_id", "mention_id", F.sqrt("deg").alias("sd"), top.alias("top"), noise.alias("x")))
    state = written(times(written(start, "vector"), "x").withColumnsRenamed({"image": "mx"}).withColumns({"p": F.lit(0.0), "mp": F.lit(0.0)}), "vector")
    total = lambda a, b: F.sum(F.col(a) * F.col(b))
    three, images = ("x", "r", "p"), ("mx", "mr", "mp")
    for k in range(rounds + 1):
        of = Window.partitionBy("doc_id")
        gap = state.withColumn("r", F.col("mx") - F.col("x") * total("x", "mx").over(of))
        gap = written(gap.withColumn("residual", F.sqrt(total("r", "r").over(of))), "gap")
        worst = gap.agg(F.max("residual").alias("w")).first()["w"]
        if worst is None or worst <= tolerance or k == rounds:
            break
        wide = written(times(gap, "r").withColumnRenamed("image", "mr"), "wide")
        sums = [total(a, c).alias(f"g_{i}_{j}") for i, a in enumerate(three) for j, c in enumerate(three)] + [total(a, c).alias(f"a_{i}_{j}") for i, a in enumerate(three) for j, c in enumerate(images)]
        sums += [total(a, "top").alias(f"t_{i}") for i, a in enumerate(three)]
        small = wide.groupBy("doc_id").agg(F.max("residual").alias("residual"), *sums)
        steps = small.mapInPandas(lambda parts: (_steps(pdf, tolerance) for pdf in parts), "doc_id bigint, c0 double, c1 double, c2 double, t double")
        mixed = lambda names, first=0: sum((F.col(f"c{i}") * F.col(names[i]) for i in range(first, 3)), F.lit(0.0))
        off = F.col("t") * F.col("top")
        new = wide.join(steps, "doc_id").select("doc_id", "mention_id", "sd", "top", (mixed(three) - off).alias("x"), (mixed(images) - off).alias("mx"), mixed(three, 1).alias("p"), mixed(images, 1).alias("mp"))
        state = written(new, "vector")
    return gap.select("doc_id", "mention_id", "x", "residual", F.lit(k).alias("rounds"))


def _steps(pdf: pd.DataFrame, tolerance: float) -> pd.DataFrame:
    """Coefficients of x, residual and last step per document, and what of the top vector has to be taken out."""
    rows = []
    for r in pdf.to_dict("records"):
        c = np.array([1.0, 0.0, 0.0])
        t = np.array([r[f"t_{i}"] for i in range(3)])
        if r["residual"] > tolerance:
            g, a = (np.array([[r[f"{n}_{i}_{j}"] for j in range(3)] for i in range(3)]) for n in "ga")
            a -= np.outer(t, t)  # the top vector belongs to the eigenvalue one
            size = 1 / np.sqrt(np.maximum(np.diag(g), 1e-300))
            size[np.diag(g) <= 0] = 0
            values, vectors = np.linalg.eigh((g - np.outer(t, t)) * np.outer(size, size))
            keep = values > 1e-12
            if keep.any():
                basis = size[:, None] * vectors[:, keep] / np.sqrt(values[keep])
                c = basis @ np.linalg.eigh(basis.T @ ((a + a.T) / 2) @ basis)[1][:, -1]
                c = -c if c[0] < 0 else c
        rows.append((r["doc_id"], *c, float(c @ t)))
    return pd.DataFrame(rows, columns=["doc_id", "c0", "c1", "c2", "t"])


def _normal(v: DataFrame) -> DataFrame:
    """Without its part along the top vector, at length one per document."""
    of = Window.partitionBy("doc_id")
    flat = v.withColumn("x", F.col("x") - F.col("top") * F.sum(F.col("x") * F.col("top")).over(of))
    return flat.withColumn("x", F.col("x") / F.greatest(F.sqrt(F.sum(F.col("x") * F.col("x")).over(of)), F.lit(1e-300)))


def inconsistencies(cluster: DataFrame, attributes: DataFrame) -> DataFrame:
    """Entities with more than one known gender, number or class."""
    both = cluster.join(attributes.select("doc_id", "mention_id", "gender", "number", "sem_class"), ["doc_id", "mention_id"])
    return both.groupBy("doc_id", "entity_id").agg(F.count_distinct("gender").alias("genders"), F.count_distinct("number").alias("numbers"), F.count_distinct("sem_class").alias("classes")).where("genders > 1 OR numbers > 1 OR classes > 1")


@dataclass(frozen=True)
class ResolverConfig:
    """D13."""

    alpha: float = 0.3
    beta: float = 0.0
    features: tuple[str, ...] = features.FULL
    damping: str = "inverse"
    mode: str = "pair"
    min_weight: float = 0.0
    scaling: str = "sym"
    restrict: str = "shrink"
    mergeable_damping: str = "none"


class Resolver:
    """Learn type weights on training documents, resolve any."""

    def __init__(self, config: ResolverConfig | None = None) -> None:
        self.config, self.weights = config or ResolverConfig(), None

    def edges(self, sents: DataFrame, found: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
        tokens = mentions.tokenize(sents)
        found = found if found is not None else mentions.tag(sents)
        return features.build(tokens, found, self.config.features, self.config.damping, mergeable_damping=self.config.mergeable_damping), found

    def fit(self, sents: DataFrame, key: DataFrame) -> Resolver:
        """The only learning: counts per type; a row per type comes to the driver."""
        edges, _ = self.edges(sents)
        learned = hypergraph.learn_weights(edges, key, self.config.mode).collect()
        self.weights = sents.sparkSession.createDataFrame([(r["etype"], r["weight"], r["support"]) for r in learned], "etype string, weight double, support bigint")
        return self

    def weighed(self, sents: DataFrame) -> tuple[DataFrame, DataFrame]:
        edges, found = self.edges(sents)
        return hypergraph.weigh(edges, self.weights, self.config.min_weight), found

    def transform(self, sents: DataFrame) -> DataFrame:
        """(doc_id, entity_id, mention_id)."""
        edges, found = self.weighed(sents)
        return resolve(edges, found, self.config)

    def tuned(self, alpha: float, beta: float) -> Resolver:
        other = Resolver(replace(self.config, alpha=alpha, beta=beta))
        other.weights = self.weights
        return other


def resolve(edges: DataFrame, found: DataFrame, config: ResolverConfig) -> DataFrame:
    strong, _ = hypergraph.drop_weak(edges, found, config.beta)
    return to_response(r2(strong, config.alpha, scaling=config.scaling, restrict=config.restrict), found)


def resolve_ledger(rows: DataFrame, weights: DataFrame, keys: dict[str, tuple[str, ...]], alpha: float, beta: float = 0.0) -> DataFrame:
    """Keyed edges, weights, R2, response."""
    edges = hypergraph.weigh(ledger_edges(rows, keys), weights)
    return resolve(edges, rows, ResolverConfig(alpha=alpha, beta=beta))


def ledger_edges(rows: DataFrame, keys: dict[str, tuple[str, ...]]) -> DataFrame:
    """Equal combinations of columns as edges: (doc_id, etype, members, factor)."""
    out = None
    for name, columns in keys.items():
        one = features.by_key(rows, name, *[F.col(c) for c in columns]).withColumn("factor", F.lit(1.0))
        out = one if out is None else out.unionByName(one)
    return out
