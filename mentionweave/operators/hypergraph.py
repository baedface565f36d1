"""Weights (M10), merging (M12), incidence and degrees (M14), Laplacian entries (M15) over long-form incidence."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def with_edge_id(edges: DataFrame) -> DataFrame:
    """edge_id: type and members; the same in every run and layout."""
    return edges.withColumn("edge_id", F.concat(F.col("etype"), F.lit("|"), F.array_join("members", ",")))


def entity_counts(edges: DataFrame, key: DataFrame, twinless: str = "distinct") -> DataFrame:
    """(doc_id, etype, edge_id, n): members of each edge by key entity.

    twinless (M10d): a member without a key entity is an entity of its own, or is skipped.
    """
    cells = with_edge_id(edges).select("doc_id", "etype", "edge_id", F.explode("members").alias("mention_id")).join(key.select("doc_id", "mention_id", "entity_id"), ["doc_id", "mention_id"], "left" if twinless == "distinct" else "inner")
    return cells.groupBy("doc_id", "etype", "edge_id", F.coalesce("entity_id", F.concat(F.lit("x#"), F.col("mention_id"))).alias("g")).agg(F.count("*").alias("n"))


def learn_weights(edges: DataFrame, key: DataFrame, mode: str = "pair", twinless: str = "distinct", prior: tuple[float, float] = (0.0, 0.0)) -> DataFrame:
    """(etype, weight, support): the share of each type's instances that is coreferent.

    mode all: instances of one entity; pair: coreferent pairs of all pairs, from counts alone;
    mean: mean over instances of their share of pairs.  prior (a, b) adds a hits in b trials (M10e).
    """
    pairs = lambda c: c * (c - 1) / 2
    per = entity_counts(edges, key, twinless).groupBy("doc_id", "etype", "edge_id").agg(F.sum("n").alias("card"), F.max("n").alias("most"), F.sum(pairs(F.col("n"))).alias("hits")).where("card >= 2")
    total = pairs(F.col("card"))
    hit, of = {"all": (F.count_if(F.col("most") == F.col("card")).cast("double"), F.count("*")), "pair": (F.sum("hits"), F.sum(total)), "mean": (F.sum(F.col("hits") / total), F.count("*"))}[mode]
    return per.groupBy("etype").agg(F.try_divide(hit + prior[0], of.cast("double") + prior[1]).alias("weight"), F.count("*").alias("support"))


def weigh(edges: DataFrame, weights: DataFrame, min_weight: float = 0.0) -> DataFrame:
    """Edges with w = type weight times damping factor; types unseen or without weight go.  ``weights`` has a row per type, a few dozen at most."""
    return edges.join(F.broadcast(weights.select("etype", "weight")), "etype").where(F.col("weight") > min_weight).withColumn("w", F.col("weight") * F.col("factor")).drop("weight", "factor")


def incidence(edges: DataFrame) -> DataFrame:
    """(doc_id, edge_id, etype, w, card, mention_id)."""
    return with_edge_id(edges).select("doc_id", "edge_id", "etype", "w", F.size("members").alias("card"), F.explode("members").alias("mention_id"))


def degrees(edges: DataFrame) -> DataFrame:
    """D_v."""
    return incidence(edges).groupBy("doc_id", "mention_id").agg(F.sum("w").alias("deg"), F.count("*").alias("n_edges"))


def laplacian_entries(edges: DataFrame, scaling: str = "sym") -> DataFrame:
    """Non-zero entries (doc_id, i, j, value) with i <= j.

    sym: I - D_v^-1/2 H W D_e^-1 H' D_v^-1/2; rw: I - D_v^-1 H W D_e^-1 H'; none: D_v - H W D_e^-1 H'.
    """
    inc = incidence(edges)
    deg = degrees(edges)
    left = inc.select("doc_id", "edge_id", "w", "card", F.col("mention_id").alias("i"))
    right = inc.select("doc_id", "edge_id", F.col("mention_id").alias("j"))
    adj = left.join(right, ["doc_id", "edge_id"]).where("i <= j").groupBy("doc_id", "i", "j").agg(F.sum(F.col("w") / F.col("card")).alias("a"))
    di, dj = deg.select("doc_id", F.col("mention_id").alias("i"), F.col("deg").alias("di")), deg.select("doc_id", F.col("mention_id").alias("j"), F.col("deg").alias("dj"))
    both = adj.join(di, ["doc_id", "i"]).join(dj, ["doc_id", "j"])
    same = F.when(F.col("i") == F.col("j"), 1.0).otherwise(0.0)
    value = {"sym": same - F.col("a") / F.sqrt(F.col("di") * F.col("dj")), "rw": same - F.col("a") / F.col("di"), "none": same * F.col("di") - F.col("a")}[scaling]
    return both.select("doc_id", "i", "j", value.alias("value"))


def drop_weak(edges: DataFrame, mentions: DataFrame, beta: float, keep: str = "singleton") -> tuple[DataFrame, DataFrame]:
    """Vertices with degree < beta leave.  Gives the edges among the rest (of two members at least) and (doc_id, mention_id) removed.

    keep='discard' leaves them out of the response altogether.  Mentions in no edge have degree zero.
    """
    deg = degrees(edges)
    all_deg = mentions.select("doc_id", "mention_id").join(deg, ["doc_id", "mention_id"], "left").withColumn("deg", F.coalesce("deg", F.lit(0.0)))
    weak = all_deg.where((F.col("deg") < beta) | (F.col("deg") == 0)).select("doc_id", "mention_id")
    kept = incidence(edges).join(all_deg.where((F.col("deg") >= beta) & (F.col("deg") > 0)).select("doc_id", "mention_id"), ["doc_id", "mention_id"], "left_semi")
    again = kept.groupBy("doc_id", "edge_id", "etype", "w").agg(F.array_sort(F.collect_list("mention_id")).alias("members")).where(F.size("members") >= 2).select("doc_id", "etype", "members", "w")
    return again, weak if keep == "singleton" else weak.limit(0)


def merge_cliques(pairs: DataFrame, etype: str) -> DataFrame:
    """Walk mentions in document order; join every edge whose members are all related; else open one per unmet partner.

    Edges contained in another go.  (doc_id, a, b) to (doc_id, etype, members).
    """

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        near: dict[int, set[int]] = {}
        for a, b in zip(pdf["a"].tolist(), pdf["b"].tolist(), strict=True):
            near.setdefault(a, set()).add(b)
            near.setdefault(b, set()).add(a)
        edges: list[set[int]] = []
        for m in sorted(near):
            met: set[int] = set()
            for e in edges:
                if e <= near[m]:
                    e.add(m)
                    met |= e
            for p in sorted(x for x in near[m] if x < m and x not in met):
                edges.append({p, m})
        edges = [e for i, e in enumerate(edges) if not any(e < f or (e == f and j < i) for j, f in enumerate(edges))]
        return pd.DataFrame({"doc_id": pdf["doc_id"].iloc[0], "etype": etype, "members": [sorted(e) for e in edges]})

    return pairs.select("doc_id", "a", "b").groupBy("doc_id").applyInPandas(run, "doc_id bigint, etype string, members array<bigint>")


def merge_components(pairs: DataFrame, etype: str) -> DataFrame:
    """Mentions that a chain of pairs connects are one edge, found by union-find in each document: (doc_id, a, b) to (doc_id, etype, members).

    A document's pairs are a list in one row, so many documents go to Python in a batch, and pairs that are dealt out by doc_id are not shuffled.
    """

    def merged(a: list[int], b: list[int]) -> list[list[int]]:
        up: dict[int, int] = {}

        def find(x: int) -> int:
            while up.setdefault(x, x) != x:
                up[x] = up[up[x]]
                x = up[x]
            return x

        for x, y in zip(a, b, strict=True):
            p, q = find(x), find(y)
            up[max(p, q)] = min(p, q)
        sets: dict[int, list[int]] = {}
        for x in sorted(up):
            sets.setdefault(find(x), []).append(x)
        return list(sets.values())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            docs, members = [], []
            for doc, a, b in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                sets = merged(a, b)
                docs += [doc] * len(sets)
                members += sets
            yield pa.RecordBatch.from_arrays([pa.array(docs, pa.int64()), pa.array([etype] * len(docs), pa.string()), pa.array(members, pa.list_(pa.int64()))], names=["doc_id", "etype", "members"])

    listed = pairs.groupBy("doc_id").agg(F.collect_list(F.struct("a", "b")).alias("p")).select("doc_id", "p.a", "p.b")
    return listed.mapInArrow(run, "doc_id bigint, etype string, members array<bigint>")


def components(pairs: DataFrame, max_rounds: int = 40) -> DataFrame:
    """(doc_id, mention_id, comp): comp is the smallest mention of the component, within documents.

    Minimum labels with pointer jumping; each round is checkpointed, one count comes to the driver.
    """
    from ..plans.storage import written

    both = written(pairs.select("doc_id", "a", "b").unionByName(pairs.select("doc_id", F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "pairs")
    label = both.groupBy("doc_id", F.col("a").alias("v")).agg(F.least(F.min("b"), F.col("v")).alias("r"))
    label = written(label, "labels")
    for _ in range(max_rounds):
        near = both.join(label.select("doc_id", F.col("v").alias("b"), "r"), ["doc_id", "b"]).groupBy("doc_id", F.col("a").alias("v")).agg(F.min("r").alias("m"))
        low = label.join(near, ["doc_id", "v"]).withColumn("m", F.least("r", "m"))
        root = low.groupBy("doc_id", "r").agg(F.min("m").alias("to"))
        moved = low.join(root, ["doc_id", "r"]).select("doc_id", "v", "r", F.least("m", "to").alias("m"))
        jump = moved.select("doc_id", F.col("v").alias("m"), F.col("m").alias("to"))
        new = written(moved.join(jump, ["doc_id", "m"], "left").select("doc_id", "v", F.col("r").alias("old"), F.least("m", "to").alias("r")), "labels")
        changed = new.where("old != r").limit(1).count()
        label = new.select("doc_id", "v", "r")
        if not changed:
            return label.select("doc_id", F.col("v").alias("mention_id"), F.col("r").alias("comp"))
    raise RuntimeError("labels still change; raise max_rounds")


def edge_pairs(edges: DataFrame) -> DataFrame:
    """A star of pairs per edge: enough for connectivity, linear in members."""
    return edges.select("doc_id", F.element_at("members", 1).alias("a"), F.explode(F.slice("members", F.lit(2), F.size("members") - 1)).alias("b"))


def sweep(edges: DataFrame, order: str = "mention_id") -> DataFrame:
    """M18 in relational form: cut volume and Ncut of every prefix of each document's vertices in ``order``.

    The k-th member met of an edge of c members changes the cut volume by w (c - 2k + 1) / c.
    """
    inc = incidence(edges)
    inside = Window.partitionBy("doc_id", "edge_id").orderBy(order)
    delta = inc.withColumn("k", F.row_number().over(inside)).groupBy("doc_id", F.col(order).alias("v")).agg(F.sum(F.col("w") * (F.col("card") - 2 * F.col("k") + 1) / F.col("card")).alias("delta"), F.sum("w").alias("deg"))
    line = Window.partitionBy("doc_id").orderBy("v").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    run = delta.select("doc_id", "v", F.row_number().over(Window.partitionBy("doc_id").orderBy("v")).alias("rank"), F.sum("delta").over(line).alias("cut"), F.sum("deg").over(line).alias("vol_left"), F.sum("deg").over(Window.partitionBy("doc_id")).alias("vol"), F.count("*").over(Window.partitionBy("doc_id")).alias("n"))
    return run.where("rank < n").select("doc_id", F.col("rank").cast("bigint").alias("rank"), "cut", "vol_left", (F.col("vol") - F.col("vol_left")).alias("vol_right")).withColumn("ncut", F.col("cut") * (1 / F.col("vol_left") + 1 / F.col("vol_right")))


def ncut_of(edges: DataFrame, assignment: DataFrame) -> DataFrame:
    """(doc_id, entity_id, cut, vol, ncut) of each entity of an assignment against the rest of its document."""
    inc = incidence(edges).join(assignment.select("doc_id", "mention_id", "entity_id"), ["doc_id", "mention_id"])
    cell = inc.groupBy("doc_id", "edge_id", "entity_id").agg(F.first("w").alias("w"), F.first("card").alias("card"), F.count("*").alias("n"))
    ent = cell.groupBy("doc_id", "entity_id").agg(F.sum(F.col("w") * F.col("n") * (F.col("card") - F.col("n")) / F.col("card")).alias("cut"), F.sum(F.col("w") * F.col("n")).alias("vol"))
    total = ent.groupBy("doc_id").agg(F.sum("vol").alias("total"))
    return ent.join(total, "doc_id").where("total > vol").select("doc_id", "entity_id", "cut", "vol", (F.col("cut") * (1 / F.col("vol") + 1 / (F.col("total") - F.col("vol")))).alias("ncut"))
