"""Registered queries and their SQL twins."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import oracles as o
from .operators import baselines, features, hypergraph, mentions, metrics, partition, scores, whole
from .plans import corpora, experiments, relational
from .plans.storage import written
from .sources.tables import table
from .streaming import streams

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}
KEYS = corpora.LEDGER_KEYS


def query(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql:
            ORACLE_SQL[name] = sql
        return f

    return keep


def _six(*columns: str) -> list:
    return [F.round(c, 6).alias(c) for c in columns]


def _six_sql(*columns: str) -> str:
    return ", ".join(f"round({c}, 6) AS {c}" for c in columns)


# corpora -------------------------------------------------------------------------------------------------


@query("notes_sentences", o.with_ctes(("sents",), "SELECT doc_id, sent_id, text FROM sents"))
def notes_sentences(spark, d):
    return corpora.notes_sentences(spark, d)


@query("notes_key_mentions", o.with_ctes(("gold",), "SELECT doc_id, entity_id, mention_id FROM gold"))
def notes_key_mentions(spark, d):
    return corpora.notes_key(spark, d)


@query("ledger_mentions", o.with_ctes(("book",), "SELECT * FROM book"))
def ledger_mentions(spark, d):
    return corpora.ledger(spark, d)


@query("passage_key", "SELECT doc_id, item_id FROM documents d JOIN benchmark b ON contains(d.text, b.text)")
def passage_key(spark, d):
    return corpora.passage_key(spark, d)


_SPLIT = ", ".join(f"('{c}', '{w}', {sum(list(s.values())[:i])}, {sum(list(s.values())[: i + 1])})" for c, (_, s) in corpora.CORPORA.items() for i, w in enumerate(s))


@query("splits_by_region", o.with_ctes(("heads",), f"""SELECT r.corpus, doc_id, role FROM (SELECT *, row_number() OVER (PARTITION BY corpus ORDER BY {o._DRAW}, doc_id) AS rank FROM (
    SELECT doc_id, CASE region WHEN 0 THEN 'W1' WHEN 1 THEN 'W2' WHEN 2 THEN 'W3' ELSE 'W4' END AS corpus FROM heads)) r
    JOIN (VALUES {_SPLIT}) s(corpus, role, low, high) ON s.corpus = r.corpus AND rank > low AND rank <= high"""))
def splits_by_region(spark, d):
    return corpora.corpus_splits(spark, d)


@query("customer_file_sizes", o.with_ctes(("gold",), "SELECT o_custkey AS file_id, count(DISTINCT doc_id) AS n_docs, count(*) AS n_mentions FROM gold JOIN orders ON doc_id = o_orderkey GROUP BY o_custkey"))
def customer_file_sizes(spark, d):
    """All notes of one customer are one document."""
    orders = table(spark, d, "orders").select(F.col("o_orderkey").alias("doc_id"), F.col("o_custkey").alias("file_id"))
    return corpora.notes_key(spark, d).join(orders, "doc_id").groupBy("file_id").agg(F.count_distinct("doc_id").alias("n_docs"), F.count("*").alias("n_mentions"))


# front end -----------------------------------------------------------------------------------------------


@query("doc_tokens_count", r"""SELECT doc_id, CAST(len(regexp_extract_all(text, '[\p{L}\p{N}#_]+|[^\s\p{L}\p{N}#_]')) AS BIGINT) AS n_tokens FROM documents""")
def doc_tokens_count(spark, d):
    return table(spark, d, "documents").select("doc_id", F.size(F.regexp_extract_all("text", F.lit(mentions.TOKEN), F.lit(0))).cast("bigint").alias("n_tokens"))


@query("doc_sentences", r"""SELECT doc_id, count(*) AS n_sentences, CAST(sum(length(s)) AS BIGINT) AS n_chars FROM (SELECT doc_id, unnest(list_filter(list_transform(string_split_regex(regexp_replace(text, '([.!?])\s+', '\1' || chr(10), 'g'), '\n+'), lambda x: trim(x)), lambda x: x <> '')) AS s FROM documents) GROUP BY doc_id""")
def doc_sentences(spark, d):
    return mentions.sentences(table(spark, d, "documents")).groupBy("doc_id").agg(F.count("*").alias("n_sentences"), F.sum(F.length("text")).alias("n_chars"))


_CHUNK = "doc_id, mention_id, sent_id, start_tok, end_tok, text, norm_text, head, mods, m_type"


@query("chunk_candidates", o.with_ctes(("chunks",), f"SELECT {_CHUNK} FROM chunks"))
def chunk_candidates(spark, d):
    return mentions.chunk_sentences(corpora.notes_sentences(spark, d)).select(*_CHUNK.split(", "))


@query("mention_attributes", o.with_ctes(("ments",), "SELECT doc_id, mention_id, e_type, gender, number, sem_class FROM ments"))
def mention_attributes(spark, d):
    return notes_mentions(spark, d)[1].select("doc_id", "mention_id", "e_type", "gender", "number", "sem_class")


@query("embedded_mentions", o.with_ctes(("chunks",), "SELECT doc_id, sent_id * 1000000 + start_tok + 1 AS mention_id, split_part(norm_text, ' ', 1) AS norm_text FROM chunks WHERE m_type = 'nominal' AND led AND mods <> ''"))
def embedded_mentions(spark, d):
    found = mentions.chunk_sentences(corpora.notes_sentences(spark, d))
    return mentions.expand_embedded(found).join(found.select("doc_id", "mention_id"), ["doc_id", "mention_id"], "left_anti").select("doc_id", "mention_id", "norm_text")


@query("tagger_coverage", o.with_ctes(("chunks", "gold"), """SELECT n_system, n_key, n_both, round(n_both::DOUBLE / n_key, 6) AS coverage, round(n_both::DOUBLE / n_system, 6) AS accuracy FROM (SELECT count(s) AS n_system, count(k) AS n_key, count(s + k) AS n_both
    FROM (SELECT DISTINCT doc_id, mention_id, 1 AS s FROM chunks) FULL JOIN (SELECT DISTINCT doc_id, mention_id, 1 AS k FROM gold) USING (doc_id, mention_id))"""))
def tagger_coverage(spark, d):
    return mentions.tagger_score(notes_mentions(spark, d)[1], corpora.notes_key(spark, d))


@query("pages_text", r"""SELECT page_id, trim(regexp_replace(replace(replace(replace(replace(regexp_replace(regexp_replace(regexp_replace(html, '<script[^>]*>.*?</script>|<style[^>]*>.*?</style>', ' ', 'gs'), '<!--.*?-->', ' ', 'gs'), '<[^>]+>', ' ', 'g'), '&nbsp;', ' '), '&lt;', '<'), '&gt;', '>'), '&amp;', '&'), '\s+', ' ', 'g')) AS text FROM pages""")
def pages_text(spark, d):
    """I07."""
    from .sources.html import to_text

    return table(spark, d, "pages").select("page_id", to_text(F.col("html")).alias("text"))


# features ------------------------------------------------------------------------------------------------


def notes_mentions(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    sents = corpora.notes_sentences(spark, d)
    return mentions.tokenize(sents), mentions.tag(sents)


def _edge(name: str, spark: SparkSession, d: str) -> DataFrame:
    tokens, found = notes_mentions(spark, d)
    mergeable, builder = features.REGISTRY[name]
    edges = builder(tokens, found)
    return edges.withColumn("members", F.array_join("members", ",")) if mergeable else edges.select("doc_id", "a", "b", "dist")


for _query, _feature in {"edge_str_nonpron": "str_match_nonpron", "edge_str_pron": "str_match_pron", "edge_alias": "alias", "edge_synonym": "synonym", "edge_speech": "all_speak", "edge_agreement": "agreement", "edge_apposition": "apposition", "edge_relative": "relative_pronoun", "edge_head_mod": "head_mod_match", "edge_substring": "substring", "edge_dist_agree": "dist_agree", "edge_partial": "partial_match", "edge_pron_agree": "pron_agree", "edge_str_typed": "str_match_typed"}.items():
    query(_query, o.feature_sql(_feature))(partial(_edge, _feature))


@query("edge_alias_partial", o.with_ctes(("ments",), """SELECT DISTINCT x.doc_id, least(x.mention_id, y.mention_id) AS a, greatest(x.mention_id, y.mention_id) AS b FROM ments x JOIN ments y ON x.doc_id = y.doc_id AND x.mention_id <> y.mention_id
    WHERE x.m_type = 'name' AND y.m_type = 'name' AND x.norm_text <> y.norm_text AND list_has_all(string_split(y.norm_text, ' '), string_split(x.norm_text, ' '))"""))
def edge_alias_partial(spark, d):
    return features.alias_partial_pairs(notes_mentions(spark, d)[1]).select("doc_id", "a", "b")


@query("edge_alias_acronym")
def edge_alias_acronym(spark, d):
    return features.alias_acronym_pairs(notes_mentions(spark, d)[1]).select("doc_id", "a", "b")


@query("merge_component_substring", o.with_ctes(o.FEATURES["substring"][0], f"""SELECT doc_id, 'substring' AS etype, array_to_string(list(m ORDER BY m), ',') AS members FROM (
    WITH RECURSIVE reach(doc_id, m, x) AS (SELECT doc_id, m, x FROM near UNION SELECT r.doc_id, r.m, n.x FROM reach r JOIN near n ON r.doc_id = n.doc_id AND r.x = n.m) SELECT doc_id, m, min(x) AS root FROM reach GROUP BY ALL) GROUP BY doc_id, root""",
    near=f"SELECT doc_id, a AS m, b AS x FROM ({o.FEATURES['substring'][1]}) UNION SELECT doc_id, b, a FROM ({o.FEATURES['substring'][1]})"))
def merge_component_substring(spark, d):
    """M12b."""
    return hypergraph.merge_components(features.substring(notes_mentions(spark, d)[1]), "substring").withColumn("members", F.array_join("members", ","))


@query("merge_clique_substring")
def merge_clique_substring(spark, d):
    """M12a on a relation that isn't transitive."""
    return hypergraph.merge_cliques(features.substring(notes_mentions(spark, d)[1]), "substring").withColumn("members", F.array_join("members", ","))


# learner -------------------------------------------------------------------------------------------------

_ALL = tuple(features.REGISTRY)
_NEED, _EDGES = o.edges_sql(_ALL)
_W = f"SELECT etype, {_six_sql('weight')}, support"


def notes_edges(spark, d, names=_ALL, damping="inverse"):
    tokens, found = notes_mentions(spark, d)
    return features.build(tokens, found, names, damping), found


def _weights(mode: str, spark: SparkSession, d: str) -> DataFrame:
    return _learned(spark, d, mode=mode)


def _learned(spark: SparkSession, d: str, **options) -> DataFrame:
    """All relations of a document are counted where its sentences meet; nothing is written."""
    return whole.learn_weights(corpora.keyed_sentences(spark, d), _ALL, **options).select("etype", *_six("weight"), "support")


@query("weights_prior_skip", o.with_ctes((*_NEED, "gold"), f"{_W} FROM ({o.weights_sql('pair', twins='JOIN', prior=(1, 2))})", edges=_EDGES, keys="SELECT doc_id, mention_id, entity_id FROM gold"))
def weights_prior_skip(spark, d):
    """M10d, M10e: twinless members are skipped, and one hit in two trials is added."""
    return _learned(spark, d, mode="pair", twinless="skip", prior=(1.0, 2.0))


for _mode in ("all", "pair", "mean"):
    query(f"weights_{_mode}", o.with_ctes((*_NEED, "gold"), f"{_W} FROM ({o.weights_sql(_mode)})", edges=_EDGES, keys="SELECT doc_id, mention_id, entity_id FROM gold"))(partial(_weights, _mode))


@query("weights_ledger", o.ledger_weighed(KEYS | corpora.LEDGER_STRESS, f"{_W} FROM weights"))
def weights_ledger(spark, d):
    rows = corpora.ledger(spark, d)
    return hypergraph.learn_weights(partition.ledger_edges(rows, KEYS | corpora.LEDGER_STRESS), rows).select("etype", *_six("weight"), "support")


@query("weights_null_control", """WITH v AS (SELECT vec_id // 50 AS doc_id, vec_id AS mention_id, 'L:' || label AS entity_id, (CASE WHEN embedding[1] > 0 THEN 1 ELSE 0 END) + (CASE WHEN embedding[2] > 0 THEN 2 ELSE 0 END) + (CASE WHEN embedding[3] > 0 THEN 4 ELSE 0 END) AS sig FROM embeddings),
    e AS (SELECT doc_id, sig, entity_id, count(*) AS n FROM v GROUP BY ALL), g AS (SELECT doc_id, sig, sum(n) AS card, sum(n * (n - 1) / 2) AS hits FROM e GROUP BY ALL HAVING sum(n) >= 2)
    SELECT 'sign_bucket' AS etype, round(sum(hits)::DOUBLE / sum(card * (card - 1) / 2), 6) AS weight, count(*) AS support FROM g""")
def weights_null_control(spark, d):
    """Buckets of vector signs carry nothing of the label; the weight stays near 0.1."""
    v = table(spark, d, "embeddings").select(F.floor(F.col("vec_id") / 50).alias("doc_id"), F.col("vec_id").alias("mention_id"), F.concat(F.lit("L:"), "label").alias("entity_id"), sum((F.when(F.col("embedding")[i] > 0, 2**i).otherwise(0) for i in range(3)), F.lit(0)).alias("sig"))
    edges = features.by_key(v, "sign_bucket", F.col("sig")).withColumn("factor", F.lit(1.0))
    return hypergraph.learn_weights(edges, v).select("etype", *_six("weight"), "support")


# graph and cut -------------------------------------------------------------------------------------------


def ledger_weighed(spark, d):
    rows = corpora.ledger(spark, d)
    edges = partition.ledger_edges(rows, KEYS)
    return hypergraph.weigh(edges, hypergraph.learn_weights(edges, rows)), rows


@query("incidence_degrees", o.ledger_weighed(KEYS, f"SELECT doc_id, mention_id, {_six_sql('deg')}, n_edges FROM deg"))
def incidence_degrees(spark, d):
    return hypergraph.degrees(ledger_weighed(spark, d)[0]).select("doc_id", "mention_id", *_six("deg"), "n_edges")


@query("laplacian_entries", o.ledger_weighed(KEYS, """SELECT a.doc_id, i, j, round(CASE WHEN i = j THEN 1 ELSE 0 END - a / sqrt(di.deg * dj.deg), 6) + 0.0 AS value FROM (
    SELECT x.doc_id, x.mention_id AS i, y.mention_id AS j, sum(x.w / x.card) AS a FROM inc x JOIN inc y ON x.doc_id = y.doc_id AND x.edge_id = y.edge_id AND x.mention_id <= y.mention_id GROUP BY ALL) a
    JOIN deg di ON di.doc_id = a.doc_id AND di.mention_id = i JOIN deg dj ON dj.doc_id = a.doc_id AND dj.mention_id = j"""))
def laplacian_entries(spark, d):
    return hypergraph.laplacian_entries(ledger_weighed(spark, d)[0]).select("doc_id", "i", "j", (F.round("value", 6) + F.lit(0.0)).alias("value"))


_SCALED = {"rw": "CASE WHEN i = j THEN 1 ELSE 0 END - a / di.deg", "none": "CASE WHEN i = j THEN di.deg ELSE 0 END - a"}


def _laplacian(scaling: str, spark: SparkSession, d: str) -> DataFrame:
    """M15a, M15b."""
    return hypergraph.laplacian_entries(ledger_weighed(spark, d)[0], scaling).select("doc_id", "i", "j", (F.round("value", 6) + F.lit(0.0)).alias("value"))


for _scaling, _value in _SCALED.items():
    query(f"laplacian_{_scaling}", o.ledger_weighed(KEYS, f"""SELECT a.doc_id, i, j, round({_value}, 6) + 0.0 AS value FROM (
        SELECT x.doc_id, x.mention_id AS i, y.mention_id AS j, sum(x.w / x.card) AS a FROM inc x JOIN inc y ON x.doc_id = y.doc_id AND x.edge_id = y.edge_id AND x.mention_id <= y.mention_id GROUP BY ALL) a
        JOIN deg di ON di.doc_id = a.doc_id AND di.mention_id = i"""))(partial(_laplacian, _scaling))


@query("beta_removed", o.ledger_weighed(KEYS, "SELECT b.doc_id, b.mention_id FROM book b LEFT JOIN deg d ON b.doc_id = d.doc_id AND b.mention_id = d.mention_id WHERE coalesce(deg, 0) < 0.5"))
def beta_removed(spark, d):
    edges, rows = ledger_weighed(spark, d)
    return hypergraph.drop_weak(edges, rows, 0.5)[1]


_REACH = """WITH RECURSIVE pairs AS (SELECT DISTINCT x.doc_id, x.mention_id AS a, y.mention_id AS b FROM inc x JOIN inc y ON x.doc_id = y.doc_id AND x.edge_id = y.edge_id),
    reach(doc_id, a, b) AS (SELECT * FROM pairs UNION SELECT r.doc_id, r.a, p.b FROM reach r JOIN pairs p ON r.doc_id = p.doc_id AND r.b = p.a)
    SELECT doc_id, a AS mention_id, min(b) AS comp FROM reach GROUP BY ALL"""


@query("components_ledger", o.ledger_weighed(KEYS, f"SELECT * FROM ({_REACH})"))
def components_ledger(spark, d):
    """M46."""
    return hypergraph.components(hypergraph.edge_pairs(ledger_weighed(spark, d)[0]))


@query("r2_components", o.ledger_weighed(KEYS, f"SELECT doc_id, mention_id, comp FROM ({_REACH})"))
def r2_components(spark, d):
    """M19 at a vanishing threshold gives the components (T4)."""
    leaves = partition.r2(ledger_weighed(spark, d)[0], 1e-9)
    return leaves.select("doc_id", "mention_id", F.min("mention_id").over(Window.partitionBy("doc_id", "path")).alias("comp"))


@query("damped_weights", o.with_ctes(FEATURE_NEED := o.FEATURES["dist_agree"][0], f"SELECT doc_id, a, b, round(1.0::DOUBLE / (1 + dist), 6) AS inverse, round(exp(-dist / 2.0::DOUBLE), 6) AS exp, CASE WHEN dist <= 2 THEN 1.0 ELSE 0.5 END::DOUBLE AS step FROM ({o.FEATURES['dist_agree'][1]})"))
def damped_weights(spark, d):
    """F13."""
    e = features.dist_agree(notes_mentions(spark, d)[1])
    return e.select("doc_id", "a", "b", *[F.round(features.damp(F.col("dist"), k), 6).alias(k) for k in ("inverse", "exp", "step")])


@query("span_damped", o.with_ctes(o.FEATURES["str_match_nonpron"][0], f"""SELECT doc_id, members, CAST(members[-1] // {mentions.BASE} - members[1] // {mentions.BASE} AS BIGINT) AS span,
    round(1.0::DOUBLE / (1 + members[-1] // {mentions.BASE} - members[1] // {mentions.BASE}), 6) AS factor FROM ({o.FEATURES['str_match_nonpron'][1]})"""))
def span_damped(spark, d):
    """Mergeable edges damped by the sentences they span."""
    tokens, found = notes_mentions(spark, d)
    e = features.build(tokens, found, ("str_match_nonpron",), mergeable_damping="inverse")
    return e.select("doc_id", F.sort_array("members").alias("members"), features.span().cast("bigint").alias("span"), F.round("factor", 6).alias("factor"))


@query("compatible_distance", o.with_ctes(("ments",), "SELECT doc_id, mention_id, row_number() OVER (PARTITION BY doc_id, gender, number, sem_class ORDER BY mention_id) AS rank FROM ments WHERE gender IS NOT NULL AND number IS NOT NULL AND sem_class IS NOT NULL"))
def compatible_distance(spark, d):
    """compatible mentions between two of a group are the difference of ranks less one."""
    return features.compatible_rank(notes_mentions(spark, d)[1]).select("doc_id", "mention_id", "rank")


@query("compatible_damped", o.with_ctes(o.FEATURES["dist_agree"][0], f"SELECT e.doc_id, a, b, y.rank - x.rank - 1 AS between, round(1.0::DOUBLE / (y.rank - x.rank), 6) AS factor FROM ({o.FEATURES['dist_agree'][1]}) e JOIN ranked x ON e.doc_id = x.doc_id AND a = x.mention_id JOIN ranked y ON e.doc_id = y.doc_id AND b = y.mention_id",
    ranked="SELECT doc_id, mention_id, row_number() OVER (PARTITION BY doc_id, gender, number, sem_class ORDER BY mention_id) AS rank FROM ments WHERE gender IS NOT NULL AND number IS NOT NULL AND sem_class IS NOT NULL"))
def compatible_damped(spark, d):
    """F14 as a weight's factor."""
    found = notes_mentions(spark, d)[1]
    e = features.compatible_distance(features.dist_agree(found), found)
    return e.select("doc_id", "a", "b", F.col("dist").cast("bigint").alias("between"), F.round(features.damp(F.col("dist")), 6).alias("factor"))


@query("sweep_fixed_order", o.ledger_weighed(KEYS, f"""SELECT doc_id, rank, {_six_sql('cut', 'vol_left', 'vol_right')}, round(cut * (1 / vol_left + 1 / vol_right), 6) AS ncut FROM (
    SELECT d.doc_id, d.rank, v.vol_left, t.total - v.vol_left AS vol_right, c.cut FROM (SELECT doc_id, mention_id, row_number() OVER (PARTITION BY doc_id ORDER BY mention_id) AS rank FROM deg) d
    JOIN (SELECT doc_id, mention_id, sum(deg) OVER (PARTITION BY doc_id ORDER BY mention_id) AS vol_left FROM deg) v USING (doc_id, mention_id)
    JOIN (SELECT doc_id, sum(deg) AS total, count(*) AS n FROM deg GROUP BY doc_id) t USING (doc_id)
    JOIN (SELECT p.doc_id, p.mention_id, sum(CASE WHEN e.low <= p.mention_id AND e.high > p.mention_id THEN w * len(list_filter(members, lambda x: x <= p.mention_id)) * len(list_filter(members, lambda x: x > p.mention_id)) / len(members) ELSE 0 END) AS cut
          FROM deg p JOIN (SELECT *, list_min(members) AS low, list_max(members) AS high FROM wedges) e ON e.doc_id = p.doc_id GROUP BY ALL) c USING (doc_id, mention_id)
    WHERE d.rank < t.n)"""))
def sweep_fixed_order(spark, d):
    """M18 against the naive Ncut of every prefix (T5)."""
    return hypergraph.sweep(ledger_weighed(spark, d)[0]).select("doc_id", "rank", *[F.round(F.abs(c), 6).alias(c) if c in ("cut", "ncut") else F.round(c, 6).alias(c) for c in ("cut", "vol_left", "vol_right", "ncut")])


@query("ncut_of_key", o.ledger_weighed(KEYS, f"""SELECT doc_id, entity_id, {_six_sql('cut', 'vol')}, round(cut * (1 / vol + 1 / (total - vol)), 6) AS ncut FROM (SELECT *, sum(vol) OVER (PARTITION BY doc_id) AS total FROM (
    SELECT doc_id, entity_id, sum(w * n * (card - n) / card) AS cut, sum(w * n) AS vol FROM (SELECT i.doc_id, edge_id, entity_id, min(w) AS w, min(card) AS card, count(*) AS n FROM inc i JOIN book b ON i.doc_id = b.doc_id AND i.mention_id = b.mention_id GROUP BY ALL) GROUP BY ALL)) WHERE total > vol"""))
def ncut_of_key(spark, d):
    edges, rows = ledger_weighed(spark, d)
    return hypergraph.ncut_of(edges, rows).select("doc_id", "entity_id", *_six("cut", "vol", "ncut"))


_CLIQUES = "SELECT n_nationkey::BIGINT AS doc_id, 3 + n_nationkey::BIGINT % 4 AS p, 3 + n_nationkey::BIGINT % 5 AS q FROM nation"
_CLIQUE_CUT = "SELECT *, 0.05 / (p + 0.1) + 0.05 / (q + 0.1) AS ncut FROM cliques"


def two_cliques(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    """Documents of two hyperedges of 3 to 7 mentions, joined by a weak pair: the best cut is known."""
    sizes = table(spark, d, "nation").select(F.col("n_nationkey").cast("bigint").alias("doc_id"), (3 + F.col("n_nationkey") % 4).cast("bigint").alias("p"), (3 + F.col("n_nationkey") % 5).cast("bigint").alias("q"))
    one = lambda name, members, w: F.struct(F.lit(name).alias("etype"), members.alias("members"), F.lit(w).alias("w"))
    made = F.array(one("first", F.sequence(F.lit(1).cast("bigint"), F.col("p")), 1.0), one("second", F.sequence(F.col("p") + 1, F.col("p") + F.col("q")), 1.0), one("bridge", F.array(F.col("p"), F.col("p") + 1), 0.1))
    edges = sizes.select("doc_id", F.explode(made).alias("e")).select("doc_id", "e.etype", "e.members", "e.w")
    return edges, sizes.select("doc_id", F.explode(F.sequence(F.lit(1).cast("bigint"), F.col("p") + F.col("q"))).alias("mention_id"))


@query("r2_two_cliques", f"""WITH cliques AS ({_CLIQUES}), c AS ({_CLIQUE_CUT}) SELECT doc_id, m AS mention_id, 'e' || CASE WHEN m <= p THEN 1 ELSE p + 1 END AS entity_id, round(ncut, 6) AS ncut FROM c, unnest(range(1, p + q + 1)) AS t(m)""")
def r2_two_cliques(spark, d):
    """M16-M19, M32 at a real threshold: the two cliques come apart and stay whole; the first cut's Ncut is that of the bridge."""
    edges, found = two_cliques(spark, d)
    root = partition.split_tree(edges, 0.3).where("path = ''").select("doc_id", "mention_id", F.round("ncut", 6).alias("ncut"))
    return partition.resolve(edges, found, partition.ResolverConfig(alpha=0.3)).join(root, ["doc_id", "mention_id"])


@query("tree_two_cliques", f"""WITH cliques AS ({_CLIQUES}), c AS ({_CLIQUE_CUT}) SELECT alpha::DOUBLE AS alpha, doc_id, CASE WHEN ncut < alpha THEN 2 ELSE 1 END::BIGINT AS n_blocks FROM c, (VALUES (0.01), (0.02), (0.025), (0.03), (0.1), (0.3)) a(alpha)""")
def tree_two_cliques(spark, d):
    """Blocks per threshold from one tree."""
    cut = partition.cut_tree(partition.split_tree(two_cliques(spark, d)[0], 0.3), [0.01, 0.02, 0.025, 0.03, 0.1, 0.3])
    return cut.groupBy("alpha", "doc_id").agg(F.count_distinct("block").alias("n_blocks"))


@query("distributed_two_cliques", f"WITH cliques AS ({_CLIQUES}) SELECT doc_id, m AS mention_id, m <= p AS with_first, true AS settled FROM cliques, unnest(range(1, p + q + 1)) AS t(m)")
def distributed_two_cliques(spark, d):
    """M16b on connected blocks: the signs of the second vector part the cliques, and every residual is under the tolerance."""
    x = partition.fiedler_distributed(two_cliques(spark, d)[0], tolerance=1e-6)
    first = x.where("mention_id = 1").select("doc_id", F.signum("x").alias("sign"))
    return x.join(first, "doc_id").select("doc_id", "mention_id", (F.signum("x") == F.col("sign")).alias("with_first"), (F.col("residual") <= 1e-6).alias("settled"))


@query("udtf_two_cliques", f"WITH cliques AS ({_CLIQUES}) SELECT doc_id, m AS mention_id, 'e' || CASE WHEN m <= p THEN 1 ELSE p + 1 END AS entity_id, 1::INTEGER AS depth FROM cliques, unnest(range(1, p + q + 1)) AS t(m)")
def udtf_two_cliques(spark, d):
    """G01 from SQL on documents whose cut is known."""
    from .functions.udtf import register

    register(spark)
    hypergraph.incidence(two_cliques(spark, d)[0]).select("doc_id", "edge_id", "w", "mention_id").createOrReplaceTempView("clique_incidence")
    return spark.sql("SELECT * FROM resolve_document(TABLE(clique_incidence) PARTITION BY (doc_id), 0.3D, 0.0D)")


@query("constrained_two_cliques", f"WITH cliques AS ({_CLIQUES}) SELECT doc_id, m AS mention_id, 'e' || CASE WHEN m = 2 THEN 2 ELSE 1 END AS entity_id FROM cliques, unnest(range(1, p + q + 1)) AS t(m)")
def constrained_two_cliques(spark, d):
    """At a threshold under every cut, 1 must go with the first of the second clique, and 2 alone is cut off by a cannot-link with 1."""
    edges, found = two_cliques(spark, d)
    ends = found.groupBy("doc_id").agg(F.max("mention_id").alias("last"))
    must = ends.select("doc_id", F.explode(F.transform(F.sequence(F.lit(3).cast("bigint"), F.col("last")), lambda x: x)).alias("b")).select("doc_id", F.lit(1).cast("bigint").alias("a"), "b")
    cannot = ends.select("doc_id", F.lit(1).cast("bigint").alias("a"), F.lit(2).cast("bigint").alias("b"))
    return baselines.constrained(edges, found, must, cannot, 1e-6)


def flagship(spark: SparkSession, d: str) -> DataFrame:
    """Weights on three fifths of the suppliers, R2 on all, entities per supplier."""
    rows = corpora.ledger(spark, d)
    edges = partition.ledger_edges(rows, KEYS)
    train = rows.where(corpora.split_draw() % 5 < 3)
    weights = hypergraph.learn_weights(edges.where(corpora.split_draw() % 5 < 3), train)
    return partition.resolve(hypergraph.weigh(edges, weights), rows, partition.ResolverConfig(alpha=0.5))


@query("r2_ledger")
def r2_ledger(spark, d):
    """M19, M31, M32, E05 on the ledger: scores of the flagship."""
    return metrics.b3(corpora.ledger(spark, d), flagship(spark, d), "sys").select(*_six("recall", "precision", "f1"))


@query("flagship_ledger")
def flagship_ledger(spark, d):
    return flagship(spark, d)


@query("tree_cut_grid")
def tree_cut_grid(spark, d):
    """Entities per threshold from one tree."""
    edges, rows = ledger_weighed(spark, d)
    cut = partition.cut_tree(partition.split_tree(edges, 1.0), [0.05, 0.1, 0.2, 0.3, 0.5, 0.8])
    return cut.groupBy("alpha").agg(F.count_distinct("doc_id", "block").alias("n_blocks"))


@query("r2_notes")
def r2_notes(spark, d):
    """M35 on W4: learned on training, resolved on test documents."""
    return experiments.resolve_split(spark, d, "W4")


@query("flat_k_notes")
def flat_k_notes(spark, d):
    """Flat-K against R2 on W4 test, B3_sys."""
    return experiments.flat_k_vs_r2(spark, d)


@query("min_cut_vs_ncut")
def min_cut_vs_ncut(spark, d):
    """W13."""
    return experiments.min_cut_vs_ncut(spark, d)


@query("distributed_fiedler")
def distributed_fiedler(spark, d):
    """M16b over documents of the ledger with the stress edges, a few suppliers' worth in one run."""
    rows = corpora.ledger(spark, d)
    edges = partition.ledger_edges(rows, corpora.LEDGER_STRESS).withColumn("w", F.lit(1.0)).drop("factor")
    return partition.fiedler_distributed(edges).select("doc_id", "mention_id", F.round("x", 4).alias("x"), "residual", "rounds")


# baselines -----------------------------------------------------------------------------------------------

_CAND = "SELECT x.doc_id, y.mention_id AS ante_id, x.mention_id AS ana_id FROM (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY mention_id) AS r FROM ments) x JOIN (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY mention_id) AS r FROM ments) y ON x.doc_id = y.doc_id AND y.r < x.r"
_TRAIN = "SELECT c.doc_id, c.ante_id, c.ana_id, CASE WHEN ante_id = closest THEN 1 ELSE 0 END AS label FROM cand c JOIN (SELECT doc_id, mention_id AS ana_id, lag(mention_id) OVER (PARTITION BY doc_id, entity_id ORDER BY mention_id) AS closest FROM (SELECT m.doc_id, m.mention_id, g.entity_id FROM ments m JOIN gold g ON m.doc_id = g.doc_id AND m.mention_id = g.mention_id)) l ON c.doc_id = l.doc_id AND c.ana_id = l.ana_id AND closest IS NOT NULL AND ante_id >= closest"
_N = lambda e: f"coalesce(({e})::INT::DOUBLE, 0.0)"
_PF = f"""SELECT p.*, {_N('j.sent_id - i.sent_id')} AS dist, {_N("j.m_type = 'pronoun'")} AS ana_pron, {_N("i.m_type = 'pronoun'")} AS ante_pron,
    {_N("i.norm_text = j.norm_text AND i.m_type <> 'pronoun' AND j.m_type <> 'pronoun'")} AS str_match, {_N('j.led')} AS definite, {_N("j.m_type = 'relative'")} AS demonstrative,
    {_N('i.number = j.number')} AS number_agree, {_N('i.sem_class = j.sem_class')} AS sem_agree, {_N('i.gender = j.gender')} AS gender_agree, {_N("i.m_type = 'name' AND j.m_type = 'name'")} AS both_names,
    {_N('i.akey = j.akey')} AS alias, {_N('j.led AND i.sent_id = j.sent_id AND j.start_tok - i.end_tok <= 4 AND j.sem_class = i.sem_class')} AS apposition
    FROM pairs p JOIN am i ON p.doc_id = i.doc_id AND p.ante_id = i.mention_id JOIN am j ON p.doc_id = j.doc_id AND p.ana_id = j.mention_id"""
_AM = f"SELECT *, CASE WHEN m_type = 'name' AND regexp_matches(norm_text, '^([a-z]+)[#_ ]0*([0-9]+)$') THEN {o._ALIAS} END AS akey FROM ments"
_SCORED = "SELECT doc_id, ante_id, ana_id, (2 * str_match + 2 * alias + apposition + 0.5::DOUBLE * number_agree + 0.5::DOUBLE * sem_agree + 0.5::DOUBLE * gender_agree * ana_pron) / (4 + dist) AS conf FROM pf"


@query("pairs_training", o.with_ctes(("ments", "gold"), _TRAIN, cand=_CAND))
def pairs_training(spark, d):
    return baselines.training_pairs(notes_mentions(spark, d)[1], corpora.notes_key(spark, d))


@query("pairs_features", o.with_ctes(("ments", "gold"), _PF, cand=_CAND, pairs=_TRAIN, am=_AM))
def pairs_features(spark, d):
    return whole.training_features(corpora.keyed_sentences(spark, d))


def _rule_scored(spark, d):
    return baselines.rule_score(baselines.candidate_features(notes_mentions(spark, d)[1]))


_DECODE = {"pairs": _CAND, "am": _AM, "pf": _PF, "scored": _SCORED}


@query("decode_closest_rule", o.with_ctes(("ments",), "SELECT doc_id, ana_id, max(ante_id) AS ante_id FROM scored WHERE conf > 0.3 GROUP BY ALL", **_DECODE))
def decode_closest_rule(spark, d):
    return baselines.decode_closest(_rule_scored(spark, d), 0.3)


@query("decode_best_rule", o.with_ctes(("ments",), "SELECT doc_id, ana_id, arg_max(ante_id, {'c': conf, 'a': ante_id}) AS ante_id FROM scored WHERE conf > 0.3 GROUP BY ALL", **_DECODE))
def decode_best_rule(spark, d):
    return baselines.decode_best(_rule_scored(spark, d), 0.3)


@query("decode_tournament_rule", o.with_ctes(("ments",), """SELECT doc_id, ana_id, arg_max(ante_id, {'w': wins, 'a': ante_id}) AS ante_id, max(wins) AS wins FROM (
    SELECT x.doc_id, x.ana_id, x.ante_id, count(*) FILTER (x.conf > y.conf OR (x.conf = y.conf AND x.ante_id > y.ante_id)) AS wins FROM top x JOIN top y ON x.doc_id = y.doc_id AND x.ana_id = y.ana_id GROUP BY ALL) GROUP BY ALL""",
    **_DECODE, top="SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY doc_id, ana_id ORDER BY ante_id DESC) AS rank FROM scored WHERE conf > 0.3) WHERE rank <= 5"))
def decode_tournament_rule(spark, d):
    """B08."""
    return baselines.tournament(_rule_scored(spark, d))


_CLOSED = """WITH RECURSIVE reach(doc_id, m, x) AS (SELECT doc_id, m, x FROM near UNION SELECT r.doc_id, r.m, n.x FROM reach r JOIN near n ON r.doc_id = n.doc_id AND r.x = n.m)
    SELECT e.doc_id, 'e' || coalesce(least(root, e.mention_id), e.mention_id) AS entity_id, e.mention_id FROM ments e LEFT JOIN (SELECT doc_id, m, min(x) AS root FROM reach GROUP BY ALL) r ON e.doc_id = r.doc_id AND e.mention_id = r.m"""
_LINKED = {
    "closure": "SELECT doc_id, ante_id AS m, ana_id AS x FROM scored WHERE conf > 0.3 UNION SELECT doc_id, ana_id, ante_id FROM scored WHERE conf > 0.3",
    "closest": "SELECT doc_id, m, x FROM (SELECT doc_id, ana_id, max(ante_id) AS ante_id FROM scored WHERE conf > 0.3 GROUP BY ALL), unnest([ante_id, ana_id]) AS t(m), unnest([ante_id, ana_id]) AS u(x) WHERE m <> x",
    "best": "SELECT doc_id, m, x FROM (SELECT doc_id, ana_id, arg_max(ante_id, {'c': conf, 'a': ante_id}) AS ante_id FROM scored WHERE conf > 0.3 GROUP BY ALL), unnest([ante_id, ana_id]) AS t(m), unnest([ante_id, ana_id]) AS u(x) WHERE m <> x",
}


def _rule_response(kind: str, spark: SparkSession, d: str) -> DataFrame:
    """B01, B02, B04 end to end with the fixed rule in the classifier's place."""
    found = notes_mentions(spark, d)[1]
    scored = _rule_scored(spark, d)
    if kind == "closure":
        return baselines.closure(scored, found, 0.3)
    return baselines.close_links({"closest": baselines.decode_closest, "best": baselines.decode_best}[kind](scored, 0.3), found)


def _rule_system(kind: str, spark: SparkSession, d: str) -> DataFrame:
    return metrics.b3(corpora.notes_key(spark, d), written(_rule_response(kind, spark, d), "response"), "sys").select(*_six("recall", "precision", "f1"))


for _kind, _near in _LINKED.items():
    query(f"response_{_kind}_rule", o.with_ctes(("ments",), f"SELECT * FROM ({_CLOSED})", **_DECODE, near=_near))(partial(_rule_response, _kind))


@query("inconsistent_clusters", o.with_ctes(("ments",), "SELECT doc_id, 'all' AS entity_id, count(DISTINCT gender) AS genders, count(DISTINCT number) AS numbers, count(DISTINCT sem_class) AS classes FROM ments GROUP BY ALL HAVING count(DISTINCT gender) > 1 OR count(DISTINCT number) > 1 OR count(DISTINCT sem_class) > 1"))
def inconsistent_clusters(spark, d):
    """B15 on one cluster a document: nearly all hold unlike attributes."""
    found = notes_mentions(spark, d)[1]
    return partition.inconsistencies(baselines.trivial(found, "one"), found)


@query("response_assembly", o.with_ctes(("ments",), "SELECT doc_id, 'e' || min(mention_id) OVER (PARTITION BY doc_id, CASE WHEN m_type = 'name' THEN head ELSE 's#' || mention_id END) AS entity_id, mention_id FROM ments"))
def response_assembly(spark, d):
    """Parts of names by head, singletons for all others."""
    found = notes_mentions(spark, d)[1]
    return partition.to_response(found.where("m_type = 'name'").select("doc_id", "mention_id", F.col("head").alias("path")), found)


_SINGLE = "SELECT doc_id, 'e' || mention_id AS entity_id, mention_id FROM ments"


@query("trivial_systems", o.with_ctes(("ments",), f"SELECT 'singletons' AS kind, count(*) AS n_mentions, count(DISTINCT doc_id || '|' || e) AS n_entities FROM (SELECT doc_id, mention_id::VARCHAR AS e FROM ments) UNION ALL SELECT 'one', count(*), count(DISTINCT doc_id) FROM ments UNION ALL SELECT 'head', count(*), count(DISTINCT doc_id || '|' || head) FROM ments"))
def trivial_systems(spark, d):
    found = notes_mentions(spark, d)[1]
    out = None
    for kind in ("singletons", "one", "head"):
        one = baselines.trivial(found, kind).agg(F.count("*").alias("n_mentions"), F.count_distinct("doc_id", "entity_id").alias("n_entities")).select(F.lit(kind).alias("kind"), "n_mentions", "n_entities")
        out = one if out is None else out.unionByName(one)
    return out


for _name, _f in experiments.BASELINE_QUERIES.items():
    query(_name)(_f)
#: The answer to the worked example that is printed with it.
_WORKED = "SELECT s_suppkey AS doc_id, entity_id, mention_id::BIGINT AS mention_id FROM supplier, (VALUES ('e1', 1), ('e1', 2), ('e3', 3), ('e1', 4), ('e3', 5), ('e1', 6)) t(entity_id, mention_id)"
for _name, _f in experiments.WORKLOADS.items():
    query(_name, {"worked_example": _WORKED}.get(_name))(_f)

# measures: the response is equal heads, a fixed system with twinless mentions on both sides -------------

_HEAD = {"resp": "SELECT doc_id, head AS entity_id, mention_id FROM ments", "keyc": "SELECT doc_id, entity_id, mention_id FROM gold"}
_VIEW = {
    "none": ("keyc", "resp", "keyc", "resp"),
    "zero": ("keyc", "r_true", "keyc", "r_true"),
    "drop": ("k_true", "r_true", "k_true", "r_true"),
    "all": ("k_all", "resp", "keyc", "r_all"),
    "sys": ("k_sys", "r_sys", "keyc", "r_all"),
}
_SETS = _HEAD | {
    "r_true": "SELECT * FROM resp SEMI JOIN keyc USING (doc_id, mention_id)", "k_true": "SELECT * FROM keyc SEMI JOIN resp USING (doc_id, mention_id)",
    "missed": "SELECT doc_id, 't#' || mention_id AS entity_id, mention_id FROM keyc ANTI JOIN resp USING (doc_id, mention_id)",
    "lone": "SELECT doc_id, 't#' || mention_id AS entity_id, mention_id FROM resp ANTI JOIN keyc USING (doc_id, mention_id)",
    "k_all": "SELECT * FROM k_true UNION ALL SELECT * FROM lone", "r_all": "SELECT * FROM r_true UNION ALL SELECT * FROM missed",
    "big": "SELECT doc_id, entity_id FROM resp GROUP BY ALL HAVING count(*) > 1",
    "linked": "SELECT l.* FROM lone l JOIN resp r USING (doc_id, mention_id) SEMI JOIN big b ON r.doc_id = b.doc_id AND r.entity_id = b.entity_id",
    "k_sys": "SELECT * FROM keyc UNION ALL SELECT * FROM linked",
    "r_sys": "SELECT resp.* FROM resp LEFT JOIN (SELECT doc_id, mention_id, true AS is_true FROM r_true) t USING (doc_id, mention_id) LEFT JOIN (SELECT *, true AS is_big FROM big) b USING (doc_id, entity_id) WHERE is_true OR is_big UNION ALL SELECT * FROM missed",
}


def _before(sets: dict[str, str], own: dict[str, str]) -> dict[str, str]:
    """``own`` CTEs first, in place of those of the same name."""
    return own | {k: v for k, v in sets.items() if k not in own}


def _b3_sql(variant: str, by: str = "", **sets: str) -> str:
    kp, rp, kr, rr = _VIEW[variant]
    cell = lambda k, r: f"(SELECT k.doc_id, k.entity_id AS ke, r.entity_id AS re, count(*) AS n FROM {k} k JOIN {r} r USING (doc_id, mention_id) GROUP BY ALL)"
    size = lambda t: f"(SELECT doc_id, entity_id, count(*) AS s FROM {t} GROUP BY ALL)"
    group, using = (f"{by}, ", f"USING ({by})") if by else ("", "ON true")
    end = f"GROUP BY {by}" if by else ""
    p = f"(SELECT {group}sum(n * n::DOUBLE / s) AS pn FROM (SELECT c.*, z.s FROM {cell(kp, rp)} c JOIN {size(rp)} z ON c.doc_id = z.doc_id AND re = z.entity_id) {end})"
    r = f"(SELECT {group}sum(n * n::DOUBLE / s) AS rn FROM (SELECT c.*, z.s FROM {cell(kr, rr)} c JOIN {size(kr)} z ON c.doc_id = z.doc_id AND ke = z.entity_id) {end})"
    pd, rd = f"(SELECT {group}count(*) AS pd FROM {rp} {end})", f"(SELECT {group}count(*) AS rd FROM {kr} {end})"
    score = f"SELECT {group}coalesce(rn, 0) / rd AS recall, coalesce(pn, 0) / pd AS precision FROM {pd} FULL JOIN {rd} {using} LEFT JOIN {p} {using} LEFT JOIN {r} {using}"
    return o.with_ctes(("ments", "gold"), f"SELECT {group}{_six_sql('recall', 'precision')}, round(CASE WHEN recall + precision > 0 THEN 2 * recall * precision / (recall + precision) ELSE 0 END, 6) AS f1 FROM ({score})", **(_before(_SETS, sets)))


def _head_system(spark, d):
    """Both sides keep the lines' one shuffle by document, so the measures need no table and no other shuffle."""
    return corpora.notes_key(spark, d), baselines.trivial(notes_mentions(spark, d)[1], "head")


def _b3(variant: str, spark: SparkSession, d: str) -> DataFrame:
    return metrics.b3(*_head_system(spark, d), variant).select(*_six("recall", "precision", "f1"))


for _name, _variant in {"b3_notes": "none", "b3_zero": "zero", "b3_drop": "drop", "b3_all": "all", "b3_sys": "sys"}.items():
    query(_name, _b3_sql(_variant))(partial(_b3, _variant))

_MUC_SIDE = lambda a, b: f"(SELECT sum(size - parts)::DOUBLE AS num, sum(size - 1)::DOUBLE AS den FROM (SELECT x.doc_id, x.entity_id, count(*) AS size, count(DISTINCT y.entity_id) + count(*) FILTER (y.entity_id IS NULL) AS parts FROM {a} x LEFT JOIN {b} y USING (doc_id, mention_id) GROUP BY ALL))"


@query("muc_notes", o.with_ctes(("ments", "gold"), f"SELECT {_six_sql('recall', 'precision')}, round(2 * recall * precision / (recall + precision), 6) AS f1 FROM (SELECT r.num / r.den AS recall, p.num / p.den AS precision FROM {_MUC_SIDE('keyc', 'resp')} r, {_MUC_SIDE('resp', 'keyc')} p)", **_HEAD))
def muc_notes(spark, d):
    return metrics.muc(*_head_system(spark, d)).select(*_six("recall", "precision", "f1"))


@query("ceaf_star", o.with_ctes(("gold",), "SELECT round(sum(best)::DOUBLE / sum(size), 6) AS recall, round(sum(best)::DOUBLE / sum(size), 6) AS precision, round(sum(best)::DOUBLE / sum(size), 6) AS f1 FROM (SELECT doc_id, max(n) AS best, sum(n) AS size FROM (SELECT doc_id, entity_id, count(*) AS n FROM gold GROUP BY ALL) GROUP BY ALL)"))
def ceaf_star(spark, d):
    """E06 where each overlap component is a star: the response is one entity per document."""
    key = corpora.notes_key(spark, d)
    return metrics.ceaf(key, key.select("doc_id", F.lit("all").alias("entity_id"), "mention_id")).select(*_six("recall", "precision", "f1"))


def _head_ceaf(spark, d, **options):
    """Both sides are made and aligned where a document's sentences meet."""
    return scores.head_system(corpora.keyed_sentences(spark, d), {"CEAF": partial(scores.ceaf, **options)}).select(*_six("recall", "precision", "f1"))


@query("ceaf_sys_notes")
def ceaf_sys_notes(spark, d):
    return _head_ceaf(spark, d, variant="sys")


@query("ceaf_phi4_notes")
def ceaf_phi4_notes(spark, d):
    return _head_ceaf(spark, d, phi="phi4")


@query("score_per_doc", _b3_sql("none", "doc_id"))
def score_per_doc(spark, d):
    """E09."""
    return metrics.b3(*_head_system(spark, d), by=("doc_id",)).select("doc_id", *_six("recall", "precision", "f1"))


for _kind, _near in _LINKED.items():
    query(f"b3_sys_{_kind}_rule", _b3_sql("sys", **_DECODE, near=_near, resp=f"SELECT * FROM ({_CLOSED})"))(partial(_rule_system, _kind))


@query("macro_b3", f"SELECT round(avg(recall), 4) AS recall, round(avg(precision), 4) AS precision, round(avg(f1), 4) AS f1 FROM ({_b3_sql('none', 'doc_id')})")
def macro_b3(spark, d):
    """E16."""
    return metrics.macro(metrics.b3(*_head_system(spark, d), by=("doc_id",))).select(*[F.round(c, 4).alias(c) for c in ("recall", "precision", "f1")])


_KEPT = {"resp": "SELECT doc_id, head AS entity_id, mention_id FROM ments WHERE (doc_id * 7919 + mention_id * 104729) % 1000 >= 240"}
_MISSED = " UNION ALL ".join([f"SELECT 'B3_{v}' AS measure, * FROM ({_b3_sql(v, **_KEPT)})" for v in _VIEW] + [f"SELECT 'MUC', {_six_sql('recall', 'precision')}, round(2 * recall * precision / (recall + precision), 6) AS f1 FROM ({o.with_ctes(('ments', 'gold'), 'SELECT r.num / r.den AS recall, p.num / p.den AS precision FROM ' + _MUC_SIDE('keyc', 'resp') + ' r, ' + _MUC_SIDE('resp', 'keyc') + ' p', **(_HEAD | _KEPT))})"])


def _kept(doc, mention):
    """The system's mentions that aren't missed; ids whose draw a bigint doesn't hold are an error, as in SQL."""
    if len(doc) and 7919 * max(int(doc.max()), -int(doc.min())) + 104729 * max(int(mention.max()), -int(mention.min())) >= 1 << 63:
        raise OverflowError("doc_id or mention_id")
    return np.fmod(doc * 7919 + mention * 104729, 1000) >= 240


@query("twinless_scores", _MISSED)
def twinless_scores(spark, d):
    """W15 on all notes: every variant of B3, and MUC, when 24 % of the system's mentions are missed and spurious ones stay."""
    measures = {f"B3_{v}": partial(scores.b3, variant=v) for v in _VIEW} | {"MUC": scores.muc}
    return scores.head_system(corpora.keyed_sentences(spark, d), measures, _kept).select("measure", *_six("recall", "precision", "f1"))


_ONE = "SELECT doc_id, 'all' AS entity_id, mention_id FROM ments"


@query("recall_precision_shift", f"SELECT round(a.recall - b.recall, 4) AS d_recall, round(a.precision - b.precision, 4) AS d_precision FROM ({_b3_sql('sys')}) a, ({_b3_sql('sys', resp=_ONE)}) b")
def recall_precision_shift(spark, d):
    """Equal heads against one cluster a document."""
    key, head = _head_system(spark, d)
    one = baselines.trivial(notes_mentions(spark, d)[1], "one")
    return metrics.shift(metrics.b3(key, head, "sys"), metrics.b3(key, one, "sys")).select(*[F.round(c, 4).alias(c) for c in ("d_recall", "d_precision")])


@query("paired_t_stat", o.with_ctes(("gold",), """SELECT count(d) AS n, round(avg(d), 6) AS mean_diff, round(avg(d) / (stddev_samp(d) / sqrt(count(d))), 4) AS t FROM (
    SELECT doc_id, sum(n * n::DOUBLE) / sum(n) / sum(n) - count(*)::DOUBLE / sum(n) AS d FROM (SELECT doc_id, entity_id, count(*) AS n FROM gold GROUP BY ALL) GROUP BY doc_id)"""))
def paired_t_stat(spark, d):
    """Precision of one cluster (sum n_i^2 / N^2) against recall of singletons (entities / N), per document."""
    key = corpora.notes_key(spark, d)
    one = metrics.b3(key, key.select("doc_id", F.lit("all").alias("entity_id"), "mention_id"), by=("doc_id",))
    single = metrics.b3(key, key.select("doc_id", F.concat(F.lit("e"), "mention_id").alias("entity_id"), "mention_id"), by=("doc_id",))
    t = metrics.paired_t(one.select("doc_id", F.col("precision").alias("s")), single.select("doc_id", F.col("recall").alias("s")), "s")
    return t.select("n", F.round("mean_diff", 6).alias("mean_diff"), F.round("t", 4).alias("t"))


for _name, (_f, _sql) in relational.QUERIES.items():
    query(_name, _sql)(_f)
for _name, (_f, _sql) in streams.QUERIES.items():
    query(_name, _sql)(_f)
