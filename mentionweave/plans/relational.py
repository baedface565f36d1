"""Relational operators in service of the methods: each is one query with its SQL twin."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .. import oracles as o
from ..functions import lexicons as lex
from ..operators import features, mentions, vectors
from ..sources.tables import register_views, table
from . import corpora

QUERIES: dict = {}


def query(sql: str | None = None):
    def keep(f):
        QUERIES[f.__name__] = (f, sql)
        return f

    return keep


def _notes(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    sents = corpora.notes_sentences(spark, d)
    return mentions.tokenize(sents), mentions.tag(sents)


@query(o.with_ctes(("lines",), "SELECT doc_id, sent_id, p_name, s_name FROM lines"))
def notes_join(spark, d):
    """J01, J02."""
    return corpora.numbered_lines(spark, d).select("doc_id", "sent_id", "p_name", "s_name")


@query("SELECT l_orderkey, l_partkey, l_quantity * l_extendedprice AS worth, upper(l_returnflag) AS flag FROM lineitem WHERE l_quantity BETWEEN 10 AND 20 AND l_returnflag IN ('A', 'R') AND l_linestatus LIKE 'O%' AND l_shipdate IS NOT NULL")
def filters_projection(spark, d):
    """Pushed to the scan."""
    keep = F.col("l_quantity").between(10, 20) & F.col("l_returnflag").isin("A", "R") & F.col("l_linestatus").like("O%") & F.col("l_shipdate").isNotNull()
    return table(spark, d, "lineitem").where(keep).select("l_orderkey", "l_partkey", (F.col("l_quantity") * F.col("l_extendedprice")).alias("worth"), F.upper("l_returnflag").alias("flag"))


@query("SELECT DISTINCT l_suppkey, l_partkey FROM lineitem")
def distinct_pairs(spark, d):
    """P03."""
    return table(spark, d, "lineitem").select("l_suppkey", "l_partkey").dropDuplicates()


@query("SELECT o_orderkey AS doc_id FROM orders WHERE (o_orderkey * 2654435761) % 1000003 < 100000")
def stable_sample(spark, d):
    """A sampling operator by design."""
    return table(spark, d, "orders").select(F.col("o_orderkey").alias("doc_id")).where(corpora.split_draw() < 100000)


@query(o.with_ctes(("chunks", "gold"), "SELECT count(*) FILTER (c.mention_id IS NULL) AS missed, count(*) FILTER (g.mention_id IS NULL) AS spurious, count(c.mention_id + g.mention_id) AS twins FROM chunks c FULL JOIN gold g ON c.doc_id = g.doc_id AND c.mention_id = g.mention_id"))
def mention_full_outer(spark, d):
    """J03."""
    s = _notes(spark, d)[1].select("doc_id", F.col("mention_id").alias("s"))
    k = corpora.notes_key(spark, d).select(F.col("doc_id").alias("k_doc"), F.col("mention_id").alias("k"))
    both = s.join(k, (F.col("doc_id") == F.col("k_doc")) & (F.col("s") == F.col("k")), "full")
    return both.agg(F.count_if(F.col("s").isNull()).alias("missed"), F.count_if(F.col("k").isNull()).alias("spurious"), F.count(F.col("s") + F.col("k")).alias("twins"))


@query("SELECT c_custkey, c_name FROM customer SEMI JOIN orders ON c_custkey = o_custkey")
def semi_keyed_docs(spark, d):
    """J04."""
    return table(spark, d, "customer").select("c_custkey", "c_name").join(table(spark, d, "orders").select(F.col("o_custkey").alias("c_custkey")), "c_custkey", "left_semi")


@query("SELECT o_orderkey FROM orders ANTI JOIN lineitem ON o_orderkey = l_orderkey")
def anti_unlinked(spark, d):
    """J04."""
    return table(spark, d, "orders").select("o_orderkey").join(table(spark, d, "lineitem").select(F.col("l_orderkey").alias("o_orderkey")), "o_orderkey", "left_anti")


@query("SELECT a.p_name AS outer_name, b.r_name AS inner_name FROM (SELECT DISTINCT n_name AS p_name FROM nation) a JOIN region b ON a.p_name > b.r_name")
def theta_small(spark, d):
    """Nested loops over two tables of fixed, tiny size (25 nations, 5 regions)."""
    names = table(spark, d, "nation").select(F.col("n_name").alias("outer_name")).distinct()
    return names.join(F.broadcast(table(spark, d, "region").select(F.col("r_name").alias("inner_name"))), F.col("outer_name") > F.col("inner_name"))


@query(o.with_ctes(("hits",), "SELECT doc_id, mention_id, side FROM hits"))
def range_speech_window(spark, d):
    """Range join under an equi key."""
    return features.speech_hits(*_notes(spark, d))


@query("SELECT e.event_id, arg_max(p.event_id, {'t': p.ts, 'e': p.event_id}) AS before_id FROM events e JOIN events p ON e.user_id = p.user_id AND p.ts < e.ts WHERE p.event_type = 'signup' GROUP BY e.event_id")
def asof_antecedent(spark, d):
    """Closest event before, by a running maximum in one sorted pass instead of a join."""
    e = table(spark, d, "events").select("event_id", "user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    earlier = Window.partitionBy("user_id").orderBy("us").rangeBetween(Window.unboundedPreceding, -1)
    best = F.max(F.when(F.col("event_type") == "signup", F.struct("us", "event_id"))).over(earlier)
    return e.select("event_id", best["event_id"].alias("before_id")).where("before_id IS NOT NULL")


@query("SELECT a.doc_id, a.mention_id AS a, b.mention_id AS b FROM ({b}) a JOIN ({b}) b ON a.doc_id = b.doc_id AND a.p_name = b.p_name AND a.p_brand = b.p_brand AND a.mention_id < b.mention_id".format(b="SELECT * FROM (" + o.CTES["book"][1] + ")"))
def self_join_block(spark, d):
    """Pairs within a blocking key."""
    a = corpora.ledger(spark, d).select("doc_id", "p_name", "p_brand", "mention_id")
    return a.withColumnRenamed("mention_id", "a").join(a.withColumnRenamed("mention_id", "b"), ["doc_id", "p_name", "p_brand"]).where("a < b").select("doc_id", "a", "b")


@query(r"SELECT tok AS token, count(*) AS n, count(DISTINCT doc_id) AS n_docs FROM (SELECT doc_id, unnest(string_split(lower(text), ' ')) AS tok FROM documents) GROUP BY tok HAVING count(*) >= 100")
def salted_token_join(spark, d):
    """Hot tokens are counted per document before the shuffle by token, with a salt in between."""
    t = table(spark, d, "documents").select("doc_id", F.explode(F.split(F.lower("text"), " ")).alias("token"))
    salted = t.groupBy("token", "doc_id").agg(F.count("*").alias("c")).groupBy("token", F.pmod(F.xxhash64("doc_id"), F.lit(16)).alias("salt")).agg(F.sum("c").alias("c"), F.count("*").alias("m"))
    return salted.groupBy("token").agg(F.sum("c").alias("n"), F.sum("m").alias("n_docs")).where("n >= 100")


def _near_vectors(spark: SparkSession, d: str) -> DataFrame:
    """Pairs of a query, an id divisible by 20, and another row nearer than 9, with whether one of four bucketed random projections gives both the same bucket."""
    from pyspark.ml.feature import BucketedRandomProjectionLSH
    from pyspark.ml.functions import array_to_vector, vector_to_array

    v = table(spark, d, "embeddings").select("vec_id", "embedding", array_to_vector(F.col("embedding").cast("array<double>")).alias("x"))
    model = BucketedRandomProjectionLSH(inputCol="x", outputCol="h", bucketLength=4.0, numHashTables=4, seed=7).fit(v)
    buckets = F.array(*[vector_to_array(F.col("h")[i])[0].cast("bigint") for i in range(4)])
    rows = model.transform(v).select(F.col("vec_id").cast("bigint").alias("id"), "embedding", buckets.alias("buckets"))
    return vectors.near_pairs(rows, rows.where("id % 20 = 0"), 9.0)


@query()
def similarity_join_lsh(spark, d):
    """Approximate pairs of vectors by bucketed random projections; queries are ids divisible by 20."""
    return _near_vectors(spark, d).where("met").select("a", "b", F.round("dist", 4).alias("dist"))


@query("SELECT count(*) AS n_pairs, true AS recall_ok FROM embeddings a JOIN embeddings b ON a.vec_id % 20 = 0 AND a.vec_id <> b.vec_id AND list_distance(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) < 9.0")
def similarity_join_recall(spark, d):
    """The share of the exact pairs, met by comparing the query set with all rows, that the approximate join has is at least 0.9."""
    return _near_vectors(spark, d).agg(F.count("*").alias("n_pairs"), (F.count_if("met") >= 0.9 * F.count("*")).alias("recall_ok"))


@query("SELECT l_returnflag, sum(l_quantity) AS q, round(avg(l_discount), 6) AS d, min(l_shipdate)::VARCHAR AS first, max(l_linenumber) AS m, count(*) FILTER (l_tax > 0.04) AS taxed FROM lineitem GROUP BY l_returnflag")
def grouped_sums(spark, d):
    """A01."""
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.sum("l_quantity").alias("q"), F.round(F.avg("l_discount"), 6).alias("d"), F.min("l_shipdate").cast("string").alias("first"), F.max("l_linenumber").alias("m"), F.count_if(F.col("l_tax") > 0.04).alias("taxed"))


@query("SELECT l_suppkey, count(DISTINCT l_partkey) AS parts, true AS parts_near, true AS median_near FROM lineitem GROUP BY l_suppkey")
def approximate_profile(spark, d):
    """A distinct count within 5 % of the exact one, a median with at most 51 % of the rows on either side."""
    line = table(spark, d, "lineitem").select("l_suppkey", "l_partkey", "l_quantity")
    near = line.groupBy("l_suppkey").agg(F.count_distinct("l_partkey").alias("parts"), F.approx_count_distinct("l_partkey", 0.01).alias("guess"), F.percentile_approx("l_quantity", 0.5, 10_000).alias("median"))
    sides = line.join(near.select("l_suppkey", "median"), "l_suppkey").groupBy("l_suppkey").agg((F.greatest(F.count_if(F.col("l_quantity") < F.col("median")), F.count_if(F.col("l_quantity") > F.col("median"))) <= 0.51 * F.count("*") + 1).alias("median_near"))
    return near.join(sides, "l_suppkey").select("l_suppkey", "parts", (F.abs(F.col("guess") - F.col("parts")) <= 0.05 * F.col("parts") + 1).alias("parts_near"), "median_near")


@query("SELECT l_suppkey, array_to_string(list(DISTINCT l_linenumber ORDER BY l_linenumber), ',') AS numbers, arg_max(l_orderkey, {'p': l_extendedprice, 'o': l_orderkey}) AS dearest FROM lineitem GROUP BY l_suppkey")
def collected_lists(spark, d):
    """A04."""
    return table(spark, d, "lineitem").groupBy("l_suppkey").agg(F.array_join(F.array_sort(F.collect_set("l_linenumber")), ",").alias("numbers"), F.max_by("l_orderkey", F.struct("l_extendedprice", "l_orderkey")).alias("dearest"))


_CELL = "SELECT c_mktsegment AS segment, n_regionkey::VARCHAR AS region, o_orderstatus AS status, o_totalprice AS price FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey"
_AGG = "count(*) AS n, round(sum(price), 2) AS total"


def _cell(spark, d):
    c = table(spark, d, "customer").select("c_custkey", "c_nationkey", F.col("c_mktsegment").alias("segment"))
    n = table(spark, d, "nation").select("n_nationkey", F.col("n_regionkey").cast("string").alias("region"))
    oo = table(spark, d, "orders").select("o_custkey", F.col("o_orderstatus").alias("status"), F.col("o_totalprice").alias("price"))
    return oo.join(c, F.col("o_custkey") == F.col("c_custkey")).join(n, F.col("c_nationkey") == F.col("n_nationkey"))


def _agg():
    return F.count("*").alias("n"), F.round(F.sum("price"), 2).alias("total")


@query(f"SELECT segment, region, {_AGG} FROM ({_CELL}) GROUP BY ROLLUP (segment, region)")
def rollup_scores(spark, d):
    """A05."""
    return _cell(spark, d).rollup("segment", "region").agg(*_agg())


@query(f"SELECT segment, status, {_AGG} FROM ({_CELL}) GROUP BY CUBE (segment, status)")
def cube_scores(spark, d):
    return _cell(spark, d).cube("segment", "status").agg(*_agg())


@query(f"SELECT segment, region, status, {_AGG} FROM ({_CELL}) GROUP BY GROUPING SETS ((segment, region), (status), ())")
def grouping_sets_scores(spark, d):
    return _cell(spark, d).groupingSets([["segment", "region"], ["status"], []], "segment", "region", "status").agg(*_agg())


@query(f"SELECT segment, count(*) FILTER (status = 'F') AS f, count(*) FILTER (status = 'O') AS o, count(*) FILTER (status = 'P') AS p FROM ({_CELL}) GROUP BY segment")
def pivot_counts(spark, d):
    """A06."""
    wide = _cell(spark, d).groupBy("segment").pivot("status", ["F", "O", "P"]).agg(F.count("price"))
    return wide.select("segment", *[F.coalesce(F.col(c), F.lit(0)).alias(c.lower()) for c in ("F", "O", "P")])


@query("SELECT n_name, 'key' AS what, n_nationkey AS v FROM nation UNION ALL SELECT n_name, 'region', n_regionkey FROM nation")
def unpivot_keys(spark, d):
    """A06."""
    n = table(spark, d, "nation").select("n_name", F.col("n_nationkey").alias("key"), F.col("n_regionkey").alias("region"))
    return n.unpivot(["n_name"], ["key", "region"], "what", "v")


@query("SELECT l_linestatus, round(stddev_samp(l_quantity), 6) AS sd, round(corr(l_quantity, l_extendedprice), 6) AS r, round(covar_pop(l_quantity, l_discount), 6) AS cv, round(regr_slope(l_extendedprice, l_quantity), 4) AS slope FROM lineitem GROUP BY l_linestatus")
def statistics(spark, d):
    """A07."""
    return table(spark, d, "lineitem").groupBy("l_linestatus").agg(F.round(F.stddev_samp("l_quantity"), 6).alias("sd"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r"), F.round(F.covar_pop("l_quantity", "l_discount"), 6).alias("cv"), F.round(F.regr_slope("l_extendedprice", "l_quantity"), 4).alias("slope"))


_WIN = "OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)"


@query(f"SELECT o_orderkey, row_number() {_WIN} AS rn, rank() {_WIN} AS rk, dense_rank() {_WIN} AS dr, ntile(3) {_WIN} AS nt, round(percent_rank() {_WIN}, 6) AS pr FROM orders")
def rank_mentions(spark, d):
    """N01."""
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return table(spark, d, "orders").select("o_orderkey", F.row_number().over(w).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.ntile(3).over(w).alias("nt"), F.round(F.percent_rank().over(w), 6).alias("pr"))


@query(f"SELECT o_orderkey, coalesce(lag(o_orderkey) {_WIN}, -1) AS before, coalesce(lead(o_orderkey, 2) {_WIN}, -1) AS after2, first_value(o_orderkey) {_WIN} AS first, coalesce(nth_value(o_orderkey, 2) {_WIN}, -1) AS second FROM orders")
def lag_lead_mentions(spark, d):
    """N02."""
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return table(spark, d, "orders").select("o_orderkey", F.lag("o_orderkey", 1, -1).over(w).alias("before"), F.lead("o_orderkey", 2, -1).over(w).alias("after2"), F.first("o_orderkey").over(w).alias("first"), F.coalesce(F.nth_value("o_orderkey", 2).over(w), F.lit(-1)).alias("second"))


@query("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS last3, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING), 4) AS running, count(*) OVER (PARTITION BY user_id ORDER BY event_id RANGE BETWEEN 50 PRECEDING AND 50 FOLLOWING) AS near FROM events")
def running_frames(spark, d):
    """N03."""
    by = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(spark, d, "events").select("event_id", F.count("*").over(by.rowsBetween(-2, 0)).alias("last3"), F.round(F.sum("value").over(by.rowsBetween(Window.unboundedPreceding, 0)), 4).alias("running"), F.count("*").over(Window.partitionBy("user_id").orderBy("event_id").rangeBetween(-50, 50)).alias("near"))


@query(o.with_ctes(("ments",), f"SELECT doc_id, members, size FROM (SELECT doc_id, array_to_string(members, ',') AS members, len(members) AS size, row_number() OVER (PARTITION BY doc_id ORDER BY len(members) DESC, array_to_string(members, ',')) AS r FROM ({o.FEATURES['agreement'][1]})) WHERE r <= 2"))
def topk_edges_per_doc(spark, d):
    """The two largest edges of each document; the limit is the feature."""
    e = features.agreement(_notes(spark, d)[1]).select("doc_id", F.array_join("members", ",").alias("members"), F.size("members").alias("size"))
    return e.withColumn("r", F.row_number().over(Window.partitionBy("doc_id").orderBy(F.col("size").desc(), "members"))).where("r <= 2").drop("r")


_N, _E = o.edges_sql(("str_match_nonpron", "alias"))


@query(o.with_ctes(_N, "SELECT etype, count(*) AS n, CAST(sum(len(members)) AS BIGINT) AS z FROM e GROUP BY etype", e=_E))
def union_edges(spark, d):
    """U01."""
    m = _notes(spark, d)[1]
    return features.str_match_nonpron(m).unionByName(features.alias(m)).groupBy("etype").agg(F.count("*").alias("n"), F.sum(F.size("members")).alias("z"))


_A = "SELECT l_suppkey AS s, l_partkey AS p FROM lineitem WHERE l_returnflag = 'A'"
_R = "SELECT l_suppkey AS s, l_partkey AS p FROM lineitem WHERE l_returnflag = 'R'"


def _flag(spark, d, f):
    return table(spark, d, "lineitem").where(F.col("l_returnflag") == f).select(F.col("l_suppkey").alias("s"), F.col("l_partkey").alias("p"))


@query(f"{_A} INTERSECT {_R}")
def intersect_links(spark, d):
    return _flag(spark, d, "A").intersect(_flag(spark, d, "R"))


@query(f"{_A} EXCEPT {_R}")
def except_links(spark, d):
    return _flag(spark, d, "A").subtract(_flag(spark, d, "R"))


@query(f"{_A} EXCEPT ALL {_R}")
def except_all_links(spark, d):
    return _flag(spark, d, "A").exceptAll(_flag(spark, d, "R"))


@query("SELECT p_partkey, upper(p_name) AS u, trim('  ' || p_brand || ' ') AS t, regexp_replace(p_name, '[aeiou]', '', 'g') AS cons, split_part(p_name, ' ', 2) AS noun, substr(p_name, 2, 3) AS sub, levenshtein(p_name, p_type) AS lev, p_brand || '/' || p_type AS cat, translate(p_name, 'aeiou', '12345') AS tr, length(p_name) AS len FROM part")
def string_functions(spark, d):
    """X01."""
    p = table(spark, d, "part")
    return p.select("p_partkey", F.upper("p_name").alias("u"), F.trim(F.concat(F.lit("  "), "p_brand", F.lit(" "))).alias("t"), F.regexp_replace("p_name", "[aeiou]", "").alias("cons"), F.split_part("p_name", F.lit(" "), F.lit(2)).alias("noun"), F.substring("p_name", 2, 3).alias("sub"), F.levenshtein("p_name", "p_type").alias("lev"), F.concat_ws("/", "p_brand", "p_type").alias("cat"), F.translate("p_name", "aeiou", "12345").alias("tr"), F.length("p_name").alias("len"))


@query("SELECT vec_id, len(list_filter(embedding, lambda x: x > 0)) AS pos, round(list_max(embedding)::DOUBLE, 4) AS top, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 4) AS norm2, array_to_string(list_transform(embedding[1:3], lambda x: CASE WHEN x > 0 THEN '+' ELSE '-' END), '') AS signs FROM embeddings")
def array_functions(spark, d):
    """X02."""
    e = table(spark, d, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("x"))
    return e.select("vec_id", F.size(F.filter("x", lambda v: v > 0)).alias("pos"), F.round(F.array_max("x"), 4).alias("top"), F.round(F.aggregate("x", F.lit(0.0), lambda a, v: a + v * v), 4).alias("norm2"), F.array_join(F.transform(F.slice("x", 1, 3), lambda v: F.when(v > 0, "+").otherwise("-")), "").alias("signs"))


@query("SELECT l_orderkey, array_to_string(list(k || '=' || n ORDER BY k), ';') AS bag FROM (SELECT l_orderkey, l_returnflag AS k, count(*) AS n FROM lineitem GROUP BY ALL) WHERE n >= 2 GROUP BY l_orderkey")
def map_functions(spark, d):
    """Feature bags."""
    counted = table(spark, d, "lineitem").groupBy("l_orderkey", "l_returnflag").agg(F.count("*").alias("n"))
    bags = counted.groupBy("l_orderkey").agg(F.map_from_entries(F.collect_list(F.struct("l_returnflag", "n"))).alias("m")).withColumn("m", F.map_filter("m", lambda k, v: v >= 2)).where(F.size("m") > 0)
    return bags.select("l_orderkey", F.array_join(F.array_sort(F.transform(F.map_entries("m"), lambda e: F.concat(e["key"], F.lit("="), e["value"]))), ";").alias("bag"))


@query("SELECT event_id, (props->>'k')::BIGINT AS k, (props->>'none') AS missing FROM events")
def json_props(spark, d):
    """X04."""
    return table(spark, d, "events").select("event_id", F.from_json("props", "k bigint")["k"].alias("k"), F.get_json_object("props", "$.none").alias("missing"))


@query("SELECT date_trunc('month', o_orderdate)::VARCHAR AS month, year(o_orderdate) AS y, count(*) AS n, CAST(sum(date_diff('day', o_orderdate::DATE, DATE '2001-01-01')) AS BIGINT) AS days, max(o_orderdate + INTERVAL 7 DAY)::VARCHAR AS due FROM orders GROUP BY ALL")
def date_slices(spark, d):
    """X05."""
    day = F.col("o_orderdate")
    x = table(spark, d, "orders").select(F.date_trunc("month", day).cast("timestamp_ntz").alias("m"), F.year(day).cast("bigint").alias("y"), F.datediff(F.lit("2001-01-01").cast("date"), day).cast("bigint").alias("gap"), (day + F.expr("INTERVAL 7 DAYS")).alias("due"))
    return x.groupBy(F.col("m").cast("string").alias("month"), "y").agg(F.count("*").alias("n"), F.sum("gap").alias("days"), F.max("due").cast("string").alias("due"))


@query("SELECT l_orderkey, l_linenumber, round(sqrt(l_quantity), 6) AS r, round(exp(-l_quantity / 10), 6) AS e, round(ln(1 + l_quantity), 6) AS l, greatest(l_discount, l_tax) AS g, CASE WHEN l_tax = 0 THEN NULL ELSE round(l_discount / l_tax, 6) END AS q FROM lineitem")
def math_damping(spark, d):
    """X06."""
    q = F.col("l_quantity")
    return table(spark, d, "lineitem").select("l_orderkey", "l_linenumber", F.round(F.sqrt(q), 6).alias("r"), F.round(F.exp(-q / 10), 6).alias("e"), F.round(F.log1p(q), 6).alias("l"), F.greatest("l_discount", "l_tax").alias("g"), F.round(F.try_divide("l_discount", "l_tax"), 6).alias("q"))


_CHAIN = "WITH RECURSIVE chain(a, b, depth) AS (SELECT n_nationkey, n_regionkey, 1 FROM nation UNION ALL SELECT c.a, n.n_regionkey, c.depth + 1 FROM chain c JOIN nation n ON c.b = n.n_nationkey WHERE c.depth < 4) SELECT a, b, depth FROM chain"


@query(_CHAIN)
def recursive_components(spark, d):
    """Recursive CTE through the SQL surface."""
    register_views(spark, d, ("nation",))
    return spark.sql(_CHAIN)


_SUB = "SELECT c_custkey, c_acctbal FROM customer c WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer x WHERE x.c_nationkey = c.c_nationkey) AND EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)"


@query(_SUB)
def correlated_subquery(spark, d):
    """Decorrelated by the optimiser into joins."""
    register_views(spark, d, ("customer", "orders"))
    return spark.sql(_SUB)


@query("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 100")
def top_orders(spark, d):
    """A top-k report."""
    return table(spark, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.col("o_totalprice").desc(), "o_orderkey").limit(100)


@query(o.with_ctes(("ments",), "SELECT doc_id, mention_id, lower(array_to_string(list_transform(list_filter(string_split(text, ' '), lambda w: regexp_matches(w, '^[A-Z]')), lambda w: w[1]), '')) AS initials FROM ments WHERE m_type = 'name'"))
def sql_udf_initials(spark, d):
    """G05 as a SQL function."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION mention_initials(s STRING) RETURNS STRING RETURN lower(array_join(transform(filter(split(s, ' '), w -> regexp_like(w, '^[A-Z]')), w -> substring(w, 1, 1)), ''))")
    _notes(spark, d)[1].where("m_type = 'name'").createOrReplaceTempView("name_mentions")
    return spark.sql("SELECT doc_id, mention_id, mention_initials(text) AS initials FROM name_mentions")


@query()
def udtf_resolve(spark, d):
    """The resolver as a table function over a partitioned table argument."""
    from ..functions.udtf import register
    from ..operators import hypergraph, partition

    register(spark)
    rows = corpora.ledger(spark, d)
    edges = hypergraph.weigh(partition.ledger_edges(rows, corpora.LEDGER_KEYS), hypergraph.learn_weights(partition.ledger_edges(rows, corpora.LEDGER_KEYS), rows))
    hypergraph.incidence(edges).select("doc_id", "edge_id", "w", "mention_id").createOrReplaceTempView("ledger_incidence")
    return spark.sql("SELECT * FROM resolve_document(TABLE(ledger_incidence) PARTITION BY (doc_id), 0.5D, 0.0D)")


@query(o.ledger_weighed(corpora.LEDGER_KEYS, "SELECT doc_id, round(sum(w * n * (card - n) / card), 6) AS cut FROM (SELECT doc_id, edge_id, min(w) AS w, min(card) AS card, count(*) FILTER (mention_id <= 300) AS n FROM inc GROUP BY ALL) GROUP BY doc_id"))
def udaf_ncut(spark, d):
    """Cut volume of the first 300 mentions, by built-in aggregates."""
    from ..operators import hypergraph, partition

    rows = corpora.ledger(spark, d)
    e = partition.ledger_edges(rows, corpora.LEDGER_KEYS)
    inc = hypergraph.incidence(hypergraph.weigh(e, hypergraph.learn_weights(e, rows)))
    per = inc.groupBy("doc_id", "edge_id").agg(F.min("w").alias("w"), F.min("card").alias("card"), F.count_if(F.col("mention_id") <= 300).alias("n"))
    return per.groupBy("doc_id").agg(F.round(F.sum(F.col("w") * F.col("n") * (F.col("card") - F.col("n")) / F.col("card")), 6).alias("cut"))


_SPEECH = ", ".join(f"'{w}'" for w in lex.SPEECH)


@query(f"SELECT source, count(*) AS n_docs, CAST(sum(len(list_filter(string_split(lower(text), ' '), lambda w: w IN ({_SPEECH})))) AS BIGINT) AS n_speech FROM documents GROUP BY source")
def speech_by_source(spark, d):
    return table(spark, d, "documents").groupBy("source").agg(F.count("*").alias("n_docs"), F.sum(F.size(F.filter(F.split(F.lower("text"), " "), lambda w: w.isin(*lex.SPEECH))).cast("bigint")).alias("n_speech"))
