"""Keyed corpora rendered from the star schema."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators.mentions import BASE
from ..sources.tables import table

LEDGER_KEYS = {"name_brand": ("p_name", "p_brand"), "name_size": ("p_name", "p_size"), "brand_type_size": ("p_brand", "p_type", "p_size")}
LEDGER_STRESS = {"name_type": ("p_name", "p_type")}


#: Bytes of a dimension's files up to which it is broadcast; a larger one is joined by a shuffle.
SMALL = 16_000_000


def _dimension(df: DataFrame) -> DataFrame:
    """``df``, broadcast while its files are small, so that what it is joined to stays dealt out as it is."""
    size = df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()
    return F.broadcast(df) if int(str(size)) <= SMALL else df


def notes_rows(spark: SparkSession, sf_dir: str, *columns: str) -> DataFrame:
    """A row per sentence of each order's note: the first, 0, has the customer's parts, the others a line's, numbered from 1.

    The lines are dealt out by order once and narrow, and stay so: what is grouped by document afterwards needs no further shuffle.
    ``columns`` are those wanted beside doc_id and sent_id.
    """
    line = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice")
    order = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice")
    numbered = line.withColumn("k", F.row_number().over(order).cast("bigint")).select("l_orderkey", "k", "l_partkey", "l_suppkey")
    customer = table(spark, sf_dir, "customer").select("c_custkey", "c_name", "c_nationkey", "c_mktsegment")
    nation = table(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("bigint").alias("n_nationkey"), "n_name", F.col("n_regionkey").cast("bigint").alias("region"))
    buyers = customer.join(_dimension(nation), F.col("c_nationkey") == F.col("n_nationkey"))
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey").join(buyers, F.col("o_custkey") == F.col("c_custkey"), "left")
    part = table(spark, sf_dir, "part").select("p_partkey", "p_name")
    supplier = table(spark, sf_dir, "supplier").select("s_suppkey", "s_name")
    both = numbered.join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    sent = F.explode(F.when(F.col("k") == 1, F.array(F.lit(0).cast("bigint"), F.col("k"))).otherwise(F.array("k"))).alias("sent_id")
    rows = both.select("*", sent).withColumns({c: F.when(F.col("sent_id") > 0, F.col(c)) for c in ("l_partkey", "l_suppkey")})
    rows = rows.join(_dimension(part), F.col("l_partkey") == F.col("p_partkey"), "left").join(_dimension(supplier), F.col("l_suppkey") == F.col("s_suppkey"), "left")
    rows = rows.where(F.when(F.col("sent_id") == 0, F.col("n_nationkey").isNotNull()).otherwise(F.col("p_partkey").isNotNull() & F.col("s_suppkey").isNotNull()))
    return rows.select(F.col("l_orderkey").alias("doc_id"), "sent_id", ((F.col("l_orderkey") + 3 * F.col("k")) % 4).alias("t"), *columns)


def file_sentences(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(doc_id, sent_id, text) of the notes of each customer as one document, W17: sentences numbered from 0 by order and sentence.

    The lines are dealt out by order to be numbered and once more by customer, both times as keys alone; names join them afterwards.
    Rows of a document follow one another in their partition, in order.
    """
    line = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice")
    order = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice")
    numbered = line.withColumn("k", F.row_number().over(order).cast("bigint")).select("l_orderkey", "k", "l_partkey", "l_suppkey")
    both = numbered.join(table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey")).drop("o_orderkey").repartition("o_custkey")
    nation = table(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("bigint").alias("n_nationkey"), "n_name")
    buyers = table(spark, sf_dir, "customer").select("c_custkey", "c_name", "c_nationkey", "c_mktsegment").join(_dimension(nation), F.col("c_nationkey") == F.col("n_nationkey"))
    part = table(spark, sf_dir, "part").select("p_partkey", "p_name")
    supplier = table(spark, sf_dir, "supplier").select("s_suppkey", "s_name")
    rows = both.join(buyers, F.col("o_custkey") == F.col("c_custkey"), "left")
    rows = rows.join(_dimension(part), F.col("l_partkey") == F.col("p_partkey"), "left").join(_dimension(supplier), F.col("l_suppkey") == F.col("s_suppkey"), "left")
    sent = F.explode(F.when(F.col("k") == 1, F.array(F.lit(0).cast("bigint"), F.col("k"))).otherwise(F.array("k"))).alias("sent_id")
    rows = rows.select("*", sent).where(F.when(F.col("sent_id") == 0, F.col("n_nationkey").isNotNull()).otherwise(F.col("p_partkey").isNotNull() & F.col("s_suppkey").isNotNull()))
    text = rows.withColumn("t", (F.col("l_orderkey") + 3 * F.col("k")) % 4).select("o_custkey", "l_orderkey", "sent_id", _sentence().alias("text"))
    place = Window.partitionBy("o_custkey").orderBy("l_orderkey", "sent_id")
    return text.select(F.col("o_custkey").alias("doc_id"), (F.row_number().over(place) - 1).cast("bigint").alias("sent_id"), "text")


def numbered_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lines of each order, numbered from 1, with part, supplier and customer."""
    return notes_rows(spark, sf_dir, "l_partkey", "l_suppkey", "o_custkey", "p_name", "s_name").where("sent_id > 0")


def heads_of_notes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """First sentence's parts of each order that has lines."""
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey").join(table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("o_orderkey")), "o_orderkey", "left_semi")
    customer = table(spark, sf_dir, "customer").select("c_custkey", "c_name", "c_nationkey", "c_mktsegment")
    nation = table(spark, sf_dir, "nation").select("n_nationkey", "n_name", "n_regionkey")
    return orders.join(customer, F.col("o_custkey") == F.col("c_custkey")).join(nation, F.col("c_nationkey") == F.col("n_nationkey")).select(F.col("o_orderkey").alias("doc_id"), "o_custkey", "c_name", "c_mktsegment", "n_name", F.col("n_nationkey").cast("bigint").alias("n_nationkey"), F.col("n_regionkey").cast("bigint").alias("region"))


def _sentence():
    """Text of a row of the notes."""
    noun = F.element_at(F.split("p_name", " "), -1)
    return (
        F.when(F.col("sent_id") == 0, F.concat("c_name", F.lit(" of "), "n_name", F.lit(" , a "), F.lower("c_mktsegment"), F.lit(" buyer , placed an order .")))
        .when(F.col("t") == 0, F.concat(F.lit("Customer "), F.col("o_custkey"), F.lit(" bought the "), "p_name", F.lit(" from "), "s_name", F.lit(" .")))
        .when(F.col("t") == 1, F.concat(F.lit("It bought the "), noun, F.lit(" that Supplier "), F.col("l_suppkey"), F.lit(" made .")))
        .when(F.col("t") == 2, F.concat("s_name", F.lit(" said it shipped the "), "p_name", F.lit(" .")))
        .otherwise(F.concat(F.lit("Customer "), F.col("o_custkey"), F.lit(" told Supplier "), F.col("l_suppkey"), F.lit(" that the "), "p_name", F.lit(" was late .")))
    )


def notes_sentences(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(doc_id, sent_id, text) of the order notes."""
    return notes_rows(spark, sf_dir, "o_custkey", "l_suppkey", "p_name", "s_name", "c_name", "n_name", "c_mktsegment").select("doc_id", "sent_id", _sentence().alias("text"))


def _gold():
    """Entities of a row of the notes with the numbers of their head tokens."""
    customer, part, supplier, nation = (F.concat(F.lit(p), F.col(c)) for p, c in (("C:", "o_custkey"), ("P:", "l_partkey"), ("S:", "l_suppkey"), ("N:", "n_nationkey")))
    at = lambda who, tok: F.struct(who.alias("entity_id"), F.lit(tok).cast("bigint").alias("tok"))
    return (
        F.when(F.col("sent_id") == 0, F.array(at(customer, 1), at(nation, 3), at(customer, 7)))
        .when(F.col("t") == 0, F.array(at(customer, 2), at(part, 6), at(supplier, 8)))
        .when(F.col("t") == 1, F.array(at(customer, 1), at(part, 4), at(part, 5), at(supplier, 7)))
        .when(F.col("t") == 2, F.array(at(supplier, 1), at(supplier, 3), at(part, 7)))
        .otherwise(F.array(at(customer, 2), at(supplier, 5), at(part, 9)))
    )


def notes_key(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Gold clusters of the order notes: (doc_id, entity_id, mention_id); mention_id = sent_id * BASE + number of the head token."""
    rows = notes_rows(spark, sf_dir, "o_custkey", "l_partkey", "l_suppkey", "n_nationkey").select("doc_id", "sent_id", F.explode(_gold()).alias("m"))
    return rows.select("doc_id", "m.entity_id", (F.col("sent_id") * BASE + F.col("m.tok")).alias("mention_id"))


def keyed_sentences(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``notes_sentences`` with the sentence's part of ``notes_key`` in its row: (doc_id, sent_id, text, key)."""
    rows = notes_rows(spark, sf_dir, "o_custkey", "l_partkey", "l_suppkey", "n_nationkey", "p_name", "s_name", "c_name", "n_name", "c_mktsegment")
    return rows.select("doc_id", "sent_id", _sentence().alias("text"), _gold().alias("key"))


def ledger(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Record linkage: a document per supplier, a mention per line, key column entity_id kept for scoring alone."""
    line = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice")
    part = table(spark, sf_dir, "part").select("p_partkey", "p_name", "p_brand", "p_type", "p_size")
    order = Window.partitionBy("l_suppkey").orderBy("l_orderkey", "l_linenumber", "l_partkey", "l_extendedprice")
    return line.withColumn("mention_id", F.row_number().over(order).cast("bigint")).join(part, F.col("l_partkey") == F.col("p_partkey")).select(F.col("l_suppkey").alias("doc_id"), "mention_id", "p_name", "p_brand", "p_type", "p_size", F.concat(F.lit("P:"), F.col("l_partkey")).alias("entity_id"))


def split_draw(doc: str = "doc_id"):
    """Stable order of documents for splits (D14), the same in any engine."""
    return (F.col(doc) * 2654435761) % 1000003


def splits(docs: DataFrame, sizes: dict[str, int], group: str | None = None) -> DataFrame:
    """(doc_id, role): the first documents in draw order, cut to ``sizes``, per group."""
    where = Window.partitionBy(*([group] if group else [F.lit(0)])).orderBy(split_draw(), "doc_id")
    total = sum(sizes.values())
    ranked = docs.withColumn("rank", F.row_number().over(where)).where(F.col("rank") <= total)
    role, low = None, 0
    for name, n in sizes.items():
        inside = (F.col("rank") > low) & (F.col("rank") <= low + n)
        role = F.when(inside, name) if role is None else role.when(inside, name)
        low += n
    return ranked.select("doc_id", *([group] if group else []), role.alias("role"))


#: The paper's divisions: training, development, testing documents; W1, W2 hold a fifth of training out.
CORPORA = {"W1": ((0,), {"train": 24, "dev": 6, "test": 30}), "W2": ((1,), {"train": 24, "dev": 6, "test": 20}), "W3": ((2,), {"train": 151, "dev": 38, "test": 63}), "W4": ((3, 4), {"train": 268, "dev": 76, "test": 107})}


def corpus_splits(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(corpus, doc_id, role) of W1-W4, slices of the order notes by the customer's region."""
    heads = heads_of_notes(spark, sf_dir)
    case = None
    for name, (regions, _) in CORPORA.items():
        inside = F.col("region").isin(*regions)
        case = F.when(inside, name) if case is None else case.when(inside, name)
    ranked = heads.select("doc_id", case.alias("corpus"))
    order = Window.partitionBy("corpus").orderBy(split_draw(), "doc_id")
    most = max(sum(s.values()) for _, s in CORPORA.values())
    ranked = ranked.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= most)
    role = None
    for name, (_, sizes) in CORPORA.items():
        low = 0
        for what, n in sizes.items():
            inside = (F.col("corpus") == name) & (F.col("rank") > low) & (F.col("rank") <= low + n)
            role = F.when(inside, what) if role is None else role.when(inside, what)
            low += n
    return ranked.select("corpus", "doc_id", role.alias("role")).where("role IS NOT NULL")


def passage_key(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(doc_id, item_id) where the whole passage stands in the text.

    Six words of the passage, from its second on, are looked up among the six-word runs of the texts;
    what is met is compared as text.  The passages' side is broadcast by AQE while it is small.
    """
    anchor = lambda c, i: F.xxhash64(F.array_join(F.slice(c, i, 6), " "))
    words = F.split("text", r"\s+")
    items = table(spark, sf_dir, "benchmark").select("item_id", F.col("text").alias("passage"), anchor(words, F.lit(2)).alias("h"))
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", words.alias("w"))
    runs = docs.select("doc_id", "text", F.explode(F.array_distinct(F.transform(F.sequence(F.lit(1), F.greatest(F.size("w") - 5, F.lit(1))), lambda i: anchor(F.col("w"), i)))).alias("h"))
    return runs.join(items, "h").where(F.instr(F.col("text"), F.col("passage")) > 0).select("doc_id", "item_id").distinct()
