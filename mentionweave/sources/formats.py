"""Reading and writing mentions and clusters."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

MENTION = "doc_id bigint, mention_id bigint, entity_id string"


def write(df: DataFrame, path: str, kind: str) -> None:
    """Json, csv, orc or parquet."""
    writer = df.write.mode("overwrite")
    (writer.option("header", True) if kind == "csv" else writer).format(kind).save(path)


def read(spark: SparkSession, path: str, kind: str, schema: str = MENTION) -> DataFrame:
    reader = spark.read.schema(schema)
    return (reader.option("header", True) if kind == "csv" else reader).format(kind).load(path)


def write_columns(tokens: DataFrame, spans: DataFrame, path: str) -> None:
    """A token per line with its bracketed chains; a document is one line group.

    spans: (doc_id, sent_id, start_tok, end_tok, entity_id).  Lines are doc, sentence, token, form, chains.
    """
    opened = spans.select("doc_id", "sent_id", F.col("start_tok").alias("tok_id"), F.when(F.col("start_tok") == F.col("end_tok"), F.concat(F.lit("("), "entity_id", F.lit(")"))).otherwise(F.concat(F.lit("("), "entity_id")).alias("mark"))
    closed = spans.where("start_tok != end_tok").select("doc_id", "sent_id", F.col("end_tok").alias("tok_id"), F.concat("entity_id", F.lit(")")).alias("mark"))
    marks = opened.unionByName(closed).groupBy("doc_id", "sent_id", "tok_id").agg(F.array_join(F.array_sort(F.collect_list("mark")), "|").alias("chains"))
    lines = tokens.join(marks, ["doc_id", "sent_id", "tok_id"], "left").select("doc_id", "sent_id", "tok_id", F.concat_ws("\t", "doc_id", "sent_id", "tok_id", "form", F.coalesce("chains", F.lit("-"))).alias("value"))
    lines.repartition("doc_id").sortWithinPartitions("doc_id", "sent_id", "tok_id").select("value").write.mode("overwrite").text(path)


def read_columns(spark: SparkSession, path: str) -> DataFrame:
    """(doc_id, sent_id, start_tok, end_tok, entity_id) of a column file; the k-th opening of a chain in a sentence meets its k-th closing."""
    parts = F.split("value", "\t")
    rows = spark.read.text(path).select(parts[0].cast("bigint").alias("doc_id"), parts[1].cast("bigint").alias("sent_id"), parts[2].cast("bigint").alias("tok_id"), F.explode(F.split(parts[4], r"\|")).alias("mark")).where("mark != '-'")
    name = F.regexp_replace("mark", r"^\(|\)$", "")
    rows = rows.withColumn("entity_id", name)
    of = Window.partitionBy("doc_id", "sent_id", "entity_id").orderBy("tok_id")
    lone = rows.where("mark LIKE '(%)'").select("doc_id", "sent_id", F.col("tok_id").alias("start_tok"), F.col("tok_id").alias("end_tok"), "entity_id")
    opens = rows.where("mark LIKE '(%' AND mark NOT LIKE '%)'").select("doc_id", "sent_id", "entity_id", F.col("tok_id").alias("start_tok"), F.row_number().over(of).alias("k"))
    shuts = rows.where("mark NOT LIKE '(%'").select("doc_id", "sent_id", "entity_id", F.col("tok_id").alias("end_tok"), F.row_number().over(of).alias("k"))
    return lone.unionByName(opens.join(shuts, ["doc_id", "sent_id", "entity_id", "k"]).select("doc_id", "sent_id", "start_tok", "end_tok", "entity_id"))


def write_partitioned(df: DataFrame, path: str, buckets: int = 16) -> None:
    """One folder per corpus and bucket of documents."""
    df.withColumn("bucket", F.pmod("doc_id", F.lit(buckets))).repartition("corpus", "bucket").write.mode("overwrite").partitionBy("corpus", "bucket").parquet(path)


def save_bucketed(df: DataFrame, name: str, buckets: int = 16) -> None:
    """Bucketed table, so that joins on doc_id need no shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, "doc_id").sortBy("doc_id").saveAsTable(name)


class PlantedSource(DataSource):
    """`planted`, notes of two entities for documents low..high, without any table."""

    @classmethod
    def name(cls) -> str:
        return "planted"

    def schema(self) -> str:
        return "doc_id bigint, sent_id bigint, text string"

    def reader(self, schema) -> DataSourceReader:
        return _PlantedReader(int(self.options.get("low", 0)), int(self.options.get("high", 100)), int(self.options.get("tasks", 4)))


class _PlantedReader(DataSourceReader):
    def __init__(self, low: int, high: int, tasks: int) -> None:
        self.low, self.high, self.tasks = low, high, tasks

    def partitions(self) -> list[InputPartition]:
        step = max((self.high - self.low + self.tasks - 1) // self.tasks, 1)
        return [InputPartition((i, min(i + step, self.high))) for i in range(self.low, self.high, step)]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        for doc in range(*partition.value):
            yield doc, 0, f"Customer#{doc:09d} of NATION_{doc % 25} , a building buyer , placed an order ."
            yield doc, 1, f"Customer {doc} told Supplier {doc % 7} that the red gear was late ."
