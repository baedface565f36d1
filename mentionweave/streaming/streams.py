"""Streams around the methods (S01-S08), each run to the end of what is there and read back as a table."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import oracles as o
from ..operators import features, hypergraph, mentions, partition
from ..plans import corpora
from ..plans.storage import shared_dir, written
from ..sources.tables import SCHEMAS

QUERIES: dict = {}


def query(sql: str | None = None):
    def keep(f):
        QUERIES[f.__name__] = (f, sql)
        return f

    return keep


def stream(spark: SparkSession, d: str, name: str) -> DataFrame:
    """File stream of one table."""
    return spark.readStream.schema(SCHEMAS[name]).option("pathGlobFilter", "*.parquet").parquet(f"{d}/{name}.parquet*")


def _finish(df: DataFrame, mode: str, spark: SparkSession) -> DataFrame:
    """availableNow into Parquet in the shared folder (append), or by batch for other modes."""
    base = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    writer = df.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/log").trigger(availableNow=True)
    if mode == "append":
        writer.format("parquet").option("path", f"{base}/out").start().awaitTermination()
    else:
        writer.foreachBatch(lambda batch, _: batch.write.mode("overwrite").parquet(f"{base}/out")).start().awaitTermination()
    return spark.read.schema(df.schema).parquet(f"{base}/out")


def _events(spark: SparkSession, d: str) -> DataFrame:
    return stream(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "1 hour")


@query("SELECT event_type, count(*) AS n, round(sum(value), 2) AS total FROM events GROUP BY event_type")
def stream_weights(spark, d):
    """Counts are sums, so an incremental learner is a running aggregate."""
    df = stream(spark, d, "events").groupBy("event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 2).alias("total"))
    return _finish(df, "complete", spark)


@query("SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, count(*) AS n FROM events GROUP BY ALL HAVING date_trunc('day', min(ts)) + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events)")
def stream_windows(spark, d):
    """Closed daily windows behind the watermark."""
    df = _events(spark, d).groupBy(F.window("ts", "1 day")).agg(F.count("*").alias("n")).select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "n")
    return _finish(df, "append", spark)


@query("""SELECT user_id, min(ts) AS start, count(*) AS n FROM (SELECT *, sum(CASE WHEN before IS NULL OR ts - before > INTERVAL 30 MINUTE THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS session FROM (
    SELECT user_id, ts, lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS before FROM events)) GROUP BY user_id, session HAVING max(ts) + INTERVAL 30 MINUTE <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events)""")
def stream_sessions(spark, d):
    """A session per user is a document; it is given out when the watermark closes it."""
    df = _events(spark, d).groupBy(F.session_window("ts", "30 minutes"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("session_window.start").alias("start"), "n")
    return _finish(df, "append", spark).withColumn("start", F.col("start").cast("timestamp_ntz"))


@query("SELECT DISTINCT user_id, event_type, ts::VARCHAR AS ts FROM events")
def stream_dedup(spark, d):
    """S07."""
    df = _events(spark, d).select("user_id", "event_type", "ts").dropDuplicatesWithinWatermark(["user_id", "event_type", "ts"])
    return _finish(df, "append", spark).select("user_id", "event_type", F.col("ts").cast("timestamp_ntz").cast("string").alias("ts"))


@query("SELECT event_id, event_type, CASE event_type WHEN 'click' THEN 'act' WHEN 'purchase' THEN 'act' ELSE 'other' END AS kind FROM events")
def stream_static_join(spark, d):
    """Stream with a small static lexicon."""
    lexicon = spark.createDataFrame([("click", "act"), ("purchase", "act")], "event_type string, kind string")
    df = stream(spark, d, "events").select("event_id", "event_type").join(F.broadcast(lexicon), "event_type", "left").select("event_id", "event_type", F.coalesce("kind", F.lit("other")).alias("kind"))
    return _finish(df, "append", spark)


@query()
def stream_resolve(spark, d):
    """Whole conversations are resolved batch by batch."""
    base = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"

    def one(batch: DataFrame, number: int) -> None:
        talk = batch.groupBy(F.col("conv_id").alias("doc_id")).agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("turn", "text"))), lambda x: x["text"]), "\n").alias("text"))
        tokens = mentions.tokenize(mentions.sentences(talk))
        found = mentions.annotate(mentions.chunk(tokens))
        edges = features.str_match_nonpron(found).withColumn("w", F.lit(1.0))
        partition.to_response(partition.r2(edges, 0.5), found).write.mode("overwrite").parquet(f"{base}/out/batch={number}")

    stream(spark, d, "conversations").writeStream.option("checkpointLocation", f"{base}/log").trigger(availableNow=True).foreachBatch(one).start().awaitTermination()
    return spark.read.parquet(f"{base}/out").select("doc_id", "entity_id", "mention_id")


@query(o.with_ctes(("lines",), "SELECT doc_id, count(*) AS n_lines FROM lines GROUP BY doc_id"))
def stream_lines_batch_parity(spark, d):
    """Lines counted per document from a stream of lineitem, as the batch has them."""
    df = stream(spark, d, "lineitem").groupBy(F.col("l_orderkey").alias("doc_id")).agg(F.count("*").alias("n_lines"))
    return _finish(df, "complete", spark)
