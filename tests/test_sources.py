"""Sources, sinks, SQL functions and streams."""

import pytest
from pyspark.sql import functions as F

from mentionweave.functions.udtf import register
from mentionweave.operators import hypergraph, mentions, partition
from mentionweave.plans import corpora, experiments
from mentionweave.sources import formats, html
from mentionweave.sources.tables import SCHEMAS, table
from mentionweave.streaming import streams


@pytest.mark.parametrize("kind", ["json", "csv", "orc", "parquet"])
def test_formats_round_trip(spark, tmp_path, kind):
    df = spark.createDataFrame([(1, 2, "a,b"), (3, 4, None)], formats.MENTION)
    formats.write(df, str(tmp_path / kind), kind)
    assert sorted(map(tuple, formats.read(spark, str(tmp_path / kind), kind).collect())) == sorted(map(tuple, df.collect()))


def test_column_file(spark, tmp_path):
    sents = spark.createDataFrame([(1, 0, "a b c d a"), (2, 0, "x")], "doc_id bigint, sent_id bigint, text string")
    spans = spark.createDataFrame([(1, 0, 1, 1, "E1"), (1, 0, 2, 4, "E2"), (1, 0, 3, 3, "E1"), (2, 0, 1, 1, "E9")], "doc_id bigint, sent_id bigint, start_tok bigint, end_tok bigint, entity_id string")
    formats.write_columns(mentions.tokenize(sents), spans, str(tmp_path / "c"))
    assert sorted(map(tuple, formats.read_columns(spark, str(tmp_path / "c")).collect())) == sorted(map(tuple, spans.collect()))


def test_planted_source(spark):
    spark.dataSource.register(formats.PlantedSource)
    df = spark.read.format("planted").option("low", 5).option("high", 25).load()
    assert df.count() == 40 and df.select("doc_id").distinct().count() == 20


def test_partitioned_sink(spark, tmp_path):
    df = spark.createDataFrame([("W1", i, "x") for i in range(40)], "corpus string, doc_id bigint, text string")
    formats.write_partitioned(df, str(tmp_path / "p"), 4)
    assert spark.read.parquet(str(tmp_path / "p")).where("bucket = 1").count() == 10


def test_html(spark):
    df = spark.createDataFrame([("<p>a&amp;b</p><script>x<y</script><!-- c\n --> <b>d</b>",), (None,)], "h string")
    assert [r[0] for r in df.select(html.to_text(F.col("h"))).collect()] == ["a&b d", None]


def test_schemas_match_files(spark, sf):
    for name, schema in SCHEMAS.items():
        declared = spark.createDataFrame([], schema).dtypes
        assert table(spark, sf, name).dtypes == declared, name


def test_scan_is_pruned(spark, sf):
    plan = table(spark, sf, "lineitem").where("l_quantity > 49").select("l_orderkey")._jdf.queryExecution().executedPlan().toString()
    assert "GreaterThan(l_quantity,49.0)" in plan and "l_comment" not in plan and "l_shipdate" not in plan


def test_table_function_agrees(spark):
    register(spark)
    edges, found = experiments.worked_example(spark)
    hypergraph.incidence(edges).select("doc_id", "edge_id", "w", "mention_id").createOrReplaceTempView("inc_example")
    got = {(r["mention_id"], r["entity_id"]) for r in spark.sql("SELECT * FROM resolve_document(TABLE(inc_example) PARTITION BY (doc_id), 0.46D, 0.0D)").collect()}
    want = {(r["mention_id"], r["entity_id"]) for r in partition.resolve(edges, found, partition.ResolverConfig(alpha=0.46)).collect()}
    assert got == want
    assert [r["form"] for r in spark.sql("SELECT * FROM tokenize_text('a, b#1.')").collect()] == ["a", ",", "b#1", "."]


def test_stream_is_batch(spark, sf):
    got = {r["event_type"]: r["n"] for r in streams.stream_weights(spark, sf).collect()}
    assert got == {r["event_type"]: r["count"] for r in table(spark, sf, "events").groupBy("event_type").count().collect()}


def test_sessions_close_behind_watermark(spark, sf):
    rows = streams.stream_sessions(spark, sf).collect()
    assert 0 < sum(r["n"] for r in rows) <= table(spark, sf, "events").count()


def test_splits_are_whole(spark, sf):
    got = {(r["corpus"], r["role"]): r["count"] for r in corpora.corpus_splits(spark, sf).groupBy("corpus", "role").count().collect()}
    assert got == {(c, w): n for c, (_, s) in corpora.CORPORA.items() for w, n in s.items()}
