from collections import Counter

import pytest
from pyspark.sql import functions as F

from logbench import registry
from logbench.operators import querylog, relational, simjoin
from logbench.streaming import stream
from tests.oracle import connect, same

STREAMS = ("stream_tumbling", "stream_sliding", "stream_session", "stream_dedupe", "stream_follow_ups", "stream_updates", "stream_late")


@pytest.mark.parametrize("name", list(relational.ALL))
def test_relational_operator_matches_sql(spark, sf, name):
    same(registry.queries()[name](spark, sf), connect(sf), registry.oracle_sql()[name])


@pytest.mark.parametrize("name", STREAMS)
def test_stream_equals_batch(spark, sf, name):
    same(registry.queries()[name](spark, sf), connect(sf), registry.oracle_sql()[name])


def test_every_sql_belongs_to_a_query():
    assert set(registry.oracle_sql()) <= set(registry.queries())


def test_flagship(spark, sf):
    assert registry.flagship(spark, sf, 2).count() > 0


def test_queries_do_not_depend_on_the_folders_name(spark, sf, tmp_path):
    (tmp_path / "other").symlink_to(sf)
    for name in ("log_canonical_freq", "log_reduction", "feature_masks"):
        a, b = (sorted(map(str, registry.queries()[name](spark, d).collect())) for d in (sf, str(tmp_path / "other")))
        assert a == b


def test_updates_outlast_a_restart(spark, tmp_path):
    """Deltas, what compaction made of them, and a stream that starts again with nothing new."""
    kinds = "s string, p string, o string, o_kind string"
    base = spark.createDataFrame([(f"r{k}", "p", "x", "iri") for k in range(5)], kinds)
    path = str(tmp_path / "in")

    def send(n, op, s):
        spark.createDataFrame([(s, "p", "x", "iri", op, n)], f"{kinds}, op string, ts long").selectExpr("s", "p", "o", "o_kind", "op", "timestamp_seconds(ts) as ts").coalesce(1).write.mode("append").parquet(path)

    for n, (op, s) in enumerate([("add", "new"), ("del", "r1"), ("add", "r1"), ("del", "r2"), ("del", "new")]):
        send(n, op, s)
    schema = spark.read.parquet(path).schema

    def start():
        return stream.stream_updates(spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path), base, str(tmp_path / "g"), compact=2)()

    assert {r["s"] for r in start().collect()} == {"r0", "r1", "r3", "r4"}
    assert {r["s"] for r in start().collect()} == {"r0", "r1", "r3", "r4"}
    send(1, "add", "r2")
    assert {r["s"] for r in start().collect()} == {"r0", "r1", "r3", "r4"}
    send(9, "add", "r2")
    assert {r["s"] for r in start().collect()} == {"r0", "r1", "r2", "r3", "r4"}
    assert {r["s"] for r in stream.updated_graph(spark, base, str(tmp_path / "g")).collect()} == {"r0", "r1", "r2", "r3", "r4"}


def test_updates_are_shuffled_by_subjects_with_what_is_asked_for(spark, tmp_path):
    """A batch keeps each edge's last update; what is read is shuffled once, by subjects, without a column that nobody asked for."""
    kinds = "s string, p string, o string, o_kind string, o_num double"
    rows = [(f"r{k % 7}", "p", "x", "iri", 1.0, ("add", "del")[k // 7 % 2], k) for k in range(24)]
    path = str(tmp_path / "in")
    spark.createDataFrame(rows, f"{kinds}, op string, ts long").withColumn("ts", F.timestamp_seconds("ts")).write.parquet(path)
    batch = spark.read.parquet(path)
    left = stream.stream_updates(spark.readStream.schema(batch.schema).parquet(path), batch.select("s", "p", "o", "o_kind", "o_num").limit(0), str(tmp_path / "g"))()
    assert spark.read.parquet(str(tmp_path / "g" / "batch=0")).count() == 7
    named = left.select("s")
    plan = named._jdf.queryExecution().executedPlan().toString()
    assert plan.count("hashpartitioning(s#") == 1 == plan.count("hashpartitioning(") and "o_num" not in plan
    last = {r[0]: r[5] for r in rows}
    assert sorted(r["s"] for r in named.collect()) == sorted(s for s, op in last.items() if op == "add")


def test_memory_sink(spark, sf):
    path = stream.land_log(spark, sf)
    counted = stream.frequency(stream.read_log(spark, path).withColumn("shape", F.lit(1)))
    assert stream.in_memory(counted, "days_in_memory", "complete").agg(F.sum("n")).first()[0] == 1000


def test_no_nested_loop_outside_the_baseline(spark, sf):
    """The smallest tables have no query ten times, so the joins get points of two and more: empty ones would fall back."""
    points = querylog.strip(querylog.frequent(querylog.synth_log(spark, sf), 2))
    assert points.count() > 10
    frames = {"sim_exemplar": simjoin.exemplar_join(points), "sim_segment": simjoin.segment_join(points)}
    frames |= {n: registry.queries()[n](spark, sf) for n in ("w06", "w22", "graph_stats")}
    for name, df in frames.items():
        plan = df._jdf.queryExecution().executedPlan().toString()
        assert "CartesianProduct" not in plan
        if name == "sim_exemplar":
            assert "NestedLoop" not in plan


def test_stream_classify_tags_by_all_frequent_queries(spark, sf):
    texts = querylog.strip(querylog.canonicalize(querylog.synth_log(spark, sf)))
    points = querylog.strip(querylog.frequent(querylog.synth_log(spark, sf), 2))
    known = points.select("txt", "len", F.col("qid").alias("pid"))
    want = Counter(r["pid"] for r in stream.classify(texts, known).collect())
    log = querylog.strip(querylog.canonicalize(stream.read_log(spark, stream.land_log(spark, sf), 2)))
    got = {r["pid"]: r["n"] for r in stream.classify_all(log, points).groupBy("pid").agg(F.count("*").alias("n")).collect()}
    assert got == want and len(want) > 10
