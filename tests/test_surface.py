from pyspark.sql import functions as F

from logbench.functions import surface
from logbench.operators import querylog, templates
from logbench.sources import tables
from tests.oracle import connect, same


def test_functions_in_sql(spark):
    surface.register(spark)
    row = spark.sql("SELECT gb_features('SELECT DISTINCT ?x WHERE { ?x d:p ?y . OPTIONAL { ?x d:q ?z } }') AS f").first()["f"]
    assert (row["gp"], row["opt"], row["dst"]) == (2, 1, 1)
    assert spark.sql("SELECT gb_features('no query') AS f").first()["f"]["gp"] is None
    assert [r["gram"] for r in spark.sql("SELECT gram FROM gb_ngrams('abcd', 3) ORDER BY pos").collect()] == ["abc", "bcd"]
    assert [r["p"] for r in spark.sql("SELECT p FROM gb_patterns('SELECT ?x WHERE { ?x a <c> ; d:p 1 }') ORDER BY pos").collect()] == ["type", "p"]
    row = spark.sql("""SELECT gb_canon('select  ?a ?b where { ?b d:name "select  me" . ?a d:p ?b }') AS c""").first()["c"]
    assert row == 'SELECT ?var0 ?var1 WHERE { ?var1 d:name "select  me" . ?var0 d:p ?var1 }'
    assert spark.sql(f"SELECT gb_strip('{row}') AS s").first()["s"] == '?var0 ?var1 { ?var1 name "select me" . ?var0 p ?var1 }'
    assert abs(spark.sql("SELECT gb_qmph(x) AS m FROM VALUES (1.0D), (500.0D), (null) AS t(x)").first()["m"] - 3 / 25 * 3600 / 361) < 1e-9
    assert abs(spark.sql("SELECT gb_geomean(x) AS g FROM VALUES (1.0D), (4.0D) AS t(x)").first()["g"] - 2) < 1e-12


def test_as_of(spark):
    left = spark.createDataFrame([("a", 5), ("a", 1), ("b", 9)], "k string, t int")
    right = spark.createDataFrame([("a", 1, 10), ("a", 4, 20), ("b", 10, 30)], "k string, t int, v int")
    assert sorted(map(tuple, surface.as_of(left, right, "k", "t", "v").collect()), key=str) == [("a", 1, 10), ("a", 5, 20), ("b", 9, None)]


def test_log_slice_reaches_the_scan(spark, sf):
    log = querylog.between(querylog.synth_log(spark, sf), "2024-01-05", "2024-01-12")
    assert "PushedFilters: [IsNotNull(ts), GreaterThanOrEqual(ts" in log._jdf.queryExecution().executedPlan().toString()
    same(log.select("log_id"), connect(sf), "select event_id as log_id from events where ts >= '2024-01-05' and ts < '2024-01-12'")


def test_log_readers(spark, tmp_path):
    log = spark.createDataFrame([(1, None, 2, "SELECT ?x WHERE { ?x ?y ?z }")], "log_id long, ts timestamp, client long, query string")
    log.write.json(str(tmp_path / "j"))
    log.write.option("header", True).csv(str(tmp_path / "c"))
    log.select("query").write.text(str(tmp_path / "t"))
    for form, name in (("json", "j"), ("csv", "c"), ("text", "t")):
        assert querylog.read_log(spark, str(tmp_path / name), form).first()["query"] == "SELECT ?x WHERE { ?x ?y ?z }"


def test_proposed_slots(spark):
    queries = spark.createDataFrame([(k, f"SELECT ?var0 WHERE {{ <order/{k}> d:total ?var0 }}") for k in range(3)], "qid long, canon string")
    members = queries.select(F.lit("c").alias("cid"), "qid")
    assert [(r["variants"], r["example"]) for r in templates.propose(members, queries).collect()] == [(3, "<order/0>")]
    assert templates.make("SELECT ?x WHERE { <order/7> d:p ?x }", {"v": "order/7"}) == "SELECT ?x WHERE { <{{v}}> d:p ?x }"
    assert tables.NAMES
