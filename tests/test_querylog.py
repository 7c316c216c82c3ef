from pyspark.sql import functions as F

from logbench.operators import features, querylog
from logbench.plans import sparql
from tests.oracle import connect, same


def one(spark, column, text):
    return spark.createDataFrame([(text,)], "q string").select(column(F.col("q"))).first()[0]


def test_variables_are_renamed_by_first_appearance(spark):
    assert one(spark, querylog.rename_variables, "?b ?a ?b") == "?var0 ?var1 ?var0"
    assert one(spark, querylog.rename_variables, "?v1 ?v10 ?v1") == "?var0 ?var1 ?var0"
    assert one(spark, querylog.rename_variables, '$x ?x "?notvar" <a?b>') == '?var0 ?var0 "?notvar" <a?b>'


def test_normal_form_leaves_literals_alone(spark):
    text = 'PREFIX d: <http://data.example/>\n select  ?x where { ?x d:name "select  me" }'
    assert one(spark, querylog.normalize, text) == 'SELECT ?x WHERE { ?x d:name "select  me" }'


def test_strip_keeps_literals_and_resources(spark):
    df = spark.createDataFrame([('SELECT ?var0 WHERE { <http://data.example/select/1> d:name "WHERE" }',)], "canon string")
    assert querylog.strip(df).first()["txt"] == '?var0 { <select/1> name "WHERE" }'


def test_log_matches_sql(spark, sf):
    con = connect(sf)
    log = querylog.canonicalize(querylog.synth_log(spark, sf))
    same(log.select("log_id", "canon"), con, f"select log_id, canon from ({querylog.sql_canon()})")
    same(querylog.frequent(querylog.synth_log(spark, sf), 2).select("qid", "canon", "freq"), con, querylog.sql_frequent(2))


def test_features_agree_with_the_parser(spark, sf):
    queries = querylog.frequent(querylog.synth_log(spark, sf), 1)
    for r in features.extract(queries).collect():
        assert {n: r[n] for n in features.NAMES} == sparql.features(r["canon"])


def test_masked_words_are_not_counted(spark):
    df = spark.createDataFrame([('SELECT ?x WHERE { ?x d:name "UNION . FILTER" . ?x d:a <x.y/OPTIONAL> . ?x d:n 1.5 }',)], "canon string")
    r = features.extract(df).first()
    assert (r["gp"], r["uon"], r["opt"], r["flt"]) == (3, 0, 0, 0)
