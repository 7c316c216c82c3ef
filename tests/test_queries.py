import pytest
from pyspark.sql import functions as F

from logbench import harness, measures, registry, workload
from logbench.operators import templates
from logbench.plans import layouts, lower, sparql
from logbench.sources import triples as T
from tests.oracle import connect, same


def test_sample_query_features():
    assert sparql.features(workload.ALL["w09"].filled()) == {"gp": 9, "uon": 2, "opt": 2, "dst": 0, "flt": 0, "lng": 0, "reg": 0, "str": 0}


def test_parser_forms():
    q = sparql.parse('PREFIX e: <http://data.example/x/> SELECT DISTINCT ?a WHERE { ?a a e:B ; d:p "q\\"r"@en , 5 . # note\n FILTER (?a = <y> || !BOUND(?b)) } ORDER BY DESC(?a) LIMIT 3 OFFSET 1')
    assert [p.o.value for p in sparql.patterns(q)] == ["x/B", 'q"r', "5"]
    assert (q.distinct, q.limit, q.offset, q.order_by) == (True, 3, 1, [("a", True)])
    with pytest.raises(sparql.QueryError):
        sparql.parse("SELECT ?x WHERE { ?x ")


@pytest.fixture(scope="module")
def graph(spark):
    rows = [
        ("a", "p", "1", "lit", 1.0), ("b", "p", "x", "lit", None), ("c", "p", "3", "lit", 3.0), ("a", "q", "b", "iri", None), ("c", "q", "d", "iri", None), ("b", "r", "5", "lit", 5.0),
    ]
    return layouts.Layout("plain", spark.createDataFrame([(s, p, o, k, None, None, n, None) for s, p, o, k, n in rows], "s string, p string, o string, o_kind string, o_dtype string, o_lang string, o_num double, o_ts timestamp_ntz"))


def answers(text, graph):
    return sorted(tuple(map(str, r)) for r in lower.run(text, graph).collect())


def test_filter_error_is_no_match_and_or_saves(graph):
    assert answers("SELECT ?s WHERE { ?s d:p ?v . FILTER (?v > 0) }", graph) == [("a",), ("c",)]
    assert answers("SELECT ?s WHERE { ?s d:p ?v . FILTER (?v > 2 || ?s = <b>) }", graph) == [("b",), ("c",)]


def test_optional_filter_goes_with_the_join(graph):
    assert answers("SELECT ?s ?t WHERE { ?s d:q ?t . OPTIONAL { ?t d:r ?n . FILTER (?n > 9) } }", graph) == [("a", "b"), ("c", "d")]
    assert answers("SELECT ?s ?n WHERE { ?s d:q ?t . OPTIONAL { ?t d:r ?n } }", graph) == [("a", "5"), ("c", "None")]


def test_unbound_sides_are_compatible(graph):
    text = "SELECT ?s ?n WHERE { ?s d:q ?t . OPTIONAL { ?t d:r ?n } { <b> d:r ?n } }"
    assert answers(text, graph) == [("a", "5"), ("c", "5")]


def test_union_order_and_modifiers(graph):
    assert answers("SELECT ?s WHERE { { ?s d:q ?t } UNION { ?s d:r ?t } } ORDER BY ?s LIMIT 2", graph) == [("a",), ("b",)]
    assert answers("SELECT (COUNT(*) AS ?n) WHERE { ?s d:p ?v }", graph) == [("3.0",)]


@pytest.mark.parametrize("wid", list(workload.ALL))
def test_workload_matches_sql(spark, sf, wid):
    same(workload.query(spark, sf, wid), connect(sf), registry.oracle_sql()[wid])


@pytest.mark.parametrize("profile", ["plain", "permuted", "stats", "encoded"])
def test_stored_layouts_match_sql(spark, sf, tmp_path, profile):
    made, con = layouts.materialize(T.build(spark, sf), profile, str(tmp_path / profile)), connect(sf)
    for wid in workload.ALL:
        same(workload.query(spark, sf, wid, layout=made), con, registry.oracle_sql()[wid])
    with pytest.raises(ValueError):
        layouts.materialize(T.build(spark, sf), "wide", str(tmp_path / "wide"))


def never(*args, **more):
    raise AssertionError("the whole graph is written")


def test_stats_and_permuted_store_what_a_query_asks_for(spark, sf, monkeypatch):
    monkeypatch.setattr(layouts, "materialize", never)
    for wid in ("w01", "w02", "w04", "w06", "w10", "w15", "w16", "w21"):
        for profile in ("stats", "permuted"):
            same(registry.queries()[f"{wid}_{profile}"](spark, sf), connect(sf), registry.oracle_sql()[wid])
    made = registry.layout_for(spark, sf, "permuted", "w21").made
    assert {n.split("/")[1] for n in made} <= {"region", "nation", "customer", "supplier", "part", "orders", "lineitem", "documents", "labels", "pages"}


def test_encoded_stores_what_a_query_asks_for(spark, sf, monkeypatch):
    written, make = [], layouts.materialize
    monkeypatch.setattr(layouts, "materialize", lambda graph, *args, **more: written.append({r["p"] for r in graph.select("p").distinct().collect()}) or make(graph, *args, **more))
    same(registry.queries()["w10_encoded"](spark, sf), connect(sf), registry.oracle_sql()["w10"])
    assert written == [{"source", "chars", "toxic"}]


def test_few_solutions_are_looked_up(spark, sf, monkeypatch):
    """Edges of known terms are what the filtered graph has, and a join of few solutions with all edges moves none of the rest."""
    t = T.build(spark, sf).cache()
    for p, c, known in ((None, "s", ["order/7", "line/x"]), ("customer", "o", ["customer/7", "customer/8"]), ("type", "s", ["part/7", "user/7", "order/07"]), (None, "o", ["nation/3", "class/Party"]), ("text", "s", []), ("source", "o", ["source/src3", "x"])):
        want = t.filter(F.col(c).isin(known) & (F.col("p") == p if p else F.lit(True)))
        got = T.matching(spark, sf, p=p, **{f"{c}_any": known})
        assert sorted(map(str, got.select("s", "p", "o", "o_kind").collect())) == sorted(map(str, want.select("s", "p", "o", "o_kind").collect())), (p, known)
    t.unpersist()
    assert " IN (" in workload.query(spark, sf, "w04")._jdf.queryExecution().analyzed().toString()
    monkeypatch.setattr(lower, "LOOKUPS", 0)
    same(workload.query(spark, sf, "w04"), connect(sf), registry.oracle_sql()["w04"])


def test_orders_of_patterns_agree(spark, sf):
    made = layouts.open_tables(spark, sf, "stats")
    for wid in ("w06", "w16", "w22"):
        results = [sorted(map(str, workload.query(spark, sf, wid, layout=made, order=o).collect())) for o in lower.ORDERS]
        assert results[0] == results[1] == results[2] and (results[0] or wid == "w22")
    with pytest.raises(ValueError):
        lower.Lowering(made, "best")


def test_terms_reach_the_scans(spark, sf):
    """Bound resources are conditions on key columns, and only tables that may match are read."""
    for wid, wanted in (("w01", "EqualTo(l_orderkey,7)"), ("w05", "EqualTo(o_orderkey,7)"), ("w16", "EqualTo(l_orderkey,7)"), ("w04", "EqualTo(l_partkey,7)"), ("w10", "EqualTo(source,src3)"), ("w14", "EqualTo(o_custkey,7)")):
        for profile in ("plain", "wide"):
            plan = workload.query(spark, sf, wid, profile)._jdf.queryExecution().executedPlan().toString()
            assert wanted in plan, (wid, profile)
    plan = workload.query(spark, sf, "w05")._jdf.queryExecution().executedPlan().toString()
    assert plan.count("FileScan") == 1 and "lineitem" not in plan


def test_matching_equals_the_filtered_graph(spark, sf):
    t = T.build(spark, sf).cache()
    picks = [("order/7", None, None), ("order/07", None, None), ("doc/3", "quality", None), (None, "customer", "customer/7"), (None, "type", "class/Brand/Brand3"), (None, "type", "class/User"), (None, None, "nation/3"), (None, "name", "NATION_3"), (None, "href", None), ("class/Customer", None, None), (None, "subClassOf", "class/Party"), (None, None, "class/Party"), ("user/7", None, None), (None, "k", "7"), ("_:e7", None, None), ("order/99999999999999999999", None, None), ("nowhere", None, None), (None, "type", None)]
    for s, p, o in picks:
        want = t
        for c, v in (("s", s), ("p", p), ("o", o)):
            want = want.filter(F.col(c) == v) if v is not None else want
        names = ["s", "p", "o", "o_kind", "o_num"]
        key = lambda df: sorted(map(str, df.select(*names).collect()))
        assert key(T.matching(spark, sf, s, p, o)) == key(want), (s, p, o)
    t.unpersist()


def test_inference_in_stored_layouts(spark, sf, tmp_path):
    want = sorted(r["x"] for r in registry.queries()["op_infer_bound"](spark, sf).collect())
    made = layouts.materialize(T.build(spark, sf, ("customer", "supplier", "nation")), "encoded", str(tmp_path / "e"))
    assert sorted(r["x"] for r in lower.run("SELECT ?x WHERE { ?x a c:Party }", made, infer=True).collect()) == want
    assert lower.run("SELECT ?x WHERE { ?x a c:Customer }", made, infer=True).count() == 150


def test_instances_return_rows_and_pools_are_disjoint(spark, sf):
    lazy = layouts.Lazy(spark, sf)
    for wid in ("w02", "w08", "w13", "w19", "w23"):
        pool = templates.auxiliary(workload.ALL[wid].text, lazy)
        assert all(templates.verify_nonempty(workload.ALL[wid].text, pool, lazy, 2))
        warm, hot = templates.split_pool(pool)
        assert warm.intersect(hot).count() == 0


def test_pools_join_no_more_than_their_slots_ask_for(spark, sf, monkeypatch):
    made = {wid: templates.auxiliary(workload.ALL[wid].text, workload.Wide(spark, sf), None) for wid in ("w01", "w03", "w04", "w06", "w09", "w17", "w20", "w22", "w23")}
    found = {wid: {tuple(r) for r in df.collect()} for wid, df in made.items()}
    plans = {wid: df._jdf.queryExecution().optimizedPlan().toString() for wid, df in made.items()}
    assert "LeftSemi" in plans["w01"] and "Inner" not in plans["w01"] and "max_by" in plans["w17"]
    assert "Join" not in plans["w03"] and "Join" not in plans["w04"]
    monkeypatch.setattr(templates, "_asked", lambda *a: None)
    for wid, got in found.items():
        assert got == {tuple(r) for r in templates.auxiliary(workload.ALL[wid].text, layouts.Lazy(spark, sf), None).collect()} and got, wid


@pytest.mark.parametrize("op", ["<", "<=", ">", ">="])
def test_pools_under_an_inequality_keep_a_witness(spark, monkeypatch, op):
    """Numbers meet numbers and texts meet texts; a key's foremost row of either kind is enough."""
    rows = [("g1", "has", "5", 5.0), ("g1", "has", "30", 30.0), ("g1", "has", "m", None), ("g2", "has", "30", 30.0), ("g3", "has", "b", None), ("g3", "has", "x", None), ("g4", "has", "nan", float("nan"))]
    rows += [(f"x/{g}{k}", p, o, n) for g in ("g1", "g2", "g3", "g4", "g5") for k, (v, n) in enumerate((("5", 5.0), ("30", 30.0), ("7", 7.0), ("m", None), ("z", None), ("nan", float("nan")))) for p, o, n in (("in", g, None), ("is", v, n))]
    edges = spark.createDataFrame([(s, p, o, "lit", None, None, n, None) for s, p, o, n in rows], "s string, p string, o string, o_kind string, o_dtype string, o_lang string, o_num double, o_ts timestamp_ntz")
    layout = layouts.Layout("plain", edges)
    text = "SELECT ?n WHERE { <x/{{v}}> d:in ?n . <x/{{v}}> d:is ?mine . ?n d:has ?most . FILTER (?most OP ?mine) }".replace("OP", op)
    got = templates.auxiliary(text, layout, None)
    assert ("max_by" if ">" in op else "min_by") in got._jdf.queryExecution().optimizedPlan().toString()
    found = {r["v"] for r in got.collect()}
    monkeypatch.setattr(templates, "_asked", lambda *a: None)
    assert found == {r["v"] for r in templates.auxiliary(text, layout, None).collect()} and found


def test_cap_and_mixes(spark, sf):
    took, capped = harness.run_one(spark, lambda: spark.range(0, 10**13, 1, 4).selectExpr("sum(hash(id))"), 1.5)
    assert (took, capped) == (1.5, True)
    graph = T.build(spark, sf, ("customer", "nation", "region", "orders"))
    found = harness.measure(spark, graph, ("plain", "wide"), (100,), ["w06", "w14"], None, None, 1, 2, order="hashed", sf_dir=sf)
    runs = found.frame(spark)
    # w06 asks for lines, which this graph has not: no value, no run, and the shortfall is told.
    assert {(r["store"], r["phase"], r["count"]) for r in runs.groupBy("store", "phase").count().collect()} == {(s, p, n) for s in ("plain", "wide") for p, n in (("warm", 1), ("hot", 2))}
    assert {(n, w + h) for _, n, w, h in found.pools if n == "w06"} == {("w06", 0)} and [s[0] for s in found.stores] == ["plain", "wide"]
    with pytest.raises(ValueError):
        harness.load(graph, "wide", 50, sf_dir=sf)


def test_stores_run_in_turns(spark, sf):
    graph = T.build(spark, sf, ("customer", "nation", "region", "orders"))
    stores = [harness.load(graph, p, 100, graph, sf) for p in ("plain", "wide")]
    values = harness.pools(stores[0].layout, ["w14"])
    found = harness.in_turns(spark, stores, values, 2).rows
    assert [(r[0], r[3], r[4]) for r in found] == [("plain", 0, "warm"), ("wide", 0, "warm"), ("plain", 0, "hot"), ("wide", 0, "hot"), ("plain", 1, "hot"), ("wide", 1, "hot")]
    assert len(harness.in_turns(spark, stores, values, 9, seconds=0).rows) == 4


def test_measures_of_a_real_run_match_sql(spark, sf, tmp_path):
    runs = harness.benchmark(spark, T.build(spark, sf, ("customer", "nation", "region", "orders")), ("plain", "permuted"), (100, 200), ["w02", "w07", "w14", "w17"], None, None, 1, 1)
    runs.coalesce(1).write.parquet(str(tmp_path / "runs"))
    con, hot = connect(sf), spark.read.parquet(str(tmp_path / "runs")).filter("phase = 'hot'")
    for name, f in measures.FUNCTIONS.items():
        sql = measures.sql()[name].replace(measures.SQL_RUNS, f"SELECT store, scale, query, mix, runtime_s FROM '{tmp_path}/runs/*.parquet' WHERE phase = 'hot'")
        same(f(hot), con, sql)


def test_values_of_phases_are_disjoint_and_none_stands_in(spark, sf):
    values = harness.pools(layouts.Lazy(spark, sf), ["w08", "w02", "w19"])
    for v in values.values():
        assert not {tuple(x.items()) for x in v["warm"]} & {tuple(x.items()) for x in v["hot"]} and v["hot"]
    assert harness.shortfall(values) and {n for n, _, _ in harness.shortfall(values)} >= {"w19"}
    assert harness.shuffled(["a", "b", "c", "d"], 1) != harness.shuffled(["a", "b", "c", "d"], 3) or harness.shuffled(["a", "b", "c", "d"], 2) != harness.shuffled(["a", "b", "c", "d"], 4)


def test_measures_by_hand(spark):
    runs = spark.createDataFrame([("a", 10, q, 0, float(t)) for q, t in ((1, 1), (2, 4), (3, 500))] + [("b", 10, q, 0, float(t)) for q, t in ((1, 2), (2, 8), (3, 90))] + [("a", 50, 1, 0, 10.0)], "store string, scale int, query int, mix long, runtime_s double")
    qmph = {(r["store"], r["scale"]): r["qmph"] for r in measures.qmph(runs).collect()}
    assert qmph[("a", 10)] == round(3 / 25 * 3600 / 185, 6) and qmph[("b", 10)] == round(3 / 25 * 3600 / 100, 6)
    geo = {(r["store"], r["scale"]): r["geomean_qps"] for r in measures.geometric_mean(runs).collect()}
    assert geo[("a", 10)] == round((1 * 0.25 / 180) ** (1 / 3), 6)
    assert {r["query"]: r["ratio"] for r in measures.fastest_to_slowest(runs).filter("scale = 10 and query is not null").collect()} == {1: 2.0, 2: 2.0, 3: 2.0}
    assert measures.degradation(runs).first()["factor"] == round(qmph[("a", 10)] / qmph[("a", 50)], 4)
    assert {(r["store"], r["query"]): r["kind"] for r in measures.timeouts(runs).collect()}[("a", 3)] == "always"


def test_every_measure_matches_sql(spark, sf):
    con, sql = connect(sf), measures.sql()
    runs = measures.synth_runs(spark, sf)
    for name, f in measures.FUNCTIONS.items():
        same(f(runs), con, sql[name])
