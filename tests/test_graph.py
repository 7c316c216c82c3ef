import os

from pyspark.sql import functions as F

from logbench.operators import graph, scale
from logbench.sources import triples as T
from tests.oracle import connect, same

NAMES = ("customer", "nation", "region", "events")


def tiny(spark, rows):
    return spark.createDataFrame([(s, p, o, k, None, None, None, None) for s, p, o, k in rows], "s string, p string, o string, o_kind string, o_dtype string, o_lang string, o_num double, o_ts timestamp_ntz")


def test_triples_match_sql_and_are_a_set(spark, sf):
    t = T.build(spark, sf, NAMES)
    same(t.select("s", "p", "o", "o_kind", "o_num"), connect(sf), f"select s, p, o, o_kind, o_num from ({T.oracle(NAMES)})")
    assert t.count() == t.distinct().count()


def test_averages_by_hand(spark):
    t = tiny(spark, [("a", "p", "x", "iri"), ("b", "p", "x", "iri"), ("c", "p", "y", "iri"), ("c", "q", "1", "lit")])
    r = graph.stats(t).first()
    assert (r["indegree"], r["outdegree"], r["indegree_links"], r["outdegree_links"], r["nodes"], r["triples"]) == (round(4 / 3, 6), round(4 / 3, 6), 1.5, 1.0, 5, 4)
    assert graph.degrees(t).agg(F.sum("degree")).first()[0] == graph.degrees(t, "in").agg(F.sum("degree")).first()[0] == 4


def test_published_averages_follow_from_distinct_ends():
    """Averages over nodes with an edge in that direction: edges over averages give the same order of distinct ends."""
    assert round(153_737_776 / 5.45 / 1e6, 1) == 28.2 and round(153_737_776 / 30.52 / 1e6, 2) == 5.04
    dev = [abs(a / b - 1) for a, b in ((6.54, 5.45), (45.53, 30.52), (3.98, 3.09), (23.05, 15.57))]
    assert round(sum(dev) / 4, 3) == 0.365


def test_description_follows_blank_chains_and_cycles(spark):
    t = tiny(spark, [("a", "p", "_:1", "bnode"), ("_:1", "p", "_:2", "bnode"), ("_:2", "p", "_:1", "bnode"), ("_:2", "q", "v", "lit"), ("b", "p", "z", "iri")])
    found = graph.describe(t, spark.createDataFrame([("a",)], "resource string")).collect()
    assert sorted((r["level"], r["s"], r["o"]) for r in found) == [(0, "a", "_:1"), (1, "_:1", "_:2"), (2, "_:2", "_:1"), (2, "_:2", "v")]


def test_copies_multiply_and_keep_shape(spark, sf):
    t = T.build(spark, sf, ("customer", "nation", "region"))
    twice = scale.replicate(t, 2, "all")
    assert twice.count() == 2 * t.count()
    a, b = graph.stats(t).first(), graph.stats(twice).first()
    assert (a["outdegree"], a["nodes"] * 2) == (b["outdegree"], b["nodes"])
    half = scale.replicate(t, 1.5)
    assert half.count() >= t.count() * 1.45


def test_seeded_sample_has_its_size_and_is_a_subset(spark, sf):
    t = T.build(spark, sf, NAMES)
    keys = ["s", "p", "o", "o_kind"]
    for trim in ("triple", "resource"):
        got, report = scale.sample_seeded(t, 20, trim=trim)
        want = t.count() * 20 // 100
        assert got.count() == want if trim == "triple" else want - 50 <= got.count() <= want
        assert got.join(t, keys, "left_anti").count() == 0
        assert report[-1]["total"] == got.count()


def test_walk_that_drains_stops_or_samples_again(spark):
    rows = [(f"r{k}", "type", f"class/{'A' if k < 2 else 'B'}", "iri") for k in range(40)] + [("r0", "p", "r1", "iri")]
    t = tiny(spark, rows)
    stop, report = scale.sample_seeded(t, 10, target=30, on_exhausted="stop")
    assert stop.count() < 30 and report[-1]["exhausted"]
    again, _ = scale.sample_seeded(t, 10, target=30)
    assert again.count() == 30


def test_hash_sample_is_stable(spark, sf):
    t = T.build(spark, sf, NAMES)
    a, b = scale.sample_edges(t, 10), scale.sample_edges(t.repartition(7), 10)
    assert sorted(map(tuple, a.select("s", "p", "o").collect())) == sorted(map(tuple, b.select("s", "p", "o").collect()))


def test_ntriples_round_trip(spark, tmp_path):
    t = tiny(spark, [("a/1", "p", "b/2", "iri"), ("a/1", "q", "_:x", "bnode")]).unionByName(
        spark.createDataFrame([("a/1", "t", 'say "hi"\\\nnow', "lit", None, "en", None, None), ("a/1", "n", "1.50", "lit", "decimal", None, 1.5, None)], "s string, p string, o string, o_kind string, o_dtype string, o_lang string, o_num double, o_ts timestamp_ntz")
    )
    T.write_ntriples(t, str(tmp_path / "nt"))
    back = T.read_ntriples(spark, str(tmp_path / "nt"))
    key = lambda df: sorted(map(str, df.select("s", "p", "o", "o_kind", "o_dtype", "o_lang", "o_num").collect()))
    assert key(back) == key(t)


def test_deep_chains_end_and_a_limit_raises(spark):
    import pytest

    rows = [("a", "p", "_:0", "bnode")] + [(f"_:{k}", "p", f"_:{k + 1}", "bnode") for k in range(40)]
    one = spark.createDataFrame([("a",)], "resource string")
    assert graph.describe(tiny(spark, rows), one).count() == 41
    with pytest.raises(RuntimeError):
        graph.describe(tiny(spark, rows), one, max_depth=5)


def test_statements_about_edges_belong_to_a_description(spark):
    about = [("_:r", "subject", "a", "iri"), ("_:r", "predicate", "p", "iri"), ("_:r", "object", "b", "iri"), ("_:r", "source", "x", "iri")]
    t = tiny(spark, [("a", "p", "b", "iri"), ("a", "p", "c", "iri"), *about])
    one = spark.createDataFrame([("a",)], "resource string")
    assert graph.describe(t, one).count() == 2
    assert {r["s"] for r in graph.describe(t, one, reify=True).collect()} == {"a", "_:r"} and graph.describe(t, one, reify=True).count() == 6


def test_exact_samples_rank_one_slice(spark, sf):
    t = T.build(spark, sf, NAMES)
    some = scale.sample_edges(t, 10, mode="exact")
    order = lambda df: [tuple(r) for r in df.orderBy(scale.bucket(F.col("s"), F.col("p"), F.col("o")), "s", "p", "o").select("s", "p", "o").collect()]
    assert order(some) == order(t)[: t.count() // 10]


def test_walk_with_a_level_limit_raises(spark, sf):
    import pytest

    with pytest.raises(RuntimeError):
        scale.sample_seeded(T.build(spark, sf, NAMES), 90, max_levels=1)


def test_classes_don_t_make_the_graph_twice(spark, sf):
    plan = T.build(spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert sum("FileScan" in line and "l_extendedprice" in line for line in plan.splitlines()) == 1
    assert T.build(spark, sf, NAMES, spread=True).exceptAll(T.build(spark, sf, NAMES)).count() == 0


def test_terms_of_several_kinds_count_once_for_each(spark):
    long = "x" * (graph.LONG + 1)
    t = tiny(spark, [("a", "p", "a", "lit"), ("a", "p", "a", "iri"), ("_:1", "p", "a", "bnode"), ("_:1", "q", long, "lit"), ("b", "q", long, "lit"), ("b", "q", long + "y", "lit"), (long, "q", long, "iri")])
    r = graph.stats(t).first()
    assert (r["nodes"], r["triples"]) == (3, 7)
    assert (r["indegree"], r["outdegree"], r["indegree_links"], r["outdegree_links"]) == (round(7 / 6, 6), round(7 / 4, 6), 1.5, 1.0)


def test_walk_reads_edges_by_subject(spark, sf):
    t = T.build(spark, sf, NAMES)
    got, report = scale.sample_seeded(t, 20)
    again, same_report = scale.sample_seeded(t, 20, stored=True)
    assert report == same_report and got.exceptAll(again).count() == again.exceptAll(got).count() == 0
    assert report[-1]["total"] == got.count() and "LeftSemi" in got._jdf.queryExecution().optimizedPlan().toString()


def test_a_walk_leaves_only_what_its_sample_reads(spark, sf, monkeypatch):
    """Files that the walk alone reads are gone when it ends; the sample can still be read."""
    from logbench.session import settle

    made = []
    monkeypatch.setattr(scale, "settle", lambda df, *packed: made.append(settle(df, *packed)) or made[-1])
    t = settle(T.build(spark, sf, ("customer", "nation", "region")), "zstd")
    out, report = scale.sample_seeded(t, 30, stored=True)
    names = [f for df in made for f in df.inputFiles()]
    there = [f for f in names if os.path.exists(f.removeprefix("file://"))]
    assert len(there) < len(names) / 2 and out.count() == report[-1]["total"] == t.count() * 30 // 100
