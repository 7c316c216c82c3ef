import inspect
import random

import pytest

from logbench.operators import components, features, flowcluster


def graph(spark, edges):
    return spark.createDataFrame([(min(a, b), max(a, b), float(w)) for a, b, w in edges], "a long, b long, w double")


TRIANGLES = [(1, 2, 1), (1, 3, 1), (2, 3, 1), (4, 5, 1), (4, 6, 1), (5, 6, 1), (3, 4, 1)]


def ratio(adj, x):
    border = [u for u in x if any(v not in x for v in adj[u])]
    inner = sum(w for u in border for v, w in adj[u].items() if v in x)
    outer = sum(w for u in border for v, w in adj[u].items() if v not in x)
    return inner / outer if outer > 1e-12 else float("inf")


def adjacency(edges):
    adj = {}
    for a, b, w in edges:
        adj.setdefault(a, {})[b] = w
        adj.setdefault(b, {})[a] = w
    return adj


def test_two_triangles(spark):
    for method in ("local", "iterative"):
        out = flowcluster.collapse(flowcluster.cluster(graph(spark, TRIANGLES), spark.range(1, 8).toDF("id"), method=method)).collect()
        assert sorted((tuple(r["members"]), tuple(r["seeds"])) for r in out) == [((1, 2, 3), (1, 2, 3)), ((4, 5, 6), (4, 5, 6)), ((7,), (7,))]


def test_growth_is_maximal_and_methods_agree(spark):
    rng = random.Random(11)
    edges = list({(a, b): (a, b, rng.choice([0.9, 0.92, 0.95, 1.0])) for a in range(24) for b in range(a + 1, 24) if rng.random() < (0.5 if a // 8 == b // 8 else 0.05)}.values())
    adj = adjacency(edges)
    e, nodes = graph(spark, edges), spark.range(24).toDF("id")
    local = {r["seed"]: r["members"] for r in flowcluster.cluster(e, nodes, method="local").collect()}
    other = {r["seed"]: r["members"] for r in flowcluster.cluster(e, nodes, method="iterative").collect()}
    assert local == other
    for seed, members in local.items():
        x = set(members)
        assert seed in x
        if seed in adj:
            f = ratio(adj, x)
            near = {v for u in x for v in adj[u]} - x
            assert all(ratio(adj, x | {v}) < f + 1e-9 for v in near)


def test_flow_ratio_by_hand(spark):
    e = graph(spark, TRIANGLES)
    members = spark.createDataFrame([("a", 1), ("b", 1), ("b", 2), ("c", 1), ("c", 2), ("c", 3)], "cid string, qid long")
    assert {r["cid"]: r["f"] for r in flowcluster.ratio(members, e).collect()} == {"a": 0.0, "b": 1.0, "c": 2.0}


def test_collapsed_sets_are_unique_and_seeds_complete(spark):
    c = flowcluster.collapse(flowcluster.cluster(graph(spark, TRIANGLES), spark.range(1, 8).toDF("id"))).collect()
    assert len({tuple(r["members"]) for r in c}) == len(c)
    assert sorted(s for r in c for s in r["seeds"]) == list(range(1, 8))


def test_components_of_a_path_and_a_hub(spark):
    edges = [(k, k + 1, 1) for k in range(100, 160)] + [(5, k, 1) for k in range(6, 60)]
    found = {r["id"]: r["component"] for r in components.connected(graph(spark, edges), nodes=spark.range(3).toDF("id")).collect()}
    assert found == {**{k: 100 for k in range(100, 161)}, **{k: 5 for k in range(5, 60)}, 0: 0, 1: 1, 2: 2}


def test_growth_has_no_limit_and_one_that_is_given_raises(spark):
    e, one = graph(spark, [(k, k + 1, 1) for k in range(5)]), spark.range(1).toDF("id")
    for method in ("local", "iterative"):
        assert [r["members"] for r in flowcluster.cluster(e, one, method=method).collect()] == [list(range(6))]
    assert inspect.signature(flowcluster.cluster).parameters["max_rounds"].default is None
    with pytest.raises(RuntimeError):
        flowcluster.cluster(e, one, method="iterative", max_rounds=3)


def plainly(adj, seed):
    """Growth by the definition: every ratio worked out anew at every step."""
    x = {seed}
    while near := {v for u in x for v in adj[u]} - x:
        f = ratio(adj, x)

        def rank(v):
            return round(ratio(adj, x | {v}), 11), round(sum(w for u, w in adj[v].items() if u in near), 11), -v

        best = max(near, key=rank)
        if ratio(adj, x | {best}) < f - 1e-12:
            break
        x.add(best)
    return sorted(x)


@pytest.mark.parametrize("seed", range(6))
def test_growth_matches_brute_force(spark, seed):
    rng = random.Random(seed)
    edges = [(a, b, rng.choice([0.9, 0.93, 0.95, 1.0])) for a in range(22) for b in range(a + 1, 22) if rng.random() < (0.6 if a // 6 == b // 6 else 0.08)]
    adj = adjacency(edges)
    want = {s: plainly(adj, s) for s in adj}
    e, nodes = graph(spark, edges), spark.createDataFrame([(s,) for s in adj], "id long")
    assert {r["seed"]: r["members"] for r in flowcluster.cluster(e, nodes, method="local").collect()} == want
    if seed < 2:
        assert {r["seed"]: r["members"] for r in flowcluster.cluster(e, nodes, method="iterative").collect()} == want


def test_large_components_by_nodes_or_edges_iterate(spark):
    e, nodes = graph(spark, TRIANGLES), spark.range(1, 7).toDF("id")
    local = {r["seed"]: r["members"] for r in flowcluster.cluster(e, nodes, method="local").collect()}
    assert {r["seed"]: r["members"] for r in flowcluster.cluster(e, nodes, max_rounds=0).collect()} == local
    for bound in ({"local_nodes": 5}, {"local_edges": 6}):
        assert {r["seed"]: r["members"] for r in flowcluster.cluster(e, nodes, **bound).collect()} == local
        with pytest.raises(RuntimeError):
            flowcluster.cluster(e, nodes, max_rounds=0, **bound)


def test_clusters_of_more_than_two_hundred(spark):
    clique = [(a, b, 1) for a in range(215) for b in range(a + 1, 215)]
    adj = adjacency(clique)
    one = spark.createDataFrame([(3,)], "id long")
    assert flowcluster.grow(adj, 3) == list(range(215))
    assert [len(r["members"]) for r in flowcluster.cluster(graph(spark, clique), one, method="local").collect()] == [215]


def by_hand(spark, rows):
    """Queries (qid, freq, features named) and members (cid, qid)."""
    names = features.NAMES
    q = spark.createDataFrame([(i, f"q{i}", f, *(int(n in has) * (2 if n == "gp" else 1) for n in names)) for i, f, has, _ in rows], "qid long, canon string, freq long, " + ", ".join(f"{n} int" for n in names))
    return spark.createDataFrame([(c, i) for i, _, _, cs in rows for c in cs], "cid string, qid long"), q


def test_features_may_share_a_cluster_and_none_is_lost(spark):
    members, q = by_hand(spark, [(1, 50, ("gp", "opt"), "a"), (2, 40, ("gp", "uon"), "a"), (3, 5, ("gp", "lng"), "b"), (4, 30, ("gp",), "ab")])
    first = {r["feature"]: (r["cid"], r["qid"]) for r in features.first_prototypes(members, q).collect()}
    assert first == {"gp": ("a", 1), "opt": ("a", 1), "uon": ("a", 2), "lng": ("b", 3)}
    out = features.prototypes(members, q, 3).orderBy("pos").collect()
    assert [(r["reason"], r["qid"]) for r in out] == [("gp+opt", 1), ("uon", 2), ("lng", 3)]
    assert [r["qid"] for r in features.prototypes(members, q, 25).orderBy("pos").collect()] == [1, 2, 3, 4]


def test_high_ranked_cluster_of_many_queries_hides_no_feature(spark):
    rows = [(k, 1000 - k, ("gp", "flt", "uon") if k < 60 else ("gp", "flt", "lng"), "a" if k < 60 else "b") for k in range(61)]
    members, q = by_hand(spark, rows)
    reasons = {x for r in features.prototypes(members, q, 25).collect() for x in r["reason"].split("+")}
    assert {"gp", "flt", "uon", "lng"} <= reasons


def test_prototypes_of_soft_clusters_by_plain_python(spark):
    rng = random.Random(4)
    edges = [(a, b, 0.9 + rng.random() / 10) for a in range(40) for b in range(a + 1, 40) if rng.random() < (0.6 if a // 8 == b // 8 else 0.04)]
    rows = [(k, rng.randint(10, 40), [n for n in features.NAMES if rng.random() < 0.25], "") for k in range(40)]
    _, q = by_hand(spark, [(*r[:3], "a") for r in rows])
    soft = flowcluster.collapse(flowcluster.cluster(graph(spark, edges), spark.range(40).toDF("id")))
    kept = [(r["cid"], r["members"]) for r in flowcluster.keep(soft).collect()]
    freq, has = {r[0]: r[1] for r in rows}, {r[0]: r[2] for r in rows}
    ranked = sorted(kept, key=lambda c: (-sum(freq[i] for i in c[1]), c[0]))
    want = {}
    for n in features.NAMES:
        for cid, ms in ranked:
            if some := [i for i in ms if n in has[i]]:
                want[n] = (cid, min(some, key=lambda i: (-freq[i], f"q{i}")))
                break
    members = spark.createDataFrame([(c, i) for c, ms in kept for i in ms], "cid string, qid long")
    assert {r["feature"]: (r["cid"], r["qid"]) for r in features.first_prototypes(members, q).collect()} == want
    ranks = {r["cid"]: r["rank"] for r in features.rank_clusters(members, q).collect()}
    assert [ranks[c] for c, _ in ranked] == list(range(1, len(ranked) + 1))
