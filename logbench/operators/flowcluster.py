"""Soft clustering by flow ratios: every node grows a cluster of its own; equal clusters collapse.

For a node set X, its border are the members with an edge to the outside. F(X) is the weight from the border to X over the
weight from the border to the outside, counted over ordered pairs; infinite when nothing leaves. A cluster grows from its
seed by the neighbour that gives the largest F as long as F doesn't fall: of equal ones first the neighbour with the larger weight to
the rest of the neighbourhood, then the smaller id.
"""

from __future__ import annotations

from collections import defaultdict
from itertools import count

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from logbench.operators.components import connected
from logbench.session import release, settle, ship

MIN_SIZE = 5
#: Values closer than this count as equal.
EPS = 1e-12
#: Nodes and edges of a component up to which one task holds it; larger ones take the iterative way.
LOCAL_NODES, LOCAL_EDGES = 50_000, 2_000_000


def both_ways(edges: DataFrame) -> DataFrame:
    """u, v, w in both directions."""
    return edges.select(F.col("a").alias("u"), F.col("b").alias("v"), "w").unionByName(edges.select(F.col("b").alias("u"), F.col("a").alias("v"), "w"))


def flow(members: DataFrame, edges: DataFrame) -> DataFrame:
    """For clusters (cid, qid): cid, inner and outer, the weights from the border to the cluster and to the outside.

    One pass: each member's weight to inside and to outside; members with weight outside are the border.
    """
    sides = both_ways(edges).join(members.select("cid", F.col("qid").alias("u")), "u")
    inside = members.select(F.col("cid").alias("c"), F.col("qid").alias("m"))
    marked = sides.join(inside, (F.col("cid") == F.col("c")) & (F.col("v") == F.col("m")), "left")
    each = marked.groupBy("cid", "u").agg(F.sum(F.when(F.col("m").isNotNull(), F.col("w")).otherwise(0.0)).alias("i"), F.sum(F.when(F.col("m").isNull(), F.col("w")).otherwise(0.0)).alias("o"))
    sums = each.groupBy("cid").agg(F.sum(F.when(F.col("o") > 0, F.col("i")).otherwise(0.0)).alias("inner"), F.sum("o").alias("outer"))
    return members.select("cid").distinct().join(sums, "cid", "left").select("cid", F.coalesce("inner", F.lit(0.0)).alias("inner"), F.coalesce("outer", F.lit(0.0)).alias("outer"))


def ratio(members: DataFrame, edges: DataFrame) -> DataFrame:
    """cid and f, null where nothing leaves (infinite)."""
    return flow(members, edges).select("cid", F.round(F.col("inner") / F.when(F.col("outer") > 0, F.col("outer")), 9).alias("f"))


def grow(graph: dict[int, dict[int, float]], seed: int) -> list[int]:
    """The cluster of a seed, by incremental sums: each member's weight inside and outside is kept, not worked out anew."""
    members = {seed}
    inside = {seed: 0.0}
    outside = {seed: sum(graph[seed].values())}

    def value(inner: float, outer: float) -> float:
        return inner / outer if outer > EPS else float("inf")

    inner, outer = 0.0, outside[seed]
    best = value(inner, outer)
    while True:
        around: dict[int, float] = defaultdict(float)
        for m in members:
            if outside[m] > EPS:
                for n, w in graph[m].items():
                    if n not in members:
                        around[n] += w
        if not around:
            return sorted(members)
        top = None
        for n, to_members in around.items():
            i, o = inner, outer
            for m, w in graph[n].items():
                if m in members:
                    was = outside[m]
                    if was - w > EPS:
                        i += w
                        o -= w
                    else:
                        # m leaves the border, and its whole inside weight leaves the sum.
                        i -= inside[m]
                        o -= was
            own = sum(graph[n].values()) - to_members
            if own > EPS:
                i += to_members
                o += own
            f = value(i, o)
            rest = sum(w for m, w in graph[n].items() if m in around)
            key = (f, rest, -n)
            if top is None or f > top[0][0] + EPS or abs(f - top[0][0]) <= EPS and (rest > top[0][1] + EPS or abs(rest - top[0][1]) <= EPS and -n > top[0][2]) or f == top[0][0] == float("inf") and key > top[0]:
                top = (key, n, i, o)
        (f, _, _), n, i, o = top
        if f < best - EPS:
            return sorted(members)
        for m, w in graph[n].items():
            if m in members:
                inside[m] += w
                outside[m] -= w
        inside[n] = around[n]
        outside[n] = sum(graph[n].values()) - around[n]
        members.add(n)
        inner = sum(inside[m] for m in members if outside[m] > EPS)
        outer = sum(outside[m] for m in members if outside[m] > EPS)
        best = value(inner, outer)


def _grow_all(rows: pd.DataFrame) -> pd.DataFrame:
    graph: dict[int, dict[int, float]] = defaultdict(dict)
    for u, v, w in zip(rows["u"], rows["v"], rows["w"], strict=True):
        graph[u][v] = w
    seeds = rows.loc[rows["seeded"], "u"].unique()
    return pd.DataFrame({"seed": seeds, "members": [grow(graph, s) for s in seeds]})


def cluster(edges: DataFrame, nodes: DataFrame, seeds: DataFrame | None = None, method: str = "auto", max_rounds: int | None = None, local_nodes: int = LOCAL_NODES, local_edges: int = LOCAL_EDGES) -> DataFrame:
    """Raw clusters (seed, members) for every node or for the seeds (id) given.

    edges: a, b, w; nodes: id. local: each connected component is one group. iterative: the state of all seeds is a table,
    and each round adds a node to every cluster that still grows, until none does. auto: components over local_nodes
    or local_edges iterate, others don't; both give the same clusters. max_rounds: more rounds than this are an error.
    """
    ship(edges.sparkSession)
    edges = settle(edges.select(F.col("a").cast("long").alias("a"), F.col("b").cast("long").alias("b"), F.col("w").cast("double").alias("w")))
    parts = settle(connected(edges))
    wanted = (seeds if seeds is not None else nodes).select(F.col("id").cast("long").alias("id")).distinct()
    lone = wanted.join(parts, "id", "left_anti").select(F.col("id").alias("seed"), F.array("id").alias("members"))
    links = edges.join(parts.withColumnRenamed("id", "a"), "a").groupBy("component").agg(F.count("*").alias("m"))
    large = {"auto": (F.col("n") > local_nodes) | (F.col("m") > local_edges), "iterative": F.lit(True), "local": F.lit(False)}[method]
    big = parts.groupBy("component").agg(F.count("*").alias("n")).join(links, "component").filter(large).select("component")
    small = parts.join(big, "component", "left_anti")
    rows = both_ways(edges).join(small.withColumnRenamed("id", "u"), "u").join(wanted.select(F.col("id").alias("u"), F.lit(True).alias("seeded")), "u", "left").withColumn("seeded", F.coalesce("seeded", F.lit(False)))
    out = lone.unionByName(rows.groupBy("component").applyInPandas(_grow_all, "seed long, members array<long>"))
    if method == "local":
        return out
    some = parts.join(big, "component", "left_semi").select("id").join(wanted, "id", "left_semi").select(F.col("id").alias("seed"))
    if some.limit(1).count():
        out = out.unionByName(_iterate(both_ways(edges), some, max_rounds))
    return out


def _iterate(links: DataFrame, seeds: DataFrame, max_rounds: int | None = None) -> DataFrame:
    """Rounds over the table (seed, qid, live) of all clusters at once; what a round wrote goes after the next."""
    state = settle(seeds.select("seed", F.col("seed").alias("qid"), F.lit(True).alias("live")))
    total = settle(links.groupBy("u").agg(F.sum("w").alias("all")))
    for done in count():
        live = state.filter("live").select("seed", "qid")
        if not live.limit(1).count():
            break
        if done == max_rounds:
            raise RuntimeError(f"clusters still grow after {max_rounds} rounds")
        met = live.join(links, F.col("qid") == F.col("u")).select("seed", F.col("u").alias("m"), F.col("v").alias("n"), "w")
        within = live.select("seed", F.col("qid").alias("n"), F.lit(1).alias("in"))
        met = settle(met.join(within, ["seed", "n"], "left"))
        member = met.groupBy("seed", "m").agg(F.sum(F.when(F.col("in") == 1, F.col("w")).otherwise(0.0)).alias("inside"), F.sum(F.when(F.col("in").isNull(), F.col("w")).otherwise(0.0)).alias("outside"))
        now = member.groupBy("seed").agg(F.sum(F.when(F.col("outside") > EPS, F.col("inside")).otherwise(0.0)).alias("inner"), F.sum(F.when(F.col("outside") > EPS, F.col("outside")).otherwise(0.0)).alias("outer"))
        crossing = met.filter("in is null").join(member, ["seed", "m"])
        # What each candidate would change at the members that it touches.
        stays = F.col("outside") - F.col("w") > EPS
        change = crossing.groupBy("seed", "n").agg(
            F.sum("w").alias("to"), F.sum(F.when(stays, F.col("w")).otherwise(-F.col("inside"))).alias("di"), F.sum(F.when(stays, -F.col("w")).otherwise(-F.col("outside"))).alias("do")
        )
        around = change.select("seed", F.col("n").alias("v"))
        rest = change.select("seed", "n").join(links, F.col("n") == F.col("u")).join(around, ["seed", "v"]).groupBy("seed", "n").agg(F.sum("w").alias("rest"))
        cand = change.join(rest, ["seed", "n"], "left").join(now, "seed").join(total.withColumnRenamed("u", "n"), "n")
        own = F.col("all") - F.col("to")
        i = F.col("inner") + F.col("di") + F.when(own > EPS, F.col("to")).otherwise(0.0)
        o = F.col("outer") + F.col("do") + F.when(own > EPS, own).otherwise(0.0)
        f = F.when(o > EPS, i / o).otherwise(F.lit(float("inf")))
        cand = cand.withColumn("f", f).withColumn("was", F.when(F.col("outer") > EPS, F.col("inner") / F.col("outer")).otherwise(F.lit(float("inf"))))
        order = Window.partitionBy("seed").orderBy(F.round("f", 11).desc(), F.round(F.coalesce("rest", F.lit(0.0)), 11).desc(), "n")
        chosen = settle(cand.withColumn("r", F.row_number().over(order)).filter(F.col("r") == 1).filter(F.col("f") >= F.col("was") - EPS).select("seed", F.col("n").alias("qid")))
        grows = chosen.select("seed", F.lit(True).alias("more"))
        kept = state.select("seed", "qid").join(grows, "seed", "left").select("seed", "qid", F.coalesce("more", F.lit(False)).alias("live"))
        before, state = state, settle(kept.unionByName(chosen.select("seed", "qid", F.lit(True).alias("live"))))
        for old in (before, met, chosen):
            release(old)
    return state.groupBy("seed").agg(F.array_sort(F.collect_list("qid")).alias("members"))


def collapse(raw: DataFrame) -> DataFrame:
    """cid, members, size, seeds: one row per distinct member set; what is grouped by is a digest of the set."""
    keyed = raw.withColumn("cid", F.md5(F.array_join(F.transform("members", lambda m: m.cast("string")), ",")))
    return keyed.groupBy("cid").agg(F.first("members").alias("members"), F.array_sort(F.collect_list("seed")).alias("seeds")).select("cid", "members", F.size("members").alias("size"), "seeds")


def keep(clusters: DataFrame, min_size: int = MIN_SIZE) -> DataFrame:
    return clusters.filter(F.col("size") >= min_size)


def members(clusters: DataFrame) -> DataFrame:
    """cid, qid."""
    return clusters.select("cid", F.explode("members").alias("qid"))


def sizes(clusters: DataFrame) -> DataFrame:
    """Histogram: size and number of clusters."""
    return clusters.groupBy("size").agg(F.count("*").alias("clusters"))


def report(clusters: DataFrame) -> DataFrame:
    """Clusters, share of one-node clusters, clusters of MIN_SIZE and more, queries in more than one cluster."""
    many = members(clusters).groupBy("qid").agg(F.count("*").alias("n")).agg(F.count_if(F.col("n") > 1).alias("overlapping"), F.count("*").alias("queries"))
    main = clusters.agg(F.count("*").alias("clusters"), F.round(F.avg((F.col("size") == 1).cast("double")), 6).alias("singleton_share"), F.count_if(F.col("size") >= MIN_SIZE).alias("kept"))
    return main.crossJoin(many)


def overlap(clusters: DataFrame) -> DataFrame:
    """Number of clusters that a query is in, and queries with that number."""
    return members(clusters).groupBy("qid").agg(F.count("*").alias("memberships")).groupBy("memberships").agg(F.count("*").alias("queries"))


def quality(clusters: DataFrame, edges: DataFrame) -> DataFrame:
    """cid, size, mean similarity of linked pairs inside, share of pairs linked, flow ratio at the end."""
    rows = members(clusters)
    a = edges.join(rows.select("cid", F.col("qid").alias("a")), "a").join(rows.select("cid", F.col("qid").alias("b")), ["cid", "b"])
    inner = a.groupBy("cid").agg(F.round(F.avg("w"), 9).alias("mean_similarity"), F.count("*").alias("links"))
    out = clusters.select("cid", "size").join(inner, "cid", "left").join(ratio(rows, edges), "cid", "left")
    return out.select("cid", "size", "mean_similarity", F.round(F.coalesce("links", F.lit(0)) / F.when(F.col("size") > 1, F.col("size") * (F.col("size") - 1) / 2), 9).alias("density"), "f")
