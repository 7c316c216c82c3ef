"""Datasets of other sizes: copies under new namespaces, edge samples, class-seeded walks; and how well they keep shape."""

from __future__ import annotations

import math
from functools import reduce
from itertools import count

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from logbench.operators import graph
from logbench.session import release, settle

#: Hash buckets of edge sampling: millionths.
FINE = 1_000_000
#: Hash buckets by which a level is trimmed to size; the driver sees one row for each.
COARSE = 65_536
#: Width of a slice of the 32-bit hashes, of which there are COARSE.
SLICE = (1 << 32) // COARSE


def bucket(*key: Column, seed: int = 42) -> Column:
    """32 bits of MD5, the same in every engine."""
    return F.conv(F.substring(F.md5(F.concat_ws("|", F.lit(str(seed)), *key)), 1, 8), 16, 10).cast("long")


def replicate(triples: DataFrame, factor: float, rename: str = "entities") -> DataFrame:
    """The graph factor times: copy k > 0 has its resources in a namespace of its own.

    entities: predicates and classes are shared, so queries meet all copies. all: copies are disjoint. A fraction left
    over is a class-seeded sample of one more copy.
    """
    whole = int(factor)

    def renamed(df: DataFrame) -> DataFrame:
        space = F.when(F.col("k") > 0, F.concat(F.lit("copy"), F.col("k").cast("string"), F.lit(":"))).otherwise(F.lit(""))

        def name(c: str, resource: Column) -> Column:
            own = resource if rename == "all" else resource & ~F.col(c).startswith("class/")
            return F.when(own, F.concat(space, c)).otherwise(F.col(c)).alias(c)

        p = F.concat(space, "p").alias("p") if rename == "all" else F.col("p")
        return df.select(name("s", F.lit(True)), p, name("o", F.col("o_kind") != "lit"), "o_kind", "o_dtype", "o_lang", "o_num", "o_ts")

    spark = triples.sparkSession
    out = renamed(triples.crossJoin(F.broadcast(spark.range(whole).select(F.col("id").alias("k")))))
    if rename == "entities":
        # Schema edges are the same in every copy.
        schema = (F.col("s").startswith("class/")) & (F.col("p") == "subClassOf")
        out = renamed(triples.filter(~schema).crossJoin(F.broadcast(spark.range(whole).select(F.col("id").alias("k"))))).unionByName(triples.filter(schema))
    rest = factor - whole
    if rest > 1e-9:
        out = out.unionByName(renamed(sample_seeded(triples, 100 * rest)[0].withColumn("k", F.lit(whole))))
    return out


def sample_edges(triples: DataFrame, pct: float, seed: int = 42, mode: str = "hash") -> DataFrame:
    """A share of the edges: hash (same edges whatever the partitioning), bernoulli, or exact (so many, by hash order)."""
    if mode == "bernoulli":
        return triples.sample(False, pct / 100, seed)
    order = bucket(F.col("s"), F.col("p"), F.col("o"), seed=seed)
    if mode == "exact":
        marked = triples.withColumn("_h", order)
        return _first(marked, math.floor(triples.count() * pct / 100), ["_h", "s", "p", "o"]).select(*triples.columns)
    return triples.filter(order % FINE < int(pct * FINE / 100))


def pick_classes(triples: DataFrame, pct: float, seed: int = 42) -> DataFrame:
    """class and n of pct percent of the classes, one at least, by hash order."""
    found = triples.filter("p = 'type' and o_kind = 'iri'").groupBy(F.col("o").alias("class")).agg(F.count("*").alias("n"))
    return found.orderBy(bucket(F.col("class"), seed=seed), "class").limit(max(1, math.ceil(found.count() * pct / 100)))


def pick_instances(triples: DataFrame, classes: DataFrame, pct: float = 10, seed: int = 42, exact: bool = True) -> DataFrame:
    """class and instance: of each class pct percent of its instances, one at least, by hash order.

    exact ranks within each class; without it a hash threshold takes about the same share.
    """
    rows = triples.filter("p = 'type'").select(F.col("o").alias("class"), F.col("s").alias("instance")).join(classes.select("class", "n"), "class")
    order = bucket(F.col("instance"), seed=seed)
    if not exact:
        return rows.filter(order % FINE < int(pct * FINE / 100)).select("class", "instance")
    # A class may hold most of the graph: slices of the hash are counted, those below the one where the share ends are taken
    # whole, and only that slice is ranked.
    want = F.greatest(F.lit(1), F.ceil(F.col("n") * pct / 100))
    marked = rows.withColumn("h", order).withColumn("slice", F.floor(F.col("h") / SLICE).cast("int"))
    counts = marked.groupBy("class", "slice").agg(F.count("*").alias("k"), F.max("n").alias("n"))
    up = Window.partitionBy("class").orderBy("slice").rowsBetween(Window.unboundedPreceding, -1)
    room = counts.withColumn("below", F.coalesce(F.sum("k").over(up), F.lit(0))).withColumn("room", want - F.col("below")).filter("room > 0").select("class", "slice", "k", "room")
    near = marked.join(room, ["class", "slice"])
    ranked = near.filter("k > room").withColumn("r", F.row_number().over(Window.partitionBy("class", "slice").orderBy("h", "instance"))).filter("r <= room")
    return near.filter("k <= room").select("class", "instance").unionByName(ranked.select("class", "instance"))


def sample_seeded(triples: DataFrame, pct: float, instance_pct: float = 10, target: int | None = None, trim: str = "triple", on_exhausted: str = "resample", seed: int = 42, max_levels: int | None = None, stored: bool = False) -> tuple[DataFrame, list[dict]]:
    """Edges of a class-seeded walk, and a report row per level.

    pct percent of the classes, of each instance_pct percent of the instances, then level by level the descriptions of
    all resources queued, whose new resources queue for the next level, until target edges (pct percent of the graph) are
    there. trim: cut the last level at an edge, at a whole resource, or not (level). on_exhausted: when the queue is empty
    too early, resample queues resources not yet seen in hash order, stop reports the shortfall. More levels than
    max_levels are an error. stored: triples, a set, are in files of their own already.

    A description has all edges of its subjects, so that the walk goes by subjects, how many edges each has and the links
    between them; edges themselves are read in the end, and for the slice of the last level that is cut within.
    """
    triples = triples if stored else settle(triples, "zstd")
    names = triples.columns
    degree = settle(triples.groupBy("s").agg(F.count("*").alias("n")))
    links = settle(triples.filter("o_kind = 'iri' and not startswith(o, 'class/')").select("s", F.col("o").alias("resource")))
    blank = settle(triples.filter("o_kind = 'bnode'").select("s", "o").distinct())
    goal = target if target is not None else math.floor((degree.agg(F.sum("n")).first()[0] or 0) * pct / 100)
    classes = pick_classes(triples, pct, seed)
    queue = settle(pick_instances(triples, classes, instance_pct, seed).select(F.col("instance").alias("resource")).distinct())
    seen, parts, cut, have, report = queue, [], None, 0, []
    # What the walk alone reads: the sample is made of its parts and its cut, whenever it is read.
    walked = [degree, links, blank, queue]
    for level in count():
        if level == max_levels:
            raise RuntimeError(f"{have} of {goal} edges after {max_levels} levels")
        # A subject of several roots counts for the first of them.
        fresh = _described(queue, blank).groupBy("s").agg(F.min("root").alias("root"))
        if parts:
            fresh = fresh.join(reduce(DataFrame.unionByName, parts).select("s"), "s", "left_anti")
        fresh = settle(fresh.join(degree, "s"))
        n = fresh.agg(F.sum("n")).first()[0] or 0
        full = have + n >= goal
        if full and trim != "level":
            whole, cut, n = _trim(fresh, triples, goal - have, trim, seed)
            walked.append(fresh)
            fresh = settle(whole)
        parts.append(fresh.select("s", "root", "n"))
        have += n
        report.append({"level": level, "resources": queue.count(), "triples": n, "total": have, "exhausted": False})
        if full:
            break
        queue = settle(links.join(fresh, "s").select("resource").distinct().join(seen, "resource", "left_anti"))
        walked.append(queue)
        if not queue.limit(1).count():
            report[-1]["exhausted"] = True
            if on_exhausted == "stop":
                break
            rest = degree.select(F.col("s").alias("resource")).filter("not startswith(resource, '_:')").join(seen, "resource", "left_anti")
            # About as many resources as the missing edges ask for, at the mean description so far.
            share = max(1, math.ceil((goal - have) / max(1.0, have / max(1, sum(r["resources"] for r in report)))))
            queue = settle(_first(rest.withColumn("_h", bucket(F.col("resource"), seed=seed)), share, ["_h", "resource"]).select("resource"))
            walked.append(queue)
            if not queue.limit(1).count():
                break
        seen = settle(seen.unionByName(queue))
        walked.append(seen)
    for df in walked:
        release(df)
    out = triples.join(reduce(DataFrame.unionByName, parts).select("s"), "s", "left_semi").select(*names)
    return (out.unionByName(cut) if cut is not None else out), report


def _described(queue: DataFrame, blank: DataFrame) -> DataFrame:
    """root and s of the subjects in each resource's description: itself and the blank nodes reached from it."""
    out = queue.select(F.col("resource").alias("root"), F.col("resource").alias("s"))
    if not blank.limit(1).count():
        return out
    frontier = out
    while True:
        new = frontier.join(blank, "s").select("root", F.col("o").alias("s")).distinct().join(out, ["root", "s"], "left_anti")
        frontier = settle(new)
        if not frontier.limit(1).count():
            return out
        out = out.unionByName(frontier)


def _slices(marked: DataFrame, room: int, size: Column | None = None) -> tuple[DataFrame, DataFrame, int]:
    """By the 32-bit hash _h: rows of the slices that fit into room whole, those of the slice where it ends, and what is
    left for these. size: what rows take of the room, one each by default. The driver sees a sum for each slice."""
    sliced = marked.withColumn("_b", F.floor(F.col("_h") / SLICE).cast("int"))
    counts = {r["_b"]: r["n"] for r in sliced.groupBy("_b").agg(F.sum(size if size is not None else F.lit(1)).alias("n")).collect()}
    at, cut = 0, COARSE
    for b in range(COARSE):
        if at + counts.get(b, 0) > room:
            cut = b
            break
        at += counts.get(b, 0)
    return sliced.filter(F.col("_b") < cut).drop("_b"), sliced.filter(F.col("_b") == cut), room - at


def _first(marked: DataFrame, room: int, order: list[str]) -> DataFrame:
    """The first room rows by order, which begins with the hash _h: one slice of it is sorted, never all."""
    whole, edge, left = _slices(marked, room)
    ranked = edge.withColumn("_r", F.row_number().over(Window.partitionBy("_b").orderBy(*order))).filter(F.col("_r") <= left)
    return whole.unionByName(ranked.drop("_b", "_r"))


def _trim(fresh: DataFrame, triples: DataFrame, room: int, trim: str, seed: int) -> tuple[DataFrame, DataFrame, int]:
    """The first room edges of a level's subjects (s, root, n) in hash order of their roots, or their roots as far as they
    fit whole: subjects taken whole, edges of the slice that is cut within, and how many edges these are."""
    whole, edge, left = _slices(fresh.withColumn("_h", bucket(F.col("root"), seed=seed)), room, F.col("n"))
    rows = triples.join(F.broadcast(edge.select("s", "root", "_h", "_b")), "s")
    ranked = rows.withColumn("_r", F.row_number().over(Window.partitionBy("_b").orderBy("_h", "root", "s", "p", "o")))
    if trim == "resource":
        last = ranked.groupBy("root").agg(F.max("_r").alias("_last")).filter(F.col("_last") <= left)
        cut = ranked.join(last, "root")
    else:
        cut = ranked.filter(F.col("_r") <= left)
    cut = settle(cut.select(*triples.columns))
    return whole, cut, room - left + cut.count()


AVERAGES = ("indegree", "outdegree", "indegree_links", "outdegree_links")
#: What samples are judged by: the averages, and how many nodes and triples are there.
MEASURES = (*AVERAGES, "nodes", "triples")


def compare(samples: dict[str, DataFrame], full: DataFrame) -> DataFrame:
    """sample, measure, full, value, deviation (relative), and mean_deviation over the sample's four averages.

    For nodes and triples the deviation is from the whole graph too: a sample of a tenth has about -0.9.
    """
    base = settle(graph.stats(full))
    out = None
    for name, t in samples.items():
        one = graph.stats(t).select(*(F.col(m).alias(f"v_{m}") for m in MEASURES)).crossJoin(base)
        rows = one.select(F.explode(F.array(*(F.struct(F.lit(m).alias("measure"), F.col(m).cast("double").alias("full"), F.col(f"v_{m}").cast("double").alias("value")) for m in MEASURES))).alias("x")).select(F.lit(name).alias("sample"), "x.*")
        rows = rows.withColumn("deviation", F.round(F.try_divide(F.col("value") - F.col("full"), F.col("full")), 6))
        out = rows if out is None else out.unionByName(rows)
    mean = F.round(F.avg(F.when(F.col("measure").isin(*AVERAGES), F.abs("deviation"))).over(Window.partitionBy("sample")), 6)
    return out.withColumn("mean_deviation", mean)
