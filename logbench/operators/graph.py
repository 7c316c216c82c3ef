"""Statistics of a graph: degrees, nodes, heterogeneity, and concise descriptions of resources."""

from __future__ import annotations

from itertools import count

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from logbench.session import settle

LITERAL = "lit"


#: Terms longer than this are counted by their digest, which is longer, so that no other term equals it.
LONG = 100
#: What a term is: subject, subject of a link, a named resource as subject; as an object literal, resource, blank node.
SUBJECT, LINKS, NAMED, LIT, IRI, BLANK = (1 << k for k in range(6))


def _counted(triples: DataFrame) -> DataFrame:
    """Counts of edges and of distinct ends: each term once, with all that it is."""
    link = F.col("o_kind") != LITERAL
    name = lambda c: F.when(F.length(c) > LONG, F.sha2(c, 512)).otherwise(F.col(c)).alias("n")
    bit = lambda test, b: F.when(test, F.lit(b)).otherwise(F.lit(0))
    begins = F.struct(name("s"), (F.lit(SUBJECT) + bit(link, LINKS) + bit(~F.col("s").startswith("_:"), NAMED)).alias("f"), F.lit(1).alias("edges"), bit(link, 1).alias("links"))
    ends = F.struct(name("o"), F.when(~link, LIT).when(F.col("o_kind") == "iri", IRI).otherwise(BLANK).alias("f"), F.lit(0).alias("edges"), F.lit(0).alias("links"))
    terms = triples.select(F.explode(F.array(begins, ends)).alias("x")).select("x.*").groupBy("n").agg(F.bit_or("f").alias("f"), F.sum("edges").alias("edges"), F.sum("links").alias("links"))
    has = lambda b: F.count_if(F.col("f").bitwiseAND(b) != 0)
    return terms.agg(
        F.coalesce(F.sum("edges"), F.lit(0)).alias("triples"), F.coalesce(F.sum("links"), F.lit(0)).alias("links"), has(SUBJECT).alias("subjects"), F.sum(F.bit_count(F.col("f").bitwiseAND(LIT | IRI | BLANK))).alias("objects"),
        has(LINKS).alias("link_subjects"), has(IRI | BLANK).alias("link_objects"), has(NAMED | IRI).alias("nodes"),
    )


def _sketched(triples: DataFrame) -> DataFrame:
    link, distinct = F.col("o_kind") != LITERAL, F.approx_count_distinct
    sums = triples.agg(
        F.count("*").alias("triples"), F.count_if(link).alias("links"), distinct("s").alias("subjects"), distinct("o").alias("objects"),
        distinct(F.when(link, F.col("s"))).alias("link_subjects"), distinct(F.when(link, F.col("o"))).alias("link_objects"),
    )
    ends = triples.select(F.col("s").alias("n")).filter("not startswith(n, '_:')").unionByName(triples.filter("o_kind = 'iri'").select(F.col("o").alias("n")))
    return sums.crossJoin(ends.agg(distinct("n").alias("nodes")))


def stats(triples: DataFrame, over: str = "incident", approx: bool = False) -> DataFrame:
    """One row: average in- and outdegree with and without literals, distinct resources, triples.

    incident: averages over nodes that have an edge in that direction. all_nodes: over every node. approx: sketches of
    fixed size instead of exact distinct counts, one pass. Kinds are iri, bnode and lit.
    """
    both = _sketched(triples) if approx else _counted(triples)

    def mean(n: str, d: str) -> F.Column:
        return F.round(F.try_divide(F.col(n), F.col("nodes" if over == "all_nodes" else d)), 6)

    return both.select(
        mean("triples", "objects").alias("indegree"), mean("triples", "subjects").alias("outdegree"), mean("links", "link_objects").alias("indegree_links"), mean("links", "link_subjects").alias("outdegree_links"), "nodes", "triples"
    )


SQL_STATS = """
SELECT round(t::DOUBLE / o, 6) AS indegree, round(t::DOUBLE / s, 6) AS outdegree, round(l::DOUBLE / lo, 6) AS indegree_links, round(l::DOUBLE / ls, 6) AS outdegree_links, nodes, t AS triples
FROM (SELECT count(*) AS t, count(*) FILTER (WHERE o_kind <> 'lit') AS l, count(DISTINCT s) AS s, count(DISTINCT (o, o_kind)) AS o,
  count(DISTINCT s) FILTER (WHERE o_kind <> 'lit') AS ls, count(DISTINCT o) FILTER (WHERE o_kind <> 'lit') AS lo FROM {0}),
 (SELECT count(DISTINCT n) AS nodes FROM (SELECT s AS n FROM {0} WHERE NOT starts_with(s, '_:') UNION ALL SELECT o FROM {0} WHERE o_kind = 'iri'))
"""


def degrees(triples: DataFrame, direction: str = "out", literals: bool = True) -> DataFrame:
    """node and degree."""
    rows = triples if literals else triples.filter(F.col("o_kind") != LITERAL)
    keys = ["s"] if direction == "out" else ["o", "o_kind"]
    return rows.groupBy(*keys).agg(F.count("*").alias("degree")).select(F.col(keys[0]).alias("node"), "degree")


def degree_histogram(triples: DataFrame, direction: str = "out", literals: bool = True) -> DataFrame:
    """degree and number of nodes."""
    return degrees(triples, direction, literals).groupBy("degree").agg(F.count("*").alias("nodes"))


def degree_distance(one: DataFrame, two: DataFrame, kind: str = "ks") -> DataFrame:
    """Distance of two degree histograms: largest gap of the distribution functions (ks), or half the sum of gaps (l1)."""
    from pyspark.sql import Window

    joined = one.select("degree", F.col("nodes").alias("n1")).join(two.select("degree", F.col("nodes").alias("n2")), "degree", "full").na.fill(0)
    totals = joined.agg(F.sum("n1").alias("t1"), F.sum("n2").alias("t2"))
    shares = joined.crossJoin(F.broadcast(totals)).select("degree", (F.col("n1") / F.col("t1")).alias("p1"), (F.col("n2") / F.col("t2")).alias("p2"))
    if kind == "l1":
        return shares.agg(F.round(F.sum(F.abs(F.col("p1") - F.col("p2"))) / 2, 6).alias("distance"))
    # Distinct degrees, not nodes: the square root of twice the number of edges at most.
    up = Window.orderBy("degree").rowsBetween(Window.unboundedPreceding, 0)
    return shares.select(F.abs(F.sum("p1").over(up) - F.sum("p2").over(up)).alias("gap")).agg(F.round(F.max("gap"), 6).alias("distance"))


def profile(triples: DataFrame) -> DataFrame:
    """Per predicate: edges, links, literals, distinct datatypes, subjects."""
    return triples.groupBy("p").agg(F.count("*").alias("edges"), F.count_if(F.col("o_kind") != LITERAL).alias("links"), F.count_if(F.col("o_kind") == LITERAL).alias("literals"), F.countDistinct("o_dtype").alias("datatypes"), F.countDistinct("s").alias("subjects"))


def datatypes(triples: DataFrame) -> DataFrame:
    """Edges by predicate and datatype with subtotals (null: all)."""
    return triples.filter("o_kind = 'lit'").rollup("p", F.coalesce("o_dtype", F.lit("lang")).alias("dtype")).agg(F.count("*").alias("edges"))


def reified(triples: DataFrame) -> DataFrame:
    """statement and subj, pred, obj of the edge that it is about, from the edges that say so."""
    role = {p: F.max(F.when(F.col("p") == p, F.col("o"))).alias(n) for p, n in (("subject", "subj"), ("predicate", "pred"), ("object", "obj"))}
    return triples.filter(F.col("p").isin(*role)).groupBy(F.col("s").alias("statement")).agg(*role.values()).filter("subj is not null and pred is not null and obj is not null")


def describe(triples: DataFrame, resources: DataFrame, max_depth: int | None = None, reify: bool = False) -> DataFrame:
    """Concise bounded descriptions: root, level and edges of each resource, following blank nodes until none is new.

    reify: statements about an edge that is in a description belong to it too. max_depth: a level beyond it is an error.
    """
    frontier = resources.select(F.col("resource").alias("root"), F.col("resource").alias("s")).distinct()
    seen = settle(frontier)
    edges = triples.select(F.col("s").alias("subj"), "p", "o", "o_kind")
    about = settle(reified(triples)) if reify else None
    out = None
    for level in count():
        if level == max_depth:
            raise RuntimeError(f"descriptions are deeper than {max_depth} levels")
        found = settle(frontier.join(edges, F.col("s") == F.col("subj")).select("root", F.lit(level).alias("level"), F.col("subj").alias("s"), "p", "o", "o_kind"))
        out = found if out is None else out.unionByName(found)
        new = found.filter("o_kind = 'bnode'").select("root", F.col("o").alias("s"))
        if about is not None:
            new = new.unionByName(found.join(about, (F.col("s") == F.col("subj")) & (F.col("p") == F.col("pred")) & (F.col("o") == F.col("obj"))).select("root", F.col("statement").alias("s")))
        frontier = settle(new.distinct().join(seen, ["root", "s"], "left_anti"))
        if not frontier.limit(1).count():
            break
        seen = seen.unionByName(frontier)
    return out
