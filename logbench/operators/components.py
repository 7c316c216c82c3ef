"""Hard baselines for clustering: connected components and label propagation, in DataFrames; closure of a taxonomy.

Components: two kinds of rounds alternate until nothing changes: every node points its larger neighbours at the least node
it knows, then every node points itself and its smaller neighbours there. Paths fold in a logarithmic number of rounds.
Least neighbours are partial aggregates, so hubs cost no task more than others. Each round's edges go to the scratch folder.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from logbench.session import release, settle

ROUNDS = 60


def _star(edges: DataFrame, large: bool) -> DataFrame:
    """edges: u, v. Large: over all neighbours, emit those above u; small: over neighbours below u, emit these and u."""
    if large:
        around = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    else:
        around = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    least = around.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    if large:
        met = around.filter("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
    else:
        met = around.join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(least.select("u", F.col("m").alias("v")))
    return met.filter("u <> v").distinct()


def _stars(edges: DataFrame) -> bool:
    """Whether every node has one edge to a smaller node, which has none itself."""
    ends = edges.select(F.col("u").alias("id"), F.lit(1).alias("down"), F.lit(0).alias("up")).unionByName(edges.select(F.col("v").alias("id"), F.lit(0).alias("down"), F.lit(1).alias("up")))
    odd = ends.groupBy("id").agg(F.sum("down").alias("down"), F.max("up").alias("up")).filter("down > 1 or (down > 0 and up > 0)")
    return not odd.limit(1).count()


def connected(edges: DataFrame, a: str = "a", b: str = "b", nodes: DataFrame | None = None) -> DataFrame:
    """id and component (least id reachable) of every node that has an edge to another; with nodes (id), of lone ones too.

    What a round wrote goes after the next.
    """
    held = settle(edges.select(F.col(a).cast("long").alias("u"), F.col(b).cast("long").alias("v")).filter("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct())
    for _ in range(ROUNDS):
        if _stars(held):
            break
        before, held = held, settle(_star(_star(held, large=True), large=False))
        release(before)
    else:
        raise RuntimeError(f"no end after {ROUNDS} rounds")
    out = held.select(F.col("u").alias("id"), F.col("v").alias("component"))
    out = out.unionByName(held.select(F.col("v").alias("id"), F.col("v").alias("component")).distinct())
    if nodes is not None:
        lone = nodes.select(F.col("id").cast("long").alias("id")).join(out.select("id"), "id", "left_anti")
        out = out.unionByName(lone.select("id", F.col("id").alias("component")))
    return out


def closure(up: DataFrame) -> DataFrame:
    """c and every super above it, from edges (c, super) of a taxonomy, in rounds until none is new."""
    found = frontier = settle(up.select("c", "super").distinct())
    while frontier.limit(1).count():
        step = frontier.join(up.select(F.col("c").alias("super"), F.col("super").alias("next")), "super").select("c", F.col("next").alias("super")).distinct()
        frontier = settle(step.join(found, ["c", "super"], "left_anti"))
        found = found.unionByName(frontier)
    return found


def label_propagation(edges: DataFrame, rounds: int = 5, a: str = "a", b: str = "b", w: str = "w") -> DataFrame:
    """id and label after some rounds in which every node takes its neighbours' heaviest label, the least of equals."""
    both = settle(edges.select(F.col(a).alias("id"), F.col(b).alias("other"), F.col(w).alias("w")).unionByName(edges.select(F.col(b).alias("id"), F.col(a).alias("other"), F.col(w).alias("w"))))
    labels = both.select("id").distinct().withColumn("label", F.col("id"))
    for _ in range(rounds):
        votes = both.join(labels.select(F.col("id").alias("other"), "label"), "other").groupBy("id", "label").agg(F.sum("w").alias("w"))
        best = Window.partitionBy("id").orderBy(F.round("w", 9).desc(), "label")
        labels = settle(votes.withColumn("r", F.row_number().over(best)).filter("r = 1").select("id", "label"))
    return labels
