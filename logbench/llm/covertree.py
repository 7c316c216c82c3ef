"""Exact threshold pairs of embeddings by cover trees walked in pairs.

Vectors of one label and dimension that are equal form a class; only classes are compared. Classes go to the nearest of a
few pivots, cells of more than BLOCK classes are cut into blocks, and pairs of cells whose covering radii keep them
farther apart than the threshold are dropped. Each remaining pair of blocks is a task: both blocks' cover trees, nested
levels with halving radii, are walked together; a pair of nodes is dropped, or taken whole, by the distance of their
centres and their covering radii, and leaves are compared by one matrix product in double precision.

Tasks give each class its number of links and a spanning star of its links, never pairs. Where vectors of a label have no
structure nothing can be dropped exactly, and the work is that of all blocks against all; the README says so.

Vectors that are null, empty, zero, or hold null or non-finite components, rows without label or id, link with nothing.
Any other finite vector counts, however large or small its components: it is scaled by a power of two first. Repeats of an
id with the same vector are copies that link; ids are taken as unique otherwise. Vectors of different lengths don't link.
An empty table gives no rows. Only key, label and embedding are read, so other columns may have any name.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from logbench.llm.common import map_rows, materialize, ship
from logbench.llm.components import connected

THRESHOLD = 0.98
PIVOTS = 4
BLOCK = 2048
LEAF = 64
#: Rows of a leaf that one matrix product takes at most.
STRIP = 512
#: Once so many centres in a row have covered nothing but themselves, a node's members have no structure and are a leaf.
ALONE = 32
#: Distances of unit vectors are exact to less than this; bounds leave it as a margin.
MARGIN = 1e-6


class Node:
    __slots__ = ("center", "radius", "members", "children")

    def __init__(self, center: int, radius: float, members: np.ndarray, children: list[Node] | None):
        self.center, self.radius, self.members, self.children = center, radius, members, children


def _apart(points: np.ndarray, center: np.ndarray) -> np.ndarray:
    return np.sqrt(np.maximum(0.0, 2 - 2 * (points @ center)))


def cover_tree(points: np.ndarray, members: np.ndarray | None = None, leaf: int = LEAF) -> Node:
    """Tree over unit vectors: children of a node cover its members with half its radius; lone members share a leaf.

    A node whose first ALONE centres are all lone is a leaf itself.
    """
    at = np.arange(len(points)) if members is None else members
    far = _apart(points[at], points[at[0]])
    radius = float(far.max())
    if len(at) <= leaf or radius < MARGIN:
        return Node(int(at[0]), radius, at, None)
    children, alone, rest = [], [], at
    while len(rest):
        near = _apart(points[rest], points[rest[0]]) <= radius / 2
        near[0] = True
        inside, rest = rest[near], rest[~near]
        if len(inside) == 1:
            alone.append(inside)
            if not children and len(alone) == ALONE:
                return Node(int(at[0]), radius, at, None)
        else:
            children.append(cover_tree(points, inside, leaf))
    if alone:
        some = np.concatenate(alone)
        children.append(Node(int(some[0]), float(_apart(points[some], points[some[0]]).max()), some, None))
    return Node(int(at[0]), radius, at, children)


class Links:
    """Links among the points of one task: how many vectors each meets, and groups of linked points."""

    def __init__(self, points: np.ndarray, copies: np.ndarray, threshold: float):
        self.points, self.copies, self.threshold = points, copies, threshold
        self.reach = float(np.sqrt(max(0.0, 2 - 2 * threshold)))
        self.count = np.zeros(len(points), np.int64)
        self.label = np.arange(len(points))
        self.compared = 0

    def join(self, places: np.ndarray) -> None:
        met = np.unique(self.label[places])
        if len(met) > 1:
            self.label[np.isin(self.label, met[1:])] = met[0]

    def whole(self, a: np.ndarray, b: np.ndarray, same: bool) -> None:
        """All of a link with all of b; a point doesn't link with itself."""
        if same:
            if len(a) > 1:
                self.count[a] += self.copies[a].sum() - self.copies[a]
                self.join(a)
        else:
            self.count[a] += self.copies[b].sum()
            self.count[b] += self.copies[a].sum()
            self.join(np.concatenate([a, b]))

    def leaves(self, a: np.ndarray, b: np.ndarray, same: bool) -> None:
        for k in range(0, len(a), STRIP):
            some = a[k : k + STRIP]
            near = self.points[some] @ self.points[b].T >= self.threshold
            self.compared += near.size
            if same:
                near[np.arange(len(some)), np.arange(k, k + len(some))] = False
                self.count[some] += near @ self.copies[b]
            else:
                self.count[some] += near @ self.copies[b]
                self.count[b] += self.copies[some] @ near
            for row in np.flatnonzero(near.any(1)):
                self.join(np.append(b[near[row]], some[row]))

    def walk(self, first: Node, second: Node, same: bool) -> None:
        stack = [(first, second, same)]
        while stack:
            a, b, same = stack.pop()
            if not same:
                d = float(_apart(self.points[b.center][None], self.points[a.center])[0])
                if d - a.radius - b.radius > self.reach + MARGIN:
                    continue
                if d + a.radius + b.radius < self.reach - MARGIN:
                    self.whole(a.members, b.members, False)
                    continue
            elif 2 * a.radius < self.reach - MARGIN:
                self.whole(a.members, a.members, True)
                continue
            if a.children is None and b.children is None:
                self.leaves(a.members, b.members, same)
            elif same:
                kids = a.children
                stack += [(kids[i], kids[j], i == j) for i in range(len(kids)) for j in range(i, len(kids))]
            elif b.children is None or a.children is not None and a.radius >= b.radius:
                stack += [(k, b, False) for k in a.children]
            else:
                stack += [(a, k, False) for k in b.children]


def scaled(x: np.ndarray) -> np.ndarray:
    """x times the power of two that brings its largest component to between a half and one, so that no square overflows
    or vanishes that counts; cosines stay as they are."""
    return np.ldexp(x, -int(np.frexp(np.abs(x).max())[1]))


def unit(vec: bytes) -> np.ndarray:
    x = np.frombuffer(vec, "<f8")
    return x / np.sqrt(x @ x)


def _prepare(rows: list[tuple]) -> Iterator[tuple]:
    """Checked vectors as bytes of doubles, with a digest that equal vectors share."""
    for key, label, values in rows:
        vec = None
        if key is not None and label is not None and values and None not in values:
            x = np.array(values, "<f8") + 0.0
            if np.isfinite(x).all() and x.any():
                vec = scaled(x).astype("<f8").tobytes()
        yield key, label, None if vec is None else hashlib.sha256(vec).hexdigest()[:40], vec


def _to_cell(rows: list[tuple]) -> Iterator[tuple]:
    for label, size, node, copies, vec, pivots in rows:
        x = unit(vec)
        d = [float(_apart(unit(p)[None], x)[0]) for p in pivots]
        cell = int(np.argmin(d))
        yield label, size, node, copies, vec, cell, d[cell], pivots[cell]


def _close(reach: float):
    """Pairs of cells that the covering radii don't keep apart."""

    def work(rows: list[tuple]) -> Iterator[tuple]:
        for label, size, cells in rows:
            for i, a in enumerate(cells):
                for b in cells[i:]:
                    d = float(_apart(unit(a["pivot"])[None], unit(b["pivot"]))[0])
                    if a is b or d - a["radius"] - b["radius"] <= reach + MARGIN:
                        yield label, size, a["cell"], a["blocks"], b["cell"], b["blocks"]

    return work


def _task_links(threshold: float):
    def work(rows: pd.DataFrame) -> pd.DataFrame:
        points = np.stack([unit(v) for v in rows["vec"]])
        links = Links(points, rows["copies"].to_numpy(), threshold)
        left = np.flatnonzero(rows["side"].to_numpy() == 0)
        right = np.flatnonzero(rows["side"].to_numpy() == 1)
        if len(right):
            links.walk(cover_tree(points, left), cover_tree(points, right), False)
        else:
            tree = cover_tree(points, left)
            links.walk(tree, tree, True)
        node = rows["node"].to_numpy()
        some = np.flatnonzero(links.count)
        return pd.DataFrame({"node": node[some], "n": links.count[some], "root": node[links.label[some]]})

    return work


def classes(vectors: DataFrame) -> DataFrame:
    """label, size, digest, node (least id), copies, vec of every distinct checked vector."""
    checked = vectors.filter("digest is not null")
    return checked.groupBy("label", "digest").agg(F.min("key").alias("node"), F.count("*").alias("copies"), F.min("vec").alias("vec")).withColumn("size", F.octet_length("vec"))


def class_links(distinct: DataFrame, threshold: float = THRESHOLD, pivots: int = PIVOTS, block: int = BLOCK) -> DataFrame:
    """node, n (vectors of other classes linked), root, once or more for every class that has a link."""
    ship(distinct.sparkSession)
    reach = float(np.sqrt(max(0.0, 2 - 2 * threshold)))
    seeds = [F.min(F.struct(F.xxhash64("digest", F.lit(k)), "vec")).alias(f"p{k}") for k in range(pivots)]
    centres = distinct.groupBy("label", "size").agg(*seeds).select("label", "size", F.array(*(F.col(f"p{k}.vec") for k in range(pivots))).alias("pivots"))
    placed = distinct.join(centres, ["label", "size"]).select("label", "size", "node", "copies", "vec", "pivots")
    placed = materialize(map_rows(placed, lambda: _to_cell, "label string, size int, node long, copies long, vec binary, cell int, far double, pivot binary"))
    cells = placed.groupBy("label", "size", "cell").agg(F.max("far").alias("radius"), F.min("pivot").alias("pivot"), F.ceil(F.count("*") / block).cast("int").alias("blocks"))
    # At most `pivots` structs a label.
    per_label = cells.groupBy("label", "size").agg(F.collect_list(F.struct("cell", "radius", "pivot", "blocks")).alias("cells"))
    pairs = materialize(map_rows(per_label, lambda: _close(reach), "label string, size int, a int, a_blocks int, b int, b_blocks int"))
    one = pairs.withColumn("i", F.explode(F.sequence(F.lit(0), F.col("a_blocks") - 1))).withColumn("j", F.explode(F.sequence(F.lit(0), F.col("b_blocks") - 1))).filter("a <> b or i <= j")
    task = F.concat_ws("-", "a", "i", "b", "j")
    sides = one.select("label", "size", task.alias("task"), F.explode(F.array(F.struct(F.col("a").alias("cell"), F.col("i").alias("block"), F.lit(0).alias("side")), F.struct(F.col("b").alias("cell"), F.col("j").alias("block"), F.lit(1).alias("side")))).alias("s"))
    sides = sides.select("label", "size", "task", "s.*").filter("side = 0 or not (task = concat_ws('-', cell, block, cell, block))")
    counts = cells.select("label", "size", "cell", "blocks")
    blocked = placed.join(counts, ["label", "size", "cell"]).withColumn("block", F.pmod(F.xxhash64("node"), F.col("blocks").cast("long")).cast("int"))
    dealt = blocked.join(sides, ["label", "size", "cell", "block"]).select("label", "size", "task", "side", "node", "copies", "vec")
    return dealt.groupBy("label", "size", "task").applyInPandas(_task_links(threshold), "node long, n long, root long")


def near_duplicates(vectors: DataFrame, key: str = "vec_id", label: str = "label", embedding: str = "embedding", threshold: float = THRESHOLD) -> DataFrame:
    """key, n_links, component_id (least key reachable by links, its own included) and kept (key = component_id)."""
    rows = vectors.select(F.col(key).cast("long"), F.col(label).cast("string"), F.col(embedding).cast("array<double>"))
    checked = materialize(map_rows(rows, lambda: _prepare, "key long, label string, digest string, vec binary"))
    distinct = materialize(classes(checked))
    found = materialize(class_links(distinct, threshold))
    counts = found.groupBy("node").agg(F.sum("n").alias("n"))
    roots = connected(found, "root", "node").select(F.col("id").alias("node"), "component")
    known = distinct.select("label", "digest", "node", "copies").join(counts, "node", "left").join(roots, "node", "left")
    known = materialize(known.select("label", "digest", (F.col("copies") - 1 + F.coalesce("n", F.lit(0))).alias("n_links"), F.coalesce("component", "node").alias("component_id")))
    linked = checked.filter("digest is not null").select("key", "label", "digest").join(known, ["label", "digest"]).select("key", "n_links", "component_id")
    alone = checked.filter("digest is null").select("key", F.lit(0).cast("long").alias("n_links"), F.col("key").alias("component_id"))
    return linked.unionByName(alone).select(F.col("key").alias(key), "n_links", "component_id", (F.col("key") == F.col("component_id")).alias("kept"))


def oracle(threshold: float = THRESHOLD) -> str:
    """DuckDB SQL of near_duplicates over embeddings: every pair of a label compared, components by recursion."""
    good = "embedding IS NOT NULL AND label IS NOT NULL AND vec_id IS NOT NULL AND len(embedding) > 0 AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0"
    return f"""
WITH RECURSIVE g AS (SELECT vec_id, label, embedding::DOUBLE[] AS e FROM embeddings WHERE {good}),
u AS (SELECT vec_id, label, CASE WHEN m > 0 THEN list_transform(e, lambda x: x / m) ELSE e END AS e FROM (SELECT *, 2.0 ** floor(log2(nullif(list_max(list_transform(e, lambda x: abs(x))), 0))) AS m FROM g)),
v AS MATERIALIZED (SELECT *, sqrt(list_dot_product(e, e)) AS n FROM u),
links AS MATERIALIZED (
  SELECT a.vec_id AS x, b.vec_id AS y FROM v a JOIN v b ON a.label = b.label AND len(a.e) = len(b.e) AND a.vec_id <> b.vec_id
  WHERE a.n > 0 AND b.n > 0 AND list_dot_product(a.e, b.e) / (a.n * b.n) >= {threshold}),
reach AS (SELECT vec_id, vec_id AS r FROM embeddings UNION SELECT reach.vec_id, y FROM reach JOIN links ON r = x)
SELECT e.vec_id, (SELECT count(*) FROM links WHERE x = e.vec_id) AS n_links, c.m AS component_id, e.vec_id = c.m AS kept
FROM embeddings e JOIN (SELECT vec_id, min(r) AS m FROM reach GROUP BY vec_id) c ON e.vec_id = c.vec_id
"""
