"""SimHash near-duplicates by Burkhard-Keller trees.

Of m blocks of bits, fingerprints of 64 bits that differ in RADIUS bits at most agree wholly on some m - RADIUS; one key for
each choice of so many blocks brings every linked pair together in some shard. How many bits a key takes follows from the
number of fingerprints, so that shards hold about TARGET of them at every size; no pair is lost by fewer bits. A shard's
fingerprints form a tree whose children are keyed by their integer Hamming distance to the parent, and a search follows
only edges within the radius of its own distance. Shards of more than SHARD fingerprints are cut into blocks, and each pair
of blocks is a task of its own: the tree of one, sent to where the other's fingerprints search it. What comes out is a
spanning star of each task's linked groups, never all pairs; connected components do the rest.

Exact copies share a fingerprint and are one node. Texts without words have fingerprint zero. A null text is empty; texts
of any length are hashed whole, PART shingles at a time. Rows that repeat an id stay as they are; rows without an id take
part and get the least id of their component. An empty table gives no rows. Only the key and the text are read, so other
columns may have any name; keep_first returns all of them.
"""

from __future__ import annotations

import math
from collections.abc import Iterable, Iterator
from itertools import combinations

import numpy as np
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from logbench.llm.common import fresh, map_rows, materialize, ship, text_or_empty
from logbench.llm.components import connected

SHINGLE = 3
SEED = 42
RADIUS = 3
#: Fingerprints that a shard has on average, and of which more are cut into blocks.
TARGET, SHARD = 512, 2048
#: Fingerprints that one task is sent on average, each for one key.
TASK = 16_384
#: Points of a tree's end that a search compares one by one.
LEAF = 2
#: Shingles hashed before their bits are counted.
PART = 1 << 15


def fingerprint(text: str, shingle: int = SHINGLE) -> int:
    """Signed 64-bit SimHash of a text's word shingles, repeats included; A-Z count as a-z."""
    words = text.encode().lower().split()
    if not words:
        return 0
    n = max(1, len(words) - shingle + 1)
    ones = np.zeros(64, np.int64)
    hashed, join = xxhash.xxh64_digest, b" ".join
    for k in range(0, n, PART):
        part = zip(*(words[k + j : min(k + PART, n) + j] for j in range(shingle)), strict=True) if len(words) >= shingle else [words]
        digests = b"".join([hashed(join(s), SEED) for s in part])
        ones += np.unpackbits(np.frombuffer(digests, np.uint8).reshape(-1, 8), axis=1).sum(0, dtype=np.int64)
    return int(np.packbits(ones * 2 > n).view(">i8")[0])


def fingerprints(docs: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """key and fp (signed long) of every row."""
    return map_rows(docs.select(F.col(key).cast("long"), text_or_empty(text)), lambda: lambda rows: ((k, fingerprint(words)) for k, words in rows), f"{key} long, fp long")


class BKTree:
    """Fingerprints (unsigned 64-bit) under integer Hamming distance, searched by many at once.

    Points that are at one distance from each of their ancestors are linearly independent of them as vectors of signs, so
    that no path is longer than 64 edges.
    """

    def __init__(self, points: np.ndarray, ids: np.ndarray):
        #: Nodes with children, and comparisons of a query with a point that searches have made.
        self.nodes, self.compared = 0, 0
        self.root = self._grow(points, ids)

    def _grow(self, points: np.ndarray, ids: np.ndarray):
        if len(points) <= LEAF:
            return points, ids, None
        self.nodes += 1
        apart = np.bitwise_count(points[1:] ^ points[0])
        order = np.argsort(apart, kind="stable")
        cuts = np.flatnonzero(np.diff(apart[order])) + 1
        children = {int(apart[at[0]]): self._grow(points[at + 1], ids[at + 1]) for at in np.split(order, cuts)}
        return points[:1], ids[:1], children

    def search(self, queries: np.ndarray, radius: int) -> Iterator[tuple[int, np.ndarray]]:
        """(id of a tree's point, places of the queries within the radius of it)."""
        stack = [(self.root, np.arange(len(queries)))]
        while stack:
            (points, ids, children), at = stack.pop()
            asked = queries[at]
            self.compared += len(points) * len(at)
            if children is None:
                for k, point in enumerate(points):
                    near = np.bitwise_count(asked ^ point) <= radius
                    if near.any():
                        yield int(ids[k]), at[near]
                continue
            apart = np.bitwise_count(asked ^ points[0]).astype(np.int64)
            near = apart <= radius
            if near.any():
                yield int(ids[0]), at[near]
            for d, child in children.items():
                some = at[np.abs(apart - d) <= radius]
                if len(some):
                    stack.append((child, some))


def sides(blocks: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Places of a task's points that make the tree, and of those that search it: all of them if there is but one block."""
    first = blocks == blocks.min()
    return np.flatnonzero(first), np.flatnonzero(~first) if not first.all() else np.flatnonzero(first)


def spanning(points: np.ndarray, blocks: np.ndarray, radius: int = RADIUS) -> np.ndarray:
    """Place of the first member of each point's group; groups are linked by pairs within the radius that lie in
    different blocks, or in one if there is but one."""
    label = np.arange(len(points))
    tree, ask = sides(blocks)
    for point, places in BKTree(points[tree], tree).search(points[ask], radius):
        met = np.unique(np.append(label[ask[places]], label[point]))
        if len(met) > 1:
            label[np.isin(label, met[1:])] = met[0]
    return label


def scheme(n: int, target: int = TARGET, radius: int = RADIUS) -> tuple[int, int]:
    """Number of blocks of the 64 bits and bits of a key for n fingerprints.

    The fewest blocks, and so the fewest keys, whose agreeing ones have the bits that part n into shards of target.
    """
    want = max(0, math.ceil(math.log2(max(1, n) / target)))
    for blocks in range(radius + 1, radius + 4):
        most = 64 // blocks * (blocks - radius)
        if want <= most:
            break
    return blocks, min(want, most)


def shard_keys(fp: Column, blocks: int, bits: int, radius: int = RADIUS) -> Column:
    """A key for each choice of blocks - radius blocks: number of the choice, then the last of their bits. One key without bits."""
    size, more = divmod(64, blocks)
    widths = [size + (k < more) for k in range(blocks)]
    parts = [(sum(widths[:k]), w) for k, w in enumerate(widths)]
    keys = []
    for k, chosen in enumerate(combinations(range(blocks), blocks - radius)):
        value = F.lit(0).cast("long")
        for start, width in (parts[i] for i in chosen):
            value = F.shiftleft(value, width).bitwiseOR(F.shiftrightunsigned(fp, start).bitwiseAND(F.lit((1 << width) - 1).cast("long")))
        keys.append(value.bitwiseAND(F.lit((1 << bits) - 1).cast("long")).bitwiseOR(F.lit(k << 48).cast("long")))
    return F.array(*(keys if bits else keys[:1]))


class _Runs:
    """Rows (key, pair, block, fp) sorted by key and pair: a group's links are found when the next begins."""

    def __init__(self, radius: int):
        self.radius, self.held, self.parts = radius, None, []

    def done(self) -> Iterable[tuple]:
        if self.held is not None:
            yield from self.found(np.array([p[0] for p in self.parts]), np.array([p[1] for p in self.parts], np.int64))

    def found(self, blocks: np.ndarray, signed: np.ndarray) -> Iterable[tuple]:
        label = spanning(signed.view(np.uint64), blocks, self.radius)
        for k in np.flatnonzero(label != np.arange(len(label))):
            yield int(signed[label[k]]), int(signed[k])

    def __call__(self, rows: list[tuple]) -> Iterator[tuple]:
        for key, pair, block, fp in rows:
            if (key, pair) != self.held:
                yield from self.done()
                self.held, self.parts = (key, pair), []
            self.parts.append((block, fp))

    def finish(self) -> Iterator[tuple]:
        yield from self.done()


class _Costs(_Runs):
    """Instead of links: tree nodes with children, comparisons made, and comparisons of all with all."""

    def found(self, blocks: np.ndarray, signed: np.ndarray) -> Iterable[tuple]:
        points, (tree, ask) = signed.view(np.uint64), sides(blocks)
        made = BKTree(points[tree], tree)
        for _ in made.search(points[ask], self.radius):
            pass
        yield made.nodes, made.compared, len(tree) * len(ask)


def dealt(nodes: DataFrame, radius: int = RADIUS, shard: int = SHARD, target: int = TARGET) -> DataFrame:
    """key, pair, block, fp: the fingerprints (distinct fp) of every task, a shard or a pair of a large shard's blocks."""
    ship(nodes.sparkSession)
    n = nodes.count()
    blocks, bits = scheme(n, target, radius)
    # The work is Python's and goes with the fingerprints, so tasks follow their number, not their few bytes.
    tasks = max(int(nodes.sparkSession.conf.get("spark.sql.shuffle.partitions")), n * (math.comb(blocks, radius) if bits else 1) // TASK)
    keyed = nodes.select("fp", F.explode(shard_keys(F.col("fp"), blocks, bits, radius)).alias("key"))
    sizes = keyed.groupBy("key").agg(F.count("*").alias("n")).filter("n > 1").select("key", F.ceil(F.col("n") / shard).cast("int").alias("blocks"))
    met = keyed.join(sizes, "key").withColumn("block", F.pmod(F.xxhash64("fp"), F.col("blocks").cast("long")).cast("int"))
    other = met.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    pair = F.least("block", "other") * F.col("blocks") + F.greatest("block", "other")
    return other.select("key", pair.alias("pair"), "block", "fp").repartition(tasks, "key", "pair").sortWithinPartitions("key", "pair", "fp")


def links(nodes: DataFrame, radius: int = RADIUS, shard: int = SHARD, target: int = TARGET) -> DataFrame:
    """Edges (a, b) of fingerprints that span every group linked within the radius. nodes: distinct fp."""
    return map_rows(dealt(nodes, radius, shard, target), lambda: _Runs(radius), "a long, b long")


def search_cost(nodes: DataFrame, radius: int = RADIUS, shard: int = SHARD, target: int = TARGET) -> DataFrame:
    """One row on the trees of links(): tasks, nodes with children, comparisons made, comparisons without trees."""
    each = map_rows(dealt(nodes, radius, shard, target), lambda: _Costs(radius), "nodes long, compared long, pairs long")
    return each.agg(F.count("*").alias("tasks"), *(F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in ("nodes", "compared", "pairs")))


def cluster(docs: DataFrame, text: str = "text", key: str = "doc_id", radius: int = RADIUS) -> DataFrame:
    """key, fp, component_id (least key reachable by links, the row's own included) of every row."""
    marked = materialize(fingerprints(docs, text, key))
    nodes = materialize(marked.groupBy("fp").agg(F.min(key).alias("rep")))
    roots = connected(links(nodes.select("fp"), radius))
    member = nodes.join(roots, nodes["fp"] == roots["id"]).select("fp", "rep", "component")
    lowest = member.groupBy("component").agg(F.min("rep").alias("lowest"))
    linked = member.join(lowest, "component").select(F.col("fp").alias("linked_fp"), "lowest")
    known = nodes.join(linked, F.col("fp") == F.col("linked_fp"), "left").select("fp", F.coalesce("lowest", "rep").alias("component_id"))
    return marked.join(materialize(known), "fp").select(key, "fp", "component_id")


def hexadecimal(fp: Column) -> Column:
    return F.lpad(F.lower(F.hex(fp)), 16, "0")


def digest(docs: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    return cluster(docs, text, key).select(key, hexadecimal(F.col("fp")).alias("fingerprint"), "component_id")


def keep_first(docs: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """docs without those that share a component with a smaller id; rows without an id stay."""
    name = fresh(docs, "gone")
    gone = cluster(docs, text, key).filter(F.col(key) > F.col("component_id")).select(F.col(key).alias(name)).distinct()
    return docs.join(gone, F.col(key).cast("long") == F.col(name), "left_anti")
