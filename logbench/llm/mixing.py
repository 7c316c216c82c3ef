"""Mixing sources to target weights by Sainte-Lague apportionment of equal-token blocks.

Sources in code-point order (null last) get weights in turn; a water level shares all words by weight, no source above
REPEATS times its own words. Blocks of BLOCK words go to sources by highest quotients v / (2k - 1), then within a source to
its shards in the same way. In each shard the documents stand in a seeded order; whole passes take every word, and the
rest of the quota takes the first blocks of that order. So a document is taken 0 to REPEATS times its words. A block is
smaller where all words make fewer than BLOCKS of them, down to one word, so that small tables are mixed as exactly.

Null texts have no words; a source without words gets nothing. Repeated rows are documents of their own, rows of one id and
size in the order of their content. Texts of any length count whole. An empty table gives no rows. Input columns may have
any name; more than MAX_SOURCES sources are an error.
"""

from __future__ import annotations

import heapq

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from logbench.llm.common import WORD, materialize, text_or_empty

WEIGHTS = (5.0, 2.0, 1.0)
REPEATS = 3
BLOCK, BLOCKS = 64, 16_384
SEED = 20240
#: Documents that a shard has on average, so that no source lands in one task; more of them once there would be more than
#: MAX_SHARDS shards in all, a row of which each reaches the driver.
SHARD_DOCS = 1024
MAX_SHARDS = 32_768
#: Sources are a configured list, not data: the driver holds one row for each. More than this is an error, not a cut.
MAX_SOURCES = 4096


def targets(sizes: list[int], weights: tuple[float, ...] = WEIGHTS, repeats: int = REPEATS) -> list[float]:
    """Shares of sum(sizes) by the weights in turn; what exceeds repeats times a size is shared again by weight."""
    out, total = [0.0] * len(sizes), float(sum(sizes))
    free = list(range(len(sizes)))
    left = total
    weight = [weights[i % len(weights)] for i in range(len(sizes))]
    while free:
        whole = sum(weight[i] for i in free)
        share = {i: left * weight[i] / whole for i in free}
        over = [i for i in free if share[i] > repeats * sizes[i]]
        if not over:
            for i in free:
                out[i] = share[i]
            break
        for i in over:
            out[i] = float(repeats * sizes[i])
            left -= out[i]
        free = [i for i in free if i not in set(over)]
    return out


def sainte_lague(votes: list[float], seats: int) -> list[int]:
    """Seats by highest quotients v / (2k - 1); equal quotients go to the earlier entry.

    Rounding v / divisor starts near the end; what is missing or too much is then settled quotient by quotient, so the
    cost follows the number of entries, not of seats.
    """
    whole = sum(votes)
    if seats <= 0 or whole <= 0:
        return [0] * len(votes)
    got = [int(v * seats / whole + 0.5) if v > 0 else 0 for v in votes]
    excess = sum(got) - seats
    if excess > 0:
        heap = [(v / (2 * g - 1), -i) for i, (v, g) in enumerate(zip(votes, got, strict=True)) if g]
        heapq.heapify(heap)
        for _ in range(excess):
            _, i = heapq.heappop(heap)
            got[-i] -= 1
            if got[-i]:
                heapq.heappush(heap, (votes[-i] / (2 * got[-i] - 1), i))
    heap = [(-v / (2 * g + 1), i) for i, (v, g) in enumerate(zip(votes, got, strict=True)) if v > 0]
    heapq.heapify(heap)
    for _ in range(-excess):
        _, i = heapq.heappop(heap)
        got[i] += 1
        heapq.heappush(heap, (-votes[i] / (2 * got[i] + 1), i))
    return got


def block_size(words: int, block: int = BLOCK, blocks: int = BLOCKS) -> int:
    """Words of a block: block, or fewer where that would make less than so many blocks."""
    return max(1, min(block, words // blocks))


def plan(sources: list[tuple[str | None, int, int]], weights: tuple[float, ...] = WEIGHTS, repeats: int = REPEATS, block: int = BLOCK, shard_docs: int = SHARD_DOCS) -> list[dict]:
    """For each source (name, words, documents): its target, blocks and number of shards, in code-point order, null last."""
    ordered = sorted(sources, key=lambda s: (s[0] is None, s[0] or ""))
    aims = targets([s[1] for s in ordered], weights, repeats)
    seats = sainte_lague(aims, round(sum(aims) / block))
    per_shard = max(shard_docs, -(-sum(s[2] for s in ordered) // MAX_SHARDS))
    return [
        {"sid": k, "source": name, "source_size": size, "target": aim, "blocks": q, "shards": max(1, -(-n // per_shard))}
        for k, ((name, size, n), aim, q) in enumerate(zip(ordered, aims, seats, strict=True))
    ]


def shard_quotas(sources: list[dict], sizes: dict[tuple[int, int], int], block: int = BLOCK, repeats: int = REPEATS) -> list[tuple[int, int, int, int]]:
    """(sid, shard, whole passes, words of the last pass) from the words of each shard."""
    out = []
    for s in sources:
        words = [sizes.get((s["sid"], j), 0) for j in range(s["shards"])]
        for j, (z, q) in enumerate(zip(words, sainte_lague([float(w) for w in words], s["blocks"]), strict=True)):
            if z:
                passes = min(repeats, q * block // z)
                out.append((s["sid"], j, passes, 0 if passes == repeats else q * block - passes * z))
    return out


def mix(docs: DataFrame, key: str = "doc_id", text: str = "text", source: str = "source", seed: int = SEED, block: int = BLOCK, weights: tuple[float, ...] = WEIGHTS, repeats: int = REPEATS, shard_docs: int = SHARD_DOCS, carry: dict[str, Column] | None = None) -> DataFrame:
    """key, size, source_size, target, taken (words of the document that the mix takes, repeats counted).

    carry: more output columns; rows of one id and size then stand in the order of a hash of them.
    """
    spark, carry = docs.sparkSession, carry or {}
    size = F.regexp_count(text_or_empty(text), F.lit(WORD)).cast("long")
    sized = materialize(docs.select(F.col(key).cast("long").alias("key"), F.col(source).cast("string").alias("source"), size.alias("size"), *(c.alias(n) for n, c in carry.items())))
    totals = sized.groupBy("source").agg(F.sum("size").alias("size"), F.count("*").alias("n")).limit(MAX_SOURCES + 1).collect()
    if len(totals) > MAX_SOURCES:
        raise ValueError(f"more than {MAX_SOURCES} sources; give a coarser source column")
    block = block_size(sum(r["size"] for r in totals), block)
    sources = plan([(r["source"], r["size"], r["n"]) for r in totals], weights, repeats, block, shard_docs)
    known = spark.createDataFrame(
        [(s["sid"], s["source"], s["source_size"], s["target"], s["shards"]) for s in sources],
        T.StructType.fromDDL("sid int, name string, source_size long, target double, shards int"),
    )
    dealt = sized.join(F.broadcast(known), F.col("source").eqNullSafe(F.col("name"))).withColumn("shard", F.pmod(F.xxhash64("key", F.lit(seed)), F.col("shards").cast("long")).cast("int"))
    # At most MAX_SOURCES + MAX_SHARDS rows by construction.
    cells = dealt.groupBy("sid", "shard").agg(F.sum("size").alias("size")).collect()
    quotas = shard_quotas(sources, {(r["sid"], r["shard"]): r["size"] for r in cells}, block, repeats)
    passes = spark.createDataFrame(quotas, T.StructType.fromDDL("sid int, shard int, passes int, extra long"))
    # Maps have no hash.
    hashed = [f.name for f in sized.schema.fields if f.name in carry and "map<" not in f.dataType.simpleString()]
    ties = [F.xxhash64(*hashed)] if hashed else []
    seeded = Window.partitionBy("sid", "shard").orderBy(F.xxhash64("key", F.lit(seed + 1)), "key", "size", *ties).rowsBetween(Window.unboundedPreceding, -1)
    placed = dealt.withColumn("before", F.coalesce(F.sum("size").over(seeded), F.lit(0)))
    # A row for each cell, so as few.
    joined = placed.join(F.broadcast(passes), ["sid", "shard"], "left")
    rest = F.greatest(F.lit(0), F.least(F.col("size"), F.coalesce("extra", F.lit(0)) - F.col("before")))
    taken = F.coalesce("passes", F.lit(0)) * F.col("size") + rest
    return joined.select(F.col("key").alias(key), "size", "source_size", "target", taken.cast("long").alias("taken"), *carry)


def apply(docs: DataFrame, key: str = "doc_id", **options) -> DataFrame:
    """docs as the mix takes them: each document as many times as its taken words fill it, to the nearest whole.

    At most one document of a shard is taken in part, so whole documents keep the targets. Each row is a document of its
    own, whether its id is null, repeated or neither; documents without words are not taken.
    """
    kept = {f"_keep{k}": F.col(f"`{c}`") for k, c in enumerate(docs.columns)}
    taken = mix(docs, key, **options, carry=kept).filter("size > 0").select(F.floor(F.col("taken") / F.col("size") + 0.5).cast("int").alias("copies"), *kept)
    each = taken.filter("copies > 0").select(F.explode(F.sequence(F.lit(1), "copies")).alias("copy"), *kept)
    return each.select(*(F.col(f"_keep{k}").alias(c) for k, c in enumerate(docs.columns)))
