"""Similarity self-joins: brute force, exemplars in a metric space, segments, MinHash bands; costs and recall.

All take points (qid, txt, len) and give pairs a < b with d and sim, except where another metric is named.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from logbench.functions import distance as D
from logbench.operators import querylog
from logbench.session import release, settle, ship

#: Exemplars are one broadcast row. More are refused: points times exemplars is too much then, and segments are the way.
MOST_EXEMPLARS = 4096
#: Members of a list that one task compares with what asks for it; longer lists are cut.
LIST = 2048
#: Farthest-first selection runs on a sample of this many points for every exemplar asked for.
SAMPLE_PER_EXEMPLAR = 20


def _sides(points: DataFrame) -> tuple[DataFrame, DataFrame]:
    a = points.select(F.col("qid").alias("a"), F.col("txt").alias("txt_a"), F.col("len").alias("len_a"))
    b = points.select(F.col("qid").alias("b"), F.col("txt").alias("txt_b"), F.col("len").alias("len_b"))
    return a, b


def _verified(pairs: DataFrame, theta: tuple[int, int], norm: str) -> DataFrame:
    """Pairs whose distance is within their own threshold, each worked out once and no further than that."""
    limited = pairs.withColumn("t", D.tau(F.col("len_a"), F.col("len_b"), theta, norm)).filter("abs(len_a - len_b) <= t")
    # -1 beyond the pair's threshold.
    checked = limited.withColumn("d", F.expr("levenshtein(txt_a, txt_b, t)")).filter("d between 0 and t")
    return checked.select("a", "b", "d", F.round(D.similarity_of(F.col("d"), F.col("len_a"), F.col("len_b"), norm), 9).alias("sim"))


def brute(points: DataFrame, theta: tuple[int, int] = D.THETA, norm: str = "max") -> DataFrame:
    """Baseline: every pair is compared. Quadratic by intent; for measuring the others on small inputs."""
    b = _sides(points)[1]
    return _verified(spread(points).transform(lambda p: _sides(p)[0]).join(b, F.col("a") < F.col("b")), theta, norm)


# Exemplars


def pick_exemplars(points: DataFrame, m: int | None = None, strategy: str = "farthest", seed: int = 42) -> list[tuple[int, str]]:
    """(qid, txt) of m points, by default the root of their number.

    farthest: the first by hash, then always the point with the largest sum of distances to those chosen, ties to the
    smaller id, among a sample of SAMPLE_PER_EXEMPLAR points each. random: the first m by hash.
    """
    n = points.count()
    m = min(n, m or max(1, round(n**0.5)))
    if m > MOST_EXEMPLARS:
        raise ValueError(f"{m} exemplars are more than {MOST_EXEMPLARS}; use segment_join or fewer exemplars")
    order = F.md5(F.concat(F.col("qid").cast("string"), F.lit(f":{seed}")))
    take = m if strategy == "random" else min(n, m * SAMPLE_PER_EXEMPLAR)
    rows = [(r["qid"], r["txt"]) for r in points.orderBy(order, "qid").limit(take).select("qid", "txt").collect()]
    if strategy == "random" or not rows:
        return rows[:m]
    chosen, sums = [0], np.zeros(len(rows))
    ids = np.array([r[0] for r in rows])
    known = Rows([r[1] for r in rows])
    while len(chosen) < m:
        sums += known.distances([rows[chosen[-1]][1]])[0]
        sums[chosen] = -1
        best = np.flatnonzero(sums == sums.max())
        chosen.append(int(best[np.argmin(ids[best])]))
    return [rows[k] for k in chosen]


def edit_distances(text: str, codes: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Levenshtein distances from text to many texts at once: codes has a row of code points each, sizes their lengths.

    The differences down a column of the table are two bits for each letter of text, in words of 64 (Myers' columns).
    """
    m, words = len(text), -(-len(text) // 64)
    if not m or not len(codes):
        return np.asarray(sizes, np.int32).copy()
    letters, at = np.unique(np.array([ord(c) for c in text], np.uint32), return_inverse=True)
    # Where each letter of text stands; the last row is for all others.
    marks = np.zeros((words, len(letters) + 1), np.uint64)
    for k, c in enumerate(at):
        marks[k // 64, c] |= np.uint64(1 << (k % 64))
    order = np.argsort(-np.asarray(sizes), kind="stable")
    longest = int(sizes[order[0]])
    found = np.searchsorted(letters, codes[order, :longest]).clip(max=len(letters) - 1)
    columns = np.ascontiguousarray(np.where(letters[found] == codes[order, :longest], found, len(letters)).T)
    left = np.searchsorted(-np.asarray(sizes)[order], -np.arange(1, longest + 1), side="right")
    up, down = np.full((words, len(codes)), ~np.uint64(0)), np.zeros((words, len(codes)), np.uint64)
    score = np.full(len(codes), m, np.int32)
    one, top, last = np.uint64(1), np.uint64(63), np.uint64((m - 1) % 64)
    for j in range(longest):
        n = left[j]
        # What a word hands to the next: one more (the first row grows by one in each column) or one less.
        more, less = one, np.uint64(0)
        for w in range(words):
            pv, mv = up[w, :n], down[w, :n]
            eq = marks[w][columns[j, :n]]
            xv = eq | mv
            eq |= less
            xh = (((eq & pv) + pv) ^ pv) | eq
            ph, mh = mv | ~(xh | pv), pv & xh
            if w == words - 1:
                score[:n] += ((ph >> last) & one).astype(np.int32) - ((mh >> last) & one).astype(np.int32)
            ph_out, mh_out = ph >> top, mh >> top
            ph, mh = (ph << one) | more, (mh << one) | less
            more, less = ph_out, mh_out
            up[w, :n] = mh | ~(xv | ph)
            down[w, :n] = ph & xv
    out = np.empty_like(score)
    out[order] = score
    return out


#: Letters of texts that are laid side by side: numbers of so many bits are compared fastest.
TOGETHER = 8000


class Rows:
    """Texts that others are compared with, laid side by side as bits of whole numbers: a text's letters take one bit each, and a
    bit that is always clear keeps carries from the next text."""

    def __init__(self, texts: list[str]) -> None:
        # Texts whose most common letter is the same are neighbours: a letter that none of them has takes fewer steps.
        order = sorted(range(len(texts)), key=lambda k: Counter(texts[k]).most_common(1))
        self.places, self.parts, full = np.argsort(order), [], True
        for k in order:
            if full:
                marks, first, ends, at, starts = {}, 0, 0, 0, []
            starts.append(at)
            first |= 1 << at
            for j, c in enumerate(texts[k], at):
                marks[c] = marks.get(c, 0) | 1 << j
            at += len(texts[k]) + 1
            ends |= 1 << at - 1
            full = at >= TOGETHER
            if full or k == order[-1]:
                self.parts.append((marks, first, ends, at, starts))

    def distances(self, texts: list[str]) -> np.ndarray:
        """Levenshtein distances, a row for each of texts. The differences down a column are two bits for each letter (Myers' columns)."""
        out = [np.zeros((len(texts), 0), np.int32)]
        sizes = np.array([len(t) for t in texts], np.int32)[:, None]
        for marks, first, ends, width, starts in self.parts:
            letters, edge, size, part = (1 << width) - 1 ^ ends, first | ends, -(-width // 8), []
            for k in range(0, len(texts), 256):
                ups, downs = [], []
                for text in texts[k : k + 256]:
                    # Where a column doesn't go up, and where it goes down.
                    flat, down = 0, 0
                    for eq in map(marks.get, text):
                        if eq is None:
                            more = ((down | flat) << 1) | edge
                            flat = (down | more) & letters
                            down &= more
                        else:
                            up = letters ^ flat
                            x = (((eq & up) + up) ^ up) | eq
                            more = ((down | (flat ^ (flat & x))) << 1) | edge
                            near = eq | down
                            flat = (near | more) & letters
                            flat ^= flat & ((up & x) << 1)
                            down = near & more
                    ups.append((letters ^ flat).to_bytes(size, "little"))
                    downs.append(down.to_bytes(size, "little"))
                bits = [np.unpackbits(np.frombuffer(b"".join(x), np.uint8).reshape(-1, size), axis=1, count=width, bitorder="little").view(np.int8) for x in (ups, downs)]
                part.append(np.add.reduceat(bits[0] - bits[1], starts, axis=1, dtype=np.int32))
            out.append(np.concatenate([*part, np.zeros((0, len(starts)), np.int32)]) + sizes)
        return np.concatenate(out, 1)[:, self.places]


#: Pairs whose distances are worked out at once, and cells of the table of marks for them.
PAIRED, MARKS = 65_536, 8_000_000


def paired_distances(texts: list[str], which: np.ndarray, codes: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Levenshtein distance of each pair of texts[which[k]] and row k of codes, as edit_distances has it for one text."""
    if not len(which):
        return np.zeros(0, np.int32)
    own, own_sizes = _codes(texts)
    words = max(1, -(-own.shape[1] // 64))
    letters = np.unique(own)
    marks = np.zeros((words, len(texts), len(letters) + 1), np.uint64)
    for j in range(own.shape[1]):
        some = np.flatnonzero(own_sizes > j)
        marks[j // 64, some, np.searchsorted(letters, own[some, j])] |= np.uint64(1 << (j % 64))
    order = np.argsort(-sizes, kind="stable")
    which, sizes = which[order], sizes[order]
    longest = int(sizes[0])
    if len(letters):
        found = np.searchsorted(letters, codes[order, :longest]).clip(max=len(letters) - 1)
        columns = np.ascontiguousarray(np.where(letters[found] == codes[order, :longest], found, len(letters)).T)
    else:
        columns = np.zeros((longest, len(which)), np.int64)
    left = np.searchsorted(-sizes, -np.arange(1, longest + 1), side="right")
    up, down = np.full((words, len(which)), ~np.uint64(0)), np.zeros((words, len(which)), np.uint64)
    score = own_sizes[which].astype(np.int32)
    at, bit = (score - 1) // 64, ((score - 1) % 64).astype(np.uint64)
    one, top = np.uint64(1), np.uint64(63)
    for j in range(longest):
        n = left[j]
        more, less = one, np.uint64(0)
        for w in range(words):
            pv, mv = up[w, :n], down[w, :n]
            eq = marks[w][which[:n], columns[j, :n]]
            xv = eq | mv
            eq |= less
            xh = (((eq & pv) + pv) ^ pv) | eq
            ph, mh = mv | ~(xh | pv), pv & xh
            score[:n] += (((ph >> bit[:n]) & one).astype(np.int32) - ((mh >> bit[:n]) & one).astype(np.int32)) * (at[:n] == w)
            ph_out, mh_out = ph >> top, mh >> top
            ph, mh = (ph << one) | more, (mh << one) | less
            more, less = ph_out, mh_out
            up[w, :n] = mh | ~(xv | ph)
            down[w, :n] = ph & xv
    out = np.empty_like(score)
    # A text without letters is as far as the other is long.
    out[order] = np.where(own_sizes[which] == 0, sizes, score)
    return out


def _codes(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Code points of texts, a row each, and lengths."""
    sizes = np.array([len(t) for t in texts], np.int64)
    codes = np.zeros((len(texts), int(sizes.max(initial=0))), np.uint32)
    for k, t in enumerate(texts):
        codes[k, : len(t)] = np.frombuffer(t.encode("utf-32-le", "surrogatepass"), np.uint32)
    return codes, sizes


def edit_distance(a: str, b: str) -> int:
    return int(edit_distances(a, *_codes([b]))[0])


def distances(points: DataFrame, exemplars: list[tuple[int, str]]) -> DataFrame:
    """points with away: array of (d, eid), the distance to every exemplar. Each distance is worked out once here."""
    # One row of at most MOST_EXEMPLARS texts.
    known = points.sparkSession.createDataFrame([(exemplars,)], "_known array<struct<eid:long,etxt:string>>")
    away = F.transform("_known", lambda e: F.struct(F.levenshtein(F.col("txt"), e["etxt"]).alias("d"), e["eid"].alias("eid")))
    return spread(points).crossJoin(F.broadcast(known)).withColumn("away", away).drop("_known")


def spread(points: DataFrame) -> DataFrame:
    """Texts are dear to compare: dealt over all cores, however few bytes they are."""
    return points.repartition(max(2, points.sparkSession.sparkContext.defaultParallelism), "qid")


def meet(asking: DataFrame, lists: DataFrame, keys: list[str], member: str, size: int = LIST) -> DataFrame:
    """Equality join of asking rows with the members of lists, in which a list longer than size is cut into parts by a hash
    of the member and whoever asks for it is sent to each part, so that a common key is no single task."""
    parts = lists.groupBy(*keys).agg(F.ceil(F.count("*") / size).cast("int").alias("_parts"))
    cut = lists.join(parts, keys).withColumn("_part", F.pmod(F.xxhash64(member), F.col("_parts").cast("long")).cast("int")).drop("_parts")
    sent = asking.join(parts, keys).withColumn("_part", F.explode(F.sequence(F.lit(0), F.col("_parts") - 1))).drop("_parts")
    return sent.join(cut, [*keys, "_part"]).drop("_part")


def assign(points: DataFrame, exemplars: list[tuple[int, str]]) -> DataFrame:
    """points with eid and de: the nearest exemplar (least id of equals) and its distance."""
    return _nearest(distances(points, exemplars), points.columns)


def _nearest(away: DataFrame, columns: list[str]) -> DataFrame:
    return away.withColumn("_near", F.array_min("away")).select(*columns, F.col("_near.eid").alias("eid"), F.col("_near.d").alias("de"))


def candidates(points: DataFrame, exemplars: list[tuple[int, str]], theta: tuple[int, int] = D.THETA, norm: str = "max", bounds: str = "one", length_filter: bool = False, both: bool = False) -> DataFrame:
    """Ids of the pairs that the triangle inequality leaves: (a, b) with d(a,e) - d(e,b) <= tau, and with bounds='two' also
    d(e,b) - d(a,e) <= tau, for b's exemplar e. Each pair once (a < b), or as often as it is met with both.

    The range on d(e,b) is an equality join on bins of d(e,b) as wide as the least tau allows; an exemplar whose farthest member
    is too near for a is not asked.
    """
    away = settle(distances(points, exemplars).select("qid", "len", "away"))
    lists = _nearest(away, ["qid", "len"]).select("eid", F.col("qid").alias("b"), F.col("len").alias("len_b"), "de")
    width = 8
    lists = lists.withColumn("bin", F.floor(F.col("de") / width).cast("int"))
    radius = lists.groupBy("eid").agg(F.max("de").alias("radius"))
    t = D.tau_query(F.col("len_a"), theta, norm)
    probes = away.select(F.col("qid").alias("a"), F.col("len").alias("len_a"), F.explode("away").alias("e")).select("a", "len_a", F.col("e.eid").alias("eid"), F.col("e.d").alias("da"))
    # One row for each exemplar.
    probes = probes.withColumn("t", t).join(F.broadcast(radius), "eid").filter("da - t <= radius")
    low = F.greatest(F.lit(0), F.floor((F.col("da") - F.col("t")) / width)).cast("int")
    high = F.floor((F.least(F.col("da") + F.col("t"), F.col("radius")) if bounds == "two" else F.col("radius")) / width).cast("int")
    probes = probes.withColumn("bin", F.explode(F.sequence(low, F.greatest(low, high))))
    met = meet(probes, lists, ["eid", "bin"], "b").filter("da - de <= t")
    if bounds == "two":
        met = met.filter("de - da <= t")
    if length_filter:
        met = met.filter("abs(len_a - len_b) <= t")
    return met.filter("a <> b" if both else "a < b").select("a", "b")


#: Texts of a block, least number of blocks, askers that a task compares with a block's members at once, and bits of a sketch.
TEXTS, LEAST_TEXT_BLOCKS, ASKING, SKETCH = 8192, 4, 256, 256
KINDS = {"one": 1, "two": 2, "two_length": 4}


def sketches(codes: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """For each text, the parities of how often letters of each of SKETCH hashes occur. An edit changes two bits at most, so
    texts within d edits differ in no more than 2 d."""
    flags = np.zeros((len(codes), SKETCH), bool)
    row = np.arange(len(codes))
    hashed = ((codes.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(32)) % np.uint64(SKETCH)
    for j in range(codes.shape[1]):
        some = row[sizes > j]
        flags[some, hashed[some, j]] ^= True
    return np.packbits(flags, axis=1).view(np.uint64)


def _kind(points: DataFrame) -> type:
    """Numbers that hold any distance between points."""
    return np.int16 if (points.agg(F.max(F.length("txt"))).first()[0] or 0) < 1 << 15 else np.int32


def _measured(points: DataFrame, exemplars: list[tuple[int, str]], theta: tuple[int, int], norm: str, kind: type) -> DataFrame:
    """qid, len, t (tau_query), away (distance to each exemplar, of the kind of numbers), eid (place of the nearest, least id of
    equals), de (its distance), sketch."""
    texts = [e[1] for e in exemplars]
    ids = np.array([e[0] for e in exemplars])
    by_id = np.argsort(ids, kind="stable")

    def measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = Rows(texts)
        for whole in batches:
            for k in range(0, whole.num_rows, 1024):
                batch = whole.slice(k, 1024)
                some = batch.column("txt").to_pylist()
                away = known.distances(some).astype(kind)
                near = by_id[away[:, by_id].argmin(1)].astype(np.int32)
                packed = pa.array([r.tobytes() for r in away], pa.binary())
                de = away[np.arange(len(near)), near].astype(np.int32)
                yield pa.RecordBatch.from_arrays([batch.column("qid"), batch.column("len"), batch.column("t"), packed, pa.array(near), pa.array(de), pa.array([r.tobytes() for r in sketches(*_codes(some))], pa.binary())], names=["qid", "len", "t", "away", "eid", "de", "sketch"])

    asked = spread(points).select("qid", F.col("len").cast("int").alias("len"), D.tau_query(F.col("len"), theta, norm).cast("int").alias("t"), "txt")
    return asked.mapInArrow(measure, "qid long, len int, t int, away binary, eid int, de int, sketch binary")


def _by_length(rows: DataFrame) -> tuple[list[tuple[int, int, int]], list[tuple[int, int]]]:
    """(len, first block, number of blocks) of each length, and the pairs of blocks that may hold texts of lengths that are close
    enough. A block has texts of neighbouring lengths, about TEXTS of them; a common length has blocks of its own."""
    counts = sorted((r["len"], r["t"], r["n"]) for r in rows.groupBy("len").agg(F.max("t").alias("t"), F.count("*").alias("n")).collect())
    size = max(1, min(TEXTS, -(-sum(c[2] for c in counts) // max(LEAST_TEXT_BLOCKS, 2 * rows.sparkSession.sparkContext.defaultParallelism))))
    places, blocks, filled = [], [], size
    for length, t, n in counts:
        if filled + n <= size:
            blocks[-1] = (blocks[-1][0], length, max(t, blocks[-1][2]))
            places.append((length, len(blocks) - 1, 1))
            filled += n
        else:
            parts = -(-n // size)
            places.append((length, len(blocks), parts))
            blocks += [(length, length, t)] * parts
            filled = n if parts == 1 else size
    return places, [(g, h) for g, (_, end, t) in enumerate(blocks) for h in range(g, len(blocks)) if blocks[h][0] - end <= max(t, blocks[h][2])]


def _blocks(points: DataFrame, exemplars: list[tuple[int, str]], theta: tuple[int, int], norm: str, count: bool) -> DataFrame:
    """Pairs (a, b) that the exemplars' bounds leave (as candidates() has them) and whose lengths and sketches allow the distance, with
    the kinds of bounds (sum of KINDS) that leave them. count: rows without a pair say in n how many pairs a kind of bounds alone
    leaves, both ways.

    Every two blocks of points whose lengths are close enough meet in a task, so that no row is made for a pair that bounds or
    sketches rule out. What bounds without lengths leave is counted on the exemplars' lists, sorted by distance.
    """
    spark, m, kind = points.sparkSession, len(exemplars), _kind(points)
    ship(spark)
    rows = settle(_measured(points, exemplars, theta, norm, kind))
    places, pairs = _by_length(rows)
    known = spark.createDataFrame(places, "len int, first int, parts int")
    placed = rows.join(F.broadcast(known), "len").withColumn("g", (F.col("first") + F.pmod(F.xxhash64("qid"), F.col("parts").cast("long"))).cast("int")).drop("first", "parts")
    # A block goes to each pair of blocks that it is in.
    meets = spark.createDataFrame(sorted({(g, *pair) for pair in pairs for g in pair}), "g int, one int, two int")
    sent = placed.join(F.broadcast(meets), "g").select("one", "two", "g", "qid", "len", "t", "away", "eid", "sketch")

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches([b for b in batches if b.num_rows])
        if not table.num_rows:
            return
        ids, size, t, eid, home = (table.column(c).to_numpy() for c in ("qid", "len", "t", "eid", "g"))
        away = np.frombuffer(b"".join(table.column("away").to_pylist()), kind).reshape(-1, m)
        sketch = np.frombuffer(b"".join(table.column("sketch").to_pylist()), np.uint64).reshape(-1, SKETCH // 64)
        one, two = table.column("one")[0].as_py(), table.column("two")[0].as_py()
        left, right = (np.flatnonzero(home == g) for g in (one, two))
        # No distance and no difference of lengths is beyond what the kind of numbers holds.
        size, t = size.astype(kind), np.minimum(t, np.iinfo(kind).max).astype(kind)
        de = away[np.arange(len(eid)), eid]
        made = 0
        for asking, members in [(left, right)] if one == two else [(left, right), (right, left)]:
            members = members[np.argsort(size[members], kind="stable")]
            asking = asking[np.argsort(size[asking], kind="stable")]
            for at in range(0, len(asking), ASKING):
                a = asking[at : at + ASKING]
                # A pair's lengths differ by no more than its distance.
                reach = int(t[a].max())
                low, high = np.searchsorted(size[members], (int(size[a].min()) - reach, int(size[a].max()) + reach + 1))
                own, limit = away[a], t[a][:, None]
                for k in range(low, high, TEXTS):
                    b = members[k : min(high, k + TEXTS)]
                    gap = own.take(eid[b], axis=1)
                    gap -= de[b]
                    kept_one = gap <= limit
                    kept_one &= np.abs(size[a][:, None] - size[b]) <= limit
                    kept_two = gap >= -limit
                    kept_two &= kept_one
                    if count:
                        made += np.count_nonzero(kept_two)
                    x, y = np.nonzero(kept_one & (ids[a][:, None] < ids[b]))
                    for j in range(0, len(x), PAIRED):
                        i, o = x[j : j + PAIRED], y[j : j + PAIRED]
                        fine = np.bitwise_count(sketch[a[i]] ^ sketch[b[o]]).sum(1, dtype=np.int32) <= 2 * t[a[i]].astype(np.int64)
                        i, o = i[fine], o[fine]
                        if len(i):
                            kinds = KINDS["one"] + (KINDS["two"] + KINDS["two_length"]) * kept_two[i, o].astype(np.int32)
                            yield _kept(ids[a[i]], ids[b[o]], kinds, None)
        if count:
            # A point and itself are no pair.
            yield _kept(None, None, np.array([KINDS["two_length"]], np.int32), np.array([made - (len(left) if one == two else 0)]))

    work.__annotations__ = {"batches": Iterator[pa.RecordBatch], "return": Iterator[pa.RecordBatch]}
    met = _dealt(sent, len(pairs), "one", "two").groupBy("one", "two").applyInArrow(work, "a long, b long, kinds int, n long") if pairs else spark.createDataFrame([], "a long, b long, kinds int, n long")
    return met.unionByName(_left_by_bounds(rows, m, kind)) if count else met


def _left_by_bounds(rows: DataFrame, m: int, kind: type) -> DataFrame:
    """kinds and n: how many pairs, both ways, each kind of bounds without lengths leaves. A point asks each exemplar's list, which is
    sorted by distance, how many members are near enough."""
    # A row for each exemplar and distance that its list has, not for its members.
    cells = sorted((r["eid"], r["de"], r["n"]) for r in rows.groupBy("eid", "de").agg(F.count("*").alias("n")).collect())
    lists = {}
    for e, de, n in cells:
        lists.setdefault(e, ([], [0]))
        lists[e][0].append(de)
        lists[e][1].append(lists[e][1][-1] + n)
    lists = {e: (np.array(des, kind), np.array(sums, np.int64)) for e, (des, sums) in lists.items()}

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        one = two = 0
        for batch in batches:
            away = np.frombuffer(b"".join(batch.column("away").to_pylist()), kind).reshape(-1, m).T.astype(np.int32)
            t = batch.column("t").to_numpy()
            for e, (des, sums) in lists.items():
                below = sums[np.searchsorted(des, away[e] - t)]
                one += int((sums[-1] - below).sum())
                two += int((sums[np.searchsorted(des, away[e] + t, side="right")] - below).sum())
            # A point and itself are no pair.
            one, two = one - batch.num_rows, two - batch.num_rows
        yield _kept(None, None, np.array([KINDS["one"], KINDS["two"]], np.int32), np.array([one, two]))

    return rows.select("t", "away").mapInArrow(count, "a long, b long, kinds int, n long")


def _kept(a: np.ndarray | None, b: np.ndarray | None, kinds: np.ndarray, n: np.ndarray | None) -> pa.RecordBatch:
    columns = [pa.nulls(len(kinds), pa.int64()) if c is None else pa.array(c, pa.int64()) for c in (a, b, n)]
    return pa.RecordBatch.from_arrays([columns[0], columns[1], pa.array(kinds, pa.int32()), columns[2]], names=["a", "b", "kinds", "n"])


def exemplar_join(points: DataFrame, theta: tuple[int, int] = D.THETA, m: int | None = None, bounds: str = "one", norm: str = "max", length_filter: bool = False, strategy: str = "farthest", seed: int = 42) -> DataFrame:
    """Lossless: what the bounds leave, of two_length if asked for, is verified unless sketches or lengths show that it is too far."""
    exemplars = pick_exemplars(points, m, strategy, seed)
    if not exemplars:
        return brute(points, theta, norm)
    kind = KINDS["two_length" if bounds == "two" and length_filter else bounds]
    left = settle(_blocks(points, exemplars, theta, norm, False).filter(F.col("kinds").bitwiseAND(F.lit(kind)) > 0).select("a", "b"))
    return _verified(_with_texts(left, points), theta, norm)


def cost_report(points: DataFrame, truth: DataFrame, theta: tuple[int, int] = D.THETA, m: int | None = None, norm: str = "max", strategy: str = "farthest", seed: int = 42) -> DataFrame:
    """One row per kind of bounds (two_length: two and the difference of lengths): Cartesian product, exemplar distances,
    comparisons left, matches, shares of the product, and recall of the pairs of truth (a, b)."""
    spark = points.sparkSession
    exemplars = pick_exemplars(points, m, strategy, seed)
    n, rows = points.count(), []
    met = settle(_blocks(points, exemplars, theta, norm, True)) if exemplars else None
    counts = {r["kinds"]: r["n"] for r in met.filter("a is null").groupBy("kinds").agg(F.sum("n").alias("n")).collect()} if exemplars else {}
    kinds = met.filter("a is not null").select("a", "b", "kinds") if exemplars else spark.createDataFrame([], "a long, b long, kinds int")
    verified = settle(_verified(_with_texts(kinds, points), theta, norm).join(kinds, ["a", "b"]))
    truth = settle(truth.select("a", "b"))
    for name, kind in KINDS.items():
        matches = verified.filter(F.col("kinds").bitwiseAND(F.lit(kind)) > 0)
        made, share = counts.get(kind, 0), max(1, n * n)
        rows.append((name, n * n, n * len(exemplars), made, matches.count(), made / share, (made + n * len(exemplars)) / share, recall(matches, truth).first()["recall"]))
    for df in (met, verified, truth):
        if df is not None:
            release(df)
    return spark.createDataFrame(rows, "bounds string, cartesian long, exemplar_distances long, comparisons long, matches long, ratio double, ratio_with_exemplars double, recall double")


# Segments: texts within tau edits share one of tau + 1 segments, near its place


def segment_candidates(points: DataFrame, theta: tuple[int, int] = D.THETA) -> DataFrame:
    """Pairs (a, b), a < b, that share a segment; every pair within the threshold (norm max) is among them."""
    num, den = theta
    # A partner at least as long as l is at most l * den / num long.
    def parts(length: Column) -> Column:
        return (D._div(D._div(length * den, num) * (den - num), den) + 1).cast("int")

    def begin(length: Column, k: Column, i: Column) -> Column:
        base = ((length - length % k) / k).cast("int")
        return ((i - 1) * base + F.greatest(F.lit(0), i - 1 - (k - length % k)) + 1).cast("int")

    def width(length: Column, k: Column, i: Column) -> Column:
        return (((length - length % k) / k).cast("int") + (i > k - length % k).cast("int")).cast("int")

    some = points.filter("len > 0").select("qid", "txt", F.col("len").cast("int").alias("len"))
    k = parts(F.col("len"))
    index = some.withColumn("k", k).select(F.col("qid").alias("x"), F.col("len").alias("l"), F.explode(F.sequence(F.lit(1), "k")).alias("i"), "txt", "k")
    index = index.select("x", "l", "i", F.substring("txt", begin(F.col("l"), F.col("k"), F.col("i")), width(F.col("l"), F.col("k"), F.col("i"))).alias("seg"))
    # A probe of length L asks for partners of every length l that is not longer, and there for each segment's places.
    t = D._div(F.col("len") * (den - num), den)
    probe = some.select(F.col("qid").alias("y"), "txt", "len", F.explode(F.sequence(F.greatest(F.lit(1), F.col("len") - t), F.col("len"))).alias("l"), t.alias("t")).withColumn("k", parts(F.col("l")))
    probe = probe.withColumn("i", F.explode(F.sequence(F.lit(1), "k")))
    p, w, gap = begin(F.col("l"), F.col("k"), F.col("i")), width(F.col("l"), F.col("k"), F.col("i")), F.col("len") - F.col("l")
    last = F.col("k") - 1
    low = F.greatest(F.lit(1), p - (F.col("i") - 1), p + gap - (last + 1 - F.col("i")))
    high = F.least(F.col("len") - w + 1, p + (F.col("i") - 1), p + gap + (last + 1 - F.col("i")))
    probe = probe.select("y", "txt", "l", "i", low.cast("int").alias("low"), high.cast("int").alias("high"), w.alias("w")).filter("low <= high and w > 0").withColumn("at", F.explode(F.sequence("low", "high")))
    probe = probe.select("y", "l", "i", F.substring("txt", F.col("at"), F.col("w")).alias("seg")).distinct()
    met = meet(probe, index.filter("seg <> ''"), ["l", "i", "seg"], "x").filter("x <> y")
    pairs = met.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct()
    empty = points.filter("len = 0").select(F.col("qid").alias("e"))
    return pairs.unionByName(empty.join(empty.withColumnRenamed("e", "f"), F.col("e") < F.col("f")).select(F.col("e").alias("a"), F.col("f").alias("b")))


def _with_texts(pairs: DataFrame, points: DataFrame) -> DataFrame:
    a, b = _sides(points)
    return pairs.join(a, "a").join(b, "b")


def segment_join(points: DataFrame, theta: tuple[int, int] = D.THETA) -> DataFrame:
    """Lossless by equality joins alone; the way for inputs where points times exemplars is too much."""
    return _verified(_with_texts(segment_candidates(points, theta), points), theta, "max")


def join_between(texts: DataFrame, points: DataFrame, theta: tuple[int, int] = D.THETA) -> DataFrame:
    """txt and qid of each pair of a text (txt, len; distinct) and a point (qid, txt, len) within the threshold.

    Every block of texts meets every block of points in a task, which leaves out by lengths and sketches what is too far and
    works out the distances of the rest.
    """
    num, den = theta
    ship(texts.sparkSession)
    sides = settle(texts.select(F.lit(None).cast("long").alias("qid"), "txt", F.lit(True).alias("asks")).unionByName(points.select("qid", "txt", F.lit(False).alias("asks"))))
    sizes = {r["asks"]: r["n"] for r in sides.groupBy("asks").agg(F.count("*").alias("n")).collect()}
    # So many blocks of texts at least that all cores have some.
    g = max(texts.sparkSession.sparkContext.defaultParallelism * 2, -(-sizes.get(True, 0) // TEXTS))
    h = max(1, -(-sizes.get(False, 0) // TEXTS))
    own, other = (F.pmod(F.xxhash64("txt"), F.lit(n)).cast("int") for n in (g, h))
    every = [F.explode(F.sequence(F.lit(0), F.lit(n - 1))) for n in (g, h)]
    sent = sides.filter("asks").select("*", own.alias("g"), every[1].alias("h")).unionByName(sides.filter("not asks").select("*", every[0].alias("g"), other.alias("h")))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches([b for b in batches if b.num_rows])
        asks = table.column("asks").to_numpy()
        some, known = table.filter(pa.array(asks)), table.filter(pa.array(~asks))
        if not some.num_rows or not known.num_rows:
            return
        codes, size = _codes(some.column("txt").to_pylist())
        order = np.argsort(size, kind="stable")
        size, codes = size[order], codes[order]
        sketch = sketches(codes, size)
        point_texts, ids = known.column("txt").to_pylist(), known.column("qid").to_pylist()
        marks = sketches(*_codes(point_texts))
        lengths = [len(t) for t in point_texts]
        # Points of a step share a table of marks; the sizes of their texts and letters bound how many they are.
        step = max(1, MARKS // max(1, -(-max(lengths) // 64) * (len(set("".join(point_texts))) + 1)))
        for start in range(0, len(point_texts), step):
            part = point_texts[start : start + step]
            which, rows, limits = [], [], []
            for k, text in enumerate(part, start):
                # A partner's length lies between these, as the longer of the two sets the limit.
                low, high = np.searchsorted(size, (len(text) * num // den, len(text) * den // num + 1))
                limit = np.maximum(size[low:high], len(text)) * (den - num) // den
                near = np.flatnonzero((np.abs(size[low:high] - len(text)) <= limit) & (np.bitwise_count(sketch[low:high] ^ marks[k]).sum(1, dtype=np.int32) <= 2 * limit))
                which.append(np.full(len(near), k - start))
                rows.append(low + near)
                limits.append(limit[near])
                if k + 1 == start + len(part) or sum(map(len, rows)) >= PAIRED:
                    w, r, t = np.concatenate(which), np.concatenate(rows), np.concatenate(limits)
                    fine = paired_distances(part, w, codes[r], size[r]) <= t
                    which, rows, limits = [], [], []
                    if fine.any():
                        found = some.column("txt").take(pa.array(order[r[fine]])).combine_chunks()
                        yield pa.RecordBatch.from_arrays([found, pa.array([ids[start + x] for x in w[fine]], pa.int64())], names=["txt", "qid"])

    work.__annotations__ = {"batches": Iterator[pa.RecordBatch], "return": Iterator[pa.RecordBatch]}
    return _dealt(sent, g * h, "g", "h").groupBy("g", "h").applyInArrow(work, "txt string, qid long")


def _dealt(df: DataFrame, groups: int, *keys: str) -> DataFrame:
    """Groups that are dear to work on, however few bytes they are: as many partitions, up to four for a core."""
    return df.repartition(min(groups, max(df.sparkSession.sparkContext.defaultParallelism * 4, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))), *keys)


def rehash(k: int, seeds: np.ndarray) -> np.ndarray:
    """What xxhash64 makes of hashes and the whole number k after them: the number's hash with each hash as seed."""
    p1, p2, p3, p5 = (np.uint64(x) for x in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x27D4EB2F165667C5))
    h = (seeds + p5 + np.uint64(4)) ^ np.uint64(k * int(p1) & 0xFFFFFFFFFFFFFFFF)
    h = ((h << np.uint64(23)) | (h >> np.uint64(41))) * p2 + p3
    h = (h ^ (h >> np.uint64(33))) * p2
    h = (h ^ (h >> np.uint64(29))) * p3
    return h ^ (h >> np.uint64(32))


def lsh_join(points: DataFrame, theta: tuple[int, int] = D.THETA, bands: int = 24, rows: int = 3, q: int = 3) -> DataFrame:
    """Lossy: pairs whose q-gram MinHashes agree on a band, verified.

    Texts within a tenth of their length share about half of their grams, so bands of three hashes meet about all of them.
    """
    n = F.length("txt")
    # A gram that comes again changes no least hash.
    grams = F.when(n < q, F.array("txt")).otherwise(F.transform(F.sequence(F.lit(1), F.greatest(F.lit(1), n - q + 1)), lambda i: F.substring("txt", i, F.lit(q))))
    hashed = points.select("qid", F.transform(grams, lambda g: F.xxhash64(g)).alias("h"))
    many = bands * rows

    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, whole.num_rows, 256):
                batch = whole.slice(at, 256)
                column = batch.column("h")
                ends = column.offsets.to_numpy().astype(np.int64)
                values = column.flatten().to_numpy(zero_copy_only=False).view(np.uint64)
                least = np.stack([np.minimum.reduceat(rehash(k, values).view(np.int64), ends[:-1] - ends[0]) for k in range(many)], 1)
                lists = pa.ListArray.from_arrays(pa.array(np.arange(len(least) + 1, dtype=np.int32) * many), pa.array(least.ravel()))
                yield pa.RecordBatch.from_arrays([batch.column("qid"), lists], names=["qid", "s"])

    ship(points.sparkSession)
    signed = spread(hashed).mapInArrow(sign, "qid long, s array<long>")
    keys = signed.select("qid", F.posexplode(F.array(*(F.xxhash64(*(F.col("s")[b * rows + r] for r in range(rows)), F.lit(b)) for b in range(bands)))).alias("band", "key"))
    met = meet(keys.select(F.col("qid").alias("a"), "band", "key"), keys.select(F.col("qid").alias("b"), "band", "key"), ["band", "key"], "b").filter("a < b").select("a", "b").distinct()
    return _verified(_with_texts(met, points), theta, "max")


def recall(found: DataFrame, truth: DataFrame) -> DataFrame:
    """pairs, found pairs and recall."""
    hit = truth.select("a", "b").join(found.select("a", "b").withColumn("hit", F.lit(1)), ["a", "b"], "left")
    return hit.agg(F.count("*").alias("pairs"), F.count("hit").alias("found")).withColumn("recall", F.coalesce(F.try_divide("found", "pairs"), F.lit(1.0)))


# Other metric spaces and the structural alternative


#: Metrics by name: distance of two columns.
METRICS = {"euclid": D.euclid, "jaccard": D.jaccard, "hamming": D.hamming}


def metric_join(points: DataFrame, reach: float, metric: str = "euclid", m: int = 16, bounds: str = "two", seed: int = 42) -> DataFrame:
    """Pairs of points (qid, val) whose distance by a metric is at most reach, by exemplars chosen by hash: a < b, d.

    euclid: arrays of numbers of one length; jaccard: arrays as sets; hamming: whole numbers as bits. Points without a value,
    and with euclid those that hold a null or are no numbers, link with nothing.
    """
    if not 0 < m <= MOST_EXEMPLARS:
        raise ValueError(f"between 1 and {MOST_EXEMPLARS} exemplars")
    distance = METRICS[metric]
    some = points.filter("val is not null").select("qid", (F.col("val").cast("array<double>") if metric == "euclid" else F.col("val")).alias("val"))
    if metric == "euclid":
        some = some.filter(~F.exists("val", lambda x: x.isNull() | F.isnan(x)))
    order = F.md5(F.concat(F.col("qid").cast("string"), F.lit(f":{seed}")))
    if metric == "euclid":
        return _vector_join(some, [r["val"] for r in some.orderBy(order, "qid").limit(m).select("val").collect()], reach, bounds)
    known = some.orderBy(order, "qid").limit(m).agg(F.collect_list(F.struct(F.col("qid").alias("eid"), F.col("val").alias("v"))).alias("_known"))
    away = F.transform("_known", lambda e: F.struct(distance(F.col("val"), e["v"]).cast("double").alias("d"), e["eid"].alias("eid")))
    rows = settle(some.crossJoin(F.broadcast(known)).select("qid", away.alias("all")))
    slack = reach + 1e-9
    width = max(slack, 1e-6)
    lists = rows.withColumn("near", F.array_min("all")).select(F.col("qid").alias("b"), F.col("near.eid").alias("eid"), F.col("near.d").alias("de")).withColumn("bin", F.floor(F.col("de") / width))
    probes = rows.select(F.col("qid").alias("a"), F.explode("all").alias("e")).select("a", F.col("e.eid").alias("eid"), F.col("e.d").alias("da"))
    probes = probes.withColumn("bin", F.explode(F.sequence(F.floor((F.col("da") - slack) / width), F.floor((F.col("da") + slack) / width))))
    if bounds == "one":
        # Only the lists' members that are too near their exemplar are left out.
        radius = lists.groupBy("eid").agg(F.max("bin").alias("most"))
        probes = probes.groupBy("a", "eid", "da").agg(F.min("bin").alias("low")).join(F.broadcast(radius), "eid").filter("low <= most").withColumn("bin", F.explode(F.sequence(F.greatest(F.lit(0).cast("long"), "low"), "most"))).drop("low", "most")
    met = meet(probes, lists, ["eid", "bin"], "b").filter((F.col("da") - F.col("de") <= slack) & ((F.lit(bounds) == "one") | (F.col("de") - F.col("da") <= slack)) & (F.col("a") < F.col("b"))).select("a", "b")
    sides = met.join(some.select(F.col("qid").alias("a"), F.col("val").alias("x")), "a").join(some.select(F.col("qid").alias("b"), F.col("val").alias("y")), "b")
    return sides.withColumn("d", distance(F.col("x"), F.col("y")).cast("double")).filter(F.col("d") <= reach).select("a", "b", F.round("d", 6).alias("d"))


#: Vectors of a block: two blocks are one task. A task compares PROBES vectors with LIST_STEP members of a list at a time, and
#: gives EXACT pairs at a time.
BLOCK, LEAST_BLOCKS, PROBES, LIST_STEP, EXACT = 32_768, 4, 2048, 512, 65_536


def _vector_join(points: DataFrame, exemplars: list[list[float]], reach: float, bounds: str) -> DataFrame:
    """metric_join of vectors (qid, val): every two blocks of them meet in a task, which leaves out by the exemplars' bounds what
    is too far and compares the rest as matrices; what may be near is measured as D.euclid does."""
    ship(points.sparkSession)
    blocks = max(LEAST_BLOCKS, -(-points.count() // BLOCK))
    placed = points.withColumn("g", F.pmod(F.xxhash64("qid"), F.lit(blocks)).cast("int")).withColumn("size", F.size("val"))
    # Block g goes to each pair of blocks (least, greatest) that it is in.
    sent = placed.withColumn("h", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))).select("size", F.least("g", "h").alias("one"), F.greatest("g", "h").alias("two"), "g", "qid", "val")

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, vals, homes, pair = [], [], [], None
        for batch in batches:
            if batch.num_rows:
                pair = batch.column("one")[0].as_py(), batch.column("two")[0].as_py()
                ids.append(batch.column("qid").to_numpy(zero_copy_only=False))
                homes.append(batch.column("g").to_numpy(zero_copy_only=False))
                vals.append(batch.column("val").flatten().to_numpy(zero_copy_only=False).reshape(batch.num_rows, -1))
        if pair is None:
            return
        ids, vals, homes = np.concatenate(ids), np.concatenate(vals), np.concatenate(homes)
        # Vectors without components are all alike; one that holds infinity is near none.
        vals = vals if vals.shape[1] else np.zeros((len(ids), 1))
        fine = np.isfinite(vals).all(1)
        ids, vals, homes = ids[fine], vals[fine], homes[fine]
        left, right = homes == pair[0], homes == pair[1]
        known = [e for e in exemplars if len(e) == vals.shape[1] and np.isfinite(e).all()] or [vals[0]] if len(vals) else []
        if known:
            yield from near_vectors(ids[left], vals[left], ids[right], vals[right], np.array(known, np.float64), reach, bounds, pair[0] == pair[1])

    work.__annotations__ = {"batches": Iterator[pa.RecordBatch], "return": Iterator[pa.RecordBatch]}
    met = sent.groupBy("size", "one", "two").applyInArrow(work, "a long, b long, d double")
    return met.select("a", "b", F.round("d", 6).alias("d"))


def _links(a: np.ndarray, b: np.ndarray, d: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(np.minimum(a, b), pa.int64()), pa.array(np.maximum(a, b), pa.int64()), pa.array(d, pa.float64())], names=["a", "b", "d"])


def _away(vals: np.ndarray, exemplars: np.ndarray) -> np.ndarray:
    return np.stack([np.sqrt(((vals - e) ** 2).sum(1)) for e in exemplars], 1)


def near_vectors(ids: np.ndarray, vals: np.ndarray, list_ids: np.ndarray, list_vals: np.ndarray, exemplars: np.ndarray, reach: float, bounds: str = "two", own: bool = False) -> Iterator[pa.RecordBatch]:
    """Pairs of a vector and a list's member within reach; own: both are the same, and each pair is given once.

    Members lie by their nearest exemplar and the distance from it, so that the bounds hold for steps of them."""
    away, list_away = _away(vals, exemplars), _away(list_vals, exemplars)
    nearest = list_away.argmin(1)
    squares, list_squares = (vals**2).sum(1), (list_vals**2).sum(1)
    # What rounding may add to a distance that is within reach.
    slack = reach + 1e-9 * (1 + max(away.max(initial=0), list_away.max(initial=0)))
    for e in range(len(exemplars)):
        members = np.flatnonzero(nearest == e)
        members = members[np.argsort(list_away[members, e], kind="stable")]
        for at in range(0, len(members), LIST_STEP):
            some = members[at : at + LIST_STEP]
            asking = away[:, e] - list_away[some[-1], e] <= slack
            if bounds == "two":
                asking &= list_away[some[0], e] - away[:, e] <= slack
            asking = np.flatnonzero(asking)
            for k in range(0, len(asking), PROBES):
                rows = asking[k : k + PROBES]
                sums = squares[rows][:, None] + list_squares[some]
                near = sums * (1 - 1e-9) - 2 * (vals[rows] @ list_vals[some].T) <= reach * reach * (1 + 1e-9)
                if own:
                    near &= ids[rows][:, None] < list_ids[some]
                x, y = np.nonzero(near)
                for j in range(0, len(x), EXACT):
                    i, o = rows[x[j : j + EXACT]], some[y[j : j + EXACT]]
                    # Component after component, as D.euclid adds them.
                    d = np.sqrt(np.cumsum((vals[i] - list_vals[o]) ** 2, axis=1)[:, -1])
                    keep = d <= reach
                    if keep.any():
                        yield _links(ids[i][keep], list_ids[o][keep], d[keep])


def pattern_set(text: Column) -> Column:
    """Triple patterns of a canonical query as a set of texts, variables kept."""
    body = F.regexp_replace(F.regexp_replace(text, r"^[^{]*\{", ""), r"[{}]| UNION | OPTIONAL |FILTER[^.}]*", " . ")
    return F.array_distinct(F.filter(F.transform(F.split(body, r" \. |\. |;"), lambda p: F.trim(p)), lambda p: p != ""))


def structure_join(queries: DataFrame, least: float = 0.5) -> DataFrame:
    """Pairs of (qid, canon) by Jaccard similarity of their pattern sets, met by shared patterns. a < b, sim."""
    sets = queries.select("qid", pattern_set(F.col("canon")).alias("s")).withColumn("n", F.size("s"))
    each = sets.select("qid", "n", F.explode("s").alias("p"))
    met = meet(each.select(F.col("qid").alias("a"), F.col("n").alias("na"), "p"), each.select(F.col("qid").alias("b"), F.col("n").alias("nb"), "p"), ["p"], "b").filter("a < b")
    shared = met.groupBy("a", "b", "na", "nb").agg(F.count("*").alias("k"))
    return shared.select("a", "b", F.round(F.col("k") / (F.col("na") + F.col("nb") - F.col("k")), 6).alias("sim")).filter(F.col("sim") >= least)


def to_graph(pairs: DataFrame, points: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Edges (a, b, w) and nodes (id), isolated ones too."""
    return pairs.select("a", "b", F.col("sim").alias("w")), points.select(F.col("qid").alias("id"))


def sql_pairs(points: str, theta: tuple[int, int] = D.THETA) -> str:
    """DuckDB: every pair compared; points: SELECT of qid, txt, len. Texts must be ASCII, as DuckDB counts bytes."""
    num, den = theta
    return f"WITH q AS MATERIALIZED ({points}), p AS (SELECT x.qid AS a, y.qid AS b, levenshtein(x.txt, y.txt) AS d, greatest(x.len, y.len) AS m FROM q x JOIN q y ON x.qid < y.qid AND abs(x.len - y.len) * {den} <= greatest(x.len, y.len) * {den - num}) SELECT a, b, d::INT AS d, CASE WHEN m = 0 THEN 1.0 ELSE round(1 - d::DOUBLE / m, 9) END AS sim FROM p WHERE d * {den} <= m * {den - num}"
