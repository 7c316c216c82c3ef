import random

from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from logbench.functions import distance as D
from logbench.operators import simjoin


def points(spark, texts):
    return spark.createDataFrame([(k, t, len(t)) for k, t in enumerate(texts)], "qid long, txt string, len int")


def pairs(df):
    return {(r["a"], r["b"], r["d"]) for r in df.collect()}


def lev(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        new = [i]
        for j, y in enumerate(b, 1):
            new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (x != y)))
        row = new
    return row[-1]


@given(st.text("ab", max_size=9), st.text("abc", max_size=9))
@settings(max_examples=200, deadline=None)
def test_edit_distance(a, b):
    assert simjoin.edit_distance(a, b) == lev(a, b)


def test_all_lossless_joins_agree(spark):
    rng = random.Random(5)
    base = ["".join(rng.choices("abcd", k=rng.randint(8, 40))) for _ in range(12)]
    texts = ["", "", *base]
    for t in base:
        for _ in range(4):
            s = list(t)
            for _ in range(rng.randint(1, 4)):
                k = rng.randrange(len(s))
                s[k : k + 1] = rng.choice([[], ["x"], [s[k], "y"]]) or s[k : k + 1]
            texts.append("".join(s))
    p = points(spark, texts)
    for theta in ((9, 10), (8, 10)):
        num, den = theta
        truth = {(i, j, d) for i in range(len(texts)) for j in range(i + 1, len(texts)) if (d := lev(texts[i], texts[j])) * den <= (den - num) * max(len(texts[i]), len(texts[j]))}
        assert pairs(simjoin.brute(p, theta)) == truth
        assert pairs(simjoin.segment_join(p, theta)) == truth
        for bounds in ("one", "two"):
            assert pairs(simjoin.exemplar_join(p, theta, m=5, bounds=bounds)) == truth
        assert pairs(simjoin.exemplar_join(p, theta, m=3, bounds="two", length_filter=True, strategy="random")) == truth


def test_threshold_is_integer_arithmetic(spark):
    p = points(spark, ["aaaaaaaaaa", "aaaaaaaaab"])
    assert pairs(simjoin.brute(p)) == {(0, 1, 1)}


def test_two_bounds_compare_no_more_and_lose_nothing(spark):
    p = points(spark, [f"{'ab' * (k % 7 + 3)}{k:03d}" for k in range(40)])
    one, two, length = simjoin.cost_report(p, simjoin.brute(p)).orderBy("bounds").collect()
    assert length["comparisons"] <= two["comparisons"] <= one["comparisons"] <= one["cartesian"]
    assert one["matches"] == two["matches"] == length["matches"] > 0 and one["recall"] == two["recall"] == length["recall"] == 1


def test_long_lists_are_cut(spark, monkeypatch):
    """A key that all members share is sent to many tasks, and every pair still meets once."""
    monkeypatch.setattr(simjoin, "LIST", 7)
    rows = spark.createDataFrame([(k, 1) for k in range(50)], "m long, key int")
    met = simjoin.meet(rows.withColumnRenamed("m", "a"), rows.withColumnRenamed("m", "b"), ["key"], "b", 7)
    assert met.count() == 2500 == met.distinct().count()


def test_too_many_exemplars_are_refused(spark):
    import pytest

    p = points(spark, ["a"] * 3)
    with pytest.raises(ValueError):
        simjoin.pick_exemplars(p.crossJoin(spark.range(2000).select("id")).select("qid", "txt", "len"), m=simjoin.MOST_EXEMPLARS + 1)


def test_minhash_recall(spark):
    rng = random.Random(6)
    texts = ["".join(rng.choices("abcdefgh ", k=120)) for _ in range(40)]
    texts += [t[:60] + "".join(rng.choices("xyz", k=6)) + t[66:] for t in texts]
    p = points(spark, texts)
    assert simjoin.recall(simjoin.lsh_join(p), simjoin.brute(p)).first()["recall"] >= 0.9


def test_words_as_signs(spark):
    df = spark.createDataFrame([("one two  three",), ("one TWO three",), ("",), (None,)], "t string").select(D.words_as_signs(F.col("t")).alias("w"))
    a, b, c, d = (r["w"] for r in df.collect())
    assert len(a) == len(b) == 3 and c == d == "" and lev(a, b) == 1 and all(0x4E00 <= ord(x) < 0x4E00 + D.SIGNS for x in a + b)


def test_longest_normalisation_is_no_metric():
    def norm(a, b):
        return lev(a, b) / max(len(a), len(b))

    assert norm("ab", "ba") > norm("ab", "aba") + norm("aba", "ba")
    assert lev("ab", "ba") <= lev("ab", "aba") + lev("aba", "ba")


def test_joins_of_other_metrics(spark):
    vectors = [(k, [float(k % 5), float(k // 5)]) for k in range(25)]
    sets = [(k, [f"w{j}" for j in range(k % 6, k % 6 + 4 + k % 2)]) for k in range(30)]
    bits = [(k, k * 37 % 256) for k in range(60)]
    cases = (
        ("euclid", vectors, "array<double>", 1.0, lambda x, y: sum((p - q) ** 2 for p, q in zip(x, y, strict=True)) ** 0.5),
        ("jaccard", sets, "array<string>", 0.5, lambda x, y: 1 - len(set(x) & set(y)) / len(set(x) | set(y))),
        ("hamming", bits, "long", 2, lambda x, y: bin(x ^ y).count("1")),
    )
    for metric, rows, kind, reach, distance in cases:
        df = spark.createDataFrame([*rows, (99, None)], f"qid long, val {kind}")
        want = {(a, b) for a, x in rows for b, y in rows if a < b and distance(x, y) <= reach}
        for bounds in ("one", "two"):
            assert {(r["a"], r["b"]) for r in simjoin.metric_join(df, reach, metric, m=4, bounds=bounds).collect()} == want


def test_query_bound_covers_every_partner():
    for n in range(1, 200):
        for m in range(n, n * 10 // 9 + 1):
            assert m // 10 <= n // 9
    assert D.THETA == (9, 10)


def test_vectors_meet_in_blocks(spark):
    """No row for each pair that the bounds leave; every pair within reach, in several blocks, is found once."""
    import numpy as np

    rng = np.random.default_rng(4)
    vals = np.concatenate([rng.normal(size=(600, 8)), np.repeat(rng.normal(size=(20, 8)), 15, axis=0) + rng.normal(size=(300, 8)) * 0.05])
    rows = [(int(k) * 7, v.tolist()) for k, v in enumerate(vals)]
    odd = [(-1, None), (-2, [float("nan")] * 8), (-3, [float("inf")] * 8), (-4, vals[0].tolist()[:7]), (-5, [None] * 8), (-6, []), (-8, [])]
    df = spark.createDataFrame(rows + odd, "qid long, val array<double>")
    d = np.sqrt(((vals[:, None] - vals[None]) ** 2).sum(2))
    want = {(int(a) * 7, int(b) * 7): round(float(d[a, b]), 6) for a, b in zip(*np.nonzero(np.triu(d <= 1.1, 1)), strict=True)} | {(-8, -6): 0.0}
    for bounds in ("one", "two"):
        made = simjoin.metric_join(df, 1.1, bounds=bounds, m=5)
        got = made.collect()
        assert len(got) == len(want) > 2000 and all(abs(want[r["a"], r["b"]] - r["d"]) < 2e-6 for r in got)
        assert "Join" not in made._jdf.queryExecution().executedPlan().toString()


def varied(seed):
    rng = random.Random(seed)
    base = ["".join(rng.choices("abcdefgh", k=rng.randint(60, 200))) for _ in range(20)]
    return base + ["".join(c if rng.random() > 0.04 else rng.choice(["", "x", c + "y"]) for c in t) for t in base for _ in range(3)] + ["", "a", "\U0001f600b"]


def test_edit_distances_of_long_texts():
    import numpy as np

    texts = varied(7)
    codes, sizes = simjoin._codes(texts)
    for t in texts[:4] + texts[-3:]:
        assert np.array_equal(simjoin.edit_distances(t, codes, sizes), [lev(t, u) for u in texts])


def test_texts_meet_in_blocks(spark, monkeypatch):
    """No row for each pair that the bounds leave, and no pair within the threshold is lost, in several blocks."""
    monkeypatch.setattr(simjoin, "candidates", None)
    monkeypatch.setattr(simjoin, "TEXTS", 9)
    monkeypatch.setattr(simjoin, "ASKING", 5)
    p = points(spark, varied(8))
    want = pairs(simjoin.brute(p))
    assert len(want) > 20
    for bounds, lengths in (("one", False), ("two", False), ("two", True)):
        assert pairs(simjoin.exemplar_join(p, bounds=bounds, length_filter=lengths)) == want


def test_costs_are_counted_in_blocks(spark, monkeypatch):
    """What each kind of bounds leaves is counted without a row for each pair, as candidates() gives it."""
    p = points(spark, varied(9))
    chosen = simjoin.pick_exemplars(p)
    kinds = (("one", "one", False), ("two", "two", False), ("two_length", "two", True))
    want = {name: simjoin.candidates(p, chosen, bounds=bounds, length_filter=lengths, both=True).count() for name, bounds, lengths in kinds}
    monkeypatch.setattr(simjoin, "candidates", None)
    monkeypatch.setattr(simjoin, "TEXTS", 9)
    monkeypatch.setattr(simjoin, "ASKING", 5)
    assert {r["bounds"]: r["comparisons"] for r in simjoin.cost_report(p, simjoin.brute(p)).collect()} == want


def test_texts_meet_points_in_blocks(spark, monkeypatch):
    """Texts and points meet without rows for their segments, in several blocks and steps; no pair is lost."""
    monkeypatch.setattr(simjoin, "segment_candidates", None)
    for name, value in (("TEXTS", 20), ("PAIRED", 30), ("MARKS", 200)):
        monkeypatch.setattr(simjoin, name, value)
    texts = varied(10)
    asking = spark.createDataFrame([(t, len(t)) for t in dict.fromkeys(texts)], "txt string, len int")
    known = list(enumerate(texts[::3]))
    want = {(t, k) for t in texts for k, u in known if lev(t, u) * 10 <= max(len(t), len(u))}
    got = [(r["txt"], r["qid"]) for r in simjoin.join_between(asking, spark.createDataFrame([(k, u, len(u)) for k, u in known], "qid long, txt string, len int")).collect()]
    assert len(want) > 40 and set(got) == want and len(got) == len(want)


def test_hashes_of_a_gram_are_those_of_spark(spark):
    """A gram is hashed once; the bands' hashes follow from that one as xxhash64 itself gives them."""
    import numpy as np

    row = spark.range(1).select(F.xxhash64(F.lit("a\u4e00b")).alias("h"), *(F.xxhash64(F.lit("a\u4e00b"), F.lit(k)).alias(f"h{k}") for k in range(72))).first()
    first = np.array([row["h"]], np.int64).view(np.uint64)
    assert [int(simjoin.rehash(k, first).view(np.int64)[0]) for k in range(72)] == [row[f"h{k}"] for k in range(72)]


def test_texts_side_by_side(monkeypatch):
    """Many texts are compared with another at once, each as if it were alone."""
    monkeypatch.setattr(simjoin, "TOGETHER", 500)
    texts = [*varied(11), "", "q" * 130]
    known = simjoin.Rows(texts)
    assert len(known.parts) > 5 and known.distances(texts).tolist() == [[lev(a, b) for b in texts] for a in texts]
    assert known.distances([]).shape == (0, len(texts)) and simjoin.Rows([]).distances(texts).shape == (len(texts), 0)


def test_texts_meet_only_close_lengths(spark, monkeypatch):
    """A block goes to the blocks of close lengths, not to all, and a common length is cut; no pair is lost."""
    monkeypatch.setattr(simjoin, "TEXTS", 9)
    rng = random.Random(12)
    texts = ["".join(rng.choices("abcd", k=k)) for k in range(10, 160)] + ["".join(rng.choices("ab", k=10)) for _ in range(40)]
    p = points(spark, [*texts, *(t[:-1] + "x" for t in texts)])
    chosen = simjoin.pick_exemplars(p)
    rows = simjoin._measured(p, chosen, D.THETA, "max", simjoin._kind(p))
    places, met = simjoin._by_length(rows)
    blocks = max(h for _, h in met) + 1
    assert dict((n, k) for n, _, k in places)[10] > 1 and len(met) < blocks * (blocks + 1) // 4
    want = pairs(simjoin.brute(p))
    assert len(want) > 150 and pairs(simjoin.exemplar_join(p, bounds="two", length_filter=True)) == want


def test_costs_need_no_pair_without_lengths(spark):
    """What bounds without lengths leave is counted on lists: tasks on pairs of blocks don't see texts of other lengths."""
    p = points(spark, ["a" * k for k in (5, 100, 200, 400)])
    chosen = simjoin.pick_exemplars(p)
    want = {name: simjoin.candidates(p, chosen, bounds=bounds, length_filter=lengths, both=True).count() for name, bounds, lengths in (("one", "one", False), ("two", "two", False), ("two_length", "two", True))}
    assert len(simjoin._by_length(simjoin._measured(p, chosen, D.THETA, "max", simjoin._kind(p)))[1]) == 4
    assert {r["bounds"]: r["comparisons"] for r in simjoin.cost_report(p, simjoin.brute(p)).collect()} == want
