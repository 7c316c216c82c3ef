"""Feature counts of queries by expressions, feature masks, ranking of clusters, choice of prototypes, coverage."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from logbench.session import settle

#: The eight features in order; the word that each but the first counts.
NAMES = ("gp", "uon", "opt", "dst", "flt", "lng", "reg", "str")
WORDS = {"uon": "UNION", "opt": "OPTIONAL", "dst": "DISTINCT", "flt": "FILTER", "lng": "LANG(?:MATCHES)?", "reg": "REGEX", "str": "STR"}
MASKS = (('"[^"]*"', '""'), ("<[^<>\" ]*>", "<>"), ("[0-9]+[.][0-9]+", "0"))
CONDITION = "FILTER *(?:[A-Za-z]+ *)?[(](?:[^()]|[(](?:[^()]|[(](?:[^()]|[(][^()]*[)])*[)])*[)])*[)]"


def masked(text: Column) -> Column:
    """Text without what is inside literals, resources and decimals."""
    for pattern, sign in MASKS:
        text = F.regexp_replace(text, pattern, sign)
    return text


def counts(text: Column) -> dict[str, Column]:
    """Number of each feature; triple patterns are the pieces between separators once conditions are gone."""
    plain = masked(text)
    body = F.regexp_replace(F.regexp_replace(F.regexp_replace(plain, "^[^{]*", ""), CONDITION, " . "), "UNION|OPTIONAL|[{}]", " . ")
    pieces = F.filter(F.transform(F.split(body, "[.;,]"), lambda x: F.trim(x)), lambda x: x != "")
    out = {"gp": F.size(pieces)}
    out |= {k: F.regexp_count(plain, F.lit(rf"\b{w}\b")) for k, w in WORDS.items()}
    return out


def extract(df: DataFrame, col: str = "canon") -> DataFrame:
    """df with one integer column per feature. The text is expected in normal form."""
    return df.withColumns({k: c.cast("int") for k, c in counts(F.col(col)).items()})


def mask(prefix: str = "") -> Column:
    """Bit k set if the k-th feature occurs; more than one triple pattern counts for the first."""
    out = F.lit(0)
    for k, name in enumerate(NAMES):
        out = out.bitwiseOR(F.when(F.col(prefix + name) > (1 if name == "gp" else 0), 1 << k).otherwise(0))
    return out.cast("int")


def as_map() -> Column:
    return F.create_map(*(x for n in NAMES for x in (F.lit(n), F.col(n))))


def numbered(df: DataFrame, *order: Column, name: str = "rank") -> DataFrame:
    """df with the place of each row (from 1) in an order that leaves no ties, by a range sort.

    Each task numbers its own range, and the sizes of the ranges before it, a row for each task, are added.
    """
    tasks = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    held = settle(df.repartitionByRange(tasks, *order).sortWithinPartitions(*order).withColumn("_at", F.monotonically_increasing_id()))
    task = F.shiftright("_at", 33).alias("_task")
    sizes = held.groupBy(task).agg(F.count("*").alias("_n"))
    before = sizes.select("_task", F.coalesce(F.sum("_n").over(Window.orderBy("_task").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_before"))
    placed = held.withColumn("_task", task).join(F.broadcast(before), "_task")
    return placed.select(*df.columns, (F.col("_before") + F.col("_at").bitwiseAND(F.lit((1 << 33) - 1)) + 1).alias(name))


def rank_clusters(members: DataFrame, freq: DataFrame) -> DataFrame:
    """cid, weight (sum of its queries' frequencies) and rank, largest first, ties by cid."""
    summed = members.join(freq.select("qid", "freq"), "qid").groupBy("cid").agg(F.sum("freq").alias("weight"))
    return numbered(summed, F.desc("weight"), F.asc("cid"))


def _held(rows: DataFrame) -> DataFrame:
    """rows (one per cluster and query) once for each feature that the query has: feature in front."""
    each = F.explode(F.array(*(F.struct(F.lit(n).alias("feature"), F.col(n).alias("n")) for n in NAMES))).alias("f")
    return rows.select("cid", "qid", "freq", "rank", "canon", each).filter("f.n > 0").select("f.feature", "cid", "qid", "freq", "rank", "canon")


def first_prototypes(members: DataFrame, queries: DataFrame) -> DataFrame:
    """feature, cid, qid, freq: for each feature the highest-ranked cluster that holds it, there its most frequent query.

    queries: qid, canon, freq and the feature columns.
    """
    rows = members.join(queries, "qid").join(rank_clusters(members, queries), "cid")
    # The best cluster and in it the most frequent query that has the feature, as one partial aggregate.
    best = _held(rows).groupBy("feature").agg(F.min(F.struct("rank", (-F.col("freq")).alias("less"), "canon", "qid", "cid")).alias("b"))
    return best.select("feature", F.col("b.cid").alias("cid"), F.col("b.qid").alias("qid"), (-F.col("b.less")).alias("freq"))


#: Parts in which the best of a reason are looked for before they are compared.
SALTS = 64


def prototypes(members: DataFrame, queries: DataFrame, n: int = 25) -> DataFrame:
    """pos, reason, cid, qid, canon, freq of n prototypes, fewer if there are not so many queries.

    First each feature in turn has its prototype, as first_prototypes() gives it: features may share a cluster, and a query
    that stands for several has them all as its reason. Then feature combinations and numbers of triple patterns take
    turns, each with the next cluster by rank that has given nothing yet; once none is left, clusters give more. The driver
    walks the best clusters of each reason, n of them: feature combinations and bounded pattern counts, whatever the
    number of clusters.
    """
    rows = members.join(queries, "qid").join(rank_clusters(members, queries), "cid").withColumn("mask", mask())
    first = {r["feature"]: r for r in first_prototypes(members, queries).join(queries.select("qid", "canon"), "qid").collect()}
    reasons = F.explode(F.array(F.concat(F.lit("mask:"), F.col("mask").cast("string")), F.concat(F.lit("gp:"), F.least("gp", F.lit(12)).cast("string")))).alias("reason")
    # Each cluster's n most frequent queries for a reason, as later passes may take more than one, then the n first clusters.
    own = Window.partitionBy("reason", "cid").orderBy(F.desc("freq"), "canon")
    each = rows.select(reasons, "rank", "cid", "qid", "canon", "freq").withColumn("of", F.row_number().over(own)).filter(F.col("of") <= n)
    some = each.withColumn("salt", F.pmod(F.xxhash64("cid"), F.lit(SALTS)))
    for part in (["reason", "salt"], ["reason"]):
        some = some.withColumn("at", F.dense_rank().over(Window.partitionBy(*part).orderBy("rank"))).filter(F.col("at") <= n)
    by_reason: dict[str, list] = {}
    for r in sorted(some.collect(), key=lambda r: (r["of"], r["rank"], -r["freq"], r["canon"])):
        by_reason.setdefault(r["reason"], []).append(r)
    out: dict[int, list] = {}
    for name in (f for f in NAMES if f in first):
        r = first[name]
        if r["qid"] in out:
            out[r["qid"]][0] += f"+{name}"
        elif len(out) < n:
            out[r["qid"]] = [name, r["cid"], r["qid"], r["canon"], r["freq"]]
    used = {r[1] for r in out.values()}
    order = [sorted((k for k in by_reason if k.startswith(kind)), key=lambda k: (by_reason[k][0]["rank"], k)) for kind in ("mask:", "gp:")]
    again = False
    while len(out) < n:
        before = len(out)
        for reason in order[0] + order[1]:
            r = next((r for r in by_reason[reason] if r["qid"] not in out and (again or r["cid"] not in used)), None)
            if r is not None and len(out) < n:
                out[r["qid"]] = [reason, r["cid"], r["qid"], r["canon"], r["freq"]]
                used.add(r["cid"])
        if len(out) == before:
            if again:
                break
            again = True
    return members.sparkSession.createDataFrame([(k, *r) for k, r in enumerate(out.values(), 1)], "pos int, reason string, cid string, qid long, canon string, freq long")


def coverage_matrix(queries: DataFrame, key: str = "qid") -> DataFrame:
    """key and for each feature whether the query has it, 1 or 0: which prototype covers what."""
    each = queries.select(key, F.explode(F.array(*(F.struct(F.lit(n).alias("feature"), (F.col(n) > 0).cast("int").alias("n")) for n in NAMES))).alias("f")).select(key, "f.*")
    return each.groupBy(key).pivot("feature", list(NAMES)).agg(F.max("n"))


def coverage(queries: DataFrame) -> DataFrame:
    """feature, queries that have it, their entries, largest count."""
    each = queries.select("freq", F.explode(F.array(*(F.struct(F.lit(n).alias("feature"), F.col(n).alias("n")) for n in NAMES))).alias("f")).select("freq", "f.*")
    return each.groupBy("feature").agg(F.count_if(F.col("n") > 0).alias("queries"), F.coalesce(F.sum(F.when(F.col("n") > 0, F.col("freq"))), F.lit(0)).alias("entries"), F.max("n").alias("most"))


def flags() -> list[Column]:
    """Of each feature, whether it counts: more than one triple pattern for the first."""
    return [(F.col(n) > (1 if n == "gp" else 0)).cast("int").alias(n) for n in NAMES]


def combinations(queries: DataFrame) -> DataFrame:
    """Lattice of the features: for each combination of presence (null: either) the number of queries.

    Queries are counted by their own combination first, of which there are 256, so that only these take part in the cube.
    """
    counted = queries.select(*flags()).groupBy(*NAMES).agg(F.count("*").alias("n"))
    return counted.cube(*NAMES).agg(F.sum("n").alias("queries"))


def sql_features(source: str) -> str:
    """DuckDB: source is a SELECT with a column canon."""
    plain = "canon"
    for pattern, sign in MASKS:
        plain = f"regexp_replace({plain}, '{pattern}', '{sign}', 'g')"
    body = f"regexp_replace(regexp_replace(regexp_replace(m, '^[^{{]*', ''), '{CONDITION}', ' . ', 'g'), 'UNION|OPTIONAL|[{{}}]', ' . ', 'g')"
    gp = f"len(list_filter(list_transform(string_split_regex({body}, '[.;,]'), lambda x: trim(x)), lambda x: x <> ''))::INT AS gp"
    rest = ", ".join(f"len(regexp_extract_all(m, '\\b{w}\\b'))::INT AS {k}" for k, w in WORDS.items())
    return f"SELECT * EXCLUDE m, {gp}, {rest} FROM (SELECT *, {plain} AS m FROM ({source}))"
