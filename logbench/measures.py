"""Measures over a run log (store, scale, query, mix, runtime_s): each as a DataFrame function and as SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from logbench.sources import tables

CAP = 180.0
MIX = 25
SCALES = (10, 50, 100, 200)


def synth_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A run log made of events: five stores, four scales, 25 queries."""
    k = F.regexp_extract("props", '"k": *([0-9]+)', 1).cast("int")
    scale = F.array(*(F.lit(s) for s in SCALES))[(F.col("user_id") % 4).cast("int")]
    return tables.read(spark, sf_dir, "events").select(F.col("event_type").alias("store"), scale.alias("scale"), (k % 25 + 1).alias("query"), F.floor(F.col("event_id") / 25).cast("long").alias("mix"), F.col("value").alias("runtime_s"))


SQL_RUNS = "SELECT event_type AS store, [10, 50, 100, 200][(user_id % 4)::INT + 1] AS scale, regexp_extract(props, '\"k\": *([0-9]+)', 1)::INT % 25 + 1 AS query, event_id // 25 AS mix, value AS runtime_s FROM events"


def penalised(runs: DataFrame, cap: float = CAP) -> DataFrame:
    """runs with r, the runtime with the cap as penalty, and timed_out; a null runtime is a failure."""
    t = F.coalesce("runtime_s", F.lit(cap + 1))
    return runs.withColumn("r", F.least(t, F.lit(cap))).withColumn("timed_out", t > cap)


def mean_runtime(runs: DataFrame) -> DataFrame:
    return penalised(runs).groupBy("store", "scale", "query").agg(F.round(F.avg("r"), 6).alias("mean_s"), F.count("*").alias("executions"))


def qmph(runs: DataFrame, partial: str = "prorate") -> DataFrame:
    """Query mixes per hour of each store and scale: executions / MIX, or only whole ones (drop), over the hours taken."""
    n = F.count("*") / MIX if partial == "prorate" else F.floor(F.count("*") / MIX)
    return penalised(runs).groupBy("store", "scale").agg(F.round(n * 3600 / F.sum("r"), 6).alias("qmph"))


def qps(runs: DataFrame) -> DataFrame:
    """Queries per second of each query: executions over their total runtime."""
    return penalised(runs).groupBy("store", "scale", "query").agg(F.round(F.count("*") / F.sum("r"), 9).alias("qps"))


def qps_as_printed(runs: DataFrame) -> DataFrame:
    """The literal wording: the sum of a query's runtimes over the mixes per hour, scaled to seconds."""
    sums = penalised(runs).groupBy("store", "scale", "query").agg(F.sum("r").alias("total"))
    return sums.join(qmph(runs), ["store", "scale"]).select("store", "scale", "query", F.round(F.col("total") / F.col("qmph") / 3600, 9).alias("value"))


def geometric_mean(runs: DataFrame) -> DataFrame:
    return qps(runs).groupBy("store", "scale").agg(F.round(F.exp(F.avg(F.log("qps"))), 6).alias("geomean_qps"))


def fastest_to_slowest(runs: DataFrame) -> DataFrame:
    """Ratio of the fastest to the slowest store, overall (query null) and for each query."""
    whole = qmph(runs).groupBy("scale").agg(F.round(F.max("qmph") / F.min("qmph"), 4).alias("ratio")).select("scale", F.lit(None).cast("int").alias("query"), "ratio")
    each = qps(runs).groupBy("scale", "query").agg(F.round(F.max("qps") / F.min("qps"), 4).alias("ratio"))
    return whole.unionByName(each)


def degradation(runs: DataFrame) -> DataFrame:
    """Factor by which mixes per hour fall from a scale to the next; below 1 is a gain."""
    w = Window.partitionBy("store").orderBy("scale")
    rows = qmph(runs).withColumn("before", F.lag("scale").over(w)).withColumn("factor", F.round(F.lag("qmph").over(w) / F.col("qmph"), 4))
    return rows.filter("before is not null").select("store", "before", "scale", "factor")


def linearity(runs: DataFrame) -> DataFrame:
    """Slope of the log of the mean runtime over the log of the scale: 1 is linear."""
    rows = penalised(runs).groupBy("store", "scale").agg(F.avg("r").alias("m"))
    return rows.groupBy("store").agg(F.round(F.regr_slope(F.log("m"), F.log("scale")), 6).alias("slope"))


def relative(runs: DataFrame) -> DataFrame:
    """Mixes per hour over the mean of all stores at that scale."""
    mean = F.avg("qmph").over(Window.partitionBy("scale"))
    return qmph(runs).select("store", "scale", F.round(F.col("qmph") / mean, 6).alias("relative"))


def timeouts(runs: DataFrame) -> DataFrame:
    """Timeouts of each store and query: number, rate, and always, sometimes or never."""
    rows = penalised(runs).groupBy("store", "query").agg(F.count_if("timed_out").alias("timeouts"), F.round(F.avg(F.col("timed_out").cast("double")), 6).alias("rate"))
    return rows.withColumn("kind", F.when(F.col("rate") == 1, "always").when(F.col("timeouts") > 0, "sometimes").otherwise("never"))


def spread(runs: DataFrame, dramatic: float = 1000.0, even: float = 10.0) -> DataFrame:
    """Queries by the ratio of fastest to slowest store over all scales: dramatic, even or between."""
    rows = penalised(runs).groupBy("store", "query").agg(F.avg("r").alias("m")).groupBy("query").agg(F.round(F.max("m") / F.min("m"), 4).alias("ratio"))
    return rows.withColumn("kind", F.when(F.col("ratio") > dramatic, "dramatic").when(F.col("ratio") < even, "even").otherwise("between"))


def dispersion(runs: DataFrame) -> DataFrame:
    return penalised(runs).groupBy("store", "scale").agg(F.round(F.stddev("r"), 6).alias("sd"), F.round(F.expr("percentile(r, 0.5)"), 6).alias("p50"), F.round(F.expr("percentile(r, 0.95)"), 6).alias("p95"))


FLAGS = ("gp", "uon", "opt", "dst", "flt", "lng", "reg", "str")


def query_flags(spark: SparkSession) -> DataFrame:
    """query and whether its template has each feature, more than one triple pattern for the first, from the parse trees
    of the 25 templates."""
    rows = []
    for k, f in enumerate(_flags().values(), 1):
        rows.append((k, *(int(f[x] > (x == "gp")) for x in FLAGS)))
    return spark.createDataFrame(rows, "query int, " + ", ".join(f"{x} int" for x in FLAGS))


def _flags() -> dict[str, dict[str, int]]:
    from logbench import workload
    from logbench.plans import sparql

    return {n: sparql.features(w.filled()) for n, w in workload.ALL.items()}


def feature_impact(runs: DataFrame) -> DataFrame:
    """Mean log runtime by presence of features and all their combinations (null: either).

    Runs are summed by query first, so that the cube has a row for each of the templates.
    """
    summed = penalised(runs).groupBy("query").agg(F.sum(F.log("r")).alias("log_s"), F.count("*").alias("n"))
    flagged = summed.join(F.broadcast(query_flags(runs.sparkSession)), "query")
    return flagged.cube(*FLAGS).agg(F.round(F.sum("log_s") / F.sum("n"), 6).alias("mean_log_s"), F.sum("n").alias("runs"))


def single_impact(runs: DataFrame) -> DataFrame:
    """store, feature, mean log runtime of queries with and without it, and the factor between them."""
    flagged = penalised(runs).join(F.broadcast(query_flags(runs.sparkSession)), "query")
    each = flagged.select("store", F.log("r").alias("x"), F.explode(F.array(*(F.struct(F.lit(f).alias("feature"), F.col(f).alias("has")) for f in FLAGS))).alias("f")).select("store", "x", "f.*")
    sides = each.groupBy("store", "feature").agg(*(F.avg(F.when(F.col("has") == k, F.col("x"))).alias(n) for k, n in ((1, "with_s"), (0, "without_s"))))
    return sides.select("store", "feature", F.round("with_s", 6).alias("with_s"), F.round("without_s", 6).alias("without_s"), F.round(F.exp(F.col("with_s") - F.col("without_s")), 4).alias("factor"))


def _sql(body: str) -> str:
    return f"WITH r0 AS ({SQL_RUNS}), r AS (SELECT *, least(coalesce(runtime_s, {CAP} + 1), {CAP}) AS r, coalesce(runtime_s, {CAP} + 1) > {CAP} AS timed_out FROM r0), m AS (SELECT store, scale, round(count(*) / {MIX} * 3600 / sum(r), 6) AS qmph FROM r GROUP BY 1, 2), q AS (SELECT store, scale, query, round(count(*) / sum(r), 9) AS qps FROM r GROUP BY 1, 2, 3) {body}"


def sql() -> dict[str, str]:
    """DuckDB SQL of every measure over the synthetic run log."""
    names = ", ".join(FLAGS)
    flags = ", ".join("(" + ", ".join(str(x) for x in (k, *(int(f[n] > (n == "gp")) for n in FLAGS))) + ")" for k, f in enumerate(_flags().values(), 1))
    out = {
        "m_mean_runtime": "SELECT store, scale, query, round(avg(r), 6) AS mean_s, count(*) AS executions FROM r GROUP BY ALL",
        "m_qmph": "SELECT * FROM m",
        "m_qps": "SELECT * FROM q",
        "m_qps_as_printed": "SELECT store, scale, query, round(t / qmph / 3600, 9) AS value FROM (SELECT store, scale, query, sum(r) AS t FROM r GROUP BY ALL) JOIN m USING (store, scale)",
        "m_geomean": "SELECT store, scale, round(exp(avg(ln(qps))), 6) AS geomean_qps FROM q GROUP BY ALL",
        "m_ratio": "SELECT scale, NULL::INT AS query, round(max(qmph) / min(qmph), 4) AS ratio FROM m GROUP BY scale UNION ALL SELECT scale, query, round(max(qps) / min(qps), 4) FROM q GROUP BY scale, query",
        "m_degradation": "SELECT store, before, scale, factor FROM (SELECT store, scale, lag(scale) OVER w AS before, round(lag(qmph) OVER w / qmph, 4) AS factor FROM m WINDOW w AS (PARTITION BY store ORDER BY scale)) WHERE before IS NOT NULL",
        "m_linearity": "SELECT store, round(regr_slope(ln(a), ln(scale)), 6) AS slope FROM (SELECT store, scale, avg(r) AS a FROM r GROUP BY ALL) GROUP BY store",
        "m_relative": "SELECT store, scale, round(qmph / avg(qmph) OVER (PARTITION BY scale), 6) AS relative FROM m",
        "m_timeouts": "SELECT *, CASE WHEN rate = 1 THEN 'always' WHEN timeouts > 0 THEN 'sometimes' ELSE 'never' END AS kind FROM (SELECT store, query, count(*) FILTER (WHERE timed_out) AS timeouts, round(avg(timed_out::INT), 6) AS rate FROM r GROUP BY ALL)",
        "m_spread": "SELECT *, CASE WHEN ratio > 1000 THEN 'dramatic' WHEN ratio < 10 THEN 'even' ELSE 'between' END AS kind FROM (SELECT query, round(max(a) / min(a), 4) AS ratio FROM (SELECT store, query, avg(r) AS a FROM r GROUP BY ALL) GROUP BY query)",
        "m_dispersion": "SELECT store, scale, round(stddev(r), 6) AS sd, round(quantile_cont(r, 0.5), 6) AS p50, round(quantile_cont(r, 0.95), 6) AS p95 FROM r GROUP BY ALL",
        "m_feature_impact": f"SELECT {names}, round(avg(ln(r)), 6) AS mean_log_s, count(*) AS runs FROM r JOIN (VALUES {flags}) f(query, {names}) USING (query) GROUP BY CUBE ({names})",
        "m_single_impact": " UNION ALL ".join(f"SELECT store, '{n}' AS feature, round(avg(ln(r)) FILTER (WHERE \"{n}\" = 1), 6) AS with_s, round(avg(ln(r)) FILTER (WHERE \"{n}\" = 0), 6) AS without_s, round(exp(avg(ln(r)) FILTER (WHERE \"{n}\" = 1) - avg(ln(r)) FILTER (WHERE \"{n}\" = 0)), 4) AS factor FROM r JOIN (VALUES {flags}) f(query, {names}) USING (query) GROUP BY store" for n in FLAGS),
    }
    return {k: _sql(v) for k, v in out.items()}


FUNCTIONS = {
    "m_mean_runtime": mean_runtime, "m_qmph": qmph, "m_qps": qps, "m_qps_as_printed": qps_as_printed, "m_geomean": geometric_mean, "m_ratio": fastest_to_slowest, "m_degradation": degradation,
    "m_linearity": linearity, "m_relative": relative, "m_timeouts": timeouts, "m_spread": spread, "m_dispersion": dispersion, "m_feature_impact": feature_impact, "m_single_impact": single_impact,
}
