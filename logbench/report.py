"""The experiments as one command: python -m logbench.report [tables' folder] [hot mixes] [parts] [--json].

Parts: sizes (samples against the full graph), mining (log to prototypes), joins (cost and recall of similarity joins),
matrix (layouts at four sizes) and relative (layouts against their mean, for all templates and for plain joins only).
"""

from __future__ import annotations

import sys
import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from logbench import harness, measures, registry, session, workload
from logbench.operators import flowcluster, querylog, simjoin

PARTS = ("sizes", "mining", "joins", "matrix", "relative")


def sizes(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    return {"deviation of samples from the full graph": registry.queries()["sample_study"](spark, sf_dir).orderBy("sample", "measure")}


def mining(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    clusters = registry.clusters(spark, sf_dir)
    return {
        "reduction": querylog.reduction(querylog.synth_log(spark, sf_dir)),
        "clusters": flowcluster.report(clusters),
        "sizes of clusters": flowcluster.sizes(clusters).orderBy("size"),
        "prototypes": registry.chosen(spark, sf_dir).select("pos", "reason", "freq", "canon").orderBy("pos"),
    }


def joins(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    points = registry.points(spark, sf_dir)
    rows = []
    for name, join in (("brute", simjoin.brute), ("exemplar, one bound", simjoin.exemplar_join), ("exemplar, two bounds", lambda p: simjoin.exemplar_join(p, bounds="two", length_filter=True)), ("segment", simjoin.segment_join), ("minhash", simjoin.lsh_join)):
        start = time.time()
        n = join(points).count()
        rows.append((name, n, round(time.time() - start, 2)))
    truth, q = registry.similar(spark, sf_dir), registry.queries()
    return {
        "comparisons": simjoin.cost_report(points, truth), "comparisons among turns of conversations, by words": q["sim_cost_turns"](spark, sf_dir), "near copies among documents, by words": q["sim_documents"](spark, sf_dir).agg(F.count("*").alias("pairs")),
        "pairs and seconds": spark.createDataFrame(rows, "join string, pairs long, seconds double"), "recall of minhash": simjoin.recall(simjoin.lsh_join(points), truth),
    }


def matrix(spark: SparkSession, sf_dir: str, mixes: int = 1, names: list[str] | None = None) -> tuple[dict[str, DataFrame], DataFrame]:
    """All layouts at all sizes, wide at the whole one; a warm-up of one mix and a hot run of so many."""
    graph = session.settle(registry.triples(spark, sf_dir))
    found = harness.measure(spark, graph, ("plain", "permuted", "stats", "encoded", "wide"), names=names, warm_s=None, hot_s=None, warm_mixes=1, hot_mixes=mixes, sf_dir=sf_dir)
    hot = session.settle(found.frame(spark)).filter("phase = 'hot'")
    notes = {
        "stores": spark.createDataFrame(found.stores, "store string, scale int, load_s double, memory string"),
        "values of templates": spark.createDataFrame(found.pools, "scale int, template string, warm int, hot int").groupBy("scale").agg(F.count_if(F.col("warm") + F.col("hot") >= harness.LEAST).alias("enough"), F.count_if((F.col("warm") + F.col("hot") < harness.LEAST) & (F.col("hot") > 0)).alias("fewer"), F.array_join(F.array_sort(F.collect_list(F.when(F.col("hot") == 0, F.col("template")))), " ").alias("none")).orderBy("scale"),
    }
    return notes | scored(hot), hot


def scored(hot: DataFrame) -> dict[str, DataFrame]:
    return {
        "mixes per hour": measures.qmph(hot).orderBy("store", "scale"),
        "geometric mean of queries per second": measures.geometric_mean(hot).orderBy("store", "scale"),
        "fastest to slowest": measures.fastest_to_slowest(hot).filter("query is null").orderBy("scale"),
        "degradation": measures.degradation(hot).orderBy("store", "scale"),
        "slope of log time over log size": measures.linearity(hot).orderBy("store"),
        "spread of queries": measures.spread(hot).groupBy("kind").agg(F.count("*").alias("queries"), F.max("ratio").alias("most")),
        "impact of features": measures.single_impact(hot).orderBy("feature", "store"),
        "timeouts": measures.timeouts(hot).filter("timeouts > 0").orderBy("store", "query"),
    }


def relative(hot: DataFrame) -> dict[str, DataFrame]:
    plain = [int(w[1:]) for w in workload.RELATIONAL]
    return {"relative to the mean, all templates": measures.relative(hot).orderBy("scale", "store"), "relative to the mean, plain joins": measures.relative(hot.filter(F.col("query").isin(plain))).orderBy("scale", "store")}


def main(args: list[str]) -> None:
    sf_dir = args[0] if args else "/root/testdata/sf0.01"
    mixes = int(args[1]) if len(args) > 1 else 1
    parts = [a for a in args[2:] if a != "--json"] or PARTS
    spark = session.local(8)
    shown: dict[str, DataFrame] = {}
    for name, make in (("sizes", sizes), ("mining", mining), ("joins", joins)):
        if name in parts:
            shown |= make(spark, sf_dir)
    if "matrix" in parts or "relative" in parts:
        some, hot = matrix(spark, sf_dir, mixes)
        shown |= some if "matrix" in parts else {}
        shown |= relative(hot) if "relative" in parts else {}
    for title, df in shown.items():
        print(f"\n## {title}", flush=True)
        for row in df.toJSON().collect() if "--json" in args else []:
            print(row)
        if "--json" not in args:
            df.show(200, 120)


if __name__ == "__main__":
    main(sys.argv[1:])
