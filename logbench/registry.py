"""Every method, variant, baseline, measure and workload as a query on the given tables, with SQL where SQL can express it."""

from __future__ import annotations

import uuid
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from functools import partial, reduce

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from logbench import measures, workload
from logbench.functions import distance as D
from logbench.operators import components, features, flowcluster, graph, querylog, relational, scale, simjoin, templates
from logbench.plans import layouts
from logbench.session import expire, scratch, settle
from logbench.sources import tables
from logbench.sources import triples as T
from logbench.streaming import stream

Query = Callable[[SparkSession, str], DataFrame]

_HELD: dict[tuple, object] = {}


def held(name: str, spark: SparkSession, sf_dir: str, make: Callable[[], object]):
    """What several queries build on, made once for a session and input."""
    key = (name, spark.sparkContext.applicationId, sf_dir)
    if key not in _HELD:
        _HELD[key] = make()
    return _HELD[key]


def canonical(spark: SparkSession, sf_dir: str) -> DataFrame:
    return querylog.canonicalize(querylog.synth_log(spark, sf_dir))


def points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """qid, canon, freq, txt, len of the frequent queries."""
    return held("points", spark, sf_dir, lambda: settle(querylog.strip(querylog.frequent(querylog.synth_log(spark, sf_dir)))))


def similar(spark: SparkSession, sf_dir: str) -> DataFrame:
    return held("pairs", spark, sf_dir, lambda: settle(simjoin.segment_join(points(spark, sf_dir))))


def edges(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    return simjoin.to_graph(similar(spark, sf_dir), points(spark, sf_dir))


def clusters(spark: SparkSession, sf_dir: str) -> DataFrame:
    return held("clusters", spark, sf_dir, lambda: settle(flowcluster.collapse(flowcluster.cluster(*edges(spark, sf_dir)))))


def parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Connected components as clusters (cid, qid), isolated queries too."""
    e, nodes = edges(spark, sf_dir)
    return held("parts", spark, sf_dir, lambda: settle(components.connected(e, nodes=nodes).select(F.col("component").cast("string").alias("cid"), F.col("id").alias("qid"))))


def triples(spark: SparkSession, sf_dir: str) -> DataFrame:
    return T.build(spark, sf_dir)


def queries_with_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    return features.extract(points(spark, sf_dir)).select("qid", "canon", "freq", *features.NAMES)


def flagship(spark: SparkSession, sf_dir: str, min_freq: int = querylog.MIN_FREQ) -> DataFrame:
    """The log in canonical form, its frequent queries and how often each was asked."""
    return querylog.frequent(querylog.synth_log(spark, sf_dir), min_freq).select("canon", "freq")


def chosen(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The prototypes of the soft clusters of five queries and more."""
    kept = flowcluster.members(flowcluster.keep(clusters(spark, sf_dir)))
    return held("prototypes", spark, sf_dir, lambda: settle(features.prototypes(kept, queries_with_features(spark, sf_dir))))


def turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Turns of conversations as points, a sign for each word, so that distances count words."""
    return held("turns", spark, sf_dir, lambda: settle(querylog.identified(tables.read(spark, sf_dir, "conversations").select(D.words_as_signs(F.col("text")).alias("txt")))))


def worded(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Whole documents as points of the same kind."""
    return held("worded", spark, sf_dir, lambda: settle(querylog.identified(tables.read(spark, sf_dir, "documents").select(D.words_as_signs(F.col("text")).alias("txt")))))


def _log() -> dict[str, Query]:
    return {
        "log_canonical_freq": flagship,
        "log_reduction": lambda s, d: querylog.reduction(querylog.synth_log(s, d)),
        "log_strip": lambda s, d: points(s, d).select("qid", "txt", "len"),
        "log_prefixes": lambda s, d: querylog.common_prefixes(canonical(s, d)),
        "log_days": lambda s, d: querylog.between(querylog.synth_log(s, d), "2024-01-05", "2024-01-12").select("log_id", "client"),
        "log_approx_top": lambda s, d: querylog.frequent_approx(canonical(s, d), 20),
    }


def _graph() -> dict[str, Query]:
    def uniform(s: SparkSession, d: str) -> DataFrame:
        return scale.sample_edges(triples(s, d), 10).groupBy("p").agg(F.count("*").alias("n"))

    def seeded(s: SparkSession, d: str) -> DataFrame:
        return scale.sample_seeded(triples(s, d), 10)[0].groupBy("p").agg(F.count("*").alias("n"))

    def compared(s: SparkSession, d: str) -> DataFrame:
        t = triples(s, d)
        return scale.compare({"uniform_10": scale.sample_edges(t, 10), "uniform_50": scale.sample_edges(t, 50)}, t)

    def study(s: SparkSession, d: str) -> DataFrame:
        """Both ways to shrink, at 10 and 50 percent, the whole graph and two copies, against the full graph."""
        t = settle(T.build(s, d, spread=True), "zstd")
        some = {f"{n}_{p}": f(t, p) for p in (10, 50) for n, f in (("uniform", scale.sample_edges), ("seeded", lambda t, p: scale.sample_seeded(t, p, stored=True)[0]))}
        return scale.compare(some | {"whole_100": t, "copies_200": scale.replicate(t, 2)}, t)

    def cbd(s: SparkSession, d: str) -> DataFrame:
        found = graph.describe(triples(s, d), tables.read(s, d, "events").select(F.concat(F.lit("event/"), F.col("event_id").cast("string")).alias("resource")))
        return found.select("root", "level", "s", "p", "o")

    return {
        "triples_by_predicate": lambda s, d: triples(s, d).groupBy("p", "o_kind").agg(F.count("*").alias("n"), F.round(F.sum("o_num"), 2).alias("total"), F.min("o").alias("first_o"), F.max("s").alias("last_s")),
        "replicate_200": lambda s, d: scale.replicate(triples(s, d), 2).groupBy("p").agg(F.count("*").alias("n"), F.max("s").alias("last_s"), F.max("o").alias("last_o")),
        "replicate_200_all": lambda s, d: graph.stats(scale.replicate(triples(s, d), 2, "all")),
        "sample_uniform_10": uniform,
        "sample_exact_10": lambda s, d: scale.sample_edges(triples(s, d), 10, mode="exact").groupBy("p").agg(F.count("*").alias("n")),
        "sample_seeded_10": seeded,
        "sample_compare": compared,
        "sample_study": study,
        "pick_classes": lambda s, d: scale.pick_classes(triples(s, d), 10),
        "pick_instances": lambda s, d: scale.pick_instances(triples(s, d), scale.pick_classes(triples(s, d), 10)),
        "cbd_events": cbd,
        "graph_stats": lambda s, d: graph.stats(triples(s, d)),
        "graph_stats_approx": lambda s, d: graph.stats(triples(s, d), approx=True),
        "degree_hist": lambda s, d: graph.degree_histogram(triples(s, d), "in"),
        "degree_distance": lambda s, d: graph.degree_distance(graph.degree_histogram(triples(s, d)), graph.degree_histogram(scale.sample_edges(triples(s, d), 50))),
        "predicate_profile": lambda s, d: graph.profile(triples(s, d)),
        "datatype_rollup": lambda s, d: graph.datatypes(triples(s, d)),
    }


def _similarity() -> dict[str, Query]:
    def vectors(s: SparkSession, d: str) -> DataFrame:
        return tables.read(s, d, "embeddings").select(F.col("vec_id").alias("qid"), F.col("embedding").alias("val"))

    def sets(s: SparkSession, d: str) -> DataFrame:
        """Queries as sets of their tokens."""
        return points(s, d).select("qid", F.array_distinct(F.split("txt", " ")).alias("val"))

    def bits(s: SparkSession, d: str) -> DataFrame:
        """Queries as the bits of their features' masks and numbers of triple patterns."""
        return features.extract(points(s, d)).select("qid", (features.mask() * 64 + F.least("gp", F.lit(63))).cast("long").alias("val"))

    def fixed_exemplars(s: SparkSession, d: str) -> DataFrame:
        p = points(s, d)
        return simjoin.assign(p, simjoin.pick_exemplars(p, 12, "random")).select("qid", "eid", "de")

    return {
        "sim_brute": lambda s, d: simjoin.brute(points(s, d)),
        "sim_exemplar": lambda s, d: simjoin.exemplar_join(points(s, d)),
        "sim_exemplar_two": lambda s, d: simjoin.exemplar_join(points(s, d), bounds="two", length_filter=True),
        "sim_segment": lambda s, d: simjoin.segment_join(points(s, d)),
        "sim_lsh": lambda s, d: simjoin.recall(simjoin.lsh_join(points(s, d)), similar(s, d)),
        "sim_vectors": lambda s, d: simjoin.metric_join(vectors(s, d), 1.12),
        "sim_vectors_one": lambda s, d: simjoin.metric_join(vectors(s, d), 1.12, bounds="one"),
        "sim_jaccard": lambda s, d: simjoin.metric_join(sets(s, d), 0.1, "jaccard"),
        "sim_hamming": lambda s, d: simjoin.metric_join(bits(s, d), 0, "hamming"),
        "sim_metric": lambda s, d: simjoin.exemplar_join(points(s, d), norm="metric"),
        "sim_inverse": lambda s, d: simjoin.exemplar_join(points(s, d), theta=(1, 4), norm="inverse"),
        "sim_turns": lambda s, d: simjoin.exemplar_join(turns(s, d), bounds="two", length_filter=True),
        "sim_documents": lambda s, d: simjoin.lsh_join(worded(s, d)),
        "sim_structure": lambda s, d: simjoin.structure_join(points(s, d), 0.9),
        "exemplar_assign": fixed_exemplars,
        "sim_cost": lambda s, d: simjoin.cost_report(points(s, d), similar(s, d)),
        "sim_cost_turns": lambda s, d: simjoin.cost_report(turns(s, d), simjoin.lsh_join(turns(s, d))),
    }


def _clusters() -> dict[str, Query]:
    return {
        "flow_ratio": lambda s, d: flowcluster.flow(by_remainder(s, d), edges(s, d)[0]).select("cid", F.round("inner", 6).alias("inner_w"), F.round("outer", 6).alias("outer_w")),
        "clusters_soft": lambda s, d: clusters(s, d).select("cid", "size", F.size("seeds").alias("seeds")),
        "clusters_iterative": lambda s, d: flowcluster.sizes(flowcluster.collapse(flowcluster.cluster(*edges(s, d), method="iterative"))),
        "cluster_sizes": lambda s, d: flowcluster.sizes(clusters(s, d)),
        "cluster_report": lambda s, d: flowcluster.report(clusters(s, d)),
        "cluster_overlap": lambda s, d: flowcluster.overlap(clusters(s, d)),
        "cluster_quality": lambda s, d: flowcluster.quality(flowcluster.keep(clusters(s, d)), edges(s, d)[0]),
        "components": lambda s, d: parts(s, d).select(F.col("qid").alias("id"), F.col("cid").cast("long").alias("component")),
        "label_propagation": lambda s, d: components.label_propagation(edges(s, d)[0]).groupBy("label").agg(F.count("*").alias("n")),
        "features": lambda s, d: queries_with_features(s, d).drop("canon"),
        "feature_masks": lambda s, d: queries_with_features(s, d).withColumn("mask", features.mask()).groupBy("mask").agg(F.count("*").alias("n"), F.sum("freq").alias("entries")),
        "cluster_rank": lambda s, d: features.rank_clusters(parts(s, d), points(s, d)),
        "prototypes_first": lambda s, d: features.first_prototypes(parts(s, d), queries_with_features(s, d)),
        "prototypes_first_soft": lambda s, d: features.first_prototypes(flowcluster.members(flowcluster.keep(clusters(s, d))), queries_with_features(s, d)),
        "prototypes": chosen,
        "prototype_coverage": lambda s, d: features.coverage_matrix(features.extract(chosen(s, d)), "pos"),
        "feature_matrix": lambda s, d: features.coverage_matrix(queries_with_features(s, d)),
        "feature_coverage": lambda s, d: features.coverage(queries_with_features(s, d)),
        "feature_cube": lambda s, d: features.combinations(queries_with_features(s, d)),
    }


def by_remainder(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Given clusters for checking flows: queries by their id modulo 7."""
    return points(spark, sf_dir).select(F.pmod("qid", F.lit(7)).cast("string").alias("cid"), "qid")


STORED = ("permuted", "stats", "encoded")
#: Templates whose jobs run at a time.
AT_ONCE = 3


def stored(spark: SparkSession, sf_dir: str, profile: str) -> layouts.Layout:
    """A layout of the whole graph written to the scratch folder once for a session and input."""
    return held(f"layout-{profile}", spark, sf_dir, lambda: layouts.materialize(triples(spark, sf_dir), profile, f"{scratch(spark)}/layout-{profile}-{uuid.uuid4().hex}", keep=False))


def layout_for(spark: SparkSession, sf_dir: str, profile: str, wid: str) -> layouts.Layout:
    """A layout for one workload query, which stores no more than the facts that its patterns may match."""
    if profile == "stats":
        return held("counted", spark, sf_dir, lambda: layouts.Counted(spark, sf_dir))
    if profile == "permuted":
        return held("permuted", spark, sf_dir, lambda: layouts.Permuted(spark, sf_dir, f"{scratch(spark)}/permuted-{uuid.uuid4().hex}"))
    asked = layouts.Asked(spark, sf_dir)
    workload.query(spark, sf_dir, wid, layout=asked)
    graph = T.of_facts(spark, sf_dir, asked.facts, asked.schema)
    return held(f"layout-{profile}-{asked.facts}-{asked.schema}", spark, sf_dir, lambda: layouts.materialize(graph, profile, f"{scratch(spark)}/layout-{profile}-{uuid.uuid4().hex}", keep=False))


def _workloads() -> dict[str, Query]:
    out: dict[str, Query] = {}
    for wid in workload.ALL:
        out[wid] = partial(workload.query, wid=wid)
        out[f"{wid}_wide"] = partial(workload.query, wid=wid, profile="wide")
        for profile in STORED:
            out[f"{wid}_{profile}"] = lambda s, d, wid=wid, profile=profile: workload.query(s, d, wid, layout=layout_for(s, d, profile, wid))
    return out


def _templates() -> dict[str, Query]:
    def pool(wid: str) -> Query:
        return lambda s, d: templates.auxiliary(workload.ALL[wid].text, workload.Wide(s, d), None)

    def check(s: SparkSession, d: str) -> DataFrame:
        """Number of values of every template and whether they are enough."""
        return reduce(DataFrame.unionByName, (templates.variability(pool(wid)(s, d)).select(F.lit(wid).alias("template"), "values", "enough") for wid in workload.ALL))

    def filled(s: SparkSession, d: str) -> DataFrame:
        """Whether the first instance of every template by its pool has a result."""
        def found(wid: str) -> list[tuple[str, bool]]:
            return [(wid, ok) for ok in templates.verify_nonempty(workload.ALL[wid].text, pool(wid)(s, d), layouts.Lazy(s, d), 1)]

        # Most of a template's jobs are too small for all cores.
        with ThreadPoolExecutor(AT_ONCE) as threads:
            rows = [row for each in [threads.submit(inheritable_thread_target(s)(found), wid) for wid in workload.ALL] for row in each.result()]
        return s.createDataFrame(rows, "template string, found boolean")

    def disjoint(s: SparkSession, d: str) -> DataFrame:
        """Values that both phases would use, of every template: none."""
        def both(wid: str) -> DataFrame:
            warm, hot = templates.split_pool(pool(wid)(s, d))
            shared = warm.intersect(hot)
            return shared.select(F.lit(wid).alias("template"), F.concat_ws("|", *shared.columns).alias("shared"))

        return reduce(DataFrame.unionByName, map(both, workload.ALL))

    return {
        "pool_w02": pool("w02"), "pool_w08": pool("w08"), "pool_w10": pool("w10"), "pool_w14": pool("w14"), "pool_check": check, "pool_disjoint": disjoint, "pool_filled": filled,
        "template_slots": lambda s, d: templates.propose(parts(s, d), points(s, d)),
    }


def _streams() -> dict[str, Query]:
    def log(s: SparkSession, d: str) -> DataFrame:
        """The landed log as a stream, its files in several batches, with the client's remainder as a key."""
        path = held("landed", s, d, lambda: stream.land_log(s, d))
        return stream.read_log(s, path, 2).withColumn("shape", (F.col("client") % 5).cast("int"))

    def plain(df: DataFrame) -> DataFrame:
        return df.select(*(F.col(c).cast("timestamp_ntz").alias(c) if t == "timestamp" else F.col(c) for c, t in df.dtypes))

    def promoted(s: SparkSession, d: str) -> DataFrame:
        return stream.finished(stream.promote(querylog.canonicalize(log(s, d))))

    def twice(s: SparkSession, d: str) -> DataFrame:
        """Every entry sent twice; the stream lets one through."""
        both = log(s, d).withColumn("copy", F.explode(F.array(F.lit(1), F.lit(2)))).drop("copy")
        return stream.finished(stream.dedupe(both)).select("log_id", "client")

    def classified(s: SparkSession, d: str) -> DataFrame:
        return stream.classify_all(log(s, d), points(s, d)).groupBy("pid").agg(F.count("*").alias("n"))

    def updated(s: SparkSession, d: str) -> DataFrame:
        """The whole graph streamed as additions, edges with large numbers deleted later; what is left by predicate."""
        t = triples(s, d)
        path = f"{scratch(s)}/updates-{uuid.uuid4().hex}"
        adds = t.withColumn("op", F.lit("add")).withColumn("ts", F.lit("2024-01-01 00:00:00").cast("timestamp"))
        dels = t.filter("o_num > 100").withColumn("op", F.lit("del")).withColumn("ts", F.lit("2024-01-02 00:00:00").cast("timestamp"))
        # Which batch an update comes in doesn't matter: its time does.
        dels.write.option("compression", "zstd").parquet(f"{path}/in")
        adds.write.mode("append").option("compression", "zstd").parquet(f"{path}/in")
        expire(s, path)
        updates = s.readStream.schema(s.read.parquet(f"{path}/in").schema).option("maxFilesPerTrigger", 8).parquet(f"{path}/in")
        return stream.stream_updates(updates, t.limit(0), f"{path}/graph")().groupBy("p").agg(F.count("*").alias("n"), F.max("s").alias("last_s"))

    def late(s: SparkSession, d: str) -> DataFrame:
        """Entries by day, in time and late: every tenth comes after all others."""
        path = held("landed late", s, d, lambda: stream.land_log(s, d, late="log_id % 10 = 0"))
        split = stream.split_late(stream.read_log(s, path, 1), "1 day")
        return plain(split.groupBy(F.date_trunc("day", "ts").alias("day")).agg(F.count_if(~F.col("late")).alias("in_time"), F.count_if("late").alias("late")))

    return {
        "stream_tumbling": lambda s, d: plain(stream.finished(stream.frequency(log(s, d)), "complete")),
        "stream_sliding": lambda s, d: plain(stream.finished(stream.frequency(log(s, d), "2 hours", "1 hour"), "complete")),
        "stream_session": lambda s, d: plain(stream.finished(stream.frequency(log(s, d), gap="2 hours", by="client"), "complete")).select("start", "client", "n"),
        "stream_promote": promoted,
        "stream_dedupe": twice,
        "stream_classify": classified,
        "stream_follow_ups": lambda s, d: stream.finished(stream.follow_ups(log(s, d))),
        "stream_updates": updated,
        "stream_late": late,
    }


def _sql_more() -> dict[str, str]:
    low = "CAST(CAST({} - 1 AS DECIMAL(20,2)) AS VARCHAR)"
    canon = querylog.sql_canon()
    pools = {
        "w02": f"SELECT DISTINCT {low.format('o_totalprice')} AS v FROM orders",
        "w08": "SELECT DISTINCT replace(p_brand, '#', '') AS v, p_size::VARCHAR AS w FROM part",
        "w14": "SELECT DISTINCT o_custkey::VARCHAR AS v FROM orders WHERE o_orderdate >= DATE '1994-01-01' AND o_orderdate < DATE '2000-01-01'",
    }
    return {
        "pool_w02": pools["w02"], "pool_w08": pools["w08"], "pool_w14": pools["w14"],
        "pool_w10": f"SELECT DISTINCT source AS v, {low.format('n_chars')} AS w FROM documents",
        "pool_disjoint": "SELECT '' AS template, '' AS shared WHERE false",
        "pool_filled": " UNION ALL ".join(f"SELECT '{w}' AS template, true AS found" for w in workload.ALL),
        "stream_tumbling": "SELECT date_trunc('day', ts) AS start, date_trunc('day', ts) + INTERVAL 1 DAY AS \"end\", (user_id % 5)::INT AS shape, count(*) AS n FROM events GROUP BY ALL",
        "stream_sliding": "SELECT s AS start, s + INTERVAL 2 HOUR AS \"end\", (user_id % 5)::INT AS shape, count(*) AS n FROM (SELECT user_id, unnest([date_trunc('hour', ts), date_trunc('hour', ts) - INTERVAL 1 HOUR]) AS s FROM events) GROUP BY ALL",
        "stream_session": "SELECT min(ts) AS start, user_id AS client, count(*) AS n FROM (SELECT *, sum(b) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 2 HOUR THEN 0 ELSE 1 END AS b FROM events)) GROUP BY user_id, k",
        "stream_promote": f"SELECT canon, {querylog.MIN_FREQ}::BIGINT AS freq FROM ({querylog.sql_frequent()})",
        "stream_dedupe": "SELECT event_id AS log_id, user_id AS client FROM events",
        "stream_follow_ups": "SELECT a.event_id AS first, b.event_id AS second, a.user_id AS client FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE",
        "stream_updates": T.with_triples("SELECT p, count(*) AS n, max(s) AS last_s FROM triples WHERE NOT coalesce(o_num > 100, false) GROUP BY p"),
        "stream_late": "SELECT date_trunc('day', ts) AS day, count(*) FILTER (WHERE NOT late) AS in_time, count(*) FILTER (WHERE late) AS late FROM (SELECT ts, event_id % 10 = 0 AND ts < (SELECT max(ts) FROM events WHERE event_id % 10 <> 0) - INTERVAL 1 DAY AS late FROM events) GROUP BY 1",
        "sample_seeded_size": f"SELECT (count(*) * 10 // 100)::BIGINT AS triples, true AS subset FROM ({T.oracle()})",
        "sql_features": f"SELECT qid, gp, uon, opt, dst, flt, lng, reg, str FROM ({features.sql_features(querylog.sql_points())})",
        "sql_ngrams": f"SELECT substr(txt, i, 3) AS gram, count(*) AS n FROM (SELECT txt, unnest(range(1, length(txt) - 1)) AS i FROM ({querylog.sql_points()})) GROUP BY 1",
        "sql_geomean": "SELECT event_type AS store, round(exp(avg(ln(value))), 6) AS g FROM events GROUP BY 1",
        "log_normal": f"SELECT canon, min(log_id) AS first_id, count(DISTINCT client) AS clients FROM ({canon}) GROUP BY canon",
    } | relational.sql()


def _surface() -> dict[str, Query]:
    """Functions and table functions called from SQL texts over views."""
    from logbench.functions import surface

    def setup(s: SparkSession, d: str) -> None:
        surface.register(s)
        surface.views(s, canon=points(s, d), runs=measures.synth_runs(s, d))

    def parsed(s: SparkSession, d: str) -> DataFrame:
        setup(s, d)
        return s.sql("SELECT qid, f.* FROM (SELECT qid, gb_features(canon) AS f FROM canon)").select("qid", *features.NAMES)

    def patterns(s: SparkSession, d: str) -> DataFrame:
        setup(s, d)
        return s.sql("SELECT p, count(*) AS n FROM canon, LATERAL gb_patterns(canon) GROUP BY p")

    def grams(s: SparkSession, d: str) -> DataFrame:
        setup(s, d)
        return s.sql("SELECT gram, count(*) AS n FROM canon, LATERAL gb_ngrams(txt, 3) GROUP BY gram")

    def mean(s: SparkSession, d: str) -> DataFrame:
        setup(s, d)
        return s.sql("SELECT store, round(gb_geomean(runtime_s), 6) AS g FROM runs GROUP BY store")

    return {"sql_features": parsed, "sql_patterns": patterns, "sql_ngrams": grams, "sql_geomean": mean}


def _more() -> dict[str, Query]:
    def size(s: SparkSession, d: str) -> DataFrame:
        """The seeded sample has exactly its size, and nothing that the graph has not."""
        t = settle(triples(s, d))
        got = settle(scale.sample_seeded(t, 10)[0])
        keys = ["s", "p", "o", "o_kind"]
        return got.agg(F.count("*").alias("triples")).crossJoin(got.join(t, keys, "left_anti").agg((F.count("*") == 0).alias("subset")))

    return {
        "sample_seeded_size": size,
        "log_normal": lambda s, d: canonical(s, d).groupBy("canon").agg(F.min("log_id").alias("first_id"), F.countDistinct("client").alias("clients")),
    } | {k: v[0] for k, v in relational.ALL.items()}


def queries() -> dict[str, Query]:
    out = _log() | _graph() | _similarity() | _clusters() | _templates() | _streams() | _more() | _surface() | _workloads()
    out |= {n: (lambda s, d, f=f: f(measures.synth_runs(s, d))) for n, f in measures.FUNCTIONS.items()}
    return out


# SQL


def _sql_scale() -> dict[str, str]:
    bucket = "('0x' || substr(md5(concat_ws('|', '42', {})), 1, 8))::BIGINT"
    edge = bucket.format("s, p, o")
    n_classes = "classes AS (SELECT o AS class, count(*) AS n FROM triples WHERE p = 'type' AND o_kind = 'iri' GROUP BY o), picked AS (SELECT * FROM classes ORDER BY " + bucket.format("class") + ", class LIMIT (SELECT greatest(1, ceil(count(*) * 10 / 100.0))::BIGINT FROM classes))"
    stats = graph.SQL_STATS

    def compared(names: dict[str, int]) -> str:
        samples = ", ".join(f"{n} AS (SELECT * FROM triples WHERE {edge} % 1000000 < {pct * 10000})" for n, pct in names.items())
        rows = " UNION ALL ".join(f"SELECT '{n}' AS sample, '{m}' AS measure, f.{m}::DOUBLE AS full, v.{m}::DOUBLE AS value FROM ({stats.format('triples')}) f, ({stats.format(n)}) v" for n in names for m in scale.MEASURES)
        return f"WITH RECURSIVE triples AS MATERIALIZED ({T.oracle()}), {samples}, rows AS ({rows}), d AS (SELECT *, round((value - \"full\") / \"full\", 6) AS deviation FROM rows) SELECT *, round(avg(abs(deviation)) FILTER (WHERE measure NOT IN ('nodes', 'triples')) OVER (PARTITION BY sample), 6) AS mean_deviation FROM d".replace(" AS full,", ' AS "full",')

    copy = "SELECT CASE WHEN starts_with(s, 'class/') OR k = 0 THEN s ELSE 'copy' || k || ':' || s END AS s, p, CASE WHEN o_kind = 'lit' OR starts_with(o, 'class/') OR k = 0 THEN o ELSE 'copy' || k || ':' || o END AS o, o_kind FROM triples, range(2) r(k) WHERE k = 0 OR p <> 'subClassOf'"
    apart = "SELECT CASE WHEN k = 0 THEN s ELSE 'copy' || k || ':' || s END AS s, p, CASE WHEN o_kind = 'lit' OR k = 0 THEN o ELSE 'copy' || k || ':' || o END AS o, o_kind FROM triples, range(2) r(k)"
    return {
        "triples_by_predicate": T.with_triples("SELECT p, o_kind, count(*) AS n, round(sum(o_num), 2) AS total, min(o) AS first_o, max(s) AS last_s FROM triples GROUP BY ALL"),
        "replicate_200": T.with_triples("SELECT p, count(*) AS n, max(s) AS last_s, max(o) AS last_o FROM c GROUP BY p", c=copy),
        "replicate_200_all": T.with_triples(stats.format("c"), c=apart),
        "sample_uniform_10": T.with_triples(f"SELECT p, count(*) AS n FROM triples WHERE {edge} % 1000000 < 100000 GROUP BY p"),
        "sample_exact_10": T.with_triples(f"SELECT p, count(*) AS n FROM (SELECT p FROM triples ORDER BY {edge}, s, p, o LIMIT (SELECT floor(count(*) * 10 / 100.0)::BIGINT FROM triples)) GROUP BY p"),
        "sample_compare": compared({"uniform_10": 10, "uniform_50": 50}),
        "pick_classes": T.with_triples("SELECT * FROM picked").replace(") SELECT * FROM picked", f"), {n_classes} SELECT * FROM picked"),
        "pick_instances": T.with_triples("SELECT class, instance FROM (SELECT t.o AS class, t.s AS instance, n, row_number() OVER (PARTITION BY t.o ORDER BY " + bucket.format("t.s") + ", t.s) AS r FROM triples t JOIN picked ON t.o = class WHERE p = 'type') WHERE r <= greatest(1, ceil(n * 10 / 100.0))").replace(") SELECT class, instance", f"), {n_classes} SELECT class, instance"),
        "cbd_events": f"WITH RECURSIVE triples AS MATERIALIZED ({T.oracle()}), walk AS (SELECT s AS root, 0 AS level, s, p, o, o_kind FROM triples WHERE s IN (SELECT 'event/' || event_id FROM events) UNION SELECT w.root, w.level + 1, t.s, t.p, t.o, t.o_kind FROM walk w JOIN triples t ON w.o = t.s WHERE w.o_kind = 'bnode' AND w.level < 30) SELECT root, level, s, p, o FROM walk",
        "graph_stats": T.with_triples(stats.format("triples")),
        "degree_hist": T.with_triples("SELECT degree, count(*) AS nodes FROM (SELECT count(*) AS degree FROM triples GROUP BY o, o_kind) GROUP BY degree"),
        "degree_distance": T.with_triples(f"SELECT round(max(abs(c1 - c2)), 6) AS distance FROM (SELECT sum(coalesce(a.n, 0)) OVER w / (SELECT count(DISTINCT s) FROM triples) AS c1, sum(coalesce(b.n, 0)) OVER w / (SELECT count(DISTINCT s) FROM half) AS c2 FROM ha a FULL JOIN hb b ON a.degree = b.degree WINDOW w AS (ORDER BY coalesce(a.degree, b.degree)))", half=f"SELECT * FROM triples WHERE {edge} % 1000000 < 500000", ha="SELECT degree, count(*) AS n FROM (SELECT count(*) AS degree FROM triples GROUP BY s) GROUP BY degree", hb="SELECT degree, count(*) AS n FROM (SELECT count(*) AS degree FROM half GROUP BY s) GROUP BY degree"),
        "predicate_profile": T.with_triples("SELECT p, count(*) AS edges, count(*) FILTER (WHERE o_kind <> 'lit') AS links, count(*) FILTER (WHERE o_kind = 'lit') AS literals, count(DISTINCT o_dtype) AS datatypes, count(DISTINCT s) AS subjects FROM triples GROUP BY p"),
        "datatype_rollup": T.with_triples("SELECT p, coalesce(o_dtype, 'lang') AS dtype, count(*) AS edges FROM triples WHERE o_kind = 'lit' GROUP BY ROLLUP (p, coalesce(o_dtype, 'lang'))"),
    }


def _sql_log() -> dict[str, str]:
    canon, pts = querylog.sql_canon(), querylog.sql_points()
    prefix = "SELECT prefix, count(*) AS n FROM (SELECT DISTINCT log_id, prefix FROM (SELECT log_id, unnest(list_concat(regexp_extract_all(canon, '<([a-z]+://[^/<>]+/|[a-z]+/)', 1), regexp_extract_all(canon, '\\b([a-z]+:)[A-Za-z]', 1))) AS prefix FROM c)) GROUP BY prefix HAVING count(*) >= 0.1 * (SELECT count(*) FROM c)"
    return {
        "log_canonical_freq": f"SELECT canon, freq FROM ({querylog.sql_frequent()})",
        "log_reduction": f"SELECT sum(n)::BIGINT AS entries, count(*) AS distinct_queries, count(*) FILTER (WHERE n >= 10) AS kept, coalesce(sum(n) FILTER (WHERE n >= 10), 0)::BIGINT AS covered, round(sum(n) / nullif(count(*) FILTER (WHERE n >= 10), 0), 6) AS ratio FROM (SELECT canon, count(*) AS n FROM ({canon}) GROUP BY canon)",
        "log_strip": f"SELECT qid, txt, len FROM ({pts})",
        "log_prefixes": f"WITH c AS MATERIALIZED ({canon}) {prefix}",
        "log_days": "SELECT event_id AS log_id, user_id AS client FROM events WHERE ts >= TIMESTAMP '2024-01-05' AND ts < TIMESTAMP '2024-01-12'",
    }


def _sql_similar() -> dict[str, str]:
    pts = querylog.sql_points()
    pairs = simjoin.sql_pairs(pts)
    reach = f"WITH RECURSIVE pairs AS MATERIALIZED ({pairs}), nodes AS (SELECT qid AS id FROM ({pts})), two AS (SELECT a AS u, b AS v FROM pairs UNION ALL SELECT b, a FROM pairs), walk AS (SELECT id, id AS r FROM nodes UNION SELECT w.id, t.v FROM walk w JOIN two t ON w.r = t.u), parts AS (SELECT id, min(r) AS component FROM walk GROUP BY id)"
    feat = features.sql_features(pts)
    rank = f"{reach}, f AS (SELECT * FROM ({feat})), ranked AS (SELECT component::VARCHAR AS cid, sum(freq)::BIGINT AS weight FROM parts JOIN f ON id = qid GROUP BY component), rk AS (SELECT *, row_number() OVER (ORDER BY weight DESC, cid) AS rank FROM ranked)"
    union = " UNION ALL ".join(f"SELECT '{n}' AS feature, component::VARCHAR AS cid, qid, freq, canon FROM parts JOIN f ON id = qid WHERE \"{n}\" > 0" for n in features.NAMES)
    cover = " UNION ALL ".join(f"SELECT '{n}' AS feature, count(*) FILTER (WHERE \"{n}\" > 0) AS queries, coalesce(sum(freq) FILTER (WHERE \"{n}\" > 0), 0)::BIGINT AS entries, max(\"{n}\") AS most FROM f" for n in features.NAMES)
    mask = " | ".join(f"(CASE WHEN \"{n}\" > {1 if n == 'gp' else 0} THEN {1 << k} ELSE 0 END)" for k, n in enumerate(features.NAMES))
    flags, names = ", ".join(f'("{n}" > {int(n == "gp")})::INT AS {n}' for n in features.NAMES), ", ".join(features.NAMES)
    vectors = "SELECT x.vec_id AS a, y.vec_id AS b, round(list_distance(x.embedding::DOUBLE[], y.embedding::DOUBLE[]), 6) AS d FROM embeddings x JOIN embeddings y ON x.vec_id < y.vec_id AND list_distance(x.embedding::DOUBLE[], y.embedding::DOUBLE[]) <= 1.12"
    flow = f"WITH pairs AS MATERIALIZED ({pairs}), c AS (SELECT qid, ((qid % 7 + 7) % 7)::VARCHAR AS cid FROM ({pts})), two AS (SELECT a AS u, b AS v, sim AS w FROM pairs UNION ALL SELECT b, a, sim FROM pairs), e AS (SELECT x.cid, u, coalesce(sum(w) FILTER (WHERE y.cid = x.cid), 0) AS i, coalesce(sum(w) FILTER (WHERE y.cid <> x.cid), 0) AS o FROM two JOIN c x ON u = x.qid JOIN c y ON v = y.qid GROUP BY ALL) SELECT cid, coalesce(round(sum(CASE WHEN o > 0 THEN i ELSE 0 END), 6), 0.0) AS inner_w, coalesce(round(sum(o), 6), 0.0) AS outer_w FROM (SELECT DISTINCT cid FROM c) LEFT JOIN e USING (cid) GROUP BY cid"
    return {
        **dict.fromkeys(("sim_brute", "sim_exemplar", "sim_exemplar_two", "sim_segment"), pairs),
        "exemplar_assign": f"WITH q AS MATERIALIZED ({pts}), e AS (SELECT qid AS eid, txt AS etxt FROM q ORDER BY md5(concat(qid::VARCHAR, ':42')), qid LIMIT 12) SELECT qid, min_by(eid, (d, eid)) AS eid, min(d) AS de FROM (SELECT q.qid, eid, levenshtein(txt, etxt)::INT AS d FROM q, e) GROUP BY qid",
        "components": f"{reach} SELECT * FROM parts",
        "flow_ratio": flow,
        "features": f"SELECT qid, freq, gp, uon, opt, dst, flt, lng, reg, str FROM ({feat})",
        "feature_masks": f"SELECT {mask} AS mask, count(*) AS n, sum(freq)::BIGINT AS entries FROM ({feat}) GROUP BY 1",
        "cluster_rank": f"{rank} SELECT cid, weight, rank FROM rk",
        "prototypes_first": f"{rank}, each AS ({union}) SELECT feature, cid, qid, freq FROM (SELECT e.*, row_number() OVER (PARTITION BY feature ORDER BY rank, freq DESC, canon) AS r FROM each e JOIN rk USING (cid)) WHERE r = 1",
        "feature_coverage": f"WITH f AS (SELECT * FROM ({feat})) {cover}",
        "feature_cube": f"SELECT {names}, count(*) AS queries FROM (SELECT {flags} FROM ({feat})) GROUP BY CUBE ({names})",
        "feature_matrix": "SELECT qid, " + ", ".join(f'("{n}" > 0)::INT AS {n}' for n in features.NAMES) + f" FROM ({feat})",
        "sim_vectors_one": vectors, "sim_vectors": vectors,
        "sim_jaccard": f"WITH q AS MATERIALIZED (SELECT qid, list_distinct(string_split(txt, ' ')) AS v FROM ({pts})), p AS (SELECT x.qid AS a, y.qid AS b, 1 - len(list_intersect(x.v, y.v))::DOUBLE / (len(x.v) + len(y.v) - len(list_intersect(x.v, y.v))) AS d FROM q x JOIN q y ON x.qid < y.qid) SELECT a, b, round(d, 6) AS d FROM p WHERE d <= 0.1",
        "sim_hamming": f"WITH q AS MATERIALIZED (SELECT qid, ({mask}) * 64 + least(gp, 63) AS v FROM ({feat})) SELECT x.qid AS a, y.qid AS b, 0.0::DOUBLE AS d FROM q x JOIN q y ON x.qid < y.qid AND x.v = y.v",
        "sim_metric": f"WITH q AS MATERIALIZED ({pts}), p AS (SELECT x.qid AS a, y.qid AS b, levenshtein(x.txt, y.txt) AS d, x.len + y.len AS m FROM q x JOIN q y ON x.qid < y.qid) SELECT a, b, d::INT AS d, round(1 - 2.0 * d / (m + d), 9) AS sim FROM p WHERE d * 19 <= m",
        "sim_inverse": f"WITH q AS MATERIALIZED ({pts}), p AS (SELECT x.qid AS a, y.qid AS b, levenshtein(x.txt, y.txt) AS d FROM q x JOIN q y ON x.qid < y.qid) SELECT a, b, d::INT AS d, round(1.0 / (1 + d), 9) AS sim FROM p WHERE d <= 3",
    }


def oracle_sql() -> dict[str, str]:
    out: dict[str, str] = {}
    for wid, w in workload.ALL.items():
        sql = T.with_triples(w.sql) if "triples" in w.sql else w.sql
        out[wid] = out[f"{wid}_wide"] = sql
        out |= {f"{wid}_{p}": sql for p in STORED}
    return out | _sql_log() | _sql_scale() | _sql_similar() | _sql_more() | measures.sql()
