"""Relational operators around the methods, on the given tables: each a query with its SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from logbench.functions.surface import as_of
from logbench.operators.components import closure
from logbench.sources.tables import read


def as_of_join(s: SparkSession, d: str) -> DataFrame:
    """The user's last purchase value at or before each error."""
    e = read(s, d, "events")
    errors = e.filter("event_type = 'error'").select("event_id", "user_id", "ts")
    bought = e.filter("event_type = 'purchase'").select("user_id", "ts", F.col("value").alias("paid"))
    return as_of(errors, bought, "user_id", "ts", "paid").select("event_id", F.col("as_of").alias("paid"))


def interval_join(s: SparkSession, d: str) -> DataFrame:
    """Purchases within two hours of a click of the same user, by hour bins and equality."""
    e = read(s, d, "events")
    hour = F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 3_600_000_000).cast("long")
    a = e.filter("event_type = 'click'").select("user_id", F.col("event_id").alias("click"), F.col("ts").alias("t"), F.explode(F.sequence(hour, hour + 2)).alias("bin"))
    b = e.filter("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase"), F.col("ts").alias("u"), hour.alias("bin"))
    return a.join(b, ["user_id", "bin"]).filter("u >= t and u <= t + interval 2 hours").select("click", "purchase")


def pivot(s: SparkSession, d: str) -> DataFrame:
    return read(s, d, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1)))


def cube(s: SparkSession, d: str) -> DataFrame:
    return read(s, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity"))


def full_outer(s: SparkSession, d: str) -> DataFrame:
    a = read(s, d, "documents").filter("lang = 'en'").select("doc_id", "source")
    b = read(s, d, "labels").select(F.col("doc_id").alias("id"), "quality")
    return a.join(b, F.col("doc_id") == F.col("id"), "full").select(F.coalesce("doc_id", "id").alias("doc_id"), "source", "quality")


def semi_join(s: SparkSession, d: str) -> DataFrame:
    return read(s, d, "customer").join(read(s, d, "orders").filter("o_totalprice > 400000"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey")


def anti_join(s: SparkSession, d: str) -> DataFrame:
    return read(s, d, "customer").join(read(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")


def set_difference(s: SparkSession, d: str) -> DataFrame:
    p, li = read(s, d, "part").select(F.col("p_partkey").alias("k")), read(s, d, "lineitem").select(F.col("l_partkey").alias("k"))
    return p.subtract(li).select("k", F.lit("unsold").alias("kind")).unionByName(p.intersect(li).select("k", F.lit("sold").alias("kind")))


def top_per_group(s: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    return read(s, d, "customer").withColumn("r", F.row_number().over(w)).filter("r <= 3").select("c_nationkey", "c_custkey", "r")


def windows(s: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    o = read(s, d, "orders")
    return o.select("o_orderkey", F.rank().over(w).alias("rank"), F.dense_rank().over(w).alias("dense"), F.ntile(3).over(w).alias("tile"), F.lag("o_orderkey").over(w).alias("before"), F.lead("o_orderkey").over(w).alias("after"), F.round(F.sum("o_totalprice").over(w.rowsBetween(-2, 0)), 2).alias("last_three"))


def json_fields(s: SparkSession, d: str) -> DataFrame:
    e = read(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k"), F.from_json("props", "k int")["k"].alias("typed"))
    return e.filter("k = typed").groupBy("k").agg(F.count("*").alias("n"))


def html_links(s: SparkSession, d: str) -> DataFrame:
    p = read(s, d, "pages").select("page_id", F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("title"), F.regexp_extract("html", '<html lang="([a-z]+)"', 1).alias("lang"), F.size(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("links"))
    return p


def strings(s: SparkSession, d: str) -> DataFrame:
    p = read(s, d, "part")
    return p.select("p_partkey", F.upper("p_name").alias("up"), F.split_part("p_name", F.lit(" "), F.lit(1)).alias("first"), F.md5("p_name").alias("digest"), F.levenshtein("p_name", F.lit("red ring")).alias("away"), F.translate("p_brand", "#", "-").alias("brand"), F.length("p_name").alias("len"))


def dates(s: SparkSession, d: str) -> DataFrame:
    o = read(s, d, "orders")
    return o.groupBy(F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM").alias("month")).agg(F.count("*").alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


def arrays(s: SparkSession, d: str) -> DataFrame:
    words = F.split("p_name", " ")
    p = read(s, d, "part").groupBy("p_brand").agg(F.array_sort(F.collect_set(words[0])).alias("w"))
    return p.select("p_brand", F.size("w").alias("n"), F.array_join("w", ",").alias("words"), F.array_contains("w", "red").alias("red"))


def lateral(s: SparkSession, d: str) -> DataFrame:
    """Each region's three richest customers, by a lateral join."""
    read(s, d, "region").createOrReplaceTempView("_region")
    c = read(s, d, "customer").join(read(s, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey"))
    c.createOrReplaceTempView("_customer")
    return s.sql("SELECT r_name, c_custkey FROM _region, LATERAL (SELECT c_custkey FROM _customer WHERE n_regionkey = r_regionkey ORDER BY c_acctbal DESC, c_custkey LIMIT 3)")


def percentiles(s: SparkSession, d: str) -> DataFrame:
    return read(s, d, "events").groupBy("event_type").agg(F.round(F.expr("percentile(value, 0.5)"), 6).alias("median"), F.round(F.stddev("value"), 6).alias("sd"), F.count_if(F.col("value") > 100).alias("large"), F.min_by("event_id", F.struct("value", "event_id")).alias("least"))


def top_k(s: SparkSession, d: str) -> DataFrame:
    return read(s, d, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20).select("o_orderkey", "o_totalprice")


def skew_join(s: SparkSession, d: str, salts: int = 8) -> DataFrame:
    """Events with their user's mean, where one user may hold most rows: salted partial sums, then a join."""
    e = read(s, d, "events")
    salted = e.withColumn("salt", F.pmod(F.xxhash64("event_id"), F.lit(salts))).groupBy("user_id", "salt").agg(F.sum("value").alias("v"), F.count("*").alias("n"))
    means = salted.groupBy("user_id").agg((F.sum("v") / F.sum("n")).alias("mean"))
    return e.join(means, "user_id").filter("value > 5 * mean").select("event_id", F.round("mean", 9).alias("mean"))


def sessions(s: SparkSession, d: str) -> DataFrame:
    from logbench.streaming.stream import sessions_batch

    e = read(s, d, "events").select(F.col("user_id").alias("u"), F.col("ts").cast("timestamp").alias("ts"))
    return sessions_batch(e, 7200, "u").select("u", "n", F.col("start").cast("timestamp_ntz").alias("start"))


def infer_types(s: SparkSession, d: str) -> DataFrame:
    """Instances by class with superclasses: the taxonomy's closure is a few rows and broadcast."""
    from logbench.sources import triples as T

    closed = closure(T.matching(s, d, p="subClassOf").select(F.col("s").alias("c"), F.col("o").alias("super")))
    types = T.matching(s, d, p="type").select("s", F.col("o").alias("c"))
    all_types = types.unionByName(types.join(F.broadcast(closed), "c").select("s", F.col("super").alias("c"))).distinct()
    return all_types.groupBy("c").agg(F.count("*").alias("n"))


def infer_query(s: SparkSession, d: str) -> DataFrame:
    """The same by a graph query whose executor infers types."""
    from logbench.plans import lower
    from logbench.plans.layouts import Lazy

    return lower.run("SELECT ?c (COUNT(*) AS ?n) WHERE { ?x a ?c } GROUP BY ?c", Lazy(s, d), numbers=("n",), infer=True).select("c", F.col("n").cast("long").alias("n"))


def infer_bound(s: SparkSession, d: str) -> DataFrame:
    """Instances of one class, of which all but none are instances of its subclasses."""
    from logbench.plans import lower
    from logbench.plans.layouts import Lazy

    return lower.run("SELECT ?x WHERE { ?x a c:Party }", Lazy(s, d), infer=True)


def graph_update(s: SparkSession, d: str) -> DataFrame:
    """Balances below zero deleted from the whole graph, a note added to every customer."""
    from logbench.sources import triples as T
    from logbench.streaming.stream import apply_updates

    t = T.build(s, d)
    gone = T.matching(s, d, p="balance").filter("o_num < 0").withColumn("op", F.lit("del"))
    new = T.matching(s, d, p="name", s_in={"customer/"}).withColumn("p", F.lit("note")).withColumn("op", F.lit("add"))
    updates = gone.unionByName(new).withColumn("ts", F.lit("2024-01-01").cast("timestamp_ntz"))
    return apply_updates(t, updates).groupBy("p").agg(F.count("*").alias("n"))


def filters(s: SparkSession, d: str) -> DataFrame:
    """IN, BETWEEN, LIKE, a pattern and equality that takes nulls as equal."""
    p = read(s, d, "part")
    kind = F.when(F.col("p_size") > 25, F.col("p_type"))
    rows = p.filter(F.col("p_size").between(5, 40) & F.col("p_type").isin("SMALL", "LARGE", "ECONOMY") & (F.col("p_name").like("%ring%") | F.col("p_name").rlike("^[a-d]")))
    return rows.select("p_partkey", kind.eqNullSafe(F.lit("SMALL")).alias("small"), kind.eqNullSafe(F.lit(None).cast("string")).alias("none"))


def hinted_joins(s: SparkSession, d: str) -> DataFrame:
    """The same join by hash of a broadcast side, by sort and merge, and by hash of shuffled sides."""
    o = read(s, d, "orders").select(F.col("o_custkey").alias("k"), "o_totalprice")
    c = read(s, d, "customer").select(F.col("c_custkey").alias("k"), "c_mktsegment")
    parts = [o.join(c.hint(h), "k").groupBy("c_mktsegment").agg(F.count("*").alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total")).withColumn("way", F.lit(h)) for h in ("broadcast", "merge", "shuffle_hash")]
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


def cross_join(s: SparkSession, d: str) -> DataFrame:
    """Regions by order statuses: two small tables."""
    return read(s, d, "region").select("r_name").crossJoin(F.broadcast(read(s, d, "orders").select("o_orderstatus").distinct()))


def lists(s: SparkSession, d: str) -> DataFrame:
    """Texts of a group as one, approximate distinct values, grouping sets and a slope."""
    n = read(s, d, "nation").join(read(s, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return n.groupBy("r_name").agg(F.listagg("n_name", ",").alias("_any"), F.array_join(F.array_sort(F.collect_list("n_name")), ",").alias("nations"), F.count("*").alias("n")).select("r_name", "nations", "n", F.length("_any").alias("len"))


def grouping_sets(s: SparkSession, d: str) -> DataFrame:
    li = read(s, d, "lineitem")
    return li.groupingSets([["l_returnflag"], ["l_linestatus"], []], "l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.round(F.regr_slope("l_extendedprice", "l_quantity"), 6).alias("slope"), F.countDistinct("l_suppkey").alias("suppliers"))


def multisets(s: SparkSession, d: str) -> DataFrame:
    """Customers' keys by orders, with repeats: shared with and missing from a later period."""
    o = read(s, d, "orders")
    early, late = (o.filter(f"o_orderdate {sign} timestamp_ntz'1997-01-01'").select("o_custkey") for sign in ("<", ">="))
    both, only = early.intersectAll(late).withColumn("kind", F.lit("both")), early.exceptAll(late).withColumn("kind", F.lit("early"))
    return both.unionByName(only).groupBy("kind", "o_custkey").agg(F.count("*").alias("n"))


def percent_ranks(s: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("c_mktsegment").orderBy("c_acctbal", "c_custkey")
    near = Window.partitionBy("c_mktsegment").orderBy("c_custkey").rangeBetween(-5, 5)
    return read(s, d, "customer").select("c_custkey", F.round(F.percent_rank().over(w), 9).alias("place"), F.round(F.cume_dist().over(w), 9).alias("share"), F.count("*").over(near).alias("near"))


def more_strings(s: SparkSession, d: str) -> DataFrame:
    p = read(s, d, "part")
    return p.select(
        "p_partkey", F.sha2("p_name", 256).alias("sha"), F.regexp_count("p_name", F.lit("[aeiou]")).alias("vowels"), F.regexp_replace("p_name", "[aeiou]", "_").alias("bare"), F.substring("p_name", 2, 3).alias("part"),
        F.format_string("%05d-%s", "p_partkey", "p_brand").alias("tag"), F.initcap("p_name").alias("title"), F.soundex(F.split_part("p_name", F.lit(" "), F.lit(2))).isNotNull().alias("sounds"), F.reverse("p_name").alias("back"), F.lpad("p_brand", 9, ".").alias("padded"),
    )


def numbers(s: SparkSession, d: str) -> DataFrame:
    """Logarithms, powers, rounding, bits and hash buckets."""
    p = read(s, d, "part")
    return p.select(
        "p_partkey", F.round(F.ln("p_retailprice"), 9).alias("ln"), F.round(F.exp(F.col("p_size") / 10), 6).alias("exp"), F.ceil("p_retailprice").cast("long").alias("up"), F.floor(-F.col("p_retailprice")).cast("long").alias("down"), F.round(F.sqrt("p_size"), 9).alias("root"),
        F.bit_count("p_size").cast("int").alias("bits"), F.col("p_size").bitwiseXOR(21).alias("xor"), F.shiftleft("p_size", 2).alias("shifted"), F.pmod(F.col("p_partkey") - 1000, F.lit(7)).alias("slot"), F.round(F.pow(F.col("p_size").cast("double"), F.lit(1.5)), 6).alias("power"), F.signum(F.col("p_size") - 25).alias("sign"),
    )


def maps_and_structs(s: SparkSession, d: str) -> DataFrame:
    """A map of statuses to counts and a struct of the largest order, of each customer."""
    o = read(s, d, "orders")
    by = o.groupBy("o_custkey", "o_orderstatus").agg(F.count("*").alias("n"), F.max(F.struct("o_totalprice", "o_orderkey")).alias("top"))
    m = by.groupBy("o_custkey").agg(F.map_from_entries(F.collect_list(F.struct("o_orderstatus", "n"))).alias("m"), F.max("top").alias("top"))
    return m.select("o_custkey", F.coalesce(F.col("m")["O"], F.lit(0)).alias("open"), F.size(F.map_keys("m")).alias("kinds"), F.aggregate(F.map_values("m"), F.lit(0).cast("long"), lambda a, x: a + x).alias("orders"), F.col("top.o_orderkey").alias("largest"), F.array_join(F.array_sort(F.map_keys(F.map_filter("m", lambda k, v: v > 1))), "").alias("many"))


def higher_order(s: SparkSession, d: str) -> DataFrame:
    """Arrays of a part's words: union, overlap, what both have, pairs, places."""
    w = read(s, d, "part").select("p_partkey", F.split("p_name", " ").alias("w"), F.split(F.lit("red ring small"), " ").alias("v"))
    return w.select(
        "p_partkey", F.array_join(F.array_sort(F.array_union("w", "v")), ",").alias("all"), F.array_join(F.array_sort(F.array_intersect("w", "v")), ",").alias("both"), F.arrays_overlap("w", "v").alias("meet"), F.array_join(F.array_sort(F.array_except("w", "v")), ",").alias("own"),
        F.aggregate(F.transform("w", lambda x: F.length(x)), F.lit(0), lambda a, x: a + x).alias("letters"), F.array_join(F.zip_with("w", "v", lambda x, y: F.concat(F.coalesce(x, F.lit("-")), F.coalesce(y, F.lit("-")))), ",").alias("zipped"), F.array_join(F.filter("w", lambda x: F.length(x) > 4), ",").alias("long"), F.array_position("w", "ring").alias("at"),
    )


def positions(s: SparkSession, d: str) -> DataFrame:
    """Words by place in the names of parts."""
    return read(s, d, "part").select(F.posexplode(F.split("p_name", " ")).alias("pos", "word")).groupBy("pos", "word").agg(F.count("*").alias("n"))


def json_schema(s: SparkSession, d: str) -> DataFrame:
    """Fields read through a variant, texts of JSON made, and the schema of a document."""
    e = read(s, d, "events")
    rows = e.select("event_id", F.variant_get(F.parse_json("props"), "$.k", "int").alias("k"), F.to_json(F.struct(F.col("event_type").alias("t"))).alias("j"), F.schema_of_json(F.lit('{"k": 1}')).alias("schema"))
    return rows.groupBy("j", "schema").agg(F.sum("k").alias("k"), F.count("*").alias("n"))


def time_parts(s: SparkSession, d: str) -> DataFrame:
    """Entries by day of the week and hour, with seconds since the epoch."""
    e = read(s, d, "events")
    t = F.unix_timestamp(F.col("ts").cast("timestamp"))
    return e.groupBy((F.weekday("ts") + 1).alias("weekday"), F.hour("ts").alias("hour")).agg(F.count("*").alias("n"), F.min(t).alias("first"), F.max(F.datediff("ts", F.lit("2024-01-01"))).alias("days"))


def bucketed(s: SparkSession, d: str) -> DataFrame:
    """A join of two tables in the same buckets, which neither side is shuffled for."""
    import uuid

    n = uuid.uuid4().hex[:12]
    for name, key in (("orders", "o_custkey"), ("customer", "c_custkey")):
        read(s, d, name).write.bucketBy(8, key).sortBy(key).mode("overwrite").saveAsTable(f"bucketed_{name}_{n}")
    o, c = (s.table(f"bucketed_{t}_{n}") for t in ("orders", "customer"))
    return o.join(c.hint("merge"), F.col("o_custkey") == F.col("c_custkey")).groupBy("o_custkey").agg(F.count("*").alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


def aggregate_query(s: SparkSession, d: str) -> DataFrame:
    """A graph query with grouping and a sub-select."""
    from logbench.plans import lower
    from logbench.plans.layouts import Lazy

    text = "SELECT ?n (COUNT(*) AS ?k) (AVG(?bal) AS ?mean) WHERE { ?c d:nation ?n . { SELECT ?c ?bal WHERE { ?c d:balance ?bal . FILTER (?bal > 5000) } } } GROUP BY ?n"
    return lower.run(text, Lazy(s, d), numbers=("k", "mean")).select("n", "k", F.round("mean", 6).alias("mean"))


ALL: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str]] = {
    "op_as_of_join": (as_of_join, "SELECT e.event_id, p.value AS paid FROM (SELECT * FROM events WHERE event_type = 'error') e ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'purchase') p ON e.user_id = p.user_id AND e.ts >= p.ts"),
    "op_interval_join": (interval_join, "SELECT a.event_id AS click, b.event_id AS purchase FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 2 HOUR WHERE a.event_type = 'click' AND b.event_type = 'purchase'"),
    "op_pivot": (pivot, "SELECT o_orderpriority, count(*) FILTER (WHERE o_orderstatus = 'F') AS F, count(*) FILTER (WHERE o_orderstatus = 'O') AS O, count(*) FILTER (WHERE o_orderstatus = 'P') AS P FROM orders GROUP BY 1"),
    "op_cube": (cube, "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS quantity FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)"),
    "op_full_outer": (full_outer, "SELECT coalesce(a.doc_id, b.doc_id) AS doc_id, source, quality FROM (SELECT * FROM documents WHERE lang = 'en') a FULL JOIN labels b ON a.doc_id = b.doc_id"),
    "op_semi_join": (semi_join, "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_totalprice > 400000)"),
    "op_anti_join": (anti_join, "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)"),
    "op_set_difference": (set_difference, "SELECT k, 'unsold' AS kind FROM (SELECT p_partkey AS k FROM part EXCEPT SELECT l_partkey FROM lineitem) UNION ALL SELECT k, 'sold' FROM (SELECT p_partkey AS k FROM part INTERSECT SELECT l_partkey FROM lineitem)"),
    "op_top_per_group": (top_per_group, "SELECT c_nationkey, c_custkey, r::INT AS r FROM (SELECT *, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS r FROM customer) WHERE r <= 3"),
    "op_windows": (windows, "SELECT o_orderkey, rank() OVER w::INT AS rank, dense_rank() OVER w::INT AS dense, ntile(3) OVER w::INT AS tile, lag(o_orderkey) OVER w AS before, lead(o_orderkey) OVER w AS after, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 2) AS last_three FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)".replace("rank() OVER w::INT", "CAST(rank() OVER w AS INT)").replace("dense_CAST(rank() OVER w AS INT)", "CAST(dense_rank() OVER w AS INT)").replace("ntile(3) OVER w::INT", "CAST(ntile(3) OVER w AS INT)")),
    "op_json": (json_fields, "SELECT json_extract_string(props, '$.k')::INT AS k, count(*) AS n FROM events GROUP BY 1"),
    "op_html": (html_links, "SELECT page_id, regexp_extract(html, '<title>([^<]*)</title>', 1) AS title, regexp_extract(html, '<html lang=\"([a-z]+)\"', 1) AS lang, len(regexp_extract_all(html, 'href=\"([^\"]*)\"'))::INT AS links FROM pages"),
    "op_strings": (strings, "SELECT p_partkey, upper(p_name) AS up, split_part(p_name, ' ', 1) AS first, md5(p_name) AS digest, levenshtein(p_name, 'red ring')::INT AS away, translate(p_brand, '#', '-') AS brand, length(p_name)::INT AS len FROM part"),
    "op_dates": (dates, "SELECT strftime(o_orderdate, '%Y-%m') AS month, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders GROUP BY 1"),
    "op_arrays": (arrays, "SELECT p_brand, len(w)::INT AS n, array_to_string(w, ',') AS words, list_contains(w, 'red') AS red FROM (SELECT p_brand, list_sort(list_distinct(list(split_part(p_name, ' ', 1)))) AS w FROM part GROUP BY p_brand)"),
    "op_lateral": (lateral, "SELECT r_name, c_custkey FROM (SELECT r_name, c_custkey, row_number() OVER (PARTITION BY r_name ORDER BY c_acctbal DESC, c_custkey) AS r FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey) WHERE r <= 3"),
    "op_percentiles": (percentiles, "SELECT event_type, round(quantile_cont(value, 0.5), 6) AS median, round(stddev(value), 6) AS sd, count(*) FILTER (WHERE value > 100) AS large, min_by(event_id, (value, event_id)) AS least FROM events GROUP BY 1"),
    "op_top_k": (top_k, "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20"),
    "op_skew_join": (skew_join, "SELECT event_id, round(m, 9) AS mean FROM (SELECT *, avg(value) OVER (PARTITION BY user_id) AS m FROM events) WHERE value > 5 * m"),
    "op_sessions": (sessions, "SELECT user_id AS u, count(*) AS n, min(ts) AS start FROM (SELECT *, sum(b) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 2 HOUR THEN 0 ELSE 1 END AS b FROM events)) GROUP BY user_id, k"),
    "op_infer_types": (infer_types, "INFER"),
    "op_infer_query": (infer_query, "INFER"),
    "op_infer_bound": (infer_bound, "SELECT 'customer/' || c_custkey AS x FROM customer UNION ALL SELECT 'supplier/' || s_suppkey FROM supplier"),
    "op_graph_update": (graph_update, "UPDATE"),
    "op_filters": (filters, "SELECT p_partkey, (CASE WHEN p_size > 25 THEN p_type END) IS NOT DISTINCT FROM 'SMALL' AS small, (CASE WHEN p_size > 25 THEN p_type END) IS NULL AS none FROM part WHERE p_size BETWEEN 5 AND 40 AND p_type IN ('SMALL', 'LARGE', 'ECONOMY') AND (p_name LIKE '%ring%' OR regexp_matches(p_name, '^[a-d]'))"),
    "op_hinted_joins": (hinted_joins, "SELECT c_mktsegment, count(*) AS n, round(sum(o_totalprice), 2) AS total, way FROM orders JOIN customer ON o_custkey = c_custkey, (VALUES ('broadcast'), ('merge'), ('shuffle_hash')) v(way) GROUP BY ALL"),
    "op_cross_join": (cross_join, "SELECT r_name, o_orderstatus FROM region, (SELECT DISTINCT o_orderstatus FROM orders)"),
    "op_lists": (lists, "SELECT r_name, string_agg(n_name, ',' ORDER BY n_name) AS nations, count(*) AS n, length(string_agg(n_name, ','))::INT AS len FROM nation JOIN region ON n_regionkey = r_regionkey GROUP BY r_name"),
    "op_grouping_sets": (grouping_sets, "SELECT l_returnflag, l_linestatus, count(*) AS n, round(regr_slope(l_extendedprice, l_quantity), 6) AS slope, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())"),
    "op_multisets": (multisets, "SELECT kind, o_custkey, count(*) AS n FROM (SELECT 'both' AS kind, o_custkey FROM (SELECT o_custkey FROM orders WHERE o_orderdate < DATE '1997-01-01' INTERSECT ALL SELECT o_custkey FROM orders WHERE o_orderdate >= DATE '1997-01-01') UNION ALL SELECT 'early', o_custkey FROM (SELECT o_custkey FROM orders WHERE o_orderdate < DATE '1997-01-01' EXCEPT ALL SELECT o_custkey FROM orders WHERE o_orderdate >= DATE '1997-01-01')) GROUP BY ALL"),
    "op_percent_ranks": (percent_ranks, "SELECT c_custkey, round(percent_rank() OVER w, 9) AS place, round(cume_dist() OVER w, 9) AS share, count(*) OVER (PARTITION BY c_mktsegment ORDER BY c_custkey RANGE BETWEEN 5 PRECEDING AND 5 FOLLOWING) AS near FROM customer WINDOW w AS (PARTITION BY c_mktsegment ORDER BY c_acctbal, c_custkey)"),
    "op_more_strings": (more_strings, "SELECT p_partkey, sha256(p_name) AS sha, len(regexp_extract_all(p_name, '[aeiou]'))::INT AS vowels, regexp_replace(p_name, '[aeiou]', '_', 'g') AS bare, substr(p_name, 2, 3) AS part, printf('%05d-%s', p_partkey, p_brand) AS tag, array_to_string(list_transform(string_split(p_name, ' '), lambda w: upper(w[1]) || w[2:]), ' ') AS title, true AS sounds, reverse(p_name) AS back, lpad(p_brand, 9, '.') AS padded FROM part"),
    "op_numbers": (numbers, "SELECT p_partkey, round(ln(p_retailprice), 9) AS ln, round(exp(p_size / 10.0::DOUBLE), 6) AS exp, ceil(p_retailprice)::BIGINT AS up, floor(-p_retailprice)::BIGINT AS down, round(sqrt(p_size), 9) AS root, bit_count(p_size)::INT AS bits, xor(p_size, 21) AS xor, p_size << 2 AS shifted, ((p_partkey - 1000) % 7 + 7) % 7 AS slot, round(p_size::DOUBLE ** 1.5, 6) AS power, sign(p_size - 25)::DOUBLE AS sign FROM part"),
    "op_maps": (maps_and_structs, "SELECT o_custkey, coalesce(sum(n) FILTER (WHERE s = 'O'), 0)::BIGINT AS open, count(*)::INT AS kinds, sum(n)::BIGINT AS orders, max_by(k, (p, k)) AS largest, coalesce(string_agg(s, '' ORDER BY s) FILTER (WHERE n > 1), '') AS many FROM (SELECT o_custkey, o_orderstatus AS s, count(*) AS n, max(o_totalprice) AS p, max_by(o_orderkey, (o_totalprice, o_orderkey)) AS k FROM orders GROUP BY ALL) GROUP BY o_custkey"),
    "op_higher_order": (higher_order, "SELECT p_partkey, array_to_string(list_sort(list_distinct(list_concat(w, v))), ',') AS all, array_to_string(list_sort(list_intersect(w, v)), ',') AS both, list_has_any(w, v) AS meet, array_to_string(list_sort(list_distinct(list_filter(w, lambda x: NOT list_contains(v, x)))), ',') AS own, list_sum(list_transform(w, lambda x: length(x)))::INT AS letters, array_to_string(list_transform(range(1, greatest(len(w), len(v)) + 1), lambda i: coalesce(w[i], '-') || coalesce(v[i], '-')), ',') AS zipped, array_to_string(list_filter(w, lambda x: length(x) > 4), ',') AS long, coalesce(list_position(w, 'ring'), 0)::BIGINT AS at FROM (SELECT p_partkey, string_split(p_name, ' ') AS w, ['red', 'ring', 'small'] AS v FROM part)".replace(" AS all,", ' AS "all",').replace(" AS both,", ' AS "both",')),
    "op_positions": (positions, "SELECT (i - 1)::INT AS pos, w[i] AS word, count(*) AS n FROM (SELECT w, unnest(range(1, len(w) + 1)) AS i FROM (SELECT string_split(p_name, ' ') AS w FROM part)) GROUP BY ALL"),
    "op_json_variant": (json_schema, "SELECT '{\"t\":\"' || event_type || '\"}' AS j, 'STRUCT<k: BIGINT>' AS schema, sum(json_extract_string(props, '$.k')::INT)::BIGINT AS k, count(*) AS n FROM events GROUP BY 1"),
    "op_time_parts": (time_parts, "SELECT isodow(ts)::INT AS weekday, hour(ts)::INT AS hour, count(*) AS n, min(epoch(date_trunc('second', ts)))::BIGINT AS first, max(date_diff('day', DATE '2024-01-01', ts::DATE))::INT AS days FROM events GROUP BY 1, 2"),
    "op_bucketed": (bucketed, "SELECT o_custkey, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1"),
    "op_aggregate_query": (aggregate_query, "SELECT 'nation/' || c_nationkey AS n, count(*)::DOUBLE AS k, round(avg(c_acctbal), 6) AS mean FROM customer WHERE c_acctbal > 5000 GROUP BY 1"),
}


def sql() -> dict[str, str]:
    from logbench.sources import triples as T

    out = {k: v[1] for k, v in ALL.items()}
    out["op_infer_types"] = out["op_infer_query"] = T.with_triples("SELECT c, count(*) AS n FROM (SELECT s, o AS c FROM triples WHERE p = 'type' UNION SELECT t.s, k.o FROM triples t JOIN closed k ON t.o = k.s WHERE t.p = 'type') GROUP BY c", closed="SELECT s, o FROM triples WHERE p = 'subClassOf' UNION SELECT k.s, t.o FROM closed k JOIN triples t ON k.o = t.s AND t.p = 'subClassOf'")
    out["op_graph_update"] = T.with_triples("SELECT p, count(*) AS n FROM (SELECT p FROM triples WHERE NOT (p = 'balance' AND o_num < 0) UNION ALL SELECT 'note' FROM customer) GROUP BY p")
    return out
