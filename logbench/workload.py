"""Twenty-five query templates over the graph, with default slot values and SQL over the star tables for each."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from logbench.plans import layouts, lower


@dataclass(frozen=True)
class Workload:
    id: str
    text: str
    #: A value for every slot.
    values: dict[str, str]
    sql: str
    numbers: tuple[str, ...] = ()

    def filled(self, values: dict[str, str] | None = None) -> str:
        out = self.text
        for slot, value in (values or self.values).items():
            out = out.replace("{{" + slot + "}}", value)
        return out


DOC_TEXT = "SELECT 'doc/' || doc_id AS res, text AS txt, n_chars AS n, lang FROM documents"
PAGE_TITLE = "SELECT 'page/' || page_id AS res, regexp_extract(html, '<title>([^<]*)</title>', 1) AS txt, NULL AS n, regexp_extract(html, '<html lang=\"([a-z]+)\"', 1) AS lang FROM pages"
MONEY = "CAST(CAST({} AS DECIMAL(18,2)) AS VARCHAR)"
DAY = "CAST(CAST({} AS DATE) AS VARCHAR)"
LINE = "concat('line/', l_orderkey, '-', l_partkey, '-', l_suppkey, '-', l_linenumber, '-', replace(CAST(CAST(l_shipdate AS DATE) AS VARCHAR), '-', ''))"
PARTY = "SELECT 'customer/' || c_custkey AS party, c_name AS name, c_nationkey AS nk, 'nation/' || c_nationkey AS home, c_acctbal AS bal FROM customer UNION ALL SELECT 'supplier/' || s_suppkey, s_name, s_nationkey, NULL, s_acctbal FROM supplier"

ALL: dict[str, Workload] = {
    w.id: w
    for w in (
        Workload(
            "w01", "SELECT DISTINCT ?class WHERE { ?line d:inOrder <order/{{v}}> . ?line d:ofPart ?part . ?part a ?class }", {"v": "7"},
            "WITH p AS (SELECT part.* FROM lineitem JOIN part ON l_partkey = p_partkey WHERE l_orderkey = 7) SELECT DISTINCT class FROM (SELECT 'class/Part' AS class FROM p UNION ALL SELECT 'class/Type/' || p_type FROM p UNION ALL SELECT 'class/Brand/' || replace(p_brand, '#', '') FROM p)",
        ),
        Workload(
            "w02", "SELECT ?ord ?total ?odate WHERE { ?ord d:total ?total . ?ord d:ordered ?odate . FILTER (?total > {{v}}) }", {"v": "480000.5"},
            f"SELECT 'order/' || o_orderkey AS ord, o_totalprice AS total, {DAY.format('o_orderdate')} AS odate FROM orders WHERE o_totalprice > 480000.5", ("total",),
        ),
        Workload(
            "w03", "SELECT ?source ?quality WHERE { <doc/{{v}}> d:source ?source . OPTIONAL { <doc/{{v}}> d:quality ?quality } }", {"v": "7"},
            "SELECT 'source/' || source AS source, CAST(quality AS VARCHAR) AS quality FROM documents LEFT JOIN labels USING (doc_id) WHERE doc_id = 7",
        ),
        Workload(
            "w04", "SELECT ?subj ?pred ?obj WHERE { { <part/{{v}}> ?pred ?obj } UNION { ?subj d:ofPart <part/{{v}}> . ?subj ?pred ?obj } }", {"v": "7"},
            "SELECT NULL AS subj, p AS pred, o AS obj FROM triples WHERE s = 'part/7' UNION ALL SELECT b.s, b.p, b.o FROM triples a JOIN triples b ON a.s = b.s WHERE a.p = 'ofPart' AND a.o = 'part/7'",
        ),
        Workload("w05", "SELECT ?pred ?obj WHERE { <order/{{v}}> ?pred ?obj }", {"v": "7"}, "SELECT p AS pred, o AS obj FROM triples WHERE s = 'order/7'"),
        Workload(
            "w06", "SELECT ?line ?ord ?nation ?region_name WHERE { ?line d:inOrder ?ord . ?ord d:customer <customer/{{v}}> . <customer/{{v}}> d:nation ?nation . ?nation d:region ?region . ?region d:name ?region_name }", {"v": "7"},
            f"SELECT {LINE} AS line, 'order/' || o_orderkey AS ord, 'nation/' || c_nationkey AS nation, r_name AS region_name FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey WHERE c_custkey = 7",
        ),
        Workload(
            "w07", "SELECT DISTINCT ?cust ?ord ?bal WHERE { <customer/{{v}}> d:name ?cust . OPTIONAL { ?ord d:customer <customer/{{v}}> } OPTIONAL { <customer/{{v}}> d:balance ?bal } }", {"v": "7"},
            "SELECT DISTINCT c_name AS cust, 'order/' || o_orderkey AS ord, c_acctbal AS bal FROM customer LEFT JOIN orders ON o_custkey = c_custkey WHERE c_custkey = 7", ("bal",),
        ),
        Workload(
            "w08", "SELECT ?part ?price WHERE { ?part a <class/Brand/{{v}}> ; d:size {{w}} ; d:price ?price }", {"v": "Brand3", "w": "7"},
            "SELECT 'part/' || p_partkey AS part, p_retailprice AS price FROM part WHERE replace(p_brand, '#', '') = 'Brand3' AND p_size = 7", ("price",),
        ),
        Workload(
            "w09",
            'SELECT ?party ?bal ?pname ?home WHERE { ?n a c:Nation ; d:name "{{v}}" . ?party a c:Party . { ?party d:nation ?n } UNION { ?party d:basedIn ?n } { ?party d:balance ?bal } UNION { ?party d:credit ?bal } OPTIONAL { ?party d:name ?pname } OPTIONAL { ?party d:nation ?home } }',
            {"v": "NATION_3"},
            f"SELECT party, bal, name AS pname, home FROM ({PARTY}) JOIN nation ON nk = n_nationkey WHERE n_name = 'NATION_3'", ("bal",),
        ),
        Workload(
            "w10", "SELECT DISTINCT ?doc ?chars ?toxic WHERE { ?doc d:source <source/{{v}}> . ?doc d:chars ?chars . OPTIONAL { ?doc d:toxic ?toxic } FILTER (?chars > {{w}}) }", {"v": "src3", "w": "1500"},
            "SELECT DISTINCT 'doc/' || doc_id AS doc, CAST(n_chars AS DOUBLE) AS chars, CAST(toxic AS VARCHAR) AS toxic FROM documents LEFT JOIN labels USING (doc_id) WHERE source = 'src3' AND n_chars > 1500", ("chars",),
        ),
        Workload(
            "w11", 'SELECT ?part ?price WHERE { ?part d:name ?name . ?part d:price ?price . FILTER (REGEX(?name, "{{v}}") && ?price < {{w}}) }', {"v": "ring", "w": "950.5"},
            "SELECT 'part/' || p_partkey AS part, p_retailprice AS price FROM part WHERE regexp_matches(p_name, 'ring') AND p_retailprice < 950.5", ("price",),
        ),
        Workload(
            "w12", 'SELECT ?doc ?chars ?quality WHERE { ?doc d:text ?text . ?doc d:chars ?chars . OPTIONAL { ?doc d:quality ?quality } FILTER (LANG(?text) = "{{v}}" && ?chars > {{w}}) }', {"v": "fr", "w": "1500"},
            "SELECT 'doc/' || doc_id AS doc, CAST(n_chars AS DOUBLE) AS chars, CAST(quality AS VARCHAR) AS quality FROM documents LEFT JOIN labels USING (doc_id) WHERE lang = 'fr' AND n_chars > 1500", ("chars",),
        ),
        Workload(
            "w13", 'SELECT ?event ?at ?value WHERE { { ?event a <class/Action/click> } UNION { ?event a <class/Action/purchase> } ?event d:user <user/{{v}}> . ?event d:at ?at . ?event d:value ?value . FILTER (?at < "{{w}}") }', {"v": "7", "w": "2024-01-20"},
            "SELECT 'event/' || event_id AS event, CAST(ts AS VARCHAR) AS at, value FROM events WHERE event_type IN ('click', 'purchase') AND user_id = 7 AND CAST(ts AS VARCHAR) < '2024-01-20'", ("value",),
        ),
        Workload(
            "w14", 'SELECT ?ord ?odate ?total WHERE { ?ord d:customer <customer/{{v}}> . ?ord d:ordered ?odate . ?ord d:total ?total . FILTER (?odate >= "1994-01-01" && ?odate < "2000-01-01") }', {"v": "7"},
            f"SELECT 'order/' || o_orderkey AS ord, {DAY.format('o_orderdate')} AS odate, o_totalprice AS total FROM orders WHERE o_custkey = 7 AND o_orderdate >= DATE '1994-01-01' AND o_orderdate < DATE '2000-01-01'", ("total",),
        ),
        Workload(
            "w15", 'SELECT ?res ?txt WHERE { { ?res d:title ?txt } UNION { ?res d:text ?txt . ?res d:chars ?n } FILTER (LANG(?txt) = "{{v}}" && (!BOUND(?n) || ?n < {{w}})) }', {"v": "de", "w": "600"},
            f"SELECT res, txt FROM ({PAGE_TITLE} UNION ALL {DOC_TEXT}) WHERE lang = 'de' AND (n IS NULL OR n < 600)",
        ),
        Workload(
            "w16", "SELECT DISTINCT ?nation WHERE { ?line d:inOrder <order/{{v}}> . ?line d:bySupplier ?supp . ?supp d:basedIn ?nation }", {"v": "7"},
            "SELECT DISTINCT 'nation/' || s_nationkey AS nation FROM lineitem JOIN supplier ON l_suppkey = s_suppkey WHERE l_orderkey = 7",
        ),
        Workload(
            "w17", "SELECT ?other ?bal WHERE { <customer/{{v}}> d:nation ?n . <customer/{{v}}> d:balance ?mine . ?other d:nation ?n . ?other d:balance ?bal . FILTER (?bal > ?mine) }", {"v": "7"},
            "SELECT 'customer/' || b.c_custkey AS other, b.c_acctbal AS bal FROM customer a JOIN customer b ON a.c_nationkey = b.c_nationkey WHERE a.c_custkey = 7 AND b.c_acctbal > a.c_acctbal", ("bal",),
        ),
        Workload(
            "w18", 'SELECT ?res ?txt WHERE { { ?res d:title ?txt } UNION { ?res d:text ?txt . ?res d:chars ?n } FILTER (LANG(?txt) = "{{v}}" && STR(?res) < "{{w}}") }', {"v": "es", "w": "doc/3"},
            f"SELECT res, txt FROM ({PAGE_TITLE} UNION ALL {DOC_TEXT}) WHERE lang = 'es' AND res < 'doc/3'",
        ),
        Workload(
            "w19", 'SELECT ?page ?url WHERE { ?page d:url ?url . ?page d:title ?title . FILTER REGEX(?url, "/{{v}}([?#]|$)") }', {"v": "25"},
            "SELECT 'page/' || page_id AS page, url FROM pages WHERE regexp_matches(url, '/25([?#]|$)')",
        ),
        Workload(
            "w20", 'SELECT ?res ?quality WHERE { { ?res d:text ?txt . ?res d:chars ?n } UNION { ?res d:title ?txt } OPTIONAL { ?res d:quality ?quality } FILTER (LANG(?txt) = "{{v}}" && (!BOUND(?n) || ?n > {{w}})) }', {"v": "fr", "w": "2000"},
            f"SELECT res, CAST(quality AS VARCHAR) AS quality FROM ({PAGE_TITLE} UNION ALL {DOC_TEXT}) LEFT JOIN labels ON res = 'doc/' || doc_id WHERE lang = 'fr' AND (n IS NULL OR n > 2000)",
        ),
        Workload(
            "w21", 'SELECT ?res ?name WHERE { { ?res d:name ?name . FILTER REGEX(?name, "^{{v}}$") } UNION { ?res d:name ?name . FILTER REGEX(?name, "^{{w}}$") } }', {"v": "small ring", "w": "NATION_3"},
            "SELECT 'part/' || p_partkey AS res, p_name AS name FROM part WHERE p_name = 'small ring' UNION ALL SELECT 'nation/' || n_nationkey, n_name FROM nation WHERE n_name = 'NATION_3'",
        ),
        Workload(
            "w22", "SELECT ?cust ?supp ?nation WHERE { <order/{{v}}> d:customer ?cust . ?cust d:nation ?nation . ?line d:inOrder <order/{{v}}> . ?line d:bySupplier ?supp . ?supp d:basedIn ?nation }", {"v": "11"},
            "SELECT 'customer/' || c_custkey AS cust, 'supplier/' || s_suppkey AS supp, 'nation/' || s_nationkey AS nation FROM orders JOIN customer ON o_custkey = c_custkey JOIN lineitem ON l_orderkey = o_orderkey JOIN supplier ON l_suppkey = s_suppkey WHERE o_orderkey = 11 AND c_nationkey = s_nationkey",
        ),
        Workload(
            "w23", "SELECT ?doc ?chars WHERE { ?doc d:source <source/{{v}}> . ?doc d:chars ?chars . OPTIONAL { ?doc d:quality ?q } FILTER (!BOUND(?q) && ?chars > {{w}}) }", {"v": "src5", "w": "1000"},
            "SELECT 'doc/' || doc_id AS doc, CAST(n_chars AS DOUBLE) AS chars FROM documents WHERE source = 'src5' AND n_chars > 1000 AND doc_id NOT IN (SELECT doc_id FROM labels)", ("chars",),
        ),
        Workload(
            "w24", 'SELECT ?line ?shipped WHERE { ?line a <class/Flag/AF> . ?line d:shipped ?shipped . FILTER (?shipped > "{{v}}") }', {"v": "1999-01-01"},
            f"SELECT {LINE} AS line, {DAY.format('l_shipdate')} AS shipped FROM lineitem WHERE l_returnflag = 'A' AND l_linestatus = 'F' AND l_shipdate > DATE '1999-01-01'",
        ),
        Workload(
            "w25", "SELECT ?event ?value WHERE { { ?event a <class/Action/error> . ?event d:value ?value } UNION { ?event a <class/Action/purchase> . ?event d:value ?value } FILTER (?value > {{v}}) }", {"v": "150.5"},
            "SELECT 'event/' || event_id AS event, value FROM events WHERE event_type IN ('error', 'purchase') AND value > 150.5", ("value",),
        ),
    )
}

#: Control set of plain joins, for comparing with relational-style benchmarks.
RELATIONAL = ("w05", "w06", "w08", "w14")


def query(spark: SparkSession, sf_dir: str, wid: str, profile: str = "plain", values: dict[str, str] | None = None, layout: layouts.Layout | None = None, order: str = "stats") -> DataFrame:
    """Solutions of a workload query over the tables of sf_dir, or over a layout already made."""
    w = ALL[wid]
    if layout is None:
        layout = Wide(spark, sf_dir) if profile == "wide" else layouts.Lazy(spark, sf_dir) if profile == "plain" else layouts.open_tables(spark, sf_dir, profile)
    return lower.run(w.filled(values), layout, order, w.numbers)


class Wide(layouts.Lazy):
    """Star tables for star patterns; other patterns read the tables that have their predicate."""

    def __init__(self, spark: SparkSession, sf_dir: str):
        super().__init__(spark, sf_dir)
        self.name = "wide"
