"""The query log: a synthetic one from events, canonical texts, frequency cut, stripping."""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from logbench import workload
from logbench.sources import tables

MIN_FREQ = 10
#: Words of the query language that carry no content of their own.
KEYWORDS = (
    "PREFIX", "SELECT", "FROM", "WHERE", "DISTINCT", "UNION", "OPTIONAL", "FILTER", "ORDER", "BY", "LIMIT", "OFFSET", "REGEX", "LANG", "STR", "BOUND", "ASC", "DESC", "GROUP", "AS",
)
NAMESPACE = "http://data.example/"
TYPES = ("click", "error", "purchase", "signup", "view")
SPELLINGS = ("?a", "?x_", "$q", "?var", "?v", "?node", "?Z")
#: Resources, literals, variables, words (with a prefix label), other text, and any sign left.
TOKEN = '<[^<>" ]*>|"[^"]*"|[?$][A-Za-z0-9_]+|[A-Za-z_][A-Za-z0-9_:/]*|[^?$<"A-Za-z_]+|.'
#: Prefix declarations at the head of a query: which ones a client sends is one of the slight variations.
PROLOGUE = "^([ \t\r\n]*[Pp][Rr][Ee][Ff][Ii][Xx][ \t\r\n]+[A-Za-z0-9_]*:[ \t\r\n]*<[^>]*>)+"
K = "regexp_extract(props, '\"k\": *([0-9]+)', 1)"


def bodies() -> list[str]:
    """The 25 workload texts without their closing brace; @n for variables, #K# for what varies."""
    out = []
    for w in workload.ALL.values():
        names: list[str] = []

        def number(m: re.Match) -> str:
            if m[0].startswith('"'):
                return m[0]
            if m[1] not in names:
                names.append(m[1])
            return f"@{names.index(m[1]) + 1}"

        text = re.sub(r'"[^"]*"|[?$](\w+)', number, w.text)
        out.append(re.sub(r"\{\{\w+\}\}", "#K#", text).rstrip()[:-1])
    return out


def log_text() -> str:
    """SQL of a log entry's text from a row of events, alike in Spark and DuckDB."""
    k = f"cast({K} as int)"
    shape = "(case event_type " + " ".join(f"when '{t}' then {i}" for i, t in enumerate(TYPES)) + f" else 0 end * 5 + {k} % 5)"
    body = f"case {shape} " + " ".join(f"when {i} then '{b}'" for i, b in enumerate(bodies())) + " end"
    graded = "".join(f"@1 d:q{i} 1. " for i in range(1, 10))
    more = f"substr('{graded}', 1, 11 * cast(floor({k} / 10) as int))"
    note = f"case when {k} >= 95 then concat('@1 d:note \"', repeat({K}, 30), '\". ') else '' end"
    own = "case when event_id % 10 = 0 then concat('@1 d:user <user/', cast(user_id as string), '>. ') else '' end"
    spelling = "case user_id % 7 " + " ".join(f"when {i} then '{s}'" for i, s in enumerate(SPELLINGS)) + " end"
    query = f"replace(replace(concat({body}, ' . ', {more}, {note}, {own}, '}}'), '#K#', {K}), '@', {spelling})"
    return f"case when event_id % 2 = 0 then concat('PREFIX d: <{NAMESPACE}> ', {query}) else replace(replace({query}, 'SELECT', 'select'), ' ', '  ') end"


def synth_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """log_id, ts, client, query: one entry per event."""
    return tables.read(spark, sf_dir, "events").select(F.col("event_id").alias("log_id"), "ts", F.col("user_id").alias("client"), F.expr(log_text()).alias("query"))


def read_log(spark: SparkSession, path: str, form: str = "parquet") -> DataFrame:
    """A real log with columns log_id, ts, client, query from Parquet, JSON or CSV, or lines of text as queries."""
    schema = "log_id bigint, ts timestamp, client bigint, query string"
    if form == "text":
        return spark.read.text(path).select(F.xxhash64("value").alias("log_id"), F.lit(None).cast("timestamp").alias("ts"), F.lit(None).cast("bigint").alias("client"), F.col("value").alias("query"))
    reader = spark.read.schema(schema)
    return reader.option("header", True).csv(path) if form == "csv" else getattr(reader, form)(path)


def between(log: DataFrame, start: str, end: str) -> DataFrame:
    """Entries of [start, end); the bounds reach the scan."""
    return log.filter((F.col("ts") >= F.lit(start).cast("timestamp_ntz")) & (F.col("ts") < F.lit(end).cast("timestamp_ntz")))


def _tokens(text: Column) -> Column:
    return F.regexp_extract_all(text, F.lit(TOKEN), F.lit(0))


def _fixed(token: Column) -> Column:
    """A resource or literal, which no rewriting may touch."""
    return token.startswith('"') | (token.startswith("<") & token.endswith(">") & (F.length(token) > 1))


def normalize(text: Column, keywords: tuple[str, ...] = KEYWORDS, prologue: str = "drop") -> Column:
    """One space for white space and upper-case keywords, outside resources and literals; no prefix declarations."""

    def clean(t: Column) -> Column:
        # A keyword is a token of its own; what isn't fixed and no word may hold white space.
        return F.when(F.upper(t).isin(*keywords), F.upper(t)).when(_fixed(t), t).otherwise(F.regexp_replace(t, r"[ \t\r\n]+", " "))

    return F.trim(F.array_join(F.transform(_tokens(F.regexp_replace(text, PROLOGUE, "") if prologue == "drop" else text), clean), ""))


def rename_variables(text: Column, prefix: str = "var") -> Column:
    """Variables become prefix0, prefix1, ... by first appearance; $x and ?x are one variable."""

    def variable(t: Column) -> Column:
        return t.rlike("^[?$][A-Za-z0-9_]+$")

    def name(t: Column) -> Column:
        return F.substring(t, 2, 1 << 30)

    def renamed(t: Column, names: Column) -> Column:
        return F.when(variable(t), F.concat(F.lit(f"?{prefix}"), (F.array_position(names, name(t)) - 1).cast("string"))).otherwise(t)

    # Lists of one element, so that tokens and names are worked out once for a text and not again for each token.
    known = F.transform(F.array(_tokens(text)), lambda all_: F.struct(all_.alias("tokens"), F.array_distinct(F.transform(F.filter(all_, variable), name)).alias("names")))
    return F.element_at(F.transform(known, lambda k: F.array_join(F.transform(k["tokens"], lambda t: renamed(t, k["names"])), "")), 1)


def canonicalize(log: DataFrame, col: str = "query") -> DataFrame:
    """log and canon. Normal form first in a column of its own, so that it is worked out once."""
    return log.withColumn("_n", normalize(F.col(col))).withColumn("canon", rename_variables(F.col("_n"))).drop("_n")


def counted(log: DataFrame, col: str = "query") -> DataFrame:
    """canon and n: entries by canonical form. Equal texts are counted first, so that each is rewritten once."""
    texts = log.groupBy(col).agg(F.count("*").alias("n"))
    return canonicalize(texts, col).groupBy("canon").agg(F.sum("n").alias("n"))


def query_id(text: Column) -> Column:
    """Sixty bits of MD5: stable and the same in every engine."""
    return F.conv(F.substring(F.md5(text), 1, 15), 16, 10).cast("long")


def identified(texts: DataFrame) -> DataFrame:
    """qid, txt, len of the distinct texts (txt) of any source."""
    return texts.filter("txt is not null").distinct().select(query_id(F.col("txt")).alias("qid"), "txt", F.length("txt").alias("len"))


def frequent(log: DataFrame, min_freq: int = MIN_FREQ) -> DataFrame:
    """qid, canon, freq of a log's queries met at least min_freq times."""
    return counted(log).filter(F.col("n") >= min_freq).select(query_id(F.col("canon")).alias("qid"), "canon", F.col("n").alias("freq"))


def frequent_approx(canonical: DataFrame, k: int = 20, items: int = 10_000) -> DataFrame:
    """canon and estimated freq of about the k most frequent, by a sketch of bounded size."""
    return canonical.agg(F.expr(f"approx_top_k(canon, {k}, {items})").alias("top")).select(F.explode("top").alias("t")).select(F.col("t.item").alias("canon"), F.col("t.count").alias("freq"))


def reduction(log: DataFrame, min_freq: int = MIN_FREQ) -> DataFrame:
    """Entries, distinct queries, kept queries, entries they cover, entries per kept query."""
    counts = counted(log)
    kept = F.col("n") >= min_freq
    return counts.agg(F.sum("n").alias("entries"), F.count("*").alias("distinct_queries"), F.count_if(kept).alias("kept"), F.coalesce(F.sum(F.when(kept, F.col("n"))), F.lit(0)).alias("covered")).withColumn("ratio", F.round(F.try_divide("entries", "kept"), 6))


def common_prefixes(canonical: DataFrame, min_share: float = 0.1, col: str = "canon") -> DataFrame:
    """prefix and number of queries that hold it, of resource prefixes and prefix labels in at least min_share of them."""
    parts = F.array_union(F.array_distinct(F.regexp_extract_all(F.col(col), F.lit("<([a-z]+://[^/<>]+/|[a-z]+/)"), F.lit(1))), F.array_distinct(F.regexp_extract_all(F.col(col), F.lit("\\b([a-z]+:)[A-Za-z]"), F.lit(1))))
    each = canonical.select(F.explode(parts).alias("prefix")).groupBy("prefix").agg(F.count("*").alias("n"))
    total = canonical.agg(F.count("*").alias("total"))
    return each.crossJoin(F.broadcast(total)).filter(F.col("n") >= min_share * F.col("total")).select("prefix", "n")


def stripped(text: Column, prefixes: tuple[str, ...] = (NAMESPACE, "d:", "c:"), keywords: tuple[str, ...] = KEYWORDS) -> Column:
    """A canonical text without keywords and prefixes. Literals stay, but for runs of spaces; in resources only prefixes go."""
    labels = [p for p in prefixes if p.endswith(":")]
    spaces = [p for p in prefixes if not p.endswith(":")]

    def clean(t: Column) -> Column:
        resource = t
        for p in spaces:
            resource = F.replace(resource, F.lit(p), F.lit(""))
        plain = F.when(t.isin(*keywords), F.lit(""))
        for p in labels:
            plain = plain.when(t.startswith(p), F.substring(t, len(p) + 1, 1 << 30))
        return F.when(t.startswith('"'), t).when(_fixed(t), resource).otherwise(plain.otherwise(t))

    return F.trim(F.regexp_replace(F.array_join(F.transform(_tokens(text), clean), ""), "  +", " "))


def strip(queries: DataFrame, prefixes: tuple[str, ...] = (NAMESPACE, "d:", "c:"), keywords: tuple[str, ...] = KEYWORDS, col: str = "canon") -> DataFrame:
    """queries with txt, the stripped text, and len."""
    return queries.withColumn("txt", stripped(F.col(col), prefixes, keywords)).withColumn("len", F.length("txt"))


# The same in SQL: for functions of SQL texts, and for DuckDB


def _sql_tokens(text: str) -> str:
    return f"regexp_extract_all({text}, r'{TOKEN}', 0)"


SQL_FIXED = "(startswith(t, '\"') OR (startswith(t, '<') AND endswith(t, '>') AND length(t) > 1))"


def sql_canonical(text: str) -> str:
    """Spark SQL of the canonical form of a text."""
    words = ", ".join(f"'{w}'" for w in KEYWORDS)
    plain = f"regexp_replace({text}, r'{PROLOGUE}', '')"
    normal = f"trim(array_join(transform({_sql_tokens(plain)}, t -> CASE WHEN upper(t) IN ({words}) THEN upper(t) WHEN {SQL_FIXED} THEN t ELSE regexp_replace(t, r'[ \t\r\n]+', ' ') END), ''))"
    variable = "t RLIKE r'^[?$][A-Za-z0-9_]+$'"
    names = f"array_distinct(transform(filter({_sql_tokens(normal)}, t -> {variable}), t -> substring(t, 2)))"
    return f"array_join(transform({_sql_tokens(normal)}, t -> CASE WHEN {variable} THEN concat('?var', array_position({names}, substring(t, 2)) - 1) ELSE t END), '')"


def sql_stripped(text: str) -> str:
    """Spark SQL of a canonical text without keywords and prefixes."""
    words = ", ".join(f"'{w}'" for w in KEYWORDS)
    clean = f"CASE WHEN startswith(t, '\"') THEN t WHEN {SQL_FIXED} THEN replace(t, '{NAMESPACE}', '') WHEN t IN ({words}) THEN '' WHEN startswith(t, 'd:') OR startswith(t, 'c:') THEN substring(t, 3) ELSE t END"
    return f"trim(regexp_replace(array_join(transform({_sql_tokens(text)}, t -> {clean}), ''), '  +', ' '))"



def sql_log() -> str:
    return f"SELECT event_id AS log_id, ts, user_id AS client, {log_text()} AS query FROM events"


def sql_canon() -> str:
    fixed = "(starts_with(t, '\"') OR (starts_with(t, '<') AND ends_with(t, '>') AND length(t) > 1))"
    words = ", ".join(f"'{w}'" for w in KEYWORDS)
    clean = f"CASE WHEN upper(t) IN ({words}) THEN upper(t) ELSE regexp_replace(t, '[ \\t\\r\\n]+', ' ', 'g') END"
    normal = f"trim(array_to_string(list_transform(regexp_extract_all(regexp_replace(query, '{PROLOGUE}', ''), '{TOKEN}'), lambda t: CASE WHEN {fixed} THEN t ELSE {clean} END), ''))"
    var = "regexp_full_match(t, '[?$][A-Za-z0-9_]+')"
    names = f"list_transform(list_filter(toks, lambda t: {var}), lambda t: substr(t, 2))"
    firsts = "list_filter(names, lambda x, i: list_position(names, x) = i)"
    canon = f"array_to_string(list_transform(toks, lambda t: CASE WHEN {var} THEN '?var' || (list_position(firsts, substr(t, 2)) - 1) ELSE t END), '')"
    return f"""SELECT log_id, ts, client, {canon} AS canon FROM (SELECT *, {firsts} AS firsts FROM (SELECT *, {names} AS names FROM (
        SELECT log_id, ts, client, regexp_extract_all(n, '{TOKEN}') AS toks FROM (SELECT *, {normal} AS n FROM ({sql_log()})))))"""


def sql_frequent(min_freq: int = MIN_FREQ) -> str:
    return f"SELECT ('0x' || substr(md5(canon), 1, 15))::BIGINT AS qid, canon, count(*) AS freq FROM ({sql_canon()}) GROUP BY canon HAVING count(*) >= {min_freq}"


def sql_points(min_freq: int = MIN_FREQ) -> str:
    words = ", ".join(f"'{w}'" for w in KEYWORDS)
    fixed = "(starts_with(t, '<') AND ends_with(t, '>') AND length(t) > 1)"
    clean = f"CASE WHEN starts_with(t, '\"') THEN t WHEN {fixed} THEN replace(t, '{NAMESPACE}', '') WHEN t IN ({words}) THEN '' WHEN starts_with(t, 'd:') OR starts_with(t, 'c:') THEN substr(t, 3) ELSE t END"
    txt = f"trim(regexp_replace(array_to_string(list_transform(regexp_extract_all(canon, '{TOKEN}'), lambda t: {clean}), ''), '  +', ' ', 'g'))"
    return f"SELECT *, length(txt)::INT AS len FROM (SELECT qid, canon, freq, {txt} AS txt FROM ({sql_frequent(min_freq)}))"
