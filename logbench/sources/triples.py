"""The graph: one row per labelled edge, with typed sidecars for numbers and times."""

from __future__ import annotations

import re
from collections.abc import Callable
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from logbench.sources import tables
from logbench.sources.mapping import COLUMNS, LITERAL, TABLE_MAP, TAXONOMY, TYPES, Prop, domain, facts, form

ALL = tuple(TABLE_MAP)


def _cells(table: str, p: Prop) -> dict[str, str]:
    null = "null"
    return {
        "s": p.subject or TABLE_MAP[table].subject, "p": f"'{p.pred}'", "o": p.value, "o_kind": f"'{p.kind}'", "o_dtype": f"'{p.dtype}'" if p.dtype else null,
        "o_lang": p.lang or null, "o_num": p.num or null, "o_ts": p.ts or null,
    }


def _struct(table: str, p: Prop) -> Column:
    kinds = {c: t[0] if isinstance(t, tuple) else t for c, t in TYPES.items()}
    return F.struct(*(F.expr(f"cast({e} as {kinds[c]})").alias(c) for c, e in _cells(table, p).items()))


def equals(df: DataFrame, expression: str, term: str) -> Column | None:
    """Condition that the expression gives this term, on a column itself where that can be, so that a scan filters by it;
    None if it never does."""
    f = form(expression)
    if f.fixed or not term.startswith(f.prefix):
        return F.lit(True) if f.prefix == term else None
    kind, rest = df.schema[f.column].dataType.simpleString() if f.column else "", term[len(f.prefix) :]
    if kind == "string":
        return F.col(f.column) == rest
    if kind in ("int", "bigint"):
        # Other spellings of a number are other terms; a number that the column can't hold is in no row.
        whole = rest.lstrip("-").isdecimal() and str(int(rest[:20])) == rest and abs(int(rest)) < 1 << (31 if kind == "int" else 63)
        return F.col(f.column) == int(rest) if whole else None
    return F.expr(expression) == term


def among(df: DataFrame, expression: str, terms: list[str]) -> Column | None:
    """Condition that the expression gives one of these terms, as equals() has it for one."""
    f = form(expression)
    kind = df.schema[f.column].dataType.simpleString() if f.column else ""
    if kind not in ("int", "bigint", "string"):
        return F.expr(expression).isin(terms) if any(t.startswith(f.prefix) for t in terms) else None
    values = [t[len(f.prefix) :] for t in terms if equals(df, expression, t) is not None]
    return F.col(f.column).isin(values if kind == "string" else list(map(int, values))) if values else None


def _of_fact(df: DataFrame, table: str, p: Prop) -> DataFrame:
    """Edges of one fact, each by an expression of its own, so that only its columns are read."""
    cells = _cells(table, p)
    kinds = {c: t[0] if isinstance(t, tuple) else t for c, t in TYPES.items()}
    if p.many:
        each = df.select(F.expr(cells["s"]).alias("s"), F.explode(F.expr(p.value)).alias("e")).filter("e <> ''")
        cells = {c: c if c == "s" else "concat('path/', regexp_replace(e, '^/+', ''))" if c == "o" else e for c, e in cells.items()}
        df = each
    return df.select(*(F.expr(f"cast({e} as {kinds[c]})").alias(c) for c, e in cells.items())).filter("o is not null")


def of_table(df: DataFrame, table: str) -> tuple[DataFrame | None, DataFrame | None]:
    """Edges of a table's own subjects, which its key makes distinct, and edges that may repeat."""
    one = [p for p in facts(table) if not p.many and p.subject is None]
    own = df.select(F.explode(F.array(*(_struct(table, p) for p in one))).alias("t")).select("t.*").filter("o is not null") if one else None
    rest = [_of_fact(df, table, p) for p in facts(table) if p.many or p.subject]
    return own, reduce(DataFrame.unionByName, rest) if rest else None


def domains(s: str | None, p: str | None, o: str | None) -> tuple[set[str], set[str]]:
    """Domains of subjects and objects of the edges that may match these terms."""
    subjects, objects = set(), set()
    for table in ALL:
        for f in facts(table):
            if p in (None, f.pred):
                at, to = domain(f, f.subject or TABLE_MAP[table].subject, "iri"), domain(f, f.value, f.kind)
                if (s is None or s.startswith(at)) and (o is None or to == LITERAL or o.startswith(to)):
                    subjects.add(at)
                    objects.add(to)
    if p in (None, "subClassOf"):
        subjects.add("class/")
        objects.add("class/")
    return subjects, objects


def reach(s: str | None, p: str | None, o: str | None, s_in: set[str] | None, o_in: set[str] | None) -> tuple[set[str], set[str]]:
    """Domains of subjects and objects that these terms and domains leave."""
    at, to = domains(s, p, o)
    return at & s_in if s_in is not None else at, to & o_in if o_in is not None else to


def within(p: str | None, at: set[str], to: set[str]) -> dict[str, list[Prop]]:
    """Facts of each table that have this predicate, if any, and ends of these domains."""
    some = {table: [f for f in facts(table) if p in (None, f.pred) and domain(f, f.subject or TABLE_MAP[table].subject, "iri") in at and domain(f, f.value, f.kind) in to] for table in ALL}
    return {table: found for table, found in some.items() if found}


def in_schema(s: str | None, p: str | None, at: set[str], to: set[str]) -> bool:
    """Whether subclass edges may match."""
    return p in (None, "subClassOf") and "class/" in at and "class/" in to and (s is None or s.startswith("class/"))


def of_facts(spark: SparkSession, sf_dir: str, some: dict[str, list[Prop]], schema: bool) -> DataFrame:
    """The edges of some facts of each table, as a set, and the subclass edges of the whole graph if asked for."""
    rows = {table: tables.read(spark, sf_dir, table) for table in some}
    own = [_of_fact(rows[table], table, f) for table, found in some.items() for f in found if not f.many and f.subject is None]
    again = [_of_fact(rows[table], table, f) for table, found in some.items() for f in found if f.many or f.subject]
    parts = own + ([reduce(DataFrame.unionByName, again).distinct()] if again else []) + ([taxonomy(matching(spark, sf_dir, p="type"))] if schema else [])
    return reduce(DataFrame.unionByName, parts)


def columns_for(df: DataFrame, table: str, p: Prop, *cells: str) -> list[str]:
    """Columns of a table that a fact's cells are made of, all of them by default."""
    said = _cells(table, p)
    names = re.findall(r"\w+", re.sub(r"'[^']*'", "", " ".join(said[c] for c in cells or said)))
    return [c for c in dict.fromkeys(names) if c in df.columns]


def matching(spark: SparkSession, sf_dir: str, s: str | None = None, p: str | None = None, o: str | None = None, s_in: set[str] | None = None, o_in: set[str] | None = None, s_any: list[str] | None = None, o_any: list[str] | None = None, rows_for: Callable[[DataFrame, str, list[Prop]], DataFrame] | None = None) -> DataFrame:
    """Edges of the graph over all tables that match the terms given, and whose ends are of the domains and among the terms given, if any.

    Only facts that may match are built, and terms become conditions on key columns, so that scans read little: what
    build() gives, filtered by the terms, without building it. rows_for: where a table's rows for some of its facts are
    read from, if not from the table itself.
    """
    own, again = [], []
    at, to = reach(s, p, o, s_in, o_in)
    stored = rows_for or (lambda df, table, some: df)
    for table, some_facts in within(p, at, to).items():
        df, whole = tables.read(spark, sf_dir, table), []
        for f in some_facts:
            subject = f.subject or TABLE_MAP[table].subject
            tests = [equals(df, subject, s)] if s is not None else []
            tests += [among(df, subject, s_any)] if s_any is not None else []
            tests += [equals(df, f.value, o)] if o is not None and not f.many else []
            tests += [among(df, f.value, o_any)] if o_any is not None and not f.many and (o is not None or p is not None) else []
            if any(t is None for t in tests):
                continue
            if o is None and p is None and not f.many and not f.subject:
                whole.append(f)
            else:
                (again if f.many or f.subject else own).append(_of_fact(reduce(DataFrame.filter, tests, stored(df, table, [f])), table, f))
        if whole:
            # Several facts of the same rows come from one scan.
            rows = stored(df, table, whole)
            rows = rows if s is None else rows.filter(equals(df, TABLE_MAP[table].subject, s))
            rows = rows if s_any is None else rows.filter(among(df, TABLE_MAP[table].subject, s_any))
            own.append(rows.select(F.explode(F.array(*(_struct(table, f) for f in whole))).alias("t")).select("t.*").filter("o is not null"))
    parts = own + ([reduce(DataFrame.unionByName, again).distinct()] if again else [])
    schema = in_schema(s, p, at, to)
    if schema:
        parts.append(taxonomy(matching(spark, sf_dir, p="type")))
    if not parts:
        return of_table(tables.read(spark, sf_dir, "region").limit(0), "region")[0]
    out = reduce(DataFrame.unionByName, parts)
    # What many-valued facts and the taxonomy leave, and terms that no condition stands for.
    for column, value, some in (("s", s if schema or again else None, s_any), ("o", o if schema or again else None, o_any)):
        out = out.filter(F.col(column) == value) if value is not None else out
        out = out.filter(F.col(column).isin(some)) if some is not None and (schema or again) else out
    return out


def taxonomy(triples: DataFrame) -> DataFrame:
    """Subclass edges for the classes that occur."""
    name = F.expr("substr(o, 7)")
    parent = reduce(lambda acc, t: acc.when(name.startswith(t[0]) if t[0].endswith("/") else name == t[0], F.lit(t[1])), TAXONOMY, F)
    found = triples.filter("p = 'type'").select("o").distinct()
    return found.select(F.col("o").alias("s"), F.lit("subClassOf").alias("p"), F.concat(F.lit("class/"), parent).alias("o"), F.lit("iri").alias("o_kind"), *(F.lit(None).cast(TYPES[c] if c != "o_ts" else "timestamp_ntz").alias(c) for c in COLUMNS[4:])).filter("o is not null")


def build(spark: SparkSession, sf_dir: str, names: tuple[str, ...] | None = None, inverse: bool = False, schema: bool = True, spread: bool = False) -> DataFrame:
    """Edges of the named tables (all by default) as a set.

    Only facts about linked resources are made distinct by a shuffle; a table's own edges differ by its key. inverse adds
    an edge back for every link, so that walks can go down as well as up. spread: rows are dealt over all cores first, as a
    file of one row group is a single task however many edges its rows have.
    """
    parts, again = [], []
    for name in names or ALL:
        rows = tables.read(spark, sf_dir, name)
        own, rest = of_table(rows.repartition(spark.sparkContext.defaultParallelism) if spread else rows, name)
        parts += [own] if own is not None else []
        again += [rest] if rest is not None else []
    if again:
        parts.append(reduce(DataFrame.unionByName, again).distinct())
    out = reduce(DataFrame.unionByName, parts)
    if schema:
        # Classes come from the facts that name them: of all edges only the whole graph would have to be made again.
        types = {name: [f for f in facts(name) if f.pred == "type"] for name in names or ALL}
        out = out.unionByName(taxonomy(of_facts(spark, sf_dir, {name: found for name, found in types.items() if found}, False)))
    if inverse:
        back = out.filter("o_kind = 'iri' and p not in ('type', 'subClassOf')")
        out = out.unionByName(back.select(F.col("o").alias("s"), F.concat(F.lit("isOf:"), "p").alias("p"), F.col("s").alias("o"), "o_kind", "o_dtype", "o_lang", "o_num", "o_ts"))
    return out


def oracle(names: tuple[str, ...] | None = None, schema: bool = True) -> str:
    """DuckDB SELECT of the same edges."""
    kinds = {c: t[1] if isinstance(t, tuple) else t for c, t in TYPES.items()}
    own, again = [], []
    for name in names or ALL:
        for p in facts(name):
            cells = _cells(name, p)
            if p.many:
                inner = f"SELECT {cells['s']} AS s, unnest({p.value}) AS e FROM {name}"
                again.append(f"SELECT s, '{p.pred}' AS p, 'path/' || regexp_replace(e, '^/+', '') AS o, '{p.kind}' AS o_kind, NULL AS o_dtype, NULL AS o_lang, NULL::DOUBLE AS o_num, NULL::TIMESTAMP AS o_ts FROM ({inner}) WHERE e <> ''")
            else:
                sql = "SELECT " + ", ".join(f"CAST({e} AS {kinds[c]}) AS {c}" for c, e in cells.items()) + f" FROM {name} WHERE {p.value} IS NOT NULL"
                (again if p.subject else own).append(sql)
    sql = " UNION ALL ".join(own)
    if again:
        sql += (" UNION ALL " if own else "") + "SELECT * FROM (" + " UNION ".join(again) + ")"
    if not schema:
        return sql
    cases = " ".join(f"WHEN {'starts_with(c, ' + repr(a) + ')' if a.endswith('/') else 'c = ' + repr(a)} THEN 'class/{b}'" for a, b in TAXONOMY)
    classes = f"SELECT DISTINCT substr(o, 7) AS c FROM base WHERE p = 'type'"
    return f"WITH base AS MATERIALIZED ({sql}) SELECT * FROM base UNION ALL SELECT * FROM (SELECT 'class/' || c AS s, 'subClassOf' AS p, CASE {cases} END AS o, 'iri' AS o_kind, NULL AS o_dtype, NULL AS o_lang, NULL::DOUBLE AS o_num, NULL::TIMESTAMP AS o_ts FROM ({classes})) WHERE o IS NOT NULL"


def with_triples(query: str, names: tuple[str, ...] | None = None, **more: str) -> str:
    """DuckDB query over a CTE named triples; more: further CTEs in order."""
    rest = "".join(f", {k} AS ({v})" for k, v in more.items())
    return f"WITH RECURSIVE triples AS MATERIALIZED ({oracle(names)}){rest} {query}"


def write_ntriples(triples: DataFrame, path: str, base: str = "http://data.example/") -> None:
    """Text lines of the N-Triples form; literals keep type or language."""
    escaped = F.regexp_replace(F.regexp_replace(F.regexp_replace(F.regexp_replace("o", r"\\", r"\\\\"), '"', r'\\"'), "\n", r"\\n"), "\r", r"\\r")

    def resource(c: str) -> Column:
        return F.when(F.col(c).startswith("_:"), F.col(c)).otherwise(F.concat(F.lit(f"<{base}"), F.regexp_replace(c, r"[\x00-\x20<>\"{}|^`\\]", "_"), F.lit(">")))

    tail = F.when(F.col("o_lang").isNotNull() & (F.col("o_lang") != ""), F.concat(F.lit("@"), "o_lang")).when(F.col("o_dtype").isNotNull() & (F.col("o_dtype") != "string"), F.concat(F.lit(f"^^<{base}type/"), "o_dtype", F.lit(">"))).otherwise(F.lit(""))
    o = F.when(F.col("o_kind") == "lit", F.concat(F.lit('"'), escaped, F.lit('"'), tail)).otherwise(resource("o"))
    triples.select(F.concat_ws(" ", resource("s"), F.concat(F.lit(f"<{base}"), "p", F.lit(">")), o, F.lit(".")).alias("value")).write.text(path)


def read_ntriples(spark: SparkSession, path: str, base: str = "http://data.example/") -> DataFrame:
    """Edges of N-Triples lines; comments and blank lines are skipped, malformed lines fail a filter and are dropped."""
    line = r'^\s*(<[^>]*>|_:\S+)\s+<([^>]*)>\s+(<[^>]*>|_:\S+|"(?:[^"\\]|\\.)*"(?:@[A-Za-z0-9-]+|\^\^<[^>]*>)?)\s*\.\s*$'
    rows = spark.read.text(path).filter(F.col("value").rlike(line))
    s, p, o = (F.regexp_extract("value", line, k) for k in (1, 2, 3))
    rows = rows.select(s.alias("rs"), p.alias("rp"), o.alias("ro"))

    def plain(c: Column) -> Column:
        return F.when(c.startswith("<"), F.regexp_replace(F.regexp_replace(c, "^<|>$", ""), f"^{base}", "")).otherwise(c)

    literal = F.col("ro").startswith('"')
    body = F.regexp_extract("ro", r'^"((?:[^"\\]|\\.)*)"', 1)
    # A placeholder keeps escaped backslashes apart while the other escapes are undone.
    held = F.regexp_replace(body, r"\\\\", "\u0001")
    for mark, sign in ((r"\\n", "\n"), (r"\\r", "\r"), (r"\\t", "\t"), (r'\\"', '"')):
        held = F.regexp_replace(held, mark, sign)
    body = F.replace(held, F.lit("\u0001"), F.lit("\\"))
    dtype = F.regexp_extract("ro", r"\^\^<[^>]*?([^/#>]+)>$", 1)
    lang = F.regexp_extract("ro", r'"@([A-Za-z0-9-]+)$', 1)
    kind = F.when(literal, "lit").when(F.col("ro").startswith("_:"), "bnode").otherwise("iri")
    out_type = F.when(literal, F.when(lang != "", F.lit(None)).when(dtype != "", dtype).otherwise(F.lit("string")))
    text = F.when(literal, body).otherwise(plain(F.col("ro")))
    number = F.when(literal & dtype.isin("integer", "decimal", "double"), text.try_cast("double"))
    time = F.when(literal & dtype.isin("date", "dateTime"), text.try_cast("timestamp_ntz"))
    return rows.select(plain(F.col("rs")).alias("s"), F.regexp_replace("rp", f"^{base}", "").alias("p"), text.alias("o"), kind.alias("o_kind"), out_type.alias("o_dtype"), F.when(literal & (lang != ""), lang).alias("o_lang"), number.alias("o_num"), time.alias("o_ts"))
