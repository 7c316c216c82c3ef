"""Physical layouts of the graph: the systems under test.

plain: one table. permuted: three copies clustered by (s,p,o), (p,o,s) and (o,p,s); the bound positions of a pattern pick
one. stats: one table and a catalogue of predicate counts that orders patterns. encoded: numbers for terms, edges
partitioned by predicate, and a dictionary. wide: the star tables themselves, where patterns about one subject are one scan.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from logbench.session import expire, release, settle
from logbench.sources import tables
from logbench.sources import triples as T
from logbench.sources.mapping import TABLE_MAP, Prop, facts

PROFILES = ("plain", "permuted", "stats", "encoded", "wide")
SIDECARS = ("o_num", "o_lang", "o_kind")
#: Predicates with fewer edges share one partition, so that many rare ones don't make a folder each.
RARE = 1000
#: Edges of a file of a stored layout; about 100 MB.
EDGES_PER_FILE = 4_000_000


@dataclass
class Layout:
    """What the lowering asks for: edges with some positions bound, and how many edges a predicate has."""

    name: str
    edges: DataFrame
    #: For permuted: name of the copy to its table.
    copies: dict[str, DataFrame] = field(default_factory=dict)
    #: For stats: predicate to (edges, distinct subjects, distinct objects).
    catalogue: dict[str, tuple[int, int, int]] | None = None
    #: For encoded: id, term and sidecars.
    dictionary: DataFrame | None = None
    #: For wide: where the star tables are.
    spark: SparkSession | None = None
    sf_dir: str | None = None

    @property
    def counted(self) -> bool:
        """Whether patterns can be ordered by counts."""
        return bool(self.catalogue)

    def counts(self, s: str | None, p: str | None, o: str | None, s_in: set[str] | None = None, o_in: set[str] | None = None) -> tuple[int, int, int]:
        """Edges, distinct subjects and distinct objects of a predicate, or of all if it is not given."""
        return self.catalogue.get(p, (0, 1, 1)) if p is not None else tuple(map(sum, zip(*self.catalogue.values(), strict=True)))

    def bound(self, s: str | None, p: str | None, o: str | None) -> DataFrame:
        """Edges whose given positions equal these terms."""
        edges = self.edges
        if self.copies:
            edges = self.copies["spo" if s is not None else "ops" if o is not None else "pos"]
        for column, value in (("s", s), ("p", p), ("o", o)):
            if value is not None:
                edges = edges.filter(F.col(column) == (term_id(F.lit(value)) if self.dictionary is not None and column != "p" else F.lit(value)))
        return edges


def term_id(term: Column) -> Column:
    return F.xxhash64(term)


def catalogue(triples: DataFrame) -> dict[str, tuple[int, int, int]]:
    """Counts by predicate, approximate for distinct ends; predicates number some thousands at most in a bounded schema."""
    rows = triples.groupBy("p").agg(F.count("*").alias("n"), F.approx_count_distinct("s").alias("s"), F.approx_count_distinct("o").alias("o")).collect()
    return {r["p"]: (r["n"], r["s"], r["o"]) for r in rows}


def materialize(triples: DataFrame, profile: str, path: str, keep: bool = True) -> Layout:
    """Write the graph under path in the profile's layout and open it; without keep it goes when the application ends."""
    if profile not in PROFILES[:4]:
        raise ValueError(f"{profile} is not a stored layout of edges")
    held = settle(triples)
    layout = _written(held, profile, path, files_for(triples.sparkSession, held.count()))
    release(held)
    if not keep:
        expire(triples.sparkSession, path)
    return layout


def files_for(spark: SparkSession, edges: int) -> int:
    """Files of a layout: by size, but so many that all cores write."""
    return max(spark.sparkContext.defaultParallelism, -(-edges // EDGES_PER_FILE))


def _written(triples: DataFrame, profile: str, path: str, files: int) -> Layout:
    spark = triples.sparkSession
    if profile == "permuted":
        for name, order in (("spo", ("s", "p", "o")), ("pos", ("p", "o", "s")), ("ops", ("o", "p", "s"))):
            triples.repartitionByRange(files, *order).sortWithinPartitions(*order).write.mode("overwrite").parquet(f"{path}/{name}")
        copies = {name: spark.read.parquet(f"{path}/{name}") for name in ("spo", "pos", "ops")}
        return Layout(profile, copies["spo"], copies)
    if profile == "encoded":
        ids = triples.withColumn("s_id", term_id(F.col("s"))).withColumn("o_id", term_id(F.col("o")))
        # A large predicate is dealt over as many tasks as it has files, by subject.
        counts = triples.groupBy("p").agg(F.count("*").alias("n")).select("p", (F.col("n") >= RARE).alias("own"), F.ceil(F.col("n") / EDGES_PER_FILE).alias("shares"))
        placed = ids.join(F.broadcast(counts), "p").withColumn("part", F.when(F.col("own"), F.col("p")).otherwise(F.lit("rare"))).withColumn("share", F.pmod(F.col("s_id"), F.col("shares")))
        placed = placed.select(F.col("s_id").alias("s"), "p", F.col("o_id").alias("o"), *SIDECARS, "part", "share")
        placed.repartition(files, "part", "share").drop("share").sortWithinPartitions("part", "p", "s").write.mode("overwrite").partitionBy("part").parquet(f"{path}/edges")
        terms = triples.select(F.col("s").alias("term")).unionByName(triples.select(F.col("o").alias("term"))).distinct()
        terms.select(term_id(F.col("term")).alias("id"), "term").repartitionByRange(files, "id").sortWithinPartitions("id").write.mode("overwrite").parquet(f"{path}/dictionary")
        edges, dictionary = spark.read.schema(placed.drop("share").schema).parquet(f"{path}/edges"), spark.read.parquet(f"{path}/dictionary")
        clash = dictionary.groupBy("id").count().filter("count > 1").limit(1).count()
        if clash:
            raise ValueError("two terms share an id; choose another seed")
        return Layout(profile, edges, dictionary=dictionary)
    triples.repartitionByRange(files, "p", "s").sortWithinPartitions("p", "s").write.mode("overwrite").parquet(f"{path}/edges")
    edges = spark.read.parquet(f"{path}/edges")
    return Layout(profile, edges, catalogue=catalogue(edges) if profile == "stats" else None)


def open_tables(spark: SparkSession, sf_dir: str, profile: str = "plain") -> Layout:
    """A layout straight over the given tables, nothing written: plain, stats or wide."""
    edges = T.build(spark, sf_dir)
    if profile == "wide":
        return Layout("wide", edges, spark=spark, sf_dir=sf_dir)
    return Layout(profile, edges, catalogue=catalogue(edges) if profile == "stats" else None)


class Lazy(Layout):
    """The plain graph over the tables, of which a pattern reads only the columns and rows that its terms ask for."""

    def __init__(self, spark: SparkSession, sf_dir: str):
        super().__init__("plain", None, spark=spark, sf_dir=sf_dir)

    def bound(self, s: str | None, p: str | None, o: str | None, s_in: set[str] | None = None, o_in: set[str] | None = None, s_any: list[str] | None = None, o_any: list[str] | None = None) -> DataFrame:
        return T.matching(self.spark, self.sf_dir, s, p, o, s_in, o_in, s_any, o_any)

    def domains(self, s: str | None, p: str | None, o: str | None) -> tuple[set[str], set[str]]:
        return T.domains(s, p, o)


class Counted(Lazy):
    """stats over the tables: nothing is written, and of the catalogue a query counts the predicates that it orders by, each
    within the domains that the query leaves to its ends."""

    def __init__(self, spark: SparkSession, sf_dir: str):
        super().__init__(spark, sf_dir)
        self.name, self.known = "stats", {}

    @property
    def counted(self) -> bool:
        return True

    def counts(self, s: str | None, p: str | None, o: str | None, s_in: set[str] | None = None, o_in: set[str] | None = None) -> tuple[int, int, int]:
        # A term stands for its domain: counts are the predicate's, whatever the term. Only a term divides by distinct ends.
        at, to = T.reach(s, p, o, s_in, o_in)
        key = (p, frozenset(at), frozenset(to), s is not None, o is not None)
        if key not in self.known:
            some, schema = T.within(p, at, to), T.in_schema(s, p, at, to)
            self.known[key] = (0, 1, 1)
            if some or schema:
                ends = (F.approx_count_distinct(c) if term is not None else F.lit(1).cast("long") for c, term in (("s", s), ("o", o)))
                each = T.of_facts(self.spark, self.sf_dir, some, schema).groupBy("p").agg(F.count("*").alias("n"), *(e.alias(c) for e, c in zip(ends, "so", strict=True)))
                self.known[key] = tuple(x or 0 for x in each.agg(*(F.sum(c).alias(c) for c in ("n", "s", "o"))).first())
        return self.known[key]


class Asked(Lazy):
    """A graph without edges that keeps which facts a query's patterns may match."""

    def __init__(self, spark: SparkSession, sf_dir: str):
        super().__init__(spark, sf_dir)
        self.facts, self.schema = {}, False

    def bound(self, s: str | None, p: str | None, o: str | None, s_in: set[str] | None = None, o_in: set[str] | None = None, s_any: list[str] | None = None, o_any: list[str] | None = None) -> DataFrame:
        at, to = T.reach(s, p, o, s_in, o_in)
        for table, found in T.within(p, at, to).items():
            self.facts[table] = [f for f in facts(table) if f in found or f in self.facts.get(table, [])]
        self.schema |= T.in_schema(s, p, at, to)
        return T.of_table(tables.read(self.spark, self.sf_dir, "region").limit(0), "region")[0]


class Permuted(Lazy):
    """permuted over the tables: a copy is made when a pattern first asks for it, of the facts that the pattern may match and
    in the order that its terms ask for.

    A copy holds the columns that its terms are made of and not the terms, and each of its files is sorted: subjects first
    (spo, where several facts of a subject lie together) or objects first (pos, ops). Within path, which exists as long as
    the application.
    """

    def __init__(self, spark: SparkSession, sf_dir: str, path: str):
        super().__init__(spark, sf_dir)
        self.name, self.path, self.made = "permuted", path, {}

    def bound(self, s: str | None, p: str | None, o: str | None, s_in: set[str] | None = None, o_in: set[str] | None = None, s_any: list[str] | None = None, o_any: list[str] | None = None) -> DataFrame:
        order = "spo" if s is not None or s_any is not None or (p is None and o is None) else "ops" if o is not None or o_any is not None else "pos"
        return T.matching(self.spark, self.sf_dir, s, p, o, s_in, o_in, s_any, o_any, lambda df, table, some: self.copy(df, table, some, order))

    def copy(self, df: DataFrame, table: str, some: list[Prop], order: str) -> DataFrame:
        # Of one fact, pos and ops are the same order.
        order = "pos" if order == "ops" else order
        name = f"{order}/{table}/{'-'.join(str(facts(table).index(f)) for f in some)}"
        if name not in self.made:
            ends = [list(dict.fromkeys(c for f in some for c in T.columns_for(df, table, f, end))) for end in ("s", "o")]
            keys = list(dict.fromkeys(c for end in (ends if order == "spo" else ends[::-1]) for c in end))
            columns = list(dict.fromkeys(c for f in some for c in T.columns_for(df, table, f)))
            df.select(*columns).sortWithinPartitions(*keys).write.mode("overwrite").parquet(f"{self.path}/{name}")
            expire(self.spark, self.path)
            self.made[name] = self.spark.read.parquet(f"{self.path}/{name}")
        return self.made[name]


def star_table(predicates: list[str]) -> str | None:
    """The table whose own single-valued properties cover all the predicates, if there is just one."""
    names = [n for n in TABLE_MAP if all(sum(f.pred == p and f.subject is None and not f.many for f in TABLE_MAP[n].props) == 1 for p in predicates)]
    others = [n for n in TABLE_MAP if any(f.pred in predicates for f in TABLE_MAP[n].props)]
    return names[0] if len(names) == 1 and set(others) <= set(names) else None


def star_rows(layout: Layout, name: str, predicates: list[str], subject: str | None = None, objects: dict[int, str] | None = None) -> DataFrame:
    """Subject and the objects of the predicates, one scan of a star table: s, o0, o0_num, ... Terms given for the subject
    and for some objects are conditions of the scan."""
    rule, rows = TABLE_MAP[name], tables.read(layout.spark, layout.sf_dir, name)
    found = [next(f for f in rule.props if f.pred == p and f.subject is None) for p in predicates]
    tests = [T.equals(rows, rule.subject, subject)] if subject is not None else []
    tests += [T.equals(rows, found[k].value, term) for k, term in (objects or {}).items()]
    for test in tests:
        rows = rows.filter(F.lit(False) if test is None else test)
    columns = [F.expr(rule.subject).alias("s")]
    for k, f in enumerate(found):
        columns += [F.expr(f.value).alias(f"o{k}"), F.expr(f.num or "cast(null as double)").cast("double").alias(f"o{k}_num"), F.expr(f.lang or "cast(null as string)").cast("string").alias(f"o{k}_lang"), F.lit(f.kind).alias(f"o{k}_kind")]
    return rows.select(*columns).filter(" and ".join(f"o{k} is not null" for k in range(len(predicates))))
