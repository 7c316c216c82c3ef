"""Functions for SQL texts: registered once on a session, after which spark.sql can call them."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from logbench import measures
from logbench.operators import querylog
from logbench.plans import sparql
from logbench.session import ship


FEATURES = ("gp", "uon", "opt", "dst", "flt", "lng", "reg", "str")


def parsed_features(texts: pd.Series) -> pd.DataFrame:
    """Exact feature counts from parse trees; all null for what doesn't parse."""
    rows = []
    for t in texts:
        try:
            rows.append(sparql.features(t))
        except (sparql.QueryError, TypeError, IndexError):
            rows.append(dict.fromkeys(FEATURES))
    return pd.DataFrame(rows, columns=list(FEATURES), dtype="Int32")


def geometric_mean(values: pd.Series) -> float:
    """Geometric mean of a group; exp(avg(log(x))) is the native way."""
    v = values.dropna()
    return float(np.exp(np.log(v).mean())) if len(v) else float("nan")


def mixes_per_hour(seconds: pd.Series) -> float:
    """Query mixes per hour of a group of runtimes; measures.qmph is the native way."""
    r = seconds.fillna(measures.CAP).clip(upper=measures.CAP)
    return float(len(r) / measures.MIX * 3600 / r.sum()) if r.sum() else float("nan")


class Patterns:
    """One row per triple pattern of a query text."""

    def eval(self, text: str) -> Iterator[tuple]:
        if text is not None:
            for k, t in enumerate(sparql.patterns(sparql.parse(text))):
                yield k, *(("?" if x.kind == "var" else "") + x.value for x in (t.s, t.p, t.o))


class Ngrams:
    """One row per substring of length q."""

    def eval(self, text: str, q: int) -> Iterator[tuple]:
        for k in range(max(0, len(text or "") - q + 1)):
            yield k, text[k : k + q]


def register(spark: SparkSession) -> None:
    """gb_features, gb_geomean, gb_qmph as functions, gb_patterns and gb_ngrams as table functions; gb_canon and gb_strip are
    expressions of the engine, so that SQL texts stay in it."""
    ship(spark)
    features = f"{', '.join(f'{n} int' for n in FEATURES)}"
    parsed_features.__annotations__ = {"texts": pd.Series, "return": pd.DataFrame}
    geometric_mean.__annotations__ = {"values": pd.Series, "return": float}
    spark.udf.register("gb_features", F.pandas_udf(parsed_features, features))
    spark.udf.register("gb_geomean", F.pandas_udf(geometric_mean, "double"))
    mixes_per_hour.__annotations__ = {"seconds": pd.Series, "return": float}
    spark.udf.register("gb_qmph", F.pandas_udf(mixes_per_hour, "double"))
    for name, sql in (("gb_canon", querylog.sql_canonical), ("gb_strip", querylog.sql_stripped)):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}(q STRING) RETURNS STRING RETURN {sql('q')}")
    spark.udtf.register("gb_patterns", F.udtf(Patterns, returnType="pos int, s string, p string, o string"))
    spark.udtf.register("gb_ngrams", F.udtf(Ngrams, returnType="pos int, gram string"))


def views(spark: SparkSession, **frames: DataFrame) -> None:
    """Temporary views: triples, query_log, canon, pairs, clusters, runs, or whatever is given."""
    for name, df in frames.items():
        df.createOrReplaceTempView(name)


def as_of(left: DataFrame, right: DataFrame, by: str, at: str, value: str) -> DataFrame:
    """left with the value of the latest right row of the same key that is not later: one sort of both together."""
    from pyspark.sql import Window

    a = left.withColumn("_v", F.lit(None).cast(right.schema[value].dataType)).withColumn("_left", F.lit(1))
    b = right.select(*(F.col(c) if c in (by, at) else F.lit(None).cast(left.schema[c].dataType).alias(c) for c in left.columns), F.col(value).alias("_v"), F.lit(0).alias("_left"))
    w = Window.partitionBy(by).orderBy(at, "_left").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return a.unionByName(b).withColumn("as_of", F.last("_v", ignorenulls=True).over(w)).filter("_left = 1").drop("_v", "_left")
