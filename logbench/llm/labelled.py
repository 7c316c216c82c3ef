"""Bounded labelled samples for the classifiers, fits that run in one task, and the split that holds labels out."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import reduce

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from logbench.llm.common import arrow_type, parse_schema, ship, started, text_or_empty

#: A row is held out if this remainder of its id's checksum is 0.
FOLDS = 5
SEED = 7
#: Characters of each class that a model is fitted on at most; a document of more than the LONGEST part is not drawn.
BUDGET, LONGEST = 8_000_000, 64
#: An empty text counts as many characters in the budget, so that copies of it end too.
LEAST = 256


def held_out(key: str = "doc_id") -> Column:
    """Whether labels of the row are kept from fitting; a row without an id has none, so it is not."""
    return F.coalesce(F.crc32(F.col(key).cast("string").cast("binary")) % FOLDS == 0, F.lit(False))


def sample(docs: DataFrame, labels: DataFrame, column: str, per_class: int, seed: int = SEED, text: str = "text", key: str = "doc_id") -> DataFrame:
    """label and text of at most per_class rows of each class that are not held out, by order of a seeded hash.

    Rows with a null label or id don't count; of several labels for an id the largest counts.
    """
    known = labels.filter(F.col(column).isNotNull() & F.col(key).isNotNull() & ~held_out(key)).groupBy(F.col(key).cast("long").alias("k")).agg(F.max(column).cast("int").alias("label"))
    parts = [known.filter(F.col("label") == c).orderBy(F.xxhash64("k", F.lit(seed)), "k").limit(per_class) for c in (0, 1)]
    # At most 2 * per_class rows.
    chosen = F.broadcast(reduce(DataFrame.unionByName, parts))
    return docs.select(F.col(key).cast("long").alias("k"), text_or_empty(text).alias("text")).join(chosen, "k").select("k", "label", "text")


def within_budget(rows: DataFrame, budget: int = BUDGET, seed: int = SEED) -> DataFrame:
    """rows (k, label, chars, ...) in the sample's order up to budget characters of each class."""
    size = F.greatest("chars", F.lit(LEAST))
    so_far = Window.partitionBy("label").orderBy(F.xxhash64("k", F.lit(seed)), "k", "chars").rowsBetween(Window.unboundedPreceding, 0)
    short = rows.filter(F.col("chars") <= budget // LONGEST).withColumn("so_far", F.sum(size).over(so_far))
    return short.filter(F.col("so_far") <= budget).drop("so_far")


def fitted(rows: DataFrame, order: list[str], fit: Callable[[pa.Table], tuple], ddl: str) -> tuple:
    """fit() of all rows, which a bound keeps few, in one task of an executor; the driver gets the model alone."""
    ship(rows.sparkSession)
    out, inner = parse_schema(ddl), pa.schema([(f.name, arrow_type(f.dataType)) for f in rows.schema.fields])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        started(lambda: None)
        given = list(batches)
        model = fit(pa.Table.from_batches(given) if given else inner.empty_table())
        yield pa.RecordBatch.from_arrays([pa.array([v], arrow_type(f.dataType)) for v, f in zip(model, out.fields, strict=True)], names=out.names)

    found = rows.repartition(1).sortWithinPartitions(*order).mapInArrow(run, out).first()
    return tuple(found) if found else fit(inner.empty_table())
