"""Shared pieces of the training-data operators: scratch tables, tolerant column access, Arrow row maps."""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from logbench.session import scratch as scratch_dir
from logbench.session import settle as materialize
from logbench.session import ship

__all__ = ["arrow_type", "fresh", "kept", "map_rows", "materialize", "parse_schema", "scratch_dir", "WORD", "ship", "table", "text_column", "text_or_empty"]

#: Rows turned into Python objects at a time; texts of one slice are all that a worker holds beside the Arrow batch.
SLICE = 128
#: A word: what stands between ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def text_or_empty(column: str = "text") -> Column:
    return F.coalesce(F.col(column).cast("string"), F.lit(""))


def fresh(df: DataFrame, name: str) -> str:
    """A column name that df has not, in either case of letters."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name = f"_{name}"
    return name


def arrow_type(kind: T.DataType) -> pa.DataType:
    plain = {
        T.LongType: pa.int64(), T.IntegerType: pa.int32(), T.StringType: pa.string(), T.BinaryType: pa.binary(),
        T.DoubleType: pa.float64(), T.FloatType: pa.float32(), T.BooleanType: pa.bool_(),
    }
    if isinstance(kind, T.ArrayType):
        return pa.list_(arrow_type(kind.elementType))
    if isinstance(kind, T.StructType):
        return pa.struct([(f.name, arrow_type(f.dataType)) for f in kind.fields])
    return plain[type(kind)]


def parse_schema(ddl: str) -> T.StructType:
    return T.StructType.fromDDL(ddl)


#: What tasks of one operator leave to each other in a worker process, and which of it the task that starts has asked for.
_KEPT: dict[str, object] = {}
_ASKED: set[str] = set()


def kept(name: str, make: Callable[[], object]):
    """The worker process's own object of this name; make() gives it if it isn't there."""
    _ASKED.add(name)
    if name not in _KEPT:
        _KEPT[name] = make()
    return _KEPT[name]


def started(make: Callable[[], Callable]) -> Callable:
    """make() for a task; what other operators have left in this process goes, as its memory is needed now."""
    _ASKED.clear()
    work = make()
    for name in [n for n in _KEPT if n not in _ASKED]:
        del _KEPT[name]
    return work


def map_rows(df: DataFrame, make: Callable[[], Callable[[list[tuple]], Iterable[tuple]]], ddl: str) -> DataFrame:
    """Map slices of rows (tuples in df's column order) to output tuples of the schema ddl.

    make() runs once for each task and returns the function for slices, so that it can keep caches; if that has a
    finish(), this gives the task's last rows.
    """
    ship(df.sparkSession)
    schema = parse_schema(ddl)
    fields = [(f.name, arrow_type(f.dataType)) for f in schema.fields]

    def packed(out: Iterable[tuple]) -> Iterator[pa.RecordBatch]:
        out = list(out)
        if out:
            cols = list(zip(*out, strict=True))
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, (_, t) in zip(cols, fields, strict=True)], names=[n for n, _ in fields])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        work = started(make)
        for batch in batches:
            for at in range(0, batch.num_rows, SLICE):
                part = batch.slice(at, SLICE)
                yield from packed(work(list(zip(*(c.to_pylist() for c in part.columns), strict=True))))
        if hasattr(work, "finish"):
            yield from packed(work.finish())

    return df.mapInArrow(run, schema)


def text_column(spark: SparkSession, make: Callable[[], Callable[[str], object]], kind: str, text: str = "text") -> Column:
    """Column of make()(text) for each row, null texts counting as empty; no other column leaves the JVM."""
    ship(spark)

    def run(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        work = started(make)
        for texts in batches:
            yield pd.Series([work(t) for t in texts])

    run.__annotations__ = {"batches": Iterator[pd.Series], "return": Iterator[pd.Series]}
    return F.pandas_udf(run, kind)(text_or_empty(text))
