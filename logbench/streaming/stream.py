"""The log as a stream: windows, duplicates, queries that become frequent, sessions, classification, graph updates."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from logbench.functions import distance as D
from logbench.operators import querylog, simjoin
from logbench.session import expire, release, scratch, settle, ship

LOG_SCHEMA = "log_id bigint, ts timestamp, client bigint, query string"


def read_log(spark: SparkSession, path: str, files_per_trigger: int | None = None) -> DataFrame:
    """Streamed log entries from Parquet files; ts must be a timestamp with zone, as watermarks refuse others."""
    reader = spark.readStream.schema(LOG_SCHEMA)
    if files_per_trigger:
        reader = reader.option("maxFilesPerTrigger", files_per_trigger)
    return reader.parquet(path)


def land_log(spark: SparkSession, sf_dir: str, files: int = 4, late: str | None = None) -> str:
    """The synthetic log as files that a stream can read, in the order of time; returns their folder.

    late: entries that meet this condition come in a file after all others.
    """
    path = f"{scratch(spark)}/log-{uuid.uuid4().hex}"
    log = querylog.synth_log(spark, sf_dir).withColumn("ts", F.col("ts").cast("timestamp")).select("log_id", "ts", "client", "query")
    if late is None:
        log.repartitionByRange(files, "ts").write.parquet(path)
    else:
        # A stream takes files by the time they were written, so each span of time is a write of its own.
        some = settle(log.withColumn("late", F.expr(late)))
        first, last = some.filter("not late").agg(F.min("ts"), F.max("ts")).first()
        for k in range(files):
            begin, end = (F.lit(first + (last - first) * x / files) for x in (k, k + 1))
            span = (F.col("ts") >= begin if k else F.lit(True)) & (F.col("ts") < end if k + 1 < files else F.lit(True))
            some.filter(~F.col("late") & span).drop("late").coalesce(1).write.mode("append").parquet(path)
        some.filter("late").drop("late").coalesce(1).write.mode("append").parquet(path)
        release(some)
    expire(spark, path)
    return path


def finished(df: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over all that is there now and read what it has written (complete mode keeps the last state)."""
    spark = df.sparkSession
    out, check = f"{scratch(spark)}/stream-{uuid.uuid4().hex}", f"{scratch(spark)}/state-{uuid.uuid4().hex}"
    if mode == "append":
        writer = df.writeStream.outputMode("append").format("parquet").option("path", out)
    else:
        # Each batch holds the whole result (complete) or what changed (update); a batch's folder is written once.
        writer = df.writeStream.outputMode(mode).foreachBatch(lambda batch, n: batch.write.mode("overwrite").parquet(f"{out}/batch={n}"))
    query = writer.option("checkpointLocation", check).trigger(availableNow=True).start()
    query.awaitTermination()
    for path in (out, check):
        expire(spark, path)
    rows = spark.read.schema(df.schema if mode == "append" else df.schema.add("batch", "long")).parquet(out)
    if mode == "append":
        return rows
    last = rows.agg(F.max("batch")).first()[0]
    return rows.filter(F.col("batch") == last).drop("batch") if mode == "complete" else rows


def frequency(log: DataFrame, window: str = "1 day", slide: str | None = None, gap: str | None = None, watermark: str = "1 day", by: str = "shape") -> DataFrame:
    """start, end, key and entries of tumbling, sliding (slide) or session (gap) windows."""
    frame = F.session_window("ts", gap) if gap else F.window("ts", window, slide) if slide else F.window("ts", window)
    counted = log.withWatermark("ts", watermark).groupBy(frame.alias("w"), by).agg(F.count("*").alias("n"))
    return counted.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), by, "n")


def dedupe(log: DataFrame, within: str = "1 hour") -> DataFrame:
    """First record of each log_id; records of an id that come apart by less than the watermark count as one."""
    return log.withWatermark("ts", within).dropDuplicatesWithinWatermark(["log_id"])


def promote(canonical: DataFrame, min_freq: int = querylog.MIN_FREQ, keep: str = "30 days", watermark: str = "1 day") -> DataFrame:
    """canon and freq once when a query has been met min_freq times; a query's count is dropped once event time is keep
    past its last entry."""
    ship(canonical.sparkSession)
    millis = int(pd.Timedelta(keep).total_seconds() * 1000)

    def count(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        before = state.get[0] if state.exists else 0
        now, last = before, state.getCurrentWatermarkMs()
        for p in parts:
            now += len(p)
            last = max(last, int(p["ts"].max().timestamp() * 1000))
        state.update((now,))
        state.setTimeoutTimestamp(last + millis)
        if before < min_freq <= now:
            yield pd.DataFrame({"canon": [key[0]], "freq": [min_freq]})

    return canonical.withWatermark("ts", watermark).groupBy("canon").applyInPandasWithState(count, "canon string, freq long", "n long", "append", GroupStateTimeout.EventTimeTimeout)


def classify(stripped: DataFrame, prototypes: DataFrame, theta: tuple[int, int] = D.THETA) -> DataFrame:
    """log_id and pid of each prototype (pid, txt, len) within the threshold of an entry's stripped text.

    Prototypes are a chosen few, some dozens; the stream is joined with all of them at once.
    """
    num, den = theta
    known = F.broadcast(prototypes.select("pid", F.col("txt").alias("ptxt"), F.col("len").alias("plen")))
    limit = D.tau(F.col("len"), F.col("plen"), theta)
    near = F.levenshtein("txt", "ptxt")
    return stripped.join(known, (F.abs(F.col("len") - F.col("plen")) <= limit) & (near <= limit)).select("log_id", "pid")


def classify_all(stripped: DataFrame, points: DataFrame, theta: tuple[int, int] = D.THETA) -> DataFrame:
    """log_id and pid of each of any number of points (qid, txt, len) within the threshold of an entry's stripped text.

    Runs the stream over all that is there now. Entries (log_id, txt, len), or raw ones (log_id, query), whose distinct texts are
    brought to canonical form and stripped batch by batch. A batch's distinct texts meet the points block by block.
    """
    spark = stripped.sparkSession
    out, check = f"{scratch(spark)}/tags-{uuid.uuid4().hex}", f"{scratch(spark)}/state-{uuid.uuid4().hex}"
    spark.createDataFrame([], "log_id long, pid long").write.parquet(f"{out}/batch=-1")
    key = "txt" if "txt" in stripped.columns else "query"

    def dealt(df: DataFrame) -> DataFrame:
        """Few bytes, but dear to rewrite."""
        return df.distinct().repartition(spark.sparkContext.defaultParallelism * 2)

    def tag(batch: DataFrame, n: int) -> None:
        held = settle(batch.select("log_id", key))
        made = [held]
        if key == "query":
            forms = settle(querylog.canonicalize(dealt(held.select("query"))))
            texts = settle(querylog.strip(dealt(forms.select("canon"))).select("canon", "txt"))
            made += [forms, texts]
            entries = held.join(forms, "query").join(texts, "canon").select("log_id", "txt")
        else:
            texts, entries = held, held
        met = settle(simjoin.join_between(texts.select("txt").distinct(), points, theta))
        entries.join(met, "txt").select("log_id", F.col("qid").alias("pid")).write.mode("overwrite").parquet(f"{out}/batch={n}")
        for df in (*made, met):
            release(df)

    stripped.writeStream.foreachBatch(tag).option("checkpointLocation", check).trigger(availableNow=True).start().awaitTermination()
    for path in (out, check):
        expire(spark, path)
    return spark.read.schema("log_id long, pid long").parquet(out).select("log_id", "pid")


def follow_ups(log: DataFrame, gap: str = "10 minutes", watermark: str = "1 hour") -> DataFrame:
    """Pairs of entries of one client of which the second comes within gap of the first: first, second, client."""
    a = log.select(F.col("log_id").alias("first"), F.col("ts").alias("ts_a"), "client").withWatermark("ts_a", watermark)
    b = log.select(F.col("log_id").alias("second"), F.col("ts").alias("ts_b"), F.col("client").alias("client_b")).withWatermark("ts_b", watermark)
    return a.join(b, F.expr(f"client = client_b and ts_b > ts_a and ts_b <= ts_a + interval {gap}")).select("first", "second", "client")


def split_late(log: DataFrame, delay: str = "1 day") -> DataFrame:
    """Run a stream over all that is there now; its rows and whether each was late: older by more than delay than the newest
    of the batches before its own.

    Nothing is lost: late rows can be counted, or added to what was told before. Each batch leaves its newest time beside
    its rows, so that a stream that starts again knows what it had seen.
    """
    spark = log.sparkSession
    out, check = f"{scratch(spark)}/late-{uuid.uuid4().hex}", f"{scratch(spark)}/state-{uuid.uuid4().hex}"
    schema = log.schema.add("late", "boolean")

    def mark(batch: DataFrame, n: int) -> None:
        held = settle(batch)
        held.agg(F.max("ts").alias("newest")).write.mode("overwrite").parquet(f"{out}/marks/batch={n}")
        before = spark.read.schema("newest timestamp, batch long").parquet(f"{out}/marks").filter(F.col("batch") < n).agg(F.max("newest").alias("newest"))
        late = F.coalesce(F.col("ts") < F.col("newest") - F.expr(f"interval {delay}"), F.lit(False))
        held.crossJoin(F.broadcast(before)).withColumn("late", late).drop("newest").write.mode("overwrite").parquet(f"{out}/rows/batch={n}")
        release(held)

    log.writeStream.foreachBatch(mark).option("checkpointLocation", check).trigger(availableNow=True).start().awaitTermination()
    for path in (out, check):
        expire(spark, path)
    return spark.read.schema(schema.add("batch", "long")).parquet(f"{out}/rows").drop("batch")


KEYS = ("s", "p", "o", "o_kind")


def last_updates(updates: DataFrame) -> DataFrame:
    """Of each edge's updates (ts, op add or del, s, p, o, ...) the last by time; of equal times a deletion.

    Updates go by subjects, so that what comes together stays together and packs well on its way, and only with the columns that
    are asked for.
    """
    last = F.row_number().over(Window.partitionBy(*KEYS).orderBy(F.col("ts").desc(), F.col("op").desc()))
    return updates.repartition("s").withColumn("_r", last).filter("_r = 1").drop("_r")


def apply_updates(triples: DataFrame, updates: DataFrame) -> DataFrame:
    """The graph after updates: each edge's last operation counts."""
    last = last_updates(updates)
    left = triples.join(last.select(*KEYS), list(KEYS), "left_anti")
    return left.unionByName(last.filter("op = 'add'").select(*triples.columns))


#: Batches after which what they have written is brought together.
COMPACT = 16


def _parts(spark: SparkSession, path: str) -> list[str]:
    """Folders under path that hold the updates so far: the newest that brings batches together, and the batches after it."""
    at = spark._jvm.org.apache.hadoop.fs.Path(f"{path}/*/_SUCCESS")
    found = at.getFileSystem(spark._jsc.hadoopConfiguration()).globStatus(at) or []
    names = [f.getPath().getParent().getName().split("=") for f in found]
    done = max((int(n) for kind, n in names if kind == "until"), default=None)
    return ([f"{path}/until={done}"] if done is not None else []) + sorted(f"{path}/{kind}={n}" for kind, n in names if kind == "batch" and (done is None or int(n) > done))


def updated_graph(spark: SparkSession, triples: DataFrame, path: str) -> DataFrame:
    """The graph after the updates that a stream has left under path so far, also after a restart."""
    parts = _parts(spark, path)
    return apply_updates(triples, spark.read.parquet(*parts)) if parts else triples


def stream_updates(updates: DataFrame, triples: DataFrame, path: str, compact: int = COMPACT) -> Callable[[], DataFrame]:
    """Start a stream of updates to a graph, all that is there now; returns how to read the graph after them.

    The graph itself stays as it is: a batch writes each edge's last update, and every compact batches these are brought
    together. What is read is the graph with the last update of each edge, whatever batches they came in. A batch that
    runs again writes its folder again.
    """
    spark = updates.sparkSession

    def merge(batch: DataFrame, n: int) -> None:
        last_updates(batch).write.mode("overwrite").option("compression", "zstd").parquet(f"{path}/batch={n}")
        if n % compact == compact - 1:
            last_updates(spark.read.parquet(*_parts(spark, path))).write.mode("overwrite").option("compression", "zstd").parquet(f"{path}/until={n}")

    query = updates.writeStream.foreachBatch(merge).option("checkpointLocation", f"{path}-checkpoint").trigger(availableNow=True).start()

    def read() -> DataFrame:
        query.awaitTermination()
        return updated_graph(spark, triples, path)

    return read


def in_memory(df: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Run a stream over all that is there now into a table in the driver's memory: for results known to be small."""
    df.writeStream.outputMode(mode).format("memory").queryName(name).trigger(availableNow=True).start().awaitTermination()
    return df.sparkSession.table(name)


def sessions_batch(log: DataFrame, gap_seconds: int, by: str) -> DataFrame:
    """What session windows give, by windows over sorted rows: for checking the stream."""
    w = Window.partitionBy(by).orderBy("ts")
    t = F.unix_micros("ts")
    begins = (t - F.lag(t).over(w) >= gap_seconds * 1_000_000) | F.lag(t).over(w).isNull()
    marked = log.withColumn("k", F.sum(begins.cast("int")).over(w))
    return marked.groupBy(by, "k").agg(F.min("ts").alias("start"), F.count("*").alias("n")).drop("k")
