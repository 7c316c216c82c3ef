"""Benchmark runs: load layouts at several scales, restart, warm up, run mixes with a cap, record, score."""

from __future__ import annotations

import hashlib
import time
import uuid
from dataclasses import dataclass, field

from pyspark import InheritableThread
from pyspark.sql import DataFrame, SparkSession

from logbench import workload
from logbench.operators import scale, templates
from logbench.plans import layouts, lower
from logbench.session import release, scratch, settle

CAP_S = 180.0
WARM_UP_S, HOT_S = 20 * 60.0, 60 * 60.0
SCALES = (10, 50, 100, 200)
RUN_LOG = "store string, scale int, query int, mix long, phase string, runtime_s double, timed_out boolean, started double"
#: Values that a template should vary over. Pools are twice that, so that the part of the hot run has as many.
LEAST, POOL = templates.LIMIT, 2 * templates.LIMIT


@dataclass
class Store:
    """A layout profile as the system under test, at one scale."""

    profile: str
    scale: int
    layout: layouts.Layout
    load_s: float


@dataclass
class Runs:
    """The run log, and what is known of each store: how long it took to load and the executors' memory."""

    rows: list[tuple] = field(default_factory=list)
    stores: list[tuple] = field(default_factory=list)
    #: (scale, template, values for warm-up, values for the hot run).
    pools: list[tuple] = field(default_factory=list)

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.rows, RUN_LOG)


def dataset(triples: DataFrame, percent: int) -> DataFrame:
    """The graph at a size: seeded walk below 100 percent, copies above."""
    return triples if percent == 100 else scale.sample_seeded(triples, percent)[0] if percent < 100 else scale.replicate(triples, percent / 100)


def load(triples: DataFrame, profile: str, percent: int, sized: DataFrame | None = None, sf_dir: str | None = None) -> Store:
    """Write a profile's layout of a scaled graph (sized, if it is at hand already); loading time counts too.

    wide is the star tables themselves, which only the graph's own size has: other sizes are an error.
    """
    if profile == "wide":
        if percent != 100 or sf_dir is None:
            raise ValueError("star tables have the whole size only and need their folder")
        return Store(profile, percent, workload.Wide(triples.sparkSession, sf_dir), 0.0)
    sized = dataset(triples, percent) if sized is None else sized
    start = time.time()
    path = f"{scratch(triples.sparkSession)}/store-{uuid.uuid4().hex}"
    return Store(profile, percent, layouts.materialize(sized, profile, path, keep=False), time.time() - start)


def restart(spark: SparkSession) -> None:
    """Caches of the session and of file listings go, and what the executors hold for it; shuffle files end with their plans."""
    spark.catalog.clearCache()
    spark._jsparkSession.sessionState().catalog().invalidateAllCachedTables()
    spark.sparkContext._jvm.System.gc()


def run_one(spark: SparkSession, make, cap_s: float = CAP_S, sink: str = "noop") -> tuple[float, bool]:
    """Seconds and whether the cap was met; then the cap is the time, and the query's jobs are cancelled by their tag.

    sink noop produces all rows; first stops after the first one.
    """
    tag, sc = f"run-{uuid.uuid4().hex}", spark.sparkContext
    failure: list[BaseException] = []

    def work() -> None:
        sc.addJobTag(tag)
        try:
            df = make()
            (df.limit(1) if sink == "first" else df).write.format("noop").mode("overwrite").save()
        except BaseException as e:  # noqa: BLE001  a cancelled job raises here; other errors are raised again below
            failure.append(e)
        finally:
            sc.removeJobTag(tag)

    start = time.time()
    thread = InheritableThread(target=work, daemon=True)
    thread.start()
    thread.join(cap_s)
    if thread.is_alive():
        sc.cancelJobsWithTag(tag)
        # Cancelling is asynchronous; the next query starts on a quiet cluster.
        thread.join(30)
        return cap_s, True
    if failure:
        raise failure[0]
    return time.time() - start, False


def pools(layout: layouts.Layout, names: list[str], warm_share: float = 0.25, limit: int = POOL) -> dict[str, dict[str, list[dict[str, str]]]]:
    """Values for warm-up and hot run of each template: all of a pool of limit values, no value in both.

    A phase for which a pool has no value leaves the template out; shortfall() tells how many there are.
    """
    out = {}
    for name in names:
        warm, hot = templates.split_pool(settle(templates.auxiliary(workload.ALL[name].text, layout, limit)), warm_share)
        out[name] = {"warm": templates.draw(warm, limit), "hot": templates.draw(hot, limit)}
    return out


def shortfall(values: dict, least: int = LEAST) -> list[tuple[str, int, int]]:
    """Templates with fewer values in all than they should vary over: name, values for warm-up, values for the hot run."""
    return [(name, len(v["warm"]), len(v["hot"])) for name, v in values.items() if len(v["warm"]) + len(v["hot"]) < least]


def shuffled(names: list[str], mix: int, seed: int = 42) -> list[str]:
    """The order of a mix by hash, another for each."""
    return sorted(names, key=lambda n: hashlib.md5(f"{seed}|{mix}|{n}".encode()).hexdigest())


def phase(spark: SparkSession, store: Store, values: dict, name: str, out: Runs, seconds: float | None = None, mixes: int | None = None, cap_s: float = CAP_S, order: str = "fixed", join_order: str = "stats", sink: str = "noop", first: int = 0) -> None:
    """Mixes one after the other, each one instance of every template, until the time is up or so many are done.

    order: fixed, or hashed for another order in each mix. A value comes again only after all of its pool. first: the first
    mix's number, by which values are taken.
    """
    known = [n for n in values if values[n][name]]
    if not known:
        return
    start, mix = time.time(), first
    while (mixes is None or mix < first + mixes) and (seconds is None or time.time() - start < seconds):
        for wid in known if order == "fixed" else shuffled(known, mix):
            some = values[wid][name]
            text = templates.instantiate(workload.ALL[wid].text, some[mix % len(some)])
            began = time.time()
            took, capped = run_one(spark, lambda text=text, wid=wid: lower.run(text, store.layout, join_order, workload.ALL[wid].numbers), cap_s, sink)
            out.rows.append((store.profile, store.scale, int(wid[1:]), mix, name, took, capped, began))
        mix += 1


def measure(spark: SparkSession, triples: DataFrame, profiles: tuple[str, ...] = ("plain", "permuted", "stats", "encoded"), scales: tuple[int, ...] = SCALES, names: list[str] | None = None, warm_s: float | None = WARM_UP_S, hot_s: float | None = HOT_S, warm_mixes: int | None = None, hot_mixes: int | None = None, cap_s: float = CAP_S, order: str = "fixed", sf_dir: str | None = None, sink: str = "noop") -> Runs:
    """Run log and notes of all profiles at all scales; wide, which needs sf_dir, takes part at the whole size only."""
    out = Runs()
    names = names or list(workload.ALL)
    for percent in scales:
        sized = settle(dataset(triples, percent))
        first, values = None, {}
        for profile in profiles:
            if profile == "wide" and percent != 100:
                continue
            store = load(triples, profile, percent, sized, sf_dir)
            out.stores.append((profile, percent, store.load_s, spark.conf.get("spark.executor.memory", spark.conf.get("spark.driver.memory", "default"))))
            if first is None:
                # Values are the data's, so all stores of a size get the same ones.
                first, values = store, pools(store.layout, names)
                out.pools += [(percent, n, len(v["warm"]), len(v["hot"])) for n, v in values.items()]
            restart(spark)
            phase(spark, store, values, "warm", out, warm_s, warm_mixes, cap_s, order, sink=sink)
            phase(spark, store, values, "hot", out, hot_s, hot_mixes, cap_s, order, sink=sink)
        release(sized)
    return out


def in_turns(spark: SparkSession, stores: list[Store], values: dict, mixes: int, seconds: float | None = None, cap_s: float = CAP_S, out: Runs | None = None) -> Runs:
    """A warm-up mix of each store, then hot mixes store by store in turns, so that what else slows the machine meets all alike.

    Ends after so many turns, or after the first turn that passes seconds.
    """
    out = out or Runs()
    for store in stores:
        restart(spark)
        phase(spark, store, values, "warm", out, mixes=1, cap_s=cap_s)
    start = time.time()
    for mix in range(mixes):
        for store in stores:
            phase(spark, store, values, "hot", out, mixes=1, cap_s=cap_s, first=mix)
        if seconds is not None and time.time() - start > seconds:
            break
    return out


def benchmark(spark: SparkSession, triples: DataFrame, *args, **options) -> DataFrame:
    """Run log (store, scale, query, mix, phase, runtime_s, timed_out, started) of measure()."""
    return measure(spark, triples, *args, **options).frame(spark)
