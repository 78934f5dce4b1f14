"""The same algebra over streams: snapshots, spaces and maps that grow with arriving data."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..operators import snapshot, structure
from ..operators.som import SomPathway
from ..operators.space import EM, MinMaxSpace, evaluate, gate, rejected
from ..plans.rules import Rule
from ..sources.tables import fleet_vm
from ..storage import scratch_dir, stored


def stream_events(spark: SparkSession, path: str, files_per_batch: int = 1) -> DataFrame:
    """Events as a stream of files, with a zoned event time.  A pattern stands for the path, as that may be one file."""
    schema = spark.read.parquet(path).schema
    raw = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(f"{path[:-1]}[{path[-1]}]")
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def stream_machine_snapshots(events: DataFrame, watermark: str = "1 hour", width: str = "1 hour", exact_once_ids: bool = False) -> DataFrame:
    """Machine-level windows.  Distinct clients are a sketch here, some windows miss by over 15 %; ``stream_client_rows`` counts them exactly."""
    k = F.get_json_object("props", "$.k").cast("int")
    rows = events.withWatermark("ts", watermark)
    if exact_once_ids:
        rows = rows.dropDuplicatesWithinWatermark(["event_id"])
    keyed = rows.select("ts", fleet_vm().alias("element_id"), "user_id", "value", k.alias("k"))
    agg = keyed.groupBy(F.window("ts", width).alias("w"), "element_id").agg(F.approx_count_distinct("user_id").cast("double").alias("activeConnections"), F.count("*").cast("double").alias("throughput"), F.sum(1 + F.col("k") % 10).cast("double").alias("operations"), F.sum("value").alias("sum_value"), F.avg("k").alias("cpuUsage"))
    return agg.select(F.col("w.start").alias("window_start"), "element_id", "activeConnections", "throughput", "operations", "sum_value", "cpuUsage")


def run_to_table(stream: DataFrame, name: str, mode: str = "update", progress: list | None = None) -> DataFrame:
    """Run what is there to the end, writing each micro-batch; a key's last version counts.  Safe to replay:
    a batch writes to a folder of its own number."""
    spark = stream.sparkSession
    base = f"{scratch_dir(spark)}/elastispark/{name}-{uuid.uuid4().hex}"

    def keep(batch: DataFrame, number: int) -> None:
        batch.withColumn("__batch", F.lit(number)).write.mode("overwrite").parquet(f"{base}/data/batch={number}")

    query: StreamingQuery = stream.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", f"{base}/checkpoint").trigger(availableNow=True).start()
    query.awaitTermination()
    if query.exception():
        raise query.exception()
    if progress is not None:
        progress.append(query)
    return spark.read.parquet(f"{base}/data").drop("batch")


def latest(table: DataFrame, keys: list[str]) -> DataFrame:
    rest = [c for c in table.columns if c not in [*keys, "__batch"]]
    return table.groupBy(*keys).agg(F.max_by(F.struct(*rest), "__batch").alias("v")).select(*keys, "v.*")


def stream_client_rows(events: DataFrame, watermark: str = "1 hour", width: str = "1 hour") -> DataFrame:
    """One row for each client of a machine and window, once the watermark has closed the window.

    Clients are kept apart, so a count of rows is the exact count of distinct clients; the state is bounded by the
    clients of the open windows.  All rows of a window come in one micro-batch.
    """
    k = F.get_json_object("props", "$.k").cast("int")
    keyed = events.withWatermark("ts", watermark).select("ts", fleet_vm().alias("element_id"), "user_id", "value", k.alias("k"))
    sums = [F.count("*").alias("n"), F.sum(1 + F.col("k") % 10).alias("operations"), F.sum("value").alias("value"), F.sum("k").alias("k"), F.count("k").alias("n_k"), F.count("value").alias("n_value")]
    agg = keyed.groupBy(F.window("ts", width).alias("w"), "element_id", "user_id").agg(*sums)
    return agg.select(F.col("w.start").alias("window_start"), *[c for c in agg.columns if c != "w"])


def machines_of(clients: DataFrame) -> DataFrame:
    """The machine level of closed windows, from the rows of ``stream_client_rows``."""
    total = lambda c: F.sum(c).cast("double")
    mean = F.try_divide(total("value"), total("n_value"))
    return clients.groupBy("window_start", "element_id").agg(F.count("user_id").cast("double").alias("activeConnections"), total("n").alias("throughput"), total("operations").alias("operations"), mean.alias("responseTime"), mean.alias("writeLatency"), F.try_divide(total("k"), total("n_k")).alias("cpuUsage"))


def totals_of(clients: DataFrame) -> DataFrame:
    """What ``stream_machine_snapshots`` gives of each window, from the rows of ``stream_client_rows``: clients are exact."""
    total = lambda c: F.sum(c).cast("double")
    return clients.groupBy("window_start", "element_id").agg(F.count("user_id").cast("double").alias("activeConnections"), total("n").alias("throughput"), total("operations").alias("operations"), F.sum("value").alias("sum_value"), F.try_divide(total("k"), total("n_k")).alias("cpuUsage"))


class NumberedTables:
    """Tables of micro-batches in a folder, each under its batch's number: a replayed batch overwrites its own."""

    def __init__(self, spark: SparkSession, base: str):
        self.spark, self.base = spark, base

    def numbers(self) -> list[int]:
        """The numbers that are written to the end, from the folder alone: nothing is lost with the driver."""
        jvm = self.spark._jvm
        path = jvm.org.apache.hadoop.fs.Path(f"{self.base}/batch=*/_SUCCESS")
        found = path.getFileSystem(self.spark._jsc.hadoopConfiguration()).globStatus(path)
        return sorted(int(str(f.getPath().getParent().getName()).partition("=")[2]) for f in found or [])

    def write(self, df: DataFrame, number: int) -> None:
        df.write.mode("overwrite").option("mapreduce.fileoutputcommitter.marksuccessfuljobs", "true").parquet(f"{self.base}/batch={number}")

    def read(self, *numbers: int) -> DataFrame:
        return self.spark.read.option("mergeSchema", "true").parquet(*[f"{self.base}/batch={n}" for n in numbers])


class LiveSpace:
    """A space learnt from micro-batches of closed machine windows: each is composed to all levels, gated, fitted and
    merged with the space stored under the greatest number below its own.

    The machine windows of every batch are kept.  After a change of rules the space goes on: what is learnt stays and
    new metrics join it.  After a change of requirements or of the structure it is computed anew from all kept windows
    at the next batch, or by ``current``.  Which requirements and structure a stored space rests on is stored with it,
    so this also holds if the process ended in between.  Windows that break a requirement are kept with what they break.
    """

    def __init__(self, spark: SparkSession, base: str, elements: DataFrame, rules: list[Rule], reqs: DataFrame, scope: str = "service"):
        self.spark, self.function, self.scope, self.rules = spark, MinMaxSpace(), scope, rules
        self.windows, self.spaces, self.rejected = (NumberedTables(spark, f"{base}/{kind}") for kind in ("windows", "space", "rejected"))
        self.change(elements=elements, reqs=reqs)

    def change(self, rules: list[Rule] | None = None, reqs: DataFrame | None = None, elements: DataFrame | None = None) -> None:
        self.rules = self.rules if rules is None else rules
        self.reqs = reqs if reqs is not None else self.reqs
        self.elements = elements if elements is not None else self.elements
        digest = lambda df: df.select(F.bit_xor(F.xxhash64(*sorted(df.columns))), F.count("*")).first()
        self.version = f"{tuple(digest(self.reqs))}/{tuple(digest(self.elements))}/{self.scope}"

    def learn(self, machines: DataFrame, number: int) -> DataFrame:
        levels = snapshot.compose(machines, self.elements, self.rules)
        long = stored(snapshot.to_long(levels, self.rules), "closed")
        pairs = structure.closure(self.elements) if self.scope == "ancestors" else None
        gated = gate(long, self.reqs, pairs, self.scope)
        self.rejected.write(rejected(gated, evaluate(long, self.reqs)).withColumn("version", F.lit(self.version)), number)
        return self.function.fit(gated)

    def __call__(self, machines: DataFrame, number: int) -> None:
        if machines.isEmpty():
            return
        self.windows.write(machines, number)
        self._store(number)

    def _store(self, number: int) -> None:
        before = [n for n in self.spaces.numbers() if n < number]
        known = self.spaces.read(before[-1]) if before else None
        if known is not None and known.select("version").first() != (self.version,):
            # All kept windows up to this batch, under what is asked for now.
            learnt = self.learn(self.windows.read(*[n for n in self.windows.numbers() if n <= number]), number)
        else:
            learnt = self.learn(self.windows.read(number), number)
            learnt = learnt if known is None else self.function.merge(known.drop("version"), learnt)
        self.spaces.write(learnt.withColumn("version", F.lit(self.version)), number)

    def current(self) -> DataFrame:
        """The space of all batches so far under the requirements and structure that hold now."""
        last = self.spaces.numbers()[-1]
        space = self.spaces.read(last)
        if space.select("version").first() != (self.version,):
            self.spaces.write(self.learn(self.windows.read(*self.windows.numbers()), last).withColumn("version", F.lit(self.version)), last)
            space = self.spaces.read(last)
        return space.drop("version")


    def failing(self) -> DataFrame:
        """The windows so far that break the requirements that hold now, each with what it breaks."""
        self.current()
        return self.rejected.read(*self.rejected.numbers()).where(F.col("version") == self.version).drop("version").dropDuplicates(["window_start"])


def run_space(clients: DataFrame, live: LiveSpace, checkpoint: str) -> StreamingQuery:
    """Run what is there to the end into ``live``; the same checkpoint goes on where the last run ended."""
    query = clients.writeStream.outputMode("append").foreachBatch(lambda batch, number: live(machines_of(batch), number)).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    if query.exception():
        raise query.exception()
    return query


def stream_som(vectors: DataFrame, som: SomPathway | None = None) -> DataFrame:
    """A map for each element as state: element_id, n, cell hits and weights after each micro-batch."""
    som = som or SomPathway()
    state_schema = "weights array<double>, hits array<bigint>, n bigint"

    def learn(key: tuple, parts: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        pdf = pd.concat(list(parts)).sort_values("window_start", kind="stable")
        x = np.array(pdf["vector"].tolist(), float).reshape(len(pdf), -1)
        known, n = None, 0
        if state.exists:
            w, h, n = state.get
            known = (np.array(w, float).reshape(som.rows * som.cols, -1), np.array(h, np.int64))
        weights, hits = som.learn(x, known)
        state.update((weights.ravel().tolist(), hits.tolist(), n + len(pdf)))
        yield pd.DataFrame({"element_id": [key[0]], "n": [n + len(pdf)], "weights": [weights.ravel().tolist()], "hits": [hits.tolist()]})

    return vectors.groupBy("element_id").applyInPandasWithState(learn, "element_id string, n bigint, weights array<double>, hits array<bigint>", state_schema, "update", "NoTimeout")


def sessions(verdicts: DataFrame, gap: str = "90 minutes", watermark: str = "2 hours") -> DataFrame:
    """Runs of compliant windows of each service (element_id) as session windows.  A stream emits a run, in append
    mode, once the watermark has passed its end."""
    ok = verdicts.where("verdict = 'in'").withWatermark("window_start", watermark)
    return ok.groupBy("element_id", F.session_window("window_start", gap).alias("s")).agg(F.count("*").alias("length")).select("element_id", F.col("s.start").alias("run_start"), F.col("s.end").alias("run_end"), "length")


def sliding_bounds(gated: DataFrame, width: str = "6 hours", step: str = "1 hour", watermark: str = "1 day") -> DataFrame:
    """Bounds of compliant snapshots inside a window that slides: how the space moves with time."""
    rows = gated.withWatermark("window_start", watermark)
    value = F.when(F.col("verdict") == "in", F.col("value"))
    agg = rows.groupBy(F.window("window_start", width, step).alias("w"), *EM).agg(F.min(value).alias("lower"), F.max(value).alias("upper"), F.count(value).alias("n_in"))
    return agg.select(F.col("w.start").alias("view_start"), *EM, "lower", "upper", "n_in")


def collectors_in_band(one: DataFrame, other: DataFrame, key: str, band_minutes: int = 10, watermark: str = "1 hour") -> DataFrame:
    """Readings of two collectors (both with ``key``, ts) that lie at most a band apart, ``one`` first.  Watermarks
    and the band bound the state of the join."""
    a = one.withWatermark("ts", watermark).select(*[F.col(c).alias(f"one_{c}") for c in one.columns])
    b = other.withWatermark("ts", watermark).select(*[F.col(c).alias(f"other_{c}") for c in other.columns])
    near = F.expr(f"one_{key} = other_{key} AND other_ts >= one_ts AND other_ts <= one_ts + INTERVAL {band_minutes} MINUTES")
    return a.join(b, near)


__all__ = ["EM", "LiveSpace", "collectors_in_band", "latest", "machines_of", "run_space", "run_to_table", "sessions", "sliding_bounds", "stream_client_rows", "stream_events", "stream_machine_snapshots", "stream_som"]
