"""Streaming twins: alerts with state per offer, load windows, and the autoscaler over a live request log."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor

from ..io.store import shared_dir
from ..mart import trends


def read_stream(spark: SparkSession, path: str, schema, files_a_trigger: int = 100) -> DataFrame:
    """A folder (or one file) of parquet as a stream, with a declared schema."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_a_trigger).parquet(path)


def table_stream(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the tables as a stream, whether it is a folder or one file (then its folder is read, and only that name)."""
    path = f"{sf_dir}/{name}.parquet"
    batch = spark.read.parquet(path)
    one_file = batch.inputFiles()[0].rsplit("/", 1)[1] == f"{name}.parquet"
    source = spark.readStream.schema(batch.schema).option("maxFilesPerTrigger", 100)
    return source.option("pathGlobFilter", f"{name}.parquet").parquet(sf_dir) if one_file else source.parquet(path)


def drained(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Runs the stream over all that is there, and gives what it put out, as a table of the shared folder.

    Append and update output is written by micro-batch under the batch's number, so a batch that is repeated after a loss
    replaces itself; complete output is what the last batch says.
    """
    spark = stream.sparkSession
    root = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"

    def put(df: DataFrame, batch: int) -> None:
        df.write.mode("overwrite").parquet(f"{root}/out/{'all' if mode == 'complete' else f'batch={batch}'}")

    with _many_columns(spark):
        query = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{root}/state").foreachBatch(put).trigger(availableNow=True).start()
        query.awaitTermination()
    try:
        return spark.read.schema(stream.schema).parquet(f"{root}/out/all" if mode == "complete" else f"{root}/out/*")
    except Exception as e:
        if "PATH_NOT_FOUND" not in str(e):
            raise
        return spark.createDataFrame([], stream.schema)


@contextmanager
def _many_columns(spark: SparkSession):
    """Processors with several states need the store that has column families. A query reads the setting, a runtime one, as it starts."""
    key = "spark.sql.streaming.stateStore.providerClass"
    old = spark.conf.get(key, None)
    spark.conf.set(key, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        yield
    finally:
        spark.conf.set(key, old) if old else spark.conf.unset(key)


def upsert(spark: SparkSession, path: str, keys: list[str], order: str) -> Callable[[DataFrame, int], None]:
    """A foreachBatch sink that keeps the newest row by key: versions of the table by batch, so a repeated batch does no harm."""

    def put(df: DataFrame, batch: int) -> None:
        rest = [c for c in df.columns if c not in (*keys, order)]
        rows = df
        if batch > 0:
            rows = rows.unionByName(spark.read.parquet(f"{path}/v={batch - 1}"))
        best = rows.groupBy(*keys).agg(F.max(F.struct(order, *rest)).alias("s")).select(*keys, "s.*")
        best.write.mode("overwrite").parquet(f"{path}/v={batch}")

    return put


class LastOffer(StatefulProcessor):
    """Keeps the last price and promotion of a (product, channel), and tells what the next observation changes."""

    def __init__(self, percent: int = 10):
        self.percent = percent

    def init(self, handle) -> None:
        self.last = handle.getValueState("last", "cents long, promo boolean")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timers) -> Iterator[pd.DataFrame]:
        frame = pd.concat(list(rows)).sort_values(["ts", "okey", "line", "cents", "disc", "ship"])
        old = self.last.get() if self.last.exists() else None
        out = []
        for r in frame.itertuples(index=False):
            base = (key[0], key[1], r.ts, r.okey, r.line, r.cents)
            if old is None:
                out.append((*base, "new product"))
            elif abs(r.cents - old[0]) * 100 >= old[0] * self.percent:
                out.append((*base, "price move"))
            if r.promo and not (old is not None and old[1]):
                out.append((*base, "promotion"))
            old = (int(r.cents), bool(r.promo))
        self.last.update(old)
        yield pd.DataFrame(out, columns=["product", "channel", "ts", "okey", "line", "cents", "kind"])

    def close(self) -> None:
        pass


def alerts(offers: DataFrame, percent: int = 10) -> DataFrame:
    """The events of the batch alerts, from a stream of offers in order of time within a key."""
    out = "product long, channel long, ts timestamp, okey long, line int, cents long, kind string"
    return offers.withColumn("ts", F.col("ts").cast("timestamp")).groupBy("product", "channel").transformWithStateInPandas(LastOffer(percent), out, "Append", "None")


def alerts_table(offers: DataFrame, percent: int = 10) -> DataFrame:
    """The same events with state in a table: each micro-batch is set beside the last offer of every (product, channel) so far.

    Built-in functions only, so a batch costs a sort, not a call for each key. Batches write events and state under their own
    number: one that is repeated after a loss replaces itself.
    """
    spark = offers.sparkSession
    root = f"{shared_dir(spark)}/alerts-{uuid.uuid4().hex}"
    schema = offers.schema

    def put(df: DataFrame, batch: int) -> None:
        rows = df.withColumn("seen", F.lit(False))
        if batch > 0:
            rows = rows.unionByName(spark.read.schema(schema).parquet(f"{root}/state/v={batch - 1}").withColumn("seen", F.lit(True)))
        found = trends.alerts(rows, percent, ("seen",)).where("not seen").drop("seen")
        found.write.mode("overwrite").parquet(f"{root}/out/batch={batch}")
        rest = [c for c in df.columns if c not in ("product", "channel", "ts", "okey", "line", "cents", "disc", "ship")]
        order = ["ts", "okey", "line", "cents", "disc", "ship", *rest]
        last = rows.groupBy("product", "channel").agg(F.max(F.struct(*order)).alias("s")).select("product", "channel", "s.*").select(*df.columns)
        last.write.mode("overwrite").parquet(f"{root}/state/v={batch}")

    query = offers.writeStream.option("checkpointLocation", f"{root}/log").foreachBatch(put).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.parquet(f"{root}/out/*")


def load_tumbling(events: DataFrame, minutes: int = 15) -> DataFrame:
    at = F.col("ts").cast("timestamp")
    w = events.select(at.alias("ts")).withWatermark("ts", "1 hour").groupBy(F.window("ts", f"{minutes} minutes")).agg(F.count("*").alias("n"))
    return w.select(F.col("window.start").alias("start"), "n")


def load_sliding(events: DataFrame, minutes: int = 15, step: int = 5) -> DataFrame:
    at = F.col("ts").cast("timestamp")
    w = events.select(at.alias("ts")).withWatermark("ts", "1 hour").groupBy(F.window("ts", f"{minutes} minutes", f"{step} minutes")).agg(F.count("*").alias("n"))
    return w.select(F.col("window.start").alias("start"), "n")


def load_sessions(events: DataFrame, gap: int = 30) -> DataFrame:
    """Sessions of each client; a session ends after so many minutes without a request."""
    e = events.select("user_id", F.col("ts").cast("timestamp").alias("ts")).withWatermark("ts", "1 hour")
    w = e.groupBy("user_id", F.session_window("ts", f"{gap} minutes").alias("w")).agg(F.count("*").alias("n"))
    return w.select("user_id", F.col("w.start").alias("start"), "n")


def request_latency(requests: DataFrame, completions: DataFrame, within: str = "2 hours") -> DataFrame:
    """Stream-stream join of requests and completions of one request_id, bounded in time on both sides."""
    r = requests.withWatermark("at", "1 hour").alias("r")
    c = completions.withWatermark("done_at", "1 hour").alias("c")
    cond = F.expr(f"r.request_id = c.request_id and c.done_at >= r.at and c.done_at <= r.at + interval {within}")
    return r.join(c, cond).select("r.request_id", (F.unix_timestamp("c.done_at") - F.unix_timestamp("r.at")).alias("latency_s"))


class Autoscaler(StatefulProcessor):
    """Buffers a cluster's requests and runs the scheduler over what is due; the state is the requests seen so far.

    The scheduler is deterministic, so the log so far is a prefix of the log later: each batch puts out only new steps, once
    the time they belong to has passed.
    """

    def __init__(self, values: dict, hold: int = 86_400):
        self.values, self.hold = values, hold

    def init(self, handle) -> None:
        self.seen = handle.getListState("seen", "request_id array<bigint>, at array<bigint>, service array<bigint>, kind array<string>")
        self.told = handle.getValueState("told", "step long")

    def _put(self, key, rows: list[tuple], final: bool) -> Iterator[pd.DataFrame]:
        from ..cluster.cluster import Config, Scheduler

        rows.sort(key=lambda r: (r[1], r[0]))
        upto = None if final else rows[-1][1] - self.hold
        since = told = self.told.get()[0] if self.told.exists() else 0
        step = 0
        for log in Scheduler(Config(**self.values)).steps(iter(rows)):
            new = [(key[0], i, *x) for i, x in enumerate(log, step) if i >= since and (upto is None or x[0] <= upto)]
            step, told = step + len(log), told + len(new)
            out = pd.DataFrame(new, columns=["cluster_id", "step", "at", "action", "machine", "request_id", "wait"])
            yield out.astype({"machine": "Int64", "request_id": "Int64", "wait": "Int64"})
        self.told.update((told,))

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timers) -> Iterator[pd.DataFrame]:
        names = ["request_id", "at", "service", "kind"]
        known = [r for part in self.seen.get() for r in zip(*part)] if self.seen.exists() else []
        for part in rows:  # a list of requests is one value of the state: a call for each request costs more than all else
            for i in range(0, len(part), 5_000):
                lists = tuple(part[c].iloc[i : i + 5_000].tolist() for c in names)
                self.seen.appendValue(lists)
                known += zip(*lists)
        yield from self._put(key, known, final=self.hold < 0)

    def close(self) -> None:
        pass


def autoscale(req: DataFrame, values: dict, hold: int = -1) -> DataFrame:
    """The action log of the simulation, from a stream; hold < 0 puts out everything after each batch's rows."""
    out = "cluster_id long, step long, at long, action string, machine long, request_id long, wait long"
    return req.select("cluster_id", "request_id", "at", "service", "kind").groupBy("cluster_id").transformWithStateInPandas(Autoscaler(values, hold), out, "Append", "None")


def late_rows(events: DataFrame, seen_max: DataFrame, delay_s: int = 3600) -> DataFrame:
    """Rows that a watermark of such a delay would drop, given each batch's (batch, max_ts) so far: for a dead-letter table."""
    return events.join(seen_max, "batch").where(F.unix_timestamp("ts") < F.unix_timestamp("max_ts") - delay_s)
