"""Extraction jobs: tuples, their mapping to wrappers, plans, adaptive workers, and the console over a job log."""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

DEFAULT_WORKERS, CYCLE = 12, 86_400
STATUSES = ("start", "resume", "pause", "reset_and_retry", "stop")


@dataclass(frozen=True)
class Plan:
    cycle: int = CYCLE
    expected: int = 0
    estimate: int = 60
    workers_lo: int = 1
    workers_hi: int = 56
    retries: int = 3
    alert_percent: int = 10


@dataclass(frozen=True)
class Scenario:
    """Wrappers, flow steps (DataFrame to DataFrame), the job's tuples and the plan."""

    wrappers: tuple[str, ...]
    tuples: DataFrame
    flow: tuple = ()
    plan: Plan = field(default_factory=Plan)


def make_tuples(*criteria: DataFrame) -> DataFrame:
    """Every combination of the criteria's rows; criteria are an operator's short lists."""
    return reduce(lambda a, b: a.crossJoin(F.broadcast(b)), criteria)


def price_bands(parts: DataFrame, width: int) -> DataFrame:
    """(lo, hi) in whole units of all bands that prices fall into."""
    lo = (F.floor(F.col("p_retailprice") / width) * width).cast("long")
    return parts.select(lo.alias("lo")).distinct().select("lo", (F.col("lo") + width).alias("hi"))


def merge_params(df: DataFrame, names: list[str], to: str, sep: str = "-") -> DataFrame:
    return df.withColumn(to, F.concat_ws(sep, *[F.col(n).cast("string") for n in names]))


def split_param(df: DataFrame, name: str, to: list[str], sep: str = "-") -> DataFrame:
    parts = F.split(name, sep)
    return df.withColumns({t: parts[i] for i, t in enumerate(to)})


def transform_param(df: DataFrame, name: str, expr: str) -> DataFrame:
    return df.withColumn(name, F.expr(expr))


def route(tuples: DataFrame, wrappers: DataFrame, rule: Column | None = None) -> DataFrame:
    """Tuples with the wrappers that get them: all, or those for which the rule holds. A scenario has few wrappers."""
    w = F.broadcast(wrappers)
    return tuples.crossJoin(w) if rule is None else tuples.join(w, rule)


def default_flow(results: DataFrame) -> DataFrame:
    return results.select("*")


def flow(results: DataFrame, steps) -> DataFrame:
    return reduce(lambda df, step: step(df), steps, results)


def map_to_model(df: DataFrame, rules: dict[str, str]) -> DataFrame:
    """Output column to expression, compiled to one projection."""
    return df.select(*[F.expr(e).alias(n) for n, e in rules.items()])


def merge_streams(parts: list[DataFrame], keep: Column | None = None) -> DataFrame:
    """Streams of several sources as one; columns that a source lacks are null."""
    both = reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), parts)
    return both if keep is None else both.where(keep)


def job_log(events: DataFrame, jobs: int = 8) -> DataFrame:
    """job_id, tuple_id, ts, status, centi (hundredths of a second): an event log read as a job log."""
    status = F.when(F.col("event_type").isin("purchase", "signup"), "done").when(F.col("event_type") == "error", "failed").otherwise("open")
    return events.select((F.col("user_id") % jobs).alias("job_id"), F.col("event_id").alias("tuple_id"), "ts", status.alias("status"), F.round(F.col("value") * 100).cast("long").alias("centi"))


def console(log: DataFrame, workers: int = DEFAULT_WORKERS, estimate: int = 60) -> DataFrame:
    """By job: open, done and failed tuples, hundredths of a second done, mean per tuple (the plan's estimate until one is done), seconds to go."""
    by = log.groupBy("job_id").agg(
        F.count_if(F.col("status") == "open").alias("n_open"), F.count_if(F.col("status") == "done").alias("n_done"), F.count_if(F.col("status") == "failed").alias("n_failed"),
        F.coalesce(F.sum(F.when(F.col("status") == "done", F.col("centi"))), F.lit(0)).alias("done_centi"),
    )
    by = by.withColumn("avg_centi", F.when(F.col("n_done") > 0, F.expr("done_centi div n_done")).otherwise(estimate * 100).cast("long"))
    return by.withColumn("workers", F.lit(workers).cast("long")).withColumn("eta", eta("n_open", "avg_centi", "workers"))


def eta(n_open: str, avg_centi: str, workers: str) -> Column:
    """Whole seconds, rounded up; null without workers."""
    return F.when(F.col(workers) > 0, F.expr(f"({n_open} * {avg_centi} + 100 * {workers} - 1) div (100 * {workers})"))


def console_totals(jobs: DataFrame) -> DataFrame:
    return jobs.agg(F.sum("n_open").alias("open_total"), F.sum("n_failed").alias("failed_total"), F.sum("workers").alias("worker_total"))


def tuples_last_hour(log: DataFrame) -> DataFrame:
    """Tuples done within the hour before the log's last entry."""
    end = log.agg(F.max("ts").alias("end"))
    return log.crossJoin(end).where((F.col("status") == "done") & (F.col("ts") > F.col("end") - F.expr("interval 1 hour"))).agg(F.count("*").alias("n"))


def adapt_workers(state: DataFrame, capacity: int, lo: int = 1, hi: int = 56, adapt: bool = True, default: int = DEFAULT_WORKERS) -> DataFrame:
    """job_id, need, granted, from (job_id, n_open, avg_centi, remaining seconds, priority, deadline, active).

    need is what finishes in time; capacity goes by priority, deadline and job_id, and the last gets what is left. Jobs are tens of rows.
    """
    need = F.expr("(n_open * avg_centi + 100 * greatest(1, remaining) - 1) div (100 * greatest(1, remaining))")
    wanted = F.least(F.lit(hi), F.greatest(F.lit(lo), need)) if adapt else F.lit(default)
    s = state.withColumn("need", F.when(F.col("active") & (F.col("n_open") > 0), wanted).otherwise(0).cast("long"))
    w = Window.orderBy(F.desc("priority"), "deadline", "job_id").rowsBetween(Window.unboundedPreceding, -1)
    s = s.withColumn("before", F.coalesce(F.sum("need").over(w), F.lit(0)))
    return s.select("job_id", "need", F.greatest(F.lit(0), F.least(F.col("need"), F.lit(capacity) - F.col("before"))).cast("long").alias("granted"))


def apply_commands(state: DataFrame, commands: DataFrame) -> DataFrame:
    """Each job's status after its last command (job_id, at, command); reset also forgets failures."""
    last = commands.where(F.col("command").isin(*STATUSES)).groupBy("job_id").agg(F.max(F.struct("at", "command"))["command"].alias("command"))
    out = state.join(last, "job_id", "left")
    status = F.when(F.col("command").isin("start", "resume", "reset_and_retry"), "running").when(F.col("command") == "pause", "paused").when(F.col("command") == "stop", "stopped").otherwise(F.col("status"))
    reset = F.col("command") == "reset_and_retry"
    out = out.withColumn("status", status)
    open_ = F.when(reset, F.col("n_open") + F.col("n_failed")).otherwise(F.col("n_open"))
    return out.withColumns({"n_open": open_, "n_failed": F.when(reset, 0).otherwise(F.col("n_failed"))}).drop("command")


def retry_split(failures: DataFrame, retries: int = 3) -> tuple[DataFrame, DataFrame]:
    """(requeued, alerts) from (job_id, tuple_id, n_failed so far)."""
    return failures.where(F.col("n_failed") <= retries), failures.where(F.col("n_failed") > retries)


def expected_gap(plan: DataFrame, log: DataFrame) -> DataFrame:
    """By job, tuples expected, got and missing; (job_id, expected) with the job log. The sources' coverage."""
    got = log.where("status = 'done'").groupBy("job_id").agg(F.countDistinct("tuple_id").alias("n_got"))
    out = plan.join(got, "job_id", "left").withColumn("n_got", F.coalesce("n_got", F.lit(0)))
    return out.withColumn("n_missing", F.greatest(F.lit(0), F.col("expected") - F.col("n_got")))


def merge_plan(regular: DataFrame, adhoc: DataFrame) -> DataFrame:
    """One plan of both kinds (job_id, at, priority), in order of time, then priority."""
    both = regular.withColumn("kind", F.lit("regular")).unionByName(adhoc.withColumn("kind", F.lit("on demand")))
    return both.orderBy("at", F.desc("priority"), "job_id")


def throughput(log: DataFrame, grain: str = "day") -> DataFrame:
    return log.groupBy(F.date_trunc(grain, "ts").alias("period")).agg(F.count("*").alias("n"))
