"""An extraction cluster: scores, dispatch and autoscaling over a request log, as a deterministic scheduler.

A cluster is one sequential key: its requests are handled in order in one task, and clusters run side by side.
"""

from __future__ import annotations

import heapq
from collections import deque
from collections.abc import Iterator
from dataclasses import asdict, dataclass, replace
from itertools import groupby

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

WEIGHTS = {"heads": 500, "ram": 300, "cpu": 200}


@dataclass(frozen=True)
class InstanceSpec:
    heads: int = 4
    runtime: str = "v1"
    registrar: str = "default"


@dataclass(frozen=True)
class Config:
    """policy: weighted, round_robin or first_free. scaling: rules, farm or single. shutdown: immediate or hour_end."""

    heads: int = 4
    machines_lo: int = 0
    machines_hi: int = 8
    boot: int = 60
    tick: int = 60
    window_min: int = 15
    limit_centi: int = 50
    idle_min: int = 10
    paid_unit: int = 3600
    retries: int = 3
    policy: str = "weighted"
    scaling: str = "rules"
    shutdown: str = "hour_end"


def preset(name: str, n: int = 4) -> Config:
    """single: one machine with a pool of heads; farm: so many, always on; centre: a floor that stays; cloud: rules from nothing."""
    base = Config()
    found = {
        "single": replace(base, scaling="single", machines_lo=1, machines_hi=1), "farm": replace(base, scaling="farm", machines_lo=n, machines_hi=n),
        "centre": replace(base, machines_lo=2), "cloud": base,
    }
    if name not in found:
        raise ValueError(f"no such preset: {name}")
    return found[name]


def machines(suppliers: DataFrame) -> DataFrame:
    """Machines with status figures, from suppliers."""
    k = F.col("s_suppkey")
    return suppliers.select(
        k.alias("machine"), (1 + k % 8).alias("heads"), (k % 3).alias("used"), (k * 37 % 101).alias("ram_free"), (k * 53 % 101).alias("cpu"), F.when(k % 3 == 0, "cloud").otherwise("centre").alias("site"), (k % 4).alias("cluster_id")
    )


def latest_status(status: DataFrame) -> DataFrame:
    """Each machine's last broadcast (machine, ts, ...)."""
    rest = [c for c in status.columns if c not in ("machine", "ts")]
    return status.groupBy("machine").agg(F.max(F.struct("ts", *rest)).alias("s")).select("machine", "s.*")


def score(weights: dict[str, int] | None = None) -> Column:
    """Whole per-mille; null where no head is free."""
    w = weights or WEIGHTS
    free = F.greatest(F.lit(0), F.col("heads") - F.col("used"))
    total = w["heads"] * F.expr("greatest(0, heads - used) * 1000 div heads") + w["ram"] * F.col("ram_free") * 10 + w["cpu"] * (100 - F.col("cpu")) * 10
    whole = sum(w.values())
    return F.when(free > 0, F.floor(total / whole).cast("long"))


def machine_scores(status: DataFrame, weights: dict[str, int] | None = None) -> DataFrame:
    s = status.withColumn("score", score(weights))
    best = F.row_number().over(Window.partitionBy("cluster_id").orderBy(F.desc_nulls_last("score"), "machine"))
    return s.select("cluster_id", "machine", "site", "score", best.cast("long").alias("rank"))


def drain_scores(status: DataFrame, paid_unit: int = 3600) -> DataFrame:
    """Scores of draining machines (column up_s, seconds up): they shrink with what is left of the paid hour."""
    left = F.lit(paid_unit) - F.col("up_s") % paid_unit
    return status.select("cluster_id", "machine", score().alias("score"), left.alias("left_s"), F.floor(score() * left / paid_unit).cast("long").alias("drain_score"))


def requests(events: DataFrame, clusters: int = 4) -> DataFrame:
    """cluster_id, request_id, client, at (epoch seconds), kind, service (seconds, 1 at least)."""
    kind = F.when(F.col("event_type") == "view", "document load").when(F.col("event_type") == "click", "execution request").when(F.col("event_type") == "error", "retry").otherwise("other")
    return events.select(
        (F.col("user_id") % clusters).alias("cluster_id"), F.col("event_id").alias("request_id"), F.col("user_id").alias("client"),
        F.unix_timestamp(F.col("ts").cast("timestamp")).alias("at"), kind.alias("kind"), F.greatest(F.lit(1), F.ceil("value")).cast("long").alias("service"),
    )


def client_stats(req: DataFrame) -> DataFrame:
    kinds = {"document load": "n_loads", "execution request": "n_requests", "retry": "n_retries"}
    return req.groupBy("client").agg(*[F.count_if(F.col("kind") == k).alias(n) for k, n in kinds.items()])


class Machine:
    def __init__(self, id_: int, heads: int, ready: int):
        self.id, self.heads, self.used, self.started, self.ready = id_, heads, 0, ready, ready
        self.draining, self.stopped, self.busy = False, None, 0

    def left(self, now: int, unit: int) -> int:
        return unit - (now - self.started) % unit


class Scheduler:
    """One cluster: events in time order; at equal times completions come before arrivals, ticks last.

    Requests are taken as they come, and the log is given out as it grows: what is held is the queue, the heads at work and
    the window of the last arrivals, so work goes with the number of events, however many requests wait.
    """

    def __init__(self, c: Config):
        self.c, self.machines, self.queue, self.events, self.log = c, [], deque(), [], []
        self.up: list[Machine] = []
        self.arrived: deque[int] = deque()
        self.last_wait, self.turn, self.seq = 0, 0, 0

    def push(self, at: int, rank: int, what: tuple) -> None:
        self.seq += 1
        heapq.heappush(self.events, (at, rank, self.seq, what))

    def start(self, now: int, boot: bool = True) -> Machine:
        m = Machine(len(self.machines), self.c.heads, now + (self.c.boot if boot else 0))
        m.started = now
        self.machines.append(m)
        self.up.append(m)
        self.note(now, "start", m.id)
        self.push(m.ready, 1, ("ready", m))
        return m

    def note(self, at: int, action: str, machine: int | None = None, request: int | None = None, wait: int | None = None) -> None:
        self.log.append((at, action, machine, request, wait))

    def stop(self, m: Machine, now: int, at: int) -> None:
        m.stopped = at
        self.up.remove(m)
        self.note(now, "stop", m.id)

    def pick(self, now: int) -> Machine | None:
        free = [m for m in self.up if m.used < m.heads and m.ready <= now]
        if not free:
            return None
        if self.c.policy == "first_free":
            return free[0]
        if self.c.policy == "round_robin":
            self.turn += 1
            return free[self.turn % len(free)]
        worth = lambda m: (m.heads - m.used) * 1000 // m.heads * (m.left(now, self.c.paid_unit) if m.draining else self.c.paid_unit)
        return max(free, key=lambda m: (worth(m), -m.id)) if len(free) > 1 else free[0]

    def serve(self, now: int) -> None:
        while self.queue and (m := self.pick(now)):
            request, at, service, kind = self.queue.popleft()
            m.used += 1
            m.busy += service
            self.note(now, "assign", m.id, request, now - at)
            self.push(now + service, 0, ("done", m, request, kind))
        if self.queue:
            self.last_wait = now

    def settle(self, m: Machine, now: int) -> None:
        if m.draining and m.used == 0 and m.stopped is None and (self.c.shutdown == "immediate" or m.left(now, self.c.paid_unit) == self.c.paid_unit and now > m.started):
            self.stop(m, now, now)

    def tick(self, now: int) -> None:
        c = self.c
        for m in list(self.up):
            if m.draining and c.shutdown == "hour_end" and m.left(now, c.paid_unit) <= c.tick and m.used == 0:
                self.stop(m, now, m.started + -(-(now - m.started) // c.paid_unit) * c.paid_unit)
        if c.scaling != "rules":
            return
        live = list(self.up)
        waiting = bool(self.queue)
        while self.arrived and self.arrived[0] <= now - c.window_min * 60:
            self.arrived.popleft()
        recent = len(self.arrived)
        if not live and waiting:
            self.start(now)
        elif recent * 100 > c.limit_centi * c.window_min:
            draining = [m for m in live if m.draining]
            if draining:
                m = max(draining, key=lambda m: (m.left(now, c.paid_unit), -m.id))
                m.draining = False
                self.note(now, "revive", m.id)
            elif len(live) < c.machines_hi and (waiting or not any(m.ready > now for m in live)):
                self.start(now)
        if not waiting and now - self.last_wait >= c.idle_min * 60:
            active = [m for m in self.up if not m.draining]
            if len(active) > c.machines_lo:
                m = min(active, key=lambda m: (m.used, m.left(now, c.paid_unit), m.id))
                m.draining = True
                self.note(now, "drain", m.id)
                if c.shutdown == "immediate":
                    self.settle(m, now)

    def run(self, rows: list[tuple]) -> list[tuple]:
        """rows: (request, at, service, kind) in any order."""
        return [x for part in self.steps(iter(sorted(rows, key=lambda r: (r[1], r[0])))) for x in part]

    def steps(self, rows: Iterator[tuple], most: int = 20_000) -> Iterator[list[tuple]]:
        """The log in parts of about so many steps, from rows in order of time, then of request."""
        c = self.c
        if (coming := next(rows, None)) is None:
            return
        first = end = self.last_wait = coming[1]
        for _ in range(c.machines_lo):
            self.start(first, boot=False)
        tick: int | None = first
        rules, events = c.scaling == "rules", self.events
        while coming or events or rules and tick is not None:
            now, rank = (events[0][0], events[0][1]) if events else (coming[1] if coming else tick, 2 if coming else 3)
            if coming and (coming[1], 2) < (now, rank):
                now, rank = coming[1], 2
            if rules and tick is not None and (tick, 3) < (now, rank):  # without rules a tick changes nothing
                now, rank = tick, 3
            if rank == 2:
                self.queue.append(coming)
                coming = next(rows, None)
                if rules:
                    self.arrived.append(now)
                    if not self.up:
                        self.start(now)
            elif rank == 3:
                self.tick(now)
                tick = now + c.tick if coming or events or self.queue else None
            else:
                what = heapq.heappop(events)[3]
                if what[0] == "done":
                    _, m, request, kind = what
                    m.used -= 1
                    # a retry request fails on its first head, and a fresh one gets it again
                    if kind == "retry" and c.retries > 0:
                        self.note(now, "requeue", m.id, request)
                        self.queue.append((request, now, 1, "again"))
                    else:
                        self.note(now, "failed" if kind == "retry" else "done", m.id, request)
                    self.settle(m, now)
            self.serve(now)
            end = max(end, now)
            if len(self.log) >= most:
                yield self.log
                self.log = []
        if not rules:
            end = first + -(-(end - first) // c.tick) * c.tick  # the tick that finds nothing left
        for m in list(self.up):
            at = max(end, m.started + 1)
            self.stop(m, at, at)
        for m in self.machines:
            self.note(m.stopped, "paid", m.id, -(-(m.stopped - m.started) // c.paid_unit), m.busy)
        yield self.log


ACTIONS = "cluster_id long, step long, at long, action string, machine long, request_id long, wait long"


def simulate(req: DataFrame, config: Config | None = None) -> DataFrame:
    """The action log of every cluster. In 'paid' rows request_id holds paid units and wait busy seconds of heads.

    A cluster's requests pass through its task in order; neither they nor the log are gathered there.
    """
    values = asdict(config or Config())
    kinds = (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.int64())
    schema = pa.schema([(c.split()[0], k) for c, k in zip(ACTIONS.split(", "), kinds)])

    def rows(parts: Iterator[pa.RecordBatch]) -> Iterator[tuple]:
        for part in parts:
            yield from zip(*(part.column(i).to_pylist() for i in range(5)))

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for cluster, own in groupby(rows(parts), key=lambda r: r[0]):
            step = 0
            for log in Scheduler(Config(**values)).steps(r[1:] for r in own):
                at, action, machine, request, wait = zip(*log)
                cols = ([cluster] * len(log), range(step, step + len(log)), at, action, machine, request, wait)
                yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(cols, kinds)], schema=schema)
                step += len(log)

    dealt = req.select("cluster_id", "request_id", "at", "service", "kind").repartition("cluster_id").sortWithinPartitions("cluster_id", "at", "request_id")
    return dealt.mapInArrow(run, ACTIONS)


def summary(log: DataFrame) -> DataFrame:
    """By cluster: requests served, waits, machines and paid units."""
    is_ = lambda a: F.col("action") == a
    return log.groupBy("cluster_id").agg(
        F.countDistinct(F.when(is_("done"), F.col("request_id"))).alias("n_done"), F.countDistinct(F.when(is_("failed"), F.col("request_id"))).alias("n_failed"),
        F.coalesce(F.sum(F.when(is_("assign"), F.col("wait"))), F.lit(0)).alias("sum_wait"), F.coalesce(F.max(F.when(is_("assign"), F.col("wait"))), F.lit(0)).alias("max_wait"),
        F.count_if(is_("start")).alias("n_machines"), F.coalesce(F.sum(F.when(is_("paid"), F.col("request_id"))), F.lit(0)).alias("paid_units"), F.coalesce(F.sum(F.when(is_("paid"), F.col("wait"))), F.lit(0)).alias("busy_s"),
    )


def invariants(log: DataFrame, req: DataFrame, config: Config) -> DataFrame:
    """(invariant, violations) over an action log."""
    w = Window.partitionBy("cluster_id", "machine").orderBy("step")
    change = F.when(F.col("action") == "assign", 1).when(F.col("action").isin("done", "failed", "requeue"), -1).otherwise(0)
    over = log.withColumn("used", F.sum(change).over(w)).where(F.col("used") > config.heads).agg(F.count("*").alias("n"))
    first = log.where("action = 'assign'").groupBy("cluster_id", "request_id").agg(F.min("step").alias("step"))
    asked = req.join(first, ["cluster_id", "request_id"], "left")
    order = Window.partitionBy("cluster_id").orderBy("at", "request_id")
    fifo = asked.withColumn("prev", F.lag("step").over(order)).where("prev > step").agg(F.count("*").alias("n"))
    ended = log.where("action in ('done', 'failed')").select("cluster_id", "request_id").distinct()
    lost = req.join(ended, ["cluster_id", "request_id"], "left_anti").agg(F.count("*").alias("n"))
    paid = log.where((F.col("action") == "paid") & (F.col("wait") > F.col("request_id") * config.paid_unit * config.heads)).agg(F.count("*").alias("n"))
    named = [("heads never exceeded", over), ("first come first served", fifo), ("every request ends", lost), ("busy within paid time", paid)]
    out = None
    for name, df in named:
        row = df.select(F.lit(name).alias("invariant"), F.col("n").alias("violations"))
        out = row if out is None else out.unionAll(row)
    return out


def load_windows(req: DataFrame, window_min: int = 15) -> DataFrame:
    """Each request with the number that arrived in the window that ends with it."""
    w = Window.partitionBy("cluster_id").orderBy("at").rangeBetween(-window_min * 60 + 1, 0)
    return req.select("cluster_id", "request_id", "at", F.count("*").over(w).alias("n_window"))


def start_rule(loads: DataFrame, window_min: int = 15, limit_centi: int = 50) -> DataFrame:
    """Requests at which mean load is over the limit: count * 100 > limit in hundredths a minute * minutes."""
    return loads.where(F.col("n_window") * 100 > limit_centi * window_min)


def idle_rule(req: DataFrame, idle_min: int = 10) -> DataFrame:
    """Gaps without requests that are long enough for a shutdown."""
    w = Window.partitionBy("cluster_id").orderBy("at", "request_id")
    gaps = req.withColumn("before", F.lag("at").over(w)).withColumn("gap_s", F.col("at") - F.col("before"))
    return gaps.where(F.col("gap_s") >= idle_min * 60).select("cluster_id", "request_id", "gap_s")


def needed_machines(state: DataFrame, heads: int) -> DataFrame:
    """job_id -> machines that finish the open tuples in the time that remains."""
    need = F.expr("(n_open * avg_centi + 100 * greatest(1, remaining) - 1) div (100 * greatest(1, remaining))")
    return state.select("job_id", F.floor((need + heads - 1) / heads).cast("long").alias("machines"))
