import pytest
from pyspark.sql import functions as F

from pricescope.cluster import cluster
from pricescope.io import site_source
from pricescope.io.layers import table
from pricescope.jobs import jobs
from pricescope.stream import streams


def served(config, rows):
    return cluster.Scheduler(config).run(rows)


def test_first_come_first_served_and_hours():
    c = cluster.Config(heads=1, machines_lo=1, machines_hi=1, scaling="single")
    log = served(c, [(1, 0, 100, "x"), (2, 1, 100, "x"), (3, 2, 100, "x")])
    assert [(a, r, w) for _, a, _, r, w in log if a == "assign"] == [("assign", 1, 0), ("assign", 2, 99), ("assign", 3, 198)]
    assert [r for _, a, _, r, _ in log if a == "paid"] == [1]


def test_rules_start_drain_and_stop():
    c = cluster.Config(heads=1, boot=10, machines_hi=3)
    burst = [(i, i * 5, 400, "x") for i in range(60)]
    log = served(c, [*burst, (999, 40_000, 5, "x")])
    acts = [a for _, a, *_ in log]
    assert acts.count("start") >= 3 and "drain" in acts and "stop" in acts and acts.count("done") == 61
    one = served(cluster.Config(heads=1, machines_lo=1, machines_hi=1, scaling="single"), [*burst, (999, 40_000, 5, "x")])
    wait = lambda l: sum(w for _, a, _, _, w in l if a == "assign")
    assert wait(log) < wait(one)


def test_retries():
    c = cluster.Config(machines_lo=1, scaling="single", machines_hi=1)
    assert [a for _, a, *_ in served(c, [(1, 0, 5, "retry")]) if a in ("requeue", "done", "failed")] == ["requeue", "done"]
    assert cluster.Scheduler(cluster.Config(retries=0, machines_lo=1, scaling="single")).run([(1, 0, 5, "retry")])[2][1] == "failed"


def test_presets(spark, sf):
    req = cluster.requests(table(spark, sf, "events")).withColumn("service", F.col("service") * 40)
    totals = {}
    for name in ("single", "farm", "centre", "cloud"):
        s = cluster.summary(cluster.simulate(req, cluster.preset(name))).agg(F.sum("n_done"), F.sum("sum_wait"), F.sum("paid_units")).first()
        totals[name] = tuple(s)
    assert len({v[0] for v in totals.values()}) == 1
    assert totals["cloud"][2] < totals["farm"][2] and totals["farm"][1] <= totals["single"][1]
    with pytest.raises(ValueError):
        cluster.preset("other")


def test_scores(spark):
    rows = [(1, 4, 0, 50, 20, 0), (2, 4, 4, 100, 0, 0), (3, 4, 2, 90, 10, 0)]
    s = spark.createDataFrame(rows, "machine long, heads long, used long, ram_free long, cpu long, cluster_id long").withColumn("site", F.lit("x"))
    got = {r["machine"]: (r["score"], r["rank"]) for r in cluster.machine_scores(s).collect()}
    assert got == {1: (810, 1), 2: (None, 3), 3: (700, 2)}


def test_workers(spark):
    rows = [(1, 100, 6000, 600, 2, 5, True), (2, 50, 6000, 6000, 1, 5, True), (3, 10, 100, 1, 3, 1, False)]
    s = spark.createDataFrame(rows, "job_id long, n_open long, avg_centi long, remaining long, priority int, deadline int, active boolean")
    got = {r["job_id"]: (r["need"], r["granted"]) for r in jobs.adapt_workers(s, 10).collect()}
    assert got == {1: (10, 10), 2: (1, 0), 3: (0, 0)}
    assert {r["need"] for r in jobs.adapt_workers(s, 99, adapt=False).collect()} == {12, 0}


def test_commands(spark):
    state = spark.createDataFrame([(1, "running", 5, 2), (2, "running", 1, 0)], "job_id long, status string, n_open long, n_failed long")
    cmds = spark.createDataFrame([(1, 1, "pause"), (1, 2, "reset_and_retry"), (2, 1, "stop")], "job_id long, at long, command string")
    got = {r["job_id"]: (r["status"], r["n_open"], r["n_failed"]) for r in jobs.apply_commands(state, cmds).collect()}
    assert got == {1: ("running", 7, 0), 2: ("stopped", 1, 0)}


def test_tuples(spark):
    bands = spark.createDataFrame([(500, 900)], "lo long, hi long")
    t = jobs.merge_params(jobs.make_tuples(bands, spark.createDataFrame([("x86",), ("arm",)], "cpu string")), ["lo", "hi"], "range")
    assert sorted((r["range"], r["cpu"]) for r in t.collect()) == [("500-900", "arm"), ("500-900", "x86")]


def test_sources_and_sinks(spark, sf, tmp_path):
    site_source.register(spark)
    pages = table(spark, sf, "pages")
    got = spark.read.format("site_pages").option("path", f"{sf}/pages.parquet").load()
    assert got.count() == pages.count() and got.select("page_id").distinct().count() == pages.count()
    q = spark.readStream.format("site_pages").option("path", f"{sf}/pages.parquet").load()
    assert streams.drained(q.groupBy("page_id").count(), "site", "complete").count() > 0
    spark.range(5).write.format("price_outbox").option("path", str(tmp_path / "out")).mode("append").save()
    assert sum(len(f.read_text().splitlines()) for f in (tmp_path / "out").glob("*.json")) == 5


def test_alerts_keyed_and_by_table_equal_batch(spark, sf, tmp_path):
    from pricescope.io.layers import offers
    from pricescope.mart import trends

    few = offers(spark, sf).where("product < 3").withColumn("ts", F.col("ts").cast("timestamp"))
    few.orderBy("ts").coalesce(1).write.parquet(str(tmp_path / "o"))
    want = sorted(map(tuple, trends.alerts(few).collect()))
    read = lambda: streams.read_stream(spark, str(tmp_path / "o"), few.schema)
    assert sorted(map(tuple, streams.alerts_table(read()).collect())) == want
    assert sorted(map(tuple, streams.drained(streams.alerts(read()), "alerts").select("product", "channel", "ts", "okey", "line", "cents", "kind").collect())) == want


def test_upsert(spark, tmp_path):
    put = streams.upsert(spark, str(tmp_path), ["k"], "ts")
    put(spark.createDataFrame([(1, 1, "a")], "k int, ts int, v string"), 0)
    for _ in range(2):
        put(spark.createDataFrame([(1, 2, "b"), (2, 1, "c")], "k int, ts int, v string"), 1)
    assert sorted(map(tuple, spark.read.parquet(f"{tmp_path}/v=1").collect())) == [(1, 2, "b"), (2, 1, "c")]


def test_sql_names(spark):
    from pricescope.register import register

    register(spark)
    r = spark.sql("select clean_ws(' a  b ') a, sim_permille('abcd', 'abcx') b, code_valid('4006381333931') c, jaro_winkler('martha', 'marhta') d, (select count(*) from parse_dom('<p>a<p>b')) e, (select max(token) from tokens('x1 y2', '[0-9]')) f").first()
    assert tuple(r) == ("a b", 750, True, 961, 2, "2")


def test_one_plan_of_both_kinds(spark):
    regular = spark.createDataFrame([(1, 5, 0), (2, 1, 0)], "job_id long, at long, priority long")
    adhoc = spark.createDataFrame([(9, 5, 3)], "job_id long, at long, priority long")
    got = [(r["job_id"], r["kind"]) for r in jobs.merge_plan(regular, adhoc).collect()]
    assert got == [(2, "regular"), (9, "on demand"), (1, "regular")]


def test_machines_that_finish_in_time(spark):
    state = spark.createDataFrame([(1, 10, 100, 10), (2, 9, 100, 1), (3, 0, 100, 5), (4, 4, 100, 0)], "job_id long, n_open long, avg_centi long, remaining long")
    assert {r["job_id"]: r["machines"] for r in cluster.needed_machines(state, 4).collect()} == {1: 1, 2: 3, 3: 0, 4: 1}


def test_scheduler_work_goes_with_events_not_with_hours_or_the_queue():
    import time

    began = time.time()
    c = cluster.Config(heads=1, machines_lo=1, machines_hi=1, scaling="farm")
    log = served(c, [(1, 0, 30_000_000_000, "x")])  # 500 million ticks that change nothing
    assert log[-1][3] == 8_333_334 and time.time() - began < 5
    busy = [(i, 0, 1, "x") for i in range(50_000)]
    parts = list(cluster.Scheduler(c).steps(iter(busy), most=1000))
    assert max(map(len, parts)) < 1100 and [x for p in parts for x in p] == served(c, busy)


def test_autoscaler_keeps_requests_as_lists_and_agrees_with_the_batch(spark, sf):
    from dataclasses import asdict

    import pandas as pd

    class State:
        def __init__(self):
            self.values = []

        def exists(self):
            return bool(self.values)

        def get(self):
            return iter(self.values) if self.listed else self.values[-1]

        def appendValue(self, v):
            self.values.append(v)

        def update(self, v):
            self.values = [v]

    class Handle:
        def __init__(self):
            self.states = {}

        def _new(self, name, listed):
            self.states[name] = s = State()
            s.listed = listed
            return s

        def getListState(self, name, schema):
            return self._new(name, True)

        def getValueState(self, name, schema):
            return self._new(name, False)

    handle, scaler = Handle(), streams.Autoscaler(asdict(cluster.preset("cloud")), -1)
    scaler.init(handle)
    rows = [(i, i * 7, 400, "retry" if i % 9 == 0 else "x") for i in range(12_000)]
    frame = pd.DataFrame(rows, columns=["request_id", "at", "service", "kind"])
    out = pd.concat(list(scaler.handleInputRows((3,), iter([frame[:8000], frame[8000:]]), None)))
    assert len(handle.states["seen"].values) <= 4
    clean = [tuple(None if pd.isna(v) else v for v in r) for r in out.drop(columns=["cluster_id", "step"]).itertuples(index=False)]
    assert clean == served(cluster.preset("cloud"), rows) and list(out["step"]) == list(range(len(out)))
    req = lambda e: cluster.requests(e).withColumn("service", F.col("service") * 40)
    live = streams.drained(streams.autoscale(req(streams.table_stream(spark, sf, "events")), asdict(cluster.preset("cloud"))), "autoscale")
    batch = cluster.simulate(req(table(spark, sf, "events")))
    same = lambda df: sorted(map(str, map(tuple, df.select("cluster_id", "step", "at", "action", "machine", "request_id", "wait").collect())))
    assert same(live) == same(batch)


def test_console_totals_are_of_the_given_events(spark, sf):
    from pricescope.workloads import web

    n = table(spark, sf, "events").groupBy().agg(F.count_if(F.col("event_type").isin("view", "click")), F.count_if(F.col("event_type") == "error"), 12 * F.countDistinct(F.col("user_id") % 8)).first()
    assert tuple(web.console_totals(spark, sf).first()) == tuple(n)
