import datetime as dt

import pytest
from pyspark.sql import functions as F

from pricescope.io import layers
from pricescope.mart import cube, offers, trends

OFFER = "product long, channel long, ts timestamp, okey long, line int, cents long, disc long, ship long, promo boolean"


def rows(spark, *items):
    day = dt.datetime(2024, 1, 1)
    full = [(p, c, day + dt.timedelta(days=d), i, 1, cents, disc, 0, disc >= 5) for i, (p, c, d, cents, disc) in enumerate(items)]
    return spark.createDataFrame(full, OFFER)


def test_two_of_three_are_dearer(spark):
    o = rows(spark, (1, 0, 0, 100, 0), (1, 1, 0, 120, 0), (1, 2, 0, 110, 0), (1, 3, 0, 90, 0))
    r = offers.price_grid(offers.snapshot(o)).first()
    assert (r["n_beaten"], r["n_rivals"], r["meet_beat_pct"], r["diff_cents"], r["min_cents"], r["max_cents"]) == (2, 3, 67, 10, 90, 120)


def test_single_offer_and_ties(spark):
    alone = offers.price_grid(offers.snapshot(rows(spark, (1, 0, 0, 100, 0)))).first()
    assert alone["meet_beat_pct"] is None and alone["diff_cents"] == 0
    tied = offers.snapshot(rows(spark, (1, 0, 0, 100, 0), (1, 1, 0, 100, 0)))
    assert offers.meet_beat(tied).first()["meet_beat_pct"] == 0 and offers.meet_beat(tied, ties=True).first()["meet_beat_pct"] == 100


def test_snapshot_as_of_and_merge(spark):
    o = rows(spark, (1, 0, 0, 100, 0), (1, 0, 5, 110, 0), (1, 0, 9, 120, 0))
    day = dt.datetime(2024, 1, 7)
    assert offers.snapshot(o, day).first()["cents"] == 110
    old, new = o.where(F.col("ts") <= day), o.where(F.col("ts") > day)
    assert layers.merge_snapshot(old, new, ["product", "channel"], ["ts", "okey"]).first()["cents"] == 120


def test_bands(spark):
    o = offers.snapshot(rows(spark, (1, 0, 0, 50, 0), (1, 1, 0, 100, 0), (1, 2, 0, 110, 0), (2, 0, 0, 200, 0), (2, 1, 0, 100, 0), (3, 0, 0, 5, 0)))
    assert {r["product"]: r["side"] for r in offers.out_of_band(o).collect()} == {1: "too cheap", 2: "too dear"}
    with pytest.raises(ValueError):
        offers.out_of_band(o, band="other")


def test_changes_novelties_promotions(spark):
    o = rows(spark, (1, 1, 0, 100, 0), (1, 1, 8, 100, 6), (1, 1, 9, 120, 6), (2, 1, 9, 10, 0))
    assert trends.price_changes(o).agg(F.sum("n_changes")).first()[0] == 1
    assert trends.new_products(o).agg(F.sum("n_new")).first()[0] == 2
    assert trends.promotions(o, started=True).count() == 1
    kinds = sorted(r["kind"] for r in trends.alerts(o).collect())
    assert kinds == ["new product", "new product", "price move", "promotion"]


def test_nowcast_looks_back_only(spark):
    days = [dt.datetime(2024, 1, 1) + dt.timedelta(weeks=i) for i in range(30)]
    stats = spark.createDataFrame([(d, 100 + 3 * i, 1) for i, d in enumerate(days)], "week timestamp, sum_ask long, n_listings long")
    got = trends.index_nowcast(stats).collect()
    assert got and max(r["error"] for r in got) < 1e-6 < min(r["naive_error"] for r in got)


def test_cube_partials_equal_direct(spark, sf):
    star = cube.star(layers.offers(spark, sf), *(layers.table(spark, sf, t) for t in ("part", "supplier", "nation", "region")))
    c = cube.market_cube(star, ["p_type", "r_name"])
    assert c.where("gid = 3").first()["n"] == layers.offers(spark, sf).count()
    with pytest.raises(ValueError):
        cube.market_cube(star, ["a", "b", "c", "d", "e"])


def test_layers(spark, sf, tmp_path):
    o = layers.offers(spark, sf).withColumn("obs_date", F.to_date("ts")).limit(50)
    layers.write_layer(o, str(tmp_path), "canon", "offers")
    assert layers.read_layer(spark, str(tmp_path), "canon", "offers").count() == 50
    with pytest.raises(ValueError):
        layers.write_layer(o, str(tmp_path), "other", "offers")


def test_filters_reach_the_scan(spark, sf):
    plan = layers.offers(spark, sf).where("product = 7").select("cents")._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(l_partkey), EqualTo(l_partkey,7)" in plan and "l_tax" not in plan


def test_slope_from_whole_sums(spark):
    o = rows(spark, (1, 0, 0, 100, 0), (1, 0, 1, 150, 0), (1, 0, 2, 200, 0), (2, 0, 0, 100, 0), (3, 0, 0, 10, 0), (3, 1, 0, 20, 0))
    got = {r["product"]: (r["slope"], r["slope_e4"], r["n"]) for r in trends.slopes(o).collect()}
    assert got == {1: (50.0, 500_000, 3), 2: (None, None, 1), 3: (None, None, 2)}
    assert trends.slopes(o.where("product < 0")).count() == 0


def test_proposal_beside_the_price_left_as_it_is(spark):
    snap = offers.snapshot(rows(spark, (1, 0, 0, 100, 0), (1, 1, 0, 90, 0), (1, 2, 0, 95, 0), (2, 0, 0, 100, 0)))
    retail = spark.createDataFrame([(1, 50), (2, 50)], "product long, retail_cents long")
    got = offers.beside_unchanged(snap, offers.propose_price(snap, retail)).orderBy("product").collect()
    assert [tuple(r) for r in got] == [(1, 100, 89, 2, 2, 0), (2, 100, 100, 0, 0, 0)]


def test_views_filter_and_highlight(spark):
    report = spark.createDataFrame([(1, 5), (2, 50), (3, None)], "product long, diff long")
    made = cube.views(report, {"dear": "diff > 0", "all_of_it": "true"}, {"far": "diff > 10", "low id": "product < 3"})
    assert {r["product"]: r["highlights"] for r in spark.table("all_of_it").collect()} == {1: ["low id"], 2: ["far", "low id"], 3: []}
    assert made["dear"].count() == 2 and cube.views(report, {"plain": "true"}, {})["plain"].where("size(highlights) > 0").count() == 0
