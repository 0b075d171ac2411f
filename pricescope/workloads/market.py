"""Workloads of price analytics on the star tables, with their SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..io.layers import offers, table
from ..link.normalize import harmonize_feature, match_features
from ..mart import cube as C
from ..mart import offers as O
from ..mart import trends as T
from ..stream import streams as S

OFFERS = """offers as (
  select l_partkey as product, l_suppkey as channel, l_shipdate as ts, round(l_extendedprice * 100)::bigint as cents, round(l_discount * 100)::bigint as disc,
         round(l_tax * 100)::bigint as ship, round(l_discount * 100)::bigint >= 5 as promo, l_orderkey as okey, l_linenumber as line from lineitem
)"""
SNAP = OFFERS + """, snap as (
  select * from offers qualify row_number() over (partition by product, channel order by ts desc, okey desc, line desc, cents desc, disc desc, ship desc) = 1
), own as (select product, cents as own_cents from snap where channel = 0), both_ as (select snap.*, own_cents from snap join own using (product))"""
PREV = OFFERS + """, prev as (
  select *, lag(cents) over w as prev_cents, lag(promo) over w as prev_promo, row_number() over w as seq
  from offers window w as (partition by product, channel order by ts, okey, line, cents, disc, ship)
)"""
STAR = OFFERS + """, star as (
  select offers.*, p_type, p_brand, n_name, r_name from offers join part on p_partkey = product join supplier on s_suppkey = channel
  join nation on n_nationkey = s_nationkey join region on r_regionkey = n_regionkey
)"""
_PCT = "case when {1} > 0 then (200 * {0} + {1}) // (2 * {1}) end"
_RIVAL = "count(*) filter (channel <> 0)"
_BEATEN = "count(*) filter (channel <> 0 and cents {0} own_cents)"


def _snap(spark, d):
    return O.snapshot(offers(spark, d))


def _star(spark, d):
    return C.star(offers(spark, d), *(table(spark, d, t) for t in ("part", "supplier", "nation", "region")))


def _years(spark, d):
    year = offers(spark, d).agg(F.year(F.min("ts")).alias("y"), F.year(F.max("ts")).alias("z")).first()
    return year["z"] - 2, year["z"] - 1


def _two_spellings(spark, d):
    p = table(spark, d, "part").select("p_partkey", F.col("p_size").cast("string").alias("s"))
    return p.select("p_partkey", F.explode(F.array(F.concat(F.lit("HD "), "s", F.lit("GB")), F.concat(F.lit("hard disk size "), "s", F.lit("gb")))).alias("text"))


def harmonize_disk(spark, d):
    f = _two_spellings(spark, d).select("p_partkey", harmonize_feature(F.col("text")).alias("f"))
    return f.groupBy("p_partkey").agg(F.countDistinct("f").alias("n_distinct"), F.min("f.name").alias("name"), F.min(F.col("f.value").cast("long")).alias("value"), F.min("f.unit").alias("unit"))


def feature_matrix(spark, d):
    size = table(spark, d, "part").select(F.col("p_partkey").alias("product"), F.explode(F.array(F.lit("a"), F.lit("b"))).alias("seller"), F.col("p_size").cast("string").alias("s"))
    text = F.when(F.col("seller") == "a", F.concat(F.lit("HD "), "s", F.lit("GB"))).otherwise(F.concat(F.lit("hard disk size "), "s", F.lit("gb")))
    t = size.select("product", "seller", harmonize_feature(text).alias("f")).select("product", "seller", "f.name", F.col("f.value").cast("long").alias("value"), "f.unit")
    return C.feature_matrix(t, ["size"]).withColumnRenamed("size", "size_feature")


def alerts_stream(spark, d):
    raw = S.table_stream(spark, d, "lineitem")
    o = raw.select(
        F.col("l_partkey").alias("product"), F.col("l_suppkey").alias("channel"), F.col("l_shipdate").alias("ts"), F.round(F.col("l_extendedprice") * 100).cast("long").alias("cents"),
        F.round(F.col("l_discount") * 100).cast("long").alias("disc"), F.round(F.col("l_tax") * 100).cast("long").alias("ship"), (F.round(F.col("l_discount") * 100) >= 5).alias("promo"),
        F.col("l_orderkey").alias("okey"), F.col("l_linenumber").alias("line"),
    )
    return T.alert_counts(S.alerts_table(o))


def propose_price(spark, d):
    retail = table(spark, d, "part").select(F.col("p_partkey").alias("product"), (F.round(F.col("p_retailprice") * 100).cast("long") * 10).alias("retail_cents"))
    return O.propose_price(_snap(spark, d), retail)


def price_unchanged(spark, d):
    return O.beside_unchanged(_snap(spark, d), propose_price(spark, d))


def standard_features(spark, d):
    """Disk sizes in two spellings, looked up in a database that knows the odd ones."""
    f = _two_spellings(spark, d).select("p_partkey", harmonize_feature(F.col("text")).alias("f")).select("p_partkey", "f.*")
    known = table(spark, d, "part").where("p_size % 2 = 1").select(F.col("p_size").cast("long").alias("feature_id")).distinct()
    known = known.select("feature_id", F.lit("size").alias("name"), F.col("feature_id").cast("decimal(18,4)").alias("value"), F.lit("GB").alias("unit"))
    return match_features(f, known).groupBy("p_partkey").agg(F.min("feature_id").alias("feature_id"), F.count("feature_id").alias("n_matched"), F.count("*").alias("n"))


def report_views(spark, d):
    """By view of the price grid, its rows and how many carry each highlight."""
    made = C.views(
        O.price_grid(_snap(spark, d)), {"dearer_than_best": "diff_cents > 0", "beaten_by_most": "meet_beat_pct > 50"}, {"far off": "diff_bp > 5000", "many offers": "n_offers > 4"}
    )
    has = lambda m: F.count_if(F.array_contains("highlights", m))
    rows = [v.agg(F.lit(name).alias("view_name"), F.count("*").alias("n"), has("far off").alias("n_far_off"), has("many offers").alias("n_many_offers")) for name, v in made.items()]
    return rows[0].unionAll(rows[1])


_CUBE = "select {dims}, {gid}::bigint as gid, sum(cents)::bigint as sum_cents, count(*) as n, min(cents) as min_cents, max(cents) as max_cents from star group by {how}"
_ALERTS = PREV + """, al as (
  select channel, cents, 'price move' as kind from prev where abs(cents - prev_cents) * 100 >= prev_cents * 10
  union all select channel, cents, 'new product' from prev where seq = 1
  union all select channel, cents, 'promotion' from prev where promo and not coalesce(prev_promo, false)
) select channel, kind, count(*) as n, sum(cents)::bigint as sum_cents from al group by all"""

QUERIES = {
    "price_grid": lambda s, d: O.price_grid(_snap(s, d)),
    "price_grid_competitors": lambda s, d: O.price_grid(_snap(s, d), scope="competitors").select("product", "own_cents", "diff_cents", "n_rivals"),
    "pivot_grid": lambda s, d: O.pivot_grid(_snap(s, d), [1, 2, 3]).withColumnsRenamed({str(i): f"c{i}" for i in range(4)}),
    "snapshot_as_of": lambda s, d: O.snapshot(offers(s, d), "1996-01-01").select("product", "channel", "ts", "cents"),
    "kpi_market": lambda s, d: O.kpi_market(_snap(s, d)),
    "meet_beat": lambda s, d: O.meet_beat(_snap(s, d)),
    "meet_beat_ties": lambda s, d: O.meet_beat(_snap(s, d), ties=True),
    "guarantee_breaches": lambda s, d: O.guarantee_breaches(_snap(s, d)),
    "out_of_band": lambda s, d: O.out_of_band(_snap(s, d)),
    "out_of_band_quantile": lambda s, d: O.out_of_band(_snap(s, d), band="quantile"),
    "out_of_band_stddev": lambda s, d: O.out_of_band(_snap(s, d), band="stddev").select("product", "own_cents", "side"),
    "price_changes_weekly": lambda s, d: T.price_changes(offers(s, d)),
    "new_products_weekly": lambda s, d: T.new_products(offers(s, d)),
    "new_products_by_type": lambda s, d: T.new_products_by_type(offers(s, d), table(s, d, "part")),
    "assortment_delta": lambda s, d: T.assortment_delta(offers(s, d), *_years(s, d)),
    "promo_offers": lambda s, d: T.promotions(offers(s, d)).groupBy("channel").agg(F.count("*").alias("n"), F.sum("cents").alias("sum_cents")),
    "promo_started": lambda s, d: T.promotions(offers(s, d), started=True).groupBy("channel").agg(F.count("*").alias("n"), F.sum("cents").alias("sum_cents")),
    "landed_price": lambda s, d: O.landed_price(offers(s, d)),
    "price_trend_monthly": lambda s, d: T.price_trend(offers(s, d)),
    "moving_average": lambda s, d: T.moving_sums(offers(s, d)).groupBy("product", "channel").agg(F.sum("sum_cents").alias("sum_cents"), F.sum("n").alias("n")),
    "price_slopes": lambda s, d: T.slopes(offers(s, d)).select("product", "slope_e4", "n"),
    "market_cube": lambda s, d: C.market_cube(_star(s, d), ["p_type", "r_name"]),
    "market_rollup": lambda s, d: C.market_cube(_star(s, d), ["r_name", "n_name", "channel"], "rollup"),
    "market_sets": lambda s, d: C.market_cube(_star(s, d), ["p_brand", "p_type", "r_name"], "sets", [["p_brand"], ["p_type", "r_name"], []]),
    "dashboard_daily": lambda s, d: C.dashboard_daily(_star(s, d), table(s, d, "orders"), table(s, d, "customer")),
    "feature_matrix": feature_matrix,
    "harmonize_disk": harmonize_disk,
    "listing_stats": lambda s, d: T.listing_stats(table(s, d, "orders"), table(s, d, "lineitem")),
    "index_nowcast": lambda s, d: T.index_nowcast(T.listing_stats(table(s, d, "orders"), table(s, d, "lineitem"))),
    "alerts_batch": lambda s, d: T.alert_counts(T.alerts(offers(s, d))),
    "alerts_stream": alerts_stream,
    "new_documents": lambda s, d: T.new_documents(table(s, d, "documents")),
    "propose_price": propose_price,
    "price_unchanged": price_unchanged,
    "standard_features": standard_features,
    "report_views": report_views,
}

_GRID = f"""select product, own_cents, min(cents) as min_cents, max(cents) as max_cents, sum(cents)::bigint as sum_cents, count(*) as n_offers, own_cents - min(cents) as diff_cents,
  (own_cents - min(cents)) * 10000 // min(cents) as diff_bp, {_BEATEN.format('>')} as n_beaten, {_RIVAL} as n_rivals, {_PCT.format(_BEATEN.format('>'), _RIVAL)} as meet_beat_pct from both_ group by product, own_cents"""


def _meet(op: str) -> str:
    return f"with {SNAP} select product, own_cents, {_RIVAL} as n_rivals, {_BEATEN.format(op)} as n_beaten, {_PCT.format(_BEATEN.format(op), _RIVAL)} as meet_beat_pct from both_ group by product, own_cents"


def _band(lo: str, hi: str, at: str) -> str:
    return f"""with {SNAP}, b as (select product, own_cents, {lo} as lo, {hi} as hi, {at} as own_at from both_ where channel <> 0 group by product, own_cents)
    select product, own_cents, lo, hi, case when own_at < lo then 'too cheap' else 'too dear' end as side from b where own_at < lo or own_at > hi"""


_PROPOSED = """b as (select product, own_cents, min(cents) filter (channel <> 0) as best_cents from both_ group by product, own_cents),
      r as (select p_partkey as product, round(p_retailprice * 100)::bigint * 10 * 90 // 100 as floor_cents from part),
      pp as (select product, own_cents, best_cents, floor_cents, case when best_cents is null then own_cents else greatest(floor_cents, best_cents - 1) end as proposed_cents from b join r using (product))"""
_TRIPLE = "'size' as name, p_size::bigint as value, 'GB' as unit"
_STATS = """o as (select o_orderkey, date_trunc('week', o_orderdate) as week, round(o_totalprice * 100)::bigint as ask, o_orderdate from orders),
  a as (select week, sum(ask)::bigint as sum_ask, count(*) as n_listings from o group by week),
  g as (select week, sum(abs(date_diff('day', o_orderdate, l_shipdate)))::bigint as sum_days, count(*) as n_days from o join lineitem on l_orderkey = o_orderkey group by week)"""

ORACLES = {
    "price_grid": f"with {SNAP} {_GRID}",
    "price_grid_competitors": f"with {SNAP} select product, own_cents, own_cents - min(cents) filter (channel <> 0) as diff_cents, {_RIVAL} as n_rivals from both_ group by product, own_cents",
    "pivot_grid": f"with {SNAP} select product, " + ", ".join(f"max(cents) filter (channel = {i}) as c{i}" for i in range(4)) + " from snap where channel in (0, 1, 2, 3) group by product",
    "snapshot_as_of": f"""with {OFFERS} select product, channel, ts, cents from offers where ts <= timestamp '1996-01-01'
      qualify row_number() over (partition by product, channel order by ts desc, okey desc, line desc, cents desc, disc desc, ship desc) = 1""",
    "kpi_market": f"with {SNAP} select product, min(cents) as min_cents, max(cents) as max_cents, sum(cents)::bigint as sum_cents, count(*) as n_offers from snap group by product",
    "meet_beat": _meet(">"),
    "meet_beat_ties": _meet(">="),
    "guarantee_breaches": f"""with {SNAP} select * from (select product, own_cents, min(cents) filter (channel <> 0) as best_cents, sum(cents)::bigint as sum_cents, count(*) as n_offers
      from both_ group by product, own_cents) where own_cents > best_cents""",
    "out_of_band": _band("min(cents) * 90", "max(cents) * 110", "own_cents * 100"),
    "out_of_band_quantile": _band("quantile_disc(cents, 0.05)", "quantile_disc(cents, 0.95)", "own_cents"),
    "out_of_band_stddev": "select product, own_cents, side from (" + _band("avg(cents) - 2 * stddev_samp(cents)", "avg(cents) + 2 * stddev_samp(cents)", "own_cents") + ")",
    "price_changes_weekly": f"with {PREV} select channel, date_trunc('week', ts) as period, count(*) as n_changes from prev where prev_cents <> cents group by all",
    "new_products_weekly": f"with {OFFERS} select channel, date_trunc('week', ts) as period, count(*) as n_new from (select channel, product, min(ts) as ts from offers group by all) group by all",
    "new_products_by_type": f"with {OFFERS} select p_type, date_trunc('week', ts) as period, count(*) as n_new from (select product, min(ts) as ts from offers group by all) join part on p_partkey = product group by all",
    "assortment_delta": f"""with {OFFERS}, y as (select year(max(ts)) - 2 as b, year(max(ts)) - 1 as a from offers),
      f as (select channel, product, bool_or(year(ts) = b) as was, bool_or(year(ts) = a) as is_ from offers, y where year(ts) in (a, b) group by all)
      select channel, count(*) filter (is_ and not was) as n_in, count(*) filter (was and not is_) as n_out, count(*) filter (was and is_) as n_kept from f group by channel""",
    "promo_offers": f"with {OFFERS} select channel, count(*) as n, sum(cents)::bigint as sum_cents from offers where promo group by channel",
    "promo_started": f"with {PREV} select channel, count(*) as n, sum(cents)::bigint as sum_cents from prev where promo and not coalesce(prev_promo, true) group by channel",
    "landed_price": f"with {OFFERS} select okey, line, product, channel, cents, cents * (100 - disc) * (100 + ship) as landed from offers",
    "price_trend_monthly": f"with {OFFERS} select product, date_trunc('month', ts) as period, sum(cents)::bigint as sum_cents, count(*) as n, min(cents) as min_cents, max(cents) as max_cents from offers group by all",
    "moving_average": f"""with {OFFERS}, m as (select product, channel, sum(cents) over w as s, count(*) over w as n from offers
      window w as (partition by product, channel order by ts, okey, line, cents, disc, ship rows between 6 preceding and current row))
      select product, channel, sum(s)::bigint as sum_cents, sum(n)::bigint as n from m group by all""",
    "market_cube": f"with {STAR} " + _CUBE.format(dims="p_type, r_name", gid="grouping_id(p_type, r_name)", how="cube (p_type, r_name)"),
    "market_rollup": f"with {STAR} " + _CUBE.format(dims="r_name, n_name, channel", gid="grouping_id(r_name, n_name, channel)", how="rollup (r_name, n_name, channel)"),
    "market_sets": f"with {STAR} " + _CUBE.format(dims="p_brand, p_type, r_name", gid="grouping_id(p_brand, p_type, r_name)", how="grouping sets ((p_brand), (p_type, r_name), ())"),
    "dashboard_daily": f"""with {STAR} select date_trunc('day', ts) as day, c_mktsegment as segment, r_name as region, p_type as type, count(*) as n, sum(cents)::bigint as sum_cents,
      count(*) filter (promo) as n_promo, sum(cents * (100 + ship))::bigint as sum_shipped from star join orders on o_orderkey = okey join customer on c_custkey = o_custkey group by all""",
    "feature_matrix": "select p_partkey as product, seller, p_size || ' GB' as size_feature from part, (values ('a'), ('b')) v(seller)",
    "harmonize_disk": f"select p_partkey, 1::bigint as n_distinct, {_TRIPLE} from part",
    "listing_stats": f"with {_STATS} select week, sum_ask, n_listings, coalesce(sum_days, 0) as sum_days, coalesce(n_days, 0) as n_days from a left join g using (week)",
    "alerts_batch": "with " + _ALERTS,
    "alerts_stream": "with " + _ALERTS,
    "new_documents": """with f as (select doc_id, source, md5(text) as h, min(doc_id) over (partition by md5(text)) as first_id from documents)
      select source, count(*) filter (doc_id = first_id) as n_new, count(*) filter (doc_id <> first_id) as n_repeat from f group by source""",
    "propose_price": f"with {SNAP}, {_PROPOSED} select * from pp",
    "price_unchanged": f"""with {SNAP}, {_PROPOSED} select pp.product, own_cents, proposed_cents, count(cents) as n_rivals, count(*) filter (cents < own_cents) as under_own,
      count(*) filter (cents < proposed_cents) as under_proposed from pp left join snap on snap.product = pp.product and channel <> 0 group by all""",
    "price_slopes": f"""with {OFFERS}, d as (select product, cents::hugeint as y, date_diff('day', date '1970-01-01', ts::date)::hugeint as x from offers),
      s as (select product, count(*) as n, count(*) * sum(x * y) - sum(x) * sum(y) as o, count(*) * sum(x * x) - sum(x) * sum(x) as u from d group by product)
      select product, case when u > 0 then (o * 10000 // u)::bigint end as slope_e4, n from s""",
    "standard_features": "select p_partkey, case when p_size % 2 = 1 then p_size::bigint end as feature_id, case when p_size % 2 = 1 then 2 else 0 end::bigint as n_matched, 2::bigint as n from part",
    "report_views": f"""with {SNAP}, g as ({_GRID}), v as (select *, unnest([case when diff_cents > 0 then 'dearer_than_best' end, case when meet_beat_pct > 50 then 'beaten_by_most' end]) as view_name from g)
      select view_name, count(*) as n, count(*) filter (diff_bp > 5000) as n_far_off, count(*) filter (n_offers > 4) as n_many_offers from v where view_name is not null group by view_name""",
}
