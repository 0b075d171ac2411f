"""How offers move: changes, novelties, promotions, assortments, trends, alerts and the weekly index."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

_ORDER = ("ts", "okey", "line", "cents", "disc", "ship")


def with_previous(offers: DataFrame) -> DataFrame:
    """Each observation with the one before it of its (product, channel): prev_cents, prev_promo."""
    w = Window.partitionBy("product", "channel").orderBy(*_ORDER)
    return offers.withColumns({"prev_cents": F.lag("cents").over(w), "prev_promo": F.lag("promo").over(w), "seq": F.row_number().over(w)})


def price_changes(offers: DataFrame, grain: str = "week", by: str = "channel") -> DataFrame:
    moved = with_previous(offers).where("prev_cents <> cents")
    return moved.groupBy(by, F.date_trunc(grain, "ts").alias("period")).agg(F.count("*").alias("n_changes"))


def first_seen(offers: DataFrame, market: bool = False) -> DataFrame:
    """First day of a product in a channel, or in the whole market."""
    return offers.groupBy("product", *([] if market else ["channel"])).agg(F.min("ts").alias("ts"))


def new_products(offers: DataFrame, grain: str = "week", by: str = "channel") -> DataFrame:
    return first_seen(offers).groupBy(by, F.date_trunc(grain, "ts").alias("period")).agg(F.count("*").alias("n_new"))


def new_products_by_type(offers: DataFrame, parts: DataFrame, grain: str = "week") -> DataFrame:
    """Products new to the whole market, by category."""
    first = first_seen(offers, market=True).join(parts.select(F.col("p_partkey").alias("product"), "p_type"), "product")
    return first.groupBy("p_type", F.date_trunc(grain, "ts").alias("period")).agg(F.count("*").alias("n_new"))


def assortment_delta(offers: DataFrame, before: int, after: int) -> DataFrame:
    """By channel, products that came, went and stayed between two years."""
    year = F.year("ts")
    flags = offers.where(year.isin(before, after)).groupBy("channel", "product").agg(F.bool_or(year == before).alias("was"), F.bool_or(year == after).alias("is"))
    return flags.groupBy("channel").agg(
        F.count_if(~F.col("was") & F.col("is")).alias("n_in"), F.count_if(F.col("was") & ~F.col("is")).alias("n_out"), F.count_if(F.col("was") & F.col("is")).alias("n_kept")
    )


def promotions(offers: DataFrame, started: bool = False, first: bool = False) -> DataFrame:
    """Promoted observations; only those that start one, with started (a first observation counts with first)."""
    if not started:
        return offers.where("promo")
    return with_previous(offers).where(f"promo and not coalesce(prev_promo, {str(not first).lower()})")


def price_trend(offers: DataFrame, grain: str = "month", by: str = "product") -> DataFrame:
    period = F.date_trunc(grain, "ts").alias("period")
    return offers.groupBy(by, period).agg(F.sum("cents").alias("sum_cents"), F.count("*").alias("n"), F.min("cents").alias("min_cents"), F.max("cents").alias("max_cents"))


def moving_sums(offers: DataFrame, rows: int = 7) -> DataFrame:
    """Sum and number over the last observations of each (product, channel)."""
    w = Window.partitionBy("product", "channel").orderBy(*_ORDER).rowsBetween(1 - rows, 0)
    return offers.select("product", "channel", "ts", "okey", "line", "cents", F.sum("cents").over(w).alias("sum_cents"), F.count("*").over(w).alias("n"))


def slopes(offers: DataFrame) -> DataFrame:
    """Cents a day by least squares, for each product: from whole sums, so the order of rows has no say; slope_e4 in ten-thousandths."""
    day = F.datediff("ts", F.lit("1970-01-01")).cast("long")
    whole = lambda c: F.sum(c).cast("decimal(38,0)")
    sums = offers.select("product", "cents", day.alias("day")).where("cents is not null and day is not null").groupBy("product").agg(
        F.count("*").alias("n"), whole(F.col("day")).alias("x"), whole(F.col("cents")).alias("y"), whole(F.col("day") * F.col("day")).alias("xx"), whole(F.col("day") * F.col("cents")).alias("xy")
    )
    sums = sums.withColumns({"over": F.expr("n * xy - x * y"), "under": F.expr("n * xx - x * x")})
    slope = F.when(F.col("under") > 0, F.col("over").cast("double") / F.col("under").cast("double"))
    return sums.select("product", slope.alias("slope"), F.when(F.col("under") > 0, F.expr("over * 10000 div under")).cast("long").alias("slope_e4"), "n")


def alerts(offers: DataFrame, percent: int = 10, extra: tuple[str, ...] = ()) -> DataFrame:
    """Events on the order of observations: a price move of so many percent, a product new in a channel, a promotion that starts."""
    o = with_previous(offers)
    kinds = F.filter(
        F.array(
            F.when(F.abs(F.col("cents") - F.col("prev_cents")) * 100 >= F.col("prev_cents") * percent, "price move"),
            F.when(F.col("seq") == 1, "new product"),
            F.when(F.col("promo") & ~F.coalesce(F.col("prev_promo"), F.lit(False)), "promotion"),
        ),
        lambda k: k.isNotNull(),
    )
    return o.select("product", "channel", "ts", "okey", "line", "cents", *extra, F.explode(kinds).alias("kind"))


def alert_counts(events: DataFrame) -> DataFrame:
    return events.groupBy("channel", "kind").agg(F.count("*").alias("n"), F.sum("cents").alias("sum_cents"))


def new_documents(docs: DataFrame) -> DataFrame:
    """By source, documents whose text is seen first there, and repeats of texts seen before; the least doc_id comes first."""
    h = docs.select("doc_id", "source", F.md5("text").alias("h"))
    first = h.groupBy("h").agg(F.min("doc_id").alias("first_id"))
    return h.join(first, "h").groupBy("source").agg(F.count_if(F.col("doc_id") == F.col("first_id")).alias("n_new"), F.count_if(F.col("doc_id") != F.col("first_id")).alias("n_repeat"))


def listing_stats(orders: DataFrame, lines: DataFrame) -> DataFrame:
    """By week of listing: asked cents, listings, and days on market with their number (the gap's sign is random in these data)."""
    asked = orders.select("o_orderkey", F.date_trunc("week", "o_orderdate").alias("week"), F.round(F.col("o_totalprice") * 100).cast("long").alias("ask"), "o_orderdate")
    own = asked.groupBy("week").agg(F.sum("ask").alias("sum_ask"), F.count("*").alias("n_listings"))
    days = asked.join(lines.select(F.col("l_orderkey").alias("o_orderkey"), "l_shipdate"), "o_orderkey")
    gap = days.groupBy("week").agg(F.sum(F.abs(F.datediff("l_shipdate", "o_orderdate"))).cast("long").alias("sum_days"), F.count("*").alias("n_days"))
    return own.join(gap, "week", "left").select("week", "sum_ask", "n_listings", F.coalesce("sum_days", F.lit(0)).alias("sum_days"), F.coalesce("n_days", F.lit(0)).alias("n_days"))


def index_nowcast(stats: DataFrame, least: int = 8) -> DataFrame:
    """Next week's mean ask from this week's by least squares over earlier weeks only; one row a week is left by then."""
    weeks = Window.orderBy("week")
    s = stats.withColumn("mean_ask", F.col("sum_ask") / F.col("n_listings"))
    s = s.withColumn("last_ask", F.lag("mean_ask").over(weeks))
    past = weeks.rowsBetween(Window.unboundedPreceding, -1)
    fit = s.withColumns(
        {"slope": F.regr_slope("mean_ask", "last_ask").over(past), "base": F.regr_intercept("mean_ask", "last_ask").over(past), "n_past": F.regr_count("mean_ask", "last_ask").over(past)}
    )
    fit = fit.where(F.col("n_past") >= least).withColumn("estimate", F.col("base") + F.col("slope") * F.col("last_ask"))
    return fit.select("week", "mean_ask", "estimate", F.abs(F.col("estimate") - F.col("mean_ask")).alias("error"), F.abs(F.col("last_ask") - F.col("mean_ask")).alias("naive_error"))
