"""Current offers and what the market looks like around the own channel's."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

OWN = 0
_ORDER = ("ts", "okey", "line", "cents", "disc", "ship")


def snapshot(offers: DataFrame, as_of=None) -> DataFrame:
    """Last observation of each (product, channel) up to a date. A maximum of structs, so it is combined before the shuffle."""
    if as_of is not None:
        offers = offers.where(F.col("ts") <= F.lit(as_of))
    best = offers.groupBy("product", "channel").agg(F.max(F.struct(*_ORDER)).alias("s"))
    return best.select("product", "channel", *[F.col(f"s.{c}").alias(c) for c in _ORDER], (F.col("s.disc") >= 5).alias("promo"))


def kpi_market(snap: DataFrame) -> DataFrame:
    """Minimum, maximum, sum and number of all current prices by product; the mean is sum over number."""
    return snap.groupBy("product").agg(
        F.min("cents").alias("min_cents"), F.max("cents").alias("max_cents"), F.sum("cents").alias("sum_cents"), F.count("*").alias("n_offers")
    )


def own_view(snap: DataFrame, own: int = OWN) -> DataFrame:
    """product, own_cents: one row a product of the own channel."""
    return snap.where(F.col("channel") == own).select(F.col("product"), F.col("cents").alias("own_cents"))


def beside_own(snap: DataFrame, own: int = OWN) -> DataFrame:
    """Offers of the own channel's products, own price beside each. Both sides are keyed by product; the engine broadcasts the own side only if it proves small."""
    return snap.join(own_view(snap, own), "product")


def meet_beat(snap: DataFrame, own: int = OWN, ties: bool = False) -> DataFrame:
    """Number of competitors, how many are dearer than own (or as dear, with ties), and the rounded percentage; null without competitors."""
    rival = F.col("channel") != own
    dearer = (F.col("cents") >= F.col("own_cents")) if ties else (F.col("cents") > F.col("own_cents"))
    n = beside_own(snap, own).groupBy("product", "own_cents").agg(F.count_if(rival).alias("n_rivals"), F.count_if(rival & dearer).alias("n_beaten"))
    return n.withColumn("meet_beat_pct", percent("n_beaten", "n_rivals"))


def percent(part: str, whole: str) -> Column:
    """Percentage rounded half up in whole numbers."""
    return F.when(F.col(whole) > 0, F.expr(f"(200 * {part} + {whole}) div (2 * {whole})"))


def price_grid(snap: DataFrame, own: int = OWN, products: list[int] | None = None, scope: str = "all", over: str = "cheapest") -> DataFrame:
    """The own price beside the market's figures, a row a product of the own channel.

    scope of the difference: 'all' offers (never negative) or 'competitors'; its basis points are over the cheapest or the own price.
    """
    if scope not in ("all", "competitors") or over not in ("cheapest", "own"):
        raise ValueError("scope is all or competitors, over is cheapest or own")
    if products is not None:
        snap = snap.where(F.col("product").isin(products))
    rival = F.col("channel") != own
    low = F.min("cents") if scope == "all" else F.min(F.when(rival, F.col("cents")))
    grid = beside_own(snap, own).groupBy("product", "own_cents").agg(
        F.min("cents").alias("min_cents"), F.max("cents").alias("max_cents"), F.sum("cents").alias("sum_cents"), F.count("*").alias("n_offers"),
        low.alias("low"), F.count_if(rival).alias("n_rivals"), F.count_if(rival & (F.col("cents") > F.col("own_cents"))).alias("n_beaten"),
    )
    base = "low" if over == "cheapest" else "own_cents"
    return grid.select(
        "product", "own_cents", "min_cents", "max_cents", "sum_cents", "n_offers", (F.col("own_cents") - F.col("low")).alias("diff_cents"),
        F.expr(f"(own_cents - low) * 10000 div {base}").alias("diff_bp"), "n_beaten", "n_rivals", percent("n_beaten", "n_rivals").alias("meet_beat_pct"),
    )


def pivot_grid(snap: DataFrame, channels: list[int], own: int = OWN) -> DataFrame:
    """Product by channel, prices of a stated channel list; an inferred list would cost a job and have no bound."""
    return snap.where(F.col("channel").isin([own, *channels])).groupBy("product").pivot("channel", [own, *channels]).agg(F.max("cents"))


def guarantee_breaches(snap: DataFrame, own: int = OWN) -> DataFrame:
    """Products that the cheapest competitor sells below the own price, with the market's sum and number."""
    rival = F.when(F.col("channel") != own, F.col("cents"))
    best = beside_own(snap, own).groupBy("product", "own_cents").agg(F.min(rival).alias("best_cents"), F.sum("cents").alias("sum_cents"), F.count("*").alias("n_offers"))
    return best.where("own_cents > best_cents")


def out_of_band(snap: DataFrame, own: int = OWN, band: str = "range", alpha: int = 10, low: float = 0.05, high: float = 0.95, k: float = 2.0) -> DataFrame:
    """Own prices clearly outside of the competitors'.

    band 'range': over alpha percent below their least or above their greatest price; 'quantile': outside of two discrete
    quantiles; 'stddev': over k standard deviations from the mean. Products without competitors aren't judged.
    """
    rivals = beside_own(snap, own).where(F.col("channel") != own).groupBy("product", "own_cents")
    if band == "range":
        b = rivals.agg((F.min("cents") * (100 - alpha)).alias("lo"), (F.max("cents") * (100 + alpha)).alias("hi")).withColumn("at", F.col("own_cents") * 100)
    elif band == "quantile":
        q = lambda p: F.expr(f"percentile_disc({p}) within group (order by cents)").cast("long")
        b = rivals.agg(q(low).alias("lo"), q(high).alias("hi")).withColumn("at", F.col("own_cents"))
    elif band == "stddev":
        b = rivals.agg((F.avg("cents") - k * F.stddev("cents")).alias("lo"), (F.avg("cents") + k * F.stddev("cents")).alias("hi")).withColumn("at", F.col("own_cents"))
    else:
        raise ValueError(f"no such band: {band}")
    side = F.when(F.col("at") < F.col("lo"), "too cheap").when(F.col("at") > F.col("hi"), "too dear")
    return b.withColumn("side", side).where("side is not null").select("product", "own_cents", "lo", "hi", "side")


def landed_price(offers: DataFrame) -> DataFrame:
    """Price with discount and shipping, exact in ten-thousandths of a cent."""
    return offers.select("okey", "line", "product", "channel", "cents", (F.col("cents") * (100 - F.col("disc")) * (100 + F.col("ship"))).alias("landed"))


def beside_unchanged(snap: DataFrame, proposed: DataFrame, own: int = OWN) -> DataFrame:
    """The proposal against the own price left as it is: by product, rivals under either."""
    rivals = snap.where(F.col("channel") != own).select("product", "cents")
    under = lambda c: F.count_if(F.col("cents") < F.col(c))
    met = proposed.select("product", "own_cents", "proposed_cents").join(rivals, "product", "left")
    return met.groupBy("product", "own_cents", "proposed_cents").agg(
        F.count("cents").alias("n_rivals"), under("own_cents").alias("under_own"), under("proposed_cents").alias("under_proposed")
    )


def propose_price(snap: DataFrame, retail: DataFrame, own: int = OWN, step: int = 1, margin: int = 10) -> DataFrame:
    """A price just under the cheapest competitor, never under the floor of retail price less a margin; the own price where nobody competes."""
    best = beside_own(snap, own).groupBy("product", "own_cents").agg(F.min(F.when(F.col("channel") != own, F.col("cents"))).alias("best_cents"))
    floor = F.expr(f"retail_cents * {100 - margin} div 100")
    return best.join(retail, "product").select(
        "product", "own_cents", "best_cents", floor.alias("floor_cents"), F.when(F.col("best_cents").isNull(), F.col("own_cents")).otherwise(F.greatest(floor, F.col("best_cents") - step)).alias("proposed_cents")
    )
