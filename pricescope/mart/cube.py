"""Drilling: cubes, roll-ups, grouping sets, the daily dashboard and feature comparison."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

MOST_DIMS = 4


def star(offers: DataFrame, parts: DataFrame, suppliers: DataFrame, nations: DataFrame, regions: DataFrame) -> DataFrame:
    """Observations with their dimensions. The engine broadcasts dimensions as far as they prove small."""
    s = suppliers.select(F.col("s_suppkey").alias("channel"), F.col("s_nationkey").alias("n_nationkey"))
    p = parts.select(F.col("p_partkey").alias("product"), "p_type", "p_brand")
    n = nations.select("n_nationkey", "n_name", F.col("n_regionkey").alias("r_regionkey"))
    return offers.join(p, "product").join(s.join(n, "n_nationkey").join(regions, "r_regionkey"), "channel")


def market_cube(frame: DataFrame, dims: list[str], mode: str = "cube", sets: list[list[str]] | None = None) -> DataFrame:
    """Sum, number, least and greatest price for every grouping; gid tells groupings apart (bit set: dimension rolled up).

    Partials by all dimensions come first, so the Expand multiplies groups, not rows. At most MOST_DIMS dimensions a call.
    """
    if len(dims) > MOST_DIMS:
        raise ValueError(f"at most {MOST_DIMS} dimensions a call; roll up from partials instead")
    base = frame.groupBy(*dims).agg(F.sum("cents").alias("s"), F.count("*").alias("n"), F.min("cents").alias("lo"), F.max("cents").alias("hi"))
    out = [F.grouping_id().cast("long").alias("gid"), F.sum("s").alias("sum_cents"), F.sum("n").alias("n"), F.min("lo").alias("min_cents"), F.max("hi").alias("max_cents")]
    if mode == "cube":
        return base.cube(*dims).agg(*out)
    if mode == "rollup":
        return base.rollup(*dims).agg(*out)
    if mode == "sets":
        return base.groupingSets([[F.col(c) for c in s] for s in sets or []], *[F.col(c) for c in dims]).agg(*out)
    raise ValueError(f"no such mode: {mode}")


def dashboard_daily(frame: DataFrame, orders: DataFrame, customers: DataFrame) -> DataFrame:
    """By day, customer segment, region and product type: offers, price sum, promotions and landed sum."""
    o = orders.select(F.col("o_orderkey").alias("okey"), F.col("o_custkey").alias("c_custkey")).join(customers.select("c_custkey", "c_mktsegment"), "c_custkey")
    day = F.date_trunc("day", "ts").alias("day")
    return frame.join(o, "okey").groupBy(day, F.col("c_mktsegment").alias("segment"), F.col("r_name").alias("region"), F.col("p_type").alias("type")).agg(
        F.count("*").alias("n"), F.sum("cents").alias("sum_cents"), F.count_if("promo").alias("n_promo"), F.sum(F.col("cents") * (100 + F.col("ship"))).alias("sum_shipped")
    )


def feature_matrix(triples: DataFrame, names: list[str]) -> DataFrame:
    """Product and seller by feature, from (product, seller, name, value, unit) in canonical form; like for like."""
    return triples.groupBy("product", "seller").pivot("name", names).agg(F.max(F.concat_ws(" ", F.col("value").cast("string"), "unit")))


def views(report: DataFrame, filters: dict[str, str], marks: dict[str, str]) -> dict[str, DataFrame]:
    """A user's reports: a temporary view by name for each filter, with the names of the marks that a row meets, in their order, as highlights."""
    marked = F.filter(F.array(*[F.when(F.expr(rule), F.lit(mark)) for mark, rule in marks.items()]), lambda m: m.isNotNull())
    made = {name: report.where(rule).withColumn("highlights", marked if marks else F.array().cast("array<string>")) for name, rule in filters.items()}
    for name, view in made.items():
        view.createOrReplaceTempView(name)
    return made
