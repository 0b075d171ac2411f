"""Tables, the derived frames that most methods start from, and the three stores: raw, canon, mart."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

LAYERS = ("raw", "canon", "mart")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def cents(money: str) -> Column:
    return F.round(F.col(money) * 100).cast("long")


def offers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Price observations: product, channel, ts, cents, disc, ship, promo, okey, line.

    (okey, line) is no key of the source; a total order needs the figures too.
    """
    return table(spark, sf_dir, "lineitem").select(
        F.col("l_partkey").alias("product"), F.col("l_suppkey").alias("channel"), F.col("l_shipdate").alias("ts"),
        cents("l_extendedprice").alias("cents"), cents("l_discount").alias("disc"), cents("l_tax").alias("ship"),
        (cents("l_discount") >= 5).alias("promo"), F.col("l_orderkey").alias("okey"), F.col("l_linenumber").alias("line"),
    )


def write_layer(df: DataFrame, root: str, layer: str, name: str, partition: str = "obs_date", mode: str = "overwrite") -> str:
    """A table of one of the stores, partitioned by observation date; only the dates at hand are replaced."""
    if layer not in LAYERS:
        raise ValueError(f"no such layer: {layer}")
    path = f"{root}/{layer}/{name}"
    df.write.mode(mode).option("partitionOverwriteMode", "dynamic").partitionBy(partition).parquet(path)
    return path


def read_layer(spark: SparkSession, root: str, layer: str, name: str) -> DataFrame:
    if layer not in LAYERS:
        raise ValueError(f"no such layer: {layer}")
    return spark.read.parquet(f"{root}/{layer}/{name}")


def merge_snapshot(old: DataFrame, new: DataFrame, keys: list[str], order: list[str]) -> DataFrame:
    """Yesterday's snapshot brought up to date by today's rows, without reading history again."""
    rest = [c for c in old.columns if c not in keys]
    ordered = order + [c for c in rest if c not in order]
    best = old.unionByName(new).groupBy(*keys).agg(F.max(F.struct(*ordered)).alias("s"))
    return best.select(*keys, *[F.col(f"s.{c}").alias(c) for c in rest])


def export_csv(df: DataFrame, path: str) -> None:
    df.write.mode("overwrite").option("header", True).csv(path)


def read_xml_stream(spark: SparkSession, path: str, row_tag: str, schema: str) -> DataFrame:
    return spark.read.format("xml").option("rowTag", row_tag).schema(schema).load(path)


def read_jdbc(spark: SparkSession, url: str, query: str, column: str, low: int, high: int, parts: int) -> DataFrame:
    """A store's table in parallel ranges of a numeric column."""
    bounds = {"partitionColumn": column, "lowerBound": str(low), "upperBound": str(high), "numPartitions": str(parts)}
    return spark.read.format("jdbc").options(url=url, dbtable=query, **bounds).load()
