"""Four portals' feeds of one assortment, dirtied in a known way; the truth is true_id. Version 2 dirties brand and size too."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

SAMPLE = "(true_id div 10) % 10 < 3"


def check_digit(digits: str) -> str:
    """SQL for the check digit of twelve digits: weights 1 and 3 in turn."""
    terms = " + ".join(f"{3 if i % 2 == 0 else 1} * cast(substr({digits}, {i}, 1) as int)" for i in range(1, 13))
    return f"cast((10 - ({terms}) % 10) % 10 as string)"


def dirty_feeds(parts: DataFrame, version: int = 1) -> DataFrame:
    """rec_id, true_id, portal, title, brand, ptype, size_gb, code, price_cents."""
    p = parts.withColumn("g", F.explode(F.array(*[F.lit(i) for i in range(4)]))).where("(p_partkey + g) % 5 <> 0")
    if version == 2:
        p = p.withColumn("brand", F.expr("case when (p_partkey + g) % 7 = 0 then concat(substr(p_brand, 1, 1), substr(p_brand, 3)) else p_brand end"))
        p = p.withColumn("size", F.expr("case when (p_partkey + g) % 11 = 0 then null else p_size end"))
    else:
        p = p.withColumn("brand", F.col("p_brand")).withColumn("size", F.col("p_size"))
    p = p.withColumn("digits", F.expr("concat('4', lpad(cast(p_partkey as string), 11, '0'))"))
    gb = "coalesce(cast(size as string) || '{0}', '')"
    title = f"""case g when 0 then concat(p_name, ' ', brand, ' ', {gb.format('GB')})
        when 1 then upper(concat(brand, ' ', p_name, ' HD ', {gb.format('GB')}))
        when 2 then concat(replace(replace(replace(p_name, 'large', 'lg'), 'small', 'sm'), 'widget', 'wdgt'), ', ', brand, ', hard disk size ', {gb.format('gb')})
        else concat(substr(p_name, 1, cast(1 + p_partkey % 5 as int)), substr(p_name, cast(3 + p_partkey % 5 as int)), ' ', brand, ' ', {gb.format(' GB')}) end"""
    return p.select(
        F.expr("4 * p_partkey + g").alias("rec_id"), F.col("p_partkey").alias("true_id"), F.concat(F.lit("portal"), F.col("g").cast("string")).alias("portal"),
        F.expr(title).alias("title"), "brand", F.col("p_type").alias("ptype"), F.col("size").cast("long").alias("size_gb"),
        F.expr(f"case when (p_partkey + g) % 3 <> 0 then concat(digits, {check_digit('digits')}) end").alias("code"),
        (F.round(F.col("p_retailprice") * 100).cast("long") + 50 * F.col("g")).alias("price_cents"),
    )
