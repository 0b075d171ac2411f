"""Ready-made rules: tables, overview and detail pages, and the retail model with words that propose rules."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..extract.rules import Attr, Filter, Pattern


def table(row_path: str = "//tr", columns: dict[str, int] | None = None) -> list[Pattern]:
    cols = columns or {"first": 1, "second": 2}
    return [Pattern("row", None, (Filter(row_path),)), *[Pattern(n, "row", (Filter("td", nth=(i, i)),)) for n, i in cols.items()]]


def overview(item_path: str = "//li", link_path: str = "//a") -> list[Pattern]:
    return [Pattern("item", None, (Filter(item_path),)), Pattern("link", "item", (Filter(link_path, (Attr("href", mode="present"),)),))]


def detail(fields: dict[str, str]) -> list[Pattern]:
    return [Pattern("record", None, (Filter("//body"),)), *[Pattern(n, "record", (Filter(p, nth=(1, 1)),)) for n, p in fields.items()]]


#: Words of the retail model's fields.
RETAIL = {"price": ("price", "eur", "usd", "cost"), "memory": ("gb", "memory", "ram"), "cpu": ("cpu", "ghz", "processor"), "manufacturer": ("brand", "maker", "manufacturer")}


def retail() -> list[Pattern]:
    return [
        Pattern("record", None, (Filter("//table"),)),
        Pattern("option", "record", (Filter("//tr", nth=(2, 10_000)),)),
        *[Pattern(n, "option", (Filter("td", nth=(i, i)),)) for i, n in enumerate(("details", "price", "cpu", "memory"), 1)],
    ]


def propose_rules(nodes: DataFrame, vocabulary: dict[str, tuple[str, ...]] | None = None, least: int = 2, top: int = 3) -> DataFrame:
    """(field, path, support): element paths whose texts most often hold a field's words."""
    words = vocabulary or RETAIL
    hit = F.array(*[F.when(F.lower("own_text").rlike(r"\b(" + "|".join(w) + r")\b"), F.lit(f)) for f, w in words.items()])
    hits = nodes.select("path", F.explode(F.filter(hit, lambda x: x.isNotNull())).alias("field")).groupBy("field", "path").agg(F.count("*").alias("support")).where(F.col("support") >= least)
    from pyspark.sql import Window

    best = F.row_number().over(Window.partitionBy("field").orderBy(F.desc("support"), "path"))
    return hits.withColumn("r", best).where(F.col("r") <= top).drop("r")
