"""SQL names for the library's functions."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf
from pyspark.sql.types import IntegerType, StringType, StructType

from .io import site_source
from .link.similarity import jaro_winkler


@udtf(returnType=StructType().add("node_id", IntegerType()).add("parent_id", IntegerType()).add("tag", StringType()).add("path", StringType()).add("text", StringType()))
class ParseDom:
    def eval(self, html: str):
        from .extract.dom import parse

        for n in parse(html):
            yield n.id, n.parent, n.tag, n.path, n.text


@udtf(returnType=StructType().add("at", IntegerType()).add("token", StringType()))
class Tokens:
    def eval(self, text: str, pattern: str):
        import re

        for i, m in enumerate(re.finditer(pattern, text or "")):
            yield i, m.group(0)


def register(spark: SparkSession) -> None:
    """Functions clean_ws, checksum, sim_permille, code_valid, jaro_winkler, tables parse_dom and tokens, sources site_pages and price_outbox."""
    spark.udtf.register("parse_dom", ParseDom)
    spark.udtf.register("tokens", Tokens)
    spark.udf.register("jaro_winkler", jaro_winkler)
    for text in (
        "clean_ws(x string) returns string return trim(regexp_replace(x, '\\\\s+', ' '))",
        "checksum(x string) returns string return md5(x)",
        "sim_permille(a string, b string) returns bigint return case when greatest(length(a), length(b)) = 0 then 1000 else 1000 - 1000 * levenshtein(a, b) div greatest(length(a), length(b)) end",
        "code_valid(c string) returns boolean return coalesce(c rlike '^[0-9]{13}$' and aggregate(sequence(1, 13), 0, (acc, i) -> acc + try_cast(substr(c, i, 1) as int) * (case when i % 2 = 0 then 3 else 1 end)) % 10 = 0, false)",
    ):
        spark.sql(f"create or replace temporary function {text}")
    site_source.register(spark)
