"""Field similarities in whole per-mille, comparison vectors, weights and decisions."""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf
from pyspark.sql.types import LongType

from .blocking import sim_permille

WEIGHTS = {"name": 500, "brand": 200, "size": 200, "price": 100}
THRESHOLD, REVIEW = 750, 600


def _jaro_winkler(a: str, b: str) -> int:
    if a == b:
        return 1000
    reach = max(0, max(len(a), len(b)) // 2 - 1)
    used, hits = [False] * len(b), []
    for i, x in enumerate(a):
        for j in range(max(0, i - reach), min(len(b), i + reach + 1)):
            if not used[j] and b[j] == x:
                used[j] = True
                hits.append((i, j))
                break
    if not hits:
        return 0
    seen = [b[j] for j in range(len(b)) if used[j]]
    moved = sum(a[i] != y for (i, _), y in zip(hits, seen)) // 2
    m = len(hits)
    jaro = (m / len(a) + m / len(b) + (m - moved) / m) / 3
    same = 0
    while same < min(4, len(a), len(b)) and a[same] == b[same]:
        same += 1
    return round(1000 * (jaro + same * 0.1 * (1 - jaro)))


@pandas_udf(LongType())
def jaro_winkler(a: pd.Series, b: pd.Series) -> pd.Series:
    """Arrow batches; the one metric that built-in functions can't say."""
    return pd.Series([None if x is None or y is None else _jaro_winkler(x, y) for x, y in zip(a, b)], dtype="Int64")


def grams(text: Column, n: int = 2) -> Column:
    return F.when(F.length(text) >= n, F.array_distinct(F.transform(F.sequence(F.lit(1), F.length(text) - n + 1), lambda i: F.substring(text, i, n)))).otherwise(F.array(text))


def _ratio(part: Column, whole: Column) -> Column:
    return F.when(whole == 0, F.lit(1000)).otherwise(F.floor(part * 1000 / whole)).cast("long")


def similarity(a: Column, b: Column, metric: str) -> Column:
    """exact, levenshtein, jaro_winkler, jaccard (words), dice (2-grams), cosine (word counts), prefix, soundex; null if either is null."""
    if metric == "exact":
        s = F.when(a == b, 1000).otherwise(0).cast("long")
    elif metric == "levenshtein":
        s = sim_permille(a, b)
    elif metric == "jaro_winkler":
        return jaro_winkler(a, b)
    elif metric == "jaccard":
        x, y = F.array_distinct(F.split(a, " ")), F.array_distinct(F.split(b, " "))
        s = _ratio(F.size(F.array_intersect(x, y)), F.size(F.array_union(x, y)))
    elif metric == "dice":
        x, y = grams(a), grams(b)
        s = _ratio(2 * F.size(F.array_intersect(x, y)), F.size(x) + F.size(y))
    elif metric == "cosine":
        count = lambda w, t: F.size(F.filter(w, lambda u: u == t))
        x, y = F.split(a, " "), F.split(b, " ")
        dot = lambda p, q: F.aggregate(F.array_distinct(p), F.lit(0), lambda acc, t: acc + count(p, t) * count(q, t))
        s = F.floor(dot(x, y) * 1000 / F.sqrt(dot(x, x) * dot(y, y))).cast("long")
    elif metric == "prefix":
        s = F.when(F.substring(a, 1, 4) == F.substring(b, 1, 4), 1000).otherwise(0).cast("long")
    elif metric == "soundex":
        s = F.when(F.soundex(a) == F.soundex(b), 1000).otherwise(0).cast("long")
    else:
        raise ValueError(f"no such metric: {metric}")
    return F.when(a.isNotNull() & b.isNotNull(), s)


def num_sim(a: Column, b: Column, tolerance: int = 10) -> Column:
    """1000 for equal numbers, falling to 0 where they differ by so many percent of the greater."""
    s = F.greatest(F.lit(0), 1000 - F.floor(F.abs(a - b) * 100_000 / (F.greatest(F.abs(a), F.abs(b)) * tolerance)))
    return F.when(a.isNotNull() & b.isNotNull(), F.when(a == b, 1000).otherwise(s).cast("long"))


def unit_sim(a: Column, b: Column, tolerance: int = 10) -> Column:
    """Of (name, value, unit) triples: values as numbers if units agree, else 0."""
    return F.when(a["unit"] == b["unit"], num_sim(a["value"], b["value"], tolerance)).otherwise(F.when(a.isNotNull() & b.isNotNull(), 0)).cast("long")


def compare(pairs: DataFrame, records: DataFrame, name_metric: str = "levenshtein") -> DataFrame:
    """(a, b, name, brand, size, price): two joins back to the records, cheap fields beside the costly one.

    Records are many, but their files can be small (they are made from a table that compresses well), so Spark would
    take them for something to broadcast through the driver; the hint has it sort and merge.
    """
    cols = ["rec_id", "nm", "words", "brand", "size_gb", "price_cents"]
    side = lambda p: records.select(*[F.col(c).alias(f"{p}_{c}") for c in cols]).hint("merge")
    both = pairs.join(side("l"), F.col("a") == F.col("l_rec_id")).join(side("r"), F.col("b") == F.col("r_rec_id"))
    text = "words" if name_metric in ("jaccard", "cosine") else "nm"
    return both.select(
        "a", "b", similarity(F.col(f"l_{text}"), F.col(f"r_{text}"), name_metric).alias("name"),
        similarity(F.lower("l_brand"), F.lower("r_brand"), "levenshtein").alias("brand"),
        similarity(F.col("l_size_gb"), F.col("r_size_gb"), "exact").alias("size"), num_sim(F.col("l_price_cents"), F.col("r_price_cents")).alias("price"),
    )


def weigh(vectors: DataFrame, weights: dict[str, int] | None = None) -> DataFrame:
    """Adds coefficient: the weighted mean over the fields that both sides have; null if there is none."""
    weights = weights or WEIGHTS
    top = sum((F.coalesce(F.col(f) * w, F.lit(0)) for f, w in weights.items()), F.lit(0))
    whole = sum((F.when(F.col(f).isNotNull(), w).otherwise(0) for f, w in weights.items()), F.lit(0))
    return vectors.withColumn("top", top).withColumn("whole", whole).withColumn("coefficient", F.when(F.col("whole") > 0, F.expr("cast(top div whole as bigint)"))).drop("top", "whole")


def prior_weights(labelled: DataFrame, duplicate_rate: float, levels: dict[str, int]) -> tuple[dict[str, tuple[float, float]], float]:
    """Log-odds from labelled vectors (column match): for each field, what agreement and disagreement are worth; and the prior."""
    out = {}
    agg = [F.count_if("match").alias("m"), F.count_if(~F.col("match")).alias("u")]
    for f, t in levels.items():
        agg += [F.count_if(F.col("match") & (F.col(f) >= t)).alias(f"m_{f}"), F.count_if(~F.col("match") & (F.col(f) >= t)).alias(f"u_{f}")]
    r = labelled.agg(*agg).first()  # one row
    for f in levels:
        m, u = (r[f"m_{f}"] + 0.5) / (r["m"] + 1), (r[f"u_{f}"] + 0.5) / (r["u"] + 1)
        out[f] = (math.log2(m / u), math.log2((1 - m) / (1 - u)))
    return out, math.log2(duplicate_rate / (1 - duplicate_rate))


def weigh_odds(vectors: DataFrame, odds: dict[str, tuple[float, float]], prior: float, levels: dict[str, int]) -> DataFrame:
    score = F.lit(prior)
    for f, (yes, no) in odds.items():
        score = score + F.when(F.col(f).isNull(), 0.0).when(F.col(f) >= levels[f], yes).otherwise(no)
    return vectors.withColumn("log_odds", score)


def decide(weighed: DataFrame, threshold: int = THRESHOLD, review: int | None = None, one_to_one: bool = False) -> DataFrame:
    """(a, b, coefficient, verdict): match, review (in the zone below the threshold), or nothing; with one_to_one only pairs that are each other's best."""
    low = threshold if review is None else review
    out = weighed.where(F.col("coefficient") >= low)
    out = out.select("a", "b", "coefficient", F.when(F.col("coefficient") >= threshold, "match").otherwise("review").alias("verdict"))
    if one_to_one:
        best_a = F.row_number().over(Window.partitionBy("a").orderBy(F.desc("coefficient"), "b")) == 1
        best_b = F.row_number().over(Window.partitionBy("b").orderBy(F.desc("coefficient"), "a")) == 1
        out = out.withColumn("x", best_a).withColumn("y", best_b).where("x and y").drop("x", "y")
    return out


def rule_match(vectors: DataFrame, rules: list[str]) -> DataFrame:
    """(a, b, rule): pairs that one of the boolean rules accepts, with the first that does."""
    first = F.coalesce(*[F.when(F.coalesce(F.expr(r), F.lit(False)), F.lit(i)) for i, r in enumerate(rules)])
    return vectors.withColumn("rule", first).where("rule is not null").select("a", "b", "rule")
