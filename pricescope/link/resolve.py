"""From matched pairs to entities and fused records; codes, synonyms, tuning and measures."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..io.store import stored
from . import blocking, similarity
from .normalize import code_valid, normalize


def entities(matches: DataFrame, records: DataFrame, most_rounds: int = 60) -> DataFrame:
    """(rec_id, entity): the least record that links reach. Two-phase star contraction, written each round, until nothing changes."""
    now = stored(matches.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct(), "links")
    mark = None
    for _ in range(most_rounds):
        seen = now.agg(F.count("*"), F.sum("u"), F.sum("v"), F.bit_xor(F.xxhash64("u", "v"))).first()
        if seen[0] == 0 or seen == mark:
            break
        mark = seen
        both = now.union(now.select("v", "u"))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        down = large.groupBy("u").agg(F.min("v").alias("m"))
        ends = F.array(F.struct(F.col("u").alias("p"), F.col("m").alias("q")), F.struct(F.col("v").alias("p"), F.col("m").alias("q")))
        small = large.join(down, "u").select(F.inline(ends)).where("p <> q").distinct()
        now = stored(small.select(F.col("p").alias("u"), F.col("q").alias("v")), "links")
    else:
        raise RuntimeError(f"entities haven't settled after {most_rounds} rounds")
    return records.select("rec_id").join(now.hint("merge"), F.col("rec_id") == F.col("u"), "left").select("rec_id", F.coalesce("v", "rec_id").alias("entity"))


def fuse(records: DataFrame, entity: DataFrame, fields: list[str], policy: str = "union") -> DataFrame:
    """One row an entity: chosen values, and all alternatives of every field, sorted, so no value is lost.

    policy of the chosen value: union (the least), longest, most_frequent, newest (greatest rec_id); ties by value.
    """
    own = records.join(entity.hint("merge"), "rec_id")
    aggs: list[Column] = [F.count("*").alias("n_records"), F.array_sort(F.collect_set("portal")).alias("sources")]
    for f in fields:
        value = F.col(f)
        aggs.append(F.array_sort(F.collect_set(value)).alias(f"{f}_all"))
        if policy == "union":
            aggs.append(F.min(value).alias(f))
        elif policy == "longest":
            aggs.append(F.max(F.when(value.isNotNull(), F.struct(F.length(value.cast("string")).alias("n"), value.alias("v"))))["v"].alias(f))
        elif policy == "newest":
            aggs.append(F.max(F.when(value.isNotNull(), F.struct(F.col("rec_id").alias("n"), value.alias("v"))))["v"].alias(f))
        elif policy == "most_frequent":
            aggs.append(F.mode(value, True).alias(f))
        else:
            raise ValueError(f"no such policy: {policy}")
    return own.groupBy("entity").agg(*aggs)


def fusion_retention(records: DataFrame, entity: DataFrame, fused: DataFrame, fields: list[str]) -> DataFrame:
    """(field, n_values, n_kept): distinct values of each entity, before and after fusion."""
    own = records.join(entity.hint("merge"), "rec_id")
    out = None
    for f in fields:
        before = own.where(F.col(f).isNotNull()).select("entity", f).distinct().agg(F.count("*").alias("n_values"))
        after = fused.agg(F.sum(F.size(f"{f}_all")).cast("long").alias("n_kept"))
        row = before.crossJoin(after).select(F.lit(f).alias("field"), "n_values", "n_kept")
        out = row if out is None else out.unionAll(row)
    return out


def code_pairs(records: DataFrame, prepartition: bool = True) -> DataFrame:
    """(a, b): equal valid codes. Records without one are filtered before the join, so no null key gathers in a task."""
    return blocking.key_pairs(records.where(code_valid(F.col("code"))), F.col("code"), prepartition=prepartition)


def learn_synonyms(matches: DataFrame, records: DataFrame, least: int = 5) -> DataFrame:
    """(variant, canonical, support): where matched names differ in one word each, the rarer word stands for the more frequent one."""
    w = records.select("rec_id", F.filter(F.split("words", " "), lambda t: t != "").alias("ws"))
    counts = w.select(F.explode("ws").alias("t")).groupBy("t").agg(F.count("*").alias("n"))
    both = matches.join(w.withColumnsRenamed({"rec_id": "a", "ws": "wa"}), "a").join(w.withColumnsRenamed({"rec_id": "b", "ws": "wb"}), "b")
    both = both.select(F.array_except("wa", "wb").alias("x"), F.array_except("wb", "wa").alias("y")).where("size(x) = 1 and size(y) = 1")
    both = both.select(F.get("x", F.lit(0)).alias("x"), F.get("y", F.lit(0)).alias("y")).groupBy("x", "y").agg(F.count("*").alias("n"))
    named = both.join(counts.withColumnsRenamed({"t": "x", "n": "nx"}), "x").join(counts.withColumnsRenamed({"t": "y", "n": "ny"}), "y")
    first = (F.col("nx") > F.col("ny")) | ((F.col("nx") == F.col("ny")) & (F.col("x") < F.col("y")))
    out = named.select(F.when(first, F.col("y")).otherwise(F.col("x")).alias("variant"), F.when(first, F.col("x")).otherwise(F.col("y")).alias("canonical"), "n")
    return out.groupBy("variant", "canonical").agg(F.sum("n").alias("support")).where(F.col("support") >= least)


def tune_threshold(weighed: DataFrame, truth: DataFrame, grid: list[int]) -> DataFrame:
    """For each threshold: tp, fp, fn and F1 in per-mille. The grid is small; one conditional aggregate counts all of it."""
    n_true = truth.agg(F.count("*").alias("n_true"))
    marked = weighed.join(truth.withColumn("t", F.lit(True)).hint("merge"), ["a", "b"], "left").select("coefficient", F.coalesce("t", F.lit(False)).alias("t"))
    cells = [F.struct(F.lit(g).alias("threshold"), F.count_if((F.col("coefficient") >= g) & F.col("t")).alias("tp"), F.count_if((F.col("coefficient") >= g) & ~F.col("t")).alias("fp")) for g in grid]
    out = marked.agg(F.array(*cells).alias("cells")).crossJoin(n_true).select(F.inline("cells"), "n_true")
    return out.select("threshold", "tp", "fp", (F.col("n_true") - F.col("tp")).alias("fn"), F.expr("cast(2000 * tp div greatest(1, 2 * tp + fp + n_true - tp) as bigint)").alias("f1"))


def best_threshold(tuned: DataFrame) -> DataFrame:
    """The row with the greatest F1; ties go to the fewer false positives, then to the lower threshold."""
    return tuned.orderBy(F.desc("f1"), "fp", "threshold").limit(1)


def true_pairs(records: DataFrame) -> DataFrame:
    return blocking.key_pairs(records, F.col("true_id"))


def link_quality(pairs: DataFrame, truth: DataFrame, records: DataFrame) -> DataFrame:
    """One row: pairs found, true ones among them, all true pairs, all pairs; per-mille precision, recall, F1 and reduction ratio."""
    hit = pairs.select("a", "b").join(truth.withColumn("t", F.lit(1)).hint("merge"), ["a", "b"], "left").agg(F.count("*").alias("n_pairs"), F.count("t").alias("n_hit"))
    return _measures(hit, truth, records)


def key_quality(records: DataFrame, truth: DataFrame, *key: Column) -> DataFrame:
    """link_quality of all pairs that blocking.key_pairs() would give, from counts by key: none of them is written out.

    A true pair is among them if its records have one class, as their portals differ.
    """
    classes = blocking.key_classes(records, *key)
    n = classes.agg(F.expr("coalesce(sum(n_links), 0) div 2").alias("n_pairs"))
    side = lambda r: classes.select(F.col("rec_id").alias(r), F.col("class_id").alias(f"c{r}"), F.col("portal").alias(f"p{r}")).hint("merge")
    hit = truth.join(side("a"), "a").join(side("b"), "b").where("ca = cb and pa <> pb").agg(F.count("*").alias("n_hit"))
    return _measures(n.crossJoin(hit), truth, records)


def _measures(hit: DataFrame, truth: DataFrame, records: DataFrame) -> DataFrame:
    row = hit.crossJoin(truth.agg(F.count("*").alias("n_true"))).crossJoin(blocking.n_all_pairs(records).withColumnRenamed("n_pairs", "n_all"))
    return row.select(
        "n_pairs", "n_hit", "n_true", "n_all", F.expr("cast(1000 * n_hit div greatest(1, n_pairs) as bigint)").alias("precision"),
        F.expr("cast(1000 * n_hit div greatest(1, n_true) as bigint)").alias("recall"), F.expr("cast(2000 * n_hit div greatest(1, n_pairs + n_true) as bigint)").alias("f1"),
        F.expr("cast(1000000 - 1000000 * n_pairs div greatest(1, n_all) as bigint)").alias("reduction_ppm"),
    )


def duplicate_rate(truth: DataFrame, records: DataFrame) -> DataFrame:
    """True pairs in a million of all pairs."""
    return truth.agg(F.count("*").alias("n_true")).crossJoin(blocking.n_all_pairs(records)).select("n_true", "n_pairs", F.expr("cast(1000000 * n_true div n_pairs as bigint)").alias("ppm"))


@dataclass
class LinkConfig:
    keys: dict[str, Column] = field(default_factory=lambda: {"A": blocking.key_a(), "C": blocking.key_c()})
    theta: int = blocking.THETA
    b_max: int | None = blocking.B_MAX
    metric: str = "levenshtein"
    weights: dict[str, int] = field(default_factory=lambda: dict(similarity.WEIGHTS))
    threshold: int = similarity.THRESHOLD
    use_code: bool = True
    prepartition: bool = True
    synonyms: DataFrame | None = None


@dataclass
class LinkResult:
    records: DataFrame
    pairs: DataFrame
    matches: DataFrame
    entity: DataFrame
    fused: DataFrame


def hybrid_match(records: DataFrame, config: LinkConfig | None = None) -> DataFrame:
    """(a, b, via): code matches first; records that a code has placed don't go through the costly way."""
    c = config or LinkConfig()
    by_code = stored(code_pairs(records, c.prepartition), "by_code") if c.use_code else None
    rest = records
    if by_code is not None:
        placed = by_code.select(F.col("a").alias("rec_id")).union(by_code.select("b")).distinct()
        rest = records.join(placed, "rec_id", "left_anti")
    blocks = blocking.adaptive_blocks(rest, c.keys, c.theta, places=True)
    pairs = blocking.candidate_pairs(blocks, c.prepartition, c.b_max)
    found = similarity.decide(similarity.weigh(similarity.compare(pairs, rest, c.metric), c.weights), c.threshold).select("a", "b", F.lit("fields").alias("via"))
    return found if by_code is None else by_code.select("a", "b", F.lit("code").alias("via")).unionAll(found)


def link(feed: DataFrame, config: LinkConfig | None = None, fields: tuple[str, ...] = ("title", "brand", "size_gb", "code", "price_cents")) -> LinkResult:
    """Feeds to fused records, end to end."""
    c = config or LinkConfig()
    records = stored(normalize(feed, c.synonyms), "records")
    matches = stored(hybrid_match(records, c), "matches")
    entity = stored(entities(matches, records), "entity")
    return LinkResult(records, matches.select("a", "b"), matches, entity, fuse(records, entity, list(fields)))
