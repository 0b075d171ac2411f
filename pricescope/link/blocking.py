"""Which pairs to compare: multi-pass sorted neighbourhoods with adaptive breaks, and the plainer ways it competes with.

Nothing here sorts a table in one task: records are dealt by ranges of the key, each range is scanned alone, and a small
frame with one row a range carries numbers over the edges.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..io.store import stored

THETA, WIDTH, B_MAX = 700, 5, 200


def key_a() -> Column:
    return F.concat(F.lower(F.coalesce("brand", F.lit(""))), F.lpad(F.coalesce(F.col("size_gb").cast("string"), F.lit("")), 3, "0"), "nm")


def key_c() -> Column:
    return F.concat(F.lpad(F.coalesce(F.col("size_gb").cast("string"), F.lit("")), 3, "0"), "nm", F.lower(F.coalesce("brand", F.lit(""))))


def sim_permille(a: Column, b: Column) -> Column:
    """1000 for equal texts, 0 for nothing in common; whole numbers. Two empty texts are equal."""
    longest = F.greatest(F.length(a), F.length(b))
    return F.when(longest == 0, F.lit(1000)).otherwise(F.lit(1000) - F.floor(F.levenshtein(a, b) * 1000 / longest)).cast("long")


def _ranges(records: DataFrame, key: Column, ranges: int | None) -> DataFrame:
    """rec_id, portal, k, pid: dealt by (k, rec_id) and written, so the ranges stay what they are."""
    lean = records.select("rec_id", "portal", key.alias("k"))
    n = ranges or int(records.sparkSession.conf.get("spark.sql.shuffle.partitions", "200"))
    return stored(lean.repartitionByRange(n, "k", "rec_id").withColumn("pid", F.spark_partition_id()), "ranges")


def _over_edges(local: DataFrame, count: Column) -> DataFrame:
    """pid -> base: what all earlier ranges count. One row a range."""
    per = local.groupBy("pid").agg(count.alias("n"))
    before = Window.orderBy("pid").rowsBetween(Window.unboundedPreceding, -1)
    return per.select("pid", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))


def adaptive_blocks(records: DataFrame, keys: dict[str, Column], theta: int = THETA, ranges: int | None = None, places: bool = False) -> DataFrame:
    """(pass, block, rec_id, portal): in each key's order, a record too unlike the one before it opens a block.

    places: also the record's place in the key's order, for windows in blocks that are too large.
    """
    passes = []
    for name, key in keys.items():
        dealt = _ranges(records, key, ranges)
        w = Window.partitionBy("pid").orderBy("k", "rec_id")
        local = dealt.withColumn("prev", F.lag("k").over(w)).withColumn("first", F.row_number().over(w) == 1)
        edges = dealt.groupBy("pid").agg(F.min(F.struct("k", "rec_id"))["k"].alias("first_k"), F.max(F.struct("k", "rec_id"))["k"].alias("last_k"))
        edges = edges.withColumn("before_k", F.lag("last_k").over(Window.orderBy("pid"))).select("pid", "before_k")
        local = local.join(F.broadcast(edges), "pid")  # one row a range
        before = F.when(F.col("first"), F.col("before_k")).otherwise(F.col("prev"))
        local = local.withColumn("opens", (before.isNull() | (sim_permille(before, F.col("k")) < theta)).cast("long"))
        local = local.withColumn("run", F.sum("opens").over(w))
        base = _over_edges(local, F.sum("opens"))
        place = [F.struct("k", "rec_id").alias("place")] if places else []
        passes.append(local.join(F.broadcast(base), "pid").select(F.lit(name).alias("pass"), (F.col("base") + F.col("run")).cast("long").alias("block"), "rec_id", "portal", *place))
    return reduce(DataFrame.unionAll, passes)


def adaptive_blocks_one_window(records: DataFrame, keys: dict[str, Column], theta: int = THETA) -> DataFrame:
    """The same in one task, to hold the distributed form against."""
    passes = []
    for name, key in keys.items():
        w = Window.orderBy("k", "rec_id")
        local = records.select("rec_id", "portal", key.alias("k")).withColumn("prev", F.lag("k").over(w))
        local = local.withColumn("opens", (F.col("prev").isNull() | (sim_permille(F.col("prev"), F.col("k")) < theta)).cast("long"))
        passes.append(local.select(F.lit(name).alias("pass"), F.sum("opens").over(w).cast("long").alias("block"), "rec_id", "portal"))
    return reduce(DataFrame.unionAll, passes)


def refine_by_head(blocks: DataFrame, records: DataFrame, keys: dict[str, Column], theta: int = THETA) -> DataFrame:
    """Blocks in which every record is near the block's first one, not only its neighbour: a scan of each block."""
    keyed = reduce(DataFrame.unionAll, [records.select("rec_id", F.lit(n).alias("pass"), k.alias("k")) for n, k in keys.items()])

    def scan(acc: Column, x: Column) -> Column:
        far = acc["head"].isNull() | (sim_permille(acc["head"], x["k"]) < theta)
        sub = acc["sub"] + far.cast("int")
        return F.struct(
            F.when(far, x["k"]).otherwise(acc["head"]).alias("head"), sub.alias("sub"),
            F.concat(acc["out"], F.array(F.struct(x["rec_id"].alias("rec_id"), x["portal"].alias("portal"), sub.alias("sub")))).alias("out"),
        )

    start = F.struct(F.lit(None).cast("string").alias("head"), F.lit(0).alias("sub"), F.array().cast("array<struct<rec_id:bigint,portal:string,sub:int>>").alias("out"))
    rows = blocks.join(keyed, ["pass", "rec_id"]).groupBy("pass", "block").agg(F.array_sort(F.collect_list(F.struct("k", "rec_id", "portal"))).alias("rs"))
    return rows.select("pass", "block", F.inline(F.aggregate("rs", start, scan)["out"])).select("pass", "block", "sub", "rec_id", "portal")


def candidate_pairs(blocks: DataFrame, prepartition: bool = True, b_max: int | None = B_MAX, width: int = WIDTH) -> DataFrame:
    """(a, b), a < b: records that share a block in a pass; not of one portal, with prepartition.

    In blocks over b_max, only records at most width - 1 apart in the key's order are paired (that of rec_id, if blocks
    come without places), so the number of pairs is linear in records; capped_blocks() tells which these are, and
    b_max=None pairs all.
    """
    sized = blocks.join(blocks.groupBy("pass", "block").agg(F.count("*").alias("n")), ["pass", "block"])
    other = F.col("pa") != F.col("pb") if prepartition else F.lit(True)
    normal = sized if b_max is None else sized.where(F.col("n") <= b_max)
    left = normal.select("pass", "block", F.col("rec_id").alias("a"), F.col("portal").alias("pa"))
    right = normal.select("pass", "block", F.col("rec_id").alias("b"), F.col("portal").alias("pb"))
    pairs = left.join(right, ["pass", "block"]).where((F.col("a") < F.col("b")) & other).select("a", "b")
    if b_max is not None:
        large = sized.where(F.col("n") > b_max).withColumn("at", F.row_number().over(Window.partitionBy("pass", "block").orderBy("place" if "place" in blocks.columns else "rec_id")))
        pairs = pairs.unionAll(_near(large, ["pass", "block"], width, prepartition))
    return pairs.distinct()


def capped_blocks(blocks: DataFrame, b_max: int = B_MAX) -> DataFrame:
    return blocks.groupBy("pass", "block").agg(F.count("*").alias("n")).where(F.col("n") > b_max)


def _near(numbered: DataFrame, within: list[str], width: int, prepartition: bool) -> DataFrame:
    """Pairs at most width - 1 apart in at, by an equi-join on the place that each row reaches."""
    left = numbered.select(*within, F.explode(F.sequence(F.col("at") + 1, F.col("at") + width - 1)).alias("at"), F.col("rec_id").alias("x"), F.col("portal").alias("px"))
    right = numbered.select(*within, "at", F.col("rec_id").alias("y"), F.col("portal").alias("py"))
    met = left.join(right, [*within, "at"])
    if prepartition:
        met = met.where("px <> py")
    return met.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b"))


def window_pairs(records: DataFrame, keys: dict[str, Column], width: int = WIDTH, prepartition: bool = True, ranges: int | None = None) -> DataFrame:
    """(a, b): the fixed-window form, records at most width - 1 apart in a key's order."""
    found = []
    for key in keys.values():
        dealt = _ranges(records, key, ranges)
        local = dealt.withColumn("run", F.row_number().over(Window.partitionBy("pid").orderBy("k", "rec_id")))
        base = _over_edges(local, F.count("*"))
        numbered = local.join(F.broadcast(base), "pid").withColumn("at", F.col("base") + F.col("run"))
        found.append(_near(numbered, [], width, prepartition))
    return reduce(DataFrame.unionAll, found).distinct()


def key_pairs(records: DataFrame, *key: Column, prepartition: bool = True) -> DataFrame:
    """(a, b): standard blocking, equal keys. Records whose key has a null meet nobody. The hint: see compare()."""
    names = [f"_k{i}" for i in range(len(key))]
    keyed = records.select("rec_id", "portal", *[k.alias(n) for k, n in zip(key, names)])
    left, right = keyed.withColumnsRenamed({"rec_id": "a", "portal": "pa"}), keyed.withColumnsRenamed({"rec_id": "b", "portal": "pb"})
    met = left.join(right.hint("merge"), names).where("a < b")
    return (met.where("pa <> pb") if prepartition else met).select("a", "b").distinct()


def key_classes(records: DataFrame, *key: Column, prepartition: bool = True) -> DataFrame:
    """(rec_id, portal, class_id, n_links): standard blocking without writing out its pairs, for keys that many records share.

    class_id is the least record of that key. Two records are a pair of key_pairs() if, and only if, they have one class_id
    and, with prepartition, two portals; n_links counts each record's. Records whose key has a null are alone.
    """
    names = [f"_k{i}" for i in range(len(key))]
    keyed = records.select("rec_id", "portal", *[k.alias(n) for k, n in zip(key, names)])
    own = keyed.dropna(subset=names).groupBy(*names, "portal").agg(F.count("*").alias("n"), F.min("rec_id").alias("m"))
    with_portal = F.sum(F.when(F.col("portal").isNotNull(), F.col("n")))
    all_ = own.groupBy(*names).agg((with_portal if prepartition else F.sum("n")).alias("all"), F.min("m").alias("class_id"))
    links = F.when(F.col("portal").isNotNull(), F.col("all") - F.col("n")) if prepartition else F.col("all") - 1
    each = own.join(all_.hint("merge"), names).select(*[F.col(n).alias(f"c{n}") for n in names], F.col("portal").alias("c"), "class_id", links.alias("n_links"))
    same = F.col("portal").eqNullSafe(F.col("c"))
    for n in names:
        same = same & (F.col(n) == F.col(f"c{n}"))
    met = keyed.join(each.hint("merge"), same, "left")
    return met.select("rec_id", "portal", F.coalesce("class_id", "rec_id").alias("class_id"), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"))


def all_pairs(records: DataFrame, prepartition: bool = True) -> DataFrame:
    """(a, b): the quadratic alternative, for small tables only."""
    left = records.select(F.col("rec_id").alias("a"), F.col("portal").alias("pa"))
    right = records.select(F.col("rec_id").alias("b"), F.col("portal").alias("pb"))
    met = left.join(right, F.col("a") < F.col("b"))
    return (met.where("pa <> pb") if prepartition else met).select("a", "b")


def n_all_pairs(records: DataFrame, prepartition: bool = True) -> DataFrame:
    """How many pairs that would be, from counts by portal."""
    n = records.groupBy("portal").agg(F.count("*").alias("n"))
    total = n.agg(F.sum("n").alias("t"), F.sum(F.col("n") * F.col("n")).alias("s"))
    return total.select(F.expr("(t * t - s) div 2" if prepartition else "t * (t - 1) div 2").alias("n_pairs"))
