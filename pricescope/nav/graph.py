"""Page graphs over captured pages, page fingerprints, and the worked program of four page classes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .program import Call, DbLoop, Extract, PageClass, Program, Recurse

FEATURES = ("n_a", "n_li", "n_p", "n_form", "n_table", "text_len", "has_next")


def host(url: Column) -> Column:
    return F.regexp_extract(url, r"^[a-z]+://([^/?#:]+)", 1)


def page_edges(pages: DataFrame) -> DataFrame:
    """(src_page, role, dst_page, ord): within a host, next is the following page, detail every page from the first one."""
    p = pages.select("page_id", host(F.col("url")).alias("host"))
    w = Window.partitionBy("host").orderBy("page_id")
    ordered = p.withColumns({"nxt": F.lead("page_id").over(w), "ord": F.row_number().over(w)})
    firsts = p.groupBy("host").agg(F.min("page_id").alias("src_page"))
    following = ordered.where("nxt is not null").select(F.col("page_id").alias("src_page"), F.lit("next").alias("role"), F.col("nxt").alias("dst_page"), F.lit(1).alias("ord"))
    detail = ordered.join(firsts, "host").select("src_page", F.lit("detail").alias("role"), F.col("page_id").alias("dst_page"), "ord")
    return following.unionByName(detail)


def link_depths(edges: DataFrame, starts: DataFrame) -> DataFrame:
    """(start, page_id, depth) along next links by path doubling: rounds grow with the logarithm of the longest chain."""
    from ..io.store import stored

    hop = edges.where("role = 'next'").select(F.col("src_page").alias("s"), F.col("dst_page").alias("d"))
    found = stored(starts.select(F.col("page_id").alias("start"), "page_id", F.lit(0).alias("depth")), "depth")
    step, reach = stored(hop, "hop"), 1
    while not step.isEmpty():
        ahead = found.join(step, F.col("page_id") == F.col("s")).select("start", F.col("d").alias("page_id"), (F.col("depth") + reach).alias("depth"))
        found = stored(found.unionAll(ahead), "depth")
        step = stored(step.alias("x").join(step.alias("y"), F.col("x.d") == F.col("y.s")).select(F.col("x.s").alias("s"), F.col("y.d").alias("d")), "hop")
        reach *= 2
    return found


def fingerprint(pages: DataFrame) -> DataFrame:
    """page_id and capped counts of tags and text, in built-in functions."""
    n = lambda tag: F.least(F.lit(50), F.regexp_count("html", F.lit(rf"<{tag}[ >]"))).cast("int")
    text = F.length(F.regexp_replace("html", "<[^>]*>", ""))
    return pages.select(
        "page_id", n("a").alias("n_a"), n("li").alias("n_li"), n("p").alias("n_p"), n("form").alias("n_form"), n("table").alias("n_table"),
        F.least(F.lit(50), F.floor(text / 500)).cast("int").alias("text_len"), F.col("html").contains('rel="next"').cast("int").alias("has_next"),
    )


def class_fingerprints(samples: DataFrame) -> DataFrame:
    """Mean features, in thousandths, of sample pages (cls, features); a wrapper has few classes."""
    return samples.groupBy("cls").agg(*[F.expr(f"cast(sum({f}) * 1000 div count(*) as bigint)").alias(f) for f in FEATURES])


def best_class(prints: DataFrame, classes: DataFrame) -> DataFrame:
    """(page_id, best_class, distance): least L1 distance, ties by class name. Classes are a program's few, so they are broadcast."""
    c = classes.withColumnsRenamed({f: f"c_{f}" for f in FEATURES})
    distance = sum((F.abs(F.col(f) * 1000 - F.col(f"c_{f}")) for f in FEATURES), F.lit(0)).cast("long")
    met = prints.crossJoin(F.broadcast(c)).groupBy("page_id").agg(F.min(F.struct(distance.alias("distance"), F.col("cls"))).alias("s"))
    return met.select("page_id", F.col("s.cls").alias("best_class"), F.col("s.distance").alias("distance"))


def four_class_program(options: DataFrame | None = None, cap: int = 100, cap_mode: str = "prose") -> Program:
    """Start leads to overviews; an overview opens each detail page and the next overview; a detail page is a record and loops over its options."""
    detail = (Extract("record"),) if options is None else (Extract("record"), DbLoop(options, "option", "option", "options"))
    return Program(
        (
            PageClass("start", (Call("overview"),), {"alert": "ok"}),
            PageClass("overview", (Recurse("detail", "details"), Recurse("next", "overview"))),
            PageClass("details", detail),
            PageClass("options", (Extract("option"),)),
        ),
        "start", capped="record", cap=cap, cap_mode=cap_mode,
    )


def four_class_walk(parts: DataFrame, snap: DataFrame, cap: int = 100) -> DataFrame:
    """The worked program's answer on the star tables: a tuple is a brand, its detail pages are parts in link order (at most cap),
    their options are the current offers: tuple_id, record, position, channel, cents, memory, cpu."""
    w = Window.partitionBy("p_brand").orderBy("p_partkey")
    records = parts.withColumn("at", F.row_number().over(w)).where(F.col("at") <= cap)
    return records.join(snap, F.col("p_partkey") == F.col("product"), "left").select(
        F.col("p_brand").alias("tuple_id"), F.col("p_partkey").alias("record"), F.col("at").cast("long").alias("position"), "channel", "cents", F.col("p_size").cast("long").alias("memory"), F.col("p_type").alias("cpu")
    )


def nest(walk: DataFrame) -> DataFrame:
    """(tuple_id, record, options): the nested form of the walk."""
    option = F.struct("channel", "cents", "memory", "cpu")
    return walk.groupBy("tuple_id", "record", "position").agg(F.array_sort(F.collect_list(F.when(F.col("channel").isNotNull(), option))).alias("options"))
