"""Mixing sources to target weights by weighted reservoir keys, with native functions only.

Each document draws an exponential key, -ln(u) / quality, from a hash of its doc_id; within a source
the least keys come first (Efraimidis-Spirakis). A source's target is cut into complete epochs, which
take every document, and a fraction, which takes documents in key order until the budget is spent.

The prefix sum needs no sorted source: keys fall into fixed buckets, an aggregate sums sizes by source
and bucket, and only the bucket in which a source's budget ends is ordered row by row. A source with a
third of all rows so sorts 1/4096 of them.

Nulls: a null text has size 0; null sources are one source, ordered last; a null doc_id draws the key of
the empty string. Rows that share doc_id and text are interchangeable and ordered by a hash of the text.
A source whose documents have no words gets target 0. mixed_documents() keeps all columns, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, stored, table

WEIGHTS = (3, 1, 2)
SHARE, MOST_EPOCHS = 1.5, 2
BUCKETS = 4096


def quality(size: Column) -> Column:
    """The default quality weight: short fragments are less likely to be taken; 200 words and more weigh 1."""
    return F.greatest(F.lit(0.1), F.least(F.lit(1.0), size / F.lit(200.0)))


def draw(doc_id: Column, seed: int) -> Column:
    """Uniform in (0, 1) from md5, so that any engine draws the same."""
    digest = F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(doc_id.cast("string"), F.lit(""))))
    return (F.conv(F.substring(digest, 1, 12), 16, 10).cast("double") + 0.5) / float(1 << 48)


def targets(sources: DataFrame, weights=WEIGHTS, share: float = SHARE, most: float = MOST_EPOCHS) -> DataFrame:
    """source, source_size -> target. One row a source; a stated share of all sizes, dealt by weight.

    Its windows hold all sources in one task, a few numbers each: millions of them fit. Water filling: sources are ordered by size over weight; a source is full if, at its own level, all smaller
    ones being full, the rest would overflow it. Prefix sums over the ordered sources say how many are full.
    """
    n = len(weights)
    by_name = Window.orderBy(F.col("source").isNull(), F.encode(F.col("source"), "UTF-8"))
    pos = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.pmod(F.row_number().over(by_name) - 1, F.lit(n)) + 1).cast("int"))
    everywhere = Window.partitionBy()
    s = sources.withColumn("weight", pos).withColumn("level", F.col("source_size") * most / F.col("weight"))
    upto = Window.orderBy("level", F.col("source").isNull(), F.encode(F.col("source"), "UTF-8")).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    s = s.withColumn("budget", F.sum("source_size").over(everywhere) * share)
    s = s.withColumn("filled", F.coalesce(F.sum(F.col("source_size") * most).over(upto), F.lit(0.0)))
    s = s.withColumn("left_weight", F.sum("weight").over(everywhere) - F.sum("weight").over(upto) + F.col("weight"))
    s = s.withColumn("open_level", (F.col("budget") - F.col("filled") + F.col("source_size") * most) / F.col("left_weight"))
    water = F.max(F.when(F.col("open_level") <= F.col("level"), F.col("open_level"))).over(everywhere)
    s = s.withColumn("water", water)
    return s.withColumn("target", F.least(F.col("source_size") * most, F.coalesce(F.col("water") * F.col("weight"), F.col("source_size") * most)))


def mix(docs: DataFrame, *, weights=WEIGHTS, share: float = SHARE, most: float = MOST_EPOCHS, seed: int = 7, boundary: str = "cut") -> DataFrame:
    """doc_id, source, tie (hash of the text), size, source_size, target, epochs, extra, taken: a row for each row of docs.

    boundary: what becomes of the document in which the budget ends: "cut" takes only the words that are left,
    "whole" takes it whole if that comes nearer to the target than leaving it.
    """
    if boundary not in ("cut", "whole"):
        raise ValueError(f"no such boundary: {boundary}")
    size = F.coalesce(F.regexp_count("text", F.lit(WORD)), F.lit(0)).cast("long")
    lean = docs.select("doc_id", "source", size.alias("size"), F.xxhash64("text").alias("tie"))
    lean = lean.withColumn("key", -F.ln(draw(F.col("doc_id"), seed)) / quality(F.col("size")))
    # -ln(u) is exponential and 1 - exp(-key) uniform for quality 1: buckets are about equally full.
    lean = lean.withColumn("bucket", F.floor((1 - F.exp(-F.col("key"))) * BUCKETS).cast("int"))
    lean = stored(lean, "mix")
    cells = lean.groupBy("source", "bucket").agg(F.sum("size").alias("cell"))
    sums = targets(cells.groupBy("source").agg(F.sum("cell").alias("source_size")), weights, share, most)
    sums = sums.withColumn("epochs", F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0))
    sums = sums.withColumn("part", F.round(F.col("target") - F.col("epochs") * F.col("source_size")).cast("long"))
    sums = sums.select(F.xxhash64("source").alias("sk"), F.col("source").alias("s"), "source_size", "target", "epochs", "part")
    before = F.sum("cell").over(Window.partitionBy("source").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1))
    cells = cells.withColumn("before", F.coalesce(before, F.lit(0)))
    plan = cells.join(sums, F.col("source").eqNullSafe(F.col("s"))).select(
        F.col("source").alias("ps"), F.col("bucket").alias("pb"), "source_size", "target", "epochs", "part", "before", "cell",
        ((F.col("before") < F.col("part")) & (F.col("before") + F.col("cell") > F.col("part"))).alias("ends"),
    )
    rows = lean.join(plan, F.col("source").eqNullSafe(F.col("ps")) & (F.col("bucket") == F.col("pb")))
    in_cell = Window.partitionBy("source", "bucket").orderBy("key", "doc_id", "tie").rowsBetween(Window.unboundedPreceding, -1)
    ending = rows.where("ends").withColumn("at", F.col("before") + F.coalesce(F.sum("size").over(in_cell), F.lit(0)))
    rest = F.greatest(F.lit(0), F.col("part") - F.col("at"))
    some = F.least(F.col("size"), rest) if boundary == "cut" else F.when(rest * 2 >= F.col("size"), F.col("size")).otherwise(0)
    ending = ending.withColumn("extra", F.when(rest > 0, some).otherwise(0))
    whole = rows.where("not ends").withColumn("extra", F.when(F.col("before") + F.col("cell") <= F.col("part"), F.col("size")).otherwise(0))
    cols = ["doc_id", "source", "tie", "size", "source_size", "target", "epochs", "extra"]
    return whole.select(*cols).unionAll(ending.select(*cols)).withColumn("taken", (F.col("epochs") * F.col("size") + F.col("extra")).cast("long"))


def mixed_documents(docs: DataFrame, **options) -> DataFrame:
    """The mix itself: docs' rows, each as often as it is taken; a document that isn't taken is absent.

    Whole documents only. Copies of one doc_id and text are taken alike: the row draws them together.
    """
    take = mix(docs, boundary="whole", **options)
    # a document without words takes no budget: its epochs count as for others
    take = take.select(F.col("doc_id").alias("td"), F.col("tie").alias("tt"), (F.col("epochs") + (F.col("extra") > 0).cast("long")).cast("int").alias("n"))
    take = take.groupBy("td", "tt").agg(F.max("n").alias("n"))
    rows = docs.select(F.struct("*").alias("row"), F.xxhash64("text").alias("own"))
    both = rows.join(take, F.col("row.doc_id").eqNullSafe(F.col("td")) & (F.col("own") == F.col("tt")))
    return both.select("row", F.explode(F.array_repeat(F.lit(0), F.col("n"))).alias("copy")).select("row.*")


def op4_mixing(spark, sf_dir: str) -> DataFrame:
    return mix(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


#: The same in DuckDB: one window over each source instead of buckets.
SQL = r"""
with d as (
  select doc_id, source, text, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::bigint as size from documents
), k as (
  select *, -ln((('0x' || substr(md5('7:' || coalesce(doc_id::varchar, '')), 1, 12))::bigint::double + 0.5) / 281474976710656.0)
            / greatest(0.1, least(1.0, size / 200.0)) as key
  from d
), s as (
  select source, sum(size)::double as source_size,
         [3.0, 1.0, 2.0][((row_number() over (order by source is null, encode(source)) - 1) % 3 + 1)::int]::double as weight
  from k group by source
), l as (
  select *, source_size * 2 / weight as level, sum(source_size) over () * 1.5 as budget, source is null as last, encode(source) as code from s
), w as (
  select *, (budget - sum(source_size * 2) over up + source_size * 2) / (sum(weight) over () - sum(weight) over up + weight) as open_level
  from l window up as (order by level, last, code rows between unbounded preceding and current row)
), t as (
  select *, least(source_size * 2, coalesce(max(case when open_level <= level then open_level end) over () * weight, source_size * 2)) as target from w
), e as (
  select source, source_size, target, case when source_size > 0 then floor(target / source_size) else 0 end as epochs from t
), p as (
  select k.doc_id, k.size, e.source_size, e.target, e.epochs, round(e.target - e.epochs * e.source_size)::bigint as part,
         coalesce(sum(k.size) over (partition by k.source order by k.key, k.doc_id rows between unbounded preceding and 1 preceding), 0) as begun
  from k join e on k.source is not distinct from e.source
)
select doc_id, size, source_size::bigint as source_size, target,
       (epochs * size + greatest(0, least(size, part - begun)))::bigint as taken
from p
"""
