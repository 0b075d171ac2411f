"""Quality rules whose thresholds come from the corpus, native functions only.

Base measures come from the whole text. Four ratios (symbols, exclamation marks, repeated lines, repeated words) are
held against fences that each group of language and source sets itself. A mergeable quantile sketch is kept by group:
counts of bins, which add up under union and bound each quantile's error by one bin at any size. The fence is

    upper quantile + FENCE * max(upper quantile - median, what one event is worth in a document of median size).

The last term keeps a group in which nearly every document has a ratio of 0 from rejecting the first symbol it meets:
it is taken from the group's own sketch of sizes, so groups of long documents have tight fences and groups of short
ones loose fences. No threshold is fixed. The upper quantile is the upper quartile where junk may be a tenth of a group,
the upper decile where clean texts themselves have a long tail (UPPER). Groups of under LEAST_GROUP documents, whose
quantiles say little, take their language's fence, and languages of so few the fence of all, merged from the same bins.

Nulls: a null text has no words; null lang and source are groups of their own. Extra columns pass by unread, whatever
their names. Repeated rows count as often as they are there.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import SPACES, let, stored, table

FENCE, LEAST_GROUP, BINS = 16, 100, 10_000
#: Each ratio: what it is a share of, the quantile (numerator, denominator) that stands for the upper end, and how much one event counts
#: (a window that stands twice marks six words).
RATIOS = {"symbols": ("of_chars", (3, 4), 1), "bangs": ("of_chars", (3, 4), 1), "lines": ("of_lines", (9, 10), 1), "repeats": ("of_words", (9, 10), 6)}
UPPER = {name: quantile for name, (_, quantile, _) in RATIOS.items()}
SIZES = ("of_chars", "of_lines", "of_words")


def _repeat_words(words: Column) -> Column:
    """Words in 3-word windows that stand twice or more in the list.

    A hash of each window, with its place, is sorted to find windows that may repeat; only of these
    the words themselves are sorted and compared. Each repeated window then covers the words up to the next.
    """

    def many(w: Column) -> Column:
        hashes = F.transform(F.sequence(F.lit(1), F.size(w) - 2), lambda i: F.struct(F.xxhash64(w[i - 1], w[i], w[i + 1]).alias("h"), i.alias("i")))

        def twins(s: Column) -> Column:  # places whose sorted neighbour has the same first field
            def near(x: Column, k: Column) -> Column:
                left = F.when(k > 0, s[k - 1]["h"] == x["h"]).otherwise(False)
                right = F.when(k < F.size(s) - 1, s[k + 1]["h"] == x["h"]).otherwise(False)
                return left | right

            return F.transform(F.filter(s, near), lambda x: x["i"])

        maybe = let(F.array_sort(hashes), twins)
        exact = let(
            F.array_sort(F.transform(maybe, lambda i: F.struct(F.concat_ws(" ", w[i - 1], w[i], w[i + 1]).alias("h"), i.alias("i")))), twins
        )

        def cover(p: Column) -> Column:
            return F.aggregate(
                p, F.struct(F.lit(0).cast("long").alias("n"), F.lit(-3).alias("last")),
                lambda a, i: F.struct((a["n"] + F.least(F.lit(3), i - a["last"])).cast("long").alias("n"), i.alias("last")),
                lambda a: a["n"],
            )

        return let(maybe, lambda m: F.when(F.size(m) == 0, F.lit(0).cast("long")).otherwise(let(F.array_sort(exact), cover)))

    return F.when(F.size(words) < 4, F.lit(0).cast("long")).otherwise(many(words))


def measures(docs: DataFrame) -> DataFrame:
    """doc_id, lang, source, th (hash of the text), n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, n_lines, n_bangs."""
    text = F.coalesce(F.col("text"), F.lit(""))
    blank = r"[\x20\x09-\x0D]+"
    flat = docs.select("doc_id", "lang", "source", text.alias("text"), F.xxhash64("text").alias("th"))

    def of_words(w: Column) -> Column:
        return F.struct(F.size(w).cast("long").alias("n"), _repeat_words(w).alias("r"))

    words = F.filter(F.split("text", blank), lambda w: w != "")
    lines = F.filter(F.split("text", "\n"), lambda x: F.length(F.translate(x, SPACES, "")) > 0)
    bare = F.length(F.translate(F.col("text"), SPACES, ""))
    return flat.select(
        "doc_id", "lang", "source", "th",
        let(words, of_words).alias("w"),
        let(lines, lambda x: F.struct(F.size(x).cast("long").alias("n"), (F.size(x) - F.size(F.array_distinct(x))).cast("long").alias("d"))).alias("l"),
        bare.cast("long").alias("word_chars"),
        (F.length("text") - F.length(F.translate(F.col("text"), "#*$%&|<>", ""))).cast("long").alias("n_symbols"),
        (F.length("text") - F.length(F.translate(F.col("text"), "!", ""))).cast("long").alias("n_bangs"),
    ).select(
        "doc_id", "lang", "source", "th", F.col("w.n").alias("n_words"), "word_chars", "n_symbols",
        F.col("l.d").alias("n_dup_lines"), F.col("w.r").alias("n_repeat_words"), F.col("l.n").alias("n_lines"), "n_bangs",
    )


def _share(part: str, whole: str) -> Column:
    """In ten-thousandths."""
    return F.when(F.col(whole) > 0, F.least(F.lit(BINS), F.floor(F.col(part) * BINS / F.col(whole)))).otherwise(0).cast("long")


def _rounded(size: str) -> Column:
    """A size by its six leading bits."""
    shift = F.greatest(F.lit(0), F.length(F.bin(size)) - 6)
    return F.call_function("shiftleft", F.call_function("shiftright", F.col(size), shift), shift)


def with_ratios(measured: DataFrame) -> DataFrame:
    failed = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    return measured.withColumns(
        {
            "m_symbols": _share("n_symbols", "word_chars"), "m_bangs": _share("n_bangs", "word_chars"), "m_lines": _share("n_dup_lines", "n_lines"),
            "m_repeats": _share("n_repeat_words", "n_words"), "base_failed": failed,
        }
    )


def sketch(rows: DataFrame, *keys: str) -> DataFrame:
    """Mergeable quantile sketch: counts by key, metric and bin of the documents that pass the base rules. Sizes are binned too."""
    names = [*RATIOS, *SIZES]
    values = [F.col(f"m_{m}") for m in RATIOS] + [_rounded(c) for c in ("word_chars", "n_lines", "n_words")]
    bins = rows.where("not base_failed").select(*keys, F.explode(F.map_from_arrays(F.array(*map(F.lit, names)), F.array(*values))).alias("metric", "bin"))
    return bins.groupBy(*keys, "metric", "bin").agg(F.count("*").alias("n"))


def merged(bins: DataFrame, *keys: str) -> DataFrame:
    return bins.groupBy(*keys, "metric", "bin").agg(F.sum("n").alias("n"))


def fences(bins: DataFrame, *keys: str) -> DataFrame:
    """keys -> n, a fence for each ratio. Quantiles are the bins in which the ranks fall."""
    group = Window.partitionBy(*keys, "metric")
    run = bins.withColumn("upto", F.sum("n").over(group.orderBy("bin"))).withColumn("n_all", F.sum("n").over(group))

    def quantile(name: str, part: int, whole: int) -> Column:
        return F.min(F.when((F.col("metric") == name) & (F.col("upto") * whole >= F.col("n_all") * part), F.col("bin")))

    of = run.groupBy(*keys).agg(
        F.max("n_all").alias("n"),
        *[quantile(m, 1, 2).alias(f"mid_{m}") for m in (*RATIOS, *SIZES)],
        *[quantile(m, *UPPER[m]).alias(f"up_{m}") for m in RATIOS],
    )

    def fence(m: str) -> Column:
        whole, _, event = RATIOS[m]
        least = F.floor(F.lit(event * BINS) / F.greatest(F.lit(1), F.col(f"mid_{whole}")))
        return (F.col(f"up_{m}") + FENCE * F.greatest(F.col(f"up_{m}") - F.col(f"mid_{m}"), least)).cast("long")

    return of.select(*keys, "n", *[fence(m).alias(f"f_{m}") for m in RATIOS])


def thresholds(rows: DataFrame) -> DataFrame:
    """lang, source -> a fence for each ratio."""
    bins = stored(sketch(rows, "lang", "source"), "sketch")
    own = fences(bins, "lang", "source")
    langs = fences(merged(bins, "lang"), "lang").select(F.col("lang").alias("ll"), F.col("n").alias("n_lang"), *[F.col(f"f_{m}").alias(f"l_{m}") for m in RATIOS])
    every = fences(merged(bins)).select(*[F.col(f"f_{m}").alias(f"a_{m}") for m in RATIOS])  # one row
    both = own.join(langs, F.col("lang").eqNullSafe(F.col("ll"))).crossJoin(every)
    return both.select("lang", "source", *[F.when(F.col("n") >= LEAST_GROUP, F.col(f"f_{m}")).when(F.col("n_lang") >= LEAST_GROUP, F.col(f"l_{m}")).otherwise(F.col(f"a_{m}")).alias(f"f_{m}") for m in RATIOS])


def quality_rules(docs: DataFrame) -> DataFrame:
    """A row for each document: doc_id, lang, source, th, the measures, base_failed, the fences f_* of its group and kept.

    A group all of whose documents fail the base rules has no fence, and needs none.
    """
    rows = stored(with_ratios(measures(docs)), "measures")
    limits = thresholds(rows).withColumnsRenamed({"lang": "tl", "source": "ts"})
    both = rows.join(limits, F.col("lang").eqNullSafe(F.col("tl")) & F.col("source").eqNullSafe(F.col("ts")), "left")
    within = F.lit(True)
    for m in RATIOS:
        within &= F.col(f"m_{m}") <= F.coalesce(F.col(f"f_{m}"), F.lit(BINS))
    return both.withColumn("kept", ~F.col("base_failed") & within).drop("tl", "ts")


def kept_documents(docs: DataFrame) -> DataFrame:
    """docs without those that the rules reject; columns as they were."""
    verdict = quality_rules(docs).where("kept").select("doc_id", "th", "lang", "source").distinct()
    rows = docs.select(F.struct("*").alias("row"), F.xxhash64("text").alias("own"))
    same = F.col("own") == F.col("th")
    for c in ("doc_id", "lang", "source"):
        same &= F.col("row").getField(c).eqNullSafe(verdict[c])
    return rows.join(verdict, same, "left_semi").select("row.*")


def op5_quality_rules(spark, sf_dir: str) -> DataFrame:
    cols = ["doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept"]
    return quality_rules(table(spark, sf_dir, "documents")).select(*cols)


SQL = r"""
with t as (
  select row_number() over () as rid, doc_id, lang, source, coalesce(text, '') as text from documents
), w as (
  select rid, generate_subscripts(ws, 1) as i, unnest(ws) as word
  from (select rid, regexp_extract_all(text, '[^\x20\x09-\x0D]+') as ws from t)
), g as (
  select rid, i, word, lead(word, 1) over (partition by rid order by i) as w2, lead(word, 2) over (partition by rid order by i) as w3 from w
), rep as (
  select rid, i from (select rid, i, count(*) over (partition by rid, word, w2, w3) as c from g where w3 is not null) where c > 1
), cov as (
  select rid, count(distinct j) as r from (select rid, unnest([i, i + 1, i + 2]) as j from rep) group by rid
), nw as (
  select rid, count(*) as n, sum(length(word)) as chars from w group by rid
), ln as (
  select rid, count(*) as n, count(*) - count(distinct line) as d
  from (select rid, unnest(string_split(text, chr(10))) as line from t) where regexp_matches(line, '[^\x20\x09-\x0D]') group by rid
), m as (
  select t.rid, doc_id, lang, source, length(text) - length(replace(text, '!', '')) as n_bangs, coalesce(nw.n, 0)::bigint as n_words, coalesce(chars, 0)::bigint as word_chars,
         (length(text) - length(regexp_replace(text, '[#*$%&|<>]', '', 'g')))::bigint as n_symbols,
         coalesce(ln.d, 0)::bigint as n_dup_lines, coalesce(cov.r, 0)::bigint as n_repeat_words, coalesce(ln.n, 0) as n_lines
  from t left join nw using (rid) left join ln using (rid) left join cov using (rid)
), r as (
  select *, n_words < 50 or 100 * n_repeat_words > 50 * n_words as base_failed,
         case when word_chars > 0 then least(10000, n_symbols * 10000 // word_chars) else 0 end as m_symbols,
         case when word_chars > 0 then least(10000, n_bangs * 10000 // word_chars) else 0 end as m_bangs,
         case when n_lines > 0 then least(10000, n_dup_lines * 10000 // n_lines) else 0 end as m_lines,
         case when n_words > 0 then least(10000, n_repeat_words * 10000 // n_words) else 0 end as m_repeats
  from m
), z as (
  select coalesce(lang, chr(1)) as lang, coalesce(source, chr(1)) as source, m_symbols, m_bangs, m_lines, m_repeats,
         (word_chars >> c) << c as chars, (n_lines >> l) << l as lines, (n_words >> w) << w as words
  from (select *, greatest(0, length(bin(word_chars)) - 6)::int as c, greatest(0, length(bin(n_lines::bigint)) - 6)::int as l,
               greatest(0, length(bin(n_words)) - 6)::int as w from r where not base_failed)
), q as (
  select lang, source, grouping_id(lang, source) as g, count(*) as n,
         quantile_disc(m_symbols, 0.5) as s5, quantile_disc(m_symbols, 0.75) as s9, quantile_disc(m_bangs, 0.5) as b5, quantile_disc(m_bangs, 0.75) as b9,
         quantile_disc(m_lines, 0.5) as l5, quantile_disc(m_lines, 0.9) as l9, quantile_disc(m_repeats, 0.5) as r5, quantile_disc(m_repeats, 0.9) as r9,
         greatest(1, quantile_disc(chars, 0.5)) as chars, greatest(1, quantile_disc(lines, 0.5)) as lines, greatest(1, quantile_disc(words, 0.5)) as words
  from z group by grouping sets ((lang, source), (lang), ())
), f as (
  select lang, source, g, n, s9 + 16 * greatest(s9 - s5, 10000 // chars) as fs, b9 + 16 * greatest(b9 - b5, 10000 // chars) as fb,
         l9 + 16 * greatest(l9 - l5, 10000 // lines) as fl, r9 + 16 * greatest(r9 - r5, 60000 // words) as fr
  from q
), lim as (
  select o.lang, o.source, case when o.n >= 100 then o.fs when l.n >= 100 then l.fs else a.fs end as fs,
         case when o.n >= 100 then o.fb when l.n >= 100 then l.fb else a.fb end as fb,
         case when o.n >= 100 then o.fl when l.n >= 100 then l.fl else a.fl end as fl,
         case when o.n >= 100 then o.fr when l.n >= 100 then l.fr else a.fr end as fr
  from (from f where g = 0) o join (from f where g = 1) l on o.lang = l.lang cross join (from f where g = 3) a
), v as (
  select rid, m_symbols <= coalesce(fs, 10000) and m_bangs <= coalesce(fb, 10000) and m_lines <= coalesce(fl, 10000) and m_repeats <= coalesce(fr, 10000) as ok
  from r left join lim on coalesce(r.lang, chr(1)) = lim.lang and coalesce(r.source, chr(1)) = lim.source
)
select doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, not base_failed and ok as kept
from r join v using (rid)
"""
