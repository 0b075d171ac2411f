"""Line dedup with a segment-partition edit join, native functions only.

Order of lines: doc_id (null first), a hash of the text, place in the text. A line with a word is dropped if an
equal line, or, from LEAST characters on, a line within THRESHOLD edits, comes before it in any document; whether
that one is itself dropped doesn't matter. Lines without a word stay. LEAST is part of that definition: two edits
make another line of a short one, so shorter lines are held to equality.

Equal lines meet in one aggregate by two hashes, combined before the shuffle, so a line that a third of all
documents repeat costs a row a task. Each distinct line then is cut into THRESHOLD + 1 segments; two lines within
the threshold agree in one of them, at a place that differs by few characters, and lengths differ by no more than
the threshold. So a line is indexed by (length, segment number, segment), and probes the index of its own and the
next shorter lengths with the substrings that multi-match-aware selection leaves. The index is summed up to a row a
key: a key of one or two lines names them, so most pairs need no list. Lists of up to FEW lines are joined.

A key that more lines share is refined: what stands left and right of the segment is again within a known number of
edits, so the larger part is cut into segments of its own, and lines only meet if they agree in one of these too; up
to LEVELS times while lists are longer than FEW. What is still long then, or has no part left to cut, is held against
each other by a semi join: a line needs one earlier partner, so no row is made for a pair.

Edit distance is verified bit-parallel: the band of 2 * THRESHOLD + 1 diagonals for 0 to THRESHOLD edits is one word,
and each character of what lies between common prefix and common suffix advances all of it at once.

Nulls and empty texts: no lines, text comes back as it is. Rows with equal doc_id and text get the same result; each
row of docs gives a row. Extra columns are kept by deduplicated(), whatever their names; it sets n_chars where there
is one.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SPACES, discard, let, stored, table

THRESHOLD, LEAST = 2, 40
#: Longest list of lines under one key that is joined as it is; how often longer ones are refined.
FEW, LEVELS = 16, 3


def _has_word(line: Column) -> Column:
    return F.ltrim(line, F.lit(SPACES)) != ""


def _segment(size: Column, t: Column | int, i: int) -> tuple[Column, Column]:
    """Begin (from 0) and length of segment i of a string of such size; the later segments take what's left over."""
    base, longer = F.floor(size / (t + 1)).cast("int"), (size % (t + 1)).cast("int")
    plain = (t + 1) - longer
    return F.lit(i) * base + F.greatest(F.lit(0), F.lit(i) - plain), base + (F.lit(i) >= plain).cast("int")


def _probes(t: int) -> list[tuple[int, int, int]]:
    """(shorter by, segment, shift) of the substrings that a line looks up; the first t + 1 are its own segments."""
    found = [(d, i, s) for d in range(t + 1) for i in range(t + 1) for s in range(max(-i, d - (t - i)), min(i, d + (t - i)) + 1)]
    return sorted(found, key=lambda x: (x[0] != 0 or x[2] != 0, x))


def _slice(wide: Column, begin: Column, size: Column) -> Column:
    """Characters of a UTF-32 string, without walking over those before."""
    return F.substring(wide, begin * 4 + 1, size * 4)


def _keys(wide: Column, t: int, probes: list[tuple[int, int, int]]) -> Column:
    def key(d: int, i: int, shift: int) -> Column:
        length = F.col("len") - d
        begin, size = _segment(length, t, i)
        return F.xxhash64(_slice(wide, begin + shift, size), length, F.lit(i))

    return F.array(*[key(*p) for p in probes])


def within(x: Column, y: Column, t: int) -> Column:
    """Whether two strings are at most t edits apart, by a bit-parallel walk down the band of diagonals.

    One word holds, for each number of edits, a bit a diagonal: set if the characters read so far can be matched on it.
    """
    row = 2 * t + 2  # a bit a diagonal, and one that stays 0 between rows
    valid = sum(((1 << (2 * t + 1)) - 1) << (e * row) for e in range(t + 1))
    spread = sum(1 << (e * row) for e in range(t + 1))
    start = sum(((1 << (e + 1)) - 1) << (t + e * row) for e in range(t + 1))
    steps = F.array(*[F.lit(1 << k) for k in range(20, -1, -1)])

    def both(a: Column, b: Column, body) -> Column:
        return let(F.struct(a.alias("x"), b.alias("y")), lambda v: body(v["x"], v["y"]))

    def common(a: Column, b: Column) -> Column:
        """Length of the common prefix, by halving steps."""
        most = F.least(F.length(a), F.length(b))
        more = lambda p, s: (p + s <= most) & (F.substring(a, p + 1, s) == F.substring(b, p + 1, s))
        return F.aggregate(steps, F.lit(0), lambda p, s: F.when(more(p, s), p + s).otherwise(p))

    def walked(xs: Column, ys: Column) -> Column:
        def mask(c: Column, i: Column) -> Column:
            return reduce(lambda a, b: a + b, [F.when(F.get(ys, i + d) == c, F.lit(spread << (d + t)).cast("long")).otherwise(F.lit(0).cast("long")) for d in range(-t, t + 1)])

        def advance(state: Column, m: Column) -> Column:
            moved = state.bitwiseAND(m).bitwiseOR(F.shiftleft(state.bitwiseOR(F.shiftright(state, 1)).bitwiseAND(F.lit(valid)), row))
            added = [moved] + [F.shiftleft(moved, k * (row + 1)) for k in range(1, t + 1)]
            return reduce(lambda a, b: a.bitwiseOR(b), added).bitwiseAND(F.lit(valid))

        last = F.aggregate(F.transform(xs, mask), F.lit(start).cast("long"), advance)
        return _bit(last, F.size(ys) - F.size(xs) + t + t * row)

    def after(a: Column, b: Column) -> Column:
        """Of strings without a common prefix, reversed: what stands before their common suffix decides."""
        rest = lambda p: both(F.substring(a, p + 1, F.length(a)), F.substring(b, p + 1, F.length(b)), lambda u, v: decided(u, v))
        return let(common(a, b), rest)

    def decided(u: Column, v: Column) -> Column:
        empty = (F.length(u) == 0) | (F.length(v) == 0)
        return F.when(empty, F.lit(True)).otherwise(both(F.split(u, ""), F.split(v, ""), walked))

    near = F.abs(F.length(x) - F.length(y)) <= t
    tails = lambda p: both(F.reverse(F.substring(x, p + 1, F.length(x))), F.reverse(F.substring(y, p + 1, F.length(y))), after)
    return F.when(near, let(common(x, y), tails)).otherwise(F.lit(False))


def _bit(word: Column, place: Column) -> Column:
    return F.call_function("shiftright", word, place).bitwiseAND(F.lit(1)) == 1


def parity(line: Column) -> Column:
    """A bit for each of 64 classes of characters, set if their number is odd: an edit changes two bits at most."""
    return F.aggregate(F.split(line, ""), F.lit(0).cast("long"), lambda a, c: a.bitwiseXOR(F.call_function("shiftleft", F.lit(1).cast("long"), F.ascii(c) % 64)))


def first_lines(docs: DataFrame) -> DataFrame:
    """(lid, lid2: hashes of the line, first: doc_id, th, pos; line) for every distinct line with a word."""
    each = docs.select("doc_id", F.xxhash64("text").alias("th"), F.posexplode(F.split("text", "\n")).alias("pos", "line"))
    each = each.where(_has_word(F.col("line"))).select(F.xxhash64("line").alias("lid"), F.xxhash64(F.lit(1), "line").alias("lid2"), F.struct("doc_id", "th", "pos").alias("first"), "line")
    return each.groupBy("lid", "lid2").agg(F.min("first").alias("first"), F.first("line").alias("line"))


def _looked_up(long: DataFrame, t: int) -> DataFrame:
    """(key, probe, lid, n, lo, hi): lines under keys at which a line other than themselves is indexed; n of these, and two of them."""
    probes = _probes(t)
    with_len = long.select("lid", F.length("line").alias("len"), F.encode("line", "UTF-32").alias("wide"))
    index = with_len.select("lid", F.explode(_keys(F.col("wide"), t, probes[: t + 1])).alias("key"))
    lists = index.groupBy("key").agg(F.count("*").alias("n"), F.min("lid").alias("lo"), F.max("lid").alias("hi"))
    probe = with_len.select("lid", F.posexplode(_keys(F.col("wide"), t, probes)).alias("probe", "key"))
    other = (F.col("n") > 2) | (F.col("lo") != F.col("lid")) | (F.col("hi") != F.col("lid"))
    return probe.join(lists.hint("shuffle_hash"), "key").where(other).select("key", "probe", "lid", "n", "lo", "hi")


def candidate_pairs(met: DataFrame, t: int, few: int) -> DataFrame:
    """(a, b): lids of lines that meet under a key that few lines share."""
    two = met.where("n <= 2").select("lid", F.explode(F.array_distinct(F.array("lo", "hi"))).alias("other"))
    some = met.where((F.col("n") > 2) & (F.col("n") <= few))
    own = some.where(F.col("probe") <= t).select("key", F.col("lid").alias("other")).distinct()
    pairs = two.unionAll(some.select("key", "lid").distinct().join(own, "key").select("lid", "other")).where("lid <> other")
    return pairs.select(F.least("lid", "other").alias("a"), F.greatest("lid", "other").alias("b")).distinct()


def near_pairs(texts: DataFrame, pairs: DataFrame, t: int) -> DataFrame:
    """(early, late): firsts of lines of candidate pairs that are within the threshold of each other."""
    wanted = pairs.select(F.inline(F.array(F.struct(F.col("a").alias("lid"), "a", "b"), F.struct(F.col("b").alias("lid"), "a", "b"))))
    both = texts.select("lid", "line", "first").join(wanted, "lid").groupBy("a", "b").agg(F.collect_list(F.struct("lid", "line", "first")).alias("ls"))
    # hashes are looked up, lines decide: lines of equal hash stay apart
    xs, ys = F.filter("ls", lambda x: x["lid"] == F.col("a")), F.filter("ls", lambda x: x["lid"] == F.col("b"))
    both = both.select(F.explode(xs).alias("x"), ys.alias("ys")).select("x", F.explode("ys").alias("y"))
    both = both.where(within(F.col("x.line"), F.col("y.line"), t))
    return both.select(F.least("x.first", "y.first").alias("early"), F.greatest("x.first", "y.first").alias("late"))


_PART = "struct<b:int,n:int,d:int,t:int>"


def _parts(begin: Column, size: Column, d: Column, t: Column, i: int, at: Column, n: Column, shift: Column) -> Column:
    """What is left and right of a matched segment: own begin, size in the index, own size beyond that, edits allowed."""
    part = lambda b, n_, d_, t_: F.struct(b.cast("int").alias("b"), n_.cast("int").alias("n"), d_.cast("int").alias("d"), t_.cast("int").alias("t"))
    left = part(begin, at, shift, F.when(F.lit(i) < t, F.lit(i)).otherwise(t))
    right = part(begin + at + shift + n, size - at - n, d - shift, t - F.when(F.lit(i) > 0, F.lit(i)).otherwise(0))
    return F.filter(F.array(left, right), lambda p: p["n"] > p["t"])


def _refined(rows: DataFrame, t: int) -> DataFrame:
    """Rows of long keys under the keys of their largest part's segments: own ones as the index cuts them, others as probes do."""
    part = F.array_max(F.transform("parts", lambda p: F.struct(p["n"].alias("size"), p.alias("p"))))["p"]
    rows = rows.withColumn("part", part).withColumn("rest", F.array_except("parts", F.array("part"))).withColumn("wide", F.encode("line", "UTF-32"))
    b, n, d, tau = (F.col(f"part.{c}") for c in "bndt")
    made = []
    for i in range(t + 1):
        at, size = _segment(n, tau, i)
        for s in range(-t, t + 1):
            fits = (F.lit(i) <= tau) & (F.lit(s) >= F.greatest(F.lit(-i), d - (tau - i))) & (F.lit(s) <= F.least(F.lit(i), d + (tau - i)))
            key = F.xxhash64("key", n, F.lit(i), _slice(F.col("wide"), b + at + s, size))
            left = F.concat("rest", _parts(b, n, d, tau, i, at, size, F.lit(s)))
            made.append(F.when(fits & ~F.col("own") if s else fits, F.struct(key.alias("key"), left.alias("parts"))))
    cells = F.filter(F.array(*made), lambda x: x.isNotNull())
    return rows.select("own", "lid", "first", "line", "sig", F.explode(cells).alias("cell")).select("own", "cell.key", "lid", "first", "line", "sig", "cell.parts").distinct()


def _late(rows: DataFrame, t: int) -> DataFrame:
    """first of each line that has an earlier one within the threshold under its key, on either side."""
    x = rows.where("not own").select("key", "first", "line", "sig")
    y = rows.where("own").select("key", F.col("first").alias("f"), F.col("line").alias("l"), F.col("sig").alias("s"))
    near = (F.bit_count(F.col("sig").bitwiseXOR(F.col("s"))) <= 2 * t) & within(F.col("line"), F.col("l"), t)
    late = x.join(y, (x["key"] == y["key"]) & (F.col("f") < F.col("first")) & near, "left_semi").select("first")
    other = y.join(x, (x["key"] == y["key"]) & (F.col("first") < F.col("f")) & near, "left_semi").select(F.col("f").alias("first"))
    return late.unionAll(other)


def _late_in_long_lists(texts: DataFrame, hot: DataFrame, t: int, few: int, levels: int) -> tuple[list[DataFrame], list[DataFrame]]:
    """Late lines of keys that more than few lines share; and the tables that these are read from."""
    if hot.isEmpty():
        return [], []
    # by segment matched and shift, which the number of the probe says
    probes = _probes(t)
    of = lambda k: F.element_at(F.array(*[F.lit(p[k]) for p in probes]), F.col("probe") + 1)
    lines = texts.join(hot.select("lid").distinct(), "lid", "left_semi").select("lid", "first", "line")
    lines = lines.withColumn("sig", parity(F.col("line")))
    rows = hot.withColumns({"d": of(0), "i": of(1), "shift": of(2)}).join(lines, "lid")
    length = F.length("line") - F.col("d")
    parts = F.lit(None).cast(f"array<{_PART}>")
    for i in range(t + 1):
        at, size = _segment(length, t, i)
        parts = F.when(F.col("i") == i, _parts(F.lit(0), length, F.col("d"), F.lit(t), i, at, size, F.col("shift"))).otherwise(parts)
    # each line asks with all of its keys, and answers (own) with those of its segments
    rows = rows.withColumn("parts", parts).withColumn("own", F.explode(F.when(F.col("probe") <= t, F.array(F.lit(True), F.lit(False))).otherwise(F.array(F.lit(False)))))
    rows, late, made = rows.select("own", "key", "lid", "first", "line", "sig", "parts"), [], []
    for level in range(levels + 1):
        counts = rows.where("own").select("key", "lid").distinct().groupBy("key").agg(F.count("*").alias("n"))
        more = (F.col("n") > few) & (F.size("parts") > 0) if level < levels else F.lit(False)
        rows = stored(rows.join(counts, "key").withColumn("more", more).drop("n"), f"level{level}")
        made.append(rows)
        late.append(_late(rows.where("not more"), t))
        if level == levels or rows.where("more").isEmpty():
            break
        rows = _refined(rows.where("more").drop("more"), t)
    return late, made


def late_lines(lines: DataFrame, threshold: int = THRESHOLD, least: int = LEAST, few: int = FEW, levels: int = LEVELS) -> DataFrame:
    """(doc_id, th, pos): firsts of distinct lines that come within the threshold after another."""
    long = lines.where(F.length("line") >= least)
    met = stored(_looked_up(long, threshold), "met")
    pairs = stored(candidate_pairs(met, threshold, few), "candidates")
    hot = met.where(F.col("n") > few).select("key", "probe", "lid")
    # the lines are shuffled once, without a sort: the wanted ones are the hashed side
    wanted = pairs.select("a").unionAll(pairs.select("b")).unionAll(hot.select("lid")).toDF("lid").distinct()
    texts = stored(long.join(wanted.hint("shuffle_hash"), "lid", "left_semi"), "texts")
    found, levels_ = _late_in_long_lists(texts, hot, threshold, few, levels)
    found.append(near_pairs(texts, pairs, threshold).select(F.col("late").alias("first")))
    late = stored(reduce(DataFrame.unionAll, found).select("first.*").distinct(), "late")
    discard(met, pairs, texts, *levels_)
    return late


def line_dedup(docs: DataFrame, threshold: int = THRESHOLD, least: int = LEAST, few: int = FEW, levels: int = LEVELS) -> DataFrame:
    """(row: docs' columns as a struct, kept_text, n_lines, n_removed) a row for each row of docs."""
    lean = docs.select("doc_id", "text")
    lines = stored(first_lines(lean), "lines")
    late = late_lines(lines, threshold, least, few, levels)
    keys = ["doc_id", "th", "pos"]
    # places that stay, by document: they are few bytes, and the text is shuffled once, to meet them
    kept = lines.select("first.*").withColumn("gone", F.lit(0)).unionAll(late.select(*keys).withColumn("gone", F.lit(1)))
    kept = kept.groupBy(*keys).agg(F.max("gone").alias("gone")).where("gone = 0")
    kept = kept.groupBy("doc_id", "th").agg(F.collect_list("pos").alias("places")).select(F.col("doc_id").alias("kd"), F.col("th").alias("kt"), "places")
    kept = stored(kept, "kept")
    discard(lines, late)
    rows = docs.select(F.struct("*").alias("row"), F.col("doc_id").alias("kd_"), F.xxhash64("text").alias("kt_"))
    rows = rows.join(kept, F.col("kd_").eqNullSafe(F.col("kd")) & (F.col("kt_") == F.col("kt")), "left")

    def rebuilt(all_: Column) -> Column:
        """Lines at places that stay, and those without a word, in order."""
        blank = F.filter(F.transform(all_, lambda x, i: F.when(~_has_word(x), i)), lambda i: i.isNotNull())
        places = F.array_sort(F.concat(F.coalesce("places", F.array().cast("array<int>")), blank))
        n_kept = F.size(F.coalesce("places", F.array().cast("array<int>")))
        return F.struct(
            F.array_join(F.transform(places, lambda i: F.get(all_, i)), "\n").alias("text"),
            (F.size(all_) - F.size(blank)).cast("long").alias("n"), (F.size(all_) - F.size(blank) - n_kept).cast("long").alias("gone"),
        )

    done = rows.select("row", F.when(F.col("row.text").isNotNull(), let(F.split("row.text", "\n"), rebuilt)).alias("r"))
    return done.select("row", F.col("r.text").alias("kept_text"), F.coalesce("r.n", F.lit(0)).alias("n_lines"), F.coalesce("r.gone", F.lit(0)).alias("n_removed"))


def deduplicated(docs: DataFrame, threshold: int = THRESHOLD, least: int = LEAST) -> DataFrame:
    """docs with the lines that are kept; a document that had lines with words and lost them all is gone."""
    done = line_dedup(docs, threshold, least).where("n_lines = 0 or n_removed < n_lines")
    new = {"text": F.col("kept_text"), "n_chars": F.length("kept_text").cast("long")}
    return done.select(*[new[c].alias(c) if c in new else F.col("row").getField(c).alias(c) for c in docs.columns])


def op10_line_dedup(spark, sf_dir: str) -> DataFrame:
    done = line_dedup(table(spark, sf_dir, "documents"))
    return done.select("row.doc_id", "n_lines", "n_removed", F.sha2(F.coalesce("kept_text", F.lit("")), 256).alias("kept_sha256"))
