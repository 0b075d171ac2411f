"""Workloads of cleansing and linkage on the dirty feeds, documents and vectors, with their SQL."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..io.layers import table
from ..io.store import release, stored
from ..link import blocking as B
from ..link import resolve as R
from ..link import similarity as Y
from ..link.feeds import dirty_feeds
from ..link.normalize import normalize

def keys():
    return {"A": B.key_a(), "C": B.key_c()}


def records(spark, d, version=1) -> DataFrame:
    return normalize(dirty_feeds(table(spark, d, "part"), version))


def _blocks(spark, d, version=1):
    return B.adaptive_blocks(records(spark, d, version), keys())


def _pairs(spark, d, version=1):
    return B.candidate_pairs(B.adaptive_blocks(records(spark, d, version), keys(), places=True))


def _vectors(spark, d, metric="levenshtein", version=1):
    return Y.compare(stored(_pairs(spark, d, version), "pairs"), records(spark, d, version), metric)


def _weighed(spark, d):
    return Y.weigh(_vectors(spark, d))


def _matches(spark, d):
    return Y.decide(_weighed(spark, d))


def _entity(spark, d):
    return R.entities(stored(_matches(spark, d), "matches"), records(spark, d))


def fused(spark, d):
    f = R.fuse(records(spark, d), _entity(spark, d), ["title", "price_cents"])
    return f.select("entity", "n_records", F.array_join("sources", "|").alias("sources"), F.array_join("title_all", "|").alias("titles"), F.array_join(F.col("price_cents_all").cast("array<string>"), "|").alias("prices"), "title")


def fusion_retention(spark, d):
    r, e = records(spark, d), stored(_entity(spark, d), "entity")
    return R.fusion_retention(r, e, R.fuse(r, e, ["title", "code"]), ["title", "code"])


def hybrid(spark, d):
    return R.hybrid_match(records(spark, d))


def synonyms(spark, d):
    return R.learn_synonyms(R.code_pairs(records(spark, d)), records(spark, d))


def tune(spark, d):
    r = records(spark, d)
    return R.tune_threshold(Y.weigh(_vectors(spark, d)), R.true_pairs(r), list(range(500, 1000, 50)))


def weights_compared(spark, d):
    """Hand-set weights beside the plain mean of similarities, at every threshold: which one was set by hand, and which training takes."""
    r = records(spark, d)
    vectors, truth = stored(Y.compare(stored(_pairs(spark, d), "pairs"), r), "vectors"), stored(R.true_pairs(r), "truth")
    out = None
    for name, weights in (("hand set", None), ("plain mean", dict.fromkeys(Y.WEIGHTS, 1))):
        row = R.tune_threshold(Y.weigh(vectors, weights), truth, list(range(500, 1000, 50))).select(F.lit(name).alias("weights"), "*")
        out = row if out is None else out.unionAll(row)
    best = F.row_number().over(Window.partitionBy("weights").orderBy(F.desc("f1"), "fp", "threshold"))
    return out.select("*", (F.col("threshold") == Y.THRESHOLD).alias("by_hand"), (best == 1).alias("trained"))


def quality(spark, d, pairs, version=1):
    r = records(spark, d, version)
    return R.link_quality(pairs, R.true_pairs(r), r)


def method_table(spark, d):
    """Every way to find pairs, on both versions of the feeds: (version, method, measures).

    One way after the other, each measured and let go before the next: their pairs together don't fit a small disk. Pairs of
    equal brand and size are counted, not written out, as they grow with the square of a key's records.
    """
    out = None
    for v in (1, 2):
        r = stored(records(spark, d, v), "records")
        truth = stored(R.true_pairs(r), "truth")
        blocks = lambda k, theta=700: B.candidate_pairs(B.adaptive_blocks(r, k, theta, places=True))  # noqa: E731, B023
        found = lambda pairs: R.link_quality(pairs, truth, r)  # noqa: E731, B023
        ways = {
            "adaptive A+C": lambda: found(blocks(keys())), "adaptive A": lambda: found(blocks({"A": B.key_a()})),  # noqa: B023
            "window 5": lambda: found(B.window_pairs(r, keys(), 5)), "window 10": lambda: found(B.window_pairs(r, keys(), 10)),  # noqa: B023
            "equal brand and size": lambda: R.key_quality(r, truth, F.lower("brand"), F.col("size_gb")),  # noqa: B023
            "code only": lambda: found(R.code_pairs(r)), "hybrid matches": lambda: found(R.hybrid_match(r).select("a", "b")),  # noqa: B023
        }
        for name, measure in ways.items():
            row = stored(measure().select(F.lit(v).alias("version"), F.lit(name).alias("method"), "*"), "measures")
            release(spark)
            out = row if out is None else out.unionAll(row)
    return out


def doc_linkage(spark, d):
    """Texts of equal word sets, each with the first of them: Jaccard 1 only. For near copies, doc_near_linkage."""
    docs = table(spark, d, "documents").select("doc_id", F.array_sort(F.array_distinct(F.split(F.lower("text"), r"\s+"))).alias("ws"))
    h = docs.select("doc_id", "ws", F.md5(F.array_join("ws", " ")).alias("h"))
    first = h.groupBy("h").agg(F.min("doc_id").alias("a"), F.count("*").alias("n")).where("n > 1")
    return h.join(first, "h").where("doc_id <> a").select("a", F.col("doc_id").alias("b"))


def near_copies(docs, percent=75, n=5):
    """(a, b, jaccard): all pairs of documents whose sets of n-word runs reach percent, with their Jaccard per-mille.

    Of two such sets, the rarest runs of one (all but percent of it, and one more) meet the rarest of the other; sizes
    then rule out most, and full sets decide. Equal sets are one while they are compared. Texts without words, nulls and
    rows without doc_id have no pairs; shorter texts are one run; rows of one doc_id are its first text.
    """
    words = F.filter(F.split(F.lower("text"), r"\s+"), lambda w: w != "")
    runs = F.when(F.size("w") <= n, F.array(F.xxhash64("w"))).otherwise(F.transform(F.sequence(F.lit(0), F.size("w") - n), lambda i: F.xxhash64(*[F.get("w", i + j) for j in range(n)])))
    one = docs.where("doc_id is not null").groupBy("doc_id").agg(F.min("text").alias("text")).select("doc_id", words.alias("w")).where("size(w) > 0")
    sets = stored(one.select("doc_id", F.array_sort(F.array_distinct(runs)).alias("s")).withColumn("c", F.unhex(F.md5(F.array_join("s", ",")))), "sets")
    classes = sets.groupBy("c").agg(F.max("s").alias("s")).withColumn("m", F.size("s"))
    all_ = classes.select("c", "m", F.explode("s").alias("x"))
    ranked = all_.join(all_.groupBy("x").agg(F.count("*").alias("df")), "x")
    at = F.row_number().over(Window.partitionBy("c").orderBy("df", "x"))
    first = stored(ranked.withColumn("at", at).where(F.col("at") <= F.col("m") - F.ceil(F.col("m") * percent / 100) + 1).where("df > 1").select("c", "m", "x"), "first")
    left, right = first.withColumnsRenamed({"c": "ca", "m": "ma"}), first.withColumnsRenamed({"c": "cb", "m": "mb"})
    like = F.least("ma", "mb") * 100 >= F.greatest("ma", "mb") * percent
    maybe = stored(left.join(right, "x").where((F.col("ca") < F.col("cb")) & like).select("ca", "cb").distinct(), "maybe")
    full = maybe.join(classes.select(F.col("c").alias("ca"), F.col("s").alias("sa")), "ca").join(classes.select(F.col("c").alias("cb"), F.col("s").alias("sb")), "cb")
    both = full.select("ca", "cb", F.size(F.array_intersect("sa", "sb")).alias("i"), (F.size("sa") + F.size("sb")).alias("t"))
    near = both.where(F.col("i") * 100 >= (F.col("t") - F.col("i")) * percent).select("ca", "cb", F.expr("cast(i * 1000l div (t - i) as long)").alias("jaccard"))
    own = sets.select("doc_id", "c")
    ends = near.unionAll(classes.select(F.col("c").alias("ca"), F.col("c").alias("cb"), F.lit(1000).cast("long").alias("jaccard")))
    met = ends.join(own.select(F.col("doc_id").alias("p"), F.col("c").alias("ca")), "ca").join(own.select(F.col("doc_id").alias("q"), F.col("c").alias("cb")), "cb")
    return met.where("ca <> cb or p < q").select(F.least("p", "q").alias("a"), F.greatest("p", "q").alias("b"), "jaccard")


def doc_near_linkage(spark, d):
    return near_copies(table(spark, d, "documents"))


def _nearest(k):
    """Chunks of queries met with chunks of vectors -> each query's k nearest there; floors by sums in order, as SQL takes them."""
    schema = pa.schema([("q", pa.int64()), ("vec_id", pa.int64()), ("cosine", pa.int64())])

    def run(parts):
        for part in parts:
            for i in range(part.num_rows):
                qs, vs = part.column("qs")[i].as_py(), part.column("vs")[i].as_py()
                if len(qs[0]["e"]) != len(vs[0]["e"]):
                    continue
                ids, q, v = np.array([x["vec_id"] for x in vs]), np.array([x["e"] for x in qs]), np.array([x["e"] for x in vs])
                lengths = [np.sqrt(np.cumsum(x * x, axis=1)[:, -1]) for x in (q, v)]
                rows = []
                for x, one, length, near in zip(qs, q, lengths[0], 1000 * (q @ v.T) / np.outer(*lengths)):
                    others = np.flatnonzero(ids != x["q"])
                    if not len(others):
                        continue
                    bound = np.sort(near[others])[-min(k, len(others))]
                    others = others[near[others] >= np.floor(bound - 1e-6) - 1e-6]
                    cos = np.floor(np.cumsum(v[others] * one, axis=1)[:, -1] * 1000 / (lengths[1][others] * length)).astype(np.int64)
                    rows += [(x["q"], int(ids[others[j]]), int(cos[j])) for j in np.lexsort((ids[others], -cos))[:k]]
                yield pa.RecordBatch.from_arrays([pa.array([r[c] for r in rows], pa.int64()) for c in range(3)], schema=schema)

    return run


def vector_linkage(spark, d, k=3, chunk=512):
    """For each vector with an id divisible by 100, its k nearest of all by cosine, as a field metric in per-mille.

    Queries and vectors are dealt to chunks of about so many, and each chunk of queries meets each chunk of vectors of its
    length. Vectors that have no direction (null, empty, zero, with nulls or not finite) have no cosine and are left out.
    """
    v = table(spark, d, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("e"))
    finite = F.forall("e", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < 1e150)) & F.exists("e", lambda x: F.abs(x) > 1e-150)
    v = stored(v.where(F.col("vec_id").isNotNull() & finite).withColumn("dim", F.size("e")), "vectors")

    def chunks(rows, of, name):
        n = rows.count() // chunk + 1
        return stored(rows.withColumn("at", F.pmod(F.xxhash64("vec_id"), F.lit(n))).groupBy("dim", "at").agg(F.collect_list(of).alias(name)), name).drop("at")

    vs = chunks(v, F.struct("vec_id", "e"), "vs")
    qs = chunks(v.where("vec_id % 100 = 0"), F.struct(F.col("vec_id").alias("q"), "e"), "qs")
    # no join on the length, which all vectors may share: chunks of other lengths are passed over when they meet
    near = vs.select("vs").crossJoin(qs.select("qs")).mapInArrow(_nearest(k), "q long, vec_id long, cosine long")
    at = F.row_number().over(Window.partitionBy("q").orderBy(F.desc("cosine"), "vec_id"))
    return near.withColumn("place", at.cast("long")).where(F.col("place") <= k)


QUERIES = {
    "dirty_feeds": lambda s, d: dirty_feeds(table(s, d, "part")),
    "dirty_feeds_v2": lambda s, d: dirty_feeds(table(s, d, "part"), 2),
    "normalize_feed": lambda s, d: records(s, d).select("rec_id", "words", "nm"),
    "blocks_adaptive": lambda s, d: _blocks(s, d).select("pass", "block", "rec_id"),
    "pairs_multipass": _pairs,
    "pairs_window": lambda s, d: B.window_pairs(records(s, d), keys()),
    "pairs_key": lambda s, d: B.key_classes(records(s, d), F.lower("brand"), F.col("size_gb")),
    "pairs_all": lambda s, d: B.n_all_pairs(records(s, d)),
    "pairs_unpartitioned": lambda s, d: B.candidate_pairs(B.adaptive_blocks(records(s, d), keys(), places=True), prepartition=False),
    "capped_blocks": lambda s, d: B.capped_blocks(_blocks(s, d), 20),
    "compare_vectors": _vectors,
    "compare_jaro_winkler": lambda s, d: _vectors(s, d, "jaro_winkler"),
    "weigh_pairs": _weighed,
    "decide_pairs": lambda s, d: Y.decide(_weighed(s, d), review=Y.REVIEW),
    "one_to_one": lambda s, d: Y.decide(_weighed(s, d), one_to_one=True),
    "rule_pairs": lambda s, d: Y.rule_match(_vectors(s, d), ["name >= 800 and brand = 1000 and size = 1000", "name = 1000 and price >= 900"]).select("a", "b", F.col("rule").cast("long").alias("rule")),
    "entities": _entity,
    "fused": fused,
    "fusion_retention": fusion_retention,
    "code_match": lambda s, d: R.code_pairs(records(s, d)),
    "hybrid_match": hybrid,
    "synonyms": synonyms,
    "tune_threshold": tune,
    "weights_compared": weights_compared,
    "link_quality": lambda s, d: quality(s, d, _pairs(s, d)),
    "link_quality_v2": lambda s, d: quality(s, d, _pairs(s, d, 2), 2),
    "duplicate_rate": lambda s, d: R.duplicate_rate(R.true_pairs(records(s, d)), records(s, d)),
    "link_methods": method_table,
    "doc_linkage": doc_linkage,
    "doc_near_linkage": doc_near_linkage,
    "vector_linkage": vector_linkage,
}


def _feed_sql(version: int) -> str:
    brand = "case when (p_partkey + g) % 7 = 0 then substr(p_brand, 1, 1) || substr(p_brand, 3) else p_brand end" if version == 2 else "p_brand"
    size = "case when (p_partkey + g) % 11 = 0 then null else p_size end" if version == 2 else "p_size"
    check = " + ".join(f"{3 if i % 2 == 0 else 1} * substr(digits, {i}, 1)::int" for i in range(1, 13))
    gb = lambda u: f"coalesce(size || '{u}', '')"
    return f"""p as (select *, {brand} as brand, {size} as size, '4' || lpad(p_partkey::varchar, 11, '0') as digits from part, (values (0), (1), (2), (3)) v(g) where (p_partkey + g) % 5 <> 0),
feed as (select 4 * p_partkey + g as rec_id, p_partkey as true_id, 'portal' || g as portal,
  case g when 0 then p_name || ' ' || brand || ' ' || {gb('GB')} when 1 then upper(brand || ' ' || p_name || ' HD ' || {gb('GB')})
    when 2 then replace(replace(replace(p_name, 'large', 'lg'), 'small', 'sm'), 'widget', 'wdgt') || ', ' || brand || ', hard disk size ' || {gb('gb')}
    else substr(p_name, 1, (1 + p_partkey % 5)::bigint) || substr(p_name, (3 + p_partkey % 5)::bigint) || ' ' || brand || ' ' || {gb(' GB')} end as title,
  brand, p_type as ptype, size::bigint as size_gb, case when (p_partkey + g) % 3 <> 0 then digits || ((10 - ({check}) % 10) % 10)::varchar end as code,
  round(p_retailprice * 100)::bigint + 50 * g as price_cents from p),
rec as (select *, replace(words, ' ', '') as nm from (select *,
  trim(regexp_replace(regexp_replace(replace(lower(title), lower(brand), ' '), 'hard disk size|\\bhd\\b|[0-9]+ ?gb', ' ', 'g'), '[^a-z]+', ' ', 'g')) as words from feed))"""


_SIM = "1000 - 1000 * levenshtein({0}, {1}) // greatest(length({0}), length({1}))"
_KEYED = """keyed as (select 'A' as pass, rec_id, portal, lower(brand) || lpad(coalesce(size_gb::varchar, ''), 3, '0') || nm as k from rec
  union all select 'C', rec_id, portal, lpad(coalesce(size_gb::varchar, ''), 3, '0') || nm || lower(brand) from rec)"""
_BLOCKS = _KEYED + f""", br as (select *, lag(k) over (partition by pass order by k, rec_id) as prev from keyed),
blk as (select pass, rec_id, portal, k, sum(case when prev is null or {_SIM.format('prev', 'k')} < 700 then 1 else 0 end) over (partition by pass order by k, rec_id rows unbounded preceding)::bigint as block from br)"""


def _pair_sql(other: str = "x.portal <> y.portal") -> str:
    return f"""sized as (select *, count(*) over (partition by pass, block) as n, row_number() over (partition by pass, block order by k, rec_id) as at_ from blk),
cand as (select distinct x.rec_id as a, y.rec_id as b from sized x join sized y on x.pass = y.pass and x.block = y.block and x.rec_id < y.rec_id and {other} and (x.n <= 200 or abs(x.at_ - y.at_) < 5))"""


_VEC = f"""vec as (select a, b, case when x.nm = '' and y.nm = '' then 1000 else {_SIM.format('x.nm', 'y.nm')} end as name, {_SIM.format('lower(x.brand)', 'lower(y.brand)')} as brand,
  case when x.size_gb = y.size_gb then 1000::bigint when x.size_gb is null or y.size_gb is null then null else 0 end as size,
  case when x.price_cents = y.price_cents then 1000 else greatest(0, 1000 - floor(abs(x.price_cents - y.price_cents) * 100000 / (greatest(x.price_cents, y.price_cents) * 10)))::bigint end as price
  from cand join rec x on x.rec_id = a join rec y on y.rec_id = b)"""
_COEF = """wei as (select *, (500 * name + 200 * brand + coalesce(200 * size, 0) + 100 * price) // (800 + case when size is null then 0 else 200 end) as coefficient from vec)"""
_ENT = """mt as (select a, b from wei where coefficient >= 750), und as (select a as u, b as v from mt union all select b, a from mt),
reach as (select rec_id as s, rec_id as t from rec union select s, v from reach join und on u = t), ent as (select s as rec_id, min(t) as entity from reach group by s)"""


def _with(*parts: str, version: int = 1, recursive: bool = False) -> str:
    return f"with {'recursive ' if recursive else ''}" + ",\n".join((_feed_sql(version), *parts)) + "\n"


_CODES = "codes as (select distinct x.rec_id as a, y.rec_id as b from rec x join rec y on x.code = y.code and x.rec_id < y.rec_id and x.portal <> y.portal)"
_TRUTH = "truth as (select distinct x.rec_id as a, y.rec_id as b from rec x join rec y on x.true_id = y.true_id and x.rec_id < y.rec_id and x.portal <> y.portal)"
_ALL = "n_all as (select (sum(n) * sum(n) - sum(n * n))::bigint // 2 as n_pairs from (select portal, count(*) as n from rec group by portal))"


def _quality_sql(version: int) -> str:
    return _with(_BLOCKS, _pair_sql(), _TRUTH, _ALL, version=version) + """, q as (select (select count(*) from cand) as n_pairs, (select count(*) from cand join truth using (a, b)) as n_hit,
      (select count(*) from truth) as n_true, (select n_pairs from n_all) as n_all) select *, 1000 * n_hit // greatest(1, n_pairs) as precision, 1000 * n_hit // greatest(1, n_true) as recall,
      2000 * n_hit // greatest(1, n_pairs + n_true) as f1, 1000000 - 1000000 * n_pairs // greatest(1, n_all) as reduction_ppm from q"""


ORACLES = {
    "dirty_feeds": _with() + "select * from feed",
    "dirty_feeds_v2": _with(version=2) + "select * from feed",
    "normalize_feed": _with() + "select rec_id, words, nm from rec",
    "blocks_adaptive": _with(_BLOCKS) + "select pass, block, rec_id from blk",
    "pairs_multipass": _with(_BLOCKS, _pair_sql()) + "select a, b from cand",
    "pairs_unpartitioned": _with(_BLOCKS, _pair_sql("true")) + "select a, b from cand",
    "pairs_window": _with(_KEYED) + """, rn as (select *, row_number() over (partition by pass order by k, rec_id) as at_ from keyed)
      select distinct least(x.rec_id, y.rec_id) as a, greatest(x.rec_id, y.rec_id) as b from rn x join rn y on x.pass = y.pass and y.at_ between x.at_ + 1 and x.at_ + 4 and x.portal <> y.portal""",
    "pairs_key": _with() + """select rec_id, portal, case when brand is null or size_gb is null then rec_id else min(rec_id) over k end as class_id,
      case when brand is null or size_gb is null or portal is null then 0 else count(portal) over k - count(*) over (partition by lower(brand), size_gb, portal) end as n_links
      from rec window k as (partition by lower(brand), size_gb)""",
    "pairs_all": _with(_ALL) + "select n_pairs from n_all",
    "capped_blocks": _with(_BLOCKS) + "select pass, block, count(*) as n from blk group by all having count(*) > 20",
    "compare_vectors": _with(_BLOCKS, _pair_sql(), _VEC) + "select * from vec",
    "weigh_pairs": _with(_BLOCKS, _pair_sql(), _VEC, _COEF) + "select * from wei",
    "decide_pairs": _with(_BLOCKS, _pair_sql(), _VEC, _COEF) + "select a, b, coefficient, case when coefficient >= 750 then 'match' else 'review' end as verdict from wei where coefficient >= 600",
    "one_to_one": _with(_BLOCKS, _pair_sql(), _VEC, _COEF) + """select a, b, coefficient, 'match' as verdict from (select *, row_number() over (partition by a order by coefficient desc, b) as ra,
      row_number() over (partition by b order by coefficient desc, a) as rb from wei where coefficient >= 750) where ra = 1 and rb = 1""",
    "rule_pairs": _with(_BLOCKS, _pair_sql(), _VEC) + """select * from (select a, b, case when name >= 800 and brand = 1000 and size = 1000 then 0::bigint when name = 1000 and price >= 900 then 1::bigint end as rule from vec) where rule is not null""",
    "entities": _with(_BLOCKS, _pair_sql(), _VEC, _COEF, _ENT, recursive=True) + "select * from ent",
    "fused": _with(_BLOCKS, _pair_sql(), _VEC, _COEF, _ENT, recursive=True) + """select entity, count(*) as n_records, array_to_string(list_sort(list(distinct portal)), '|') as sources,
      array_to_string(list_sort(list(distinct title)), '|') as titles, array_to_string(list_sort(list(distinct price_cents)), '|') as prices, min(title) as title from rec join ent using (rec_id) group by entity""",
    "fusion_retention": _with(_BLOCKS, _pair_sql(), _VEC, _COEF, _ENT, recursive=True) + """select 'title' as field, count(*) as n_values, count(*) as n_kept from (select distinct entity, title from rec join ent using (rec_id))
      union all select 'code', count(*), count(*) from (select distinct entity, code from rec join ent using (rec_id) where code is not null)""",
    "code_match": _with(_CODES) + "select a, b from codes",
    "synonyms": _with(_CODES) + """, w as (select rec_id, list_filter(string_split(words, ' '), lambda x: x <> '') as ws from rec), c as (select t, count(*) as n from (select unnest(ws) as t from w) group by t),
      d as (select list_distinct(list_filter(p.ws, lambda t: not list_contains(q.ws, t))) as x, list_distinct(list_filter(q.ws, lambda t: not list_contains(p.ws, t))) as y from codes join w p on p.rec_id = a join w q on q.rec_id = b),
      e as (select x[1] as x, y[1] as y from d where len(x) = 1 and len(y) = 1),
      f as (select case when cx.n > cy.n or (cx.n = cy.n and x < y) then y else x end as variant, case when cx.n > cy.n or (cx.n = cy.n and x < y) then x else y end as canonical from e join c cx on cx.t = x join c cy on cy.t = y)
      select variant, canonical, count(*) as support from f group by all having count(*) >= 5""",
    "tune_threshold": _with(
        _BLOCKS, _pair_sql(), _VEC, _COEF, _TRUTH,
    ) + """, g as (select unnest(range(500, 1000, 50)) as threshold), m as (select coefficient, t.a is not null as t from wei left join truth t using (a, b)),
      r as (select threshold, count(*) filter (coefficient >= threshold and t) as tp, count(*) filter (coefficient >= threshold and not t) as fp from g, m group by threshold)
      select threshold, tp, fp, (select count(*) from truth) - tp as fn, 2000 * tp // greatest(1, 2 * tp + fp + (select count(*) from truth) - tp) as f1 from r""",
    "weights_compared": _with(
        _BLOCKS, _pair_sql(), _VEC, _COEF, _TRUTH,
    ) + """, both_ as (select 'hand set' as weights, a, b, coefficient from wei
        union all select 'plain mean', a, b, (name + brand + coalesce(size, 0) + price) // (3 + case when size is null then 0 else 1 end) from vec),
      g as (select unnest(range(500, 1000, 50)) as threshold), m as (select weights, coefficient, t.a is not null as t from both_ left join truth t using (a, b)),
      c as (select weights, threshold, count(*) filter (coefficient >= threshold and t) as tp, count(*) filter (coefficient >= threshold and not t) as fp from g, m group by all),
      r as (select *, (select count(*) from truth) - tp as fn, 2000 * tp // greatest(1, tp + fp + (select count(*) from truth)) as f1 from c)
      select *, threshold = 750 as by_hand, row_number() over (partition by weights order by f1 desc, fp, threshold) = 1 as trained from r""",
    "link_quality": _quality_sql(1),
    "link_quality_v2": _quality_sql(2),
    "duplicate_rate": _with(_TRUTH, _ALL) + "select (select count(*) from truth) as n_true, n_pairs, 1000000 * (select count(*) from truth) // n_pairs as ppm from n_all",
    "hybrid_match": _with(
        _CODES, "plc as (select a as rec_id from codes union select b from codes)", "rst as (select * from rec anti join plc using (rec_id))", _BLOCKS.replace("from rec", "from rst"), _pair_sql(), _VEC, _COEF,
    ) + "select a, b, 'code' as via from codes union all select a, b, 'fields' from wei where coefficient >= 750",
    "vector_linkage": """with v as (select vec_id, embedding::double[] as e, len(embedding) as dim from embeddings where vec_id is not null and len(embedding) > 0
        and len(list_filter(embedding, lambda x: x is null or not isfinite(x) or abs(x) >= 1e150)) = 0 and len(list_filter(embedding, lambda x: abs(x) > 1e-150)) > 0),
      c as (select q.vec_id as q, v.vec_id, floor(list_inner_product(v.e, q.e) * 1000 / (sqrt(list_inner_product(v.e, v.e)) * sqrt(list_inner_product(q.e, q.e))))::bigint as cosine
        from v join v q on q.vec_id % 100 = 0 and v.dim = q.dim and v.vec_id <> q.vec_id)
      select * from (select *, row_number() over (partition by q order by cosine desc, vec_id) as place from c) where place <= 3""",
    "doc_linkage": """with h as (select doc_id, list_sort(list_distinct(regexp_split_to_array(lower(text), '\\s+'))) as ws from documents), f as (select *, min(doc_id) over (partition by ws) as a from h)
      select a, doc_id as b from f where a <> doc_id""",
}
