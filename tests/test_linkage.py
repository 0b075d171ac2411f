import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from pricescope.io.layers import table
from pricescope.link import blocking, feeds, normalize, resolve, similarity
from pricescope.workloads import linkage


@pytest.fixture(scope="module")
def records(spark, sf):
    return normalize.normalize(feeds.dirty_feeds(table(spark, sf, "part"))).cache()


def keys():
    return {"A": blocking.key_a(), "C": blocking.key_c()}


@pytest.mark.parametrize("ranges", [1, 3, 11])
def test_distributed_blocks_equal_one_window(records, ranges):
    one = blocking.adaptive_blocks_one_window(records, keys())
    many = blocking.adaptive_blocks(records, keys(), ranges=ranges)
    assert sorted(map(tuple, one.collect())) == sorted(map(tuple, many.collect()))


def test_thresholds_at_the_ends(records):
    n = records.count()
    assert blocking.adaptive_blocks(records, {"A": blocking.key_a()}, theta=0).select("block").distinct().count() == 1
    assert blocking.adaptive_blocks(records, {"A": blocking.key_a()}, theta=1001).select("block").distinct().count() == n


def test_pairs_are_nested(records):
    both = {tuple(r) for r in blocking.candidate_pairs(blocking.adaptive_blocks(records, keys())).collect()}
    one = {tuple(r) for r in blocking.candidate_pairs(blocking.adaptive_blocks(records, {"A": blocking.key_a()})).collect()}
    every = {tuple(r) for r in blocking.all_pairs(records).collect()}
    assert one <= both <= every and len(every) == blocking.n_all_pairs(records).first()[0]


def test_oversized_blocks_fall_back_to_windows(records):
    blocks = blocking.adaptive_blocks(records, {"A": blocking.key_a()}, theta=0)
    got = {tuple(r) for r in blocking.candidate_pairs(blocks, b_max=10, width=4, prepartition=False).collect()}
    ids = sorted(r["rec_id"] for r in records.select("rec_id").collect())
    assert got == {(a, b) for i, a in enumerate(ids) for b in ids[i + 1 : i + 4]}


def test_block_heads_refine(records):
    blocks = blocking.adaptive_blocks(records, keys())
    fine = blocking.refine_by_head(blocks, records, keys())
    assert fine.count() == blocks.count() and fine.select("pass", "block", "sub").distinct().count() >= blocks.select("pass", "block").distinct().count()


def test_two_spellings_are_one_triple(spark):
    df = spark.createDataFrame([("HD 160GB",), ("hard disk size 160gb",), ("no number",)], "t string")
    got = [r[0] for r in df.select(normalize.harmonize_feature(F.col("t"))).collect()]
    assert got[0] == got[1] and (got[0]["name"], int(got[0]["value"]), got[0]["unit"]) == ("size", 160, "GB") and got[2] is None


def test_metrics(spark):
    df = spark.createDataFrame([("martha", "marhta"), ("night", "nacht"), ("a b c", "a b d"), ("", ""), (None, "x")], "a string, b string")
    of = lambda m: [r[0] for r in df.select(similarity.similarity(F.col("a"), F.col("b"), m)).collect()]
    assert of("jaro_winkler")[0] == 961 and of("dice")[1] == 250 and of("jaccard")[2] == 500 and of("cosine")[2] == 666
    for m in ("exact", "levenshtein", "jaro_winkler", "jaccard", "dice", "prefix", "soundex"):
        assert of(m)[4] is None and of(m)[3] == 1000
    with pytest.raises(ValueError):
        similarity.similarity(F.col("a"), F.col("b"), "other")


def test_nulls_drop_out_of_the_coefficient(spark):
    v = spark.createDataFrame([(1, 2, 1000, 500, None, 0), (3, 4, None, None, None, None)], "a long, b long, name long, brand long, size long, price long")
    assert [r["coefficient"] for r in similarity.weigh(v).orderBy("a").collect()] == [(500 * 1000 + 200 * 500) // 800, None]


def test_prior_weights(spark):
    rows = [(True, 900)] * 90 + [(True, 100)] * 10 + [(False, 900)] * 5 + [(False, 100)] * 95
    odds, prior = similarity.prior_weights(spark.createDataFrame(rows, "match boolean, name long"), 0.01, {"name": 700})
    assert odds["name"][0] > 3 > 0 > odds["name"][1] and prior < -6
    scored = similarity.weigh_odds(spark.createDataFrame(rows, "match boolean, name long"), odds, prior, {"name": 700})
    assert scored.where("match").agg(F.avg("log_odds")).first()[0] > scored.where("not match").agg(F.avg("log_odds")).first()[0]


def test_codes(spark):
    df = spark.createDataFrame([("4006381333931",), ("4006381333932",), ("x",), (None,)], "c string")
    assert [r[0] for r in df.select(normalize.code_valid(F.col("c"))).collect()] == [True, False, False, False]


def test_entities_against_union_find(spark):
    r = random.Random(2)
    edges = [(r.randint(0, 90), r.randint(0, 90)) for _ in range(60)] + [(i, i + 1) for i in range(100, 130)]
    up = list(range(131))

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in edges:
        x, y = find(a), find(b)
        up[max(x, y)] = min(x, y)
    got = {x["rec_id"]: x["entity"] for x in resolve.entities(spark.createDataFrame(edges, "a long, b long"), spark.range(131).withColumnRenamed("id", "rec_id")).collect()}
    assert got == {i: find(i) for i in range(131)}


def test_fusion_loses_nothing(spark, sf):
    done = resolve.link(feeds.dirty_feeds(table(spark, sf, "part")))
    for row in resolve.fusion_retention(done.records, done.entity, done.fused, ["title", "code", "price_cents"]).collect():
        assert row["n_values"] == row["n_kept"] > 0
    q = resolve.link_quality(done.pairs, resolve.true_pairs(done.records), done.records).first()
    assert q["n_hit"] > 0 and q["precision"] > 700
    # without the shortcut, records that a code has placed are compared too
    full = resolve.link(feeds.dirty_feeds(table(spark, sf, "part")), resolve.LinkConfig(use_code=False))
    assert resolve.link_quality(full.pairs, resolve.true_pairs(full.records), full.records).first()["recall"] > q["recall"]
    for policy in ("longest", "newest", "most_frequent"):
        assert resolve.fuse(done.records, done.entity, ["title"], policy).count() == done.fused.count()


def test_learned_synonyms_are_used(spark, sf, records):
    learned = resolve.learn_synonyms(resolve.code_pairs(records), records, least=2).cache()
    found = {(r["variant"], r["canonical"]) for r in learned.collect()}
    assert any({"lg", "large"} == set(p) or {"sm", "small"} == set(p) or {"wdgt", "widget"} == set(p) for p in found)
    again = normalize.normalize(feeds.dirty_feeds(table(spark, sf, "part")), learned)
    assert again.count() == records.count()


def test_nearest_vectors_over_all_labels(spark, tmp_path):
    r = np.random.default_rng(3)
    x = r.normal(size=(420, 8))
    x[201] = x[200]
    rows = [(i, [float(y) for y in e], None if i == 100 else i % 5) for i, e in enumerate(x)] + [(500, None, 1), (600, [0.0] * 8, 1), (700, [1.0] * 3, 1)]
    spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int").write.parquet(f"{tmp_path}/embeddings.parquet")
    want = []
    for q in range(0, 420, 100):
        # summed in order, as the query says
        cos = {i: int(np.floor(sum(a * b for a, b in zip(e, x[q])) * 1000 / (sum(a * a for a in e) ** 0.5 * sum(a * a for a in x[q]) ** 0.5))) for i, e in enumerate(x) if i != q}
        want += [(q, i, cos[i], p) for p, i in enumerate(sorted(cos, key=lambda i: (-cos[i], i))[:3], 1)]
    for chunk in (1024, 50):
        got = linkage.vector_linkage(spark, str(tmp_path), chunk=chunk).select("q", "vec_id", "cosine", "place").collect()
        assert sorted(map(tuple, got)) == sorted(want)
    assert any(i % 5 != q % 5 for q, i, _, _ in want)


def test_near_copies_against_brute_force(spark):
    r = random.Random(4)
    say = lambda n: " ".join(r.choices("abcdefghijklmnopqrstuvwxyz", k=n))
    base, rows = say(60), [(90, None), (91, " "), (92, "one"), (93, "One"), (None, "one")]
    for i in range(40):
        near = base.split()
        for j in r.sample(range(60), i % 5):
            near[j] = "other"
        rows.append((i, " ".join(near) if i % 4 else say(60)))
    sets = {}
    for d, t in rows:
        w = (t or "").lower().split()
        if d is not None and w:
            sets[d] = {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))}
    share = lambda a, b: len(a & b) / len(a | b)
    want = sorted((a, b, 1000 * len(sets[a] & sets[b]) // len(sets[a] | sets[b])) for a in sets for b in sets if a < b and share(sets[a], sets[b]) >= 0.75)
    got = sorted(map(tuple, linkage.near_copies(spark.createDataFrame(rows, "doc_id long, text string")).collect()))
    assert got == want and any(j < 1000 for _, _, j in got)


def test_large_blocks_are_windowed_in_key_order(spark):
    from pricescope.link import blocking

    rows = [((i * 37) % 100, "ab"[i % 2], f"k{i:03d}") for i in range(100)]  # rec_id says nothing about the key
    records = spark.createDataFrame(rows, "rec_id long, portal string, title string")
    blocks = blocking.adaptive_blocks(records, {"A": F.col("title")}, theta=0, places=True)
    got = {tuple(r) for r in blocking.candidate_pairs(blocks, b_max=10, width=3, prepartition=False).collect()}
    order = [r[0] for r in rows]
    assert got == {tuple(sorted((order[i], order[j]))) for i in range(100) for j in range(i + 1, min(100, i + 3))}


def test_records_are_never_broadcast_to_be_compared(spark, sf):
    r = normalize.normalize(feeds.dirty_feeds(table(spark, sf, "part")))
    pairs = resolve.code_pairs(r)
    plan = similarity.compare(pairs.select("a", "b"), r)._jdf.queryExecution().sparkPlan().toString()
    assert plan.count("SortMergeJoin [a#") == plan.count("SortMergeJoin [b#") == 1


def test_weighing_and_tuning_broadcast_no_table_of_records_or_pairs(spark, sf):
    r = normalize.normalize(feeds.dirty_feeds(table(spark, sf, "part")))
    plan = lambda df: df._jdf.queryExecution().sparkPlan().toString()
    weighed, truth = similarity.weigh(similarity.compare(resolve.code_pairs(r).select("a", "b"), r)), resolve.true_pairs(r)
    assert "BroadcastHashJoin" not in plan(weighed)
    assert "BroadcastHashJoin" not in plan(truth) and "BroadcastHashJoin" not in plan(resolve.tune_threshold(weighed, truth, [700]))


def test_entities_and_fusion_broadcast_no_records(spark, sf):
    r = normalize.normalize(feeds.dirty_feeds(table(spark, sf, "part")))
    plan = lambda df: df._jdf.queryExecution().sparkPlan().toString()
    entity = resolve.entities(resolve.code_pairs(r), r)
    fused = resolve.fuse(r, entity, ["title"])
    assert "BroadcastHashJoin" not in plan(entity) and "BroadcastHashJoin" not in plan(fused)
    assert "BroadcastHashJoin" not in plan(resolve.fusion_retention(r, entity, fused, ["title"]))


@pytest.mark.parametrize("prepartition", [True, False])
def test_key_classes_hold_every_pair_and_write_none(spark, prepartition):
    rows = [(i, "abc"[i // 7 % 3] if i % 7 else None, f"k{i % 3}" if i % 5 else None, i % 4) for i in range(60)]
    records = spark.createDataFrame(rows, "rec_id long, portal string, brand string, size_gb long")
    key = F.col("brand"), F.col("size_gb")
    pairs = {tuple(r) for r in blocking.key_pairs(records, *key, prepartition=prepartition).collect()}
    got = blocking.key_classes(records, *key, prepartition=prepartition).collect()
    apart = lambda x, y: not prepartition or (x["portal"] and y["portal"] and x["portal"] != y["portal"])
    assert pairs and {(x["rec_id"], y["rec_id"]) for x in got for y in got if x["rec_id"] < y["rec_id"] and x["class_id"] == y["class_id"] and apart(x, y)} == pairs
    assert {x["rec_id"]: x["n_links"] for x in got} == {i: sum(i in p for p in pairs) for i in range(60)}
    assert all(x["class_id"] <= x["rec_id"] for x in got)
    many = spark.range(20_000).selectExpr("id as rec_id", "concat('p', id % 2) as portal", "'x' as brand", "1L as size_gb")  # 100 million pairs
    assert blocking.key_classes(many, *key).agg(F.sum("n_links"), F.max("class_id")).first()[:] == (200_000_000, 0)


def test_pairs_of_a_key_are_measured_from_counts(spark, sf, records):
    truth, key = resolve.true_pairs(records), (F.lower("brand"), F.col("size_gb"))
    want = resolve.link_quality(blocking.key_pairs(records, *key), truth, records)
    got = resolve.key_quality(records, truth, *key)
    assert got.columns == want.columns and got.dtypes == want.dtypes and got.first() == want.first()


def test_workload_tables_broadcast_no_records(spark, sf):
    plan = lambda df: df._jdf.queryExecution().sparkPlan().toString()
    for name in ("weigh_pairs", "weights_compared"):
        assert "BroadcastHashJoin" not in plan(linkage.QUERIES[name](spark, sf))


def test_weights_compared_broadcasts_no_records_in_its_steps(spark, sf, monkeypatch):
    plans, stored = {}, linkage.stored
    monkeypatch.setattr(linkage, "stored", lambda df, name: plans.setdefault(name, df._jdf.queryExecution().sparkPlan().toString()) and stored(df, name))
    linkage.QUERIES["weights_compared"](spark, sf)
    assert {"pairs", "vectors", "truth"} <= set(plans)
    assert "BroadcastHashJoin" not in plans["vectors"] + plans["truth"]
