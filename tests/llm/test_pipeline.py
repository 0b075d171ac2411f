"""Each stage of the pipeline, judged on its own input."""

from collections import Counter

import corpus_pipeline
from pricescope.llm import line_dedup, minhash_dedup, mixing, quality_rules
from pricescope.llm.common import stored, table


def test_stages(spark, sf):
    docs = table(spark, sf, "documents")
    columns = docs.columns
    steps = dict(corpus_pipeline.STAGES)
    assert list(steps) == ["quality_rules", "line_dedup", "near_dedup", "mixing", "packing"]

    kept = stored(steps["quality_rules"](spark, docs, sf), "t1")
    want = Counter(r["doc_id"] for r in quality_rules.quality_rules(docs).where("kept").collect())
    assert kept.columns == columns and Counter(r["doc_id"] for r in kept.collect()) == want

    lines = stored(steps["line_dedup"](spark, kept, sf), "t2")
    done = {r["doc_id"]: r for r in line_dedup.line_dedup(kept).select("row.doc_id", "kept_text", "n_lines", "n_removed").collect()}
    got = {r["doc_id"]: r for r in lines.collect()}
    assert lines.columns == columns and all(r["text"] == done[d]["kept_text"] and r["n_chars"] == len(r["text"]) for d, r in got.items())
    assert set(done) - set(got) == {d for d, r in done.items() if r["n_lines"] and r["n_removed"] == r["n_lines"]}
    seen = [x for r in lines.collect() for x in r["text"].split("\n") if x.split()]
    assert len(seen) == len(set(seen))

    once = stored(steps["near_dedup"](spark, lines, sf), "t3")
    want = {r["doc_id"] for r in minhash_dedup.near_duplicates(lines).where("kept").collect()}
    assert once.columns == columns and sorted(r["doc_id"] for r in once.collect()) == sorted(want)

    mixed = stored(steps["mixing"](spark, once, sf), "t4")
    words, target = Counter(), {r["source"]: (r["target"], r["m"]) for r in mixing.mix(once).groupBy("source").agg({"target": "max", "size": "max"}).withColumnsRenamed({"max(target)": "target", "max(size)": "m"}).collect()}
    for r in mixed.collect():
        words[r["source"]] += len((r["text"] or "").encode().split())
    assert mixed.columns == columns and all(abs(words[s] - t) <= m / 2 + 1 for s, (t, m) in target.items())

    packed = steps["packing"](spark, mixed, sf).collect()
    fill = Counter()
    for r in packed:
        fill[r["sequence_id"]] += r["length"]
    assert max(fill.values()) <= 4096 and sum(r["piece"] == 0 for r in packed) == mixed.count()


def test_run(spark, sf):
    assert corpus_pipeline.run(spark, sf).count() > 0
