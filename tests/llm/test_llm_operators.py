"""Each operator against a brute-force version, on the small tables and on awkward rows."""

import hashlib
import html
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest

from pricescope.llm import common, html_main_text, line_dedup, minhash_dedup, mixing, packing, quality_classifier, quality_rules, substring_dedup, token_files

WORD = re.compile(r"[^\x20\x09-\x0D]+")
DOCS = "doc_id long, text string, lang string, source string, n_chars long, size long, key string"


def words(text):
    return WORD.findall(text or "")


def awkward():
    """Nulls, empty and long texts, ties, repeated rows, and columns whose names clash with the operators' own."""
    r = random.Random(5)
    vocab = ["".join(r.choices("abcdefghij", k=r.randint(2, 7))) for _ in range(300)]
    say = lambda n: " ".join(r.choices(vocab, k=n))
    base, shared = say(120), say(60)
    rows = [
        (1, None), (2, ""), (3, " \t\n "), (4, "one"), (5, base), (6, base), (6, base), (None, base), (None, None), (7, base.upper()),
        (8, base + " tail"), (9, say(5000)), (10, say(40) + "\n" + shared + "\n" + say(40)), (11, shared), (12, say(50) + " " + shared),
        (13, "\n".join([say(12)] * 3)), (14, "é ñ   x   y\x1cz\n\n\nq " * 9), (15, "a b c a b c a b c"), (16, say(36)),
        (17, "<|endoftext|> it's they'll   spaced\t\ttabs 123 4567 <|startoftext|>"), (18, " lead and trail "), (19, "x" * 5000),
    ]
    for k in range(20, 60):
        near = base.split()
        for i in r.sample(range(120), k % 6):
            near[i] = r.choice(vocab)
        rows.append((k, " ".join(near)))
    return [(d, t, [None, "en", "de"][i % 3], [None, "s1", "s2", "s3"][i % 4], 1, 2, "k") for i, (d, t) in enumerate(rows)]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(awkward(), DOCS)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], DOCS)


@pytest.fixture(scope="module")
def small(spark, sf):
    return common.table(spark, sf, "documents")


def pairs(df):
    return [(r["doc_id"], r["text"]) for r in df.select("doc_id", "text").collect()]


def by_brute_substring(rows, window):
    seen = Counter()
    for _, t in rows:
        w = words(t)
        seen.update(tuple(w[i : i + window]) for i in range(len(w) - window + 1))
    out = []
    for d, t in rows:
        w = words(t)
        gone = set()
        for i in range(len(w) - window + 1):
            if seen[tuple(w[i : i + window])] > 1:
                gone.update(range(i, i + window))
        kept = " ".join(x for i, x in enumerate(w) if i not in gone)
        out.append((d, len(w), len(gone), hashlib.sha256(kept.encode()).hexdigest()))
    return sorted(out, key=repr)


@pytest.mark.parametrize("window,gram,hot", [(35, 4, 100_000), (8, 2, 100_000), (8, 2, 3), (5, 5, 1)])
def test_substring_dedup(docs, window, gram, hot):
    got = substring_dedup.substring_dedup(docs, window, gram, hot_at=hot).drop("text").collect()
    assert sorted(map(tuple, got), key=repr) == by_brute_substring(pairs(docs), window)


def test_substring_dedup_table(small, none):
    got = substring_dedup.substring_dedup(small).drop("text").collect()
    assert sorted(map(tuple, got), key=repr) == by_brute_substring(pairs(small), 35)
    assert substring_dedup.substring_dedup(none).count() == 0


def test_hash_collisions_are_settled_by_words(monkeypatch):
    monkeypatch.setattr(substring_dedup, "gram_hashes", lambda h, n: np.zeros(max(0, len(h) - n + 1), np.uint64))
    got = dict(substring_dedup._repeated([b"a b c d", b"x b c y", b"q r s t"], np.array([1, 1, 1]), 2))
    runs = sorted(np.frombuffer(v, "<i4").tolist() for v in got.values())
    assert runs == [[1, 3], [1, 3]]


def by_brute_near(rows, percent=75, n=5):
    sets = []
    for d, t in rows:
        w = [re.sub("[A-Z]", lambda m: m[0].lower(), x) for x in words(t)]
        sets.append((d, {tuple(w[i : i + n]) for i in range(max(1, len(w) - n + 1))} if w else set()))
    up = {d: d for d, _ in sets}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for i, (a, s) in enumerate(sets):
        for b, t in sets[:i]:
            if a is not None and b is not None and s and t and 100 * len(s & t) >= percent * len(s | t):
                x, y = find(a), find(b)
                up[max(x, y)] = min(x, y)
    return sorted(((d, len(s), None if d is None else find(d), d is None or find(d) == d) for d, s in sets), key=repr)


@pytest.mark.parametrize("most", [4096, 4])
def test_near_duplicates(docs, most):
    got = minhash_dedup.near_duplicates(docs, most=most).drop("th").collect()
    assert sorted(map(tuple, got), key=repr) == by_brute_near(pairs(docs))


def test_near_duplicates_table(small, none):
    got = minhash_dedup.near_duplicates(small).drop("th").collect()
    assert sorted(map(tuple, got), key=repr) == by_brute_near(pairs(small))
    assert minhash_dedup.near_duplicates(none).count() == 0
    assert minhash_dedup.deduplicated(small).count() == sum(r["kept"] for r in got)


def test_near_duplicates_over_blocks(spark):
    """Clusters of many blocks: all tied to one leader, and bridges between what two leaders would take."""
    r = random.Random(8)
    say = lambda n: " ".join(r.choices("abcdefghijklmnopqrstuvwxyz", k=n))
    last = say(50)
    rows = [(i, f"{last} last{i}") for i in range(24)]
    near = say(80).split()
    for i in range(100, 150):  # each a few words further from the first: a chain whose ends are no near copies
        near[(7 * i) % 80] = f"w{i}"
        rows.append((i, " ".join(near)))
    docs = spark.createDataFrame([(d, t, None, None, 1, 2, "k") for d, t in rows], DOCS)
    for most in (4, 9):
        got = sorted(map(tuple, minhash_dedup.near_duplicates(docs, most=most).drop("th").collect()), key=repr)
        assert got == by_brute_near(rows)
        assert {c for d, _, c, _ in got if d < 24} == {0}


def test_components(spark):
    r = random.Random(1)
    edges = [(r.randint(0, 300), r.randint(0, 300)) for _ in range(150)] + [(i, i + 1) for i in range(400, 480)] + [(500, k) for k in range(501, 540)]
    up = list(range(600))

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in edges:
        x, y = find(a), find(b)
        up[max(x, y)] = min(x, y)
    want = {x: find(x) for e in edges if e[0] != e[1] for x in e}
    df = spark.createDataFrame(edges, "a long, b long").repartition(7)
    got = {r["node"]: r["component"] for r in common.components(df).collect()}
    assert got == want


def edits(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


def by_brute_lines(rows, threshold, least):
    order = sorted({(d is not None, d or 0, h, p, x) for d, t, h in rows if t is not None for p, x in enumerate(t.split("\n")) if words(x)})
    first = {}
    for o in order:
        first.setdefault(o[4], o[:4])
    lines = sorted(first, key=first.get)
    late = set()
    for i, x in enumerate(lines):
        for y in lines[:i]:
            if min(len(x), len(y)) >= least and abs(len(x) - len(y)) <= threshold and edits(x, y) <= threshold:
                late.add(x)
                break
    kept = {first[x] for x in lines if x not in late}
    out = []
    for d, t, h in rows:
        ls = (t or "").split("\n")
        left = [x for p, x in enumerate(ls) if not words(x) or (d is not None, d or 0, h, p) in kept]
        n, m = sum(bool(words(x)) for x in ls), sum(bool(words(x)) for x in left)
        out.append((d, None if t is None else "\n".join(left), n, n - m))
    return sorted(out, key=repr)


def test_line_dedup(spark, none):
    r = random.Random(3)
    lines = ["".join(r.choices("abcdé ", k=r.randint(18, 26))) for _ in range(40)]
    rows = []
    for d in range(60):
        mine = r.sample(lines, 4) + ["", " "]
        for i in (0, 1):
            x = list(mine[i])
            for _ in range(r.randint(0, 3)):
                k = r.randrange(len(x))
                x[k : k + 1] = r.choice([[], ["z"], [x[k], "q"]])
            mine[i] = "".join(x)
        rows.append((d, "\n".join(mine)))
    rows += [(3, rows[3][1]), (None, rows[5][1]), (None, "alone and new, twenty chars"), (70, None), (71, ""), (72, "\n\n")]
    from pyspark.sql import functions as F

    df = spark.createDataFrame(rows, "doc_id long, text string")
    with_h = [tuple(x) for x in df.select("doc_id", "text", F.xxhash64("text")).collect()]
    for t in (1, 2):
        got = line_dedup.line_dedup(df, threshold=t, least=20, few=3).select("row.doc_id", "kept_text", "n_lines", "n_removed").collect()
        assert Counter(map(tuple, got)) == Counter(by_brute_lines(with_h, t, 20))
    assert line_dedup.line_dedup(none).count() == 0
    assert line_dedup.deduplicated(none).columns == none.columns


def test_line_dedup_with_one_hot_segment(spark):
    """Lines of one template: with another word somewhere, with a longer word, and numbered ones, all under the same keys."""
    from pyspark.sql import functions as F

    r = random.Random(1)
    vocab = ["".join(r.choices("abcdefgh", k=r.randint(3, 6))) for _ in range(60)]
    base, rows = [r.choice(vocab) for _ in range(14)], []
    for d in range(300):
        w = list(base)
        w[r.randrange(14)] = r.choice(vocab)
        if r.random() < 0.3:
            w[r.randrange(14)] += r.choice("xyz")
        rows.append((d, " ".join(w) + "\n" + " ".join(r.choices(vocab, k=9))))
    rows += [(1000 + i, f"item number {i:04d} of the same long template that goes on for a while") for i in range(90)]
    names = {"th": F.lit("c"), "row": F.lit(1), "lid": F.lit(2), "_h": F.lit(3), "key": F.lit(4), "places": F.lit(5), "n_chars": F.lit(6)}
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumns(names)
    with_h = [tuple(x) for x in df.select("doc_id", "text", F.xxhash64("text")).collect()]
    want = Counter(by_brute_lines(with_h, 2, 40))
    for few, levels in ((16, 3), (2, 6)):
        got = line_dedup.line_dedup(df, few=few, levels=levels).select("row.doc_id", "kept_text", "n_lines", "n_removed").collect()
        assert Counter(map(tuple, got)) == want
    left = line_dedup.deduplicated(df).drop("doc_id", "text", "n_chars").distinct().collect()
    assert [tuple(x) for x in left] == [("c", 1, 2, 3, 4, 5)]


def test_edits_bit_parallel(spark):
    r = random.Random(1)
    rows = []
    for _ in range(600):
        a = "".join(r.choices("ab\u00e9\U0001f600", k=r.randint(0, 14)))
        x = list(a)
        for _ in range(r.randint(0, 4)):
            k = r.randrange(len(x) + 1)
            x[k : k + r.randint(0, 1)] = r.choice([[], ["z"], ["a"]])
        rows.append((a, "".join(x)))
    df = spark.createDataFrame(rows, "a string, b string")
    for t in (1, 2, 3):
        got = df.select("a", "b", line_dedup.within(df["a"], df["b"], t).alias("near")).collect()
        assert all(g["near"] == (edits(g["a"], g["b"]) <= t) for g in got)


def tokenizer(name):
    from pricescope import _tokenizer_assets
    from tokenizers import Tokenizer

    return _tokenizer_assets.path(name), Tokenizer.from_file(_tokenizer_assets.path(name))


def crc(ids):
    return zlib.crc32(np.array(ids, "<u4").tobytes())


@pytest.mark.parametrize("which", ["docs", "small", "none"])
def test_token_files(request, which):
    df = request.getfixturevalue(which)
    path, tok = tokenizer("byte_bpe_50k.json")
    got = sorted(map(tuple, token_files.token_digests(df, path).collect()), key=lambda r: r[1])
    want, at = Counter(), 0
    for d, t in pairs(df):
        ids = tok.encode(t or "", add_special_tokens=False).ids + [2]
        want[d, len(ids), crc(ids)] += 1
    assert Counter((d, n, c) for d, _, n, c in got) == want
    for d, start, n, _ in got:
        assert start == at
        at += n
    assert [(d is not None, d or 0) for d, *_ in got] == sorted((d is not None, d or 0) for d, *_ in got)


@pytest.mark.parametrize("top", [1, 2, 300, 50257, 3_000_000])
def test_direct_codes(top):
    ids = np.random.default_rng(top).zipf(1.3, 5000).clip(0, top).astype(np.uint32) - np.uint32(1 if top > 1 else 0)
    lengths = np.array([0, 1, 2000, 0, 2999])
    file = token_files.TokenFile(token_files.encode([5, None, 7, 8, 9], lengths, ids))
    assert (file.range(0, 5000) == ids).all() and file.doc_ids == [5, None, 7, 8, 9] and file.offsets.tolist() == [0, 0, 1, 2001, 2001, 5000]
    for i in random.Random(top).sample(range(5000), 60):
        assert file.token(i) == ids[i]
        assert (file.range(i, min(5000, i + 77)) == ids[i : i + 77]).all()


@pytest.mark.parametrize("which,length", [("docs", 4096), ("docs", 64), ("small", 4096), ("none", 64)])
def test_packing(request, which, length):
    df = request.getfixturevalue(which)
    path, tok = tokenizer("word_bpe_49k.json")
    got = packing.pack(df, path, length).collect()
    want = Counter()
    for d, t in pairs(df):
        ids = tok.encode(t or "", add_special_tokens=False).ids + [1]
        want.update((d, k, at, len(ids[at : at + length]), crc(ids[at : at + length])) for k, at in enumerate(range(0, len(ids), length)))
    assert Counter((r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in got) == want
    bins = defaultdict(list)
    for r in got:
        bins[r["sequence_id"]].append((r["offset"], r["length"]))
    for parts in bins.values():
        at = 0
        for offset, n in sorted(parts):
            assert offset == at
            at += n
        assert at <= length
    least = -(-sum(r["length"] for r in got) // length)
    assert len(bins) <= least + max(1, least // 50)


def test_bin_completion_beats_best_fit():
    lengths, room = [6, 5, 5, 4, 4, 3, 3, 3, 3] * 2 + [7, 2, 2, 2], 12
    bins = packing.complete(lengths, room)
    assert Counter(x for b in bins for x in b) == Counter(lengths) and all(sum(b) <= room for b in bins)
    r = random.Random(9)
    for _ in range(60):
        lengths = [r.randint(20, 60) for _ in range(24)]
        bins, plain = packing.complete(lengths, 100), packing.best_fit(dict(Counter(lengths)), 100)
        assert Counter(x for b in bins for x in b) == Counter(lengths) and all(sum(b) <= 100 for b in bins) and len(bins) <= len(plain)


def water(sizes, weights, share, most):
    caps, full = [s * most for s in sizes], [0.0] * len(sizes)
    budget, live = sum(sizes) * share, set(range(len(sizes)))
    while live and budget > 1e-9:
        total = sum(weights[i] for i in live)
        over = [i for i in live if budget * weights[i] / total >= caps[i] - full[i]]
        if not over:
            for i in live:
                full[i] += budget * weights[i] / total
            break
        for i in over:
            budget -= caps[i] - full[i]
            full[i] = caps[i]
        live -= set(over)
    return full


def test_mixing(docs, small, none, spark):
    for df in (docs, small):
        got = mixing.mix(df).collect()
        assert Counter(r["doc_id"] for r in got) == Counter(d for d, _ in pairs(df))
        size, taken, target, biggest = Counter(), Counter(), {}, Counter()
        for r in got:
            size[r["source"]] += r["size"]
            taken[r["source"]] += r["taken"]
            target[r["source"]] = r["target"]
            biggest[r["source"]] = max(biggest[r["source"]], r["size"])
            assert 0 <= r["taken"] <= 2 * r["size"]
        names = sorted(size, key=lambda s: (s is None, (s or "").encode()))
        want = water([size[s] for s in names], [(3, 1, 2)[i % 3] for i in range(len(names))], 1.5, 2)
        assert np.allclose([target[s] for s in names], want)
        assert all(abs(taken[s] - target[s]) <= 1 for s in names)
        assert sorted(map(str, got)) == sorted(map(str, mixing.mix(df.repartition(3)).collect()))
        whole = mixing.mix(df, boundary="whole").groupBy("source").sum("taken").collect()
        assert all(abs(n - target[s]) <= biggest[s] / 2 + 1 for s, n in whole)
    assert mixing.mix(none).count() == 0 and mixing.mixed_documents(docs).columns == docs.columns
    with pytest.raises(ValueError):
        mixing.mix(docs, boundary="other")


def test_quality_measures(docs, small, none):
    for df in (docs, small):
        got = Counter(
            (r["doc_id"], r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"], r["base_failed"])
            for r in quality_rules.quality_rules(df).collect()
        )
        want = Counter()
        for d, t in pairs(df):
            t, w = t or "", words(t)
            c = Counter(zip(w, w[1:], w[2:]))
            covered = {j for i, g in enumerate(zip(w, w[1:], w[2:])) if c[g] > 1 for j in (i, i + 1, i + 2)}
            lines = [x for x in t.split("\n") if words(x)]
            want[d, len(w), sum(map(len, w)), sum(x in "#*$%&|<>" for x in t), len(lines) - len(set(lines)), len(covered), len(w) < 50 or 100 * len(covered) > 50 * len(w)] += 1
        assert got == want
    assert quality_rules.quality_rules(none).count() == 0


def test_quality_rules_keep_clean_documents(spark):
    df = common.table(spark, "/root/testdata/sf0.01", "documents")
    labels = common.table(spark, "/root/testdata/sf0.01", "labels")
    got = quality_rules.quality_rules(df).join(labels, "doc_id").where("not base_failed").groupBy("quality", "kept").count().collect()
    n = {(r["quality"], r["kept"]): r["count"] for r in got}
    assert n.get((1, False), 0) <= 0.005 * n[1, True] and n.get((0, True), 0) <= 0.1 * n[0, False]


def test_fences_are_the_groups_own(spark):
    """Groups differ in their fences, and so do verdicts on the same text; none is a constant."""
    df = common.table(spark, "/root/testdata/sf0.1", "documents").where("lang = 'en'")
    done = quality_rules.quality_rules(df)
    for m in ("symbols", "repeats"):
        assert done.select(f"f_{m}").distinct().count() > 1
    r = random.Random(4)
    say = lambda n: " ".join(r.choices("abcdefghijklmnopqrstuvwxyz", k=1)[0] + str(r.randrange(10_000)) for _ in range(n))
    odd = say(300) + " $ % & # *" * 6
    rows = [(i, say(300) + (" $ % & # * $ % & # *" * (i % 3 + 1) if i % 2 else ""), "en", "prices" if i % 2 else "prose") for i in range(400)]
    rows += [(900, odd, "en", "prices"), (901, odd, "en", "prose"), (902, say(300) + " $" * 500, "en", "prices")]
    got = {x["doc_id"]: x["kept"] for x in quality_rules.quality_rules(spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")).collect()}
    assert got[900] and not got[901] and not got[902] and all(got[i] for i in range(400))


def test_clashing_columns_come_back(docs):
    """Extra columns of any name are kept as they were by what returns documents."""
    names = ["_h", "_d", "_t", "_l", "_s", "_n", "_copy", "row", "own", "th", "kd", "td", "tt", "n", "copy", "tie", "line", "key"]
    df = docs.selectExpr("doc_id", "text", "lang", "source", *[f"'{c}' as `{c}`" for c in names])
    for f in (quality_rules.kept_documents, mixing.mixed_documents, minhash_dedup.deduplicated, line_dedup.deduplicated):
        out = f(df)
        assert out.columns == df.columns
        rows = out.collect()
        assert rows and all(r[c] == c for r in rows for c in names)


def test_classifier(spark, docs, none):
    df = common.table(spark, "/root/testdata/sf0.01", "documents")
    labels = common.table(spark, "/root/testdata/sf0.01", "labels")
    got = quality_classifier.classify(df).join(labels, "doc_id").collect()
    right = sum((r["score"] >= 0.5) == bool(r["quality"]) for r in got) / len(got)
    assert right >= 0.9
    assert quality_classifier.classify(docs).count() == docs.count() and quality_classifier.classify(none).count() == 0


def test_classifier_votes_and_places_are_those_of_the_words_themselves(monkeypatch):
    q, r = quality_classifier, random.Random(4)
    pieces = ["the", "a.", "b!", "|", "Hé", "x?", "\x1c", "\x85", "1a2", "ABc", "#", "\ud800", ".", "日本", "é9Z"]
    texts = [r.choice(["", " ", "."]).join(r.choice(pieces) + r.choice(["", *" \t\n\x0b\x0c\r"]) for _ in range(r.randrange(300))) * r.randrange(1, 4) for _ in range(300)]
    of = lambda x, good, bad: 1 if x <= good else -1 if x >= bad else 0

    def plain(text):
        w = text.encode("utf-8", "surrogatepass").split()
        n = len(w)
        if not n:
            return 0, 0, -1, 0
        triples = list(zip(w, w[1:], w[2:]))
        repeats, stops = 1 - len(set(triples)) / max(1, len(triples)), sum(x[-1:] in b".!?" for x in w) / n
        common = sum(x in q.COMMON for x in w) / n
        return of(w.count(b"|") / n, 0.005, 0.05), of(repeats, 0.15, 0.4) if n >= 20 else 0, 1 if common >= 0.08 else -1 if common < 0.02 else 0, 1 if 0.02 <= stops <= 0.25 else -1 if n >= 50 and stops < 0.005 else 0

    texts += ["", " \n", " ".join(f"w{i}." for i in range(400)), " ".join(f"w{i % 330}" for i in range(400)), " ".join(f"w{i % 350}" for i in range(400))]
    assert [tuple(q.votes(t)[i] for i in (2, 4, 6, 7)) for t in texts] == [plain(t) for t in texts]
    monkeypatch.setattr(q, "hash", lambda w: 7, raising=False)  # where all hashes meet, the words decide
    assert [tuple(q.votes(t)[i] for i in (2, 4, 6, 7)) for t in texts] == [plain(t) for t in texts]

    def place(word):
        shape = re.sub(rb"[A-Z]|[a-z]+|[0-9]+|[\x80-\xff]+", lambda m: b"A" if m[0][0] in b"ABCDEFGHIJKLMNOPQRSTUVWXYZ" else b"0" if m[0][0] in b"0123456789" else b"a", word)
        return q.xxhash.xxh3_64_intdigest(word) % 2**16, q.xxhash.xxh3_64_intdigest(shape, seed=1) % 2**16

    known = q.Features()
    assert all(known[w] == place(w) for t in texts for w in common.words_of(t))


def test_classifier_cuts_a_scored_text_once_and_seeks_a_form_s_shape_once(monkeypatch):
    import pyarrow as pa

    q, cut, sought, cutter, shape = quality_classifier, [], [], quality_classifier.words_of, quality_classifier._SHAPE
    monkeypatch.setattr(q, "words_of", lambda t: cut.append(t) or cutter(t))
    monkeypatch.setattr(q, "_SHAPE", type("S", (), {"sub": staticmethod(lambda f, w: sought.append(w) or shape.sub(f, w))}))
    text = " ".join(f"word{i}" for i in range(100, 1000))
    part = pa.RecordBatch.from_pydict({"doc_id": pa.array([1, 2], pa.int64()), "text": [text, text + " more"]})
    post = defaultdict(lambda: 0.5)
    assert sum(map(len, q._scores(np.zeros(2**q.BITS + 1), post, 0.5)(iter([part])))) == 2
    assert len(cut) == 2 and len(sought) == 2  # forms: aaaa000, aaaa


def test_main_text_template(spark):
    df = common.table(spark, "/root/testdata/sf0.01", "pages")
    got = {r["page_id"]: r["text"] for r in html_main_text.extract(df, most=60).collect()}
    for r in df.collect():
        body = re.search(r"<article>(.*?)</article>", r["html"], re.S)[1]
        parts = [" ".join(html.unescape(re.sub(r"<[^>]*>", " ", x)).split()) for x in re.split(r"</?p>|</?h1>", body)]
        assert got[r["page_id"]] == "\n".join(x for x in parts if x)


def test_main_text_without_article(spark):
    r = random.Random(2)
    menu, end = " ".join(f"m{i}" for i in range(12)), " ".join(f"e{i}" for i in range(9))
    rows, want = [], {}
    for i in range(8):
        own = " ".join(f"w{r.randrange(10_000)}" for _ in range(40))
        rows.append((i, f"http://h.example/{i}", f"<body><div>{menu}</div><div>{own} &amp; x</div><div class='comments'>hi {i}</div><p>{end}"))
        want[i] = f"{own} & x"
    rows += [(9, None, None), (10, "http://h.example/9", ""), (11, "::bad", "<p>only <b>this</b><script>var a='</p>'</script>")]
    want |= {9: "", 10: "", 11: "only this"}
    df = spark.createDataFrame(rows, "page_id long, url string, html string").selectExpr("*", "1 as host", "2 as part")
    got = {x["page_id"]: (x["text"], x["n_chars"]) for x in html_main_text.extract(df).collect()}
    assert {k: v[0] for k, v in got.items()} == want and all(len(t) == n for t, n in got.values())


def test_main_text_over_neighbourhoods(spark):
    """A large host gives what it gives as one neighbourhood: notices on two pages only, runs on half of the articles, copies."""
    r = random.Random(9)
    say = lambda n: " ".join(f"w{r.randrange(10_000)}" for _ in range(n))
    rows, half = [], say(9)
    for i in range(0, 60, 2):  # each notice stands on two pages of the host
        notice = say(8)
        rows += [(i + k, "http://a.example/", f"<body><p>{say(20)}</p><p>{notice}</p>") for k in (0, 1)]
    for i in range(100, 140):
        rows.append((i, "http://a.example/", f"<article><p>{say(30)}</p><p>{half if i % 5 < 3 else say(9)}</p></article>"))
    rows += [(i, "http://a.example/", rows[60][2]) for i in range(140, 190)] + [(190, "http://a.example/", None), (191, "http://b.example/", "<p>b")]
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    want = {r["page_id"]: r["text"] for r in html_main_text.extract(df).collect()}
    assert want[190] == "" and want[191] == "b" and all(len(want[i].split()) == 20 for i in range(60)) and half not in "".join(want.values())
    assert all(len(want[i].split()) == 30 + (0 if i % 5 < 3 else 9) for i in range(100, 140))
    got = html_main_text.extract(df, most=25).collect()
    assert {x["page_id"]: x["text"] for x in got} == want and len(got) == len(rows) and all(x["n_chars"] == len(x["text"]) for x in got)


def test_repeated_runs_come_from_the_suffix_array(monkeypatch):
    import pyarrow as pa

    texts = ["a b c d e f g h\nown words of the first page here", "a b c d e f g h\nother words of a second page now"]
    part = pa.table({"host": ["h", "h"], "part": [0, 0], "parts": [1, 1], "key": [b"1", b"2"], "article": [False, False], "text": texts})
    found = html_main_text._counted(6, 0.5)(part).drop_null()
    assert found.column("n").to_pylist() == [2, 2, 2]
    runs = found.append_column("pages", pa.array([2, 2, 2], pa.int64()))
    left = html_main_text._cleared(6, 0.5)(part, runs).column("left").to_pylist()
    assert left == [t.split("\n")[1] for t in texts]
    monkeypatch.setattr(html_main_text, "run_groups", lambda tokens, run: np.arange(len(tokens)))
    assert html_main_text._counted(6, 0.5)(part).drop_null().num_rows == 0


def test_main_text_keeps_copies_and_drops_comments(spark):
    r = random.Random(6)
    say = lambda n: " ".join(f"w{r.randrange(10_000)}" for _ in range(n))
    same, menu, story = say(60), say(12), say(40)
    rows = [(i, f"http://a.example/{i}", f"<body><div>{menu}</div><p>{same if i < 2 else say(60)}</p><p>day {i} of the year in which it was written</p>") for i in range(9)]
    rows += [(20, "http://b.example/", f"<main><div class='story-share-price'><p>{story}</p></div><section class='user-feedback'><p>{say(9)}</p></section></main>")]
    rows += [(30 + i, "http://c.example/", f"<body><p>{same}</p>") for i in range(3)]
    got = {x["page_id"]: x["text"] for x in html_main_text.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert all(menu not in got[i] for i in range(9)) and all(same in got[i] for i in (0, 1, 30, 31, 32)) and got[20] == story


def test_run_groups_against_tuples():
    tokens = np.array([1, 2, 3, 1, 2, 3, -1, 2, 3, 1, 2, -2, 1, 2, 3])
    for run in (1, 2, 3, 5):
        got = html_main_text.run_groups(tokens, run)
        padded = [tuple(tokens[i : i + run]) for i in range(len(tokens))]
        assert all((got[i] == got[j]) == (padded[i] == padded[j]) for i in range(len(tokens)) for j in range(i))


def vectors():
    r = np.random.default_rng(4)
    base = r.normal(size=(60, 16))
    x = np.concatenate([base, base[:20] + r.normal(size=(20, 16)) * 0.15, base[:10] + r.normal(size=(10, 16)) * 0.3, base[:5], base[:5] * 3, np.repeat(base[7:8], 30, 0) + r.normal(size=(30, 16)) * 0.2])
    rows = [(i, v.tolist()) for i, v in enumerate(x)]
    rows += [(900, None), (901, []), (902, [0.0] * 16), (903, [float("nan")] * 16), (904, [None] * 16), (905, [1.0] * 3), (None, base[0].tolist()), (3, base[3].tolist())]
    return rows


def by_brute_vectors(rows, cosine):
    good = {}
    for i, v in rows:
        if i is not None and v and len(v) == 16 and None not in v and np.isfinite(v).all() and np.any(v):
            good[i] = np.array(v, np.float64)
    up = {i: i for i, _ in rows if i is not None}

    def find(a):
        while up[a] != a:
            a = up[a]
        return a

    n = Counter()
    ids = sorted(good)
    for k, a in enumerate(ids):
        for b in ids[:k]:
            if good[a] @ good[b] / np.linalg.norm(good[a]) / np.linalg.norm(good[b]) >= cosine:
                n[a] += 1
                n[b] += 1
                x, y = find(a), find(b)
                up[max(x, y)] = min(x, y)
    return sorted(((i, n[i], None if i is None else find(i), i is None or find(i) == i) for i, _ in rows), key=repr)


def test_near_vectors(spark):
    from pricescope.llm import embedding_dedup

    rows = vectors()
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").selectExpr("*", "1 as node", "2 as key")
    got = embedding_dedup.near_vectors(df).drop("recall").collect()
    assert sorted(map(tuple, got), key=repr) == by_brute_vectors(rows, 0.9)
    assert embedding_dedup.near_vectors(df.where("vec_id < 0")).count() == 0


@pytest.mark.parametrize("most", [4000, 40])
def test_graph_recall(spark, most):
    from pricescope.llm import embedding_dedup as D
    from pyspark.sql import functions as F

    df = common.table(spark, "/root/testdata/sf0.01", "embeddings")
    x = np.array([r["embedding"] for r in df.orderBy("vec_id").collect()], np.float64)
    nodes = spark.createDataFrame([(i, v.tobytes()) for i, v in enumerate(x)], "node long, key binary")
    got = {(r["a"], r["b"]) for r in D.graph_links(nodes, shard=100, most=most).collect()}
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    true = {(int(a), int(b)) for a, b in zip(*np.nonzero(np.triu(u @ u.T >= 0.9, 1)))}
    assert got <= true and len(got) >= 0.95 * len(true)
    assert D.audited_recall(nodes, spark.createDataFrame(sorted(got) or [(0, 0)], "a long, b long")) >= 0.95


def test_audit_looks_further_where_pairs_are_rare(spark):
    from pricescope.llm import embedding_dedup as D

    rng = np.random.default_rng(3)
    x = rng.normal(size=(300, 16))
    x[1::50] = x[::50] + 0.01  # six pairs
    nodes = spark.createDataFrame([(i, v.tobytes()) for i, v in enumerate(x)], "node long, key binary")
    true = [(i, i + 1) for i in range(0, 300, 50)]
    some = spark.createDataFrame(true[:3], "a long, b long")
    assert D.audited_recall(nodes, some, audit=2, more=300) == 0.5
    assert D.audited_recall(nodes, spark.createDataFrame(true, "a long, b long"), audit=2, more=300) == 1.0
    assert D.audited_recall(nodes.where("node % 50 > 1"), some) == 1.0  # no pair to miss


def test_links_of_low_recall_are_an_error(spark, monkeypatch):
    from pricescope.llm import embedding_dedup as D

    df = spark.createDataFrame([(1, [1.0, 0.0]), (2, [1.0, 0.01])], "vec_id long, embedding array<double>")
    monkeypatch.setattr(D, "graph_links", lambda nodes, *_: spark.createDataFrame([], "a long, b long"))
    with pytest.raises(RuntimeError, match="recall"):
        D.near_vectors(df)
