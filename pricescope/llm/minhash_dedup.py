"""Near-duplicate documents by bottom-k sketches.

One hash function: a text's sketch is the k least hashes of its word shingles. Texts with equal words are
one class and travel once. An inverted list holds the classes that retained a value. Two classes over the
threshold share at least a known number of retained values, so each class enters only the lists of its rarest
ones (all but that number, less one); values that a large part of the corpus shares are then scarcely listed.
The most central class of a list leads it; lists of one leader are one group, so classes that share dozens of
values meet once. In a group, the union sketch estimates each pair's similarity, and pairs that may reach the
threshold tie classes to a cluster. A cluster gets whole texts, and exact similarity on full shingle sets decides:
first against the leader, then for the rest against all. Pairs already in one component need no test, and a
cluster gives out a forest, never all its pairs. Clusters over a bound are dealt to blocks. One leader of the whole
cluster stands in every block, and what a block can't connect with it meets every other block: of two classes over
the threshold, either both are connected with the leader or one of them meets the other's block.

Chance of losing a pair at the threshold: of k = 64 values its sketches share 48 on average, 24 at least but for
about 1e-11 of pairs; sets below k values are compared as they are.

Nulls and empty texts: no shingles, linked with nothing, kept. A null doc_id: linked with nothing, component
null, kept. Repeated rows and rows with one doc_id are one node. Extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import Hashes, _batch, components, gram_hashes, stored, table

SHINGLE, PERCENT, K, SHARED = 5, 75, 64, 24
MOST, MOST_SHINGLES = 4096, 4_000_000
#: Estimates err by (0.75 * 0.25 / 64) ** 0.5 = 0.054; pairs are given up at over five times that below the threshold.
SLACK = 0.28


def shingles(words: list[bytes], hashes: Hashes, n: int = SHINGLE) -> np.ndarray:
    """Sorted distinct hashes of n-word runs; of the whole sequence if it is shorter."""
    if not words:
        return np.empty(0, np.uint64)
    return np.unique(gram_hashes(hashes.of(words), min(n, len(words))))


def _words(text: str | None) -> list[bytes]:
    return text.encode("utf-8", "surrogatepass").lower().split() if text else []


def _base(n: int, k: int):
    schema = pa.schema([("doc_id", pa.int64()), ("th", pa.int64()), ("cls", pa.binary()), ("n_shingles", pa.int64()), ("sketch", pa.list_(pa.int64()))])

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = Hashes()
        for part in parts:
            rows = []
            for doc, text, th in zip(*(part.column(i).to_pylist() for i in range(3))):
                words = _words(text)
                s = shingles(words, hashes, n)
                rows.append((doc, th, xxhash.xxh3_128_digest(b" ".join(words)) if words else None, len(s), s[:k].view(np.int64)))
                if len(rows) >= 4000:
                    yield _batch(rows, schema)
                    rows = []
            if rows:
                yield _batch(rows, schema)

    return run


class Forest:
    def __init__(self, n: int):
        self.up = list(range(n))

    def find(self, x: int) -> int:
        while self.up[x] != x:
            self.up[x] = self.up[self.up[x]]
            x = self.up[x]
        return x

    def join(self, a: int, b: int) -> bool:
        a, b = self.find(a), self.find(b)
        self.up[max(a, b)] = min(a, b)
        return a != b


def _postings(sets: list[np.ndarray]) -> tuple[np.ndarray, list[np.ndarray], np.ndarray]:
    """Members by value: postings, each member's values as numbers, where a value's postings begin."""
    size = np.array([len(s) for s in sets])
    _, code = np.unique(np.concatenate(sets) if len(sets) else np.empty(0, np.uint64), return_inverse=True)
    member = np.repeat(np.arange(len(sets)), size)
    order = np.argsort(code, kind="stable")
    begin = np.r_[0, np.cumsum(np.bincount(code))]
    return member[order], np.split(code, np.cumsum(size)[:-1]), begin


def _common(code: np.ndarray, postings: np.ndarray, begin: np.ndarray, n: int) -> np.ndarray:
    """How many values each of n members shares with one."""
    count = begin[code + 1] - begin[code]
    at = np.repeat(begin[code] - np.cumsum(count) + count, count) + np.arange(count.sum())
    return np.bincount(postings[at], minlength=n)


def _estimate(k: int, percent: int):
    """Group of sketches -> (cluster, cls): members that have a partner, by what ties them together."""

    def run(part: pa.Table) -> pa.Table:
        cls, size = part.column("cls").to_pylist(), part.column("n_shingles").to_numpy()
        sets = [np.array(s, np.int64).view(np.uint64) for s in part.column("sketch").to_pylist()]
        postings, codes, begin = _postings(sets)
        forest, tied = Forest(len(sets)), np.zeros(len(sets), bool)
        held = np.array([len(s) for s in sets])
        for i, code in enumerate(codes):
            common = _common(code, postings, begin, len(sets))
            common[: i + 1] = 0
            # Of the union's least k values, those in both are at most the shared ones; small sets are whole.
            reach = np.minimum(k, held[i] + held - common)
            near = (common >= (percent / 100 - SLACK) * reach) & (100 * np.minimum(size[i], size) >= percent * np.maximum(size[i], size))
            for j in np.flatnonzero(near & (common > 0)).tolist():
                both = np.union1d(sets[i], sets[j])[:k]
                shared = np.isin(both, sets[i], assume_unique=True) & np.isin(both, sets[j], assume_unique=True) if forest.find(i) != forest.find(j) else None
                if shared is None or shared.sum() >= (percent / 100 - SLACK) * len(both):
                    forest.join(i, j)
                    tied[i] = tied[j] = True
        least: dict[int, bytes] = {}
        for i in np.flatnonzero(tied).tolist():
            r = forest.find(i)
            least[r] = min(least.get(r, cls[i]), cls[i])
        found = [(least[forest.find(i)], cls[i]) for i in np.flatnonzero(tied).tolist()]
        return pa.table([pa.array([a for a, _ in found], pa.binary()), pa.array([b for _, b in found], pa.binary())], ["cluster", "cls"])

    return run


def _verify(n: int, percent: int):
    """Cluster of texts -> (a, b, left): links as a forest (left false), and what isn't connected with the cluster's leader (b null, left true)."""

    def run(part: pa.Table) -> pa.Table:
        hashes = Hashes(200_000)
        one: dict[tuple, tuple] = {}
        for doc, text, cls, role in zip(*(part.column(c).to_pylist() for c in ("doc_id", "text", "cls", "role"))):
            old = one.get(cls)
            if old is None or role < old[2]:
                one[cls] = (doc, text, role)
        rows = [(*one[c], c) for c in sorted(one)]
        docs, roles = [r[0] for r in rows], np.array([r[2] for r in rows])
        sets = [shingles(_words(r[1]), hashes, n) for r in rows]
        size = np.array([len(s) for s in sets])
        postings, codes, begin = _postings(sets)
        forest, edges = Forest(len(sets)), []

        def links(i: int) -> np.ndarray:
            common = _common(codes[i], postings, begin, len(sets))
            return np.flatnonzero(100 * common >= percent * (size[i] + size - common))

        def tie(i: int) -> None:
            for j in links(i).tolist():
                if forest.join(i, j):
                    edges.append((docs[i], docs[j], False))

        # roles: 0 leader of a cluster of several blocks, 1 member of this block, 2 left over in another block
        if (roles == 2).any():
            for i in np.flatnonzero(roles == 2).tolist():
                tie(i)
        elif len(sets):
            whole = not (roles == 0).any()
            lead = int(np.argmax([_common(c, postings, begin, len(sets)).sum() for c in codes[:64]])) if whole else int(np.argmin(roles))
            tie(lead)
            for i in [i for i in range(len(sets)) if forest.find(i) != forest.find(lead)]:
                tie(i)
            if not whole:
                edges += [(docs[i], None, True) for i in range(len(sets)) if forest.find(i) != forest.find(lead)]
        return pa.table([pa.array(c, t) for c, t in zip(zip(*edges) if edges else [()] * 3, (pa.int64(), pa.int64(), pa.bool_()))], ["a", "b", "left"])

    return run


def _inverted(classes: DataFrame, percent: int, shared: int) -> DataFrame:
    """(v, cls, weight): each class in the lists of its rarest retained values; lists of one aren't there."""
    size = F.size("sketch")
    need = F.least(F.lit(shared), F.ceil(F.col("n_shingles") * percent / 100)).cast("int")
    all_ = classes.select("cls", (size - need + 1).alias("listed"), size.alias("m"), F.explode("sketch").alias("v"))
    counts = all_.groupBy("v").agg(F.count("*").alias("n")).where("n > 1")
    met = all_.join(counts, "v")
    own = Window.partitionBy("cls")
    met = met.withColumn("weight", F.sum(F.log2("n")).over(own)).withColumn("others", F.count("*").over(own))
    met = met.withColumn("place", F.row_number().over(own.orderBy("n", "v")) + F.col("m") - F.col("others"))
    return met.where("place <= listed").select("v", "cls", "weight")


def near_links(docs: DataFrame, base: DataFrame, percent: int = PERCENT, n: int = SHINGLE, k: int = K, shared: int = SHARED, most: int = MOST) -> DataFrame:
    """(a, b): links between documents of different classes, enough of them to connect what is connected."""
    first = F.min(F.struct("doc_id", "th")).alias("r")
    classes = stored(base.where("cls is not null and doc_id is not null").groupBy("cls").agg(first, F.max("n_shingles").alias("n_shingles"), F.max("sketch").alias("sketch")), "classes")
    lists = stored(_inverted(classes, percent, shared), "lists")
    leads = lists.groupBy("v").agg(F.count("*").alias("n"), F.max_by("cls", F.struct("weight", "cls")).alias("lead")).where("n > 1").select("v", "lead")
    groups = stored(lists.join(leads, "v").select("lead", "cls").distinct(), "groups")
    sizes = groups.groupBy("lead").agg(F.count("*").alias("n"))
    sized = groups.join(sizes, "lead")
    few = sized.where(F.col("n") <= most).join(classes.select("cls", "n_shingles", "sketch"), "cls")
    clusters = few.select("lead", "cls", "n_shingles", "sketch").groupBy("lead").applyInArrow(_estimate(k, percent), "cluster binary, cls binary")
    many = sized.where(F.col("n") > most).select(F.col("lead").alias("cluster"), "cls")
    clusters = stored(clusters.union(many).distinct(), "clusters")
    reps = classes.select("cls", F.col("r.doc_id").alias("doc_id"), F.col("r.th").alias("th"), "n_shingles")
    named = stored(clusters.join(reps, "cls"), "named")
    # so many members, and so many shingles of theirs, to a block: long texts make smaller blocks
    blocks = named.groupBy("cluster").agg(F.ceil(F.greatest(F.count("*") / most, F.sum("n_shingles") / MOST_SHINGLES)).cast("int").alias("blocks"))
    members = stored(named.join(blocks, "cluster").withColumn("block", F.pmod(F.xxhash64("cls"), F.col("blocks"))).drop("n_shingles"), "members")
    texts = docs.select("doc_id", "text", F.xxhash64("text").alias("th"))
    # a shuffle at every size: the list of members grows with the corpus, so it isn't broadcast even where it would fit
    whole = texts.hint("merge").join(members.select("doc_id", "th").distinct(), ["doc_id", "th"], "left_semi")
    verify = _verify(n, percent)

    def verified(rows: DataFrame) -> DataFrame:
        full = rows.join(whole, ["doc_id", "th"]).select("cluster", "block", "chunk", "doc_id", "text", "cls", "role")
        return full.groupBy("cluster", "block", "chunk").applyInArrow(verify, "a long, b long, left boolean")

    cols = ["doc_id", "th", "cluster", "block", "chunk", "cls", "role"]
    split = members.where("blocks > 1")
    # a cluster is named by one of its classes, which leads it in every block
    leaders = split.where("cls = cluster").withColumn("block", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - F.lit(1).cast("long"))))
    met = members.withColumns({"chunk": F.lit(0), "role": F.lit(1)}).select(*cols).union(leaders.withColumns({"chunk": F.lit(0), "role": F.lit(0)}).select(*cols))
    once = stored(verified(met), "links")
    links = once.where("not left").select("a", "b")
    # Clusters of several blocks: what isn't connected with the leader meets each other block, a chunk of it at a time.
    if split.isEmpty():
        return links
    left = split.join(once.where("left").select(F.col("a").alias("doc_id")).distinct(), "doc_id", "left_semi")
    left = left.withColumn("chunk", F.floor(F.pmod(F.xxhash64("cls", F.lit(1)), F.greatest(F.lit(1), F.col("blocks")))).cast("int"))
    meet = left.withColumn("to", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).where("to <> block")
    guests = meet.withColumn("block", F.col("to").cast("long")).drop("to").withColumn("role", F.lit(2))
    there = guests.select("cluster", "block", "chunk").distinct()
    hosts = split.join(there, ["cluster", "block"]).withColumn("role", F.lit(1))
    return links.union(verified(hosts.select(*cols).union(guests.select(*cols))).where("not left").select("a", "b"))


def near_duplicates(docs: DataFrame, percent: int = PERCENT, n: int = SHINGLE, k: int = K, shared: int = SHARED, most: int = MOST) -> DataFrame:
    """A row for each row of docs: doc_id, n_shingles, component_id, kept, th (hash of the text)."""
    lean = docs.select("doc_id", "text", F.xxhash64("text").alias("th"))
    base = stored(lean.mapInArrow(_base(n, k), "doc_id long, th long, cls binary, n_shingles long, sketch array<long>"), "base")
    links = near_links(docs, base, percent, n, k, shared, most)
    named = base.where("cls is not null and doc_id is not null").select("cls", "doc_id")
    first = named.groupBy("cls").agg(F.min("doc_id").alias("b"), F.count("*").alias("n")).where("n > 1")
    copies = named.join(first, "cls").select(F.col("doc_id").alias("a"), "b").where("a <> b")
    found = components(links.union(copies))
    out = base.join(found, base["doc_id"] == found["node"], "left")
    out = out.withColumn("component_id", F.coalesce("component", "doc_id"))
    return out.select("doc_id", "n_shingles", "component_id", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)).alias("kept"), "th")


def deduplicated(docs: DataFrame, **options) -> DataFrame:
    """docs with one document of each component, the least doc_id's; columns as they were."""
    kept = near_duplicates(docs, **options).where("kept").select(F.col("doc_id").alias("kd")).distinct()
    rows = docs.select(F.struct("*").alias("row"))
    return rows.join(kept, F.col("row.doc_id").eqNullSafe(F.col("kd")), "left_semi").select("row.*")


def op8_minhash_dedup(spark, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents")).select("doc_id", "n_shingles", "component_id", "kept")
