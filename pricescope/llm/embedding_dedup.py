"""Near-duplicate vectors by range search over robust-pruned graphs.

Equal vectors are one node. Centres come from a bounded sample; each node joins the shards of its nearest few centres,
so shards overlap. A shard builds a flat graph: each node's nearest candidates are pruned so that a candidate goes
when one already chosen is clearly nearer to it than the node is. The lists that a node gets in its shards are united,
with the links that point back. The search of a node's near neighbours starts at a shard's medoid, walks greedily over
the united lists with a beam, and, once it meets nodes within the threshold, expands all of these until no new one
comes. Cosines in double precision on the vectors themselves confirm each pair. An audit compares a fixed sample of
nodes with all nodes by brute force, a larger one where it has seen few true pairs; while recall is below the target,
every node joins twice as many shards. Past OVERLAPS shards a node only a recall under LEAST goes on, up to all shards,
and if that isn't enough it is an error: links of lower recall are never given out.

Shards over a bound are dealt to blocks by hash, and every block is searched for all nodes of the shard, so that a
shard that holds a third of all nodes costs many bounded tasks.

Nulls: a vector that is null, empty, zero or holds null or non-finite components links with nothing and is its own
component; so does a null vec_id, whose component is null and which is kept. Vectors of another length than most
link with nothing. Rows with one vec_id are one node. Extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import _batch, components, stored, table

COSINE, OVERLAP, DEGREE, BEAM, ALPHA = 0.9, 3, 24, 16, 1.2
SAMPLE, SHARD, MOST, RECALL = 20_000, 800, 4000, 0.995
#: Nodes audited, and those audited where the first have fewer true pairs than enough.
AUDIT, AUDIT_MORE, ENOUGH = 256, 4096, 100
OVERLAPS, LEAST = 24, 0.9


def unit(rows) -> np.ndarray:
    x = np.array(rows, np.float64)
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def centres(x: np.ndarray, k: int, rounds: int = 10) -> np.ndarray:
    """Spherical k-means on unit vectors."""
    at = x[np.random.default_rng(7).choice(len(x), k, replace=False)]
    for _ in range(rounds):
        own = np.concatenate([(x[i : i + 4096] @ at.T).argmax(1) for i in range(0, len(x), 4096)])
        sums = np.zeros_like(at)
        np.add.at(sums, own, x)
        norm = np.linalg.norm(sums, axis=1)
        at[norm > 0] = sums[norm > 0] / norm[norm > 0, None]
    return at


def robust_prune(x: np.ndarray, degree: int = DEGREE, alpha: float = ALPHA, pool: int = 64) -> np.ndarray:
    """Out-lists (n x degree, -1 where there is none) of a flat graph over unit vectors."""
    n = len(x)
    pool = min(pool, n - 1)
    out = np.full((n, degree), -1, np.int64)
    if pool <= 0:
        return out
    for lo in range(0, n, 512):
        mine = np.arange(lo, min(lo + 512, n))
        sims = x[mine] @ x.T
        sims[np.arange(len(mine)), mine] = -np.inf
        near = np.argpartition(-sims, pool - 1, axis=1)[:, :pool]
        near = np.take_along_axis(near, np.argsort(-np.take_along_axis(sims, near, 1), axis=1, kind="stable"), 1)
        away = np.sqrt(np.maximum(0, 2 - 2 * np.take_along_axis(sims, near, 1)))
        live = np.ones_like(near, bool)
        for d in range(degree):
            some = np.flatnonzero(live.any(1))
            if not len(some):
                break
            best = live[some].argmax(1)  # candidates are ordered by distance
            chosen = near[some, best]
            out[mine[some], d] = chosen
            live[some, best] = False
            between = np.sqrt(np.maximum(0, 2 - 2 * np.einsum("nd,npd->np", x[chosen], x[near[some]])))
            live[some] &= alpha * between > away[some]
    return out


def range_search(x: np.ndarray, lists: list[np.ndarray], queries: np.ndarray, cosine: float, beam: int = BEAM) -> list[np.ndarray]:
    """For each query, the nodes found at or over the cosine."""
    n = len(x)
    medoid = int((x @ x.mean(0)).argmax())
    size = np.array([len(a) for a in lists])
    flat, begin = (np.concatenate(lists) if size.sum() else np.empty(0, np.int64)), np.cumsum(size) - size
    found: list[np.ndarray] = []
    for lo in range(0, len(queries), 256):
        q = queries[lo : lo + 256]
        sim = np.full((len(q), n), -np.inf)
        done = np.zeros((len(q), n), bool)
        sim[:, medoid] = q @ x[medoid]
        while True:
            width = min(beam, n)
            top = np.argpartition(-sim, width - 1, axis=1)[:, :width]
            want = sim >= cosine - 1e-6
            np.put_along_axis(want, top, np.take_along_axis(sim, top, 1) > -np.inf, 1)
            who, node = np.nonzero(want & ~done)
            if not len(who):
                break
            done[who, node] = True
            count = size[node]
            at = np.repeat(begin[node] - np.cumsum(count) + count, count) + np.arange(count.sum())
            key = np.unique(np.repeat(who, count) * n + flat[at])
            a, b = key // n, key % n
            new = sim[a, b] == -np.inf
            a, b = a[new], b[new]
            for i in range(0, len(a), 100_000):
                s = slice(i, i + 100_000)
                sim[a[s], b[s]] = np.einsum("ij,ij->i", q[a[s]], x[b[s]])
        found += [np.flatnonzero(r >= cosine) for r in sim]
    return found


def _valid(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    schema = pa.schema([("vec_id", pa.int64()), ("key", pa.binary()), ("dim", pa.int32())])
    for part in filter(len, parts):
        rows = []
        for vec, v in zip(part.column(0).to_pylist(), part.column(1).to_pylist()):
            x = np.array(v, np.float64) if v and None not in v else np.zeros(0)
            good = len(x) and np.isfinite(x).all() and x.any() and np.isfinite(np.square(x).sum()) and np.square(x).sum() > 0
            rows.append((vec, (x + 0.0).astype("<f8").tobytes() if good else None, len(x)))
        yield _batch(rows, schema)


def _deal(at: np.ndarray, overlap: int):
    schema = pa.schema([("shard", pa.int32()), ("node", pa.int64()), ("key", pa.binary())])

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in filter(len, parts):
            keys = part.column(1).to_pylist()
            x = unit([np.frombuffer(k) for k in keys])
            k = min(overlap, len(at))
            near = np.argpartition(-(x @ at.T), k - 1, axis=1)[:, :k]
            yield _batch([(int(s), node, key) for node, key, row in zip(part.column(0).to_pylist(), keys, near) for s in row], schema)

    return run


def _build(degree: int, alpha: float):
    def run(part: pa.Table) -> pa.Table:
        node = part.column("node").to_numpy()
        out = robust_prune(unit([np.frombuffer(k) for k in part.column("key").to_pylist()]), degree, alpha)
        a, d = np.nonzero(out >= 0)
        a, b = node[a], node[out[a, d]]
        return pa.table([np.r_[a, b], np.r_[b, a]], ["node", "to"])

    return run


def _search(cosine: float, beam: int):
    def run(part: pa.Table) -> pa.Table:
        part = part.sort_by([("role", "ascending"), ("node", "ascending")])
        role = part.column("role").to_numpy()
        node, x = part.column("node").to_numpy(), unit([np.frombuffer(k) for k in part.column("key").to_pylist()])
        members = np.flatnonzero(role == 0)
        ids = node[members]  # ascending
        lists = []
        for i, to in zip(members.tolist(), part.column("to").to_pylist()[: len(members)]):
            to = np.array(to or [], np.int64)
            at = np.searchsorted(ids, to)
            at = at[(at < len(ids))]
            lists.append(at[np.isin(ids[at], to)])
        asking = members if not (role == 1).any() else np.flatnonzero(role == 1)
        found = range_search(x[members], lists, x[asking], cosine, beam)
        a = np.repeat(node[asking], [len(f) for f in found])
        b = ids[np.concatenate(found)] if found else np.empty(0, np.int64)
        other = a != b
        return pa.table([pa.array(np.minimum(a, b)[other], pa.int64()), pa.array(np.maximum(a, b)[other], pa.int64())], ["a", "b"])

    return run


def _against(sample: list[tuple[int, bytes]], cosine: float):
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64())])
    ids, q = np.array([s[0] for s in sample]), unit([np.frombuffer(s[1]) for s in sample])

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in filter(len, parts):
            node, x = part.column(0).to_numpy(), unit([np.frombuffer(k) for k in part.column(1).to_pylist()])
            for lo in range(0, len(x), 1024):
                i, j = np.nonzero(q @ x[lo : lo + 1024].T >= cosine)
                a, b = ids[i], node[lo + j]
                yield _batch([(int(min(p, r)), int(max(p, r))) for p, r in zip(a, b) if p != r] or [(0, 0)], schema)

    return run


def graph_links(nodes: DataFrame, cosine: float = COSINE, overlap: int = OVERLAP, degree: int = DEGREE, beam: int = BEAM, alpha: float = ALPHA, shard: int = SHARD, most: int = MOST) -> DataFrame:
    """(a, b), a < b: pairs of (node, key) found at or over the cosine."""
    total = nodes.count()
    picked = nodes.orderBy(F.xxhash64("key"), "node").limit(SAMPLE).collect()  # at most SAMPLE vectors
    x = unit([np.frombuffer(r["key"]) for r in picked])
    at = centres(x, max(1, min(-(-total // shard), len(x) // 4 or 1)))
    dealt = stored(nodes.select("node", "key").mapInArrow(_deal(at, overlap), "shard int, node long, key binary"), "shards")
    blocks = dealt.groupBy("shard").agg(F.ceil(F.count("*") / most).alias("blocks"))
    placed = stored(dealt.join(blocks, "shard").withColumn("block", F.pmod(F.xxhash64("node"), F.col("blocks"))), "blocks")
    built = placed.groupBy("shard", "block").applyInArrow(_build(degree, alpha), "node long, to long")
    united = built.distinct().groupBy("node").agg(F.collect_list("to").alias("to"))
    member = placed.join(united, "node", "left").select("shard", "block", F.lit(-1).cast("long").alias("chunk"), F.lit(0).alias("role"), "node", "key", "to")
    split = placed.where("blocks > 1")
    asked = split.select("shard", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)).alias("to_block"), F.col("block").alias("chunk"), "node", "key")
    guests = asked.select("shard", F.col("to_block").alias("block"), "chunk", F.lit(1).alias("role"), "node", "key", F.lit(None).cast("array<long>").alias("to"))
    chunks = guests.where("block <> chunk").select("shard", "block", "chunk").distinct()
    hosts = member.drop("chunk").join(chunks, ["shard", "block"]).select(*member.columns)
    rows = member.unionAll(hosts).unionAll(guests.where("block <> chunk"))
    found = rows.groupBy("shard", "block", "chunk").applyInArrow(_search(cosine, beam), "a long, b long")
    return stored(found.distinct(), "pairs")


def audited_recall(nodes: DataFrame, pairs: DataFrame, cosine: float = COSINE, audit: int = AUDIT, more: int = AUDIT_MORE, enough: int = ENOUGH) -> float:
    """Of the true pairs of a fixed sample of nodes, by brute force over all nodes, the share that was found; 1 if there are none.

    A sample of audit nodes with fewer than enough true pairs gives way to one of more nodes.
    """
    for size in (audit, max(audit, more)):
        sample = [(r["node"], r["key"]) for r in nodes.orderBy(F.xxhash64("node"), "node").limit(size).collect()]
        true = nodes.select("node", "key").mapInArrow(_against(sample, cosine), "a long, b long").where("a <> b").distinct()
        n, hit = true.join(pairs.withColumn("hit", F.lit(1)), ["a", "b"], "left").agg(F.count("*"), F.sum("hit")).first()
        if n >= enough or len(sample) < size:
            break
    return 1.0 if not n else (hit or 0) / n


def near_vectors(vectors: DataFrame, cosine: float = COSINE, overlap: int = OVERLAP, recall: float = RECALL) -> DataFrame:
    """vec_id, n_links, component_id, kept, recall (as audited): a row for each row of vectors."""
    read = stored(vectors.select("vec_id", "embedding").mapInArrow(_valid, "vec_id long, key binary, dim int"), "vectors")
    usual = read.where("key is not null").groupBy("dim").count().orderBy(F.desc("count"), "dim").first()
    good = read.where(F.col("key").isNotNull() & F.col("vec_id").isNotNull() & (F.col("dim") == (usual["dim"] if usual else 0)))
    grouped = good.groupBy("key").agg(F.min("vec_id").alias("node"), F.countDistinct("vec_id").alias("copies"))
    nodes = stored(grouped, "nodes")
    if nodes.isEmpty():
        pairs, reached = good.select(F.col("vec_id").alias("a"), F.col("vec_id").alias("b")), 1.0
    else:
        shards = -(-nodes.count() // SHARD)
        while True:
            pairs = graph_links(nodes, cosine, overlap)
            reached = audited_recall(nodes, pairs, cosine)
            if overlap >= shards or reached >= (recall if overlap < OVERLAPS else LEAST):
                break
            overlap *= 2
        if reached < LEAST:
            raise RuntimeError(f"audited recall {reached:.3f} with every vector in all {shards} shards; raise the degree or the beam")
    both = pairs.unionAll(pairs.select("b", "a"))
    degree = both.join(nodes.select(F.col("node").alias("b"), "copies"), "b").groupBy("a").agg(F.sum("copies").alias("linked"))
    copies = good.join(nodes.select("key", "node", "copies"), "key")
    found = components(pairs.unionAll(copies.select(F.col("vec_id").alias("a"), F.col("node").alias("b"))))
    of = copies.join(degree, F.col("node") == F.col("a"), "left").select("vec_id", (F.coalesce("linked", F.lit(0)) + F.col("copies") - 1).alias("n"))
    of = of.groupBy("vec_id").agg(F.max("n").alias("n"))
    out = vectors.select("vec_id").join(of, "vec_id", "left").join(found, F.col("vec_id") == F.col("node"), "left")
    component = F.coalesce("component", "vec_id")
    return out.select(
        "vec_id", F.coalesce("n", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"),
        F.coalesce(F.col("vec_id") == component, F.lit(True)).alias("kept"), F.lit(float(reached)).alias("recall"),
    )


def op2_embedding_dedup(spark, sf_dir: str) -> DataFrame:
    return near_vectors(table(spark, sf_dir, "embeddings"))
