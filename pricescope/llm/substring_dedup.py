"""Substring dedup by super-k-mers.

Windows of consecutive words are counted over the whole corpus. Consecutive windows of a text that
share a minimiser (the least hash of a short word run in the window) travel as one packed string to
that minimiser's bucket; equal windows have equal minimisers, so each bucket can sort and count its
windows alone and exactly. A minimiser that very many super-k-mers share has its windows cut one
by one and dealt by their own hash, so no bucket grows with the most frequent passage.

Nulls: a null text has no words; a null doc_id is a document like others. Rows with the same doc_id
and text get the same result. Texts may be of any length. Columns beside doc_id and text are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Hashes, _batch, gram_hashes, stored, words_of

WINDOW, GRAM = 35, 4
#: Word positions within a block of a text take so many bits beside a hash.
_BITS = 24
_BLOCK = 1 << (_BITS - 1)
_FLUSH = 8 << 20


def cuts(h: np.ndarray, hot: np.ndarray, window: int = WINDOW, gram: int = GRAM) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Super-k-mers of one text: key, first word, word after the last. Windows of hot keys come one by one."""
    n = len(h) - window + 1
    if n <= 0:
        none = np.empty(0, np.int64)
        return none, none, none
    grams = gram_hashes(h, gram)
    width = window - gram + 1
    keys, begins, ends = [], [], []
    for at in range(0, n, _BLOCK):
        size = min(_BLOCK, n - at)
        low = (grams[at : at + size + width - 1] >> np.uint64(_BITS) << np.uint64(_BITS)) | np.arange(size + width - 1, dtype=np.uint64)
        reach = 1
        while reach < width:
            step = min(reach, width - reach)
            low = np.minimum(low[: len(low) - step], low[step:])
            reach += step
        edge = np.flatnonzero(low[1:] != low[:-1]) + 1
        begin, end = np.r_[0, edge], np.r_[edge, size]
        key = (low[begin] >> np.uint64(_BITS)).astype(np.int64)
        if len(hot) and (is_hot := np.isin(key, hot)).any():
            each = np.concatenate([np.arange(a, b) for a, b in zip(begin[is_hot], end[is_hot])])
            own = gram_hashes(h[at + each[0] : at + each[-1] + window], window)[each - each[0]]
            key = np.r_[key[~is_hot], -1 - (own >> np.uint64(1)).astype(np.int64)]
            begin, end = np.r_[begin[~is_hot], each], np.r_[end[~is_hot], each + 1]
        keys.append(key)
        begins.append(begin + at)
        ends.append(end + at + window - 1)
    return np.concatenate(keys), np.concatenate(begins), np.concatenate(ends)


def _packed(words: list[bytes], begins: np.ndarray, ends: np.ndarray) -> list[bytes]:
    whole = b" ".join(words)
    at = np.zeros(len(words) + 1, np.int64)
    np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1, out=at[1:])
    return [whole[a : b - 1] for a, b in zip(at[begins].tolist(), at[ends].tolist())]


def _keys(window: int, gram: int):
    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes, none = Hashes(), np.empty(0, np.int64)
        for part in filter(len, parts):
            found = [cuts(hashes.of(words_of(t)), none, window, gram)[0] for t in part.column(0).to_pylist()]
            key, n = np.unique(np.concatenate(found), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(key, pa.int64()), pa.array(n, pa.int64())], ["key", "n"])

    return run


def _send(hot: np.ndarray, window: int, gram: int):
    schema = pa.schema([("key", pa.int64()), ("packed", pa.binary()), ("n", pa.int64())])

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = Hashes()
        found: dict[bytes, list] = {}
        size = 0
        for part in parts:
            for text in part.column(0).to_pylist():
                words = words_of(text)
                key, begin, end = cuts(hashes.of(words), hot, window, gram)
                for k, s in zip(key.tolist(), _packed(words, begin, end)):
                    if (x := found.get(s)) is None:
                        found[s] = [k, 1]
                        size += len(s)
                    else:
                        x[1] += 1
                if size >= _FLUSH:
                    yield _batch([(k, s, n) for s, (k, n) in found.items()], schema)
                    found, size = {}, 0
        if found:
            yield _batch([(k, s, n) for s, (k, n) in found.items()], schema)

    return run


def _repeated(packed: list[bytes], n: np.ndarray, window: int) -> Iterator[tuple[bytes, bytes]]:
    """Of strings whose equal windows all are here: for those with windows that start twice or more, the runs of these."""
    ids: dict[bytes, int] = {}
    flat: list[int] = []
    sizes = []
    for s in packed:
        words = s.split(b" ")
        sizes.append(len(words))
        flat.extend([ids.setdefault(w, len(ids)) for w in words])
    code = np.array(flat, np.int64)
    size = np.array(sizes)
    first = np.cumsum(size) - size
    count = size - window + 1
    row = np.repeat(np.arange(len(packed)), count)
    at = np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count) + first[row]
    own = gram_hashes(code.astype(np.uint64) + np.uint64(1), window)[at]
    order = np.argsort(own, kind="stable")
    grams = np.lib.stride_tricks.sliding_window_view(code, window)
    same = own[order[1:]] == own[order[:-1]]
    for lo in range(0, len(same), 20_000):  # hashes only sort; the words decide
        near = lo + np.flatnonzero(same[lo : lo + 20_000])
        if not (grams[at[order[near]]] == grams[at[order[near + 1]]]).all():
            exact = {}
            own = np.array([exact.setdefault(grams[a].tobytes(), len(exact)) for a in at])
            order = np.argsort(own, kind="stable")
            same = own[order[1:]] == own[order[:-1]]
            break
    group = np.r_[0, np.cumsum(~same)]
    total = np.bincount(group, weights=n[row][order])
    twice = np.zeros(len(row), bool)
    twice[order] = total[group] >= 2
    hit = np.flatnonzero(twice)
    if not len(hit):
        return
    part = np.flatnonzero((np.diff(hit) != 1) | (row[hit[1:]] != row[hit[:-1]])) + 1
    begin, end = hit[np.r_[0, part]], hit[np.r_[part - 1, len(hit) - 1]]
    owner = row[begin]
    runs = np.stack([at[begin] - first[owner], at[end] - first[owner] + window], 1).astype("<i4")
    for lo, hi in zip(*(lambda e: (np.r_[0, e], np.r_[e, len(owner)]))(np.flatnonzero(np.diff(owner)) + 1)):
        yield xxhash.xxh3_128_digest(packed[owner[lo]]), runs[lo:hi].tobytes()


def _count(window: int):
    schema = pa.schema([("pid", pa.binary()), ("runs", pa.binary())])

    def settle(keys: list[int], packed: list[bytes], n: list[int]) -> Iterator[pa.RecordBatch]:
        _, back, size = np.unique(np.array(keys), return_inverse=True, return_counts=True)
        total = np.array(n)
        use = np.flatnonzero((size[back] > 1) | (total > 1))  # a lone super-k-mer has no window twice
        if len(use):
            merged: dict[bytes, int] = {}
            for i in use.tolist():
                merged[packed[i]] = merged.get(packed[i], 0) + n[i]
            rows = list(_repeated(list(merged), np.array(list(merged.values())), window))
            if rows:
                yield _batch(rows, schema)

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, packed, n, size = [], [], [], 0
        for part in parts:
            for k, s, m in zip(*(part.column(i).to_pylist() for i in range(3))):
                if size >= _FLUSH and k != keys[-1]:
                    yield from settle(keys, packed, n)
                    keys, packed, n, size = [], [], [], 0
                keys.append(k)
                packed.append(s)
                n.append(m)
                size += len(s)
        if keys:
            yield from settle(keys, packed, n)

    return run


def _places(hot: np.ndarray, window: int, gram: int):
    schema = pa.schema([("pid", pa.binary()), ("did", pa.int64()), ("th", pa.int64()), ("start", pa.int64())])

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = Hashes()
        for part in parts:
            rows: list[tuple] = []
            for text, did, th in zip(*(part.column(i).to_pylist() for i in range(3))):
                words = words_of(text)
                _, begin, end = cuts(hashes.of(words), hot, window, gram)
                rows += [(xxhash.xxh3_128_digest(s), did, th, a) for s, a in zip(_packed(words, begin, end), begin.tolist())]
                if len(rows) > 100_000:
                    yield _batch(rows, schema)
                    rows = []
            if rows:
                yield _batch(rows, schema)

    return run


def _strip(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    names = ["doc_id", "n_words", "n_removed", "kept_sha256", "text"]
    for part in parts:
        rows = []
        for did, text, places in zip(*(part.column(i).to_pylist() for i in range(3))):
            words = words_of(text)
            gone = np.zeros(len(words) + 1, np.int64)
            for x in places or ():
                runs = np.frombuffer(x["runs"], "<i4").reshape(-1, 2) + x["start"]
                np.add.at(gone, runs[:, 0], 1)
                np.add.at(gone, runs[:, 1], -1)
            left = np.flatnonzero(np.cumsum(gone[:-1]) == 0)
            kept = b" ".join(words if len(left) == len(words) else [words[i] for i in left.tolist()])
            rows.append((did, len(words), len(words) - len(left), hashlib.sha256(kept).hexdigest(), kept.decode("utf-8", "surrogatepass")))
        types = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.string()]
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows) if rows else [()] * 5, types)], names)


def substring_dedup(docs: DataFrame, window: int = WINDOW, gram: int = GRAM, hot_at: int = 100_000) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256, text (the kept words joined by one space), a row for each row of docs.

    hot_at: super-k-mers of one minimiser from which its windows travel one by one. It rises with the
    corpus so that the list of such minimisers, which goes to every task, has at most 4 million entries.
    """
    docs = docs.select("doc_id", "text", F.coalesce("doc_id", F.lit(0)).alias("did"), F.xxhash64("text", F.col("doc_id").isNull()).alias("th"))
    keys = stored(docs.select("text").mapInArrow(_keys(window, gram), "key long, n long").groupBy("key").agg(F.sum("n").alias("n")).where(F.col("n") > hot_at), "keys")
    total = keys.agg(F.sum("n")).first()[0] or 0
    hot = np.array(sorted(r[0] for r in keys.where(F.col("n") > max(hot_at, total // 4_000_000)).select("key").collect()), np.int64)
    sent = docs.select("text").mapInArrow(_send(hot, window, gram), "key long, packed binary, n long")
    counted = stored(sent.repartition("key").sortWithinPartitions("key").mapInArrow(_count(window), "pid binary, runs binary"), "repeats")
    places = docs.select("text", "did", "th").mapInArrow(_places(hot, window, gram), "pid binary, did long, th long, start long")
    marks = places.join(counted, "pid").groupBy("did", "th").agg(F.collect_set(F.struct("start", "runs")).alias("places"))
    return docs.join(marks, ["did", "th"], "left").select("doc_id", "text", "places").mapInArrow(_strip, "doc_id long, n_words long, n_removed long, kept_sha256 string, text string")


def op1_substring_dedup(spark, sf_dir: str) -> DataFrame:
    from .common import table

    return substring_dedup(table(spark, sf_dir, "documents")).select("doc_id", "n_words", "n_removed", "kept_sha256")
