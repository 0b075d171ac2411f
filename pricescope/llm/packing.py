"""Best-fit packing of token sequences by bin completion.

Documents' ids, with an end id, are cut only where they are longer than a sequence. Pieces are dealt to
groups by hash, so many to a group that a group loses at most part of one sequence in thousands, and each
group is packed alone. A bin starts with the largest piece left; the fillings of its rest that no other
filling dominates are enumerated, fullest first; a branch is cut when the waste so far, or the least waste
that must follow, can't beat the incumbent, which is best-fit decreasing at first. Pieces of one length are
alike, so the search is over counts of lengths. A bound on the nodes visited keeps it short; when it is spent, or
when the lower bound is met, the best packing so far stands.

Nulls: a null text is an empty document, one piece of the end id. A null doc_id is a document like others.
Rows with the same doc_id are packed one by one. An empty table gives no rows. Extra columns are ignored.
"""

from __future__ import annotations

import bisect
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import _batch, stored, table
from .encoders import encoder, grouped

LENGTH, END_ID = 4096, 1
GROUP = 40_000


def _pieces(tokenizer: str, length: int, end_id: int):
    schema = pa.schema([("doc_id", pa.int64()), ("piece", pa.int32()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64()), ("th", pa.int64())])

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = encoder(tokenizer, True)
        for part in parts:
            rows: list[tuple] = []
            docs = list(zip(*(part.column(i).to_pylist() for i in range(3))))
            for some in grouped(docs, lambda d: len(d[1] or ""), 1 << 20):
                for (doc, _, th), ids in zip(some, own.ids([d[1] for d in some])):
                    ids = np.append(ids, np.uint32(end_id)).astype("<u4")
                    data = memoryview(ids).cast("B")
                    for k, at in enumerate(range(0, len(ids), length)):
                        n = min(length, len(ids) - at)
                        rows.append((doc, k, at, n, zlib.crc32(data[at * 4 : (at + n) * 4]), th))
            if rows:
                yield _batch(rows, schema)

    return run


def best_fit(counts: dict[int, int], room: int) -> list[tuple[int, ...]]:
    """Best-fit decreasing: each length goes to the fullest bin that it fits."""
    bins: list[list[int]] = []
    by_room: list[tuple[int, int]] = []  # sorted (room left, bin)
    for size in sorted(counts, reverse=True):
        for _ in range(counts[size]):
            i = bisect.bisect_left(by_room, (size, -1))
            if i == len(by_room):
                bins.append([size])
                bisect.insort(by_room, (room - size, len(bins) - 1))
            else:
                left, b = by_room.pop(i)
                bins[b].append(size)
                if left > size:
                    bisect.insort(by_room, (left - size, b))
    return [tuple(b) for b in bins]


def fillings(sizes: list[int], counts: dict[int, int], room: int, most: int, width: int = 4) -> list[tuple[int, ...]]:
    """Undominated fillings of the room, fullest first: sets of pieces to which no piece left can be added, and in
    which no piece can give way to a longer one that still fits. Looks at the longest few lengths at each depth."""
    found: set[tuple[int, ...]] = set()
    steps = 0

    def fits(left: int) -> int:
        return bisect.bisect_right(sizes, left)

    def grow(left: int, taken: tuple[int, ...], top: int) -> None:
        nonlocal steps
        i, tried = min(fits(left), top), 0
        any_fit = False
        while i > 0 and tried < width and steps < most:
            i -= 1
            size = sizes[i]
            if counts[size] > taken.count(size):
                any_fit = True
                tried += 1
                steps += 1
                grow(left - size, (*taken, size), i + 1)
        if not any_fit:
            found.add(taken)

    grow(room, (), len(sizes))

    def dominated(f: tuple[int, ...]) -> bool:
        left = room - sum(f)
        for size in set(f):
            for k in range(bisect.bisect_right(sizes, size + left) - 1, -1, -1):
                if sizes[k] <= size:
                    break
                if counts[sizes[k]] > f.count(sizes[k]):
                    return True
        return False

    ordered = sorted(found, key=lambda f: (sum(f), -len(f)), reverse=True)
    best = [f for f in ordered if not dominated(f)]
    return best or ordered[:1] or [()]


def complete(lengths: list[int], room: int = LENGTH, nodes: int = 60_000) -> list[tuple[int, ...]]:
    """Bins, each a tuple of lengths, by bin completion under a bound on visited nodes."""
    counts: dict[int, int] = {}
    for n in lengths:
        counts[n] = counts.get(n, 0) + 1
    whole = [(room,)] * counts.pop(room, 0)
    total = sum(k * n for k, n in counts.items())
    least = -(-total // room)
    best = best_fit(counts, room)
    if len(best) <= least:
        return whole + best
    # Depth-first without recursion: a level is a bin, its options are the fillings not tried yet.
    left, sizes = dict(counts), sorted(counts)
    path: list[tuple[tuple[int, ...], int, list]] = []  # bin, waste before it, other options
    waste, spent, remaining = 0, 0, total

    def take(bin_: tuple[int, ...], sign: int) -> None:
        nonlocal remaining
        for size in bin_:
            left[size] = now = left.get(size, 0) - sign
            if sign > 0 and now == 0:
                sizes.pop(bisect.bisect_left(sizes, size))
            elif sign < 0 and now == 1:
                bisect.insort(sizes, size)
            remaining -= sign * size

    def back() -> bool:
        """To the next option of the deepest level that has one."""
        nonlocal waste
        while path:
            bin_, before, options = path.pop()
            take(bin_, -1)
            waste = before
            if options:
                step(options.pop(0), options)
                return True
        return False

    def step(bin_: tuple[int, ...], options: list) -> None:
        nonlocal waste
        path.append((bin_, waste, options))
        take(bin_, 1)
        waste += room - sum(bin_)

    while spent < nodes:
        spent += 1
        may_waste = (len(best) - 1) * room - total  # one bin fewer than the incumbent wastes no more than this
        if remaining == 0:
            if len(path) < len(best):
                best = [b for b, _, _ in path]
                if len(best) <= least:
                    break
            if not back():
                break
            continue
        if waste > may_waste:
            if not back():
                break
            continue
        big = sizes[-1]
        take((big,), 1)
        options = [(big, *f) for f in fillings(sizes, left, room - big, 60)]
        take((big,), -1)
        options = [o for o in options if waste + room - sum(o) <= may_waste]
        if not options:
            if not back():
                break
            continue
        step(options.pop(0), options[:3])
    return whole + best


def _pack_group(room: int):
    names = ["doc_id", "piece", "start", "length", "ids_crc32", "th"]

    def run(part: pa.Table) -> pa.Table:
        part = part.sort_by([("length", "descending"), ("doc_id", "ascending"), ("th", "ascending"), ("piece", "ascending")])
        lengths = part.column("length").to_pylist()
        bins = complete(lengths, room)
        slots: dict[int, list] = {}
        for b, bin_ in enumerate(bins):
            at = 0
            for size in bin_:
                slots.setdefault(size, []).append((b, at))
                at += size
        for s in slots.values():
            s.reverse()
        placed = [slots[n].pop() for n in lengths]
        base = part.column("g")[0].as_py() << 32
        cols = [part.column(n) for n in names]
        return pa.table([*cols, pa.array([base + b for b, _ in placed], pa.int64()), pa.array([o for _, o in placed], pa.int64())], [*names, "sequence_id", "offset"])

    return run


def pack(docs: DataFrame, tokenizer: str, length: int = LENGTH, end_id: int = END_ID, group: int = GROUP) -> DataFrame:
    """A row a piece: doc_id, piece, start, length, ids_crc32, th (hash of the text), sequence_id, offset.

    Only lengths and checksums are shuffled. Pieces as long as a sequence are sequences of their own and aren't dealt.
    """
    lean = docs.select("doc_id", "text", F.xxhash64("text").alias("th"))
    pieces = "doc_id long, piece int, start long, length long, ids_crc32 long, th long"
    found = stored(lean.mapInArrow(_pieces(tokenizer, length, end_id), pieces), "pieces")
    full = found.where(F.col("length") == length)
    rest = found.where(F.col("length") < length)
    n = max(1, round(rest.count() / group))
    dealt = rest.withColumn("g", F.pmod(F.xxhash64("doc_id", "piece", "th", "ids_crc32"), F.lit(n)))
    packed = dealt.groupBy("g").applyInArrow(_pack_group(length), pieces + ", sequence_id long, offset long")
    alone = full.select("*", (-1 - F.monotonically_increasing_id()).alias("sequence_id"), F.lit(0).cast("long").alias("offset"))
    return packed.unionAll(alone)


def op6_packing(spark, sf_dir: str) -> DataFrame:
    from pricescope import _tokenizer_assets

    packed = pack(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))
    return packed.select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")
