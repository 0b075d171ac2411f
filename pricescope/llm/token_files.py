"""Token-id files with directly addressable codes.

A file holds the ids of consecutive documents. Every id is split into chunks, low bits first: level 0 has
a chunk of each id; a bitmap says which ids go on; level 1 has a chunk of only those; and so on. The number
of set bits before a place, from a directory of counts every 512 bits and the bits in between, is the place
on the next level, so any token is read from a few words without decoding a block. Chunk widths are those
that make the file smallest, found from the counts of id bit lengths.

Nulls: a null text is an empty document (its end id only); null doc_ids come first. Rows with the same
doc_id are ordered by a hash of the text. An empty table writes no file. Extra columns are ignored.
"""

from __future__ import annotations

import json
import struct
import uuid
import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import _batch, shared_dir, stored, table
from .encoders import encoder, grouped

MAGIC = b"TOKDAC01"
RANK = 512


def widths_for(ids: np.ndarray) -> list[int]:
    """Chunk widths, low bits first, even and at most 16, that need the fewest bits: shortest path over bit positions."""
    most = max(1, int(ids.max()).bit_length()) if len(ids) else 1
    top = most + most % 2
    longer = [int(np.count_nonzero(ids >= (1 << b))) if b else len(ids) for b in range(top + 1)]
    best: list[tuple[float, list[int]]] = [(0.0, [])] * (top + 1)
    for b in range(top - 2, -1, -2):
        options = []
        for e in range(b + 2, min(top, b + 16) + 1, 2):
            bits = longer[b] * (e - b + (1 + 64 / RANK if e < top else 0))
            options.append((bits + best[e][0], [e - b, *best[e][1]]))
        best[b] = min(options, key=lambda x: (x[0], len(x[1])))
    return best[0][1]


def _pack(values: np.ndarray, width: int, step: int = 1 << 18) -> bytes:
    """Four values make width / 2 bytes, the first value in the low bits; some at a time, so copies stay small."""
    out = []
    for lo in range(0, len(values), step):
        some = values[lo : lo + step]
        four = np.zeros((-(-len(some) // 4), 4), np.uint64)
        four.reshape(-1)[: len(some)] = some & np.uint32((1 << width) - 1)
        word = four[:, 0].copy()
        for k in (1, 2, 3):
            word |= four[:, k] << np.uint64(k * width)
        out.append(np.ascontiguousarray(word.astype("<u8").view(np.uint8).reshape(-1, 8)[:, : width // 2]).tobytes())
    return b"".join(out)


def _unpack(data: np.ndarray, width: int, begin: int, end: int) -> np.ndarray:
    """Values begin to end, from the bytes that hold them only."""
    lo, hi, half = begin // 4, -(-end // 4), width // 2
    wide = np.zeros((hi - lo, 8), np.uint8)
    wide[:, :half] = data[lo * half : hi * half].reshape(-1, half)
    word = wide.view("<u8").reshape(-1)
    out = np.empty((hi - lo, 4), np.uint32)
    for k in range(4):
        out[:, k] = (word >> np.uint64(k * width)) & np.uint64((1 << width) - 1)
    return out.reshape(-1)[begin - lo * 4 : end - lo * 4]


def encode(doc_ids: list[int | None], lengths: np.ndarray, ids: np.ndarray) -> bytes:
    """One file: magic, header length, JSON header with where each part lies, the parts."""
    widths, parts, where, at = widths_for(ids), [], {}, 0

    def put(name: str, data: bytes) -> None:
        nonlocal at
        where[name] = [at, len(data)]
        parts.append(data)
        at += len(data)

    put("doc_ids", np.array([-1 if d is None else d for d in doc_ids], "<i8").tobytes())
    put("doc_nulls", np.packbits(np.array([d is None for d in doc_ids], np.uint8), bitorder="little").tobytes())
    put("offsets", np.r_[0, np.cumsum(lengths)].astype("<i8").tobytes())
    rest, counts = ids.astype(np.uint32, copy=False), []
    for k, w in enumerate(widths):
        counts.append(len(rest))
        put(f"level{k}", _pack(rest, w))
        if k + 1 < len(widths):
            rest = rest >> np.uint32(w)
            more = rest > 0
            put(f"bits{k}", np.packbits(more, bitorder="little").tobytes())
            put(f"rank{k}", np.r_[0, np.cumsum(np.add.reduceat(more, np.arange(0, len(more), RANK)) if len(more) else [])].astype("<u8").tobytes())
            rest = rest[more]
    head = json.dumps({"docs": len(doc_ids), "tokens": len(ids), "widths": widths, "counts": counts, "parts": where}).encode()
    return MAGIC + struct.pack("<q", len(head)) + head + b"".join(parts)


class TokenFile:
    """Reads a file's bytes (or a memory map of them) at any place."""

    def __init__(self, data):
        self.data = np.frombuffer(data, np.uint8)
        if bytes(self.data[:8]) != MAGIC:
            raise ValueError("not a token file")
        (n,) = struct.unpack("<q", bytes(self.data[8:16]))
        self.head = json.loads(bytes(self.data[16 : 16 + n]))
        self.base = 16 + n
        self.widths = self.head["widths"]

    def part(self, name: str) -> np.ndarray:
        at, n = self.head["parts"][name]
        return self.data[self.base + at : self.base + at + n]

    def __len__(self) -> int:
        return self.head["tokens"]

    @property
    def offsets(self) -> np.ndarray:
        return np.frombuffer(self.part("offsets").tobytes(), "<i8")

    @property
    def doc_ids(self) -> list[int | None]:
        ids = np.frombuffer(self.part("doc_ids").tobytes(), "<i8").tolist()
        nulls = np.unpackbits(self.part("doc_nulls"), bitorder="little")
        return [None if z else d for d, z in zip(ids, nulls)]

    def rank(self, level: int, at: int) -> int:
        """Set bits of a level's bitmap before a place."""
        block = at // RANK
        (known,) = struct.unpack("<Q", self.part(f"rank{level}")[block * 8 : block * 8 + 8].tobytes())
        bits = np.unpackbits(self.part(f"bits{level}")[block * RANK // 8 : -(-at // 8)], bitorder="little")
        return known + int(bits[: at - block * RANK].sum())

    def token(self, at: int) -> int:
        """The id at a place: one chunk, and one rank a level."""
        out = shift = 0
        for k, w in enumerate(self.widths):
            out |= int(_unpack(self.part(f"level{k}"), w, at, at + 1)[0]) << shift
            if k + 1 == len(self.widths) or not self.part(f"bits{k}")[at // 8] >> (at % 8) & 1:
                return out
            at, shift = self.rank(k, at), shift + w
        return out

    def range(self, begin: int, end: int) -> np.ndarray:
        """Ids from begin to end, reading only their part of each level."""
        if end <= begin:
            return np.empty(0, np.uint32)
        out = np.zeros(end - begin, np.uint32)
        live, shift = np.arange(end - begin), 0
        for k, w in enumerate(self.widths):
            out[live] |= _unpack(self.part(f"level{k}"), w, begin, end) << np.uint32(shift)
            if k + 1 == len(self.widths):
                break
            bits = np.unpackbits(self.part(f"bits{k}")[begin // 8 : -(-end // 8)], bitorder="little")[begin % 8 :][: end - begin]
            live = live[bits.astype(bool)]
            if not len(live):
                break
            begin = self.rank(k, begin)
            end, shift = begin + len(live), shift + w
        return out


def _file_system(folder: str):
    return pafs.FileSystem.from_uri(folder if "://" in folder or folder.startswith(("file:", "hdfs:")) else f"file://{folder}")


def _write(folder: str, tokenizer: str, end_id: int):
    schema = pa.schema([("path", pa.string()), ("part", pa.int64()), ("docs", pa.int64()), ("tokens", pa.int64())])

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = encoder(tokenizer, False)
        docs, lengths, flat, end = [], array("q"), array("I"), array("I", [end_id])
        for part in parts:
            for lo in range(0, part.num_rows, 500):
                some = part.slice(lo, 500)
                docs += some.column(0).to_pylist()
                for texts in grouped(some.column(1).to_pylist(), lambda t: len(t or ""), 1 << 20):
                    for ids in own.ids(texts):
                        flat.frombytes(ids.tobytes())
                        flat.extend(end)
                        lengths.append(len(ids) + 1)
        if docs:
            number = TaskContext.get().partitionId()
            fs, at = _file_system(folder)
            fs.create_dir(at, recursive=True)
            name = f"{at}/part-{number:06d}-{uuid.uuid4().hex}.tok"  # an attempt that is lost leaves a file that no manifest names
            with fs.open_output_stream(name) as f:
                f.write(encode(docs, np.array(lengths), np.frombuffer(flat, "<u4")))
            yield _batch([(name.rsplit("/", 1)[1], number, len(docs), len(flat))], schema)

    return run


def write_tokens(docs: DataFrame, folder: str, tokenizer: str, end_id: int = 2, bytes_a_file: int = 16 << 20) -> DataFrame:
    """Writes docs' ids, each document's end id after it, to folder in ascending doc_id order.

    Returns the manifest, a row a file: path (name in the folder), part (files' order), docs, tokens.
    Size of a file, and so of a task, is bounded by range-partitioning on doc_id into enough parts.
    """
    size = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n = max(1, -(-size // bytes_a_file))
    lean = docs.select("doc_id", "text", F.xxhash64("text").alias("tie"))
    ranged = lean.repartitionByRange(n, "doc_id", "tie").sortWithinPartitions("doc_id", "tie").select("doc_id", "text")
    return stored(ranged.mapInArrow(_write(folder, tokenizer, end_id), "path string, part long, docs long, tokens long"), "manifest")


def _digests(folder: str):
    schema = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("n_tokens", pa.int64()), ("ids_crc32", pa.int64())])

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, root = _file_system(folder)
        for part in parts:
            for name, begin in zip(part.column(0).to_pylist(), part.column(1).to_pylist()):
                with fs.open_input_file(f"{root}/{name}") as f:
                    file = TokenFile(f.readall())
                at, docs = file.offsets, file.doc_ids
                for lo in range(0, len(docs), 2000):
                    hi = min(lo + 2000, len(docs))
                    ids = memoryview(file.range(int(at[lo]), int(at[hi])).astype("<u4")).cast("B")
                    rows = []
                    for i in range(lo, hi):
                        a, b = int(at[i]), int(at[i + 1])
                        rows.append((docs[i], begin + a, b - a, zlib.crc32(ids[(a - int(at[lo])) * 4 : (b - int(at[lo])) * 4])))
                    yield _batch(rows, schema)

    return run


def file_starts(manifest: DataFrame, block: int = 1024) -> DataFrame:
    """path -> start: tokens of all files before it. Sums of blocks of files first, so no task orders all files."""
    cells = manifest.select("path", "part", "tokens", F.floor(F.col("part") / block).alias("block"))
    whole = cells.groupBy("block").agg(F.sum("tokens").alias("all"))
    upto = Window.orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    whole = whole.select("block", F.coalesce(F.sum("all").over(upto), F.lit(0)).alias("before"))
    own = Window.partitionBy("block").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    return cells.join(whole, "block").select("path", (F.col("before") + F.coalesce(F.sum("tokens").over(own), F.lit(0))).cast("long").alias("start"))


def read_digests(spark: SparkSession, folder: str, manifest: DataFrame) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of every document in the manifest's files, from the files.

    Tasks get names and starts and open the files themselves, so no content is shuffled and the driver holds no list.
    """
    n = max(1, manifest.count())
    files = file_starts(manifest).repartition(n, "path")
    return files.mapInArrow(_digests(folder), "doc_id long, start long, n_tokens long, ids_crc32 long")


def token_digests(docs: DataFrame, tokenizer: str, end_id: int = 2) -> DataFrame:
    spark = docs.sparkSession
    folder = f"{shared_dir(spark)}/tokens-{uuid.uuid4().hex}"
    return read_digests(spark, folder, write_tokens(docs, folder, tokenizer, end_id))


def op7_token_files(spark, sf_dir: str) -> DataFrame:
    from pricescope import _tokenizer_assets

    return token_digests(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))
