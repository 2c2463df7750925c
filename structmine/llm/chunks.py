"""Counting the hashed keys of a corpus in packed form.

Texts are gathered into chunks of some megabytes, stored once. To count keys (n-grams,
windows of bytes), each chunk sends every bucket of the hash space its distinct keys, sorted
and difference-coded (about six bytes a key), with its own counts; a bucket adds up the
counts of all chunks and answers each chunk with the totals, in the order of its keys. A
key's hash decides its bucket and a chunk sends a key once, so the traffic of the commonest
key is bounded by the number of chunks. The chunk, computing its keys again, reads the
answer by position. This is a partial aggregation, an exchange by hash and a join back, in
far fewer and smaller rows than one for each occurrence.
"""

from __future__ import annotations

import struct
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import flat_text as ft
from .common import frozen, setting, width

CHUNK_BYTES = 1 << 23
#: Bytes of text for each bucket.
BUCKET_BYTES = 1 << 24


def _squeeze(raw: bytes) -> bytes:
    import zstandard

    return zstandard.ZstdCompressor(level=1).compress(raw)


def _expand(raw: bytes) -> bytes:
    import zstandard

    return zstandard.ZstdDecompressor().decompress(raw)


def pack_keys(keys: np.ndarray) -> bytes:
    """Sorted 64-bit keys as differences of as few bytes as the largest needs."""
    steps = np.diff(keys, prepend=np.uint64(0))
    size = max(1, -(-int(steps[1:].max()).bit_length() // 8)) if len(keys) > 1 else 1
    first = int(keys[0]) if len(keys) else 0
    low = steps[1:].astype("<u8").view(np.uint8).reshape(-1, 8)[:, :size]
    return struct.pack("<BIQ", size, len(keys), first) + low.tobytes()


def unpack_keys(raw: bytes) -> np.ndarray:
    size, n, first = struct.unpack_from("<BIQ", raw)
    if not n:
        return np.empty(0, np.uint64)
    steps = np.zeros((n, 8), np.uint8)
    steps[1:, :size] = np.frombuffer(raw, np.uint8, offset=13).reshape(n - 1, size)
    steps = steps.view("<u8").ravel()
    steps[0] = first
    return np.cumsum(steps, dtype=np.uint64)


def pack_counts(counts: np.ndarray) -> bytes:
    size = next(s for s in (1, 2, 4, 8) if s == 8 or not len(counts) or int(counts.max()) < 1 << 8 * s)
    return bytes([size]) + _squeeze(counts.astype(f"<u{size}").tobytes())


def unpack_counts(raw: bytes) -> np.ndarray:
    return np.frombuffer(_expand(raw[1:]), f"<u{raw[0]}").astype(np.int64)


def chunked(docs: DataFrame, id_col: str, text_col: str, limit: int = CHUNK_BYTES) -> DataFrame:
    """(chunk, ids, ends, body, bytes): all rows in chunks of about ``limit`` bytes, frozen."""
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("binary").alias("text"))
    kind = rows.schema["id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, made = TaskContext.get().partitionId(), 0
        ids, ends, bodies, size = [], [0], [], 0
        id_type = None

        def out() -> pa.RecordBatch:
            nonlocal made
            made += 1
            body = _squeeze(b"".join(bodies))
            cells = [pa.array([part << 32 | made]), pa.array([ids], pa.list_(id_type)), pa.array([np.array(ends, "<i8").tobytes()]), pa.array([body], pa.binary()), pa.array([size])]
            return pa.RecordBatch.from_arrays(cells, ["chunk", "ids", "ends", "body", "bytes"])

        for batch in batches:
            id_type = batch.schema.field(0).type
            for first, body, offsets in ft.slices(batch.column(1), limit // 4):
                ids += batch.column(0).slice(first, len(offsets) - 1).to_pylist()
                ends += (offsets[1:] + size).tolist()
                bodies.append(body.tobytes())
                size += len(body)
                if size >= limit:
                    yield out()
                    ids, ends, bodies, size = [], [0], [], 0
        if ids:
            yield out()

    made = rows.mapInArrow(run, f"chunk long, ids array<{kind}>, ends binary, body binary, bytes long")
    # Stored by chunk, so that answers can join without moving the texts again. Only a plan
    # that is fixed beforehand hands its partitioning on to what reads the checkpoint.
    spark = docs.sparkSession
    with setting(spark, "spark.sql.adaptive.enabled", "false"):
        return frozen(made.repartition(width(spark), "chunk"))


def contents(row: dict) -> tuple[np.ndarray, np.ndarray]:
    return np.frombuffer(_expand(row["body"]), np.uint8), np.frombuffer(row["ends"], "<i8")


@dataclass
class Piece:
    """A stretch of whole rows, or a part of one long row.

    first: its first row; offsets: where its rows begin in ``body``, and the end; before: the
    bytes of the row before a part; own: the bytes that are the part's own, the rest being
    what the next part begins with; size: the bytes of a part's whole row, else 0.
    """

    first: int
    body: np.ndarray
    offsets: np.ndarray
    before: int
    own: int
    size: int = 0


def pieces(body: np.ndarray, ends: np.ndarray, limit: int = 1 << 18, overlap: int = 0, step: int = 1) -> Iterator[Piece]:
    """Stretches of rows, to bound the arrays made from them.

    With an ``overlap`` rows longer than ``limit`` come in parts that begin at multiples of
    ``step`` and go on for ``overlap`` bytes into the next part.
    """
    row = 0
    while row < len(ends) - 1:
        size = int(ends[row + 1] - ends[row])
        if overlap and size > limit:
            stride = max(step, limit // step * step)
            for at in range(0, size, stride):
                part = body[ends[row] + at : min(ends[row + 1], ends[row] + at + stride + overlap)]
                yield Piece(row, part, np.array([0, len(part)], np.int64), at, min(stride, size - at), size)
            row += 1
            continue
        stop = max(row + 1, int(np.searchsorted(ends, ends[row] + limit, "right")) - 1)
        part = body[ends[row] : ends[stop]]
        yield Piece(row, part, ends[row : stop + 1] - ends[row], 0, len(part))
        row = stop


def buckets_for(chunks: DataFrame) -> int:
    total = chunks.agg(F.sum("bytes")).first()[0] or 0
    return max(width(chunks.sparkSession), -(-total // BUCKET_BYTES))


def _cuts(keys: np.ndarray, buckets: int) -> np.ndarray:
    """Where each bucket's keys begin in the sorted keys, and the end."""
    first = [min(-(-(b << 64) // buckets), (1 << 64) - 1) for b in range(1, buckets)]
    return np.concatenate([[0], np.searchsorted(keys, np.array(first, np.uint64)), [len(keys)]]).astype(np.int64)


Keys = Callable[[dict], np.ndarray]


def totals_of(row: dict, answers: str) -> np.ndarray:
    """The totals of a chunk's distinct keys, in their order, from the joined answers."""
    parts = [unpack_counts(a["counts"]) for a in row[answers] or ()]
    return np.concatenate(parts) if parts else np.empty(0, np.int64)


def tally(chunks: DataFrame, keys: Keys, buckets: int, cap: int | None = None) -> DataFrame:
    """(chunk, bucket, counts): for every chunk the corpus totals of its distinct keys, frozen.

    keys: the 64-bit keys of a chunk, in any order. cap: larger totals count as this.
    """

    def send(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                row = batch.slice(i, 1).to_pylist()[0]
                distinct, counts = np.unique(keys(row), return_counts=True)
                if cap:
                    counts = np.minimum(counts, cap)
                cuts = _cuts(distinct, buckets)
                full = np.flatnonzero(np.diff(cuts))
                made = [(int(b), pack_keys(distinct[cuts[b] : cuts[b + 1]]), pack_counts(counts[cuts[b] : cuts[b + 1]])) for b in full]
                cells = list(zip(*made, strict=True)) or [[], [], []]
                yield pa.RecordBatch.from_arrays(
                    [pa.array([row["chunk"]] * len(made), pa.int64()), pa.array(cells[0], pa.int32()), pa.array(cells[1], pa.binary()), pa.array(cells[2], pa.binary())],
                    ["chunk", "bucket", "keys", "counts"],
                )

    def add(group: pa.Table) -> pa.Table:
        sent = [unpack_keys(k) for k in group.column("keys").to_pylist()]
        own = np.concatenate([unpack_counts(c) for c in group.column("counts").to_pylist()])
        ends = np.cumsum([len(k) for k in sent])
        every = np.concatenate(sent)
        del sent
        order = np.argsort(every)
        new = np.ones(len(every), bool)
        new[1:] = every[order[1:]] != every[order[:-1]]
        sums = np.add.reduceat(own[order], np.flatnonzero(new))
        if cap:
            sums = np.minimum(sums, cap)
        total = np.empty(len(every), np.int64)
        total[order] = sums[np.cumsum(new) - 1]
        parts = [pack_counts(p) for p in np.split(total, ends[:-1])]
        return pa.table([group.column("chunk"), group.column("bucket"), pa.array(parts, pa.binary())], names=["chunk", "bucket", "counts"])

    sent = chunks.mapInArrow(send, "chunk long, bucket int, keys binary, counts binary")
    return frozen(sent.groupBy("bucket").applyInArrow(add, "chunk long, bucket int, counts binary"))


def answered(chunks: DataFrame, **answers: DataFrame) -> DataFrame:
    """``chunks`` with a column of answers, sorted by bucket, for each tally."""
    for name, tallied in answers.items():
        gathered = tallied.groupBy("chunk").agg(F.sort_array(F.collect_list(F.struct("bucket", "counts"))).alias(name))
        chunks = chunks.join(gathered, "chunk", "left")
    return chunks
