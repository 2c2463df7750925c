"""Maximum inner product search by score-aware quantisation.

Codebooks of 16 words for each small group of dimensions are fitted on a bounded sample so
that the residual's part along the vector (which shifts its large inner products) costs
``eta`` times as much as the part across it: assignments by coordinate descent, words by
weighted least squares. Every vector is coded in four bits a group. Rows are cut into
blocks, which are dealt out once, and blocks of queries go to each of them: every query
scans a block's codes with its table of partial products, and the best distinct vectors by
that estimate are ranked again by exact inner products in double precision. A pair of
blocks returns a few rows a query, which a window merges, so no task holds more than two
blocks. Copies of a vector share one code; of a block's copies only those with the
smallest identifiers, ``top`` and one, can be among the nearest and are kept.

Defined results: vectors that are null, all zero, or hold a null, infinite or NaN
component, vectors without identifier and vectors of another than the commonest dimension
take no part; ties go to the smaller identifier; rows that repeat an identifier are
candidates of their own, but never of a query with the same identifier; an empty table
gives an empty result; further columns are ignored.
"""

from __future__ import annotations

import json
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import frozen, small_table, table, width

SAMPLE = 4096
GROUP = 2  # dimensions in a code
WORDS = 16
THRESHOLD = 0.2  # inner products above this share of the norm matter
BLOCK, QUERY_BLOCK = 65536, 1024


def parallel_weight(dim: int, threshold: float = THRESHOLD) -> float:
    """How much more a residual along the vector costs, for inner products above the threshold."""
    return max(1.0, (dim - 1) * threshold**2 / (1 - threshold**2))


def _grouped(x: np.ndarray) -> np.ndarray:
    """(n, groups, GROUP), the last group filled up with zeros."""
    n, dim = x.shape
    out = np.zeros((n, -(-dim // GROUP) * GROUP), np.float64)
    out[:, :dim] = x
    return out.reshape(n, -1, GROUP)


def encode(x: np.ndarray, books: np.ndarray, eta: float, passes: int = 2) -> np.ndarray:
    """Codes (n, groups) by coordinate descent on the score-aware loss."""
    if len(x) > 1024:
        return np.concatenate([encode(x[i : i + 1024], books, eta, passes) for i in range(0, len(x), 1024)])
    parts = _grouped(x)
    unit = parts / np.maximum(np.linalg.norm(x, axis=1), 1e-30)[:, None, None]
    plain = ((parts[:, :, None, :] - books[None]) ** 2).sum(axis=3)
    along = np.einsum("ngd,gkd->ngk", -unit, books) + (parts * unit).sum(axis=2)[:, :, None]
    codes = plain.argmin(axis=2)
    rows = np.arange(len(x))
    total = np.take_along_axis(along, codes[:, :, None], axis=2).sum(axis=(1, 2))
    for _ in range(passes):
        for g in range(books.shape[0]):
            rest = total - along[rows, g, codes[:, g]]
            codes[:, g] = (plain[:, g] + (eta - 1) * (rest[:, None] + along[:, g]) ** 2).argmin(axis=1)
            total = rest + along[rows, g, codes[:, g]]
    return codes.astype(np.uint8)


def fit(x: np.ndarray, eta: float, rounds: int = 6) -> np.ndarray:
    """Codebooks (groups, WORDS, GROUP)."""
    parts = _grouped(x)
    unit = parts / np.maximum(np.linalg.norm(x, axis=1), 1e-30)[:, None, None]
    rng = np.random.default_rng(16)
    books = parts[rng.choice(len(x), WORDS, replace=len(x) < WORDS)].transpose(1, 0, 2).copy()
    for r in range(rounds):
        codes = encode(x, books, 1.0 if r < 2 else eta, 1)
        weight = 0.0 if r < 2 else eta - 1
        chosen = np.take_along_axis(books[None], codes[:, :, None, None].astype(np.int64), axis=2)[:, :, 0]
        total = ((parts - chosen) * unit).sum(axis=(1, 2))
        for g in range(books.shape[0]):
            rest = total - ((parts[:, g] - chosen[:, g]) * unit[:, g]).sum(axis=1)
            for k in range(WORDS):
                on = codes[:, g] == k
                if on.any():
                    u, p = unit[on, g], parts[on, g]
                    left = on.sum() * np.eye(GROUP) + weight * u.T @ u
                    right = p.sum(axis=0) + weight * ((rest[on] + (p * u).sum(axis=1)) @ u)
                    books[g, k] = np.linalg.solve(left, right)
    return books


def _distinct(ids: np.ndarray, x: np.ndarray, most: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(distinct vectors, identifiers by vector and size, how many of each): of the copies of a
    vector the ``most`` smallest identifiers, which no larger one can come before."""
    order = np.argsort(ids, kind="stable")
    ids, x = ids[order], np.ascontiguousarray(x[order] + np.float32(0))  # -0 becomes 0
    raw = x.view(np.dtype((np.void, x.shape[1] * 4))).ravel()
    _, first, group = np.unique(raw, return_index=True, return_inverse=True)
    group = group.ravel()
    turn = np.argsort(group, kind="stable")
    place = np.arange(len(ids)) - np.searchsorted(group[turn], group[turn])
    turn = turn[place < most]
    return x[first], ids[turn], np.bincount(group[turn], minlength=len(first))


def _packed(codes: np.ndarray) -> bytes:
    """Two codes of four bits in a byte, group by group."""
    codes = np.pad(codes, ((0, 0), (0, codes.shape[1] % 2)))
    return (codes[:, 0::2] | codes[:, 1::2] << 4).T.tobytes()


def _row_blocks(size: int, dim: int, books: np.ndarray, eta: float, most: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, made = TaskContext.get().partitionId(), 0
        for ids, x in _gathered(batches, size, dim):
            vectors, ids, copies = _distinct(ids, x, most)
            made += 1
            cells = [ids.astype("<i8"), copies.astype("<i4"), vectors.astype("<f4")]
            yield pa.RecordBatch.from_arrays(
                [pa.array([part << 32 | made]), *(pa.array([c.tobytes()], pa.binary()) for c in cells), pa.array([_packed(encode(vectors.astype(np.float64), books, eta))], pa.binary())],
                ["block", "ids", "copies", "vectors", "codes"],
            )

    return run


def _query_blocks(size: int, dim: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for ids, x in _gathered(batches, size, dim):
            cells = [c.tobytes() for c in (ids.astype("<i8"), x.astype("<f4"))]
            yield pa.RecordBatch.from_arrays([pa.array([c], pa.binary()) for c in cells], ["query_ids", "query_vectors"])

    return run


def _gathered(batches: Iterator[pa.RecordBatch], size: int, dim: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(identifiers, vectors) of ``size`` rows at a time."""
    ids, cells = [np.empty(0, np.int64)], [np.empty((0, dim), np.float32)]
    for batch in batches:
        ids.append(np.asarray(batch.column(0), np.int64))
        cells.append(np.asarray(batch.column(1).flatten(), np.float32).reshape(-1, dim))
        while sum(map(len, ids)) >= size:
            ids, cells = [np.concatenate(ids)], [np.concatenate(cells)]
            yield ids[0][:size], cells[0][:size]
            ids, cells = [ids[0][size:]], [cells[0][size:]]
    if sum(map(len, ids)):
        yield np.concatenate(ids), np.concatenate(cells)


def estimates(grouped: np.ndarray, tables: np.ndarray, codes: np.ndarray) -> np.ndarray:
    """Estimated inner products of one query (groups, GROUP) with all coded vectors."""
    part = np.einsum("gd,gkd->gk", np.pad(grouped, ((0, len(tables) - len(grouped)), (0, 0))), tables).astype(np.float32)
    both = (part[1::2, :, None] + part[0::2, None, :]).reshape(len(tables) // 2, -1)
    guess = both[0].take(codes[0])
    for t, c in zip(both[1:], codes[1:], strict=True):
        guess += t.take(c)
    return guess


def _search(books: np.ndarray, dim: int, top: int, rerank: int):
    tables = books if books.shape[0] % 2 == 0 else np.concatenate([books, np.zeros_like(books[:1])])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                ids, copies = np.frombuffer(row["ids"], "<i8"), np.frombuffer(row["copies"], "<i4")
                begin = np.cumsum(copies) - copies
                x = np.frombuffer(row["vectors"], "<f4").reshape(-1, dim)
                codes = np.frombuffer(row["codes"], np.uint8).reshape(-1, len(x)).astype(np.intp)
                asks, asked = np.frombuffer(row["query_ids"], "<i8"), np.frombuffer(row["query_vectors"], "<f4").reshape(-1, dim)
                grouped = _grouped(asked)
                out = [(np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0))]
                for q in range(len(asks)):
                    near = np.arange(len(x))
                    if len(x) > rerank + 1:
                        guess = estimates(grouped[q], tables, codes)
                        near = np.argpartition(guess, len(guess) - rerank - 1)[len(guess) - rerank - 1 :]
                    exact = (x[near].astype(np.float64) * asked[q].astype(np.float64)).sum(axis=1)
                    # All kept copies of a vector have its score.
                    n = copies[near]
                    at = np.repeat(begin[near] - (np.cumsum(n) - n), n) + np.arange(n.sum())
                    found, score = ids[at], np.repeat(exact, n)
                    other = found != asks[q]
                    found, score = found[other], score[other]
                    best = np.lexsort((found, -score))[:top]
                    out.append((np.full(len(best), asks[q]), found[best], score[best]))
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in zip(*out, strict=True)], ["query_id", "vec_id", "score"])

    return run


def search(
    vectors: DataFrame, queries: DataFrame, top: int = 20, rerank: int = 400, sample: int = SAMPLE, id_col: str = "vec_id", vector_col: str = "embedding"
) -> DataFrame:
    """query_id, rank (from 1), vec_id, score: for each query its ``top`` nearest rows but itself.

    The codebooks learn from at most ``sample`` rows, all rows are indexed, and in every
    block of rows the ``rerank`` best distinct vectors by estimate are scored exactly.
    """
    spark = vectors.sparkSession

    def valid(df: DataFrame) -> DataFrame:
        v = F.col(vector_col)
        sound = ~F.exists(v, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))) & F.exists(v, lambda x: x != 0)
        return df.filter(F.col(id_col).isNotNull() & v.isNotNull() & sound).select(F.col(id_col).cast("long").alias("id"), v.cast("array<float>").alias("v"))

    rows, asks = valid(vectors), valid(queries)
    dims = rows.groupBy(F.size("v").alias("dim")).count().orderBy(F.desc("count"), "dim").first()
    if dims is None:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    dim, count = dims
    rows, asks = rows.filter(F.size("v") == dim), asks.filter(F.size("v") == dim)
    learn = rows.orderBy(F.xxhash64("id"), "id").limit(sample).select("v").toArrow().column(0).to_pylist()
    eta = parallel_weight(dim)
    books = fit(np.array(learn, np.float64).reshape(-1, dim), eta)
    n = width(spark)
    size = min(BLOCK, max(1024, -(-count // n)))
    # Dealt out in turn and by no key, so that blocks are even whatever the identifiers.
    dealt = rows.repartition(math.ceil(count / size))
    blocks = frozen(dealt.mapInArrow(_row_blocks(size, dim, books, eta, top + 1), "block long, ids binary, copies binary, vectors binary, codes binary"))
    # A number for each block: a row for some ten thousand vectors.
    numbers = [r[0] for r in blocks.select("block").collect()]
    slots = small_table(spark, json.dumps([{"block": x, "slot": k} for k, x in enumerate(sorted(numbers))]), "block long, slot int")
    numbered = blocks.join(F.broadcast(slots), "block").drop("block")
    # Row blocks, the heavy side, are dealt out once; blocks of queries go to each of them.
    asked = asks.mapInArrow(_query_blocks(QUERY_BLOCK, dim), "query_ids binary, query_vectors binary")
    sent = asked.withColumn("slot", F.explode(F.sequence(F.lit(0), F.lit(len(numbers) - 1))))
    work = numbered.repartition(len(numbers), "slot").join(sent.repartition(len(numbers), "slot"), "slot").drop("slot")
    found = work.mapInArrow(_search(books, dim, top, rerank), "query_id long, vec_id long, score double")
    best = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(best)).filter(F.col("rank") <= top).select("query_id", "rank", "vec_id", "score")


def op2_vector_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = table(spark, sf_dir, "embeddings")
    return search(vectors, vectors.filter("vec_id % 20 = 0"))


QUERIES = {"op2_vector_search": op2_vector_search}
ORACLES: dict[str, str] = {}
