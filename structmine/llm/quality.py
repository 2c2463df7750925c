"""Quality scores by attention-based multiple-instance learning.

A document is a bag of passages of PASSAGE bytes. Each passage is encoded: frequencies of
pairs of neighbouring character classes and a few figures on words and lines, through one
learned layer. Gated attention, learned from the documents' labels alone, weighs the
passages; the weighted mean is scored. Training runs on the driver on a bounded sample
(SAMPLE_ROWS labelled rows, SAMPLE_PASSAGES passages spread over the whole text of each);
all passages of all rows are scored, a bounded number at a time.

Defined results: null and empty texts are one empty passage; labels other than 0 and 1 are
ignored, and of several labels of one row the smallest counts; without any labels, or with
one class only, every score is the share of label 1 (0.5 without labels); repeated rows
each get a result; an empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import flat_text as ft
from .common import table

#: Bounds of the training sample: labelled rows, and passages of each, spread over its whole text.
SAMPLE_ROWS, SAMPLE_PASSAGES = 3000, 12
PASSAGE = 1024
HIDDEN, ATTENTION, EPOCHS = 24, 12, 60
#: Passages whose features are in memory at once (about 20 MB of arrays).
PASSAGES_AT_ONCE = 256

CLASSES = 16
_CLASS = np.full(256, 11, np.uint8)
for _k, _chars in enumerate([b" ", bytes(range(32)) + b"\x7f", b"aeiouy", b"bcdfghjklmnpqrstvwxz", bytes(range(65, 91)), b"0123456789", b".", b",", b"!?", b"|", b"#$%&*@~^"]):
    _CLASS[list(_chars)] = _k
_CLASS[list(b"=:/\\<>")] = 12
_CLASS[0x80:0xA0], _CLASS[0xA0:0xC0], _CLASS[0xC0:] = 13, 14, 15
FIGURES = 6
WIDTH = CLASSES**2 + FIGURES


def passage_edges(offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where the passages of rows begin in their bytes (and the end), and each row's number of them (one at least)."""
    counts = np.maximum(1, -(-np.diff(offsets) // PASSAGE))
    first = np.cumsum(counts) - counts
    place = np.arange(int(counts.sum())) - np.repeat(first, counts)
    return np.append(np.repeat(offsets[:-1], counts) + place * PASSAGE, offsets[-1:]), counts


def features(body: np.ndarray, edges: np.ndarray) -> np.ndarray:
    """(passages, WIDTH); each passage is judged by its own bytes alone."""
    total, length = len(edges) - 1, np.diff(edges)
    where = np.repeat(np.arange(total), length)
    kinds = _CLASS[body].astype(np.int64)
    inside = where[1:] == where[:-1]
    pairs = np.bincount((where[:-1] * CLASSES**2 + kinds[:-1] * CLASSES + kinds[1:])[inside], minlength=total * CLASSES**2).reshape(total, -1)
    out = np.zeros((total, WIDTH), np.float32)
    out[:, : CLASSES**2] = np.sqrt(pairs / np.maximum(length, 1)[:, None])
    starts, ends = ft.word_bounds(body, edges)
    words = ft.hashes(ft.prefix_sums(body), starts, ends)
    of = where[starts]
    n = np.maximum(np.bincount(of, minlength=total), 1)

    def repeats(gap: int) -> np.ndarray:
        same = (words[gap:] == words[:-gap]) & (of[gap:] == of[:-gap])
        return np.bincount(of[gap:][same], minlength=total) / n

    order = np.lexsort((words, of))
    new = np.ones(len(order), bool)
    new[1:] = (words[order][1:] != words[order][:-1]) | (of[order][1:] != of[order][:-1])
    out[:, -6] = repeats(1)
    out[:, -5] = repeats(2)
    out[:, -4] = np.bincount(of[order][new], minlength=total) / n
    out[:, -3] = np.bincount(of, ends - starts, total) / n / 10
    out[:, -2] = np.log1p(n) / 5
    out[:, -1] = np.log1p(np.bincount(where[body == 10], minlength=total)) / 3
    return out


def stretches(body: np.ndarray, edges: np.ndarray) -> Iterator[np.ndarray]:
    """Features of all passages, of a bounded number at a time, however long a text is."""
    for i in range(0, len(edges) - 1, PASSAGES_AT_ONCE):
        own = edges[i : i + PASSAGES_AT_ONCE + 1]
        yield features(body[own[0] : own[-1]], own - own[0])


class Model:
    """Encoder layer, gated attention and output layer, in numpy."""

    def __init__(self, shift: np.ndarray, scale: np.ndarray):
        rng = np.random.default_rng(5)
        self.shift, self.scale = shift, scale
        self.p = {
            "W": rng.normal(0, 1 / np.sqrt(WIDTH), (WIDTH, HIDDEN)),
            "b": np.zeros(HIDDEN),
            "V": rng.normal(0, 0.3, (HIDDEN, ATTENTION)),
            "U": rng.normal(0, 0.3, (HIDDEN, ATTENTION)),
            "a": rng.normal(0, 0.3, ATTENTION),
            "c": rng.normal(0, 0.3, HIDDEN),
            "d": np.zeros(1),
        }
        self.p = {k: v.astype(np.float32) for k, v in self.p.items()}

    def scaled(self, x: np.ndarray) -> np.ndarray:
        return np.clip((x - self.shift) / self.scale, -5, 5).astype(np.float32, copy=False)

    def encode(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Codes of passages, the two gates' parts, and their attention before it is normalised."""
        p = self.p
        h = np.tanh(x @ p["W"] + p["b"])
        t, s = np.tanh(h @ p["V"]), 1 / (1 + np.exp(-(h @ p["U"])))
        return h, t, s, (t * s) @ p["a"]

    def pooled(self, h: np.ndarray, e: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, tuple]:
        """Probability of label 1 for each bag, with the attention weights."""
        p = self.p
        starts = np.concatenate([[0], np.cumsum(counts)[:-1]])
        bag = np.repeat(np.arange(len(counts)), counts)
        w = np.exp(e - np.maximum.reduceat(e, starts)[bag])
        w /= np.add.reduceat(w, starts)[bag]
        z = np.add.reduceat(w[:, None] * h, starts)
        return 1 / (1 + np.exp(-(z @ p["c"] + p["d"]))), (w, z, starts, bag)

    def forward(self, x: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, tuple]:
        """Probability of label 1 for each bag of scaled features, and what the gradient needs."""
        h, t, s, e = self.encode(x)
        prob, (w, z, starts, bag) = self.pooled(h, e, counts)
        return prob, (x, h, t, s, w, z, starts, bag)

    def scores(self, column: pa.Array) -> np.ndarray:
        """Probability of label 1 for each whole text of a column."""
        body, offsets = ft.flat(column)
        if len(offsets) == 1:
            return np.empty(0)
        edges, counts = passage_edges(offsets)
        codes = [self.encode(self.scaled(x)) for x in stretches(body, edges)]
        return self.pooled(np.concatenate([c[0] for c in codes]), np.concatenate([c[3] for c in codes]), counts)[0].astype(np.float64)

    def gradient(self, prob: np.ndarray, y: np.ndarray, kept: tuple) -> dict[str, np.ndarray]:
        p = self.p
        x, h, t, s, w, z, starts, bag = kept
        out = ((prob - y) / len(y)).astype(np.float32)
        up = (out[:, None] * p["c"])[bag]
        dw = (h * up).sum(axis=1)
        de = w * (dw - np.add.reduceat(w * dw, starts)[bag])
        dg = de[:, None] * p["a"]
        dt, ds = dg * s * (1 - t**2), dg * t * s * (1 - s)
        dh = w[:, None] * up + dt @ p["V"].T + ds @ p["U"].T
        dx = dh * (1 - h**2)
        return {"W": x.T @ dx, "b": dx.sum(axis=0), "V": h.T @ dt, "U": h.T @ ds, "a": (t * s).T @ de, "c": z.T @ out, "d": out.sum(keepdims=True)}

    def fit(self, x: np.ndarray, counts: np.ndarray, y: np.ndarray, epochs: int = EPOCHS, rate: float = 0.02) -> Model:
        """Adam on the mean log loss over all bags, with a little weight decay."""
        m = {k: np.zeros_like(v) for k, v in self.p.items()}
        v = {k: np.zeros_like(a) for k, a in self.p.items()}
        x = self.scaled(x)
        for step in range(1, epochs + 1):
            prob, kept = self.forward(x, counts)
            for k, g in self.gradient(prob, y, kept).items():
                g = g + 1e-3 * self.p[k]
                m[k] = 0.9 * m[k] + 0.1 * g
                v[k] = 0.999 * v[k] + 0.001 * g * g
                self.p[k] = self.p[k] - rate * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.999**step)) + 1e-8)
        return self


def _drawn(offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of at most SAMPLE_PASSAGES passages of each row, spread evenly over its text, and how many."""
    edges, counts = passage_edges(offsets)
    first = np.cumsum(counts) - counts
    drawn = np.minimum(counts, SAMPLE_PASSAGES)
    rank = np.arange(int(drawn.sum())) - np.repeat(np.cumsum(drawn) - drawn, drawn)
    at = np.repeat(first, drawn) + rank * np.repeat(counts, drawn) // np.repeat(drawn, drawn)
    return edges[at], edges[at + 1], drawn


def _bags(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(y, features of the drawn passages) of labelled rows."""
    for batch in batches:
        body, offsets = ft.flat(batch.column(1))
        starts, ends, drawn = _drawn(offsets)
        some = np.concatenate([np.empty(0, np.uint8), *(body[a:b] for a, b in zip(starts, ends, strict=True))])
        x = np.concatenate([np.empty((0, WIDTH), np.float32), *stretches(some, np.append(0, np.cumsum(ends - starts)))])
        blobs = [part.tobytes() for part in np.split(x, np.cumsum(drawn)[:-1])] if len(drawn) else []
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(blobs, pa.binary())], ["y", "x"])


def _judged(model: Model | None, share: float, column: pa.Array) -> np.ndarray:
    return model.scores(column) if model else np.full(len(column), share)


def _score(model: Model | None, share: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(_judged(model, share, batch.column(1)), pa.float64())], ["id", "held_out", "score"])
        ft.release()

    return run


def train(docs: DataFrame, labels: DataFrame, learn: Column, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality") -> tuple[Model | None, float]:
    """The model, and the share of label 1, of at most SAMPLE_ROWS labelled rows drawn by a hash.

    ``learn`` is a condition on the identifier: rows that fail it never teach.
    """
    known = (
        labels.select(F.col(id_col).alias("id"), F.col(label_col).cast("int").alias("y"))
        .filter(F.col("id").isNotNull() & F.col("y").isin(0, 1))
        .groupBy("id")
        .agg(F.min("y").alias("y"))
        .withColumnRenamed("id", id_col)
        .filter(learn)
    )
    some = known.orderBy(F.xxhash64(F.lit("teach"), id_col), id_col).limit(SAMPLE_ROWS)
    rows = docs.select(id_col, text_col).join(F.broadcast(some), id_col).select("y", text_col)
    bags = rows.mapInArrow(_bags, "y int, x binary").limit(2 * SAMPLE_ROWS).toArrow()
    y = np.array(bags.column("y").to_pylist(), np.float32)
    share = float(y.mean()) if len(y) else 0.5
    if share in (0.0, 1.0) or not len(y):
        return None, share
    cells = [np.frombuffer(b, np.float32).reshape(-1, WIDTH) for b in bags.column("x").to_pylist()]
    del bags
    order = sorted(range(len(cells)), key=lambda i: cells[i].tobytes()[:64])
    x = np.concatenate([cells[i] for i in order])
    counts = np.array([len(cells[i]) for i in order])
    del cells
    model = Model(x.mean(axis=0), x.std(axis=0) + 0.1)
    return model.fit(x, counts, y[order]), share


def score_quality(docs: DataFrame, labels: DataFrame, learn: Column, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality") -> DataFrame:
    """id, held_out (not ``learn``), score (0 to 1), predicted (1 from 0.5 on), for every row."""
    model, share = train(docs, labels, learn, id_col, text_col, label_col)
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"), (~F.coalesce(learn, F.lit(False))).alias("held_out"))
    kind = rows.schema["id"].dataType.simpleString()
    scored = rows.mapInArrow(_score(model, share), f"id {kind}, held_out boolean, score double")
    return scored.select(F.col("id").alias(id_col), "held_out", "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def _keep(model: Model | None, share: float, text_at: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield batch.filter(pa.array(_judged(model, share, batch.column(text_at)) >= 0.5))
        ft.release()

    return run


def keep_good(docs: DataFrame, labels: DataFrame, learn: Column, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` without the rows that are predicted to be of low quality, each judged by its own text."""
    model, share = train(docs, labels, learn, id_col, text_col)
    return docs.mapInArrow(_keep(model, share, docs.columns.index(text_col)), docs.schema)


def learn_rows() -> Column:
    return F.crc32(F.col("doc_id").cast("string")) % 3 != 1


def op5_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_quality(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"), learn_rows())


QUERIES = {"op5_quality": op5_quality}
ORACLES: dict[str, str] = {}
