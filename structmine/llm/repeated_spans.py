"""Removal of repeated byte spans, by ties of suffixes that a difference cover finds.

A byte goes if a span of ``length`` bytes around it also starts anywhere else. Any two
positions have, within ``period`` bytes, a common offset at which both lie in the
difference cover (a perfect difference set modulo the period, counted from each text's
start). So two equal passages (shorter strings, which are reported too) share a window of
``passage - period + 1`` bytes at cover positions of both. First the cover positions are
ranked by that window, one bucket of the hash space at a time: a rank that only one
position holds proves that no suffix around it has a long tie. Only suffixes with a shared
rank within reach are then put in order by their passages, bucket by bucket, and
neighbours in the order that tie are repeats. Spans are looked for only where all passages
inside are repeated, and are compared by a second, independent hash.

Strings are compared by 64-bit hashes, so the order within a bucket is that of the hashes
and not lexicographic: the ties, all that matters here, are the same. A start goes only if
both hashes tie. Memory is bounded by a chunk and a bucket; a long text is worked on in
parts that overlap by a span.

Defined results: null text is empty; texts shorter than ``length`` keep everything;
repeated rows count as other texts, so their long texts go whole; an empty table gives an
empty result; further columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from . import chunks as ch
from . import flat_text as ft
from .common import table

LENGTH = 400
#: About forty words of prose.
PASSAGE = 240
_ORDER = 13  # the cover has 14 of every 183 positions


@lru_cache(maxsize=4)
def difference_cover(q: int) -> np.ndarray:
    """A perfect difference set of q + 1 residues modulo q^2 + q + 1, q prime.

    The powers of a primitive element of the field of q^3 elements that have no square
    term lie in a plane; their exponents are the set.
    """
    period, whole = q * q + q + 1, q**3 - 1
    for a in range(q):
        for b in range(1, q):
            # x^3 = a x + b
            power, found, seen = (1, 0, 0), [], 0
            for e in range(whole):
                if power[2] == 0:
                    found.append(e % period)
                c0, c1, c2 = power
                power = (c2 * b % q, (c0 + c2 * a) % q, c1)
                seen += 1
                if power == (1, 0, 0):
                    break
            if seen == whole:
                cover = np.unique(found)
                if len(cover) == q + 1:
                    return cover
    raise ValueError(f"no primitive trinomial for {q}")


def _sampled(offsets: np.ndarray, window: int, cover: np.ndarray, period: int) -> np.ndarray:
    """Cover positions with a whole window left in their text."""
    room = np.diff(offsets) - window + 1
    turns = np.where(room > 0, -(-room // period), 0)
    text = np.repeat(np.arange(len(room)), turns)
    turn = np.arange(len(text)) - np.repeat(np.cumsum(turns) - turns, turns)
    inside = (turn[:, None] * period + cover[None, :]).ravel()
    text = np.repeat(text, len(cover))
    kept = inside < room[text]
    return offsets[text[kept]] + inside[kept]


def _covered(size: int, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Which of ``size`` places lie in one of the ranges."""
    steps = np.bincount(starts, minlength=size + 1) - np.bincount(ends, minlength=size + 1)
    return np.cumsum(steps[:size]) > 0


class _Spans:
    """What each step computes from a chunk; the lengths and the cover are fixed."""

    def __init__(self, length: int, passage: int, order: int):
        self.length, self.passage = length, passage
        self.cover, self.period = difference_cover(order), order * order + order + 1
        self.window = passage - self.period + 1
        if self.window < 1 or passage > length:
            raise ValueError("the period must not exceed the passage, nor the passage the length")

    def pieces(self, row: dict) -> Iterator[ch.Piece]:
        return ch.pieces(*ch.contents(row), overlap=self.length + self.period, step=self.period)

    def samples(self, piece: ch.Piece) -> tuple[np.ndarray, np.ndarray]:
        """Cover positions of a piece and the hashes of their windows.

        A text shorter than a passage can hold none and has no samples.
        """
        sizes = np.diff(piece.offsets)
        at = _sampled(piece.offsets, self.window, self.cover, self.period)
        if not piece.size and (sizes < self.passage).any():
            at = at[sizes[np.searchsorted(piece.offsets, at, "right") - 1] >= self.passage]
        return at, ft.hashes(ft.prefix_sums(piece.body), at, at + self.window)

    def sample_keys(self, row: dict) -> np.ndarray:
        found = ((*self.samples(p), p.own) for p in self.pieces(row))
        return _joined([keys[at < own] for at, keys, own in found])

    def suffixes(self, row: dict) -> Iterator[tuple[ch.Piece, np.ndarray, np.ndarray]]:
        """Of each piece the suffixes that may tie and the hashes of their passages."""
        kept = [(p, *self.samples(p)) for p in self.pieces(row)]
        # A part's samples that are not its own are those of the next part: no key is new.
        shared = _shared([keys for *_, keys in kept], ch.totals_of(row, "ranks"))
        for (piece, at, _), some in zip(kept, shared, strict=True):
            at = at[some]
            starts = self._starts(piece, at)
            yield piece, starts, ft.hashes(ft.prefix_sums(piece.body), starts, starts + self.passage)

    def _starts(self, piece: ch.Piece, at: np.ndarray) -> np.ndarray:
        """A piece's own suffixes of a passage or more with one of these samples within the period."""
        text = np.searchsorted(piece.offsets, at, "right") - 1
        last = np.minimum(at, piece.offsets[text + 1] - self.passage)  # nearer the end none fits
        begin = np.maximum(at - self.period + 1, piece.offsets[text])
        some = last >= begin
        starts = np.flatnonzero(_covered(len(piece.body), begin[some], last[some] + 1))
        return starts[starts < piece.own]

    def passage_keys(self, row: dict) -> np.ndarray:
        return _joined([keys for _, _, keys in self.suffixes(row)])

    def repeated(self, row: dict) -> Iterator[tuple[ch.Piece, np.ndarray, np.ndarray, np.ndarray]]:
        """Of each piece: starts of repeated passages; those of them where a whole span fits and
        every passage inside it is repeated, and the second hashes of these spans."""
        found = list(self.suffixes(row))
        ties = _shared([keys for *_, keys in found], ch.totals_of(row, "passages"))
        more = self.length - self.passage
        for (piece, starts, _), some in zip(found, ties, strict=True):
            starts = starts[some]
            end = piece.offsets[np.searchsorted(piece.offsets, starts, "right")]
            fits = starts + self.length <= end
            # Starts are sorted, so a run of more + 1 neighbours lies more places on.
            there = np.arange(len(starts)) + more
            run = there < len(starts)
            run[run] = starts[there[run]] == starts[run] + more
            # What lies past the piece's own part is not known here and may be repeated.
            run |= starts + more >= piece.own
            spans = starts[fits & run]
            yield piece, starts, spans, ft.hashes(ft.prefix_sums(piece.body, second=True), spans, spans + self.length)

    def span_keys(self, row: dict) -> np.ndarray:
        return _joined([keys for *_, keys in self.repeated(row)])

    def removed(self, row: dict) -> Iterator[tuple[int, np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
        """(first row, bytes, offsets, whether each byte goes, whether each is in a repeated passage)
        of stretches of whole rows."""
        body, ends = ch.contents(row)
        found = list(self.repeated(row))
        ties = _shared([keys for *_, keys in found], ch.totals_of(row, "spans"))
        gone = shared = np.empty(0, bool)
        for (piece, starts, spans, _), some in zip(found, ties, strict=True):
            spans = spans[some]
            marks = [_covered(len(piece.body), at, at + size) for at, size in ((spans, self.length), (starts, self.passage))]
            if not piece.size:
                yield piece.first, piece.body, piece.offsets, *marks
                continue
            if not piece.before:
                gone, shared = np.zeros(piece.size, bool), np.zeros(piece.size, bool)
            here = slice(piece.before, piece.before + len(piece.body))
            gone[here] |= marks[0]
            shared[here] |= marks[1]
            if piece.before + piece.own == piece.size:
                yield piece.first, body[ends[piece.first] : ends[piece.first + 1]], np.array([0, piece.size]), gone, shared


def _joined(keys: list[np.ndarray]) -> np.ndarray:
    return np.concatenate(keys) if keys else np.empty(0, np.uint64)


def _shared(keys: list[np.ndarray], totals: np.ndarray) -> list[np.ndarray]:
    """Of each piece's keys which occur more than once in the corpus."""
    return np.split(ft.spread(_joined(keys), totals > 1), np.cumsum([len(k) for k in keys])[:-1])


def remove_repeats(
    docs: DataFrame, length: int = LENGTH, passage: int | None = None, order: int = _ORDER, with_text: bool = False, id_col: str = "doc_id", text_col: str = "text"
) -> DataFrame:
    """One row for each input row: id, n_bytes, n_removed, n_spans, kept_sha256, n_shared (and kept, binary).

    n_shared: bytes inside strings of ``passage`` bytes that also start anywhere else; they
    are reported and stay. By default a passage is PASSAGE bytes, or a span if that is less.
    """
    spans = _Spans(length, min(PASSAGE, length) if passage is None else passage, order)
    stored = ch.chunked(docs, id_col, text_col)
    buckets = ch.buckets_for(stored)
    ranks = ch.tally(stored, spans.sample_keys, buckets, cap=2)
    passages = ch.tally(ch.answered(stored, ranks=ranks), spans.passage_keys, buckets, cap=2)
    known = ch.answered(stored, ranks=ranks, passages=passages)
    ties = ch.tally(known, spans.span_keys, buckets, cap=2)
    id_type = stored.schema["ids"].dataType.elementType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                ids = batch.column("ids")[i].values
                row = batch.slice(i, 1).to_pylist()[0]
                for first, body, offsets, gone, shared in spans.removed(row):
                    n = len(offsets) - 1
                    edge = gone.copy()
                    edge[1:] &= ~gone[:-1]
                    inner = offsets[1:-1][(offsets[1:-1] > 0) & (offsets[1:-1] < len(gone))]
                    edge[inner] |= gone[inner]
                    texts = list(zip(offsets[:-1], offsets[1:], strict=True))
                    counts = (pa.array([np.count_nonzero(x[a:b]) for a, b in texts], pa.int64()) for x in (gone, edge, shared))
                    n_removed, n_spans, n_shared = counts
                    kept = [body[a:b][~gone[a:b]].tobytes() for a, b in texts]
                    sums = [hashlib.sha256(k).hexdigest() for k in kept]
                    cells = [ids.slice(first, n), pa.array(np.diff(offsets)), n_removed, n_spans, pa.array(sums, pa.string()), n_shared]
                    yield pa.RecordBatch.from_arrays(cells + [pa.array(kept, pa.binary())] * with_text, names)
        ft.release()

    names = [id_col, "n_bytes", "n_removed", "n_spans", "kept_sha256", "n_shared", *["kept"] * with_text]
    schema = f"{id_col} {id_type}, n_bytes long, n_removed long, n_spans long, kept_sha256 string, n_shared long" + ", kept binary" * with_text
    return ch.answered(known, spans=ties).mapInArrow(run, schema)


def op4_repeated_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_repeats(table(spark, sf_dir, "documents"))


QUERIES = {"op4_repeated_spans": op4_repeated_spans}
ORACLES: dict[str, str] = {}
