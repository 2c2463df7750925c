"""Stupid-backoff language-model scores.

Every n-gram of every text is counted over the whole corpus: count tables are partitioned
by the hash of the n-gram, joined back to the n-grams of each chunk of texts, and summed
for each document (see ``chunks`` for the packed form of this exchange). One order is
counted at a time, so the disk holds one order's exchange at most.

With counts c over all documents, S(w3 | w1 w2) = c(w1 w2 w3) / c(w1 w2) if the trigram
occurs ``min_count`` times at least, and BACKOFF times S(w3 | w2) otherwise; likewise for
shorter contexts; S(w) = c(w) / N. A document's score is the mean of log10 S over its
words, each in the longest context that the document offers (no padding).

Words are runs of bytes other than ASCII white space, A-Z lower-cased. Defined results:
null and blank texts have no words and a null score; repeated rows count each time; an
empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import chunks as ch
from . import flat_text as ft
from .common import LOWER, UPPER, table

ORDER, MIN_COUNT, BACKOFF = 3, 2, 0.4
#: Bytes of a text that are worked on at once.
LONG = 1 << 19
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_LEFT = np.uint64(0xD6E8FEB86659FD93)


def ngrams(body: np.ndarray, offsets: np.ndarray, order: int) -> tuple[list[np.ndarray], np.ndarray]:
    """Hashes of the n-grams that end at each word, for n = 1..order, and each word's place in
    its text. Where the place is below n - 1 the hash of that n means nothing."""
    starts, ends = ft.word_bounds(body, offsets)
    words = ft.hashes(ft.prefix_sums(_LOWER[body]), starts, ends)
    text = np.searchsorted(offsets, starts, "right") - 1
    first = np.searchsorted(text, np.arange(len(offsets) - 1))
    place = np.arange(len(words)) - first[text] if len(words) else np.empty(0, np.int64)
    grams = [words]
    for _ in range(1, order):
        longer = np.zeros(len(words), np.uint64)
        longer[1:] = ft.mix(grams[-1][:-1] * _LEFT + words[1:])
        grams.append(longer)
    return grams, place


def parts(row: dict, order: int) -> Iterator[tuple[int, np.ndarray, np.ndarray, int, bool]]:
    """(first row, bytes, offsets, words before, whether the row ends) of stretches of a chunk.

    A text of over LONG bytes comes in parts that are cut at white space; each begins with the
    last ``order`` - 1 words before it, which are not its own.
    """
    body, ends = ch.contents(row)
    for piece in ch.pieces(body, ends):
        if len(piece.offsets) > 2 or len(piece.body) <= LONG:
            yield piece.first, piece.body, piece.offsets, 0, True
            continue
        gaps = np.flatnonzero(ft.SPACE[piece.body])
        begin = before = 0
        while begin < len(piece.body):
            at = int(np.searchsorted(gaps, begin + LONG))
            end = int(gaps[at]) if at < len(gaps) else len(piece.body)
            part = piece.body[begin - before : end]
            starts, _ = ft.word_bounds(part, np.array([0, len(part)]))
            yield piece.first, part, np.array([0, len(part)]), int(np.searchsorted(starts, before)), end == len(piece.body)
            own = starts[-(order - 1) :] if order > 1 else starts[:0]
            before = len(part) - int(own[0]) if len(own) else 0
            begin = end


def _keys(order: int):
    """The n-grams of one order of a chunk."""

    def keys(row: dict) -> np.ndarray:
        found = [np.empty(0, np.uint64)]
        for _, body, offsets, known, _ in parts(row, order):
            grams, place = ngrams(body, offsets, order)
            found.append(grams[-1][known:][place[known:] >= order - 1])
        return np.concatenate(found)

    return keys


def _words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        n = sum(len(ft.word_bounds(b, o)[0]) for row in batch.to_pylist() for _, b, o, *_ in parts(row, 1))
        yield pa.RecordBatch.from_pydict({"n": [n]})


def score_texts(docs: DataFrame, order: int = ORDER, min_count: int = MIN_COUNT, backoff: float = BACKOFF, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row for each input row: id, n_words, score (mean log10, null without words)."""
    stored = ch.chunked(docs, id_col, text_col)
    buckets = ch.buckets_for(stored)
    total = stored.select("body", "ends").mapInArrow(_words, "n long").agg(F.sum("n")).first()[0] or 0
    answers = {}
    for n in range(1, order + 1):
        answers[f"n{n}"] = ch.tally(stored, _keys(n), buckets)
        id_type = stored.schema["ids"].dataType.elementType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                ids = batch.column("ids")[i].values
                row = batch.slice(i, 1).to_pylist()[0]
                known = [ft.spread(_keys(n)(row), ch.totals_of(row, f"n{n}")) for n in range(1, order + 1)]
                at = [0] * order
                held, last = (0, 0.0), [1] * order
                for first, body, offsets, before, ends_row in parts(row, order):
                    _, place = ngrams(body, offsets, 1)
                    place = place[before:]
                    there = [place >= n for n in range(order)]
                    own = []
                    for n, mask in enumerate(there):
                        own.append(np.zeros(len(place), np.int64))
                        own[n][mask] = known[n][at[n] : at[n] + np.count_nonzero(mask)]
                        at[n] += np.count_nonzero(mask)
                    seen = own[:1]
                    log_s = np.log10(seen[0] / max(total, 1))
                    for n in range(2, order + 1):
                        count = own[n - 1]
                        context = np.append(last[n - 2], seen[-1][:-1])
                        direct = np.log10(np.maximum(count, 1) / np.maximum(context, 1))
                        log_s = np.where(there[n - 1], np.where(count >= min_count, direct, np.log10(backoff) + log_s), log_s)
                        seen.append(count)
                    rows = len(offsets) - 1
                    owners = np.searchsorted(offsets, ft.word_bounds(body, offsets)[0][before:], "right") - 1
                    n_words = np.bincount(owners, minlength=rows) + held[0]
                    sums = np.bincount(owners, log_s, rows) + held[1]
                    if not ends_row:
                        held, last = (int(n_words[0]), float(sums[0])), [int(x[-1]) if len(x) else y for x, y in zip(seen, last, strict=True)]
                        continue
                    held, last = (0, 0.0), [1] * order
                    mean = sums / np.maximum(n_words, 1)
                    yield pa.RecordBatch.from_arrays(
                        [ids.slice(first, rows), pa.array(n_words.astype(np.int64)), pa.array(mean, mask=n_words == 0)], [id_col, "n_words", "score"]
                    )

    return ch.answered(stored, **answers).mapInArrow(run, f"{id_col} {id_type}, n_words long, score double")


def op1_lm_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    scored = score_texts(table(spark, sf_dir, "documents"))
    return scored.select("doc_id", "n_words", F.round("score", 6).alias("score"))


ORACLE = rf"""
WITH t AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '[^\x20\x09-\x0D]+') AS words FROM documents
), w AS (
  SELECT doc_id, unnest(words) AS a, generate_subscripts(words, 1) AS pos FROM t
), g AS (
  SELECT doc_id, pos, a, lag(a) OVER d AS b, lag(a, 2) OVER d AS c FROM w WINDOW d AS (PARTITION BY doc_id ORDER BY pos)
), n1 AS (SELECT a, count(*) AS n FROM g GROUP BY ALL),
n2 AS (SELECT a, b, count(*) AS n FROM g WHERE b IS NOT NULL GROUP BY ALL),
n3 AS (SELECT a, b, c, count(*) AS n FROM g WHERE c IS NOT NULL GROUP BY ALL),
s AS (
  SELECT g.doc_id, g.b, g.c, log10(n1.n / (SELECT count(*) FROM g)) AS s1,
         n2.n AS n2, log10(n2.n / h1.n) AS s2, n3.n AS n3, log10(n3.n / h2.n) AS s3
  FROM g JOIN n1 ON n1.a = g.a LEFT JOIN n2 ON n2.a = g.a AND n2.b = g.b LEFT JOIN n1 h1 ON h1.a = g.b
  LEFT JOIN n3 ON n3.a = g.a AND n3.b = g.b AND n3.c = g.c LEFT JOIN n2 h2 ON h2.a = g.b AND h2.b = g.c
), u AS (
  SELECT *, CASE WHEN b IS NULL THEN s1 WHEN n2 >= {MIN_COUNT} THEN s2 ELSE log10({BACKOFF}) + s1 END AS two FROM s
), v AS (
  SELECT doc_id, CASE WHEN c IS NULL THEN two WHEN n3 >= {MIN_COUNT} THEN s3 ELSE log10({BACKOFF}) + two END AS s FROM u
)
SELECT t.doc_id, len(t.words)::BIGINT AS n_words, round(x.score, 6) AS score
FROM t LEFT JOIN (SELECT doc_id, avg(s) AS score FROM v GROUP BY 1) x ON x.doc_id = t.doc_id
"""

QUERIES = {"op1_lm_score": op1_lm_score}
ORACLES = {"op1_lm_score": ORACLE}
