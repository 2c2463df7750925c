"""Language identification by cross-parsing entropy.

A suffix automaton is built over a bounded sample of labelled text of each language. A text
is parsed against each automaton into longest matches, and the language that needs the
fewest phrases, times the logarithm of its training length and divided by the text's
length, wins. Whole texts are parsed: cut into stretches of ``STRETCH`` symbols that are
parsed side by side in numpy, each stretch adding at most one phrase.

Texts are lower-cased and every run of non-letters becomes one space; the symbols are the
bytes of the UTF-8 form, so every script has symbols of its own. An automaton is a table
with a column for each byte that its language was seen to use. TABLE_BYTES bounds all
tables of a worker together: with many languages each learns from less text.

Defined results: null texts and texts without a letter are ``und`` with score 0, and so is
everything if no row is labelled; ties go to the first language in alphabetical order;
repeated rows each get a result; an empty table gives an empty result; further columns are
ignored.
"""

from __future__ import annotations

import sys
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from . import flat_text as ft
from .common import table

#: Bounds of the training sample of a language: rows, characters of each (drawn from anywhere in
#: its text), and bytes in all.
SAMPLE_DOCS, SAMPLE_CHARS, TRAIN_SYMBOLS = 120, 3000, 48_000
TABLE_BYTES = 96 << 20
STRETCH = 1024
PAD = 255  # a byte that UTF-8 never has
_SYMBOLS_AT_ONCE = 1 << 21

_letters: np.ndarray | None = None
_built: dict[bytes, list[tuple[np.ndarray, np.ndarray]]] = {}


def letters() -> np.ndarray:
    """For every code point whether it is a letter."""
    global _letters
    if _letters is None:
        _letters = np.fromiter((chr(c).isalpha() for c in range(sys.maxunicode + 1)), bool, sys.maxunicode + 1)
    return _letters


def symbols(text: str) -> np.ndarray:
    """Bytes of the lower-cased text with one space for each run of non-letters."""
    points = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), "<u4")
    inner = letters()[points]
    kept = np.where(inner, points, 32).astype("<u4")[inner | np.append(True, inner[:-1])[: len(inner)]]
    return np.frombuffer(kept.tobytes().decode("utf-32-le").encode(), np.uint8)


def has_letter(s: np.ndarray) -> bool:
    return bool((s != 32).any())


def automaton(text: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(transitions of the suffix automaton as a table of state and column, column of each byte).

    A missing transition is the complement of the state that the symbol leads to from the
    root, so a negative entry says: a phrase ends before this symbol, go on from there. A
    byte that the text lacks ends the phrase and belongs to it: its column leads to the root.
    The last column is padding and stays where it is.
    """
    seen = np.unique(text)
    columns = np.full(256, len(seen), np.uint8)
    columns[seen] = np.arange(len(seen))
    columns[PAD] = len(seen) + 1
    nexts: list[dict[int, int]] = [{}]
    link, size = [-1], [0]
    last = 0
    for c in columns[text].tolist():
        new = len(nexts)
        nexts.append({})
        size.append(size[last] + 1)
        link.append(0)
        p = last
        while p != -1 and c not in nexts[p]:
            nexts[p][c] = new
            p = link[p]
        if p != -1:
            q = nexts[p][c]
            if size[q] == size[p] + 1:
                link[new] = q
            else:
                clone = len(nexts)
                nexts.append(dict(nexts[q]))
                size.append(size[p] + 1)
                link.append(link[q])
                while p != -1 and nexts[p].get(c) == q:
                    nexts[p][c] = clone
                    p = link[p]
                link[q] = link[new] = clone
        last = new
    root = np.zeros(len(seen) + 2, np.int32)
    for c, t in nexts[0].items():
        root[c] = t
    out = np.empty((len(nexts), len(seen) + 2), np.int32)
    out[:] = ~root
    for s, there in enumerate(nexts):
        if there:
            out[s, list(there)] = list(there.values())
    out[:, -1] = np.arange(len(nexts))
    return out, columns


def phrases(stretches: np.ndarray, steps: np.ndarray, columns: np.ndarray) -> np.ndarray:
    """Number of phrases of each row of symbols."""
    flat, wide = steps.ravel(), steps.shape[1]
    state = np.zeros(len(stretches), np.int32)
    count = np.zeros(len(stretches), np.int32)
    for place in np.ascontiguousarray(columns[stretches].T):
        state = flat.take(state * wide + place)
        ended = state >> 31
        state ^= ended
        count -= ended
    return count + (state != 0)


def rates(texts: list[np.ndarray], automata: list[tuple[np.ndarray, np.ndarray]], lengths: list[int]) -> np.ndarray:
    """Normalised phrases (text, language)."""
    rows = np.array([-(-len(t) // STRETCH) for t in texts], np.int64)
    flat = np.full(int(rows.sum()) * STRETCH, PAD, np.uint8)
    at = 0
    for t, n in zip(texts, rows, strict=True):
        flat[at : at + len(t)] = t
        at += n * STRETCH
    stretches = flat.reshape(-1, STRETCH)
    owner = np.repeat(np.arange(len(texts)), rows)
    out = np.empty((len(texts), len(automata)))
    size = np.maximum([len(t) for t in texts], 1)
    for k, (known, n) in enumerate(zip(automata, lengths, strict=True)):
        out[:, k] = np.bincount(owner, phrases(stretches, *known), len(texts)) * np.log2(n + 1) / size
    return out


def _predict(languages: list[str], trained: list[np.ndarray]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        mark = bytes([PAD]).join(t.tobytes() for t in trained)
        if mark not in _built:
            _built.clear()
            _built[mark] = [automaton(t) for t in trained]
        automata, lengths = _built[mark], [len(t) for t in trained]
        for batch in batches:
            n = batch.num_rows
            names, scores = ["und"] * n, np.zeros(n)
            held: list[tuple[int, np.ndarray]] = []

            def settle() -> None:
                found = rates([s for _, s in held], automata, lengths)
                for (i, _), r in zip(held, found, strict=True):
                    best, *rest = np.argsort(r, kind="stable")
                    names[i] = languages[best]
                    scores[i] = r[rest[0]] / (r[best] + r[rest[0]]) if rest else 1.0
                held.clear()

            weight = 0
            for i, cell in enumerate(batch.column(1)):
                s = symbols(cell.as_py() or "")
                if languages and has_letter(s):
                    held.append((i, s))
                    weight += max(len(s), STRETCH)
                    if weight > _SYMBOLS_AT_ONCE:
                        settle()
                        weight = 0
            if held:
                settle()
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(names, pa.string()), pa.array(scores)], ["id", "held_out", "lang_pred", "score"])
        ft.release()

    return run


def train(texts: dict[str, list[str]]) -> dict[str, np.ndarray]:
    """The symbols that each language learns from: as much of every text as of any other."""
    out = {}
    for lang in sorted(texts):
        own = [s for t in texts[lang] if has_letter(s := symbols(t))]
        if own:
            columns = len(np.unique(np.concatenate(own))) + 2
            # An automaton has up to twice as many states as its text has symbols.
            room = min(TRAIN_SYMBOLS, TABLE_BYTES // len(texts) // (8 * columns))
            share = max(1, -(-room // len(own)))
            out[lang] = np.concatenate([np.append(s[:share], np.uint8(32)) for s in own])[: max(room, 1)]
    return {lang: t for lang, t in out.items() if has_letter(t)}


def identify(docs: DataFrame, learn: Column, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """id, held_out (not ``learn``), lang_pred, score, for every row.

    Only rows for which ``learn`` holds and whose language is known teach: of each language at
    most SAMPLE_DOCS rows and of each a stretch of SAMPLE_CHARS characters, both drawn by
    hashes, within TRAIN_SYMBOLS and TABLE_BYTES.
    """
    teach = docs.filter(learn & F.col(lang_col).isNotNull() & F.col(text_col).isNotNull()).select(
        F.col(lang_col).alias("lang"), F.xxhash64(F.lit("teach"), id_col).alias("draw"), F.col(text_col).alias("text")
    )
    sizes = teach.groupBy("lang").count()
    begin = F.pmod(F.xxhash64(F.lit("begin"), "draw"), F.greatest(F.length("text") - SAMPLE_CHARS, F.lit(0)) + 1)
    few = teach.join(F.broadcast(sizes), "lang").filter(F.pmod("draw", "count") < 2 * SAMPLE_DOCS)
    few = few.select("lang", "draw", F.substring("text", begin.cast("int") + 1, F.lit(SAMPLE_CHARS)).alias("text"))
    drawn = Window.partitionBy("lang").orderBy("draw", "text")
    texts: dict[str, list[str]] = {}
    for lang, text in few.withColumn("nth", F.row_number().over(drawn)).filter(F.col("nth") <= SAMPLE_DOCS).orderBy("lang", "nth").select("lang", "text").collect():
        texts.setdefault(lang, []).append(text)
    trained = train(texts)
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"), (~F.coalesce(learn, F.lit(False))).alias("held_out"))
    kind = rows.schema["id"].dataType.simpleString()
    found = rows.mapInArrow(_predict(list(trained), list(trained.values())), f"id {kind}, held_out boolean, lang_pred string, score double")
    return found.withColumnRenamed("id", id_col)


def op7_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    learn = F.crc32(F.col("doc_id").cast("string")) % 4 != 2
    return identify(table(spark, sf_dir, "documents"), learn)


QUERIES = {"op7_language_id": op7_language_id}
ORACLES: dict[str, str] = {}
