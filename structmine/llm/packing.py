"""Packing documents into fixed-length token sequences along a space-filling curve.

Each whole text is tokenised once; its ids stay as a compressed column beside a document
vector: every token id is hashed to a pseudo-random direction in a few dimensions, and the
directions are averaged (a random projection of the bag of tokens). The vector's cell on a
grid gives a Hilbert key, a range sort by that key puts similar documents side by side, and
a distributed running total lays all ids end to end along the curve. Sequences are cut from
that line every ``length`` ids, so only the last one has padding. Where an order of the
documents is given, the curve runs through STRETCH of them at a time: sequences follow that
order from stretch to stretch and hold similar documents within one.

Defined results: null and empty texts have only the end id; repeated rows are all packed
(rows with the same identifier one after the other, start counting each row's own ids); a
null identifier packs like any other; an empty table gives an empty result; further columns
are ignored. The cache asks for a tokenizer that drops white space, ignores case and
parts words from punctuation, like the default one.
"""

from __future__ import annotations

import json
import os
import re
import zlib
from array import array
from collections.abc import Iterable, Iterator
from itertools import groupby
from operator import itemgetter

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import flat_text as ft
from .common import frozen, running_total, table

LENGTH = 4096
END_ID = 2
DIMS, BITS = 4, 8
#: Documents that the curve puts in order at once, where they come in an order of their own.
STRETCH = 8192
#: Chunks in a generation of those kept, and the longest of them.
_CACHE_ENTRIES, _LONGEST = 500_000, 64
#: Bytes of text worked on at once, those in which a long text's next white space is looked for, and chunks encoded at once.
_STRETCH_BYTES, _LOOK, _AT_ONCE = 2 << 20, 1 << 16, 16_384
#: Latin letters beyond ASCII with one lower-case letter of their own, and words of Latin letters.
_LETTERS = "À-ÖØ-öø-įı-ž"
_STEM = re.compile(f"[A-Za-z{_LETTERS}]+")
#: Kinds of bytes: white space, ASCII signs, others. Which bytes, and which pairs of bytes, end a word.
_KIND = np.array([0 if ft.SPACE[b] else 1 if 0x20 < b < 0x7F and not chr(b).isalnum() else 2 for b in range(256)], np.uint8)
_ENDS = np.array([b < 0x80 and chr(b).isalnum() for b in range(256)])
_PAIRS = np.zeros((256, 256), bool)
_PAIRS[tuple(zip(*(c.encode() for c in map(chr, range(0x80, 0x180)) if _STEM.fullmatch(c)), strict=True))] = True
#: What stands for each byte in a vocabulary of bytes: printable Latin-1 characters themselves, 0x100 and up for the rest.
_SIGNS = np.arange(256, dtype="<u4")
_SIGNS[[*range(0x7F, 0xA1), 0xAD]] = np.arange(0x121, 0x144)

_tokenizers: dict = {}


def default_tokenizer() -> str:
    from structmine import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


class Words:
    """Ids of chunks of text between white space, as little-endian unsigned 32-bit words.

    Chunks met lately are kept: when a generation is full the one before it goes. Chunks of
    over ``_LONGEST`` bytes are encoded anew each time.
    """

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # executors run one task on each core
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.size = self.tokenizer.get_vocab_size()
        self.added = {t.content.lower().encode() for t in self.tokenizer.get_added_tokens_decoder().values()}
        self.plain = self._for_plain_words(path)
        alone = self.tokenizer.encode("|", add_special_tokens=False).ids
        self.bar = alone[0] if len(alone) == 1 else None
        self.known: dict[bytes, bytes] = {}
        self.older: dict[bytes, bytes] = {}

    def _for_plain_words(self, path: str):
        """A tokenizer of the same model for words of Latin letters alone: such words are lower-cased and
        spelt in the model's signs for bytes, and are not parted further. The whole tokenizer, if
        the two differ on a sample of its vocabulary or on any of the letters."""
        from tokenizers import Tokenizer

        with open(path, encoding="utf-8") as file:
            spec = json.load(file)
        spec |= {"normalizer": None, "pre_tokenizer": {"type": "WhitespaceSplit"}, "post_processor": None, "added_tokens": []}
        plain = Tokenizer.from_str(json.dumps(spec))
        stems = sorted(w for w in self.tokenizer.get_vocab() if w.isascii() and w.isalpha() and w.islower())
        letters = [c for c in map(chr, range(0x180)) if _STEM.fullmatch(c)]
        pairs = [*zip(stems[::16], stems[7::16], strict=False), *zip(letters, letters[1:], strict=False)]
        probe = " | ".join([*stems[::16], *letters, *(a + b for a, b in pairs), "|"])
        same = [t.encode(x, add_special_tokens=False).ids for t, x in ((plain, _spelt(probe)), (self.tokenizer, probe))]
        return plain if same[0] == same[1] else self.tokenizer

    def _stems(self, chunks: list[bytes]) -> list[bytes]:
        """Ids of chunks of letters only, encoded in one go with bars between them: a bar is a token
        of its own and stands for nothing else there."""
        joined = b" | ".join([*chunks, b""]).decode()
        encoded = self.plain.encode_batch_fast([joined if self.plain is self.tokenizer else _spelt(joined)], add_special_tokens=False)
        ids = np.array(encoded[0].ids, "<u4")
        ends = np.flatnonzero(ids == self.bar)
        if len(ends) != len(chunks):
            return self._whole(chunks)
        raw, ends = ids.tobytes(), (4 * ends).tolist()
        return [raw[a + 4 : b] for a, b in zip([-4, *ends], ends, strict=False)]

    def _whole(self, chunks: list[bytes]) -> list[bytes]:
        encoded = self.tokenizer.encode_batch_fast([c.decode("utf-8", "replace") for c in chunks], add_special_tokens=False)
        return [array("I", e.ids).tobytes() for e in encoded]

    def _fresh(self, chunks: list[bytes]) -> dict[bytes, bytes]:
        """Ids of chunks that are not kept."""
        plain = [c for c in chunks if c.isalpha()]
        rest = [c for c in chunks if not c.isalpha()]
        letters = [c for c in rest if _STEM.fullmatch(c.decode("utf-8", "replace"))]
        others = list(set(rest).difference(letters))
        made: dict[bytes, bytes] = {}
        for group, encode in ((plain, self._stems), (letters, self._stems), (others, self._whole)):
            for i in range(0, len(group), _AT_ONCE):
                some = group[i : i + _AT_ONCE]
                made.update(zip(some, (encode if self.bar is not None else self._whole)(some), strict=True))
        return made

    def each(self, chunks: list[bytes]) -> list[bytes]:
        """The ids of each of some chunks, which should be distinct."""
        if len(self.known) > _CACHE_ENTRIES:
            self.older, self.known = self.known, {}
        values = list(map(self.known.get, chunks))
        if None in values:
            missing = [c for c, v in zip(chunks, values, strict=True) if v is None]
            found = {c: v for c in missing if (v := self.older.get(c)) is not None} if self.older else {}
            found |= self._fresh([c for c in missing if c not in found] if found else missing)
            values = [found[c] if v is None else v for c, v in zip(chunks, values, strict=True)]
            self.known |= found if max(map(len, missing)) <= _LONGEST else {c: v for c, v in found.items() if len(c) <= _LONGEST}
        return values

    def ids(self, chunks: list[bytes]) -> bytes:
        return b"".join(self.each(chunks))

    def _read(self, body: np.ndarray) -> tuple[np.ndarray, bool]:
        """(bytes, parted): bytes with A-Z in lower case, unless that may alter ids: some letters
        compose with a combining mark in one case only, and an added token is looked for as it is
        written. Where there may be one, signs are not parted from words either."""
        text = body.tobytes()
        low = text.lower()
        parted = not any(t in low for t in self.added)
        marks = b"\xcc" in text or b"\xcd" in text  # U+0300 to U+036F begin so
        return np.frombuffer(low if parted and not marks else text, np.uint8), parted

    def parts(self, body: np.ndarray, offsets: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
        """(row, ids) of the texts of a column, in order; a row with a long text comes several times.

        Many texts are parted into chunks at once, and only the distinct ones are looked up.
        """
        for rows, cuts in _stretches(body, offsets):
            text, parted = self._read(body[cuts[0] : cuts[-1]])
            text, ends, bounds = _chunks(text, cuts - cuts[0], parted)
            chunks = pa.Array.from_buffers(pa.binary(), len(ends) - 1, [None, *map(pa.py_buffer, (ends.astype(np.int32), text))]).dictionary_encode()
            flat, where = ft.flat(chunks.dictionary)
            raw, where = flat.tobytes(), where.tolist()
            values = self.each([raw[a:b] for a, b in zip(where, where[1:], strict=False)])
            sizes = np.append(0, np.cumsum(np.fromiter(map(len, values), np.int64, len(values))))
            table = pa.Array.from_buffers(pa.large_binary(), len(values), [None, *map(pa.py_buffer, (sizes, b"".join(values)))])
            ids, where = ft.flat(table.take(chunks.indices))
            ids, bounds = np.frombuffer(ids, "<u4"), (where[bounds] // 4).tolist()
            yield from ((row, ids[a:b]) for row, a, b in zip(rows.tolist(), bounds, bounds[1:], strict=False))


def _stretches(body: np.ndarray, offsets: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(rows, cuts) of stretches of about ``_STRETCH_BYTES``: piece i is of the text of row i and goes
    from cut i to cut i + 1. Longer texts are cut at white space (a run without any stays whole)."""
    inner, owners = [], []
    for row in np.flatnonzero(np.diff(offsets) > _STRETCH_BYTES).tolist():
        at, end = int(offsets[row]) + _STRETCH_BYTES, int(offsets[row + 1])
        while at < end:
            gaps = np.flatnonzero(ft.SPACE[body[at : min(at + _LOOK, end)]])
            if len(gaps):
                inner.append(at + int(gaps[0]))
                owners.append(row)
            at = inner[-1] + _STRETCH_BYTES if len(gaps) else at + _LOOK
    cuts = np.sort(np.concatenate([offsets, np.array(inner, np.int64)]), kind="stable")
    rows = np.sort(np.concatenate([np.arange(len(offsets) - 1), np.array(owners, np.int64)]))
    first = 0
    while first < len(rows):
        stop = max(first + 1, int(np.searchsorted(cuts, cuts[first] + _STRETCH_BYTES, "right")) - 1)
        yield rows[first:stop], cuts[first : stop + 1]
        first = stop


def _chunks(body: np.ndarray, cuts: np.ndarray, parted: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(bytes, ends, bounds): the chunks between white space of pieces of text, one after another,
    and the number of chunks before each cut.

    parted: ASCII signs at the end of a chunk are a chunk of their own after an ASCII letter or
    digit or a Latin letter, where the tokenizer parts them too.
    """
    kinds = _KIND[body]
    change = np.ones(len(body), bool)
    np.not_equal(kinds[1:], kinds[:-1], out=change[1:])
    fresh = cuts[cuts < len(body)]
    change[fresh] = True
    starts = np.flatnonzero(change)
    kind = kinds[starts]
    begins = np.zeros(len(starts) + 1, bool)
    begins[np.searchsorted(starts, fresh)] = True
    begins[-1] = True
    before, after = begins[:-1].copy(), begins[1:].copy()
    before[1:] |= kind[:-1] == 0
    after[:-1] |= kind[1:] == 0
    tails = np.flatnonzero((kind == 1) & after & ~before & parted)
    at, since = starts[tails], starts[tails - 1]
    ended = _ENDS[body[at - 1]] | (_PAIRS[body[at - 2], body[at - 1]] & (since <= at - 2))
    before[tails[ended]] = True
    before &= kind != 0
    sizes = np.diff(starts, append=len(body)) * (kind != 0)
    total = np.append(0, np.cumsum(sizes))
    return body[kinds != 0], np.append(total[:-1][before], total[-1]), np.searchsorted(starts[before], cuts)


def _spelt(text: str) -> str:
    """A text of Latin letters in lower case, its UTF-8 bytes as their signs in a vocabulary of bytes."""
    low = text.lower()
    return low if low.isascii() else _SIGNS[np.frombuffer(low.encode(), np.uint8)].tobytes().decode("utf-32-le")


def words_of(path: str) -> Words:
    """The worker's tokenizer for a vocabulary file."""
    if path not in _tokenizers:
        _tokenizers.clear()
        _tokenizers[path] = Words(path)
    return _tokenizers[path]


def token_bytes(text: bytes, path: str) -> Iterator[bytes]:
    """Ids of a text, a stretch of it at a time (a run without white space is one chunk)."""
    offsets = np.array([0, len(text)], np.int64)
    return (ids.tobytes() for _, ids in words_of(path).parts(np.frombuffer(text, np.uint8), offsets))


def directions(size: int, dims: int) -> np.ndarray:
    """A fixed pseudo-random unit-variance direction for each id below ``size``."""
    return np.random.default_rng(4096).standard_normal((size, dims)).astype(np.float32)


def hilbert_key(cells: np.ndarray, bits: int) -> np.ndarray:
    """Place on the Hilbert curve of each row of grid coordinates (n, dims), each below 2^bits.

    The coordinates are turned, from the highest bit down, into the curve's own frame
    (exchange or invert the low bits of axis 0), then Gray-decoded and interleaved.
    """
    x = cells.astype(np.int64).T.copy()
    dims = len(x)
    q = 1 << (bits - 1)
    while q > 1:
        low = q - 1
        for i in range(dims):
            on = (x[i] & q) != 0
            swap = np.where(on, 0, (x[0] ^ x[i]) & low)
            x[0] ^= np.where(on, low, swap)
            x[i] ^= swap
        q >>= 1
    for i in range(1, dims):
        x[i] ^= x[i - 1]
    turn = np.zeros_like(x[0])
    q = 1 << (bits - 1)
    while q > 1:
        turn ^= np.where((x[-1] & q) != 0, q - 1, 0)
        q >>= 1
    x ^= turn
    key = np.zeros_like(x[0])
    for b in range(bits - 1, -1, -1):
        for i in range(dims):
            key = key << 1 | (x[i] >> b & 1)
    return key


def mean_direction(parts: Iterable[np.ndarray], table: np.ndarray) -> np.ndarray:
    """Averaged directions of a text's ids, which come in parts."""
    total, n = np.zeros(table.shape[1], np.float64), 0
    for ids in parts:
        total += table.take(ids, axis=0).sum(axis=0, dtype=np.float32)
        n += len(ids)
    return total / max(n, 1)


def curve_keys(means: np.ndarray) -> np.ndarray:
    """Hilbert keys of documents' averaged directions."""
    # The common ids' pull is well below one; tanh spreads it over the grid.
    cells = np.clip((np.tanh(means * 4) + 1) / 2 * (1 << BITS), 0, (1 << BITS) - 1).astype(np.int64)
    return hilbert_key(cells, BITS)


def _encode(path: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import zstandard

        press = zstandard.ZstdCompressor(level=1)
        part, done = TaskContext.get().partitionId(), 0
        vectors = directions(words_of(path).size, DIMS)
        kind = "<u2" if len(vectors) <= 1 << 16 else "<u4"
        for batch in batches:
            means, sizes, blobs = [np.empty((0, DIMS))], [], []
            for _, group in groupby(words_of(path).parts(*ft.flat(batch.column(1))), itemgetter(0)):
                parts = [ids.astype(kind) for _, ids in group]
                means.append(mean_direction(parts, vectors)[None])
                sizes.append(sum(map(len, parts)) + 1)
                blobs.append(press.compress(b"".join(parts)))
            keys = curve_keys(np.concatenate(means))
            numbers = (part << 40) + done + np.arange(len(sizes))
            done += len(sizes)
            cells = [pa.array(x, pa.int64()) for x in (keys, sizes)]
            given, names = batch.columns[2:], batch.schema.names[2:]
            yield pa.RecordBatch.from_arrays([pa.array(numbers), batch.column(0), *cells, pa.array(blobs, pa.binary()), *given], ["row", "id", "key", "size", "ids", *names])
        ft.release()

    return run


def _checksums(wide: bool, end_id: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import zstandard

        press = zstandard.ZstdDecompressor()
        for batch in batches:
            sums = []
            for blob, cuts in zip(batch.column(2), batch.column(3), strict=True):
                ids = np.frombuffer(press.decompress(blob.as_py()), "<u4" if wide else "<u2").astype("<u4")
                ids = np.append(ids, np.uint32(end_id)).astype("<u4")
                sums.append([zlib.crc32(memoryview(ids[c["start"] : c["start"] + c["length"]])) for c in cuts.as_py()])
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), batch.column(3), pa.array(sums, pa.list_(pa.int64()))], ["id", "size", "cuts", "sums"])

    return run


def pack(
    docs: DataFrame, length: int = LENGTH, tokenizer: str | None = None, end_id: int = END_ID, id_col: str = "doc_id", text_col: str = "text", order: list[Column] | None = None
) -> DataFrame:
    """One row for each piece: id, start, length, ids_crc32, doc_tokens, sequence_id, offset.

    order: what sorts the documents, where sequences should follow an order of theirs.
    """
    path = tokenizer or default_tokenizer()
    names = [f"order{k}" for k in range(len(order or []))]
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"), *(c.alias(x) for c, x in zip(order or [], names, strict=True)))
    id_type = rows.schema["id"].dataType.simpleString()
    given = "".join(f", {x} {rows.schema[x].dataType.simpleString()}" for x in names)
    encoded = frozen(rows.mapInArrow(_encode(path), f"row long, id {id_type}, key long, size long, ids binary{given}").withColumn("mark", F.xxhash64("ids")))
    slim = encoded.select("row", "id", "key", "size", "mark", *names)
    if order:
        ranked = running_total(slim.withColumn("one", F.lit(1).cast("long")), [], [*names, "row"], "one", "nth")
        slim = ranked.select("row", "id", "key", "size", "mark", F.floor(F.col("nth") / STRETCH).cast("long").alias("stretch"))
    placed = running_total(slim, [], ["stretch"] * bool(order) + ["key", "id", "mark"], "size", "at")
    cuts = F.expr(
        f"transform(sequence(at div {length}, (at + size - 1) div {length}), s -> named_struct("
        f"'start', greatest(s * {length} - at, 0L),"
        f"'length', least((s + 1) * {length}, at + size) - greatest(s * {length}, at),"
        f"'sequence_id', s, 'offset', greatest(at - s * {length}, 0L)))"
    )
    joined = encoded.select("row", "id", "size", "ids").join(placed.select("row", "at"), "row")
    wide = words_of(path).size > 1 << 16
    pieces = joined.select("id", "size", "ids", cuts.alias("cuts")).mapInArrow(
        _checksums(wide, end_id),
        f"id {id_type}, size long, cuts array<struct<start:bigint,length:bigint,sequence_id:bigint,offset:bigint>>, sums array<bigint>",
    )
    return pieces.select("id", "size", F.explode(F.arrays_zip("cuts", "sums")).alias("p")).select(
        F.col("id").alias(id_col),
        F.col("p.cuts.start").alias("start"),
        F.col("p.cuts.length").alias("length"),
        F.col("p.sums").alias("ids_crc32"),
        F.col("size").alias("doc_tokens"),
        F.col("p.cuts.sequence_id").alias("sequence_id"),
        F.col("p.cuts.offset").alias("offset"),
    )


def op9_curve_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents"))


QUERIES = {"op9_curve_packing": op9_curve_packing}
ORACLES: dict[str, str] = {}
