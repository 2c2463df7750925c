"""Near-duplicates by SimHash, with tiled exact comparison.

Every whole text gives a 64-bit fingerprint of its word shingles. Distinct fingerprints are
range-sorted by the population counts of their four 16-bit parts and cut into tiles of a
fixed size by their place in that order. Two
tiles are compared, all against all, by exclusive-or and bit counts in numpy, unless their
ranges of counts show that no pair can lie within the radius (the parts' counts differ by
more than the radius in sum). A comparison returns a spanning forest of the links that it
finds, never all pairs of a group, and star contraction joins the forests. Copies of a
fingerprint stay one node; documents find their component by its fingerprint at the end.

``near_dedup`` decides by exact similarity. Its nodes are distinct sets of shingle hashes,
fingerprinted as sets; one-byte min-hashes travel beside the fingerprints, and a loose link
is a distance within a wide radius with at least half of the min-hashes equal. Every pair
that is similar enough lies within one component of loose links. The texts of such
components alone are read again, and their sets are tiled by component and number of bytes
and compared in full: only exact Jaccard similarity makes a link, and only such links join
documents. A comparison skips pairs that its own links have joined already.

Defined results: null, empty and blank texts have fingerprint zero and link like any other;
fewer words than a shingle form one shingle; repeated rows each get a result; a null
identifier takes part but is never a component's name unless it has no other; an empty
table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from fractions import Fraction

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import flat_text as ft
from .common import frozen, join_groups, running_total, table, width
from .components import components

#: Fingerprints in a tile; what the comparisons exchange falls as tiles grow.
TILE = 32768
#: Bytes of shingle hashes in a tile of the exact comparison.
SET_BYTES = 1 << 23
HASH_SEED = 42
_WORDS_AT_ONCE = 1 << 18


def shingle_hashes(text: bytes, size: int) -> Iterator[np.ndarray]:
    """XXH64 of every run of ``size`` words, repeats included, a stretch of the text at a time."""
    from xxhash import xxh64_intdigest as digest

    words: list[bytes] = []
    short = True
    for more in ft.word_lists(text):
        words += more
        if len(words) >= size:
            short = False
            shifted = zip(*(words[i:] for i in range(size)), strict=False)
            yield np.fromiter((digest(b" ".join(s), HASH_SEED) for s in shifted), np.uint64, len(words) - size + 1)
            words = words[len(words) - size + 1 :]
    if words and short:
        yield np.array([digest(b" ".join(words), HASH_SEED)], np.uint64)


def fingerprint(hashes: Iterable[np.ndarray]) -> int:
    """Bit b is set if it is set in over half of the hashes, which come in parts."""
    counts, n = np.zeros(64, np.int64), 0
    for part in hashes:
        bits = np.unpackbits(np.ascontiguousarray(part, dtype="<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        counts += bits.sum(axis=0, dtype=np.int64)
        n += len(part)
    return int(np.packbits(2 * counts > n, bitorder="little").view("<u8")[0])


def shingle_set(text: bytes, size: int) -> np.ndarray:
    """The distinct shingle hashes, sorted."""
    return ft.distinct(np.concatenate([np.empty(0, np.uint64), *shingle_hashes(text, size)]))


def _cut(hashes: np.ndarray) -> Iterator[np.ndarray]:
    return (hashes[i : i + _WORDS_AT_ONCE] for i in range(0, len(hashes), _WORDS_AT_ONCE))


def min_hashes(hashes: np.ndarray, n: int) -> bytes:
    """One byte of each of ``n`` min-hashes."""
    if not len(hashes):
        return bytes(n)
    rng = np.random.default_rng(HASH_SEED)
    odd = rng.integers(0, 1 << 63, n, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
    mixed = hashes ^ (hashes >> np.uint64(32))
    least = np.full(n, np.iinfo(np.uint64).max, np.uint64)
    for i in range(0, len(mixed), 4096):
        np.minimum(least, (mixed[i : i + 4096, None] * odd).min(axis=0), out=least)
    return (least * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(40)).astype(np.uint8).tobytes()


def _fingerprints(shingle: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            prints = [fingerprint(shingle_hashes(text, shingle)) for text in _texts(batch.column(1))]
            signed = np.array(prints, np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(signed)], ["id", "fp"])
        ft.release()

    return run


def _texts(column: pa.Array) -> Iterator[bytes]:
    for cell in column.cast(pa.binary()):
        yield cell.as_py() or b""


def _set_marks(shingle: int, sketch: int):
    """Of each row's set of shingle hashes: its own hash (the node), fingerprint, min-hashes and size."""
    from xxhash import xxh64_intdigest as digest

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sets = (shingle_set(text, shingle) for text in _texts(batch.column(3)))
            rows = [(digest(x.tobytes(), HASH_SEED), fingerprint(_cut(x)), min_hashes(x, sketch), len(x)) for x in sets]
            node, fp = (pa.array(np.array([r[k] for r in rows], np.uint64).view(np.int64)) for k in (0, 1))
            sketches, sizes = pa.array([r[2] for r in rows], pa.binary()), pa.array([r[3] for r in rows], pa.int64())
            yield pa.RecordBatch.from_arrays([*batch.columns[:3], node, fp, sketches, sizes], ["id", "k1", "k2", "node", "fp", "sketch", "n"])
        ft.release()

    return run


def _sets(shingle: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sets = [shingle_set(text, shingle).tobytes() for text in _texts(batch.column(5))]
            yield pa.RecordBatch.from_arrays([*batch.columns[:5], pa.array(sets, pa.binary())], ["tile", "place", "node", "root", "sketch", "hashes"])
        ft.release()

    return run


def _tile(sketch: int):
    def run(group: pa.Table) -> pa.Table:
        group = group.sort_by([("place", "ascending")])
        nodes = np.array(group.column("node"), "<i8")
        prints = np.array(group.column("fp"), "<i8")
        parts = np.bitwise_count(prints.view("<u2").reshape(-1, 4))
        row = {
            "tile": group.column("tile")[0].as_py(),
            "low": parts.min(axis=0).tolist(),
            "high": parts.max(axis=0).tolist(),
            "nodes": nodes.tobytes() if sketch else b"",
            "prints": prints.tobytes(),
            "sketches": b"".join(group.column("sketch").to_pylist()),
        }
        return pa.Table.from_pylist([row], schema=TILE_ARROW)

    return run


TILE_SCHEMA = "tile long, low array<int>, high array<int>, nodes binary, prints binary, sketches binary"
TILE_ARROW = pa.schema(
    [("tile", pa.int64()), ("low", pa.list_(pa.int32())), ("high", pa.list_(pa.int32())), ("nodes", pa.binary()), ("prints", pa.binary()), ("sketches", pa.binary())]
)


def _agree(own: np.ndarray, others: np.ndarray, there: np.ndarray) -> np.ndarray:
    """Which of ``there`` have at least half of the min-hashes of ``own``."""
    n = len(own)
    out = np.zeros(len(there), bool)
    # Where half of all agree, two of the first sixteen do (but for one in 10^4 at one half, in 10^9 at 0.8).
    some = np.flatnonzero((others[there, : min(16, n)] == own[:16]).sum(axis=1) >= min(2, n))
    out[some] = 2 * (others[there[some]] == own).sum(axis=1) >= n
    return out


def forest(left: np.ndarray, right: np.ndarray, radius: int, same: bool, left_sketch=None, right_sketch=None) -> list[tuple[int, int]]:
    """Index pairs (right ones counted on from the left ones) that span all links between two tiles."""
    n = len(left)
    label = np.arange(n if same else n + len(right))
    base = 0 if same else n
    edges = []
    for i in range(0, n, 64):
        near = np.bitwise_count(left[i : i + 64, None] ^ right[None, :]) <= radius
        if same:
            near &= np.arange(len(right))[None, :] > np.arange(i, min(i + 64, n))[:, None]
        for row in np.flatnonzero(near.any(axis=1)):
            there = np.flatnonzero(near[row])
            if left_sketch is not None:
                there = there[label[there + base] != label[i + row]]
                there = there[_agree(left_sketch[i + row], right_sketch, there)]
            met = np.unique(np.append(label[there + base], label[i + row]))
            if len(met) > 1:
                edges += [(int(met[0]), int(x)) for x in met[1:]]
                label[np.isin(label, met)] = met[0]
    return edges


def _compare(radius: int, sketch: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                prints = [np.frombuffer(row[f"prints{k}"], "<u8") for k in (1, 2)]
                nodes = [np.frombuffer(row[f"nodes{k}"], "<i8") if sketch else p.view("<i8") for k, p in enumerate(prints, 1)]
                marks = [np.frombuffer(row[f"sketches{k}"], np.uint8).reshape(-1, sketch) if sketch else None for k in (1, 2)]
                same = row["tile1"] == row["tile2"]
                links = np.array(forest(*prints, radius, same, *marks), np.int64).reshape(-1, 2)
                ids = nodes[0] if same else np.concatenate(nodes)
                yield pa.RecordBatch.from_arrays([pa.array(ids[links[:, 0]]), pa.array(ids[links[:, 1]])], ["u", "v"])
        ft.release()

    return run


def _links(nodes: DataFrame, radius: int, sketch: int) -> DataFrame:
    """Edges (u, v) that span all links between nodes (node, fp, sketch)."""
    n = width(nodes.sparkSession)
    parts = [F.bit_count(F.shiftrightunsigned("fp", 48 - 16 * k).bitwiseAND(F.lit(0xFFFF))) for k in range(4)]
    keyed = nodes.select("node", "fp", "sketch", *(p.alias(f"p{k}") for k, p in enumerate(parts)), F.lit(1).cast("long").alias("one"))
    placed = running_total(keyed, [], ["p0", "p1", "p2", "p3", "fp", "node"], "one", "place")
    tiled = placed.select(F.floor(F.col("place") / TILE).cast("long").alias("tile"), "place", "node", "fp", "sketch")
    tiles = frozen(tiled.groupBy("tile").applyInArrow(_tile(sketch), TILE_SCHEMA))
    ranges = tiles.select("tile", "low", "high")
    one = ranges.select(F.col("tile").alias("tile1"), F.col("low").alias("low1"), F.col("high").alias("high1"))
    two = ranges.select(F.col("tile").alias("tile2"), F.col("low").alias("low2"), F.col("high").alias("high2"))
    # Part 3 in numpy's order is part p0 of the sort: tiles meet on each count within the radius.
    one = one.withColumn("count", F.explode(F.sequence(F.greatest(F.col("low1")[3] - radius, F.lit(0)), F.least(F.col("high1")[3] + radius, F.lit(16)))))
    two = two.withColumn("count", F.explode(F.sequence(F.col("low2")[3], F.col("high2")[3])))
    gap = F.aggregate(
        F.zip_with(
            F.zip_with("low1", "high2", lambda a, b: a - b),
            F.zip_with("low2", "high1", lambda a, b: a - b),
            lambda a, b: F.greatest(a, b, F.lit(0)),
        ),
        F.lit(0),
        lambda a, b: a + b,
    )
    pairs = one.join(two, "count").filter("tile1 <= tile2").filter(gap <= radius).select("tile1", "tile2").distinct()
    sides = [tiles.select(*(F.col(c).alias(f"{c}{k}") for c in ("tile", "nodes", "prints", "sketches"))) for k in (1, 2)]
    work = pairs.join(sides[0], "tile1").join(sides[1], "tile2").repartition(n, "tile1", "tile2")
    return work.mapInArrow(_compare(radius, sketch), "u long, v long")


SET_SCHEMA = "tile long, nodes binary, roots binary, sizes binary, sketches binary, hashes binary"
SET_ARROW = pa.schema([("tile", pa.int64())] + [(c, pa.binary()) for c in ("nodes", "roots", "sizes", "sketches", "hashes")])


def _set_tile(group: pa.Table) -> pa.Table:
    group = group.sort_by([("place", "ascending"), ("node", "ascending")])
    hashes = group.column("hashes").to_pylist()
    row = {
        "tile": group.column("tile")[0].as_py(),
        "nodes": np.array(group.column("node"), "<i8").tobytes(),
        "roots": np.array(group.column("root"), "<i8").tobytes(),
        "sizes": np.array([len(x) // 8 for x in hashes], "<i8").tobytes(),
        "sketches": b"".join(group.column("sketch").to_pylist()),
        "hashes": b"".join(hashes),
    }
    return pa.Table.from_pylist([row], schema=SET_ARROW)


class SetTile:
    """Sorted sets of hashes, in order of their loose components."""

    def __init__(self, nodes: bytes, roots: bytes, sizes: bytes, sketches: bytes, hashes: bytes):
        self.nodes, self.roots, self.sizes = (np.frombuffer(x, "<i8") for x in (nodes, roots, sizes))
        self.sketches = np.frombuffer(sketches, np.uint8).reshape(len(self.nodes), -1)
        self.hashes = np.frombuffer(hashes, "<u8")
        self.ends = np.concatenate([[0], np.cumsum(self.sizes)])

    def own(self, i: int) -> np.ndarray:
        return self.hashes[self.ends[i] : self.ends[i + 1]]

    def common(self, own: np.ndarray, there: np.ndarray) -> np.ndarray:
        """How many elements of ``own`` each of the (not empty) sets ``there`` has."""
        values = np.concatenate([self.own(j) for j in there])
        hit = own[np.minimum(np.searchsorted(own, values), len(own) - 1)] == values
        return np.add.reduceat(hit.astype(np.int64), np.concatenate([[0], np.cumsum(self.sizes[there])[:-1]]))


class Overlaps:
    """Numbers of common elements of each set of one tile with all sets of another.

    Elements of an eighth or more of the sets are counted by matrix products, others by lists.
    """

    def __init__(self, left: SetTile, right: SetTile):
        self.left, self.rows = left, len(right.nodes)
        order = np.argsort(right.hashes, kind="stable")
        self.owner = np.repeat(np.arange(self.rows), right.sizes)[order]
        self.values, self.start, self.count = np.unique(right.hashes[order], return_index=True, return_counts=True)
        self.dense = 8 * self.count >= self.rows
        self.often = self.values[self.dense]
        self.right = self._matrix(right).T
        self.at = -1

    def _matrix(self, tile: SetTile, lo: int = 0, hi: int | None = None) -> np.ndarray:
        hi = len(tile.nodes) if hi is None else min(hi, len(tile.nodes))
        out = np.zeros((hi - lo, len(self.often)), np.float32)
        values = tile.hashes[tile.ends[lo] : tile.ends[hi]]
        row = np.repeat(np.arange(hi - lo), tile.sizes[lo:hi])
        if len(self.often):
            col = np.minimum(np.searchsorted(self.often, values), len(self.often) - 1)
            hit = self.often[col] == values
            out[row[hit], col[hit]] = 1
        return out

    def of(self, i: int) -> np.ndarray:
        if i // 128 != self.at:
            self.at = i // 128
            self.block = self._matrix(self.left, 128 * self.at, 128 * self.at + 128) @ self.right
        own = self.left.own(i)
        k = np.minimum(np.searchsorted(self.values, own), len(self.values) - 1)
        k = k[(self.values[k] == own) & ~self.dense[k]]
        n = self.count[k]
        where = np.repeat(self.start[k] - (np.cumsum(n) - n), n) + np.arange(n.sum())
        return self.block[i % 128].astype(np.int64) + np.bincount(self.owner[where], minlength=self.rows)


def similar(left: SetTile, right: SetTile | None, least: Fraction) -> list[tuple[int, int]]:
    """Pairs of nodes that span all pairs of one loose component with a Jaccard similarity of ``least`` or more.

    Without ``right`` the tile is compared with itself.
    """
    same, right = right is None, right or left
    base = 0 if same else len(left.nodes)
    label = np.arange(base + len(right.nodes))
    edges, overlaps = [], None
    for i, root in enumerate(left.roots):
        lo, hi = np.searchsorted(right.roots, root, "left"), np.searchsorted(right.roots, root, "right")
        there = np.arange(max(lo, i + 1) if same else lo, hi)
        there = there[label[there + base] != label[i]]
        size, sizes = left.sizes[i], right.sizes[there]
        there = there[(np.minimum(size, sizes) * least.denominator >= np.maximum(size, sizes) * least.numerator) & (size > 0)]
        there = there[_agree(left.sketches[i], right.sketches, there)]
        first = True
        while len(there):
            # The first few one by one; where many stay apart after that, the rest at once.
            if first or len(there) <= 64:
                some, there = there[:64], there[64:]
                both = right.common(left.own(i), some)
            else:
                overlaps = overlaps or Overlaps(left, right)
                some, there = there, there[:0]
                both = overlaps.of(i)[some]
            first = False
            met = some[both * least.denominator >= (size + right.sizes[some] - both) * least.numerator]
            met = met[np.unique(label[met + base], return_index=True)[1]]
            if len(met):
                edges += [(int(left.nodes[i]), int(right.nodes[j])) for j in met]
                label[np.isin(label, label[met + base])] = label[i]
                there = there[label[there + base] != label[i]]
    return edges


def _compare_sets(least: Fraction):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                one, two = (SetTile(*(row[f"{c}{k}"] for c in SET_ARROW.names[1:])) for k in (1, 2))
                links = similar(one, None if row["tile1"] == row["tile2"] else two, least)
                u, v = (pa.array([x[k] for x in links], pa.int64()) for k in (0, 1))
                yield pa.RecordBatch.from_arrays([u, v], ["u", "v"])
        ft.release()

    return run


def _similar_links(texts: DataFrame, nodes: DataFrame, loose: DataFrame, shingle: int, least: Fraction) -> DataFrame:
    """Edges (u, v) that span all pairs of nodes with that similarity inside loose components (u, v).

    texts: (k1, k2, text), where every node's ``best`` names a row.
    """
    n = width(texts.sparkSession)
    members = loose.select(F.col("u").alias("node"), F.col("v").alias("root"))
    members = members.unionByName(members.select(F.col("root").alias("node"), "root").distinct())
    members = members.join(nodes, "node").select("node", "root", "best.k1", "best.k2", "sketch", (8 * F.col("n")).alias("bytes"))
    placed = running_total(members, [], ["root", "node"], "bytes", "place")
    tiled = frozen(placed.withColumn("tile", F.floor(F.col("place") / SET_BYTES).cast("long")))
    found = texts.join(tiled.drop("bytes"), ["k1", "k2"]).dropDuplicates(["k1", "k2"]).select("tile", "place", "node", "root", "sketch", "text")
    sets = found.mapInArrow(_sets(shingle), "tile long, place long, node long, root long, sketch binary, hashes binary")
    tiles = frozen(sets.groupBy("tile").applyInArrow(_set_tile, SET_SCHEMA))
    # Tiles are in order of components, so a component lies in neighbouring tiles.
    reach = tiled.groupBy("root").agg(F.min("tile").alias("first"), F.max("tile").alias("last")).select("first", "last").distinct()
    each = reach.select(F.explode(F.sequence("first", "last")).alias("tile1"), "last")
    pairs = frozen(each.select("tile1", F.explode(F.sequence("tile1", "last")).alias("tile2")).distinct())
    sides = [tiles.select(*(F.col(c).alias(f"{c}{k}") for c in SET_ARROW.names)) for k in (1, 2)]
    work = pairs.join(sides[0], "tile1").join(sides[1], "tile2").repartition(n, "tile1", "tile2")
    return work.mapInArrow(_compare_sets(least), "u long, v long")


def simhash_classes(docs: DataFrame, shingle: int = 3, radius: int = 3, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row for each input row: id, fp (long), component_id (the smallest id that can be reached)."""
    marked = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text")).mapInArrow(_fingerprints(shingle), "id long, fp long")
    marked = frozen(marked.withColumn("node", F.col("fp")))
    nodes = frozen(marked.groupBy("node").agg(F.first("fp").alias("fp"), F.lit(b"").alias("sketch"), F.min("id").alias("least"), F.count(F.lit(1)).alias("n")))
    stars = components(frozen(_links(nodes, radius, 0)))
    members = stars.select(F.col("u").alias("node"), F.col("v").alias("root"))
    members = members.unionByName(members.select(F.col("root").alias("node"), "root").distinct())
    members = frozen(members.join(nodes.select("node", "least"), "node"))
    roots = frozen(members.groupBy("root").agg(F.min("least").alias("component_id"), F.count(F.lit(1)).alias("size")))
    linked = join_groups(members, roots, ["root"], "size").select("node", "component_id")
    named = frozen(
        nodes.join(linked.withColumn("hit", F.lit(True)), "node", "left").select(
            "node", "n", F.when(F.col("hit"), F.col("component_id")).otherwise(F.col("least")).alias("component_id")
        )
    )
    return join_groups(marked, named, ["node"], "n").select(F.col("id").alias(id_col), "fp", "component_id")


def near_dedup(
    docs: DataFrame,
    shingle: int = 5,
    radius: int = 24,
    sketch: int = 64,
    id_col: str = "doc_id",
    text_col: str = "text",
    similarity: float = 0.8,
) -> DataFrame:
    """``docs`` with one row of each group of near-duplicates: one with the smallest identifier.

    Documents are linked by an exact Jaccard similarity of ``similarity`` or more on their
    sets of shingles; groups are the components of these links. Radius and sketch only
    choose what is compared: at 0.8 fingerprints differ in about 9.7 bits. Rows are told
    apart by two hashes of all their columns, so rows without an identifier, or with one
    and different texts, are rows of their own; equal rows are copies.
    """
    keys = [F.xxhash64(F.lit(k), *(F.col(f"`{c}`") for c in docs.columns)).alias(f"k{k}") for k in (1, 2)]
    kind = docs.schema[id_col].dataType.simpleString()
    texts = docs.select(*keys, F.col(text_col).alias("text"))
    marked = docs.select(F.col(id_col).alias("id"), *keys, F.col(text_col).alias("text")).mapInArrow(
        _set_marks(shingle, sketch), f"id {kind}, k1 long, k2 long, node long, fp long, sketch binary, n long"
    )
    best = F.struct(F.col("id").isNull().alias("nameless"), "id", "k1", "k2")
    nodes = frozen(marked.groupBy("node").agg(F.min(best).alias("best"), *(F.first(c).alias(c) for c in ("fp", "sketch", "n"))))
    loose = components(frozen(_links(nodes, radius, sketch)))
    links = frozen(_similar_links(texts, nodes, loose, shingle, Fraction(str(similarity))))
    stars = components(links).select(F.col("u").alias("node"), F.col("v").alias("root"))
    grouped = nodes.select("node", "best").join(stars, "node", "left").groupBy(F.coalesce("root", "node").alias("root"))
    stay = frozen(grouped.agg(F.min("best").alias("best")).select(F.col("best.k1").alias("_k1"), F.col("best.k2").alias("_k2")))
    whole = F.struct(*(docs[c] for c in docs.columns))  # inside, names cannot clash
    keyed = docs.select(whole.alias("_row"), *(k.alias(f"_k{i}") for i, k in enumerate(keys, 1)))
    kept = keyed.join(stay, ["_k1", "_k2"], "left_semi").dropDuplicates(["_k1", "_k2"])
    return kept.select(*(F.col("_row")[c].alias(c) for c in docs.columns))


def op6_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash_classes(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


QUERIES = {"op6_simhash_near_dedup": op6_simhash_near_dedup}
ORACLES: dict[str, str] = {}
