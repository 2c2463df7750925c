"""Mixing sources to target weights by proportionate fair (Pfair) scheduling.

Time is cut into slots of one block. With a target weight w_s (weights add up to one),
block j of source s may start at slot floor(j / w_s) and must have run by
ceil((j + 1) / w_s). Serving the released block with the earliest deadline meets every
deadline, so while all sources last, at every slot t each source has had within one block
of t w_s. Weights are taken as the exact rational numbers that the floats are, and the
schedule runs over all blocks of the table: no period is repeated, so nothing drifts. The
driver lays it out in one pass (a step for each block, memory for one stretch) and hands
it to Spark in stretches; every block finds its slot by a join with that table. Blocks are
numbered by a distributed running total, so a source with a third of all rows spreads over
many partitions. No row is dropped or repeated: once a source has run out its slots stay
empty or go to others, and the others move up.

Defined results: a null source is a source of its own; null and negative sizes count as zero; a row
whose size spans several blocks belongs to the block in which it starts; an empty table
gives an empty result; further columns are ignored.
"""

from __future__ import annotations

import functools
import heapq
import itertools
import json
import math
from collections.abc import Iterator
from fractions import Fraction

from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import frozen, join_groups, running_total, small_table, table, width

#: The driver keeps a line for each source; a table with more is refused.
MAX_SOURCES = 10_000
#: Blocks that the driver lays out at once.
STRETCH = 200_000


def integer_shares(weights: dict[str, float], period: int) -> dict[str, int]:
    """Shares of at least one that add up to the period, by largest remainders."""
    if any(not w > 0 or math.isinf(w) for w in weights.values()):
        raise ValueError("weights must be positive and finite")
    period = max(period, 2 * len(weights))
    total = sum(weights.values())
    exact = {s: (period - len(weights)) * w / total for s, w in weights.items()}
    shares = {s: 1 + math.floor(x) for s, x in exact.items()}
    left = period - sum(shares.values())
    for s in sorted(exact, key=lambda s: (math.floor(exact[s]) - exact[s], s))[:left]:
        shares[s] += 1
    return shares


def integer_weights(weights: dict[str, float]) -> dict[str, int]:
    """Whole numbers in exactly the ratios of the weights."""
    if any(not w > 0 or math.isinf(w) for w in weights.values()):
        raise ValueError("weights must be positive and finite")
    exact = {s: Fraction(w) for s, w in weights.items()}
    bottom = math.lcm(*(x.denominator for x in exact.values()))
    return {s: int(x * bottom) for s, x in exact.items()}


def schedule(weights: dict[str, int], blocks: dict[str, int]) -> Iterator[tuple[str, int, int]]:
    """(source, block, slot) of all blocks, by earliest deadline among released ones; slots rise."""
    total = sum(weights.values())
    waiting = [(0, s, 0) for s in sorted(weights) if blocks[s]]
    heapq.heapify(waiting)
    ready: list[tuple[int, str, int]] = []
    slot = 0
    while waiting or ready:
        if not ready:
            slot = max(slot, waiting[0][0])
        while waiting and waiting[0][0] <= slot:
            _, s, j = heapq.heappop(waiting)
            heapq.heappush(ready, (-(-(j + 1) * total // weights[s]), s, j))
        _, s, j = heapq.heappop(ready)
        yield s, j, slot
        if j + 1 < blocks[s]:
            heapq.heappush(waiting, ((j + 1) * total // weights[s], s, j + 1))
        slot += 1


def one_period(shares: dict[str, int]) -> list[tuple[str, int, int]]:
    """(source, block within the period, slot) of one period of integer shares."""
    return list(schedule(shares, shares))


def _laid_out(spark: SparkSession, weights: dict[str, int], blocks: dict[str, int], period: int) -> DataFrame:
    """The schedule as a table (src, block, slot)."""
    parts, laid = [], schedule(weights, blocks)
    while stretch := list(itertools.islice(laid, STRETCH)):
        cells = []
        for k in range(0, len(stretch), period):
            own: dict[str, list] = {}
            for s, j, at in stretch[k : k + period]:
                own.setdefault(s, [j, []])[1].append(at)
            cells += [{"src": s, "first": j, "slots": slots} for s, (j, slots) in own.items()]
        rows = small_table(spark, json.dumps(cells), "src string, first long, slots array<long>")
        parts.append(frozen(rows.select("src", "first", F.posexplode("slots").alias("k", "slot")).select("src", (F.col("first") + F.col("k")).alias("block"), "slot")))
    if not parts:
        return small_table(spark, "[]", "src string, block long, slot long")
    return functools.reduce(DataFrame.unionByName, parts)


def mix_sources(
    docs: DataFrame,
    weights: dict[str, float] | None = None,
    block: int = 8,
    period: int = 1000,
    temperature: float = 0.5,
    size_col: str | None = None,
    id_col: str = "doc_id",
    source_col: str = "source",
    seed: str = "mix",
) -> DataFrame:
    """One row for each input row: id, source, block, slot, mix_pos (0, 1, ... in mixed order).

    weights: target weight by source name (None as a key: the null source). By default a
    source weighs its row count to the power ``temperature``. Sources without a target
    are refused. block: rows in a block, or units of ``size_col``, at any size of the table: the
    driver takes one step for each block. period: slots that one row of the laid-out plan
    covers for a source; it changes no result. Within a source the
    order is pseudo-random but fixed by ``seed``.
    """
    spark = docs.sparkSession
    rows = docs.select(
        F.col(id_col).alias("id"),
        F.coalesce(F.concat(F.lit("="), F.col(source_col)), F.lit("-")).alias("src"),
        F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(F.col(id_col).cast("string"), F.lit("")))).alias("shuffled"),
        (F.greatest(F.col(size_col), F.lit(0)) if size_col else F.lit(1)).cast("long").alias("size"),
    )
    sums = rows.groupBy("src").agg(F.count(F.lit(1)), F.sum("size")).limit(MAX_SOURCES + 1).collect()
    if len(sums) > MAX_SOURCES:
        raise ValueError(f"more than {MAX_SOURCES} sources; group them first")
    counts, blocks = {r[0]: r[1] for r in sums}, {r[0]: r[2] // block + 1 for r in sums}
    if weights is None:
        target = {s: n**temperature for s, n in counts.items()}
    else:
        target = {"-" if s is None else f"={s}": float(w) for s, w in weights.items()}
        if missing := counts.keys() - target.keys():
            raise ValueError(f"no target weight for sources {sorted(missing)[:5]}")
        target = {s: w for s, w in target.items() if s in counts}
    plan = _laid_out(spark, integer_weights(target), blocks, period)

    placed = running_total(rows, ["src"], ["shuffled", "id"], "size", "before")
    placed = (
        placed.withColumn("block", F.floor(F.col("before") / block).cast("long"))
        .join(plan, ["src", "block"])
        .select("id", "src", "block", "slot", "before", F.lit(1).cast("long").alias("one"))
    )
    order = ["slot", "before", "id"]
    return running_total(placed, [], order, "one", "mix_pos").select(
        F.col("id").alias(id_col),
        F.when(F.col("src") != "-", F.expr("substring(src, 2)")).alias(source_col),
        "block",
        "slot",
        "mix_pos",
    )


def in_mixed_order(docs: DataFrame, **options) -> DataFrame:
    """All rows and columns of ``docs``, stored in mixed order (by ranges of positions).

    Rows that share an identifier, or have none, stand together at the first of their places.
    """
    id_col = options.get("id_col", "doc_id")
    # Identifiers as text in a column that is never null, so that one with very many rows can be joined apart.
    key = F.coalesce(F.concat(F.lit("="), F.col(f"`{id_col}`").cast("string")), F.lit("-"))
    spots = frozen(mix_sources(docs, **options).groupBy(key.alias("_id")).agg(F.min("mix_pos").alias("_pos"), F.count(F.lit(1)).alias("_n")))
    whole = docs.select(key.alias("_id"), F.struct(*(docs[c] for c in docs.columns)).alias("_row"))
    joined = join_groups(whole, spots, ["_id"], "_n")
    n = width(docs.sparkSession)
    return joined.repartitionByRange(n, "_pos").sortWithinPartitions("_pos").select(*(F.col("_row")[c].alias(c) for c in docs.columns))


def stored_order(docs: DataFrame) -> list[Column]:
    """What sorts rows that were written in mixed order and read again: file, and place in it.

    Files are named by their range of positions, and readers deal them out in another order.
    Rows that no file holds stand as they come.
    """
    try:
        places = [docs.metadataColumn("_metadata")[c] for c in ("file_path", "row_index")]
        docs.select(*places)
    except AnalysisException:
        return [F.monotonically_increasing_id()]
    return places


def op10_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix_sources(table(spark, sf_dir, "documents"))


# The schedule by a recursion of one step a block, in doubles: weights are square roots, so a
# time that is a whole number but for rounding is one only where all sources weigh alike.
ORACLE = """
WITH RECURSIVE r AS (
  SELECT doc_id, source, coalesce('=' || source, '-') AS src, md5('mix:' || coalesce(doc_id::VARCHAR, '')) AS shuffled FROM documents
), s AS (SELECT src, sqrt(count(*)) AS w, count(*) // 8 + 1 AS b FROM r GROUP BY src),
a AS (SELECT list(src ORDER BY src) AS ss, list(w ORDER BY src) AS ws, list(b ORDER BY src) AS bs, sum(w) AS total, range(1, count(*) + 1) AS every FROM s),
run(slot, had, pick) AS (
  SELECT -1::BIGINT, list_transform(every, lambda i: 0::BIGINT), 0::BIGINT FROM a
  UNION ALL
  SELECT now, list_transform(had, lambda h, i: h + (i = x.i)::BIGINT), x.i FROM (
    SELECT now, had, list_min(list_transform(list_filter(every, lambda i: opens[i] <= now), lambda i: {'d': ceil((had[i] + 1) * total / ws[i] - 1e-9), 'i': i})) AS x FROM (
      SELECT *, greatest(slot + 1, list_min(opens)) AS now FROM (
        SELECT run.slot, run.had, a.*, list_transform(every, lambda i: CASE WHEN had[i] < bs[i] THEN floor(had[i] * total / ws[i] + 1e-9)::BIGINT ELSE 1000000000000 END) AS opens FROM run, a
      ) WHERE list_min(opens) < 1000000000000))
), laid AS (SELECT ss[pick] AS src, had[pick] - 1 AS block, slot FROM run, a WHERE pick > 0),
placed AS (SELECT doc_id, source, src, row_number() OVER (PARTITION BY src ORDER BY shuffled, doc_id) - 1 AS before FROM r)
SELECT doc_id, source, block, slot, row_number() OVER (ORDER BY slot, before, doc_id) - 1 AS mix_pos
FROM placed p JOIN laid l ON l.src = p.src AND l.block = p.before // 8
"""

QUERIES = {"op10_source_mixing": op10_source_mixing}
ORACLES = {"op10_source_mixing": ORACLE}
