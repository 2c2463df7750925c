"""Deletion of repeated line runs, by prefix doubling over line-ID sequences.

A document is a sequence of line IDs, and each line starts a suffix. Round k names the
2^k-line prefix of every suffix that is still open: the name of the next 2^k lines joined
to its own. A suffix whose name is unique has no common prefix of 2^k lines with any other,
so it closes; only repeated ones, a small and shrinking part, go on. A repeated run must
have ``min_words`` words: with L the fewest lines that reach it, counted on from a line or
back from one, the interval of suffixes that share their first L lines (a
longest-common-prefix interval of the suffix array) is named by two overlapping
power-of-two prefixes. All members of an interval but the first, by (identifier, line),
start later copies, and every line that a later copy covers is deleted; overlapping copies
merge into maximal runs, and every maximal run of enough words is the union of such copies.

Defined results: null text counts as empty; a text without line breaks is one line; runs
may overlap themselves; rows are documents of their own, whatever their identifiers: of
rows with the same identifier (or none) the texts are kept apart, and of rows that repeat
both, one counts as the first and the others as whole copies; a null identifier counts as
larger than any; an empty table gives an empty result. All work is done by DataFrame
operations.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import ASCII_WORD, frozen, join_groups, null_safe, table

MIN_WORDS = 30


def _keyed(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    text = F.coalesce(F.col(text_col), F.lit(""))
    whole = F.struct(*(docs[c] for c in docs.columns))  # inside, names cannot clash
    return docs.select(whole.alias("_row"), F.col(id_col).alias("_id"), F.xxhash64(text).alias("_key"), F.split(text, "\n").alias("_lines"))


def _repeated(rows: DataFrame, key: list[str]) -> DataFrame:
    """The rows whose key occurs more than once."""
    counts = frozen(rows.groupBy(*key).agg(F.count(F.lit(1)).alias("_n")).filter("_n > 1"))
    return frozen(join_groups(rows, counts, key, "_n").drop("_n"))


def _at(left: DataFrame, offset, names: DataFrame) -> DataFrame:
    """Join each suffix with the names of the suffix ``offset`` lines on."""
    right = names.select(
        F.col("_id").alias("_id2"), F.col("_key").alias("_key2"), F.col("pos").alias("pos2"), F.col("a").alias("a2"), F.col("b").alias("b2")
    )
    on = [F.col("_id").eqNullSafe(F.col("_id2")), F.col("_key") == F.col("_key2"), F.col("pos") + offset == F.col("pos2")]
    return left.join(right, on).drop("_id2", "_key2", "pos2")


def later_copies(docs: DataFrame, min_words: int = MIN_WORDS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(_id, _key, pos, length): runs of whole lines that copy an earlier run."""
    doc = Window.partitionBy("_id", "_key").orderBy("pos")
    lines = (
        _keyed(docs.select(id_col, text_col), id_col, text_col)
        .select("_id", "_key", F.posexplode("_lines").alias("pos", "line"))
        .select(
            "_id",
            "_key",
            F.col("pos").cast("long").alias("pos"),
            F.xxhash64("line").alias("a"),
            F.xxhash64(F.lit(1), "line").alias("b"),
            F.regexp_count("line", F.lit(ASCII_WORD)).cast("long").alias("words"),
        )
        .dropDuplicates(["_id", "_key", "pos"])
        .withColumn("before", F.sum("words").over(doc.rowsBetween(Window.unboundedPreceding, 0)) - F.col("words"))
    )
    # Counted on: the last line that begins before the goal is the one that reaches it.
    # Counted back: the window begins after the last line that ends early enough.
    ahead = Window.partitionBy("_id", "_key").orderBy("before").rangeBetween(0, min_words - 1)
    behind = Window.partitionBy("_id", "_key").orderBy("upto").rangeBetween(Window.unboundedPreceding, -min_words)
    lines = frozen(
        lines.withColumn("upto", F.col("before") + F.col("words"))
        .withColumns({"last": F.max("pos").over(ahead), "reached": F.max("upto").over(ahead), "early": F.max("pos").over(behind)})
        .withColumn("length", F.when(F.col("reached") >= F.col("before") + min_words, F.col("last") - F.col("pos") + 1))
        .withColumn("first", F.when(F.col("upto") >= min_words, F.coalesce("early", F.lit(-1)) + 1))
        .select("_id", "_key", "pos", "a", "b", "length", "first")
    )
    names = _repeated(lines.drop("first"), ["a", "b"])
    back = lines.filter("first < pos").select("_id", "_key", F.col("first").alias("pos"), (F.col("pos") - F.col("first") + 1).alias("length"))
    windows = frozen(names.select("_id", "_key", "pos", "length").filter("length IS NOT NULL").unionByName(back).distinct())
    longest = windows.agg(F.max("length")).first()[0] or 0
    found = []
    step = 1
    while longest >= step:
        due = windows.filter(F.col("length").between(step, 2 * step - 1))
        due = _at(due, F.lit(0), names).withColumnsRenamed({"a2": "a", "b2": "b"})
        found.append(
            _at(due, F.col("length") - step, names).select(
                "_id",
                "_key",
                "pos",
                "length",
                F.xxhash64("length", "a", "a2").alias("a"),
                F.xxhash64("length", "b", "b2").alias("b"),
            )
        )
        if longest >= 2 * step:
            doubled = _at(names, F.lit(step), names).select(
                "_id", "_key", "pos", F.xxhash64("a", "a2").alias("a"), F.xxhash64("b", "b2").alias("b")
            )
            names = _repeated(frozen(doubled), ["a", "b"])
            if names.isEmpty():
                break
        step *= 2
    if not found:
        return windows.limit(0)
    starts = found[0]
    for more in found[1:]:
        starts = starts.unionByName(more)
    starts = frozen(starts.withColumn("at", F.struct(F.col("_id").isNull().alias("no_id"), "_id", "pos", "_key")))
    intervals = frozen(
        starts.groupBy("a", "b").agg(F.count(F.lit(1)).alias("_n"), F.min("at").alias("first")).filter("_n > 1")
    )
    later = join_groups(starts, intervals, ["a", "b"], "_n").filter(~F.col("at").eqNullSafe(F.col("first")))
    return later.select("_id", "_key", "pos", "length")


def maximal_runs(copies: DataFrame) -> DataFrame:
    """(_id, _key, runs): overlapping and adjacent copies merged, as [start, end) in order."""
    doc = Window.partitionBy("_id", "_key").orderBy("pos", "length")
    ends = copies.withColumn("end", F.col("pos") + F.col("length"))
    reached = F.max("end").over(doc.rowsBetween(Window.unboundedPreceding, -1))
    fresh = ends.withColumn("fresh", (F.col("pos") > F.coalesce(reached, F.lit(-1))).cast("int"))
    runs = (
        fresh.withColumn("run", F.sum("fresh").over(doc.rowsBetween(Window.unboundedPreceding, 0)))
        .groupBy("_id", "_key", "run")
        .agg(F.min("pos").alias("start"), F.max("end").alias("end"))
    )
    return runs.groupBy("_id", "_key").agg(F.sort_array(F.collect_list(F.struct("start", "end"))).alias("runs"))


def _same_row(mark: str) -> list[Column]:
    return [null_safe(F.col("_id"), F.col(f"_id{mark}")), F.col("_key") == F.col(f"_key{mark}")]


def _repeated_rows(keyed: DataFrame, min_words: int) -> tuple[DataFrame, DataFrame] | None:
    """Of rows that repeat identifier and text: one each, and the others with all their lines as
    one run to delete (none, where the text is too short for a run).

    The rows of one group stay dealt out over many partitions: each part names a first row,
    and the few firsts of a group settle on one.
    """
    groups = frozen(keyed.groupBy("_id", "_key").agg(F.count(F.lit(1)).alias("_n")).filter("_n > 1").select(F.col("_id").alias("_id3"), F.col("_key").alias("_key3")))
    if groups.isEmpty():
        return None
    parts = Window.partitionBy("_id", "_key", "_part").orderBy("_place")
    rows = keyed.withColumns({"_part": F.spark_partition_id(), "_place": F.monotonically_increasing_id()})
    # Nearly all rows are no repeats: the join keeps few, in the partitions that they were dealt to.
    some = frozen(rows.join(groups, _same_row("3")).withColumn("_nth", F.row_number().over(parts)))
    heads = some.filter("_nth = 1").groupBy("_id", "_key").agg(F.min("_place").alias("_place2"))
    heads = heads.withColumnsRenamed({"_id": "_id2", "_key": "_key2"})
    marked = frozen(some.join(heads, _same_row("2")).drop("_id2", "_key2").withColumn("_first", F.col("_place") == F.col("_place2")))
    first = marked.filter("_first").select("_row", "_id", "_key", "_lines", "_id3", "_key3")
    words = F.aggregate(F.transform("_lines", lambda x: F.regexp_count(x, F.lit(ASCII_WORD))), F.lit(0), lambda a, b: a + b)
    whole = F.when(words >= min_words, F.array(F.struct(F.lit(0).cast("long").alias("start"), F.size("_lines").cast("long").alias("end"))))
    return first, marked.filter("NOT _first").select("_row", "_id", "_key", "_lines", whole.alias("_runs"))


def without_copies(docs: DataFrame, min_words: int = MIN_WORDS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """_row (all columns of ``docs``), _lines, _runs (line runs to delete, null if none), _kept (text)."""
    runs = maximal_runs(later_copies(docs, min_words, id_col, text_col)).select(
        F.col("_id").alias("_id2"), F.col("_key").alias("_key2"), F.col("runs").alias("_runs")
    )
    keyed = _keyed(docs, id_col, text_col)
    again = _repeated_rows(keyed, min_words)
    if again is not None:
        first, copies = again
        keyed = keyed.join(first.select("_id3", "_key3").distinct(), _same_row("3"), "left_anti").unionByName(first.drop("_id3", "_key3"))
    joined = keyed.join(runs, _same_row("2"), "left").drop("_id2", "_key2")
    if again is not None:
        joined = joined.unionByName(copies)
    # What lies between the runs is kept: from one run's end to the next one's start.
    between = F.expr(
        "filter(zip_with(concat(array(0L), transform(_runs, r -> r.end)),"
        " concat(transform(_runs, r -> r.start), array(cast(size(_lines) as bigint))),"
        " (s, e) -> named_struct('s', cast(s as int), 'n', cast(e - s as int))), p -> p.n > 0)"
    )
    kept = F.array_join(F.transform(between, lambda p: F.array_join(F.slice("_lines", p["s"] + 1, p["n"]), "\n")), "\n")
    return joined.withColumn("_kept", F.when(F.col("_runs").isNull(), F.col("_row")[text_col]).otherwise(kept)).drop("_id", "_key")


def drop_repeated_lines(docs: DataFrame, **options) -> DataFrame:
    """``docs`` with later copies of repeated line runs deleted from the text; rows all stay."""
    text_col = options.get("text_col", "text")
    done = without_copies(docs, **options)
    return done.select(*(F.col("_kept").alias(c) if c == text_col else F.col("_row")[c].alias(c) for c in docs.columns))


def op3_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = without_copies(table(spark, sf_dir, "documents").select("doc_id", "text"))
    removed = F.aggregate(
        F.coalesce("_runs", F.array().cast("array<struct<start:bigint,end:bigint>>")),
        F.lit(0).cast("long"),
        lambda n, r: n + r["end"] - r["start"],
    )
    return done.select(
        "_row.doc_id",
        F.size("_lines").cast("long").alias("n_lines"),
        removed.alias("n_removed"),
        F.coalesce(F.size("_runs"), F.lit(0)).cast("long").alias("n_runs"),
        F.sha2(F.coalesce("_kept", F.lit("")).cast("binary"), 256).alias("kept_sha256"),
    )


ORACLE = rf"""
WITH l AS (
  SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line,
         generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS pos FROM documents
), c AS (
  SELECT *, sum(len(regexp_extract_all(line, '[^ 	-
]+'))) OVER (PARTITION BY doc_id ORDER BY pos) AS upto,
         len(regexp_extract_all(line, '[^ 	-
]+')) AS words FROM l
), w AS (
  SELECT c.doc_id, c.pos, min(e.pos) AS last FROM c JOIN c e
  ON e.doc_id = c.doc_id AND e.pos >= c.pos AND e.upto >= c.upto - c.words + {MIN_WORDS} GROUP BY 1, 2
  UNION
  SELECT e.doc_id, max(c.pos), e.pos FROM c JOIN c e
  ON e.doc_id = c.doc_id AND e.pos >= c.pos AND e.upto >= c.upto - c.words + {MIN_WORDS} GROUP BY 1, e.pos
), k AS (
  SELECT w.doc_id, w.pos, w.last, string_agg(c.line, chr(10) ORDER BY c.pos) AS body
  FROM w JOIN c ON c.doc_id = w.doc_id AND c.pos BETWEEN w.pos AND w.last GROUP BY 1, 2, 3
), later AS (
  SELECT * FROM k QUALIFY row_number() OVER (PARTITION BY body ORDER BY doc_id, pos) > 1
), gone AS (
  SELECT DISTINCT l.doc_id, l.pos FROM l JOIN later r ON l.doc_id = r.doc_id AND l.pos BETWEEN r.pos AND r.last
), marked AS (
  SELECT l.*, g.pos IS NOT NULL AS gone FROM l LEFT JOIN gone g ON l.doc_id = g.doc_id AND l.pos = g.pos
), edges AS (
  SELECT *, gone AND NOT coalesce(lag(gone) OVER (PARTITION BY doc_id ORDER BY pos), false) AS opens FROM marked
)
SELECT doc_id, count(*)::BIGINT AS n_lines, (count(*) FILTER (gone))::BIGINT AS n_removed,
       (count(*) FILTER (opens))::BIGINT AS n_runs,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (NOT gone), '')) AS kept_sha256
FROM edges GROUP BY doc_id
"""

QUERIES = {"op3_line_dedup": op3_line_dedup}
ORACLES = {"op3_line_dedup": ORACLE}
