"""What mined patterns are used for: occurrences, queries, graphs, views, classes, integration."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .. import model
from ..plans import encode, mining
from ..plans.mining import MiningResult


def tree_items(forest: DataFrame, reading: str = "tree") -> DataFrame:
    """One shape for each tree: shape_id is the tree_id."""
    own = encode.path_shapes(forest, collapse=False) if "paths" in forest.columns else encode.shapes(forest, reading, collapse=False)
    ids = forest.select("collection", "source", "tree_id").withColumn("shape_id", F.xxhash64("collection", "tree_id"))
    return own.drop("weight").join(ids, ["collection", "shape_id"]).withColumn("weight", F.lit(1).cast("long"))


def occurrences(patterns: DataFrame, forest: DataFrame, reading: str = "tree") -> DataFrame:
    """(collection, key, source, tree_id): where patterns occur."""
    trees = tree_items(forest, reading)
    met = mining.matches(patterns, trees, reading)
    return met.join(trees.select("collection", "shape_id", "source", "tree_id"), ["collection", "shape_id"]).select("collection", "key", "source", "tree_id")


def lattice_edges(result: MiningResult) -> DataFrame:
    """(collection, key, sub): from each stored pattern to its immediate sub-patterns."""
    return mining.sub_keys(result.lattice, result.reading).select("collection", "key", F.explode("subs").alias("sub"))


def graph_elements(result: MiningResult, date: str = "", colour: str = "black") -> DataFrame:
    """(collection, part, key, xml): the elements of the graph documents, one row each.

    A document of any size is written from these rows in order of part and key: 0 opens the
    graph, 1 are nodes, 2 arcs, 3 closes it.
    """
    esc = _escaped_xml
    node = F.format_string('<node name="%s"><label>%s</label><data k="%d" count="%d" status="%s"/></node>', esc(F.col("key")), esc(F.col("key")), "k", "n", "status")
    arc = F.format_string('<edge source="%s" target="%s" date="%s" colour="%s"/>', esc(F.col("sub")), esc(F.col("key")), F.lit(date), F.lit(colour))
    row = lambda part, key, xml: (F.col("collection"), F.lit(part).alias("part"), key.alias("key"), xml.alias("xml"))
    names = result.lattice.select("collection").distinct()
    opens = F.concat(F.lit('<graphs><graph name="'), esc(F.col("collection")), F.lit('" directed="true">'))
    out = names.select(*row(0, F.lit(""), opens)).unionByName(names.select(*row(3, F.lit(""), F.lit("</graph></graphs>"))))
    out = out.unionByName(result.lattice.select(*row(1, F.col("key"), node)))
    return out.unionByName(lattice_edges(result).select(*row(2, F.concat_ws("\u0001", "key", "sub"), arc)))


def write_graphs(result: MiningResult, path: str, **options) -> None:
    """The graph documents as text, sorted by range: the part files of a collection, one after the other."""
    rows = graph_elements(result, **options)
    rows.repartitionByRange("collection", "part", "key").sortWithinPartitions("collection", "part", "key").select("collection", F.col("xml").alias("value")).write.mode("overwrite").partitionBy("collection").text(path)


def _escaped_xml(c: Column) -> Column:
    for sign, name in (("&", "amp"), ("<", "lt"), (">", "gt"), ('"', "quot")):
        c = F.replace(c, F.lit(sign), F.lit(f"&{name};"))
    return c


def graph_xml(result: MiningResult, date: str = "", colour: str = "black") -> DataFrame:
    """(collection, xml): the lattice as a graph document with nodes, and arcs with date and colour.

    One string for each collection, for lattices that a reader can take in; ``write_graphs``
    writes those of any size.

    Patterns are nodes with their count and status; arcs go from sub-patterns. Free
    annotations are attributes of the elements.
    """
    rows = graph_elements(result, date, colour)
    parts = F.array_sort(F.collect_list(F.struct("part", "key", "xml")))
    return rows.groupBy("collection").agg(F.array_join(F.transform(parts, lambda x: x["xml"]), "").alias("xml"))


def views(maximal: DataFrame, source_column: str = "doc") -> DataFrame:
    """(collection, view, columns, sql): a view proposal for each maximal pattern of the tree reading.

    Its leaves become columns that are read from a JSON column; ``index_columns`` tells
    which are worth an index.
    """
    leaves = F.expr("filter(items, x -> NOT exists(items, y -> startswith(y, concat(x, '/'))))")
    quoted = lambda s: F.concat(F.lit("[\\'"), F.replace(model.unescaped(s), F.lit("'"), F.lit("\\'")), F.lit("\\']"))
    step = lambda s: F.when(s.startswith("<"), "[*]").otherwise(quoted(s))
    steps = lambda p: F.array_join(F.transform(F.slice(F.split(p, "/"), 2, 1000), step), "")
    column = lambda p: F.concat(F.lit(f"get_json_object({source_column}, '$"), steps(p), F.lit("') AS `"), F.regexp_replace(model.unescaped(F.regexp_replace(p, "^[^/]*/?", "")), "[^A-Za-z0-9]+", "_"), F.lit("`"))
    rows = maximal.withColumn("columns", leaves).withColumn("view", F.concat(F.lit("v_"), F.substring(F.sha2("key", 256), 1, 8)))
    sql = F.concat(F.lit("CREATE VIEW "), "view", F.lit(" AS SELECT "), F.array_join(F.transform("columns", column), ", "), F.lit(" FROM "), "collection")
    return rows.select("collection", "view", "columns", sql.alias("sql"))


def index_columns(maximal: DataFrame, most: int | None = None) -> DataFrame:
    """(collection, item, patterns, n): the leaf paths of maximal patterns, those first that most
    patterns ask for and then those of the best supported ones; ``most`` of each collection."""
    leaves = F.expr("filter(items, x -> NOT exists(items, y -> startswith(y, concat(x, '/'))))")
    told = maximal.select("collection", "n", F.explode(leaves).alias("item")).groupBy("collection", "item")
    ranked = told.agg(F.count(F.lit(1)).alias("patterns"), F.max("n").alias("n"))
    if most is None:
        return ranked
    best = Window.partitionBy("collection").orderBy(F.desc("patterns"), F.desc("n"), "item")
    return ranked.withColumn("r", F.row_number().over(best)).filter(F.col("r") <= most).drop("r")


def classify(forest: DataFrame, maximal: DataFrame, reading: str = "tree") -> DataFrame:
    """(collection, source, tree_id, key): the largest maximal pattern that each tree holds, if any."""
    trees = tree_items(forest, reading)
    sized = mining.matches(maximal, trees, reading).join(maximal.select("collection", "key", "k"), ["collection", "key"])
    best = sized.groupBy("collection", "shape_id").agg(F.max_by("key", F.struct("k", "key")).alias("key"))
    return trees.select("collection", "shape_id", "source", "tree_id").join(best, ["collection", "shape_id"], "left").drop("shape_id")


def shared(patterns: DataFrame, left: str, right: str) -> DataFrame:
    """(key): patterns that two collections share."""
    own = lambda c: patterns.filter(F.col("collection") == c).select("key")
    return own(left).intersect(own(right))
