"""Worked examples on a few inline trees."""

from __future__ import annotations

from pyspark.sql import functions as F

from .. import model
from ..plans import contain, encode, mining
from ..session import frozen, literal_rows
from . import common as c

# The worked examples' trees in bracket notation.
PERSONS = {
    1: "[person: {identity: {address, name}}]",
    2: "[person: {identity: {address: <street, zipcode>, company, director: <name, firstname>, name}}]",
    3: "[person: {identity: {address: <street, zipcode>, id}}]",
    4: "[person: {identity: {address, company, name}}]",
    5: "[person: {identity: {address, name}}]",
    6: "[person: {identity: {address: <street, zipcode>, director: <name, firstname>, name}}]",
}
ENCODED = {1: "{a, {c, {d, f}}}", 2: "{a, <e, {b, f}, d, <h, g>>, c}"}
PLACE_PATTERNS = {1: "customer: {home: <country, segment>, name}", 2: "customer: {home: <country>}"}
SCOPE = {"structure": "root: {x: {a}, y: {b}}", "pattern": "root: {x: {b}}"}


def persons(spark, reading):
    return mining.mine(encode.shapes(model.from_notation(spark, PERSONS), reading), "0.5", reading)


def _maximal(reading):
    return lambda spark, sf: persons(spark, reading).maximal().select("key", F.col("k").cast("bigint").alias("k"), "n")


def _border(reading):
    return lambda spark, sf: persons(spark, reading).border.select("key", "n")


def levels_sequence(spark, sf):
    return persons(spark, "sequence").stats.select(F.col("k").cast("bigint").alias("k"), "frequent", "border")


def encode_example(spark, sf):
    """Codes of the customers' trees."""
    return encode.sequence_text(c.customer_forest(spark, sf)).groupBy("seq_text").agg(F.count(F.lit(1)).alias("n"))


def inclusion_example(spark, sf):
    """Whether each of two patterns is inside the customers' trees."""
    have = c.customer_forest(spark, sf).select(model.paths(F.col("nodes")).alias("have"))
    wanted = model.from_notation(spark, PLACE_PATTERNS).select("tree_id", model.paths(F.col("nodes")).alias("want"))
    tested = have.crossJoin(F.broadcast(wanted)).select("tree_id", contain.tree(F.col("want"), F.col("have")).alias("inside"))
    return tested.groupBy("tree_id", "inside").agg(F.count(F.lit(1)).alias("n"))


def notation_example(spark, sf):
    tree = model.from_notation(spark, {1: "[root: {address: {city, street, zipcode}, id: <name, firstname>}]"})
    return tree.select(F.explode(model.paths(F.col("nodes"))).alias("path"))


def scope_example(spark, sf):
    """A pattern that the plain sequence reading finds and the others rightly do not."""
    trees = model.from_notation(spark, {1: SCOPE["structure"], 2: SCOPE["pattern"]})
    own = encode.sequence_text(trees).select("tree_id", encode.as_sets(F.col("seq_text")).alias("seq"), model.paths(F.col("nodes")).alias("paths"))
    s = own.filter("tree_id = 1").select(F.col("seq").alias("s"), F.col("paths").alias("sp"))
    p = own.filter("tree_id = 2").select(F.col("seq").alias("p"), F.col("paths").alias("pp"))
    both = p.join(F.broadcast(s))
    return both.select(
        contain.sequence("p", "s").alias("sequence"), contain.ordered(F.flatten("p"), F.flatten("s")).alias("ordered"), contain.tree(F.col("pp"), F.col("sp")).alias("tree")
    )


def ancestors_cte(spark, sf):
    """All ancestor pairs of the customers' trees by distance: the recursion runs over distinct structures."""
    rows = c.customer_forest(spark, sf).groupBy("collection", "nodes").agg(F.min("tree_id").alias("tree_id"), F.count(F.lit(1)).alias("weight"))
    own = frozen(rows.withColumn("source", F.col("collection")))
    pairs = model.ancestors(own).join(own.select("tree_id", "weight"), "tree_id")
    return pairs.groupBy(F.col("k").cast("bigint").alias("k")).agg(F.sum("weight").alias("pairs"))


def threshold_example(spark, sf):
    cases = [{"trees": 10, "share": "0.6"}, {"trees": 6, "share": "0.5"}, {"trees": 7, "share": "0.5"}, {"trees": 1500, "share": "0.6"}]
    out = None
    for case in cases:
        row = literal_rows(spark, [case], "trees:bigint,share:string").withColumn("least", contain.min_count(F.col("trees"), case["share"]))
        out = row if out is None else out.unionByName(row)
    return out


QUERIES = {
    "person_maximal_tree": _maximal("tree"),
    "person_maximal_sequence": _maximal("sequence"),
    "person_maximal_ordered": _maximal("ordered"),
    "person_levels_sequence": levels_sequence,
    "person_border_sequence": _border("sequence"),
    "person_border_tree": _border("tree"),
    "encode_example": encode_example,
    "inclusion_example": inclusion_example,
    "notation_example": notation_example,
    "scope_example": scope_example,
    "threshold_example": threshold_example,
    "ancestors_cte": ancestors_cte,
}

ORACLES = {
    "person_maximal_tree": """SELECT * FROM (VALUES
      ('person|person/identity|person/identity/address|person/identity/name', 4::BIGINT, 5::BIGINT),
      ('person|person/identity|person/identity/address|person/identity/address/<street>|person/identity/address/<zipcode>', 5, 3)) v(key, k, n)""",
    "person_maximal_sequence": """SELECT * FROM (VALUES ('S:person:1|S:identity:2|S:address:3,S:name:3', 4::BIGINT, 3::BIGINT),
      ('S:person:1|S:identity:2|S:address:3|L:street:4|L:zipcode:4', 5, 3)) v(key, k, n)""",
    "person_maximal_ordered": """SELECT * FROM (VALUES ('S:person:1|S:identity:2|S:address:3|S:name:3', 4::BIGINT, 5::BIGINT),
      ('S:person:1|S:identity:2|S:address:3|L:street:4|L:zipcode:4', 5, 3)) v(key, k, n)""",
    "person_levels_sequence": "SELECT * FROM (VALUES (1::BIGINT, 6::BIGINT, 5::BIGINT), (2, 13, 3), (3, 13, 0), (4, 6, 0), (5, 1, 0)) v(k, frequent, border)",
    "person_border_sequence": """SELECT * FROM (VALUES ('L:firstname:4', 2::BIGINT), ('L:name:4', 2), ('S:company:3', 2), ('S:director:3', 2), ('S:id:3', 1),
      ('L:street:4|S:name:3', 2), ('L:zipcode:4|S:name:3', 2), ('S:address:3|S:name:3', 2)) v(key, n)""",
    "person_border_tree": """SELECT 'person|person/identity|' || p AS key, n FROM (VALUES ('person/identity/company', 2::BIGINT), ('person/identity/director', 2), ('person/identity/id', 1),
      ('person/identity/address|person/identity/address/<street>|person/identity/name', 2), ('person/identity/address|person/identity/address/<zipcode>|person/identity/name', 2)) v(p, n)""",
    "encode_example": c.by_shape_sql({"seq_text": ("'S:customer:1|S:name:2'", "'S:customer:1|S:home:2|L:country:3|S:name:2'", "'S:customer:1|S:home:2|L:country:3|L:segment:3|S:name:2'")}, "seq_text"),
    "inclusion_example": f"""SELECT tree_id, coalesce(shape = 'segment' OR tree_id = 2 AND shape = 'country', false) AS inside, count(*) AS n
      FROM (SELECT {c.CUSTOMER_SHAPE} AS shape FROM customer), (VALUES (1::BIGINT), (2)) v(tree_id) GROUP BY ALL""",
    "notation_example": "SELECT unnest(['root', 'root/address', 'root/address/city', 'root/address/street', 'root/address/zipcode', 'root/id', 'root/id/<name>', 'root/id/<firstname>']) AS path",
    "scope_example": "SELECT true AS sequence, false AS ordered, false AS tree",
    "threshold_example": "SELECT * FROM (VALUES (10::BIGINT, '0.6', 6::BIGINT), (6, '0.5', 3), (7, '0.5', 4), (1500, '0.6', 900)) v(trees, share, least)",
    "ancestors_cte": f"""WITH s AS (SELECT {c.CUSTOMER_SHAPE} AS shape, count(*) AS n FROM customer GROUP BY 1),
      d(shape, depth, nodes) AS (VALUES ('name', 1, 1), ('name', 2, 1), ('country', 1, 1), ('country', 2, 2), ('country', 3, 1), ('segment', 1, 1), ('segment', 2, 2), ('segment', 3, 2))
      SELECT k::BIGINT AS k, sum(nodes * n)::BIGINT AS pairs FROM s JOIN d USING (shape), range(0, 3) r(k) WHERE k < depth GROUP BY k""",
}
