"""Helpers of the registered queries, and generators of their SQL oracles."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans import encode, mining
from ..plans.mining import MiningResult
from ..session import table
from ..sources import lists, relational

COLS = ["collection", "key", "k", "n"]


def tidy(df: DataFrame) -> DataFrame:
    """Integers as bigint, so that they compare with SQL's counts."""
    return df.select(*(F.col(c).cast("bigint").alias(c) if t in ("int", "smallint", "tinyint") else F.col(c) for c, t in df.dtypes))


def rows_of(patterns: DataFrame) -> DataFrame:
    return tidy(patterns.select(*COLS))


# Presence of each path as a SQL condition that Spark and DuckDB read alike; None: always there.
CAPTAIN = {"captain": None, "captain/certificate": "c_custkey % 5 >= 2", "captain/country": "c_custkey % 5 < 3", "captain/name": None}
CAPTAIN_25 = CAPTAIN | {"captain/certificate": "c_custkey % 5 >= 1"}
CAPTAIN_AFTER = CAPTAIN | {"captain/country": None}
ORDER = {
    "order": None,
    "order/lines": "n_lines > 0",
    "order/lines/<line>": "n_lines > 0",
    "order/lines/<line>/discount": "discounts > 0",
    "order/lines/<line>/returned": "returns > 0",
    "order/lines/<line>/tax": "taxes > 0",
    "order/priority": None,
    "order/status": None,
}
PART = {"part": None, "part/brand": None, "part/name": None, "part/price": "p_retailprice > 1000", "part/size": "p_size >= 8"}
SUPPLIER = {"supplier": None, "supplier/balance": "s_acctbal > 0", "supplier/country": None, "supplier/name": None}
BUILDER = {"builder": None, "builder/large": "large > 0", "builder/parts": "parts > 1", "builder/small": "small > 0"}
CUSTOMER = {"customer": None, "customer/balance": "c_acctbal > 0", "customer/country": None, "customer/name": None, "customer/segment": "c_mktsegment <> 'BUILDING'"}
DOCUMENT = {
    "document": None,
    "document/body": "coalesce(text, '') <> ''",
    "document/body/lines": "contains(text, chr(10))",
    "document/labels": "l_id IS NOT NULL",
    "document/labels/quality": "quality = 1",
    "document/labels/toxic": "toxic = 1",
    "document/language": "coalesce(lang, '') <> ''",
    "document/licence": "contains(lower(text), 'license') OR contains(lower(text), 'licence') OR contains(lower(text), 'all rights reserved')",
    "document/table": "contains(text, ' | ')",
}

ORDER_SQL = """SELECT o_orderkey, o_custkey, o_orderstatus, coalesce(n_lines, 0) AS n_lines, discounts, taxes, returns FROM orders LEFT JOIN (
  SELECT l_orderkey, count(*) AS n_lines, sum(CASE WHEN l_discount > 0 THEN 1 ELSE 0 END) AS discounts,
         sum(CASE WHEN l_tax > 0 THEN 1 ELSE 0 END) AS taxes, sum(CASE WHEN l_returnflag = 'R' THEN 1 ELSE 0 END) AS returns
  FROM lineitem GROUP BY l_orderkey) ON l_orderkey = o_orderkey"""
BUILDER_SQL = "SELECT p_brand, count(*) AS parts, sum(CASE WHEN p_size < 10 THEN 1 ELSE 0 END) AS small, sum(CASE WHEN p_size > 49 THEN 1 ELSE 0 END) AS large FROM part GROUP BY p_brand"
DOCUMENT_SQL = """SELECT documents.*, l.l_id, l.quality, l.toxic FROM documents LEFT JOIN (
  SELECT doc_id AS l_id, max(quality) AS quality, max(toxic) AS toxic FROM labels GROUP BY doc_id) l ON l.l_id = documents.doc_id"""


def sources(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    """The row sets under the conditions above."""
    t = lambda name: table(spark, sf_dir, name)
    lines = t("lineitem").groupBy("l_orderkey").agg(
        F.count(F.lit(1)).alias("n_lines"), F.count_if(F.col("l_discount") > 0).alias("discounts"), F.count_if(F.col("l_tax") > 0).alias("taxes"), F.count_if(F.col("l_returnflag") == "R").alias("returns")
    )
    orders = t("orders").select("o_orderkey", "o_custkey", "o_orderstatus").join(lines, F.col("o_orderkey") == F.col("l_orderkey"), "left").fillna(0, ["n_lines"])
    builders = t("part").groupBy("p_brand").agg(F.count(F.lit(1)).alias("parts"), F.count_if(F.col("p_size") < 10).alias("small"), F.count_if(F.col("p_size") > 49).alias("large"))
    labels = t("labels").groupBy(F.col("doc_id").alias("l_id")).agg(F.max("quality").alias("quality"), F.max("toxic").alias("toxic"))
    docs = t("documents").join(labels, F.col("doc_id") == F.col("l_id"), "left")
    return {"customer": t("customer"), "orders": orders, "part": t("part"), "supplier": t("supplier"), "builders": builders, "documents": docs}


def by_conditions(df: DataFrame, collection: str, key: Column, spec: dict[str, str | None], source: Column | None = None) -> DataFrame:
    return relational.paths(df, collection, key, {p: None if c is None else F.expr(c) for p, c in spec.items()}, source)


def captains(spark: SparkSession, sf_dir: str, spec: dict = CAPTAIN) -> DataFrame:
    return by_conditions(table(spark, sf_dir, "customer"), "captains", F.col("c_custkey"), spec)


def customer_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers as trees: a name for all, for some a home as a list of country and segment."""
    home = {"?": F.expr("c_custkey % 5 < 3"), "<>": None, "country": None, "segment": F.expr("c_mktsegment <> 'BUILDING'")}
    return relational.forest(table(spark, sf_dir, "customer"), "customers", F.col("c_custkey"), {"home": home, "name": None}, "customer")


# SQL: a customer's shape in that forest.
CUSTOMER_SHAPE = "CASE WHEN c_custkey % 5 >= 3 THEN 'name' WHEN c_mktsegment <> 'BUILDING' THEN 'segment' ELSE 'country' END"


def by_shape_sql(columns: dict[str, tuple], groups: str) -> str:
    """Customers counted by what their shape (name, country, segment) has in each column."""
    cases = ", ".join(f"CASE {CUSTOMER_SHAPE} WHEN 'name' THEN {v[0]} WHEN 'country' THEN {v[1]} ELSE {v[2]} END AS {k}" for k, v in columns.items())
    return f"SELECT {groups}, count(*) AS n FROM (SELECT {cases} FROM customer) GROUP BY ALL"


def order_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    return by_conditions(sources(spark, sf_dir)["orders"], "orders", F.col("o_orderkey"), ORDER)


def document_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    return by_conditions(sources(spark, sf_dir)["documents"], "documents", F.col("doc_id"), DOCUMENT, F.col("source"))


def snapshot(rows: DataFrame) -> DataFrame:
    """Rows with paths as snapshot rows."""
    return rows.select("collection", "source", "tree_id", F.array_join(F.array_sort("paths"), "|").alias("text"))


def mined(rows: DataFrame, support: str, **options) -> MiningResult:
    return mining.mine(encode.path_shapes(rows), support, "tree", **options)


def url_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lists.url_paths(table(spark, sf_dir, "pages"))


# DuckDB: a presence mask for each tree, and everything else from masks.


def mask_sql(frm: str, spec: dict[str, str | None], where: str = "") -> str:
    """SELECT mask: bit i for the i-th path in order; a path counts only with its ancestors."""
    names = sorted(spec)

    def met(path: str) -> str:
        parts = path.split("/")
        own = [spec["/".join(parts[:i])] for i in range(1, len(parts) + 1) if spec.get("/".join(parts[:i]))]
        return " AND ".join(f"coalesce({c}, false)" for c in own) or "true"

    bits = " + ".join(f"CASE WHEN {met(p)} THEN {1 << i} ELSE 0 END" for i, p in enumerate(names))
    return f"SELECT ({bits})::BIGINT AS mask FROM ({frm}) src {where}"


def key_sql(spec: dict, mask: str = "c") -> str:
    return "concat_ws('|', " + ", ".join(f"CASE WHEN {mask} & {1 << i} > 0 THEN '{p}' END" for i, p in enumerate(sorted(spec))) + ")"


def frequent_sql(masks: str, spec: dict, pct: str, closed: bool = True) -> str:
    """WITH clauses t (mask), sup (c, n) and f (frequent c, n, trees) over all parent-closed subsets."""
    names = sorted(spec)
    rules = [f"(c & {1 << i} = 0 OR c & {1 << names.index(p.rpartition('/')[0])} > 0)" for i, p in enumerate(names) if "/" in p] if closed else []
    where = " AND ".join(rules) or "true"
    return f"""t AS ({masks}), cand AS (SELECT c FROM range(1, {1 << len(names)}) r(c) WHERE {where}),
w AS (SELECT mask, count(*) AS weight FROM t GROUP BY mask),
sup AS (SELECT c, sum(weight)::BIGINT AS n FROM cand JOIN w ON mask & c = c GROUP BY c),
f AS (SELECT c, n FROM sup WHERE n * 100 >= {pct} * (SELECT count(*) FROM t))"""


MAXIMAL = "NOT EXISTS (SELECT 1 FROM f g WHERE g.c <> f.c AND g.c & f.c = f.c)"


def maximal_sql(collection: str, masks: str, spec: dict, pct: str) -> str:
    return f"WITH {frequent_sql(masks, spec, pct)} SELECT '{collection}' AS collection, {key_sql(spec)} AS key, bit_count(c)::BIGINT AS k, n FROM f WHERE {MAXIMAL}"


def items_sql(collection: str, masks: str, spec: dict) -> str:
    parts = [f"SELECT '{p}' AS item, count(*) FILTER (mask & {1 << i} > 0) AS n FROM t" for i, p in enumerate(sorted(spec))]
    return f"WITH t AS ({masks}) SELECT '{collection}' AS collection, item, n FROM ({' UNION ALL '.join(parts)}) WHERE n > 0"
