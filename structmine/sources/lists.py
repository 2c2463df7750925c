"""Ordered sources: turns of conversations, events of sessions, lines of texts, parts of URLs."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..model import NODE


def _list_tree(root: str, labels: Column) -> Column:
    """Nodes of root⟨labels⟩."""
    top = F.struct(F.lit(0), F.lit(None).cast("int"), F.lit(1), F.lit(0), F.lit("S"), F.lit(root), F.size(labels) == 0).cast(NODE)
    rest = F.transform(labels, lambda x, i: F.struct(i + 1, F.lit(0), F.lit(2), i, F.lit("L"), x, F.lit(True)).cast(NODE))
    return F.concat(F.array(top), rest)


def turns(df: DataFrame, conversation: str = "conv_id", turn: str = "turn", role: str = "role") -> DataFrame:
    """conversation⟨role, role, ...⟩ in the order of turns."""
    rows = df.groupBy(F.col(conversation).cast("bigint").alias("tree_id")).agg(F.array_sort(F.collect_list(F.struct(turn, role))).alias("t"))
    labels = F.transform("t", lambda x: x[role])
    return rows.select(F.lit("conversations").alias("collection"), F.lit("conversations").alias("source"), "tree_id", _list_tree("conversation", labels).alias("nodes"))


def sessions(
    df: DataFrame, gap_hours: float = 8, user: str = "user_id", ts: str = "ts", kind: str = "event_type", ident: str = "event_id", mark_return: bool = False, mark_reload: bool = False
) -> DataFrame:
    """session⟨event, event, ...⟩ of each user, split where nothing happens for the gap.

    tree_id is the session's first event. mark_reload: an event like the one before it is
    labelled reload; mark_return: one like the event two before, with another between, return.
    """
    order = Window.partitionBy(user).orderBy(ts, ident)
    seconds = F.unix_micros(F.col(ts).cast("timestamp")) / 1e6
    gap = (seconds - F.lag(seconds).over(order)) > gap_hours * 3600
    numbered = df.withColumn("fresh", F.coalesce(gap, F.lit(True)).cast("int")).withColumn("session", F.sum("fresh").over(order))
    label = F.col(kind)
    inside = Window.partitionBy(user, "session").orderBy(ts, ident)
    one, two = F.lag(kind, 1).over(inside), F.lag(kind, 2).over(inside)
    if mark_return:
        label = F.when((two == F.col(kind)) & (one != F.col(kind)), F.lit("return")).otherwise(label)
    if mark_reload:
        label = F.when(one == F.col(kind), F.lit("reload")).otherwise(label)
    rows = (
        numbered.withColumn("label", label)
        .groupBy(user, "session")
        .agg(F.array_sort(F.collect_list(F.struct(ts, ident, "label"))).alias("t"))
        .select(F.col("t")[0][ident].cast("bigint").alias("tree_id"), F.transform("t", lambda x: x["label"]).alias("labels"))
    )
    return rows.select(F.lit("sessions").alias("collection"), F.lit("events").alias("source"), "tree_id", _list_tree("session", F.col("labels")).alias("nodes"))


def user_days(df: DataFrame, user: str = "user_id", ts: str = "ts", kind: str = "event_type", ident: str = "event_id") -> DataFrame:
    """user⟨day⟨event, ...⟩, ...⟩: a two-level list for each user."""
    days = df.groupBy(user, F.to_date(ts).alias("day")).agg(F.array_sort(F.collect_list(F.struct(ts, ident, kind))).alias("t"))
    users = days.groupBy(F.col(user).cast("bigint").alias("tree_id")).agg(F.array_sort(F.collect_list(F.struct("day", F.transform("t", lambda x: x[kind]).alias("kinds")))).alias("days"))
    top = F.struct(F.lit(0), F.lit(None).cast("int"), F.lit(1), F.lit(0), F.lit("S"), F.lit("user"), F.lit(False)).cast(NODE)
    # A day's number is the number of nodes before it: the root, earlier days and their events.
    day = lambda x: F.concat(
        F.array(F.struct(x["base"], F.lit(0), F.lit(2), x["place"], F.lit("L"), F.lit("day"), F.lit(False)).cast(NODE)),
        F.transform(x["kinds"], lambda k, i: F.struct(x["base"] + i + 1, x["base"], F.lit(3), i, F.lit("L"), k, F.lit(True)).cast(NODE)),
    )
    sizes = F.expr("transform(days, x -> size(x.kinds) + 1)")
    numbered = users.withColumn("sizes", sizes).withColumn(
        "days", F.expr("transform(days, (x, i) -> struct(aggregate(slice(sizes, 1, i), 1, (a, b) -> a + b) AS base, i AS place, x.kinds AS kinds))")
    )
    nodes = F.concat(F.array(top), F.flatten(F.transform("days", day)))
    return numbered.select(F.lit("user_days").alias("collection"), F.lit("events").alias("source"), "tree_id", nodes.alias("nodes"))


def text_paths(df: DataFrame, labels: DataFrame | None = None, key: str = "doc_id") -> DataFrame:
    """(collection, source, tree_id, paths) of documents: language, body with lines, table,
    licence, and labels where there are some."""
    rows = df
    if labels is not None:
        own = labels.groupBy(F.col(key).alias("_k")).agg(F.max("quality").alias("quality"), F.max("toxic").alias("toxic"))
        rows = df.join(own, df[key] == F.col("_k"), "left")
    else:
        rows = df.withColumns({"_k": F.lit(None), "quality": F.lit(None), "toxic": F.lit(None)})
    from .relational import paths

    text = F.coalesce("text", F.lit(""))
    spec = {
        "document": None,
        "document/language": F.coalesce("lang", F.lit("")) != "",
        "document/body": text != "",
        "document/body/lines": text.contains("\n"),
        "document/table": text.contains(" | "),
        "document/licence": text.rlike("(?i)licen[sc]e|all rights reserved"),
        "document/labels": F.col("_k").isNotNull(),
        "document/labels/quality": F.col("quality") == 1,
        "document/labels/toxic": F.col("toxic") == 1,
    }
    return paths(rows, "documents", F.col(key), spec, F.col("source"))


def url_paths(df: DataFrame, key: str = "page_id", url: str = "url") -> DataFrame:
    """(collection, source, tree_id, paths) of URLs; the source is the host's last two labels."""
    from .relational import paths

    u = F.col(url)
    host = F.coalesce(F.parse_url(u, F.lit("HOST")), F.lit(""))
    query = F.coalesce(F.parse_url(u, F.lit("QUERY")), F.lit(""))
    path = F.coalesce(F.parse_url(u, F.lit("PATH")), F.lit(""))
    spec = {
        "url": None,
        "url/secure": u.startswith("https:"),
        "url/subdomain": host.rlike(r"^(blog|m)\."),
        "url/query": query != "",
        "url/query/page": query.rlike("(^|&)page="),
        "url/query/ref": query.rlike("(^|&)ref="),
        "url/query/utm_source": query.rlike("(^|&)utm_source="),
        "url/fragment": F.coalesce(F.parse_url(u, F.lit("REF")), F.lit("")) != "",
        "url/html": path.endswith(".html"),
    }
    return paths(df, "urls", F.col(key), spec, F.substring_index(host, ".", -2))
