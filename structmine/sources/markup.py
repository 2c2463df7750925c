"""HTML, JSON and XML documents as trees."""

from __future__ import annotations

import json
import xml.etree.ElementTree as ElementTree
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import FOREST, NODE
from ..notation import Node
from ..notation import nodes as records

# Fixed values of HTML: elements without content, and elements whose end tag may be left out
# together with the start tags that imply it.
VOID = ["area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "source", "track", "wbr"]
MEDIA = ["audio", "canvas", "embed", "iframe", "img", "map", "object", "picture", "source", "svg", "track", "video"]
CLOSED_BY = {"p": ["p", "div", "ul", "ol", "table", "h1", "h2", "h3", "h4", "h5", "h6", "article", "footer", "nav", "section"], "li": ["li"], "tr": ["tr"], "td": ["td", "th", "tr"], "th": ["td", "th", "tr"]}

#: A comment, a whole script or style element, or a tag.
TOKEN = r"(?is)(<!--.*?-->|<(?:script|style)\b[^>]*>.*?</(?:script|style)\s*>|</?[a-z][a-z0-9]*\b[^>]*>)"


def tag_tokens(html: Column) -> Column:
    """The tags of a page as ``name`` and ``/name``, in order; scripts and styles count as one tag."""
    raw = F.regexp_extract_all(F.coalesce(html, F.lit("")), F.lit(TOKEN), 1)
    tags = F.filter(raw, lambda t: ~t.startswith("<!--"))
    return F.transform(tags, lambda t: F.lower(F.regexp_extract(t, r"^<(/?[A-Za-z][A-Za-z0-9]*)", 1)))


def html_paths(df: DataFrame, key: str = "page_id", html: str = "html", policy: str = "stack", collection: str = "pages") -> DataFrame:
    """(collection, source, tree_id, steps): the path of every element in document order.

    policy ``stack``: an end tag closes everything up to its start tag, one without a start
    tag is ignored. ``implied``: besides, a start tag closes an open element whose end tag it
    implies, and formatting elements do not nest into blocks (``b`` is closed by ``p``).
    """
    if policy not in ("stack", "implied"):
        raise ValueError(f"unknown policy {policy!r}")
    leaf = F.lit([*VOID, "script", "style"])

    def step(acc: Column, token: Column) -> Column:
        stack, out = acc["stack"], acc["out"]
        name = F.ltrim(token, F.lit("/"))
        is_end = token.startswith("/")
        up = F.regexp_replace(F.concat(stack, F.lit("/")), F.concat(F.lit("^(.*)/"), name, F.lit("/.*$")), F.lit("$1"))
        closed = F.regexp_replace(up, F.lit("/$"), F.lit(""))
        base = stack
        if policy == "implied":
            for inner, by in CLOSED_BY.items():
                cut = F.regexp_replace(base, rf"/{inner}(/b|/i|/a)*$", "")
                base = F.when(name.isin(by), cut).otherwise(base)
        opened = F.concat(base, F.lit("/"), name)
        return F.struct(
            F.when(is_end, closed).when(F.array_contains(leaf, name), base).otherwise(opened).alias("stack"),
            F.when(is_end, out).otherwise(F.concat(out, F.array(opened.substr(F.lit(2), F.length(opened))))).alias("out"),
        )

    start = F.struct(F.lit("").alias("stack"), F.array().cast("array<string>").alias("out"))
    steps = F.aggregate(tag_tokens(F.col(html)), start, step, lambda acc: acc["out"])
    return df.select(F.lit(collection).alias("collection"), F.lit("pages").alias("source"), F.col(key).cast("bigint").alias("tree_id"), steps.alias("steps"))


def html(df: DataFrame, key: str = "page_id", html: str = "html", policy: str = "stack") -> DataFrame:
    """A forest of pages: children are members of lists, in document order."""
    paths = html_paths(df, key, html, policy)
    # An element's parent is the last element before it whose path is its own without the last step.
    numbered = F.expr(
        """transform(steps, (p, i) -> named_struct('id', i, 'parent', cast(nullif(array_max(transform(filter(sequence(0, i), j -> j < i
             AND steps[j] = substring(p, 1, length(p) - length(substring_index(p, '/', -1)) - 1)), j -> j)), -1) AS int),
             'depth', size(split(p, '/')), 'ord', i, 'kind', CASE WHEN instr(p, '/') = 0 THEN 'S' ELSE 'L' END,
             'label', substring_index(p, '/', -1), 'is_leaf', true))"""
    )
    from ..model import leaf_flags

    found = paths.withColumn("nodes", numbered.cast(f"array<{NODE}>")).drop("steps")
    return found.withColumn("nodes", leaf_flags(F.col("nodes")))


def _document_tree(value, label: str) -> Node:
    """Objects are sets, arrays are lists; null, empty text and empty arrays are absent."""
    node = Node(label)
    if isinstance(value, dict):
        node.inner = "S"
        for name in sorted(value):
            if value[name] not in (None, "", [], {}):
                node.children.append(_document_tree(value[name], name))
    elif isinstance(value, list):
        node.inner = "L"
        for x in value:
            child = _document_tree(x, "item")
            child.kind = "L"
            node.children.append(child)
    return node


def _element_tree(element: ElementTree.Element, listed: bool) -> Node:
    node = Node(element.tag.rpartition("}")[2], "L" if listed else "S", "L")
    for name in sorted(element.attrib):
        node.children.append(Node(f"@{name}", "L"))
    node.children += [_element_tree(c, True) for c in element]
    return node


def _parsed(df: DataFrame, key: str, text: str, collection: str, build) -> DataFrame:
    rows = df.select(F.lit(collection).alias("collection"), F.lit(collection).alias("source"), F.col(key).cast("bigint").alias("tree_id"), F.col(text).alias("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            trees = [records(build(t)) if t else None for t in batch.column("text").to_pylist()]
            kind = pa.list_(pa.struct([("id", pa.int32()), ("parent", pa.int32()), ("depth", pa.int32()), ("ord", pa.int32()), ("kind", pa.string()), ("label", pa.string()), ("is_leaf", pa.bool_())]))
            yield pa.RecordBatch.from_arrays([*(batch.column(i) for i in range(3)), pa.array(trees, kind)], ["collection", "source", "tree_id", "nodes"])

    return rows.mapInArrow(run, FOREST)


def json_documents(df: DataFrame, key: str, text: str, root: str = "object", collection: str = "json") -> DataFrame:
    """A forest of JSON texts; a text that does not parse is a bare root."""

    def build(t: str) -> Node:
        try:
            return _document_tree(json.loads(t), root)
        except ValueError:
            return Node(root)

    return _parsed(df, key, text, collection, build)


def xml_documents(df: DataFrame, key: str, text: str, collection: str = "xml") -> DataFrame:
    """A forest of XML texts; attributes come first as @name; a text that does not parse has no nodes."""

    def build(t: str) -> Node:
        try:
            return _element_tree(ElementTree.fromstring(t), False)
        except ElementTree.ParseError:
            return Node(None)

    return _parsed(df, key, text, collection, build)


def drop_media(forest: DataFrame, tags: list[str] | None = None) -> DataFrame:
    """Without media elements and everything below them."""
    return drop_labels(forest, tags or MEDIA)


def drop_paths(forest: DataFrame, paths: list[str]) -> DataFrame:
    """Without the substructures at these label paths (as ``model.paths`` writes them)."""
    return _by_path(forest, lambda p: ~F.exists(F.lit(paths), lambda x: (p == x) | p.startswith(F.concat(x, F.lit("/")))))


def keep_paths(forest: DataFrame, paths: list[str]) -> DataFrame:
    """Only the substructures at these label paths, and what leads there."""
    near = lambda p: F.exists(F.lit(paths), lambda x: (p == x) | p.startswith(F.concat(x, F.lit("/"))) | F.concat(x, F.lit("/")).startswith(F.concat(p, F.lit("/"))))
    return _by_path(forest, near)


def _by_path(forest: DataFrame, wanted) -> DataFrame:
    """Nodes whose path is wanted; a condition that holds for a path must hold for what leads there."""
    from ..model import leaf_flags, node_paths

    some = F.coalesce("nodes", F.array().cast(f"array<{NODE}>"))
    kept = F.transform(F.filter(F.arrays_zip(some.alias("n"), node_paths(some).alias("p")), lambda x: wanted(x["p"])), lambda x: x["n"])
    return forest.withColumn("nodes", kept).withColumn("nodes", leaf_flags(F.col("nodes")))


def drop_labels(forest: DataFrame, labels: list[str], max_depth: int | None = None) -> DataFrame:
    """Without nodes of these labels, nodes below them, and nodes deeper than ``max_depth``.

    In depth-first order a dropped node's descendants are those that follow it at greater
    depth, so one walk with the depth of the last dropped node is enough.
    """
    bad = F.lit(labels)
    walked = F.aggregate(
        F.coalesce("nodes", F.array().cast(f"array<{NODE}>")),
        F.struct(F.lit(2**30).alias("cut"), F.array().cast(f"array<{NODE}>").alias("out")),
        lambda acc, n: F.when(n["depth"] > acc["cut"], acc).otherwise(
            F.when(
                F.array_contains(bad, F.coalesce(n["label"], F.lit(""))) | (F.lit(max_depth is not None) & (n["depth"] > F.lit(max_depth or 0))),
                F.struct(n["depth"].alias("cut"), acc["out"].alias("out")),
            ).otherwise(F.struct(F.lit(2**30).alias("cut"), F.concat(acc["out"], F.array(n)).alias("out")))
        ),
        lambda acc: acc["out"],
    )
    from ..model import leaf_flags

    return forest.withColumn("nodes", walked).withColumn("nodes", leaf_flags(F.col("nodes")))
