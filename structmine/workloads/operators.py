"""Operator workloads: one query for each kind of operation that users of the method need."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .. import graph, model
from ..functions import registered
from ..operators import patterns
from ..plans import encode, mining, store
from ..session import frozen, literal_rows, table
from ..sources import lists, markup, relational
from ..streaming import views
from . import common as c
from .common import CAPTAIN, DOCUMENT, ORDER
from .evolution import captains as captains_change
from .evolution import scratch
from .mining_tables import _FIVE_MASKS, _PATHS, MASKS, URL, five, pages_paths



def _count():
    return F.count(F.lit(1)).alias("n")


def orders_mined(spark, sf):
    return c.mined(c.order_paths(spark, sf), "0.6")


def occurrences(spark, sf):
    found = orders_mined(spark, sf).frequent
    return patterns.occurrences(found, c.order_paths(spark, sf)).groupBy("key").agg(_count())


def matching_trees(spark, sf):
    """Orders that hold one given structure."""
    want = literal_rows(spark, [{"collection": "orders", "key": "q", "items": ["order", "order/lines", "order/lines/<line>", "order/lines/<line>/returned"]}], "collection:string,key:string,items:array<string>")
    return patterns.occurrences(want, c.order_paths(spark, sf)).select("tree_id")


def classify_trees(spark, sf):
    rows = c.captains(spark, sf)
    return patterns.classify(rows, c.mined(rows, "0.6").maximal()).groupBy("key").agg(_count())


def shared_patterns(spark, sf):
    """Structures below the root that customers and suppliers share, frequent at 85 %."""
    rows = five(spark, sf).filter(F.col("collection").isin("customer", "supplier"))
    same_root = rows.withColumn("paths", F.transform("paths", lambda p: F.regexp_replace(p, "^[a-z]+", "party")))
    return patterns.shared(c.mined(same_root, "0.85").frequent, "customer", "supplier")


def graph_document(spark, sf):
    return patterns.graph_xml(c.mined(c.captains(spark, sf), "0.6"), date="2024-01-01", colour="blue")


def lattice_edges(spark, sf):
    return patterns.lattice_edges(c.mined(c.captains(spark, sf), "0.6")).select("key", "sub")


def view_proposals(spark, sf):
    return patterns.views(c.mined(c.captains(spark, sf), "0.6").maximal()).select(F.array_join("columns", ",").alias("columns"))


def maximal_anti(spark, sf):
    found = orders_mined(spark, sf).frequent
    return c.tidy(mining.maximal(found, "tree").groupBy("k").agg(_count()))


def largest(spark, sf):
    return c.rows_of(c.mined(c.captains(spark, sf), "0.6").maximal("largest"))


def prune_semi(spark, sf):
    """Second-level candidates that survive pruning, with their counts."""
    own = encode.path_shapes(c.captains(spark, sf))
    items = mining.item_counts(own).withColumn("frequent", F.lit(True))
    new = mining.grow(mining.first_level(items, "tree"), items.select("collection", "item", "frequent"), "tree", 2)
    return mining.counted(new.select(*mining.PATTERN), own, "tree").select("key", "n")


def graph_orders(spark, sf):
    """The graph document of the orders' lattice at 85 %, read back from its XML."""
    doc = patterns.graph_xml(c.mined(c.order_paths(spark, sf), "0.85"))
    read = lambda what: F.expr(f"xpath(xml, '/graphs/graph/node/{what}')")
    rows = doc.select(F.explode(F.arrays_zip(read("label/text()").alias("key"), read("data/@count").alias("n"), read("data/@status").alias("status"))).alias("x"))
    return rows.select("x.key", F.col("x.n").cast("bigint").alias("n"), "x.status")


def index_columns(spark, sf):
    """Paths worth an index: leaves of the maximal structures of captains."""
    return patterns.index_columns(c.mined(c.captains(spark, sf), "0.6").maximal()).select("item", "patterns", "n")


def decoded_patterns(spark, sf):
    """Maximal structures of the customers' trees as bracket texts, and that their codes are trees."""
    out = []
    for reading in ("tree", "sequence"):
        own = frozen(encode.shapes(c.customer_forest(spark, sf), reading))
        found = mining.mine(own, "0.55", reading).maximal()
        for r in found.select("key").collect():
            out.append({"reading": reading, "text": encode.render(r.key, reading, strip_common_root=True), "valid": reading == "tree" or encode.decodes(r.key)})
    return literal_rows(spark, out, "reading:string,text:string,valid:boolean")


def _few_trees(spark):
    return model.from_notation(spark, {1: "r: {b, a, b, x: <p: {q}, p: {q}, p: {s}>}", 2: "r: {c: {b, a}, c: {a, b}}"})


def sibling_normal_form(spark, sf):
    """Sets sorted with repeats dropped, lists as they are."""
    nodes = model.exploded(model.normalise(_few_trees(spark)))
    return nodes.groupBy("tree_id").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("node_id", "label"))), lambda x: x["label"]), " ").alias("labels"))


def repeated_siblings(spark, sf):
    """The three policies for repeated siblings: numbers of nodes that stay."""
    out = None
    for mode in ("none", "runs", "union"):
        part = model.collapse(_few_trees(spark), mode).select(F.lit(mode).alias("mode"), "tree_id", F.size("nodes").cast("bigint").alias("nodes"))
        out = part if out is None else out.unionByName(part)
    return out


def common_root(spark, sf):
    """Customers' trees hung below a common root: trees by root, depth and number of nodes."""
    rows = model.exploded(model.with_root(c.customer_forest(spark, sf), "all"))
    trees = rows.groupBy("tree_id").agg(F.max_by("label", -F.col("node_id")).alias("root"), F.max("depth").cast("bigint").alias("depth"), F.count(F.lit(1)).alias("nodes"))
    return trees.groupBy("root", "depth", "nodes").agg(_count())


def kept_paths(spark, sf):
    """The interest filter by path: of customers only their homes, without the segments."""
    rows = markup.drop_paths(markup.keep_paths(c.customer_forest(spark, sf), ["customer/home"]), ["customer/home/<segment>"])
    return rows.groupBy(F.array_join(model.paths(F.col("nodes")), "|").alias("paths")).agg(_count())


def tree_ids(spark, sf):
    """Stable identifiers: one integer key is the identifier, others are hashed with their source."""
    one = relational.assign_id(table(spark, sf, "customer"), ["c_custkey"])
    two = relational.assign_id(table(spark, sf, "lineitem").select("l_orderkey", "l_linenumber").distinct(), ["l_orderkey", "l_linenumber"], "lines")
    return one.agg(F.count_if(F.col("tree_id") == F.col("c_custkey")).alias("same")).join(two.agg(F.count_distinct("tree_id").alias("lines")))


def stored_forest(spark, sf):
    """A forest written by collection and read back."""
    path = scratch(spark, "forest")
    store.save_forest(lists.turns(table(spark, sf, "conversations")), path)
    return spark.read.parquet(path).select("collection", F.explode("nodes").alias("n")).groupBy("collection", F.col("n.label").alias("label")).agg(_count())


def nested_orders(spark, sf):
    """Orders with their lines as nested documents: what has no value is absent."""
    line = F.struct(F.expr("nullif(l_discount, 0)").alias("discount"), F.expr("nullif(l_tax, 0)").alias("tax"), F.when(F.col("l_returnflag") == "R", F.lit(True)).alias("returned"))
    lines = table(spark, sf, "lineitem").groupBy("l_orderkey").agg(F.collect_list(line).alias("lines"))
    rows = table(spark, sf, "orders").join(lines, F.col("o_orderkey") == F.col("l_orderkey"), "left")
    text = F.to_json(F.struct(F.col("o_orderpriority").alias("priority"), F.col("o_orderstatus").alias("status"), "lines"))
    return markup.json_documents(rows.select("o_orderkey", text.alias("text")), "o_orderkey", "text", "order", "orders")


def orders_nested_85(spark, sf):
    """Maximal structures of nested orders at 85 %, repeated lines merged."""
    return c.rows_of(mining.mine(encode.shapes(model.collapse(nested_orders(spark, sf), "union")), "0.85").maximal())


def orders_nested_60(spark, sf):
    return c.rows_of(mining.mine(encode.shapes(model.collapse(nested_orders(spark, sf), "union")), "0.6").maximal())


def orders_lines_kept(spark, sf):
    """The same with every line kept: itemset sequences with repeats, at 85 %."""
    return c.rows_of(mining.mine(encode.shapes(nested_orders(spark, sf), "sequence"), "0.85", "sequence").maximal())


def unroll_lines(spark, sf):
    """Lines with their parts, suppliers, nations and regions as a graph, shared nodes copied."""
    t = lambda name: table(spark, sf, name)
    tag = lambda sign, *cols: F.concat_ws(":", F.lit(sign), *cols)
    line = tag("l", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")
    edge = lambda rows, a, b, label: rows.select(a.alias("src"), b.alias("dst"), F.lit(label).alias("label")).distinct()
    edges = edge(t("lineitem"), tag("o", "l_orderkey"), line, "line")
    for rows, a, b, label in (
        (t("lineitem"), line, tag("p", "l_partkey"), "part"),
        (t("lineitem"), line, tag("s", "l_suppkey"), "supplier"),
        (t("supplier"), tag("s", "s_suppkey"), tag("n", "s_nationkey"), "nation"),
        (t("nation"), tag("n", "n_nationkey"), tag("r", "n_regionkey"), "region"),
    ):
        edges = edges.unionByName(edge(rows, a, b, label))
    found = graph.unroll(frozen(edges), t("orders").select(tag("o", "o_orderkey").alias("root")), 6)
    return c.tidy(found.groupBy("depth", F.regexp_replace("path", "^[^/]*", "order").alias("path")).agg(_count()))


def page_links(spark, sf):
    """Hosts, their pages, and the links of the pages: a graph that leads back where a page links to itself."""
    host, path = F.regexp_extract("url", "^[a-z]+://([^/?#]+)", 1), F.regexp_extract("url", "^[a-z]+://[^/?#]+([^?#]*)", 1)
    own = table(spark, sf, "pages").select(host.alias("host"), path.alias("path"), F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1).alias("links"))
    pages = own.select(F.col("host").alias("src"), F.concat("host", "path").alias("dst"), F.col("path").alias("label")).distinct()
    links = own.select(F.concat("host", "path").alias("src"), "host", F.explode("links").alias("label")).select("src", F.concat("host", "label").alias("dst"), "label").distinct()
    found = graph.unroll(frozen(pages.unionByName(links)), own.select(F.col("host").alias("root")).distinct(), 3)
    return c.tidy(found.groupBy("depth").agg(_count()))


def embedding_labels(spark, sf):
    return table(spark, sf, "embeddings").groupBy(F.col("label").cast("bigint").alias("label")).agg(_count())


def benchmark_documents(spark, sf):
    """Benchmark texts as a further source of documents: structures by source."""
    texts = table(spark, sf, "benchmark").select(F.col("item_id").alias("doc_id"), "text", F.lit(None).cast("string").alias("lang"), F.lit("benchmark").alias("source"))
    rows = lists.text_paths(texts).unionByName(lists.text_paths(table(spark, sf, "documents")))
    return rows.filter("source = 'benchmark'").groupBy(F.array_join("paths", "|").alias("key")).agg(_count())


def text_tree_support(spark, sf):
    """Items of documents whose trees the text source builds."""
    own = encode.path_shapes(lists.text_paths(table(spark, sf, "documents"), table(spark, sf, "labels")))
    return mining.item_counts(own).select("collection", "item", "n")


def relational_forest(spark, sf):
    """Nations as trees from nested rows: items of the tree reading."""
    spec = {"key": None, "names": {"?": F.col("n_name").isNotNull(), "<>": None, "full": None, "short": F.length("n_name") < 7}}
    rows = relational.forest(table(spark, sf, "nation"), "nations", F.col("n_nationkey"), spec, "nation")
    return mining.item_counts(encode.shapes(rows)).select("item", "n")


def exactness(spark, sf):
    """The customers' trees against brute force over their distinct structures, in both readings."""
    from ..operators import measures
    from ..plans.baseline import enumerate_patterns

    out = None
    for reading in ("tree", "sequence"):
        own = frozen(encode.shapes(c.customer_forest(spark, sf), reading))
        rows = [([list(s) for s in r.seq], r.weight) for r in own.collect()]
        truth = [{"collection": "customers", "key": k, "n": n} for k, (n, _) in enumerate_patterns(rows, "0.5", reading).items()]
        part = measures.exactness(mining.mine(own, "0.5", reading).lattice, literal_rows(spark, truth, "collection:string,key:string,n:bigint"))
        out = part if out is None else out.unionByName(part)
    return out


def sql_mine_frequent(spark, sf):
    """Mining called from SQL: frequent structures of captains at 60 %."""
    registered.register(spark)
    encode.path_shapes(c.captains(spark, sf)).createOrReplaceTempView("captain_shapes")
    return c.tidy(spark.sql("SELECT * FROM mine_frequent(TABLE(SELECT collection, weight, items FROM captain_shapes) PARTITION BY (collection), '0.6')"))


def stream_first_seen(spark, sf):
    """One row for each user and type within the watermark of a stream that is read twice over."""
    out = scratch(spark, "stream")
    events = spark.readStream.schema(table(spark, sf, "events").schema).parquet(f"{sf}/events*.parquet")
    twice = events.unionByName(events)
    query = views.first_seen(twice, ["event_id"]).writeStream.format("parquet").option("checkpointLocation", f"{out}/progress").trigger(availableNow=True).start(f"{out}/rows")
    query.awaitTermination()
    return spark.read.parquet(f"{out}/rows").groupBy("event_type").agg(_count())


def stream_late_rows(spark, sf):
    """Rows that come after the watermark has passed them go aside, batch by batch.

    The newer half of the days comes first, so the older half is late, to the last row.
    """
    inbox, out = scratch(spark, "inbox"), scratch(spark, "late")
    events = table(spark, sf, "events")
    middle = F.lit("2024-01-16").cast("date")
    for k, part in enumerate((F.to_date("ts") >= middle, F.to_date("ts") < middle)):
        events.filter(part).coalesce(1).write.mode("append").parquet(f"{inbox}/{k}")
    return views.aside_late(spark, [f"{inbox}/0", f"{inbox}/1"], events.schema, out).groupBy("event_type").agg(_count())


def scan_pages(spark, sf):
    return table(spark, sf, "pages").select(F.count(F.lit(1)).alias("pages"), F.sum(F.length("html").cast("bigint")).alias("chars"))


def scan_json(spark, sf):
    """Shapes of the events' JSON properties, parsed natively."""
    keys = F.json_object_keys("props")
    return table(spark, sf, "events").groupBy(F.array_join(keys, "|").alias("shape")).agg(_count())


def json_paths(spark, sf):
    """Paths of nested JSON documents of customers, some of which do not parse: trees by path."""
    text = F.expr("""CASE WHEN c_custkey % 7 = 0 THEN 'not json' ELSE to_json(named_struct('account', named_struct('country', c_nationkey, 'marks', array(c_custkey % 5, 2)),
      'segment', CASE WHEN c_custkey % 5 < 3 THEN c_mktsegment ELSE '' END)) END""")
    forest = markup.json_documents(table(spark, sf, "customer").select("c_custkey", text.alias("t")), "c_custkey", "t")
    return forest.select(F.explode(model.paths(F.col("nodes"))).alias("path")).groupBy("path").agg(_count())


def scan_xml(spark, sf):
    texts = [{"id": 1, "t": "<a x='1'><b/><c><d/></c></a>"}, {"id": 2, "t": "<a><b/></a>"}]
    forest = markup.xml_documents(literal_rows(spark, texts, "id:bigint,t:string"), "id", "t")
    return forest.select(F.explode(model.paths(F.col("nodes"))).alias("path")).groupBy("path").agg(_count())


def filter_media(spark, sf):
    """Media elements of pages go with everything below them: pages by what paths stay."""
    forest = markup.drop_media(markup.html(table(spark, sf, "pages")))
    return forest.select(F.explode(model.paths(F.col("nodes"))).alias("path")).groupBy("path").agg(_count())


def project_paths(spark, sf):
    """Paths of pages down to depth three."""
    few = F.filter(F.array_distinct("steps"), lambda p: F.size(F.split(p, "/")) <= 3)
    return pages_paths(spark, sf).select(F.explode(few).alias("path")).groupBy("path").agg(_count())


def join_edges(spark, sf):
    """Shared nodes copied: customer, nation and region as edges, joined parent to child."""
    nodes = table(spark, sf, "customer").join(table(spark, sf, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(table(spark, sf, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return nodes.groupBy("r_name", "n_name").agg(_count())


def unroll_shared(spark, sf):
    """Nations below regions and customers' segments below nations, as unrolled paths."""
    nation = table(spark, sf, "nation")
    edges = nation.select(F.concat(F.lit("r"), "n_regionkey").alias("src"), F.concat(F.lit("n"), "n_nationkey").alias("dst"), F.col("n_name").alias("label"))
    seg = table(spark, sf, "customer").select(F.concat(F.lit("n"), "c_nationkey").alias("src"), F.col("c_mktsegment").alias("dst"), F.col("c_mktsegment").alias("label")).distinct()
    roots = table(spark, sf, "region").select(F.concat(F.lit("r"), "r_regionkey").alias("root"))
    return c.tidy(graph.unroll(edges.unionByName(seg), roots, 3).groupBy("root", "depth").agg(_count()))


def unroll_cycle(spark, sf):
    edges = literal_rows(spark, [{"src": "a", "dst": "b", "label": "b"}, {"src": "b", "dst": "c", "label": "c"}, {"src": "c", "dst": "a", "label": "a"}], "src:string,dst:string,label:string")
    return graph.unroll(edges, literal_rows(spark, [{"root": "a"}], "root:string"), 9).select("path")


def graph_components(spark, sf):
    edges = table(spark, sf, "nation").select(F.concat(F.lit("r"), "n_regionkey").alias("src"), F.concat(F.lit("n"), "n_nationkey").alias("dst"))
    return graph.components(edges).groupBy("component").agg(_count())


def join_bcast_items(spark, sf):
    """Item dictionary (a row for each path, broadcast if the optimizer finds it small) joined back to trees."""
    rows = c.order_paths(spark, sf)
    ids = encode.dictionary(encode.path_shapes(rows)).select("item", "trees")
    return rows.select(F.explode("paths").alias("item")).join(ids, "item").groupBy("item", "trees").agg(_count())


def ancestor_range(spark, sf):
    """Ancestors by intervals of depth-first numbers: a theta join within each tree; customers by their pairs."""
    nodes = model.exploded(c.customer_forest(spark, sf)).select("tree_id", "node_id", "depth")
    after = nodes.alias("a").join(nodes.alias("b"), (F.col("a.tree_id") == F.col("b.tree_id")) & (F.col("b.node_id") > F.col("a.node_id")) & (F.col("b.depth") <= F.col("a.depth")), "left")
    last = after.groupBy(F.col("a.tree_id").alias("tree_id"), F.col("a.node_id").alias("node_id")).agg((F.coalesce(F.min("b.node_id"), F.lit(2**30)) - 1).alias("last"))
    pairs = last.alias("x").join(nodes.alias("y"), (F.col("x.tree_id") == F.col("y.tree_id")) & F.col("y.node_id").between(F.col("x.node_id"), F.col("x.last")))
    return pairs.groupBy(F.col("x.tree_id").alias("tree_id")).agg(F.count(F.lit(1)).alias("pairs")).groupBy("pairs").agg(_count())


def interval_join(spark, sf):
    """Events that fall into each order-free day tick: a join by range on a day bucket."""
    events = table(spark, sf, "events").select("ts", F.to_date("ts").alias("day"))
    ticks = events.select("day").distinct().withColumns({"opens": F.col("day").cast("timestamp_ntz") + F.expr("INTERVAL 6 HOURS"), "closes": F.col("day").cast("timestamp_ntz") + F.expr("INTERVAL 18 HOURS")})
    return events.join(ticks, "day").filter((F.col("ts") >= F.col("opens")) & (F.col("ts") < F.col("closes"))).groupBy(F.col("day").cast("string").alias("day")).agg(_count())


def delta_full_outer(spark, sf):
    change = captains_change(spark, sf)
    return change.delta.groupBy("op").agg(_count())


def support_items(spark, sf):
    rows = c.order_paths(spark, sf).select("tree_id", F.explode("paths").alias("item"))
    return rows.groupBy("item").agg(F.count_distinct("tree_id").alias("n"))


def approx_shapes(spark, sf):
    """Approximate against exact number of shapes, within five per cent."""
    own = c.snapshot(c.order_paths(spark, sf))
    got = own.agg(F.approx_count_distinct("text", 0.02).alias("a"), F.count_distinct("text").alias("e"))
    return got.select((F.abs(F.col("a") - F.col("e")) <= F.col("e") * 0.05).alias("close"))


def support_rollup(spark, sf):
    rows = table(spark, sf, "documents")
    return rows.rollup("source", "lang").agg(_count())


def support_cube(spark, sf):
    rows = table(spark, sf, "customer").withColumns({"country": F.expr(CAPTAIN["captain/country"]), "certificate": F.expr(CAPTAIN["captain/certificate"])})
    rows = rows.select(F.col("country").cast("string"), F.col("certificate").cast("string"))
    return rows.cube("country", "certificate").agg(_count())


def sibling_order(spark, sf):
    """Place of each line among its order's lines, ties broken by all columns."""
    order = ["l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_quantity", "l_extendedprice"]
    ranked = table(spark, sf, "lineitem").withColumn("place", F.row_number().over(Window.partitionBy("l_orderkey").orderBy(*order)))
    return ranked.groupBy(F.col("place").cast("bigint").alias("place")).agg(_count())


def topk_per_level(spark, sf):
    best = Window.partitionBy("k").orderBy(F.desc("n"), "key")
    found = orders_mined(spark, sf).frequent.withColumn("r", F.row_number().over(best)).filter("r <= 2")
    return c.tidy(found.select("k", "key", "n"))


def running_depth(spark, sf):
    """Greatest depth so far along each page's elements, averaged over the last ten."""
    steps = pages_paths(spark, sf).select("tree_id", F.posexplode("steps").alias("pos", "path")).withColumn("depth", F.size(F.split("path", "/")))
    run = Window.partitionBy("tree_id").orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)
    deepest = steps.withColumn("deepest", F.max("depth").over(run))
    return c.tidy(deepest.groupBy("deepest").agg(_count()))


def topk_patterns(spark, sf):
    return c.rows_of(orders_mined(spark, sf).frequent).orderBy(F.desc("n"), "key").limit(5)


def pattern_intersect(spark, sf):
    a = c.mined(c.captains(spark, sf), "0.6").frequent.select("key")
    b = c.mined(c.captains(spark, sf), "1").frequent.select("key")
    return a.intersect(b)


def pattern_except(spark, sf):
    a = c.mined(c.captains(spark, sf), "0.6").frequent.select("key")
    b = c.mined(c.captains(spark, sf), "1").frequent.select("key")
    return a.exceptAll(b)


def url_tree(spark, sf):
    return c.snapshot(c.url_rows(spark, sf)).groupBy(F.col("text").alias("key")).agg(_count())


def tick_counts(spark, sf):
    return table(spark, sf, "events").groupBy(F.date_trunc("day", "ts").cast("string").alias("tick")).agg(_count())


def unpivot_children(spark, sf):
    """Optional columns of customers turned into child rows."""
    own = table(spark, sf, "customer").select("c_custkey", F.expr(f"int({CAPTAIN['captain/country']})").alias("country"), F.expr(f"int({CAPTAIN['captain/certificate']})").alias("certificate"))
    return own.unpivot("c_custkey", ["country", "certificate"], "child", "there").filter("there = 1").groupBy("child").agg(_count())


def grouped_reference(spark, sf):
    """A reference miner on small groups, by a grouped map: brute force for each collection."""
    from ..plans.baseline import enumerate_patterns

    own = encode.path_shapes(five(spark, sf)).select("collection", "weight", "seq")

    def run(key, pdf):
        import pandas as pd

        rows = [([list(s) for s in seq], int(w)) for seq, w in zip(pdf.seq, pdf.weight, strict=True)]
        found = enumerate_patterns(rows, "0.85", "tree")
        top = {k for k, (_, status) in found.items() if status == "F"}
        inner = {k for k in top if any(set(k.split("|")) < set(o.split("|")) for o in top)}
        return pd.DataFrame([(key[0], k, found[k][0]) for k in sorted(top - inner)], columns=["collection", "key", "n"])

    return own.groupBy("collection").applyInPandas(run, "collection string, key string, n long")


def _streamed(spark, sf, view):
    """A view of the events as a stream read to its end: the last complete result."""
    schema = table(spark, sf, "events").schema
    out = scratch(spark, "stream")
    stream = spark.readStream.schema(schema).parquet(f"{sf}/events*.parquet")
    query = (
        view(stream)
        .writeStream.outputMode("complete")
        .option("checkpointLocation", f"{out}/progress")
        .foreachBatch(lambda df, i: df.write.mode("overwrite").parquet(f"{out}/rows"))
        .trigger(availableNow=True)
        .start()
    )
    query.awaitTermination()
    return spark.read.parquet(f"{out}/rows")


def stream_tumbling(spark, sf):
    return _streamed(spark, sf, views.tumbling).select(F.col("opens").cast("string").alias("opens"), "event_type", "n")


def stream_sliding(spark, sf):
    return _streamed(spark, sf, views.sliding).select(F.col("opens").cast("string").alias("opens"), "event_type", "n")


def stream_sessions(spark, sf):
    return _streamed(spark, sf, views.session_counts).groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.sum("n").alias("events"))


def stream_late(spark, sf):
    events = table(spark, sf, "events")
    newest = events.agg(F.max("ts").cast("string")).first()[0]
    _, late = views.split_late(events, newest)
    return late.agg(F.count(F.lit(1)).alias("late"))


def udtf_parse(spark, sf):
    registered.register(spark)
    return spark.sql("SELECT id, depth, kind, label FROM tree_nodes('root: {b: <c, d>, a}')").select(F.col("id").cast("bigint").alias("id"), F.col("depth").cast("bigint").alias("depth"), "kind", "label")


def sql_contains(spark, sf):
    registered.register(spark)
    return spark.sql("SELECT p, contains_pattern(p, 'r: {x: {a}, y: <b, c>}') AS inside FROM VALUES ('r: {x: {a}}'), ('r: {x: {b}}'), ('r: {y: <b, c>}'), ('r: {y: <c, b>}') v(p)")


QUERIES = {
    f.__name__: f
    for f in (
        occurrences, matching_trees, classify_trees, shared_patterns, graph_document, lattice_edges, view_proposals, maximal_anti, largest, prune_semi, scan_pages, scan_json, json_paths, scan_xml,
        filter_media, project_paths, join_edges, unroll_shared, unroll_cycle, graph_components, join_bcast_items, ancestor_range, interval_join, delta_full_outer, support_items, approx_shapes,
        support_rollup, support_cube, sibling_order, topk_per_level, running_depth, topk_patterns, pattern_intersect, pattern_except, url_tree, tick_counts, unpivot_children, grouped_reference,
        stream_tumbling, stream_sliding, stream_sessions, stream_late, udtf_parse, sql_contains,
        graph_orders, index_columns, decoded_patterns, sibling_normal_form, repeated_siblings, common_root, kept_paths, tree_ids, stored_forest, orders_nested_85, orders_nested_60,
        orders_lines_kept, unroll_lines, page_links, embedding_labels, benchmark_documents, text_tree_support, relational_forest, exactness, sql_mine_frequent, stream_first_seen, stream_late_rows,
    )
}

_CAPTAINS_60 = c.frequent_sql(MASKS["captains"], CAPTAIN, "60")
_ORDERS_60 = c.frequent_sql(MASKS["orders"], ORDER, "60")
_RETURNED = c.mask_sql(c.ORDER_SQL, ORDER).replace("AS mask FROM", "AS mask, o_orderkey FROM")
_NESTED = lambda pct: f"SELECT collection, replace(key, '<line>', '<item>') AS key, k, n FROM ({c.maximal_sql('orders', MASKS['orders'], ORDER, pct)})"
_PAGE = "SELECT DISTINCT regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, regexp_extract(url, '^[a-z]+://[^/?#]+([^?#]*)', 1) AS path"
_BIT = {p: 1 << i for i, p in enumerate(sorted(ORDER))}
_PARTY = [{p.replace(root, "party", 1): v for p, v in spec.items()} for root, spec in (("customer", c.CUSTOMER), ("supplier", c.SUPPLIER))]

ORACLES = {
    "occurrences": f"WITH {_ORDERS_60} SELECT {c.key_sql(ORDER)} AS key, n FROM f",
    "matching_trees": f"SELECT o_orderkey AS tree_id FROM ({_RETURNED}) WHERE mask & {_BIT['order/lines/<line>/returned']} > 0",
    "classify_trees": f"""WITH {_CAPTAINS_60}, m AS (SELECT c, {c.key_sql(CAPTAIN)} AS key FROM f WHERE {c.MAXIMAL}), u AS (SELECT mask, row_number() OVER () AS id FROM t)
      SELECT key, count(*) AS n FROM (SELECT id, (SELECT arg_max(key, (bit_count(c), key)) FROM m WHERE mask & c = c) AS key FROM u) GROUP BY key""",
    "shared_patterns": " INTERSECT ".join(f"SELECT key FROM (WITH {c.frequent_sql(_FIVE_MASKS[n][1], spec, '85')} SELECT {c.key_sql(spec)} AS key FROM f)" for n, spec in zip(("customer", "supplier"), _PARTY, strict=True)),
    "lattice_edges": f"""WITH {_CAPTAINS_60}, b AS (SELECT c FROM sup WHERE n * 100 < 60 * (SELECT count(*) FROM t)), s AS (SELECT c FROM f UNION SELECT c FROM b x WHERE NOT EXISTS (SELECT 1 FROM b y WHERE y.c <> x.c AND y.c & x.c = y.c))
      SELECT {c.key_sql(CAPTAIN, 'x.c')} AS key, {c.key_sql(CAPTAIN, 'y.c')} AS sub FROM s x JOIN s y ON x.c & y.c = y.c AND bit_count(xor(x.c, y.c)) = 1""",
    "view_proposals": "SELECT unnest(['captain/certificate,captain/name', 'captain/country,captain/name']) AS columns",
    "maximal_anti": f"WITH {_ORDERS_60} SELECT bit_count(c)::BIGINT AS k, count(*) AS n FROM f WHERE {c.MAXIMAL} GROUP BY 1",
    "largest": f"WITH {_CAPTAINS_60} SELECT 'captains' AS collection, {c.key_sql(CAPTAIN)} AS key, bit_count(c)::BIGINT AS k, n FROM f WHERE bit_count(c) = (SELECT max(bit_count(c)) FROM f)",
    "prune_semi": f"WITH {_CAPTAINS_60} SELECT {c.key_sql(CAPTAIN)} AS key, n FROM sup WHERE bit_count(c) = 2",
    "scan_pages": "SELECT count(*) AS pages, sum(length(html))::BIGINT AS chars FROM pages",
    "scan_json": "SELECT array_to_string(json_keys(props), '|') AS shape, count(*) AS n FROM events GROUP BY 1",
    "json_paths": """SELECT path, count(*) AS n FROM customer, (VALUES ('object'), ('object/account'), ('object/account/country'), ('object/account/marks'), ('object/account/marks/<item>'), ('object/segment')) v(path)
      WHERE path = 'object' OR c_custkey % 7 > 0 AND CASE path WHEN 'object/segment' THEN c_custkey % 5 < 3 AND c_mktsegment <> '' WHEN 'object/account/country' THEN c_nationkey IS NOT NULL ELSE true END GROUP BY 1""",
    "scan_xml": "SELECT * FROM (VALUES ('a', 2::BIGINT), ('a/<@x>', 1), ('a/<b>', 2), ('a/<c>', 1), ('a/<c>/<d>', 1)) v(path, n)",
    "filter_media": f"""WITH {_PATHS} SELECT regexp_replace(path, '/([^/]+)', '/<\\1>', 'g') AS path, count(*) AS n FROM paths
      WHERE NOT list_has_any(string_split(path, '/'), {markup.MEDIA}) GROUP BY 1""",
    "join_edges": "SELECT r_name, n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ALL",
    "unroll_shared": """SELECT root, depth, count(*) AS n FROM (
      SELECT 'r' || r_regionkey AS root, 1::BIGINT AS depth FROM region UNION ALL SELECT 'r' || n_regionkey, 2 FROM nation
      UNION ALL SELECT DISTINCT ON (n_nationkey, c_mktsegment) 'r' || n_regionkey, 3 FROM nation JOIN customer ON c_nationkey = n_nationkey) GROUP BY ALL""",
    "unroll_cycle": "SELECT unnest(['a', 'a/b', 'a/b/c']) AS path",
    "graph_components": "SELECT least('r' || n_regionkey, min('n' || n_nationkey)) AS component, count(*) + 1 AS n FROM nation GROUP BY n_regionkey",
    "join_bcast_items": f"SELECT item, n AS trees, n FROM ({c.items_sql('orders', MASKS['orders'], ORDER)})",
    "ancestor_range": c.by_shape_sql({"pairs": ("3::BIGINT", 8, 11)}, "pairs"),
    "interval_join": "SELECT strftime(ts, '%Y-%m-%d') AS day, count(*) AS n FROM events WHERE hour(ts) >= 6 AND hour(ts) < 18 GROUP BY 1",
    "delta_full_outer": "SELECT 'modify' AS op, count(*) AS n FROM customer WHERE c_custkey % 5 >= 3",
    "support_items": f"SELECT item, n FROM ({c.items_sql('orders', MASKS['orders'], ORDER)})",
    "approx_shapes": "SELECT true AS close",
    "support_rollup": "SELECT source, lang, count(*) AS n FROM documents GROUP BY ROLLUP (source, lang)",
    "support_cube": f"SELECT country, certificate, count(*) AS n FROM (SELECT CAST({CAPTAIN['captain/country']} AS VARCHAR) AS country, CAST({CAPTAIN['captain/certificate']} AS VARCHAR) AS certificate FROM customer) GROUP BY CUBE (country, certificate)",
    "sibling_order": "SELECT place, count(*) AS n FROM (SELECT row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber) AS place FROM lineitem) GROUP BY place",
    "topk_per_level": f"""WITH {_ORDERS_60}, r AS (SELECT bit_count(c)::BIGINT AS k, {c.key_sql(ORDER)} AS key, n FROM f)
      SELECT k, key, n FROM r QUALIFY row_number() OVER (PARTITION BY k ORDER BY n DESC, key) <= 2""",
    "topk_patterns": f"WITH {_ORDERS_60} SELECT 'orders' AS collection, {c.key_sql(ORDER)} AS key, bit_count(c)::BIGINT AS k, n FROM f ORDER BY n DESC, key LIMIT 5",
    "pattern_intersect": "SELECT unnest(['captain', 'captain|captain/name']) AS key",
    "pattern_except": f"WITH {_CAPTAINS_60} SELECT {c.key_sql(CAPTAIN)} AS key FROM f WHERE n < (SELECT count(*) FROM t)",
    "url_tree": f"WITH t AS ({MASKS['urls']}) SELECT {c.key_sql(URL, 'mask')} AS key, count(*) AS n FROM t GROUP BY mask",
    "tick_counts": "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS tick, count(*) AS n FROM events GROUP BY 1",
    "unpivot_children": "SELECT 'country' AS child, count(*) AS n FROM customer WHERE c_custkey % 5 < 3 UNION ALL SELECT 'certificate', count(*) FROM customer WHERE c_custkey % 5 >= 2",
    "grouped_reference": " UNION ALL ".join(f"SELECT collection, key, n FROM ({c.maximal_sql(n, masks, spec, '85')})" for n, (spec, masks) in _FIVE_MASKS.items()),
    "stream_tumbling": "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS opens, event_type, count(*) AS n FROM events GROUP BY ALL",
    "stream_sliding": """SELECT strftime(opens, '%Y-%m-%d %H:%M:%S') AS opens, event_type, count(*) AS n FROM (
      SELECT time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '2000-01-01') - i * INTERVAL 6 HOUR AS opens, event_type FROM events, range(0, 4) r(i)) GROUP BY ALL""",
    "stream_sessions": """WITH g AS (SELECT *, CASE WHEN ts - lag(ts) OVER u < INTERVAL 8 HOUR THEN 0 ELSE 1 END AS fresh FROM events WINDOW u AS (PARTITION BY user_id ORDER BY ts, event_id))
      SELECT user_id, sum(fresh)::BIGINT AS sessions, count(*)::BIGINT AS events FROM g GROUP BY user_id""",
    "stream_late": "SELECT count(*) AS late FROM events WHERE ts < (SELECT max(ts) FROM events) - INTERVAL 1 HOUR",
    "udtf_parse": "SELECT * FROM (VALUES (0::BIGINT, 1::BIGINT, 'S', 'root'), (1, 2, 'S', 'b'), (2, 3, 'L', 'c'), (3, 3, 'L', 'd'), (4, 2, 'S', 'a')) v(id, depth, kind, label)",
    "sql_contains": "SELECT * FROM (VALUES ('r: {x: {a}}', true), ('r: {x: {b}}', false), ('r: {y: <b, c>}', true), ('r: {y: <c, b>}', false)) v(p, inside)",
    "graph_orders": f"""WITH {c.frequent_sql(MASKS["orders"], ORDER, "85")}, low AS (SELECT c, n FROM sup WHERE n * 100 < 85 * (SELECT count(*) FROM t))
      SELECT {c.key_sql(ORDER)} AS key, n, 'F' AS status FROM f UNION ALL SELECT {c.key_sql(ORDER, 's.c')}, s.n, 'B' FROM low s WHERE NOT EXISTS (SELECT 1 FROM low q WHERE q.c <> s.c AND q.c & s.c = q.c)""",
    "index_columns": f"""WITH {_CAPTAINS_60}, m AS (SELECT c, n FROM f WHERE {c.MAXIMAL}), i AS (SELECT unnest({[p for p in sorted(CAPTAIN) if p != "captain"]}) AS item, unnest({[1 << k for k, p in enumerate(sorted(CAPTAIN)) if p != "captain"]}) AS bit)
      SELECT item, count(*) AS patterns, max(n) AS n FROM m JOIN i ON c & bit > 0 GROUP BY item""",
    "decoded_patterns": "SELECT reading, 'customer: {home: <country>, name}' AS text, true AS valid FROM (VALUES ('tree'), ('sequence')) v(reading) WHERE (SELECT count(*) FILTER (c_custkey % 5 < 3) >= 0.55 * count(*) FROM customer)",
    "sibling_normal_form": "SELECT * FROM (VALUES (1::BIGINT, 'r a b x p q p q p s'), (2, 'r c a b')) v(tree_id, labels)",
    "repeated_siblings": "SELECT * FROM (VALUES ('none', 1::BIGINT, 11::BIGINT), ('runs', 1, 9), ('union', 1, 7), ('none', 2, 7), ('runs', 2, 4), ('union', 2, 4)) v(mode, tree_id, nodes)",
    "common_root": c.by_shape_sql({"root": ("'all'",) * 3, "depth": ("3::BIGINT", 4, 4), "nodes": ("3::BIGINT", 5, 6)}, "root, depth, nodes"),
    "kept_paths": c.by_shape_sql({"paths": ("'customer'", *("'customer|customer/home|customer/home/<country>'",) * 2)}, "paths"),
    "tree_ids": "SELECT (SELECT count(*) FROM customer) AS same, (SELECT count(*) FROM (SELECT DISTINCT l_orderkey, l_linenumber FROM lineitem)) AS lines",
    "stored_forest": "SELECT 'conversations' AS collection, role AS label, count(*) AS n FROM conversations GROUP BY role UNION ALL SELECT 'conversations', 'conversation', count(DISTINCT conv_id) FROM conversations",
    "orders_nested_85": _NESTED("85"),
    "orders_nested_60": _NESTED("60"),
    "orders_lines_kept": """SELECT 'orders' AS collection, 'S:order:1|S:lines:2|L:item:3|S:discount:4,S:tax:4|L:item:3|S:discount:4,S:tax:4|S:priority:2,S:status:2' AS key, 10::BIGINT AS k, count(*) AS n
      FROM (SELECT l_orderkey FROM lineitem WHERE l_discount > 0 AND l_tax > 0 GROUP BY 1 HAVING count(*) > 1)""",
    "unroll_lines": """WITH l AS (SELECT DISTINCT l_orderkey, l_linenumber, l_partkey, l_suppkey FROM lineitem)
      SELECT 1::BIGINT AS depth, 'order' AS path, count(*) AS n FROM orders UNION ALL SELECT * FROM (SELECT unnest([2, 3, 3, 4, 5])::BIGINT, unnest(['order/line', 'order/line/part', 'order/line/supplier', 'order/line/supplier/nation', 'order/line/supplier/nation/region']), (SELECT count(*) FROM l))""",
    "page_links": f"""WITH p AS ({_PAGE} FROM pages), l AS ({_PAGE}, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS link FROM pages)
      SELECT 1::BIGINT AS depth, count(DISTINCT host) AS n FROM p UNION ALL SELECT 2, count(*) FROM p UNION ALL SELECT 3, count(*) FROM l WHERE link <> path""",
    "embedding_labels": "SELECT label::BIGINT AS label, count(*) AS n FROM embeddings GROUP BY 1",
    "benchmark_documents": f"WITH t AS ({c.mask_sql('SELECT item_id AS doc_id, text, NULL::VARCHAR AS lang, NULL::BIGINT AS l_id, NULL::INT AS quality, NULL::INT AS toxic FROM benchmark', DOCUMENT)}) SELECT {c.key_sql(DOCUMENT, 'mask')} AS key, count(*) AS n FROM t GROUP BY mask",
    "text_tree_support": c.items_sql("documents", MASKS["documents"], DOCUMENT),
    "relational_forest": """SELECT unnest(['nation', 'nation/key', 'nation/names', 'nation/names/<full>']) AS item, (SELECT count(*) FROM nation) AS n
      UNION ALL SELECT 'nation/names/<short>', count(*) FROM nation WHERE length(n_name) < 7 HAVING count(*) > 0""",
    "exactness": "SELECT unnest([1.0, 1.0])::DOUBLE AS exactness",
    "sql_mine_frequent": f"WITH {_CAPTAINS_60} SELECT 'captains' AS collection, {c.key_sql(CAPTAIN)} AS key, bit_count(c)::BIGINT AS k, n FROM f",
    "stream_first_seen": "SELECT event_type, count(*) AS n FROM events GROUP BY 1",
    "stream_late_rows": "SELECT event_type, count(*) AS n FROM events WHERE ts < TIMESTAMP '2024-01-16' GROUP BY 1",
    "project_paths": f"WITH {_PATHS} SELECT path, count(*) AS n FROM paths WHERE len(string_split(path, '/')) <= 3 GROUP BY path",
    "running_depth": f"""WITH {_PATHS}, s AS (SELECT page_id, unnest(list_filter(string_split(split_part(acc, chr(1), 2), chr(2)), lambda p: p <> '')) AS path, generate_subscripts(list_filter(string_split(split_part(acc, chr(1), 2), chr(2)), lambda p: p <> ''), 1) AS pos FROM walked)
      SELECT deepest, count(*) AS n FROM (SELECT max(len(string_split(path, '/')) - 1) OVER (PARTITION BY page_id ORDER BY pos) AS deepest FROM s) GROUP BY 1""",
}
