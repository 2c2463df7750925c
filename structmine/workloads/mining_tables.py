"""Mining workloads on the given tables, by the size of the question the method was shown on."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions import bitmap
from ..operators import measures
from ..plans import baseline, contain, encode, mining
from ..session import frozen, table
from ..sources import lists, markup
from . import common as c
from .common import CAPTAIN, CAPTAIN_25, DOCUMENT, ORDER

URL = {
    "url": None,
    "url/fragment": "regexp_extract(url, '#(.*)$', 1) <> ''",
    "url/html": "regexp_extract(url, '^[a-z]+://[^/?#]+([^?#]*)', 1) LIKE '%.html'",
    "url/query": "regexp_extract(url, '[?]([^#]*)', 1) <> ''",
    "url/query/page": "regexp_matches(regexp_extract(url, '[?]([^#]*)', 1), '(^|&)page=')",
    "url/query/ref": "regexp_matches(regexp_extract(url, '[?]([^#]*)', 1), '(^|&)ref=')",
    "url/query/utm_source": "regexp_matches(regexp_extract(url, '[?]([^#]*)', 1), '(^|&)utm_source=')",
    "url/secure": "url LIKE 'https:%'",
    "url/subdomain": "regexp_matches(url, '^[a-z]+://(blog|m)[.]')",
}
FIVE = {
    "builders": (c.BUILDER, c.BUILDER_SQL, "hash(p_brand)"),
    "customer": (c.CUSTOMER, "SELECT * FROM customer", "c_custkey"),
    "orders": (ORDER, c.ORDER_SQL, "o_orderkey"),
    "part": (c.PART, "SELECT * FROM part", "p_partkey"),
    "supplier": (c.SUPPLIER, "SELECT * FROM supplier", "s_suppkey"),
}
MASKS = {
    "captains": c.mask_sql("SELECT * FROM customer", CAPTAIN),
    "orders": c.mask_sql(c.ORDER_SQL, ORDER),
    "documents": c.mask_sql(c.DOCUMENT_SQL, DOCUMENT),
    "urls": c.mask_sql("SELECT * FROM pages", URL),
}


def five(spark, sf):
    own = c.sources(spark, sf)
    out = None
    for name, (spec, _, key) in FIVE.items():
        rows = c.by_conditions(own[name], name, F.expr(key), spec)
        out = rows if out is None else out.unionByName(rows)
    return out


def _maximal(rows, support, **options):
    return lambda spark, sf: c.rows_of(c.mined(rows(spark, sf), support, **options).maximal())


def _items(rows):
    return lambda spark, sf: mining.item_counts(encode.path_shapes(rows(spark, sf))).select("collection", "item", "n")


def captains_25(spark, sf):
    return c.rows_of(c.mined(c.captains(spark, sf, CAPTAIN_25), "0.25").maximal())


def orders_sweep(spark, sf):
    found = mining.sweep(encode.path_shapes(c.order_paths(spark, sf)), ["1", "0.85", "0.6", "0.25"])
    return c.tidy(found.groupBy("support").agg(F.count(F.lit(1)).alias("maximal")))


def sweep_pivot(spark, sf):
    """Thresholds against collections: number of maximal patterns."""
    found = mining.sweep(encode.path_shapes(five(spark, sf)), ["1", "0.85", "0.6", "0.25"])
    return found.groupBy("collection").pivot("support", ["1", "0.85", "0.6", "0.25"]).count().fillna(0).toDF("collection", "s100", "s85", "s60", "s25")


def pages_paths(spark, sf, policy="stack"):
    return markup.html_paths(table(spark, sf, "pages"), policy=policy)


def pages_path_support(spark, sf):
    return pages_paths(spark, sf).select("tree_id", F.explode(F.array_distinct("steps")).alias("path")).groupBy("path").agg(F.count(F.lit(1)).alias("n"))


def pages_implied_support(spark, sf):
    return pages_paths(spark, sf, "implied").select("tree_id", F.explode(F.array_distinct("steps")).alias("path")).groupBy("path").agg(F.count(F.lit(1)).alias("n"))


DROPPED = ["script", "style", "meta"]


def pages_dropped(spark, sf):
    kept = F.filter(F.array_distinct("steps"), lambda p: ~F.arrays_overlap(F.split(p, "/"), F.lit(DROPPED)))
    return pages_paths(spark, sf).select(F.explode(kept).alias("path")).groupBy("path").agg(F.count(F.lit(1)).alias("n"))


def page_shapes(spark, sf, policy="stack"):
    return encode.path_shapes(pages_paths(spark, sf, policy).withColumn("paths", F.array_distinct("steps")))


def _pages_maximal(support):
    """Maximal path sets of pages, all depths, by the search with look-ahead."""
    return lambda spark, sf: c.rows_of(mining.mine_maximal(page_shapes(spark, sf), support))


def pages_sweep(spark, sf):
    """Numbers of maximal path sets of pages at falling thresholds."""
    own, out = frozen(page_shapes(spark, sf)), None
    for s in ("1", "0.85", "0.6", "0.25"):
        part = mining.mine_maximal(own, s).agg(F.count(F.lit(1)).alias("maximal")).select(F.lit(s).alias("support"), "maximal")
        out = part if out is None else out.unionByName(part)
    return out


def pages_maximal_depth4(spark, sf):
    """Level-wise mining of pages at 40 % down to depth four: lattice sizes by level."""
    return c.tidy(mining.mine(page_shapes(spark, sf), "0.4", max_depth=4).stats.select("k", "frequent"))


def conversations(spark, sf):
    return lists.turns(table(spark, sf, "conversations"))


def sessions(spark, sf, **options):
    return lists.sessions(table(spark, sf, "events"), **options)


def _label_support(forest):
    def run(spark, sf):
        own = encode.shapes(forest(spark, sf), "sequence")
        return mining.item_counts(own).select("item", "n")

    return run


# Role and event sequences whose gapped support is asked for.
ROLE_PATTERNS = ["user|assistant", "user|assistant|user|assistant", "system|user", "system|user|assistant", "assistant|user|assistant|user"]
EVENT_PATTERNS = ["view|click", "click|view|click", "view|view", "click|purchase", "view|error|view"]


def _gapped(forest, root, patterns):
    def run(spark, sf):
        own = frozen(encode.shapes(forest(spark, sf), "sequence"))
        out = None
        for p in patterns:
            want = F.array(*(F.array(F.lit(f"L:{x}:2")) for x in p.split("|")))
            held = own.withColumn("want", want).filter(contain.sequence("want", "seq"))
            row = held.agg(F.coalesce(F.sum("weight"), F.lit(0)).alias("n")).select(F.lit(p).alias("pattern"), "n")
            out = row if out is None else out.unionByName(row)
        return out

    return run


def conv_maximal(spark, sf):
    """Maximal gapped role sequences at 50 %, repeats kept."""
    return _lists_maximal(conversations, "0.5", "sequence")(spark, sf)


def _lists_maximal(forest, support, reading):
    """Maximal patterns of ordered lists, repeats kept, mined to the last level."""
    return lambda spark, sf: c.rows_of(mining.mine(encode.shapes(forest(spark, sf), reading), support, reading).maximal())


def conv_levels(spark, sf):
    """Both engines on the role sequences: levels must agree."""
    own = encode.shapes(conversations(spark, sf), "sequence")
    a, b = (mining.mine(own, "0.5", "sequence", engine).stats for engine in ("bitmap", "scan"))
    joined = a.join(b.withColumnsRenamed({"frequent": "frequent2", "border": "border2", "counted": "counted2"}), ["collection", "k"], "full_outer")
    return joined.agg(F.count_if(~(F.col("frequent").eqNullSafe(F.col("frequent2")) & F.col("border").eqNullSafe(F.col("border2")))).alias("differing"))


def user_days_ordered(spark, sf):
    """Two-level lists in the ordered reading: all patterns of up to four nodes that 5 % of users have.

    Larger ones are frequent too, so these are the frequent patterns and not the maximal ones.
    """
    few = lists.user_days(table(spark, sf, "events"))
    return c.rows_of(mining.mine(encode.shapes(few, "ordered"), "0.05", "ordered", max_k=4).frequent)


def sessions_return_reload(spark, sf):
    marked = sessions(spark, sf, mark_return=True, mark_reload=True)
    labels = marked.select(F.explode("nodes").alias("n")).filter("n.depth = 2").select(F.col("n.label").alias("label"))
    return labels.groupBy("label").agg(F.count(F.lit(1)).alias("n"))


def docs_by_source_support(spark, sf):
    rows = c.document_paths(spark, sf)
    own = encode.path_shapes(rows.withColumn("collection", F.col("source")))
    return mining.item_counts(own).select("collection", "item", "n")


def bitmap_item_support(spark, sf):
    rows = c.order_paths(spark, sf).select("tree_id", F.explode("paths").alias("item"))
    return bitmap.bitmap_support(bitmap.tree_bitmaps(rows, "item"), "item")


def bitmap_pair_support(spark, sf):
    rows = c.order_paths(spark, sf).select("tree_id", F.explode("paths").alias("item"))
    return bitmap.common_trees(bitmap.tree_bitmaps(rows, "item"), "item", ["order/lines/<line>/discount", "order/lines/<line>/tax"])


def baseline_flat(spark, sf):
    found = baseline.flat(encode.path_shapes(c.captains(spark, sf)), 0.6)
    return found.select(F.array_join("items", "|").alias("key"), "n")


def baseline_prefixspan(spark, sf):
    """Generic sequence mining of the role sequences agrees with the sequence reading."""
    own = frozen(encode.shapes(conversations(spark, sf), "sequence"))
    ours = mining.mine(own, "0.5", "sequence", max_k=5).frequent.select("key", "n")
    theirs = baseline.plain_sequences(own, 0.5, 5).select("key", "n")
    return ours.exceptAll(theirs).unionByName(theirs.exceptAll(ours)).agg(F.count(F.lit(1)).alias("differing"))


def shapes_weight(spark, sf):
    own = encode.path_shapes(c.order_paths(spark, sf))
    return own.select(F.array_join("items", "|").alias("key"), "weight")


def shape_ratio(spark, sf):
    return measures.shape_ratio(encode.path_shapes(five(spark, sf)))


def depth_range(spark, sf):
    return measures.depth_range(five(spark, sf))


def fill_rate(spark, sf):
    return measures.fill_rate(encode.path_shapes(c.captains(spark, sf)))


def level_stats(spark, sf):
    return c.tidy(c.mined(c.order_paths(spark, sf), "0.85").stats)


def storage_ratio(spark, sf):
    return measures.storage(encode.shapes(sessions(spark, sf), "sequence"))


def always_present(spark, sf):
    return mining.always(encode.path_shapes(c.captains(spark, sf))).select("collection", "item")


QUERIES = {
    "captains_100": _maximal(c.captains, "1"),
    "captains_60": _maximal(c.captains, "0.6"),
    "captains_25": captains_25,
    "captains_always": always_present,
    "orders_maximal_85": _maximal(c.order_paths, "0.85"),
    "orders_maximal_60": _maximal(c.order_paths, "0.6"),
    "orders_sweep": orders_sweep,
    "sweep_pivot": sweep_pivot,
    "collections_maximal": _maximal(five, "0.85"),
    "pages_path_support": pages_path_support,
    "pages_implied_support": pages_implied_support,
    "pages_dropped": pages_dropped,
    "pages_maximal": _pages_maximal("0.4"),
    "pages_maximal_100": _pages_maximal("1"),
    "pages_maximal_90": _pages_maximal("0.9"),
    "pages_maximal_10": _pages_maximal("0.1"),
    "pages_maximal_depth4": pages_maximal_depth4,
    "pages_sweep": pages_sweep,
    "item_support_pages": lambda spark, sf: mining.item_counts(page_shapes(spark, sf)).select("collection", "item", "n"),
    "url_maximal": _maximal(c.url_rows, "0.1"),
    "url_maximal_50": _maximal(c.url_rows, "0.5"),
    "item_support_customer": _items(c.captains),
    "item_support_orders": _items(c.order_paths),
    "item_support_url": _items(c.url_rows),
    "item_support_documents": _items(c.document_paths),
    "item_support_conversations": _label_support(conversations),
    "item_support_events": _label_support(sessions),
    "conv_gapped_support": _gapped(conversations, "conversation", ROLE_PATTERNS),
    "conv_maximal": conv_maximal,
    "conv_maximal_20": _lists_maximal(conversations, "0.2", "sequence"),
    "conv_ordered_50": _lists_maximal(conversations, "0.5", "ordered"),
    "conv_ordered_20": _lists_maximal(conversations, "0.2", "ordered"),
    "conv_levels": conv_levels,
    "docs_by_source_support": docs_by_source_support,
    "docs_maximal_labels": _maximal(c.document_paths, "0.05"),
    "docs_maximal_50": _maximal(c.document_paths, "0.5"),
    "sessions_gapped_support": _gapped(sessions, "session", EVENT_PATTERNS),
    "sessions_maximal": _lists_maximal(sessions, "0.2", "sequence"),
    "sessions_maximal_5": _lists_maximal(sessions, "0.05", "sequence"),
    "sessions_return_reload": sessions_return_reload,
    "user_days_ordered": user_days_ordered,
    "bitmap_item_support": bitmap_item_support,
    "bitmap_pair_support": bitmap_pair_support,
    "baseline_flat": baseline_flat,
    "baseline_scan": _maximal(c.captains, "0.6", engine="scan"),
    "baseline_uncollapsed": lambda spark, sf: c.rows_of(mining.mine(encode.path_shapes(c.captains(spark, sf), collapse=False), "0.6").maximal()),
    "baseline_prefixspan": baseline_prefixspan,
    "shapes_weight": shapes_weight,
    "shape_ratio": shape_ratio,
    "depth_range": depth_range,
    "fill_rate": fill_rate,
    "level_stats": level_stats,
    "storage_ratio": storage_ratio,
}

_TOKEN = markup.TOKEN.replace("'", "''")
_PATHS = rf"""tok AS (
  SELECT page_id, list_transform(list_filter(regexp_extract_all(coalesce(html, ''), '{_TOKEN}', 1), lambda t: NOT starts_with(t, '<!--')),
         lambda t: lower(regexp_extract(t, '^<(/?[A-Za-z][A-Za-z0-9]*)', 1))) AS names FROM pages
), walked AS (
  SELECT page_id, list_reduce(names, lambda acc, t: CASE
      WHEN starts_with(t, '/') THEN regexp_replace(regexp_replace(split_part(acc, chr(1), 1) || '/', '^(.*)/' || t[2:] || '/.*$', '\1'), '/$', '') || chr(1) || split_part(acc, chr(1), 2)
      WHEN t IN ({", ".join(f"'{v}'" for v in [*markup.VOID, "script", "style"])}) THEN split_part(acc, chr(1), 1) || chr(1) || split_part(acc, chr(1), 2) || split_part(acc, chr(1), 1) || '/' || t || chr(2)
      ELSE split_part(acc, chr(1), 1) || '/' || t || chr(1) || split_part(acc, chr(1), 2) || split_part(acc, chr(1), 1) || '/' || t || chr(2) END, chr(1)) AS acc FROM tok
), paths AS (
  SELECT DISTINCT page_id, unnest(list_filter(string_split(split_part(acc, chr(1), 2), chr(2)), lambda p: p <> ''))[2:] AS path FROM walked
)"""
def _implied(base):
    for inner, by in markup.CLOSED_BY.items():
        base = f"regexp_replace({base}, CASE WHEN t IN ({', '.join(repr(x) for x in by)}) THEN '/{inner}(/b|/i|/a)*$' ELSE 'a^' END, '')"
    return base


_BASE = "split_part(acc, chr(1), 1)"
_OPENS = f"ELSE {_BASE} || '/' || t || chr(1) || split_part(acc, chr(1), 2) || {_BASE} || '/' || t || chr(2) END"
_LEAF = f"THEN {_BASE} || chr(1) || split_part(acc, chr(1), 2) || {_BASE} || '/' || t || chr(2)"
assert _OPENS in _PATHS and _LEAF in _PATHS
_IMPLIED = _PATHS.replace(_OPENS, f"ELSE {_implied(_BASE)} || '/' || t || chr(1) || split_part(acc, chr(1), 2) || {_implied(_BASE)} || '/' || t || chr(2) END")
_IMPLIED = _IMPLIED.replace(_LEAF, f"THEN {_implied(_BASE)} || chr(1) || split_part(acc, chr(1), 2) || {_implied(_BASE)} || '/' || t || chr(2)")
_CONV = "conv AS (SELECT conv_id, string_agg(CASE role WHEN 'user' THEN 'u' WHEN 'assistant' THEN 'a' ELSE 's' END, '' ORDER BY turn, role) AS s FROM conversations GROUP BY 1)"
_CODES = {"click": "c", "error": "e", "purchase": "p", "signup": "s", "view": "v"}
_SESS = """g AS (SELECT *, CASE WHEN ts - lag(ts) OVER u > INTERVAL 8 HOUR OR lag(ts) OVER u IS NULL THEN 1 ELSE 0 END AS fresh FROM events WINDOW u AS (PARTITION BY user_id ORDER BY ts, event_id)),
e AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS session FROM g),
sess AS (SELECT user_id, session, '|' || string_agg(event_type, '|' ORDER BY ts, event_id) || '|' AS s FROM e GROUP BY 1, 2)"""


def _gap_sql(with_, table_, col, patterns, code):
    parts = []
    for p in patterns:
        regex = ".*".join(code(x) for x in p.split("|"))
        parts.append(f"SELECT '{p}' AS pattern, count(*) FILTER (regexp_matches({col}, '{regex}')) AS n FROM {table_}")
    return f"WITH {with_} " + " UNION ALL ".join(parts)


def closed_sets_sql(pct):
    """m: maximal frequent path sets of pages as masks with counts. They are among the sets that
    are intersections of pages' sets, which a recursion lists."""
    return f"""{_PATHS}, often AS (SELECT path, row_number() OVER (ORDER BY path) - 1 AS i FROM paths GROUP BY path HAVING count(*) * 100 >= {pct} * (SELECT count(*) FROM pages)),
w AS (SELECT mask, count(*) AS weight FROM (SELECT page_id, sum(1::HUGEINT << i::INT)::HUGEINT AS mask FROM paths JOIN often USING (path) GROUP BY page_id) GROUP BY mask),
closed(mask) AS (SELECT mask FROM w UNION SELECT closed.mask & w.mask FROM closed, w WHERE closed.mask & w.mask <> 0),
f AS (SELECT closed.mask AS c, sum(weight)::BIGINT AS n FROM closed JOIN w ON w.mask & closed.mask = closed.mask GROUP BY 1 HAVING sum(weight) * 100 >= {pct} * (SELECT count(*) FROM pages)),
m AS (SELECT c, n FROM f WHERE NOT EXISTS (SELECT 1 FROM f g WHERE g.c <> f.c AND g.c & f.c = f.c))"""


def pages_maximal_sql(pct):
    return f"""WITH RECURSIVE {closed_sets_sql(pct)} SELECT 'pages' AS collection, string_agg(path, '|' ORDER BY path) AS key, count(*) AS k, any_value(n) AS n
      FROM m JOIN often ON (c >> i::INT) & 1 = 1 GROUP BY c"""


def gapped_maximal_sql(with_, rel, col, codes, collection, root, pct):
    """Maximal label sequences with gaps below a root that every tree has, by growing texts of codes."""
    label = " ".join(f"WHEN '{x}' THEN 'L:{name}:2'" for name, x in codes.items())
    return f"""WITH RECURSIVE {with_}, a(x) AS (VALUES {", ".join(f"('{x}')" for x in codes.values())}), w AS (SELECT {col} AS s, count(*) AS weight FROM {rel} GROUP BY 1),
grown(p, n) AS (SELECT '', (SELECT sum(weight) FROM w)::BIGINT UNION ALL
  SELECT p2, total FROM (SELECT g.p || a.x AS p2, sum(w.weight)::BIGINT AS total FROM grown g, a, w
    WHERE regexp_matches(w.s, array_to_string(string_split(g.p || a.x, ''), '.*')) GROUP BY 1) WHERE total * 100 >= {pct} * (SELECT sum(weight) FROM w)),
top AS (SELECT p, n FROM grown o WHERE NOT EXISTS (SELECT 1 FROM grown b WHERE length(b.p) = length(o.p) + 1 AND regexp_matches(b.p, array_to_string(string_split(o.p, ''), '.*'))))
SELECT '{collection}' AS collection, 'S:{root}:1' || coalesce((SELECT string_agg('|' || CASE x {label} END, '' ORDER BY i) FROM (SELECT unnest(string_split(p, '')) AS x, generate_subscripts(string_split(p, ''), 1) AS i) WHERE x <> ''), '') AS key,
       length(p) + 1 AS k, n FROM top"""


def _sweep_sql(collection, masks, spec):
    return [
        f"SELECT '{s}' AS support, '{collection}' AS collection, count(*)::BIGINT AS m FROM ({c.maximal_sql(collection, masks, spec, pct)})" for s, pct in (("1", "100"), ("0.85", "85"), ("0.6", "60"), ("0.25", "25"))
    ]


_FIVE_MASKS = {n: (spec, c.mask_sql(frm, spec)) for n, (spec, frm, _) in FIVE.items()}
_ROLE = {"user": "u", "assistant": "a", "system": "s"}

_SESS_CODED = f"{_SESS}, coded AS (SELECT string_agg(CASE event_type " + " ".join(f"WHEN '{k}' THEN '{v}'" for k, v in _CODES.items()) + " END, '' ORDER BY ts, event_id) AS s FROM e GROUP BY user_id, session)"
_CONV_MAX = {pct: gapped_maximal_sql(_CONV, "conv", "s", _ROLE, "conversations", "conversation", pct) for pct in (50, 20)}

_BORDER = "SELECT c FROM sup s WHERE n * 100 < {pct} * (SELECT count(*) FROM t) AND NOT EXISTS (SELECT 1 FROM sup q WHERE q.c <> s.c AND q.c & s.c = q.c AND q.n * 100 < {pct} * (SELECT count(*) FROM t))"

ORACLES = {
    "pages_implied_support": f"WITH {_IMPLIED} SELECT path, count(*) AS n FROM paths GROUP BY path",
    "level_stats": f"""WITH {c.frequent_sql(MASKS["orders"], ORDER, "85")}, all_ AS (SELECT c, true AS often FROM f UNION ALL SELECT c, false FROM ({_BORDER.format(pct=85)}))
      SELECT 'orders' AS collection, bit_count(c)::BIGINT AS k, count(*) AS counted, count(*) FILTER (often) AS frequent, count(*) FILTER (NOT often) AS border FROM all_ GROUP BY 2""",
    "storage_ratio": f"""WITH {_SESS}, u AS (SELECT string_agg(event_type, '|' ORDER BY ts, event_id) AS s, count(*) AS n, count(DISTINCT event_type) AS d, sum(length(event_type) + 5) AS b FROM e GROUP BY user_id, session),
      v AS (SELECT DISTINCT s, n, d, b FROM u) SELECT 'sessions' AS collection, sum(b + 12)::BIGINT AS text_bytes, sum((d + 1) * ceil((n + 1) / 63) * 8)::BIGINT AS bit_bytes FROM v""",
    "user_days_ordered": """WITH e AS (SELECT user_id AS u, ts::DATE AS d, event_type AS t, ts, event_id FROM events), days AS (SELECT u, count(DISTINCT d) AS n, min(d) AS first, max(d) AS last FROM e GROUP BY u),
      found AS (SELECT u, [] AS p FROM days UNION ALL SELECT u, list_transform(range(0, k), lambda i: 'L:day:2') FROM days, (VALUES (1), (2), (3)) v(k) WHERE n >= k
        UNION SELECT u, ['L:day:2', 'L:' || t || ':3'] FROM e
        UNION SELECT a.u, ['L:day:2', 'L:' || a.t || ':3', 'L:' || b.t || ':3'] FROM e a JOIN e b ON a.u = b.u AND a.d = b.d AND (a.ts, a.event_id) < (b.ts, b.event_id)
        UNION SELECT u, ['L:day:2', 'L:' || t || ':3', 'L:day:2'] FROM e JOIN days USING (u) WHERE d < last
        UNION SELECT u, ['L:day:2', 'L:day:2', 'L:' || t || ':3'] FROM e JOIN days USING (u) WHERE d > first)
      SELECT 'user_days' AS collection, 'S:user:1' || coalesce('|' || nullif(array_to_string(p, '|'), ''), '') AS key, len(p) + 1 AS k, count(*) AS n FROM found GROUP BY p HAVING count(*) * 100 >= 5 * (SELECT count(*) FROM days)""",
    "pages_maximal_depth4": f"""WITH {_PATHS}, often AS (SELECT path FROM paths WHERE len(string_split(path, '/')) <= 4 GROUP BY path HAVING count(*) * 100 >= 40 * (SELECT count(*) FROM pages)),
      rows AS (SELECT page_id, list(path) AS own FROM paths JOIN often USING (path) GROUP BY page_id), p AS (SELECT list(path ORDER BY path) AS names FROM often),
      cand AS (SELECT c, list_transform(list_filter(range(1, len(names) + 1), lambda i: (c >> (i - 1)::INT) & 1 = 1), lambda i: names[i]) AS own FROM p, range(1, (1 << (SELECT count(*) FROM often)::INT)) r(c)),
      closed AS (SELECT own FROM cand WHERE len(list_filter(own, lambda x: contains(x, '/') AND NOT list_contains(own, regexp_replace(x, '/[^/]*$', '')))) = 0),
      w AS (SELECT own, count(*) AS weight FROM (SELECT list_sort(own) AS own FROM rows) GROUP BY own)
      SELECT k, count(*) AS frequent FROM (SELECT len(closed.own)::BIGINT AS k, sum(weight) AS n FROM closed JOIN w ON list_has_all(w.own, closed.own) GROUP BY closed.own) WHERE n * 100 >= 40 * (SELECT count(*) FROM pages) GROUP BY k""",
    "pages_maximal": pages_maximal_sql(40),
    "pages_maximal_100": pages_maximal_sql(100),
    "pages_maximal_90": pages_maximal_sql(90),
    "pages_maximal_10": pages_maximal_sql(10),
    "pages_sweep": " UNION ALL ".join(f"SELECT '{s}' AS support, (WITH RECURSIVE {closed_sets_sql(pct)} SELECT count(*) FROM m) AS maximal" for s, pct in (("1", 100), ("0.85", 85), ("0.6", 60), ("0.25", 25))),
    "item_support_pages": f"WITH {_PATHS} SELECT 'pages' AS collection, path AS item, count(*) AS n FROM paths GROUP BY path",
    "conv_maximal": _CONV_MAX[50],
    "conv_maximal_20": _CONV_MAX[20],
    "conv_ordered_50": _CONV_MAX[50],
    "conv_ordered_20": _CONV_MAX[20],
    "sessions_maximal": gapped_maximal_sql(_SESS_CODED, "coded", "s", _CODES, "sessions", "session", 20),
    "sessions_maximal_5": gapped_maximal_sql(_SESS_CODED, "coded", "s", _CODES, "sessions", "session", 5),
    "captains_100": c.maximal_sql("captains", MASKS["captains"], CAPTAIN, "100"),
    "captains_60": c.maximal_sql("captains", MASKS["captains"], CAPTAIN, "60"),
    "captains_25": c.maximal_sql("captains", c.mask_sql("SELECT * FROM customer", CAPTAIN_25), CAPTAIN_25, "25"),
    "captains_always": "SELECT 'captains' AS collection, unnest(['captain', 'captain/name']) AS item",
    "orders_maximal_85": c.maximal_sql("orders", MASKS["orders"], ORDER, "85"),
    "orders_maximal_60": c.maximal_sql("orders", MASKS["orders"], ORDER, "60"),
    "orders_sweep": "SELECT support, m AS maximal FROM (" + " UNION ALL ".join(_sweep_sql("orders", MASKS["orders"], ORDER)) + ")",
    "sweep_pivot": "SELECT collection, "
    + ", ".join(f"max(CASE WHEN support = '{s}' THEN m END) AS {n}" for s, n in (("1", "s100"), ("0.85", "s85"), ("0.6", "s60"), ("0.25", "s25")))
    + " FROM ("
    + " UNION ALL ".join(x for n, (spec, masks) in _FIVE_MASKS.items() for x in _sweep_sql(n, masks, spec))
    + ") GROUP BY collection",
    "collections_maximal": " UNION ALL ".join(f"SELECT * FROM ({c.maximal_sql(n, masks, spec, '85')})" for n, (spec, masks) in _FIVE_MASKS.items()),
    "pages_path_support": f"WITH {_PATHS} SELECT path, count(*) AS n FROM paths GROUP BY path",
    "pages_dropped": f"WITH {_PATHS} SELECT path, count(*) AS n FROM paths WHERE NOT list_has_any(string_split(path, '/'), ['script', 'style', 'meta']) GROUP BY path",
    "url_maximal": c.maximal_sql("urls", MASKS["urls"], URL, "10"),
    "url_maximal_50": c.maximal_sql("urls", MASKS["urls"], URL, "50"),
    "item_support_customer": c.items_sql("captains", MASKS["captains"], CAPTAIN),
    "item_support_orders": c.items_sql("orders", MASKS["orders"], ORDER),
    "item_support_url": c.items_sql("urls", MASKS["urls"], URL),
    "item_support_documents": c.items_sql("documents", MASKS["documents"], DOCUMENT),
    "item_support_conversations": """SELECT 'L:' || role || ':2' AS item, count(DISTINCT conv_id) AS n FROM conversations GROUP BY role
      UNION ALL SELECT 'S:conversation:1', count(DISTINCT conv_id) FROM conversations""",
    "item_support_events": f"WITH {_SESS} SELECT 'L:' || event_type || ':2' AS item, count(DISTINCT (user_id, session)) AS n FROM e GROUP BY event_type UNION ALL SELECT 'S:session:1', count(*) FROM sess",
    "conv_gapped_support": _gap_sql(_CONV, "conv", "s", ROLE_PATTERNS, lambda x: _ROLE[x]),
    "conv_levels": "SELECT 0::BIGINT AS differing",
    "docs_by_source_support": "SELECT source AS collection, item, n FROM ("
    + " UNION ALL ".join(
        f"SELECT source, '{p}' AS item, count(*) FILTER ({' AND '.join(f'coalesce({DOCUMENT[q]}, false)' for q in ['/'.join(p.split('/')[:i]) for i in range(1, p.count('/') + 2)] if DOCUMENT[q]) or 'true'}) AS n FROM ({c.DOCUMENT_SQL}) GROUP BY source"
        for p in DOCUMENT
    )
    + ") WHERE n > 0",
    "docs_maximal_labels": c.maximal_sql("documents", MASKS["documents"], DOCUMENT, "5"),
    "docs_maximal_50": c.maximal_sql("documents", MASKS["documents"], DOCUMENT, "50"),
    "sessions_gapped_support": _gap_sql(_SESS, "sess", "s", EVENT_PATTERNS, lambda x: f"[|]{x}"),
    "sessions_return_reload": f"""WITH {_SESS}, m AS (SELECT event_type, lag(event_type) OVER w AS one, lag(event_type, 2) OVER w AS two FROM e WINDOW w AS (PARTITION BY user_id, session ORDER BY ts, event_id))
      SELECT CASE WHEN one = event_type THEN 'reload' WHEN two = event_type THEN 'return' ELSE event_type END AS label, count(*) AS n FROM m GROUP BY 1""",
    "bitmap_item_support": f"SELECT item, n FROM ({c.items_sql('orders', MASKS['orders'], ORDER)})",
    "bitmap_pair_support": f"SELECT count(*) AS n FROM ({c.ORDER_SQL}) WHERE discounts > 0 AND taxes > 0",
    "baseline_flat": f"WITH {c.frequent_sql(MASKS['captains'], CAPTAIN, '60', closed=False)} SELECT replace({c.key_sql(CAPTAIN)}, 'captain/', '') AS key, n FROM f",
    "baseline_scan": c.maximal_sql("captains", MASKS["captains"], CAPTAIN, "60"),
    "baseline_uncollapsed": c.maximal_sql("captains", MASKS["captains"], CAPTAIN, "60"),
    "baseline_prefixspan": "SELECT 0::BIGINT AS differing",
    "shapes_weight": f"WITH t AS ({MASKS['orders']}) SELECT {c.key_sql(ORDER, 'mask')} AS key, count(*) AS weight FROM t GROUP BY mask",
    "shape_ratio": " UNION ALL ".join(
        f"SELECT '{n}' AS collection, count(DISTINCT mask) AS shapes, count(*) AS trees, round(count(DISTINCT mask) / count(*), 6) AS ratio FROM ({masks})" for n, (_, masks) in _FIVE_MASKS.items()
    ),
    "depth_range": " UNION ALL ".join(
        f"SELECT '{n}' AS collection, min(d)::BIGINT AS least, max(d)::BIGINT AS most FROM (SELECT greatest("
        + ", ".join(f"CASE WHEN mask & {1 << i} > 0 THEN {p.count('/') + 1} ELSE 0 END" for i, p in enumerate(sorted(spec)))
        + f") AS d FROM ({masks}))"
        for n, (spec, masks) in _FIVE_MASKS.items()
    ),
    "fill_rate": f"SELECT collection, item, n, round(n / (SELECT count(*) FROM customer), 6) AS filled FROM ({c.items_sql('captains', MASKS['captains'], CAPTAIN)})",
}
