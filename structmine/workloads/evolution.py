"""Evolution workloads: deltas, the gate, and maintained lattices against mining anew."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import functions as F

from ..operators import measures
from ..plans import encode, evolve, maintain, mining
from ..plans.store import LatticeStore
from ..session import frozen, literal_rows, table
from ..sources import lists
from ..streaming.agent import Agent
from . import common as c
from .common import CAPTAIN, CAPTAIN_AFTER, DOCUMENT
from .mining_tables import MASKS, ORACLES as _TABLES, URL


def scratch(spark, name):
    """A fresh folder that all executors see."""
    shared = spark.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="structmine-scratch-")
    return f"{shared}/{name}-{uuid.uuid4().hex}"


class Change:
    """Two snapshots, their net change, and the lattice of the first."""

    def __init__(self, before, after, support):
        self.before, self.after = frozen(c.snapshot(before)), frozen(c.snapshot(after))
        self.delta = frozen(evolve.diff(self.before, self.after))
        self.signed = frozen(evolve.signed_shapes(self.delta))
        self.shapes_after = frozen(evolve.snapshot_shapes(self.after))
        self.support = support
        self._old = None

    @property
    def old(self):
        if self._old is None:
            self._old = mining.mine(evolve.snapshot_shapes(self.before), self.support)
        return self._old

    def maintained(self):
        return maintain.apply(self.old, self.signed, self.shapes_after)

    def needs(self):
        return mining.thresholds(self.shapes_after, self.support)


def captains(spark, sf):
    return Change(c.captains(spark, sf), c.captains(spark, sf, CAPTAIN_AFTER), "0.6")


def documents(spark, sf, before, after, support="0.05"):
    rows = c.document_paths(spark, sf)
    return Change(before(rows), after(rows), support)


def _base(rows):
    return rows.filter("tree_id % 10 < 8")


def _modified(rows):
    """Ids that end in 0 go, those in 8 and 9 come, and those in 1 lose or gain their table."""
    path = F.lit("document/table")
    toggled = F.when(F.array_contains("paths", path), F.array_remove("paths", "document/table")).otherwise(F.array_sort(F.array_append("paths", path)))
    return rows.filter("tree_id % 10 <> 0").withColumn("paths", F.when(F.col("tree_id") % 10 == 1, toggled).otherwise(F.col("paths")))


def captains_after_update(spark, sf):
    return c.rows_of(captains(spark, sf).maintained().maximal())


def baseline_rerun(spark, sf):
    change = captains(spark, sf)
    return c.rows_of(maintain.rerun(change.shapes_after, change.old).maximal())


def maximal_diff(spark, sf):
    change = captains(spark, sf)
    return measures.maximal_diff(change.old, change.maintained()).select("key", "change")


def docs_maintained(spark, sf):
    return c.rows_of(documents(spark, sf, _base, _modified).maintained().maximal())


def maintained_equals_rerun(spark, sf):
    change = documents(spark, sf, _base, _modified)
    rest = maintain.difference(change.maintained(), maintain.rerun(change.shapes_after, change.old))
    return rest.agg(F.lit("documents").alias("collection"), F.count(F.lit(1)).alias("differing"))


def source_removed(spark, sf):
    return c.rows_of(documents(spark, sf, lambda r: r, lambda r: r.filter("source <> 'src7'")).maintained().maximal())


def source_added(spark, sf):
    return c.rows_of(documents(spark, sf, lambda r: r.filter("source <> 'src19'"), lambda r: r).maintained().maximal())


def delta_diff(spark, sf):
    return documents(spark, sf, _base, _modified).delta.groupBy("source", "op").agg(F.count(F.lit(1)).alias("n"))


def signed_shapes(spark, sf):
    return captains(spark, sf).signed.select(F.array_join("items", "|").alias("key"), "weight")


def delta_net(spark, sf):
    """The eight rules of net effect, on customers' histories of up to three steps: nets by kind of history."""
    steps = [
        (1, "insert", None, "a"), (1, "delete", "a", None),
        (2, "insert", None, "a"), (2, "modify", "a", "b"),
        (3, "modify", "a", "b"), (3, "modify", "b", "c"),
        (4, "modify", "a", "b"), (4, "delete", "b", None),
        (5, "delete", "a", None), (5, "insert", None, "a"),
        (6, "delete", "a", None), (6, "insert", None, "b"),
        (7, "modify", "a", "b"), (7, "modify", "b", "a"),
        (8, "delete", "a", None),
    ]
    rows = [{"kind": t, "op": op, "old_text": o, "new_text": n, "tick": i} for i, (t, op, o, n) in enumerate(steps)]
    kinds = literal_rows(spark, rows, "kind:bigint,op:string,old_text:string,new_text:string,tick:bigint")
    own = table(spark, sf, "customer").select(F.col("c_custkey").cast("bigint").alias("tree_id"), (F.col("c_custkey") % 8 + 1).alias("kind"))
    history = own.join(F.broadcast(kinds), "kind").withColumns({"collection": F.lit("customers"), "source": F.lit("customers")})
    nets = evolve.net(history.drop("kind")).groupBy((F.col("tree_id") % 8 + 1).alias("kind"), "op", "old_text", "new_text")
    return nets.agg(F.count(F.lit(1)).alias("n"))


def gate_fires(spark, sf):
    change = captains(spark, sf)
    return evolve.gate(change.old.lattice, change.delta, change.signed, "tree", change.needs()).select("collection", "flips", "fires")


def gate_silent(spark, sf):
    """One tree changes far from the threshold: the gate is silent and shifted counts are right."""
    rows = c.document_paths(spark, sf)
    one = rows.withColumn("paths", F.when(F.col("tree_id") == 7, F.array(F.lit("document"))).otherwise(F.col("paths")))
    change = Change(rows, one, "0.5")
    told = evolve.gate(change.old.lattice, change.delta, change.signed, "tree", change.needs()).select("fires")
    shifted = maintain.Update(change.old, change.signed).quiet()
    again = maintain.rerun(change.shapes_after, change.old)
    wrong = maintain.difference(shifted, again).agg(F.count(F.lit(1)).alias("differing"))
    return told.join(F.broadcast(wrong))


def watchlist(spark, sf):
    """Patterns within one tree of the threshold of 900 of 1,500."""
    change = captains(spark, sf)
    return evolve.watchlist(change.old.lattice, mining.thresholds(evolve.snapshot_shapes(change.before), "0.6"), 1).select("key", "n", "status")


def rethreshold(spark, sf):
    low = c.mined(c.order_paths(spark, sf), "0.6")
    return c.rows_of(mining.rethreshold(low, "0.85").maximal())


def store_lattice(spark, sf):
    """Commit twice under one batch, read back: versions and rows."""
    store = LatticeStore(spark, scratch(spark, "store"))
    result = c.mined(c.captains(spark, sf), "0.6")
    first = store.commit(result, "a")
    again = store.commit(result, "a")
    back = store.load()
    return back.lattice.groupBy("status").agg(F.count(F.lit(1)).alias("n")).withColumns({"first": F.lit(first).cast("bigint"), "again": F.lit(again).cast("bigint")})


def agent_stream(spark, sf):
    """The agent over a file stream of three ticks of documents ends where mining anew does."""
    rows = c.snapshot(c.document_paths(spark, sf))
    folder, inbox = scratch(spark, "agent"), scratch(spark, "inbox")
    agent = Agent(spark, folder, "0.05")
    agent.start(rows.filter("tree_id % 10 < 8"))
    ticks = [
        rows.filter("tree_id % 10 = 8").withColumns({"tick": F.lit(1).cast("bigint"), "gone": F.lit(False)}),
        rows.filter("tree_id % 10 = 9").withColumns({"tick": F.lit(2).cast("bigint"), "gone": F.lit(False)}),
        rows.filter("tree_id % 10 = 0").withColumns({"tick": F.lit(3).cast("bigint"), "gone": F.lit(True)}),
    ]
    for t in ticks:
        t.select("collection", "source", "tree_id", "tick", "text", "gone").coalesce(1).write.mode("append").parquet(inbox)
    agent.watch(inbox).awaitTermination()
    return c.rows_of(agent.store.load().maximal())


def urls(spark, sf):
    """Pages by host: ids that end in 0 go, those in 8 and 9 come, those in 1 toggle their fragment."""
    rows, path = c.url_rows(spark, sf), F.lit("url/fragment")
    toggled = F.when(F.array_contains("paths", path), F.array_remove("paths", "url/fragment")).otherwise(F.array_sort(F.array_append("paths", path)))
    after = rows.filter("tree_id % 10 <> 0").withColumn("paths", F.when(F.col("tree_id") % 10 == 1, toggled).otherwise(F.col("paths")))
    return Change(_base(rows), after, "0.1")


def urls_maintained(spark, sf):
    return c.rows_of(urls(spark, sf).maintained().maximal())


def urls_delta(spark, sf):
    return urls(spark, sf).delta.groupBy("source", "op").agg(F.count(F.lit(1)).alias("n"))


def baseline_no_gate(spark, sf):
    """Levels judged anew whether or not anything can flip."""
    change = documents(spark, sf, _base, _modified)
    return c.rows_of(maintain.always_levels(change.old, change.signed, change.shapes_after).maximal())


def baseline_no_border(spark, sf):
    """Without a stored border the updated forest has to be mined from zero."""
    change = documents(spark, sf, _base, _modified)
    return c.rows_of(mining.mine(change.shapes_after, change.support).maximal())


def one_document(spark, sf):
    rows = c.document_paths(spark, sf)
    return Change(rows, rows.withColumn("paths", F.when(F.col("tree_id") == 7, F.array(F.lit("document"))).otherwise(F.col("paths"))), "0.5")


def maintenance_work(spark, sf):
    """What a change far from the threshold and one across it cost, against mining anew."""
    out = None
    for name, change in (("captains", captains(spark, sf)), ("one document", one_document(spark, sf))):
        told = measures.maintenance(change.old, change.signed, change.shapes_after).select(F.lit(name).alias("change"), "signed_shapes", "all_shapes", "flips", "scanned")
        out = told if out is None else out.unionByName(told)
    return out


def gate_quality(spark, sf):
    """Four changes of captains, of which three move a structure across 60 %: the gate against the truth."""
    at = F.col("tree_id")
    lose = lambda rows, who, path: rows.withColumn("paths", F.when(at == who, F.array_remove("paths", path)).otherwise(F.col("paths")))
    gain = lambda rows, who, path: rows.withColumn("paths", F.when(at == who, F.array_sort(F.array_union("paths", F.array(F.lit(path))))).otherwise(F.col("paths")))
    rows = c.captains(spark, sf)
    ticks = [c.captains(spark, sf, CAPTAIN_AFTER), lose(rows, 2, "captain/certificate"), gain(rows, 3, "captain/country"), lose(rows, 2, "captain/country")]
    base, out = captains(spark, sf).old, None
    for k, after in enumerate(ticks):
        change = Change(rows, after, "0.6")
        fired = evolve.gate(base.lattice, change.delta, change.signed, "tree", change.needs()).select("fires").first()[0]
        changed = not measures.maximal_diff(base, maintain.rerun(change.shapes_after, base)).isEmpty()
        row = literal_rows(spark, [{"tick": k, "fired": fired, "changed": changed}], "tick:bigint,fired:boolean,changed:boolean")
        out = row if out is None else out.unionByName(row)
    return measures.gate_quality(out)


def new_labels(spark, sf):
    """A field that no tree had comes with some: it enters the border, and one that goes leaves it."""
    rows = c.captains(spark, sf)
    some = F.col("tree_id") % 10 == 0
    after = rows.withColumn("paths", F.when(some, F.array_append(F.array_remove("paths", "captain/country"), F.lit("captain/ship"))).otherwise(F.array_remove("paths", "captain/country")))
    lattice = Change(rows, after, "0.6").maintained().lattice
    return lattice.filter("key LIKE '%ship%' OR key LIKE '%country%'").select("key", "n", "status")


def delta_union(spark, sf):
    """The deltas of two sources, compared each by itself, as one relation."""
    rows = c.document_paths(spark, sf)
    parts = []
    for name in ("src1", "src2"):
        own = rows.filter(F.col("source") == name)
        parts.append(evolve.diff(c.snapshot(_base(own)), c.snapshot(_modified(own))))
    return evolve.union(parts).groupBy("source", "op").agg(F.count(F.lit(1)).alias("n"))


def sessions_agent(spark, sf):
    """The agent over a file stream of event sessions, a tick a day for the last three days.

    A day's file holds the sessions that the day begins or goes on with; the result is that
    of mining the sessions of all days.
    """
    events = table(spark, sf, "events").withColumn("day", F.to_date("ts"))
    days = [r.day for r in events.select("day").distinct().orderBy(F.desc("day")).limit(4).collect()][::-1]
    upto = lambda d: encode.sequence_text(lists.sessions(events.filter(F.col("day") <= F.lit(d)))).select("collection", "source", "tree_id", F.col("seq_text").alias("text"))
    agent, inbox = Agent(spark, scratch(spark, "agent"), "0.2", "sequence"), scratch(spark, "inbox")
    before = frozen(upto(days[0]))
    agent.start(before)
    for k, day in enumerate(days[1:], 1):
        now = frozen(upto(day))
        new = now.exceptAll(before).withColumns({"tick": F.lit(k).cast("bigint"), "gone": F.lit(False)})
        new.select("collection", "source", "tree_id", "tick", "text", "gone").coalesce(1).write.mode("append").parquet(inbox)
        before = now
    agent.watch(inbox).awaitTermination()
    return c.rows_of(agent.store.load().maximal())


def asof_snapshot(spark, sf):
    """Documents as of tick 1 of a history of three."""
    rows = c.snapshot(c.document_paths(spark, sf))
    history = None
    for tick, condition, gone in ((0, "tree_id % 10 < 8", False), (1, "tree_id % 10 = 8", False), (2, "tree_id % 10 = 0", True)):
        part = rows.filter(condition).withColumns({"tick": F.lit(tick).cast("bigint"), "gone": F.lit(gone)})
        history = part if history is None else history.unionByName(part)
    return evolve.snapshot_at(history, 1).groupBy("source").agg(F.count(F.lit(1)).alias("n"))


def dedup_snapshots(spark, sf):
    rows = c.snapshot(c.document_paths(spark, sf))
    twice = rows.unionByName(rows)
    return twice.dropDuplicates(["collection", "source", "tree_id"]).groupBy("source").agg(F.count(F.lit(1)).alias("n"))


QUERIES = {
    "captains_after_update": captains_after_update,
    "baseline_rerun": baseline_rerun,
    "maximal_diff": maximal_diff,
    "docs_maintained": docs_maintained,
    "maintained_equals_rerun": maintained_equals_rerun,
    "source_removed": source_removed,
    "source_added": source_added,
    "delta_diff": delta_diff,
    "signed_shapes": signed_shapes,
    "delta_net": delta_net,
    "gate_fires": gate_fires,
    "gate_silent": gate_silent,
    "watchlist": watchlist,
    "rethreshold": rethreshold,
    "store_lattice": store_lattice,
    "stream_delta": agent_stream,
    "asof_snapshot": asof_snapshot,
    "dedup_snapshots": dedup_snapshots,
    "urls_maintained": urls_maintained,
    "urls_delta": urls_delta,
    "baseline_no_gate": baseline_no_gate,
    "baseline_no_border": baseline_no_border,
    "maintenance_work": maintenance_work,
    "gate_quality": gate_quality,
    "new_labels": new_labels,
    "delta_union": delta_union,
    "sessions_agent": sessions_agent,
}

_AFTER = c.mask_sql("SELECT * FROM customer", CAPTAIN_AFTER)
_TABLE = 1 << sorted(DOCUMENT).index("document/table")
_DOCS = MASKS["documents"]
_MODIFIED = f"SELECT CASE WHEN doc_id % 10 = 1 THEN xor(mask, {_TABLE}) ELSE mask END AS mask FROM ({_DOCS.replace('AS mask FROM', 'AS mask, doc_id FROM')}) WHERE doc_id % 10 <> 0"
_FRAGMENT = 1 << sorted(URL).index("url/fragment")
_URLS = f"SELECT CASE WHEN page_id % 10 = 1 THEN xor(mask, {_FRAGMENT}) ELSE mask END AS mask FROM ({MASKS['urls'].replace('AS mask FROM', 'AS mask, page_id FROM')}) WHERE page_id % 10 <> 0"
_ONE = f"SELECT CASE WHEN doc_id = 7 THEN {1 << sorted(DOCUMENT).index('document')} ELSE mask END AS mask FROM ({_DOCS.replace('AS mask FROM', 'AS mask, doc_id FROM')})"


def _work_sql(name, before, after, flips):
    return f"""SELECT '{name}' AS change, (SELECT count(*) FROM (SELECT mask FROM (SELECT mask, 1 AS w FROM ({after}) UNION ALL SELECT mask, -1 FROM ({before})) GROUP BY mask HAVING sum(w) <> 0)) AS signed_shapes,
      (SELECT count(DISTINCT mask) FROM ({after})) AS all_shapes, ({flips})::BIGINT AS flips, CASE WHEN ({flips}) > 0 THEN (SELECT count(DISTINCT mask) FROM ({after})) ELSE 0 END AS scanned"""


_FULL = "'captain|captain/certificate|captain/country|captain/name'"

ORACLES = {
    "captains_after_update": c.maximal_sql("captains", _AFTER, CAPTAIN, "60"),
    "baseline_rerun": c.maximal_sql("captains", _AFTER, CAPTAIN, "60"),
    "maximal_diff": f"SELECT * FROM (VALUES ({_FULL}, 'new'), ('captain|captain/certificate|captain/name', 'lost'), ('captain|captain/country|captain/name', 'lost')) v(key, change)",
    "docs_maintained": c.maximal_sql("documents", _MODIFIED, DOCUMENT, "5"),
    "maintained_equals_rerun": "SELECT 'documents' AS collection, 0::BIGINT AS differing",
    "source_removed": c.maximal_sql("documents", c.mask_sql(c.DOCUMENT_SQL, DOCUMENT, "WHERE source <> 'src7'"), DOCUMENT, "5"),
    "source_added": c.maximal_sql("documents", _DOCS, DOCUMENT, "5"),
    "delta_diff": "SELECT source, CASE WHEN doc_id % 10 >= 8 THEN 'insert' WHEN doc_id % 10 = 0 THEN 'delete' ELSE 'modify' END AS op, count(*) AS n FROM documents WHERE doc_id % 10 IN (0, 1, 8, 9) GROUP BY ALL",
    "signed_shapes": f"""WITH b AS ({MASKS['captains']}), a AS ({_AFTER}), s AS (SELECT mask, 1 AS w FROM a UNION ALL SELECT mask, -1 FROM b)
      SELECT {c.key_sql(CAPTAIN, 'mask')} AS key, sum(w)::BIGINT AS weight FROM s GROUP BY mask HAVING sum(w) <> 0""",
    "delta_net": """SELECT kind, op, old_text, new_text, count(*) AS n FROM customer JOIN (VALUES (2::BIGINT, 'insert', NULL, 'b'), (3, 'modify', 'a', 'c'), (4, 'delete', 'a', NULL), (6, 'modify', 'a', 'b'), (8, 'delete', 'a', NULL))
      v(kind, op, old_text, new_text) ON kind = c_custkey % 8 + 1 GROUP BY ALL""",
    "gate_fires": f"""WITH b AS ({MASKS['captains']}), a AS ({_AFTER}), p(c) AS (VALUES (1), (3), (5), (9), (11), (13), (7), (15)),
      n AS (SELECT c, (SELECT count(*) FROM b WHERE mask & c = c) AS old, (SELECT count(*) FROM a WHERE mask & c = c) AS new, (SELECT count(*) FROM b) AS trees FROM p)
      SELECT 'captains' AS collection, count(*) FILTER ((old * 100 >= 60 * trees) <> (new * 100 >= 60 * trees))::BIGINT AS flips, bool_or((old * 100 >= 60 * trees) <> (new * 100 >= 60 * trees)) AS fires
      FROM n WHERE c NOT IN (15)""",
    "gate_silent": "SELECT false AS fires, 0::BIGINT AS differing",
    "watchlist": f"""WITH {c.frequent_sql(MASKS['captains'], CAPTAIN, '60')} SELECT {c.key_sql(CAPTAIN)} AS key, n, 'F' AS status FROM f
      WHERE abs(n - ceil((SELECT count(*) FROM t) * 0.6)) <= 1""",
    "rethreshold": c.maximal_sql("orders", MASKS["orders"], c.ORDER, "85"),
    "store_lattice": f"""WITH {c.frequent_sql(MASKS['captains'], CAPTAIN, '60')}
      SELECT 'F' AS status, count(*) AS n, 1::BIGINT AS first, 1::BIGINT AS again FROM f UNION ALL
      SELECT 'B', count(*), 1, 1 FROM sup s WHERE n * 100 < 60 * (SELECT count(*) FROM t) AND NOT EXISTS (
        SELECT 1 FROM sup q WHERE q.c <> s.c AND q.c & s.c = q.c AND q.n * 100 < 60 * (SELECT count(*) FROM t)) HAVING count(*) > 0""",
    "stream_delta": c.maximal_sql("documents", c.mask_sql(c.DOCUMENT_SQL, DOCUMENT, "WHERE doc_id % 10 <> 0"), DOCUMENT, "5"),
    "asof_snapshot": "SELECT source, count(*) AS n FROM documents WHERE doc_id % 10 <= 8 GROUP BY source",
    "dedup_snapshots": "SELECT source, count(*) AS n FROM documents GROUP BY source",
    "urls_maintained": c.maximal_sql("urls", _URLS, URL, "10"),
    "urls_delta": """SELECT array_to_string(string_split(regexp_extract(url, '^[a-z]+://([^/?#:]+)', 1), '.')[-2:], '.') AS source,
      CASE WHEN page_id % 10 >= 8 THEN 'insert' WHEN page_id % 10 = 0 THEN 'delete' ELSE 'modify' END AS op, count(*) AS n FROM pages WHERE page_id % 10 IN (0, 1, 8, 9) GROUP BY ALL""",
    "baseline_no_gate": c.maximal_sql("documents", _MODIFIED, DOCUMENT, "5"),
    "baseline_no_border": c.maximal_sql("documents", _MODIFIED, DOCUMENT, "5"),
    "gate_quality": "SELECT 3::BIGINT AS fired, 3::BIGINT AS changed, 3::BIGINT AS hits, 0::BIGINT AS missed",
    "new_labels": """SELECT 'captain|captain/ship' AS key, count(*) AS n, 'B' AS status FROM customer WHERE c_custkey % 10 = 0""",
    "delta_union": "SELECT source, CASE WHEN doc_id % 10 >= 8 THEN 'insert' WHEN doc_id % 10 = 0 THEN 'delete' ELSE 'modify' END AS op, count(*) AS n FROM documents WHERE doc_id % 10 IN (0, 1, 8, 9) AND source IN ('src1', 'src2') GROUP BY ALL",
    "sessions_agent": _TABLES["sessions_maximal"],
}
ORACLES["maintenance_work"] = _work_sql("captains", MASKS["captains"], _AFTER, f"SELECT flips FROM ({ORACLES['gate_fires']})") + " UNION ALL " + _work_sql("one document", _DOCS, _ONE, "SELECT 0")
