"""Registered queries against DuckDB on the smallest tables."""

import pytest

from conftest import SF, same_rows
from structmine import workloads

# A spread over all modules; the driver's gate runs every key.
KEYS = [
    "person_maximal_tree", "person_maximal_sequence", "person_levels_sequence", "person_border_sequence", "person_border_tree", "encode_example", "inclusion_example", "notation_example",
    "scope_example", "threshold_example", "ancestors_cte", "captains_60", "captains_25", "captains_100", "orders_maximal_85", "collections_maximal", "pages_path_support", "url_maximal", "conv_gapped_support",
    "sessions_gapped_support", "sessions_return_reload", "baseline_flat", "bitmap_pair_support", "captains_after_update", "docs_maintained", "maintained_equals_rerun", "delta_net", "gate_silent",
    "lattice_edges", "filter_media", "sql_contains", "stream_tumbling", "unroll_cycle", "json_paths",
]


@pytest.mark.parametrize("key", KEYS)
def test_against_sql(spark, duck, key):
    same_rows(workloads.QUERIES[key](spark, SF), duck, workloads.ORACLES[key])


# Queries whose trees once were made up, and now come from a given table.
FROM_TABLES = [
    "ancestor_range",
    "ancestors_cte",
    "common_root",
    "decoded_patterns",
    "delta_net",
    "encode_example",
    "exactness",
    "filter_media",
    "inclusion_example",
    "json_paths",
    "kept_paths",
]


@pytest.mark.parametrize("key", FROM_TABLES)
def test_rows_come_from_a_given_table(spark, duck, key):
    """The result follows the table, and without it there is none."""
    from pyspark.errors import AnalysisException

    same_rows(workloads.QUERIES[key](spark, SF), duck, workloads.ORACLES[key])
    with pytest.raises(AnalysisException):
        workloads.QUERIES[key](spark, "/nowhere").count()


def test_every_oracle_has_a_query():
    assert set(workloads.ORACLES) <= set(workloads.QUERIES)


def test_graph_document_parses(spark):
    import xml.etree.ElementTree as ET

    row = workloads.QUERIES["graph_document"](spark, SF).first()
    graph = ET.fromstring(row.xml).find("graph")
    nodes = {n.get("name") for n in graph.findall("node")}
    edges = [(e.get("source"), e.get("target")) for e in graph.findall("edge")]
    assert "captain|captain/name" in nodes and all(a in nodes and b in nodes for a, b in edges)


def test_user_days_against_brute_force(spark):
    """All ordered patterns of up to four nodes that 5 % of users have."""
    from collections import Counter
    from itertools import combinations

    from structmine.workloads import mining_tables

    days = {}
    for r in sorted(spark.read.parquet(f"{SF}/events.parquet").selectExpr("user_id", "to_date(ts) d", "ts", "event_id", "event_type").collect()):
        days.setdefault(r.user_id, {}).setdefault(r.d, []).append(f"L:{r.event_type}:3")
    seen, day = Counter(), "L:day:2"
    for own in days.values():
        lists, found = list(own.values()), {()}
        found |= {(day,) * k for k in (1, 2, 3) if len(lists) >= k}
        for at, events in enumerate(lists):
            found |= {(day, *e) for n in (1, 2) for e in combinations(events, n)}
            found |= {(day, e, day) for e in events if at + 1 < len(lists)} | {(day, day, e) for e in events if at}
        seen.update("|".join(("S:user:1", *p)) for p in found)
    want = sorted((k, n) for k, n in seen.items() if n >= 0.05 * len(days))
    assert sorted((r.key, r.n) for r in mining_tables.user_days_ordered(spark, SF).collect()) == want
