"""The registry, and a few queries against SQL on the smallest tables."""

from __future__ import annotations

import duckdb
import pytest

import __spark_entry__ as entry
from segmatch import catalog

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.mark.parametrize("name", ["dict_profile", "global_strong", "batch_segmented_title", "batch_progressive_author", "viterbi_exact", "labelled_orders", "stream_text_topk", "set_except", "join_asof_events", "simple_early_stop", "batch_segmented_strict", "batch_segmented_by_rule", "lower_bound_title", "lower_bound_optimal", "cost_point_queries", "contamination_spans", "viterbi_paths", "viterbi_brute", "lookup_prf", "labelled_citation", "scan_templates", "dict_refreshed", "agg_stop_tokens", "sample_by_hash", "stream_late", "stream_state"])
def test_equals_sql(spark, sf, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    want = con.execute(catalog.oracle_sql()[name])
    cols = [c[0] for c in want.description]
    flat = lambda rows: sorted(tuple(round(x, 5) if isinstance(x, float) else x for x in r) for r in rows)
    assert flat(map(tuple, catalog.queries()[name](spark, sf).select(*cols).collect())) == flat(want.fetchall())


def test_registry():
    assert set(catalog.oracle_sql()) <= set(catalog.queries()) and set(entry.oracle_sql()) <= set(entry.queries())
    assert "batch_segmented_title" in entry.queries()
