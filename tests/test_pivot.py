"""The matrix of methods and dictionaries has all of both."""

from __future__ import annotations

from segmatch import catalog
from tests import test_catalog


def test_every_method_and_dictionary_is_counted(spark, sf):
    got = {r["dict_id"]: r.asDict() for r in catalog.queries()["agg_pivot_methods"](spark, sf).collect()}
    assert set(got) == {"title", "author"}
    for r in got.values():
        assert set(r) == {"dict_id", *(f"{m}_{x}" for m in ("iterative", "progressive", "segmented") for x in ("spans", "matches"))}
        assert r["iterative_matches"] == r["progressive_matches"] == r["segmented_matches"] > 0
    test_catalog.test_equals_sql(spark, sf, "agg_pivot_methods")
