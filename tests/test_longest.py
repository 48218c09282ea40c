"""Titles are looked up for spans as long as they are."""

from __future__ import annotations

import pytest

from segmatch import catalog
from segmatch.catalog.search import TITLE_WORDS
from tests import test_catalog


@pytest.mark.parametrize("method", ["exact", "iterative", "segmented"])
def test_spans_of_whole_titles(spark, sf, method):
    name = f"batch_{method}_title"
    assert catalog.queries()[name](spark, sf).selectExpr("max(u - t + 1)").first()[0] == TITLE_WORDS
    test_catalog.test_equals_sql(spark, sf, name)
