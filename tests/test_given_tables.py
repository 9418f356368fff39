"""Queries that once made their rows up read a given table."""

import pytest

from approxsub.workloads import registry


@pytest.mark.parametrize("name", ("e_base_forms", "e_minimal_forms", "k_cells_pair", "k_intervals", "sql_udtfs", "wk_fixture_base", "wk_fixture_counts"))
def test_reads_pages(spark, sf, name):
    read = registry.queries()[name](spark, sf).inputFiles()
    assert any(f.endswith("pages.parquet") for f in read)
