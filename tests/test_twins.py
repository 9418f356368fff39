"""Every query outside the labelling workloads that has a DuckDB twin, on the smallest tables."""

import pytest

from approxsub.workloads import registry
from compare import compare, connect

NAMES = sorted(k for k in registry.oracles() if not k.startswith("wk_label_") and k != "c_trie_relational")


@pytest.fixture(scope="module")
def twins(sf):
    return connect(sf)


@pytest.mark.parametrize("name", NAMES)
def test_twin(spark, sf, twins, name):
    assert compare(spark, twins, name, registry.queries()[name], registry.oracles()[name], sf) is None
