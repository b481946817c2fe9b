"""Every query of the library runs at the smallest size and agrees with its SQL."""

from __future__ import annotations

import pytest

from rulegrove import catalog
from tests.compare import check


@pytest.mark.parametrize("name", sorted(catalog.QUERIES))
def test_query(spark, folder, name):
    check(spark, folder, name, catalog.QUERIES, catalog.ORACLES)


def test_every_oracle_has_a_query():
    assert set(catalog.ORACLES) <= set(catalog.QUERIES)
