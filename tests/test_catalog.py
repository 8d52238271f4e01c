"""Every registered interval query against its SQL."""

import pytest

from spanindex.plans import catalog


def test_every_query_has_sql():
    assert set(catalog.queries()) == set(catalog.oracle_sql())


@pytest.mark.parametrize("name", list(catalog.oracle_sql()))
def test_query(name, same):
    same(catalog.queries()[name], catalog.oracle_sql()[name])
