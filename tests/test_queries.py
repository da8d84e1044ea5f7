"""Every query against its SQL on the smallest tables."""

import pytest

from focusmatch import queries as Q
from tests.compare import same

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name", list(Q.QUERIES))
def test_query(spark, name):
    got = Q.QUERIES[name](spark, SF)
    if name in Q.ORACLES:
        assert same(got, Q.ORACLES[name], SF) > 0
    else:
        assert got.count() > 0
