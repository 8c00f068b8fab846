import os

import pytest

from strandsift import registry
from tests.oracle import same_rows

SF = "/root/testdata/sf0.001"
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="needs the given tables")


@pytest.mark.parametrize("name", sorted(registry.SQL))
def test_query_equals_its_sql(spark, name):
    same_rows(spark, SF, registry.QUERIES[name], registry.SQL[name])
