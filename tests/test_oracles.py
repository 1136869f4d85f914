"""Every query with SQL equals it on the smallest tables; the others run and give rows."""

import pytest

from graphmend.workloads.catalogue import ORACLE_SQL, QUERIES
from tests.oracle import connect, same


@pytest.fixture(scope="module")
def con(sf_dir):
    return connect(sf_dir)


@pytest.mark.parametrize("name", sorted(QUERIES))
def test_query(spark, sf_dir, con, name):
    frame = QUERIES[name](spark, sf_dir).toPandas()
    if name in ORACLE_SQL:
        assert same(frame, con.sql(ORACLE_SQL[name]).df()) == ""
    else:
        assert len(frame.columns) > 0 and (len(frame) > 0 or name.startswith(("mine", "matcher", "review")))
