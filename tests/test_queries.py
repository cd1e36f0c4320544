"""Every query outside the corpus operators: its SQL, or that it runs."""

import pytest

from hdvec import workloads
from tests import oracle

Q, O = workloads.queries(), workloads.oracles()


@pytest.mark.parametrize("name", sorted(O))
def test_matches_sql(spark, sf, name):
    oracle.check(spark, sf, name, Q[name], O[name])


@pytest.mark.parametrize("name", sorted(set(Q) - set(O)))
def test_runs(spark, sf, name):
    assert Q[name](spark, sf).count() > 0


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).columns == ["query_id", "obj_id", "dist", "rank"]
    assert set(e.oracle_sql()) <= set(e.queries())
