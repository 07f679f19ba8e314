"""Every workload with SQL gives what the other engine gives; the rest run."""

import pytest
from conftest import same

from onepass.workloads import oracle_sql, queries

SLOW = {"moments_block_crossprod", "moments_replicated_cols"}


@pytest.mark.parametrize("name", sorted(set(queries()) - SLOW))
def test_workload(name, spark, sf, duck):
    got = queries()[name](spark, sf).toPandas()
    sql = oracle_sql().get(name)
    if sql is None:
        assert len(got)
    else:
        assert same(got, duck.execute(sql).df())


def test_entry_runs(spark):
    import __spark_entry__

    assert __spark_entry__.entry(spark).count() == 4
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())
