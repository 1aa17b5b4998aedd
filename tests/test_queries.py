"""Every registered query of the library's own against its SQL; the others at least run."""

import pytest

from oracle import check
from spillway.queries import models, relational, sorting, streams, workloads

MODULES = (sorting, models, relational, streams, workloads)
QUERIES = {k: f for m in MODULES for k, f in m.QUERIES.items()}
ORACLE = {k: f for m in MODULES for k, f in m.ORACLE.items()}


@pytest.mark.parametrize("name", sorted(ORACLE))
def test_equals_its_sql(spark, sf, name):
    check(spark, sf, QUERIES[name], ORACLE[name])
    spark.catalog.clearCache()


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(ORACLE)))
def test_runs(spark, sf, name):
    assert QUERIES[name](spark, sf).count() > 0


def test_names_are_registered_once():
    assert len(QUERIES) == sum(len(m.QUERIES) for m in MODULES)
    assert set(ORACLE) <= set(QUERIES)
