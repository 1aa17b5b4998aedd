"""The operators' queries against their SQL; the pipeline as registered."""

import pytest

import __spark_entry__ as entry_module
from oracle import check
from spillway.llm import queries


@pytest.mark.parametrize("name", sorted(queries.ORACLE))
def test_equals_its_sql(spark, sf, name):
    check(spark, sf, queries.QUERIES[name], queries.ORACLE[name])


def test_all_are_registered(spark, sf):
    names = entry_module.queries()
    assert "pipeline" in names and all(any(n.startswith(f"op{i}_") for n in names) for i in range(1, 11))
    out = names["pipeline"](spark, sf)
    assert 0 < out.count() <= spark.read.parquet(f"{sf}/documents.parquet").count()
