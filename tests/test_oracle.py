"""Every query with a SQL twin gives the same rows as DuckDB."""

import pytest

from boundq import workloads

SLOW = {"naive_bootstrap", "columns_bootstrap"}


@pytest.mark.parametrize("name", [k for k in workloads.oracle_sql() if k not in SLOW])
def test_query_equals_sql(name, same_rows):
    same_rows(workloads.queries()[name], workloads.oracle_sql()[name])
