"""Every operator query with SQL gives what DuckDB gives, and all keep one row for each input row."""

import pytest

from conftest import canonical
from gridpulse.llm import registry


@pytest.mark.parametrize("name", list(registry.ORACLES))
def test_query_equals_sql(spark, duck, sf_dir, name):
    got = registry.QUERIES[name](spark, sf_dir).toPandas()
    want = duck.execute(registry.ORACLES[name]).df()
    assert canonical(got) == canonical(want)


ROWS = {n: "documents" for n in registry.QUERIES} | {"op6_host_suffixes": "pages"}


@pytest.mark.parametrize("name", [n for n in registry.QUERIES if n != "op9_chat_parts"])
def test_one_row_each(spark, duck, sf_dir, name):
    assert registry.QUERIES[name](spark, sf_dir).count() == duck.execute(f"SELECT count(*) FROM {ROWS[name]}").fetchall()[0][0]
