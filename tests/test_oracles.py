"""Every query with SQL gives what DuckDB gives."""

import pytest

from conftest import canonical
from gridpulse.plans import registry


SLOW: set[str] = set()


@pytest.mark.parametrize("name", [n for n in registry.ORACLES if n not in SLOW])
def test_query_equals_sql(spark, duck, sf_dir, name):
    got = registry.QUERIES[name](spark, sf_dir).toPandas()
    want = duck.execute(registry.ORACLES[name]).df()
    assert canonical(got) == canonical(want)


def test_every_oracle_has_a_query():
    assert set(registry.ORACLES) <= set(registry.QUERIES)


@pytest.mark.parametrize("name", sorted(set(registry.QUERIES) - set(registry.ORACLES)))
def test_queries_without_sql_run(spark, sf_dir, name):
    assert registry.QUERIES[name](spark, sf_dir).count() > 0


@pytest.mark.parametrize("level", ["plug", "house"])
def test_shedding_errors_are_told_of_every_day(spark, sf_dir, level):
    days = lambda name: {r["bin"] // 4 for r in registry.QUERIES[name](spark, sf_dir).select("bin").collect()}
    first, every = days(f"shed_error_{level}"), days(f"shed_error_{level}_all")
    assert first < every and max(every) >= 19723 + 28


def test_table_function_explodes_every_slice(spark, duck, sf_dir):
    slices = duck.execute("SELECT count(*) FROM (SELECT DISTINCT user_id, epoch_us(ts) // 3600000000 FROM events)").fetchall()[0][0]
    assert registry.QUERIES["udtf_explode_all"](spark, sf_dir).count() == 4 * slices
