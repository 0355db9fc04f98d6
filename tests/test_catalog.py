"""Every query with an oracle equals DuckDB; the queries run side by side in a few threads."""

from concurrent.futures import ThreadPoolExecutor

import pytest

from coherence import catalog, experiments, surface

from .oracle import rows, run

ALL = catalog.ORACLE_SQL | surface.ORACLE_SQL | experiments.ORACLE_SQL
QUERIES = catalog.QUERIES | surface.QUERIES | experiments.QUERIES


@pytest.fixture(scope="module")
def answers(spark, sf):
    with ThreadPoolExecutor(6) as pool:
        yield {name: pool.submit(lambda n: QUERIES[n](spark, sf).toPandas(), name) for name in ALL}
        pool.shutdown(cancel_futures=True)


@pytest.mark.parametrize("name", list(ALL))
def test_equals_duckdb(answers, sf, name):
    assert rows(answers[name].result()) == rows(run(ALL[name], sf))


def test_entry(spark):
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries())
    out = e.entry(spark)
    assert out.columns == ["objs", "attrs", "n_objs", "n_attrs"] and out.count() == 13
