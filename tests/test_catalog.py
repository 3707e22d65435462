"""Every query with SQL agrees with it on the small tables; the others run."""

import duckdb
import pytest

from blameflow.catalog import ORACLES, QUERIES

D = "/root/testdata/sf0.001"
MEASURED = ("experiment_", "case_")  #: see test_experiments.py


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.sql(f"create view {t} as select * from '{D}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", sorted(q for q in QUERIES if not q.startswith(MEASURED)))
def test_query(spark, duck, name):
    got = QUERIES[name](spark, D).toPandas()
    if name not in ORACLES:
        return
    want = duck.sql(ORACLES[name]).df()
    columns = sorted(want.columns)
    assert sorted(got.columns) == columns
    as_rows = lambda f: f[columns].astype(str).sort_values(columns).reset_index(drop=True)
    assert as_rows(want).equals(as_rows(got))


def test_plans_have_no_cartesian_product_or_python(spark):
    for name in ("detect_ineq_pairs", "contrib_sum_le", "removal_sum", "split_local", "candidate_weights"):
        plan = QUERIES[name](spark, D)._jdf.queryExecution().executedPlan().toString()
        assert "CartesianProduct" not in plan and "Python" not in plan, name
