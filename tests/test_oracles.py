"""Every query with SQL against DuckDB; the others for rows."""

import pytest
from compare import database, differences
from pyspark.errors import AnalysisException

from shroudset.plans.queries import ORACLE_SQL, QUERIES


@pytest.fixture(scope="module")
def databases(small, medium):
    return {d: database(d) for d in (small, medium)}


@pytest.mark.parametrize("name", sorted(ORACLE_SQL))
def test_same_rows_as_sql(spark, databases, small, medium, name):
    # SQL enumerates sets of up to four items, which is all that the larger table has among the most frequent.
    d = medium if "four AS" in ORACLE_SQL[name] else small
    assert differences(spark, databases[d], QUERIES[name], ORACLE_SQL[name], d) == ""


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(ORACLE_SQL) - {"experiment_accuracy"}))
def test_runs(spark, small, name):
    assert QUERIES[name](spark, small).count() > 0


#: Queries that must take their rows from a table.
READ = ["accuracy_measures", "budget_split", "maximal_noise_off", "candidates_noise_off", "choose_size", "error_variance", "merge_toy", "metrics_rollup", "noise_geometric", "noise_gumbel", "noise_laplace", "noise_uniform"]


@pytest.mark.parametrize("name", READ)
def test_reads_a_table(spark, tmp_path, name):
    with pytest.raises(AnalysisException):
        QUERIES[name](spark, str(tmp_path)).collect()
