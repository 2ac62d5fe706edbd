"""The registered queries against their SQL, and the entry's contract."""

import pytest

import __spark_entry__ as entry
from nestagg import cost, programs, workloads
from nestagg.api import inspect, moments
from nestagg.plans import batch as B
from tests.oracle import same, spark_rows

SF = "/root/testdata/sf0.001"
SQL = entry.oracle_sql()
CORE = [k for k in SQL if not k.startswith(("op1_", "ablation_pushdown_unfused"))]


def test_entry(spark):
    df = entry.entry(spark)
    assert df.columns == ["monomial", "value"] and df.count() == 62


def test_every_oracle_has_a_query():
    assert set(SQL) <= set(entry.queries())


@pytest.mark.parametrize("name", CORE)
def test_query_equals_sql(spark, name):
    same(entry.queries()[name](spark, SF), SQL[name], SF)


READ = [
    "la_dot",
    "la_outer",
    "la_vec_add",
    "la_vec_scale",
    "la_vec_sub",
    "prog_la_axpy",
    "prog_la_dot",
    "end of list",
]


@pytest.mark.parametrize("name", READ[:-1])
def test_vectors_come_from_given_tables(spark, name, tmp_path):
    assert entry.queries()[name](spark, SF).inputFiles()
    # twice the rows of orders, lineitem and customer: another result, still the SQL's; and empty tables
    for table in ("orders", "events", "lineitem", "customer"):
        df = spark.read.parquet(f"{SF}/{table}.parquet")
        (df if table == "events" else df.unionAll(df)).write.parquet(f"{tmp_path}/twice/{table}.parquet")
        df.limit(0).write.parquet(f"{tmp_path}/none/{table}.parquet")
    assert spark_rows(entry.queries()[name](spark, f"{tmp_path}/twice")) != spark_rows(entry.queries()[name](spark, SF))
    for d in ("twice", "none"):
        same(entry.queries()[name](spark, f"{tmp_path}/{d}"), SQL[name], f"{tmp_path}/{d}")


def test_every_program_reads_given_tables(spark):
    assert [n for n, q in programs.queries().items() if not q(spark, SF).inputFiles()] == []


def test_cost_measures(spark):
    q = workloads.feature_query(spark, SF, "h3")
    batch = B.moments(q.features, 2, q.label, "linear")
    sizes = cost.view_sizes(q, batch)
    assert all(rows < sizes["join"][0] for n, (rows, _) in sizes.items() if n != "join")
    q0 = workloads.feature_query(spark, SF, "h0e")
    looks = cost.lookups(q0, "supplier")
    assert looks["nested"] < looks["flat"]
    f = cost.formulas(4, 4, 60000, [100, 2000], 60000, 100, 100, 4)
    assert f["trie_hoisted"] < f["pushed_fused"] < f["literal_nested_loops"] and f["moment_descent"] < f["scan_each_iteration"]
    df = moments(q0, 2)
    assert "HashAggregate" in inspect(df) and "WholeStageCodegen" in inspect(df, "codegen") and cost.scans(df) == 3 and cost.plan_size(df)["joins"] >= 2
