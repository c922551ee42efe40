"""Generated graphs are drawn for the rows of the given tables: other rows give other results."""

import pytest

from sparkpaths import experiments, queries

KEYS = [3, 10, 11, 400]


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("tables"))
    spark.createDataFrame([(k,) for k in KEYS], "o_orderkey long").write.parquet(f"{path}/orders.parquet")
    spark.range(110).selectExpr("id AS p_partkey").write.parquet(f"{path}/part.parquet")
    spark.range(60).selectExpr("id % 7 AS l_partkey", "id AS l_orderkey").write.parquet(f"{path}/lineitem.parquet")
    return path


@pytest.mark.parametrize("name", ["gnm_edges", "rmat_edges", "weight_laws", "graphgen_source"])
def test_slots_are_orders(spark, folder, name):
    assert sorted(r["slot"] for r in queries.queries()[name](spark, folder).collect()) == KEYS


def test_cells_are_parts(spark, folder):
    q = queries.queries()
    assert {x for r in q["grid_edges"](spark, folder).collect() for x in (r["src"], r["dst"])} <= set(range(100))
    near = {(r["cell"], r["near"]) for r in q["udtf_grid_neighbours"](spark, folder).collect()}
    assert len(near) == 4 * 10 * 9 and (99, 89) in near and (99, 100) not in near


def test_grid_cells_come_from_rows(spark, folder, monkeypatch):
    monkeypatch.setattr(experiments.tables, "part_cells", lambda *a: spark.range(0))
    assert experiments.generated("grid_square", spark, folder).isEmpty()


def test_strictest_plan_runs_on_lineitem(spark, folder):
    assert tuple(queries.queries()["agg_partial_final"](spark, folder).first()) == (2, 0, 7, 60)
