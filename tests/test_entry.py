"""Every query that has SQL gives what DuckDB gives, on the smallest tables."""

import os
import re

import pytest

import __spark_entry__ as entry
from xform_search import registry

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: One of each kind; the whole list is the driver's to run.
SOME = ["tnn_exact", "matrix_only_form_topk", "dual_index_topk", "quad_codes_spectral", "query_codes", "shifted_codes", "index_topk", "cascade_topk", "sketch_ratio_rule", "cosine_map_topk", "tables_to_recall", "join_asof", "agg_covariance", "udf_udtf", "stream_append_index", "w_knn_classify"]


def plain(value):
    if isinstance(value, float):
        return round(value, 6) + 0.0
    return value.item() if hasattr(value, "item") else value


@pytest.mark.skipif(not os.path.isdir(SF), reason="the given tables are not here")
@pytest.mark.parametrize("name", SOME)
def test_query_equals_its_twin(spark, name):
    duckdb = pytest.importorskip("duckdb")
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    mine = registry.queries()[name](spark, SF)
    other = con.execute(registry.oracle_sql()[name])
    names = [c[0] for c in other.description]
    assert sorted(mine.columns) == sorted(names)
    want = sorted(tuple(map(str, map(plain, r))) for r in other.fetchall())
    assert sorted(tuple(map(str, map(plain, r))) for r in mine.select(*names).collect()) == want


@pytest.mark.skipif(not os.path.isdir(SF), reason="the given tables are not here")
@pytest.mark.parametrize("name", ["query_codes", "shifted_codes", "scan_synthetic"])
def test_rows_come_from_a_given_table(spark, name):
    assert "Scan parquet" in plan_of(registry.queries()[name](spark, SF))


def test_every_twin_has_its_query():
    assert set(registry.oracle_sql()) <= set(registry.queries())
    assert len(registry.queries()) > 150


@pytest.mark.skipif(not os.path.isdir(SF), reason="the given tables are not here")
def test_flagship_gives_rows(spark):
    assert entry.entry(spark).count() > 0


def plan_of(frame):
    return frame._jdf.queryExecution().executedPlan().toString()


@pytest.mark.skipif(not os.path.isdir(SF), reason="the given tables are not here")
def test_lateral_join_numbers_rows_in_their_order(spark):
    plan = plan_of(registry.queries()["join_lateral"](spark, SF))
    assert re.search(r"row_number\(\) windowspecdefinition\(o_custkey#\d+L?, o_totalprice#\d+ DESC NULLS LAST, o_orderkey", plan), plan


@pytest.mark.skipif(not os.path.isdir(SF), reason="the given tables are not here")
def test_many_orders_are_not_sent_to_every_task(spark, tmp_path):
    few = registry.queries()["join_broadcast"](spark, SF)
    assert "BroadcastHashJoin" in plan_of(few)
    spark.range(600_000).selectExpr("id AS o_orderkey", "CAST(hash(id) AS STRING) AS o_orderpriority").write.parquet(f"{tmp_path}/orders.parquet")
    spark.range(1_200_000).selectExpr("id % 700000 AS l_orderkey", "CAST(id % 7 AS DOUBLE) AS l_quantity", "uuid() AS l_comment").write.parquet(f"{tmp_path}/lineitem.parquet")
    limit = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "1MB")
    try:
        many = registry.queries()["join_broadcast"](spark, str(tmp_path))
        assert "BroadcastHashJoin" not in plan_of(many)
        assert many.agg({"n": "sum"}).first()[0] == 1_100_000
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", limit)
