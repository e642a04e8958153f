"""What the plans must look like."""

import io
import re
from contextlib import redirect_stdout

import pytest
from pyspark.sql import functions as F
from retract.operators import cf, knn, zset
from retract.sources import tables as T


def plan(df):
    out = io.StringIO()
    with redirect_stdout(out):
        df.explain("formatted")
    return out.getvalue()


def test_scans_are_pruned_and_filters_pushed(spark, small):
    text = plan(T.table(spark, small, "lineitem").where("l_returnflag = 'R'").select("l_orderkey"))
    assert "ReadSchema: struct<l_orderkey:bigint,l_returnflag:string>" in text and "EqualTo(l_returnflag,R)" in text
    text = plan(T.interactions(spark, small, "parts"))
    assert "ReadSchema: struct<o_orderkey:bigint,o_custkey:bigint>" in text and "l_quantity" not in text


def test_pairs_take_one_exchange_and_no_join(spark):
    h = spark.createDataFrame([(1, 2)], "user_id bigint, item_id bigint")
    text = plan(cf.pairs(h))
    assert len(re.findall(r"^\(\d+\) Exchange", text, re.M)) == 1 and "Join" not in text and "Cartesian" not in text


def test_a_model_still_to_be_computed_is_computed_once(spark):
    """Learning inside a plan isn't run twice for the check of unknown keys."""
    h = spark.createDataFrame([(u, i) for u in range(9) for i in range(u)], "user_id bigint, item_id bigint")
    after = cf.CFModel.learn(h).forget(h.where("user_id = 3"))
    assert len(re.findall(r"^\(\d+\) .*posexplode|^\(\d+\) Generate", plan(after.cooc), re.M)) == 2  # one list of pairs: of items, and of their partners


def test_counts_are_broadcast_to_the_cells(spark, small):
    h = T.interactions(spark, small, "brandtype")
    text = plan(cf.similarity(cf.cooccurrences(h), cf.item_counts(h)))
    assert text.count("BroadcastHashJoin") >= 2 and "SortMergeJoin" not in text.split("BroadcastHashJoin")[0]


def test_partitions_that_a_filter_excludes_are_not_read(spark, small):
    from retract.plans import relational

    parted = relational.bucketed(spark, small)
    text = plan(parted.where("bucket = 3"))
    assert "PartitionFilters: [" in text and "bucket" in text.split("PartitionFilters: [")[1].split("]")[0]
    assert {r.bucket for r in parted.where("bucket = 3").collect()} == {3} and parted.select("bucket").distinct().count() == 16


def test_neighbours_never_write_pairs(spark, small):
    v = T.vectors(spark, small)
    text = plan(knn.LSHModel.learn(v).neighbours(v.select(F.col("vec_id").alias("query_id"), "features")))
    assert "MapInArrow" in text and "CartesianProduct" not in text and "BroadcastNestedLoopJoin" not in text


def test_small_removals_leave_the_model_where_it_is(spark, tmp_path):
    base = spark.createDataFrame([(i, 5) for i in range(100)], "k bigint, c bigint")
    base.write.parquet(str(tmp_path / "m"))
    model = spark.read.parquet(str(tmp_path / "m"))
    text = plan(zset.merged(model, zset.delta(spark.createDataFrame([(3,)], "k bigint"), -1), ["k"], "c", False))
    assert "BroadcastHashJoin" in text and "SortMergeJoin" not in text


def test_candidates_come_from_an_equi_join(spark, small):
    v = T.vectors(spark, small)
    m = knn.LSHModel.learn(v)
    text = plan(m.candidates(v.select(F.col("vec_id").alias("query_id"), "features")))
    assert "CartesianProduct" not in text and "BroadcastNestedLoopJoin" not in text


@pytest.mark.parametrize("name", ["cf_forget_one", "ridge_forget_weights", "lsh_predict_after_forget", "mnb_forget", "gnb_forget", "asof_join", "range_join"])
def test_queries_run_on_the_smallest_tables(spark, small, name):
    from retract.plans import catalogue

    assert catalogue.queries()[name](spark, small).limit(1).count() == 1


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).columns == ["item_id", "rank", "other_id", "s"]
    assert set(e.oracle_sql()) <= set(e.queries())


def test_queries_can_be_listed_without_a_session():
    import subprocess
    import sys
    from pathlib import Path

    run = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; assert e.queries() and e.oracle_sql()"], cwd=Path(__file__).resolve().parents[1], capture_output=True, text=True)
    assert run.returncode == 0, run.stderr
