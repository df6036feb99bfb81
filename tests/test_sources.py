import pytest

from pairforge.operators import prepare, profiling
from pairforge.sources import tables


def test_missing_marker_becomes_null(spark, tmp_path):
    (tmp_path / "x.csv").write_text("k,v,d\n1,NaN,2.5\n2,a,NaN\n")
    got = tables.read_csv_raw(spark, str(tmp_path / "x.csv"), "k int, v string, d double").orderBy("k").collect()
    assert [tuple(x) for x in got] == [(1, None, 2.5), (2, "a", None)]


def test_nan_joins_with_nothing(spark):
    d = tables.nan_to_null(spark.createDataFrame([(float("nan"),), (1.0,)], "x double"))
    assert d.join(d.withColumnRenamed("x", "y"), d.x == prepare.F.col("y")).count() == 1


def test_keys(spark):
    d = spark.createDataFrame([(1, "a"), (1, "b"), (None, "c")], "k int, v string")
    x = profiling.check_key(d, ["k"]).first()
    assert (x.n, x.n_distinct, x.n_null, x.is_key) == (3, 1, 1, False)
    y = profiling.check_fk(d, ["k"], spark.createDataFrame([(2,)], "p int"), ["p"]).first()
    assert (y.n, y.n_null, y.n_dangling, y.is_fk) == (3, 1, 2, False)


def test_fold_values(spark):
    d = spark.createDataFrame([(1,), (2,)], "k int")
    o = spark.createDataFrame([(1, "b"), (1, "a"), (1, "b")], "k int, v string")
    got = {x.k: (x.p, x.p_text) for x in prepare.attach_multivalue(d, o, "k", "v", "p").collect()}
    assert got == {1: (["a", "b"], "a|b"), 2: (None, None)}


def test_dense_ids(spark):
    d = spark.range(500).selectExpr("id * 7 % 500 as k")
    got = prepare.dense_record_id(d, ["k"]).collect()
    assert all(x.k == x.rid for x in got)


def test_schema_check(spark):
    d = spark.createDataFrame([(1, "a")], "rid int, title string")
    s = prepare.infer_match_schema(d, d)
    s.check(d)
    with pytest.raises(ValueError):
        s.check(d.drop("title"))


def test_name_similarity():
    assert profiling.similar_columns(["c_name", "x"], ["s_name", "q"], 0.3)[0][:2] == ("c_name", "s_name")


def test_bucketed_tables_join_without_a_shuffle(spark, tmp_path):
    spark.sql(f"CREATE DATABASE IF NOT EXISTS pf_test LOCATION '{tmp_path}'")
    try:
        for t in ("a", "b"):
            tables.write_bucketed(spark.range(1000).selectExpr("id % 100 AS k", "id AS v"), f"pf_test.{t}", "k", 8)
        j = spark.table("pf_test.a").join(spark.table("pf_test.b").hint("merge"), "k")
        assert "Exchange" not in j._jdf.queryExecution().executedPlan().toString().split("Initial Plan")[-1].replace("BroadcastExchange", "")
        assert j.count() == 10_000
    finally:
        spark.sql("DROP DATABASE pf_test CASCADE")


def test_database_table_in_ranges(spark):
    url = "jdbc:derby:memory:pf;create=true"
    spark.range(100).selectExpr("CAST(id AS INT) AS k", "CAST(id * 2 AS INT) AS v").write.format("jdbc").options(url=url, dbtable="t", driver="org.apache.derby.iapi.jdbc.AutoloadedDriver").mode("overwrite").save()
    got = tables.read_jdbc(spark, url, "t", "k", 0, 100, 4)
    assert got.rdd.getNumPartitions() == 4 and sorted(map(tuple, got.collect())) == [(i, 2 * i) for i in range(100)]


def test_sketches_near_exact_values(spark, sf):
    e = tables.read_table(spark, sf, "events")
    exact, near = ({x["column"]: x for x in profiling.profile(e, exact=x).collect()} for x in (True, False))
    for c, x in exact.items():
        assert near[c].n == x.n and near[c].n_missing == x.n_missing and abs(near[c].n_unique - x.n_unique) <= 0.1 * x.n_unique + 1


def test_joins_are_suggested(spark, sf):
    got = {(x.child, x.child_col, x.parent, x.parent_col) for x in profiling.suggest_joins({t: tables.read_table(spark, sf, t) for t in ("nation", "customer", "orders", "lineitem")}).collect()}
    assert {("orders", "o_custkey", "customer", "c_custkey"), ("lineitem", "l_orderkey", "orders", "o_orderkey"), ("customer", "c_nationkey", "nation", "n_nationkey")} <= got


def test_relevant_tables(spark):
    a = spark.createDataFrame([("x1", 5), ("x2", 6)], "c_code string, c_size int")
    b = spark.createDataFrame([("y1",), ("y2",)], "d_code string")
    r = spark.createDataFrame([("x2", 9), ("z", 8)], "s_code string, s_size int")
    assert profiling.relevant_tables({"a": a, "b": b}, r) == {"a": 1}


def test_top_k_is_exact_with_more_items_than_the_sketch_tracks(spark, tmp_path):
    from pairforge.plans import surrounding

    spark.range(60_000).selectExpr("id % 20000 AS l_suppkey").unionByName(spark.range(19_990, 19_995).selectExpr("id AS l_suppkey")).write.parquet(f"{tmp_path}/lineitem.parquet")
    got = surrounding.QUERIES["agg_top_k_sketched"](spark, str(tmp_path)).collect()
    assert [tuple(x) for x in got] == [(i, 4) for i in range(19_990, 19_995)]
    few = profiling.top_k(spark.createDataFrame([(1,), (None,), (1,)], "v int"), "v", 5)
    assert [tuple(x) for x in few.collect()] == [(1, 2), (None, 1)]


def test_similar_columns_of_tables_scans_them(spark):
    l, r = spark.createDataFrame([(1, "a"), (None, "b")], "c_name int, x string"), spark.createDataFrame([], "s_name int, q_ string")
    assert [tuple(x) for x in profiling.column_values(l).collect()] == [("c_name", 1), ("x", 2)]
    got = [tuple(x) for x in profiling.similar_columns_of(l, r, 0.0).orderBy(prepare.F.desc("sim"), "l_col", "r_col").collect()]
    assert got == profiling.similar_columns(l.columns, r.columns, 0.0) and len(got) == 4
