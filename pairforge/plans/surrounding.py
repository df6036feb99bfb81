"""Operators around the method: sources, joins, aggregates, windows, sets, functions, streams, user functions."""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from fractions import Fraction

import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F

from pairforge.functions import similarity as S
from pairforge.functions.registry import register_functions
from pairforge.functions.text import word_tokens
from pairforge.operators import blocking, profiling
from pairforge.plans import fixtures as X
from pairforge.plans import workflow as W
from pairforge.plans.workloads import _W1, FX, LOW, ORACLES, PAIR, QUERIES, SH, _estimate, _initial, fitted, query, read
from pairforge.session import shared_dir, ship_package
from pairforge.sources import tables as src
from pairforge.streaming import monitor

__all__ = ["ORACLES", "QUERIES"]

# Sources and sinks.


def _folder(spark, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


@query(FX + "SELECT rid, award_number, title FROM reports")
def scan_csv_roundtrip(spark, sf_dir):
    """Missing values are written as the text NaN and come back as null."""
    path = _folder(spark, "csv")
    X.build_reports(spark, sf_dir).select("rid", "award_number", "title").write.option("header", True).option("nullValue", "NaN").csv(path)
    return src.read_csv_raw(spark, path, "rid long, award_number string, title string")


@query("SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")
def scan_json_roundtrip(spark, sf_dir):
    path = _folder(spark, "json")
    read(spark, sf_dir, "events").select("event_id", "props").write.json(path)
    return src.read_json_lines(spark, path, "event_id long, props string").select("event_id", F.from_json("props", "k long")["k"].alias("k"))


@query("SELECT o_orderkey, o_totalprice FROM orders WHERE o_orderstatus = 'F'")
def scan_orc_roundtrip(spark, sf_dir):
    path = _folder(spark, "orc")
    read(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice", "o_orderstatus").write.orc(path)
    return src.read_orc(spark, path).where("o_orderstatus = 'F'").select("o_orderkey", "o_totalprice")


@query(FX + "SELECT l_id, r_id, 'M1' AS rule FROM m1")
def sink_partitioned(spark, sf_dir):
    m = X.M1.pairs(*X.match_tables(spark, sf_dir)).withColumn("rule", F.lit("M1"))
    return spark.read.parquet(src.write_version(m, _folder(spark, "matches"), ["rule"])).select("l_id", "r_id", "rule")


# Filters and projections.


@query("SELECT o_orderkey, o_orderpriority FROM orders WHERE o_orderstatus IN ('F', 'O') AND o_totalprice BETWEEN 1000 AND 200000 AND o_orderpriority LIKE '%-%' AND o_orderdate >= DATE '1995-01-01' AND o_custkey IS NOT NULL")
def filter_predicates(spark, sf_dir):
    o = read(spark, sf_dir, "orders")
    ok = F.col("o_orderstatus").isin("F", "O") & F.col("o_totalprice").between(1000, 200000) & F.col("o_orderpriority").like("%-%") & (F.col("o_orderdate") >= "1995-01-01") & F.col("o_custkey").isNotNull()
    return o.where(ok).select("o_orderkey", "o_orderpriority")


@query("SELECT c_custkey AS id, c_name AS name, upper(c_mktsegment) AS segment FROM customer")
def project_rename(spark, sf_dir):
    return read(spark, sf_dir, "customer").select("c_custkey", "c_name", F.upper("c_mktsegment").alias("segment")).withColumnsRenamed({"c_custkey": "id", "c_name": "name"})


# Joins.


@query("SELECT p_type, count(*) AS n, sum(l_quantity)::DOUBLE AS qty FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1")
def join_broadcast(spark, sf_dir):
    """Left to the planner: it broadcasts the part table only where its size is under the session's limit."""
    li, p = read(spark, sf_dir, "lineitem"), read(spark, sf_dir, "part").select("p_partkey", "p_type")
    return li.join(p, F.col("l_partkey") == F.col("p_partkey")).groupBy("p_type").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("qty"))


@query("SELECT o_orderstatus, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def join_sort_merge(spark, sf_dir):
    return read(spark, sf_dir, "lineitem").join(read(spark, sf_dir, "orders").hint("merge"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderstatus").agg(F.count("*").alias("n"))


@query("SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")
def join_shuffle_hash(spark, sf_dir):
    return read(spark, sf_dir, "orders").join(read(spark, sf_dir, "customer").hint("shuffle_hash"), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("n"))


@query("SELECT r_name, n_name FROM region, nation WHERE r_regionkey < n_regionkey")
def join_nested_loop(spark, sf_dir):
    return read(spark, sf_dir, "region").join(read(spark, sf_dir, "nation"), F.col("r_regionkey") < F.col("n_regionkey")).select("r_name", "n_name")


def _outer(spark, sf_dir, how: str):
    """Users with events against customers of an even nation: either side has keys that the other lacks."""
    e = read(spark, sf_dir, "events").groupBy("user_id").agg(F.count("*").alias("n"))
    c = read(spark, sf_dir, "customer").select("c_custkey", "c_nationkey").join(read(spark, sf_dir, "nation").where("n_regionkey > 0"), F.col("c_nationkey") == F.col("n_nationkey"), "left_semi")
    return e.join(c, F.col("user_id") == F.col("c_custkey"), how).select("user_id", "c_custkey", "n")


_OUTER = "WITH e AS (SELECT user_id, count(*) AS n FROM events GROUP BY 1), c AS (SELECT c_custkey FROM customer SEMI JOIN (SELECT n_nationkey AS c_nationkey FROM nation WHERE n_regionkey > 0) USING (c_nationkey)) SELECT user_id, c_custkey, n FROM e {} JOIN c ON user_id = c_custkey"


@query(_OUTER.format("LEFT"))
def join_left(spark, sf_dir):
    return _outer(spark, sf_dir, "left")


@query(_OUTER.format("RIGHT"))
def join_right(spark, sf_dir):
    return _outer(spark, sf_dir, "right")


@query(_OUTER.format("FULL"))
def join_full(spark, sf_dir):
    return _outer(spark, sf_dir, "full")


@query("SELECT o_orderkey FROM orders SEMI JOIN lineitem ON l_orderkey = o_orderkey")
def join_semi(spark, sf_dir):
    return read(spark, sf_dir, "orders").join(read(spark, sf_dir, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"), "left_semi").select("o_orderkey")


@query("SELECT o_orderkey FROM orders ANTI JOIN lineitem ON l_orderkey = o_orderkey")
def join_anti(spark, sf_dir):
    return read(spark, sf_dir, "orders").join(read(spark, sf_dir, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti").select("o_orderkey")


@query("SELECT a.p_partkey AS a, b.p_partkey AS b FROM part a JOIN part b ON a.p_brand = b.p_brand AND a.p_partkey < b.p_partkey AND abs(a.p_retailprice - b.p_retailprice) <= 2")
def join_range(spark, sf_dir):
    """Prices within 2, by bins of that width: a row probes its own bin and both neighbours, then the distance is checked."""
    p = read(spark, sf_dir, "part").select("p_partkey", "p_brand", "p_retailprice").withColumn("bin", F.floor(F.col("p_retailprice") / 2))
    b = p.select(F.col("p_partkey").alias("b"), F.col("p_brand").alias("bb"), F.col("p_retailprice").alias("bp"), F.explode(F.array(F.col("bin") - 1, F.col("bin"), F.col("bin") + 1)).alias("bin"))
    got = p.join(b, "bin").where((F.col("p_brand") == F.col("bb")) & (F.col("p_partkey") < F.col("b")) & (F.abs(F.col("p_retailprice") - F.col("bp")) <= 2))
    return got.select(F.col("p_partkey").alias("a"), "b")


@query(FX + "SELECT g.rid AS l_id, count(*) AS n_pairs, sum(r.rid)::BIGINT AS r_sum FROM grants g JOIN reports r ON g.first_date <= r.last_date AND r.first_date <= g.last_date AND g.local_code[1:4] = r.award_number[1:4] GROUP BY 1")
def join_interval(spark, sf_dir):
    """Overlapping date ranges, by the years that a range touches; a pair counts in its first common year only. Pairs of the whole tables, summed up by left record."""
    years = lambda a, b: F.explode(F.sequence(F.year(F.least(a, b)), F.year(F.greatest(a, b))))

    def side(df, p, code):
        return df.select(F.col("rid").alias(f"{p}_id"), F.col("first_date").alias(f"{p}1"), F.col("last_date").alias(f"{p}2"), F.substring(code, 1, 4).alias("p"), years("first_date", "last_date").alias("y"))

    got = side(X.build_grants(spark, sf_dir), "l", "local_code").join(side(X.build_reports(spark, sf_dir), "r", "award_number"), ["p", "y"])
    got = got.where((F.col("l1") <= F.col("r2")) & (F.col("r1") <= F.col("l2")))
    got = got.where(F.col("y") == F.greatest(F.year(F.least("l1", "l2")), F.year(F.least("r1", "r2"))))
    return got.groupBy("l_id").agg(F.count("*").alias("n_pairs"), F.sum("r_id").alias("r_sum"))


@query("SELECT o.o_orderkey, o.o_custkey, max(p.o_orderdate)::DATE::VARCHAR AS prev_date FROM orders o LEFT JOIN orders p ON o.o_custkey = p.o_custkey AND p.o_orderdate < o.o_orderdate AND p.o_orderstatus = 'F' GROUP BY 1, 2")
def join_asof(spark, sf_dir):
    """The latest finished order of the same customer before each order: a running last value over one sort, no pairs."""
    o = read(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate", "o_orderstatus")
    w = Window.partitionBy("o_custkey").orderBy(F.col("o_orderdate").cast("timestamp").cast("long")).rangeBetween(Window.unboundedPreceding, -1)
    return o.select("o_orderkey", "o_custkey", F.max(F.when(F.col("o_orderstatus") == "F", F.col("o_orderdate"))).over(w).cast("date").cast("string").alias("prev_date"))


@query("SELECT c_custkey, o_orderkey FROM (SELECT c_custkey, o_orderkey, row_number() OVER (PARTITION BY c_custkey ORDER BY o_totalprice DESC, o_orderkey) AS i FROM customer JOIN orders ON o_custkey = c_custkey) WHERE i <= 2")
def join_lateral_topk(spark, sf_dir):
    w = Window.partitionBy("c_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    j = read(spark, sf_dir, "customer").select("c_custkey").join(read(spark, sf_dir, "orders").select("o_custkey", "o_orderkey", "o_totalprice"), F.col("c_custkey") == F.col("o_custkey"))
    return j.withColumn("i", F.row_number().over(w)).where("i <= 2").select("c_custkey", "o_orderkey")


@query("SELECT c_custkey, t.n, t.top FROM customer, LATERAL (SELECT count(*) AS n, max(o_totalprice) AS top FROM orders WHERE o_custkey = c_custkey) t")
def join_lateral(spark, sf_dir):
    """A lateral join; Spark turns it into an outer join with an aggregate."""
    for t in ("customer", "orders"):
        read(spark, sf_dir, t).createOrReplaceTempView(f"pf_{t}")
    return spark.sql("SELECT c_custkey, t.n, t.top FROM pf_customer, LATERAL (SELECT count(*) AS n, max(o_totalprice) AS top FROM pf_orders WHERE o_custkey = c_custkey) t")


# Aggregates.


@query("SELECT l_suppkey AS item, count(*) AS count FROM lineitem GROUP BY 1 ORDER BY 2 DESC, 1 LIMIT 5")
def agg_top_k_sketched(spark, sf_dir):
    """Frequent items: a sketch proposes some, and what it cannot rule out is counted exactly, so the result holds with any number of suppliers."""
    return profiling.top_k(read(spark, sf_dir, "lineitem"), "l_suppkey", 5)


@query()
def agg_count_min(spark, sf_dir):
    """A count-min sketch of event users by type: its size in bytes, which does not grow with the table."""
    return read(spark, sf_dir, "events").groupBy("event_type").agg(F.octet_length(F.count_min_sketch("user_id", F.lit(0.01), F.lit(0.95), F.lit(7))).alias("n_bytes"))


@query("SELECT l_orderkey, count(*) AS n, sum(l_quantity)::DOUBLE AS qty, max(l_extendedprice) AS top FROM lineitem GROUP BY 1")
def agg_partial_final(spark, sf_dir):
    return read(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("qty"), F.max("l_extendedprice").alias("top"))


@query("SELECT event_type, count(DISTINCT user_id) AS n_users FROM events GROUP BY 1")
def agg_distinct(spark, sf_dir):
    return read(spark, sf_dir, "events").groupBy("event_type").agg(F.count_distinct("user_id").alias("n_users"))


@query()
def agg_approx_distinct(spark, sf_dir):
    return read(spark, sf_dir, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("n_users"), F.hll_sketch_estimate(F.hll_sketch_agg("user_id")).alias("n_sketch"))


_LINES = "SELECT {keys}, count(*) AS n FROM lineitem GROUP BY {how}"


@query(_LINES.format(keys="l_returnflag, l_linestatus", how="ROLLUP (l_returnflag, l_linestatus)"))
def agg_rollup(spark, sf_dir):
    return read(spark, sf_dir, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@query(_LINES.format(keys="l_returnflag, l_linestatus", how="CUBE (l_returnflag, l_linestatus)"))
def agg_cube(spark, sf_dir):
    return read(spark, sf_dir, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@query(_LINES.format(keys="l_returnflag, l_linestatus", how="GROUPING SETS ((l_returnflag), (l_linestatus), ())"))
def agg_grouping_sets(spark, sf_dir):
    li = read(spark, sf_dir, "lineitem")
    return li.groupingSets([[F.col("l_returnflag")], [F.col("l_linestatus")], []], "l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@query("SELECT o_orderstatus, count(*) FILTER (WHERE o_orderpriority = '1-URGENT') AS urgent, count(*) FILTER (WHERE o_orderpriority = '5-LOW') AS low FROM orders GROUP BY 1")
def agg_pivot(spark, sf_dir):
    got = read(spark, sf_dir, "orders").groupBy("o_orderstatus").pivot("o_orderpriority", ["1-URGENT", "5-LOW"]).count()
    return got.select("o_orderstatus", F.coalesce("1-URGENT", F.lit(0)).alias("urgent"), F.coalesce("5-LOW", F.lit(0)).alias("low"))


@query("SELECT c_mktsegment, round(median(c_acctbal), 6) AS med, round(quantile_cont(c_acctbal, 0.9), 6) AS p90 FROM customer GROUP BY 1")
def agg_percentile(spark, sf_dir):
    return read(spark, sf_dir, "customer").groupBy("c_mktsegment").agg(F.round(F.median("c_acctbal"), 6).alias("med"), F.round(F.percentile("c_acctbal", 0.9), 6).alias("p90"))


@query("SELECT l_orderkey, string_agg(DISTINCT s_name, '|' ORDER BY s_name) AS people FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1")
def agg_listagg(spark, sf_dir):
    j = read(spark, sf_dir, "lineitem").join(read(spark, sf_dir, "supplier"), F.col("l_suppkey") == F.col("s_suppkey"))
    return j.groupBy("l_orderkey").agg(F.array_join(F.array_sort(F.collect_set("s_name")), "|").alias("people"))


@query("SELECT 'n_new' AS kind, count(*) FILTER (WHERE o_orderstatus = 'O') AS n FROM orders UNION ALL SELECT 'n_done', count(*) FILTER (WHERE o_orderstatus = 'F') FROM orders")
def agg_unpivot(spark, sf_dir):
    got = read(spark, sf_dir, "orders").agg(F.count_if(F.col("o_orderstatus") == "O").alias("n_new"), F.count_if(F.col("o_orderstatus") == "F").alias("n_done"))
    return got.withColumn("x", F.lit(1)).unpivot(["x"], ["n_new", "n_done"], "kind", "n").drop("x")


# Windows, top-k, sets.


@query("SELECT o_orderkey, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS nt FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderpriority)")
def window_rank(spark, sf_dir):
    w, v = Window.partitionBy("o_custkey").orderBy("o_orderpriority"), Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return read(spark, sf_dir, "orders").select("o_orderkey", F.rank().over(w).cast("long").alias("rk"), F.dense_rank().over(w).cast("long").alias("dr"), F.ntile(4).over(v).cast("long").alias("nt"))


@query("SELECT o_orderkey, lag(o_orderkey) OVER w AS prev_key, lead(o_totalprice) OVER w AS next_price, first_value(o_orderkey) OVER w AS first_key FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
def window_analytic(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return read(spark, sf_dir, "orders").select("o_orderkey", F.lag("o_orderkey").over(w).alias("prev_key"), F.lead("o_totalprice").over(w).alias("next_price"), F.first("o_orderkey").over(w).alias("first_key"))


@query("SELECT o_orderkey, nth_value(o_orderkey, 2) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING) AS second FROM orders")
def window_nth(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)
    return read(spark, sf_dir, "orders").select("o_orderkey", F.nth_value("o_orderkey", 2).over(w).alias("second"))


@query("SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS n3, max(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING) AS top FROM orders")
def window_frame_rows(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return read(spark, sf_dir, "orders").select("o_orderkey", F.count("*").over(w.rowsBetween(-2, 0)).alias("n3"), F.max("o_totalprice").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("top"))


@query("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) // 1000000 RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS n_hour FROM events")
def window_frame_range(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy(F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 1000000)).rangeBetween(-3600, 0)
    return read(spark, sf_dir, "events").select("event_id", F.count("*").over(w).alias("n_hour"))


@query("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")
def topk_global(spark, sf_dir):
    return read(spark, sf_dir, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25).select("o_orderkey", "o_totalprice")


@query("SELECT o_custkey, o_orderkey FROM orders QUALIFY row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) <= 3")
def topk_per_group(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return read(spark, sf_dir, "orders").withColumn("i", F.row_number().over(w)).where("i <= 3").select("o_custkey", "o_orderkey")


def _c2_c3(spark, sf_dir):
    l, r = X.match_tables(spark, sf_dir)
    return blocking.block_overlap(l, r, LOW(), 3), blocking.block_overlap_coeff(l, r, LOW(), Fraction(7, 10))


@query(SH + "SELECT * FROM c2 UNION SELECT * FROM c3")
def set_union(spark, sf_dir):
    a, b = _c2_c3(spark, sf_dir)
    return a.unionByName(b).distinct()


@query(SH + "SELECT * FROM c2 INTERSECT SELECT * FROM c3")
def set_intersect(spark, sf_dir):
    a, b = _c2_c3(spark, sf_dir)
    return a.intersect(b)


@query("SELECT l_suppkey AS k FROM lineitem INTERSECT ALL SELECT o_custkey FROM orders")
def set_intersect_all(spark, sf_dir):
    """Repeats count: a key comes as often as in the table that has it less often."""
    return read(spark, sf_dir, "lineitem").select(F.col("l_suppkey").alias("k")).intersectAll(read(spark, sf_dir, "orders").select(F.col("o_custkey").alias("k")))


@query(SH + "SELECT * FROM c2 EXCEPT SELECT * FROM c3")
def set_except(spark, sf_dir):
    a, b = _c2_c3(spark, sf_dir)
    return a.exceptAll(b)


# Functions.


@query("SELECT c_custkey, lower(c_name) AS lo, split_part(c_name, '#', 2) AS tail, lpad(c_custkey::VARCHAR, 6, '0') AS padded, md5(c_name) AS digest, levenshtein(c_mktsegment, 'BUILDING') AS edits FROM customer")
def fn_string(spark, sf_dir):
    return read(spark, sf_dir, "customer").select("c_custkey", F.lower("c_name").alias("lo"), F.split_part("c_name", F.lit("#"), F.lit(2)).alias("tail"), F.lpad(F.col("c_custkey").cast("string"), 6, "0").alias("padded"), F.md5("c_name").alias("digest"), F.levenshtein("c_mktsegment", F.lit("BUILDING")).cast("long").alias("edits"))


@query(r"SELECT doc_id, length(regexp_replace(lower(text), '[^\p{L}\p{N}]+', ' ', 'g')) AS n_clean, regexp_matches(text, 'License') AS licensed FROM documents")
def fn_regex(spark, sf_dir):
    return read(spark, sf_dir, "documents").select("doc_id", F.length(F.regexp_replace(F.lower("text"), r"[^\p{L}\p{N}]+", " ")).cast("long").alias("n_clean"), F.col("text").rlike("License").alias("licensed"))


@query("SELECT o_orderkey, year(o_orderdate) AS y, date_trunc('month', o_orderdate)::DATE::VARCHAR AS m, datediff('day', DATE '1992-01-01', o_orderdate::DATE) AS days, (o_orderdate::DATE + INTERVAL 3 MONTH)::DATE::VARCHAR AS later FROM orders")
def fn_date(spark, sf_dir):
    return read(spark, sf_dir, "orders").select("o_orderkey", F.year("o_orderdate").cast("long").alias("y"), F.trunc("o_orderdate", "month").cast("string").alias("m"), F.datediff("o_orderdate", F.lit("1992-01-01").cast("date")).cast("long").alias("days"), F.add_months(F.col("o_orderdate").cast("date"), 3).cast("string").alias("later"))


@query("SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, abs(l_discount - l_tax) AS gap, l_extendedprice / l_quantity AS unit, floor(l_extendedprice)::BIGINT AS whole, greatest(l_discount, l_tax) AS top FROM lineitem")
def fn_math(spark, sf_dir):
    return read(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.abs(F.col("l_discount") - F.col("l_tax")).alias("gap"), F.try_divide(F.col("l_extendedprice"), F.col("l_quantity")).alias("unit"), F.floor("l_extendedprice").alias("whole"), F.greatest("l_discount", "l_tax").alias("top"))


@query(SH + "SELECT l_id, r_id, shared::DOUBLE AS overlap, shared / least(l_n, r_n)::DOUBLE AS coeff, shared / (l_n + r_n - shared)::DOUBLE AS jac, 2 * shared / (l_n + r_n)::DOUBLE AS dice, round(shared / sqrt((l_n * r_n)::DOUBLE), 12) AS cosine FROM shared WHERE shared >= 3")
def fn_array(spark, sf_dir):
    l, r = X.match_tables(spark, sf_dir)
    p = blocking.block_overlap(l, r, LOW(), 3).join(l.select(F.col("rid").alias("l_id"), word_tokens(LOW()).alias("a")), "l_id").join(r.select(F.col("rid").alias("r_id"), word_tokens(LOW()).alias("b")), "r_id")
    return p.select("l_id", "r_id", S.overlap_size("a", "b").alias("overlap"), S.overlap_coeff("a", "b").alias("coeff"), S.jaccard("a", "b").alias("jac"), S.dice("a", "b").alias("dice"), F.round(S.set_cosine("a", "b"), 12).alias("cosine"))


@query("SELECT event_type, count(*) AS n, sum(CAST(json_extract(props, '$.k') AS BIGINT))::BIGINT AS total FROM events GROUP BY 1")
def fn_map(spark, sf_dir):
    e = read(spark, sf_dir, "events").select("event_type", F.from_json("props", "map<string, long>").alias("m"))
    return e.groupBy("event_type").agg(F.count("*").alias("n"), F.sum(F.col("m")["k"]).alias("total"))


@query("SELECT a.vec_id AS l_id, b.vec_id AS r_id, round(list_sum(list_transform(range(1, 65), lambda i: a.embedding[i]::DOUBLE * b.embedding[i]::DOUBLE)) / (sqrt(list_sum(list_transform(a.embedding, lambda x: x::DOUBLE * x::DOUBLE))) * sqrt(list_sum(list_transform(b.embedding, lambda x: x::DOUBLE * x::DOUBLE)))), 6) AS cosine FROM embeddings a JOIN embeddings b ON a.vec_id < 100 AND b.vec_id < 100 AND a.vec_id % 2 = 0 AND b.vec_id % 2 = 1")
def fn_vector(spark, sf_dir):
    l, r = X.vector_pair(spark, sf_dir)
    p = blocking.cartesian(l, r).join(l.select(F.col("rid").alias("l_id"), F.col("embedding").alias("a")), "l_id").join(r.select(F.col("rid").alias("r_id"), F.col("embedding").alias("b")), "r_id")
    return p.select("l_id", "r_id", F.round(S.vec_cosine("a", "b"), 6).alias("cosine"))


@query(r"SELECT page_id AS rid, regexp_extract(html, '<title>([^<]*)</title>', 1) AS title, regexp_replace(regexp_extract(url, '^https?://([^/?#]+)', 1), '^(www|m|blog)\.', '') AS site FROM pages")
def fn_html_title(spark, sf_dir):
    return X.page_titles(spark, sf_dir)


@query(FX + "SELECT l_id, r_id, (lower(a.title) = lower(b.title))::INT::DOUBLE AS same, CASE WHEN greatest(a.last_date, b.last_date) <= least(a.last_date, b.last_date) + INTERVAL 2 YEAR THEN 1.0 ELSE 0.0 END::DOUBLE AS near_dates, CASE WHEN b.director IS NOT NULL THEN 1.0 END::DOUBLE AS person FROM gold JOIN grants a ON a.rid = l_id JOIN reports b ON b.rid = r_id")
def fn_dates_persons(spark, sf_dir):
    from pairforge.operators.rules import fetch

    l, r = X.match_tables(spark, sf_dir)
    f = fetch(X.gold_pairs(l, r), l, r, ["title", "last_date", "people"], ["title", "last_date", "people"])
    return f.select(*PAIR, S.casefold(S.exact)("l_title", "r_title").alias("same"), S.within_years("l_last_date", "r_last_date", 2).alias("near_dates"), S.shares_person("l_people", "r_people").alias("person"))


@query("SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")
def variant_fields(spark, sf_dir):
    """JSON text as VARIANT, and a typed field out of it."""
    return read(spark, sf_dir, "events").select("event_id", F.try_variant_get(F.try_parse_json("props"), "$.k", "long").alias("k"))


@query()
def name_soundex(spark, sf_dir):
    """Names of parts and customers that sound alike: pairs of a part's first word and a segment."""
    p = read(spark, sf_dir, "part").select(F.split_part("p_name", F.lit(" "), F.lit(1)).alias("a")).distinct()
    c = read(spark, sf_dir, "part").select(F.split_part("p_name", F.lit(" "), F.lit(2)).alias("b")).distinct()
    return p.join(c, F.soundex("a") == F.soundex("b")).select("a", "b", S.same_soundex("a", "b").alias("same"))


# Streams. Each drains what is there now.


def _at(c: str):
    """A time as text, which every engine hands over alike."""
    return F.date_format(c, "yyyy-MM-dd HH:mm:ss").alias(c)


def _batch_or_file(spark, sf_dir):
    """A stream over the events table, whether it is one file or a folder: its rows are copied to a folder of files first."""
    path = _folder(spark, "events")
    e = read(spark, sf_dir, "events")
    e.repartitionByRange(4, "ts").sortWithinPartitions("ts").write.parquet(path)
    return src.stream_table(spark, path, e.schema, files_per_trigger=1000)


@query("SELECT time_bucket(INTERVAL 1 DAY, ts)::VARCHAR AS w_start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def stream_tumbling(spark, sf_dir):
    got = monitor.tumbling(_batch_or_file(spark, sf_dir), "1 day", "1 hour", [F.col("event_type")], F.count("*").alias("n"))
    return monitor.drain(got, "tumbling", "complete").select(_at("w_start"), "event_type", "n")


@query("SELECT w::VARCHAR AS w_start, count(*) AS n FROM (SELECT unnest([time_bucket(INTERVAL 12 HOUR, ts), time_bucket(INTERVAL 12 HOUR, ts) - INTERVAL 12 HOUR]) AS w FROM events) GROUP BY 1")
def stream_sliding(spark, sf_dir):
    got = monitor.sliding(_batch_or_file(spark, sf_dir), "1 day", "12 hours", "1 hour", [], F.count("*").alias("n"))
    return monitor.drain(got, "sliding", "complete").select(_at("w_start"), "n")


@query("WITH a AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS s FROM events), b AS (SELECT user_id, ts, sum(s) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS g FROM a) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS w_start, count(*) AS n FROM b GROUP BY user_id, g")
def stream_session(spark, sf_dir):
    got = monitor.sessions(_batch_or_file(spark, sf_dir), "6 hours", "1 hour", [F.col("user_id")], F.count("*").alias("n"))
    return monitor.drain(got, "session", "complete").select("user_id", _at("w_start"), "n")


@query("SELECT time_bucket(INTERVAL 1 DAY, ts)::VARCHAR AS w_start, count(*) AS n FROM events GROUP BY 1")
def monitor_windows(spark, sf_dir):
    got = monitor.tumbling(_batch_or_file(spark, sf_dir), "1 day", "1 hour", [], F.count("*").alias("n"))
    return monitor.drain(got, "monitor", "complete").select(_at("w_start"), "n")


_ARRIVALS = "WITH e AS (SELECT *, CASE WHEN event_id % 10 = 0 THEN event_id + n // 2 ELSE event_id END AS o, n FROM events, (SELECT count(*) AS n FROM events)), f AS (SELECT ts, least(5, o * 6 // (n + n // 2)) AS b FROM e)"


def _arrivals(spark, sf_dir):
    """events in six slices, a tenth of the rows half a table late: each slice is one micro-batch."""
    path = _folder(spark, "late")
    e = read(spark, sf_dir, "events")
    n = e.count()
    o = F.when(F.col("event_id") % 10 == 0, F.col("event_id") + n // 2).otherwise(F.col("event_id"))
    e = e.withColumn("slice", F.least(F.lit(5), F.floor(o * 6 / (n + n // 2))))
    for i in range(6):
        e.where(F.col("slice") == i).drop("slice").coalesce(1).write.mode("append").parquet(path)
    return src.stream_table(spark, path, read(spark, sf_dir, "events").schema, 1)


@query(_ARRIVALS + ", g AS (SELECT b, count(*) AS n, max(ts) AS top FROM f GROUP BY 1), w AS (SELECT b, n, max(top) OVER (ORDER BY b ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS seen FROM g) SELECT w.b::BIGINT AS batch, any_value(w.n) AS n, count(*) FILTER (WHERE f.ts < w.seen - INTERVAL 1 HOUR) AS n_late FROM w JOIN f USING (b) GROUP BY 1")
def stream_late(spark, sf_dir):
    """Rows arrive out of order; those more than an hour behind the latest time seen before are counted."""
    out = _folder(spark, "lateness")
    monitor.count_late(_arrivals(spark, sf_dir), "1 hour", out, _folder(spark, "ck")).awaitTermination()
    return spark.read.schema("batch long, n long, n_late long").parquet(f"{out}/b*")


@query(_ARRIVALS + """, g AS (SELECT b, max(ts) AS top FROM f GROUP BY 1),
w AS (SELECT b, max(top) OVER (ORDER BY b ROWS BETWEEN UNBOUNDED PRECEDING AND 2 PRECEDING) - INTERVAL 1 HOUR AS mark FROM g),
k AS (SELECT time_bucket(INTERVAL 1 DAY, ts) AS s FROM f JOIN w USING (b) WHERE mark IS NULL OR time_bucket(INTERVAL 1 DAY, ts) + INTERVAL 1 DAY > mark)
SELECT s::VARCHAR AS w_start, count(*) AS n FROM k WHERE s + INTERVAL 1 DAY <= (SELECT max(ts) FROM events) - INTERVAL 1 HOUR GROUP BY 1""")
def stream_late_windows(spark, sf_dir):
    """The same arrivals in daily windows that close an hour behind: rows of windows closed by the batch before the last one are dropped, as the engine judges lateness by that batch's watermark."""
    got = monitor.tumbling(_arrivals(spark, sf_dir), "1 day", "1 hour", [], F.count("*").alias("n"))
    return monitor.drain(got, "late").select(_at("w_start"), "n")


@query("SELECT event_id FROM events")
def stream_dedup(spark, sf_dir):
    s = _batch_or_file(spark, sf_dir).withColumn("k", F.explode(F.array(F.lit(1), F.lit(2)))).drop("k")
    return monitor.drain(monitor.dedup(s, ["event_id"], "1 day"), "dedup").select("event_id")


@query("SELECT a.event_id AS a_event, b.event_id AS b_event FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 2 HOUR")
def stream_interval_join(spark, sf_dir):
    a = _batch_or_file(spark, sf_dir).where("event_type = 'click'").select("user_id", "ts", "event_id")
    b = _batch_or_file(spark, sf_dir).where("event_type = 'purchase'").select("user_id", "ts", "event_id")
    got = monitor.interval_join(a, b, "user_id", "2 hours", "30 days")
    return monitor.drain(got.select(F.col("a_event_id").alias("a_event"), F.col("b_event_id").alias("b_event")), "interval")


@query(FX + "SELECT l_id, r_id FROM m1 UNION SELECT l_id, r_id FROM m4")
def stream_match(spark, sf_dir):
    """Grants arrive in slices by date; each is matched by the sure rules against the static reports. Together they equal one batch run."""
    from pairforge.operators.rules import apply_sure

    l, r = X.match_tables(spark, sf_dir)
    path, out = _folder(spark, "arrivals"), _folder(spark, "matched")
    l.repartitionByRange(4, "first_date").write.parquet(path)
    q = monitor.stream_match(src.stream_table(spark, path, l.schema), lambda b: apply_sure(b, r, [X.M1, X.M4]).select(*PAIR), out, _folder(spark, "ck"))
    q.awaitTermination()
    return spark.read.schema("l_id long, r_id long").parquet(f"{out}/batch=*")


@fitted(_W1 + "SELECT l_id, r_id FROM w1")
def stream_match_model(spark, sf_dir):
    """Grants arrive in slices; each is blocked against the static reports and matched by the sure rule and a model trained before. Together they equal one batch run."""
    first, l, r, _ = _initial(spark, sf_dir)
    path, out = _folder(spark, "arrivals"), _folder(spark, "matched")
    l.repartitionByRange(3, "first_date").write.parquet(path)

    def match(batch):
        got = W._part(batch, r, [X.M1], first.model, "batch", (), None)
        return got.matches.select(*PAIR)

    monitor.stream_match(src.stream_table(spark, path, l.schema, 1), match, out, _folder(spark, "ck")).awaitTermination()
    return spark.read.schema("l_id long, r_id long").parquet(f"{out}/batch=*")


_AUDIT = FX + ", w AS (SELECT g.l_id, g.r_id, date_trunc('year', a.first_date)::DATE AS w FROM gold g JOIN grants a ON a.rid = l_id), n AS (SELECT *, row_number() OVER (PARTITION BY w ORDER BY md5('3,' || l_id || ',' || r_id), l_id, r_id) AS i FROM w) SELECT l_id, r_id, w::VARCHAR AS \"window\" FROM n WHERE i <= 5"


def _dated_gold(spark, sf_dir):
    l, r = X.match_tables(spark, sf_dir)
    return X.gold_pairs(l, r).join(l.select(F.col("rid").alias("l_id"), "first_date"), "l_id")


@query(_AUDIT)
def audit_sample(spark, sf_dir):
    got = monitor.audit_sample(_dated_gold(spark, sf_dir), F.trunc("first_date", "year"), 5, 3)
    return got.select(*PAIR, F.col("window").cast("string").alias("window"))


@query(_AUDIT)
def stream_audit(spark, sf_dir):
    """The same sample from matches that arrive in slices, with the picks so far as state."""
    path, out = _folder(spark, "matches"), _folder(spark, "audit")
    m = _dated_gold(spark, sf_dir)
    m.repartition(4, "l_id").write.parquet(path)
    monitor.stream_audit(src.stream_table(spark, path, m.schema, 1), F.trunc("first_date", "year"), 5, 3, out, _folder(spark, "ck")).awaitTermination()
    last = max(int(f.getPath().getName()[1:]) for f in src.list_folder(spark, out))
    return spark.read.schema("l_id long, r_id long, window date").parquet(f"{out}/b{last}").select(*PAIR, F.col("window").cast("string").alias("window"))


@fitted(f"SELECT matcher, p_hi, p_hi < 0.985 AS alarm FROM ({ORACLES['estimate_400']})")
def monitor_alarm(spark, sf_dir):
    """Precision estimated from 400 labels against a floor: an interval wholly below it sends a matcher back to development."""
    return monitor.alarms(_estimate(spark, sf_dir, 400), 0.985).select("matcher", "p_hi", "alarm")


# User functions.


@query(SH + "SELECT l_id, r_id, shared / (l_n + r_n - shared)::DOUBLE AS jac FROM shared WHERE shared >= 3")
def udf_sql(spark, sf_dir):
    register_functions(spark)
    l, r = X.match_tables(spark, sf_dir)
    p = blocking.block_overlap(l, r, LOW(), 3).join(l.select(F.col("rid").alias("l_id"), word_tokens(LOW()).alias("a")), "l_id").join(r.select(F.col("rid").alias("r_id"), word_tokens(LOW()).alias("b")), "r_id")
    return p.selectExpr("l_id", "r_id", "pf_jaccard(a, b) AS jac")


@query(FX + "SELECT l_id, r_id, round(jaro_winkler_similarity(lower(a.title), lower(b.title)), 6) AS jw FROM gold JOIN grants a ON a.rid = l_id JOIN reports b ON b.rid = r_id")
def udf_pandas(spark, sf_dir):
    from pairforge.operators.rules import fetch

    ship_package(spark)
    l, r = X.match_tables(spark, sf_dir)
    f = fetch(X.gold_pairs(l, r), l, r, ["title"], ["title"])
    return f.select(*PAIR, F.round(S.jaro_winkler(F.lower("l_title"), F.lower("r_title")), 6).alias("jw"))


@query()
def udf_sequence(spark, sf_dir):
    from pairforge.operators.rules import fetch

    ship_package(spark)
    l, r = X.match_tables(spark, sf_dir)
    f = fetch(X.gold_pairs(l, r), l, r, ["title"], ["title"])
    a, b = F.lower("l_title"), F.lower("r_title")
    return f.select(*PAIR, S.needleman_wunsch(a, b).alias("nw"), S.smith_waterman(a, b).alias("sw"), S.monge_elkan(a, b).alias("me"), S.jaro(a, b).alias("jaro"))


@query("SELECT event_type, count(*) AS n, round(stddev_samp(value) / sqrt(count(*)), 9) AS se FROM events GROUP BY 1")
def udf_grouped(spark, sf_dir):
    """Standard error per group from partial sums; a grouped Python function would pull each group into one task."""
    e = read(spark, sf_dir, "events").groupBy("event_type").agg(F.count("*").alias("n"), F.stddev_samp("value").alias("sd"))
    return e.select("event_type", "n", F.round(F.col("sd") / F.sqrt("n"), 9).alias("se"))


@query(r"WITH w AS (SELECT rid, list_filter(string_split(lower(title), ' '), lambda x: x <> '') AS w FROM grants WHERE title IS NOT NULL) SELECT rid, (i - 1)::INT AS pos, w[i] || ' ' || w[i + 1] AS gram FROM (SELECT rid, w, unnest(range(1, len(w))) AS i FROM w)".replace("WITH w", FX + ", w"))
def udtf_ngrams(spark, sf_dir):
    ship_package(spark)
    register_functions(spark)
    X.build_grants(spark, sf_dir).where("title is not null").select("rid", LOW().alias("t")).createOrReplaceTempView("pf_titles")
    return spark.sql("SELECT rid, g.pos, g.gram FROM pf_titles, LATERAL pf_ngrams(t, 2) g")


@query("SELECT doc_id, length(text) AS n_chars, len(string_split(text, chr(10))) AS n_lines FROM documents")
def map_in_pandas(spark, sf_dir):
    ship_package(spark)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            yield pd.DataFrame({"doc_id": b["doc_id"], "n_chars": b["text"].str.len().astype("int64"), "n_lines": b["text"].str.count("\n").astype("int64") + 1})

    return read(spark, sf_dir, "documents").select("doc_id", "text").mapInPandas(run, "doc_id long, n_chars long, n_lines long")
