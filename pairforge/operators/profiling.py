"""Understanding the tables: inventory, profiles, key checks, value overlap, table pruning."""

from __future__ import annotations

from collections.abc import Mapping, Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from pairforge.operators.labels import hash_order
from pairforge.session import staged


def inventory(tables: Mapping[str, DataFrame]) -> DataFrame:
    """table, n_rows, n_cols."""
    out = None
    for name, df in tables.items():
        one = df.agg(F.count("*").alias("n_rows")).select(F.lit(name).alias("table"), "n_rows", F.lit(len(df.columns)).cast("long").alias("n_cols"))
        out = one if out is None else out.unionByName(one)
    return out


def profile(df: DataFrame, cols: Sequence[str] | None = None, exact: bool = True) -> DataFrame:
    """column, n, n_missing, n_unique, mean, median, min_text, max_text from one scan.

    mean and median are null for columns without numbers. With exact=False distinct counts and medians are sketches.
    """
    cols = list(cols or df.columns)
    aggs, rows = [F.count("*").alias("n")], []
    for i, c in enumerate(cols):
        x, num = F.col(c), isinstance(df.schema[c].dataType, T.NumericType)
        mid = (F.median(x) if exact else F.percentile_approx(x, 0.5).cast("double")) if num else F.lit(None).cast("double")
        aggs += [F.count_if(x.isNull()).alias(f"m{i}"), (F.count_distinct(x) if exact else F.approx_count_distinct(x)).alias(f"u{i}"), (F.avg(x) if num else F.lit(None).cast("double")).alias(f"a{i}"), mid.alias(f"d{i}"), F.min(x).cast("string").alias(f"l{i}"), F.max(x).cast("string").alias(f"h{i}")]
        rows.append(F.struct(F.lit(c).alias("column"), F.col("n"), F.col(f"m{i}").alias("n_missing"), F.col(f"u{i}").alias("n_unique"), F.col(f"a{i}").alias("mean"), F.col(f"d{i}").alias("median"), F.col(f"l{i}").alias("min_text"), F.col(f"h{i}").alias("max_text")))
    return df.agg(*aggs).select(F.explode(F.array(*rows)).alias("p")).select("p.*")


def top_values(df: DataFrame, col: str, k: int = 10) -> DataFrame:
    return df.groupBy(F.col(col).alias("value")).count().orderBy(F.desc("count"), "value").limit(k)


def peek(df: DataFrame, n: int, seed: int, key: Sequence[str]) -> DataFrame:
    """n rows for reading, the same on every run: least hashes of the key."""
    return df.orderBy(hash_order(seed, key), *key).limit(n)


def check_key(df: DataFrame, cols: Sequence[str]) -> DataFrame:
    """n, n_distinct, n_null, is_key."""
    some_null = F.expr(" or ".join(f"`{c}` is null" for c in cols))
    by = df.groupBy(*cols).agg(F.count("*").alias("c")).withColumn("null", some_null)
    got = by.agg(F.coalesce(F.sum("c"), F.lit(0)).alias("n"), F.count_if(~F.col("null")).alias("n_distinct"), F.coalesce(F.sum(F.when(F.col("null"), F.col("c"))), F.lit(0)).alias("n_null"))
    return got.withColumn("is_key", (F.col("n") == F.col("n_distinct")) & (F.col("n_null") == 0))


def check_fk(child: DataFrame, ccols: Sequence[str], parent: DataFrame, pcols: Sequence[str]) -> DataFrame:
    """n, n_null, n_dangling, is_fk. Parents are made distinct before the join."""
    p = parent.select(*[F.col(b).alias(f"_p{i}") for i, b in enumerate(pcols)]).distinct().withColumn("_hit", F.lit(1))
    some_null = F.expr(" or ".join(f"`{c}` is null" for c in ccols))
    got = child.select(*ccols).withColumn("null", some_null).join(p, [F.col(a) == F.col(f"_p{i}") for i, a in enumerate(ccols)], "left")
    out = got.agg(F.count("*").alias("n"), F.count_if("null").alias("n_null"), F.count_if(F.col("_hit").isNull() & ~F.col("null")).alias("n_dangling"))
    return out.withColumn("is_fk", F.col("n_dangling") == 0)


def value_overlap(l: DataFrame, lcol, r: DataFrame, rcol) -> DataFrame:
    """n_l, n_r, n_common, containment (of the left values), jaccard over distinct values."""
    a = l.select((F.col(lcol) if isinstance(lcol, str) else lcol).alias("v")).where("v is not null").select("v", F.lit(1).alias("side"))
    b = r.select((F.col(rcol) if isinstance(rcol, str) else rcol).alias("v")).where("v is not null").select("v", F.lit(2).alias("side"))
    by = a.unionByName(b).groupBy("v").agg(F.bit_or("side").alias("s"))
    got = by.agg(F.count_if(F.col("s").bitwiseAND(1) > 0).alias("n_l"), F.count_if(F.col("s").bitwiseAND(2) > 0).alias("n_r"), F.count_if(F.col("s") == 3).alias("n_common"))
    return got.withColumns({"containment": F.try_divide(F.col("n_common").cast("double"), F.col("n_l")), "jaccard": F.try_divide(F.col("n_common").cast("double"), F.col("n_l") + F.col("n_r") - F.col("n_common"))})


def compare_distributions(l: DataFrame, lcol: str, r: DataFrame, rcol: str) -> DataFrame:
    """side, n, n_missing, n_unique, mean, median of two numeric columns, and ks, their greatest gap of cumulative shares."""
    both = l.select(F.lit("l").alias("side"), F.col(lcol).cast("double").alias("v")).unionByName(r.select(F.lit("r").alias("side"), F.col(rcol).cast("double").alias("v")))
    one = both.groupBy("side").agg(F.count("*").alias("n"), F.count_if(F.col("v").isNull()).alias("n_missing"), F.count_distinct("v").alias("n_unique"), F.avg("v").alias("mean"), F.median("v").alias("median"))
    return one.crossJoin(ks_distance(l, lcol, r, rcol))  # one row


def ks_distance(l: DataFrame, lcol: str, r: DataFrame, rcol: str, bins: int = 1000) -> DataFrame:
    """ks: greatest gap of the two cumulative shares over a grid of `bins` equal steps from the least to the greatest value.

    Counts per step are aggregated first, so the running sums see at most `bins` rows whatever the table sizes.
    """
    from pyspark.sql import Window

    both = l.select(F.col(lcol).cast("double").alias("v"), F.lit(1.0).alias("a"), F.lit(0.0).alias("b")).unionByName(r.select(F.col(rcol).cast("double").alias("v"), F.lit(0.0).alias("a"), F.lit(1.0).alias("b"))).where("v is not null")
    span = both.agg(F.min("v").alias("lo"), F.max("v").alias("hi"), F.sum("a").alias("na"), F.sum("b").alias("nb"))
    step = F.least(F.lit(bins - 1), F.floor((F.col("v") - F.col("lo")) / F.greatest((F.col("hi") - F.col("lo")), F.lit(1e-300)) * bins))
    by = both.crossJoin(F.broadcast(span)).groupBy(step.alias("bin")).agg(F.sum("a").alias("a"), F.sum("b").alias("b"), F.first("na").alias("na"), F.first("nb").alias("nb"))
    w = Window.orderBy("bin")
    return by.select(F.abs(F.sum("a").over(w) / F.col("na") - F.sum("b").over(w) / F.col("nb")).alias("gap")).agg(F.max("gap").alias("ks"))


def column_values(df: DataFrame) -> DataFrame:
    """column, n_values of every column, from one scan; written."""
    one = df.agg(*[F.count(F.col(f"`{c}`")).alias(f"_{i}") for i, c in enumerate(df.columns)])
    each = F.array(*[F.struct(F.lit(c).alias("column"), F.col(f"_{i}").alias("n_values")) for i, c in enumerate(df.columns)])
    return staged(one.select(F.explode(each).alias("x")).select("x.*"), "columns")


def similar_columns_of(l: DataFrame, r: DataFrame, min_sim: float = 0.4) -> DataFrame:
    """l_col, r_col, sim: similar_columns of two tables by a join of the columns that a scan of each lists."""
    name = F.concat(F.lit("##"), F.replace(F.lower("column"), F.lit("_"), F.lit("")), F.lit("$$"))
    grams = F.array_distinct(F.transform(F.sequence(F.lit(1), F.length(name) - 2), lambda i: F.substr(name, i, F.lit(3))))
    a, b = (column_values(df).select(F.col("column").alias(f"{p}_col"), grams.alias(f"{p}_g")) for p, df in (("l", l), ("r", r)))
    sim = F.size(F.array_intersect("l_g", "r_g")) / F.size(F.array_union("l_g", "r_g"))
    return a.crossJoin(b).select("l_col", "r_col", sim.alias("sim")).where(F.col("sim") >= min_sim)  # a row a column on either side


def top_k(df: DataFrame, attr: str, k: int, proposed: int = 1000, tracked: int = 4096, buckets: int = 1 << 16) -> DataFrame:
    """item, count: the k most frequent values with their exact counts, ties by value.

    A sketch proposes values; the k-th greatest exact count among them is a floor that no value of the result is
    below. A value of a hash bucket with fewer rows than the floor cannot reach it; all values of the other buckets are counted.
    """
    rows = df.select(F.col(attr).alias("item"))
    rows.createOrReplaceTempView("pf_top_k")
    named = df.sparkSession.sql(f"SELECT explode(approx_top_k(item, {max(k, proposed)}, {max(k, proposed, tracked)})) AS x FROM pf_top_k").select("x.item")
    known = rows.join(F.broadcast(named), "item").groupBy("item").agg(F.count("*").alias("count"))  # at most `proposed` rows
    kth = known.orderBy(F.desc("count")).limit(k).agg(F.when(F.count("*") == k, F.min("count")).otherwise(0).alias("floor"))
    b = F.pmod(F.xxhash64("item"), F.lit(buckets)).alias("b")
    open_ = rows.groupBy(b).agg(F.count("*").alias("n")).join(F.broadcast(kth), F.col("n") >= F.col("floor")).select("b")  # at most `buckets` rows
    left = rows.select("item", b).join(F.broadcast(open_), "b")
    return left.groupBy("item").agg(F.count("*").alias("count")).orderBy(F.desc("count"), F.asc_nulls_last("item")).limit(k)


def similar_columns(l_cols: Sequence[str], r_cols: Sequence[str], min_sim: float = 0.4) -> list[tuple[str, str, float]]:
    """Pairs of attribute names by 3-gram Jaccard of their lower-cased, underscore-free forms. Names only; similar_columns_of does it for tables."""

    def grams(s: str) -> set[str]:
        s = f"##{s.lower().replace('_', '')}$$"
        return {s[i : i + 3] for i in range(len(s) - 2)}

    out = [(a, b, len(grams(a) & grams(b)) / len(grams(a) | grams(b))) for a in l_cols for b in r_cols]
    return sorted([x for x in out if x[2] >= min_sim], key=lambda x: (-x[2], x[0], x[1]))


def suggest_joins(tables: Mapping[str, DataFrame], min_containment: float = 0.9, max_distinct_share: float = 1.0) -> DataFrame:
    """Columns that may be foreign keys: child, child_col, parent, parent_col, containment (estimated from HyperLogLog sketches).

    Only columns of one type family are compared, and only with parent columns that look unique. One scan a table.
    """
    spark = next(iter(tables.values())).sparkSession
    parts = None
    for name, df in tables.items():
        fields = [f for f in df.schema.fields if isinstance(f.dataType, (T.IntegerType, T.LongType, T.StringType))]
        if not fields:
            continue
        one = df.agg(*[x for i, f in enumerate(fields) for x in (F.hll_sketch_agg(F.col(f.name).cast("string")).alias(f"s{i}"), F.count(f.name).alias(f"n{i}"))])
        rows = [F.struct(F.lit(name).alias("t"), F.lit(f.name).alias("c"), F.lit("text" if isinstance(f.dataType, T.StringType) else "number").alias("f"), F.col(f"s{i}").alias("s"), F.col(f"n{i}").alias("n")) for i, f in enumerate(fields)]
        one = one.select(F.explode(F.array(*rows)).alias("x")).select("x.*")
        parts = one if parts is None else parts.unionByName(one)
    if parts is None:
        return spark.createDataFrame([], "child string, child_col string, parent string, parent_col string, containment double")
    parts = staged(parts, "sketches")  # a few rows; read twice below
    s = parts.withColumn("d", F.hll_sketch_estimate("s"))
    a, b = s.select(*[F.col(c).alias(f"a_{c}") for c in s.columns]), s.select(*[F.col(c).alias(f"b_{c}") for c in s.columns])
    both = F.hll_sketch_estimate(F.hll_union("a_s", "b_s"))
    got = a.join(b, (F.col("a_f") == F.col("b_f")) & (F.col("a_t") != F.col("b_t"))).where("b_d >= 0.97 * b_n and a_d > 1")
    got = got.withColumn("containment", F.least(F.lit(1.0), (F.col("a_d") + F.col("b_d") - both) / F.col("a_d")))
    return got.where(F.col("containment") >= min_containment).select(F.col("a_t").alias("child"), F.col("a_c").alias("child_col"), F.col("b_t").alias("parent"), F.col("b_c").alias("parent_col"), "containment")


def relevant_tables(l: Mapping[str, DataFrame], r: DataFrame, min_common: int = 1) -> dict[str, int]:
    """Tables of l that share values with some like-named column of r, and how many; the others can be left out."""
    out = {}
    for name, df in l.items():
        best = 0
        for a, b, _ in similar_columns(df.columns, r.columns):
            best = max(best, value_overlap(df, F.col(a).cast("string"), r, F.col(b).cast("string")).first()["n_common"])
        if best >= min_common:
            out[name] = best
    return out
