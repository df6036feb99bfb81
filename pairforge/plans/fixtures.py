"""Stand-in match tables built from the given tables; every choice is a residue of a key, so any engine can rebuild them."""

from __future__ import annotations

from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from pairforge.functions.text import award_suffix, person_keys, word_tokens
from pairforge.operators.blocking import block_overlap
from pairforge.operators.prepare import attach_multivalue
from pairforge.operators.rules import SureRule
from pairforge.session import staged
from pairforge.sources.tables import read_table


def _grants(spark: SparkSession, sf_dir: str) -> DataFrame:
    """build_grants with lead_supp, the supplier of an order's first line. Lines are ordered inside one aggregate a table scan."""
    o = read_table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("k"), "o_custkey", F.col("o_orderdate").cast("date").alias("first_date"))
    li = read_table(spark, sf_dir, "lineitem")
    lines = li.groupBy("l_orderkey").agg(F.array_sort(F.collect_list(F.struct("l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice"))).alias("t"), F.max("l_shipdate").cast("date").alias("last_date"))
    lines = lines.select("l_orderkey", "last_date", F.transform("t", lambda x: x["l_partkey"]).alias("parts"), F.col("t")[0]["l_suppkey"].alias("lead_supp"))
    part = read_table(spark, sf_dir, "part").select("p_partkey", "p_name")
    named = lines.join(part, F.col("parts")[0] == F.col("p_partkey"), "left")
    body = named.select(F.col("l_orderkey").alias("k"), "last_date", "lead_supp", F.concat_ws(" ", "p_name", F.array_join(F.transform("parts", lambda x: F.concat(F.lit("part"), x)), " ")).alias("t"))
    supplier = read_table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
    who = li.select("l_orderkey", "l_suppkey").join(supplier, F.col("l_suppkey") == F.col("s_suppkey")).select(F.col("l_orderkey").alias("k"), F.concat(F.lit("S"), "s_suppkey", F.lit(", N"), "s_nationkey").alias("person"))
    k = F.col("k")
    code = F.when(k % 4 == 1, F.concat(F.lit("ST"), F.lpad(k.cast("string"), 6, "0"))).otherwise(
        F.concat((1995 + k % 7).cast("string"), F.lit("-"), F.lpad((k % 997).cast("string"), 5, "0"), F.lit("-"), F.lpad(k.cast("string"), 6, "0"))
    )
    base = attach_multivalue(o.join(body, "k", "left"), who, "k", "person", "person_names").withColumn("local_code", code)
    return base.select(
        k.alias("rid"), "local_code", F.concat(F.lit("10."), (200 + F.col("o_custkey") % 7).cast("string"), F.lit(" "), "local_code").alias("award_number"),
        F.when(k % 2 == 0, F.upper("t")).otherwise(F.col("t")).alias("title"), "first_date", "last_date", "person_names", F.col("person_names_text").alias("person_text"), "lead_supp",
    )


def build_grants(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The repository side: one row an order, with composed award number, title, dates and folded persons."""
    return _grants(spark, sf_dir).drop("lead_supp")


def build_reports(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The agency side: one or two reports for each titled order that is kept."""
    return _reports(_grants(spark, sf_dir), read_table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey"))


def _reports(grants: DataFrame, supplier: DataFrame) -> DataFrame:
    g = grants.where("title is not null and rid % 5 <> 0").join(supplier, F.col("lead_supp") == F.col("s_suppkey"), "left")
    g = g.select(F.col("rid").alias("k"), "local_code", "title", F.col("first_date").alias("d"), F.concat(F.lit("N"), "s_nationkey", F.lit(" S"), "s_suppkey").alias("lead"))
    k, j = F.col("k"), F.col("j")
    g = g.withColumn("j", F.explode(F.when(k % 3 == 0, F.array(F.lit(0), F.lit(1))).otherwise(F.array(F.lit(0)))))
    low = F.lower("title")
    t = F.when(k % 7 == 0, F.regexp_replace(low, r" [^ ]+$", "")).otherwise(low)
    t = F.when(k % 11 == 0, F.concat(t, F.lit(" multistate"))).otherwise(t)
    start = F.date_add(F.date_sub("d", (k % 60).cast("int")), (365 * j).cast("int"))
    return g.select(
        (2 * k + j).alias("rid"), (100000 + 2 * k + j).alias("accession_number"), F.when(k % 4 == 3, F.col("local_code")).alias("award_number"),
        F.when((k % 4 == 1) & (k % 8 != 5), F.col("local_code")).alias("project_number"), F.concat(F.upper(F.substring(t, 1, 1)), F.substr(t, F.lit(2))).alias("title"),
        start.alias("first_date"), F.date_add(start, (365 * (1 + k % 4)).cast("int")).alias("last_date"), F.when(k % 13 != 0, F.col("lead")).alias("director"),
    )


def build_reports_wide(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The agency table before projection: reports with filler columns of a customer."""
    c = read_table(spark, sf_dir, "customer")
    return build_reports(spark, sf_dir).withColumn("_c", F.col("accession_number") % 100).join(c.withColumn("_c", F.col("c_custkey")), "_c", "left").drop("_c")


def gold_pairs(grants: DataFrame, reports: DataFrame) -> DataFrame:
    got = reports.select(F.expr("rid div 2").alias("l_id"), F.col("rid").alias("r_id"))
    return got.join(grants.where("title is not null").select(F.col("rid").alias("l_id")), "l_id", "left_semi")


def extra_slice(grants: DataFrame) -> DataFrame:
    """The late records."""
    return grants.where("rid % 9 = 0")


def base_slice(grants: DataFrame) -> DataFrame:
    return grants.where("rid % 9 <> 0")


#: Sure rules: the suffix of the repository's award number equals the agency's award number, or its project number.
M1 = SureRule("award_number", lambda: award_suffix("award_number"), "award_number")
M4 = SureRule("project_number", lambda: award_suffix("award_number"), "project_number")


def code_class(c: Column) -> Column:
    """The format of a local code."""
    return F.when(c.rlike("^ST[0-9]+$"), "st").when(c.rlike("^[0-9]{4}-[0-9]{5}-[0-9]+$"), "dated")


def negative_conditions() -> list[Column]:
    """Over fetched l_award_number, r_award_number, r_project_number: both codes comparable, and different."""
    suffix = award_suffix("l_award_number")
    n1 = (code_class(suffix) == code_class(F.col("r_award_number"))) & (suffix != F.col("r_award_number"))
    n2 = (code_class(suffix) == "st") & (code_class(F.col("r_project_number")) == "st") & (suffix != F.col("r_project_number"))
    return [n1, n2]


def docs_pair(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """documents split by parity of the id: title (first line), body, code."""
    d = read_table(spark, sf_dir, "documents")
    body = F.trim(F.regexp_replace(F.lower("text"), r"[^\p{L}\p{N}]+", " "))
    base = d.select(F.col("doc_id").alias("rid"), F.split_part("text", F.lit("\n"), F.lit(1)).alias("title"), F.col("text").alias("body"), F.md5(body).alias("_m"), "lang", "source", "n_chars")
    l = base.where("rid % 2 = 0").withColumn("code", F.concat_ws(" ", "lang", "_m")).drop("_m")
    r = base.where("rid % 2 = 1").withColumn("code", F.col("_m")).drop("_m")
    return l, r


def page_titles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """page_id, title, site of web pages."""
    p = read_table(spark, sf_dir, "pages")
    title = F.regexp_extract("html", r"<title>([^<]*)</title>", 1)
    site = F.regexp_replace(F.regexp_extract("url", r"^https?://([^/?#]+)", 1), r"^(www|m|blog)\.", "")
    return p.select(F.col("page_id").alias("rid"), title.alias("title"), site.alias("site"))


def vector_pair(spark: SparkSession, sf_dir: str, below: int = 100) -> tuple[DataFrame, DataFrame]:
    e = read_table(spark, sf_dir, "embeddings").where(F.col("vec_id") < below).select(F.col("vec_id").alias("rid"), "embedding", "label")
    return e.where("rid % 2 = 0"), e.where("rid % 2 = 1")


_kept: dict[str, tuple[DataFrame, DataFrame]] = {}


@contextmanager
def kept(spark: SparkSession, sf_dir: str):
    """Within this context match_tables(sf_dir) is built once: for timing methods apart from the tables they run on."""
    _kept[sf_dir] = match_tables(spark, sf_dir)
    try:
        yield
    finally:
        del _kept[sf_dir]


def match_tables(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """Grants with a title, and reports; both with people, the person keys that either side's spelling gives.

    The projected tables are written once, as a project keeps them: every later step reads them several times.
    """
    if sf_dir in _kept:
        return _kept[sf_dir]
    g = staged(_grants(spark, sf_dir).where("title is not null").withColumn("people", person_keys("person_names")), "grants")
    r = _reports(g, read_table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey"))
    return g.drop("lead_supp"), staged(r.withColumn("people", F.when(F.col("director").isNotNull(), person_keys(F.array("director")))), "reports")


def unsure_pairs(l: DataFrame, r: DataFrame, gold: DataFrame, among: DataFrame | None = None) -> DataFrame:
    """Pairs people cannot decide: the report belongs to a multistate programme, the pair is not gold but shares three title words.

    Where only some pairs are asked for, these are judged one by one and no others are listed.
    """
    multi = r.where(F.lower("title").contains("multistate"))
    if among is not None:
        p = among.select("l_id", "r_id").distinct()
        p = p.join(l.select(F.col("rid").alias("l_id"), title_words().alias("_l")), "l_id").join(multi.select(F.col("rid").alias("r_id"), title_words().alias("_r")), "r_id")
        return p.where(F.size(F.array_intersect("_l", "_r")) >= 3).select("l_id", "r_id").join(gold, ["l_id", "r_id"], "left_anti")
    return block_overlap(l, multi, F.lower("title"), 3).join(gold, ["l_id", "r_id"], "left_anti")


def title_words(title: str = "title") -> Column:
    return word_tokens(F.lower(title))


# The same tables in DuckDB's SQL, as common table expressions for oracles.
FIXTURE_SQL = r"""
ol AS (
  SELECT *, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_extendedprice) AS rn FROM lineitem
), obody AS (
  SELECT l_orderkey AS k, string_agg('part' || l_partkey, ' ' ORDER BY rn) AS parts, max(l_shipdate)::DATE AS last_date FROM ol GROUP BY 1
), ohead AS (
  SELECT l_orderkey AS k, p_name, l_suppkey FROM ol JOIN part ON l_partkey = p_partkey WHERE rn = 1
), owho AS (
  SELECT l_orderkey AS k, list_sort(list(DISTINCT 'S' || s_suppkey || ', N' || s_nationkey)) AS persons FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1
), g0 AS (
  SELECT o.o_orderkey AS k, o.o_custkey, o.o_orderdate::DATE AS first_date, b.last_date, h.p_name || ' ' || b.parts AS t, w.persons,
    CASE WHEN o_orderkey % 4 = 1 THEN 'ST' || lpad(o_orderkey::VARCHAR, 6, '0')
      ELSE (1995 + o_orderkey % 7)::VARCHAR || '-' || lpad((o_orderkey % 997)::VARCHAR, 5, '0') || '-' || lpad(o_orderkey::VARCHAR, 6, '0') END AS local_code
  FROM orders o LEFT JOIN obody b ON o.o_orderkey = b.k LEFT JOIN ohead h ON o.o_orderkey = h.k LEFT JOIN owho w ON o.o_orderkey = w.k
), grants AS (
  SELECT k AS rid, local_code, '10.' || (200 + o_custkey % 7) || ' ' || local_code AS award_number, CASE WHEN k % 2 = 0 THEN upper(t) ELSE t END AS title,
    first_date, last_date, persons AS person_names, array_to_string(persons, '|') AS person_text, local_code AS suffix
  FROM g0
), r0 AS (
  SELECT g.rid AS k, g.local_code, g.first_date AS d, 'N' || s_nationkey || ' S' || s_suppkey AS lead_person, unnest(CASE WHEN g.rid % 3 = 0 THEN [0, 1] ELSE [0] END) AS j,
    CASE WHEN g.rid % 7 = 0 THEN regexp_replace(lower(title), ' [^ ]+$', '') ELSE lower(title) END || CASE WHEN g.rid % 11 = 0 THEN ' multistate' ELSE '' END AS t
  FROM grants g JOIN ohead h ON g.rid = h.k JOIN supplier ON h.l_suppkey = s_suppkey WHERE title IS NOT NULL AND g.rid % 5 <> 0
), reports AS (
  SELECT 2 * k + j AS rid, 100000 + 2 * k + j AS accession_number, CASE WHEN k % 4 = 3 THEN local_code END AS award_number,
    CASE WHEN k % 4 = 1 AND k % 8 <> 5 THEN local_code END AS project_number, upper(t[1]) || t[2:] AS title,
    (d - (k % 60)::INT + 365 * j::INT)::DATE AS first_date, (d - (k % 60)::INT + 365 * j::INT + (365 * (1 + k % 4))::INT)::DATE AS last_date,
    CASE WHEN k % 13 <> 0 THEN lead_person END AS director
  FROM r0
), gold AS (
  SELECT rid // 2 AS l_id, rid AS r_id FROM reports
), gtok AS (
  SELECT rid, unnest(list_distinct(list_filter(string_split(regexp_replace(lower(title), '[^\p{L}\p{N}]+', ' ', 'g'), ' '), lambda x: x <> ''))) AS tok FROM grants WHERE title IS NOT NULL
), rtok AS (
  SELECT rid, unnest(list_distinct(list_filter(string_split(regexp_replace(lower(title), '[^\p{L}\p{N}]+', ' ', 'g'), ' '), lambda x: x <> ''))) AS tok FROM reports
), gsize AS (SELECT rid, count(*) AS n FROM gtok GROUP BY 1), rsize AS (SELECT rid, count(*) AS n FROM rtok GROUP BY 1),
m1 AS (
  SELECT DISTINCT g.rid AS l_id, r.rid AS r_id FROM grants g JOIN reports r ON g.suffix = r.award_number WHERE g.title IS NOT NULL
), m4 AS (
  SELECT DISTINCT g.rid AS l_id, r.rid AS r_id FROM grants g JOIN reports r ON g.suffix = r.project_number WHERE g.title IS NOT NULL
)
"""

#: Pairs with their shared words. A title has two frequent words at most, so three shared words, or 7/10 of more than two,
#: need a shared part word (or the rare added word); titles of at most two words are paired by any word.
SHARED_SQL = r"""
near AS (
  SELECT g.rid AS l_id, r.rid AS r_id FROM gtok g JOIN rtok r USING (tok) WHERE tok LIKE 'part%'
  UNION SELECT g.rid, r.rid FROM gtok g JOIN gsize s ON s.rid = g.rid AND s.n <= 2 JOIN rtok r USING (tok)
  UNION SELECT g.rid, r.rid FROM rtok r JOIN rsize s ON s.rid = r.rid AND s.n <= 2 JOIN gtok g USING (tok)
),
shared AS (
  SELECT l_id, r_id, count(*) AS shared, any_value(gs.n) AS l_n, any_value(rs.n) AS r_n
  FROM near JOIN gtok g ON g.rid = l_id JOIN rtok r ON r.rid = r_id AND r.tok = g.tok JOIN gsize gs ON gs.rid = l_id JOIN rsize rs ON rs.rid = r_id GROUP BY 1, 2
), c2 AS (SELECT l_id, r_id FROM shared WHERE shared >= 3),
c3 AS (SELECT l_id, r_id FROM shared WHERE shared * 10 >= least(l_n, r_n) * 7)
"""
