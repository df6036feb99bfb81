"""Removal of boilerplate lines by the number of distinct sites that carry them.

Lines are compared trimmed of spaces, by 128 hash bits. Only lines with at least `min_sites` copies
can stand on that many sites, so the sketches cover just those: one HyperLogLog sketch of site names
per line, merged by aggregation. Lines whose estimate lies far above the threshold are boilerplate;
those near it get an exact distinct count; the rest are kept. DataFrame functions only.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from pairforge.llm.textio import documents, fresh
from pairforge.session import staged

MIN_SITES = 10
LG_K = 12


def _lines(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n")


def _row_key(text: Column) -> Column:
    """Tells rows of one id apart; rows equal in both are handled alike."""
    return F.xxhash64(F.coalesce(text, F.lit("")))


def _exploded(docs: DataFrame, site_col: str) -> DataFrame:
    rows = docs.select("doc_id", _row_key(F.col("text")).alias("k"), F.coalesce(F.col(site_col).cast("string"), F.lit("")).alias("site"), F.posexplode(_lines(F.col("text"))).alias("pos", "line"))
    line = F.trim("line")
    return rows.where(line != "").select("doc_id", "k", "site", "pos", F.xxhash64(line).alias("h1"), F.xxhash64(F.lit(7), line).alias("h2"))


def boilerplate_lines(docs: DataFrame, min_sites: int = MIN_SITES, site_col: str = "source", lg_k: int = LG_K) -> tuple[DataFrame, DataFrame]:
    """(spread, occurrences): lines on at least min_sites sites, and all places of the frequent lines.

    spread: h1, h2, n_sites_estimate, exact (whether the exact count decided), first (id, key, place).
    """
    lines = _exploded(docs, site_col)
    # written first: a join on plain exchanges is one that adaptive execution can split where a line is very frequent
    frequent = staged(lines.groupBy("h1", "h2").agg(F.count("*").alias("n")).where(F.col("n") >= min_sites).select("h1", "h2"), "frequent")
    at = staged(lines.join(frequent, ["h1", "h2"], "left_semi"), "lines")
    sketched = at.groupBy("h1", "h2").agg(F.hll_sketch_agg("site", lg_k).alias("sketch"), F.min(F.struct("doc_id", "k", "pos")).alias("first"))
    spread = staged(sketched.select("h1", "h2", "first", F.hll_sketch_estimate("sketch").alias("n_sites_estimate")), "spread")
    slack = 4 * 1.04 / 2 ** (lg_k / 2)
    low, high = min_sites * (1 - slack) - 1, min_sites * (1 + slack) + 1
    near = spread.where(F.col("n_sites_estimate").between(low, high))
    counted = at.join(near.select("h1", "h2"), ["h1", "h2"], "left_semi").select("h1", "h2", "site").distinct().groupBy("h1", "h2").agg(F.count("*").alias("n_sites"))
    near = near.join(counted, ["h1", "h2"]).where(F.col("n_sites") >= min_sites).select("h1", "h2", "n_sites_estimate", F.lit(True).alias("exact"), "first")
    far = spread.where(F.col("n_sites_estimate") > high).select("h1", "h2", "n_sites_estimate", F.lit(False).alias("exact"), "first")
    return far.unionByName(near), at


def remove_boilerplate(docs: DataFrame, min_sites: int = MIN_SITES, keep_first: bool = True, site_col: str = "source", lg_k: int = LG_K) -> DataFrame:
    """docs with boilerplate lines taken out of text, plus n_lines and n_removed.

    With keep_first the first place of each line (least id, then text hash, then position) stays, so no
    content vanishes from the table. Empty lines are never removed. All other columns pass through; a
    null text stays null; a null site is a site of its own. A document may end up empty; no row is lost.
    """
    spread, at = boilerplate_lines(docs, min_sites, site_col, lg_k)
    hit = at.join(spread.select("h1", "h2", "first"), ["h1", "h2"])
    if keep_first:
        hit = hit.where(~F.struct("doc_id", "k", "pos").eqNullSafe(F.col("first")))
    d, k, at_gone = fresh(docs, "row_id"), fresh(docs, "row_key"), fresh(docs, "gone")
    gone = hit.groupBy("doc_id", "k").agg(F.collect_set("pos").alias(at_gone)).select(F.col("doc_id").alias(d), F.col("k").alias(k), at_gone)
    on = F.col("doc_id").eqNullSafe(F.col(d)) & (_row_key(F.col("text")) == F.col(k))
    lines = _lines(F.col("text"))
    kept = F.transform(F.array_except(F.sequence(F.lit(0), F.size(lines) - 1), F.col(at_gone)), lambda i: F.get(lines, i))
    out = docs.join(gone.hint("shuffle_hash"), on, "left")
    counts = {
        "n_lines": F.when(F.col("text").isNull(), 0).otherwise(F.size(lines)).cast("long"),
        "n_removed": F.coalesce(F.size(at_gone), F.lit(0)).cast("long"),
    }
    text = F.when(F.col(at_gone).isNull(), F.col("text")).otherwise(F.array_join(kept, "\n"))
    names = [c for c in docs.columns if c not in counts]
    return out.select(*[text.alias(c) if c == "text" else F.col(c) for c in names], *[v.alias(c) for c, v in counts.items()])


def op2_site_spread_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = remove_boilerplate(documents(spark, sf_dir))
    text = F.coalesce("text", F.lit(""))
    return out.select("doc_id", "n_lines", "n_removed", F.length(text).cast("long").alias("kept_chars"), F.sha2(text, 256).alias("kept_sha256"))


OP2_SQL = f"""
WITH line AS (
  SELECT doc_id, source, unnest(string_split(text, chr(10))) AS line, unnest(range(len(string_split(text, chr(10))))) AS pos
  FROM documents
), wide AS (
  SELECT trim(line) AS t, min((doc_id, pos)) AS first_place FROM line WHERE trim(line) <> ''
  GROUP BY 1 HAVING count(DISTINCT source) >= {MIN_SITES}
), judged AS (
  SELECT l.doc_id, l.pos, l.line, w.t IS NOT NULL AND (l.doc_id, l.pos) <> w.first_place AS gone
  FROM line l LEFT JOIN wide w ON trim(l.line) = w.t
), kept AS (
  SELECT doc_id, count(*) AS n_lines, count(*) FILTER (WHERE gone) AS n_removed,
         coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE NOT gone), '') AS txt
  FROM judged GROUP BY doc_id
)
SELECT doc_id, n_lines, n_removed, length(txt) AS kept_chars, sha256(txt) AS kept_sha256 FROM kept
"""
