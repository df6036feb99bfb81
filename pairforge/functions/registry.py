"""SQL names for the similarity functions, and a table function for n-grams."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from pairforge.functions import similarity as S

# SQL bodies with the same meaning as the Column builders; they inline into the plan, so no Python runs.
_BODIES = {
    "pf_overlap_size": ("a ARRAY<STRING>, b ARRAY<STRING>", "CASE WHEN a IS NOT NULL AND b IS NOT NULL THEN CAST(size(array_intersect(a, b)) AS DOUBLE) END"),
    "pf_overlap_coeff": ("a ARRAY<STRING>, b ARRAY<STRING>", "CASE WHEN size(a) > 0 AND size(b) > 0 THEN CAST(size(array_intersect(a, b)) AS DOUBLE) / least(size(a), size(b)) END"),
    "pf_jaccard": ("a ARRAY<STRING>, b ARRAY<STRING>", "CASE WHEN size(a) + size(b) > 0 THEN CAST(size(array_intersect(a, b)) AS DOUBLE) / (size(a) + size(b) - size(array_intersect(a, b))) END"),
    "pf_dice": ("a ARRAY<STRING>, b ARRAY<STRING>", "CASE WHEN size(a) + size(b) > 0 THEN 2 * CAST(size(array_intersect(a, b)) AS DOUBLE) / (size(a) + size(b)) END"),
    "pf_edit_sim": ("a STRING, b STRING", "CASE WHEN greatest(length(a), length(b)) > 0 THEN 1 - CAST(levenshtein(a, b) AS DOUBLE) / greatest(length(a), length(b)) WHEN a IS NOT NULL AND b IS NOT NULL THEN 1.0D END"),
    "pf_exact": ("a STRING, b STRING", "CAST(a = b AS DOUBLE)"),
    "pf_abs_diff": ("a DOUBLE, b DOUBLE", "abs(a - b)"),
    "pf_day_gap": ("a DATE, b DATE", "CAST(abs(datediff(a, b)) AS DOUBLE)"),
}


@udtf(returnType="pos int, gram string")
class NGrams:
    """All windows of n words of a text."""

    def eval(self, text: str, n: int):
        words = (text or "").split()
        for i in range(len(words) - n + 1):
            yield i, " ".join(words[i : i + n])


def register_functions(spark: SparkSession) -> list[str]:
    """Make the functions callable from SQL in this session; returns their names."""
    for name, (params, body) in _BODIES.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({params}) RETURNS DOUBLE RETURN {body}")
    spark.udf.register("pf_jaro_winkler", S._batched(S._jaro_winkler))
    spark.udf.register("pf_monge_elkan", S._batched(S._monge_elkan))
    spark.udtf.register("pf_ngrams", NGrams)
    return [*_BODIES, "pf_jaro_winkler", "pf_monge_elkan", "pf_ngrams"]
