"""The pipeline, and its operators' queries against their SQL."""

import sys
from pathlib import Path

import pytest

sys.path.insert(0, str(Path(__file__).parent.parent))
from compare import same  # noqa: E402

import __spark_entry__ as entry  # noqa: E402
import corpus_pipeline  # noqa: E402
from pairforge.llm import decontam, registry, toxicity  # noqa: E402
from pairforge.llm.textio import table  # noqa: E402


@pytest.mark.parametrize("name", sorted(registry.ORACLE_SQL))
def test_equals_sql(name, spark, sf, duck):
    same(registry.QUERIES[name](spark, sf), duck, registry.ORACLE_SQL[name])


def test_registered():
    names = set(entry.queries())
    assert {n.split("_")[0] for n in names if n.startswith("op")} == {f"op{i}" for i in range(1, 11)} and "pipeline" in names


def test_stage_order():
    assert [s for s, _ in corpus_pipeline.STAGES] == ["toxicity", "line_dedup", "simhash_near_dedup", "decontamination", "packing"]


@pytest.fixture(scope="module")
def planted(spark, sf):
    """documents with planted cases: exact and near copies, a benchmark passage, toxic texts, and clean ones."""
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    item = spark.read.parquet(f"{sf}/benchmark.parquet").orderBy("item_id").first()["text"]
    clean = [(i, f"Wholly separate prose number {i} about rivers hills and weather {i * 7919 % 1009} with nothing shared {i * 104729 % 2003} at all") for i in range(9001, 9031)]
    rows = [(*c, "en", "p", None) for c in clean]
    rows += [(9101, clean[0][1], "en", "p", None), (9102, clean[0][1], "en", "q", None), (9103, f"Before it {item} after it", "en", "p", None)]
    return docs.unionByName(spark.createDataFrame(rows, docs.schema)), {c[0] for c in clean}


def test_stages_on_planted_cases(spark, sf, planted):
    docs, clean = planted
    for name, stage in corpus_pipeline.STAGES[:-1]:
        before, docs = docs, stage(spark, docs, sf).cache()
        assert docs.columns == before.columns
        kept = {r.doc_id for r in docs.select("doc_id").collect()}
        assert clean <= kept, name
        if name == "simhash_near_dedup":
            assert not {9101, 9102} & kept and docs.count() == docs.select("doc_id").distinct().count()
        if name == "decontamination":
            assert 9103 not in kept
            assert decontam.find_leaks(docs, table(spark, sf, "benchmark")).count() == 0
        if name == "toxicity":
            model = toxicity._model(before, table(spark, sf, "labels"))
            assert toxicity.score_toxicity(docs, model).where("score >= 0.5").count() == 0
    out = corpus_pipeline.STAGES[-1][1](spark, docs, sf)
    assert {r.doc_id for r in out.select("doc_id").distinct().collect()} == {r.doc_id for r in docs.select("doc_id").collect()}


def test_run_equals_stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    for _, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, sf)
    cols = ["doc_id", "start", "length", "ids_crc32", "sequence_id", "offset"]
    assert sorted(map(tuple, docs.select(cols).collect())) == sorted(map(tuple, corpus_pipeline.run(spark, sf).select(cols).collect()))


def test_toxic_words_of_any_labelled_row_count(spark, tmp_path):
    from pyspark.sql import Window
    from pyspark.sql import functions as F

    from pairforge.llm.textio import fold

    ids = spark.range(26_250).withColumnRenamed("id", "doc_id")
    place = ids.where(fold() != 0).withColumn("i", F.row_number().over(Window.orderBy(F.xxhash64("doc_id"), "doc_id")))
    late = place.where("i > 20000").select("doc_id", F.lit(1).alias("toxic"))
    all_ = ids.join(late, "doc_id", "left").select("doc_id", F.lit(1).alias("quality"), F.coalesce("toxic", F.lit(0)).alias("toxic"))
    all_.write.parquet(f"{tmp_path}/labels.parquet")
    docs = all_.select("doc_id", F.when(F.col("toxic") == 1, F.concat(F.lit("gremlin "), F.col("doc_id").cast("string"))).otherwise(F.lit("lorem ipsum")).alias("text"))
    kept = corpus_pipeline.drop_toxic(spark, docs, str(tmp_path))
    assert kept.count() == all_.where("toxic = 0").count()


def test_toxic_words_of_held_out_rows_count(spark, tmp_path):
    from pyspark.sql import functions as F

    from pairforge.llm.textio import fold

    ids = spark.range(1_000).withColumnRenamed("id", "doc_id")
    toxic = F.when(fold() == 0, 1).otherwise(0)
    all_ = ids.select("doc_id", F.lit(1).alias("quality"), toxic.alias("toxic"))
    all_.write.parquet(f"{tmp_path}/labels.parquet")
    docs = all_.select("doc_id", F.when(F.col("toxic") == 1, F.concat(F.lit("gremlin "), F.col("doc_id").cast("string"))).otherwise(F.lit("lorem ipsum")).alias("text"))
    kept = corpus_pipeline.drop_toxic(spark, docs, str(tmp_path))
    assert kept.count() == all_.where("toxic = 0").count() < 1_000
