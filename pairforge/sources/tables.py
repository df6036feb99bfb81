"""Sources and sinks."""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_csv_raw(spark: SparkSession, path: str, schema: T.StructType | str, missing: str = "NaN", header: bool = True) -> DataFrame:
    """CSV by an explicit schema; the missing marker becomes null, and NaN in floating columns too, so it joins with nothing.

    Rows that do not fit keep their text in _corrupt_record if the schema has that column.
    """
    df = spark.read.schema(schema).option("header", header).option("nullValue", missing).option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_corrupt_record").csv(path)
    return nan_to_null(df)


def nan_to_null(df: DataFrame) -> DataFrame:
    return df.withColumns({f.name: F.when(~F.isnan(f.name), F.col(f.name)) for f in df.schema.fields if isinstance(f.dataType, (T.DoubleType, T.FloatType))})


def read_json_lines(spark: SparkSession, path: str, schema: T.StructType | str) -> DataFrame:
    return spark.read.schema(schema).json(path)


def read_orc(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.orc(path)


def read_jdbc(spark: SparkSession, url: str, table: str, key: str, low: int, high: int, parts: int) -> DataFrame:
    """A database table read in ranges of a numeric key."""
    return spark.read.format("jdbc").options(url=url, dbtable=table, partitionColumn=key, lowerBound=low, upperBound=high, numPartitions=parts).load()


def stream_table(spark: SparkSession, path: str, schema: T.StructType | str, files_per_trigger: int = 1) -> DataFrame:
    """Times without a zone are read as the session's, since watermarks need an instant."""
    df = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
    return df.withColumns({f.name: F.col(f.name).cast("timestamp") for f in df.schema.fields if f.dataType.simpleString() == "timestamp_ntz"})


def write_version(df: DataFrame, root: str, partition_by: list[str] | None = None) -> str:
    """Write a new version folder under root and return its path; older versions stay untouched."""
    path = f"{root.rstrip('/')}/v={uuid.uuid4().hex}"
    w = df.write.option("compression", "zstd")
    (w.partitionBy(*partition_by) if partition_by else w).parquet(path)
    return path


def write_bucketed(df: DataFrame, table: str, key: str, buckets: int) -> None:
    """A table whose later joins on key need no shuffle."""
    df.write.bucketBy(buckets, key).sortBy(key).mode("overwrite").saveAsTable(table)


def export_matches(matches: DataFrame, l: DataFrame, r: DataFrame, l_key: Column | str, r_key: Column | str, path: str | None = None) -> DataFrame:
    """The delivered list: business keys of both sides, as CSV with a header if a path is given."""
    a = l.select(F.col("rid").alias("l_id"), (F.col(l_key) if isinstance(l_key, str) else l_key).alias("award_number"))
    b = r.select(F.col("rid").alias("r_id"), (F.col(r_key) if isinstance(r_key, str) else r_key).alias("accession_number"))
    out = matches.select("l_id", "r_id").join(a, "l_id").join(b, "r_id").select("award_number", "accession_number").distinct()
    if path:
        out.write.option("header", True).mode("overwrite").csv(path)
    return out


def list_folder(spark: SparkSession, path: str) -> list:
    """File statuses of a folder in any store that Spark reads."""
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return list(at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).listStatus(at))
