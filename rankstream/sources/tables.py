"""Tables in and out, row counts, streams, and arrival orders."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    if name not in TABLES:
        raise ValueError(f"no table {name}")
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read(spark: SparkSession, fmt: str, path: str, schema=None, **options) -> DataFrame:
    """csv, json, orc, text, parquet; text formats want an explicit schema, so that no pass is spent on inference."""
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema is not None else reader).load(path)


def write(df: DataFrame, fmt: str, path: str, partition_by=(), mode: str = "errorifexists", **options) -> None:
    df.write.format(fmt).options(**options).partitionBy(*partition_by).mode(mode).save(path)


def row_count(df: DataFrame) -> int:
    """N; of a bare Parquet scan Spark reads the footers' counts and no column."""
    return df.count()


def stream_files(spark: SparkSession, path: str, schema, max_files: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", max_files).parquet(path)


def stream_rate(spark: SparkSession, rows_per_second: int = 10) -> DataFrame:
    return spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()


def sink_memory(stream: DataFrame, name: str, mode: str = "update"):
    return stream.writeStream.format("memory").queryName(name).outputMode(mode)


def sink_batch(stream: DataFrame, fn, mode: str = "update"):
    return stream.writeStream.foreachBatch(fn).outputMode(mode)


def arrange(df: DataFrame, order: str, by: str, seed: int = 0, parts: int | None = None) -> DataFrame:
    """Arrival orders: stored, asc, desc, organ_pipe (odd places up, then even down), shuffled by hash."""
    n = parts or int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    if order == "stored":
        return df
    if order in ("asc", "desc"):
        return df.orderBy(F.col(by).asc() if order == "asc" else F.col(by).desc())
    key = F.xxhash64(F.lit(seed), F.col(by))
    if order == "shuffled":
        return df.repartitionByRange(n, key).sortWithinPartitions(key)
    if order == "organ_pipe":
        odd = F.pmod(F.xxhash64(by), F.lit(2)) == 1
        place = F.struct((~odd).alias("half"), F.when(odd, F.col(by)).alias("up"), F.when(~odd, F.col(by)).alias("down"))
        return df.withColumn("__p", place).orderBy("__p.half", F.asc_nulls_last("__p.up"), F.desc_nulls_last("__p.down")).drop("__p")
    raise ValueError(f"no order {order}")
