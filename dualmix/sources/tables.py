"""The given tables and other files as rating events; models as folders of tables."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession

RATING_EVENTS = "u long, ts timestamp_ntz, v long, score double"


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ratings_csv(spark: SparkSession, path: str, schema: str = RATING_EVENTS, **options: str) -> DataFrame:
    return spark.read.options(header=True, mode="FAILFAST", **options).schema(schema).csv(path)


def ratings_json(spark: SparkSession, path: str, schema: str = RATING_EVENTS) -> DataFrame:
    return spark.read.option("mode", "FAILFAST").schema(schema).json(path)


def partitioned(spark: SparkSession, path: str) -> DataFrame:
    """A cuboid written by interval; filters on ``t`` prune folders."""
    return spark.read.parquet(path)


def save_partitioned(cuboid: DataFrame, path: str) -> None:
    cuboid.repartition("t").sortWithinPartitions("t", "u").write.mode("overwrite").partitionBy("t").parquet(path)


def save_tables(tables: dict[str, DataFrame], settings: dict, path: str) -> None:
    for name, df in tables.items():
        df.write.mode("overwrite").parquet(f"{path}/{name}")
    spark = next(iter(tables.values())).sparkSession
    spark.createDataFrame([(json.dumps(settings), ",".join(tables))], "settings string, tables string").coalesce(1).write.mode("overwrite").parquet(f"{path}/settings")


def load_tables(spark: SparkSession, path: str) -> tuple[dict[str, DataFrame], dict]:
    row = spark.read.parquet(f"{path}/settings").first()
    return {n: spark.read.parquet(f"{path}/{n}") for n in row.tables.split(",")}, json.loads(row.settings)
