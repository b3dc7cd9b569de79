"""The given tables, and round trips through other formats."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ontorank.session import shared_dir

NAMES = tuple("region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split())


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table; columns and rows are pruned by the plan that uses it."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def round_trip(df: DataFrame, fmt: str, **options: str) -> DataFrame:
    """df written in a format to the shared folder and read back with its own schema, never an inferred one."""
    import uuid

    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{fmt}-{uuid.uuid4().hex}"
    df.write.format(fmt).options(**options).save(path)
    return spark.read.format(fmt).schema(df.schema).options(**options).load(path)
