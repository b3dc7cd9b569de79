"""Random draws by hash, the same in any engine: the smallest MD5 of seed, query and id."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

SEED = 42


def draw_concepts(concepts: DataFrame, n_queries: int, size: int, seed: int = SEED) -> DataFrame:
    """query_id, concept_id: for each query `size` of the concepts (concept_id)."""
    each = concepts.select("concept_id", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n_queries - 1).cast("long"))).alias("query_id"))
    h = F.md5(F.concat_ws(":", F.lit(str(seed)), F.col("query_id").cast("string"), F.col("concept_id").cast("string")).cast("binary"))
    order = Window.partitionBy("query_id").orderBy("h", "concept_id")
    return each.withColumn("h", h).withColumn("r", F.row_number().over(order)).where(F.col("r") <= size).select("query_id", "concept_id")


def draw_documents(sizes: DataFrame, n: int, seed: int = SEED) -> DataFrame:
    """doc_id of n documents."""
    h = F.md5(F.concat_ws(":", F.lit(str(seed)), F.lit("doc"), F.col("doc_id").cast("string")).cast("binary"))
    return sizes.select("doc_id").orderBy(h, "doc_id").limit(n)
