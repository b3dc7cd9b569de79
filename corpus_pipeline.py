"""The corpus pipeline: toxicity, language, near duplicates, benchmark leaks, source mixture.

Each stage takes (spark, docs, sf_dir) and returns documents; its result is written as Parquet in the shared folder and read
again as the next one's input, so a lost executor costs tasks of one stage. The last stage returns what the mix takes.

Defined cases, by stage: a null or empty text isn't toxic; it has no language and goes; null doc_ids are no one's copy; rows that
repeat a doc_id are judged each, and the third stage leaves one of them; empty tables give empty tables; extra columns stay.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ontorank.llm import decontaminate, language, mixing, ngram_join, toxicity
from ontorank.llm.common import materialize, remove_written, table, written

#: Languages of the corpus that the pipeline makes.
LANGUAGES = ("en",)


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 4: documents that score 0.7 or more go. Stems and weights are learned from the labels of these documents."""
    return toxicity.without_toxic(docs, toxicity.learn(docs, table(spark, sf_dir, "labels", "doc_id", "toxic")))


def keep_languages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 2: documents whose text isn't in a wanted language go, and those without letters or ahead by less than half."""
    return language.with_language(docs, language.fit_on(docs), LANGUAGES)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 6: the document of smallest doc_id of each group of near copies stays."""
    return ngram_join.one_of_each(docs)


def drop_benchmark_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 5: documents that hold a window of any benchmark item go."""
    return decontaminate.without_leaks(docs, table(spark, sf_dir, "benchmark", "item_id", "text"))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 7: the documents that the mix takes, with how many of their words it takes, repeats counted."""
    return mixing.mix(docs, ("text", "lang", "source", "n_chars")).where(F.col("taken") > 0)


STAGES = [("toxicity", drop_toxic), ("language", keep_languages), ("near_duplicates", drop_near_duplicates), ("decontamination", drop_benchmark_leaks), ("mixing", mix_sources)]
#: No SQL expresses the first two stages; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, mark = table(spark, sf_dir, "documents"), written()
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), f"stage-{name}")
        # the stage's result is written: what led to it, the stage before included, isn't read any more
        remove_written(spark, mark, written() - 1)
    return STAGES[-1][1](spark, docs, sf_dir)
