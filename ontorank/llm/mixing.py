"""Mixing sources to target weights (operator 7), in DataFrame operations alone.

Budgets: sources share all words by weight; none gets over `most_repeats` times its own words, and what it can't take is
shared again. Sorted by own words over weight, the sources that hit their limit are a prefix, so one running sum finds it.

Choice: each document has a hash, and a source takes every document whole-number times plus those whose hash lies under a
threshold. Words are summed by source and first-level hash bucket; running sums of these few rows find the bucket where
the budget ends, and only that bucket is summed again by finer buckets, and once more. Documents are then filtered by
comparing hashes with thresholds. No document is sorted. A smaller budget has smaller thresholds, so mixes are nested.

Sizes and hashes are taken once and written; so are the few rows of sums and thresholds, a row for each source and bucket.
Rows meet their source's by a broadcast of at most `BROADCAST_SOURCES` sources; beyond, those with the most words are, and
the others are shuffled, so a source that holds a third of all rows is no one task's.

Defined cases: null texts have no words; null sources come last and mix like any other; a source without words has target 0
and takes nothing; repeated rows with one doc_id have one hash and are taken together.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ontorank.llm.common import materialize, table

# Weights of sources by code point, repeating; most repeats of a document.
WEIGHTS = (5, 2, 1)
MOST_REPEATS = 3
#: Buckets of each level, as bits of the hash.
BITS, LEVELS = 10, 3
BROADCAST_SOURCES = 1_000_000


def words_in(text: Column) -> Column:
    """Runs of anything but blank and control white space."""
    return F.when(F.coalesce(F.octet_length(text), F.lit(0)) == 0, F.lit(0).cast("long")).otherwise(F.size(F.split(F.concat(F.lit("a "), text, F.lit(" a")), r"[\x20\x09-\x0D]+")).cast("long") - 2)


def bucket(level: int) -> Column:
    """Of the hash's bits that belong to a level (1: the highest)."""
    return F.shiftright("h", BITS * (LEVELS - level)).bitwiseAND((1 << BITS) - 1)


def targets(sizes: DataFrame) -> DataFrame:
    """k, source, source_size, target from one row for each source (k, source, source_size)."""
    # windows over all sources: a few numbers for each, so a task holds tens of millions of sources
    order = Window.orderBy(F.col("source").asc_nulls_last())
    w = F.element_at(F.array(*map(F.lit, WEIGHTS)), (F.row_number().over(order) - 1) % len(WEIGHTS) + 1)
    s = sizes.select("k", "source", "source_size", w.cast("long").alias("w"))
    rank = Window.orderBy((F.col("source_size").cast("double") / F.col("w")).asc(), F.col("source").asc_nulls_last())
    upto = rank.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    everything = Window.partitionBy()
    s = s.select("k", "source", "source_size", "w", F.sum("source_size").over(everything).alias("total"), F.sum("w").over(everything).alias("all_w"), F.sum("source_size").over(upto).alias("own"), F.sum("w").over(upto).alias("own_w"))
    # a source is at its limit if, those below it being at theirs, its share of the rest would be over
    rest, rest_w = F.col("total") - MOST_REPEATS * (F.col("own") - F.col("source_size")), F.col("all_w") - F.col("own_w") + F.col("w")
    s = s.withColumn("full", rest * F.col("w") >= MOST_REPEATS * F.col("source_size") * rest_w)
    left = F.col("total") - MOST_REPEATS * F.coalesce(F.sum(F.when(F.col("full"), F.col("source_size"))).over(everything), F.lit(0))
    left_w = F.col("all_w") - F.coalesce(F.sum(F.when(F.col("full"), F.col("w"))).over(everything), F.lit(0))
    return s.withColumn("left", left).withColumn("left_w", left_w).select("k", "source", "source_size", F.when(F.col("full"), (MOST_REPEATS * F.col("source_size")).cast("double")).otherwise(F.col("left").cast("double") * F.col("w") / F.col("left_w")).alias("target"))


def boundary(sums: DataFrame, budgets: DataFrame, level: int) -> DataFrame:
    """For each source of budgets (k, remainder) the bucket of sums (k, b, words) where its budget ends.

    Gives k, the bucket (one past the last, if all are held), what is left of the budget there, and the bucket's words.
    """
    upto = Window.partitionBy("k").orderBy("b").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    run = sums.join(budgets, "k").select("k", "b", "words", "remainder", F.sum("words").over(upto).alias("cum"))
    over = F.min(F.when(F.col("cum") > F.col("remainder"), F.struct("b", (F.col("remainder") - F.col("cum") + F.col("words")).alias("remainder"), "words")))
    found = run.groupBy("k").agg(over.alias("x"))
    return found.select("k", F.coalesce("x.b", F.lit(1 << BITS).cast("long")).alias(f"b{level}"), F.coalesce("x.remainder", F.lit(0.0)).alias("remainder"), F.coalesce("x.words", F.lit(0).cast("long")).alias("words"))


def to_sources(rows: DataFrame, plan: DataFrame) -> DataFrame:
    """rows (k, ...) with the columns of plan, which has a row for each source (k)."""
    if plan.limit(BROADCAST_SOURCES + 1).count() <= BROADCAST_SOURCES:
        return rows.join(F.broadcast(plan), "k")
    large = plan.join(F.broadcast(plan.orderBy(F.desc("source_size"), "k").limit(BROADCAST_SOURCES).select("k")), "k", "left_semi")
    few = F.broadcast(materialize(large, "mix-large"))
    cold = rows.join(few.select("k"), "k", "left_anti").join(plan.join(few.select("k"), "k", "left_anti"), "k")
    return rows.join(few, "k").unionByName(cold)


def mix(docs: DataFrame, keep: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, size, source_size, target, taken, and the columns to keep, of each row of docs (doc_id, text, source)."""
    digest = F.conv(F.substring(F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit("null")).cast("binary")), 1, 8), 16, 10).cast("long")
    # k: the source as a key that is never null
    hashed = ["doc_id", F.coalesce(F.concat(F.lit("+"), "source"), F.lit("")).alias("k"), words_in(F.col("text")).alias("size"), F.shiftright(digest, 32 - BITS * LEVELS).alias("h")]
    sized = materialize(docs.select(*hashed), "mix-sizes")
    first = materialize(sized.groupBy("k", bucket(1).alias("b")).agg(F.sum("size").alias("words")), "mix-sums")
    named = first.groupBy("k").agg(F.sum("words").alias("source_size")).withColumn("source", F.when(F.col("k") != "", F.substring("k", 2, 1 << 30)))
    plan = targets(named)
    whole = F.when(F.col("source_size") > 0, F.least(F.floor(F.col("target") / F.col("source_size")), F.lit(MOST_REPEATS))).otherwise(F.lit(0)).cast("long")
    plan = materialize(plan.withColumn("whole", whole).withColumn("remainder", F.col("target") - F.col("whole") * F.col("source_size")), "mix-plan")
    cut = materialize(boundary(first, plan.select("k", "remainder"), 1), "mix-cut")
    for level in range(2, LEVELS + 1):
        past = [f"b{n}" for n in range(1, level)]
        met = to_sources(sized, cut.select("k", *past).join(plan.select("k", "source_size"), "k"))
        for n in range(1, level):
            met = met.where(bucket(n) == F.col(f"b{n}"))
        sums = met.groupBy("k", bucket(level).alias("b")).agg(F.sum("size").alias("words"))
        found = boundary(sums, cut.select("k", "remainder"), level)
        # a budget that a level above held whole leaves nothing here
        cut = cut.select("k", *past).join(found, "k", "left").select("k", *past, F.coalesce(f"b{level}", F.lit(0).cast("long")).alias(f"b{level}"), F.coalesce("remainder", F.lit(0.0)).alias("remainder"), F.coalesce("words", F.lit(0).cast("long")).alias("words"))
        cut = materialize(cut, "mix-cut")
    # of the last bucket, all or none is taken: what comes nearer
    nearer = F.when((F.col("words") > 0) & (F.col("words") - F.col("remainder") < F.col("remainder")), 1).otherwise(0)
    threshold = sum((F.col(f"b{n}") * (1 << BITS * (LEVELS - n)) for n in range(1, LEVELS + 1)), nearer).cast("long")
    plan = plan.join(cut.select("k", threshold.alias("threshold")), "k").select("k", "source_size", "target", "whole", F.when(F.col("remainder") > 0, F.col("threshold")).otherwise(F.lit(0)).alias("threshold"))
    out = to_sources(docs.select(*keep, *hashed) if keep else sized, materialize(plan, "mix-thresholds"))
    return out.select("doc_id", *keep, "size", "source_size", "target", (F.col("size") * (F.col("whole") + (F.col("h") < F.col("threshold")).cast("long"))).alias("taken"))


def op7_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix(table(spark, sf_dir, "documents", "doc_id", "text", "source"))


# the same steps in SQL: budgets by running sums, three levels of buckets, thresholds
OP7_SQL = r"""
WITH sized AS (
  SELECT doc_id, source, CASE WHEN coalesce(text, '') = '' THEN 0 ELSE len(regexp_split_to_array('a ' || text || ' a', '[\x20\x09-\x0D]+')) - 2 END::BIGINT AS size,
         ('0x' || substr(md5(coalesce(doc_id::VARCHAR, 'null')), 1, 8))::BIGINT >> 2 AS h
  FROM documents),
sums AS (SELECT source, sum(size)::BIGINT AS s, CASE (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END AS w FROM sized GROUP BY source),
runs AS (
  SELECT *, sum(s) OVER ()::BIGINT AS total, sum(w) OVER ()::BIGINT AS all_w,
         sum(s) OVER r::BIGINT - s AS below, sum(w) OVER r::BIGINT - w AS below_w
  FROM sums WINDOW r AS (ORDER BY s::DOUBLE / w, source NULLS LAST ROWS UNBOUNDED PRECEDING)),
full_ones AS (SELECT *, (total - 3 * below) * w >= 3 * s * (all_w - below_w) AS is_full FROM runs),
rest AS (SELECT *, total - 3 * coalesce(sum(s) FILTER (is_full) OVER (), 0)::BIGINT AS r, all_w - coalesce(sum(w) FILTER (is_full) OVER (), 0)::BIGINT AS rw FROM full_ones),
plan AS (SELECT source, s AS source_size, CASE WHEN is_full THEN (3 * s)::DOUBLE ELSE r::DOUBLE * w / rw END AS target FROM rest),
budget AS (SELECT *, CASE WHEN source_size > 0 THEN least(floor(target / source_size), 3) ELSE 0 END::BIGINT AS whole FROM plan),
b0 AS (SELECT source, target - whole * source_size AS remainder FROM budget),
c1 AS (SELECT source, h >> 20 AS b, sum(size)::BIGINT AS words FROM sized GROUP BY ALL),
r1 AS (SELECT c1.*, remainder, sum(words) OVER (PARTITION BY c1.source ORDER BY b) AS cum FROM c1 JOIN b0 ON c1.source IS NOT DISTINCT FROM b0.source),
e1 AS (SELECT source, coalesce(min(b) FILTER (cum > remainder), 1024) AS b1, coalesce(arg_min(remainder - cum + words, b) FILTER (cum > remainder), 0) AS remainder FROM r1 GROUP BY source),
c2 AS (SELECT d.source, (h >> 10) & 1023 AS b, e1.remainder, sum(size)::BIGINT AS words FROM sized d JOIN e1 ON d.source IS NOT DISTINCT FROM e1.source AND h >> 20 = b1 GROUP BY ALL),
r2 AS (SELECT *, sum(words) OVER (PARTITION BY source ORDER BY b) AS cum FROM c2),
e2 AS (SELECT source, coalesce(min(b) FILTER (cum > remainder), 1024) AS b2, coalesce(arg_min(remainder - cum + words, b) FILTER (cum > remainder), 0) AS remainder FROM r2 GROUP BY source),
c3 AS (SELECT d.source, h & 1023 AS b, e2.remainder, sum(size)::BIGINT AS words FROM sized d JOIN e1 ON d.source IS NOT DISTINCT FROM e1.source AND h >> 20 = b1 JOIN e2 ON d.source IS NOT DISTINCT FROM e2.source AND (h >> 10) & 1023 = b2 GROUP BY ALL),
r3 AS (SELECT *, sum(words) OVER (PARTITION BY source ORDER BY b) AS cum FROM c3),
e3 AS (SELECT source, coalesce(min(b) FILTER (cum > remainder), 1024) AS b3, coalesce(arg_min(remainder - cum + words, b) FILTER (cum > remainder), 0) AS remainder, coalesce(arg_min(words, b) FILTER (cum > remainder), 0) AS words FROM r3 GROUP BY source),
cut AS (
  SELECT e1.source, (b1 << 20) + (coalesce(b2, 0) << 10) + coalesce(b3, 0) + CASE WHEN coalesce(words, 0) > 0 AND words - e3.remainder < e3.remainder THEN 1 ELSE 0 END AS threshold
  FROM e1 LEFT JOIN e2 ON e1.source IS NOT DISTINCT FROM e2.source LEFT JOIN e3 ON e1.source IS NOT DISTINCT FROM e3.source)
SELECT doc_id, size, source_size, target, (size * (whole + CASE WHEN target - whole * source_size > 0 AND h < threshold THEN 1 ELSE 0 END))::BIGINT AS taken
FROM sized d JOIN budget ON d.source IS NOT DISTINCT FROM budget.source JOIN cut ON d.source IS NOT DISTINCT FROM cut.source
"""
