"""Benchmark decontamination (operator 5): a prefix-filtered containment join, in DataFrame operations alone.

An item's windows are its runs of `width` words (all its words, if fewer). A window is found in a document when all of it is
there, so one word of it is a necessary prefix: the rarest, by its count over all documents. The index keeps each different
window once, under that word. Document words meet the index by an equi-join; a candidate must fit by position and length
(the window starts in the text and ends in it), and only then are its words compared with the document's, one by one.

The index grows with the benchmark, so its size is checked: up to `BROADCAST_WINDOWS` windows it is broadcast and document
rows carry their word array by reference. Beyond that the join shuffles: only document words that the index has as a rarest
word go on, with their neighbours, and words that stand in documents very often are dealt to as many salts as it takes.

Defined cases: null or wordless texts have no words, hits or items; wordless or null items have no window; items without
item_id mark words but aren't listed; equal windows of several items count for each; rows that share a doc_id are one
document (its n_words is the largest, its hits are united).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ontorank.llm.common import ascii_lower, broadcast_if_small, materialize, table

WIDTH = 10
BROADCAST_WINDOWS = 200_000
#: Rarest words, at most, that are broadcast to sift document words; places of a word for each of its salts.
BROADCAST_WORDS, SALT_PLACES = 2_000_000, 1_000_000


def words(text: Column) -> Column:
    return F.array_remove(F.split(ascii_lower(F.coalesce(text, F.lit(""))), r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"), "")


def windows(items: DataFrame, width: int = WIDTH) -> DataFrame:
    """The different windows of items (item_id, text): window (array of words) and items (array of item_id)."""
    parted = items.select("item_id", words(F.col("text")).alias("w")).where(F.size("w") > 0)
    starts = F.explode(F.sequence(F.lit(1), F.greatest(F.size("w") - width + 1, F.lit(1))))
    return parted.select("item_id", "w", starts.alias("at")).select("item_id", F.slice("w", F.col("at"), F.lit(width)).alias("window")).groupBy("window").agg(F.array_sort(F.collect_set("item_id")).alias("items"))


def index_of(found: DataFrame, frequency: DataFrame) -> DataFrame:
    """Each window under its rarest word (ties: the smaller word), with that word's place in it and number of places in documents (seen)."""
    each = found.select("window", "items", F.explode(F.array_distinct("window")).alias("word"))
    rated = each.join(broadcast_if_small(frequency, BROADCAST_WORDS), "word", "left").groupBy("window", "items").agg(F.min(F.struct(F.coalesce("seen", F.lit(0).cast("long")).alias("seen"), "word")).alias("rare"))
    return rated.select(F.col("rare.word").alias("word"), "window", "items", (F.array_position("window", F.col("rare.word")) - 1).cast("int").alias("offset"), F.col("rare.seen").alias("seen"))


def matches(docs: DataFrame, index: DataFrame, width: int, broadcast: bool, salt_places: int = SALT_PLACES) -> DataFrame:
    """doc_id, start, len, items of each place of docs (doc_id, w) where a window stands; and a row with start = n_words, len null, for each document."""
    if broadcast:
        index = index.drop("seen")
        # an empty word behind the last one meets the index's empty row: that row reports the document's length
        end = index.sparkSession.range(1).select(F.lit("").alias("word"), F.lit(None).cast(index.schema["window"].dataType).alias("window"), F.lit(None).cast(index.schema["items"].dataType).alias("items"), F.lit(None).cast("int").alias("offset"))
        each = docs.select("doc_id", "w", F.posexplode(F.array_append("w", F.lit(""))).alias("pos", "word"))
        met = each.join(F.broadcast(index.unionByName(end)), "word")
        start = F.col("pos") - F.col("offset")
        fits = (start >= 0) & (start + F.size("window") <= F.size("w"))
        same = F.when(fits, F.slice("w", F.greatest(start, F.lit(0)) + 1, F.size("window")) == F.col("window")).otherwise(False)
        return met.where(F.col("offset").isNull() | same).select("doc_id", F.coalesce(start, F.col("pos")).alias("start"), F.size(F.col("window")).alias("len"), "items")
    keys = index.groupBy("word").agg((F.ceil(F.max("seen") / salt_places) + 1).cast("int").alias("salts"))
    each = docs.select("doc_id", F.size("w").alias("n"), "w", F.posexplode("w").alias("pos", "word")).join(broadcast_if_small(keys, BROADCAST_WORDS), "word")
    near = F.slice("w", F.greatest(F.col("pos") - (width - 1), F.lit(0)) + 1, F.lit(2 * width - 1))
    each = each.select("doc_id", "n", "pos", "word", near.alias("near"), F.pmod(F.xxhash64("doc_id", "pos"), F.col("salts")).cast("int").alias("salt"))
    dealt = index.join(keys, "word").withColumn("salt", F.explode(F.sequence(F.lit(0), F.col("salts") - 1))).drop("salts", "seen")
    met = each.join(dealt, ["word", "salt"])
    start = F.col("pos") - F.col("offset")
    first = F.least(F.col("pos"), F.lit(width - 1)) - F.col("offset")  # of the window among the neighbours
    fits = (start >= 0) & (start + F.size("window") <= F.col("n"))
    same = F.when(fits, F.slice("near", F.greatest(first, F.lit(0)) + 1, F.size("window")) == F.col("window")).otherwise(False)
    lengths = docs.select("doc_id", F.size("w").alias("start"), F.lit(None).cast("int").alias("len"), F.lit(None).cast(index.schema["items"].dataType).alias("items"))
    return met.where(same).select("doc_id", start.alias("start"), F.size("window").alias("len"), "items").unionByName(lengths)


def decontaminate(docs: DataFrame, items: DataFrame, width: int = WIDTH, broadcast_windows: int = BROADCAST_WINDOWS, salt_places: int = SALT_PLACES) -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items_sha256, contaminated, item_ids and hits (places and lengths) of docs (doc_id, text)."""
    found = windows(items, width)
    small = found.count() <= broadcast_windows
    hint = F.broadcast if small else lambda df: df
    parted = docs.select("doc_id", words(F.col("text")).alias("w"))
    vocabulary = found.select(F.explode("window").alias("word")).distinct()
    frequency = parted.select(F.explode("w").alias("word")).join(hint(vocabulary), "word", "left_semi").groupBy("word").agg(F.count(F.lit(1)).alias("seen"))
    frequency = materialize(frequency, "word-frequency")  # read twice: to tell its size, and to join it
    met = matches(parted, index_of(found, frequency), width, small, salt_places)
    hit = F.col("items").isNotNull()
    by_doc = met.groupBy("doc_id").agg(
        F.max(F.when(~hit, F.col("start"))).cast("long").alias("n_words"),
        F.collect_set(F.when(hit, F.struct("start", "len"))).alias("hits"),
        F.collect_set("items").alias("lists"),
    )
    places = F.array_distinct(F.flatten(F.transform("hits", lambda h: F.sequence(h["start"], h["start"] + h["len"] - 1))))
    ids = F.array_sort(F.transform(F.array_distinct(F.flatten("lists")), lambda i: i.cast("string")))
    out = by_doc.select("doc_id", "n_words", F.size(places).cast("long").alias("n_hit"), ids.alias("item_ids"), F.array_sort("hits").alias("hits"))
    return out.select("doc_id", "n_words", "n_hit", F.size("item_ids").cast("long").alias("n_items"), F.sha2(F.array_join("item_ids", ",").cast("binary"), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"), "item_ids", "hits")


def without_leaks(docs: DataFrame, items: DataFrame, broadcast_ids: int = 2_000_000) -> DataFrame:
    """The rows of docs, with all columns, that hold no window of any item. The ids to go are broadcast behind a check of their number."""
    found = materialize(decontaminate(docs, items).where("contaminated").select(F.col("doc_id").alias("leak_id")), "leaks")
    return docs.join(F.broadcast(found) if found.count() <= broadcast_ids else found, F.col("doc_id").eqNullSafe(F.col("leak_id")), "left_anti")


def op5_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate(table(spark, sf_dir, "documents", "doc_id", "text"), table(spark, sf_dir, "benchmark", "item_id", "text")).drop("item_ids", "hits")


OP5_SQL = r"""
WITH d AS (
  SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda x: x <> '') AS w FROM documents),
i AS (
  SELECT item_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda x: x <> '') AS w FROM benchmark),
wins AS (
  SELECT DISTINCT item_id, least(len(w), 10) AS n, array_to_string(w[a : a + least(len(w), 10) - 1], ' ') AS win
  FROM (SELECT item_id, w, unnest(generate_series(1, greatest(len(w) - 9, 1))) AS a FROM i WHERE len(w) > 0)),
sizes AS (SELECT DISTINCT n FROM wins),
grams AS (
  SELECT doc_id, a, n, array_to_string(w[a : a + n - 1], ' ') AS win
  FROM (SELECT doc_id, w, n, unnest(generate_series(1, len(w) - n + 1)) AS a FROM d, sizes WHERE len(w) >= n)),
hits AS (SELECT doc_id, a, n, item_id FROM grams JOIN wins USING (n, win)),
places AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(generate_series(a, a + n - 1)) AS p FROM hits) GROUP BY doc_id),
listed AS (SELECT doc_id, count(*) AS n_items, string_agg(s, ',' ORDER BY s) AS ids FROM (SELECT DISTINCT doc_id, item_id::VARCHAR AS s FROM hits) GROUP BY doc_id)
SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items, sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN places USING (doc_id) LEFT JOIN listed USING (doc_id)
"""
