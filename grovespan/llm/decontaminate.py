r"""Benchmark items found inside documents, by size-partitioned MinHash containment search.

Items are cut into five-word shingles and parted into size classes (powers of two of their
number of distinct shingles).  Each item is sketched by its bottom-k MinHash: the k shingles
that come first under a permuted hash.  In a class of at most u shingles, k is
u - ceil(threshold * u) + 1, so a document that holds the asked share of the item's shingles
holds one of the sketch: the search loses nothing, however long the document.  A document is
looked up only in classes whose items it is long enough to hold.  Each pair found is verified
by the exact containment of shingle strings.

All of it is DataFrame functions.  The sketch table's size decides, by Spark's own check,
whether it is broadcast or joined by a shuffle.

Defined cases: words are the lower-cased runs of letters and digits, so nulls and empty texts
have no shingle and match nothing; a text of one to four words has one shingle, its words (such
an item is found only in documents that consist of it); rows of an item_id are pooled; repeated
documents each give their rows once per id and text; empty tables give no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import fresh, table

WORDS = 5
MIN_PERCENT = 80


def words_of(text: str | Column) -> Column:
    return F.filter(F.split(F.lower(F.coalesce(F.col(text) if isinstance(text, str) else text, F.lit(""))), r"[^\p{L}\p{N}]+"), lambda w: w != "")


def let(value: Column, body) -> Column:
    """body(value), with value computed once: no rule of the optimizer copies a lambda's variable."""
    return F.get(F.transform(F.array(value), lambda x: body(x)), F.lit(0))


def shingle_strings(w: Column, k: int = WORDS) -> Column:
    some = F.transform(F.sequence(F.lit(1), F.size(w) - (k - 1)), lambda i: F.concat_ws(" ", F.slice(w, i, k)))
    return F.when(F.size(w) >= k, some).when(F.size(w) > 0, F.array(F.concat_ws(" ", w))).otherwise(F.array().cast("array<string>"))


def shingle_hashes(w: Column, k: int = WORDS) -> Column:
    """One hash per shingle, over the hashes of its words: no string is built."""

    def of_hashes(h: Column) -> Column:
        some = F.transform(F.sequence(F.lit(0), F.size(h) - k), lambda i: F.xxhash64(*[F.get(h, i + j) for j in range(k)]))
        return F.when(F.size(h) >= k, some).when(F.size(h) > 0, F.array(F.xxhash64(*[F.get(h, F.lit(j)) for j in range(k)]))).otherwise(F.array().cast("array<long>"))

    return let(F.transform(w, lambda x: F.xxhash64(x)), of_hashes)


def needed(n: Column, percent: int) -> Column:
    """The least whole number of n shingles that makes up `percent` of them."""
    return F.floor((n * percent + 99) / 100).cast("long")


def item_index(items: DataFrame, id_col: str, text_col: str, percent: int) -> tuple[DataFrame, DataFrame]:
    """(item_id, shingles, n_item_shingles), and the sketches (h, item_id, least_shingles of the size class)."""
    shingles = let(words_of(text_col), lambda w: F.arrays_zip(shingle_strings(w).alias("s"), shingle_hashes(w).alias("h")))
    flat = items.select(F.col(id_col).alias("item_id"), F.explode(shingles).alias("x")).select("item_id", F.col("x.s").alias("s"), F.col("x.h").alias("h")).distinct()
    whole = flat.groupBy("item_id").agg(F.collect_set("s").alias("shingles"), F.count(F.lit(1)).alias("n_item_shingles"))
    by_hash = Window.partitionBy("item_id").orderBy(F.xxhash64("h", F.lit(1)), "h", "s")
    ranked = flat.select("item_id", "h", F.row_number().over(by_hash).alias("rank"), F.count(F.lit(1)).over(Window.partitionBy("item_id")).alias("n"))
    size_class = F.floor(F.log2("n"))
    least, most = F.pow(F.lit(2), size_class).cast("long"), (F.pow(F.lit(2), size_class + 1) - 1).cast("long")
    sketches = ranked.where(F.col("rank") <= most - needed(most, percent) + 1).select("h", "item_id", needed(least, percent).alias("least_shingles")).distinct()
    return whole, sketches


def contaminated(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text", percent: int = MIN_PERCENT) -> DataFrame:
    """(doc_id, doc_print, item_id, n_item_shingles, n_shared) of each pair that shares enough of the item's shingles.

    doc_print is a hash of the text, which tells rows of one id apart.
    """
    whole, sketches = item_index(items, item_col, item_text, percent)
    base = docs.select(F.col(id_col).alias("doc_id"), F.xxhash64(text_col).alias("doc_print"), F.col(text_col).alias("text"))
    hashes = base.select("doc_id", "doc_print", let(words_of("text"), shingle_hashes).alias("hs"))
    # Outer, since for a plain explode the optimizer adds a filter that computes all shingles a second time; the join drops nulls.
    hashes = hashes.select("doc_id", "doc_print", F.explode_outer("hs").alias("h"), F.size("hs").alias("n"))
    found = hashes.join(sketches, (hashes.h == sketches.h) & (F.col("n") >= F.col("least_shingles"))).select("doc_id", "doc_print", "item_id").distinct()
    pairs = found.join(whole, "item_id").select(F.col("doc_id").alias("p_id"), F.col("doc_print").alias("p_print"), "item_id", "shingles", "n_item_shingles")
    both = base.join(pairs, base.doc_id.eqNullSafe(F.col("p_id")) & (base.doc_print == F.col("p_print")))
    shared = let(words_of("text"), lambda w: F.size(F.array_intersect(shingle_strings(w), F.col("shingles"))))
    checked = both.select("doc_id", "doc_print", "item_id", "n_item_shingles", shared.cast("long").alias("n_shared"))
    return checked.where(F.col("n_shared") >= needed(F.col("n_item_shingles"), percent)).distinct()


def without_leaks(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs without the rows that hold an item; all columns stay as they are."""
    print_of = fresh(docs, "text_print")
    bad = contaminated(docs, items, id_col, text_col).select(F.col("doc_id").alias("bad_id"), F.col("doc_print").alias("bad_print")).distinct()
    marked = docs.withColumn(print_of, F.xxhash64(text_col))
    return marked.join(bad, F.col(id_col).eqNullSafe(F.col("bad_id")) & (F.col(print_of) == F.col("bad_print")), "left_anti").drop(print_of)


def op10_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return out.select("doc_id", "item_id", "n_item_shingles", "n_shared")


OP10_SQL = r"""
WITH dw AS (SELECT doc_id, list_filter(string_split_regex(lower(coalesce(text, '')), '[^\p{L}\p{N}]+'), lambda w: w <> '') AS w FROM documents),
iw AS (SELECT item_id, list_filter(string_split_regex(lower(coalesce(text, '')), '[^\p{L}\p{N}]+'), lambda w: w <> '') AS w FROM benchmark),
items AS (
  SELECT DISTINCT item_id, unnest(CASE WHEN len(w) >= 5 THEN list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' '))
    WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END) AS s FROM iw
),
sizes AS (SELECT item_id, count(*) AS n_item_shingles FROM items GROUP BY item_id),
docs AS (
  SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) >= 5 THEN list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' '))
    WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END) AS s FROM dw
),
shared AS (SELECT doc_id, item_id, count(*) AS n_shared FROM docs JOIN items USING (s) GROUP BY doc_id, item_id)
SELECT doc_id, item_id, n_item_shingles, n_shared FROM shared JOIN sizes USING (item_id) WHERE 5 * n_shared >= 4 * n_item_shingles
"""
