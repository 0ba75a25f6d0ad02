"""Benchmark decontamination: which test items stand in which documents.

Items are short and documents long, so what is searched is containment, the share of an item's 5-word shingles that the
document holds, not similarity. Items are dealt by size into classes that double. An item's sketch is its m smallest
MinHash values; m is one more than the shingles that an item as large as its class's bound may miss at the threshold.
A document that holds enough of an item then holds at least one of the sketch's values, whatever the document's own
length: the search loses nothing, while a class's sketches are all of one length. Candidates are verified by exact
containment over all shingles.

DataFrame functions only. Sketches and candidates are broadcast where their counted size allows it and shuffled else.

Defined results: pairs of doc_id and item_id, each once; a null or empty text or item is in no pair; one of fewer than
5 words counts as a single shingle; documents of one id with different texts are told apart, rows alike count once; an
item_id that repeats is one item of all its shingles; other columns are ignored; empty tables give an empty result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import plain_words, row_key, settle, shingle_hashes, sized, text_of


def item_shingles(items: DataFrame, item_id: str = "item_id", item_text: str = "text") -> DataFrame:
    """item_id, h, n (the item's shingles), size class and sketch: the place of h among the item's MinHash values and their number."""
    df = items.select(items[item_id].alias("item_id"), plain_words(text_of(items, item_text)).alias("_w"))
    df = df.select("item_id", F.explode(shingle_hashes("_w")).alias("h"))
    return df.groupBy("item_id").agg(F.array_sort(F.collect_set("h")).alias("hs")).select(
        "item_id", F.size("hs").alias("n"), F.posexplode("hs").alias("place", "h")
    )


def sketches(shingles: DataFrame, threshold: float) -> DataFrame:
    """Of item_shingles(), the sketch's rows, with the class's bound and `need`, the values that a match holds at least."""
    bound = (F.pow(F.lit(2.0), F.floor(F.log2(F.col("n").cast("double"))) + 1) - 1).cast("int")
    miss = lambda n: F.floor(n * F.lit(1 - threshold) + 1e-9).cast("int")
    df = shingles.withColumn("bound", bound).withColumn("m", F.least(F.col("n"), miss(F.col("bound")) + 1))
    return df.where(F.col("place") < F.col("m")).select("item_id", "h", "bound", (F.greatest(F.col("m") - miss(F.col("n")), F.lit(1))).alias("need"))


def document_words(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return docs.select(docs[id_col].alias("doc_id"), row_key(docs[id_col], text_of(docs, text_col)).alias("key"), plain_words(text_of(docs, text_col)).alias("_w"))


def contained(docs: DataFrame, items: DataFrame, threshold: float = 0.8, id_col: str = "doc_id", text_col: str = "text", item_id: str = "item_id", item_text: str = "text") -> DataFrame:
    """Pairs: key (of the document's row), doc_id, item_id, n_item, n_shared, containment >= threshold."""
    shingles = settle(item_shingles(items, item_id, item_text))
    words = document_words(docs, id_col, text_col)
    probes = words.select("key", F.explode(shingle_hashes("_w")).alias("h"))
    hits = probes.join(sized(sketches(shingles, threshold)), "h")
    # each row of hits is a place, not a shingle: repeats only add candidates
    candidates = settle(hits.groupBy("key", "item_id").agg(F.count(F.lit(1)).alias("places"), F.max("need").alias("need")).where("places >= need").select("key", "item_id"))
    held = words.join(sized(candidates.select("key").distinct()), "key", "left_semi")
    held = held.select("key", "doc_id", F.explode(F.array_distinct(shingle_hashes("_w"))).alias("h"))
    shared = held.join(sized(shingles.select("item_id", "h", "n")), "h").groupBy("key", "doc_id", "item_id").agg(F.count_distinct("h").alias("n_shared"), F.max("n").cast("bigint").alias("n_item"))
    pairs = shared.withColumn("containment", F.col("n_shared") / F.col("n_item"))
    return pairs.where(F.col("n_shared") >= F.ceil(F.col("n_item") * F.lit(threshold) - 1e-9))


def decontaminate(docs: DataFrame, items: DataFrame, threshold: float = 0.8, **names: str) -> DataFrame:
    """The pairs: doc_id, item_id, n_item, n_shared, containment."""
    return contained(docs, items, threshold, **names).select("doc_id", "item_id", "n_item", "n_shared", "containment").distinct()


def without_items(docs: DataFrame, items: DataFrame, threshold: float = 0.8, id_col: str = "doc_id", text_col: str = "text", **names: str) -> DataFrame:
    """The rows of docs that hold no item, with all their columns."""
    keys = settle(contained(docs, items, threshold, id_col, text_col, **names).select(F.col("key").alias("_hit")).distinct())
    return docs.join(sized(keys), row_key(docs[id_col], text_of(docs, text_col)) == keys["_hit"], "left_anti")


#: The same pairs by plain SQL over whole shingles, without sketches.
ORACLE = r"""
WITH d AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents
), b AS (
  SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark
), ds AS (
  SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) >= 5 THEN list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')) WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END) AS s FROM d
), bs AS (
  SELECT DISTINCT item_id, unnest(CASE WHEN len(w) >= 5 THEN list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')) WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END) AS s FROM b
), bn AS (SELECT item_id, count(*) AS n_item FROM bs GROUP BY item_id)
SELECT doc_id, item_id, n_item, count(*) AS n_shared, count(*) / n_item::DOUBLE AS containment
FROM ds JOIN bs USING (s) JOIN bn USING (item_id)
GROUP BY doc_id, item_id, n_item HAVING 5 * count(*) >= 4 * n_item
"""
