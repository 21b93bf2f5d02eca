"""Benchmark decontamination: which test items stand inside which documents.

Items are cut into distinct shingles of five words and parted by size (powers of two). Of each
item the smallest hashes under one hash function are its MinHash sketch; a size partition's
sketches have floor((1 - threshold) * largest size) + 1 entries. A document that holds at least
the threshold of an item's shingles misses fewer than that, so it holds at least one entry of
the sketch: documents' shingles probe the sketches and no contained item is missed, however
long the document. Candidates are then verified by exact containment of shingle texts.

Words are runs of letters and digits, in lower case. An item with fewer than five words is one shingle,
its whole sequence of words: documents are also probed with shingles of that width. Items without words
match nothing; null and empty texts likewise. Rows with equal doc_id and different
texts are kept apart by a hash of the text; equal rows give one result row. Only DataFrame
functions are used.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from revidx.llm.common import MOST_BROADCAST, Shelf, small

WIDTH = 5


def words(text: Column) -> Column:
    return F.array_remove(F.split(F.lower(F.coalesce(text, F.lit(""))), r"[^\p{L}\p{N}]+"), "")


def text_key(text: Column) -> Column:
    return F.xxhash64(F.coalesce(text, F.lit("")))


def shingles(w: str, width: int) -> Column:
    """Distinct shingle texts of a words column; empty for too few words."""
    at = F.sequence(F.lit(1), F.size(w) - width + 1)
    return F.when(F.size(w) >= width, F.array_distinct(F.transform(at, lambda i: F.array_join(F.slice(w, i, width), " ")))).otherwise(F.array().cast("array<string>"))


def _hash_at(w: str, at: str, width: int) -> Column:
    return F.xxhash64(*[F.get(F.col(w), F.col(at) + k) for k in range(width)])


def _word_hash(width: int):
    return lambda s: F.xxhash64(*[F.get(F.split(s, " "), F.lit(i)) for i in range(width)])


def item_sketches(items: DataFrame, threshold: float) -> DataFrame:
    """(item_id, h): per item the bottom hashes that its size partition calls for."""
    sized = items.withColumn("partition", F.floor(F.log2(F.size("shingles"))))
    depth = F.floor(F.lit(1.0 - threshold + 1e-9) * (F.pow(F.lit(2.0), F.col("partition") + 1) - 1)).cast("int") + 1
    # hashes of a shingle's words, as many as its item's shingles have
    by_width = [F.when(F.col("width") == k, F.transform("shingles", _word_hash(k))) for k in range(1, WIDTH + 1)]
    return sized.select("item_id", "width", F.explode(F.slice(F.array_sort(F.coalesce(*by_width)), F.lit(1), depth)).alias("h"))


def prepare_items(benchmark: DataFrame, item_id: str = "item_id", text: str = "text", least_words: int = 1) -> DataFrame:
    """(item_id, width, shingles) of the items that have so many words."""
    rows = benchmark.select(F.col(item_id).alias("item_id"), words(F.col(text)).alias("w")).where(F.size("w") >= least_words)
    by_width = [F.when(F.least(F.size("w"), F.lit(WIDTH)) == k, shingles("w", k)) for k in range(1, WIDTH + 1)]
    return rows.select("item_id", F.least(F.size("w"), F.lit(WIDTH)).alias("width"), F.coalesce(*by_width).alias("shingles")).where(F.size("shingles") > 0).distinct()


def contained_items(docs: DataFrame, benchmark: DataFrame, threshold: float = 0.8, most_broadcast_bytes: int = MOST_BROADCAST, doc_id: str = "doc_id", text: str = "text", item_id: str = "item_id", item_text: str = "text", least_words: int = 1, shelf: Shelf | None = None) -> DataFrame:
    """(doc_id, text_key, item_id, n_item, n_found, containment) with containment >= threshold.

    least_words: items of fewer words are left out. Sketches, items and candidates are broadcast only if their bytes
    are few; beyond that they are joined by shuffles. Documents are probed once per width of shingles that items have
    (one where all have five words and more).
    """
    shelf = shelf or Shelf(docs.sparkSession, "decontaminate")
    items = shelf.keep(prepare_items(benchmark, item_id, item_text, least_words), "items")
    sketch = shelf.keep(item_sketches(items, threshold), "sketch")
    widths = sorted(r[0] for r in items.select("width").distinct().collect()) or [WIDTH]  # five at most
    base = docs.select(F.col(doc_id).alias("doc_id"), text_key(F.col(text)).alias("text_key"), F.col(text).alias("text"))
    split = base.select("doc_id", "text_key", words(F.col("text")).alias("w"))
    hits = None
    for width in widths:
        probes = split.where(F.size("w") >= width).select("doc_id", "text_key", "w", F.explode(F.sequence(F.lit(0), F.size("w") - width)).alias("at")).select("doc_id", "text_key", _hash_at("w", "at", width).alias("h"))
        hit = probes.join(small(sketch.where(F.col("width") == width).select("item_id", "h"), most_broadcast_bytes), "h").select("doc_id", "text_key", "item_id").distinct()
        hits = hit if hits is None else hits.union(hit)
    candidates = shelf.keep(hits.groupBy("doc_id", "text_key").agg(F.collect_set("item_id").alias("item_ids")), "candidates")
    candidates = candidates.select(F.col("doc_id").alias("c_doc"), F.col("text_key").alias("c_key"), "item_ids")
    match = base["doc_id"].eqNullSafe(F.col("c_doc")) & (base["text_key"] == F.col("c_key"))
    found = base.join(small(candidates, most_broadcast_bytes), match).select("doc_id", "text_key", "item_ids", words(F.col("text")).alias("w"))
    out = None
    for width in widths:
        rows = found.select("doc_id", "text_key", "item_ids", shingles("w", width).alias("own"))
        own = small(items.where(F.col("width") == width).select("item_id", "shingles"), most_broadcast_bytes)
        pairs = rows.select("doc_id", "text_key", "own", F.explode("item_ids").alias("item_id")).join(own, "item_id")
        exact = pairs.select("doc_id", "text_key", "item_id", F.size("shingles").alias("n_item"), F.size(F.array_intersect("shingles", "own")).alias("n_found"))
        out = exact if out is None else out.union(exact)
    scored = out.withColumn("containment", F.col("n_found") / F.col("n_item"))
    return scored.where(F.col("n_found") >= F.lit(threshold) * F.col("n_item") - 1e-9).distinct()
