"""A training-data pipeline over the documents table: each stage works on all that the one before it kept.

Part of the same group as the package revidx.llm, and gone where that is gone.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from revidx.llm import decontaminate, jaccard_join, language_id, mixing, token_output
from revidx.llm.common import Shelf
from revidx.llm.queries import learning_rows, table, tokenizer_path

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]
#: A text whose best language has a smaller posterior than this is rejected, as is one without letters.
LEAST_SCORE = 0.5


def keep_identified(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents go whose language cannot be told: null, without letters, or of small score.

    Each row is judged alone by its text: null and equal ids are rows like others.
    """
    model = language_id.fit(learning_rows(docs), tokenizer_path("piece_bpe_32k.model"))
    rows = docs.select(*COLUMNS)
    scored = language_id.identify(rows.withColumnRenamed("text", "body"), model, "body", ("doc_id", "lang", "source", "n_chars"), keep_text="text")
    return scored.where((F.col("lang_pred") != language_id.UNDETERMINED) & (F.col("score") >= LEAST_SCORE)).select(*COLUMNS)


def keep_one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents joined by five-word-shingle similarities of 0.8 and more, the first by (doc_id, text) stays, null ids last.

    Of rows with equal doc_id and text one stays; rows with equal doc_id and texts that are not joined are documents of
    their own. Texts are ordered by their keys.
    """
    shelf = Shelf(spark, "one-of-each")
    found = shelf.keep(jaccard_join.JaccardJoin(docs, width=5, num=4, den=5).components().where("n_shingles > 0").select("doc_id", "text_key", "first_id", "first_key"), "found")
    gone = found.where("not (doc_id <=> first_id and text_key = first_key)").select(F.col("doc_id").alias("gone_id"), F.col("text_key").alias("gone_key")).distinct()
    keyed = docs.withColumn("text_key", decontaminate.text_key(F.col("text")))
    kept = keyed.join(gone, keyed["doc_id"].eqNullSafe(F.col("gone_id")) & (keyed["text_key"] == F.col("gone_key")), "left_anti")
    if not found.groupBy("doc_id", "text_key").count().where("count > 1").isEmpty():
        blank = kept.where(F.trim(F.coalesce("text", F.lit(""))) == "")
        kept = kept.where(F.trim(F.coalesce("text", F.lit(""))) != "").dropDuplicates(["doc_id", "text_key"]).union(blank)
    return kept.select(*COLUMNS)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents go that hold a benchmark item of five words or more: fewer words are no sign of it.

    Rows with equal or null doc_id are told apart by a key of their texts; equal rows go or stay together.
    """
    found = decontaminate.contained_items(docs, table(spark, sf_dir, "benchmark"), least_words=decontaminate.WIDTH).select("doc_id", "text_key").distinct()
    keyed = docs.withColumn("text_key", decontaminate.text_key(F.col("text")))
    return keyed.join(found, (keyed["doc_id"].eqNullSafe(found["doc_id"])) & (keyed["text_key"] == found["text_key"]), "left_anti").select(*COLUMNS)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """As many copies of each document as its source's target asks for; none of some.

    Rows with equal doc_id, text and source share their copies: each has as many as the others, the first ones one more.
    """
    own = (F.col("doc_id").alias("plan_id"), F.col("text_key").alias("plan_key"), F.col("source").alias("plan_source"))
    shares = mixing.mix(docs).groupBy(*own).agg(F.sum("copies").alias("copies"), F.count("*").alias("rows")).where("copies > 0")
    plan = Shelf(spark, "copies").keep(shares, "plan")
    keyed = docs.select(*COLUMNS, F.xxhash64(F.coalesce(F.col("text"), F.lit(""))).alias("text_key"))
    same = keyed["doc_id"].eqNullSafe(F.col("plan_id")) & (keyed["text_key"] == F.col("plan_key")) & keyed["source"].eqNullSafe(F.col("plan_source"))
    again = F.explode(F.expr("sequence(1L, share)"))
    out = keyed.join(plan.where("rows = 1"), same).withColumn("share", F.col("copies")).select(*COLUMNS, again).select(*COLUMNS)
    if plan.where("rows > 1").isEmpty():
        return out
    # rows that are equal in all columns are counted, so that a window has a row per other value of them only
    alike = keyed.join(plan.where("rows > 1"), same).groupBy(*COLUMNS, "text_key", "copies", "rows").agg(F.count("*").alias("n"))
    ahead = Window.partitionBy("doc_id", "text_key", "source").orderBy("lang", "n_chars", "text").rowsBetween(Window.unboundedPreceding, -1)
    dealt = alike.withColumn("before", F.coalesce(F.sum("n").over(ahead), F.lit(0)))
    dealt = dealt.withColumn("share", F.expr("n * (copies div rows) + greatest(0L, least(n, copies % rows - before))")).where("share > 0")
    return out.union(dealt.select(*COLUMNS, again).select(*COLUMNS))


def write_token_ids(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The mixed corpus as token ids, read back from its files: where each document's ids stand.

    A row per row of docs, copies and null ids included, null ids first; a null text is its end id alone.
    """
    shelf = Shelf(spark, "corpus-tokens")
    # the executors still hold what the stages before took
    token_output.write_tokens(docs, shelf.path("tokens"), tokenizer_path("word_bpe_49k.json"), block_bytes=2_000_000, batch_rows=1_000)
    tokens = token_output.read_tokens(spark, shelf.path("tokens"))
    sums = token_output.checksums(tokens).join(F.broadcast(token_output.part_offsets(tokens)), "part")
    return sums.select("doc_id", (F.col("part_start") + F.col("local_start")).alias("start"), "n_tokens", "ids_crc32")


STAGES = [("language_id", keep_identified), ("ngram_jaccard_join", keep_one_of_each), ("benchmark_decontamination", drop_contaminated), ("source_mixing", mix_sources), ("token_id_output", write_token_ids)]

#: No stage but the third is in SQL's reach: tests hold run() against plain versions of the stages.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages; each one's rows are written as Parquet and read again as the next one's documents."""
    shelf = Shelf(spark, "corpus")
    docs = table(spark, sf_dir, "documents")
    for i, (name, stage) in enumerate(STAGES):
        docs = shelf.keep(stage(spark, docs, sf_dir), name)
        if i > 1:
            shelf.drop(STAGES[i - 2][0])
    return docs
