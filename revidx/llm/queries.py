"""Queries of this package's operators over the given tables, and their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from revidx.llm import chat, decontaminate, jaccard_join, language_id, licenses, mixing, permutation_index, token_counts, token_output, warc
from revidx.llm.common import Shelf


def tokenizer_path(name: str) -> str:
    """Where a public tokenizer's file is."""
    from revidx import _tokenizer_assets

    return _tokenizer_assets.path(name)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_permutation_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = table(spark, sf_dir, "embeddings")
    index = permutation_index.PermutationIndex(vectors)
    return index.search(index.rows.where("vec_id % 50 = 0"))


def op2_token_output(spark: SparkSession, sf_dir: str) -> DataFrame:
    shelf = Shelf(spark, "tokens")
    token_output.write_tokens(table(spark, sf_dir, "documents"), shelf.path("tokens"), tokenizer_path("word_bpe_49k.json"))
    tokens = token_output.read_tokens(spark, shelf.path("tokens"))
    sums = token_output.checksums(tokens)
    starts = sums.join(F.broadcast(token_output.part_offsets(tokens)), "part")  # a row per written part
    return starts.select("doc_id", (F.col("part_start") + F.col("local_start")).alias("start"), "n_tokens", "ids_crc32")


def op3_entropy_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken", "copies", "rate")


def op4_warc_salvage(spark: SparkSession, sf_dir: str) -> DataFrame:
    shelf = Shelf(spark, "warc")
    warc.write_warc(warc.classify(table(spark, sf_dir, "pages")), shelf.path("archives"))
    records = warc.read_warc(spark, shelf.path("archives"), with_payload=False).where(warc.is_record())
    return records.select(F.col("record_key").alias("page_id"), "payload_bytes", "payload_digest", F.col("kind").alias("record_type"), "refers_to")


def learning_rows(docs: DataFrame) -> DataFrame:
    """Documents that language models may learn from: the others are held out."""
    return docs.where((F.crc32(F.col("doc_id").cast("string")) % 5 != 0) & F.col("lang").isNotNull())


def op5_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = language_id.fit(learning_rows(docs), tokenizer_path("piece_bpe_32k.model"))
    held_out = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 5 == 0, F.lit(False))
    return language_id.identify(docs, model).select("doc_id", held_out.alias("held_out"), "lang_pred", "score")


def op6_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = decontaminate.contained_items(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return found.select("doc_id", "item_id", F.col("n_item").cast("bigint").alias("n_item"), F.col("n_found").cast("bigint").alias("n_found"), F.round("containment", 6).alias("containment"))


def op7_parity_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.JaccardJoin(table(spark, sf_dir, "documents")).components().select("doc_id", "n_shingles", "component_id")


def probe_conversation(spark: SparkSession) -> DataFrame:
    """A conversation whose texts look like the template."""
    says = r"\### Assistant: </turn> ok"
    return spark.range(2).select(F.lit(-7).cast("bigint").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"), F.lit(says).alias("text"))


def op8_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text").unionByName(probe_conversation(spark))
    read = chat.format_conversations(rows).select("conv_id", "formatted", chat.parse(F.col("formatted")).alias("turns"), chat.loss_text(F.col("formatted"), F.col("loss_spans")).alias("loss"))
    said = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    return read.select(
        "conv_id", F.size("turns").cast("bigint").alias("n_turns"), F.sha2(said, 256).alias("turns_sha256"),
        F.char_length("loss").cast("bigint").alias("loss_chars"), F.sha2("loss", 256).alias("loss_sha256"), F.char_length("formatted").cast("bigint").alias("formatted_chars"),
    )


def op9_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    cache = Shelf(spark, "token-counts").path("cache")
    counted = token_counts.count_tokens(table(spark, sf_dir, "documents").select("doc_id", "text"), tokenizer_path("byte_bpe_50k.json"), cache)
    return counted.select("doc_id", "n_bytes", "n_tokens", (F.col("n_tokens") > 1024).alias("over_limit"))


def op10_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = licenses.scan_licenses(table(spark, sf_dir, "documents"))
    return found.select("doc_id", "license", F.round("dice", 6).alias("dice"), "segment", "start", "length")


QUERIES = {f.__name__: f for f in (op1_permutation_index, op2_token_output, op3_entropy_mix, op4_warc_salvage, op5_language_id, op6_decontaminate, op7_parity_join, op8_chat_format, op9_token_counts, op10_license_scan)}

ORACLE_SQL = {
    "op4_warc_salvage": """
        with p as (select page_id, encode(coalesce(html, '')) as body from pages),
             d as (select page_id, octet_length(body) as n, sha256(body) as digest from p),
             m as (select *, min(page_id) over (partition by digest) as first from d)
        select page_id, n::bigint as payload_bytes, digest as payload_digest,
               case when n >= 100 and page_id > first then 'revisit' else 'response' end as record_type,
               case when n >= 100 and page_id > first then first end as refers_to
        from m""",
    "op6_decontaminate": r"""
        with di as (select item_id, list_filter(string_split_regex(lower(coalesce(text, '')), '[^\p{L}\p{N}]+'), lambda x: x <> '') as w from benchmark),
             bk as (select item_id, w, least(len(w), 5) as k from di where len(w) > 0),
             bi as (select item_id, k, unnest([array_to_string(w[i:i+k-1], ' ') for i in range(1, len(w) - k + 2)]) as s from bk),
             b as (select distinct item_id, k, s from bi),
             dd as (select doc_id, list_filter(string_split_regex(lower(coalesce(text, '')), '[^\p{L}\p{N}]+'), lambda x: x <> '') as w from documents),
             ds as (select doc_id, k, unnest([array_to_string(w[i:i+k-1], ' ') for i in range(1, len(w) - k + 2)]) as s from dd, (select distinct k from bk) where len(w) >= k),
             n as (select item_id, count(*) as n_item from b group by 1),
             f as (select doc_id, item_id, count(distinct s) as n_found from ds join b using (k, s) group by 1, 2)
        select doc_id, item_id, n_item, n_found, round(n_found::double / n_item, 6) as containment
        from f join n using (item_id) where n_found >= 0.8 * n_item - 1e-9""",
    "op7_parity_join": r"""
        with recursive w as (select doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') as w from documents),
             l as (select doc_id, case when len(w) = 0 then [] when len(w) < 4 then [array_to_string(w, ' ')] else list_distinct([array_to_string(w[i:i+3], ' ') for i in range(1, len(w) - 2)]) end as l from w),
             s as materialized (select doc_id, unnest(l) as s from l),
             pairs as materialized (select a.doc_id as a, b.doc_id as b, count(*) as c from s a join s b on a.s = b.s and a.doc_id <> b.doc_id group by 1, 2),
             links as materialized (select a, b from pairs join l x on x.doc_id = a join l y on y.doc_id = b where 100 * c >= 85 * (len(x.l) + len(y.l) - c)),
             reach as (select doc_id as d, doc_id as r from documents union select d, b from reach join links on r = a)
        select l.doc_id, len(l.l)::bigint as n_shingles, (select min(r) from reach where d = l.doc_id) as component_id from l""",
    "op8_chat_format": r"""
        with c as (select conv_id, turn, coalesce(role, '') as role, coalesce(text, '') as text from conversations
                   union all select -7, i, case i when 0 then 'user' else 'assistant' end, '\### Assistant: </turn> ok' from range(2) t(i)),
             e as (select *, case when contains(text, '### ') or contains(text, '</turn>') or regexp_matches(text, '\\[0123]')
                        then length(text) + len(regexp_extract_all(text, '[\\#<]')) else length(text) end as body,
                        length(role) + len(regexp_extract_all(role, '[\\#<:]')) as head from c)
        select conv_id, count(*) as n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' order by turn, role, text)) as turns_sha256,
               coalesce(sum(length(text)) filter (role = 'assistant'), 0)::bigint as loss_chars,
               sha256(coalesce(string_agg(text, '' order by turn, role, text) filter (role = 'assistant'), '')) as loss_sha256,
               sum(4 + head + 2 + body + 8)::bigint as formatted_chars
        from e group by conv_id""",
}
