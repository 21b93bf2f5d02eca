"""Queries over all versions.

A batch of queries is a table, answered by one plan. The first level is read for the queries' terms
only and intersected; vectors are fetched for the (document, term) pairs that are left, then laid
back into runs of versions, and runs are intersected, clipped to a time range, and ranked.
"""

from __future__ import annotations

import time

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from revidx.functions import codecs
from revidx.plans import index as ix
from revidx.plans.index import Index


def query_terms(queries: DataFrame) -> DataFrame:
    """(qid, term, k): the distinct terms of each query, and how many there are."""
    terms = queries.select("qid", F.array_distinct("terms").alias("t"))
    return terms.select("qid", F.size("t").alias("k"), F.explode("t").alias("term"))


def _asked(queries: DataFrame, most_bytes: int = 4 << 20) -> DataFrame:
    """Distinct terms of the queries, for pruning; broadcast if a sum of their bytes says so."""
    terms = query_terms(queries).select("term").distinct()
    size = terms.agg(F.sum(24 + F.octet_length("term"))).first()[0] or 0
    return F.broadcast(terms) if size <= most_bytes else terms


def match_docs(index: Index, queries: DataFrame, mode: str = "and") -> DataFrame:
    """(qid, doc_id, shard): documents that hold all (and) or any (or) of a query's terms in some version."""
    listed = ix.decode_first_level(index, index.level1.join(_asked(queries), "term", "left_semi"))
    hits = query_terms(queries).join(listed, "term")
    if mode == "or":
        return hits.select("qid", "doc_id", "shard").distinct()
    return hits.groupBy("qid", "doc_id", "shard", "k").agg(F.count("*").alias("n")).where("n = k").select("qid", "doc_id", "shard")


def fetch_vectors(index: Index, matches: DataFrame, queries: DataFrame) -> DataFrame:
    """(doc_id, term, ord) of the vectors that the matches ask for; only blocks that hold part of one are decoded."""
    wanted = matches.join(query_terms(queries), "qid").select("shard", "doc_id", "term").distinct()
    vectors = index.vectors.join(_asked(queries), "term", "left_semi").join(wanted, ["shard", "doc_id", "term"])
    if index.by_vector:
        return ix.decode_vectors(index, vectors)
    spans = vectors.select("shard", "term", "doc_id", "first_posting", "n")
    blocks = F.sequence(F.expr(f"first_posting div {codecs.BLOCK}"), F.expr(f"(first_posting + n - 1) div {codecs.BLOCK}"))
    needed = spans.select("shard", "term", F.explode(F.transform(blocks, lambda b: b.cast("int"))).alias("block_no")).distinct()
    rows = ix.decode_blocks(index.level2.join(needed, ["shard", "term", "block_no"], "left_semi"), index.codec2).select("shard", "term", "posting", "gap", F.expr(f"posting div {codecs.BLOCK}").cast("int").alias("block_no"))
    placed = spans.select("shard", "term", "doc_id", "first_posting", "n", F.explode(F.transform(blocks, lambda b: b.cast("int"))).alias("block_no"))
    own = rows.join(placed, ["shard", "term", "block_no"]).where("posting >= first_posting and posting < first_posting + n")
    return own.select("doc_id", "term", F.sum("gap").over(Window.partitionBy("doc_id", "term").orderBy("posting")).alias("ord"))


def match_versions(index: Index, queries: DataFrame, mode: str = "and", between: DataFrame | None = None) -> DataFrame:
    """(qid, doc_id, lo, hi): longest stretches of versions that answer a query.

    between: (doc_id, first, last), the versions that a time range allows; documents without a row have none.
    One-level indexes have no documents to intersect first: the whole lists of the queries' terms are decoded.
    """
    if index.method in ix.FLAT:
        runs = ix.decode_flat(index, index.level1.join(_asked(queries), "term", "left_semi"))
        found = intersect_runs(query_terms(queries).join(runs, "term"), mode)
    else:
        matches = match_docs(index, queries, mode)
        ords = fetch_vectors(index, matches, queries)
        runs = ix.vectors_to_runs(ords, index) if index.by_vector else ix.ords_to_runs(ords, index)
        found = intersect_runs(matches.join(query_terms(queries), "qid").join(runs, ["doc_id", "term"]), mode)
    if between is None:
        return found
    clipped = found.join(between, "doc_id").select("qid", "doc_id", F.greatest("lo", "first").alias("lo"), F.least("hi", "last").alias("hi"))
    return clipped.where("lo <= hi")


def intersect_runs(rows: DataFrame, mode: str = "and") -> DataFrame:
    """(qid, k, doc_id, term, lo, hi) -> stretches where all k terms (or any) stand: a sweep over ends of runs."""
    ends = F.array(F.struct(F.col("lo").cast("int").alias("at"), F.lit(1).alias("d")), F.struct((F.col("hi") + 1).cast("int").alias("at"), F.lit(-1).alias("d")))
    events = rows.select("qid", "doc_id", "k", F.explode(ends).alias("e")).groupBy("qid", "doc_id", "k", F.col("e.at").alias("at")).agg(F.sum("e.d").alias("d"))
    order = Window.partitionBy("qid", "doc_id").orderBy("at")
    enough = F.col("k") if mode == "and" else F.lit(1)
    swept = events.withColumn("alive", F.sum("d").over(order)).withColumn("on", F.col("alive") >= enough)
    turns = swept.withColumn("was", F.coalesce(F.lag("on").over(order), F.lit(False))).where("on <> was")
    return turns.withColumn("next", F.lead("at").over(order)).where("on").select("qid", "doc_id", F.col("at").alias("lo"), (F.col("next") - 1).alias("hi"))


def versions_between(times: DataFrame, start: Column, end: Column) -> DataFrame:
    """(doc_id, ver, vtime) -> (doc_id, first, last): versions current at some time of [start, end]."""
    begun = times.where(F.col("vtime") <= end).groupBy("doc_id").agg(F.max("ver").alias("last"))
    first = times.where(F.col("vtime") <= start).groupBy("doc_id").agg(F.max("ver").alias("f"))
    return begun.join(first, "doc_id", "left").select("doc_id", F.coalesce("f", F.lit(1)).alias("first"), "last")


def scan_match(versions: DataFrame, queries: DataFrame, mode: str = "and") -> DataFrame:
    """The same answers from the versions themselves, for tests: (qid, doc_id, ver)."""
    rows = versions.select("doc_id", "ver", F.explode("terms").alias("term")).join(query_terms(queries), "term")
    counted = rows.groupBy("qid", "doc_id", "ver", "k").agg(F.count("*").alias("n"))
    return counted.where("n = k" if mode == "and" else "n > 0").select("qid", "doc_id", "ver")


def query_cost(index: Index, queries: DataFrame) -> DataFrame:
    """(qid, level1_decoded, level2_needed, level2_decoded, total): postings that a query decodes, from counts alone.

    level1: the lists of its terms; level2_needed: postings of the vectors of its matches; level2_decoded: those of
    whole blocks that hold them. One-level indexes decode their lists, and nothing else.
    """
    asked = query_terms(queries)
    lists = index.level1.groupBy("term").agg(F.sum("n").alias("df"))
    level1 = asked.join(lists, "term", "left").groupBy("qid").agg(F.coalesce(F.sum("df"), F.lit(0)).cast("bigint").alias("level1_decoded"))
    if index.vectors is None:
        zero = F.lit(0).cast("bigint")
        return level1.select("qid", "level1_decoded", zero.alias("level2_needed"), zero.alias("level2_decoded"), F.col("level1_decoded").alias("total"))
    vectors = index.vectors.join(_asked(queries), "term", "left_semi")
    matches = match_docs(index, queries).join(asked, "qid").join(vectors, ["shard", "doc_id", "term"])
    if index.by_vector:
        level2 = matches.groupBy("qid").agg(F.count("*").alias("level2_needed"), F.count("*").alias("level2_decoded"))
    else:
        blocks = F.sequence(F.expr(f"first_posting div {codecs.BLOCK}"), F.expr(f"(first_posting + n - 1) div {codecs.BLOCK}"))
        touched = matches.select("qid", "shard", "term", F.explode(F.transform(blocks, lambda b: b.cast("int"))).alias("block_no")).distinct().join(index.level2.select("shard", "term", "block_no", F.col("n").alias("b")), ["shard", "term", "block_no"])
        level2 = matches.groupBy("qid").agg(F.sum("n").alias("level2_needed")).join(touched.groupBy("qid").agg(F.sum("b").alias("level2_decoded")), "qid")
    out = level1.join(level2, "qid", "left").fillna(0, ["level2_needed", "level2_decoded"])
    return out.withColumn("total", F.col("level1_decoded") + F.col("level2_needed"))


def time_queries(index: Index, queries: DataFrame, repeats: int = 1) -> float:
    """Milliseconds a query, of a batch of all of them, after one warm run."""
    n = queries.count()
    match_versions(index, queries).write.format("noop").mode("overwrite").save()
    began = time.perf_counter()
    for _ in range(repeats):
        match_versions(index, queries).write.format("noop").mode("overwrite").save()
    return 1000 * (time.perf_counter() - began) / repeats / max(1, n)


# presence from toggles, a byte of the vector at a time


def parity_table() -> list[tuple[int, int]]:
    """For each carried-in bit and byte of toggles (512 entries): the byte of presences, and the bit carried out."""
    table = []
    for carry in (0, 1):
        for byte in range(256):
            bits, state = 0, carry
            for k in range(8):
                state ^= byte >> k & 1
                bits |= state << k
            table.append((bits, state))
    return table


def toggles_to_bits(toggles: bytes, table: list[tuple[int, int]] | None = None) -> bytes:
    """Running parity of a vector of toggles (version 1 is the lowest bit of the first byte)."""
    table, carry, out = table or parity_table(), 0, bytearray()
    for byte in toggles:
        bits, carry = table[carry << 8 | byte]
        out.append(bits)
    return bytes(out)


# ranking


def rank_bm25(matches: DataFrame, runs_tf: DataFrame, stats: DataFrame, queries: DataFrame, k: int = 10, k1: float = 1.2, b: float = 0.75) -> DataFrame:
    """(qid, doc_id, ver, score, rank): BM25 over matching stretches (qid, doc_id, lo, hi); the unit is the version.

    stats: doc_id, ver, length. Frequencies and document frequencies over versions come from runs of one frequency.
    """
    totals = stats.agg(F.count("*").alias("n_versions"), F.avg("length").alias("avg_length"))
    df = runs_tf.join(_asked(queries), "term", "left_semi").groupBy("term").agg(F.sum(F.col("hi") - F.col("lo") + 1).alias("df"))
    units = matches.select("qid", "doc_id", F.explode(F.sequence("lo", "hi")).alias("ver"))
    held = units.join(query_terms(queries), "qid").join(runs_tf.select("doc_id", "term", F.col("lo").alias("a"), F.col("hi").alias("z"), "tf"), ["doc_id", "term"]).where("ver between a and z")
    scored = held.join(df, "term").join(stats.select("doc_id", "ver", "length"), ["doc_id", "ver"]).crossJoin(F.broadcast(totals))
    idf = F.log(1 + (F.col("n_versions") - F.col("df") + 0.5) / (F.col("df") + 0.5))
    gain = F.col("tf") * (k1 + 1) / (F.col("tf") + k1 * (1 - b + b * F.col("length") / F.col("avg_length")))
    return top_k(scored.groupBy("qid", "doc_id", "ver").agg(F.sum(idf * gain).alias("score")), k)


def rank_cosine(matches: DataFrame, runs_tf: DataFrame, queries: DataFrame, n_versions: int, k: int = 10) -> DataFrame:
    """(qid, doc_id, ver, score, rank): cosine of (1 + ln tf) * ln(N / df) weights; a query's terms weigh ln(N / df)."""
    df = runs_tf.groupBy("term").agg(F.sum(F.col("hi") - F.col("lo") + 1).alias("df")).withColumn("idf", F.log(F.lit(float(n_versions)) / F.col("df")))
    wanted = matches.select("doc_id").distinct()
    weights = runs_tf.join(wanted, "doc_id", "left_semi").join(df, "term").withColumn("w", (1 + F.log("tf")) * F.col("idf"))
    norms = weights.select("doc_id", F.explode(F.sequence("lo", "hi")).alias("ver"), "w").groupBy("doc_id", "ver").agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("norm"))
    asked = query_terms(queries).join(df.select("term", F.col("idf").alias("q")), "term")
    length = asked.groupBy("qid").agg(F.sqrt(F.sum(F.col("q") * F.col("q"))).alias("q_norm"))
    units = matches.select("qid", "doc_id", F.explode(F.sequence("lo", "hi")).alias("ver"))
    held = units.join(asked, "qid").join(weights.select("doc_id", "term", F.col("lo").alias("a"), F.col("hi").alias("z"), "w"), ["doc_id", "term"]).where("ver between a and z")
    dots = held.groupBy("qid", "doc_id", "ver").agg(F.sum(F.col("q") * F.col("w")).alias("dot")).join(norms, ["doc_id", "ver"]).join(length, "qid")
    return top_k(dots.select("qid", "doc_id", "ver", F.coalesce(F.try_divide("dot", F.col("norm") * F.col("q_norm")), F.lit(0.0)).alias("score")), k)


def top_k(scores: DataFrame, k: int) -> DataFrame:
    """The k best of each query; near-equal scores go by document and version."""
    order = Window.partitionBy("qid").orderBy(F.desc(F.round("score", 9)), "doc_id", "ver")
    return scores.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)
