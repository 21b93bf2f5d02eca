"""Sizes and counts of indexes."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from revidx.functions import codecs
from revidx.operators import vdocs
from revidx.plans.index import Index
from revidx.sources.scratch import stash


def size_report(index: Index) -> DataFrame:
    """One row: method, ordering, codecs, bytes by part, postings and virtual documents."""
    total = lambda c: F.coalesce(F.sum(F.octet_length(c)), F.lit(0)).cast("bigint")
    flat = index.level2 is None and not index.by_vector
    level1 = index.level1.agg(total("payload").alias("b1"), F.sum("n").alias("n1"))
    if flat:
        rows = level1.select(F.lit(0).cast("bigint").alias("level1_bytes"), F.col("b1").alias("level2_bytes"), F.lit(0).cast("bigint").alias("flag_bytes"), F.lit(0).cast("bigint").alias("tf_bytes"), F.col("n1").alias("n_postings"))
    elif index.by_vector:
        level2 = index.vectors.agg(total("payload").alias("b2"), F.count("*").alias("n2"))
        rows = level1.crossJoin(level2).select(F.col("b1").alias("level1_bytes"), F.col("b2").alias("level2_bytes"), F.lit(0).cast("bigint").alias("flag_bytes"), F.lit(0).cast("bigint").alias("tf_bytes"), F.col("n2").alias("n_postings"))
    else:
        level2 = index.level2.agg(total("payload").alias("b2"), total("last_flags").alias("f2"), total("tf_payload").alias("t2"), F.sum("n").alias("n2"))
        rows = level1.crossJoin(level2).select(F.col("b1").alias("level1_bytes"), F.col("b2").alias("level2_bytes"), F.col("f2").alias("flag_bytes"), F.col("t2").alias("tf_bytes"), F.col("n2").alias("n_postings"))
    side = index.doc_info.agg(F.lit(0).cast("bigint").alias("side_info_bytes"), F.lit(0).cast("bigint").alias("catalogue_bytes"), F.lit(0).cast("bigint").alias("n_vdocs"))
    if index.vdocs is not None and not flat:
        moved = F.lit(index.order != "plain")
        places = index.vdocs.join(index.doc_info.select("doc_id", "m"), "doc_id")
        width = F.ceil(F.log2(F.col("m") + 1))
        bits = lambda c: F.ceil(F.coalesce(F.sum(c), F.lit(0)) / 8).cast("bigint")
        restore = bits(F.when((F.col("kind") == "toggle") & moved, width))
        side = places.agg(restore.alias("side_info_bytes"), bits(F.when(F.col("kind") == "span", 2 * width)).alias("catalogue_bytes"), F.count("*").alias("n_vdocs"))
    if index.method == "bitwise":  # the amounts of change per version; case 3 also has the returns
        each = 2 if index.order == "case3" else 1
        side = index.changes.agg((each * F.count("*")).alias("side_info_bytes"), F.lit(0).cast("bigint").alias("catalogue_bytes"), F.lit(0).cast("bigint").alias("n_vdocs"))
    tables = sum(2 * len(t) for t in index.codes or []) + (index.tree.tree_bytes if index.tree else 0)
    out = rows.crossJoin(side).withColumn("side_info_bytes", F.col("side_info_bytes") + tables)
    parts = ("level1_bytes", "level2_bytes", "flag_bytes", "tf_bytes", "side_info_bytes")
    names = [F.lit(x).alias(n) for n, x in (("method", index.method), ("ordering", index.order), ("codec1", index.codec1), ("codec2", index.codec2))]
    total_bytes = sum((F.col(p) for p in parts), F.lit(0))
    return out.select(*names, *parts, "catalogue_bytes", total_bytes.alias("total_bytes"), (total_bytes + F.col("catalogue_bytes")).alias("total_with_catalogue"), "n_postings", "n_vdocs")


def block_sizes(postings: DataFrame) -> DataFrame:
    """(method-free) bytes of gaps and postings of a posting frame under the patched code, one shard, without coding it.

    Blocks are framed by window functions, a block's bytes follow from its values' bit lengths at the best width.
    """
    from pyspark.sql import Window

    vector = Window.partitionBy("term", "doc_id").orderBy("ord")
    gap = F.col("ord") - F.coalesce(F.lag("ord").over(vector), F.lit(0)) - 1
    # written once, which ends what was shuffled before; then shuffled by term alone, gaps and blocks come after that
    places = stash(postings.select("doc_id", "term", "ord"), "places").repartition("term")
    rows = places.select("doc_id", "term", "ord", gap.alias("v")).withColumn("block", F.expr(f"(row_number() over (partition by term order by doc_id, ord) - 1) div {codecs.BLOCK}"))
    bits = F.length(F.bin("v")) * (F.col("v") > 0).cast("int")
    hist = rows.groupBy("term", "block").agg(F.collect_list(bits.cast("int")).alias("b"))
    high = lambda b, w: F.greatest(F.lit(1), F.ceil((b - w) / 7))
    cost = F.transform(F.sequence(F.lit(0), F.array_max("b")), lambda w: 2 + F.ceil(F.size("b") * w / 8) + F.aggregate("b", F.lit(0).cast("bigint"), lambda s, b: s + F.when(b > w, 1 + high(b, w)).otherwise(0)))
    return hist.select(F.array_min(cost).alias("bytes"), F.size("b").alias("n")).agg(F.sum("bytes").cast("bigint").alias("bytes"), F.sum("n").cast("bigint").alias("postings"))


def gap_entropy(postings: DataFrame) -> DataFrame:
    """(gaps, bits): how many bits a gap takes under an ideal code of the gaps' own frequencies, in all."""
    from pyspark.sql import Window

    vector = Window.partitionBy("doc_id", "term").orderBy("ord")
    gaps = postings.select((F.col("ord") - F.coalesce(F.lag("ord").over(vector), F.lit(0))).alias("gap")).groupBy("gap").agg(F.count("*").alias("n"))
    everything = Window.partitionBy()
    return gaps.withColumn("t", F.sum("n").over(everything)).agg(F.sum("n").alias("gaps"), F.sum(-F.col("n") * F.log2(F.col("n") / F.col("t"))).alias("bits"))


def posting_counts(changes: DataFrame, runs: DataFrame, cutoff: int) -> DataFrame:
    """(method, postings, vdocs) of toggles, spans and mixed."""
    out = None
    for name, frame in (("toggles", vdocs.toggle_postings(changes)), ("spans", vdocs.span_postings(runs)), ("mixed", vdocs.mixed_postings(runs, cutoff))):
        made = frame.groupBy(*vdocs.VDOC).agg(F.count("*").alias("n")).agg(F.lit(name).alias("method"), F.sum("n").alias("postings"), F.count("*").alias("vdocs"))
        out = made if out is None else out.unionByName(made)
    return out


def codec_throughput(values: list[int], codec: str, repeats: int = 5) -> dict[str, float]:
    """Integers per second of one codec on the driver."""
    blocks = [values[i : i + codecs.BLOCK] for i in range(0, len(values), codecs.BLOCK)]
    began = time.perf_counter()
    for _ in range(repeats):
        coded = [codecs.encode_gaps(b, codec) for b in blocks]
    middle = time.perf_counter()
    for _ in range(repeats):
        for c in coded:
            codecs.decode_gaps(c, codec)
    n = repeats * len(values)
    return {"encode": n / (middle - began), "decode": n / (time.perf_counter() - middle), "bytes": sum(map(len, coded))}
