"""The experiments: tables and curves of sizes, counts and times on the given histories."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from revidx.operators import bitcoder, bounds, model, vdocs
from revidx.operators import partition_tree as pt
from revidx.plans import index as ix
from revidx.plans import measures, query
from revidx.sources.scratch import passing, stash


def _reports(v: DataFrame, presets: list[tuple], tf: bool = False) -> DataFrame:
    """size_report rows of (method, order, codec2, more) presets over one history. Indexes are made one after the other,
    and what one has stashed is deleted when its sizes, a row, are known."""
    spark, out = v.sparkSession, []
    for method, order, codec, more in presets:
        with passing(spark):
            if method in ix.FLAT:
                made = ix.build_index(v, method, codec1=codec, id_order="sorted" if order == "plain" else order)
            else:
                made = ix.build_index(v, method, order, codec2=codec, tf=tf, **more)
            report = measures.size_report(made)
            out.append(spark.createDataFrame(report.collect(), report.schema))
    return reduce(DataFrame.unionByName, out)


def _kept(v: DataFrame) -> DataFrame:
    """Versions, written once, by what is new and gone in each: the terms themselves would repeat from version to version."""
    return stash(model.with_delta(v), "versions")


def level1_sizes(v: DataFrame) -> DataFrame:
    """First-level bytes under each codec."""
    v = _kept(v)
    rows = [measures.size_report(ix.build_index(v, "toggles", codec1=c)).select("codec1", "level1_bytes") for c in ("interp", "pfor", "varbyte", "raw")]
    return reduce(DataFrame.unionByName, rows)


def one_and_two_levels(v: DataFrame) -> DataFrame:
    v = _kept(v)
    presets = [(m, "plain", c, {}) for m in ("flat_versions", "flat_toggles", "flat_spans", "toggles", "spans") for c in ("interp", "pfor")]
    return _reports(v, [*presets, ("flat_versions", "hash", "pfor", {})])


def reordered(v: DataFrame, cutoff: int = 5) -> DataFrame:
    v = _kept(v)
    presets = [(m, o, c, {"cutoff": cutoff}) for m in ("toggles", "spans", "mixed") for o in ("plain", "size") for c in ("interp", "pfor")]
    return _reports(v, [("vector_huffman", "plain", "huffman", {}), ("toggle_huffman", "size", "huffman", {}), *presets])


def with_frequencies(v: DataFrame) -> DataFrame:
    """Separate frequencies for each kind, and the combined Huffman code."""
    v = stash(v.select("doc_id", "ver", "m", "terms", "tf"), "versions")
    presets = [(m, "size", c, {}) for m in ("toggles", "spans", "mixed") for c in ("interp", "pfor")]
    return _reports(v, presets, tf=True).unionByName(combined_huffman(v), allowMissingColumns=True)


def combined_huffman(v: DataFrame) -> DataFrame:
    """One row: bytes of vectors whose symbols are frequencies, four versions a chunk, under one Huffman code per level.

    The lowest level's symbols are tuples of frequencies; the levels above say which chunks are not empty. The code's
    lengths come from the symbols' counts; a symbol's own place in the table takes two bytes and one a frequency.
    """
    rows = model.runs_tf(v).select("doc_id", "term", F.explode(F.sequence("lo", "hi")).alias("ver"), "tf")
    chunk = F.expr("(ver - 1) div 4")
    leaf = rows.groupBy("doc_id", "term", chunk.alias("c")).agg(F.array_sort(F.collect_list(F.struct((F.col("ver") % 4).alias("i"), "tf"))).cast("string").alias("symbol"))
    upper = leaf.groupBy("doc_id", "term", F.expr("c div 8").alias("c2")).agg(F.array_sort(F.collect_list(F.col("c") % 8)).cast("string").alias("symbol"))
    top = upper.groupBy("doc_id", "term").agg(F.array_sort(F.collect_list("c2")).cast("string").alias("symbol"))
    total, symbols = 0, 0
    from revidx.functions.codecs import huffman_lengths

    for level in (leaf, upper, top):  # distinct symbols of a level, at most some thousands: frequencies are small
        counts = {r.symbol: r.n for r in level.groupBy("symbol").agg(F.count("*").alias("n")).collect()}
        keys = sorted(counts)
        lengths = huffman_lengths({i: counts[k] for i, k in enumerate(keys)})
        total += sum(lengths[i] * counts[k] for i, k in enumerate(keys))
        symbols += sum(2 + k.count(",") for k in keys)
    row = [("vector_huffman_combined", "plain", "interp", "huffman", total // 8 + 1, symbols)]
    return v.sparkSession.createDataFrame(row, "method string, ordering string, codec1 string, codec2 string, level2_bytes bigint, side_info_bytes bigint").withColumn("total_bytes", F.col("level2_bytes") + F.col("side_info_bytes"))


def cutoff_bytes(v: DataFrame, cutoffs: tuple[float, ...] = (1, 2, 3, 5, 10, 20, 50, 1e9)) -> DataFrame:
    """(cutoff, sizes) of the mixed kind in size order."""
    v = _kept(v)
    rows = [_reports(v, [("mixed", "size", "pfor", {"cutoff": c})]).select(F.lit(float(c)).alias("cutoff"), "level2_bytes", "flag_bytes", "side_info_bytes", "catalogue_bytes", "total_bytes", "total_with_catalogue", "n_postings", "n_vdocs") for c in cutoffs]
    return reduce(DataFrame.unionByName, rows)


def best_cutoff(v: DataFrame, cutoffs: tuple[float, ...] = (1, 2, 3, 5, 10, 20, 50, 1e9)) -> float:
    return cutoff_bytes(v, cutoffs).orderBy("total_with_catalogue", "cutoff").first().cutoff


def change_driven_sizes(v: DataFrame) -> DataFrame:
    """(case, lower, upper, coded bytes): bounds against a real arithmetic coder, a stream per document."""
    v = stash(v.select("doc_id", "ver", "m", "terms"), "versions")
    changes = model.to_changes(v)
    runs, stats = model.to_runs(changes), model.version_stats(v, changes)
    coded = [bitcoder.arith_encode(runs, stats, c, align).agg(F.lit(c).alias("case"), F.lit(align).alias("align"), F.sum(F.octet_length("payload")).alias("coded_bytes")) for c in bounds.CASES for align in ("doc", "vector")]
    report = bounds.bounds_report(stats).select("case", (1e6 * F.col("lower_mb")).alias("lower_bytes"), (1e6 * F.col("upper_mb")).alias("upper_bytes"))
    return reduce(DataFrame.unionByName, coded).join(report, "case")


def bitwise_sizes(v: DataFrame) -> DataFrame:
    """Bytes of indexes whose vectors are coded bit by bit, by amounts of change and by a tree, beside Huffman codes."""
    v = stash(v.select("doc_id", "ver", "m", "terms"), "versions")
    return _reports(v, [*[("bitwise", x, "arithmetic", {}) for x in ("case1", "case2", "case3", "tree")], ("vector_huffman", "plain", "huffman", {})])


def _points(v: DataFrame) -> DataFrame:
    """Weighted points of the bits of all vectors."""
    changes = model.to_changes(v)
    words = model.dictionary(model.first_level(changes), v.select("doc_id").distinct().count())
    return stash(pt.compact(pt.bit_features(model.to_runs(changes), model.version_stats(v, changes), words)), "points")


def tree_check(v: DataFrame, depths: tuple[int, ...] = (2, 4, 6)) -> DataFrame:
    """(builder, leaves, entropy_bits): MLlib's tree at some depths, and ours with as many leaves."""
    points = _points(stash(v.select("doc_id", "ver", "m", "terms"), "versions"))
    rows = []
    for depth in depths:
        leaves, bits = pt.mllib_bits(points, depth)
        ours = pt.fit_tree(points, 0.0, leaves)
        rows += [(f"mllib, depth {depth}", leaves, bits), (f"cuts by counts, as many leaves as at depth {depth}", ours.leaves, ours.bits)]
    return v.sparkSession.createDataFrame(rows, "builder string, leaves int, entropy_bits double")


def tree_curve(v: DataFrame, thresholds: tuple[float, ...] = (0.5, 0.4, 0.3, 0.2, 0.1, 0.05), max_leaves: int = 120, sample: float = 1.0) -> DataFrame:
    """Sizes of the tree coder by threshold; points of a sample of whole documents, by hash of the document."""
    v = v.select("doc_id", "ver", "m", "terms").where(F.pmod(F.xxhash64("doc_id", F.lit(9)), F.lit(1000)) < int(1000 * sample)) if sample < 1 else v.select("doc_id", "ver", "m", "terms")
    v = stash(v, "versions")
    points = _points(v)
    return pt.tree_sweep(points, thresholds, max_leaves)


def query_costs(v: DataFrame, queries: DataFrame, timed: bool = True) -> DataFrame:
    """(method, codec, postings a query, ms a query, bytes) of the methods of the cost table, for a batch of queries."""
    v, queries = stash(v.select("doc_id", "ver", "m", "terms"), "versions"), stash(queries, "queries")
    n = max(1, queries.count())
    presets = [("flat_versions", "plain", c, c) for c in ("interp", "pfor")]
    presets += [(m, o, c1, c2) for m in ("toggles", "spans", "mixed") for o in ("plain", "size") for c1, c2 in (("interp", "interp"), ("pfor", "pfor"), ("interp", "pfor"))]
    presets += [("toggle_huffman", "size", "interp", "huffman")]
    rows = []
    for method, order, c1, c2 in presets:
        made = ix.build_index(v, method, "sorted" if method in ix.FLAT else order, codec1=c1, codec2=c2, id_order="sorted")
        for name in ("doc_info", "level1", "level2", "vdocs", "vectors"):
            if getattr(made, name) is not None:
                setattr(made, name, stash(getattr(made, name), name))
        cost = query.query_cost(made, queries).agg(F.sum("total"), F.sum("level2_decoded")).first()
        size = measures.size_report(made).first().total_bytes
        ms = query.time_queries(made, queries) if timed else None
        rows.append((method, order, c1, c2, float(cost[0] or 0) / n, float(cost[1] or 0) / n, ms, size))
    return v.sparkSession.createDataFrame(rows, "method string, ordering string, codec1 string, codec2 string, decoded double, level2_in_blocks double, ms_per_query double, total_bytes bigint")


def affinity_ablation(v: DataFrame) -> DataFrame:
    """Toggles in plain, size and affinity order."""
    v = stash(v.select("doc_id", "ver", "m", "terms"), "versions")
    return _reports(v, [("toggles", o, c, {}) for o in ("plain", "size", "affinity") for c in ("interp", "pfor")])


def alignment_ablation(v: DataFrame) -> DataFrame:
    """Spans with versions in time order and in a greedy order of overlap."""
    v = stash(v.select("doc_id", "ver", "m", "terms"), "versions")
    rows = [_reports(x, [("flat_spans", "plain", "pfor", {}), ("spans", "plain", "pfor", {})]).withColumn("versions", F.lit(name)) for name, x in (("time", v), ("aligned", vdocs.align_versions(v)))]
    return reduce(DataFrame.unionByName, rows)


def throughput(spark: SparkSession, n: int = 40_000) -> DataFrame:
    """Integers a second of each codec on one core."""
    values = [1 + (i * 2654435761 >> 7) % (3 if i % 9 else 400) for i in range(n)]
    rows = [(c, *(measures.codec_throughput(values, c, 1)[k] for k in ("encode", "decode", "bytes"))) for c in ("interp", "pfor", "varbyte", "raw")]
    return spark.createDataFrame([(c, e, d, float(b)) for c, e, d, b in rows], "codec string, encoded_per_s double, decoded_per_s double, bytes double")
