"""The engine on a worked example, against SQL on the smallest tables, and by its invariants."""

import glob
import os

import duckdb
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from revidx import queries as q
from revidx.functions import codecs
from revidx.operators import bitcoder, bounds, model, profile, vdocs
from revidx.operators import partition_tree as pt
from revidx.plans import index as ix
from revidx.plans import measures, query
from revidx.sources import histories, tables
from revidx.sources.scratch import scratch_path
from revidx.streaming import stream

SIX = ["a b c d", "a b c d e", "a b e", "a b e f g h", "a b d e f g h", "a b d e f g"]


def versions(spark, texts, doc=1):
    rows = [(doc, i, t) for i, t in enumerate(texts, 1)]
    return model.tokenise(model.number_versions(spark.createDataFrame(rows, "doc_id bigint, k int, text string"), "k"), bag=True).drop("k")


@pytest.fixture(scope="module")
def six(spark):
    v = versions(spark, SIX).cache()
    changes = model.to_changes(v).cache()
    runs = model.to_runs(changes).cache()
    return v, changes, runs, model.version_stats(v, changes).cache()


def rows(df, *columns):
    return sorted(tuple(r) for r in df.select(*columns).collect())


def test_worked_example(six):
    v, changes, runs, stats = six
    got = [tuple(r) for r in stats.orderBy("ver").select("s_ver", "ch", "ins", "del", "fo", "re", "seen_prev").collect()]
    assert got == [(4, 4, 4, 0, 4, 0, 0), (5, 1, 1, 0, 1, 0, 4), (3, 2, 0, 2, 0, 0, 5), (6, 3, 3, 0, 3, 0, 5), (7, 1, 1, 0, 0, 1, 8), (6, 1, 0, 1, 0, 0, 8)]
    assert changes.count() == 12 and runs.count() == 9
    assert dict(rows(model.to_bits(runs), "term", "bits")) == {"a": "111111", "b": "111111", "c": "110000", "d": "110011", "e": "011111", "f": "000111", "g": "000111", "h": "000110"}
    lower = [bounds.lower_bits(stats, c).first().lower_bits for c in (1, 2, 3)]
    upper = [bounds.upper_bits(stats, c).first().upper_bits for c in (1, 2, 3)]
    assert lower == pytest.approx([25.743993, 18.580494, 15.258566], abs=1e-6)
    assert upper == pytest.approx([35.171244, 27.096328, 22.241575], abs=1e-6)


def test_worked_virtual_documents(six):
    v, changes, runs, _ = six
    sized = vdocs.toggle_postings(changes, "size")
    assert [r.lo for r in sized.select("ord", "lo").distinct().orderBy("ord").collect()] == [1, 4, 3, 2, 5, 6]
    spans = vdocs.span_postings(runs, "size").select("ord", "lo", "hi").distinct().orderBy("ord").collect()
    assert [(r.lo, r.hi) for r in spans] == [(1, 2), (1, 6), (4, 6), (2, 6), (4, 5), (5, 6)][:5] + [(5, 6)]
    mixed = vdocs.mixed_postings(runs, 2)
    assert mixed.count() == 10
    assert rows(mixed.where("kind = 'toggle'"), "term", "lo") == [("d", 5), ("e", 2), ("h", 4), ("h", 6)]
    assert vdocs.mixed_postings(runs, 1).where("kind = 'toggle'").count() == 0
    assert rows(vdocs.mixed_postings(runs, 1e9), "term", "lo") == rows(vdocs.toggle_postings(changes), "term", "lo")


def test_worked_queries(spark, six):
    v = six[0]
    asked = spark.createDataFrame([(1, ["d", "e"]), (2, ["c", "h"]), (3, ["zz", "a"])], "qid bigint, terms array<string>")
    for method, order in (("toggles", "plain"), ("toggles", "size"), ("toggles", "affinity"), ("spans", "size"), ("mixed", "size"), ("toggle_huffman", "size"), ("vector_huffman", "plain")):
        made = ix.build_index(v, method, order, codec2="pfor", cutoff=2, shards=2)
        assert rows(query.match_versions(made, asked), "qid", "lo", "hi") == [(1, 2, 2), (1, 5, 6)], method
        assert rows(query.match_docs(made, asked), "qid") == [(1,), (2,)]
        assert rows(ix.decode_index(made), "term", "lo", "hi") == rows(six[2], "term", "lo", "hi"), method


def test_versions_in_a_time_range(spark):
    times = spark.createDataFrame([(1, i, f"2024-01-{5 * i:02d} 00:00:00") for i in range(1, 6)], "doc_id bigint, ver int, vtime string").withColumn("vtime", F.to_timestamp("vtime"))
    span = query.versions_between(times, F.lit("2024-01-12").cast("timestamp"), F.lit("2024-01-20").cast("timestamp"))
    assert rows(span, "first", "last") == [(2, 4)]


def test_small_and_odd_histories(spark):
    def stats(texts):
        v = versions(spark, texts)
        return model.version_stats(v, model.to_changes(v))

    one = stats(["a"])
    assert bounds.bounds_report(one).where("upper_mb <> 0").count() == 0
    everything = stats(["a b", "c d"])
    assert bounds.lower_bits(everything, 1).first().lower_bits == pytest.approx(2.584963, abs=1e-5)  # C(4, 2), then C(4, 4)
    empty_middle = stats(["a b", "", "a"])
    assert [r.ch for r in empty_middle.orderBy("ver").collect()] == [2, 2, 1]
    assert bounds.next_bit_probability(empty_middle, 3).where("ver = 3 and state = 'in'").first().p_one is None
    same = versions(spark, ["a b", "b a", "b a", "c"])
    assert model.drop_repeats(same).count() == 3
    accents = versions(spark, ["Été été", "ÉTÉ"])
    assert [r.terms for r in accents.collect()] == [["été"], ["été"]]
    assert model.to_changes(versions(spark, ["x"]).limit(0)).count() == 0


def test_frequencies(spark):
    v = versions(spark, ["a", "a a", "a a", "b", "a"])
    stretches = model.runs_tf(v)
    assert rows(stretches.where("term = 'a'"), "lo", "hi", "tf") == [(1, 1, 1), (2, 3, 2), (5, 5, 1)]
    assert rows(vdocs.toggle_postings_tf(stretches).where("term = 'a'"), "lo", "tf") == [(1, 1), (2, 2), (4, 0), (5, 1)]
    for method in ("toggles", "spans", "mixed"):
        made = ix.build_index(v, method, "size", codec2="interp", tf=True)
        want = ix.make_postings(v, method, "size", 5, True)
        got = ix.decode_blocks(made.level2, "interp", "interp")
        assert sorted(r.tf for r in got.collect()) == sorted(r.tf for r in want.collect())


def test_long_chain_and_epochs(spark):
    texts = ["flip" if i in (1, 500, 1000) else "stay" for i in range(1, 1001)]
    runs = model.to_runs(model.to_changes(versions(spark, texts)))
    assert rows(runs.where("term = 'flip'"), "lo", "hi") == [(1, 1), (500, 500), (1000, 1000)]
    cut = runs.select("doc_id", "term", F.explode(F.array(F.struct("lo", F.least("hi", F.lit(300)).alias("hi")), F.struct(F.greatest("lo", F.lit(301)).alias("lo"), "hi"))).alias("r"), "m").select("doc_id", "term", "r.lo", "r.hi", "m").where("lo <= hi")
    assert rows(model.stitch_epochs(cut), "term", "lo", "hi") == rows(runs, "term", "lo", "hi")


@settings(max_examples=80, deadline=None)
@given(st.lists(st.integers(1, 100_000), max_size=128))
def test_gap_codecs_round_trip(gaps):
    for codec in ("interp", "pfor", "varbyte", "raw"):
        assert codecs.decode_gaps(codecs.encode_gaps(gaps, codec), codec) == gaps
    for rule in ("best", "tenth"):
        assert codecs.pfor_decode(codecs.pfor_encode(gaps, rule)) == gaps
    assert len(codecs.pfor_encode(gaps)) == codecs.pfor_cost(gaps, codecs.pfor_width(gaps))


@settings(max_examples=60, deadline=None)
@given(st.lists(st.sets(st.integers(1, 300), min_size=1, max_size=40), min_size=1, max_size=12))
def test_huffman_round_trip(vectors):
    levels = {}
    for v in vectors:
        for i, level in enumerate(codecs.vector_levels(sorted(v), 300)):
            for _, mask in level:
                levels.setdefault(i, {})[mask] = levels.get(i, {}).get(mask, 0) + 1
    codes = [codecs.canonical_codes(codecs.huffman_lengths(levels[i])) for i in sorted(levels)]
    for v in vectors:
        assert codecs.huff_decode(codecs.huff_encode(sorted(v), 300, codes), 300, codes) == sorted(v)


@settings(max_examples=60, deadline=None)
@given(st.lists(st.tuples(st.booleans(), st.integers(1, 65535)), max_size=300))
def test_arithmetic_coder_round_trip(bits):
    coder = codecs.ArithmeticEncoder()
    for b, p in bits:
        coder.put(int(b), p)
    decoder = codecs.ArithmeticDecoder(coder.done())
    assert [bool(decoder.get(p)) for _, p in bits] == [b for b, _ in bits]


def test_interpolative_bits_are_free_in_full_ranges():
    assert len(codecs.encode_gaps([1] * 128, "interp")) <= 4
    for n in (1, 127, 128):
        assert codecs.interp_decode(codecs.interp_encode(list(range(1, n + 1)))) == list(range(1, n + 1))


def test_parity_table():
    table = query.parity_table()
    assert len(table) == 512
    toggles = bytes([0b00000101, 0b10000000, 0, 1])
    bits = query.toggles_to_bits(toggles, table)
    state, want = 0, []
    for byte in toggles:
        for k in range(8):
            state ^= byte >> k & 1
            want.append(state)
    assert [bits[i // 8] >> i % 8 & 1 for i in range(32)] == want


@pytest.fixture(scope="module")
def talk(spark, sf):
    v = histories.dialogue(spark, sf).cache()
    changes = model.to_changes(v).cache()
    runs = model.to_runs(changes).cache()
    return v, changes, runs, model.version_stats(v, changes).cache()


def test_invariants(talk):
    v, changes, runs, stats = talk
    c, r = changes.count(), runs.count()
    assert r <= c <= 2 * r and c == 2 * r - runs.where("open").count()
    assert stats.agg(F.sum("ch")).first()[0] == c
    assert stats.where("ins + del <> ch or s_ver <> s_prev + ins - del or re > seen_prev - s_prev").count() == 0
    per = bounds.bounds_by_document(stats)
    for case in (1, 2, 3):
        assert per.where(f"lower{case} > upper{case} + 1e-6").count() == 0
    assert per.where("lower3 > lower2 + 1e-6 or lower2 > lower1 + 1e-6 or upper3 > upper2 + 1e-6 or upper2 > upper1 + 1e-6").count() == 0
    relaxed = bounds.lower_bits(stats, 1, relaxed=True).join(per, "doc_id")
    assert relaxed.where("lower_bits > lower1 + 1e-6").count() == 0
    assert bounds.factor_two_ceiling(stats).join(per, "doc_id").where("upper1 > ceiling + 1e-6").count() == 0
    for case in (1, 2, 3):
        lengths = bounds.vector_code_length(runs, stats, case).agg(F.sum("bits")).first()[0]
        closed = bounds.upper_bits(stats, case).agg(F.sum("upper_bits")).first()[0]
        assert lengths == pytest.approx(closed, rel=1e-6)
    assert rows(model.runs_to_changes(runs), "doc_id", "ver", "term", "kind") == rows(changes, "doc_id", "ver", "term", "kind")
    front = vdocs.toggle_postings(changes, "size").groupBy("doc_id", "ord").count().collect()
    sizes = {}
    for x in sorted(front, key=lambda x: (x.doc_id, x.ord)):
        sizes.setdefault(x.doc_id, []).append(x["count"])
    assert all(s == sorted(s, reverse=True) for s in sizes.values())


def test_arithmetic_streams(talk):
    _, _, runs, stats = talk
    few = runs.where("doc_id < 6"), stats.where("doc_id < 6")
    for case in (1, 2, 3):
        coded = bitcoder.arith_encode(*few, case, "doc").agg(F.sum(F.octet_length("payload")), F.count("*")).first()
        ideal = bounds.upper_bits(few[1], case).agg(F.sum("upper_bits")).first()[0] / 8
        assert ideal - 1 <= coded[0] <= 1.02 * ideal + 3 * coded[1]
        single = bitcoder.arith_encode(*few, case, "vector")
        assert rows(bitcoder.arith_decode(single, few[1], case), "doc_id", "term", "bits") == rows(model.to_bits(few[0]), "doc_id", "term", "bits")


def test_tree(talk):
    v, changes, runs, stats = talk
    words = model.dictionary(model.first_level(changes), v.select("doc_id").distinct().count())
    points = pt.compact(pt.bit_features(runs, stats, words)).cache()
    total = points.agg(F.sum("n"), F.sum("ones")).first()
    assert total[0] == stats.groupBy("doc_id").agg((F.max("s_doc") * (F.max("ver") - 1)).alias("b")).agg(F.sum("b")).first()[0]
    tree = pt.fit_tree(points, 0.05, 24)
    bits = [b for _, b in tree.sizes]
    assert bits == sorted(bits, reverse=True) and bits[0] == pytest.approx(pt.entropy(*total)) and tree.leaves > 4
    report = pt.tree_size_report(tree, points).first()
    assert report.leaves == tree.leaves and report.entropy_bits == pytest.approx(tree.bits, rel=1e-6)
    assert pt.predict(tree, points).where("p_one is null").count() == 0
    # MLlib merges sibling leaves of one class, so its single cut is not there at depth 1; at depth 2 one pair stays parted
    leaves, best = pt.mllib_bits(points, 2)
    assert leaves > 1 and pt.fit_tree(points, 0.0, leaves).bits == pytest.approx(best, rel=1e-6)


def test_shards_and_partitions_change_nothing(spark, talk):
    v = talk[0].where("doc_id < 20")
    want = rows(model.to_runs(model.to_changes(v)), "doc_id", "term", "lo", "hi")
    sizes = set()
    for parts in ("1", "7"):
        old = spark.conf.get("spark.sql.shuffle.partitions")
        spark.conf.set("spark.sql.shuffle.partitions", parts)
        made = ix.build_index(v, "mixed", "size", codec2="interp", shards=1)
        sizes.add(tuple(measures.size_report(made).first()))
        assert rows(ix.decode_index(made), "doc_id", "term", "lo", "hi") == want
        spark.conf.set("spark.sql.shuffle.partitions", old)
    assert len(sizes) == 1
    postings = ix.make_postings(v, "toggles", "size", 5, False)
    made = ix.build_index(v, "toggles", "size", codec2="pfor")
    assert measures.block_sizes(postings).first().bytes == measures.size_report(made).first().level2_bytes


def test_ids_run_on_over_range_partitions(spark):
    n, held = 60_000, "spark.sql.adaptive.coalescePartitions.enabled"
    pairs = spark.range(0, n, 1, 8).select(F.md5(F.col("id").cast("string")).alias("term"), F.col("id").alias("doc_id"))
    want = {r.term: i for i, r in enumerate(sorted(pairs.select("term").collect()))}
    spark.conf.set(held, "false")  # small partitions stay parted, as large ones do
    try:
        got = model.dictionary(pairs, n).collect()
        placed = vdocs.running_offsets(pairs, "doc_id", F.col("doc_id") % 5).select("doc_id", "offset").collect()
    finally:
        spark.conf.unset(held)
    assert len(got) == n and {r.term: r.term_id for r in got} == want
    assert sorted((r.doc_id, r.offset) for r in placed) == [(i, sum(range(5)) * (i // 5) + sum(range(i % 5))) for i in range(n)]


def test_no_term_loses_its_rarity(spark):
    n, size = 60_000, "spark.sql.adaptive.advisoryPartitionSizeInBytes"
    pairs = spark.range(0, n, 1, 8).select(F.md5(F.col("id").cast("string")).alias("term"), F.col("id").alias("doc_id"))
    # partitions are put together by their bytes: more columns leave more of them
    held = {"spark.sql.shuffle.partitions": "60", "spark.sql.adaptive.coalescePartitions.parallelismFirst": "false", "spark.sql.adaptive.coalescePartitions.minPartitionSize": "1k", size: "80k"}
    before = {k: spark.conf.get(k) for k in held}
    try:
        for k, x in held.items():
            spark.conf.set(k, x)
        for x in ("70k", "75k", "80k", "85k"):
            spark.conf.set(size, x)
            assert len(model.dictionary(pairs, n).select("term", "idf").collect()) == n  # as bit_features reads it
    finally:
        for k, x in before.items():
            spark.conf.set(k, x)


def test_restore_bits_without_toggles(spark):
    v = versions(spark, ["a b c d e", "a b c d e f"]).unionByName(versions(spark, ["a b c d e", "a b c d e"], 2))
    got = {r.doc_id: (r.restore_bits, r.catalogue_bits) for r in vdocs.restore_bits(ix.make_postings(v, "mixed", "size", 5, False)).collect()}
    assert got == {1: (2, 4), 2: (None, 4)}  # a sum over no toggle documents, as SQL has it


def test_index_is_written_and_read(spark, talk):
    v = talk[0].where("doc_id < 15")
    want = rows(model.to_runs(model.to_changes(v)), "doc_id", "term", "lo", "hi")
    for method, order in (("mixed", "size"), ("toggle_huffman", "size"), ("bitwise", "case3"), ("bitwise", "tree"), ("flat_versions", "sorted")):
        path = scratch_path(spark, "index")
        made = ix.build_index(v, method, order, shards=3) if method != "flat_versions" else ix.build_index(v, method, shards=3)
        made.write(path)
        again = ix.Index.read(spark, path)
        assert rows(ix.decode_index(again), "doc_id", "term", "lo", "hi") == want


@pytest.mark.parametrize("order", ["case1", "case2", "case3", "tree"])
def test_bitwise_index_of_odd_histories(spark, order):
    texts = {1: ["a"], 2: ["a b", "", "a"], 3: ["a b", "c d"], 4: ["a b" if i % 7 else "c" for i in range(150)], 5: ["", "x"]}
    parts = [versions(spark, t, doc) for doc, t in texts.items()]
    v = parts[0]
    for part in parts[1:]:
        v = v.unionByName(part)
    made = ix.build_index(v, "bitwise", order, shards=2)
    assert rows(ix.decode_index(made), "doc_id", "term", "lo", "hi") == rows(model.to_runs(model.to_changes(v)), "doc_id", "term", "lo", "hi")
    none = ix.build_index(v.limit(0), "bitwise", order)
    assert ix.decode_index(none).count() == 0


def test_one_shuffle_from_versions_to_postings(spark, talk):
    path = scratch_path(spark, "versions")
    talk[0].select("doc_id", "ver", "m", "terms").write.parquet(path)
    v = spark.read.parquet(path)
    for method in ("toggles", "spans", "mixed"):
        plan = ix.make_postings(v, method, "size", 5, False)._jdf.queryExecution().executedPlan().toString()
        assert plan.count("Exchange hashpartitioning") == 1, plan
        assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan and "Python" not in plan


def test_texts_are_shuffled_and_versions_are_not(spark, sf):
    changes = model.to_changes(histories.revised_documents(spark, sf))
    plan = changes._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") == 2, plan  # each text, and the words of the one after it


def test_stream_of_late_and_repeated_versions(spark):
    path = scratch_path(spark, "late")
    for i, (ver, terms) in enumerate([(1, ["a", "b"]), (3, ["b", "c"]), (2, ["z"]), (4, ["a"])]):
        spark.createDataFrame([(1, ver, terms)], "doc_id bigint, ver int, terms array<string>").coalesce(1).write.parquet(f"{path}/in/{i}")
    live = spark.readStream.schema("doc_id bigint, ver int, terms array<string>").option("maxFilesPerTrigger", 1).parquet(f"{path}/in/*")
    stream.run_to_segments(live, f"{path}/segments", f"{path}/state")
    changes, late = stream.read_segments(spark, f"{path}/segments")
    assert rows(late, "doc_id", "ver") == [(1, 2)]
    assert rows(changes, "ver", "term", "kind") == [(1, "a", "first"), (1, "b", "first"), (3, "a", "gone"), (3, "c", "first"), (4, "a", "again"), (4, "b", "gone"), (4, "c", "gone")]


def test_repeated_deliveries_go_once(spark):
    path = scratch_path(spark, "once")
    spark.createDataFrame([(1, 1, "2024-01-01"), (1, 1, "2024-01-01"), (1, 2, "2024-01-02")], "doc_id bigint, ver int, t string").select("doc_id", "ver", F.to_timestamp("t").alias("vtime")).write.parquet(f"{path}/in")
    live = spark.readStream.schema("doc_id bigint, ver int, vtime timestamp").parquet(f"{path}/in")
    assert stream.run_to_table(stream.once_each(live), f"{path}/out", f"{path}/state").count() == 2


def test_sources(spark, tmp_path):
    (tmp_path / "doc1").mkdir()
    (tmp_path / "doc1" / "0001.txt").write_text("a b")
    (tmp_path / "doc1" / "0002.txt").write_text("a c")
    read = tables.read_revision_folder(spark, str(tmp_path))
    v = histories.from_table(read, "doc_id", ("vkey",), "text")
    assert rows(model.to_changes(v), "ver", "term", "kind") == [(1, "a", "first"), (1, "b", "first"), (2, "b", "gone"), (2, "c", "first")]


def test_site_pages(spark, sf):
    v = histories.site_pages(spark, sf)
    assert v.groupBy("doc_id").agg((F.max("ver") == F.count("*")).alias("dense")).where("not dense").count() == 0
    assert profile.blow_up(v).first().blow_up >= 1


CHECKED = (
    "h1_changes", "h2_version_sizes", "h3_runs", "h4_runs", "h5_changes", "h3_runs_tf", "dictionary_h3", "co_deletion_h3", "bounds_report_h1", "vector_code_length_case3_h3", "mixed_size_h3", "spans_plain_h4",
    "pfor_size_mixed_size_h3", "gap_entropy_toggles_size_h3", "cutoff_sweep_h4", "flat_spans_ids_h3", "roundtrip_mixed_size_interp", "roundtrip_bitwise_case2", "and_versions_bitwise_tree_h3", "and_versions_mixed_size_pfor_h3", "and_versions_between_h5", "bm25_topk_h3", "cosine_topk_h3",
    "query_cost_mixed_h3", "tree_features_h3", "changes_by_lang_rollup", "versions_as_of", "stream_changes_h5",
)


@pytest.mark.parametrize("name", CHECKED)
def test_query_agrees_with_sql(spark, sf, name):
    con = duckdb.connect()
    for path in glob.glob(f"{sf}/*.parquet"):
        con.execute(f"create view {os.path.basename(path)[:-8]} as select * from '{path}'")
    got = q.QUERIES[name](spark, sf)
    columns = sorted(got.columns)
    want = con.execute(f"select {', '.join(chr(34) + c + chr(34) for c in columns)} from ({q.ORACLE_SQL[name]})").fetchall()
    plain = lambda rs: sorted((tuple(round(x, 4) if isinstance(x, float) else x for x in r) for r in rs), key=str)
    assert plain(tuple(r) for r in got.select(*columns).collect()) == plain(want) and want


ODD_TURNS = {
    # 323 / 640 is half way between two numbers of six places
    "long": [(7, i, "a b" if i < 323 else "b" if i < 640 else "a") for i in range(642)],
    "turn without a number": [(7, None, "a"), (7, 0, "b c"), (7, 1, "a c")],
    "conversation without an id": [(None, 0, "a z"), (None, 1, "b"), (7, 0, "a"), (7, 1, "b")],
    "no text": [(7, 0, None), (7, 1, "a"), (7, 2, ""), (8, 0, None), (9, 0, "12")],
}


@pytest.mark.parametrize("name", ODD_TURNS)
def test_tree_features_equal_sql_on_odd_turns(spark, tmp_path, name):
    made = ODD_TURNS[name] + [(c, t, w) for c in (1, 2) for t, w in enumerate(["a b", "b", "b c"])]
    at = f"{tmp_path}/conversations.parquet"
    spark.createDataFrame(made, "conv_id bigint, turn bigint, text string").write.parquet(at)
    con = duckdb.connect()
    con.execute(f"create view conversations as select * from '{at}/*.parquet'")
    got = q.QUERIES["tree_features_h3"](spark, str(tmp_path))
    want = con.execute(f"select {', '.join(got.columns)} from ({q.ORACLE_SQL['tree_features_h3']})").fetchall()
    assert sorted(map(tuple, got.collect())) == sorted(want) and want


def test_bits_of_features_are_not_shuffled(spark, six):
    _, changes, runs, stats = six
    key = "spark.sql.autoBroadcastJoinThreshold"
    before = spark.conf.get(key)
    spark.conf.set(key, "-1")
    try:
        plan = pt.bit_features(runs, stats, model.rarities(model.first_level(changes), 1))._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.set(key, before)
    assert 0 < plan.index("Generate") < plan.index("Exchange")


def test_every_sql_has_a_query():
    assert set(q.ORACLE_SQL) <= set(q.QUERIES)


def test_all_overlapping_runs(spark, sf):
    from revidx.operators import surround

    made = [(1, "1a", 1, 3), (1, "2b", 2, 5), (1, "3c", 3, 3), (1, "3c", 5, 5), (1, "4d", 4, 6), (2, "5a", 1, 1), (3, "1a", 1, 2), (3, "9z", 1, 2)]
    runs = spark.createDataFrame(made, "doc_id bigint, term string, lo int, hi int")
    brute = {}
    for i, x in enumerate(made):
        brute.setdefault(x[0], [0, 0])
        for y in made[:i]:
            shared = min(x[3], y[3]) - max(x[2], y[2]) + 1
            if x[0] == y[0] and shared > 0:
                brute[x[0]][0] += 1
                brute[x[0]][1] += shared
    assert {r.doc_id: [r.pairs, r.shared] for r in surround.overlap_counts(runs).collect()} == brute


@pytest.mark.parametrize("name", ["overlapping_runs", "and_versions_between_h5"])
def test_whole_queries_equal_sql(spark, sf, name):
    con = duckdb.connect()
    for path in glob.glob(f"{sf}/*.parquet"):
        con.sql(f"create view {os.path.basename(path)[:-8]} as select * from read_parquet('{path}')")
    got = q.QUERIES[name](spark, sf)
    assert sorted(map(tuple, got.collect())) == sorted(con.sql(q.ORACLE_SQL[name]).fetchall())
    assert name == "overlapping_runs" or got.where("qid % 10 <> 1").count() > 0
