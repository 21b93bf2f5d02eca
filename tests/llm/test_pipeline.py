"""The pipeline's stages against plain versions, each on its own input."""

import pytest

corpus_pipeline = pytest.importorskip("corpus_pipeline")

from revidx.llm import language_id  # noqa: E402
from tests.llm.test_operators import brute_components, brute_tokens, check_mix  # noqa: E402


def test_stages(spark):
    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    stages = dict(corpus_pipeline.STAGES)
    kept = stages["language_id"](spark, docs, sf).cache()
    assert kept.columns == corpus_pipeline.COLUMNS and kept.exceptAll(docs.select(*kept.columns)).count() == 0
    assert kept.count() >= 0.99 * docs.count()
    noise = spark.createDataFrame([(10**6, None, "en", "a", 0), (10**6 + 1, "1234 !!", "en", "a", 0)], docs.schema)
    assert stages["language_id"](spark, docs.union(noise), sf).where("doc_id >= 1000000").count() == 0
    single = stages["ngram_jaccard_join"](spark, kept, sf).cache()
    rows = [(r.doc_id, r.text) for r in kept.collect()]
    assert sorted(r.doc_id for r in single.collect()) == sorted(d for d, _, c in brute_components(rows, 5, 4, 5) if c == d)
    clean = stages["benchmark_decontamination"](spark, single, sf).cache()
    items = [r.text.split() for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    leaky = {r.doc_id for r in single.collect() if any(" ".join(w) in " ".join(r.text.split()) for w in items)}
    assert leaky and {r.doc_id for r in single.collect()} - {r.doc_id for r in clean.collect()} == leaky
    mixed = stages["source_mixing"](spark, clean, sf).cache()
    from revidx.llm.mixing import mix

    plan = mix(clean).collect()
    check_mix(clean.collect(), plan)
    copies = {r["doc_id"]: r["count"] for r in mixed.groupBy("doc_id").count().collect()}
    assert copies == {r.doc_id: r.copies for r in plan if r.copies}
    out = stages["token_id_output"](spark, mixed, sf).orderBy("start").collect()
    rows = [(r.doc_id, r.text) for r in mixed.orderBy("doc_id").collect()]
    assert [tuple(r) for r in out] == brute_tokens(rows)


def test_empty_documents(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").limit(0)
    for _, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, "/root/testdata/sf0.001")
    assert docs.count() == 0 and language_id.UNDETERMINED == "und"


def test_repeated_rows_and_keys(spark):
    text = " ".join(f"w{i}" for i in range(40))
    rows = [(1, text, "en", "a", 1), (1, text, "en", "a", 1), (1, "quite another text that has its own words in it", "en", "a", 1), (2, text + " more", "en", "b", 1), (3, None, None, None, None), (3, None, None, None, None), (None, "a text without a key but with words", "en", "a", 1)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint")
    kept = corpus_pipeline.keep_one_of_each(spark, docs, "")
    assert sorted((str(r.doc_id), (r.text or "")[:5]) for r in kept.collect()) == [("1", "quite"), ("1", "w0 w1"), ("3", ""), ("3", ""), ("None", "a tex")]


def test_null_and_shared_ids_are_deduplicated(spark):
    words = [f"w{i}" for i in range(40)]
    text, lone = " ".join(words), " ".join(f"n{i}" for i in range(40))
    rows = [(None, text + " more"), (5, text), (5, text + " other"), (None, lone), (None, lone + " end"), (None, lone), (5, lone.replace("n", "m")), (6, "short text of a few words"), (None, "  "), (None, "  ")]
    docs = spark.createDataFrame([(i, t, "en", "a", 1) for i, t in rows], "doc_id bigint, text string, lang string, source string, n_chars bigint")
    kept = [(r.doc_id, r.text) for r in corpus_pipeline.keep_one_of_each(spark, docs, "").collect()]
    assert len([x for x in kept if "w0" in x[1].split()]) == 1 and len([x for x in kept if "n0" in x[1].split()]) == 1
    assert [x[0] for x in kept if "w0" in x[1].split()] == [5]
    assert sorted(str(x[0]) for x in kept) == ["5", "5", "6", "None", "None", "None"]


def test_mixing_gives_every_row_its_copies(spark):
    from revidx.llm.mixing import mix

    rows = [(None, "no key " * 5, "en", "a", 1), (None, "no source " * 3, "en", None, 1), (None, None, "en", "b", 0), *[(7, "one two three " * 4, lang, "a", 1) for lang in ("en", "en", "fr", "de", None)]]
    rows += [(7, "one two three " * 4, "en", "b", 1), *[(8, "x y", "en", "b", 1)] * 4, *[(i, "some words " * (i % 9 + 1), "en", "ab"[i % 2], 1) for i in range(20, 60)]]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint")
    plan = mix(docs).collect()
    want, got = {}, {}
    for r in plan:
        want[r.doc_id, r.source, r.size] = want.get((r.doc_id, r.source, r.size), 0) + r.copies
    mixed = corpus_pipeline.mix_sources(spark, docs, "").collect()
    for r in mixed:
        key = (r.doc_id, r.source, len((r.text or "").split()))
        got[key] = got.get(key, 0) + 1
    assert got == {k: n for k, n in want.items() if n} and None in {k[0] for k in got}
    each = [sum(r.doc_id == 7 and r.source == "a" and r.lang == x for r in mixed) for x in ("fr", "de", None)]
    assert max(each) - min(each) <= 1


def test_later_stages_keep_rows_without_ids(spark):
    item = spark.read.parquet("/root/testdata/sf0.001/benchmark.parquet").first().text
    rows = [(None, f"words before {item} words after", "en", "a", 1), (None, "clean words of its own", "en", "a", 1), (None, "clean words of its own", "en", "a", 1), (4, item, "en", "b", 1), (4, "other words", "en", "b", 1)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint")
    clean = corpus_pipeline.drop_contaminated(spark, docs, "/root/testdata/sf0.001")
    assert sorted((str(r.doc_id), r.text) for r in clean.collect()) == [("4", "other words"), ("None", "clean words of its own"), ("None", "clean words of its own")]
    out = corpus_pipeline.write_token_ids(spark, clean, "").orderBy("start").collect()
    assert [r.doc_id for r in out] == [None, None, 4] and [r.start for r in out] == [0, out[0].n_tokens, 2 * out[0].n_tokens]


def test_token_ids_are_made_of_small_cuts(spark, monkeypatch):
    from pyspark.sql import functions as F

    from revidx.llm import token_output

    cuts = token_output.text_blocks

    def small_cuts(batch, column, *most):
        for block in cuts(batch, column, *most):
            assert block.num_rows == 1 or block.nbytes < 3_000_000, block.nbytes
            yield block

    monkeypatch.setattr(token_output, "text_blocks", small_cuts)
    docs = spark.range(200, numPartitions=1).select(F.col("id").alias("doc_id"), F.concat(F.col("id").cast("string"), F.repeat(F.lit(" word"), 24_000)).alias("text"))
    out = corpus_pipeline.write_token_ids(spark, docs, "").collect()
    assert sorted(r.doc_id for r in out) == list(range(200)) and all(r.n_tokens > 24_000 for r in out)
