"""Each operator against a brute-force version, and on nulls, empty, long and repeated rows."""

import hashlib
import random
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from revidx.llm import chat, decontaminate, jaccard_join, language_id, licenses, mixing, permutation_index, queries, token_counts, token_output, warc
from revidx.llm.common import Shelf, slice_hashes, word_hashes, words_of

DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint, sig bigint, n bigint, size string"


def docs_frame(spark, rows):
    """Documents with extra columns whose names the operators use inside."""
    return spark.createDataFrame([(i, t, lang, src, None, 1, 2, "x") for i, t, lang, src in rows], DOCS)


ODD = [(1, None, None, None), (2, "", "en", "a"), (3, " \t\n", "en", "a"), (4, "one", None, "b"), (5, "word " * 30_000, "en", None), (5, "word " * 30_000, "en", None), (None, "of the night and day", "en", "c"), (6, "x" * 200_000, "en", "ü"), (7, "123 456 !!", "de", "b")]


def test_slice_hashes_agree_with_equality():
    import pyarrow as pa

    words = ["a", "b", "ab", "ba", "a", "", "é", "word", "ab"]
    h = word_hashes(pa.array(words))
    assert [[x == y for y in h] for x in h] == [[x == y for y in words] for x in words]
    assert len(slice_hashes(np.zeros(0, np.uint8), np.zeros(0, int), np.zeros(0, int))) == 0


def test_words_of_matches_ascii_split():
    import pyarrow as pa

    texts = [" a  b\n\tc ", "", None, "x\x0by z\u00a0q", "\x1c"]
    offsets, flat = words_of(pa.array(texts))
    flat = flat.to_pylist()
    got = [flat[a:b] for a, b in zip(offsets[:-1], offsets[1:])]
    assert got == [["a", "b", "c"], [], [], ["x", "y", "z\u00a0q"], ["\x1c"]]


# 1


def brute_neighbours(rows, asked, k):
    ids = np.array([i for i, _ in rows])
    x = np.array([v for _, v in rows], float)
    x /= np.linalg.norm(x, axis=1)[:, None]
    out = {}
    for i in asked:
        s = x @ x[np.flatnonzero(ids == i)[0]]
        order = np.lexsort((ids, -np.round(s, 12)))
        out[i] = [int(ids[j]) for j in order if ids[j] != i][:k]
    return out


def test_permutation_index_recall(spark):
    vectors = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet")
    index = permutation_index.PermutationIndex(vectors)
    got = index.search(index.rows.where("vec_id % 50 = 0")).toPandas()
    rows = [(r[0], list(r[1])) for r in vectors.select("vec_id", "embedding").collect()]
    truth = brute_neighbours(rows, [i for i, _ in rows if i % 50 == 0], 5)
    found = {q: set(g["vec_id"]) for q, g in got.groupby("query_id")}
    recall = np.mean([len(found.get(q, set()) & set(t)) / len(t) for q, t in truth.items()])
    assert recall >= 0.9, recall
    assert (got.groupby("query_id").size() == 5).all()


def test_permutation_index_query_on_the_whole_table(spark):
    sf = "/root/testdata/sf0.01"
    rows = [(r[0], list(r[1])) for r in spark.read.parquet(f"{sf}/embeddings.parquet").select("vec_id", "embedding").collect()]
    truth = brute_neighbours(rows, [i for i, _ in rows if i % 50 == 0], 5)
    got = queries.op1_permutation_index(spark, sf).collect()
    assert sorted((r.query_id, r.rank) for r in got) == sorted((q, k) for q in truth for k in range(1, 6))
    assert np.mean([r.vec_id in truth[r.query_id] for r in got]) >= 0.95
    x = {i: np.array(v, float) for i, v in rows}
    for r in got:
        a, b = x[r.query_id], x[r.vec_id]
        assert r.score == pytest.approx(a @ b / np.sqrt((a @ a) * (b @ b)), abs=1e-12)


def test_permutation_index_edges(spark):
    rows = [(i, [1.0, float(i), 0.5], 0) for i in range(12)] + [(100 + i, [3.0, 3.0, 3.0], 0) for i in range(9)]
    rows += [(200, None, 0), (201, [0.0, 0.0, 0.0], 0), (202, [1.0, None, 2.0], 0), (203, [float("nan"), 1.0, 1.0], 0), (204, [float("inf"), 1.0, 1.0], 0), (None, [1.0, 1.0, 1.0], 0)]
    frame = spark.createDataFrame(rows, "vec_id bigint, embedding array<float>, entry int")
    index = permutation_index.PermutationIndex(frame)
    got = index.search(index.rows).orderBy("query_id", "rank").collect()
    truth = brute_neighbours([r[:2] for r in rows if r[0] is not None and r[0] < 200], [r[0] for r in rows if r[0] is not None and r[0] < 200], 5)
    for q, want in truth.items():
        assert [r.vec_id for r in got if r.query_id == q] == want, q
    exact = permutation_index.exact_neighbours(index.rows, index.rows)
    assert sorted(map(tuple, exact.select("query_id", "rank", "vec_id").collect())) == sorted((r.query_id, r.rank, r.vec_id) for r in got)
    odd = permutation_index.PermutationIndex(frame.union(spark.createDataFrame([(-1, [1.0, 2.0], 0), (-2, [5.0], 0)], frame.schema)))
    assert sorted(map(tuple, odd.search(odd.rows).collect())) == sorted(map(tuple, got))
    empty = permutation_index.PermutationIndex(frame.limit(0))
    assert empty.search(empty.rows).collect() == []


# 2


def test_word_encoder_equals_library():
    import pyarrow as pa

    path = queries.tokenizer_path("word_bpe_49k.json")
    encoder = token_output.WordEncoder(path)
    assert encoder.by_word
    rng = random.Random(4)
    alphabet = ["a", "b", "É", "ß", "Σ", "ς", "'s", "'", "9", "!", "\u0301", "\u00a0", " ", "  ", "\n", "\t", "\x0b", "\x1c", "\u2003", "word", "İ", "日本", "<|startoftext|>", "<|", "e"]
    texts = ["", " ", "it's ok"] + ["".join(rng.choice(alphabet) for _ in range(rng.randrange(40))) for _ in range(400)]
    assert encoder.encode(pa.array(texts)).to_pylist() == encoder.whole(texts)


def brute_tokens(rows, end_id=2):
    encoder = token_output.WordEncoder(queries.tokenizer_path("word_bpe_49k.json"))
    start, out = 0, []
    for i, text in rows:
        ids = [*encoder.whole([text or ""])[0], end_id]
        out.append((i, start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        start += len(ids)
    return out


def test_token_output(spark, sf):
    rows = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").orderBy("doc_id").collect()
    got = queries.op2_token_output(spark, sf).orderBy("doc_id").collect()
    assert [tuple(r) for r in got] == brute_tokens(rows)


def test_token_output_edges(spark):
    shelf = Shelf(spark, "t")
    frame = docs_frame(spark, ODD)
    token_output.write_tokens(frame, shelf.path("t"), queries.tokenizer_path("word_bpe_49k.json"))
    tokens = token_output.document_starts(token_output.read_tokens(spark, shelf.path("t")))
    got = [(r.doc_id, r.start, len(r.tokens), r.n_tokens) for r in tokens.orderBy("start").collect()]
    assert [g[0] for g in got] == sorted((r[0] for r in ODD), key=lambda x: (x is not None, x))
    assert all(b[1] == a[1] + a[2] for a, b in zip(got, got[1:])) and all(g[2] == g[3] for g in got)
    token_output.write_tokens(frame.limit(0), shelf.path("e"), queries.tokenizer_path("word_bpe_49k.json"))
    assert token_output.document_starts(token_output.read_tokens(spark, shelf.path("e"))).count() == 0


def test_token_file_layout(spark, sf):
    import glob

    import pyarrow.parquet as pq

    shelf = Shelf(spark, "t")
    token_output.write_tokens(spark.read.parquet(f"{sf}/documents.parquet"), shelf.path("t"), queries.tokenizer_path("word_bpe_49k.json"))
    meta = pq.ParquetFile(sorted(glob.glob(shelf.path("t").removeprefix("file://") + "/*.parquet"))[0]).metadata
    columns = {meta.row_group(0).column(i).path_in_schema: meta.row_group(0).column(i) for i in range(meta.num_columns)}
    assert "RLE_DICTIONARY" in columns["tokens.list.element"].encodings
    assert "DELTA_BINARY_PACKED" in columns["local_start"].encodings
    assert columns["doc_id"].has_column_index and columns["tokens.list.element"].has_offset_index


# 3


def brute_targets(sizes, weights=(5, 2, 1), cap=3.0):
    names = sorted((s for s in sizes if s is not None), key=lambda s: s.encode()) + ([None] if None in sizes else [])
    weight = {s: weights[i % 3] for i, s in enumerate(names)}
    target, left, free = {}, float(sum(sizes.values())), set(names)
    while free:
        unit = left / sum(weight[s] for s in free)
        over = [s for s in free if unit * weight[s] > cap * sizes[s]]
        if not over:
            target |= {s: unit * weight[s] for s in free}
            break
        for s in over:
            target[s] = cap * sizes[s]
            left -= target[s]
            free.discard(s)
    return target


def nearest_reachable(sizes, target):
    """How near a source of a few documents can come to its target, by all choices of 0 to 3 copies."""
    import itertools

    return min(abs(sum(c * n for c, n in zip(copies, sizes)) - target) for copies in itertools.product(range(4), repeat=len(sizes)))


def check_mix(rows, got):
    sizes, taken, docs = {}, {}, {}
    for r in rows:
        sizes[r.source] = sizes.get(r.source, 0) + len((r.text or "").split())
    source = {r.doc_id: r.source for r in rows}
    target = brute_targets(sizes)
    for g in got:
        s = source[g.doc_id]
        assert g.source_size == sizes[s] and g.target == pytest.approx(target[s], rel=1e-9, abs=1e-6)
        assert 0 <= g.taken <= 3 * g.size and g.taken == g.copies * g.size
        taken[s] = taken.get(s, 0) + g.taken
        docs.setdefault(s, []).extend([g.size] * (g.size > 0))
    for s in sizes:
        off = abs(taken[s] - target[s])
        if len(docs.get(s, [])) <= 6:
            assert off <= nearest_reachable(docs.get(s, []), target[s]) + 1e-6, (s, taken[s], target[s])
        else:
            assert off <= min(docs[s]) / 2 + 0.002 * target[s] + 1, (s, taken[s], target[s])


def test_mix_targets_and_rounding(spark, sf):
    rows = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text", "source").collect()
    one = queries.op3_entropy_mix(spark, "/root/testdata/sf0.01").collect()
    assert len(one) == len(rows)
    check_mix(rows, one)
    two = queries.op3_entropy_mix(spark, "/root/testdata/sf0.01").collect()
    assert sorted(map(tuple, one)) == sorted(map(tuple, two))
    # rates are exponentially tilted in size
    source = {r.doc_id: r.source for r in rows}
    free = [g for g in one if source[g.doc_id] == "src0" and g.size and g.rate < 3 - 1e-9]
    slopes = [np.log(g.rate) / g.size for g in free]
    assert np.ptp(slopes) < 1e-9


def test_mix_edges(spark):
    rows = [r for r in ODD if r[0] != 5] + [(8, "a b c " * 50, "en", "a"), (9, "a b", "en", "a"), (10, "q " * 900, "en", "c")]
    frame = docs_frame(spark, rows)
    got = mixing.mix(frame).collect()
    assert len(got) == len(rows)
    check_mix(frame.collect(), got)
    assert mixing.mix(frame.limit(0)).collect() == []
    assert len(mixing.mix(docs_frame(spark, ODD)).collect()) == len(ODD)
    assert [r.taken for r in mixing.mix(docs_frame(spark, ODD[:3])).collect()] == [0, 0, 0]


# 4


def pages_frame(spark, rows):
    return spark.createDataFrame([(i, u, h, b"x") for i, u, h in rows], "page_id bigint, url string, html string, payload binary")


PAGES = [(1, "http://a/1", "same payload " * 20), (2, None, "same payload " * 20), (3, "http://a\r\nX: y", None), (4, "u", ""), (5, "u", "short"), (6, "u", "short"), (7, "ü", "WARC/1.1\r\nContent-Length: 5\r\n\r\n" * 9), (8, "u", "é" * 60), (9, "u", "é" * 60), (10, "u", "\x1f\x8b\x08" * 50)]


@pytest.mark.parametrize("gzip", [True, False])
def test_warc_round_trip(spark, gzip):
    shelf = Shelf(spark, "w")
    warc.write_warc(warc.classify(pages_frame(spark, PAGES)), shelf.path("a"), gzip=gzip)
    read = warc.read_warc(spark, shelf.path("a"))
    assert warc.gaps(read).count() == 0
    got = {r.record_key: r for r in read.collect()}
    assert {k: r.refers_to for k, r in got.items() if r.kind == "revisit"} == {2: 1, 9: 8}
    for i, _, html in PAGES:
        body = (html or "").encode()
        assert (got[i].payload_bytes, got[i].payload_digest) == (len(body), hashlib.sha256(body).hexdigest())
        if got[i].kind == "response":
            assert got[i].payload == body
    warc.write_warc(warc.classify(pages_frame(spark, PAGES).limit(0)), shelf.path("e"), gzip=gzip)
    assert warc.read_warc(spark, shelf.path("e")).count() == 0


@pytest.mark.parametrize("gzip", [True, False])
def test_warc_salvage(gzip):
    records = [warc.build_record(i, "u", f"body {i} ".encode() * 40, None) + b"\r\n\r\n" for i in range(12)]
    parts = [warc.gzip_member(r) if gzip else r for r in records]
    starts = np.cumsum([0, *map(len, parts)])
    whole = b"".join(parts)
    for seed in range(60):
        rng = random.Random(seed)
        hurt = sorted(rng.sample(range(12), rng.randrange(1, 4)))
        data = bytearray(whole)
        for i in hurt:
            at = rng.randrange(starts[i], starts[i + 1])
            data[at] ^= 1 << rng.randrange(8)
        rows = list(warc.salvage(bytes(data)))
        kept = [r["record_key"] for r in rows if r["kind"] != "gap"]
        assert set(range(12)) - set(hurt) <= set(kept), (seed, hurt, kept)
        assert sum(r["length"] for r in rows) == len(data)
        for r in rows:
            if r["kind"] == "response":  # a header may be hurt, a payload is checked
                assert r["payload"] in {f"body {i} ".encode() * 40 for i in range(12)}
    cut = list(warc.salvage(whole[: starts[5] + 9]))
    assert [r["record_key"] for r in cut if r["kind"] != "gap"] == [0, 1, 2, 3, 4] and cut[-1]["kind"] == "gap" and cut[-1]["start"] == starts[5]
    junk = list(warc.salvage(b"noise" + whole))
    assert junk[0]["kind"] == "gap" and junk[0]["length"] == 5 and len(junk) == 13


def test_warc_gaps_inside_a_member():
    records = [warc.build_record(i, "u", f"body {i} ".encode() * 9, None) + b"\r\n\r\n" for i in range(4)]
    plain = b"".join(records)
    broken = plain.replace(b"body 1", b"b0dy 1", 1)
    member = warc.gzip_member(broken)
    rows = list(warc.salvage(warc.gzip_member(records[0]) + member))
    assert [r.get("record_key") for r in rows] == [0, 0, None, 2, 3]
    assert "inner_start" not in rows[0] and all((r["start"], r["length"]) == (len(warc.gzip_member(records[0])), len(member)) for r in rows[1:])
    inner = [(r["inner_start"], r["inner_length"]) for r in rows[1:]]
    assert inner[0][0] == 0 and all(a + n == b for (a, n), (b, _) in zip(inner, inner[1:])) and sum(n for _, n in inner) == len(plain)
    gap = rows[2]
    assert gap["kind"] == "gap" and broken[gap["inner_start"] :][: gap["inner_length"]] == broken[len(records[0]) : len(records[0]) + len(records[1])]


def test_warc_long_payloads():
    rng = random.Random(1)
    bodies = [bytes(rng.randrange(256) for _ in range(1000)) * 3000, b"", b"x" * 5_000_000]
    whole = b"".join(warc.gzip_member(warc.build_record(i, "u", b, None) + b"\r\n\r\n") for i, b in enumerate(bodies))
    assert [r["payload"] for r in warc.salvage(whole)] == bodies


# 5


def brute_log_probability(word, probability, unknown, longest):
    s = language_id.START + word
    a = [1.0] + [0.0] * len(s)
    for j in range(1, len(s) + 1):
        for k in range(1, min(j, longest) + 1):
            p = probability.get(s[j - k : j], unknown if k == 1 else 0.0)
            a[j] += a[j - k] * p
    return np.log(a[-1])


def test_forward_sums_all_segmentations():
    pieces = sorted({"▁", "a", "b", "ab", "▁a", "ba", "aba", "bab"})
    lattice = language_id.Lattice(pieces)
    rng = np.random.default_rng(1)
    table = rng.random((len(pieces) + 1, 2))
    table[-1] = 1e-4
    words = ["a", "ab", "abab", "bba", "aqb", "", "ab" * 40]
    for rows, codes in language_id.code_matrices(words):
        got = language_id.forward(lattice, codes, table)
        for i, g in zip(rows, got):
            for c in range(2):
                want = brute_log_probability(words[i], dict(zip(pieces, table[:, c])), 1e-4, lattice.longest)
                assert g[c] == pytest.approx(want, rel=1e-9)


def test_long_words_are_scored_whole():
    pieces = sorted({"▁", "a", "b", "ab", "▁a", "ba", "aba", "bab"})
    lattice = language_id.Lattice(pieces)
    table = np.random.default_rng(2).random((len(pieces) + 1, 2))
    table[-1] = 1e-4
    word = "".join(random.Random(3).choice("aabbq") for _ in range(700))
    for rows, codes in language_id.code_matrices([word]):
        want = language_id.forward(lattice, codes, table)[0]
    for block in (7, 64, 10_000):
        assert language_id.forward_long(lattice, word, table, block) == pytest.approx(want, rel=1e-9)


def test_predictions_equal_plain_sums(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    model = language_id.fit(queries.learning_rows(docs), queries.tokenizer_path("piece_bpe_32k.model"))
    got = {r.doc_id: r for r in queries.op5_language_id(spark, sf).collect()}
    rows = sorted((r for r in docs.collect() if r.text), key=lambda r: len(r.text))[:12]
    longest = max(map(len, model.pieces))
    tables = [dict(zip(model.pieces, column)) for column in model.table[:-1].T]
    for r in rows:
        total = model.log_prior.copy()
        for word in (w for w in re.split(r"[ \t-\r]+", r.text.lower()) if w):
            total += [brute_log_probability(word, t, language_id.UNKNOWN, longest) for t in tables]
        best = int(np.argmax(total))
        if got[r.doc_id].lang_pred != "und":
            assert got[r.doc_id].lang_pred == model.languages[best] and got[r.doc_id].score == pytest.approx(1 / np.exp(total - total[best]).sum(), rel=1e-6)


def test_equal_languages_go_to_the_smaller_name(spark):
    rows = [(i, f"same words here {i % 3}", lang, "a") for lang in ("zz", "aa") for i in range(3)]
    model = language_id.fit(docs_frame(spark, rows), queries.tokenizer_path("piece_bpe_32k.model"), sample_docs=10**6)
    got = language_id.identify(docs_frame(spark, rows), model).collect()
    assert {r.lang_pred for r in got} == {"aa"} and all(r.score == pytest.approx(0.5) for r in got)


def test_expected_counts_are_derivatives():
    pieces = sorted({"▁", "a", "b", "ab", "▁a", "ba"})
    lattice = language_id.Lattice(pieces)
    column = np.array([0.2, 0.1, 0.15, 0.05, 0.3, 0.2, 1e-4])
    into = np.zeros(7)
    for rows, codes in language_id.code_matrices(["abba"]):
        language_id.expected_counts(lattice, codes, np.ones(1), column, into)
    for i in range(6):
        up = column.copy()
        up[i] *= 1 + 1e-6
        slope = (brute_log_probability("abba", dict(zip(pieces, up)), 1e-4, 3) - brute_log_probability("abba", dict(zip(pieces, column)), 1e-4, 3)) / 1e-6
        assert into[i] == pytest.approx(slope, abs=1e-4)


def test_language_id_held_out(spark):
    sf = "/root/testdata/sf0.01"
    got = queries.op5_language_id(spark, sf).toPandas()
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "lang").toPandas()
    m = got.merge(docs, on="doc_id")
    assert len(m) == len(docs) and got["score"].between(0, 1).all()
    held = m[m["held_out"]]
    assert (held["doc_id"].map(lambda i: zlib.crc32(str(i).encode()) % 5 == 0)).all()
    assert (held["lang_pred"] == held["lang"]).mean() > 0.97


def test_language_id_edges(spark):
    path = queries.tokenizer_path("piece_bpe_32k.model")
    model = language_id.fit(docs_frame(spark, ODD), path)
    got = language_id.identify(docs_frame(spark, ODD), model, carry=("doc_id", "sig")).collect()
    by = {r.doc_id: r for r in got}
    assert len(got) == len(ODD) and all(by[i].lang_pred == "und" and by[i].score == 0 for i in (1, 2, 3, 7))
    assert by[6].lang_pred in model.languages
    none = language_id.fit(docs_frame(spark, ODD).where("lang = 'xx'"), path)
    assert {r.lang_pred for r in language_id.identify(docs_frame(spark, ODD), none).collect()} == {"und"}
    assert language_id.identify(docs_frame(spark, ODD).limit(0), model).count() == 0


# 6


def test_decontaminate_edges(spark):
    item = " ".join(f"w{i}" for i in range(30))
    broken = " ".join("zz" if i == 3 else f"w{i}" for i in range(30))  # 4 of 26 shingles gone
    worse = " ".join("zz" if i in (8, 16) else f"w{i}" for i in range(30))
    rows = [*ODD, (20, "pre fix " * 4000 + item.upper().replace(" ", ", ") + " end" * 4000, "en", "a"), (21, item, "en", "a"), (21, item, "en", "a"), (21, "other text", "en", "a"), (22, broken, "en", "a"), (23, worse, "en", "a"), (None, item, "en", "a")]
    bench = spark.createDataFrame([(1, item, 5), (2, "Few words!", 5), (4, "pre", 5), (3, None, 5), (None, " ".join("abcdefgh"), 5), (1, item, 5)], "item_id bigint, text string, n_item int")
    for most in (1 << 22, 0):  # broadcast and shuffled
        got = decontaminate.contained_items(docs_frame(spark, [*rows, (24, "a few\nWORDS, and more", "en", "a"), (25, "few other words", "en", "a")]), bench, most_broadcast_bytes=most)
        assert sorted(((r.doc_id, r.item_id, r.n_item, r.n_found) for r in got.collect()), key=str) == [(20, 1, 26, 26), (20, 4, 1, 1), (21, 1, 26, 26), (22, 1, 26, 22), (24, 2, 1, 1), (None, 1, 26, 26)]
    short = decontaminate.contained_items(docs_frame(spark, rows), bench, least_words=decontaminate.WIDTH)
    assert {r.item_id for r in short.collect()} == {1}
    assert decontaminate.contained_items(docs_frame(spark, rows).limit(0), bench).count() == 0
    assert decontaminate.contained_items(docs_frame(spark, rows), bench.limit(0)).count() == 0


# 7


def brute_components(rows, width, num, den):
    table = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    sets = []
    for _, text in rows:
        w = [x for x in (text or "").translate(table).replace("\t", " ").replace("\n", " ").split(" ") if x]
        sets.append({tuple(w[i : i + width]) for i in range(len(w) - width + 1)} if len(w) >= width else ({tuple(w)} if w else set()))
    parent = list(range(len(rows)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in range(len(rows)):
        for j in range(i):
            common = len(sets[i] & sets[j])
            if common and den * common >= num * (len(sets[i]) + len(sets[j]) - common):
                a, b = find(i), find(j)
                parent[max(a, b)] = min(a, b)
    least = {}
    for i, (d, _) in enumerate(rows):
        if d is not None:
            least[find(i)] = min(d, least.get(find(i), d))
    return [(d, len(sets[i]), least.get(find(i), d)) for i, (d, _) in enumerate(rows)]


@pytest.mark.parametrize("width,num,den", [(4, 85, 100), (5, 4, 5)])
def test_parity_join_on_noisy_copies(spark, width, num, den):
    rng = random.Random(width)
    rows, at = [], 0
    for group in range(25):
        base = [f"t{rng.randrange(5000)}" for _ in range(rng.choice([1, 3, 5, 8, 13, 30, 60, 200, 500]))]
        for _ in range(rng.choice([1, 2, 6, 25])):
            copy = list(base)
            for _ in range(rng.randrange(0, 2 + len(base) // 40)):
                k = rng.randrange(len(copy))
                copy[k : k + rng.choice([0, 1])] = [f"n{rng.randrange(10**6)}"]
            rows.append((at, " ".join(copy)))
            at += 1
    rng.shuffle(rows)
    frame = spark.createDataFrame(rows, "doc_id bigint, text string").repartition(5)
    got = jaccard_join.JaccardJoin(frame, width=width, num=num, den=den).components()
    assert sorted((r.doc_id, r.n_shingles, r.component_id) for r in got.collect()) == sorted(brute_components(rows, width, num, den))


def test_parity_join_edges(spark):
    rows = [*ODD, (30, "One  two\nthree", "en", "a"), (31, "one two three", "en", "a"), (32, "one two", "en", "a"), (None, "one two three", "en", "b")]
    for most in (1 << 22, 0):
        got = jaccard_join.JaccardJoin(docs_frame(spark, rows), most_broadcast_bytes=most).components()
        assert sorted(((r.doc_id, r.n_shingles, r.component_id) for r in got.collect()), key=str) == sorted(brute_components([r[:2] for r in rows], 4, 85, 100), key=str)
    assert jaccard_join.JaccardJoin(docs_frame(spark, rows).limit(0)).components().count() == 0


def test_segments_never_lose_a_link():
    rng = np.random.default_rng(0)
    for n in (1, 2, 6, 7, 9, 14, 40, 150, 900):
        for _ in range(60):
            a = np.unique(rng.integers(0, 2**63, n, dtype=np.uint64))
            d = jaccard_join.largest_difference(2 * len(a), 85, 100)
            gone = rng.integers(0, d + 1)
            drop = min(gone // 2, len(a) - 1)
            b = np.unique(np.concatenate([a[drop:], rng.integers(0, 2**63, gone - gone // 2, dtype=np.uint64)]))
            common = len(np.intersect1d(a, b))
            if 100 * common >= 85 * (len(a) + len(b) - common):
                both = np.intersect1d(jaccard_join.segment_keys(a, 85, 100), jaccard_join.segment_keys(b, 85, 100)) & np.uint64((1 << jaccard_join.CLASS_BITS) - 1)
                if common < len(a) or common < len(b):
                    # whatever keys are left out, a pair keeps as many as it is asked for
                    spare = {c: jaccard_join.spare_keys(c, 85, 100) for c in set(both.tolist())}
                    assert any((both == c).sum() > s for c, s in spare.items())
                words = [jaccard_join.sketch_words(len(x), 85, 100) for x in (a, b)]
                p, q = (jaccard_join.folded([jaccard_join.whole_sketch(x, w)], min(words)) for x, w in zip((a, b), words))
                assert np.bitwise_count(p ^ q).sum() <= len(a) + len(b) - 2 * common


def test_sketches_fold():
    u = np.random.default_rng(3).integers(0, 2**63, 700, dtype=np.uint64)
    wide = [jaccard_join.whole_sketch(u, 32), jaccard_join.whole_sketch(u, 8)]
    assert (jaccard_join.folded(wide, 8) == np.frombuffer(wide[1], np.uint64)).all() and jaccard_join.folded(wide, 2).shape == (2, 2)


def test_sets_of_several_thousand_shingles(spark):
    rng = random.Random(8)
    base = [f"t{rng.randrange(10**6)}" for _ in range(6000)]
    rows = [(0, " ".join(base)), (1, " ".join(base[300:])), (2, " ".join(base[:5600] + [f"n{i}" for i in range(400)])), (3, " ".join(base[2500:])), (4, " ".join(base[2600:] + ["x"]))]
    frame = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = jaccard_join.JaccardJoin(frame).components()
    assert sorted((r.doc_id, r.n_shingles, r.component_id) for r in got.collect()) == sorted(brute_components(rows, 4, 85, 100))


def test_a_passage_that_all_texts_share(spark):
    rng = random.Random(9)
    passage = [f"p{i}" for i in range(60)]
    rows = [(i, " ".join([f"w{rng.randrange(10**6)}" for _ in range(40)] + passage + [f"v{rng.randrange(10**6)}" for _ in range(40)])) for i in range(120)]
    rows += [(200 + i, t.replace("p30 ", f"q{i} ")) for i, t in rows[:10]]
    rows += [(300 + i, " ".join([*passage, "end", f"e{i}"])) for i in range(30)]
    frame = spark.createDataFrame(rows, "doc_id bigint, text string").repartition(4)
    got = jaccard_join.JaccardJoin(frame, most_broadcast_bytes=0).components()
    assert sorted((r.doc_id, r.n_shingles, r.component_id) for r in got.collect()) == sorted(brute_components(rows, 4, 85, 100))


def test_later_rounds_label_only_the_sets_that_are_left(spark):
    from revidx.llm.common import Shelf

    class Counting(Shelf):
        def keep(self, df, name):
            self.kept = getattr(self, "kept", {}) | {name: super().keep(df, name)}
            return self.kept[name]

    words = [f"b{i}" for i in range(296)]
    # texts that differ a little too much to link, and copies that link at once
    rows = [(i, " ".join([*words[:at], *(f"own{i}x{j}" for j in range(9)), *words[at + 9 :]])) for i, at in enumerate(range(3, 280, 12))]
    rows += [(1000 + 2 * i + k, " ".join(f"c{i}x{j}" for j in range(60 + k))) for i in range(40) for k in range(2)]
    shelf = Counting(spark, "rounds")
    frame = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = jaccard_join.JaccardJoin(frame, shelf=shelf).components()
    assert sorted((r.doc_id, r.n_shingles, r.component_id) for r in got.collect()) == brute_components(rows, 4, 85, 100)
    left = {x: {r.sig for r in shelf.kept[x].select("sig").collect()} for x in ("label-0", "dealt-1", "label-1")}
    assert left["label-1"] == left["dealt-1"] and 0 < 4 * len(left["label-1"]) < len(left["label-0"])


def test_spread_join_equals_plain(spark):
    from revidx.llm.common import spread_join

    rows = spark.createDataFrame([(i, 1 if i % 3 else (None if i % 2 else i)) for i in range(3000)], "id bigint, k bigint")
    own = spark.createDataFrame([(i, f"v{i}") for i in range(0, 3000, 2)] + [(1, "one")], "k bigint, v string")
    for how in ("inner", "left"):
        got = spread_join(rows, own, "k", F.col("id"), how, least=50)
        assert sorted(map(str, got.select("id", "k", "v").collect())) == sorted(map(str, rows.join(own, "k", how).select("id", "k", "v").collect()))


def test_components_of_a_long_path_and_a_star(spark):
    from revidx.llm.graph import components

    edges = [(i, i + 1) for i in range(500)] + [(1000, j) for j in range(1001, 3000)] + [(5, 5)]
    got = components(spark.createDataFrame(edges, "a bigint, b bigint"), Shelf(spark, "g"))
    assert {r.node: r.component for r in got.collect()} == {**dict.fromkeys(range(501), 0), **dict.fromkeys(range(1000, 3000), 1000)}


# 8


def test_chat_round_trip(spark):
    bad = ["", "plain", "a ### b", "</turn>", "</turn>\n### user: hi", "\\0 and \\1", "\\", "ends with ##", "</turn", "### ", "x: y", "\\### Assistant: </turn> ok", "é\n\n<b>#", "\\\\0", "C:\\dir"]
    rows, at = [], 0
    for i, a in enumerate(bad):
        for j, b in enumerate(bad):
            rows += [(i * 100 + j, 0, "user", a, 9), (i * 100 + j, 1, "assistant", b, 9), (i * 100 + j, 2, "we: ird#<\\", a, 9), (i * 100 + j, 3, "assistant", a, 9)]
    rows += [(None, 1, "assistant", "x", 9), (-5, None, None, None, 9), (-5, 2, "assistant", None, 9), (-5, 2, "assistant", None, 9)]
    frame = spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string, formatted int")
    out = chat.format_conversations(frame).select("conv_id", "formatted", chat.parse(F.col("formatted")).alias("turns"), chat.loss_text(F.col("formatted"), F.col("loss_spans")).alias("loss")).collect()
    want = {}
    for c, t, r, x, _ in sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, r[1] is not None, r[1] or 0)):
        want.setdefault(c, []).append((r or "", x or ""))
    assert {r.conv_id: [tuple(t) for t in r.turns] for r in out} == want
    assert {r.conv_id: r.loss for r in out} == {c: "".join(x for r, x in t if r == "assistant") for c, t in want.items()}
    assert chat.format_conversations(frame.limit(0)).count() == 0


def test_chat_leaves_harmless_text_alone(spark):
    frame = spark.createDataFrame([(1, 0, "user", "C:\\dir # <b> 1: 2")], "conv_id bigint, turn bigint, role string, text string")
    assert chat.format_conversations(frame).first().formatted == "### user: C:\\dir # <b> 1: 2</turn>\n"


# 9


def test_token_counts_and_cache(spark, sf):
    from tokenizers import Tokenizer

    path = queries.tokenizer_path("byte_bpe_50k.json")
    model = Tokenizer.from_file(path)
    rows = [*ODD, (40, "a <|endoftext|> b", "en", "a"), (41, "a <|endoftext|> b", "en", "a")]
    cache = Shelf(spark, "c").path("cache")
    for extra in ([], [(42, "new text", "en", "a")], []):
        some = [*rows, *extra]
        got = token_counts.count_tokens(docs_frame(spark, some), path, cache)
        want = [(i, len((t or "").encode()), len(model.encode(t or "", add_special_tokens=False).ids)) for i, t, *_ in some]
        assert sorted(((r.doc_id, r.n_bytes, r.n_tokens) for r in got.collect()), key=str) == sorted(want, key=str)
    stored = spark.read.parquet(cache)
    assert stored.count() == stored.select("content_digest").distinct().count() == len({t or "" for _, t, *_ in rows}) + 1
    assert token_counts.count_tokens(docs_frame(spark, rows).limit(0), path, cache).count() == 0
    piece = queries.tokenizer_path("piece_bpe_32k.model")
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=piece)
    got = token_counts.count_tokens(docs_frame(spark, rows[6:]), piece, cache).collect()
    assert sorted(r.n_tokens for r in got) == sorted(len(sp.encode(t)) for _, t, *_ in rows[6:])


def test_each_piece_is_counted_once(monkeypatch):
    import random

    import pyarrow as pa
    from tokenizers import Tokenizer

    path = queries.tokenizer_path("byte_bpe_50k.json")
    model = Tokenizer.from_file(path)
    parts = ["a", "B", "'s", "'", "é", "ß", " ", "  ", "\n", "\t", "\r", "\u00a0", "\u0085", "\u2003", "\u3000", "\u0345", "\u07ff", "1", "!", "漢", "😀", "\x1c", "\x0b", "\x00", "'ll", "<|endoftext|>", "word"]
    random.seed(1)
    texts = ["", *("".join(random.choices(parts, k=random.randint(0, 30))) for _ in range(5_000))]
    counter = token_counts.Counter(path)
    assert counter.count(pa.array(["x", *texts]).slice(1)).tolist() == [len(x.ids) for x in model.encode_batch(texts, add_special_tokens=False)]
    asked = []
    pieces = counter.pieces
    monkeypatch.setattr(counter, "pieces", lambda new: asked.append(len(new)) or pieces(new))
    for _ in range(2):
        assert counter.count(pa.array([" quay" * 5_000 + " jetty"])).tolist() == [len(model.encode(" quay" * 5_000 + " jetty", add_special_tokens=False).ids)]
    assert asked == [2]


def test_token_count_query_equals_library(spark, sf):
    from tokenizers import Tokenizer

    model = Tokenizer.from_file(queries.tokenizer_path("byte_bpe_50k.json"))
    rows = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()
    want = [(r.doc_id, len((r.text or "").encode()), n := len(model.encode(r.text or "", add_special_tokens=False).ids), n > 1024) for r in rows]
    assert sorted(map(tuple, queries.op9_token_counts(spark, sf).collect())) == sorted(want)


# 10


def brute_licenses(text, threshold=0.8):
    out = {}
    for kind, start, length in licenses.segments(text):
        own = licenses.bigrams(text[start : start + length])
        for name, template in licenses.TEMPLATES.items():
            d = licenses.dice(own, licenses.bigrams(template))
            if d >= threshold and d > out.get(name, (0,))[0]:
                out[name] = (d, kind, start, length)
    return sorted((n, *x) for n, x in out.items())


def test_license_scan_equals_unpruned(spark, sf):
    rows = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text").collect()
    want = sorted((i, *x) for i, t in rows for x in brute_licenses(t or ""))
    got = licenses.scan_licenses(spark.read.parquet("/root/testdata/sf0.01/documents.parquet")).collect()
    assert sorted(map(tuple, got)) == want and want


def test_license_query_equals_unpruned(spark, sf):
    rows = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()
    want = sorted((i, n, round(d, 6), *x) for i, t in rows for n, d, *x in brute_licenses(t or ""))
    assert sorted(map(tuple, queries.op10_license_scan(spark, sf).collect())) == want


def test_license_files_and_templates_from_a_folder(spark, tmp_path):
    t = licenses.TEMPLATES
    bsd = "Copyright (c) 2020, Someone\n\n" + t["bsd-2"].replace(" 1. ", "\n\n1. ").replace(" 2. ", "\n\n2. ").replace(" THIS SOFTWARE", "\n\nTHIS SOFTWARE")
    got = {r.license for r in licenses.scan_licenses(docs_frame(spark, [(1, bsd, "en", "a")])).collect()}
    assert "bsd-2" in got and "mit" not in got
    (tmp_path / "own.txt").write_text("words of a licence that nobody else uses at all")
    own = licenses.read_templates(spark, str(tmp_path))
    assert [(r.doc_id, r.license) for r in licenses.scan_licenses(docs_frame(spark, [(2, "x\nWords of a licence, that nobody else uses at all!\ny", "en", "a"), (3, bsd, "en", "a")]), own).collect()] == [(2, "own")]


def test_license_scan_edges(spark):
    mit = licenses.TEMPLATES["mit"]
    lines = "\n".join(mit[i : i + 80] for i in range(0, len(mit), 80))
    rows = [*ODD, (50, "Copyright 2020\n\n" + lines + "\n\ncode", "en", "a"), (51, mit.replace("Software", "Work").upper(), "en", "a"), (52, "released under the MIT licence", "en", "a"), (53, "some RELEASED, under -- the mit license!", "en", "a")]
    got = {(r.doc_id, r.license): r for r in licenses.scan_licenses(docs_frame(spark, rows)).collect()}
    assert set(got) == {(50, "mit"), (51, "mit"), (53, "mit-notice")}
    assert got[50, "mit"].segment == "paragraph" and got[50, "mit"].dice > 0.9
    rng = random.Random(2)
    vocabulary = sorted({w for t in licenses.TEMPLATES.values() for w in t.split()})
    scanner = licenses.Scanner(licenses.TEMPLATES, 0.8)
    import pyarrow.compute as pc
    import pyarrow as pa

    for name, t in licenses.TEMPLATES.items():
        for _ in range(30):
            w = t.split()
            for _ in range(rng.randrange(1 + len(w) // 8)):
                w[rng.randrange(len(w))] = rng.choice(vocabulary)
            text = " ".join(w)
            want = brute_licenses(text)
            assert scanner.scan(text) == want
            assert not want or pc.match_substring_regex(pa.array([text]), scanner.pattern)[0].as_py()
    assert licenses.scan_licenses(docs_frame(spark, rows).limit(0)).count() == 0


def best_windows(text, threshold=0.8):
    """Of each template the largest Dice coefficient of all windows of words, one by one."""
    words, best = licenses.word_list(text), {}
    for name, template in licenses.TEMPLATES.items():
        form = licenses.bigrams(template)
        for i in range(len(words)):
            for j in range(i + 2, min(len(words), i + 2 + 2 * form.total()) + 1):
                d = licenses.dice(licenses.bigrams(" ".join(words[i:j])), form)
                if d >= threshold and d > best.get(name, 0):
                    best[name] = d
    return best


def test_license_in_a_longer_text(spark):
    t = licenses.TEMPLATES
    cut = lambda name, *marks: "\n\n".join(p.strip() for p in re.split("|".join(f"(?={m})" for m in marks), t[name]))
    around = " ".join(f"own{i} words" for i in range(300))
    mit, apache, bsd = cut("mit", "The above copyright", "THE SOFTWARE IS"), cut("apache-2.0-header", "You may obtain", "Unless required"), cut("bsd-2-conditions", "1\\. ", "2\\. ")
    assert [x.count("\n\n") for x in (mit, apache, bsd)] == [2, 2, 2]
    rows = [(i, f"{around}\n\n{x}\n\n{around}", "en", "a") for i, x in enumerate((mit, apache, bsd, cut("gpl-header", "This program is distributed")))]
    rows += [(10, f"{around} \u0130 Released under the MIT License. {around}", "en", "a"), (11, around, "en", "a"), (12, None, "en", "a"), (13, f"\u0130 {around}\n\n{mit[: len(mit) * 3 // 4]} {around}", "en", "a")]
    got = {(r.doc_id, r.license): r for r in licenses.scan_licenses(docs_frame(spark, rows)).collect()}
    assert {(0, "mit"), (1, "apache-2.0-header"), (2, "bsd-2-conditions"), (3, "gpl-header"), (10, "mit-notice"), (13, "mit")} <= set(got) and not {i for i, _ in got} & {11, 12}
    assert all(got[k].segment == "paragraphs" and got[k].dice == 1 for k in ((0, "mit"), (1, "apache-2.0-header"), (2, "bsd-2-conditions"), (3, "gpl-header")))
    for (i, name), r in got.items():
        text = dict(x[:2] for x in rows)[i]
        assert licenses.dice(licenses.bigrams(text[r.start : r.start + r.length]), licenses.bigrams(t[name])) == r.dice
    found = got[10, "mit-notice"]
    assert (found.segment, found.dice) == ("window", 1) and rows[4][1][found.start : found.start + found.length] == "Released under the MIT License"


def test_license_windows_equal_all_windows():
    rng = random.Random(5)
    scanner = licenses.Scanner(licenses.TEMPLATES, 0.8)
    short = [x for x in licenses.TEMPLATES.values() if len(x.split()) < 25]
    for _ in range(25):
        words = []
        for _ in range(4):
            w = rng.choice(short).split()
            for _ in range(rng.randrange(3)):
                w[rng.randrange(len(w))] = rng.choice(("the", "license", "under", "other"))
            words += [f"x{i}" for i in range(rng.randrange(20))] + w
        words += [f"y{i}" for i in range(60)]
        assert {name: d for name, d, *_ in scanner.scan(" ".join(words))} == best_windows(" ".join(words))


def test_license_scan_compares_only_what_can_match(monkeypatch):
    import pyarrow as pa
    import pyarrow.compute as pc

    scanner = licenses.Scanner(licenses.TEMPLATES, 0.8)
    prose = "\n".join(f"a walk in a town and on the hill {i}, or the sea from the pier" for i in range(40))
    assert not pc.match_substring_regex(pa.array([prose]), scanner.pattern)[0].as_py()
    dice, calls = licenses.dice, []
    monkeypatch.setattr(licenses, "dice", lambda a, b: calls.append(1) or dice(a, b))
    near = "This software is released under the terms of the general version, with or without the copyright notice."
    assert scanner.scan(f"{prose}\n{near}\n\n{prose}") == [] and not calls
    at = len(prose) + 1
    assert scanner.scan(f"{prose}\nReleased under the MIT License.\n{prose}") == [("mit-notice", 1, "line", at, 31)] and len(calls) <= 2
    # runs of paragraphs that differ in paragraphs without a word only
    calls.clear()
    bars, mit = "---\n\n" * 20, licenses.TEMPLATES["mit"].replace(" THE SOFTWARE IS", "\n\nTHE SOFTWARE IS")
    assert scanner.scan(f"{bars}{mit}\n\n{bars}") == [("mit", 1, "paragraphs", 0, len(bars) + len(mit))] and len(calls) <= 12


def test_license_words_that_end_in_a_dotted_capital(spark):
    rows = [(1, "x\nW\u0130 F\u0130\ny", "en", "a"), (2, "wi fi", "en", "a"), (3, "we go", "en", "a"), (4, "\u534a \u534b", "zh", "a")]
    got = licenses.scan_licenses(docs_frame(spark, rows), {"own": "wi fi", "none": "", "other": "\u534a \u534b"}).collect()
    assert sorted((r.doc_id, r.license, r.dice, r.segment) for r in got) == [(1, "own", 1, "line"), (2, "own", 1, "line"), (4, "other", 1, "line")]


def test_warc_digests_of_other_archives():
    import base64

    body = b"<html>text</html>"
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html\r\n\r\n" + body
    base32 = lambda x: base64.b32encode(hashlib.sha1(x).digest()).decode()

    def read(digest, block=http, kind="application/http; msgtype=response"):
        head = f"WARC/1.0\r\nWARC-Type: response\r\nWARC-Payload-Digest: {digest}\r\nContent-Type: {kind}\r\nContent-Length: {len(block)}\r\n\r\n"
        (row,) = warc.salvage(head.encode() + block + b"\r\n\r\n")
        return row["kind"], row.get("reason")

    kept, unchecked, gap = ("response", None), ("response", warc.UNCHECKED), ("gap", "the payload has another digest")
    assert read("sha1:" + base32(body)) == read("sha1:" + hashlib.sha1(body).hexdigest()) == read("sha256:" + hashlib.sha256(body).hexdigest()) == kept
    assert read("sha1:" + base32(body), body, "text/html") == kept
    assert read("blake9:abcdef") == read("sha1:abc") == unchecked
    assert read("sha1:" + base32(b"other")) == read("sha256:" + hashlib.sha256(b"other").hexdigest(), body, "text/html") == gap
    assert read("sha1:" + base32(b"joined"), http.replace(b"text/html\r\n", b"text/html\r\nTransfer-Encoding: chunked\r\n", 1)) == unchecked
