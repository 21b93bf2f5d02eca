"""Indexes: from versions to coded blocks, and back.

The first level lists, per term, the documents that ever hold it; the second has, per term and
document, a vector over virtual documents. Gaps of a term's vectors follow each other in blocks of
128 that decode alone; a flag per gap closes a vector. An index is cut into shards by document:
build and query work shard by shard. Blocks are framed by one sort by (shard, term, document,
place) and coded in a stream, so that a term's list is never held whole.

    toggles, spans, mixed            gaps under a codec, order plain, size or (toggles) affinity
    vector_huffman, toggle_huffman   vectors under hierarchical Huffman codes
    bitwise                          vectors under arithmetic coding, order case1, case2, case3 or tree
    flat_versions, flat_toggles, flat_spans   one level: ids over all virtual documents
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from revidx.functions import codecs
from revidx.operators import bitcoder, model, vdocs
from revidx.operators import partition_tree as pt
from revidx.sources.scratch import stash

FLAT = {"flat_versions": "versions", "flat_toggles": "toggles", "flat_spans": "spans"}
BLOCKS = "shard int, term string, block_no int, first_posting bigint, n int, payload binary, last_flags binary, tf_payload binary"
FRAMES = ("doc_info", "level1", "level2", "vdocs", "vectors", "changes")


@dataclass
class Index:
    """doc_info: doc_id, doc_no, m, shard. level1, level2: blocks (BLOCKS). vdocs: doc_id, ord, kind, lo, hi.
    vectors: shard, term, doc_id, no, first_posting, n; coded one by one: shard, term, doc_id, length, payload.
    changes: of bitwise indexes, the amounts of change per version; tree: theirs, if a tree drives the coder."""

    method: str
    order: str
    codec1: str
    codec2: str
    doc_info: DataFrame
    level1: DataFrame | None
    level2: DataFrame | None
    vdocs: DataFrame | None
    vectors: DataFrame | None
    codes: list[dict[int, tuple[int, int]]] | None = None
    changes: DataFrame | None = None
    tree: pt.Tree | None = None

    @property
    def by_vector(self) -> bool:
        """Vectors are coded one by one, not as gaps in blocks."""
        return self.codes is not None or self.method == "bitwise"

    def write(self, path: str) -> None:
        """Each frame as Parquet, by shard, sorted by term; readers skip row groups by term."""
        for name in FRAMES:
            frame = getattr(self, name)
            if frame is None:
                continue
            out = frame
            if "term" in frame.columns:
                out = frame.repartition("shard").sortWithinPartitions("shard", "term", *(["block_no"] if "block_no" in frame.columns else ["doc_id"]))
            writer = out.write.mode("overwrite")
            if "term" in frame.columns:
                writer = writer.partitionBy("shard").option("parquet.bloom.filter.enabled#term", "true")
            writer.parquet(f"{path}/{name}")
        spark = self.doc_info.sparkSession
        rows = [(i, s, c, n) for i, table in enumerate(self.codes or []) for s, (c, n) in table.items()]
        spark.createDataFrame(rows, "level int, symbol int, code bigint, length int").write.mode("overwrite").parquet(f"{path}/codes")
        cuts = [(i, *cut) for i, cut in enumerate(self.tree.cuts)] if self.tree else []
        spark.createDataFrame(cuts, "no int, leaf int, feature string, bin int").write.mode("overwrite").parquet(f"{path}/tree_cuts")
        sums = [(i, *x) for i, x in self.tree.sums.items()] if self.tree else []
        spark.createDataFrame(sums, "leaf int, n bigint, ones bigint").write.mode("overwrite").parquet(f"{path}/tree_leaves")
        spark.createDataFrame([(self.method, self.order, self.codec1, self.codec2, ",".join(n for n in FRAMES if getattr(self, n) is not None))], "method string, ordering string, codec1 string, codec2 string, frames string").write.mode("overwrite").parquet(f"{path}/meta")

    @staticmethod
    def read(spark: SparkSession, path: str) -> Index:
        meta = spark.read.parquet(f"{path}/meta").first()
        there = meta.frames.split(",")
        frames = {n: spark.read.parquet(f"{path}/{n}") if n in there else None for n in FRAMES}
        codes: dict[int, dict] = {}
        for r in spark.read.parquet(f"{path}/codes").collect():  # at most 255 symbols a level
            codes.setdefault(r.level, {})[r.symbol] = (r.code, r.length)
        # a row per cut and leaf, which the tree's builder bounds
        leaves = {r.leaf: (r.n, r.ones) for r in spark.read.parquet(f"{path}/tree_leaves").collect()}
        cuts = [(r.leaf, r.feature, r.bin) for r in spark.read.parquet(f"{path}/tree_cuts").orderBy("no").collect()]
        return Index(meta.method, meta.ordering, meta.codec1, meta.codec2, **frames, codes=[codes[i] for i in sorted(codes)] or None, tree=pt.Tree(cuts, leaves) if leaves else None)


def _encoder(codec: str, codec_tf: str | None):
    """Rows (shard, term, gap, last, tf) in order -> blocks. State: the open block and the postings so far."""

    def run(batches):
        import pyarrow as pa

        names = [x.split()[0] for x in BLOCKS.split(", ")]
        types = [pa.int32(), pa.string(), pa.int32(), pa.int64(), pa.int32(), pa.binary(), pa.binary(), pa.binary()]
        key, gaps, flags, tfs, block_no, first = None, [], [], [], 0, 0
        out: list[tuple] = []

        def close():
            nonlocal gaps, flags, tfs, block_no, first
            if gaps:
                extra = None
                if codec_tf == "interp":  # frequencies are summed up to an increasing list
                    extra = codecs.encode_gaps([t + 1 for t in tfs], "interp")
                elif codec_tf:
                    extra = codecs.pfor_encode(tfs)
                out.append((*key, block_no, first, len(gaps), codecs.encode_gaps(gaps, codec), codecs.pack_flags(flags), extra))
                block_no, first = block_no + 1, first + len(gaps)
                gaps, flags, tfs = [], [], []

        def batch_of(rows):
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names)

        for batch in batches:
            columns = [batch.column(n).to_pylist() for n in ("shard", "term", "gap", "last", "tf")]
            for shard, term, gap, last, tf in zip(*columns, strict=True):
                if key != (shard, term):
                    close()
                    key, block_no, first = (shard, term), 0, 0
                gaps.append(gap)
                flags.append(last)
                tfs.append(tf)
                if len(gaps) == codecs.BLOCK:
                    close()
            if len(out) > 2_000:
                yield batch_of(out)
                out = []
        close()
        if out:
            yield batch_of(out)

    return run


def frame_blocks(rows: DataFrame, codec: str, codec_tf: str | None = None) -> DataFrame:
    """(shard, term, doc_no, ord, gap, last, tf) -> blocks."""
    ordered = rows.repartition("shard", "term").sortWithinPartitions("shard", "term", "doc_no", "ord")
    return ordered.select("shard", "term", F.col("gap").cast("bigint").alias("gap"), "last", F.col("tf").cast("int").alias("tf")).mapInArrow(_encoder(codec, codec_tf), BLOCKS)


def frame_vectors(postings: DataFrame, codec: str, tf: bool = False) -> DataFrame:
    """(shard, term, doc_no, ord, tf if it counts) -> blocks of the vectors' gaps. Gaps and flags are made behind the
    shuffle, in the order that blocks are framed in."""
    rows = postings.select("shard", "term", "doc_no", "ord", *(["tf"] if tf else [])).repartition("shard", "term")
    vector = Window.partitionBy("shard", "term", "doc_no").orderBy("ord")
    rows = rows.withColumn("gap", F.col("ord") - F.coalesce(F.lag("ord").over(vector), F.lit(0))).withColumn("last", F.lead("ord").over(vector).isNull())
    ordered = rows.sortWithinPartitions("shard", "term", "doc_no", "ord")
    return ordered.select("shard", "term", F.col("gap").cast("bigint").alias("gap"), "last", (F.col("tf") if tf else F.lit(0)).cast("int").alias("tf")).mapInArrow(_encoder(codec, codec if tf else None), BLOCKS)


def frame_stretches(rows: DataFrame, codec: str) -> DataFrame:
    """(shard, term, id, n), n ids in a row from each id -> blocks of the gaps of all ids. Stretches are laid out behind
    the shuffle, a part at a time."""
    ordered = rows.repartition("shard", "term").sortWithinPartitions("shard", "term", "id")
    encode = _encoder(codec, None)

    def run(batches):
        import pyarrow as pa

        names = ["shard", "term", "gap", "last", "tf"]

        def lay():
            key, at = None, 0
            for batch in batches:
                out: tuple[list, list, list] = ([], [], [])
                for shard, term, first, n in zip(*(batch.column(x).to_pylist() for x in ("shard", "term", "id", "n")), strict=True):
                    if key != (shard, term):
                        key, at = (shard, term), 0
                    out[0].extend([shard] * n)
                    out[1].extend([term] * n)
                    out[2].append(first - at)
                    out[2].extend([1] * (n - 1))
                    at = first + n - 1
                    if len(out[0]) > 100_000:
                        yield whole(out)
                        out = ([], [], [])
                if out[0]:
                    yield whole(out)

        def whole(out):
            n = len(out[0])
            return pa.RecordBatch.from_arrays([pa.array(out[0], pa.int32()), pa.array(out[1], pa.string()), pa.array(out[2], pa.int64()), pa.array([False] * n), pa.array([0] * n, pa.int32())], names)

        yield from encode(lay())

    return ordered.select("shard", "term", F.col("id").cast("bigint").alias("id"), F.col("n").cast("int").alias("n")).mapInArrow(run, BLOCKS)


def _decoder(codec: str, codec_tf: str | None):
    def run(batches):
        import pyarrow as pa

        for batch in batches:
            gaps = [codecs.decode_gaps(p, codec) for p in batch.column("payload").to_pylist()]
            n = batch.column("n").to_pylist()
            flags = [codecs.unpack_flags(f, k) for f, k in zip(batch.column("last_flags").to_pylist(), n, strict=True)]
            if codec_tf == "interp":
                tfs = [[g - 1 for g in codecs.decode_gaps(p, "interp")] for p in batch.column("tf_payload").to_pylist()]
            elif codec_tf:
                tfs = [codecs.pfor_decode(p) for p in batch.column("tf_payload").to_pylist()]
            else:
                tfs = [[0] * k for k in n]
            kept = [batch.column(c) for c in ("shard", "term", "block_no", "first_posting")]
            yield pa.RecordBatch.from_arrays([*kept, pa.array(gaps, pa.list_(pa.int64())), pa.array(flags, pa.list_(pa.bool_())), pa.array(tfs, pa.list_(pa.int32()))], ["shard", "term", "block_no", "first_posting", "gaps", "last", "tf"])

    return run


def decode_blocks(blocks: DataFrame, codec: str, codec_tf: str | None = None) -> DataFrame:
    """Blocks -> (shard, term, posting, gap, last, tf): a row per posting."""
    decoded = blocks.mapInArrow(_decoder(codec, codec_tf), "shard int, term string, block_no int, first_posting bigint, gaps array<bigint>, last array<boolean>, tf array<int>")
    rows = decoded.select("shard", "term", "first_posting", F.posexplode(F.arrays_zip("gaps", "last", "tf")).alias("at", "p"))
    return rows.select("shard", "term", (F.col("first_posting") + F.col("at")).alias("posting"), F.col("p.gaps").alias("gap"), "p.last", "p.tf")


def document_info(versions: DataFrame, shards: int) -> DataFrame:
    """(doc_id, m, doc_no, shard): documents numbered from 1 in order of doc_id."""
    docs = versions.groupBy("doc_id").agg(F.max("m").cast("int").alias("m"))
    numbered = vdocs.running_offsets(docs, "doc_id", F.lit(1))
    return numbered.select("doc_id", "m", (F.col("offset") + 1).alias("doc_no"), F.pmod(F.xxhash64("doc_id"), F.lit(shards)).cast("int").alias("shard"))


def make_postings(versions: DataFrame, method: str, order: str, cutoff: float, tf: bool) -> DataFrame:
    if tf:
        stretches = model.runs_tf(versions)
        return {"toggles": vdocs.toggle_postings_tf, "spans": vdocs.span_postings_tf}[method](stretches, order) if method != "mixed" else vdocs.mixed_postings_tf(stretches, cutoff, order)
    changes = model.to_changes(versions)
    if method == "toggles":
        return vdocs.affinity_order(vdocs.toggle_postings(changes, "size")) if order == "affinity" else vdocs.toggle_postings(changes, order)
    runs = model.to_runs(changes)
    return vdocs.span_postings(runs, order) if method == "spans" else vdocs.mixed_postings(runs, cutoff, order)


def build_index(versions: DataFrame, method: str, order: str = "plain", codec1: str = "interp", codec2: str = "pfor", cutoff: float = 5, tf: bool = False, shards: int = 1, id_order: str = "sorted") -> Index:
    """cutoff: the least size of a span that the mixed kind keeps."""
    info = document_info(versions, shards)
    brief = info.select("doc_id", "doc_no", "shard")
    if method == "flat_versions" and id_order == "sorted":
        # ids of a document follow each other, and so do those of a run: runs are shuffled, not their versions
        runs = model.to_runs(model.to_changes(versions)).join(brief, "doc_id")
        starts = vdocs.running_offsets(info.select("doc_id", "m"), "doc_id", F.col("m")).select("doc_id", "offset")
        rows = runs.join(starts, "doc_id").select("shard", "term", (F.col("offset") + F.col("lo")).alias("id"), (F.col("hi") - F.col("lo") + 1).alias("n"))
        return Index(method, id_order, codec1, codec1, info, stash(frame_stretches(rows, codec1), "level1"), None, None, None)
    if method in FLAT:
        runs = model.to_runs(model.to_changes(versions))
        flat = vdocs.flat_postings(runs, FLAT[method], info, id_order)
        rows = flat.join(brief, "doc_id")
        near = Window.partitionBy("shard", "term").orderBy("id")
        rows = rows.select("shard", "term", F.col("id").alias("doc_no"), F.lit(0).alias("ord"), (F.col("id") - F.coalesce(F.lag("id").over(near), F.lit(0))).alias("gap"), F.lit(False).alias("last"), F.lit(0).alias("tf"))
        return Index(method, id_order, codec1, codec1, info, frame_blocks(rows, codec1), None, _flat_places(flat, runs, method, id_order), None)
    if method == "bitwise":
        return _bitwise_index(versions, order, codec1, info, brief)
    if method.endswith("_huffman"):
        return _huffman_index(versions, method, order, codec1, info, brief)
    postings = make_postings(versions, method, order, cutoff, tf).join(brief, "doc_id")
    # made once: all parts of the index start from them, and what was shuffled for one part is gone before the next
    postings = stash(postings.select("shard", "doc_id", "doc_no", "term", "kind", "lo", "hi", "ord", *(["tf"] if tf else [])), "postings")
    level2 = stash(frame_vectors(postings, codec2, tf), "level2")
    near = postings.select("shard", "term", "doc_id", "doc_no").repartition("shard", "term")
    counts = near.groupBy("shard", "term", "doc_id", "doc_no").agg(F.count("*").alias("n"))
    level1 = stash(_first_level(counts, codec1), "level1")
    return Index(method, order, codec1, codec2, info, level1, level2, postings.select("doc_id", "ord", "kind", "lo", "hi").distinct(), _pointers(counts))


def _flat_places(flat: DataFrame, runs: DataFrame, method: str, id_order: str) -> DataFrame | None:
    """(id, doc_id, lo, hi) where ids do not tell the versions by themselves: hashed ids, and spans."""
    if method == "flat_spans":
        spans = vdocs.span_postings(runs).select("doc_id", "ord", "lo", "hi").distinct()
        return flat.select("id", "doc_id", "ord").distinct().join(spans, ["doc_id", "ord"]).select("id", "doc_id", "lo", "hi")
    if id_order == "hash":
        return flat.select("id", "doc_id", F.col("ord").alias("lo"), F.col("ord").alias("hi")).distinct()
    return None


def _first_level(vectors: DataFrame, codec: str) -> DataFrame:
    near = Window.partitionBy("shard", "term").orderBy("doc_no")
    gap = F.col("doc_no") - F.coalesce(F.lag("doc_no").over(near), F.lit(0))
    return frame_blocks(vectors.select("shard", "term", "doc_no", F.lit(0).alias("ord"), gap.alias("gap"), F.lit(False).alias("last"), F.lit(0).alias("tf")), codec)


def _pointers(counts: DataFrame) -> DataFrame:
    """Where each vector stands in its term's list."""
    near = Window.partitionBy("shard", "term").orderBy("doc_no")
    before = F.coalesce(F.sum("n").over(near.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return counts.select("shard", "term", "doc_id", F.row_number().over(near).alias("no"), before.alias("first_posting"), "n")


def _huffman_index(versions, method, order, codec1, info, brief) -> Index:
    changes = model.to_changes(versions)
    if method == "vector_huffman":
        ords = model.to_runs(changes).select("doc_id", "term", "m", F.sequence("lo", "hi").alias("o"))
        vectors = ords.groupBy("doc_id", "term").agg(F.flatten(F.collect_list("o")).alias("ords"), F.first("m").cast("int").alias("length"))
        places = None
    else:
        postings = vdocs.toggle_postings(changes, order)
        per_doc = Window.partitionBy("doc_id")
        postings = postings.withColumn("length", F.max("ord").over(per_doc))
        vectors = postings.groupBy("doc_id", "term").agg(F.collect_list(F.col("ord").cast("int")).alias("ords"), F.first("length").cast("int").alias("length"))
        places = postings.select("doc_id", "ord", "kind", "lo", "hi").distinct()
    codes = train_codes(vectors)

    def encode(batches):
        import pyarrow as pa

        for batch in batches:
            payload = [codecs.huff_encode(o, n, codes) for o, n in zip(batch.column("ords").to_pylist(), batch.column("length").to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("term"), batch.column("length"), pa.array(payload, pa.binary())], ["doc_id", "term", "length", "payload"])

    coded = stash(vectors.mapInArrow(encode, "doc_id bigint, term string, length int, payload binary").join(brief, "doc_id"), "vectors")
    level1 = _first_level(coded.select("shard", "term", "doc_no"), codec1)
    return Index(method, order, codec1, "huffman", info, level1, None, places, coded.select("shard", "term", "doc_id", "length", "payload"), codes)


def _bitwise_index(versions, order, codec1, info, brief) -> Index:
    changes = model.to_changes(versions)
    runs = model.to_runs(changes)
    stats = stash(model.version_stats(versions, changes).drop("m"), "changes")
    level1 = _first_level(runs.select("doc_id", "term").distinct().join(brief, "doc_id").select("shard", "term", "doc_no"), codec1)
    level1 = stash(level1, "level1")
    words = rarity(level1, info)
    tree = None
    if order == "tree":
        points = pt.compact(pt.bit_features(runs, stats, words))
        tree = pt.fit_tree(stash(points, "points"), 0.05)
    made = Index("bitwise", order, codec1, "arithmetic", info, level1, None, None, None, changes=stats, tree=tree)
    coded = bitcoder.code_vectors(_with_side(made, model.to_bits(runs), words), _coder(made))
    made.vectors = coded.join(brief, "doc_id").select("shard", "term", "doc_id", "length", "payload")
    return made


def rarity(level1: DataFrame, info: DataFrame) -> DataFrame:
    """(term, idf) from the first level's counts and the number of documents, one row."""
    counts = level1.groupBy("term").agg(F.sum("n").alias("df"))
    return counts.crossJoin(F.broadcast(info.agg(F.count("*").alias("docs")))).select("term", F.log(F.col("docs") / F.col("df")).alias("idf"))


def _coder(index: Index) -> int | pt.Tree:
    return index.tree if index.order == "tree" else int(index.order.removeprefix("case"))


def _with_side(index: Index, vectors: DataFrame, words: DataFrame) -> DataFrame:
    """Vectors with what their coder knows beside them: the document's numbers per version, and the term's rarity."""
    known = vectors.join(bitcoder.side_info(index.changes, _coder(index)), "doc_id")
    if index.order != "tree":
        return known.withColumn("rarity", F.lit(0))
    return known.join(words.select("term", pt.rarity_bin(F.col("idf")).alias("rarity")), "term")


def chunk_histogram(vectors: DataFrame) -> DataFrame:
    """(level, mask, n) over all vectors (ords, length)."""

    def count(batches):
        from collections import Counter

        import pyarrow as pa

        sums: Counter = Counter()
        for batch in batches:
            for o, n in zip(batch.column("ords").to_pylist(), batch.column("length").to_pylist(), strict=True):
                for i, level in enumerate(codecs.vector_levels(o, n)):
                    sums.update((i, mask) for _, mask in level)
        rows = [(i, mask, n) for (i, mask), n in sums.items()]
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), (pa.int32(), pa.int32(), pa.int64()), strict=True)], ["level", "mask", "n"])

    return vectors.select("ords", "length").mapInArrow(count, "level int, mask int, n bigint").groupBy("level", "mask").agg(F.sum("n").alias("n"))


def train_codes(vectors: DataFrame) -> list[dict[int, tuple[int, int]]]:
    """One canonical Huffman table per level; the driver gets at most 255 counts a level."""
    levels: dict[int, dict[int, int]] = {}
    for r in chunk_histogram(vectors).collect():
        levels.setdefault(r.level, {})[r.mask] = r.n
    return [codecs.canonical_codes(codecs.huffman_lengths(levels[i])) for i in sorted(levels)]


def decode_index(index: Index) -> DataFrame:
    """All runs (doc_id, term, lo, hi) of an index, from its bytes alone."""
    if index.method in FLAT:
        return decode_flat(index)
    if index.by_vector:
        return vectors_to_runs(decode_vectors(index, index.vectors), index)
    rows = decode_blocks(index.level2, index.codec2)
    near = Window.partitionBy("shard", "term").orderBy("posting")
    rows = rows.withColumn("no", 1 + F.coalesce(F.sum(F.col("last").cast("int")).over(near.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    ords = rows.withColumn("ord", F.sum("gap").over(Window.partitionBy("shard", "term", "no").orderBy("posting")))
    docs = decode_first_level(index).withColumn("no", F.row_number().over(Window.partitionBy("shard", "term").orderBy("doc_no")))
    return ords_to_runs(ords.join(docs, ["shard", "term", "no"]).select("doc_id", "term", "ord"), index)


def decode_first_level(index: Index, blocks: DataFrame | None = None) -> DataFrame:
    """(shard, term, doc_no, doc_id)."""
    rows = decode_blocks(index.level1 if blocks is None else blocks, index.codec1)
    number = F.sum("gap").over(Window.partitionBy("shard", "term").orderBy("posting"))
    return rows.select("shard", "term", number.alias("doc_no")).join(index.doc_info.select("doc_id", "doc_no"), "doc_no")


def decode_vectors(index: Index, vectors: DataFrame) -> DataFrame:
    """Vectors coded one by one -> (doc_id, term, ord)."""
    if index.method == "bitwise":
        return bitcoder.decode_vectors(_with_side(index, vectors, rarity(index.level1, index.doc_info)), _coder(index)).select("doc_id", "term", F.explode("ords").alias("ord"))
    codes = index.codes

    def decode(batches):
        import pyarrow as pa

        for batch in batches:
            ords = [codecs.huff_decode(p, n, codes) for p, n in zip(batch.column("payload").to_pylist(), batch.column("length").to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("term"), pa.array(ords, pa.list_(pa.int32()))], ["doc_id", "term", "ords"])

    return vectors.select("doc_id", "term", "length", "payload").mapInArrow(decode, "doc_id bigint, term string, ords array<int>").select("doc_id", "term", F.explode("ords").alias("ord"))


def vectors_to_runs(ords: DataFrame, index: Index) -> DataFrame:
    if index.vdocs is not None:
        return ords_to_runs(ords, index)
    order = Window.partitionBy("doc_id", "term").orderBy("ord")
    return ords.withColumn("g", F.col("ord") - F.row_number().over(order)).groupBy("doc_id", "term", "g").agg(F.min("ord").alias("lo"), F.max("ord").alias("hi")).drop("g")


def ords_to_runs(ords: DataFrame, index: Index) -> DataFrame:
    """(doc_id, term, ord) -> (doc_id, term, lo, hi): places are looked up, then spans are runs and toggles pair up."""
    places = ords.join(index.vdocs, ["doc_id", "ord"])
    if index.method == "spans":
        return places.select("doc_id", "term", "lo", "hi")
    m = index.doc_info.select("doc_id", "m")
    order = Window.partitionBy("doc_id", "term", "kind").orderBy("lo")
    paired = places.withColumn("i", F.row_number().over(order)).withColumn("next", F.lead("lo").over(order)).join(m, "doc_id")
    toggles = paired.where("kind = 'toggle' and i % 2 = 1").select("doc_id", "term", "lo", F.coalesce(F.col("next") - 1, F.col("m")).alias("hi"))
    return toggles.unionByName(paired.where("kind = 'span'").select("doc_id", "term", "lo", "hi"))


def decode_flat(index: Index, blocks: DataFrame | None = None) -> DataFrame:
    """Runs (doc_id, term, lo, hi) of a one-level index, or of some of its blocks (whole lists)."""
    rows = decode_blocks(index.level1 if blocks is None else blocks, index.codec1)
    ids = rows.select("shard", "term", F.sum("gap").over(Window.partitionBy("shard", "term").orderBy("posting")).alias("id"))
    if index.vdocs is not None:
        flat = ids.join(index.vdocs.select("id", "doc_id", "lo", "hi"), "id")
    else:
        starts = vdocs.running_offsets(index.doc_info, "doc_id", F.col("m")).select("doc_id", F.explode(F.sequence(F.lit(1), "m")).alias("lo"), "offset")
        flat = ids.join(starts.select("doc_id", "lo", F.col("lo").alias("hi"), (F.col("offset") + F.col("lo")).alias("id")), "id")
    if index.method == "flat_spans":
        return flat.select("doc_id", "term", "lo", "hi")
    order = Window.partitionBy("doc_id", "term").orderBy("lo")
    if index.method == "flat_toggles":
        paired = flat.withColumn("i", F.row_number().over(order)).withColumn("next", F.lead("lo").over(order)).where("i % 2 = 1").join(index.doc_info.select("doc_id", "m"), "doc_id")
        return paired.select("doc_id", "term", "lo", F.coalesce(F.col("next") - 1, F.col("m")).alias("hi"))
    return flat.withColumn("g", F.col("lo") - F.row_number().over(order)).groupBy("doc_id", "term", "g").agg(F.min("lo").alias("lo"), F.max("lo").alias("hi")).drop("g")
