"""Token counts with a digest cache.

A text's normal form is the text itself, null as the empty string: any further change could
change its tokens. Its SHA-256, with a digest of the tokenizer's file and of the library's
version, is the key under which its count is stored. Documents join to the cache by digest;
of the digests that are missing, one text each is encoded, and the counts are appended. Where a
tokenizer keeps no state across the end of a word, each distinct word is encoded once.

Null texts count as empty: 0 bytes, 0 tokens. Repeated texts are encoded once. Rows keep all
their columns but those named n_bytes and n_tokens, which are replaced. An empty table gives an empty result and leaves the cache as it is.
"""

from __future__ import annotations

import hashlib
from importlib.metadata import version

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from revidx.llm.common import drop_kept, exists, kept_in_process, ship, spread_join, text_blocks

ship(__name__)

CACHE = T.StructType([
    T.StructField("tokenizer_digest", T.StringType()),
    T.StructField("content_digest", T.BinaryType()),
    T.StructField("n_tokens", T.LongType()),
])


def load_encoder(path: str):
    """texts -> token counts, by the library that the file belongs to."""
    import os

    os.environ["TOKENIZERS_PARALLELISM"] = "false"  # Spark's tasks are the parallelism
    if path.endswith(".model"):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        return lambda texts: [len(x) for x in model.encode(texts, num_threads=1)]
    from tokenizers import Tokenizer

    model = Tokenizer.from_file(path)
    model.no_truncation()
    model.no_padding()
    encode = getattr(model, "encode_batch_fast", model.encode_batch)
    return lambda texts: [len(x) for x in encode(texts, add_special_tokens=False)]


def tokenizer_digest(path: str) -> str:
    """Digest of what fixes a count: the tokenizer's file and its library's version."""
    library = "sentencepiece" if path.endswith(".model") else "tokenizers"
    with open(path, "rb") as f:
        return hashlib.sha256(f"{library} {version(library)}\n".encode() + f.read()).hexdigest()


#: How tokenizers split texts that can be cut before white space.
BYTE_LEVEL = {"type": "ByteLevel", "add_prefix_space": False, "use_regex": True}


def special_strings(path: str) -> list[str] | None:
    """Strings that such a tokenizer takes out of a text first; None for tokenizers of another form.

    Byte-level splitting starts anew at white space that follows a character: what stands before is
    a match of its own, and white space only ever joins what comes after it.
    """
    import json

    if path.endswith(".model"):
        return None
    with open(path) as f:
        form = json.load(f)
    split, model = form.get("pre_tokenizer") or {}, form["model"]
    known = form.get("normalizer") is None and model.get("type") == "BPE" and not model.get("dropout") and all(split.get(k) == v for k, v in BYTE_LEVEL.items())
    special = [x["content"] for x in form.get("added_tokens") or []]
    return special if known and not any(" " in x for x in special) else None


def cut_before_space(texts):
    """(row offsets, pieces): a piece ends where white space of ASCII follows a character that is none, of ASCII or of
    two bytes from U+00C0 on. texts: Arrow large strings without nulls; the pieces share their bytes."""
    import numpy as np
    import pyarrow as pa

    ends = np.frombuffer(texts.buffers()[1], np.int64)[texts.offset : texts.offset + len(texts) + 1]
    base = int(ends[0])
    data = np.frombuffer(texts.buffers()[2], np.uint8)[base : int(ends[-1])] if texts.buffers()[2] is not None else np.zeros(0, np.uint8)
    space = (data == 32) | (data == 10) | (data == 9) | (data == 13)
    solid = (data > 32) & (data < 127)
    solid[1:] |= (data[1:] >= 0x80) & (data[1:] < 0xC0) & (data[:-1] >= 0xC3) & (data[:-1] < 0xE0)
    starts = ends - base
    edge = np.zeros(len(data) + 1, bool)
    edge[1:-1] = space[1:] & solid[:-1]
    edge[starts] = True
    edges = np.flatnonzero(edge)
    pieces = pa.LargeStringArray.from_buffers(max(0, len(edges) - 1), pa.py_buffer(edges.astype(np.int64)), pa.py_buffer(np.ascontiguousarray(data)))
    return np.searchsorted(edges, starts), pieces


#: Pieces that hold one blank, their first byte. Behind each other they are cut where the blanks are, and only the first
#: token of a piece begins with one.
PLAIN = r"^ [\x21-\x7e\x{c0}-\x{7ff}]+$"


class Counter:
    """Arrow strings without nulls -> token counts. Pieces' counts are kept, up to so many pieces."""

    def __init__(self, path: str, most_known: int = 200_000):
        import json

        import numpy as np

        self.encode, self.special = load_encoder(path), special_strings(path)
        self.most_known, self.known = most_known, {}
        if self.special is not None:
            from tokenizers import Tokenizer

            self.model = Tokenizer.from_file(path)
            self.model.no_truncation()
            self.model.no_padding()
            with open(path) as f:
                vocabulary = json.load(f)["model"]["vocab"]
            self.begins = np.zeros(max([*vocabulary.values(), 0]) + 1, bool)
            self.begins[[i for x, i in vocabulary.items() if x.startswith("\u0120")]] = True  # the blank's letter

    def pieces(self, pieces, many: int = 2_000):
        """Token counts of an Arrow array of pieces."""
        import numpy as np
        import pyarrow as pa
        import pyarrow.compute as pc

        plain = pc.match_substring_regex(pieces, PLAIN)
        known = plain.to_numpy(zero_copy_only=False)
        out = np.zeros(len(pieces), np.int64)
        out[~known] = self.whole(pieces.filter(pc.invert(plain)).to_pylist())
        some = pieces.filter(plain).to_pylist()
        lines = ["".join(some[i : i + many]) for i in range(0, len(some), many)]
        counts = []
        for i in range(0, len(lines), 20):
            for line, x in zip(lines[i : i + 20], self.model.encode_batch_fast(lines[i : i + 20], add_special_tokens=False), strict=True):
                ids = np.array(x.ids, np.int64)
                starts = np.flatnonzero(self.begins[ids])
                assert len(starts) == line.count(" ") and starts[0] == 0
                counts.append(np.diff(starts, append=len(ids)))
        out[known] = np.concatenate(counts) if counts else []
        return out

    def whole(self, texts: list[str], most_chars: int = 1_000_000) -> list[int]:
        counts, some, chars = [], [], 0
        for text in texts:
            some.append(text)
            chars += len(text)
            if chars >= most_chars:
                counts += self.encode(some)
                some, chars = [], 0
        return counts + self.encode(some) if some else counts

    def count(self, texts):
        import numpy as np
        import pyarrow as pa
        import pyarrow.compute as pc

        texts = texts.cast(pa.large_string())
        odd = np.full(len(texts), self.special is None)
        for x in self.special or []:
            odd |= pc.match_substring(texts, x).to_numpy(zero_copy_only=False)
        out = np.zeros(len(texts), np.int64)
        if odd.any():
            out[odd] = self.whole(texts.filter(pa.array(odd)).to_pylist())
            texts = texts.filter(pa.array(~odd))
        if len(texts):
            offsets, pieces = cut_before_space(texts)
            coded = pc.dictionary_encode(pieces)
            words = coded.dictionary.to_pylist()
            found = np.fromiter((self.known.get(w, -1) for w in words), np.int64, len(words))
            new = np.flatnonzero(found < 0)
            if len(new):
                found[new] = made = self.pieces(coded.dictionary.take(pa.array(new)))
                if len(self.known) < self.most_known:
                    self.known.update((words[i], n) for i, n in zip(new.tolist(), made.tolist(), strict=True) if len(words[i]) <= 64)
            sums = np.concatenate([[0], np.cumsum(found[coded.indices.to_numpy()])])
            out[~odd] = np.diff(sums[offsets])
        return out


def _encode(path: str, name: str):
    def run(batches):
        import pyarrow as pa

        key = "counter:" + name
        drop_kept(key)
        counter = kept_in_process(key, lambda: Counter(path))
        for batch in batches:
            for block in text_blocks(batch, "content"):
                counts = counter.count(block.column("content").combine_chunks())
                yield pa.RecordBatch.from_arrays([block.column("content_digest").combine_chunks(), pa.array(counts, pa.int64())], ["content_digest", "n_tokens"])

    return run


def count_tokens(docs: DataFrame, tokenizer: str, cache: str, text: str = "text") -> DataFrame:
    """docs with n_bytes and n_tokens added; counts that the cache at `cache` lacks are encoded and appended to it."""
    spark = docs.sparkSession
    name = tokenizer_digest(tokenizer)
    content = F.coalesce(F.col(text), F.lit(""))
    digest = F.unhex(F.sha2(content, 256))
    stored = spark.read.schema(CACHE)

    def known():
        return stored.parquet(cache).where(F.col("tokenizer_digest") == name).select("content_digest", "n_tokens")

    missing = docs.select(digest.alias("content_digest"), content.alias("content")).groupBy("content_digest").agg(F.first("content").alias("content"))
    if exists(spark, cache):
        missing = missing.join(known(), "content_digest", "left_anti")
    found = missing.mapInArrow(_encode(tokenizer, name), "content_digest binary, n_tokens bigint")
    found.select(F.lit(name).alias("tokenizer_digest"), "content_digest", "n_tokens").write.mode("append").parquet(cache)
    # two runs may have appended the same digest
    counts = known().groupBy("content_digest").agg(F.max("n_tokens").alias("n_tokens"))
    keep = docs.drop("n_bytes", "n_tokens").withColumns({"n_bytes": F.octet_length(content).cast("bigint"), "_digest": digest})
    # a digest may be that of a third of all rows
    return spread_join(keep, counts.withColumnRenamed("content_digest", "_digest"), "_digest", F.monotonically_increasing_id(), "left").drop("_digest")
