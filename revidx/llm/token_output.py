"""Token ids as a Parquet file format of list columns.

A written table has one row per document, in ascending document order: doc_id, part, local_start,
n_tokens, tokens. Ids are dictionary-encoded, the number columns delta-encoded; row groups and
pages are small enough that a reader takes one document's ids, or only the metadata, through
column and offset indexes. local_start counts ids within a part (a key range that one task
wrote), so that global offsets need the parts' totals only: no single task sees all documents.

Null texts are empty: they hold the end id alone. Rows with equal doc_id are ordered by a hash
of their text; a hot doc_id is spread over parts by that hash. Null doc_ids come first. An empty
table gives an empty file set. Extra columns are not stored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from revidx.llm.common import drop_kept, kept_in_process, ship, small_batches, text_blocks, words_of

ship(__name__)

SCHEMA = T.StructType([
    T.StructField("doc_id", T.LongType()),
    T.StructField("text_key", T.LongType()),
    T.StructField("part", T.IntegerType()),
    T.StructField("local_start", T.LongType()),
    T.StructField("n_tokens", T.LongType()),
    T.StructField("tokens", T.ArrayType(T.IntegerType(), False)),
])


#: How the word tokenizer's file splits lower-case text; each match is a unit that is encoded alone.
UNITS = r"('s|'t|'re|'ve|'m|'ll|'d|\pL+|\pN|[^\s\pL\pN]+)"
#: Words of these characters are not changed by the file's normaliser, once in lower case.
PLAIN = r"^[\x21-\x7e\x{a1}-\x{ff}]+$"


class _Known:
    """Lists of ids by string, up to so many strings."""

    def __init__(self, most: int):
        import numpy as np

        self.most, self.row = most, {}
        self.ids, self.starts = np.zeros(0, np.int32), np.zeros(1, np.int64)

    def look_up(self, keys: list[str], make):
        """(ids, starts, rows): key i has ids[starts[rows[i]]:starts[rows[i] + 1]]. make(new keys) -> their ids, one
        behind the other, and their lengths."""
        import numpy as np

        rows = np.fromiter((self.row.get(k, -1) for k in keys), np.int64, len(keys))
        new = np.flatnonzero(rows < 0)
        if not len(new):
            return self.ids, self.starts, rows
        fresh = [keys[i] for i in new.tolist()]
        values, lengths = make(fresh)
        ids, starts = np.concatenate([self.ids, values]), np.concatenate([self.starts, self.starts[-1] + np.cumsum(lengths)])
        first = len(self.starts) - 1
        rows[new] = np.arange(first, first + len(new))
        if len(self.row) < self.most:
            self.row.update(zip(fresh, range(first, first + len(new)), strict=True))
            self.ids, self.starts = ids, starts
        return ids, starts, rows


class WordEncoder:
    """Encodes texts with a tokenizer that drops white space, each distinct word once.

    Between white-space words such a tokenizer keeps no state, so a text's ids are its words' ids in turn. New words
    are cut into the tokenizer's own units, and distinct units go through the library many at a time: a unit's last id
    is one that ends a word, which parts them again. Words outside PLAIN go through the whole tokenizer one by one,
    and so do texts that hold the string of a special token. Other tokenizers encode whole texts.
    """

    def __init__(self, path: str, most_known: int = 150_000):
        import json
        import os

        import numpy as np

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer, normalizers, pre_tokenizers

        self.path, self.model = path, None
        with open(path) as f:
            form = json.load(f)
        self.special = [x["content"] for x in form["added_tokens"]]
        split = (form["pre_tokenizer"] or {}).get("pretokenizers", [{}])[0]
        pattern = split.get("pattern", {}).get("Regex", "").replace("[\\p{L}]", "\\pL").replace("[\\p{N}]", "\\pN").replace("\\p{L}", "\\pL").replace("\\p{N}", "\\pN")
        ends = form["model"].get("end_of_word_suffix")
        self.by_word = f"({pattern})" == UNITS and split.get("behavior") == "Removed" and split.get("invert") is True and bool(ends)
        self.words, self.known_units = _Known(most_known), _Known(most_known)
        if self.by_word:
            self.units = Tokenizer.from_file(path)
            self.units.normalizer = normalizers.Sequence([])
            self.units.pre_tokenizer = pre_tokenizers.Sequence([pre_tokenizers.WhitespaceSplit(), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)])
            vocabulary = form["model"]["vocab"]
            self.ends_word = np.zeros(max(vocabulary.values()) + 1, bool)
            self.ends_word[[i for x, i in vocabulary.items() if x.endswith(ends)]] = True

    def whole(self, texts: list[str]) -> list[list[int]]:
        if self.model is None:
            from tokenizers import Tokenizer

            self.model = Tokenizer.from_file(self.path)
            self.model.no_truncation()
            self.model.no_padding()
        return [x.ids for x in self.model.encode_batch(texts, add_special_tokens=False)]

    def _unit_ids(self, units: list[str], many: int = 2_000):
        """ids of all units, and each unit's number of ids."""
        import numpy as np

        lines = [" ".join(units[i : i + many]) for i in range(0, len(units), many)]
        ids = [np.array(x.ids, np.int32) for x in self.units.encode_batch_fast(lines, add_special_tokens=False)]
        flat = np.concatenate(ids) if ids else np.zeros(0, np.int32)
        ends = np.flatnonzero(self.ends_word[flat]) + 1
        assert len(ends) == len(units)
        return flat, np.diff(ends, prepend=0)

    def _new_words(self, words: list[str]):
        """ids of all words, and each word's number of ids."""
        import numpy as np
        import pyarrow as pa
        import pyarrow.compute as pc

        words = pa.array(words, pa.large_string())
        low, plain = pc.utf8_lower(words), pc.match_substring_regex(words, PLAIN)
        odd = np.flatnonzero(~plain.to_numpy(zero_copy_only=False))
        # a word of letters is one unit
        letters = pc.match_substring_regex(low, r"^\pL+$")
        cut = pc.replace_substring_regex(pc.if_else(pc.and_not(plain, letters), low, ""), UNITS, r"\1 ")
        offsets, units = words_of(pc.if_else(pc.and_(plain, letters), low, cut))
        coded = pc.dictionary_encode(units)
        coded = coded.combine_chunks() if isinstance(coded, pa.ChunkedArray) else coded
        flat, starts, rows = self.known_units.look_up(coded.dictionary.to_pylist(), self._unit_ids)
        values, lengths = take_lists(flat, starts, rows[coded.indices.to_numpy()])
        ends = np.concatenate([[0], np.cumsum(lengths)])[offsets]
        if not len(odd):
            return values, np.diff(ends)
        pieces = [values[a:b] for a, b in zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True)]
        for i, ids in zip(odd.tolist(), self.whole(words.take(pa.array(odd)).to_pylist()) if len(odd) else [], strict=True):
            pieces[i] = np.array(ids, np.int32)
        return np.concatenate(pieces), np.array([len(x) for x in pieces])

    def encode(self, texts):
        """Arrow string array without nulls -> Arrow list array of int32 ids."""
        import numpy as np
        import pyarrow as pa
        import pyarrow.compute as pc

        odd = np.full(len(texts), not self.by_word)
        for x in self.special if self.by_word else []:
            odd |= pc.match_substring(texts, x).to_numpy(zero_copy_only=False)
        if odd.any():
            out = [None] * len(texts)
            for i, ids in zip(np.flatnonzero(odd), self.whole(texts.filter(pa.array(odd)).to_pylist()), strict=True):
                out[i] = ids
            rest = np.flatnonzero(~odd)
            if len(rest):
                for i, ids in zip(rest, self.encode(texts.take(pa.array(rest))).to_pylist(), strict=True):
                    out[i] = ids
            return pa.array(out, pa.list_(pa.int32()))
        offsets, words = words_of(texts)
        coded = pc.dictionary_encode(words)
        coded = coded.combine_chunks() if isinstance(coded, pa.ChunkedArray) else coded
        ids, starts, rows = self.words.look_up(coded.dictionary.to_pylist(), self._new_words)
        values, lengths = take_lists(ids, starts, rows[coded.indices.to_numpy()])
        ends = np.concatenate([[0], np.cumsum(lengths)])
        return pa.ListArray.from_arrays(pa.array(ends[offsets].astype(np.int32)), pa.array(values))


def take_lists(values, starts, rows):
    """The lists values[starts[r]:starts[r + 1]] of all rows one behind the other, and their lengths."""
    import numpy as np

    lengths = starts[rows + 1] - starts[rows]
    ends = np.cumsum(lengths)
    if not len(rows) or not ends[-1]:
        return np.zeros(0, np.int32), lengths
    at = np.arange(ends[-1]) + np.repeat(starts[rows] - ends + lengths, lengths)
    return values[at], lengths


def _append_end(lists, end_id: int):
    """Each list with end_id put behind it."""
    import numpy as np
    import pyarrow as pa

    offsets = lists.offsets.to_numpy().astype(np.int64)
    values = lists.values.to_numpy()[offsets[0] : offsets[-1]]
    offsets = offsets - offsets[0]
    n = len(offsets) - 1
    ends = offsets[1:] + np.arange(n)
    out = np.empty(len(values) + n, np.int32)
    fill = np.ones(len(out), bool)
    fill[ends] = False
    out[ends] = end_id
    out[fill] = values
    return pa.ListArray.from_arrays(pa.array((offsets + np.arange(n + 1)).astype(np.int32)), pa.array(out))


def _encode(path: str, end_id: int, block_bytes: int):
    def run(batches):
        import numpy as np
        import pyarrow as pa

        drop_kept("encoder:" + path)
        encoder, start = kept_in_process("encoder:" + path, lambda: WordEncoder(path)), 0
        for batch in batches:
            for block in text_blocks(batch, "text", block_bytes):
                lists = _append_end(encoder.encode(block.column("text").combine_chunks()), end_id)
                n = np.diff(lists.offsets.to_numpy()).astype(np.int64)
                starts = start + np.cumsum(n) - n
                start += int(n.sum())
                columns = [block.column(x).combine_chunks() for x in ("doc_id", "text_key", "part")]
                yield pa.RecordBatch.from_arrays([*columns, pa.array(starts), pa.array(n), lists], SCHEMA.names)

    return run


def write_tokens(docs: DataFrame, path: str, tokenizer: str, end_id: int = 2, text: str = "text", doc_id: str = "doc_id", row_group_mb: int = 32, page_rows: int = 500, block_bytes: int = 8_000_000, batch_rows: int = 4_000) -> None:
    """Encode all texts and write the token table to `path`.

    A Python worker is handed batch_rows texts and encodes about block_bytes of them at a time: smaller ones take less memory.
    """
    rows = docs.select(F.col(doc_id).cast("bigint").alias("doc_id"), F.coalesce(F.col(text), F.lit("")).alias("text"))
    rows = rows.withColumn("text_key", F.xxhash64("text")).repartitionByRange("doc_id", "text_key").sortWithinPartitions("doc_id", "text_key")
    options = {
        "compression": "zstd", "parquet.writer.version": "PARQUET_2_0", "parquet.enable.dictionary": "false", "parquet.enable.dictionary#tokens.list.element": "true",
        "parquet.block.size": str(row_group_mb << 20), "parquet.page.size": str(1 << 20), "parquet.dictionary.page.size": str(2 << 20), "parquet.page.row.count.limit": str(page_rows),
    }
    coded = rows.withColumn("part", F.spark_partition_id()).mapInArrow(_encode(tokenizer, end_id, block_bytes), SCHEMA)
    with small_batches(docs.sparkSession, batch_rows):
        coded.write.mode("overwrite").options(**options).parquet(path)


def read_tokens(spark: SparkSession, path: str) -> DataFrame:
    """The token table; select what is needed of doc_id, part, local_start, n_tokens, tokens."""
    return spark.read.schema(SCHEMA).parquet(path)


def part_offsets(tokens: DataFrame) -> DataFrame:
    """(part, part_start): ids before each part, from the metadata columns alone; a row per writing task."""
    sums = tokens.groupBy("part").agg(F.sum("n_tokens").alias("n"))
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    return sums.select("part", F.coalesce(F.sum("n").over(before), F.lit(0)).cast("bigint").alias("part_start"))


def document_starts(tokens: DataFrame) -> DataFrame:
    """tokens with start: ids of all documents before it. The broadcast side has a row per part."""
    return tokens.join(F.broadcast(part_offsets(tokens)), "part").withColumn("start", F.col("part_start") + F.col("local_start")).drop("part_start")


def _checksum(batches):
    import zlib

    import numpy as np
    import pyarrow as pa

    for batch in batches:
        lists = batch.column("tokens")
        offsets = lists.offsets.to_numpy()
        data = memoryview(np.ascontiguousarray(lists.values.to_numpy(zero_copy_only=False), "<u4")).cast("B")
        sums = [zlib.crc32(data[4 * a : 4 * b]) for a, b in zip(offsets[:-1], offsets[1:], strict=True)]
        columns = [batch.column(x) for x in ("doc_id", "part", "local_start")]
        yield pa.RecordBatch.from_arrays([*columns, pa.array(np.diff(offsets).astype(np.int64)), pa.array(sums, pa.int64())], ["doc_id", "part", "local_start", "n_tokens", "ids_crc32"])


def checksums(tokens: DataFrame) -> DataFrame:
    """(doc_id, part, local_start, n_tokens, ids_crc32), counted and summed over the ids as read."""
    return tokens.select("doc_id", "part", "local_start", "tokens").mapInArrow(_checksum, "doc_id bigint, part int, local_start bigint, n_tokens bigint, ids_crc32 bigint")
