"""A real bit coder for the second level: binary arithmetic coding driven by the amounts of change, or by a tree of
features of the bits before."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from revidx.functions import codecs
from revidx.operators import bounds, model
from revidx.operators import partition_tree as pt

_STATES = {"in": 0, "out": 1, "was": 1, "never": 2}


def _inputs(runs: DataFrame, stats: DataFrame, case: int) -> DataFrame:
    """(doc_id, vectors, odds): a document's vectors as sorted (term, bits), and per version the chance of a one by state."""
    vectors = model.to_bits(runs).groupBy("doc_id").agg(F.array_sort(F.collect_list(F.struct("term", "bits"))).alias("vectors"))
    chances = bounds.next_bit_probability(stats, case).where("p_one is not null")
    odds = chances.groupBy("doc_id").agg(F.collect_list(F.struct("ver", "state", "p_one")).alias("odds"))
    return vectors.join(odds, "doc_id")


def _table(odds, m: int) -> list[list[int]]:
    """Per version the quantised chance of a one in states in, out (or was), never."""
    table = [[1, 1, 1] for _ in range(m + 1)]
    for o in odds:
        q = codecs.quantise(o["p_one"])
        table[o["ver"]][_STATES[o["state"]]] = q
        if o["state"] == "out":  # without case 3, never is out
            table[o["ver"]][2] = q
    return table


def _step(state: int, bit: int) -> int:
    return 0 if bit else (1 if state < 2 else 2)


def arith_encode(runs: DataFrame, stats: DataFrame, case: int, align: str = "doc") -> DataFrame:
    """(doc_id, term, payload, n_bits): align doc: one stream per document (term null); vector: one per vector."""

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            out: tuple[list, list, list, list] = ([], [], [], [])
            for doc, vectors, odds in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "vectors", "odds")), strict=True):
                table = _table(odds, len(vectors[0]["bits"]))
                coder, n = codecs.ArithmeticEncoder(), 0
                for v in vectors:
                    state = 2
                    for j, c in enumerate(v["bits"], 1):
                        coder.put(int(c), table[j][state])
                        state = _step(state, int(c))
                    n += len(v["bits"])
                    if align == "vector" or v is vectors[-1]:
                        for column, x in zip(out, (doc, v["term"] if align == "vector" else None, coder.done(), n), strict=True):
                            column.append(x)
                        coder, n = codecs.ArithmeticEncoder(), 0
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(out, (pa.int64(), pa.string(), pa.binary(), pa.int64()), strict=True)], ["doc_id", "term", "payload", "n_bits"])

    return _inputs(runs, stats, case).mapInArrow(run, "doc_id bigint, term string, payload binary, n_bits bigint")


def arith_decode(coded: DataFrame, stats: DataFrame, case: int) -> DataFrame:
    """(doc_id, term, payload) of align vector -> (doc_id, term, bits): each vector alone, from its own bytes."""
    chances = bounds.next_bit_probability(stats, case).where("p_one is not null").groupBy("doc_id").agg(F.collect_list(F.struct("ver", "state", "p_one")).alias("odds"), F.max("ver").alias("last"))
    m = stats.groupBy("doc_id").agg(F.max("ver").alias("m"))

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            bits = []
            for payload, odds, m in zip(*(batch.column(c).to_pylist() for c in ("payload", "odds", "m")), strict=True):
                table, decoder, state, text = _table(odds, m), codecs.ArithmeticDecoder(payload), 2, []
                for j in range(1, m + 1):
                    bit = decoder.get(table[j][state])
                    state = _step(state, bit)
                    text.append("01"[bit])
                bits.append("".join(text))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("term"), pa.array(bits)], ["doc_id", "term", "bits"])

    return coded.join(chances.drop("last"), "doc_id").join(m, "doc_id").select("doc_id", "term", "payload", "odds", "m").mapInArrow(run, "doc_id bigint, term string, bits string")


def side_info(stats: DataFrame, coder: int | pt.Tree) -> DataFrame:
    """(doc_id, side): three numbers per version, in order, from which each vector of the document is coded.

    A case: the quantised chance of a one in states in, out (or was) and never. A tree: the bins of the terms that
    enter and leave, and the quantised chance of a one in the first version.
    """
    if isinstance(coder, pt.Tree):
        first = F.try_divide(F.col("ins").cast("double"), F.col("s_doc").cast("double"))
        numbers = [pt.log_bin(F.col("ins")), pt.log_bin(F.col("del")), _share(first)]
        entries = stats.select("doc_id", F.explode(F.array(*[F.struct("ver", F.lit(i).alias("i"), x.alias("x")) for i, x in enumerate(numbers)])).alias("e"))
    else:
        rows = bounds.next_bit_probability(stats, coder).withColumn("i", F.when(F.col("state") == "in", 0).when(F.col("state") == "never", 2).otherwise(1))
        # without case 3, never is out
        places = F.array("i") if coder == 3 else F.when(F.col("i") == 1, F.array(F.lit(1), F.lit(2))).otherwise(F.array("i"))
        entries = rows.select("doc_id", "ver", F.explode(places).alias("i"), _share(F.col("p_one")).alias("x")).select("doc_id", F.struct("ver", "i", "x").alias("e"))
    return entries.groupBy("doc_id").agg(F.transform(F.array_sort(F.collect_list("e")), lambda e: e["x"]).alias("side"))


def _share(p):
    """codecs.quantise as a column; a state that no term is in has the smallest share."""
    return F.least(F.lit(65535), F.greatest(F.lit(1), F.coalesce(F.rint(p * 65536).cast("int"), F.lit(1))))


class _ByCase:
    """The chance of the next bit of one vector, given the amounts of change."""

    def __init__(self, side, m: int, rarity: int):
        self.side, self.at, self.state = side, 0, 2

    def chance(self) -> int:
        return self.side[self.at + self.state]

    def see(self, bit: int) -> None:
        self.at, self.state = self.at + 3, _step(self.state, bit)


def _by_tree(tree: pt.Tree):
    """As _ByCase, by the leaf that the features of the last bit fall into."""
    chances = {i: codecs.quantise(k / n) if n else 1 for i, (n, k) in tree.sums.items()}
    root = tree.nested({name: i for i, name in enumerate(pt.FEATURES)})

    class ByTree:
        def __init__(self, side, m: int, rarity: int):
            self.side, self.m, self.rarity = side, m, rarity
            self.i = self.ones = self.so_far = self.before = self.earlier = 0
            self.bit = None

        def chance(self) -> int:
            if self.i == 0:
                return self.side[2]
            kind = self.side[3 * self.i + self.bit] if self.i < self.m else 0
            x = (self.bit, pt.int_log_bin(self.so_far), pt.int_log_bin(self.before), pt.int_log_bin(self.earlier), pt.int_share_bin(self.ones, self.i), kind, self.rarity, pt.int_share_bin(self.i, self.m))
            node = root
            while isinstance(node, tuple):
                node = node[2] if x[node[0]] > node[1] else node[3]
            return chances[node]

        def see(self, bit: int) -> None:
            if bit == self.bit:
                self.so_far += 1
            else:
                self.earlier, self.before, self.so_far, self.bit = self.before, self.so_far, 1, bit
            self.i, self.ones = self.i + 1, self.ones + bit

    return ByTree


def code_vectors(vectors: DataFrame, coder: int | pt.Tree) -> DataFrame:
    """(doc_id, term, bits, rarity, side) -> (doc_id, term, length, payload): each vector by itself."""

    def run(batches):
        import pyarrow as pa

        chances = _by_tree(coder) if isinstance(coder, pt.Tree) else _ByCase
        for batch in batches:
            out = []
            for bits, rarity, side in zip(*(batch.column(c).to_pylist() for c in ("bits", "rarity", "side")), strict=True):
                put, guess = codecs.ArithmeticEncoder(), chances(side, len(bits), rarity)
                for c in map(int, bits):
                    put.put(c, guess.chance())
                    guess.see(c)
                out.append(put.done())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("term"), pa.array([len(b) for b in batch.column("bits").to_pylist()], pa.int32()), pa.array(out, pa.binary())], ["doc_id", "term", "length", "payload"])

    return vectors.select("doc_id", "term", "bits", "rarity", "side").mapInArrow(run, "doc_id bigint, term string, length int, payload binary")


def decode_vectors(vectors: DataFrame, coder: int | pt.Tree) -> DataFrame:
    """(doc_id, term, length, payload, rarity, side) -> (doc_id, term, ords): the versions that hold the term."""

    def run(batches):
        import pyarrow as pa

        chances = _by_tree(coder) if isinstance(coder, pt.Tree) else _ByCase
        for batch in batches:
            ords = []
            for payload, length, rarity, side in zip(*(batch.column(c).to_pylist() for c in ("payload", "length", "rarity", "side")), strict=True):
                get, guess, here = codecs.ArithmeticDecoder(payload), chances(side, length, rarity), []
                for j in range(1, length + 1):
                    bit = get.get(guess.chance())
                    guess.see(bit)
                    if bit:
                        here.append(j)
                ords.append(here)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("term"), pa.array(ords, pa.list_(pa.int32()))], ["doc_id", "term", "ords"])

    return vectors.select("doc_id", "term", "length", "payload", "rarity", "side").mapInArrow(run, "doc_id bigint, term string, ords array<int>")
