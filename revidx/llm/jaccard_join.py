"""Exact Jaccard self-join of shingle sets by parity sketches, and its connected components.

A set's parity sketch has a bit per position; every shingle flips the bit that it hashes to. The
Hamming distance of two sketches is at most the sets' symmetric difference, which a Jaccard
threshold bounds by the two sizes. Sets are dealt to overlapping size bands, such that two sets
that may link share a band. A band fixes the largest difference d and cuts its sketches into more
than d segments: two linked sets agree in a segment. Segments (as XORs of a random word per set
bit) are the join's keys. Empty segments are no keys, for which a band has spare segments; a set
with more empty segments than that posts them, too, so no link is lost.

Sets that share a key form a bucket; buckets are found by one shuffle of (key, set). Members are
first linked to their bucket's first one, and components taken; then only buckets that still hold
several components are looked at again, for all pairs across components; where these are many, first
for each set's nearest one. Linked sets agree in more segments than the one that would do, so a set
leaves out its keys of the largest buckets, all but as many as make the last agreement sure: a
passage that many sets share makes no bucket for sets that agree in little else. Whole sketches are
compared in memory, and only pairs within the bound leave the task; sketches grow with their set, and
two of different lengths are compared by folding the longer one. All links are verified on the sets
themselves. Equal sets are one node throughout.

Texts: A-Z lower-cased, words parted by ASCII white space. Texts with fewer words than a shingle
have their word sequence as the one shingle; null, empty and blank texts have none and link with
nothing. Shingles and sets are compared by 64-bit hashes. Rows with equal or null doc_id are rows
like others. An empty table gives an empty result.
"""

from __future__ import annotations

import math
from functools import lru_cache

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from revidx.llm.common import MOST_BROADCAST, Shelf, drop_kept, give_back, mix64, ship, small, spread_join, text_blocks, word_hashes, words_of
from revidx.llm.graph import components

ship(__name__)

#: Least number of 64-bit words of the whole sketch that pairs are compared by.
LEAST_WORDS = 8
#: Bit positions of a segment: so many that different shingles hardly ever flip the same bit.
POSITIONS = 1 << 32
#: Members of a bucket that one block holds, and shingles of theirs.
BLOCK, BLOCK_SHINGLES = 2_000, 50_000_000
#: The low bits of a key tell its class of size bands.
CLASS_BITS = 16


def largest_difference(total, num: int, den: int):
    """Of two sets with so many elements together, at a Jaccard similarity of at least num / den."""
    return total * (den - num) // (den + num)


@lru_cache
def size_bands(num: int, den: int, most: int = 1 << 31) -> list[int]:
    """Lower ends of size bands: linked sets stand in the same band or in neighbours."""
    ends = [1, 2]
    while ends[-1] < most:
        ends.append(max(ends[-1] + 1, (ends[-1] - 1) * den // num + 1))
    return ends


@lru_cache
def band_class(c: int, num: int, den: int) -> tuple[int, int, int]:
    """(largest difference, segments, allowed empty segments) of a class of size bands.

    Classes span three bands and share one with the next, or two bands where the threshold is low and segments would
    hold too few shingles. A set of the class may have some more empty segments than its smallest one would by chance;
    what is left of the segments beyond d and these are segments that linked sets agree in.
    """
    ends, step = size_bands(num, den), class_step(num, den)
    low, high = ends[step * c], ends[step * (c + 1) + 1] - 1
    d = largest_difference(2 * high, num, den)
    if d == 0:
        return 0, 1, 0
    k = empty = 0
    for _ in range(8):
        empty = math.ceil(1.3 * max(k, d) * math.exp(-low / max(k, d))) + 2
        k = d + empty + 2 + d // 16
    return d, k, empty


def class_step(num: int, den: int) -> int:
    return 2 if 20 * num >= 17 * den else 1


def classes_of(n: int, num: int, den: int) -> set[int]:
    """The one or two classes of a set of size n."""
    step = class_step(num, den)
    band = int(np.searchsorted(size_bands(num, den), n, side="right")) - 1
    return {band // step, (band - 1) // step} if band else {0}


def spare_keys(c: int, num: int, den: int) -> int:
    """How many keys of a class a set may leave out: linked sets share more than these."""
    d, k, empty = band_class(c, num, den)
    return k - d - empty - 1 if d else 0


def shingle_sets(texts, width: int):
    """Sorted distinct 64-bit shingle hashes of each text of an Arrow string array."""
    import pyarrow as pa
    import pyarrow.compute as pc

    offsets, words = words_of(pc.ascii_lower(texts.cast(pa.large_string())))
    h = word_hashes(words)
    factors = mix64(np.arange(1, width + 1, dtype=np.uint64)) | np.uint64(1)
    n = max(0, len(h) - width + 1)
    rolled = np.zeros(n, np.uint64)
    for i in range(width):
        rolled += h[i : i + n] * factors[i]
    rolled = mix64(rolled)
    none = np.zeros(0, np.uint64)
    for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True):
        if b - a >= width:
            yield np.unique(rolled[a : b - width + 1])
        elif b > a:
            yield mix64((h[a:b] * factors[: b - a]).sum(dtype=np.uint64, keepdims=True) + np.uint64(b - a))
        else:
            yield none


def signature(u: np.ndarray) -> int:
    """A 64-bit identity of a set."""
    return int(mix64(np.array([mix64(u ^ np.uint64(0x5851F42D4C957F2D)).sum(dtype=np.uint64) + np.uint64(len(u))], np.uint64)).view(np.int64)[0])


def sketch_words(n: int, num: int, den: int) -> int:
    """64-bit words of a set's whole sketch, a power of two: unlike sets of this size differ in clearly more of its bits
    than linked ones may."""
    bits = max(64 * LEAST_WORDS, 10 * largest_difference(2 * n, num, den))
    return 1 << max(0, (bits - 1).bit_length() - 6)


def whole_sketch(u: np.ndarray, words: int) -> bytes:
    """A parity per position, over so many words. Half as many words are the XOR of its halves."""
    at = (mix64(u + np.uint64(77)) % np.uint64(64 * words)).astype(np.int64)
    return np.packbits((np.bincount(at, minlength=64 * words) & 1).astype(np.uint8)).tobytes()


def folded(sketches: list[bytes], words: int) -> np.ndarray:
    """Sketches of at least so many words as rows of just so many."""
    out = np.empty((len(sketches), words), np.uint64)
    lengths = np.fromiter(map(len, sketches), np.int64, len(sketches)) // 8
    for length in np.unique(lengths).tolist():
        rows = np.flatnonzero(lengths == length)
        same = np.frombuffer(b"".join([sketches[i] for i in rows.tolist()]), np.uint64)
        out[rows] = np.bitwise_xor.reduce(same.reshape(len(rows), length // words, words), axis=1)
    return out


def segment_keys(u: np.ndarray, num: int, den: int) -> np.ndarray:
    """The keys of a set's segments, in all its classes."""
    out = []
    for c in classes_of(len(u), num, den):
        d, k, allowed = band_class(c, num, den)
        if not d:  # only equal sets link here
            continue
        salt = np.uint64((c + 1) * 0x632BE59BD9B4E019 & 0xFFFFFFFFFFFFFFFF)
        z = mix64(u + salt)
        segment = ((z >> np.uint64(32)) * np.uint64(k)) >> np.uint64(32)
        bits = mix64(segment * np.uint64(POSITIONS) + z % np.uint64(POSITIONS) + salt)
        order = np.argsort(segment, kind="stable")
        ordered = segment[order]
        first = np.flatnonzero(np.concatenate([[True], ordered[1:] != ordered[:-1]]))
        parity = np.bitwise_xor.reduceat(bits[order], first)
        full = parity != 0
        keys = mix64(parity[full] + ordered[first][full])
        if k - len(keys) > allowed:
            empty = np.setdiff1d(np.arange(k, dtype=np.uint64), ordered[first][full])
            keys = np.concatenate([keys, mix64(empty * np.uint64(3) + salt + np.uint64(1))])
        out.append(keys << np.uint64(CLASS_BITS) | np.uint64(c))
    return np.concatenate([np.zeros(0, np.uint64), *out])


def _rows(width: int, num: int, den: int):
    def run(batches):
        import pyarrow as pa

        drop_kept()
        for batch in batches:
            for block in text_blocks(batch, "text"):
                n, sig, sketch = [], [], []
                for u in shingle_sets(block.column("text").combine_chunks(), width):
                    n.append(len(u))
                    sig.append(signature(u) if len(u) else None)
                    sketch.append(whole_sketch(u, sketch_words(len(u), num, den)) if len(u) else None)
                own = [block.column(c).combine_chunks() for c in ("doc_id", "text_key")]
                yield pa.RecordBatch.from_arrays([*own, pa.array(n, pa.int64()), pa.array(sig, pa.int64()), pa.array(sketch, pa.binary())], ["doc_id", "text_key", "n", "sig", "sketch"])

    return run


def _keys(width: int, num: int, den: int):
    def run(batches):
        import pyarrow as pa

        seen: set[int] = set()
        for batch in batches:
            for block in text_blocks(batch, "text"):
                keys, sigs = [], []
                for u in shingle_sets(block.column("text").combine_chunks(), width):
                    if len(u) and (s := signature(u)) not in seen:
                        seen.add(s)
                        keys.append(segment_keys(u, num, den))
                        sigs.append(s)
                if keys:
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(keys).view(np.int64)), pa.array(np.repeat(np.array(sigs, np.int64), [len(x) for x in keys]))], ["key", "sig"])

    return run


def _buckets(batches):
    """Rows sorted by (key, sig) -> the members of keys with several sets, with the first of them."""
    import pyarrow as pa

    names = ["key", "sig", "center"]
    key0 = first = None
    told = False
    for batch in batches:
        key, sig = batch.column("key").to_numpy(), batch.column("sig").to_numpy()
        if not len(key):
            continue
        new_key = np.concatenate([[key0 is None or key[0] != key0], key[1:] != key[:-1]])
        starts = np.flatnonzero(new_key)
        run = np.cumsum(new_key) - 1
        centers = np.concatenate([[first or 0], sig[starts]])[run + 1]
        extra = sig != centers  # sorted: a repeated pair of the first set equals it
        out_key, out_sig, out_center = key[extra], sig[extra], centers[extra]
        # the first member of a run is told as soon as a second one is there
        heads = np.unique(run[extra])
        if len(heads) and heads[0] == -1 and told:
            heads = heads[1:]
        head_key = np.where(heads >= 0, key[starts[heads]] if len(starts) else 0, key0 if key0 is not None else 0)
        head_sig = np.concatenate([[first or 0], sig[starts]])[heads + 1]
        if len(out_key):
            columns = [np.concatenate(x).astype(np.int64) for x in ((head_key, out_key), (head_sig, out_sig), (head_sig, out_center))]
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in columns], names)
        spans = bool(len(starts) == 0)
        told = (told or bool(extra.any())) if spans else bool((run[extra] == run[-1]).any())
        key0, first = key[-1], centers[-1]


def _sets(width: int):
    def run(batches):
        import pyarrow as pa

        seen: set[int] = set()
        for batch in batches:
            for block in text_blocks(batch, "text", 500_000):
                sets = {signature(u): u for u in shingle_sets(block.column("text").combine_chunks(), width) if len(u)}
                sets = {s: u for s, u in sets.items() if s not in seen}
                seen.update(sets)
                ends = np.cumsum([0, *map(len, sets.values())])
                elements = pa.LargeListArray.from_arrays(pa.array(ends, pa.int64()), pa.array(np.concatenate([np.zeros(0, np.uint64), *sets.values()]).view(np.int64)))
                yield pa.RecordBatch.from_arrays([pa.array(list(sets), pa.int64()), elements.cast(pa.list_(pa.int64()))], ["sig", "elements"])

    return run


def _across(num: int, den: int, every: bool, most_pairs: int = 100_000, pairs_a_row: int = 4):
    """Rows sorted by bucket -> pairs (a, b) of one bucket and different components that sketches allow.

    Where a bucket has few such pairs, all of them are told. Where it has more than pairs_a_row for each of the rows
    that are looked at together, only each set's nearest one is (own: the set, far: the distance of sketches), and the
    bucket is told as one to come back to (bucket, without a pair): rows out stay in proportion to rows in. With `every`
    all pairs are told. Buckets with sketches of like lengths are gone through many at a time.
    """

    def close(sig, n, group, side, bits, i, j):
        """Of pairs (i, j) of rows, those that may link."""
        keep = (group[i] != group[j]) & (side[i] != side[j]) & (sig[i] != sig[j]) & (den * np.minimum(n[i], n[j]) >= num * np.maximum(n[i], n[j]))
        i, j = i[keep], j[keep]
        step = max(1, 4_000_000 // bits.shape[1])
        far = np.concatenate([np.zeros(0, np.int64), *[np.bitwise_count(bits[i[a : a + step]] ^ bits[j[a : a + step]]).sum(axis=1, dtype=np.int64) for a in range(0, len(i), step)]])
        near = far <= largest_difference(n[i] + n[j], num, den)
        return i[near], j[near], far[near]

    def pairs_of(sizes, starts):
        """All (i, j), i > j, of runs of rows, in portions: those of rows i from at to to."""
        rows = np.arange(sizes.sum())
        back = rows - np.repeat(starts, sizes)  # pairs of a row with those before it in its run
        ends = np.cumsum(back)
        at = 0
        while at < len(rows):
            before = ends[at - 1] if at else 0
            to = max(at + 1, int(np.searchsorted(ends, before + most_pairs, side="right")))
            i = np.repeat(rows[at:to], back[at:to])
            j = np.arange(len(i)) - np.repeat(np.cumsum(back[at:to]) - back[at:to], back[at:to]) + np.repeat(rows[at:to] - back[at:to], back[at:to])
            yield at, to, i, j
            at = to

    def batch_of(**columns):
        import pyarrow as pa

        rows = len(next(iter(columns.values())))
        names = ("a", "b", "own", "far", "bucket")
        return pa.RecordBatch.from_arrays([pa.array(columns[c], pa.int64()) if c in columns else pa.nulls(rows, pa.int64()) for c in names], list(names))

    def run(batches):
        import pyarrow as pa

        held = None
        for batch in _with_end(batches):
            if batch is not None:
                held = pa.Table.from_batches([batch]) if held is None else pa.concat_tables([held, pa.Table.from_batches([batch])])
                bucket = held.column("bucket").to_numpy()
                whole = int(np.searchsorted(bucket, bucket[-1]))
                if not whole:
                    continue
                ready, held = held.slice(0, whole), held.slice(whole)
            else:
                ready, held = held, None
            if ready is None or not ready.num_rows:
                continue
            bucket, *columns = (ready.column(c).to_numpy() for c in ("bucket", "sig", "n", "component", "side"))
            sketches = ready.column("sketch").to_pylist()
            starts = np.flatnonzero(np.concatenate([[True], bucket[1:] != bucket[:-1]]))
            sizes = np.diff(np.concatenate([starts, [len(bucket)]]))
            words = np.minimum.reduceat(np.fromiter(map(len, sketches), np.int64, len(sketches)) // 8, starts)
            for w in np.unique(words).tolist():
                rows = np.flatnonzero(np.repeat(words == w, sizes))
                sig, n, group, side = (c[rows] for c in columns)
                bits = folded([sketches[i] for i in rows.tolist()], w)
                some = sizes[words == w]
                names = bucket[starts][words == w]
                place = np.repeat(np.arange(len(some)), some)
                best, open_ones = [np.zeros(0, np.int64)] * 3, []  # (set, its partner, their distance); buckets
                for at, to, i, j in pairs_of(some, np.cumsum(some) - some):
                    i, j, far = close(sig, n, group, side, bits, i, j)
                    if not len(i):
                        continue
                    few = np.bincount(place[i], minlength=len(some)) <= pairs_a_row * np.bincount(place[at:to], minlength=len(some))
                    told = few[place[i]] | every
                    if told.any():
                        pairs = np.unique(np.stack([np.maximum(sig[i], sig[j]), np.minimum(sig[i], sig[j])])[:, told], axis=1)
                        yield batch_of(a=pairs[0], b=pairs[1])
                    if not told.all():
                        i, j, far = i[~told], j[~told], far[~told]
                        open_ones.append(np.unique(place[i]))
                        best = [np.concatenate(x) for x in zip(best, (sig[i], sig[j], far), (sig[j], sig[i], far), strict=True)]
                        order = np.lexsort((best[1], best[2], best[0]))
                        one = best[0][order]
                        best = [x[order[np.concatenate([[True], one[1:] != one[:-1]])]] for x in best]
                if open_ones:
                    own, other, far = best
                    yield batch_of(a=np.maximum(own, other), b=np.minimum(own, other), own=own, far=far)
                    yield batch_of(bucket=names[np.unique(np.concatenate(open_ones))])
        give_back()

    return run


def _with_end(batches):
    yield from batches
    yield None


class JaccardJoin:
    """The join of one documents table; components() is its result."""

    def __init__(self, docs: DataFrame, width: int = 4, num: int = 85, den: int = 100, shelf: Shelf | None = None, doc_id: str = "doc_id", text: str = "text", most_broadcast_bytes: int = MOST_BROADCAST):
        self.docs = docs.select(F.col(doc_id).cast("bigint").alias("doc_id"), F.coalesce(F.col(text), F.lit("")).alias("text"))
        self.width, self.num, self.den, self.most = width, num, den, most_broadcast_bytes
        self.shelf = shelf or Shelf(docs.sparkSession, "jaccard")

    def _checked(self, pairs: DataFrame, nodes: DataFrame) -> DataFrame:
        """Pairs (a, b) that sizes and whole sketches allow."""
        left, right = (nodes.select(F.col("sig").alias(x), F.col("n").alias(f"n_{x}"), F.col("sketch").alias(f"s_{x}")) for x in "ab")

        def apart(batches):
            import pyarrow as pa

            for batch in batches:
                n, m = batch.column("n_a").to_numpy(), batch.column("n_b").to_numpy()
                good = den * np.minimum(n, m) >= num * np.maximum(n, m)
                p, q = (batch.column(f"s_{x}").to_pylist() for x in "ab")
                words = np.fromiter((min(len(x), len(y)) for x, y in zip(p, q, strict=True)), np.int64, len(p)) // 8
                for w in np.unique(words[good]).tolist():
                    rows = np.flatnonzero(good & (words == w))
                    far = np.bitwise_count(folded([p[i] for i in rows], w) ^ folded([q[i] for i in rows], w)).sum(axis=1, dtype=np.int64)
                    good[rows] = far <= largest_difference(n[rows] + m[rows], num, den)
                yield pa.RecordBatch.from_arrays([batch.column("a"), batch.column("b")], ["a", "b"]).filter(pa.array(good))

        num, den = self.num, self.den
        return spread_join(pairs, right, "b", F.col("a")).join(left, "a").select("a", "b", "n_a", "s_a", "n_b", "s_b").mapInArrow(apart, "a bigint, b bigint")

    def _verified(self, pairs: DataFrame, members: DataFrame, name: str) -> DataFrame:
        """Pairs (a, b) that link, by the sets themselves: those of the pairs are made again from one text each."""
        pairs = self.shelf.keep(pairs, name)
        needed = self.shelf.keep(members.select("sig", "doc_id").join(small(pairs.select(F.explode(F.array("a", "b")).alias("sig")).distinct(), self.most), "sig", "left_semi"), f"{name}-needed")
        texts = self.docs.join(small(needed.select(F.col("doc_id").alias("wanted")), self.most), self.docs["doc_id"].eqNullSafe(F.col("wanted")), "left_semi")
        # a doc_id may have other texts, too
        sets = texts.mapInArrow(_sets(self.width), "sig bigint, elements array<bigint>").join(small(needed.select("sig"), self.most), "sig", "left_semi")
        sets = self.shelf.keep(sets, f"{name}-sets")
        joined = spread_join(pairs, sets.select(F.col("sig").alias("b"), F.col("elements").alias("y")), "b", F.col("a"))
        joined = joined.join(sets.select(F.col("sig").alias("a"), F.col("elements").alias("x")), "a")
        both = joined.select("a", "b", F.size(F.array_intersect("x", "y")).alias("common"), (F.size("x") + F.size("y")).alias("total"))
        return both.where(F.col("common") * self.den >= (F.col("total") - F.col("common")) * self.num).select("a", "b")

    def rows(self) -> DataFrame:
        """(doc_id, text_key, n, sig, sketch): a row per document; text_key is xxhash64 of its text."""
        return self.docs.withColumn("text_key", F.xxhash64("text")).mapInArrow(_rows(self.width, self.num, self.den), "doc_id bigint, text_key bigint, n bigint, sig bigint, sketch binary")

    def _rare(self, left: DataFrame) -> DataFrame:
        """(key, sig, n, m, mass) without each set's spare keys of the largest buckets in each of its classes."""
        last = 2 + max(classes_of(left.agg(F.max("n")).first()[0], self.num, self.den))
        spare = left.sparkSession.createDataFrame([(c, spare_keys(c, self.num, self.den)) for c in range(last)], "c int, spare int")
        own = left.withColumn("c", F.col("key").bitwiseAND((1 << CLASS_BITS) - 1).cast("int")).join(F.broadcast(spare), "c")  # a row per class of sizes
        order = F.row_number().over(Window.partitionBy("sig", "c").orderBy(F.desc("m"), "key"))
        return own.withColumn("place", order).where("place > spare").select("key", "sig", "n", "m", "mass")

    def _labels(self, members: DataFrame, found: DataFrame, name: str) -> DataFrame:
        """(sig, n, sketch, component) of the members given."""
        label = members.select("sig", "n", "sketch").join(found.withColumnRenamed("node", "sig"), "sig", "left")
        return self.shelf.keep(label.withColumn("component", F.coalesce("component", "sig")), f"label-{name}")

    def components(self) -> DataFrame:
        """(doc_id, text_key, n_shingles, component_id, sig, first_id, first_key): a row per document.

        first_id and first_key are doc_id and text_key of the component's first document by (doc_id, text_key), null ids last.
        """
        shelf = self.shelf
        rows = shelf.keep(self.rows(), "rows")
        first = F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "text_key")
        nodes = shelf.keep(rows.where(F.col("sig").isNotNull()).groupBy("sig").agg(F.min("doc_id").alias("doc_id"), F.min(first).alias("first"), F.max("n").alias("n"), F.max("sketch").alias("sketch")), "nodes")
        keys = self.docs.mapInArrow(_keys(self.width, self.num, self.den), "key bigint, sig bigint")
        found = keys.repartition("key").sortWithinPartitions("key", "sig").mapInArrow(_buckets, "key bigint, sig bigint, center bigint")
        buckets = shelf.keep(found, "buckets")
        members = shelf.keep(buckets.select("sig").distinct().join(nodes, "sig"), "members")
        # each member to the first of the centers that its sketch allows
        pairs = shelf.keep(buckets.where("sig <> center").select(F.col("sig").alias("a"), F.col("center").alias("b")).distinct(), "centers")
        links = shelf.keep(self._verified(self._checked(pairs, members).groupBy("a").agg(F.min("b").alias("b")), members, "pairs-0"), "links-0")
        found = shelf.keep(components(links, shelf, "c0"), "found-0")
        # buckets of several components: all their pairs where these are few; else each set's nearest one, and the
        # bucket again in the next round, as long as that links many; at last all pairs of the buckets that are left
        label = self._labels(members, found, "0")
        named = buckets.select("key", "sig").join(small(label.select("sig", "n", "component"), self.most), "sig")
        mixed = named.groupBy("key").agg(F.min("component").alias("lo"), F.max("component").alias("hi"), F.count("*").alias("m"), F.sum("n").alias("mass")).where("lo < hi")
        left = shelf.keep(named.select("key", "sig", "n").join(mixed.select("key", "m", "mass"), "key"), "left")
        if not left.isEmpty():
            parts = F.greatest(F.ceil(F.col("m") / BLOCK), F.ceil(F.col("mass") / BLOCK_SHINGLES)).cast("int")
            dealt = self._rare(left).withColumn("parts", parts).withColumn("i", F.pmod(F.xxhash64("sig"), F.col("parts")).cast("int"))
            dealt = dealt.select("key", "sig", "i", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("j"))
            # a block meets itself once, each pair of its rows apart; two blocks meet each other only
            side = F.when(F.col("i") == F.col("j"), F.monotonically_increasing_id()).otherwise(F.col("i").cast("bigint"))
            dealt = shelf.keep(dealt.select(F.xxhash64("key", F.least("i", "j"), F.greatest("i", "j")).alias("bucket"), "sig", side.alias("side")), "dealt")
        step, every, more_to_do = 0, False, not left.isEmpty()
        while more_to_do:
            step += 1
            rows_of = dealt.join(small(label, self.most), "sig").repartition("bucket").sortWithinPartitions("bucket").select("bucket", "sig", "n", "component", "side", "sketch")
            met = shelf.keep(rows_of.mapInArrow(_across(self.num, self.den, every), "a bigint, b bigint, own bigint, far bigint, bucket bigint"), f"met-{step}")
            nearest = met.where("own is not null").groupBy("own").agg(F.min_by(F.struct("a", "b"), F.struct("far", "a", "b")).alias("p")).select("p.a", "p.b")
            pairs = met.where("a is not null and own is null").select("a", "b").union(nearest).distinct()
            more = shelf.keep(self._verified(pairs, members, f"pairs-{step}"), f"links-{step}")
            n_more = more.count()
            if n_more:
                links = links.union(more)
                found = shelf.keep(components(links, shelf, f"c{step}"), f"found-{step}")
            again = met.where("bucket is not null").select("bucket").distinct()
            more_to_do = not again.isEmpty()
            if more_to_do:
                every = 100 * n_more <= members.count()
                dealt = shelf.keep(dealt.join(small(again, self.most), "bucket", "left_semi"), f"dealt-{step}")
                # sets that stand in none of these buckets are settled
                label = self._labels(members.join(small(dealt.select("sig").distinct(), self.most), "sig", "left_semi"), found, str(step))
        smallest = members.select("sig", "doc_id", "first").join(found.withColumnRenamed("node", "sig"), "sig").groupBy("component").agg(F.min("doc_id").alias("component_id"), F.min("first").alias("component_first"))
        named = spread_join(found, smallest, "component", F.col("node")).select(F.col("node").alias("sig"), "component_id", "component_first")
        own = nodes.select("sig", F.col("doc_id").alias("own"), "first").join(named, "sig", "left").select("sig", F.coalesce("component_id", "own").alias("component_id"), F.coalesce("component_first", "first").alias("first"))
        own = shelf.keep(own, "own")
        out = spread_join(rows.select("doc_id", "text_key", F.col("n").alias("n_shingles"), "sig"), own, "sig", F.struct("doc_id", "text_key"), "left")
        own_key = F.when(F.col("first").isNull(), F.col("text_key")).otherwise(F.col("first.text_key"))
        own_id = F.when(F.col("first").isNull(), F.col("doc_id")).otherwise(F.col("first.doc_id"))
        return out.select("doc_id", "text_key", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"), "sig", own_id.alias("first_id"), own_key.alias("first_key"))
