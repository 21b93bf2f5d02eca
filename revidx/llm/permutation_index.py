"""Approximate nearest neighbours by a permutation index.

A vector is represented by its `length` nearest pivots in order. The index is cut by a hash into
shards of bounded size; a shard has an inverted file per pivot, which lists the vectors that have
the pivot and its place in their order. A query goes to all shards, in blocks of bounded size. It
reads the files of its own pivots only, and sums up Spearman's footrule from the places there: a pivot
that an order lacks counts as standing right behind it, so that each common pivot takes twice what the
later of its two places leaves to the order's end off the distance of two orders without common pivots.
With 64 of 1,024 pivots a file holds a sixteenth of its shard. The nearest entries are reranked by exact
cosine in double precision; only a shard's best neighbours leave it.

Equal vectors are one entry, which carries as many of its smallest ids as a result can need; all
others of its ids lose every tie. Pivots come from a bounded sample by hash. exact_neighbours
scans all vectors instead, for measuring recall and for whoever needs it.

Vectors that are null, zero, or hold a null or non-finite component are left out, as are null ids.
Vectors of another length than most are left out, too (of equally frequent lengths the smaller
counts). Equal ids are rows like others. Ties in cosine go to smaller ids. An empty table gives an empty result.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from revidx.llm.common import Shelf, mix64, ship

ship(__name__)


def clean(vectors: DataFrame, vec_id: str = "vec_id", embedding: str = "embedding") -> DataFrame:
    """(vec_id, v): rows that can take part; v in double precision."""
    rows = vectors.select(F.col(vec_id).cast("bigint").alias("vec_id"), F.transform(F.col(embedding), lambda x: x.cast("double")).alias("v"))
    usable = F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists("v", lambda x: x != 0)
    return rows.where(F.col("vec_id").isNotNull() & F.col("v").isNotNull() & (F.size("v") > 0)).where(usable)


def choose_pivots(rows: DataFrame, n: int, n_pivots: int, sample: int = 8) -> np.ndarray:
    """Unit rows of n_pivots different vectors (all, if fewer), drawn by hash from about sample * n_pivots."""
    share = min(1.0, sample * n_pivots / max(1, n))
    picked = rows.where(F.pmod(F.xxhash64("vec_id", F.lit(3)), F.lit(1 << 30)) < share * (1 << 30)).select("vec_id", "v").collect()
    if not picked:
        picked = rows.orderBy("vec_id").limit(n_pivots).select("vec_id", "v").collect()
    picked.sort(key=lambda r: (mix64(np.array([r[0]], np.int64).view(np.uint64))[0], r[0]))
    x = np.array([r[1] for r in picked][:n_pivots])
    return x / np.linalg.norm(x, axis=1)[:, None]


def _orders(pivots: np.ndarray, length: int):
    def run(batches):
        import pyarrow as pa

        m = min(length, len(pivots))
        for batch in batches:
            kept = batch
            if kept.num_rows:
                x = kept.column("v").flatten().to_numpy(zero_copy_only=False).reshape(kept.num_rows, -1)
                near = -(x / np.linalg.norm(x, axis=1)[:, None]) @ pivots.T
                order = np.argsort(near, axis=1, kind="stable")[:, :m].astype(np.uint16)
                yield pa.RecordBatch.from_arrays([kept.column("id"), pa.array([o.tobytes() for o in order], pa.binary()), pa.array([r.tobytes() for r in x], pa.binary())], ["id", "pivots", "vector"])

    return run


def _post(pdf):
    """The inverted files of one shard: per pivot the vectors that have it, and where; under -1 the ids, and the vectors."""
    import pandas as pd

    pdf = pdf.sort_values("id", ignore_index=True)
    order = np.stack([np.frombuffer(o, np.uint16) for o in pdf["pivots"]])
    n, m = order.shape
    flat = order.ravel()
    by_pivot = np.argsort(flat, kind="stable")
    cuts = np.flatnonzero(np.diff(flat[by_pivot])) + 1
    groups = np.split(by_pivot, cuts)
    shard = int(pdf["shard"].iloc[0])
    rows = [(shard, -1, pdf["id"].to_numpy(np.int64).tobytes(), b"".join(pdf["vector"]), m)]
    rows += [(shard, int(flat[g[0]]), (g // m).astype(np.uint32).tobytes(), (g % m).astype(np.uint16).tobytes(), m) for g in groups]
    return pd.DataFrame(rows, columns=["shard", "pivot", "members", "places", "length"])


def _search(candidates: int, k: int):
    def run(key, queries, files):
        """Of one shard: each query's nearest vectors by footrule, the smaller id first in ties; of these, the k with the
        largest cosine."""
        import pandas as pd

        out = {"query": [], "entry": [], "score": []}
        if len(queries) and len(files):
            m = int(files["length"].iloc[0])
            head = files[files["pivot"] == -1].iloc[0]
            ids = np.frombuffer(head["members"], np.int64)
            vectors = np.frombuffer(head["places"], np.float64).reshape(len(ids), -1)
            norms = np.linalg.norm(vectors, axis=1)
            lists = {}
            for pivot, members, at in zip(files["pivot"], files["members"], files["places"], strict=True):
                if pivot >= 0:
                    lists[pivot] = np.frombuffer(members, np.uint32), np.frombuffer(at, np.uint16).astype(np.int32)
            for name, order, vector in zip(queries["id"], queries["pivots"], queries["vector"], strict=True):
                distance = np.zeros(len(ids), np.int32)  # less the same for all, halved
                for i, pivot in enumerate(np.frombuffer(order, np.uint16).tolist()):
                    if pivot in lists:
                        rows, at = lists[pivot]
                        distance[rows] -= m - np.maximum(at, i)
                c = min(candidates, len(ids))
                limit = np.partition(distance, c - 1)[c - 1]
                best = np.concatenate([np.flatnonzero(distance < limit), np.flatnonzero(distance == limit)])[:c]
                q = np.frombuffer(vector, np.float64)
                score = vectors[best] @ q / (norms[best] * np.linalg.norm(q))
                top = np.lexsort((ids[best], -score))[:k]
                out["query"].append(np.full(len(top), name))
                out["entry"].append(ids[best[top]])
                out["score"].append(score[top])
        kinds = {"query": np.int64, "entry": np.int64, "score": np.float64}
        return pd.DataFrame({c: np.concatenate(v) if v else np.zeros(0, kinds[c]) for c, v in out.items()})

    return run


class PermutationIndex:
    """The index of one table of vectors, as tables in the shared folder."""

    def __init__(self, vectors: DataFrame, vec_id: str = "vec_id", embedding: str = "embedding", n_pivots: int = 1024, length: int = 64, members: int = 6, shard_rows: int = 20_000, shelf: Shelf | None = None):
        self.spark = vectors.sparkSession
        self.shelf = shelf or Shelf(self.spark, "permutations")
        self.length, self.members = length, members
        self.rows = clean(vectors, vec_id, embedding)
        # equal vectors are one entry; of its ids the smallest are kept
        rank = F.row_number().over(Window.partitionBy("v").orderBy("vec_id"))
        ranked = self.rows.withColumn("r", rank).where(F.col("r") <= members)
        entries = ranked.groupBy("v").agg(F.min("vec_id").alias("entry"), F.array_sort(F.collect_list("vec_id")).alias("ids"))
        entries = self.shelf.keep(entries, "all-entries")
        usual = entries.groupBy(F.size("v").alias("width")).agg(F.count("*").alias("n")).orderBy(F.desc("n"), "width").first()
        self.size = usual.n if usual else 0
        if not self.size:
            return
        self.width = usual.width
        self.entries = entries.where(F.size("v") == self.width)
        self.shards = math.ceil(self.size / shard_rows)
        self.pivots = choose_pivots(self.entries.withColumnRenamed("entry", "vec_id"), self.size, n_pivots)
        orders = self.orders(self.entries.select(F.col("entry").alias("id"), "v")).withColumn("shard", F.pmod(F.xxhash64("id"), F.lit(self.shards)).cast("int"))
        files = orders.groupBy("shard").applyInPandas(_post, "shard int, pivot int, members binary, places binary, length int")
        self.files = self.shelf.keep(files, "files")

    def orders(self, rows: DataFrame) -> DataFrame:
        """(id, v) -> (id, pivots, vector): the nearest pivots in order, as 16-bit numbers; the components as bytes."""
        return rows.mapInArrow(_orders(self.pivots, self.length), "id bigint, pivots binary, vector binary")

    def search(self, queries: DataFrame, k: int = 5, candidates: int | None = None, block: int = 20_000) -> DataFrame:
        """(vec_id, v) queries -> (query_id, rank, vec_id, score), nearest first; a query does not find its own id.

        candidates: how many entries are reranked, by default 150 + 2.5 * sqrt(entries) + 3 % of them: of vectors
        without any clusters a fixed share is what keeps recall.
        """
        if not self.size:
            return self.spark.createDataFrame([], "query_id bigint, rank int, vec_id bigint, score double")
        if k >= self.members:
            raise ValueError("an entry keeps too few of its ids for so many neighbours; raise members")
        candidates = candidates or int(150 + 2.5 * math.sqrt(self.size) + 0.03 * self.size)
        asked = queries.select("vec_id", "v").where(F.size("v") == self.width)
        by_vector = self.shelf.keep(asked.groupBy("v").agg(F.min("vec_id").alias("query")), "queries")
        blocks = max(1, math.ceil(by_vector.count() / block))
        probes = self.orders(by_vector.select(F.col("query").alias("id"), "v")).withColumn("block", F.pmod(F.xxhash64("id", F.lit(7)), F.lit(blocks)).cast("int"))
        probes = probes.select("id", "pivots", "vector", "block", F.explode(F.sequence(F.lit(0), F.lit(self.shards - 1))).alias("shard"))
        files = self.files.select("*", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("block"))
        # a shard's share of the candidates, with room for chance
        share = candidates if self.shards == 1 else math.ceil(1.3 * candidates / self.shards) + 20
        # a query's own vector may be among them
        found = probes.groupBy("shard", "block").cogroup(files.groupBy("shard", "block")).applyInPandas(_search(share, k + 1), "query bigint, entry bigint, score double")
        depth = F.row_number().over(Window.partitionBy("query").orderBy(F.desc("score"), "entry"))
        found = found.withColumn("r", depth).where(F.col("r") <= k + 1).drop("r")
        # a vector's best entries serve all queries that equal it
        top = found.join(self.entries.select("entry", "ids"), "entry").select("query", "score", F.explode("ids").alias("vec_id"))
        top = top.withColumn("r", F.row_number().over(Window.partitionBy("query").orderBy(F.desc("score"), "vec_id"))).where(F.col("r") <= k + 1)
        same = asked.join(by_vector, "v").select(F.col("vec_id").alias("query_id"), "query")
        answers = same.join(top, "query").where("query_id <> vec_id")
        rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
        return answers.withColumn("rank", rank.cast("int")).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def cosine(v: F.Column, w: F.Column) -> F.Column:
    """In double precision, the components summed in order."""

    def dot(a, b):
        return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)

    return dot(v, w) / (F.sqrt(dot(v, v)) * F.sqrt(dot(w, w)))


def exact_neighbours(queries: DataFrame, vectors: DataFrame, k: int = 5) -> DataFrame:
    """(query_id, rank, vec_id, score) by a scan of all vectors; both sides from clean()."""
    pairs = queries.select(F.col("vec_id").alias("query_id"), "v").join(vectors.select("vec_id", F.col("v").alias("w")), F.col("query_id") != F.col("vec_id"))
    scored = pairs.select("query_id", "vec_id", cosine(F.col("v"), F.col("w")).alias("score"))
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")).cast("int")
    return scored.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
