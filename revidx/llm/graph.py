"""Connected components of an edge table, by alternating star contractions."""

from __future__ import annotations

from itertools import count

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from revidx.llm.common import Shelf


def _smallest(edges: DataFrame) -> DataFrame:
    """Of each a the smallest b, by aggregates with partial ones before the shuffle."""
    return edges.groupBy("a").agg(F.min("b").alias("m"))


def components(edges: DataFrame, shelf: Shelf, name: str = "components") -> DataFrame:
    """edges (a, b) -> (node, component), component the smallest node reachable; nodes without edges are absent.

    A round links every node's larger neighbours to its smallest one, then every node and its smaller neighbours to
    the smallest of them. Each round's edges are a table in the shared folder; a count and a sum of hashes that are
    taken as it is written tell when nothing changes any more. Rounds go on until then.
    """
    now = edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    tally = None
    for step in count():
        both = now.union(now.select("b", "a"))
        # where the smallest ones turn out few, Spark joins them without moving a root's edges to one task
        large = both.where("b > a").join(_smallest(both), "a").select(F.col("b").alias("a"), F.least("a", "m").alias("b")).where("a <> b")
        star = large.join(_smallest(large), "a")
        star = star.select(F.explode(F.array("a", "b")).alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        seen = Observation()
        now = shelf.keep(star.observe(seen, F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("h")), f"{name}-{step}")
        if step:
            shelf.drop(f"{name}-{step - 1}")
        last, tally = tally, tuple(seen.get.values())
        if tally == last:
            break
    parents = now.select(F.col("a").alias("node"), F.col("b").alias("component"))
    return parents.union(now.select("b", "b").distinct())
