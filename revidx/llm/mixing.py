"""Mixing sources to target weights by entropy balancing.

Every document gets a rate, as near as can be (in relative entropy over documents) to one copy
each, such that each source's words come to its target. The convex dual has one multiplier per
source; its solution tilts rates exponentially in a document's size: rate = exp(lambda * size /
mean size), held at the cap. Newton steps on the logarithm of the source's words, inside a
bracket, find lambda; their sums run as Spark aggregates over the histogram (source, size, n),
which is all that rates depend on. Rounding goes down a source's sizes: each size gets the whole
number of copies that brings the words taken so far nearest to the rates' words; the rest is met
by a few single copies. Within a size, the documents with the smallest hashes get the odd copies.

Null sources are a source of their own, last in order; null texts and texts without words have
size 0, rate 1 and one copy, of no words. A source without words has target 0. Equal rows with
equal keys share a hash and are dealt copies by any order among them, the same total in all runs.
An empty table gives an empty result. Of the rows' columns only doc_id and source are returned.
"""

from __future__ import annotations

from itertools import count

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from revidx.llm.common import Shelf, ship

ship(__name__)

CAP = 3.0
SALTS = 64


def word_count(text: Column) -> Column:
    """Runs of characters other than ASCII white space; 0 for null."""
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("bigint")


def source_targets(sizes: DataFrame, weights: tuple[float, ...] = (5.0, 2.0, 1.0), cap: float = CAP) -> DataFrame:
    """(source, source_size) -> + weight, target. Works on one row per source, in one task.

    Weights repeat over the sources in order. A target is its weight's share of all sizes; beyond
    cap * source_size it stops there and the excess goes to the others by weight, until none is
    above. The sources that stop are those with the least capacity per weight: sorted by that, the
    shares after stopping the first k follow from running sums, and the first k at which the next
    source holds its share is the answer.
    """
    order = Window.orderBy(F.col("source").isNull(), F.col("source"))
    ranked = sizes.withColumn("weight", F.element_at(F.array(*map(F.lit, weights)), (F.row_number().over(order) - 1) % len(weights) + 1))
    room = Window.orderBy(F.col("source_size") / F.col("weight"), "weight", F.col("source").isNull(), "source")
    before, all_rows = room.rowsBetween(Window.unboundedPreceding, -1), Window.partitionBy()
    ranked = (
        ranked.withColumn("_left", F.sum("source_size").over(all_rows) - cap * F.coalesce(F.sum("source_size").over(before), F.lit(0)))
        .withColumn("_open", F.sum("weight").over(all_rows) - F.coalesce(F.sum("weight").over(before), F.lit(0.0)))
        .withColumn("_unit", F.col("_left") / F.col("_open"))
        .withColumn("_fits", F.col("_unit") * F.col("weight") <= cap * F.col("source_size"))
        .withColumn("_stop", F.min(F.when(F.col("_fits"), F.struct(F.col("source_size") / F.col("weight"), "weight", F.col("source").isNull(), F.coalesce("source", F.lit("")), "_unit"))).over(all_rows))
    )
    level = F.col("_stop._unit")
    return ranked.select("source", "source_size", "weight", F.least(cap * F.col("source_size"), F.coalesce(level * F.col("weight"), cap * F.col("source_size"))).cast("double").alias("target"))


def _sum_rates(cells: DataFrame, state: DataFrame, cap: float) -> DataFrame:
    """Of each open source: words at its lambda, and their derivative."""
    x = F.col("size") / F.col("mean_size")
    rate = F.least(F.lit(cap), F.exp(F.least(F.col("lam") * x, F.lit(50.0))))
    inner = F.when(rate < cap, rate).otherwise(0.0)
    joined = cells.join(state.where(~F.col("done")).select("source_key", "lam", "mean_size"), "source_key")
    return joined.groupBy("source_key").agg(F.sum(F.col("n") * F.col("size") * rate).alias("f"), F.sum(F.col("n") * F.col("size") * x * inner).alias("df"))


def solve_rates(cells: DataFrame, targets: DataFrame, shelf: Shelf, cap: float = CAP, tolerance: float = 1e-7) -> DataFrame:
    """(source_key, lam, mean_size, ...): the dual's solution. One aggregate over the histogram per step, until every
    source is at its target or its bracket is closed."""
    # lambda = 0 gives source_size; above it the words grow, below it they shrink
    state = targets.select(
        "source_key", "source_size", "target", "mean_size", F.lit(0.0).alias("lam"),
        F.when(F.col("target") >= F.col("source_size"), 0.0).otherwise(-1e6).alias("lo"), F.when(F.col("target") > F.col("source_size"), 1e6).otherwise(0.0).alias("hi"),
        (F.col("target") >= cap * F.col("source_size") * (1 - 1e-12)).alias("full"),
    ).withColumn("done", F.col("full") | (F.col("source_size") == 0))
    state = shelf.keep(state, "state0")
    for step in count(1):
        sums = _sum_rates(cells, state, cap)
        miss = F.col("f") - F.col("target")
        moved = (
            state.join(sums, "source_key", "left")
            .withColumn("done", F.col("done") | F.coalesce(F.abs(miss) <= tolerance * F.col("target"), F.lit(True)) | (F.col("hi") - F.col("lo") < 1e-9))
            .withColumn("lo", F.when(miss < 0, F.greatest("lo", "lam")).otherwise(F.col("lo")))
            .withColumn("hi", F.when(miss > 0, F.least("hi", "lam")).otherwise(F.col("hi")))
        )
        # Newton on log f - log target, in lambda; outside the bracket, or flat, halve or double
        newton = F.col("lam") - F.col("f") * F.ln(F.col("f") / F.col("target")) / F.when(F.col("df") > 0, F.col("df"))
        middle = F.when(F.col("hi") >= 1e6, F.col("lam") * 2 + 1).when(F.col("lo") <= -1e6, F.col("lam") * 2 - 1).otherwise((F.col("lo") + F.col("hi")) / 2)
        inside = newton.isNotNull() & (newton > F.col("lo")) & (newton < F.col("hi")) & (F.col("f") > 0)
        moved = moved.withColumn("lam", F.when(F.col("done"), F.col("lam")).when(inside, newton).otherwise(middle)).select(state.columns)
        state = shelf.keep(moved, f"state{step}")
        if state.where(~F.col("done")).isEmpty():
            break
    return state


#: So many sizes of a source are moved at once when its rounding is finished: 3 ** 10 ways are tried.
POLISHED = 10


def _round_cells(cap: float):
    def run(pdf):
        """Copies of each size of one source. From the largest size down, words over or missing are carried on; what is
        left at the end is met by single copies of one size or of two, then of the smallest sizes together."""
        import math
        from itertools import product

        import numpy as np

        pdf = pdf.sort_values("size", ascending=False, ignore_index=True)
        carry, copies = 0.0, []
        for size, n, rate in zip(pdf["size"].tolist(), pdf["n"].tolist(), pdf["rate"].tolist(), strict=True):
            due = carry + n * rate * size
            c = n if size == 0 else max(0, min(int(cap * n), math.floor(due / size + 0.5)))
            carry = due - c * size
            copies.append(c)
        copies, sizes = np.array(copies), pdf["size"].to_numpy()
        most = (cap * pdf["n"].to_numpy()).astype(np.int64)
        while True:  # carry > 0: words are missing; each move brings it nearer to 0
            # one copy more or less of a size (or of none, index -1), for one less or more of another
            more = np.concatenate([np.flatnonzero((copies < most) & (sizes > 0)), [-1]])
            less = np.concatenate([np.flatnonzero((copies > 0) & (sizes > 0))[::-1], [-1]])
            plus, minus = np.where(more >= 0, sizes[more], 0), np.where(less >= 0, sizes[less], 0)
            rising = np.argsort(minus, kind="stable")
            less, minus = less[rising], minus[rising]
            at = np.searchsorted(minus, plus - carry)
            near = np.stack([np.clip(at - 1, 0, len(minus) - 1), np.clip(at, 0, len(minus) - 1)])
            left = np.abs(carry - plus + minus[near])
            side, i = np.unravel_index(left.argmin(), left.shape)
            j = near[side, i]
            if left[side, i] >= abs(carry) - 1e-9 or more[i] == less[j]:
                break
            carry -= plus[i] - minus[j]
            if more[i] >= 0:
                copies[more[i]] += 1
            if less[j] >= 0:
                copies[less[j]] -= 1
        # swaps of two sizes can end in a dead end: then one copy more or less of any of the smallest sizes, all at once
        few = np.flatnonzero(sizes > 0)[-POLISHED:]
        steps = np.array(list(product((0, 1, -1), repeat=len(few))), np.int8)
        sums, moved = steps @ sizes[few], np.abs(steps).sum(axis=1)
        while len(few):
            fits = ((copies[few] + steps >= 0) & (copies[few] + steps <= most[few])).all(axis=1)
            left = np.where(fits, np.abs(carry - sums), np.inf)
            near = np.flatnonzero(left <= left.min() + 1e-9)
            i = near[moved[near].argmin()]
            if left[i] >= abs(carry) - 1e-9:
                break
            copies[few] += steps[i]
            carry -= sums[i]
        return pdf.assign(copies=copies)[["source_key", "size", "n", "copies"]]

    return run


def mix(docs: DataFrame, weights: tuple[float, ...] = (5.0, 2.0, 1.0), cap: float = CAP, size: Column | None = None, source: str = "source", doc_id: str = "doc_id", shelf: Shelf | None = None) -> DataFrame:
    """One row per document: doc_id, text_key, size, source_size, target, rate, copies, taken, source.

    The histogram has a row per source and distinct size; a source's part of it (as many rows as it
    has distinct sizes) is rounded in one task. Documents are ranked within (source, size, salt).
    """
    spark = docs.sparkSession
    shelf = shelf or Shelf(spark, "mixing")
    text_key = F.xxhash64(F.coalesce(F.col("text"), F.lit(""))) if "text" in docs.columns else F.lit(0).cast("bigint")
    rows = docs.select(F.col(doc_id).alias("doc_id"), text_key.alias("text_key"), F.col(source).alias("source"), (word_count(F.col("text")) if size is None else size).alias("size"))
    # null gets a key that no source has
    rows = rows.withColumn("source_key", F.concat(F.when(F.col("source").isNull(), "0").otherwise("1"), F.coalesce("source", F.lit(""))))
    rows = shelf.keep(rows.withColumn("salt", F.pmod(F.xxhash64("doc_id", "text_key", F.lit(11)), F.lit(SALTS)).cast("int")).drop("source"), "rows")
    fine = shelf.keep(rows.groupBy("source_key", "size", "salt").agg(F.count("*").alias("n")), "fine")
    cells = shelf.keep(fine.groupBy("source_key", "size").agg(F.sum("n").alias("n")), "cells")
    sums = cells.groupBy("source_key").agg(F.sum(F.col("size") * F.col("n")).cast("bigint").alias("source_size"), F.sum("n").alias("source_docs"))
    own_source = F.when(F.col("source_key").startswith("1"), F.expr("substr(source_key, 2)"))
    sums = sums.withColumn("source", own_source)
    targets = source_targets(sums.select("source", "source_size", "source_docs"), weights, cap).join(sums.select(F.col("source").alias("s"), "source_key", "source_docs"), F.col("source").eqNullSafe(F.col("s"))).drop("s")
    targets = shelf.keep(targets.withColumn("mean_size", F.greatest(F.col("source_size") / F.col("source_docs"), F.lit(1e-9))), "targets")
    state = solve_rates(cells, targets, shelf, cap)
    rate = F.when(F.col("full"), F.lit(cap)).otherwise(F.least(F.lit(cap), F.exp(F.least(F.col("lam") * F.col("size") / F.col("mean_size"), F.lit(50.0)))))
    rated = cells.join(state, "source_key").select("source_key", "size", "n", F.when(F.col("size") > 0, rate).otherwise(F.lit(1.0)).alias("rate"))
    rounded = rated.groupBy("source_key").applyInPandas(_round_cells(cap), "source_key string, size bigint, n bigint, copies bigint")
    # odd copies of a size go to its salts in turn, so that ranks are only needed within one salt
    salts = Window.partitionBy("source_key", "size").orderBy("salt").rowsBetween(Window.unboundedPreceding, -1)
    split = fine.withColumn("before", F.coalesce(F.sum("n").over(salts), F.lit(0))).join(rounded.withColumnRenamed("n", "cell_n"), ["source_key", "size"])
    odd = F.col("copies") % F.col("cell_n")
    split = split.select("source_key", "size", "salt", F.expr("copies div cell_n").alias("base"), F.greatest(F.lit(0), F.least(odd - F.col("before"), F.col("n"))).alias("odd"))
    split = split.join(rated.select("source_key", "size", "rate"), ["source_key", "size"]).join(targets.select("source_key", "source_size", "target"), "source_key")
    split = shelf.keep(split, "split")
    rank = F.row_number().over(Window.partitionBy("source_key", "size", "salt").orderBy(F.xxhash64("doc_id", "text_key", F.lit(29)), "doc_id", "text_key"))
    dealt = rows.join(split, ["source_key", "size", "salt"]).withColumn("copies", F.col("base") + F.when(rank <= F.col("odd"), 1).otherwise(0))
    return dealt.select("doc_id", "text_key", "size", "source_size", "target", "rate", "copies", (F.col("copies") * F.col("size")).alias("taken"), own_source.alias("source"))
