"""How histories change: sizes, distances and concentration of change, and how terms leave together.

All distributions are taken over histograms, never over sorted versions; running sums work on one
row per distinct value.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from revidx.operators.model import by_vector


def _running(hist: DataFrame, value: str, name: str, falling: bool = False) -> DataFrame:
    order = Window.orderBy(F.desc(value) if falling else F.asc(value)).rowsBetween(Window.unboundedPreceding, 0)
    return hist.withColumn(name, F.sum("n").over(order))


def change_size_cdf(stats: DataFrame, skip_first: bool = True) -> DataFrame:
    """(ch, versions, cum_frac): share of versions that change by at most ch terms."""
    rows = stats.where("ver > 1") if skip_first else stats
    hist = _running(rows.groupBy("ch").agg(F.count("*").alias("n")), "ch", "c")
    total = F.sum("n").over(Window.partitionBy())
    return hist.select("ch", F.col("n").alias("versions"), (F.col("c") / total).alias("cum_frac"))


def change_distance_hist(changes: DataFrame) -> DataFrame:
    """(distance, n): versions from one change of a term to its next; stretches that last to the end are left out."""
    gap = F.lead("ver").over(by_vector()) - F.col("ver")
    return changes.select(gap.alias("distance")).where("distance is not null").groupBy("distance").agg(F.count("*").alias("n"))


def change_hazard(hist: DataFrame) -> DataFrame:
    """(distance, n, at_risk, hazard): chance of a change after so many versions, given none before."""
    rest = _running(hist, "distance", "at_risk", falling=True)
    return rest.select("distance", "n", "at_risk", (F.col("n") / F.col("at_risk")).alias("hazard"))


def change_concentration(stats: DataFrame, skip_first: bool = True) -> DataFrame:
    """(ch, version_share, change_share): the versions that change by ch or more, and their share of all change."""
    rows = stats.where("ver > 1") if skip_first else stats
    hist = rows.groupBy("ch").agg(F.count("*").alias("versions"))
    order, everything = Window.orderBy(F.desc("ch")).rowsBetween(Window.unboundedPreceding, 0), Window.partitionBy()
    mass = F.col("ch") * F.col("versions")
    return hist.select("ch", (F.sum("versions").over(order) / F.sum("versions").over(everything)).alias("version_share"), F.try_divide(F.sum(mass).over(order), F.sum(mass).over(everything)).alias("change_share"))


def co_deletion(runs: DataFrame, open_runs: str = "drop") -> DataFrame:
    """(class, pairs, both_deleted, rate) over pairs of terms that stand together in some version.

    class: added in the same version (together) or not (apart); both_deleted: gone in the same version. Counts of
    starts, ends and equal runs give all numbers; no pair is formed.
    """
    rows = runs.where("not open") if open_runs == "drop" else runs
    pairs = lambda n: n * (n - 1) / 2
    closed = F.sum(F.when(~F.col("open"), 1).otherwise(0))
    same_run = rows.groupBy("doc_id", "lo", "hi").agg(closed.alias("n"), F.count("*").alias("k"))
    starts = same_run.groupBy("doc_id", "lo").agg(F.sum("k").alias("n"), F.sum(pairs(F.col("n"))).alias("gone"))
    together = starts.agg(F.sum(pairs(F.col("n"))).alias("pairs"), F.sum("gone").alias("both_deleted"))
    same_end = same_run.groupBy("doc_id", "hi").agg(F.sum("n").alias("n"), F.sum(pairs(F.col("n"))).alias("same"))
    gone_apart = same_end.agg(F.sum(pairs(F.col("n")) - F.col("same")).alias("both_deleted"))
    # at a version: runs that began before and have not ended meet those that begin
    events = starts.select("doc_id", F.col("lo").alias("ver"), F.col("n").alias("begin"), F.lit(0).alias("end")).unionByName(
        same_run.groupBy("doc_id", "hi").agg(F.sum("k").alias("end")).select("doc_id", (F.col("hi") + 1).alias("ver"), F.lit(0).alias("begin"), "end")
    )
    events = events.groupBy("doc_id", "ver").agg(F.sum("begin").alias("begin"), F.sum("end").alias("end"))
    before = Window.partitionBy("doc_id").orderBy("ver").rowsBetween(Window.unboundedPreceding, -1)
    alive = F.coalesce(F.sum("begin").over(before), F.lit(0)) - F.coalesce(F.sum("end").over(before), F.lit(0)) - F.col("end")
    apart = events.withColumn("alive", alive).agg(F.sum(F.col("begin") * F.col("alive")).alias("pairs")).crossJoin(gone_apart)
    both = together.select(F.lit("together").alias("class"), "*").unionByName(apart.select(F.lit("apart").alias("class"), "*"))
    count = lambda c: F.coalesce(F.col(c), F.lit(0)).cast("bigint").alias(c)
    return both.select("class", count("pairs"), count("both_deleted")).withColumn("rate", F.try_divide("both_deleted", "pairs"))


def co_deletion_pairs(runs: DataFrame, open_runs: str = "drop") -> DataFrame:
    """The same by forming the pairs: for small histories and tests."""
    rows = runs.where("not open") if open_runs == "drop" else runs
    a, b = rows.alias("a"), rows.alias("b")
    met = a.join(b, (F.col("a.doc_id") == F.col("b.doc_id")) & (F.col("a.term") < F.col("b.term")) & (F.col("a.lo") <= F.col("b.hi")) & (F.col("b.lo") <= F.col("a.hi")))
    kind = F.when(F.col("a.lo") == F.col("b.lo"), "together").otherwise("apart")
    gone = (F.col("a.hi") == F.col("b.hi")) & ~F.col("a.open")
    out = met.groupBy(kind.alias("class")).agg(F.count("*").alias("pairs"), F.sum(gone.cast("bigint")).alias("both_deleted"))
    return out.withColumn("rate", F.try_divide("both_deleted", "pairs"))


def blow_up(versions: DataFrame) -> DataFrame:
    """Postings of an index of every version over those of an index of last versions."""
    n = F.size("terms").cast("bigint")
    return versions.agg(F.sum(n).alias("all_versions"), F.sum(F.when(F.col("ver") == F.col("m"), n)).alias("last_versions")).withColumn("blow_up", F.try_divide("all_versions", "last_versions"))
