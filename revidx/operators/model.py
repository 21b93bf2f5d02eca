"""Versioned sets: versions, changes, runs, statistics.

versions: doc_id, ver (1..m, dense), m, text (may be absent), terms (a set, as a sorted array).
changes: doc_id, ver, m, term, kind (first, again, gone): a term that enters or leaves.
runs: doc_id, term, lo, hi, m, open: a longest stretch of versions that hold the term.

All frames of one history are partitioned by doc_id: the windows below ask for (doc_id) or
(doc_id, term), which a partitioning by doc_id serves, so a plan from versions to postings
shuffles once. No plan here has a row per (document, version, term): only changes are exploded.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from revidx.sources.scratch import stash

WORD = r"(\p{L}+)"


def by_doc(*order: str | Column):
    return Window.partitionBy("doc_id").orderBy(*order)


def by_vector():
    return Window.partitionBy("doc_id", "term").orderBy("ver")


def words(text: Column) -> Column:
    return F.regexp_extract_all(F.lower(F.coalesce(text, F.lit(""))), F.lit(WORD), F.lit(1))


def term_set(text: Column) -> Column:
    return F.array_sort(F.array_distinct(words(text)))


def tokenise(rows: DataFrame, text: str = "text", bag: bool = False) -> DataFrame:
    """rows with terms; with bag, also tf: an array of (term, tf)."""
    out = rows.withColumn("terms", term_set(F.col(text)))
    if not bag:
        return out

    def count(state, word):
        # words are sorted: equal ones follow each other
        same = (F.size(state) > 0) & (F.try_element_at(state, F.lit(-1))["term"] == word)
        more = F.concat(F.slice(state, F.lit(1), F.greatest(F.size(state) - 1, F.lit(0))), F.array(F.struct(word.alias("term"), (F.try_element_at(state, F.lit(-1))["tf"] + 1).alias("tf"))))
        return F.when(same, more).otherwise(F.concat(state, F.array(F.struct(word.alias("term"), F.lit(1).alias("tf")))))

    zero = F.array().cast("array<struct<term:string,tf:int>>")
    return out.withColumn("tf", F.aggregate(F.array_sort(words(F.col(text))), zero, count))


def number_versions(rows: DataFrame, *order: str | Column) -> DataFrame:
    """ver: 1, 2, ... in the given order within doc_id; m: how many."""
    everything = by_doc(*order).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return rows.withColumn("ver", F.row_number().over(by_doc(*order))).withColumn("m", F.count("*").over(everything).cast("int"))


def drop_repeats(versions: DataFrame) -> DataFrame:
    """Without versions whose text is that of the version before; numbered anew. Equal sets with other texts stay."""
    digest = F.sha2(F.coalesce("text", F.lit("")), 256)
    marked = versions.withColumn("_same", digest.eqNullSafe(F.lag(digest).over(by_doc("ver"))))
    return number_versions(marked.where(~F.col("_same")).drop("_same").withColumnRenamed("ver", "_ver").drop("m"), "_ver").drop("_ver")


def to_changes(versions: DataFrame) -> DataFrame:
    """The symmetric difference of each version with the one before; before the first one there is an empty one. Versions
    that come with entered and left are not compared again."""

    def tagged(terms: Column, into: bool) -> Column:
        return F.transform(terms, lambda t: F.struct(t.alias("term"), F.lit(into).alias("into")))

    both = with_delta(versions)
    delta = F.concat(tagged(F.col("entered"), True), tagged(F.col("left"), False))
    rows = both.select("doc_id", "ver", "m", F.explode(delta).alias("c")).select("doc_id", "ver", "m", "c.term", "c.into")
    return classify(rows)


def with_delta(versions: DataFrame) -> DataFrame:
    """doc_id, ver, m, entered, left: versions by what is new in them and what is gone, which is all that changes need."""
    if "entered" in versions.columns:
        return versions.select("doc_id", "ver", "m", "entered", "left")
    before = F.coalesce(F.lag("terms").over(by_doc("ver")), F.array().cast("array<string>"))
    both = versions.select("doc_id", "ver", "m", "terms", before.alias("before"))
    return both.select("doc_id", "ver", "m", F.array_except("terms", "before").alias("entered"), F.array_except("before", "terms").alias("left"))


def to_changes_exploded(versions: DataFrame) -> DataFrame:
    """The same from one row per (document, version, term), for versions too large for one row's array."""
    rows = versions.select("doc_id", "ver", "m", F.explode("terms").alias("term"))
    starts = rows.withColumn("p", F.lag("ver").over(by_vector())).where("p is null or p < ver - 1").select("doc_id", "ver", "m", "term", F.lit(True).alias("into"))
    ends = rows.withColumn("n", F.lead("ver").over(by_vector())).where("ver < m and (n is null or n > ver + 1)").select("doc_id", (F.col("ver") + 1).alias("ver"), "m", "term", F.lit(False).alias("into"))
    return classify(starts.unionByName(ends))


def classify(rows: DataFrame) -> DataFrame:
    """kind of a change: first entry, entry again, or gone."""
    kind = F.when(F.row_number().over(by_vector()) == 1, "first").when(F.col("into"), "again").otherwise("gone")
    return rows.withColumn("kind", kind).select("doc_id", "ver", "m", "term", "kind")


def to_runs(changes: DataFrame) -> DataFrame:
    """An entry and the exit after it, or the last version."""
    end = F.lead("ver").over(by_vector())
    rows = changes.withColumn("end", end).where("kind <> 'gone'")
    return rows.select("doc_id", "term", F.col("ver").alias("lo"), F.coalesce(F.col("end") - 1, F.col("m")).alias("hi"), "m", F.col("end").isNull().alias("open"))


def runs_to_changes(runs: DataFrame) -> DataFrame:
    """The inverse of to_runs."""
    first = runs.select("doc_id", F.col("lo").alias("ver"), "m", "term", F.lit(True).alias("into"))
    last = runs.where("hi < m").select("doc_id", (F.col("hi") + 1).alias("ver"), "m", "term", F.lit(False).alias("into"))
    return classify(first.unionByName(last))


def expand(runs: DataFrame) -> DataFrame:
    """Every (doc_id, ver, term): for tests and for the index that treats versions as documents."""
    return runs.select("doc_id", F.explode(F.sequence("lo", "hi")).alias("ver"), "term")


def runs_tf(versions: DataFrame) -> DataFrame:
    """Longest stretches of one frequency: doc_id, term, lo, hi, m, tf. versions has tf."""
    rows = versions.select("doc_id", "ver", "m", F.explode("tf").alias("c")).select("doc_id", "ver", "m", "c.term", "c.tf")
    island = F.when((F.lag("ver").over(by_vector()) == F.col("ver") - 1) & (F.lag("tf").over(by_vector()) == F.col("tf")), 0).otherwise(1)
    rows = rows.withColumn("new", island).withColumn("run", F.sum("new").over(by_vector()))
    return rows.groupBy("doc_id", "term", "run").agg(F.min("ver").alias("lo"), F.max("ver").alias("hi"), F.first("m").alias("m"), F.first("tf").alias("tf")).drop("run")


def version_stats(versions: DataFrame, changes: DataFrame) -> DataFrame:
    """Per version: ch, ins, del, fo, re, sizes before and after, terms seen before. Versions without change are there."""
    count = lambda kind: F.count(F.when(F.col("kind") == kind, 1))
    per = changes.groupBy("doc_id", "ver").agg(count("first").alias("fo"), count("again").alias("re"), count("gone").alias("del"))
    rows = versions.select("doc_id", "ver", "m", F.size("terms").cast("bigint").alias("s_ver")).join(per, ["doc_id", "ver"], "left").fillna(0, ["fo", "re", "del"])
    before = by_doc("ver").rowsBetween(Window.unboundedPreceding, -1)
    everything = by_doc("ver").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return rows.withColumns({
        "ins": F.col("fo") + F.col("re"), "ch": F.col("fo") + F.col("re") + F.col("del"),
        "s_doc": F.sum("fo").over(everything), "s_prev": F.coalesce(F.lag("s_ver").over(by_doc("ver")), F.lit(0).cast("bigint")),
        "seen_prev": F.coalesce(F.sum("fo").over(before), F.lit(0).cast("bigint")),
    })


def split_change(stats: DataFrame) -> DataFrame:
    """Insertions and deletions from the change and the two sizes alone."""
    grown = F.col("s_ver") - F.col("s_prev")
    return stats.withColumns({"ins": F.expr("(ch + s_ver - s_prev) div 2"), "del": (F.col("ch") - grown) / 2}).withColumn("del", F.col("del").cast("bigint"))


def first_level(changes: DataFrame) -> DataFrame:
    """(term, doc_id) pairs, each once: first entries."""
    return changes.where("kind = 'first'").select("term", "doc_id")


def rarities(level1: DataFrame, n_docs: int) -> DataFrame:
    """term, doc_freq, idf: a dictionary without ids, for which no ranges are needed. A null doc_id is no document of a term."""
    counted = level1.groupBy("term").agg(F.count("doc_id").alias("doc_freq"))
    return counted.withColumn("idf", F.log(F.try_divide(F.lit(float(n_docs)), F.col("doc_freq"))))


def dictionary(level1: DataFrame, n_docs: int) -> DataFrame:
    """term, doc_freq, idf, term_id. Ids run on over range partitions: offsets come from the partitions' counts."""
    ranged = range_parts(rarities(level1, n_docs), "term")
    local = F.row_number().over(Window.partitionBy("_part").orderBy("term"))
    totals = ranged.groupBy("_part").agg(F.count("*").alias("n"))
    offset = F.coalesce(F.sum("n").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    starts = totals.select(F.col("_part"), offset.alias("start"))
    return ranged.withColumn("local", local).join(F.broadcast(starts), "_part").select("term", "doc_freq", "idf", (F.col("start") + F.col("local") - 1).alias("term_id"))


def range_parts(rows: DataFrame, key: str) -> DataFrame:
    """rows with _part: the number of their range partition in order of key. They are written once: Spark draws the
    bounds of ranges from a sample, and another one each time that a plan is run or its columns differ."""
    return stash(rows.repartitionByRange(key).withColumn("_part", F.spark_partition_id()), "ranges")


def to_bits(runs: DataFrame) -> DataFrame:
    """(doc_id, term, bits): a character per version."""
    spans = F.array_sort(F.collect_list(F.struct("lo", "hi")))
    grouped = runs.groupBy("doc_id", "term").agg(spans.alias("r"), F.first("m").alias("m"))
    zero = F.struct(F.lit("").alias("s"), F.lit(0).alias("at"))
    step = lambda a, r: F.struct(F.concat(a["s"], F.repeat(F.lit("0"), r["lo"] - a["at"] - 1), F.repeat(F.lit("1"), r["hi"] - r["lo"] + 1)).alias("s"), r["hi"].alias("at"))
    full = F.aggregate("r", zero, step, lambda a: a["s"])
    return grouped.select("doc_id", "term", F.rpad(full, F.col("m"), F.lit("0")).alias("bits"))


def to_words(runs: DataFrame) -> DataFrame:
    """(doc_id, term, word, bits): 64 versions a word as the bits of a bigint, the first one the lowest. Words of zeros
    are absent."""
    words = F.explode(F.sequence(F.expr("cast((lo - 1) div 64 as int)"), F.expr("cast((hi - 1) div 64 as int)"))).alias("word")
    cut = runs.select("doc_id", "term", "lo", "hi", words).select("doc_id", "term", "word", F.greatest(F.col("lo") - 64 * F.col("word"), F.lit(1)).cast("int").alias("a"), F.least(F.col("hi") - 64 * F.col("word"), F.lit(64)).cast("int").alias("z"))
    mask = F.expr("shiftrightunsigned(-1L, 64 - (z - a + 1)) << (a - 1)")
    return cut.withColumn("mask", mask).groupBy("doc_id", "term", "word").agg(F.bit_or("mask").alias("bits"))


def from_bits(bits: DataFrame) -> DataFrame:
    """(doc_id, term, bits) of to_bits -> runs."""
    at = F.sequence(F.lit(1), F.char_length("bits"))
    m = F.char_length("bits")
    here = lambda i: F.substring(F.col("bits"), i, F.lit(1))
    starts = F.filter(at, lambda i: (here(i) == "1") & ((i == 1) | (here(i - 1) == "0")))
    ends = F.filter(at, lambda i: (here(i) == "1") & ((i == m) | (here(i + 1) == "0")))
    rows = bits.select("doc_id", "term", m.alias("m"), F.explode(F.arrays_zip(starts.alias("lo"), ends.alias("hi"))).alias("r"))
    return rows.select("doc_id", "term", "r.lo", "r.hi", "m", (F.col("r.hi") == F.col("m")).alias("open"))


def stitch_epochs(runs: DataFrame) -> DataFrame:
    """Runs found in separate stretches of a long chain: those that touch are one."""
    order = Window.partitionBy("doc_id", "term").orderBy("lo")
    rows = runs.withColumn("new", F.when(F.lag("hi").over(order) == F.col("lo") - 1, 0).otherwise(1)).withColumn("run", F.sum("new").over(order))
    rows = rows.groupBy("doc_id", "term", "run").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"), F.max("m").alias("m"))
    return rows.select("doc_id", "term", "lo", "hi", "m", (F.col("hi") == F.col("m")).alias("open"))
