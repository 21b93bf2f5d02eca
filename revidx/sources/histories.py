"""Version histories made from the given tables: each builder gives versions (doc_id, ver, m, terms, and text or tf where
they exist).

Two are synthetic: a text is cut into segments that are born, die and come back mostly at a few
"big" versions of their document, and single words come and go besides. All chances are md5
hashes, so that any engine can make the same history.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from revidx.operators.model import drop_repeats, number_versions, term_set, tokenise, words
from revidx.sources.tables import strip_html, table


def hash32(*parts) -> Column:
    """The first 32 bits of md5 over the parts joined by bars."""
    joined = F.concat_ws("|", *[p.cast("string") if isinstance(p, Column) else F.lit(str(p)) for p in parts])
    return F.conv(F.substring(F.md5(joined), 1, 8), 16, 10).cast("bigint")


@dataclass(frozen=True)
class RevisionSpec:
    """Shares in percent; base + a hash below spread is the number of versions."""

    base: int = 6
    spread: int = 59
    born_first: int = 55
    born_big: int = 92
    immortal: int = 45
    dies_big: int = 80
    short_life: int = 92
    slots: int = 4
    noise: int = 45


DOCUMENTS, PAGES = RevisionSpec(), RevisionSpec(base=3, spread=25)


def revise(texts: DataFrame, spec: RevisionSpec) -> DataFrame:
    """(doc_id, text) -> versions, with entered and left: what a version has that the one before had not, and the other way.

    Texts are shuffled, versions are not: a document's are made within its row.
    """
    doc, m = F.col("doc_id"), F.col("m")
    texts = texts.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    other = texts.select((doc - 1).alias("doc_id"), term_set(F.col("text")).alias("others"))
    rows = texts.join(other.hint("merge"), "doc_id", "left").withColumn("m", (F.lit(spec.base) + hash32(doc, "m") % spec.spread).cast("int")).withColumn("words", term_set(F.col("text")))

    def big(i: Column) -> Column:
        return (2 + hash32(doc, "big", i % (1 + F.expr("m div 12"))) % (m - 1)).cast("int")

    def born(i: Column) -> Column:
        u = hash32(doc, i, "b") % 100
        return F.when(u < spec.born_first, 1).when(u < spec.born_big, big(hash32(doc, i, "bk"))).otherwise(1 + hash32(doc, i, "ba") % m).cast("int")

    def dies(i: Column, birth: Column) -> Column:
        u = hash32(doc, i, "d") % 100
        return F.when(u < spec.immortal, m + 1).when(u < spec.dies_big, big(hash32(doc, i, "dk"))).when(u < spec.short_life, birth + 1 + hash32(doc, i, "ds") % 3).otherwise(birth + 1 + hash32(doc, i, "da") % m).cast("int")

    def returns(i: Column, death: Column) -> Column:
        return F.when(hash32(doc, i, "r") % 4 == 0, death + 1 + hash32(doc, i, "g") % 3).cast("int")

    cut = F.filter(F.transform(F.split("text", r"[.\n]+"), lambda x, i: F.struct(x.alias("segment"), i.alias("i"))), lambda s: F.trim(s["segment"]) != "")
    cut = F.transform(cut, lambda s: F.struct(F.array_distinct(words(s["segment"])).alias("terms"), s["i"].alias("i"), born(s["i"]).alias("birth")))
    cut = F.transform(cut, lambda s: F.struct(s["terms"].alias("terms"), s["i"].alias("i"), s["birth"].alias("birth"), dies(s["i"], s["birth"]).alias("d")))
    cut = F.transform(cut, lambda s: F.struct(s["terms"].alias("terms"), s["i"].alias("i"), s["birth"].alias("birth"), F.when((s["d"] <= s["birth"]) | (s["d"] > m), m + 1).otherwise(s["d"]).alias("death")))
    cut = F.transform(cut, lambda s: F.struct(s["terms"].alias("terms"), s["birth"].alias("birth"), s["death"].alias("death"), returns(s["i"], s["death"]).alias("back")))

    # words that come and go: a word of the document is taken out, or one of the next document put in
    pool = lambda out: F.when(out, F.col("words")).otherwise(F.col("others"))
    slots = F.flatten(F.transform(F.sequence(F.lit(2), m), lambda v: F.transform(F.sequence(F.lit(0), F.lit(spec.slots - 1)), lambda s: F.struct(v.alias("v"), s.alias("s")))))
    slots = F.filter(slots, lambda x: hash32(doc, x["v"], x["s"], "n") % 100 < spec.noise)
    slots = F.transform(slots, lambda x: F.struct(x["v"].alias("v"), x["s"].alias("s"), (hash32(doc, x["v"], x["s"], "k") % 2 == 0).alias("out"), (hash32(doc, x["v"], x["s"], "l") % 100).alias("u"), hash32(doc, x["v"], x["s"], "x").alias("x"), hash32(doc, x["v"], x["s"], "w").alias("w")))
    slots = F.filter(slots, lambda x: F.size(pool(x["out"])) > 0)
    length = lambda x: F.when(x["u"] < 40, 1 + x["x"] % 3).when(x["u"] < 70, 1 + x["x"] % 11).otherwise(m)
    slots = F.transform(slots, lambda x: F.struct(x["out"].alias("out"), F.get(pool(x["out"]), (x["w"] % F.size(pool(x["out"]))).cast("int")).alias("word"), x["v"].alias("a"), F.least(m.cast("bigint"), x["v"] + length(x) - 1).alias("z")))
    rows = rows.select("doc_id", "m", cut.alias("lives"), slots.alias("noise"))

    def at(v: Column) -> Column:
        # lives and noise are named twice, which keeps Spark from making them again for every version
        alive, back = F.filter("lives", lambda s: (s["birth"] <= v) & (v < s["death"])), F.filter("lives", lambda s: s["back"] <= v)
        base = F.flatten(F.transform(F.concat(alive, back), lambda s: s["terms"]))
        here = lambda x: (x["a"] <= v) & (v <= x["z"])
        gone, new = F.filter("noise", lambda x: x["out"] & here(x)), F.filter("noise", lambda x: ~x["out"] & here(x))
        return F.sort_array(F.array_union(F.array_except(base, F.transform(gone, lambda x: x["word"])), F.transform(new, lambda x: x["word"])))

    none = F.array().cast("array<string>")
    rows = rows.select("doc_id", "m", F.transform(F.sequence(F.lit(1), m), at).alias("all"))

    def beside(x: Column, i: Column) -> Column:
        before = F.coalesce(F.get(F.col("all"), i - 1), none)
        return F.struct((i + 1).alias("ver"), x.alias("terms"), F.array_except(x, before).alias("entered"), F.array_except(before, x).alias("left"))

    return rows.select("doc_id", "m", F.explode(F.transform("all", beside)).alias("v")).select("doc_id", "v.ver", "m", "v.terms", "v.entered", "v.left")


def revised_documents(spark: SparkSession, sf_dir: str, spec: RevisionSpec = DOCUMENTS) -> DataFrame:
    return revise(table(spark, sf_dir, "documents").select("doc_id", "text"), spec)


def revised_pages(spark: SparkSession, sf_dir: str, spec: RevisionSpec = PAGES) -> DataFrame:
    return revise(table(spark, sf_dir, "pages").select(F.col("page_id").alias("doc_id"), strip_html(F.col("html")).alias("text")), spec)


def dialogue(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A conversation is a document, its turns are versions, those without a number the last."""
    rows = table(spark, sf_dir, "conversations").select(F.col("conv_id").alias("doc_id"), "turn", "text")
    return tokenise(number_versions(rows, F.col("turn").asc_nulls_last()), bag=True).select("doc_id", "ver", "m", "text", "terms", "tf")


def _from_presence(rows: DataFrame, last: DataFrame) -> DataFrame:
    """(doc_id, ver, term) and (doc_id, m) -> versions on a dense axis."""
    sets = rows.groupBy("doc_id", "ver").agg(F.array_sort(F.collect_set("term")).alias("terms"))
    axis = last.select("doc_id", "m", F.explode(F.sequence(F.lit(1), "m")).alias("ver"))
    return axis.join(sets, ["doc_id", "ver"], "left").select("doc_id", "ver", "m", F.coalesce("terms", F.array().cast("array<string>")).alias("terms"))


def supplier_months(spark: SparkSession, sf_dir: str, trailing: int = 3) -> DataFrame:
    """A supplier is a document, a month a version, a part a term while it shipped within the trailing months."""
    month = (F.year("l_shipdate") - 1995) * 12 + F.month("l_shipdate")
    rows = table(spark, sf_dir, "lineitem").select(F.col("l_suppkey").alias("doc_id"), month.alias("mo"), F.col("l_partkey").cast("string").alias("term")).where("mo >= 1").distinct()
    last = rows.groupBy("doc_id").agg(F.max("mo").alias("m"))
    seen = rows.join(last, "doc_id").select("doc_id", "term", F.explode(F.sequence("mo", F.least(F.col("mo") + trailing - 1, F.col("m")))).alias("ver"))
    return _from_presence(seen, last)


def user_days(spark: SparkSession, sf_dir: str, trailing: int = 7) -> DataFrame:
    """A user is a document, a day a version, an event kind with its k a term for the trailing days."""
    events = table(spark, sf_dir, "events").select("user_id", F.to_date("ts").alias("d"), F.concat_ws(":", "event_type", F.get_json_object("props", "$.k")).alias("term"))
    start = events.agg(F.min("d").alias("d0"))
    rows = events.crossJoin(F.broadcast(start)).select(F.col("user_id").alias("doc_id"), (F.datediff("d", "d0") + 1).alias("day"), "term").distinct()
    last = rows.groupBy("doc_id").agg((F.max("day") + trailing - 1).alias("m"))
    seen = rows.select("doc_id", "term", F.explode(F.sequence("day", F.col("day") + trailing - 1)).alias("ver"))
    return _from_presence(seen, last)


def copies(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents with the same text are a chain, named after the first of them."""
    rows = table(spark, sf_dir, "documents").withColumn("digest", F.sha2(F.coalesce("text", F.lit("")), 256)).withColumnRenamed("doc_id", "copy")
    chains = rows.groupBy("digest").agg(F.min("copy").alias("doc_id"), F.count("*").alias("n")).where("n > 1")
    return tokenise(number_versions(rows.join(chains, "digest").select("doc_id", "copy", "text"), "copy")).select("doc_id", "ver", "m", "text", "terms")


def site_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages of a host are a chain, in order of page_id."""
    rows = table(spark, sf_dir, "pages").select(F.xxhash64(F.coalesce(F.parse_url("url", F.lit("HOST")), F.lit(""))).alias("doc_id"), "page_id", strip_html(F.col("html")).alias("text"))
    return tokenise(drop_repeats(number_versions(rows, "page_id")), bag=True).select("doc_id", "ver", "m", "text", "terms", "tf")


def from_table(rows: DataFrame, doc: str, order: tuple[str, ...], text: str) -> DataFrame:
    """Any table with a document key, an order and a text."""
    named = rows.withColumnRenamed(doc, "doc_id").withColumnRenamed(text, "text")
    return tokenise(drop_repeats(number_versions(named, *order)), bag=True)


def query_trace(benchmark: DataFrame, n: int, seed: str = "q") -> DataFrame:
    """(qid, terms): two or three words in a row from benchmark items, by hash; without those that repeat a word."""
    items = benchmark.select("item_id", F.regexp_extract_all(F.lower("text"), F.lit(r"(\p{L}+)"), F.lit(1)).alias("w")).where(F.size("w") >= 3)
    size = items.agg(F.count("*").alias("k"))
    ranked = items.withColumn("no", F.row_number().over(_all_by("item_id")) - 1)  # a row per benchmark item
    asked = benchmark.sparkSession.range(n).withColumnRenamed("id", "qid").crossJoin(F.broadcast(size)).withColumn("no", (hash32(F.col("qid"), seed) % F.col("k")).cast("int"))
    long = 2 + hash32(F.col("qid"), seed, "len") % 2
    rows = asked.join(F.broadcast(ranked.select("no", "w")), "no").withColumn("len", long.cast("int"))
    at = (1 + hash32(F.col("qid"), seed, "at") % (F.size("w") - F.col("len") + 1)).cast("int")
    return rows.select("qid", F.slice("w", at, F.col("len")).alias("terms")).where(F.size(F.array_distinct("terms")) == F.size("terms"))


def _all_by(column: str):
    from pyspark.sql import Window

    return Window.orderBy(column)
