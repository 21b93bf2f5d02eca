"""Operators around the methods: one named function each, with the SQL it agrees with."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from revidx.operators import model
from revidx.sources.tables import table


def changes_by_lang_rollup(stats: DataFrame, docs: DataFrame) -> DataFrame:
    """Change by language and source, with subtotals."""
    rows = stats.join(docs.select("doc_id", "lang", "source"), "doc_id")
    return rows.rollup("lang", "source").agg(F.sum("ch").cast("bigint").alias("ch"), F.count("*").alias("versions"))


def changes_by_cube(stats: DataFrame, docs: DataFrame) -> DataFrame:
    rows = stats.join(docs.select("doc_id", "lang"), "doc_id").withColumn("half", F.when(2 * F.col("ver") <= F.col("m"), "early").otherwise("late"))
    return rows.cube("lang", "half").agg(F.sum("ch").cast("bigint").alias("ch"))


def change_pivot(stats: DataFrame) -> DataFrame:
    """Per version of a chain: sums of the kinds of change, as columns."""
    long = stats.select("ver", F.expr("stack(3, 'first', fo, 'again', re, 'gone', del) as (kind, n)"))
    return long.groupBy("ver").pivot("kind", ["again", "first", "gone"]).agg(F.sum("n").cast("bigint"))


def versions_as_of(times: DataFrame, at: DataFrame) -> DataFrame:
    """(doc_id, vtime, ver) and (doc_id, t) -> the last version at each t."""
    marks = times.select("doc_id", F.col("vtime").alias("t"), "ver", F.lit(0).alias("asks")).unionByName(at.select("doc_id", "t", F.lit(None).cast("int").alias("ver"), F.lit(1).alias("asks")))
    order = Window.partitionBy("doc_id").orderBy("t", "asks")
    return marks.withColumn("ver", F.last("ver", ignorenulls=True).over(order)).where("asks = 1").select("doc_id", "t", "ver")


def overlapping_runs(a: DataFrame, b: DataFrame) -> DataFrame:
    """Interval join within documents: runs of a and b that share a version."""
    x, y = a.alias("x"), b.alias("y")
    met = x.join(y, (F.col("x.doc_id") == F.col("y.doc_id")) & (F.col("x.lo") <= F.col("y.hi")) & (F.col("y.lo") <= F.col("x.hi")))
    return met.select("x.doc_id", F.col("x.term").alias("term"), F.col("y.term").alias("other"), F.greatest("x.lo", "y.lo").alias("lo"), F.least("x.hi", "y.hi").alias("hi"))


def overlap_counts(runs: DataFrame) -> DataFrame:
    """Per document: pairs of runs that share a version, and versions shared by all pairs. A sweep over starts and ends, no pairs formed."""
    ends = runs.select("doc_id", F.explode(F.array(F.struct(F.col("lo").alias("at"), F.lit(1).alias("s"), F.lit(0).alias("e")), F.struct((F.col("hi") + 1).alias("at"), F.lit(0).alias("s"), F.lit(1).alias("e")))).alias("x"))
    marks = ends.groupBy("doc_id", F.col("x.at").alias("at")).agg(F.sum("x.s").alias("s"), F.sum("x.e").alias("e"))
    order = Window.partitionBy("doc_id").orderBy("at")
    swept = marks.withColumn("open", F.sum(F.col("s") - F.col("e")).over(order)).withColumn("length", F.coalesce(F.lead("at").over(order) - F.col("at"), F.lit(0)))
    new = F.expr("s * (open - s) + s * (s - 1) div 2")
    return swept.groupBy("doc_id").agg(F.sum(new).cast("bigint").alias("pairs"), F.sum(F.expr("open * (open - 1) div 2 * length")).cast("bigint").alias("shared"))


def docs_without_label(docs: DataFrame, labels: DataFrame) -> DataFrame:
    return docs.join(labels, "doc_id", "left_anti").select("doc_id")


def docs_with_label(docs: DataFrame, labels: DataFrame, quality: int = 1) -> DataFrame:
    return docs.join(labels.where(F.col("quality") == quality), "doc_id", "left_semi").select("doc_id")


def compare_vectors(a: DataFrame, b: DataFrame) -> DataFrame:
    """Full outer comparison of two frames (doc_id, term, n)."""
    both = a.withColumnRenamed("n", "a").join(b.withColumnRenamed("n", "b"), ["doc_id", "term"], "full_outer")
    return both.where(F.col("a").isNull() | F.col("b").isNull() | (F.col("a") != F.col("b"))).select("doc_id", "term", "a", "b")


def first_and_last(versions: DataFrame) -> tuple[DataFrame, DataFrame]:
    rows = versions.select("doc_id", "ver", "m", F.explode("terms").alias("term"))
    return rows.where("ver = 1").select("doc_id", "term"), rows.where("ver = m").select("doc_id", "term")


def common_terms(versions: DataFrame) -> DataFrame:
    first, last = first_and_last(versions)
    return first.intersect(last)


def lost_terms(versions: DataFrame) -> DataFrame:
    first, last = first_and_last(versions)
    return first.subtract(last)


def heaviest_vdocs(runs: DataFrame, k: int) -> DataFrame:
    """The k largest spans."""
    return runs.groupBy("doc_id", "lo", "hi").agg(F.count("*").alias("size")).orderBy(F.desc("size"), "doc_id", "lo", "hi").limit(k)


def change_trailing_avg(stats: DataFrame, rows: int = 3) -> DataFrame:
    w = Window.partitionBy("doc_id").orderBy("ver").rowsBetween(-rows + 1, 0)
    return stats.select("doc_id", "ver", F.round(F.avg("ch").over(w), 6).alias("avg_ch"))


def change_range_frame(stats: DataFrame, reach: int = 5) -> DataFrame:
    w = Window.partitionBy("doc_id").orderBy("ver").rangeBetween(-reach, reach)
    return stats.select("doc_id", "ver", F.sum("ch").over(w).cast("bigint").alias("near_ch"))


def change_ntile(stats: DataFrame, parts: int = 4) -> DataFrame:
    w = Window.partitionBy("doc_id").orderBy(F.desc("ch"), "ver")
    return stats.select("doc_id", "ver", F.ntile(parts).over(w).alias("part"), F.rank().over(Window.partitionBy("doc_id").orderBy(F.desc("ch"))).alias("rank"), F.round(F.percent_rank().over(Window.partitionBy("doc_id").orderBy(F.desc("ch"))), 6).alias("percent"))


def first_last_version(stats: DataFrame) -> DataFrame:
    return stats.groupBy("doc_id").agg(F.max_by("ver", F.struct("ch", -F.col("ver"))).alias("largest"), F.min("s_ver").alias("least"), F.max("s_ver").alias("most"))


def term_lifetimes(runs: DataFrame) -> DataFrame:
    n = F.col("hi") - F.col("lo") + 1
    return runs.groupBy("doc_id").agg(F.round(F.percentile(n, 0.5), 6).alias("median"), F.round(F.percentile(n, 0.9), 6).alias("p90"), F.sum(n).cast("bigint").alias("postings"))


def event_props(events: DataFrame) -> DataFrame:
    return events.select("event_type", F.from_json("props", "k int")["k"].alias("k")).groupBy("event_type").agg(F.sum("k").cast("bigint").alias("k"), F.countDistinct("k").alias("kinds"))


def events_per_window(events: DataFrame, length: str, slide: str | None = None) -> DataFrame:
    w = F.window(F.col("ts").cast("timestamp"), length, slide) if slide else F.window(F.col("ts").cast("timestamp"), length)
    return events.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.unix_timestamp("w.start").alias("start"), "event_type", "n")


def event_sessions(events: DataFrame, gap: str = "6 hours") -> DataFrame:
    w = F.session_window(F.col("ts").cast("timestamp"), gap)
    return events.groupBy(w.alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.unix_timestamp("w.start").alias("start"), "n")


def facets(matches: DataFrame, docs: DataFrame, labels: DataFrame) -> DataFrame:
    """Matches by language and quality."""
    rows = matches.select("qid", "doc_id").distinct().join(docs.select("doc_id", "lang"), "doc_id").join(labels.select("doc_id", "quality"), "doc_id", "left")
    return rows.groupBy("lang", F.coalesce("quality", F.lit(-1)).alias("quality")).agg(F.count("*").alias("n"))


def suppliers_by_nation(stats: DataFrame, supplier: DataFrame, nation: DataFrame, region: DataFrame) -> DataFrame:
    rows = stats.join(supplier, stats["doc_id"] == supplier["s_suppkey"]).join(nation, F.col("s_nationkey") == F.col("n_nationkey")).join(region, F.col("n_regionkey") == F.col("r_regionkey"))
    return rows.groupBy("r_name", "n_name").agg(F.sum("ch").cast("bigint").alias("ch"))


def sketches(runs: DataFrame) -> DataFrame:
    """Exact and sketched distinct terms: exact count, and whether the sketch is within a tenth."""
    return runs.agg(F.countDistinct("term").alias("terms"), (F.abs(F.approx_count_distinct("term") / F.countDistinct("term") - 1) < 0.1).alias("near"))


def register_all(register, builders, with_history) -> None:
    def stats_of(s, d, h):
        v = builders[h](s, d)
        return model.version_stats(v, model.to_changes(v))

    def runs_of(s, d, h):
        return model.to_runs(model.to_changes(builders[h](s, d)))

    h1 = lambda body: with_history("h1", body)
    h3 = lambda body: with_history("h3", body)
    h4 = lambda body: with_history("h4", body)
    docs = lambda s, d: table(s, d, "documents")
    labels = lambda s, d: table(s, d, "labels")
    register("changes_by_lang_rollup", lambda s, d: changes_by_lang_rollup(stats_of(s, d, "h1"), docs(s, d)), h1("select lang, source, sum(ch)::bigint as ch, count(*) as versions from st join documents using (doc_id) group by rollup(lang, source)"))
    register("changes_by_cube", lambda s, d: changes_by_cube(stats_of(s, d, "h1"), docs(s, d)), h1("select lang, half, sum(ch)::bigint as ch from (select lang, ch, case when 2 * ver <= m then 'early' else 'late' end as half from st join documents using (doc_id)) group by cube(lang, half)"))
    register("change_pivot", lambda s, d: change_pivot(stats_of(s, d, "h4")), h4("select ver, sum(re)::bigint as again, sum(fo)::bigint as first, sum(del)::bigint as gone from st group by 1"))
    register("versions_as_of", lambda s, d: versions_as_of(*_times(s, d)).select("doc_id", F.unix_timestamp("t").alias("t"), F.col("ver").cast("bigint").alias("ver")), "with o as (select o_custkey as doc_id, o_orderdate as t, o_orderkey from orders), v as (select doc_id, t, row_number() over (partition by doc_id order by t, o_orderkey) as ver from o), a as (select c_custkey as doc_id, timestamp '1997-01-01' as t from customer) select a.doc_id, epoch(a.t)::bigint as t, max(v.ver)::bigint as ver from a left join v on v.doc_id = a.doc_id and v.t <= a.t group by 1, 2")
    register("overlapping_runs", lambda s, d: overlap_counts(runs_of(s, d, "h4")), h4(", b as (select doc_id, lo as ver, count(*) as s from r group by 1, 2), c as (select doc_id, ver, count(*) as c, coalesce(any_value(s), 0) as s from n left join b using (doc_id, ver) group by 1, 2) select doc_id, sum(c * (c - 1) // 2 - (c - s) * (c - s - 1) // 2)::bigint as pairs, sum(c * (c - 1) // 2)::bigint as shared from c group by 1"))
    register("docs_without_label", lambda s, d: docs_without_label(docs(s, d), labels(s, d)), "select doc_id from documents where doc_id not in (select doc_id from labels)")
    register("docs_with_label", lambda s, d: docs_with_label(docs(s, d), labels(s, d)), "select doc_id from documents where doc_id in (select doc_id from labels where quality = 1)")
    register("compare_vectors", lambda s, d: _compare(runs_of(s, d, "h3")), h3(", a as (select doc_id, term, count(*) as a from r where lo < 3 group by 1, 2), b as (select doc_id, term, count(*) as b from r where hi > 2 group by 1, 2) select doc_id, term, a, b from a full join b using (doc_id, term) where a is distinct from b"))
    register("common_terms", lambda s, d: common_terms(builders["h3"](s, d)), h3("select doc_id, term from n where ver = 1 intersect select doc_id, term from n join vc using (doc_id) where ver = m"))
    register("lost_terms", lambda s, d: lost_terms(builders["h3"](s, d)), h3("select doc_id, term from n where ver = 1 except select doc_id, term from n join vc using (doc_id) where ver = m"))
    register("heaviest_vdocs", lambda s, d: heaviest_vdocs(runs_of(s, d, "h1"), 25).select("doc_id", F.col("lo").cast("bigint").alias("lo"), F.col("hi").cast("bigint").alias("hi"), "size"), h1("select doc_id, lo::bigint as lo, hi::bigint as hi, count(*) as size from r group by 1, 2, 3 order by size desc, doc_id, lo, hi limit 25"))
    register("change_trailing_avg", lambda s, d: change_trailing_avg(stats_of(s, d, "h4")), h4("select doc_id, ver, round(avg(ch) over (partition by doc_id order by ver rows 2 preceding), 6) as avg_ch from st"))
    register("change_range_frame", lambda s, d: change_range_frame(stats_of(s, d, "h4")), h4("select doc_id, ver, (sum(ch) over (partition by doc_id order by ver range between 5 preceding and 5 following))::bigint as near_ch from st"))
    register("change_ntile", lambda s, d: change_ntile(stats_of(s, d, "h4")), h4("select doc_id, ver, ntile(4) over (partition by doc_id order by ch desc, ver) as part, rank() over (partition by doc_id order by ch desc) as rank, round(percent_rank() over (partition by doc_id order by ch desc), 6) as percent from st"))
    register("first_last_version", lambda s, d: first_last_version(stats_of(s, d, "h4")), h4("select doc_id, arg_max(ver, ch * 1000 - ver) as largest, min(s_ver) as least, max(s_ver) as most from st group by 1"))
    register("term_lifetimes", lambda s, d: term_lifetimes(runs_of(s, d, "h4")), h4("select doc_id, round(quantile_cont(hi - lo + 1, 0.5), 6)::double as median, round(quantile_cont(hi - lo + 1, 0.9), 6)::double as p90, sum(hi - lo + 1)::bigint as postings from r group by 1"))
    register("event_props", lambda s, d: event_props(table(s, d, "events")), "select event_type, sum(json_extract_string(props, '$.k')::int)::bigint as k, count(distinct json_extract_string(props, '$.k')) as kinds from events group by 1")
    register("events_per_tumbling_window", lambda s, d: events_per_window(table(s, d, "events"), "1 day"), "select epoch(date_trunc('day', ts))::bigint as start, event_type, count(*) as n from events group by 1, 2")
    register("events_per_sliding_window", lambda s, d: events_per_window(table(s, d, "events"), "2 days", "1 day"), "select epoch(date_trunc('day', ts) - interval 1 day * k)::bigint as start, event_type, count(*) as n from events, range(2) r(k) group by 1, 2")
    register("event_sessions", lambda s, d: event_sessions(table(s, d, "events")), "with g as (select user_id, ts, case when ts - lag(ts) over (partition by user_id order by ts) <= interval 6 hours then 0 else 1 end as new from events), k as (select *, sum(new) over (partition by user_id order by ts rows unbounded preceding) as k from g) select user_id, floor(epoch(min(ts)))::bigint as start, count(*) as n from k group by user_id, k")
    register("suppliers_by_nation", lambda s, d: suppliers_by_nation(stats_of(s, d, "h4"), table(s, d, "supplier"), table(s, d, "nation"), table(s, d, "region")), h4("select r_name, n_name, sum(ch)::bigint as ch from st join supplier on s_suppkey = doc_id join nation on n_nationkey = s_nationkey join region on r_regionkey = n_regionkey group by 1, 2"))
    register("sketches", lambda s, d: sketches(runs_of(s, d, "h1")), h1("select count(distinct term) as terms, true as near from r"))


def _times(s, d):
    orders = table(s, d, "orders").select(F.col("o_custkey").alias("doc_id"), F.col("o_orderdate").cast("timestamp").alias("vtime"), "o_orderkey")
    times = orders.withColumn("ver", F.row_number().over(Window.partitionBy("doc_id").orderBy("vtime", "o_orderkey")))
    return times, table(s, d, "customer").select(F.col("c_custkey").alias("doc_id"), F.lit("1997-01-01").cast("timestamp").alias("t"))


def _compare(runs: DataFrame) -> DataFrame:
    count = lambda rows: rows.groupBy("doc_id", "term").agg(F.count("*").alias("n"))
    return compare_vectors(count(runs.where("lo < 3")), count(runs.where("hi > 2")))
