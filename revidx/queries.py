"""Queries over the given tables, and the SQL that each must agree with.

The SQL takes another way than the Spark plans: it lays every history out into one row per
(document, version, term) and works from there.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from revidx.operators import bounds, model, profile, surround, vdocs
from revidx.operators import partition_tree as pt
from revidx.plans import index as ix
from revidx.plans import experiments, measures, query
from revidx.sources import histories
from revidx.sources.scratch import scratch_path
from revidx.sources.tables import table
from revidx.streaming import stream

Query = Callable[[SparkSession, str], DataFrame]

# histories in SQL: n (doc_id, ver, term), each once, and vc (doc_id, m)

_WORDS = r"list_distinct(regexp_extract_all(lower({0}), '(\p{{L}}+)', 1))"


def _synthetic_sql(source: str, base: int, spread: int) -> str:
    h = lambda *p: "('0x' || substr(md5(concat_ws('|', " + ", ".join(p) + ")), 1, 8))::bigint"
    big = lambda i: f"2 + {h('doc_id', repr('big'), f'({i}) % (1 + m // 12)')} % (m - 1)"
    return f"""
    t0 as ({source}),
    t as materialized (select doc_id, text, {base} + {h("doc_id", "'m'")} % {spread} as m from t0),
    vc as materialized (select doc_id, m from t),
    s0 as (select doc_id, m, string_split_regex(text, '[.\\n]+') as l from t),
    s1 as (select doc_id, m, unnest(l) as segment, unnest(range(len(l))) as i from s0),
    s2 as (select *, case when {h("doc_id", "i", "'b'")} % 100 < 55 then 1 when {h("doc_id", "i", "'b'")} % 100 < 92 then {big(h("doc_id", "i", "'bk'"))} else 1 + {h("doc_id", "i", "'ba'")} % m end as birth from s1 where trim(segment) <> ''),
    s3 as (select *, case when {h("doc_id", "i", "'d'")} % 100 < 45 then m + 1 when {h("doc_id", "i", "'d'")} % 100 < 80 then {big(h("doc_id", "i", "'dk'"))} when {h("doc_id", "i", "'d'")} % 100 < 92 then birth + 1 + {h("doc_id", "i", "'ds'")} % 3 else birth + 1 + {h("doc_id", "i", "'da'")} % m end as d from s2),
    s4 as (select *, case when d <= birth or d > m then m + 1 else d end as death from s3),
    s5 as (select *, case when {h("doc_id", "i", "'r'")} % 4 = 0 then death + 1 + {h("doc_id", "i", "'g'")} % 3 end as back from s4),
    life as (select doc_id, segment, unnest(range(birth, death)) as ver from s5 union all select doc_id, segment, unnest(range(back, m + 1)) from s5 where back <= m),
    base as materialized (select distinct doc_id, ver, unnest({_WORDS.format("segment")}) as term from life),
    own as materialized (select doc_id, m, list_sort({_WORDS.format("text")}) as words from t),
    sl as (select a.doc_id, a.m, a.words, b.words as others, unnest(range(2, a.m + 1)) as v from own a left join own b on b.doc_id = a.doc_id + 1),
    s6 as (select *, unnest(range(0, 4)) as s from sl),
    s7 as (select *, {h("doc_id", "v", "s", "'k'")} % 2 = 0 as out, {h("doc_id", "v", "s", "'l'")} % 100 as u, {h("doc_id", "v", "s", "'x'")} as x, {h("doc_id", "v", "s", "'w'")} as w from s6 where {h("doc_id", "v", "s", "'n'")} % 100 < 45),
    s8 as (select *, case when out then words else others end as pool, case when u < 40 then 1 + x % 3 when u < 70 then 1 + x % 11 else m end as len from s7),
    s9 as (select doc_id, out, pool[1 + w % len(pool)] as term, unnest(range(v, least(m, v + len - 1) + 1)) as ver from s8 where len(pool) > 0),
    n as materialized (select doc_id, ver, term from base where (doc_id, ver, term) not in (select (doc_id, ver, term) from s9 where out)
          union select doc_id, ver, term from s9 where not out)"""


HISTORY_SQL = {
    "h1": _synthetic_sql("select doc_id, coalesce(text, '') as text from documents", 6, 59),
    "h2": _synthetic_sql(r"select page_id as doc_id, regexp_replace(regexp_replace(html, '(?is)<script\b.*?</script\s*>|<style\b.*?</style\s*>|<!--.*?-->', ' ', 'g'), '<[^>]*>', ' ', 'g') as text from pages", 3, 25),
    "h3": rf"""
    hw as (select conv_id as doc_id, row_number() over (partition by conv_id order by turn) as ver, {_WORDS.format("text")} as l from conversations),
    vc as (select doc_id, max(ver) as m from hw group by 1),
    n as materialized (select doc_id, ver, unnest(l) as term from hw)""",
    "h4": """
    hp as (select distinct l_suppkey as doc_id, (year(l_shipdate) - 1995) * 12 + month(l_shipdate) as mo, l_partkey::varchar as term from lineitem),
    vc as (select doc_id, max(mo) as m from hp where mo >= 1 group by 1),
    n as materialized (select distinct doc_id, ver, term from (select hp.doc_id, term, m, unnest(range(mo, mo + 3)) as ver from hp join vc using (doc_id) where mo >= 1) where ver <= m)""",
    "h5": """
    d0 as (select min(ts::date) as d0 from events),
    hp as (select distinct user_id as doc_id, datediff('day', d0, ts::date) + 1 as day, event_type || ':' || json_extract_string(props, '$.k') as term from events, d0),
    vc as (select doc_id, max(day) + 6 as m from hp group by 1),
    n as materialized (select distinct doc_id, day + k as ver, term from hp, range(7) r(k))""",
}

_CORE = """
    r as materialized (select doc_id, term, min(ver) as lo, max(ver) as hi, max(m) as m from (select n.*, m, ver - row_number() over (partition by doc_id, term order by ver) as g from n join vc using (doc_id)) group by doc_id, term, g),
    tg as materialized (select doc_id, term, lo as ver, m, case when row_number() over (partition by doc_id, term order by lo) = 1 then 'first' else 'again' end as kind from r
           union all select doc_id, term, hi + 1, m, 'gone' from r where hi < m),
    ax as (select doc_id, m, unnest(range(1, m + 1)) as ver from vc),
    sz as (select doc_id, ver, count(*) as s_ver from n group by 1, 2),
    ct as (select doc_id, ver, count(*) filter (kind = 'first') as fo, count(*) filter (kind = 'again') as re, count(*) filter (kind = 'gone') as del from tg group by 1, 2),
    st as materialized (select doc_id, ver, m, coalesce(s_ver, 0) as s_ver, coalesce(fo, 0) as fo, coalesce(re, 0) as re, coalesce(del, 0) as del, coalesce(fo, 0) + coalesce(re, 0) as ins, coalesce(fo, 0) + coalesce(re, 0) + coalesce(del, 0) as ch,
           coalesce(lag(s_ver) over w, 0) as s_prev, sum(coalesce(fo, 0)) over (partition by doc_id) as s_doc, coalesce(sum(coalesce(fo, 0)) over (w rows between unbounded preceding and 1 preceding), 0) as seen_prev
           from (select doc_id, ver, m, coalesce(s_ver, 0) as s_ver, fo, re, del from ax left join sz using (doc_id, ver) left join ct using (doc_id, ver)) window w as (partition by doc_id order by ver))"""


def with_history(name: str, body: str) -> str:
    return f"with {HISTORY_SQL[name]}, {_CORE} {body}"


HISTORIES: dict[str, Query] = {"h1": histories.revised_documents, "h2": histories.revised_pages, "h3": histories.dialogue, "h4": histories.supplier_months, "h5": histories.user_days}

QUERIES: dict[str, Query] = {}
ORACLE_SQL: dict[str, str] = {}


def register(name: str, run: Query, sql: str | None = None) -> None:
    QUERIES[name] = run
    if sql:
        ORACLE_SQL[name] = sql


def _on(history: str, f: Callable[[DataFrame], DataFrame]) -> Query:
    return lambda spark, sf_dir: f(HISTORIES[history](spark, sf_dir))


def _parts(v: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    changes = model.to_changes(v)
    return changes, model.to_runs(changes), model.version_stats(v, changes)


STATS = ["doc_id", "ver", "ch", "ins", "del", "fo", "re", "s_ver", "s_prev", "seen_prev", "s_doc"]
_big = lambda *c: [F.col(x).cast("bigint").alias(x) for x in c]


def _round6(c: str) -> Column:
    """As DuckDB rounds, by the double's multiple; Spark's round takes its shortest decimal, and 323/640 goes the other way."""
    return (F.round(F.col(c) * 1e6) / 1e6).alias(c)


def _stats(v: DataFrame) -> DataFrame:
    return _parts(v)[2].select(*_big(*STATS))


_STATS_SQL = "select " + ", ".join(f"{c}::bigint as {c}" for c in STATS) + " from st"

# 1. histories, changes, runs
for _h in ("h1", "h2", "h3", "h4", "h5"):
    register(f"{_h}_changes", _on(_h, _stats), with_history(_h, _STATS_SQL))
    register(f"{_h}_version_sizes", _on(_h, lambda v: v.select(*_big("doc_id", "ver"), F.size("terms").cast("bigint").alias("s_ver"))), with_history(_h, "select doc_id, ver::bigint as ver, s_ver::bigint as s_ver from st"))
for _h in ("h3", "h4", "h5"):
    register(f"{_h}_runs", _on(_h, lambda v: _parts(v)[1].select("doc_id", "term", *_big("lo", "hi"))), with_history(_h, "select doc_id, term, lo::bigint as lo, hi::bigint as hi from r"))
register("h1_runs_by_document", _on("h1", lambda v: _parts(v)[1].groupBy("doc_id").agg(F.count("*").alias("runs"), F.sum(F.col("lo") * 1000 + F.col("hi")).cast("bigint").alias("mass"), F.sum(F.col("open").cast("bigint")).alias("open_runs"))), with_history("h1", "select doc_id, count(*) as runs, sum(lo * 1000 + hi)::bigint as mass, count(*) filter (hi = m) as open_runs from r group by 1"))
register("h3_changes_exploded", _on("h3", lambda v: model.to_changes_exploded(v).select("doc_id", *_big("ver"), "term", "kind")), with_history("h3", "select doc_id, ver::bigint as ver, term, kind from tg"))
register("h3_bit_strings", _on("h3", lambda v: model.to_bits(_parts(v)[1])), with_history("h3", "select doc_id, term, string_agg(case when n.ver is null then '0' else '1' end, '' order by a.ver) as bits from (select doc_id, m, ver, term from ax join (select distinct doc_id, term from n) using (doc_id)) a left join n using (doc_id, ver, term) group by 1, 2"))
register("h3_bit_words", _on("h3", lambda v: model.to_words(_parts(v)[1])), with_history("h3", "select doc_id, term, ((ver - 1) // 64)::int as word, sum(1::bigint << ((ver - 1) % 64)::int)::bigint as bits from n group by 1, 2, 3"))
register("h3_bits_round_trip", _on("h3", lambda v: model.from_bits(model.to_bits(_parts(v)[1])).select("doc_id", "term", *_big("lo", "hi"))), ORACLE_SQL["h3_runs"])
register("h3_expand", _on("h3", lambda v: model.expand(_parts(v)[1]).select("doc_id", *_big("ver"), "term")), with_history("h3", "select doc_id, ver::bigint as ver, term from n"))
register("h3_split_change", _on("h3", lambda v: model.split_change(_parts(v)[2].drop("ins", "del")).select("doc_id", *_big("ver", "ins", "del"))), with_history("h3", "select doc_id, ver::bigint as ver, ins::bigint as ins, del::bigint as del from st"))
register(
    "h3_runs_tf",
    _on("h3", lambda v: model.runs_tf(v).select("doc_id", "term", *_big("lo", "hi", "tf"))),
    r"""with w as (select conv_id as doc_id, row_number() over (partition by conv_id order by turn) as ver, unnest(regexp_extract_all(lower(text), '(\p{L}+)', 1)) as term from conversations),
        c as (select doc_id, ver, term, count(*) as tf from w group by 1, 2, 3),
        g as (select *, ver - row_number() over (partition by doc_id, term, tf order by ver) as g from c)
        select doc_id, term, min(ver)::bigint as lo, max(ver)::bigint as hi, tf::bigint as tf from g group by doc_id, term, tf, g""",
)
register(
    "level1_lists",
    _on("h3", lambda v: model.first_level(_parts(v)[0]).groupBy("term").agg(F.count("*").alias("df"), F.array_join(F.array_sort(F.collect_list("doc_id")).cast("array<string>"), " ").alias("docs"))),
    with_history("h3", "select term, count(*) as df, string_agg(doc_id::varchar, ' ' order by doc_id) as docs from (select distinct doc_id, term from n) group by 1"),
)
register(
    "dictionary_h3",
    _on("h3", lambda v: model.dictionary(model.first_level(_parts(v)[0]), v.select("doc_id").distinct().count()).select("term", "doc_freq", F.round("idf", 6).alias("idf"), *_big("term_id"))),
    with_history("h3", "select term, df as doc_freq, round(ln((select count(*) from vc) / df), 6) as idf, row_number() over (order by term) - 1 as term_id from (select term, count(distinct doc_id) as df from n group by 1)"),
)
register("copies_chains", lambda s, d: histories.copies(s, d).select(*_big("doc_id", "ver", "m")), "select min(doc_id) over (partition by text) as doc_id, row_number() over (partition by text order by doc_id) as ver, count(*) over (partition by text) as m from documents qualify m > 1")

# 2. profile
for _h in ("h1", "h2", "h3", "h4", "h5"):
    register(f"change_size_cdf_{_h}", _on(_h, lambda v: profile.change_size_cdf(_parts(v)[2]).select(*_big("ch", "versions"), F.round("cum_frac", 6).alias("cum_frac"))), with_history(_h, "select ch::bigint as ch, count(*) as versions, round(sum(count(*)) over (order by ch) / sum(count(*)) over (), 6)::double as cum_frac from st where ver > 1 group by ch"))
    register(f"change_distance_{_h}", _on(_h, lambda v: profile.change_distance_hist(_parts(v)[0]).select(*_big("distance", "n"))), with_history(_h, "select distance::bigint as distance, count(*) as n from (select lead(ver) over (partition by doc_id, term order by ver) - ver as distance from tg) where distance is not null group by 1"))
    register(f"change_concentration_{_h}", _on(_h, lambda v: profile.change_concentration(_parts(v)[2]).select(*_big("ch"), F.round("version_share", 6).alias("version_share"), F.round("change_share", 6).alias("change_share"))), with_history(_h, "select ch::bigint as ch, round(sum(count(*)) over (order by ch desc) / sum(count(*)) over (), 6)::double as version_share, round(sum(sum(ch)) over (order by ch desc) / sum(sum(ch)) over (), 6)::double as change_share from st where ver > 1 group by ch"))
register("change_hazard_h4", _on("h4", lambda v: profile.change_hazard(profile.change_distance_hist(_parts(v)[0])).select(*_big("distance", "n", "at_risk"), F.round("hazard", 6).alias("hazard"))), with_history("h4", ", x as (select distance, count(*) as n from (select lead(ver) over (partition by doc_id, term order by ver) - ver as distance from tg) where distance is not null group by 1) select distance::bigint as distance, n, (sum(n) over (order by distance desc))::bigint as at_risk, round(n / sum(n) over (order by distance desc), 6)::double as hazard from x"))
_PAIRS = "select case when a.lo = b.lo then 'together' else 'apart' end as class, count(*) as pairs, count(*) filter (a.hi = b.hi{0}) as both_deleted, round(count(*) filter (a.hi = b.hi{0}) / count(*), 6) as rate from r a join r b on a.doc_id = b.doc_id and a.term < b.term and a.lo <= b.hi and b.lo <= a.hi{1} group by 1"
_rate = lambda f: f.withColumn("rate", F.round("rate", 6))
for _h in ("h1", "h2", "h3", "h4"):
    # pairs of a whole synthetic history are too many for a self-join: the SQL joins on version ends only where it can
    register(f"co_deletion_{_h}", _on(_h, lambda v: _rate(profile.co_deletion(_parts(v)[1]))), with_history(_h, _PAIRS.format("", " and a.hi < a.m and b.hi < b.m")) if _h in ("h3", "h4") else None)
register("co_deletion_open_h3", _on("h3", lambda v: _rate(profile.co_deletion(_parts(v)[1], "keep"))), with_history("h3", _PAIRS.format(" and a.hi < a.m", "")))
register("co_deletion_pairs_h4", _on("h4", lambda v: _rate(profile.co_deletion_pairs(_parts(v)[1]))), ORACLE_SQL["co_deletion_h4"])
for _h in ("h1", "h2", "h3", "h4", "h5"):
    register(f"blow_up_{_h}", _on(_h, lambda v: profile.blow_up(v).withColumn("blow_up", F.round("blow_up", 6))), with_history(_h, "select sum(s_ver)::bigint as all_versions, (sum(s_ver) filter (ver = m))::bigint as last_versions, round(sum(s_ver) / sum(s_ver) filter (ver = m), 6) as blow_up from st"))

# 3. bounds
_LB = "case when {1} <= 0 or {1} >= {0} then 0 else (lgamma({0} + 1) - lgamma({1} + 1) - lgamma({0} - {1} + 1)) / ln(2) end"
_HE = "case when {1} <= 0 or {1} >= {0} then 0 else {1} * log2({0}::double / {1}) + ({0} - {1}) * log2({0}::double / ({0} - {1})) end"
_KINDS = {1: [("s_doc", "ch")], 2: [("s_prev", "del"), ("(s_doc - s_prev)", "ins")], 3: [("s_prev", "del"), ("(seen_prev - s_prev)", "re"), ("(s_doc - seen_prev)", "fo")]}
_sum = lambda form, case: "sum(" + " + ".join(form.format(*k) for k in _KINDS[case]) + ")"
for _h in ("h1", "h2", "h3", "h4", "h5"):
    for _c in (1, 2, 3):

        def _bounds(v, case):
            stats = _parts(v)[2]
            return bounds.lower_bits(stats, case).join(bounds.upper_bits(stats, case), ["doc_id", "case"]).select("doc_id", F.round("lower_bits", 4).alias("lower_bits"), F.round("upper_bits", 4).alias("upper_bits"))

        register(f"bounds_case{_c}_{_h}", _on(_h, partial(_bounds, case=_c)), with_history(_h, f"select doc_id, round({_sum(_LB, _c)}, 4) as lower_bits, round({_sum(_HE, _c)}, 4) as upper_bits from st group by 1"))
    register(
        f"bounds_report_{_h}",
        _on(_h, lambda v: bounds.bounds_report(_parts(v)[2]).select(*_big("case"), *[F.round(c, 8).alias(c) for c in ("lower_mb", "upper_mb")], F.round("gap_pct", 4).alias("gap_pct"))),
        with_history(_h, " union all ".join(f'select {c}::bigint as "case", round({_sum(_LB, c)} / 8e6, 8) as lower_mb, round({_sum(_HE, c)} / 8e6, 8) as upper_mb, round(100 * ({_sum(_HE, c)} / {_sum(_LB, c)} - 1), 4) as gap_pct from st' for c in (1, 2, 3))),
    )
register("bounds_relaxed_h4", _on("h4", lambda v: bounds.lower_bits(_parts(v)[2], 1, relaxed=True).select("doc_id", F.round("lower_bits", 4).alias("lower_bits"))), with_history("h4", "select doc_id, round(sum(case when ch > 0 then ch * log2(s_doc::double / ch) else 0 end), 4) as lower_bits from st group by 1"))
register("factor_two_h4", _on("h4", lambda v: bounds.factor_two_ceiling(_parts(v)[2]).select("doc_id", F.round("ceiling", 4).alias("ceiling"), "flipped")), with_history("h4", "select doc_id, round(2 * sum(case when least(ch, s_doc - ch) > 0 then least(ch, s_doc - ch) * log2(s_doc::double / least(ch, s_doc - ch)) else 0 end), 4) as ceiling, count(*) filter (2 * ch > s_doc) as flipped from st group by 1"))
register("side_info_bytes_h4", _on("h4", lambda v: bounds.side_info_bytes(_parts(v)[2]).select(*_big("case", "bytes"))), with_history("h4", 'select unnest([1, 2, 3])::bigint as "case", unnest([c, c, 2 * c])::bigint as bytes from (select count(*) as c from st)'))
for _c in (1, 2, 3):
    _p = {1: [("out", "ch / s_doc"), ("in", "1 - ch / s_doc")], 2: [("in", "1 - del / nullif(s_prev, 0)"), ("out", "ins / nullif(s_doc - s_prev, 0)")], 3: [("in", "1 - del / nullif(s_prev, 0)"), ("was", "re / nullif(seen_prev - s_prev, 0)"), ("never", "fo / nullif(s_doc - seen_prev, 0)")]}[_c]
    register(f"next_bit_probability_case{_c}_h3", _on("h3", lambda v, c=_c: bounds.next_bit_probability(_parts(v)[2], c).select("doc_id", *_big("ver"), "state", F.round("p_one", 6).alias("p_one"))), with_history("h3", " union all ".join(f"select doc_id, ver::bigint as ver, '{s}' as state, round({e}, 6)::double as p_one from st" for s, e in _p)))
    # every bit's cost, summed by SQL bit by bit
    _state = {1: "case when b.prev = 1 then 1 - ch / s_doc else ch / s_doc end", 2: "case when b.prev = 1 then 1 - del / nullif(s_prev, 0) else ins / nullif(s_doc - s_prev, 0) end", 3: "case when b.prev = 1 then 1 - del / nullif(s_prev, 0) when b.seen = 1 then re / nullif(seen_prev - s_prev, 0) else fo / nullif(s_doc - seen_prev, 0) end"}[_c]
    register(
        f"vector_code_length_case{_c}_h3",
        _on("h3", lambda v, c=_c: bounds.vector_code_length(_parts(v)[1], _parts(v)[2], c).select("doc_id", "term", F.round("bits", 4).alias("bits"))),
        with_history("h3", f""", b0 as (select a.doc_id, a.term, a.ver, (n.ver is not null)::int as bit from (select doc_id, m, ver, term from ax join (select distinct doc_id, term from n) using (doc_id)) a left join n using (doc_id, ver, term)),
            b as (select *, coalesce(lag(bit) over w, 0) as prev, coalesce(max(bit) over (w rows between unbounded preceding and 1 preceding), 0) as seen from b0 window w as (partition by doc_id, term order by ver)),
            p as (select b.*, {_state} as p from b join st using (doc_id, ver))
            select doc_id, term, round(sum(case when bit = 1 then -log2(p) when p < 1 then -log2(1 - p) else 0 end), 4) + 0.0 as bits from p group by 1, 2"""),
    )

# 4. virtual documents
_ORDS = "array_join(transform(array_sort(collect_list(struct(ord))), x -> cast(x.ord as string)), ' ')"


def _ord_lists(p: DataFrame) -> DataFrame:
    return p.groupBy("doc_id", "term").agg(F.expr(_ORDS).alias("ords"))


_POSTED = {
    "toggles": "p as (select doc_id, term, 'toggle' as kind, ver as lo, ver as hi, m from tg)",
    "spans": "p as (select doc_id, term, 'span' as kind, lo, hi, m from r)",
}


def _mixed_sql(cutoff: int) -> str:
    return f"z as (select *, count(*) over (partition by doc_id, lo, hi) as size from r), p as (select doc_id, term, 'span' as kind, lo, hi, m from z where size >= {cutoff} union all select doc_id, term, 'toggle', lo, lo, m from z where size < {cutoff} union all select doc_id, term, 'toggle', hi + 1, hi + 1, m from z where size < {cutoff} and hi < m)"


def _placed(method: str, order: str, cutoff: int = 5) -> str:
    """CTEs p and q (doc_id, term, kind, lo, hi, m, size, ord)."""
    place = "dense_rank() over (partition by doc_id order by size desc, lo, kind, hi)" if order == "size" else ("lo" if method == "toggles" else "dense_rank() over (partition by doc_id order by lo, kind, hi)")
    return f", {_mixed_sql(cutoff) if method == 'mixed' else _POSTED[method]}, q0 as (select *, count(*) over (partition by doc_id, kind, lo, hi) as size from p), q as materialized (select *, {place} as ord from q0)"


def _postings(v: DataFrame, method: str, order: str, cutoff: int = 5) -> DataFrame:
    return ix.make_postings(v, method, order, cutoff, False)


for _method in ("toggles", "spans", "mixed"):
    for _order in ("plain", "size"):
        for _h in ("h3", "h4"):
            register(f"{_method}_{_order}_{_h}", _on(_h, lambda v, m=_method, o=_order: _ord_lists(_postings(v, m, o))), with_history(_h, _placed(_method, _order) + " select doc_id, term, string_agg(ord::varchar, ' ' order by ord) as ords from q group by 1, 2"))
        # bytes under the patched code, by window functions, and the entropy of gaps
        _gaps = ", g as materialized (select term, (row_number() over (partition by term order by doc_id, ord) - 1) // 128 as block, ord - coalesce(lag(ord) over (partition by doc_id, term order by ord), 0) - 1 as v from q)"
        for _h in ("h1", "h2", "h3", "h4"):
            _cost = ", l as (select *, case when v = 0 then 0 else length(bin(v)) end as b from g), w as (select term, block, x.w, 2 + ceil(count(*) * x.w / 8) + sum(case when b > x.w then 1 + greatest(1, ceil((b - x.w) / 7)) else 0 end) as bytes, count(*) as c from l, range(0, 20) x(w) group by 1, 2, 3), k as (select term, block, min(bytes) as bytes, max(c) as c from w group by 1, 2)"
            register(f"pfor_size_{_method}_{_order}_{_h}", _on(_h, lambda v, m=_method, o=_order: measures.block_sizes(_postings(v, m, o))), with_history(_h, _placed(_method, _order) + _gaps + _cost + " select sum(bytes)::bigint as bytes, sum(c)::bigint as postings from k"))
        for _h in ("h1", "h3", "h4"):
            register(f"gap_entropy_{_method}_{_order}_{_h}", _on(_h, lambda v, m=_method, o=_order: measures.gap_entropy(_postings(v, m, o)).select(*_big("gaps"), F.round("bits", 2).alias("bits"))), with_history(_h, _placed(_method, _order) + _gaps + ", c as (select v, count(*) as n from g group by 1) select sum(n)::bigint as gaps, round(sum(-n * log2(n / (select sum(n) from c))), 2) as bits from c"))
register("mixed_size_cut20_h4", _on("h4", lambda v: _ord_lists(_postings(v, "mixed", "size", 20))), with_history("h4", _placed("mixed", "size", 20) + " select doc_id, term, string_agg(ord::varchar, ' ' order by ord) as ords from q group by 1, 2"))
register("restore_table_h4", _on("h4", lambda v: vdocs.restore_table(_postings(v, "toggles", "size")).select("doc_id", F.array_join(F.transform("by_rank", lambda x: x["lo"].cast("string")), " ").alias("versions"))), with_history("h4", _placed("toggles", "size") + " select doc_id, string_agg(lo::varchar, ' ' order by ord) as versions from (select distinct doc_id, ord, lo from q) group by 1"))
register("restore_bits_h1", _on("h1", lambda v: vdocs.restore_bits(_postings(v, "mixed", "size")).select("doc_id", *_big("restore_bits", "catalogue_bits"))), with_history("h1", _placed("mixed", "size") + " select doc_id, (sum(ceil(log2(m + 1))) filter (kind = 'toggle'))::bigint as restore_bits, coalesce(sum(2 * ceil(log2(m + 1))) filter (kind = 'span'), 0)::bigint as catalogue_bits from (select distinct doc_id, kind, lo, hi, m from q) group by 1"))
CUTOFFS = (1, 2, 5, 10, 15, 20, 30, 50, 100, 10**9)
for _h in ("h1", "h2", "h4"):
    register(
        f"cutoff_sweep_{_h}",
        _on(_h, lambda v: vdocs.sweep_cutoff(_parts(v)[1], CUTOFFS).select(*_big("cutoff", "postings", "span_vdocs", "toggle_vdocs"))),
        with_history(_h, " , zz as (select *, count(*) over (partition by doc_id, lo, hi) as size from r), c as (select unnest([" + ", ".join(map(str, CUTOFFS)) + "]) as cutoff), pp as (select cutoff, doc_id, term, 'span' as kind, lo, hi from zz, c where size >= cutoff union all select cutoff, doc_id, term, 'toggle', lo, lo from zz, c where size < cutoff union all select cutoff, doc_id, term, 'toggle', hi + 1, hi + 1 from zz, c where size < cutoff and hi < m) select cutoff::bigint as cutoff, count(*) as postings, count(distinct case when kind = 'span' then concat_ws('|', doc_id, lo, hi) end) as span_vdocs, count(distinct case when kind = 'toggle' then concat_ws('|', doc_id, lo) end) as toggle_vdocs from pp group by 1"),
    )
for _h in ("h1", "h3", "h4", "h5"):
    register(f"posting_counts_{_h}", _on(_h, lambda v: measures.posting_counts(*_parts(v)[:2], 5)), with_history(_h, ", " + _mixed_sql(5) + " select 'toggles' as method, count(*) as postings, count(distinct concat_ws('|', doc_id, ver)) as vdocs from tg union all select 'spans', count(*), count(distinct concat_ws('|', doc_id, lo, hi)) from r union all select 'mixed', count(*), count(distinct concat_ws('|', doc_id, kind, lo, hi)) from p"))
for _kind in ("versions", "toggles", "spans"):
    _flat = {"versions": "f as (select doc_id, term, ver as ord from n), wd as (select doc_id, m as w from vc)", "toggles": "f as (select doc_id, term, ver as ord from tg), wd as (select doc_id, m as w from vc)", "spans": "f as (select doc_id, term, dense_rank() over (partition by doc_id order by lo, hi) as ord from r), wd as (select doc_id, max(ord) as w from f group by 1)"}[_kind]
    register(
        f"flat_{_kind}_ids_h3",
        _on("h3", lambda v, k=_kind: vdocs.flat_postings(_parts(v)[1], k, ix.document_info(v, 1)).groupBy("term").agg(F.count("*").alias("postings"), F.sum("id").cast("bigint").alias("id_sum"), F.max("id").cast("bigint").alias("id_max"))),
        with_history("h3", f", {_flat}, o as (select doc_id, sum(w) over (order by doc_id) - w as o from wd) select term, count(*) as postings, sum(o + ord)::bigint as id_sum, max(o + ord)::bigint as id_max from f join o using (doc_id) group by 1"),
    )

# 5. indexes: runs decoded from bytes must be the history's runs
PRESETS = {
    "toggles_plain_interp": ("toggles", "plain", "interp"), "toggles_size_pfor": ("toggles", "size", "pfor"), "toggles_affinity_pfor": ("toggles", "affinity", "pfor"), "spans_plain_pfor": ("spans", "plain", "pfor"),
    "spans_size_interp": ("spans", "size", "interp"), "mixed_plain_pfor": ("mixed", "plain", "pfor"), "mixed_size_interp": ("mixed", "size", "interp"), "mixed_size_pfor": ("mixed", "size", "pfor"),
    "vector_huffman": ("vector_huffman", "plain", "huffman"), "toggle_huffman_size": ("toggle_huffman", "size", "huffman"), "flat_versions_sorted": ("flat_versions", "sorted", "interp"),
    "flat_versions_hash": ("flat_versions", "hash", "pfor"), "flat_toggles": ("flat_toggles", "sorted", "pfor"), "flat_spans": ("flat_spans", "sorted", "interp"),
    **{f"bitwise_{x}": ("bitwise", x, "arithmetic") for x in ("case1", "case2", "case3", "tree")},
}


def _build(v: DataFrame, method: str, order: str, codec: str, **more) -> ix.Index:
    if method in ix.FLAT:
        return ix.build_index(v, method, codec1=codec, id_order="sorted" if order == "plain" else order, **more)
    return ix.build_index(v, method, order, codec2=codec, **more)


for _name, _preset in PRESETS.items():
    register(f"roundtrip_{_name}", _on("h3", lambda v, p=_preset: ix.decode_index(_build(v, *p, shards=4)).select("doc_id", "term", *_big("lo", "hi"))), ORACLE_SQL["h3_runs"])
register("roundtrip_mixed_size_pfor_h4", _on("h4", lambda v: ix.decode_index(_build(v, "mixed", "size", "pfor", shards=4)).select("doc_id", "term", *_big("lo", "hi"))), ORACLE_SQL["h4_runs"])

# 6. queries
N_QUERIES = 200


def trace(spark: SparkSession, sf_dir: str, n: int = N_QUERIES) -> DataFrame:
    return histories.query_trace(table(spark, sf_dir, "benchmark"), n)


_TRACE_SQL = f"""it as (select item_id, regexp_extract_all(lower(text), '(\\p{{L}}+)', 1) as w from benchmark),
    ir as (select w, row_number() over (order by item_id) - 1 as no, count(*) over () as k from it where len(w) >= 3),
    qi as (select qid, ('0x' || substr(md5(concat_ws('|', qid, 'q')), 1, 8))::bigint as h, 2 + ('0x' || substr(md5(concat_ws('|', qid, 'q', 'len')), 1, 8))::bigint % 2 as len, ('0x' || substr(md5(concat_ws('|', qid, 'q', 'at')), 1, 8))::bigint as pos from range({N_QUERIES}) r(qid)),
    qs as (select qid, w[1 + pos % (len(w) - len + 1) : pos % (len(w) - len + 1) + len] as terms from qi join ir on no = h % k),
    qq as (select qid, terms from qs where len(list_distinct(terms)) = len(terms)),
    qt as (select qid, len(terms) as k, unnest(terms) as term from qq)"""


def _ask(history: str, preset: tuple, f) -> Query:
    return lambda spark, sf_dir: f(_build(HISTORIES[history](spark, sf_dir), *preset, shards=4), trace(spark, sf_dir))


register("query_trace", lambda s, d: trace(s, d).select("qid", F.array_join("terms", " ").alias("terms")), f"with {_TRACE_SQL} select qid, array_to_string(terms, ' ') as terms from qq")
_AND = ", hit as (select qid, doc_id, ver from qt join n using (term) group by qid, doc_id, ver, k having count(*) = k)"
_OR = ", hit as (select distinct qid, doc_id, ver from qt join n using (term))"
_STRETCH = " select qid, doc_id, min(ver)::bigint as lo, max(ver)::bigint as hi from (select *, ver - row_number() over (partition by qid, doc_id order by ver) as g from hit) group by qid, doc_id, g"
for _h in ("h1", "h3"):
    register(f"and_docs_{_h}", _ask(_h, ("mixed", "size", "pfor"), lambda i, q: query.match_docs(i, q).select("qid", "doc_id")), with_history(_h, f", {_TRACE_SQL} select qid, doc_id from qt join (select distinct doc_id, term from n) using (term) group by qid, doc_id, k having count(*) = k"))
    for _name in ("toggles_plain_interp", "toggles_size_pfor", "spans_size_interp", "mixed_size_pfor", "toggle_huffman_size", "flat_versions_hash", "flat_toggles", "flat_spans", "flat_versions_sorted", "bitwise_case3", "bitwise_tree") if _h == "h3" else ("mixed_size_pfor", "flat_versions_sorted"):
        register(f"and_versions_{_name}_{_h}", _ask(_h, PRESETS[_name], lambda i, q: query.match_versions(i, q).select("qid", "doc_id", *_big("lo", "hi"))), with_history(_h, f", {_TRACE_SQL}{_AND}{_STRETCH}"))
register("or_versions_h3", _ask("h3", PRESETS["spans_plain_pfor"], lambda i, q: query.match_versions(i, q, "or").select("qid", "doc_id", *_big("lo", "hi"))), with_history("h3", f", {_TRACE_SQL}{_OR}{_STRETCH}"))
register("or_docs_h3", _ask("h3", PRESETS["spans_plain_pfor"], lambda i, q: query.match_docs(i, q, "or").select("qid", "doc_id")), with_history("h3", f", {_TRACE_SQL} select distinct qid, doc_id from qt join n using (term)"))
register("scan_versions_h3", lambda s, d: query.scan_match(histories.dialogue(s, d), trace(s, d)).select("qid", "doc_id", *_big("ver")), with_history("h3", f", {_TRACE_SQL}{_AND} select qid, doc_id, ver::bigint as ver from hit"))

# queries of two event kinds each over days, restricted to a week
_DAYS = ("date '2024-01-08'", "date '2024-01-14'")


def _day_queries(spark: SparkSession, sf_dir: str) -> DataFrame:
    kinds = table(spark, sf_dir, "events").select(F.concat_ws(":", "event_type", F.get_json_object("props", "$.k")).alias("t")).distinct()
    ranked = kinds.withColumn("no", F.row_number().over(Window.orderBy("t")))  # one row per event kind
    return ranked.alias("a").join(ranked.alias("b"), F.expr("b.no = a.no + 1")).select(F.col("a.no").cast("bigint").alias("qid"), F.array("a.t", "b.t").alias("terms"))


def _between(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = histories.user_days(spark, sf_dir)
    first = table(spark, sf_dir, "events").agg(F.min(F.to_date("ts")).alias("d0"))
    times = v.select("doc_id", "ver").crossJoin(F.broadcast(first)).select("doc_id", "ver", F.expr("date_add(d0, ver - 1)").alias("vtime"), "d0")
    span = query.versions_between(times, F.expr("date_add(d0, 10)"), F.expr("date_add(d0, 16)"))
    return query.match_versions(_build(v, "toggles", "size", "pfor", shards=4), _day_queries(spark, sf_dir), between=span).select("qid", "doc_id", *_big("lo", "hi"))


register("and_versions_between_h5", _between, with_history("h5", ", kd as (select event_type || ':' || json_extract_string(props, '$.k') as t from events group by 1), kr as (select t, row_number() over (order by t) as no from kd), qt as (select a.no as qid, 2 as k, unnest([a.t, b.t]) as term from kr a join kr b on b.no = a.no + 1)" + _AND.replace("group by", "where ver between 11 and 17 group by") + _STRETCH))

_WTF = r"wt as (select conv_id as doc_id, row_number() over (partition by conv_id order by turn) as ver, regexp_extract_all(lower(text), '(\p{L}+)', 1) as l from conversations), tf as materialized (select doc_id, ver, term, count(*) as tf from (select doc_id, ver, unnest(l) as term from wt) group by 1, 2, 3), ln as (select doc_id, ver, len(l) as length from wt)"


def _ranked(spark: SparkSession, sf_dir: str, how: str) -> DataFrame:
    v = histories.dialogue(spark, sf_dir)
    q = trace(spark, sf_dir)
    stretches = model.runs_tf(v)
    found = query.match_versions(_build(v, "mixed", "size", "pfor", shards=4), q, "or")
    if how == "bm25":
        lengths = v.select("doc_id", "ver", F.aggregate("tf", F.lit(0), lambda s, x: s + x["tf"]).alias("length"))
        best = query.rank_bm25(found, stretches, lengths, q)
    else:
        best = query.rank_cosine(found, stretches, q, v.count())
    return best.select("qid", "doc_id", *_big("ver"), F.round("score", 6).alias("score"), *_big("rank"))


_TOP = "select qid, doc_id, ver::bigint as ver, round(score, 6) as score, rank from (select *, row_number() over (partition by qid order by round(score, 9) desc, doc_id, ver) as rank from sc) where rank <= 10"
register("bm25_topk_h3", lambda s, d: _ranked(s, d, "bm25"), f"with {_WTF}, {_TRACE_SQL}, df as (select term, count(*) as df from tf group by 1), av as (select count(*) as n, avg(length) as a from ln), sc as (select qid, doc_id, ver, sum(ln(1 + (n - df + 0.5) / (df + 0.5)) * tf * 2.2 / (tf + 1.2 * (1 - 0.75 + 0.75 * length / a))) as score from qt join tf using (term) join df using (term) join ln using (doc_id, ver), av group by 1, 2, 3) {_TOP}")
register("cosine_topk_h3", lambda s, d: _ranked(s, d, "cosine"), f"with {_WTF}, {_TRACE_SQL}, df as (select term, ln((select count(*) from ln) / count(*)) as idf from tf group by 1), w as (select doc_id, ver, term, (1 + ln(tf)) * idf as w, idf from tf join df using (term)), nm as (select doc_id, ver, sqrt(sum(w * w)) as nm from w group by 1, 2), qn as (select qid, sqrt(sum(idf * idf)) as qn from qt join df using (term) group by 1), sc as (select qid, doc_id, ver, coalesce(sum(w * idf) / nullif(nm * qn, 0), 0) as score from qt join w using (term) join nm using (doc_id, ver) join qn using (qid) group by qid, doc_id, ver, nm, qn) {_TOP}")
_COST = "lv as (select qid, sum(coalesce(df, 0)) as l1 from qt left join (select term, count(distinct doc_id) as df from n group by 1) using (term) group by 1), md as (select qid, doc_id from qt join (select distinct doc_id, term from n) using (term) group by qid, doc_id, k having count(*) = k), pn as (select doc_id, term, count(*) as c from {0} group by 1, 2), l2 as (select qid, sum(c) as l2 from md join qt using (qid) join pn using (doc_id, term) group by 1) select qid, l1::bigint as level1_decoded, coalesce(l2, 0)::bigint as level2_needed, (l1 + coalesce(l2, 0))::bigint as total from lv left join l2 using (qid)"
_costs = lambda i, q: query.query_cost(i, q).select("qid", "level1_decoded", "level2_needed", "total")
for _h in ("h1", "h3"):
    register(f"query_cost_toggles_{_h}", _ask(_h, ("toggles", "plain", "pfor"), _costs), with_history(_h, f", {_TRACE_SQL}, " + _COST.format("tg")))
    register(f"query_cost_spans_{_h}", _ask(_h, ("spans", "plain", "pfor"), _costs), with_history(_h, f", {_TRACE_SQL}, " + _COST.format("r")))
    register(f"query_cost_mixed_{_h}", _ask(_h, ("mixed", "plain", "pfor"), _costs), with_history(_h, f", {_TRACE_SQL}, {_mixed_sql(5)}, " + _COST.format("p")))
    register(f"query_cost_flat_versions_{_h}", _ask(_h, ("flat_versions", "sorted", "pfor"), _costs), with_history(_h, f", {_TRACE_SQL} select qid, coalesce(sum(df), 0)::bigint as level1_decoded, 0::bigint as level2_needed, coalesce(sum(df), 0)::bigint as total from qt left join (select term, count(*) as df from n group by 1) using (term) group by 1"))

# 7. features
register(
    "tree_features_h3",
    _on("h3", lambda v: pt.bit_features(_parts(v)[1], _parts(v)[2], model.rarities(model.first_level(_parts(v)[0]), v.select("doc_id").distinct().count())).select("doc_id", "term", *_big("i", "f1", "f2", "f3", "f4"), _round6("f5"), *_big("f6"), _round6("f7"), _round6("f8"), *_big("label"))),
    with_history("h3", """, b0 as (select a.doc_id, a.term, a.ver, a.m, (n.ver is not null)::int as bit from (select doc_id, m, ver, term from ax join (select distinct doc_id, term from n) using (doc_id)) a left join n using (doc_id, ver, term)),
        b1 as (select *, case when lag(bit) over w = bit then 0 else 1 end as new, lead(bit) over w as label, sum(bit) over w as ones from b0 window w as (partition by doc_id, term order by ver)),
        b2 as (select *, sum(new) over (partition by doc_id, term order by ver) as g from b1),
        sl as (select doc_id, term, g, count(*) as len from b2 group by 1, 2, 3),
        b3 as (select b2.*, row_number() over (partition by doc_id, term, g order by ver) as f2 from b2),
        df as (select term, ln((select count(*) from vc) / count(distinct doc_id)) as idf from n group by 1)
        select b3.doc_id, b3.term, b3.ver::bigint as i, bit::bigint as f1, f2::bigint as f2, coalesce(x.len, 0)::bigint as f3, coalesce(y.len, 0)::bigint as f4, round(ones / b3.ver, 6)::double as f5, (case when bit = 1 then st.del else st.ins end)::bigint as f6, round(idf, 6) as f7, round(b3.ver / b3.m, 6)::double as f8, label::bigint as label
        from b3 left join sl x on x.doc_id = b3.doc_id and x.term = b3.term and x.g = b3.g - 1 left join sl y on y.doc_id = b3.doc_id and y.term = b3.term and y.g = b3.g - 2
        join st on st.doc_id = b3.doc_id and st.ver = b3.ver + 1 join df on df.term = b3.term where label is not null"""),
)

surround.register_all(register, HISTORIES, with_history)

# 8. experiments: sizes and times that SQL has no codecs for
register("table_level1_h2", _on("h2", experiments.level1_sizes))
register("table_one_and_two_levels_h2", _on("h2", experiments.one_and_two_levels))
register("table_reordered_h2", _on("h2", experiments.reordered))
register("table_frequencies_h3", _on("h3", experiments.with_frequencies))
register("curve_cutoff_h2", _on("h2", experiments.cutoff_bytes))
register("curve_tree_h3", _on("h3", experiments.tree_curve))
register("table_bitwise_h3", _on("h3", experiments.bitwise_sizes))
register("tree_check_h3", _on("h3", experiments.tree_check))
register("table_change_driven_h3", _on("h3", experiments.change_driven_sizes))
register("table_query_costs_h3", lambda s, d: experiments.query_costs(histories.dialogue(s, d), trace(s, d, 10_000)))
register("ablation_affinity_h3", _on("h3", experiments.affinity_ablation))
register("ablation_alignment_h3", _on("h3", experiments.alignment_ablation))
register("codec_throughput", lambda s, d: experiments.throughput(s))

# 9. streams


def _stream_changes(spark: SparkSession, sf_dir: str) -> DataFrame:
    at = scratch_path(spark, "stream")
    stream.run_to_segments(stream.replay(histories.user_days(spark, sf_dir), f"{at}/in"), f"{at}/segments", f"{at}/state")
    return stream.read_segments(spark, f"{at}/segments")[0].select("doc_id", *_big("ver"), "term", "kind")


def _stream_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    at = scratch_path(spark, "windows")
    events = table(spark, sf_dir, "events")
    live = spark.readStream.schema(events.schema).parquet(f"{sf_dir}/events.parquet*")
    return stream.run_to_table(stream.event_windows(live), f"{at}/out", f"{at}/state")


register("stream_changes_h5", _stream_changes, with_history("h5", "select doc_id, ver::bigint as ver, term, kind from tg"))
# windows that the watermark, a day behind the last event, has passed
register("stream_event_windows", _stream_windows, "select epoch(date_trunc('day', ts))::bigint as start, event_type, count(*) as n from events group by 1, 2 having (epoch(date_trunc('day', min(ts))) + 2 * 86400) * 1000 <= (select epoch_ms(max(ts)) from events)")
