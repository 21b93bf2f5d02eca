"""How few bits the second level can take, from the amounts of change alone.

Three cases of what is known of a version: 1, how many terms change; 2, how many enter and how
many leave; 3, entries parted into first ones and returns. The lower bound counts the histories
that fit (logarithms of binomials); the upper one is what a bit coder takes that expects each
eligible term to change alike. Summed over a document's terms its code length has a closed form,
so both are one aggregate over version statistics, and no bit vector is touched.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from revidx.functions.bitmath import entropy_bits, log2_binomial

CASES = (1, 2, 3)


def groups(case: int) -> list[tuple[Column, Column]]:
    """(eligible terms, those that change) of each kind of change."""
    c = F.col
    if case == 1:
        return [(c("s_doc"), c("ch"))]
    leave = (c("s_prev"), c("del"))
    if case == 2:
        return [leave, (c("s_doc") - c("s_prev"), c("ins"))]
    return [leave, (c("seen_prev") - c("s_prev"), c("re")), (c("s_doc") - c("seen_prev"), c("fo"))]


def _total(case: int, bits) -> Column:
    return F.sum(reduce(lambda a, b: a + b, [bits(n, k) for n, k in groups(case)]))


def lower_bits(stats: DataFrame, case: int, relaxed: bool = False) -> DataFrame:
    """(doc_id, case, lower_bits); relaxed, of case 1: change times the logarithm of size over change."""
    if relaxed:
        part = F.when(F.col("ch") > 0, F.col("ch") * F.log2(F.col("s_doc") / F.col("ch"))).otherwise(0.0)
        return stats.groupBy("doc_id").agg(F.lit(1).alias("case"), F.sum(part).alias("lower_bits"))
    return stats.groupBy("doc_id").agg(F.lit(case).alias("case"), _total(case, log2_binomial).alias("lower_bits"))


def upper_bits(stats: DataFrame, case: int) -> DataFrame:
    """(doc_id, case, upper_bits)."""
    return stats.groupBy("doc_id").agg(F.lit(case).alias("case"), _total(case, entropy_bits).alias("upper_bits"))


def factor_two_ceiling(stats: DataFrame) -> DataFrame:
    """(doc_id, ceiling, flipped): twice the relaxed sum; versions that change over half of the terms count as their
    complement."""
    least = F.least("ch", F.col("s_doc") - F.col("ch"))
    part = F.when(least > 0, least * F.log2(F.col("s_doc") / least)).otherwise(0.0)
    return stats.groupBy("doc_id").agg((2 * F.sum(part)).alias("ceiling"), F.sum((2 * F.col("ch") > F.col("s_doc")).cast("bigint")).alias("flipped"))


def bounds_by_document(stats: DataFrame) -> DataFrame:
    """(doc_id, lower1, upper1, lower2, ...) in one pass."""
    columns = [f(case, g).alias(f"{name}{case}") for case in CASES for name, f, g in (("lower", _total, log2_binomial), ("upper", _total, entropy_bits))]
    return stats.groupBy("doc_id").agg(*columns)


def bounds_report(stats: DataFrame) -> DataFrame:
    """(case, lower_mb, upper_mb, gap_pct) over all documents."""
    sums = stats.agg(*[f(case, g).alias(f"{name}{case}") for case in CASES for name, f, g in (("lower", _total, log2_binomial), ("upper", _total, entropy_bits))])
    rows = sums.select(F.expr("stack(3, 1, lower1, upper1, 2, lower2, upper2, 3, lower3, upper3) as (case, lower, upper)"))
    mb = lambda c: F.col(c) / 8e6
    return rows.select("case", mb("lower").alias("lower_mb"), mb("upper").alias("upper_mb"), (100 * (F.try_divide("upper", "lower") - 1)).alias("gap_pct"))


def next_bit_probability(stats: DataFrame, case: int) -> DataFrame:
    """(doc_id, ver, state, p_one): chance that a term stands in a version, given whether it did before.

    States: out, in; in case 3 also never and was (out, but seen before). Null where no term is in a state.
    """
    share = lambda k, n: F.try_divide(k.cast("double"), n.cast("double"))
    if case == 1:
        p = share(F.col("ch"), F.col("s_doc"))
        states = [("out", p), ("in", 1 - p)]
    else:
        (n, k), *entries = groups(case)
        states = [("in", 1 - share(k, n)), *[(name, share(b, a)) for name, (a, b) in zip(("out",) if case == 2 else ("was", "never"), entries, strict=True)]]
    rows = F.array(*[F.struct(F.lit(s).alias("state"), p.alias("p_one")) for s, p in states])
    return stats.select("doc_id", "ver", F.explode(rows).alias("r")).select("doc_id", "ver", "r.state", "r.p_one")


def side_info_bytes(stats: DataFrame, sizes_stored: bool = True) -> DataFrame:
    """(case, bytes): a byte per version for the change; in case 2 sizes are needed, too, and in case 3 the returns."""
    rows = stats.agg(F.count("*").alias("v"))
    more = 0 if sizes_stored else 1
    return rows.select(F.expr(f"stack(3, 1, v, 2, v * {1 + more}, 3, v * {2 + more}) as (case, bytes)"))


def vector_code_length(runs: DataFrame, stats: DataFrame, case: int) -> DataFrame:
    """(doc_id, term, bits): what the bit coder takes for each vector.

    Costs of staying are summed up along the versions once per document; a run takes differences of these sums at its
    ends and the costs of its two flips, so the work goes by runs, not by bits.
    """
    minus = lambda p: F.when(p > 0, -F.log2(p)).otherwise(F.lit(0.0))
    share = lambda k, n: F.coalesce(F.try_divide(k.cast("double"), n.cast("double")), F.lit(0.0))
    (n_in, k_in), *entries = groups(case) if case > 1 else [groups(1)[0]] * 2
    leave, (back, first) = share(k_in, n_in), [share(k, n) for n, k in (entries * 2)[-2:]] if case < 3 else [share(k, n) for n, k in entries]
    run = "over (partition by doc_id order by ver rows unbounded preceding)"
    rows = stats.select("doc_id", "ver", minus(leave).alias("leave"), minus(1 - leave).alias("stay"), minus(back).alias("back"), minus(1 - back).alias("out"), minus(first).alias("first"), minus(1 - first).alias("never"))
    sums = rows.selectExpr("doc_id", "ver", "leave", "back", "first", f"sum(stay) {run} as stays", f"sum(out) {run} as outs", f"sum(never) {run} as nevers")
    per = by_run(runs).join(sums.select("doc_id", F.col("ver").alias("lo"), "back", "first", F.col("stays").alias("stays_lo"), (F.col("outs")).alias("outs_lo"), F.col("nevers").alias("nevers_lo")), ["doc_id", "lo"])
    exits = sums.select("doc_id", F.col("ver").alias("x"), "leave", F.col("stays").alias("stays_x"), F.col("outs").alias("outs_x"))
    lasts = sums.select("doc_id", F.col("ver").alias("hi"), F.col("stays").alias("stays_hi"))
    before = sums.select("doc_id", (F.col("ver") + 1).alias("lo"), F.col("outs").alias("outs_b"), F.col("nevers").alias("nevers_b"))
    per = per.join(lasts, ["doc_id", "hi"]).join(before, ["doc_id", "lo"], "left").withColumn("x", F.col("hi") + 1).join(exits, ["doc_id", "x"], "left")
    tail = sums.groupBy("doc_id").agg(F.max("outs").alias("outs_end"))
    per = per.join(tail, "doc_id")
    zero = lambda c: F.coalesce(F.col(c), F.lit(0.0))
    enter = F.when(F.col("no") == 1, F.col("first") + zero("nevers_b")).otherwise(F.col("back") + zero("outs_b"))
    # a run pays its entry, its stays, its exit; what stands between runs is the next entry's less this exit's sum
    leave_cost = F.when(F.col("leave").isNotNull(), F.col("leave") + F.when(F.col("last"), F.col("outs_end") - F.col("outs_x")).otherwise(-F.col("outs_x"))).otherwise(0.0)
    cost = enter + F.col("stays_hi") - F.col("stays_lo") + leave_cost
    return per.groupBy("doc_id", "term").agg(F.sum(cost).alias("bits"))


def by_run(runs: DataFrame) -> DataFrame:
    """runs with their number in the vector, and whether it is the last."""
    order = "over (partition by doc_id, term order by lo)"
    return runs.selectExpr("doc_id", "term", "lo", "hi", f"row_number() {order} as no", f"lead(lo) {order} is null as last")
