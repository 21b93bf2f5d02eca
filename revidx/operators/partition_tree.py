"""Next-bit prediction from features, by a tree of axis cuts.

A bit's features: its value, the lengths of its last three constant stretches, the share of ones so
far, the coming change of its kind, the term's rarity, the place in the vector. Equal points (after
binning) are one weighted point, which is what shrinks the data: growing the tree only takes
counts by (leaf, feature, bin), one aggregate per round, and cuts are found on these on the driver.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from revidx.operators.bounds import by_run

FEATURES = ("f1", "f2", "f3", "f4", "f5", "f6", "f7", "f8")


def bit_features(runs: DataFrame, stats: DataFrame, words: DataFrame) -> DataFrame:
    """(doc_id, term, i, f1..f8, label) for every bit but the last: label is the bit after it.

    Vectors are taken stretch by stretch: lengths of stretches before come by window functions over stretches, which also
    meet their rarity and their document's changes; only then is a stretch laid out into its bits. words: term, idf.
    """
    w = Window.partitionBy("doc_id", "term").orderBy("lo")
    ones = runs.select("doc_id", "term", F.col("lo").cast("int").alias("lo"), F.col("hi").cast("int").alias("hi"), F.col("m").cast("int").alias("m")).join(words.select("term", "idf"), "term")
    marked = ones.withColumn("prev", F.coalesce(F.lag("hi").over(w), F.lit(0))).withColumn("next", F.lead("lo").over(w))
    zero_before = F.when(F.col("lo") > F.col("prev") + 1, F.array(F.struct(F.lit(0).alias("bit"), (F.col("prev") + 1).alias("lo"), (F.col("lo") - 1).alias("hi")))).otherwise(F.array().cast("array<struct<bit:int,lo:int,hi:int>>"))
    own = F.array(F.struct(F.lit(1).alias("bit"), F.col("lo"), F.col("hi")))
    tail = F.when(F.col("next").isNull() & (F.col("hi") < F.col("m")), F.array(F.struct(F.lit(0).alias("bit"), (F.col("hi") + 1).alias("lo"), F.col("m").alias("hi")))).otherwise(F.array().cast("array<struct<bit:int,lo:int,hi:int>>"))
    stretches = marked.select("doc_id", "term", "m", "idf", F.explode(F.concat(zero_before, own, tail)).alias("s")).select("doc_id", "term", "m", "idf", "s.bit", "s.lo", "s.hi")
    length = F.col("hi") - F.col("lo") + 1
    before = w.rowsBetween(Window.unboundedPreceding, -1)
    rows = stretches.withColumns({"l1": F.coalesce(F.lag(length, 1).over(w), F.lit(0)), "l2": F.coalesce(F.lag(length, 2).over(w), F.lit(0)), "ones": F.coalesce(F.sum(F.when(F.col("bit") == 1, length).otherwise(0)).over(before), F.lit(0))})
    # versions are dense: the change from i to i + 1 is at place i, from 0 on
    changes = stats.groupBy("doc_id").agg(F.array_sort(F.collect_list(F.struct("ver", "ins", "del"))).alias("c"))
    changes = changes.select("doc_id", F.transform("c", lambda x: x["ins"]).alias("ins"), F.transform("c", lambda x: x["del"]).alias("del"))
    coming = F.when(F.col("bit") == 1, F.col("del")).otherwise(F.col("ins"))
    rows = rows.where("lo < m").join(changes, "doc_id").withColumn("coming", F.slice(coming, F.col("lo") + 1, F.least("hi", F.col("m") - 1) - F.col("lo") + 1))
    bits = rows.select("doc_id", "term", "m", "idf", "bit", "lo", "hi", "l1", "l2", "ones", F.posexplode("coming").alias("at", "f6")).withColumn("i", F.col("lo") + F.col("at"))
    so_far = F.col("i") - F.col("lo") + 1
    label = F.when(F.col("i") < F.col("hi"), F.col("bit")).otherwise(1 - F.col("bit"))
    return bits.select(
        "doc_id", "term", "i", F.col("bit").alias("f1"), so_far.alias("f2"), F.col("l1").alias("f3"), F.col("l2").alias("f4"),
        ((F.col("ones") + F.when(F.col("bit") == 1, so_far).otherwise(0)) / F.col("i")).alias("f5"),
        "f6", F.col("idf").alias("f7"), (F.col("i") / F.col("m")).alias("f8"), label.alias("label"),
    )


BINS = 16


def log_bin(c: Column) -> Column:
    return F.floor(2 * F.log2(c + 1)).cast("int")


def rarity_bin(idf: Column) -> Column:
    return F.floor(idf * 2).cast("int")


def int_log_bin(n: int) -> int:
    """log_bin of a count, in whole numbers."""
    return ((n + 1) * (n + 1)).bit_length() - 1


def int_share_bin(part: int, whole: int, bins: int = BINS) -> int:
    return min(bins - 1, part * bins // whole)


def compact(points: DataFrame, bins: int = BINS) -> DataFrame:
    """Weighted points (f1..f8 as bins, n, ones)."""
    share_bin = lambda c: F.least(F.floor(F.col(c) * bins), F.lit(bins - 1)).cast("int")
    binned = [F.col("f1").cast("int").alias("f1"), *[log_bin(F.col(c)).alias(c) for c in ("f2", "f3", "f4")], share_bin("f5").alias("f5"), log_bin(F.col("f6")).alias("f6"), rarity_bin(F.col("f7")).alias("f7"), share_bin("f8").alias("f8")]
    return points.select(*binned, "label").groupBy(*FEATURES).agg(F.count("*").alias("n"), F.sum("label").cast("bigint").alias("ones"))


def entropy(n: float, ones: float) -> float:
    """Total bits of n labels."""
    if ones <= 0 or ones >= n:
        return 0.0
    return -ones * math.log2(ones / n) - (n - ones) * math.log2(1 - ones / n)


@dataclass
class Tree:
    """cuts[i] = (leaf that is cut, feature, bin): points above the bin get the new leaf i + 1. Leaf 0 is everything."""

    cuts: list[tuple[int, str, int]] = field(default_factory=list)
    sums: dict[int, tuple[int, int]] = field(default_factory=dict)
    sizes: list[tuple[int, float]] = field(default_factory=list)

    @property
    def bits(self) -> float:
        return sum(entropy(n, k) for n, k in self.sums.values())

    @property
    def leaves(self) -> int:
        return len(self.cuts) + 1

    @property
    def tree_bytes(self) -> int:
        """A feature, a bin and a leaf per cut; a 16-bit chance per leaf."""
        return 4 * len(self.cuts) + 2 * self.leaves

    def nested(self, names: dict[str, int] | None = None) -> tuple | int:
        """(feature, bin, subtree above the bin, subtree of the rest), or a leaf. names: what stands for a feature."""
        children: dict[int, list[int]] = {}
        for i, (at, _, _) in enumerate(self.cuts):
            children.setdefault(at, []).append(i)

        def build(leaf: int, after: int) -> tuple | int:
            for i in children.get(leaf, []):
                if i >= after:
                    _, name, cut = self.cuts[i]
                    return (names[name] if names else name, cut, build(i + 1, i + 1), build(leaf, i + 1))
            return leaf

        return build(0, 0)

    def leaf(self) -> Column:
        """A point's leaf. Cuts nest: each subtree is an expression of its own."""

        def build(node: tuple | int) -> Column:
            if isinstance(node, int):
                return F.lit(node)
            name, cut, above, rest = node
            return F.when(F.col(name) > cut, build(above)).otherwise(build(rest))

        return build(self.nested())


def fit_tree(points: DataFrame, entropy_threshold: float = 0.0, max_leaves: int = 64, stop: str = "mean_bits", rounds: int | None = None) -> Tree:
    """Grow from weighted points. A round counts all open leaves at once and cuts each at its best place, best gains first.

    stop mean_bits: a leaf below so many bits a point is left alone; total_bits: below so many in all.
    """
    points = points.persist()
    total = points.agg(F.sum("n"), F.sum("ones")).first()
    tree = Tree(sums={0: (total[0] or 0, total[1] or 0)})
    tree.sizes.append((1, tree.bits))
    settled: set[int] = set()

    def open_leaf(i: int) -> bool:
        n, k = tree.sums[i]
        bits = entropy(n, k)
        return i not in settled and n > 1 and (bits / n if stop == "mean_bits" else bits) > entropy_threshold

    done = 0
    while tree.leaves < max_leaves and (rounds is None or done < rounds):
        todo = [i for i in tree.sums if open_leaf(i)]
        if not todo:
            break
        done += 1
        stacked = F.explode(F.array(*[F.struct(F.lit(f).alias("feature"), F.col(f).cast("int").alias("bin")) for f in FEATURES]))
        counts = points.withColumn("leaf", tree.leaf()).where(F.col("leaf").isin(todo)).select("leaf", "n", "ones", stacked.alias("b")).groupBy("leaf", "b.feature", "b.bin").agg(F.sum("n").alias("n"), F.sum("ones").alias("ones")).collect()  # leaves x features x bins rows
        best: dict[int, tuple] = {}
        table: dict[tuple[int, str], list] = {}
        for r in counts:
            table.setdefault((r.leaf, r.feature), []).append((r.bin, r.n, r.ones))
        for (leaf, name), rows in table.items():
            n, k = tree.sums[leaf]
            left = ones = 0
            rows.sort()
            for cut, a, b in rows[:-1]:
                left, ones = left + a, ones + b
                gain = entropy(n, k) - entropy(left, ones) - entropy(n - left, k - ones)
                if gain > 1e-9 and (leaf not in best or (gain, name, -cut) > best[leaf][:3]):
                    best[leaf] = (gain, name, -cut, left, ones)
        settled |= {i for i in todo if i not in best}
        if not best:
            break
        for leaf, (_, name, cut, left, ones) in sorted(best.items(), key=lambda x: (-x[1][0], x[0])):
            if tree.leaves >= max_leaves:
                break
            n, k = tree.sums[leaf]
            tree.cuts.append((leaf, name, -cut))
            tree.sums[leaf], tree.sums[len(tree.cuts)] = (left, ones), (n - left, k - ones)
            tree.sizes.append((tree.leaves, tree.bits))
    points.unpersist()
    return tree


def predict(tree: Tree, points: DataFrame) -> DataFrame:
    """points with leaf and p_one."""
    chances = F.create_map(*[F.lit(x) for i, (n, k) in tree.sums.items() for x in (i, k / n if n else 0.0)])
    return points.withColumn("leaf", tree.leaf()).withColumn("p_one", F.element_at(chances, F.col("leaf")))


def tree_size_report(tree: Tree, points: DataFrame) -> DataFrame:
    """(leaves, entropy_bits, tree_bytes, total_mb), recounted from the points."""
    leaves = points.withColumn("leaf", tree.leaf()).groupBy("leaf").agg(F.sum("n").alias("n"), F.sum("ones").alias("k"))
    p = F.col("k") / F.col("n")
    bits = F.when((F.col("k") == 0) | (F.col("k") == F.col("n")), 0.0).otherwise(-F.col("k") * F.log2(p) - (F.col("n") - F.col("k")) * F.log2(1 - p))
    out = leaves.agg(F.count("*").alias("leaves"), F.sum(bits).alias("entropy_bits"))
    return out.withColumn("tree_bytes", F.lit(tree.tree_bytes)).withColumn("total_mb", (F.col("entropy_bits") / 8 + F.col("tree_bytes")) / 1e6)


def tree_sweep(points: DataFrame, thresholds: tuple[float, ...] = (0.5, 0.4, 0.3, 0.2, 0.1, 0.05), max_leaves: int = 400) -> DataFrame:
    """(threshold, leaves, entropy_bits, tree_bytes, total_mb): a lower threshold grows a larger tree."""
    rows = []
    for t in thresholds:
        tree = fit_tree(points, t, max_leaves)
        rows.append((t, tree.leaves, tree.bits, tree.tree_bytes, (tree.bits / 8 + tree.tree_bytes) / 1e6))
    return points.sparkSession.createDataFrame(rows, "threshold double, leaves int, entropy_bits double, tree_bytes int, total_mb double")


def mllib_bits(points: DataFrame, max_depth: int = 5, min_gain: float = 0.0) -> tuple[int, float]:
    """(leaves, bits) of MLlib's decision tree on the same weighted points: a check on fit_tree.

    Its threshold is on a node's gain per point, ours on a leaf's entropy, so the trees differ where growth stops; and
    it merges sibling leaves that predict the same bit, even where their chances differ.
    """
    from pyspark.ml.classification import DecisionTreeClassifier
    from pyspark.ml.feature import VectorAssembler
    from pyspark.ml.functions import vector_to_array

    sides = F.explode(F.array(F.struct(F.lit(1.0).alias("label"), F.col("ones").cast("double").alias("w")), F.struct(F.lit(0.0).alias("label"), (F.col("n") - F.col("ones")).cast("double").alias("w"))))
    rows = VectorAssembler(inputCols=list(FEATURES), outputCol="x").transform(points.select(*FEATURES, sides.alias("s")).select(*FEATURES, "s.label", "s.w").where("w > 0"))
    bins = max(points.agg(*[F.count_distinct(f) for f in FEATURES]).first())
    tree = DecisionTreeClassifier(featuresCol="x", labelCol="label", weightCol="w", impurity="entropy", maxDepth=max_depth, minInfoGain=min_gain, maxBins=max(2, bins)).fit(rows)
    p = vector_to_array("probability")
    bits = tree.transform(rows).select((-F.col("w") * F.log2(F.element_at(p, F.col("label").cast("int") + 1))).alias("b")).agg(F.sum("b")).first()[0]
    return (tree.numNodes + 1) // 2, float(bits or 0.0)


__all__ = ["bit_features", "by_run", "compact", "entropy", "fit_tree", "mllib_bits", "predict", "tree_size_report", "tree_sweep", "Tree"]
