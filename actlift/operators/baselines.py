"""What the miner is compared with: slower ways to the same answers, and learners that know nothing of actions."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import replace
from fractions import Fraction
from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import measures as ms
from . import cells as cell_ops
from . import items as item_ops
from .influence import InfluenceMatrix, set_ranges
from .mine import MineConfig, MineResult, limits_of, mine_patterns, total_order, with_measures


def itemsets_then_filter(cases: DataFrame, matrix: InfluenceMatrix, cfg: MineConfig) -> MineResult:
    """Enumerate every itemset and drop at output those whose bounds are not preserved: same answers, more nodes."""
    return mine_patterns(cases, matrix, replace(cfg, enumerate="itemsets", counting="cuboid"))


def mine_then_limit(cases: DataFrame, matrix: InfluenceMatrix, k: int, cfg: MineConfig) -> DataFrame:
    """All actionable patterns first, then the k best."""
    return mine_patterns(cases, matrix, cfg).patterns.orderBy(*total_order()).limit(k)


def exhaustive_triples(cases: DataFrame, matrix: InfluenceMatrix, cfg: MineConfig) -> DataFrame:
    """Every base vector under every set of actions, reduced to the bounding ones, then counted and filtered. A triple
    (base, model, actions) does not say which action bounds which feature, so its key lacks the items' own sets.
    Only for tiny inputs: the sets of actions are all listed."""
    spark, names = cases.sparkSession, [s.name for s in matrix.features]
    cells = cell_ops.compact(cases, names, "always")
    n = int(cells.agg(F.sum("w")).first()[0] or 0)
    lim = limits_of(cfg, n, None)
    ranges = set_ranges(spark, matrix)
    found = None
    for size in range(1, len(names) + 1):
        for some in combinations(names, size):
            every = None
            for name in some:
                one = ranges.where(F.col("feature") == name).select("mask", *[F.col(c).alias(f"{c}_{name}") for c in ("f", "l", "h", "bounding")])
                every = one if every is None else every.join(one, "mask")
            ranged = [f"{c}_{name}" for name in some for c in ("f", "l", "h")]
            triples = every.select(*ranged, _or([F.col(f"bounding_{name}") for name in some]).alias("act")).distinct()
            counts = cells.groupBy(*some, "u").agg(F.sum("w").alias("w"))
            box = [F.col(name).between(F.col(f"l_{name}"), F.col(f"h_{name}")) for name in some]
            same = [F.col(name) == F.col(f"f_{name}") for name in some]
            joined = triples.join(counts, _all(box))
            sums = joined.groupBy(*triples.columns).agg(*ms.level_sums(lim.levels), *ms.level_sums(lim.levels, "b", _all(same)))
            hist = [F.col(f"h{v}") for v in range(lim.levels)]
            rows = sums.select("*", ms.count_of(hist).alias("model_cnt"), ms.sum_of(hist).alias("util_sum"), F.explode(F.array(*[F.struct(F.lit(v).alias("u"), F.col(f"b{v}").alias("base_cnt")) for v in range(lim.levels)])).alias("x"))
            key = F.array_join(F.array(*[F.concat_ws(":", F.lit(name), F.col(f"f_{name}").cast("string"), F.concat_ws("-", F.col(f"l_{name}").cast("string"), F.col(f"h_{name}").cast("string"))) for name in some]), ";")
            rows = rows.select(F.concat(F.col("x.u").cast("string"), F.lit("|"), key).alias("pattern_key"), F.col("x.u").alias("u"), F.lit(size).alias("length"), item_ops.actions_column(matrix, F.col("act")).alias("actionset"), F.col("x.base_cnt").alias("base_cnt"), "model_cnt", "util_sum")
            rows = rows.where((F.col("base_cnt") >= max(1, lim.min_base)) & (F.col("model_cnt") >= max(1, lim.min_model)) & ms.reaches(F.col("util_sum"), F.col("model_cnt"), F.col("u"), lim.sigma3))
            found = rows if found is None else found.unionByName(rows)
    return with_measures(found, n)


def _all(parts):
    out = parts[0]
    for p in parts[1:]:
        out = out & p
    return out


def _or(parts):
    out = parts[0]
    for p in parts[1:]:
        out = out.bitwiseOR(p)
    return out


def frequent_itemsets(cases: DataFrame, features: Sequence[str], minsup: float | str) -> DataFrame:
    """(itemset, cases) of all frequent value sets, by one cube: partial sums combine before the shuffle."""
    n = cases.count()
    cube = cases.cube(*features).agg(*[F.grouping(f).alias(f"g_{f}") for f in features], F.count("*").alias("cases"))
    solid = _all([(F.col(f"g_{f}") == 1) | F.col(f).isNotNull() for f in features])
    size = sum((1 - F.col(f"g_{f}") for f in features), F.lit(0))
    text = F.concat_ws(";", *[F.when(F.col(f"g_{f}") == 0, F.concat(F.lit(f"{f}="), F.col(f).cast("string"))) for f in features])
    return cube.where(solid & (size > 0) & (F.col("cases") >= ms.least_count(minsup, n))).select(text.alias("itemset"), "cases")


def frequent_as_patterns(cases: DataFrame, empty: InfluenceMatrix, minsup: float | str) -> DataFrame:
    """The same through the miner: no action, one utility level, equal supports, no gain wanted."""
    cfg = MineConfig(sigma1=minsup, sigma2=minsup, sigma3="0", levels=1, min_length=1)
    found = mine_patterns(cases.withColumn("u", F.lit(0)), empty, cfg).patterns
    plain = F.regexp_replace(F.split_part("pattern_key", F.lit("|"), F.lit(2)), r":([0-9]+):[0-9]+-[0-9]+:-", "=$1")
    return found.select(plain.alias("itemset"), F.col("base_cnt").alias("cases"))


def rule_pairs(cases: DataFrame, context: str, changed: str) -> DataFrame:
    """Two rules with one context that differ in one feature: how the share of high utility differs."""
    g = cases.where(F.col(context).isNotNull()).groupBy(context, changed).agg(F.count("*").alias("cases"), F.sum("u").alias("high"))
    share = g.select(context, F.col(changed).alias("value"), (F.col("high").cast("double") / F.col("cases")).alias("share"))
    a, b = share.alias("a"), share.alias("b")
    both = a.join(b, (F.col(f"a.{context}") == F.col(f"b.{context}")) & (F.col("a.value") < F.col("b.value")))
    return both.select(F.col(f"a.{context}").alias(context), F.col("a.value").alias(f"{changed}_low"), F.col("b.value").alias(f"{changed}_high"), F.round("a.share", 6).alias("share_low"), F.round("b.share", 6).alias("share_high"), F.round(F.col("b.share") - F.col("a.share"), 6).alias("lift"))


def association_rules(cases: DataFrame, features: Sequence[str], minsup: float | str, minconf: float | str) -> DataFrame:
    """One value -> one utility level, by grouped counts."""
    n, conf = cases.count(), Fraction(str(minconf))
    long = cases.select(F.explode(F.array(*[F.when(F.col(f).isNotNull(), F.concat(F.lit(f"{f}="), F.col(f).cast("string"))) for f in features])).alias("antecedent"), "u").where("antecedent is not null")
    both = long.groupBy("antecedent", "u").agg(F.count("*").alias("cases"))
    whole = both.groupBy("antecedent").agg(F.sum("cases").alias("n"))
    rules = both.join(whole, "antecedent").where((F.col("cases") >= ms.least_count(minsup, n)) & (F.col("cases") * conf.denominator >= F.col("n") * conf.numerator))
    return rules.select("antecedent", "u", "cases", F.round(F.col("cases").cast("double") / F.col("n"), 6).alias("confidence"))


def association_rules_fpgrowth(cases: DataFrame, features: Sequence[str], minsup: float, minconf: float) -> DataFrame:
    """Rules of any length whose consequent is the utility, by the library's FP-growth."""
    from pyspark.ml.fpm import FPGrowth

    tokens = F.filter(F.array(*[F.when(F.col(f).isNotNull(), F.concat(F.lit(f"{f}="), F.col(f).cast("string"))) for f in features], F.concat(F.lit("u="), F.col("u").cast("string"))), lambda x: x.isNotNull())
    rules = FPGrowth(itemsCol="tokens", minSupport=minsup, minConfidence=minconf).fit(cases.select(tokens.alias("tokens"))).associationRules
    return rules.where(F.col("consequent")[0].startswith("u=")).select(F.array_join(F.array_sort("antecedent"), ";").alias("antecedent"), F.col("consequent")[0].alias("consequent"), F.round("confidence", 6).alias("confidence"), F.round("support", 6).alias("support"))


def global_gain(cases: DataFrame) -> DataFrame:
    """Mean utility of all cases less u: what any change at random would promise."""
    g = cases.groupBy("u").agg(F.count("*").alias("n"))
    mean = g.agg((F.sum(F.col("u") * F.col("n")).cast("double") / F.sum("n")).alias("mean"))
    return g.crossJoin(F.broadcast(mean)).select("u", F.round(F.col("mean") - F.col("u"), 6).alias("ad"))


def decision_tree_rules(cases: DataFrame, features: Sequence[str], depth: int = 3) -> DataFrame:
    """Leaves of a classification tree for high utility, each as a rule over the features: populations without any notion
    of an action. A missing value counts as -1, as the learner sees it."""
    from pyspark.ml.classification import DecisionTreeClassifier
    from pyspark.ml.feature import VectorAssembler

    rows = cases.na.fill(-1, list(features)).select(*features, (F.col("u") >= 4).cast("double").alias("label"))
    vectors = VectorAssembler(inputCols=list(features), outputCol="x").transform(rows)
    tree = DecisionTreeClassifier(featuresCol="x", labelCol="label", maxDepth=depth, seed=1).fit(vectors)

    def leaves(node, bounds: dict[str, tuple[float, float]]) -> list[dict[str, tuple[float, float]]]:
        if node.numDescendants() == 0:
            return [bounds]
        name, cut = features[node.split().featureIndex()], node.split().threshold()
        low, high = bounds.get(name, (float("-inf"), float("inf")))
        return leaves(node.leftChild(), bounds | {name: (low, min(high, cut))}) + leaves(node.rightChild(), bounds | {name: (max(low, cut), high)})

    def rule(bounds: dict[str, tuple[float, float]]) -> tuple[str, Column]:
        texts, holds = [], F.lit(True)
        for name in (n for n in features if n in bounds):
            low, high = bounds[name]
            if low > float("-inf"):
                texts.append(f"{name} > {low:g}")
                holds = holds & (F.col(name) > low)
            if high < float("inf"):
                texts.append(f"{name} <= {high:g}")
                holds = holds & (F.col(name) <= high)
        return " and ".join(texts) or "all cases", holds

    which = None
    for text, holds in map(rule, leaves(tree._call_java("rootNode"), {})):
        which = F.when(holds, F.lit(text)) if which is None else which.when(holds, F.lit(text))
    return rows.groupBy(which.alias("rule")).agg(F.count("*").alias("cases"), F.round(F.avg("label"), 6).alias("high_share"))
