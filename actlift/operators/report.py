"""Reports on case tables, bounds and mined patterns."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import replace

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import measures as ms
from ..sources.scratch import release, written
from . import cells as cell_ops
from . import items as item_ops
from .influence import InfluenceMatrix
from .mine import MineConfig, limits_of, mine_patterns, prepared, total_order
from .patterns import with_ranges


def _long(cases: DataFrame, features: Sequence[str]) -> DataFrame:
    each = F.array(*[F.struct(F.lit(f).alias("feature"), F.col(f).alias("value")) for f in features])
    return cases.select(F.explode(each).alias("x"), "u").select("x.feature", "x.value", "u")


def utility_histogram(cases: DataFrame) -> DataFrame:
    return cases.groupBy("u").agg(F.count("*").alias("cases")).select("u", "cases", F.round(F.log10("cases"), 6).alias("log_cases"))


def feature_histogram(cases: DataFrame, features: Sequence[str]) -> DataFrame:
    return _long(cases, features).groupBy("feature", "value").agg(F.count("*").alias("cases")).select("feature", "value", "cases", F.round(F.log10("cases"), 6).alias("log_cases"))


def utility_correlation(cases: DataFrame, features: Sequence[str]) -> DataFrame:
    """Pearson correlation of each feature with the utility, over cases where both are known."""
    return _long(cases, features).where("value is not null").groupBy("feature").agg(F.round(F.corr("value", "u"), 6).alias("r"))


def sigma1_ceiling(cases: DataFrame) -> DataFrame:
    """The base support of the rarest utility level: a larger threshold would hide that level altogether."""
    g = cases.groupBy("u").agg(F.count("*").alias("n"))
    return g.agg(F.min("n").alias("rarest"), F.sum("n").alias("n_cases"), F.round(F.min("n") / F.sum("n"), 6).alias("sigma1"))


def item_bounds(items: DataFrame, matrix: InfluenceMatrix) -> DataFrame:
    """Items per value against the most that p actions can give."""
    return items.groupBy("name", "f").agg(F.count("*").alias("items"), F.lit((len(matrix.actions) + 1) ** 2).cast("long").alias("most"), *[F.max(c).alias(c) for c in items.columns if c == "cases"])


def best_per_utility(patterns: DataFrame, k: int) -> DataFrame:
    w = Window.partitionBy("u").orderBy(*total_order())
    return patterns.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


def nodes_of(cases: DataFrame, matrix: InfluenceMatrix, cfg: MineConfig) -> DataFrame:
    """Distinct models (utility left out) of all patterns over the supports: node, counts. No gain test."""
    found = mine_patterns(cases, matrix, replace(cfg, sigma3="-1000", prune_gain=None)).patterns
    return found.select(F.split_part("pattern_key", F.lit("|"), F.lit(2)).alias("node"), "pattern_key", "u", "base_cnt", "model_cnt", "util_sum", "n_cases", "length")


def _by_box(cases: DataFrame, patterns: DataFrame, features: Sequence[str], keys: list[str], levels: int, sums: list) -> DataFrame:
    """The sums, by ``keys`` of the patterns, over the cases in each pattern's model: rows ``p`` (with f_0, l_0, h_0, ...) meet
    histograms ``c`` of their feature sets by equal keys, so that neither table needs to be small."""
    cells = cell_ops.compact(cases, features, "always")
    place = [x for j, n in enumerate(features) for x in (F.col(f"f_{n}").alias(f"f_{j}"), F.col(f"l_{n}").alias(f"l_{j}"), F.col(f"h_{n}").alias(f"h_{j}"))]
    bits = sum((F.when(F.col(f"l_{n}").isNotNull(), F.lit(1 << j)).otherwise(F.lit(0)) for j, n in enumerate(features)), F.lit(0)).cast("long")
    boxes = written(with_ranges(patterns.select(*dict.fromkeys(["pattern_key", *keys])), features).select(*keys, bits.alias("subset"), *place), "boxes")
    sets, out = sorted(r[0] for r in boxes.select("subset").distinct().collect()), None
    for level in sorted({s.bit_count() for s in sets}):
        mine = [s for s in sets if s.bit_count() == level]
        whole = cells.agg(*ms.level_sums(levels)).select(F.lit(0).cast("long").alias("subset"), *[F.lit(None).cast("int").alias(f) for f in features], *[f"h{v}" for v in range(levels)])
        counts = cell_ops.cuboids(cells, features, mine, levels) if level else whole
        some = cell_ops.box_pairs(boxes.where(F.bit_count("subset") == level), counts, features, level).groupBy(*[f"p.{k}" for k in keys]).agg(*sums)
        out = some if out is None else out.unionByName(some)
    return written(out if out is not None else boxes.alias("p").join(cells.limit(0).withColumns({f"h{v}": F.lit(0) for v in range(levels)}).alias("c")).groupBy(*[f"p.{k}" for k in keys]).agg(*sums), "by-box")


def _levels_of(cases: DataFrame) -> int:
    return int(cases.agg(F.max("u")).first()[0] or 0) + 1


def _base_key(u: Column, values: list[tuple[str, Column]]) -> Column:
    """The utility and the feature values of a base in one text; null where a value is missing."""
    return F.concat(u.cast("string"), *[F.concat(F.lit(f"|{n}="), v.cast("string")) for n, v in values])


def _base_keys(patterns: DataFrame, features: Sequence[str]) -> tuple[DataFrame, list[tuple[str, ...]]]:
    """The patterns with the text of their base, and the feature sets that occur."""
    wide = with_ranges(patterns, features)
    parts = [F.when(F.col(f"f_{n}").isNotNull(), F.concat(F.lit(f"|{n}="), F.col(f"f_{n}").cast("string"))).otherwise(F.lit("")) for n in features]
    keyed = wide.withColumn("base_key", F.concat(F.col("u").cast("string"), *parts))
    sets = keyed.select(F.array(*[F.col(f"f_{n}").isNotNull() for n in features]).alias("s")).distinct().collect()
    return keyed, [tuple(n for n, held in zip(features, r["s"], strict=True) if held) for r in sets]


def _in_bases(cases: DataFrame, sets: list[tuple[str, ...]]) -> DataFrame:
    """Every case once for each feature set, with the text of the base it would belong to."""
    keys = F.array(*[_base_key(F.col("u"), [(n, F.col(n)) for n in s]) for s in sets])
    return cases.withColumn("base_key", F.explode(F.filter(keys, lambda k: k.isNotNull()))) if sets else cases.withColumn("base_key", F.lit(None).cast("string")).limit(0)


def node_bounds(cases: DataFrame, matrix: InfluenceMatrix, cfg: MineConfig) -> DataFrame:
    """node, top_sum (of the mu best utilities), mu, bound, top (largest utility), mean."""
    names = [s.name for s in matrix.features]
    nodes = written(nodes_of(cases, matrix, cfg).select("node", "model_cnt", "util_sum", "n_cases").distinct(), "nodes")
    row = nodes.agg(F.max("n_cases")).first()
    mu = ms.mu_of(cfg.sigma1, cfg.sigma2, int(row[0] or 0), cfg.mu_mode)
    hist = [F.col(f"h{v}") for v in range(cfg.levels)]
    keyed = nodes.withColumn("pattern_key", F.concat(F.lit("|"), F.col("node")))
    sums = _by_box(cases, keyed, names, ["node", "model_cnt", "util_sum"], cfg.levels, [F.sum(f"c.h{v}").alias(f"h{v}") for v in range(cfg.levels)])
    top_sum = ms.top_mu_sum(hist, mu)
    return sums.select("node", "model_cnt", "util_sum", top_sum.alias("top_sum"), F.lit(mu).cast("long").alias("mu"), (top_sum.cast("double") / F.lit(float(mu))).alias("bound"), ms.max_level(hist).alias("top"), (F.col("util_sum").cast("double") / F.col("model_cnt")).alias("mean"), *hist)


def bound_gap(bounds: DataFrame) -> DataFrame:
    """How far the optimistic mean lies above the observed one."""
    return bounds.agg(F.count("*").alias("nodes"), F.round(F.avg(F.col("bound") - F.col("mean")), 6).alias("mean_gap"), F.round(F.max(F.col("bound") - F.col("mean")), 6).alias("most_gap"))


def base_aware_bounds(cases: DataFrame, matrix: InfluenceMatrix, cfg: MineConfig) -> DataFrame:
    """(node, u, loose, tight): the mean of the mu best less u, and the bound that knows the base lies in the model."""
    bounds = written(node_bounds(cases, matrix, cfg), "bounds")
    n = int(bounds.agg(F.max("model_cnt")).first()[0] or 0)
    lim, hist = limits_of(cfg, n, None), [F.col(f"h{v}") for v in range(cfg.levels)]
    tight = F.array(*[ms.base_aware_mean(hist, u, lim.mu, lim.min_base) for u in range(cfg.levels)])
    each = bounds.select("node", "bound", F.posexplode(tight).alias("u", "tight"))
    return each.select("node", "u", F.round(F.col("bound") - F.col("u"), 6).alias("loose"), F.round("tight", 6).alias("tight"))


def prune_audit(cases: DataFrame, matrix: InfluenceMatrix, cfg: MineConfig) -> DataFrame:
    """Checks every parent and child of an unpruned run: supports shrink, the optimistic mean does not rise, bases lie in models."""
    names = [s.name for s in matrix.features]
    nodes = written(nodes_of(cases, matrix, replace(cfg, sigma1="0", prune_support=True)), "audit")
    bound = node_bounds(cases, matrix, replace(cfg, sigma1="0")).select("node", "bound")
    full = written(nodes.join(bound, "node", "left"), "audit")
    cut = F.when(F.col("length") > 1, F.concat(F.col("u").cast("string"), F.lit("|"), F.regexp_replace("node", ";[^;]*$", ""))).when(F.col("length") == 1, F.concat(F.col("u").cast("string"), F.lit("|")))
    child = full.withColumn("parent_key", cut).where("length > 0").alias("x")
    both = child.join(full.alias("y"), F.col("x.parent_key") == F.col("y.pattern_key"))
    one = lambda c: F.sum(F.when(c, 1).otherwise(0)).cast("long")
    sums = both.agg(
        one(F.col("x.base_cnt") > F.col("y.base_cnt")).alias("base_support"), one(F.col("x.model_cnt") > F.col("y.model_cnt")).alias("model_support"),
        one(F.col("x.bound") > F.coalesce(F.col("y.bound"), F.lit(1e9)) + 1e-9).alias("gain_bound"), one(F.col("x.base_cnt") > F.col("x.model_cnt")).alias("base_within_model"))
    del names
    return sums.select(F.explode(F.array(*[F.struct(F.lit(n).alias("rule"), F.coalesce(F.col(n), F.lit(0)).cast("long").alias("violations")) for n in ("base_support", "model_support", "gain_bound", "base_within_model")])).alias("r")).select("r.rule", "r.violations")


def _order(matrix: InfluenceMatrix, cfg: MineConfig) -> list[str]:
    return list(cfg.feature_order or [s.name for s in matrix.features])


def sweep(cases: DataFrame, matrix: InfluenceMatrix, cfg: MineConfig, sigma2s: Sequence[str], sigma3s: Sequence[str]) -> DataFrame:
    """Answers, nodes and seconds for every pair of thresholds, from cells that are made once; the gain threshold ``off`` is 0 without gain pruning."""
    spark, rows = cases.sparkSession, []
    kept = prepared(cases, _order(matrix, cfg), cfg)
    for s2 in sigma2s:
        for s3 in sigma3s:
            plain = {"sigma3": "0", "prune_gain": None} if s3 == "off" else {"sigma3": s3}
            r = mine_patterns(kept, matrix, replace(cfg, sigma2=s2, **plain))
            rows.append((s2, s3, r.total("actionable"), r.total("generated"), r.total("cut_base"), r.total("cut_model"), r.total("cut_gain"), round(r.seconds, 3)))
    release(kept.table)
    return spark.createDataFrame(rows, "sigma2 string, sigma3 string, answers long, generated long, cut_base long, cut_model long, cut_gain long, seconds double")


def sweep_k(cases: DataFrame, matrix: InfluenceMatrix, cfg: MineConfig, ks: Sequence[int | None], sigma3s: Sequence[str] | None = None) -> DataFrame:
    """Answers, least gain, nodes and seconds for every k (None: all patterns) and gain threshold."""
    spark, rows = cases.sparkSession, []
    kept = prepared(cases, _order(matrix, cfg), cfg)
    for s3 in sigma3s or [str(cfg.sigma3)]:
        for k in ks:
            r = mine_patterns(kept, matrix, replace(cfg, sigma3=s3), k)
            got = r.patterns.agg(F.count("*"), F.round(F.min("ad"), 6)).first()
            rows.append((k, s3, got[0], got[1], r.total("generated"), r.total("cut_topk"), round(r.seconds, 3)))
    release(kept.table)
    return spark.createDataFrame(rows, "k int, sigma3 string, answers long, least_ad double, generated long, cut_topk long, seconds double")


def pruning_ratios(counts: DataFrame) -> DataFrame:
    """How many times fewer nodes every gain threshold needs than the run without gain pruning, from rows of ``sweep``
    with and without it (sigma3 ``off``)."""
    off = counts.where("sigma3 = 'off'").select("sigma2", F.col("generated").alias("nodes_off"))
    on = counts.where("sigma3 <> 'off'").select("sigma2", "sigma3", "generated")
    return on.join(off, "sigma2").select("sigma2", "sigma3", "nodes_off", "generated", F.round(F.col("nodes_off").cast("double") / F.col("generated"), 6).alias("ratio"))


def speed_up(cases: DataFrame, matrix: InfluenceMatrix, cfg: MineConfig, sigma3s: Sequence[str]) -> DataFrame:
    """Seconds without gain pruning over seconds with it, for every gain threshold (a run of its own each)."""
    spark, kept = cases.sparkSession, prepared(cases, _order(matrix, cfg), cfg)
    seconds = {s3: mine_patterns(kept, matrix, replace(cfg, sigma3=s3)).seconds for s3 in sigma3s}
    off = mine_patterns(kept, matrix, replace(cfg, sigma3="0", prune_gain=None)).seconds
    release(kept.table)
    return spark.createDataFrame([(s3, round(off, 3), round(on, 3), round(off / on, 3)) for s3, on in seconds.items()], "sigma3 string, seconds_off double, seconds_on double, speed_up double")


def explain(cases: DataFrame, patterns: DataFrame, features: Sequence[str]) -> DataFrame:
    """Counts each pattern again from the raw cases: base, model, gain."""
    levels = _levels_of(cases)
    same = F.lit(True)
    for j, n in enumerate(features):
        same = same & (F.col(f"p.f_{j}").isNull() | (F.col(f"c.{n}") == F.col(f"p.f_{j}")))
    hist = [F.col(f"c.h{v}") for v in range(levels)]
    base = F.sum(F.when(same, F.coalesce(F.get(F.array(*hist), F.col("p.u")), F.lit(0))).otherwise(F.lit(0))).cast("long")
    out = _by_box(cases, patterns, features, ["pattern_key", "u"], levels, [base.alias("base_again"), F.sum(ms.count_of(hist)).alias("model_again"), F.sum(ms.sum_of(hist)).alias("s")])
    return out.select("pattern_key", "base_again", "model_again", F.round(F.col("s").cast("double") / F.col("model_again") - F.col("u"), 6).alias("ad_again"))


def destination_weighted(cases: DataFrame, patterns: DataFrame, features: Sequence[str], weights: dict[str, dict[int, float]]) -> DataFrame:
    """Gain when the user states how likely each destination value is: cases of a model count by the product of their
    values' weights, over the features of the pattern (values not named weigh 1). Without weights it is the plain gain."""
    levels, share = _levels_of(cases), F.lit(1.0)
    for name, table in weights.items():
        chosen = F.lit(1.0)
        for value, w in table.items():
            chosen = F.when(F.col(f"c.{name}") == value, F.lit(float(w))).otherwise(chosen)
        share = share * F.when(F.col(f"p.l_{list(features).index(name)}").isNotNull(), chosen).otherwise(F.lit(1.0))
    hist = [F.col(f"c.h{v}") for v in range(levels)]
    sums = _by_box(cases, patterns, features, ["pattern_key", "u"], levels, [F.sum(share * ms.count_of(hist)).alias("w"), F.sum(share * ms.sum_of(hist)).alias("s")])
    return sums.select("pattern_key", F.round(F.col("s") / F.col("w") - F.col("u"), 6).alias("ad_weighted"))


def scale_up(cases: DataFrame, matrix: InfluenceMatrix, cfg: MineConfig, factors: Sequence[int]) -> DataFrame:
    """Answers, nodes, cells and seconds on the table repeated so many times: relative supports keep the answers."""
    spark, rows = cases.sparkSession, []
    kept = written(cases, "scale")
    for factor in factors:
        more = kept.withColumn("copy", F.explode(F.sequence(F.lit(1), F.lit(factor)))).drop("copy")
        r = mine_patterns(more, matrix, cfg)
        rows.append((factor, r.total("actionable"), r.total("generated"), r.n_cases, round(r.seconds, 3)))
    release(kept)
    return spark.createDataFrame(rows, "factor int, answers long, generated long, n_cases long, seconds double")


def render(patterns: DataFrame) -> DataFrame:
    """Pattern, supports in per cent and gain as a line of text."""
    two = lambda c: F.round(c, 2).cast("decimal(12,2)").cast("string")
    numbers = F.concat_ws(", ", *[F.concat(two(F.col(c) * 100), F.lit("%")) for c in ("bs", "ms")], two(F.col("ad")))
    return patterns.select("pattern_key", F.concat(F.lit("{"), F.translate("pattern_key", "|;", " ,"), F.lit("} by "), "actionset", F.lit(" ("), numbers, F.lit(")")).alias("line"))


def recommend(cases: DataFrame, patterns: DataFrame, features: Sequence[str]) -> DataFrame:
    """For every case in some base, the best pattern: what to do and the gain to expect. Cases and bases meet by equal keys;
    only the best pattern of a base moves."""
    keyed, sets = _base_keys(patterns, features)
    rank = F.struct((-F.col("ad")).alias("ad"), (-F.col("model_cnt")).alias("m"), (-F.col("base_cnt")).alias("b"), F.col("length").alias("n"), F.col("pattern_key").alias("k"), F.col("actionset").alias("a"))
    best = keyed.groupBy("base_key").agg(F.min(rank).alias("best"))
    matched = _in_bases(cases.select("case_id", *features, "u"), sets).join(best, "base_key").groupBy("case_id").agg(F.min("best").alias("best"))
    return matched.select("case_id", F.col("best.k").alias("pattern_key"), F.col("best.a").alias("actionset"), F.round(-F.col("best.ad"), 6).alias("ad"))


def covered(cases: DataFrame, patterns: DataFrame, features: Sequence[str], inside: bool = True) -> DataFrame:
    """Cases in (or outside) every given base, by a semi or anti join on equal keys."""
    keyed, sets = _base_keys(patterns, features)
    held = _in_bases(cases.select("case_id", *features, "u"), sets).join(keyed.select("base_key").distinct(), "base_key", "left_semi").select("case_id").distinct()
    return cases.join(held, "case_id", "left_semi" if inside else "left_anti").select("case_id")


def nonredundant(patterns: DataFrame) -> DataFrame:
    """Drops a pattern if a shorter one on a part of its items has the same base and model counts. Candidates meet on
    (u, base count, model count) only."""
    rows = patterns.withColumn("parts", F.split(F.split_part("pattern_key", F.lit("|"), F.lit(2)), ";"))
    a, b = rows.alias("a"), rows.alias("b")
    same = (F.col("a.u") == F.col("b.u")) & (F.col("a.base_cnt") == F.col("b.base_cnt")) & (F.col("a.model_cnt") == F.col("b.model_cnt")) & (F.col("b.length") < F.col("a.length"))
    return a.join(b, same & (F.size(F.array_except("b.parts", "a.parts")) == 0), "left_anti").drop("parts")


def profile(patterns: DataFrame) -> DataFrame:
    """Answers and best gain by utility and length, with subtotals."""
    return patterns.rollup("u", "length").agg(F.count("*").alias("answers"), F.round(F.max("ad"), 6).alias("best"))


#: Bands of gain in a ranking: the most rows of the table of running counts.
BANDS = 4096


def profile_by_action(patterns: DataFrame) -> DataFrame:
    """Answers, best and mean gain by the actions that a pattern asks for (``-``: none)."""
    each = patterns.withColumn("action", F.explode(F.split("actionset", "\\+")))
    return each.groupBy("action").agg(F.count("*").alias("answers"), F.round(F.max("ad"), 6).alias("best"), F.round(F.avg("ad"), 6).alias("mean_ad"))


def ranking_trend(patterns: DataFrame, parts: int = 10) -> DataFrame:
    """The ranking cut into equal parts by gain (ties together): how supports and gain move from the best part to the last.
    Running counts are made within bands of gain and over the bands, so that no task sorts the whole answer."""
    row = patterns.agg(F.count("*"), F.min("ad"), F.max("ad")).first()
    n, low, high = row[0], float(row[1] or 0), float(row[2] or 0)
    band = F.floor((F.lit(high) - F.col("ad")) * F.lit(BANDS / max(high - low, 1e-9)))
    by_gain = patterns.groupBy("ad").agg(F.count("*").alias("answers"), F.sum("bs").alias("bs"), F.sum("ms").alias("ms")).withColumn("band", band)
    upto = lambda w: F.coalesce(F.sum("answers").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    bands = by_gain.groupBy("band").agg(F.sum("answers").alias("answers")).select("band", upto(Window.orderBy("band")).alias("above"))
    before = upto(Window.partitionBy("band").orderBy(F.col("ad").desc())) + F.col("above")
    part = F.floor(before * parts / F.lit(max(n, 1))).cast("int")
    cut = by_gain.join(F.broadcast(bands), "band").withColumn("part", part).groupBy("part").agg(F.sum("answers").alias("answers"), F.sum("bs").alias("bs"), F.sum("ms").alias("ms"), F.sum(F.col("ad") * F.col("answers")).alias("ad"))
    mean = lambda c: F.round(F.col(c) / F.col("answers"), 6).alias(f"mean_{c}")
    return cut.select("part", "answers", mean("bs"), mean("ms"), mean("ad"))


def drift(now: DataFrame, before: DataFrame) -> DataFrame:
    """Pattern keys of one run that the other lacks."""
    return now.select("pattern_key").exceptAll(before.select("pattern_key")).distinct()


def prefix_sums(cases: DataFrame, feature: str) -> DataFrame:
    """Running counts and utility along a scale: any range is then a difference of two rows."""
    g = cases.where(F.col(feature).isNotNull()).groupBy(feature).agg(F.count("*").alias("cases"), F.sum("u").cast("long").alias("util"))
    w = Window.orderBy(feature).rowsBetween(Window.unboundedPreceding, 0)
    return g.select(feature, F.sum("cases").over(w).alias("cases_upto"), F.sum("util").over(w).alias("util_upto"))


def catalogue_table(cases: DataFrame, matrix: InfluenceMatrix) -> DataFrame:
    return item_ops.to_df(cases.sparkSession, item_ops.catalogue(matrix), matrix)
