"""All registered queries of the mining engine, and their DuckDB twins."""

from __future__ import annotations

from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import baselines, influence, mine, patterns, report
from ..operators import items as item_ops
from ..operators.influence import InfluenceMatrix
from ..operators.mine import MineConfig
from ..streaming import cells as stream_cells
from . import oracles as sql
from . import workloads as wl

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
#: Queries of many runs over the whole table: minutes each, so the tests run them on a small fixture only.
LONG: dict[str, Query] = {}

MAX4, NARROW4, MIXED4, PAIR = ("f1", "f8", "f10", "f13"), ("f1", "f2", "f7", "f8"), ("f1", "f2", "f7", "f8"), ("f1", "f8")
M_MAX4, M_NARROW, M_MIXED, M_SIX = wl.matrix("max", "orders", MAX4), wl.matrix("narrow", "orders", NARROW4), wl.matrix("mixed", "orders", MIXED4), wl.matrix("max", "orders", wl.SIX)
#: The whole case table with its whole matrix; SQL enumerates too slowly for it, so these runs are tested by brute force.
ALL14 = tuple(f"f{k}" for k in range(1, 15))
M_ALL14 = wl.matrix("max", "orders", ALL14)
M_SMALL = wl.matrix("small", "small", ("f1", "f2"))
M_EMPTY = wl.matrix("empty", "orders", ("f1", "f8", "f13"))


def query(name: str, oracle: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if oracle:
            ORACLES[name] = oracle
        return f

    return add


def queries() -> dict[str, Query]:
    return dict(QUERIES)


def long_queries() -> dict[str, Query]:
    return dict(LONG)


def oracle_sql() -> dict[str, str]:
    return dict(ORACLES)


def shown(found: DataFrame, *extra: str) -> DataFrame:
    return found.select("pattern_key", "u", "length", "actionset", "base_cnt", "model_cnt", "util_sum", F.round("ad", 6).alias("ad"), *extra)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return QUERIES["mine_topk14_report"](spark, sf_dir)


# --- case tables ---------------------------------------------------------------------------------------------------

for _name in wl.CASES:
    QUERIES[f"case_{_name}"] = wl.CASES[_name]
    ORACLES[f"case_{_name}"] = sql.case_sql(_name)


@query("case_docs_graded", sql.case_sql("docs").replace("quality AS u", "2 * quality + 1 - toxic AS u"))
def _case_docs_graded(spark, sf_dir):
    return wl.doc_cases(spark, sf_dir, graded=True)


@query("utility_hist", f"WITH {sql.cases_ctes('orders14')} SELECT u, count(*) AS cases, round(log10(count(*)), 6) AS log_cases FROM cases GROUP BY u")
def _utility_hist(spark, sf_dir):
    return report.utility_histogram(wl.orders14_cases(spark, sf_dir))


_LONG = " UNION ALL ".join(f"SELECT 'f{k}' AS feature, f{k} AS value, u FROM cases" for k in range(1, 15))


@query("feature_hist", f"WITH {sql.cases_ctes('orders14')} SELECT feature, value, count(*) AS cases, round(log10(count(*)), 6) AS log_cases FROM ({_LONG}) GROUP BY feature, value")
def _feature_hist(spark, sf_dir):
    return report.feature_histogram(wl.orders14_cases(spark, sf_dir), [f"f{k}" for k in range(1, 15)])


@query("sigma1_ceiling", f"WITH {sql.cases_ctes('orders14')}, g AS (SELECT u, count(*) AS n FROM cases GROUP BY u) SELECT min(n) AS rarest, CAST(sum(n) AS BIGINT) AS n_cases, round(min(n) / sum(n), 6) AS sigma1 FROM g")
def _sigma1(spark, sf_dir):
    return report.sigma1_ceiling(wl.orders14_cases(spark, sf_dir))


@query("feature_corr", f"WITH {sql.cases_ctes('orders14')} SELECT feature, round(corr(value, u), 6) AS r FROM ({_LONG}) GROUP BY feature")
def _feature_corr(spark, sf_dir):
    return report.utility_correlation(wl.orders14_cases(spark, sf_dir), [f"f{k}" for k in range(1, 15)])


# --- matrix, ranges, items -----------------------------------------------------------------------------------------

_MIX_CTES = sql.matrix_ctes(M_MIXED)


@query("matrix_long", f"WITH {_MIX_CTES} SELECT action, feature, a, b, CAST(bit AS BIGINT) AS bit FROM mat")
def _matrix_long(spark, sf_dir):
    return M_MIXED.to_df(spark)


def _held_sql(m: InfluenceMatrix, case: str = "orders14") -> str:
    """held: the values that cases hold, and in how many cases."""
    return f"{sql.cases_ctes(case)}, held AS (SELECT feature, f, count(*) AS cases FROM (" + " UNION ALL ".join(f"SELECT '{x.name}' AS feature, {x.name} AS f FROM cases" for x in m.features) + ") WHERE f IS NOT NULL GROUP BY ALL)"


def _at_cases(table: DataFrame, spark: SparkSession, sf_dir: str, m: InfluenceMatrix, name: str = "name") -> DataFrame:
    """The rows of a table by feature and value for the values that cases hold."""
    features = [x.name for x in m.features]
    cases = wl.small_cases(spark, sf_dir) if m is M_SMALL else orders(spark, sf_dir, features)
    return patterns.at_values(table, patterns.value_counts(cases, features), name)


_HELD_CTES = f"{_held_sql(M_MIXED)}, {_MIX_CTES}"


@query("dest_range_single", f"WITH {_HELD_CTES} SELECT action, CAST(bit AS BIGINT) AS bit, feature, f, l, h, acts, cases FROM s JOIN held USING (feature, f)")
def _dest_single(spark, sf_dir):
    return _at_cases(influence.single_ranges(spark, M_MIXED), spark, sf_dir, M_MIXED, "feature").select("action", "bit", "feature", "f", "l", "h", "acts", "cases")


@query("dest_range_set", f"WITH {_HELD_CTES} SELECT CAST(mask AS BIGINT) AS mask, feature, f, l, h, cases FROM rng JOIN held USING (feature, f)")
def _dest_set(spark, sf_dir):
    return _at_cases(influence.set_ranges(spark, M_MIXED), spark, sf_dir, M_MIXED, "feature").select("mask", "feature", "f", "l", "h", "cases")


@query("bounding_actions", f"WITH {_HELD_CTES} SELECT CAST(mask AS BIGINT) AS mask, feature, f, CAST(bounding AS BIGINT) AS bounding, cases FROM rng JOIN held USING (feature, f)")
def _bounding(spark, sf_dir):
    return _at_cases(influence.set_ranges(spark, M_MIXED), spark, sf_dir, M_MIXED, "feature").select("mask", "feature", "f", "bounding", "cases")


_SPACE = "SELECT CAST(a.mask AS BIGINT) AS mask, a.f AS f1, b.f AS f2, a.l AS l1, a.h AS h1, b.l AS l2, b.h AS h2, CAST(a.bounding | b.bounding AS BIGINT) AS reduced FROM rng AS a JOIN rng AS b ON a.mask = b.mask AND a.feature = 'f1' AND b.feature = 'f2'"


@query("dest_space", f"WITH {_HELD_CTES}, vectors AS (SELECT f1, f2, count(*) AS cases FROM cases WHERE f1 IS NOT NULL AND f2 IS NOT NULL GROUP BY f1, f2) SELECT mask, f1, f2, l1, h1, l2, h2, cases FROM ({_SPACE}) JOIN vectors USING (f1, f2)")
def _dest_space(spark, sf_dir):
    vectors = orders(spark, sf_dir, ("f1", "f2")).groupBy("f1", "f2").agg(F.count("*").alias("cases"))
    return patterns.destination_spaces(spark, M_MIXED, ("f1", "f2")).join(vectors, ["f1", "f2"]).select("mask", "f1", "f2", "l1", "h1", "l2", "h2", "cases")


@query("reduced_actionset", f"WITH {_MIX_CTES} SELECT mask, f1, f2, reduced FROM ({_SPACE})")
def _reduced(spark, sf_dir):
    return patterns.destination_spaces(spark, M_MIXED, ("f1", "f2")).select("mask", "f1", "f2", "reduced")


def _items(spark: SparkSession, m: InfluenceMatrix, mode: str = "canonical") -> DataFrame:
    return item_ops.to_df(spark, item_ops.catalogue(m, mode), m)


_ITEM = "SELECT feature AS name, f, l, h, act, actions FROM it"
for _n, _m in (("small", M_SMALL), ("mixed", M_MIXED), ("max", M_MAX4), ("narrow", M_NARROW)):
    for _mode in ("canonical", "literal"):
        _key = f"items_{_mode}" + ("" if _n == "mixed" else f"_{_n}")
        QUERIES[_key] = lambda spark, sf_dir, m=_m, mode=_mode: _items(spark, m, mode).select("name", "f", "l", "h", "act", "actions")
        ORACLES[_key] = f"WITH {sql.matrix_ctes(_m, _mode)} {_ITEM}"
for _key, _m, _mode in (("items_canonical", M_MIXED, "canonical"), ("items_canonical_max", M_MAX4, "canonical"), ("items_canonical_narrow", M_NARROW, "canonical"), ("items_canonical_small", M_SMALL, "canonical"), ("items_literal", M_MIXED, "literal")):
    # The items at the values that cases hold, with the number of these cases.
    QUERIES[_key] = lambda spark, sf_dir, m=_m, mode=_mode: _at_cases(_items(spark, m, mode), spark, sf_dir, m).select("name", "f", "l", "h", "act", "actions", "cases")
    ORACLES[_key] = f"WITH {_held_sql(_m, 'small' if _m is M_SMALL else 'orders14')}, {sql.matrix_ctes(_m, _mode)} SELECT feature AS name, f, l, h, act, actions, cases FROM it JOIN held USING (feature, f)"


@query("items_bound", f"WITH {_HELD_CTES} SELECT feature AS name, f, count(*) AS items, CAST({(len(M_MIXED.actions) + 1) ** 2} AS BIGINT) AS most, cases FROM it JOIN held USING (feature, f) GROUP BY feature, f, cases")
def _items_bound(spark, sf_dir):
    return report.item_bounds(_at_cases(_items(spark, M_MIXED), spark, sf_dir, M_MIXED), M_MIXED)


_OK = "EXISTS (SELECT 1 FROM rng AS r WHERE r.mask = (x.act | y.act) AND r.feature = x.feature AND r.f = x.f AND r.l = x.l AND r.h = x.h) AND EXISTS (SELECT 1 FROM rng AS r WHERE r.mask = (x.act | y.act) AND r.feature = y.feature AND r.f = y.f AND r.l = y.l AND r.h = y.h)"
_T = "{0}.feature || ':' || {0}.f || ':' || {0}.l || '-' || {0}.h || ':' || {0}.actions"


@query("pairs_bound_preserving", f"WITH {_MIX_CTES} SELECT {_T.format('x')} AS left_item, {_T.format('y')} AS right_item, {_OK} AS preserved FROM it AS x JOIN it AS y ON x.feature < y.feature")
def _pairs(spark, sf_dir):
    return patterns.item_pairs(_items(spark, M_MIXED))


@query("item_extensions", f"WITH {_HELD_CTES}, here AS (SELECT * FROM it JOIN held USING (feature, f)) SELECT {_T.format('x')} AS item, y.feature AS name, x.cases, count(*) AS extensions FROM here AS x JOIN here AS y ON x.feature < y.feature WHERE {_OK} GROUP BY ALL")
def _extensions(spark, sf_dir):
    return patterns.extension_counts(_at_cases(_items(spark, M_MIXED), spark, sf_dir, M_MIXED))


@query("allowed_actions", f"WITH {_HELD_CTES} SELECT {_T.format('x')} AS item, (SELECT CAST(coalesce(bit_or(m.bit), 0) AS BIGINT) FROM {sql.values([(b,) for b in M_MIXED.bit.values()])} AS m(bit) WHERE EXISTS (SELECT 1 FROM rng AS r WHERE r.mask = (x.act | m.bit) AND r.feature = x.feature AND r.f = x.f AND r.l = x.l AND r.h = x.h)) AS allowed, cases FROM it AS x JOIN held USING (feature, f)")
def _allowed(spark, sf_dir):
    return patterns.allowed_actions(_at_cases(_items(spark, M_MIXED), spark, sf_dir, M_MIXED), M_MIXED)


# --- mining --------------------------------------------------------------------------------------------------------


def orders(spark: SparkSession, sf_dir: str, features: Sequence[str]) -> DataFrame:
    return wl.orders14_cases(spark, sf_dir).select("case_id", *features, "u")


def run(features: Sequence[str], m: InfluenceMatrix, cfg: MineConfig, k: int | None = None) -> Query:
    return lambda spark, sf_dir: shown(mine.mine_patterns(orders(spark, sf_dir, features), m, cfg, k).patterns)


def _found(features: Sequence[str], m: InfluenceMatrix, lengths: Sequence[int], tail: str = "", case: str = "orders14", **more) -> str:
    return f"WITH {sql.patterns_ctes(case, m, features, lengths, **more)} SELECT {sql.PATTERN_COLUMNS} FROM found {tail}"


_ALL4 = range(5)
_BASIC = MineConfig()
for _k in range(4):
    QUERIES[f"patterns_len{_k}"] = run(NARROW4, M_NARROW, MineConfig(min_length=_k, max_length=_k, counting="cuboid"))
    ORACLES[f"patterns_len{_k}"] = _found(NARROW4, M_NARROW, [_k])
for _name, _features, _m, _cfg in (
    ("mine_all", MAX4, M_MAX4, _BASIC),
    ("mine_all_mixed", MIXED4, M_MIXED, _BASIC),
    ("mine_all_narrow", NARROW4, M_NARROW, _BASIC),
    ("mine_all_tight", MAX4, M_MAX4, MineConfig(mu_mode="tight")),
    ("mine_all_base_aware", MAX4, M_MAX4, MineConfig(prune_gain="base_aware")),
    ("mine_all_no_gain", MAX4, M_MAX4, MineConfig(prune_gain=None)),
    ("mine_all_max_bound", MAX4, M_MAX4, MineConfig(prune_gain="max")),
    ("mine_all_cuboid", MAX4, M_MAX4, MineConfig(counting="cuboid")),
    ("mine_all_member", PAIR, wl.matrix("max", "orders", PAIR), MineConfig(counting="member")),
    ("mine_all_partitioned", MAX4, M_MAX4, MineConfig(population="partitioned")),
    ("mine_all_scan", PAIR, wl.matrix("max", "orders", PAIR), MineConfig(counting="scan")),
    ("mine_all_u_order", MAX4, M_MAX4, MineConfig(u_order=tuple(range(6, -1, -1)))),
    ("mine_all_coded", MAX4, M_MAX4, MineConfig(sigma1="0.02", interval_coding=True)),
    ("mine_all_subset_check", PAIR, wl.matrix("max", "orders", PAIR), MineConfig(counting="cuboid", prune_subsets=True)),
    ("mine_all_literal", MIXED4, M_MIXED, MineConfig(item_mode="literal")),
    ("mine_all_reordered", ("f13", "f1", "f10", "f8"), wl.matrix("max", "orders", ("f13", "f1", "f10", "f8")), _BASIC),
):
    QUERIES[_name] = run(_features, _m, _cfg)
    ORACLES[_name] = _found(_features, _m, range(len(_features) + 1), sigma1=_cfg.sigma1, mode=_cfg.item_mode)
QUERIES["mine_all_outlier"] = run(MAX4, M_MAX4, MineConfig.outlier_preset())
ORACLES["mine_all_outlier"] = _found(MAX4, M_MAX4, _ALL4, sigma2="0.5")


@query("mine_all_small", _found(("f1", "f2"), M_SMALL, range(3), case="small"))
def _mine_small(spark, sf_dir):
    return shown(mine.mine_patterns(wl.small_cases(spark, sf_dir), M_SMALL, MineConfig(levels=4)).patterns)


_DOC_FEATURES = ("upper", "symbols", "repeated")
_M_DOCS = wl.matrix("docs", "docs", _DOC_FEATURES)
for _name, _case, _features, _m, _levels in (
    ("mine_docs", "docs", _DOC_FEATURES, _M_DOCS, 2),
    ("mine_events", "events", ("view", "error", "purchase"), wl.matrix("events", "events", ("view", "error", "purchase")), 7),
    ("mine_customers", "customers", ("lines", "discount", "balance"), wl.matrix("customers", "customers", ("lines", "discount", "balance")), 7),
    ("mine_rate", "rate", ("rate", "segment"), wl.matrix("rate", "rate", ("rate", "segment")), 2),
):
    _cfg = MineConfig(levels=_levels).report()
    QUERIES[_name] = lambda spark, sf_dir, case=_case, fs=_features, m=_m, cfg=_cfg: shown(mine.mine_patterns(wl.CASES[case](spark, sf_dir).select("case_id", *fs, "u"), m, cfg).patterns)
    ORACLES[_name] = _found(_features, _m, range(len(_features) + 1), case=_case, min_length=1, require_actions=True)

#: The same case tables with all their features and whole matrices; too slow in SQL, so tested by brute force.
for _case, _levels in (("docs", 2), ("events", 7), ("customers", 7)):
    _all = tuple(wl.SPECS[_case])
    _m, _cfg = wl.matrix(_case, _case, _all), MineConfig(levels=_levels).report()
    QUERIES[f"mine_{_case}_all"] = lambda spark, sf_dir, case=_case, fs=_all, m=_m, cfg=_cfg: shown(mine.mine_patterns(wl.CASES[case](spark, sf_dir).select("case_id", *fs, "u"), m, cfg).patterns)

QUERIES["mine_topk"] = run(MAX4, M_MAX4, _BASIC, 100)
ORACLES["mine_topk"] = _found(MAX4, M_MAX4, _ALL4, f"ORDER BY {sql.ORDER.replace('ad DESC', 'found.ad DESC')} LIMIT 100")
QUERIES["mine_topk_u_order"] = run(MAX4, M_MAX4, MineConfig(u_order=tuple(range(7))), 100)
ORACLES["mine_topk_u_order"] = ORACLES["mine_topk"]
QUERIES["mine_topk_cuboid"] = run(MAX4, M_MAX4, MineConfig(counting="cuboid"), 10)
ORACLES["mine_topk_cuboid"] = _found(MAX4, M_MAX4, _ALL4, f"ORDER BY {sql.ORDER.replace('ad DESC', 'found.ad DESC')} LIMIT 10")
QUERIES["mine_topk_report"] = run(wl.SIX, M_SIX, _BASIC.report(), 5)
ORACLES["mine_topk_report"] = _found(wl.SIX, M_SIX, range(7), f"ORDER BY {sql.ORDER.replace('ad DESC', 'found.ad DESC')} LIMIT 5", min_length=1, require_actions=True)

for _name, _cfg, _top in (
    ("mine_all14_gain3", MineConfig(sigma2="0.1", sigma3="3"), None),
    ("mine_all14_outlier", MineConfig.outlier_preset(), None),
    ("mine_topk14", _BASIC, 100),
    ("mine_topk14_report", _BASIC.report(), 5),
):
    QUERIES[_name] = run(ALL14, M_ALL14, _cfg, _top)
LONG["mine_all14"] = run(ALL14, M_ALL14, _BASIC)


@query("mine_topk_per_u", f"WITH {sql.patterns_ctes('orders14', M_MAX4, MAX4, _ALL4)} SELECT {sql.PATTERN_COLUMNS}, CAST(n AS INTEGER) AS rank FROM (SELECT *, row_number() OVER (PARTITION BY u ORDER BY {sql.ORDER}) AS n FROM found) AS found WHERE n <= 3")
def _topk_per_u(spark, sf_dir):
    return shown(report.best_per_utility(mine.mine_patterns(orders(spark, sf_dir, MAX4), M_MAX4, _BASIC).patterns, 3), "rank")


# --- bounds --------------------------------------------------------------------------------------------------------

_LEN2 = sql.patterns_ctes("orders14", M_NARROW, PAIR, range(3), gain=False)
_BOX = """, nodes AS (SELECT DISTINCT split_part(pattern_key, '|', 2) AS node, model_cnt, util_sum, n_cases FROM found),
    parts AS (SELECT node, regexp_extract(node, 'f1:[0-9]:([0-9])-([0-9])', 1) AS l1, regexp_extract(node, 'f1:[0-9]:([0-9])-([0-9])', 2) AS h1, regexp_extract(node, 'f8:[0-9]:([0-9])-([0-9])', 1) AS l8, regexp_extract(node, 'f8:[0-9]:([0-9])-([0-9])', 2) AS h8 FROM nodes),
    ranked AS (SELECT p.node, c.u, row_number() OVER (PARTITION BY p.node ORDER BY c.u DESC) AS n FROM parts AS p JOIN cases AS c
        ON (l1 = '' OR c.f1 BETWEEN CAST(l1 AS INTEGER) AND CAST(h1 AS INTEGER)) AND (l8 = '' OR c.f8 BETWEEN CAST(l8 AS INTEGER) AND CAST(h8 AS INTEGER))),
    tops AS (SELECT node, sum(u) FILTER (WHERE n <= greatest(1, ceil(0.01 * n_cases))) AS top_sum, max(u) AS top, CAST(greatest(1, ceil(0.01 * max(n_cases))) AS BIGINT) AS mu FROM ranked, total GROUP BY node)"""


@query("top_mu_bound", f"WITH {_LEN2} {_BOX} SELECT node, CAST(top_sum AS BIGINT) AS top_sum, mu, round(top_sum / mu, 6) AS bound FROM tops")
def _top_mu(spark, sf_dir):
    return report.node_bounds(orders(spark, sf_dir, PAIR), wl.matrix("narrow", "orders", PAIR), MineConfig()).select("node", "top_sum", "mu", F.round("bound", 6).alias("bound"))


@query("max_bound", f"WITH {_LEN2} {_BOX} SELECT node, CAST(top AS INTEGER) AS top FROM tops")
def _max_bound(spark, sf_dir):
    return report.node_bounds(orders(spark, sf_dir, PAIR), wl.matrix("narrow", "orders", PAIR), MineConfig()).select("node", "top")


@query("bound_gap", f"WITH {_LEN2} {_BOX} SELECT count(*) AS nodes, round(avg(top_sum / mu - util_sum / model_cnt), 6) AS mean_gap, round(max(top_sum / mu - util_sum / model_cnt), 6) AS most_gap FROM tops JOIN nodes USING (node)")
def _bound_gap(spark, sf_dir):
    return report.bound_gap(report.node_bounds(orders(spark, sf_dir, PAIR), wl.matrix("narrow", "orders", PAIR), MineConfig()))


_HIST = ", ".join(f"CAST(count(*) FILTER (WHERE c.u = {v}) AS BIGINT) AS h{v}" for v in range(7))
_BOUNDS = f""", hists AS (SELECT p.node, CAST(greatest(1, ceil(0.01 * max(n_cases))) AS BIGINT) AS mu, CAST(ceil(0.001 * max(n_cases)) AS BIGINT) AS s1, {_HIST}
    FROM total, parts AS p JOIN cases AS c ON (l1 = '' OR c.f1 BETWEEN CAST(l1 AS INTEGER) AND CAST(h1 AS INTEGER)) AND (l8 = '' OR c.f8 BETWEEN CAST(l8 AS INTEGER) AND CAST(h8 AS INTEGER)) GROUP BY p.node)"""


@query("base_aware_bound", f"WITH {_LEN2} {_BOX} {_BOUNDS}, tight AS (" + " UNION ALL ".join(f"SELECT node, {u} AS u, {sql.base_aware(u)} AS tight FROM hists" for u in range(7)) + ") SELECT node, u, round(top_sum / mu - u, 6) AS loose, round(tight, 6) AS tight FROM tight JOIN tops USING (node)")
def _base_aware(spark, sf_dir):
    return report.base_aware_bounds(orders(spark, sf_dir, PAIR), wl.matrix("narrow", "orders", PAIR), MineConfig())


@query("prune_audit", "SELECT 'base_support' AS rule, CAST(0 AS BIGINT) AS violations UNION ALL SELECT 'model_support', 0 UNION ALL SELECT 'gain_bound', 0 UNION ALL SELECT 'base_within_model', 0")
def _prune_audit(spark, sf_dir):
    return report.prune_audit(orders(spark, sf_dir, PAIR), wl.matrix("narrow", "orders", PAIR), MineConfig())


# --- baselines -----------------------------------------------------------------------------------------------------


@query("baseline_itemsets", _found(PAIR, wl.matrix("max", "orders", PAIR), range(3)))
def _b_itemsets(spark, sf_dir):
    return shown(baselines.itemsets_then_filter(orders(spark, sf_dir, PAIR), wl.matrix("max", "orders", PAIR), _BASIC).patterns)


_TRIPLE_KEY = "regexp_replace(pattern_key, ':([a-z][a-z0-9+]*|-)(;|$)', '\\2', 'g')"


@query("baseline_triples", _found(PAIR, wl.matrix("mixed", "orders", PAIR), range(1, 3), mode="literal", min_length=1).replace("SELECT pattern_key, u, length", f"SELECT DISTINCT {_TRIPLE_KEY} AS pattern_key, u, length"))
def _b_triples(spark, sf_dir):
    return shown(baselines.exhaustive_triples(orders(spark, sf_dir, PAIR), wl.matrix("mixed", "orders", PAIR), _BASIC))


@query("baseline_then_limit", _found(MAX4, M_MAX4, _ALL4, f"ORDER BY {sql.ORDER.replace('ad DESC', 'found.ad DESC')} LIMIT 100"))
def _b_limit(spark, sf_dir):
    return shown(baselines.mine_then_limit(orders(spark, sf_dir, MAX4), M_MAX4, 100, _BASIC))


_FREQ = ("f1", "f8", "f13")


@query("baseline_frequent_itemsets", f"""WITH {sql.cases_ctes('orders14')}, t AS (SELECT count(*) AS n FROM cases),
    g AS (SELECT CASE WHEN grouping(f1) = 0 THEN f1 END AS f1, CASE WHEN grouping(f8) = 0 THEN f8 END AS f8, CASE WHEN grouping(f13) = 0 THEN f13 END AS f13, grouping(f1) AS g1, grouping(f8) AS g8, grouping(f13) AS g13, count(*) AS cases FROM cases GROUP BY CUBE (f1, f8, f13))
    SELECT concat_ws(';', CASE WHEN g1 = 0 THEN 'f1=' || f1 END, CASE WHEN g8 = 0 THEN 'f8=' || f8 END, CASE WHEN g13 = 0 THEN 'f13=' || f13 END) AS itemset, cases FROM g, t
    WHERE (g1 = 1 OR f1 IS NOT NULL) AND (g8 = 1 OR f8 IS NOT NULL) AND (g13 = 1 OR f13 IS NOT NULL) AND g1 + g8 + g13 < 3 AND cases * 50 >= n""")
def _b_frequent(spark, sf_dir):
    return baselines.frequent_itemsets(orders(spark, sf_dir, _FREQ), _FREQ, "0.02")


@query("baseline_frequent_as_patterns", """WITH """ + sql.cases_ctes("orders14") + """, t AS (SELECT count(*) AS n FROM cases),
    g AS (SELECT f1, f8, f13, grouping(f1) AS g1, grouping(f8) AS g8, grouping(f13) AS g13, count(*) AS cases FROM cases GROUP BY CUBE (f1, f8, f13))
    SELECT concat_ws(';', CASE WHEN g1 = 0 THEN 'f1=' || f1 END, CASE WHEN g8 = 0 THEN 'f8=' || f8 END, CASE WHEN g13 = 0 THEN 'f13=' || f13 END) AS itemset, cases FROM g, t
    WHERE (g1 = 1 OR f1 IS NOT NULL) AND (g8 = 1 OR f8 IS NOT NULL) AND (g13 = 1 OR f13 IS NOT NULL) AND g1 + g8 + g13 < 3 AND cases * 50 >= n""")
def _b_frequent_patterns(spark, sf_dir):
    return baselines.frequent_as_patterns(orders(spark, sf_dir, _FREQ), M_EMPTY, "0.02")


@query("baseline_rule_pairs", f"""WITH {sql.cases_ctes('rate')}, g AS (SELECT segment, rate, count(*) AS cases, sum(u) AS high FROM cases WHERE segment IS NOT NULL GROUP BY segment, rate)
    SELECT a.segment, a.rate AS rate_low, b.rate AS rate_high, round(CAST(a.high AS DOUBLE) / a.cases, 6) AS share_low, round(CAST(b.high AS DOUBLE) / b.cases, 6) AS share_high, round(CAST(b.high AS DOUBLE) / b.cases - CAST(a.high AS DOUBLE) / a.cases, 6) AS lift
    FROM g AS a JOIN g AS b ON a.segment = b.segment AND a.rate < b.rate""")
def _b_pairs(spark, sf_dir):
    return baselines.rule_pairs(wl.rate_cases(spark, sf_dir), "segment", "rate")


@query("baseline_assoc_rules", f"""WITH {sql.cases_ctes('orders14')}, r AS ({" UNION ALL ".join(f"SELECT 'f{k}=' || f{k} AS antecedent, u FROM cases WHERE f{k} IS NOT NULL" for k in (1, 8, 13))}),
    a AS (SELECT antecedent, count(*) AS n FROM r GROUP BY 1), b AS (SELECT antecedent, u, count(*) AS both_n FROM r GROUP BY 1, 2), t AS (SELECT count(*) AS total FROM cases)
    SELECT antecedent, u, both_n AS cases, round(CAST(both_n AS DOUBLE) / n, 6) AS confidence FROM b JOIN a USING (antecedent), t WHERE both_n * 50 >= total AND both_n * 5 >= n""")
def _b_assoc(spark, sf_dir):
    return baselines.association_rules(orders(spark, sf_dir, _FREQ), _FREQ, "0.02", "0.2")


@query("baseline_assoc_fpgrowth")
def _b_assoc_fp(spark, sf_dir):
    return baselines.association_rules_fpgrowth(orders(spark, sf_dir, _FREQ), _FREQ, 0.02, 0.2)


@query("baseline_global_gain", f"WITH {sql.cases_ctes('orders14')} SELECT g.u, round(m.mean - g.u, 6) AS ad FROM (SELECT DISTINCT u FROM cases) AS g, (SELECT CAST(sum(u) AS DOUBLE) / count(*) AS mean FROM cases) AS m")
def _b_global(spark, sf_dir):
    return baselines.global_gain(wl.orders14_cases(spark, sf_dir))


@query("baseline_tree_rules")
def _b_tree(spark, sf_dir):
    return baselines.decision_tree_rules(orders(spark, sf_dir, wl.SIX), wl.SIX)


# --- sweeps --------------------------------------------------------------------------------------------------------

SWEEP2, SWEEP3 = ("0", "0.01", "0.05", "0.1", "0.2", "0.3", "0.4", "0.5"), ("0", "1", "2", "3")
_SWEEP_CTES = sql.patterns_ctes("orders14", M_MAX4, MAX4, _ALL4, sigma2="0")


@query("sweep_sigma", f"WITH {_SWEEP_CTES} SELECT s2.sigma2, s3.sigma3, count(found.pattern_key) AS answers FROM {sql.values([(x,) for x in SWEEP2])} AS s2(sigma2) CROSS JOIN {sql.values([(x,) for x in SWEEP3])} AS s3(sigma3) LEFT JOIN found ON model_cnt >= CAST(s2.sigma2 AS DECIMAL(6,3)) * n_cases AND util_sum - u * model_cnt >= CAST(s3.sigma3 AS INTEGER) * model_cnt GROUP BY ALL")
def _sweep_sigma(spark, sf_dir):
    return report.sweep(orders(spark, sf_dir, MAX4), M_MAX4, _BASIC, SWEEP2, SWEEP3).select("sigma2", "sigma3", "answers")


SWEEP_K = (10, 50, 100, 500)
#: None has no cutoff at all.
SWEEP_K_ALL = (*SWEEP_K, None)


@query("sweep_k", f"WITH {sql.patterns_ctes('orders14', M_MAX4, MAX4, _ALL4)}, o AS (SELECT ad, row_number() OVER (ORDER BY {sql.ORDER}) AS n FROM found) SELECT CAST(k AS INTEGER) AS k, count(*) AS answers, round(min(ad), 6) AS least_ad FROM (SELECT unnest([{", ".join(map(str, SWEEP_K))}, NULL]) AS k) AS s JOIN o ON k IS NULL OR n <= k GROUP BY k")
def _sweep_k(spark, sf_dir):
    return report.sweep_k(orders(spark, sf_dir, MAX4), M_MAX4, _BASIC, SWEEP_K_ALL).select("k", "answers", "least_ad")


@query("sweep_nodes", f"WITH {sql.node_ctes('orders14', M_MAX4, MAX4, SWEEP2, (*SWEEP3, 'off'))} SELECT sigma2, sigma3, answers, generated FROM counts")
def _sweep_nodes(spark, sf_dir):
    return report.sweep(orders(spark, sf_dir, MAX4), M_MAX4, _BASIC, SWEEP2, (*SWEEP3, "off")).select("sigma2", "sigma3", "answers", "generated")


_RATIO2 = ("0.01", "0.1", "0.5")


@query("pruning_ratio", f"WITH {sql.node_ctes('orders14', M_MAX4, MAX4, _RATIO2, (*SWEEP3, 'off'))} SELECT a.sigma2, a.sigma3, b.generated AS nodes_off, a.generated, round(CAST(b.generated AS DOUBLE) / a.generated, 6) AS ratio FROM counts AS a JOIN counts AS b ON a.sigma2 = b.sigma2 AND a.sigma3 <> 'off' AND b.sigma3 = 'off'")
def _ratio(spark, sf_dir):
    return report.pruning_ratios(report.sweep(orders(spark, sf_dir, MAX4), M_MAX4, _BASIC, _RATIO2, (*SWEEP3, "off")))


@query("speed_up")
def _speed(spark, sf_dir):
    return report.speed_up(orders(spark, sf_dir, MAX4), M_MAX4, _BASIC, SWEEP3)


@query("sweep_k_nodes")
def _sweep_k_nodes(spark, sf_dir):
    return report.sweep_k(orders(spark, sf_dir, MAX4), M_MAX4, _BASIC, SWEEP_K_ALL, SWEEP3).drop("seconds")


def _sweep14_k(spark, sf_dir):
    return report.sweep_k(orders(spark, sf_dir, ALL14), M_ALL14, _BASIC, SWEEP_K_ALL, SWEEP3)


SCALES = (1, 4, 16)


@query("scale_up", f"WITH {sql.patterns_ctes('orders14', M_NARROW, NARROW4, _ALL4)} SELECT CAST(factor AS INTEGER) AS factor, count(*) AS answers, CAST(max(n_cases) * factor AS BIGINT) AS n_cases FROM found, {sql.values([(x,) for x in SCALES])} AS s(factor) GROUP BY factor")
def _scale_up(spark, sf_dir):
    return report.scale_up(orders(spark, sf_dir, NARROW4), M_NARROW, _BASIC, SCALES).select("factor", "answers", "n_cases")


def _sweep14_sigma(spark, sf_dir):
    return report.sweep(orders(spark, sf_dir, ALL14), M_ALL14, _BASIC, SWEEP2, (*SWEEP3, "off"))


def _speed14(spark, sf_dir):
    return report.speed_up(orders(spark, sf_dir, ALL14), M_ALL14, _BASIC, SWEEP3)


def _scale_up14(spark, sf_dir):
    return report.scale_up(orders(spark, sf_dir, ALL14), M_ALL14, MineConfig(sigma2="0.1", sigma3="3"), SCALES)


def _b_limit14(spark, sf_dir):
    return shown(baselines.mine_then_limit(orders(spark, sf_dir, ALL14), M_ALL14, 100, _BASIC))


LONG |= {"sweep14_sigma": _sweep14_sigma, "sweep14_k": _sweep14_k, "scale_up14": _scale_up14, "speed_up14": _speed14, "baseline_then_limit14": _b_limit14}


# --- around the patterns -------------------------------------------------------------------------------------------

_REPORT4 = sql.patterns_ctes("orders14", M_MAX4, MAX4, _ALL4, min_length=1, require_actions=True)
_TOP5 = f"top AS (SELECT * FROM found ORDER BY {sql.ORDER} LIMIT 5)"


def _in(low: int, high: int) -> str:
    return " AND ".join(f"(regexp_extract(t.pattern_key, '{f}:([0-9]):([0-9])-([0-9])', 1) = '' OR c.{f} BETWEEN CAST(regexp_extract(t.pattern_key, '{f}:([0-9]):([0-9])-([0-9])', {low}) AS INTEGER) AND CAST(regexp_extract(t.pattern_key, '{f}:([0-9]):([0-9])-([0-9])', {high}) AS INTEGER))" for f in MAX4)


_IN_BASE = f"c.u = t.u AND {_in(1, 1)}"
_IN_MODEL = _in(2, 3)


def _top5(spark, sf_dir) -> DataFrame:
    return mine.mine_top_k(orders(spark, sf_dir, MAX4), M_MAX4, 5, _BASIC.report()).patterns


@query("explain_top", f"WITH {_REPORT4}, {_TOP5} SELECT t.pattern_key, (SELECT count(*) FROM cases AS c WHERE {_IN_BASE}) AS base_again, (SELECT count(*) FROM cases AS c WHERE {_IN_MODEL}) AS model_again, (SELECT round(CAST(sum(c.u) AS DOUBLE) / count(*) - t.u, 6) FROM cases AS c WHERE {_IN_MODEL}) AS ad_again FROM top AS t")
def _explain(spark, sf_dir):
    return report.explain(orders(spark, sf_dir, MAX4), _top5(spark, sf_dir), MAX4)


_WEIGHT = "(CASE WHEN t.pattern_key LIKE '%f1:%' THEN 1 + coalesce(c.f1, 0) ELSE 1 END)"


@query("destination_weights", f"WITH {_REPORT4}, {_TOP5} SELECT t.pattern_key, (SELECT round(CAST(sum(c.u * {_WEIGHT}) AS DOUBLE) / sum({_WEIGHT}) - t.u, 6) FROM cases AS c WHERE {_IN_MODEL}) AS ad_weighted FROM top AS t")
def _weighted(spark, sf_dir):
    return report.destination_weighted(orders(spark, sf_dir, MAX4), _top5(spark, sf_dir), MAX4, {"f1": {v: v + 1 for v in range(7)}})


_TWO = "CAST(CAST(round({0}, 2) AS DECIMAL(12,2)) AS VARCHAR)"
_SHARE = _TWO.format("CAST({0} AS DOUBLE) / n_cases * 100") + " || '%'"


@query("render_top", f"WITH {_REPORT4}, {_TOP5} SELECT pattern_key, '{{' || translate(pattern_key, '|;', ' ,') || '}} by ' || actionset || ' (' || {_SHARE.format('base_cnt')} || ', ' || {_SHARE.format('model_cnt')} || ', ' || {_TWO.format('ad')} || ')' AS line FROM top")
def _render(spark, sf_dir):
    return report.render(_top5(spark, sf_dir))


_PART = "regexp_extract(pattern_key, '{0}:([0-9]):([0-9])-([0-9])', {1})"
_BASES = ", ".join(f"CASE WHEN {_PART.format(f, 1)} <> '' THEN '{f}=' || {_PART.format(f, 1)} END" for f in MAX4)
_MODELS = ", ".join(f"CASE WHEN {_PART.format(f, 1)} <> '' THEN '{f}=[' || {_PART.format(f, 2)} || ',' || {_PART.format(f, 3)} || ']' END" for f in MAX4)


@query("pattern_triples", f"WITH {_REPORT4} SELECT pattern_key, concat_ws(',', 'u=' || u, {_BASES}) AS base, concat_ws(',', {_MODELS}) AS model, actionset FROM found")
def _triples(spark, sf_dir):
    return patterns.to_triple(mine.mine_patterns(orders(spark, sf_dir, MAX4), M_MAX4, _BASIC.report()).patterns, MAX4)


@query("profile_by_action", f"WITH {_REPORT4}, each AS (SELECT unnest(string_split(actionset, '+')) AS action, ad FROM found) SELECT action, count(*) AS answers, round(max(ad), 6) AS best, round(avg(ad), 6) AS mean_ad FROM each GROUP BY action")
def _by_action(spark, sf_dir):
    return report.profile_by_action(mine.mine_patterns(orders(spark, sf_dir, MAX4), M_MAX4, _BASIC.report()).patterns)


@query("ranking_trend", f"""WITH {_REPORT4}, g AS (SELECT ad, count(*) AS answers, sum(CAST(base_cnt AS DOUBLE) / n_cases) AS bs, sum(CAST(model_cnt AS DOUBLE) / n_cases) AS ms FROM found GROUP BY ad),
    p AS (SELECT *, coalesce(sum(answers) OVER (ORDER BY ad DESC ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) * 10 // (SELECT count(*) FROM found) AS part FROM g)
    SELECT CAST(part AS INTEGER) AS part, CAST(sum(answers) AS BIGINT) AS answers, round(sum(bs) / sum(answers), 6) AS mean_bs, round(sum(ms) / sum(answers), 6) AS mean_ms, round(sum(ad * answers) / sum(answers), 6) AS mean_ad FROM p GROUP BY part""")
def _trend(spark, sf_dir):
    return report.ranking_trend(mine.mine_patterns(orders(spark, sf_dir, MAX4), M_MAX4, _BASIC.report()).patterns)


@query("recommend_cases", f"WITH {_REPORT4}, {_TOP5}, m AS (SELECT c.case_id, t.pattern_key, t.actionset, t.ad, row_number() OVER (PARTITION BY c.case_id ORDER BY t.ad DESC, t.model_cnt DESC, t.base_cnt DESC, t.length, t.pattern_key) AS n FROM cases AS c JOIN top AS t ON {_IN_BASE}) SELECT case_id, pattern_key, actionset, round(ad, 6) AS ad FROM m WHERE n = 1")
def _recommend(spark, sf_dir):
    return report.recommend(orders(spark, sf_dir, MAX4), _top5(spark, sf_dir), MAX4)


@query("covered_semi", f"WITH {_REPORT4}, {_TOP5} SELECT c.case_id FROM cases AS c WHERE EXISTS (SELECT 1 FROM top AS t WHERE {_IN_BASE})")
def _covered(spark, sf_dir):
    return report.covered(orders(spark, sf_dir, MAX4), _top5(spark, sf_dir), MAX4)


@query("uncovered_anti", f"WITH {_REPORT4}, {_TOP5} SELECT c.case_id FROM cases AS c WHERE NOT EXISTS (SELECT 1 FROM top AS t WHERE {_IN_BASE})")
def _uncovered(spark, sf_dir):
    return report.covered(orders(spark, sf_dir, MAX4), _top5(spark, sf_dir), MAX4, inside=False)


_SUBSET = "list_has_all(string_split(split_part(a.pattern_key, '|', 2), ';'), string_split(split_part(b.pattern_key, '|', 2), ';'))"


@query("nonredundant", f"WITH {_REPORT4} SELECT a.pattern_key FROM found AS a WHERE NOT EXISTS (SELECT 1 FROM found AS b WHERE b.u = a.u AND b.length < a.length AND b.base_cnt = a.base_cnt AND b.model_cnt = a.model_cnt AND {_SUBSET})")
def _nonredundant(spark, sf_dir):
    return report.nonredundant(mine.mine_patterns(orders(spark, sf_dir, MAX4), M_MAX4, _BASIC.report()).patterns).select("pattern_key")


@query("rollup_results", f"WITH {_REPORT4} SELECT u, length, count(*) AS answers, round(max(ad), 6) AS best FROM found GROUP BY ROLLUP (u, length)")
def _rollup(spark, sf_dir):
    return report.profile(mine.mine_patterns(orders(spark, sf_dir, MAX4), M_MAX4, _BASIC.report()).patterns)


@query("cuboid_cube", f"WITH {sql.cases_ctes('orders14')} SELECT CAST(CASE WHEN grouping(f1) = 0 THEN 1 ELSE 0 END + CASE WHEN grouping(f8) = 0 THEN 2 ELSE 0 END AS BIGINT) AS subset, f1, f8, " + ", ".join(f"count(*) FILTER (WHERE u = {v}) AS h{v}" for v in range(7)) + " FROM cases GROUP BY GROUPING SETS ((f1), (f8), (f1, f8)) HAVING (grouping(f1) = 1 OR f1 IS NOT NULL) AND (grouping(f8) = 1 OR f8 IS NOT NULL)")
def _cube(spark, sf_dir):
    from ..operators import cells

    return cells.cuboids(orders(spark, sf_dir, PAIR).withColumn("w", F.lit(1).cast("long")), PAIR, [1, 2, 3], 7)


@query("setop_diff", f"WITH {_REPORT4} SELECT pattern_key FROM found WHERE ad >= 1 EXCEPT SELECT pattern_key FROM found WHERE model_cnt * 10 >= n_cases")
def _diff(spark, sf_dir):
    found = mine.mine_patterns(orders(spark, sf_dir, MAX4), M_MAX4, _BASIC.report()).patterns
    return report.drift(found.where("ad >= 1"), found.where("model_cnt * 10 >= n_cases"))


@query("prefix_sums", f"WITH {sql.cases_ctes('orders14')}, g AS (SELECT f8, count(*) AS cases, CAST(sum(u) AS BIGINT) AS util FROM cases WHERE f8 IS NOT NULL GROUP BY f8) SELECT f8, CAST(sum(cases) OVER (ORDER BY f8) AS BIGINT) AS cases_upto, CAST(sum(util) OVER (ORDER BY f8) AS BIGINT) AS util_upto FROM g")
def _prefix(spark, sf_dir):
    return report.prefix_sums(wl.orders14_cases(spark, sf_dir), "f8")


@query("range_counts", f"WITH {sql.cases_ctes('orders14')}, {sql.matrix_ctes(wl.matrix('mixed', 'orders', PAIR))} SELECT {_T.format('i')} AS item, count(c.u) AS model_cnt, CAST(sum(c.u) AS BIGINT) AS util_sum FROM it AS i JOIN cases AS c ON (i.feature = 'f1' AND c.f1 BETWEEN i.l AND i.h) OR (i.feature = 'f8' AND c.f8 BETWEEN i.l AND i.h) GROUP BY 1")
def _range_counts(spark, sf_dir):
    m = wl.matrix("mixed", "orders", PAIR)
    return patterns.range_counts(orders(spark, sf_dir, PAIR), _items(spark, m), PAIR)


@query("as_of_orders", """SELECT e.event_id, (SELECT max(o.o_orderdate) FROM orders AS o WHERE o.o_custkey = e.user_id AND o.o_orderdate <= e.ts) AS last_order FROM events AS e""")
def _as_of(spark, sf_dir):
    return patterns.as_of(wl.read(spark, sf_dir, "events").select("event_id", F.col("user_id").alias("key"), "ts"), wl.read(spark, sf_dir, "orders").select(F.col("o_custkey").alias("key"), F.col("o_orderdate").alias("at"))).select("event_id", F.col("at").alias("last_order"))


@query("udtf_items", f"WITH {sql.matrix_ctes(M_SMALL)} {_ITEM}")
def _udtf(spark, sf_dir):
    from ..functions import sqlapi

    return sqlapi.items_of(spark, M_SMALL)


@query("stream_cells", f"WITH {sql.cases_ctes('events')} SELECT view, error, purchase, u, count(*) AS w FROM cases GROUP BY ALL")
def _stream(spark, sf_dir):
    return stream_cells.drained_cells(spark, sf_dir, ("view", "error", "purchase"))


@query("stream_hourly", "SELECT time_bucket(INTERVAL '6 hours', ts) AS window_start, event_type, count(*) AS events, round(CAST(sum(CAST(round(value * 100) AS BIGINT)) AS DOUBLE) / 100, 2) AS value FROM events GROUP BY 1, 2")
def _stream_hourly(spark, sf_dir):
    return stream_cells.drained_windows(spark, sf_dir, "6 hours")


#: What a watermark of two days behind the latest event lets through in the end: windows that close before it.
_CLOSED = "<= (SELECT max(ts) FROM events) - INTERVAL 2 DAY"


@query("stream_daily", "SELECT user_id, day, " + ", ".join(f"CAST(count(*) FILTER (WHERE event_type = '{t}') AS BIGINT) AS {t}" for t in wl.EVENT_TYPES) + f", CAST(min(hour(ts)) AS INTEGER) AS first_hour, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS value FROM (SELECT DISTINCT ON (event_id) *, date_trunc('day', ts) AS day FROM events) GROUP BY user_id, day HAVING day + INTERVAL 1 DAY {_CLOSED}")
def _stream_daily(spark, sf_dir):
    return stream_cells.drain(stream_cells.daily_counts(stream_cells.event_stream(spark, sf_dir)))


@query("stream_sessions", f"""WITH e AS (SELECT user_id, ts, CAST(round(value * 100) AS BIGINT) AS cents, lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS before FROM events),
    n AS (SELECT *, sum(CASE WHEN before IS NULL OR ts >= before + INTERVAL 30 MINUTE THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts) AS s FROM e)
    SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 30 MINUTE AS "end", count(*) AS events, CAST(sum(cents) AS BIGINT) AS value FROM n GROUP BY user_id, s HAVING max(ts) + INTERVAL 30 MINUTE {_CLOSED}""")
def _stream_sessions(spark, sf_dir):
    return stream_cells.drain(stream_cells.sessions(stream_cells.event_stream(spark, sf_dir)))


@query("stream_sliding", f"SELECT start, event_type, count(*) AS events FROM (SELECT time_bucket(INTERVAL '6 hours', ts) - to_hours(CAST(6 * k AS BIGINT)) AS start, event_type FROM events, range(4) AS r(k)) GROUP BY ALL HAVING start + INTERVAL 1 DAY {_CLOSED}")
def _stream_sliding(spark, sf_dir):
    return stream_cells.drain(stream_cells.sliding(stream_cells.event_stream(spark, sf_dir)))
