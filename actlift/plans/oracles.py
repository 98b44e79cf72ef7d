"""DuckDB twins, built without the engine's own shortcuts: bounds are checked on intervals, nothing is pruned."""

from __future__ import annotations

from collections.abc import Sequence
from fractions import Fraction
from itertools import combinations

from ..operators.influence import InfluenceMatrix

_CL = "CASE WHEN {0} IS NULL THEN NULL ELSE CAST(least(greatest({0}, {1}), {2}) AS INTEGER) END"


def cl(x: str, lo: int = 0, hi: int = 6) -> str:
    return _CL.format(f"({x})", lo, hi)


def seg(x: str, names: Sequence[str]) -> str:
    return "CASE " + " ".join(f"WHEN {x} = '{n}' THEN {k}" for k, n in enumerate(names)) + " END"


def steps(x: str, edges: Sequence[int]) -> str:
    return f"CASE WHEN {x} IS NULL THEN NULL ELSE " + " + ".join(f"CAST({x} >= {e} AS INTEGER)" for e in edges) + " END"


LINES = """lines AS (
    SELECT l_orderkey, count(*) AS n, sum(CAST(l_quantity AS BIGINT)) AS qty, sum(CAST(round(l_discount * 100) AS BIGINT)) AS disc,
           sum(CAST(round(l_tax * 100) AS BIGINT)) AS tax, count(DISTINCT l_suppkey) AS supps, count(*) FILTER (WHERE l_returnflag = 'R') AS returned,
           count(*) FILTER (WHERE l_linestatus = 'O') AS pending, sum(p_size) AS size, sum(CAST(round(p_retailprice * 100) AS BIGINT)) AS retail,
           sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS revenue
    FROM lineitem LEFT JOIN part ON p_partkey = l_partkey GROUP BY l_orderkey)"""
SEGMENTS = ("AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY")
_TYPES = ("click", "error", "purchase", "signup", "view")
_PM = "(CASE WHEN length(text) > 0 THEN length(regexp_replace(text, '[^{0}]', '', 'g')) * 1000 // length(text) END)"

#: name -> (common table expressions, select list and source) of each case table.
CASES = {
    "small": ("", f"SELECT {cl('l_linenumber', 1, 5)} AS f1, {cl('(CAST(l_quantity AS BIGINT) - 1) * 6 // 50 + 1', 1, 6)} AS f2, {cl('CAST(round(l_extendedprice * 100) AS BIGINT) // 3000000', 0, 3)} AS u FROM lineitem"),
    "orders14": (LINES, f"""SELECT o_orderkey AS case_id, {cl('n - 1')} AS f1, {cl('qty // 40')} AS f2, {cl('qty * 7 // (n * 50)')} AS f3, {cl('disc * 7 // (n * 10)')} AS f4, {cl('tax * 7 // (n * 8)')} AS f5,
        {cl('5 - CAST(substr(o_orderpriority, 1, 1) AS INTEGER)', 0, 4)} AS f6, {cl('supps - 1')} AS f7, {cl('returned * 6 // n')} AS f8, {cl('pending * 6 // n')} AS f9,
        {cl('(CAST(round(c_acctbal * 100) AS BIGINT) + 100000) * 7 // 1100000')} AS f10, {cl('(size - n) * 7 // (n * 50)')} AS f11, {cl('(retail - n * 90000) * 7 // (n * 10000)')} AS f12,
        {seg('c_mktsegment', SEGMENTS)} AS f13, {cl('dayofweek(o_orderdate)')} AS f14, {cl('coalesce(revenue, 0) // 6000000')} AS u
        FROM orders LEFT JOIN lines ON l_orderkey = o_orderkey LEFT JOIN customer ON c_custkey = o_custkey"""),
    "rate": (LINES, f"SELECT o_orderkey AS case_id, CAST(disc >= n * 5 AS INTEGER) AS rate, {seg('c_mktsegment', SEGMENTS)} AS segment, CAST(revenue >= 24000000 AS INTEGER) AS u FROM orders JOIN lines ON l_orderkey = o_orderkey LEFT JOIN customer ON c_custkey = o_custkey"),
    "customers": (LINES + """, bought AS (SELECT o_custkey, count(*) AS orders, sum(n) AS lines, sum(disc) AS disc, sum(revenue) AS revenue FROM orders LEFT JOIN lines ON l_orderkey = o_orderkey GROUP BY o_custkey)""",
        f"""SELECT c_custkey AS case_id, {cl('coalesce(orders, 0) // 3')} AS orders, {cl('lines // 12')} AS lines, {cl('disc * 7 // (lines * 10)')} AS discount, {cl('(CAST(round(c_acctbal * 100) AS BIGINT) + 100000) * 7 // 1100000')} AS balance,
        {seg('c_mktsegment', SEGMENTS)} AS segment, {cl('n_regionkey', 0, 4)} AS region, {cl('coalesce(revenue, 0) // 50000000')} AS u
        FROM customer LEFT JOIN bought ON o_custkey = c_custkey LEFT JOIN nation ON n_nationkey = c_nationkey"""),
    "docs": ("", f"""SELECT doc_id AS case_id, {steps('length(text)', (10, 100, 1000, 10000, 100000, 1000000))} AS length, {steps(_PM.format('A-Z'), (10, 20, 50, 100, 300, 600))} AS upper, {steps(_PM.format('#%*'), (1, 20, 50, 100, 200, 300))} AS symbols,
        {steps("(len(list_filter(string_split_regex(text, '[ \\t\\n\\r\\x0b\\x0c]+'), lambda x: x <> '')) // len(string_split(text, chr(10))))", (5, 10, 20, 40, 80, 160))} AS wordline, {steps(_PM.format('0-9'), (1, 5, 10, 20, 50, 100))} AS digits,
        {steps("((len(string_split(text, chr(10))) - len(list_distinct(string_split(text, chr(10))))) * 1000 // len(string_split(text, chr(10))))", (1, 50, 100, 200, 300, 500))} AS repeated,
        {seg('lang', ('de', 'en', 'es', 'fr'))} AS language, quality AS u FROM documents JOIN labels USING (doc_id) WHERE text IS NOT NULL"""),
    "events": ("days AS (SELECT user_id, date_trunc('day', ts) AS day, " + ", ".join(f"count(*) FILTER (WHERE event_type = '{t}') AS {t}" for t in _TYPES) + ", min(hour(ts)) AS first_hour, sum(CAST(round(value * 100) AS BIGINT)) AS value FROM events GROUP BY 1, 2)",
        "SELECT user_id || '@' || strftime(day, '%Y-%m-%d') AS case_id, " + ", ".join(f"{cl(t)} AS {t}" for t in _TYPES) + f", {cl('first_hour // 4')} AS hour, {cl('coalesce(value, 0) // 4000')} AS u FROM days"),
}


def cases_ctes(name: str) -> str:
    pre, body = CASES[name]
    return (pre + ", " if pre else "") + f"cases AS ({body})"


def case_sql(name: str) -> str:
    pre, body = CASES[name]
    return (f"WITH {pre} " if pre else "") + body


def values(rows: Sequence[tuple]) -> str:
    quote = lambda x: f"'{x}'" if isinstance(x, str) else str(x)
    return "(VALUES " + ", ".join("(" + ", ".join(map(quote, r)) + ")" for r in rows) + ")"


def matrix_ctes(m: InfluenceMatrix, mode: str = "canonical") -> str:
    """mat, dom, s (single ranges), mn (mask texts), rng (every set of actions), it (items)."""
    p = len(m.actions)
    mats = [(e.action, m.bit[e.action], e.feature, e.a, e.b) for e in m.entries]
    mat = f"mat AS (SELECT * FROM {values(mats)} AS t(action, bit, feature, a, b))" if mats else "mat AS (SELECT CAST(NULL AS VARCHAR) AS action, CAST(0 AS BIGINT) AS bit, CAST(NULL AS VARCHAR) AS feature, 0 AS a, 0 AS b WHERE false)"
    dom = f"dom AS (SELECT feature, CAST(unnest(generate_series(lo, hi)) AS INTEGER) AS f FROM {values([(s.name, s.lo, s.hi) for s in m.features])} AS t(feature, lo, hi))"
    names = [(mask, "+".join(sorted(m.names(mask))) or "-") for mask in range(1 << p)]
    return f"""{mat}, {dom},
    mn AS (SELECT * FROM {values(names)} AS t(mask, txt)),
    s AS (SELECT action, bit, feature, f, a, b, f BETWEEN least(a, b) AND greatest(a, b) AS acts,
            CASE WHEN a > b AND f BETWEEN b AND a THEN b ELSE f END AS l, CASE WHEN a < b AND f BETWEEN a AND b THEN b ELSE f END AS h
          FROM mat JOIN dom USING (feature)),
    rng0 AS (SELECT mask, d.feature, d.f, least(d.f, min(s.l) FILTER (WHERE s.bit & mask <> 0)) AS l, greatest(d.f, max(s.h) FILTER (WHERE s.bit & mask <> 0)) AS h
          FROM dom AS d CROSS JOIN mn LEFT JOIN s ON s.feature = d.feature AND s.f = d.f GROUP BY mask, d.feature, d.f),
    rng AS (SELECT r.mask, r.feature, r.f, r.l, r.h, coalesce(bit_or(s.bit) FILTER (WHERE s.acts AND s.bit & r.mask <> 0 AND (s.l = r.l OR s.h = r.h)), 0) AS bounding
          FROM rng0 AS r LEFT JOIN s ON s.feature = r.feature AND s.f = r.f GROUP BY r.mask, r.feature, r.f, r.l, r.h),
    {_items_literal() if mode == "literal" else _items_canonical()}"""


def _items_canonical() -> str:
    inside = "s.acts AND s.l >= x.l AND s.h <= x.h AND (s.l = x.l OR s.h = x.h)"
    return f"""lows AS (SELECT feature, f, f AS l FROM dom UNION SELECT feature, f, l FROM s WHERE acts),
    highs AS (SELECT feature, f, f AS h FROM dom UNION SELECT feature, f, h FROM s WHERE acts),
    it0 AS (SELECT x.feature, x.f, x.l, x.h, coalesce(bit_or(s.bit) FILTER (WHERE {inside}), 0) AS act, least(x.f, min(s.l) FILTER (WHERE {inside})) AS jl, greatest(x.f, max(s.h) FILTER (WHERE {inside})) AS jh
          FROM (SELECT feature, f, l, h FROM lows JOIN highs USING (feature, f)) AS x LEFT JOIN s ON s.feature = x.feature AND s.f = x.f GROUP BY x.feature, x.f, x.l, x.h),
    it AS (SELECT feature, f, l, h, CAST(act AS BIGINT) AS act, txt AS actions FROM it0 JOIN mn ON mn.mask = act WHERE jl = l AND jh = h)"""


def _items_literal() -> str:
    return "it AS (SELECT DISTINCT feature, f, l, h, CAST(bounding AS BIGINT) AS act, txt AS actions FROM rng JOIN mn ON mn.mask = bounding)"


def thresholds(sigma1, sigma2, sigma3) -> dict[str, int]:
    out = {}
    for k, x in (("1", sigma1), ("2", sigma2), ("3", sigma3)):
        r = Fraction(str(x))
        out |= {f"num{k}": r.numerator, f"den{k}": r.denominator}
    return out


def patterns_ctes(case: str, m: InfluenceMatrix, features: Sequence[str], lengths: Sequence[int], sigma1="0.001", sigma2="0.01", sigma3="0", mode: str = "canonical", min_length: int = 0, require_actions: bool = False, gain: bool = True, hist: bool = False) -> str:
    """CTEs that end in ``found``: every pattern of the given lengths over the thresholds, by exhaustive joins."""
    t = thresholds(sigma1, sigma2, sigma3)
    levels = "".join(f", coalesce(sum(c.w) FILTER (WHERE c.u = {v}), 0) AS h{v}" for v in range(7)) if hist else ""
    over = "model_cnt * {den2} >= {num2} * n_cases".format(**t) + (" AND {den3} * (util_sum - u * model_cnt) >= {num3} * model_cnt".format(**t) if gain else "")
    ctes, parts = [], []
    for k in lengths:
        for some in combinations(features, k):
            if k < min_length:
                continue
            c = "p_" + "_".join(some)
            if not k:
                if not require_actions:
                    parts.append("SELECT u || '|' AS pattern_key, u, 0 AS length, '-' AS actionset, b.w AS base_cnt, n_cases AS model_cnt, util AS util_sum, n_cases FROM (SELECT u, sum(w) AS w FROM cells GROUP BY u) AS b, total WHERE b.w * {den1} >= {num1} * n_cases".format(**t))
                continue
            cols = ", ".join(some)
            notnull = " AND ".join(f"{f} IS NOT NULL" for f in some)
            joins = " ".join(f"JOIN it AS i{j} ON i{j}.feature = '{f}' AND i{j}.f = b.{f}" for j, f in enumerate(some))
            mask = " | ".join(f"i{j}.act" for j in range(k))
            valid = " ".join(f"JOIN rng AS r{j} ON r{j}.mask = ({mask}) AND r{j}.feature = '{f}' AND r{j}.f = i{j}.f AND r{j}.l = i{j}.l AND r{j}.h = i{j}.h" for j, f in enumerate(some))
            fields = ", ".join(f"i{j}.f AS {f}, i{j}.l AS l_{f}, i{j}.h AS h_{f}, i{j}.actions AS a_{f}" for j, f in enumerate(some))
            group = ", ".join(f"p.{f}, p.l_{f}, p.h_{f}, p.a_{f}" for f in some)
            box = " AND ".join(f"c.{f} BETWEEN p.l_{f} AND p.h_{f}" for f in some)
            key = " || ';' || ".join(f"'{f}:' || {f} || ':' || l_{f} || '-' || h_{f} || ':' || a_{f}" for f in some)
            ctes.append(f"""{c}_cub AS (SELECT {cols}, u, sum(w) AS w FROM cells WHERE {notnull} GROUP BY {cols}, u),
    {c}_base AS (SELECT {cols}, u, w FROM {c}_cub, total WHERE w * {t['den1']} >= {t['num1']} * n_cases),
    {c}_pat AS (SELECT {fields}, ({mask}) AS act FROM (SELECT DISTINCT {cols} FROM {c}_base) AS b {joins} {valid}),
    {c}_mod AS (SELECT {group}, p.act, sum(c.w) AS model_cnt, sum(c.w * c.u) AS util_sum{levels} FROM {c}_pat AS p JOIN {c}_cub AS c ON {box} GROUP BY {group}, p.act)""")
            parts.append(f"SELECT u || '|' || {key} AS pattern_key, u, {k} AS length, txt AS actionset, w AS base_cnt, model_cnt, util_sum, n_cases FROM {c}_mod JOIN {c}_base USING ({cols}) JOIN mn ON mn.mask = act, total" + (" WHERE act <> 0" if require_actions else ""))
    used = ", ".join(features)
    return f"""{cases_ctes(case)}, {matrix_ctes(m, mode)},
    cells AS (SELECT {used}, u, count(*) AS w FROM cases WHERE u IS NOT NULL GROUP BY {used}, u),
    total AS (SELECT CAST(sum(w) AS BIGINT) AS n_cases, CAST(sum(w * u) AS BIGINT) AS util FROM cells),
    {", ".join(ctes) + "," if ctes else ""}
    every AS ({" UNION ALL ".join(parts)}),
    found AS (SELECT pattern_key, u, CAST(length AS INTEGER) AS length, actionset, CAST(base_cnt AS BIGINT) AS base_cnt, CAST(model_cnt AS BIGINT) AS model_cnt, CAST(util_sum AS BIGINT) AS util_sum, n_cases,
              CAST(util_sum - u * model_cnt AS DOUBLE) / CAST(model_cnt AS DOUBLE) AS ad FROM every WHERE {over})"""


def node_ctes(case: str, m: InfluenceMatrix, features: Sequence[str], sigma2s: Sequence[str], sigma3s: Sequence[str]) -> str:
    """CTEs that end in ``counts``: for every pair of thresholds (gain threshold ``off``: no gain pruning) how many (pattern,
    utility) nodes a search generates, and how many patterns are answers. A node is generated if its parent has both
    supports and its optimistic mean, over as many cases as a model must have, reaches the threshold."""
    hist = ", ".join(f"h{v}" for v in range(7))
    parts = [f"SELECT b.u, b.w AS base_cnt, n_cases AS model_cnt, {hist} FROM (SELECT u, sum(w) AS w FROM cells GROUP BY u) AS b, total, (SELECT " + ", ".join(f"coalesce(sum(w) FILTER (WHERE u = {v}), 0) AS h{v}" for v in range(7)) + " FROM cells) AS whole, it WHERE b.w * 1000 >= n_cases"]
    for k in range(1, len(features)):
        for some in combinations(features, k):
            c, cols = "p_" + "_".join(some), ", ".join(some)
            for later in features[features.index(some[-1]) + 1 :]:
                keeps = " ".join(f"JOIN rng AS r{j} ON r{j}.mask = (p.act | x.act) AND r{j}.feature = '{f}' AND r{j}.f = p.{f} AND r{j}.l = p.l_{f} AND r{j}.h = p.h_{f}" for j, f in enumerate(some))
                parts.append(f"SELECT b.u, b.w AS base_cnt, p.model_cnt, {hist} FROM {c}_mod AS p JOIN {c}_base AS b USING ({cols}) JOIN it AS x ON x.feature = '{later}' {keeps} JOIN rng AS rx ON rx.mask = (p.act | x.act) AND rx.feature = '{later}' AND rx.f = x.f AND rx.l = x.l AND rx.h = x.h")
    top = " + ".join(f"{v} * least(h{v}, greatest(mu - ({' + '.join(f'h{w}' for w in range(v + 1, 7)) or '0'}), 0))" for v in range(7))
    return f"""{patterns_ctes(case, m, features, range(len(features) + 1), sigma2="0", hist=True)},
    ext AS ({" UNION ALL ".join(parts)}),
    s2 AS (SELECT sigma2, CAST(greatest(1, ceil(CAST(sigma2 AS DECIMAL(6,3)) * n_cases)) AS BIGINT) AS mu FROM {values([(x,) for x in sigma2s])} AS t(sigma2), total),
    s3 AS (SELECT sigma3, CASE WHEN sigma3 <> 'off' THEN CAST(sigma3 AS INTEGER) END AS least_gain FROM {values([(x,) for x in sigma3s])} AS t(sigma3)),
    grown AS (SELECT sigma2, sigma3, count(*) AS n FROM ext, s2, s3 WHERE model_cnt >= mu AND (least_gain IS NULL OR {top} - u * mu >= least_gain * mu) GROUP BY ALL),
    hits AS (SELECT sigma2, sigma3, count(*) AS n FROM found, s2, s3 WHERE model_cnt >= mu AND util_sum - u * model_cnt >= coalesce(least_gain, 0) * model_cnt GROUP BY ALL),
    counts AS (SELECT s2.sigma2, s3.sigma3, coalesce(hits.n, 0) AS answers, 7 + coalesce(grown.n, 0) AS generated FROM s2 CROSS JOIN s3 LEFT JOIN grown USING (sigma2, sigma3) LEFT JOIN hits USING (sigma2, sigma3))"""


def base_aware(u: int, levels: int = 7) -> str:
    """The bound that knows the base lies in the model, from columns h0.., mu and s1."""
    low, rest = "greatest(mu, s1, 1)", [f"greatest(h{v} - s1, 0)" if v == u else f"h{v}" for v in range(levels)]
    above = lambda v: " + ".join(rest[v + 1 :]) or "0"
    total = " + ".join(f"{v - u} * least({rest[v]}, greatest({low} - s1 - ({above(v)}), 0))" for v in range(levels))
    means = [f"CAST({total} AS DOUBLE) / {low}"]
    for v in range(u + 1, levels):
        size, sums = " + ".join(rest[v:]), " + ".join(f"{x - u} * {rest[x]}" for x in range(v, levels))
        means.append(f"CASE WHEN {size} >= {low} - s1 AND {size} + s1 > 0 THEN CAST({sums} AS DOUBLE) / ({size} + s1) END")
    return f"greatest({', '.join(means)})" if len(means) > 1 else means[0]


PATTERN_COLUMNS = "pattern_key, u, length, actionset, base_cnt, model_cnt, util_sum, round(ad, 6) AS ad"
ORDER = "ad DESC, model_cnt DESC, base_cnt DESC, length, pattern_key"
