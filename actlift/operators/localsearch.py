"""Depth-first search of one subtree inside a task, over arrays.

A node keeps its model and its base, for the current path only. One pass over the model (and one over the base) counts
all children of a node, since a child's histogram is a sum over a value range; they are judged together.
"""

from __future__ import annotations

import heapq
from dataclasses import dataclass, field
from fractions import Fraction

import numpy as np

from ..functions.measures import base_aware_sum
from .items import Item


@dataclass
class Limits:
    """Thresholds as integers, and which rules are on."""

    n_cases: int
    min_base: int
    min_model: int
    mu: int
    sigma3: Fraction
    levels: int
    prune_support: bool = True
    prune_gain: str | None = "top_mu"
    top_k: int | None = None
    prune_topk: bool = True
    min_length: int = 0
    max_length: int | None = None
    require_actions: bool = False
    cutoff: float = float("-inf")
    population: str = "scan"
    utilities: tuple[int, ...] | None = None


@dataclass
class Stats:
    """Nodes are (pattern, utility) pairs, as the paper's tree has one root per utility."""

    rows: dict[int, dict[str, int]] = field(default_factory=dict)

    NAMES = ("generated", "expanded", "actionable", "cut_base", "cut_model", "cut_gain", "cut_topk")

    def add(self, level: int, name: str, n: int = 1) -> None:
        if n:
            self.rows.setdefault(level, dict.fromkeys(self.NAMES, 0))[name] += n


class TopK:
    """The k best patterns so far, in the total order: gain, model, base (all descending), length, key."""

    def __init__(self, k: int | None, cutoff: float = float("-inf")):
        self.k, self.start, self.heap = k, cutoff, []

    @property
    def cutoff(self) -> float:
        """Gains strictly below it cannot enter; before the list is full, what earlier rounds proved."""
        return max(self.start, self.heap[0][0][0]) if self.k and len(self.heap) >= self.k else self.start

    def add(self, row: tuple, order: tuple) -> None:
        if self.k is None:
            self.heap.append((order, row))
        elif len(self.heap) < self.k:
            heapq.heappush(self.heap, (order, row))
        elif order > self.heap[0][0]:
            heapq.heapreplace(self.heap, (order, row))


class _Backwards(str):
    """A key whose smaller value counts as better in a list that prefers larger entries."""

    __slots__ = ()

    def __lt__(self, other: str) -> bool:
        return str.__gt__(self, other)

    def __gt__(self, other: str) -> bool:
        return str.__lt__(self, other)


@dataclass
class Setting:
    """Thresholds of one model support: its gain thresholds are judged side by side. A threshold is a pair (gain, rule of the
    optimistic bound or None)."""

    min_model: int
    mu: int
    gains: list[tuple[Fraction, str | None]]


def upper_sums(hists: np.ndarray, mu: int) -> np.ndarray:
    """Per histogram (a row) the sum of the mu largest utilities."""
    above = hists[:, ::-1].cumsum(axis=1) - hists[:, ::-1]
    taken = np.minimum(hists[:, ::-1], np.maximum(mu - above, 0))
    return taken @ np.arange(hists.shape[1] - 1, -1, -1)


#: More rows than this are counted feature by feature; an equal count serves tables of suffixes up to this many keys.
ONE_SHOT, SUFFIX_KEYS = 1 << 14, 1 << 18


class Search:
    """A table of weighted cases: values (rows x features, -1 for missing), u, w.

    A cell of the count table is (feature, value, utility). A population is held as the codes of its cells, one row per
    feature that may still be chosen, beside the weights. Once there are many more rows than ways to fill the features
    that are left, rows that agree in all of these become one: below a node only they matter.
    """

    def __init__(self, values: np.ndarray, u: np.ndarray, w: np.ndarray, items: list[Item], texts: list[str], action_names, limits: Limits, settings: list[Setting] | None = None):
        self.lim, self.features, r = limits, values.shape[1], limits.levels
        self.settings = settings or [Setting(limits.min_model, limits.mu, [(limits.sigma3, limits.prune_gain)])]
        self.counted_only = settings is not None
        self.items, self.texts = items, texts
        self.names: dict[int, str] = {}
        self.action_names = action_names
        high = [max((i.h for i in items if i.feature == j), default=-1) for j in range(self.features)]
        self.width = [h + 2 for h in high]  # a value no item covers counts as missing
        self.row0 = np.r_[0, np.cumsum(self.width)].astype(np.int64)
        kind = np.int16 if self.row0[-1] * r < 2**15 else np.int32
        uu = u.astype(kind)
        self.codes = np.empty((self.features, len(u)), kind)
        for j in range(self.features):
            v = values[:, j].astype(kind) + 1
            v[(v < 0) | (v >= self.width[j])] = 0
            self.codes[j] = (v + kind(self.row0[j])) * kind(r) + uu
        self.u, self.w = u.astype(np.int64), w.astype(np.float64)
        fields = {k: np.array([getattr(i, k) for i in items], np.int64) for k in ("feature", "f", "l", "h", "act", "forbid")}
        self.feature, self.act, self.forbid = fields["feature"], fields["act"], fields["forbid"]
        start = self.row0[self.feature] if len(items) else np.empty(0, np.int64)
        self.at_f, self.at_l, self.at_h = start + fields["f"] + 1, start + fields["l"] + 1, start + fields["h"] + 2
        self.first_item = np.searchsorted(self.feature, np.arange(self.features + 1))
        self.keys = [r * int(np.prod([float(x) for x in self.width[j:]])) for j in range(self.features)] + [r]
        self.decoded: dict[int, np.ndarray] = {}
        self.tallies: dict[int, np.ndarray] = {}
        self.least = np.full(sum(len(s.gains) for s in self.settings), np.inf)
        self.best = TopK(limits.top_k, limits.cutoff)
        self.firsts: dict[int, tuple] | None = None

    # --- populations ---

    def merged(self, j: int, codes: np.ndarray, w: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Rows over the features from j on, as one where they agree and that halves them."""
        size, r = self.keys[j], self.lim.levels
        if j >= self.features or size > SUFFIX_KEYS or codes.shape[1] < 2 * size:
            return codes, w
        key = np.zeros(codes.shape[1], np.int32)
        for k in range(j, self.features):
            key *= self.width[k]
            key += codes[k - j] // r - int(self.row0[k])
        key = key * r + codes[0] % r
        counts = np.bincount(key, weights=w, minlength=size)
        if j not in self.decoded:
            every, out = np.arange(size), np.empty((self.features - j, size), codes.dtype)
            left, u = every // r, every % r
            for k in range(self.features - 1, j - 1, -1):
                out[k - j] = (left % self.width[k] + self.row0[k]) * r + u
                left = left // self.width[k]
            self.decoded[j] = out
        some = np.flatnonzero(counts)
        return self.decoded[j][:, some], counts[some]

    def narrowed(self, population: tuple[int, np.ndarray, np.ndarray], feature: int, low: int, high: int, onward: int, sorted_by: dict | None = None) -> tuple[int, np.ndarray, np.ndarray]:
        """The rows whose value of the feature lies in rows low to high (exclusive) of the count table, over the features from
        ``onward`` on. With ``sorted_by`` the population is sorted by the feature once, and this is a slice of it."""
        j, codes, w = population
        r, column = self.lim.levels, codes[feature - j]
        if sorted_by is not None:
            if feature not in sorted_by:
                order = np.argsort(column, kind="stable")
                sorted_by[feature] = column[order], codes[onward - j :, order], w[order]
            column, codes, w = sorted_by[feature]
            a, b = np.searchsorted(column, [low * r, high * r])
            return onward, *self.merged(onward, codes[:, a:b], w[a:b])
        some = np.flatnonzero((column >= low * r) & (column < high * r))
        return onward, *self.merged(onward, codes[onward - j :, some], w[some])

    def counts(self, population: tuple[int, np.ndarray, np.ndarray]) -> np.ndarray:
        """Counts by (feature, value) and utility; zero for features before the population's."""
        j, codes, w = population
        cells = int(self.row0[-1]) * self.lim.levels
        if codes.size <= ONE_SHOT:
            out = np.bincount(codes.ravel(), weights=np.broadcast_to(w, codes.shape).ravel(), minlength=cells)
        else:
            out = np.zeros(cells)
            for row in codes:
                part = np.bincount(row, weights=w)
                out[: len(part)] += part
        return out.astype(np.int64).reshape(-1, self.lim.levels)

    def root_histogram(self) -> np.ndarray:
        return np.bincount(self.u, weights=self.w, minlength=self.lim.levels).astype(np.int64)

    # --- judging ---

    def note(self, level: int, column: int, setting: slice, counts: np.ndarray) -> None:
        if level not in self.tallies:
            self.tallies[level] = np.zeros((len(self.least), len(Stats.NAMES)), np.int64)
        self.tallies[level][setting, column] += counts

    @property
    def stats(self) -> Stats:
        return self.stats_of(0)

    def stats_of(self, setting: int) -> Stats:
        out = Stats()
        for level, table in self.tallies.items():
            for name, n in zip(Stats.NAMES, table[setting].tolist(), strict=True):
                out.add(level, name, n)
        return out

    def judge(self, level: int, hists: np.ndarray, bases: np.ndarray, acts: np.ndarray, alive: list, keys) -> tuple[list, np.ndarray]:
        """Counts the nodes (a histogram and base counts each), emits what is actionable, and says what each may still lead to:
        per setting a table (node, gain threshold, utility), and for the k best the optimistic gains (node, utility). ``alive`` has per
        setting a table (gain threshold, utility) of the parent they share, or one for each node."""
        lim, us = self.lim, np.arange(self.lim.levels)
        n, count, total = len(hists), hists.sum(axis=1), hists @ us
        excess = total[:, None] - count[:, None] * us
        base_ok = bases >= max(1, lim.min_base)
        fit = (acts != 0) | (not lim.require_actions) if level >= lim.min_length else np.zeros(n, bool)
        out, at, bound = [], 0, np.full((n, lim.levels), np.inf)
        for setting, live in zip(self.settings, alive, strict=True):
            where, at = slice(at, at + len(setting.gains)), at + len(setting.gains)
            if live is None:
                out.append(None)
                continue
            live = np.broadcast_to(live, (n, *live.shape[-2:]))
            self.note(level, 0, where, live.sum(axis=(0, 2)))
            model_ok = count >= max(1, setting.min_model)
            enough = base_ok & model_ok[:, None]
            passes = enough if lim.prune_support else (bases > 0) & (count > 0)[:, None]
            if lim.prune_support:
                self.note(level, 3, where, (live & ~base_ok[:, None]).sum(axis=(0, 2)))
                self.note(level, 4, where, (live & (base_ok & ~model_ok[:, None])[:, None]).sum(axis=(0, 2)))
            go = live & passes[:, None, :]
            sums = upper_sums(hists, setting.mu)
            loose = sums[:, None] - us * setting.mu
            weighed = count >= setting.mu
            for g, (sigma3, rule) in enumerate(setting.gains):
                num, den = sigma3.numerator, sigma3.denominator
                wide = (max(abs(num), den) * (int(count.max(initial=0)) + setting.mu) * (lim.levels + 1)).bit_length() > 62
                hit = enough & live[:, g] & fit[:, None]
                if hit.any():
                    hit &= (den * excess.astype(object) >= num * count[:, None].astype(object)).astype(bool) if wide else den * excess >= num * count[:, None]
                    if hit.any():
                        self.note(level, 2, slice(where.start + g, where.start + g + 1), hit.sum())
                        self.emit(level, hit, bases, count, total, excess, acts, keys, where.start + g)
                if rule is None:
                    continue
                if rule == "max":
                    top = np.where(hists > 0, us, 0).max(axis=1)[:, None] - us
                    dull = (den * top.astype(object) < num).astype(bool) if wide else den * top < num
                    bound = top.astype(float)
                elif rule == "base_aware":
                    bound = np.full((n, lim.levels), np.inf)
                    for x, u in zip(*np.nonzero(go[:, g]), strict=True):
                        bound[x, u] = base_aware_sum(hists[x].tolist(), int(u), setting.mu, lim.min_base) + 1e-9
                    dull = bound < float(sigma3)
                else:
                    dull = (den * loose.astype(object) < num * setting.mu).astype(bool) if wide else den * loose < num * setting.mu
                    bound = loose / setting.mu
                dull = dull & weighed[:, None] & go[:, g]
                self.note(level, 5, slice(where.start + g, where.start + g + 1), dull.sum())
                go[:, g] &= ~dull
                if lim.top_k and lim.prune_topk:
                    bound = np.where(weighed[:, None], bound, np.inf)
                    late = go[:, g] & (bound < self.best.cutoff - 1e-12)
                    self.note(level, 6, slice(where.start + g, where.start + g + 1), late.sum())
                    go[:, g] &= ~late
            out.append(go)
        return out, bound

    def emit(self, level: int, hit: np.ndarray, bases: np.ndarray, count: np.ndarray, total: np.ndarray, excess: np.ndarray, acts: np.ndarray, keys, setting: int) -> None:
        x, u = np.nonzero(hit)
        ads = excess[x, u] / count[x]
        if self.counted_only:
            self.least[setting] = min(self.least[setting], ads.min())
            return
        if self.lim.top_k:
            some = ads >= self.best.cutoff
            x, u, ads = x[some], u[some], ads[some]
        for k, v, ad, base in zip(x.tolist(), u.tolist(), ads.tolist(), bases[x, u].tolist(), strict=True):
            act = int(acts[k])
            if act not in self.names:
                self.names[act] = self.action_names(act)
            text, n = f"{v}|{keys(k)}", int(count[k])
            row = (text, v, level, self.names[act], base, n, int(total[k]))
            self.best.add(row, (ad, n, base, -level, _Backwards(text)) if self.lim.top_k else ())

    # --- the tree ---

    def children(self, level: int, features: slice, model: np.ndarray, base: np.ndarray, act: int, forbid: int, alive: list, key: str) -> list[tuple]:
        """Judges all children of a node for some features (both populations come as counts); those worth expanding, the most
        promising first where the k best are wanted: (item, act, forbid, alive, key, optimistic gains)."""
        a, b = self.first_item[features.start], self.first_item[features.stop]
        ok = a + np.flatnonzero(((self.act[a:b] & forbid) == 0) & ((self.forbid[a:b] & act) == 0))
        if not len(ok):
            return []
        running = np.zeros((len(model) + 1, self.lim.levels), np.int64)
        np.cumsum(model, axis=0, out=running[1:])
        acts = self.act[ok] | act
        text = lambda k: f"{key};{self.texts[ok[k]]}" if key else self.texts[ok[k]]
        judged, bound = self.judge(level, running[self.at_h[ok]] - running[self.at_l[ok]], base[self.at_f[ok]], acts, alive, text)
        live = np.zeros(len(ok), bool)
        for one in judged:
            if one is not None:
                live |= one.any(axis=(1, 2))
        chosen = np.flatnonzero(live)
        if self.lim.top_k and self.lim.prune_topk:
            chosen = chosen[np.argsort(-bound[chosen].max(axis=1), kind="stable")]
        out = []
        for k in chosen.tolist():
            left = [None if one is None or not one[k].any() else one[k] for one in judged]
            out.append((int(ok[k]), int(acts[k]), forbid | int(self.forbid[ok[k]]), left, text(k), bound[k]))
        return out

    def expand(self, level: int, features: slice, model: tuple, base: tuple, act: int, forbid: int, alive: list, key: str) -> None:
        """All children for the features, and everything below them."""
        parts = ({}, {}) if self.lim.population == "partitioned" else (None, None)
        last = self.lim.max_length is not None and level + 1 >= self.lim.max_length
        for item, act2, forbid2, left, key2, bound in self.children(level + 1, features, self.counts(model), self.counts(base), act, forbid, alive, key):
            j = int(self.feature[item])
            if last or j + 1 >= self.features:
                continue
            if self.lim.top_k and self.lim.prune_topk:
                late = left[0] & (bound < self.best.cutoff - 1e-12)  # the list has grown since the child was judged
                if late.any():
                    self.note(level + 1, 6, slice(0, 1), late.sum())
                    left = [left[0] & ~late]
                    if not left[0].any():
                        continue
            at = slice(0, 0)
            for setting, live in zip(self.settings, left, strict=True):
                at = slice(at.stop, at.stop + len(setting.gains))
                if live is not None:
                    self.note(level + 1, 1, at, live.sum(axis=1))
            model2 = self.narrowed(model, j, int(self.at_l[item]), int(self.at_h[item]), j + 1, parts[0])
            base2 = self.narrowed(base, j, int(self.at_f[item]), int(self.at_f[item]) + 1, j + 1, parts[1])
            self.expand(level + 1, slice(j + 1, self.features), model2, base2, act2, forbid2, left, key2)

    def judged_root(self, hist: np.ndarray) -> list:
        """Judge the roots; call it in one task only, since it counts and emits them."""
        live = np.zeros(self.lim.levels, bool)
        live[list(self.lim.utilities or range(self.lim.levels))] = True
        alive = [np.tile(live, (len(s.gains), 1)) for s in self.settings]
        judged, _ = self.judge(0, hist[None], hist[None], np.zeros(1, np.int64), alive, lambda _: "")
        return [x[0] if x[0].any() else None for x in judged]

    def first_level(self, alive: list) -> None:
        """Count, judge and emit the children of the root; in one task only."""
        self.firsts = self._first_states(alive)

    def _first_states(self, alive: list) -> dict[int, tuple]:
        counts = self.counts((0, self.codes, self.w))
        return {x[0]: x for x in self.children(1, slice(0, self.features), counts, counts, 0, 0, alive, "")}

    def run_unit(self, first: int, feature: int, alive: list) -> None:
        """One unit of work: the children of a first item for one feature, with the subtrees below."""
        if self.firsts is None:  # judged once per task, neither counted nor emitted here
            kept = self.tallies, self.best, self.least
            self.tallies, self.best, self.least = {}, TopK(self.lim.top_k, self.best.cutoff), self.least.copy()
            self.firsts = self._first_states(alive)
            self.tallies, self.best, self.least = kept
        if first not in self.firsts:
            return
        _, act, forbid, left, key, _ = self.firsts[first]
        j, whole = int(self.feature[first]), (0, self.codes, self.w)
        model = self.narrowed(whole, j, int(self.at_l[first]), int(self.at_h[first]), feature)
        base = self.narrowed(whole, j, int(self.at_f[first]), int(self.at_f[first]) + 1, feature)
        self.expand(1, slice(feature, feature + 1), model, base, act, forbid, left, key)

    def promise(self) -> dict[int, float]:
        """For every first item worth expanding, the most that any pattern below it can gain."""
        return {k: float(max((x[5][u] for left in x[3] if left is not None for u in np.flatnonzero(left.any(axis=0))), default=np.inf)) for k, x in (self.firsts or {}).items()}
