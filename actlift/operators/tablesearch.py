"""Search by feature sets inside a task: one table of counts serves all nodes of a set of features.

A cell is one 64-bit word. For a set of features the rows are counted once by (segments of these features, value of one more
feature, utility); running sums along the segments give the model of every node as sums of a few corners, and its base as one
entry. The rows are passed once for each set of features that has nodes left, not once for each node.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import dataclass

import numpy as np

from .items import Item
from .localsearch import Limits, Search, TopK

#: Entries of a table of counts: a family of nodes that needs more is split. Rows become one over a table of so many keys.
TABLE, MERGE = 1 << 22, 1 << 23
#: Nodes whose children are judged together.
CHUNK = 2048


@dataclass(frozen=True)
class Layout:
    """Where a word holds each feature (0 for missing, else the value and 1) and, lowest, the utility. The first feature is
    highest, so that the features after any one of them and the utility are the low bits."""

    widths: tuple[int, ...]
    shifts: tuple[int, ...]
    u_bits: int
    bits: int

    @classmethod
    def of(cls, items: Sequence[Item], features: int, levels: int) -> Layout:
        widths = tuple(max((i.h for i in items if i.feature == j), default=-1) + 2 for j in range(features))
        u_bits = (levels - 1).bit_length()
        shifts, at = [], u_bits
        for width in reversed(widths):
            shifts.append(at)
            at += (width - 1).bit_length()
        return cls(widths, tuple(reversed(shifts)), u_bits, at)


@dataclass
class Family:
    """The nodes left of one set of features: chosen items (a row each), masks, what they are alive for, optimistic gains; and the
    rows, each with the code of its segments and its utility (``size`` times the levels for rows that no node needs)."""

    features: tuple[int, ...]
    items: np.ndarray
    act: np.ndarray
    forbid: np.ndarray
    alive: list
    bound: np.ndarray | None
    edges: list[np.ndarray]
    key: np.ndarray
    words: np.ndarray
    w: np.ndarray | None

    @property
    def dims(self) -> list[int]:
        return [len(e) - 1 for e in self.edges]

    @property
    def size(self) -> int:
        return int(np.prod(self.dims, dtype=np.int64))


class TableSearch(Search):
    def __init__(self, words: np.ndarray, w: np.ndarray | None, layout: Layout, items: list[Item], texts: list[str], action_names, limits: Limits):
        m = len(layout.widths)
        super().__init__(np.empty((0, m), np.int8), np.empty(0), np.empty(0), items, texts, action_names, limits)
        self.layout, self.words = layout, words
        self.w = None if w is None else w.astype(np.float64)
        field = lambda k: np.array([getattr(i, k) for i in items], np.int64)
        self.f, self.l, self.h = field("f"), field("l"), field("h")
        self.path: list[tuple[int, list[Family]]] = []

    def units(self) -> list[tuple[int, ...]]:
        """Units of work: sets of one and of two features, counted alone, and sets of three with all that lies below."""
        some = [j for j in range(self.features) if self.layout.widths[j] > 1]
        top = len(some) if self.lim.max_length is None else self.lim.max_length
        out = [(a,) for a in some if top >= 1]
        out += [(a, b) for a in some for b in some if a < b and top >= 2]
        return out + [(a, b, c) for a in some for b in some for c in some if a < b < c and top >= 3]

    def cost(self, unit: tuple[int, ...]) -> int:
        """Roughly how many sets of features a unit holds."""
        n = self.features - 1 - unit[-1]
        return 1 if len(unit) < 3 else 1 + n + n * (n - 1) // 2 + n * (n - 1) * (n - 2) // 6

    def run(self, unit: tuple[int, ...], alive: list) -> Iterator[None]:
        """Counts, judges and emits the nodes of a unit; returns to the caller after every set of features."""
        kept = self.tallies, self.best, self.least
        self.tallies, self.best, self.least = {}, TopK(self.lim.top_k, max(self.lim.cutoff, self.best.cutoff)), self.least.copy()
        families = self._prefix(unit[:-1], alive)  # judged again, neither counted nor emitted here
        self.tallies, self.best, self.least = kept
        for family in families:
            child = self.judged(family, unit[-1], quiet=True)
            yield
            if child is not None and len(unit) >= 3:
                for one in self.families(family, unit[-1], child):
                    yield from self.below(one)

    def _prefix(self, features: tuple[int, ...], alive: list) -> list[Family]:
        """The families of the first features of a unit; those of the unit before are used again where they are the same."""
        if not self.path or self.path[0][0] != -1:
            one = np.zeros(1, np.int64)
            root = Family((), np.empty((1, 0), np.int64), one, one, [None if a is None else a[None] for a in alive], None, [], (self.words & ((1 << self.layout.u_bits) - 1)).astype(np.int32), self.words, self.w)
            self.path = [(-1, [root])]
        same = 1
        while same < len(self.path) and same <= len(features) and self.path[same][0] == features[same - 1]:
            same += 1
        del self.path[same:]
        for j in features[same - 1 :]:
            made = []
            for family in self.path[-1][1]:
                if (child := self.judged(family, j, quiet=True)) is not None:
                    made += self.families(family, j, child)
            self.path.append((j, made))
        return self.path[-1][1]

    def below(self, family: Family) -> Iterator[None]:
        """All nodes below those of a family."""
        for j in range(family.features[-1] + 1, self.features):
            child = self.judged(family, j) if self.layout.widths[j] > 1 else None
            yield
            if child is not None:
                for one in self.families(family, j, child):
                    yield from self.below(one)

    # --- counting ---

    def counted(self, family: Family, j: int) -> np.ndarray:
        """Rows of the family by code, value of feature ``j`` (missing left out) and utility."""
        width, r, lay = self.layout.widths[j], self.lim.levels, self.layout
        size = family.size * r * width
        out, block, value = np.zeros(size, np.int64), max(1 << 17, 2 * size), (1 << (width - 1).bit_length()) - 1
        for a in range(0, len(family.key), block):
            code = (family.words[a : a + block] >> lay.shifts[j]) & value
            code += family.key[a : a + block] * np.int32(width)
            out += np.bincount(code, weights=None if family.w is None else family.w[a : a + block], minlength=size)[:size].astype(np.int64)
        return np.ascontiguousarray(np.swapaxes(out.reshape(*family.dims, r, width)[..., 1:], -1, -2))

    def judged(self, family: Family, j: int, quiet: bool = False) -> tuple | None:
        """Judges the children of a family's nodes for one more feature; the nodes that are worth expanding. ``quiet``: other tasks
        hold the same family, so what is cut of it late is not tallied."""
        lim, level = self.lim, len(family.features) + 1
        if lim.top_k and lim.prune_topk and family.bound is not None:
            late = [None if a is None else a & (family.bound < self.best.cutoff - 1e-12)[:, None] for a in family.alive]
            if any(x is not None and x.any() for x in late):  # the list has grown since the nodes were judged
                for x, a, where in zip(late, family.alive, self._wheres(), strict=True):
                    if x is not None:
                        if not quiet:
                            self.note(level - 1, 6, where, x.sum(axis=(0, 2)))
                        a &= ~x
        some = np.zeros(len(family.act), bool)
        for a in family.alive:
            some |= False if a is None else a.any(axis=(1, 2))
        a, b = self.first_item[j], self.first_item[j + 1]
        if not some.any() or a == b:
            return None
        counts = self.counted(family, j)
        lo, hi, at = self.places(family)
        sums, fixed = self.running(counts, lo, hi)
        flat, shape = counts.reshape(family.size, *counts.shape[-2:]), counts.shape[-2:]
        own = np.zeros(len(family.act), np.int64)
        for axis, d in enumerate(family.dims):
            own = own * d + at[:, axis]
        out = []
        for nodes in np.array_split(np.flatnonzero(some), -(-int(some.sum()) // CHUNK)):
            valid = ((self.act[None, a:b] & family.forbid[nodes, None]) == 0) & ((self.forbid[None, a:b] & family.act[nodes, None]) == 0)
            x, item = np.nonzero(valid)
            if not len(x):
                continue
            x, item = nodes[x], item + a
            bases = flat[own[x], self.f[item]]
            if lim.prune_support:
                enough = bases >= max(1, lim.min_base)
                keep = np.zeros(len(x), bool)
                for live in family.alive:
                    keep |= False if live is None else (live[x] & enough[:, None]).any(axis=(1, 2))
                for live, where in zip(family.alive, self._wheres(), strict=True):
                    if live is not None and not keep.all():
                        lost = live[x[~keep]].sum(axis=(0, 2))
                        self.note(level, 0, where, lost)
                        self.note(level, 3, where, lost)
                x, item, bases = x[keep], item[keep], bases[keep]
                if not len(x):
                    continue
            used, place = np.unique(x, return_inverse=True)
            model = self.corners(sums, fixed, family.dims, lo[used], hi[used]).reshape(len(used), *shape)
            upto = np.zeros((len(used), shape[0] + 1, shape[1]), np.int64)
            np.cumsum(model, axis=1, out=upto[:, 1:])
            hists = upto[place, self.h[item] + 1] - upto[place, self.l[item]]
            acts, alive = family.act[x] | self.act[item], [None if live is None else live[x] for live in family.alive]
            text = lambda k: ";".join([self.texts[i] for i in family.items[x[k]]] + [self.texts[item[k]]])  # noqa: B023, E731
            judged, bound = self.judge(level, hists, bases, acts, alive, text)
            live = np.zeros(len(x), bool)
            for one in judged:
                live |= False if one is None else one.any(axis=(1, 2))
            if live.any():
                x, item = x[live], item[live]
                out.append((np.c_[family.items[x], item], acts[live], family.forbid[x] | self.forbid[item], [None if one is None else one[live] for one in judged], bound[live]))
        if not out or j + 1 >= self.features or (lim.max_length is not None and level >= lim.max_length):
            return None
        items, acts, forbid, alive, bound = zip(*out, strict=True)
        alive = [None if one[0] is None else np.concatenate(one) for one in zip(*alive, strict=True)]
        for one, where in zip(alive, self._wheres(), strict=True):
            if one is not None:
                self.note(level, 1, where, one.sum(axis=(0, 2)))
        return np.concatenate(items), np.concatenate(acts), np.concatenate(forbid), alive, np.concatenate(bound)

    def _wheres(self) -> list[slice]:
        out, at = [], 0
        for setting in self.settings:
            out.append(slice(at, at + len(setting.gains)))
            at += len(setting.gains)
        return out

    def places(self, family: Family) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Per node and axis: first segment of the range, the segment after its last, and the segment of the base."""
        lo, hi, at = (np.empty(family.items.shape, np.int64) for _ in range(3))
        for axis, edges in enumerate(family.edges):
            items = family.items[:, axis]
            lo[:, axis], hi[:, axis], at[:, axis] = np.searchsorted(edges, self.l[items]), np.searchsorted(edges, self.h[items] + 1), np.searchsorted(edges, self.f[items])
        return lo, hi, at

    def running(self, counts: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, list[bool]]:
        """Running sums along every axis on which some node holds more than one segment (``fixed`` tells the others)."""
        fixed = [bool((hi[:, axis] - lo[:, axis] == 1).all()) for axis in range(lo.shape[1])]
        dims = counts.shape[: len(fixed)]
        out = np.zeros([*(d + (not one) for d, one in zip(dims, fixed, strict=True)), *counts.shape[len(fixed) :]], np.int64)
        out[tuple(slice(0 if one else 1, None) for one in fixed)] = counts
        for axis, one in enumerate(fixed):
            if not one:
                np.cumsum(out, axis=axis, out=out)
        return out.reshape(-1, int(np.prod(counts.shape[len(fixed) :]))), fixed

    def corners(self, sums: np.ndarray, fixed: list[bool], dims: list[int], lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        """Counts in the box of each node, as sums and differences at its corners."""
        places = [(np.zeros(len(lo), np.int64), 1)]
        for axis, one in enumerate(fixed):
            ends = ((lo[:, axis], 1),) if one else ((hi[:, axis], 1), (lo[:, axis], -1))
            d = dims[axis] + (not one)
            places = [(x * d + e, s * t) for x, s in places for e, t in ends]
        out = sums[places[0][0]]
        for x, sign in places[1:]:
            if sign > 0:
                out += sums[x]
            else:
                out -= sums[x]
        return out

    # --- from a family to those below ---

    def families(self, family: Family, j: int, child: tuple) -> Iterator[Family]:
        """The nodes of one feature more, with the rows that they need; several families where one table would be too large."""
        items, act, forbid, alive, bound = child
        edges = []
        for axis in range(items.shape[1]):
            one = np.unique(items[:, axis])
            edges.append(np.unique(np.r_[self.l[one], self.h[one] + 1, self.f[one], self.f[one] + 1]))
        per = max(self.layout.widths[j + 1 :], default=1) * self.lim.levels
        if len(items) > 1 and per * float(np.prod([float(len(e)) for e in edges])) > TABLE:
            order = np.lexsort(items.T[::-1])
            for part in np.array_split(order, 2):
                yield from self.families(family, j, (items[part], act[part], forbid[part], [None if a is None else a[part] for a in alive], bound[part]))
            return
        key, words, w = self.rows(family, j, edges)
        yield Family((*family.features, j), items, act, forbid, alive, bound, edges, key, words, w)

    def rows(self, family: Family, j: int, edges: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray | None]:
        """The rows of a family by the new segments; those that fall in no segment of some feature go, and rows that agree in
        all that is left become one where that halves them."""
        width, lay = self.layout.widths[j], self.layout
        r, size = self.lim.levels, int(np.prod([len(e) - 1 for e in edges], dtype=np.int64))
        code, lost = np.zeros(1, np.int64), np.zeros(1, bool)
        for new, value in zip(edges, [e[:-1] for e in family.edges], strict=False):
            at = np.searchsorted(new, value, side="right") - 1
            gone = (at < 0) | (at >= len(new) - 1)
            code = (code[:, None] * (len(new) - 1) + np.where(gone, 0, at)).ravel()
            lost = (lost[:, None] | gone).ravel()
        at = np.searchsorted(edges[-1], np.arange(-1, width - 1), side="right") - 1
        gone = (at < 0) | (at >= len(edges[-1]) - 1)
        code = (code[:, None, None] * (len(edges[-1]) - 1) + np.where(gone, 0, at)) * r + np.arange(r)[:, None]
        table = np.r_[np.where(lost[:, None, None] | gone, size * r, code).ravel(), np.full(width, size * r)].astype(np.int32)
        key, block, value = np.empty(len(family.key), np.int32), 1 << 18, (1 << (width - 1).bit_length()) - 1
        for a in range(0, len(key), block):
            part = (family.words[a : a + block] >> lay.shifts[j]) & value
            part += family.key[a : a + block] * np.int32(width)
            key[a : a + block] = table[part]
        words, w = family.words, family.w
        inside = key < size * r
        if np.count_nonzero(inside) < 0.85 * len(key):
            key, words, w = key[inside], words[inside], None if w is None else w[inside]
        left = lay.shifts[j] - lay.u_bits
        keys = (size * r) << left
        if keys <= min(MERGE, len(key) // 2):
            low = (1 << left) - 1
            counts, block = np.zeros(keys), max(1 << 19, keys)
            for a in range(0, len(key), block):
                part = (key[a : a + block].astype(np.int64) << left) | ((words[a : a + block] >> lay.u_bits) & low)
                counts += np.bincount(part, weights=None if w is None else w[a : a + block], minlength=keys)[:keys]
            some = np.flatnonzero(counts)
            key, words, w = (some >> left).astype(np.int32), (some & low) << lay.u_bits, counts[some]
        return key, words, w
