"""Items: what a set of actions can make of one value. Their masks carry all interval logic of the search."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass
from itertools import combinations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .influence import InfluenceMatrix

SCHEMA = "item int, feature int, name string, f int, l int, h int, act long, forbid long, actions string"
LITERAL_LIMIT = 14


@dataclass(frozen=True)
class Item:
    """Value ``f`` of feature number ``feature``, moved into l..h by the actions of mask ``act``; any action of mask
    ``forbid`` would widen the range. Two items agree when neither holds an action that the other forbids; a set
    of items keeps its bounds exactly when all pairs agree."""

    id: int
    feature: int
    name: str
    f: int
    l: int  # noqa: E741 - low end, as in the model
    h: int
    act: int
    forbid: int


def _outside(matrix: InfluenceMatrix, feature: str, f: int, lo: int, hi: int) -> int:
    return matrix.mask(e.action for e in matrix.influencing(feature) if e.range_at(f)[0] < lo or e.range_at(f)[1] > hi)


def _canonical(matrix: InfluenceMatrix, feature: str, f: int) -> list[tuple[int, int, int]]:
    """(low, high, mask): for every range that some set reaches, all actions inside it that touch a bound."""
    acting = [(e.action, *e.range_at(f)) for e in matrix.influencing(feature) if e.acts_on(f)]
    found = []
    for lo in sorted({f, *(x[1] for x in acting)}):
        for hi in sorted({f, *(x[2] for x in acting)}):
            members = [x for x in acting if lo <= x[1] and x[2] <= hi and (x[1] == lo or x[2] == hi)]
            if (min([f, *(x[1] for x in members)]), max([f, *(x[2] for x in members)])) == (lo, hi):
                found.append((lo, hi, matrix.mask(x[0] for x in members)))
    return found


def _literal(matrix: InfluenceMatrix, feature: str, f: int) -> list[tuple[int, int, int]]:
    """(low, high, mask): one entry for every distinct bounding set."""
    acting = [e.action for e in matrix.influencing(feature) if e.acts_on(f)]
    if len(acting) > LITERAL_LIMIT:
        raise ValueError(f"{feature}={f}: {len(acting)} actions give too many literal items")
    found = set()
    for k in range(len(acting) + 1):
        for some in combinations(acting, k):
            if matrix.bounding(some, feature, f) == set(some):
                found.add((*matrix.destination_range(some, feature, f), matrix.mask(some)))
    return sorted(found)


def catalogue(matrix: InfluenceMatrix, mode: str = "canonical", order: Sequence[str] | None = None) -> list[Item]:
    """All items, in the order of the features. A range costs a pair of ends, not a subset of actions, in canonical mode."""
    specs = {s.name: s for s in matrix.features}
    make = {"canonical": _canonical, "literal": _literal}[mode]
    out: list[Item] = []
    for k, name in enumerate(order or [s.name for s in matrix.features]):
        for f in range(specs[name].lo, specs[name].hi + 1):
            for lo, hi, act in make(matrix, name, f):
                out.append(Item(len(out), k, name, f, lo, hi, act, _outside(matrix, name, f, lo, hi)))
    return out


def action_text(matrix: InfluenceMatrix, mask: int) -> str:
    return "+".join(sorted(matrix.names(mask))) or "-"


def to_df(spark: SparkSession, items: Sequence[Item], matrix: InfluenceMatrix) -> DataFrame:
    rows = [(i.id, i.feature, i.name, i.f, i.l, i.h, i.act, i.forbid, action_text(matrix, i.act)) for i in items]
    return spark.createDataFrame(rows, SCHEMA)


def item_text(item: Item, matrix: InfluenceMatrix) -> str:
    return f"{item.name}:{item.f}:{item.l}-{item.h}:{action_text(matrix, item.act)}"


def actions_column(matrix: InfluenceMatrix, mask: Column) -> Column:
    """The text of an action mask as an expression: sorted names joined by +, or - for none."""
    names = [F.when(mask.bitwiseAND(F.lit(matrix.bit[a])) != 0, F.lit(a)) for a in sorted(matrix.actions)]
    return F.when(mask == 0, F.lit("-")).otherwise(F.array_join(F.array(*names), "+")) if names else F.lit("-")
