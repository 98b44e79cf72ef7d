"""Quality classifier: random Fourier features of document statistics, ridge scores from partition-summed normal
equations, isotonic calibration.

The cosine features approximate a Gaussian kernel over standardised statistics. Every labelled row outside the
held-out fold counts: each task adds up its part of the normal equations, and the parts are summed by matrix
row, so what reaches the driver has a fixed size. Calibration pools adjacent violators over a fixed grid of raw
scores. Null and empty texts have statistics too (all zero) and are scored like any other row. Without labelled
rows every score is 0.5. Repeated rows are scored alike, a label that repeats counts as often; ``with_statistics``
keeps extra columns and replaces one named ``stats``. An empty table gives an empty result.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import crc_mod, materialise, release, trimmed

FEATURES, SEED, RIDGE, WIDTH, GRID = 192, 20, 3.0, 2.5, 400
ODD_ENDS = re.compile(rb"[^\sA-Za-z0-9\x80-\xff.,;:?!'\")\]]{2,}(?=\s|$)")
LOUD = re.compile(rb"!{2,}|\?{2,}")
_CLASSES = np.zeros(256, np.int64)
for _k, _chars in enumerate((b"abcdefghijklmnopqrstuvwxyz", b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"0123456789", b" \t", b"\n\r", b".,;:", b"!?", b"#$%&*@^~+=<>|\\/_{}[]", bytes(range(128, 256))), 1):
    _CLASSES[list(_chars)] = _k
STATISTICS = 25


def statistics(text: str | None) -> np.ndarray:
    """Fixed list of statistics of one whole text: lengths on a log scale, shares of kinds of characters, repetition."""
    raw = text.encode("utf-8", "surrogatepass") if text else b""
    if not raw:
        return np.zeros(STATISTICS)
    counts = np.bincount(np.frombuffer(raw, np.uint8), minlength=256)
    kinds = np.bincount(_CLASSES, weights=counts, minlength=10)
    share = kinds / len(raw)
    p = counts[counts > 0] / len(raw)
    words = raw.lower().split()
    n = max(1, len(words))
    sizes = np.fromiter(map(len, words), np.int64, len(words)) if words else np.zeros(1)
    distinct = set(words)
    lines = [x for x in raw.split(b"\n") if x.strip()]
    letters = max(1.0, kinds[1] + kinds[2])
    top = np.sort(np.unique(sizes, return_counts=True)[1])[::-1]
    odd, loud = len(ODD_ENDS.findall(raw)), len(LOUD.findall(raw))
    pairs = set(zip(words, words[1:], strict=False))
    return np.array([
        np.log1p(len(words)), np.log1p(len(raw)), np.log1p(len(lines)), *share[[1, 2, 3, 4, 6, 7, 8, 9, 0]], kinds[2] / letters, -(p * np.log(p)).sum(),
        sizes.mean(), sizes.std(), np.log1p(sizes.max()), len(distinct) / n, len(pairs) / n, 1 - len(set(lines)) / max(1, len(lines)), odd / n, np.sqrt(odd / n), np.sqrt(loud / n), top[0] / n, np.log1p(n / max(1, len(lines))),
    ])


def _basis() -> tuple[np.ndarray, np.ndarray]:
    draw = np.random.default_rng(SEED)
    return draw.normal(0, 1 / WIDTH, (STATISTICS, FEATURES)), draw.uniform(0, 2 * np.pi, FEATURES)


def fourier(stats: np.ndarray, centre: np.ndarray, scale: np.ndarray) -> np.ndarray:
    """Rows of statistics -> cosine features, with the standardised statistics and a constant beside them."""
    turn, phase = _basis()
    z = np.clip((stats - centre) / scale, -6, 6)
    return np.hstack([np.sqrt(2 / FEATURES) * np.cos(z @ turn + phase), z, np.ones((len(z), 1))])


def with_statistics(docs: DataFrame, text: str = "text") -> DataFrame:
    """Replace the text by ``stats`` array<double>; other columns pass through."""
    names = [n for n in docs.columns if n not in (text, "stats")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            got = [statistics(t.as_py()) for t in batch.column(batch.schema.get_field_index(text))]
            yield pa.RecordBatch.from_arrays([batch.column(batch.schema.get_field_index(n)) for n in names] + [pa.array(got, pa.list_(pa.float64()))], [*names, "stats"])

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema.fields if f.name in names)
    return docs.select(*names, text).mapInArrow(trimmed(run), f"{fields}, stats array<double>")


def _matrix(column: pa.Array) -> np.ndarray:
    if not len(column):
        return np.zeros((0, STATISTICS))
    return column.values.to_numpy(zero_copy_only=False)[column.offsets[0].as_py() : column.offsets[-1].as_py()].reshape(len(column), -1)


def _summed(rows: DataFrame, part, width: int) -> np.ndarray:
    """Sum over all tasks of part(stats, y) -> matrix with ``width`` rows, added up row by row on the executors."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = None
        for batch in batches:
            if batch.num_rows:
                got = part(_matrix(batch.column(1)), batch.column(0).to_numpy().astype(float))
                total = got if total is None else total + got
        if total is not None:
            yield pa.RecordBatch.from_arrays([pa.array(range(len(total))), pa.array(list(total), pa.list_(pa.float64()))], ["line", "sums"])

    def add(group: pa.Table) -> pa.Table:
        sums = np.sum([x.values.to_numpy() for x in group.column("sums").combine_chunks()], axis=0)
        return pa.table({"line": group.column("line")[:1], "sums": pa.array([sums], pa.list_(pa.float64()))})

    parts = rows.select("y", "stats").mapInArrow(trimmed(run), "line long, sums array<double>")
    got = parts.groupBy("line").applyInArrow(add, "line long, sums array<double>").toArrow()
    out = np.zeros((width, len(got.column(1)[0]) if len(got) else 1))
    for line, sums in zip(got.column(0).to_pylist(), got.column(1), strict=True):
        out[line] = sums.values.to_numpy()
    return out


def isotonic(total: np.ndarray, good: np.ndarray) -> np.ndarray:
    """Isotonic regression over grid cells by pooling adjacent violators: every cell of a block has the block's mean.
    Empty cells between two blocks lie on the line between them, those outside have the nearest block's mean."""
    blocks: list[list[float]] = []
    for k in np.flatnonzero(total):
        blocks.append([good[k], total[k], k, k])
        while len(blocks) > 1 and blocks[-2][0] * blocks[-1][1] >= blocks[-1][0] * blocks[-2][1]:
            g, t, _, last = blocks.pop()
            blocks[-1] = [blocks[-1][0] + g, blocks[-1][1] + t, blocks[-1][2], last]
    if not blocks:
        return np.full(len(total), 0.5)
    ends = np.array([[b[2], b[3]] for b in blocks]).ravel()
    return np.interp(np.arange(len(total)), ends, np.repeat([b[0] / b[1] for b in blocks], 2))


def cell_of(raw: np.ndarray) -> np.ndarray:
    return np.clip((raw + 0.5) / 2.0 * GRID, 0, GRID - 1).astype(np.int64)


def fit(docs: DataFrame, labels: DataFrame, label: str = "quality") -> dict:
    """Centre and scale of the statistics, ridge weights, calibrated rate of each grid cell."""
    return fit_statistics(with_statistics(docs.select("doc_id", "text")), labels, label)


def fit_statistics(stats: DataFrame, labels: DataFrame, label: str = "quality") -> dict:
    """``fit`` from rows (doc_id, stats)."""
    known = labels.where((crc_mod("doc_id", 5) != 0) & F.col(label).isin(0, 1)).select("doc_id", F.col(label).cast("int").alias("y"))
    rows = materialise(stats.select("doc_id", "stats").join(known, "doc_id").select("y", "stats"), "quality-rows")
    moments = _summed(rows, lambda s, y: np.vstack([np.full(STATISTICS, len(s)), s.sum(0), (s * s).sum(0)]), 3)
    n = moments[0, 0]
    if not n:
        return {"centre": np.zeros(STATISTICS), "scale": np.ones(STATISTICS), "weights": np.zeros(FEATURES + STATISTICS + 1), "rate": np.full(GRID, 0.5)}
    centre = moments[1] / n
    scale = np.sqrt(np.maximum(moments[2] / n - centre**2, 1e-8))
    d = FEATURES + STATISTICS + 1

    def normal(s: np.ndarray, y: np.ndarray) -> np.ndarray:
        x = fourier(s, centre, scale)
        return np.hstack([x.T @ x, (x.T @ y)[:, None]])

    sums = _summed(rows, normal, d)
    weights = np.linalg.solve(sums[:, :d] + RIDGE * np.eye(d), sums[:, d])

    def cells(s: np.ndarray, y: np.ndarray) -> np.ndarray:
        at = cell_of(fourier(s, centre, scale) @ weights)
        return np.vstack([np.bincount(at, minlength=GRID), np.bincount(at, weights=y, minlength=GRID)]).astype(float)

    grid = _summed(rows, cells, 2)
    release(rows)
    return {"centre": centre, "scale": scale, "weights": weights, "rate": isotonic(grid[0], grid[1])}


def predict(docs: DataFrame, model: dict) -> DataFrame:
    """doc_id, held_out, score, predicted for every row."""
    return predict_statistics(with_statistics(docs.select("doc_id", "text")), model)


def predict_statistics(stats: DataFrame, model: dict) -> DataFrame:
    """``predict`` from rows (doc_id, stats)."""
    shared = stats.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for batch in batches:
            rows = _matrix(batch.column(2)).reshape(batch.num_rows, STATISTICS)
            score = m["rate"][cell_of(fourier(rows, m["centre"], m["scale"]) @ m["weights"])]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(score, pa.float64()), pa.array((score >= 0.3).astype(np.int32))], ["doc_id", "held_out", "score", "predicted"])

    slim = stats.select("doc_id", (crc_mod("doc_id", 5) == 0).alias("held_out"), "stats")
    return slim.mapInArrow(trimmed(run), f"doc_id {slim.schema['doc_id'].dataType.simpleString()}, held_out boolean, score double, predicted int")


def digest(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """Statistics of each text are made once and written; fitting and scoring read them."""
    stats = materialise(with_statistics(docs.select("doc_id", "text")), "quality-statistics")
    return predict_statistics(stats, fit_statistics(stats, labels))
