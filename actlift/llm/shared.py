"""Helpers that the corpus operators share: word tokens, stable hashes, spans; scratch tables are the library's."""

from __future__ import annotations

import ctypes
import functools
import sys
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.scratch import path as scratch_path  # noqa: F401
from ..sources.scratch import release  # noqa: F401
from ..sources.scratch import written as materialise  # noqa: F401


def unused(df: DataFrame, name: str) -> str:
    """``name``, or the first longer form of it that no column of the table bears (case aside)."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def let(value: Column, body) -> Column:
    """``body(value)`` with ``value`` evaluated once, also where body uses it many times or inside a lambda."""
    return F.element_at(F.transform(F.array(value), body), 1)


def prefix_sums(xs: Column, block: int = 128) -> Column:
    """Inclusive running sums of an array<int>, in blocks so that long arrays stay near-linear."""

    def inner(one: Column) -> Column:
        return F.transform(one, lambda _, i: F.aggregate(F.slice(one, F.lit(1), i + 1), F.lit(0), lambda a, y: a + y))

    def glue(runs: Column) -> Column:
        def shifted(totals: Column) -> Column:
            def one_block(run: Column, k: Column) -> Column:
                before = F.when(k > 0, F.aggregate(F.slice(totals, F.lit(1), k), F.lit(0), lambda a, y: a + y)).otherwise(F.lit(0))
                return let(before, lambda off: F.transform(run, lambda v: v + off))

            return F.flatten(F.transform(runs, one_block))

        return let(F.transform(runs, lambda run: F.element_at(run, -1)), shifted)

    def cut(whole: Column) -> Column:
        starts = F.sequence(F.lit(0), ((F.size(whole) - 1) / block).cast("int"))
        return let(F.transform(starts, lambda k: inner(F.slice(whole, k * block + 1, F.lit(block)))), glue)

    return F.when(F.size(xs) > 0, let(xs, cut)).otherwise(F.array().cast("array<int>"))


def regex_spans(text: Column, pattern: str) -> Column:
    """All leftmost non-overlapping matches as array<struct<s int, e int, m string>> in code points, JVM-side.

    The text between matches (split) and the matches themselves (extract) alternate, so the running
    sums of their lengths are the positions: linear in the text, without a position function.
    """

    def placed(found: Column) -> Column:
        gaps = F.transform(F.split(text, pattern, -1), lambda x: F.length(x))

        def with_gaps(gap: Column) -> Column:
            steps = F.transform(found, lambda _, i: F.get(gap, i) + F.when(i > 0, F.length(F.get(found, i - 1))).otherwise(F.lit(0)))
            return let(prefix_sums(steps), lambda at: F.transform(found, lambda m, i: F.struct(F.get(at, i).alias("s"), (F.get(at, i) + F.length(m)).alias("e"), m.alias("m"))))

        return let(gaps, with_gaps)

    none = F.array().cast("array<struct<s:int,e:int,m:string>>")
    return F.when(text.rlike(pattern), let(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), placed)).otherwise(none)


def cut_spans(text: Column, spans: Column) -> Column:
    """The text with every span of array<struct<s, e, kind>> (by start) replaced by its kind in angle brackets; a span
    that begins inside an earlier one is cut with it."""

    def cut(acc: Column, x: Column) -> Column:
        before = F.substring(text, acc["at"] + 1, F.greatest(x["s"] - acc["at"], F.lit(0)))
        longer = F.struct(x["e"].alias("at"), F.concat(acc["parts"], F.array(before, F.concat(F.lit("<"), x["kind"], F.lit(">")))).alias("parts"))
        inside = F.struct(F.greatest(acc["at"], x["e"]).alias("at"), acc["parts"].alias("parts"))
        return F.when(x["s"] < acc["at"], inside).otherwise(longer)

    start = F.struct(F.lit(0).alias("at"), F.array().cast("array<string>").alias("parts"))
    return F.aggregate(spans, start, cut, lambda acc: F.concat(F.array_join(acc["parts"], ""), F.substring(text, acc["at"] + 1, F.length(text))))


#: Rows that the JVM hands a Python worker at once.
BATCH_ROWS = 1_000


def bounded_batches(spark: SparkSession) -> None:
    """Lets the session hand at most ``BATCH_ROWS`` rows to a Python worker at once; a smaller setting stays. Each batch of
    whole texts is held by the JVM outside its heap, and by the worker twice, whatever the size of the table."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    now = int(spark.conf.get(key))
    if now <= 0 or now > BATCH_ROWS:
        spark.conf.set(key, str(BATCH_ROWS))


def trimmed(run):
    """A task function whose worker gives its memory back when the task ends: workers live on between tasks, and what
    they keep counts against the executor."""

    @functools.wraps(run)
    def whole(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from run(batches)
        pa.default_memory_pool().release_unused()
        if sys.platform == "linux":
            ctypes.CDLL(None).malloc_trim(0)

    return whole


class WordHashes(dict):
    """bytes -> stable 64-bit hash, remembered; bounded, so that a task's memory does not grow with its words."""

    LIMIT = 150_000

    def __missing__(self, word: bytes) -> int:
        if len(self) >= self.LIMIT:
            self.clear()
        value = self[word] = xxhash.xxh3_64_intdigest(word)
        return value


def ascii_words(text: str | None) -> list[bytes]:
    """Words ``[^\\x20\\x09-\\x0D]+`` of the text with A-Z lower-cased (bytes methods touch ASCII only)."""
    return text.encode("utf-8", "surrogatepass").lower().split() if text else []


def mix64(x: np.ndarray) -> np.ndarray:
    """Finaliser of splitmix64 over uint64 (a bijection)."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def word_hashes(words: list[bytes], memo: WordHashes) -> np.ndarray:
    return np.fromiter(map(memo.__getitem__, words), dtype=np.uint64, count=len(words))


def rolling(hashes: np.ndarray, width: int) -> np.ndarray:
    """Hash of every window of ``width`` words: odd multipliers by place, then the finaliser."""
    n = len(hashes) - width + 1
    if n <= 0:
        return np.empty(0, np.uint64)
    total = np.zeros(n, np.uint64)
    step = 0x9E3779B97F4A7C15
    for k in range(width):
        total = mix64(total + hashes[k : k + n] * np.uint64((step * (2 * k + 1)) % 2**64 | 1))
    return total


def shingle_set(words: list[bytes], memo: WordHashes, width: int = 5) -> np.ndarray:
    """Sorted distinct hashes of the word shingles; fewer words than ``width``: the whole sequence as one."""
    if not words:
        return np.empty(0, np.uint64)
    hashes = word_hashes(words, memo)
    return np.unique(rolling(hashes, min(width, len(words))))


def crc_mod(column: str, modulus: int) -> Column:
    """crc32 of the id as text, modulo: the documented fold rule. A null id counts as remainder 0 of the text ''."""
    return F.crc32(F.coalesce(F.col(column).cast("string"), F.lit("")).cast("binary")) % modulus
