"""What bounds a worker's memory in the pipeline, and the work of a search in the impact index."""

from __future__ import annotations

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline as cp
from actlift.llm import shared, topk

KEY = "spark.sql.execution.arrow.maxRecordsPerBatch"


@pytest.mark.parametrize("stage", [f for _, f in cp.STAGES])
def test_every_stage_bounds_the_rows_that_a_worker_gets_at_once(spark, stage):
    before = spark.conf.get(KEY)
    try:
        spark.conf.set(KEY, "10000")
        stage(spark, spark.read.parquet("/root/testdata/sf0.001/documents.parquet").limit(0), "/root/testdata/sf0.001")
        sizes = spark.range(5000, numPartitions=1).mapInArrow(lambda bs: bs, "id long")
        seen = spark.sparkContext.accumulator(0)

        def most(batches):
            for b in batches:
                seen.add(b.num_rows > shared.BATCH_ROWS)
                yield b

        assert sizes.mapInArrow(most, "id long").agg(F.count("*")).first()[0] == 5000
        assert seen.value == 0
        spark.conf.set(KEY, "7")
        shared.bounded_batches(spark)
        assert spark.conf.get(KEY) == "7"
    finally:
        spark.conf.set(KEY, before)


@pytest.mark.parametrize("scale", [1.0, 1e3, 1e5])
def test_a_search_ranks_only_where_it_may_stop_and_is_exact(monkeypatch, scale):
    r, calls, real = np.random.default_rng(2), [], np.partition
    x = topk.whole(r.normal(size=(600, 64)) * scale)
    index = topk.ImpactIndex(x)
    monkeypatch.setattr(topk.np, "partition", lambda *a: calls.append(1) or real(*a))
    for q in range(0, 600, 60):
        rows, scores = index.search(x[q], 5, np.array([q]))
        plain = x.astype(np.int64) @ x[q].astype(np.int64)
        plain[q] = -(2**62)
        best = np.lexsort((np.arange(600), -plain))[:5]
        assert set(best) <= set(rows.tolist())
        assert (scores == plain[rows]).all()
    rounds = -(-64 * (topk.LEVELS - 1) // topk.ROUND)
    assert len(calls) < 10 * rounds * 3 // 4  # each round asked before
