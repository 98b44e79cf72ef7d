"""The SQL surface: expressions and a table function over a matrix."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from ..operators import items as item_ops
from ..operators.influence import InfluenceMatrix


def register_items(spark: SparkSession, matrix: InfluenceMatrix, name: str = "item_catalogue") -> None:
    """SELECT * FROM <name>('canonical'): the items of a matrix as a table function."""

    @udtf(returnType="name string, f int, l int, h int, act long, actions string")
    class Items:
        def eval(self, mode: str):
            for i in item_ops.catalogue(matrix, mode):
                yield i.name, i.f, i.l, i.h, i.act, item_ops.action_text(matrix, i.act)

    spark.udtf.register(name, Items)


def items_of(spark: SparkSession, matrix: InfluenceMatrix, mode: str = "canonical") -> DataFrame:
    register_items(spark, matrix)
    return spark.sql(f"SELECT * FROM item_catalogue('{mode}')")


def register_functions(spark: SparkSession) -> None:
    """SQL functions (no Python in the plan): ends of a single action's range, and the mean of the mu best of a histogram."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION range_low(f INT, a INT, b INT) RETURNS INT RETURN CASE WHEN a > b AND f BETWEEN b AND a THEN b ELSE f END")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION range_high(f INT, a INT, b INT) RETURNS INT RETURN CASE WHEN a < b AND f BETWEEN a AND b THEN b ELSE f END")
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION top_mu_mean(hist ARRAY<BIGINT>, mu BIGINT) RETURNS DOUBLE RETURN "
        "aggregate(reverse(sequence(0, size(hist) - 1)), named_struct('need', mu, 'total', 0L), "
        "(s, v) -> named_struct('need', s.need - least(s.need, hist[v]), 'total', s.total + v * least(s.need, hist[v])), s -> s.total / CAST(mu AS DOUBLE))"
    )
