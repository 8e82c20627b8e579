"""Measures of answers: completeness against a truth."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def verify(answers: DataFrame, truth: DataFrame) -> DataFrame:
    """One row ``(answers, truth, missing, extra, recall, precision)``; rows count as often as they occur.

    Both tables need the same columns in the same order.  Of two empty tables recall and precision are 1.
    """
    def size(df: DataFrame, name: str) -> DataFrame:
        return df.agg(F.count("*").alias(name))

    row = size(answers, "answers").crossJoin(size(truth, "truth"))  # single rows
    row = row.crossJoin(size(truth.exceptAll(answers), "missing")).crossJoin(size(answers.exceptAll(truth), "extra"))

    def share(whole: str, wrong: str) -> Column:
        return F.when(F.col(whole) == 0, F.lit(1.0)).otherwise((F.col(whole) - F.col(wrong)) / F.col(whole))

    return row.withColumn("recall", share("truth", "missing")).withColumn("precision", share("answers", "extra"))
