"""Joins whose sides may both be large."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame


def merge_join(left: DataFrame, right: DataFrame, on: list[str] | Column, how: str = "inner") -> DataFrame:
    """A join by sorting both sides, whatever Spark takes their sizes to be.

    Spark guesses a scan's size from its file's: a few numbers of a node table take a hundredth of the memory there that
    they take as rows, so millions of them would be sent through the driver.
    """
    return left.join(right.hint("merge"), on, how)
