"""Brute force: search in raw lines. The exact answer to every full-text count."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def run(lines: DataFrame, keyword: str, ignore_case: bool = False) -> DataFrame:
    line, text = (F.lower("line"), keyword.lower()) if ignore_case else (F.col("line"), keyword)
    return lines.where(F.contains(line, F.lit(text.strip("*"))))
