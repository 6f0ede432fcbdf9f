"""Stores of the rendered logs, built once a session and table folder, and opened by name."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from .session import shared_folder
from .sources import corpora, store
from .sources.store import Catalog

_OPEN: dict[tuple[str, str, str, str], Catalog] = {}
_RENDERED: dict[tuple[str, str, str], DataFrame] = {}


def lines(spark: SparkSession, sf_dir: str, log: str) -> DataFrame:
    return corpora.CORPORA[log](spark, sf_dir)


def rendered(spark: SparkSession, sf_dir: str, log: str) -> DataFrame:
    """lines() written to the shared folder once a session: they stand in for a log that is read."""
    key = (spark.sparkContext.applicationId, sf_dir, log)
    if key not in _RENDERED:
        shared_folder(spark)
        _RENDERED[key] = lines(spark, sf_dir, log).checkpoint()
    return _RENDERED[key]


def open_store(spark: SparkSession, sf_dir: str, log: str, numeric: str = "int") -> Catalog:
    """The catalog of a log's store; the first call learns from all lines and writes it."""
    key = (spark.sparkContext.applicationId, sf_dir, log, numeric)
    if key not in _OPEN:
        folder = shared_folder(spark)
        rows = rendered(spark, sf_dir, log)
        catalog = store.learn(rows, corpora.TEMPLATES.get(log, ["{text}"]), max_sketches=32)
        _OPEN[key] = store.write(rows, catalog, f"{folder}/store-{uuid.uuid4().hex}/{log}", numeric)
    return _OPEN[key]
