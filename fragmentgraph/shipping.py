"""Gives the package to Python workers that cannot import it from the driver's path."""

from __future__ import annotations

import hashlib
import os
import tempfile
import zipfile
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

_ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
_shipped: set[str] = set()


def _files() -> list[str]:
    out = [f for f in ("corpus_pipeline.py",) if os.path.exists(f"{_ROOT}/{f}")]
    for folder, _, names in os.walk(f"{_ROOT}/fragmentgraph"):
        out += [os.path.relpath(f"{folder}/{n}", _ROOT) for n in names if n.endswith(".py")]
    return sorted(out)


def ship(spark: SparkSession) -> None:
    """Add the package to the session's Python files, once for each application."""
    app = spark.sparkContext.applicationId
    if app in _shipped:
        return
    files = _files()
    digest = hashlib.sha256()
    for f in files:
        digest.update(f.encode() + open(f"{_ROOT}/{f}", "rb").read())
    path = f"{tempfile.mkdtemp(prefix='fragmentgraph-')}/fragmentgraph-{digest.hexdigest()[:12]}.zip"
    with zipfile.ZipFile(path, "w", zipfile.ZIP_DEFLATED) as z:
        for f in files:
            z.write(f"{_ROOT}/{f}", f)
    spark.sparkContext.addPyFile(path)
    _shipped.add(app)


def shipped(fn: Callable[[SparkSession, str], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        ship(spark)
        return fn(spark, sf_dir)

    run.__name__, run.__doc__ = getattr(fn, "__name__", "query"), fn.__doc__
    return run
