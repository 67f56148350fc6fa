"""All queries of the solver side and their SQL twins, gathered from the query modules; and the package for executors."""

from __future__ import annotations

import functools
import importlib
import tempfile
import zipfile
from collections.abc import Callable
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

MODULES: tuple[str, ...] = ("methods", "known", "experiments", "relational", "streams")


def _modules() -> list:
    return [importlib.import_module(f"solenoid.queries.{m}") for m in MODULES]


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {k: f for m in _modules() for k, f in m.QUERIES.items()}


def oracles() -> dict[str, str]:
    return {k: s for m in _modules() for k, s in m.ORACLES.items()}


def ship(spark: SparkSession) -> None:
    """Sends the package's source to the executors, once for a session: their Python workers need not have it installed."""
    context, root = spark.sparkContext, Path(__file__).resolve().parent
    if getattr(context, "_solenoid_shipped", False) or not root.is_dir():
        return
    path = Path(tempfile.mkdtemp(prefix="solenoid-package-")) / "solenoid.zip"
    with zipfile.ZipFile(path, "w") as out:
        for f in sorted(root.rglob("*.py")):
            out.write(f, f.relative_to(root.parent))
    context.addPyFile(str(path))
    context._solenoid_shipped = True


def shipped(query: Callable) -> Callable:
    """The query, run in a session whose executors have the package."""

    @functools.wraps(query)
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        ship(spark)
        return query(spark, sf_dir)

    return run
