"""Sessions and what the workers need to find this package."""

from __future__ import annotations

import os
import shutil
import tempfile
from pathlib import Path

from pyspark.sql import SparkSession

ROOT = Path(__file__).resolve().parent.parent


def local_session(cores: int | str = 8, memory: str = "4g", **conf: str) -> SparkSession:
    """A local session for tests and benchmarks; a cluster brings its own."""
    builder = SparkSession.builder.master(f"local[{cores}]").config("spark.driver.memory", memory)
    defaults = {"spark.sql.shuffle.partitions": "8", "spark.sql.session.timeZone": "UTC", "spark.ui.enabled": "false", "spark.ui.showConsoleProgress": "false", "spark.sql.adaptive.enabled": "true"}
    for key, value in (defaults | conf).items():
        builder = builder.config(key, value)
    session = builder.getOrCreate()
    session.sparkContext.setLogLevel("ERROR")
    return session


def ship(spark: SparkSession) -> SparkSession:
    """Makes sure that Python workers can import this package: sends it as an archive unless their path already has it."""
    places = [os.path.realpath(p) for p in os.environ.get("PYTHONPATH", "").split(os.pathsep) if p]
    context = spark.sparkContext
    if str(ROOT) in places or getattr(context, "_trigraph_shipped", False):
        return spark
    folder = Path(tempfile.mkdtemp(prefix="trigraph-"))
    shutil.copytree(ROOT / "trigraph", folder / "root" / "trigraph", ignore=shutil.ignore_patterns("__pycache__"))
    context.addPyFile(shutil.make_archive(str(folder / "trigraph"), "zip", folder / "root"))
    context._trigraph_shipped = True
    return spark
