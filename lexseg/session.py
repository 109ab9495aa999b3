"""Makes this package importable in Python workers of a session that someone else has started, and settles results."""

from __future__ import annotations

import os
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

ROOT = Path(__file__).resolve().parent.parent
_shipped: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Once per application, send the package to the workers, unless their path has it already."""
    context = spark.sparkContext
    if str(ROOT) in os.environ.get("PYTHONPATH", "").split(os.pathsep) or context.applicationId in _shipped:
        return
    archive = os.path.join(os.path.realpath(tempfile.mkdtemp()), "lexseg_package.zip")
    with zipfile.ZipFile(archive, "w") as packed:
        for path in sorted((ROOT / "lexseg").rglob("*.py")):
            packed.write(path, path.relative_to(ROOT))
    context.addPyFile(archive)
    _shipped.add(context.applicationId)


def shared_folder(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir; one beside the warehouse only where none is named and all run on one machine."""
    shared = spark.conf.get("spark.checkpoint.dir", None)
    if not shared and not spark.sparkContext.master.startswith("local["):
        raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
    return shared or os.path.join(spark.conf.get("spark.sql.warehouse.dir"), "checkpoints")


def settled(df: DataFrame) -> DataFrame:
    """df, computed once and kept in the shared folder."""
    context = df.sparkSession.sparkContext
    if context._jsc.sc().getCheckpointDir().isEmpty():
        context.setCheckpointDir(shared_folder(df.sparkSession))
    return df.checkpoint(eager=True)
