"""Intermediate tables in the cluster's shared folder."""

from __future__ import annotations

import os
import tempfile
import uuid
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession


_SHIPPED: set[str] = set()


def ship_package(spark: SparkSession) -> None:
    """Make this package importable in Python workers; nothing is sent where PYTHONPATH names the repository."""
    root = Path(__file__).resolve().parents[2]
    listed = {os.path.realpath(p) for p in os.environ.get("PYTHONPATH", "").split(os.pathsep) if p}
    app = spark.sparkContext.applicationId
    if str(root) in listed or app in _SHIPPED:
        return
    _SHIPPED.add(app)
    target = os.path.join(tempfile.mkdtemp(prefix="tierules-"), "tierules_pkg.zip")
    with zipfile.ZipFile(target, "w") as z:
        for f in sorted((root / "tierules").rglob("*.py")):
            z.write(f, f.relative_to(root))
    spark.sparkContext.addPyFile(target)


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir of the session; a temporary folder only where a single machine runs all."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        master = spark.sparkContext.master
        if not (master == "local" or master.startswith("local[")):
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="tierules-"))
        found = spark.sparkContext.getCheckpointDir()
    return found.rstrip("/")


def materialize(df: DataFrame, name: str = "wave") -> DataFrame:
    """Write df as Parquet and read it back: lineage ends here, and a lost executor loses nothing."""
    path = f"{shared_dir(df.sparkSession)}/tierules-{name}-{uuid.uuid4().hex}"
    schema = df.schema
    df.write.parquet(path)
    return df.sparkSession.read.schema(schema).parquet(path)
