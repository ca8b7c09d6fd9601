"""Session helpers."""

from __future__ import annotations

import os
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession


def ship(spark: SparkSession) -> None:
    """Send this package's source to the Python workers of ``spark``, once for its context.

    Workers then import it whatever their working directory and path are.
    """
    sc = spark.sparkContext
    if getattr(sc, "_tracemine_shipped", False):
        return
    package = Path(__file__).parent
    archive = os.path.join(tempfile.mkdtemp(prefix="tracemine-"), "tracemine_source.zip")
    with zipfile.ZipFile(archive, "w", zipfile.ZIP_DEFLATED) as z:
        for p in sorted(package.rglob("*.py")):
            z.write(p, Path(package.name) / p.relative_to(package))
    sc.addPyFile(archive)
    sc._tracemine_shipped = True


def cut(df: DataFrame, eager: bool = True) -> DataFrame:
    """``df`` behind a reliable checkpoint in the folder the cluster names."""
    spark = df.sparkSession
    sc = spark.sparkContext
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        named = spark.conf.get("spark.checkpoint.dir", None)
        if named is None:
            if not sc.master.split("[")[0] == "local":
                raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
            named = tempfile.mkdtemp(prefix="checkpoints-")  # one machine, as in tests
        sc.setCheckpointDir(named)
    return df.checkpoint(eager)
