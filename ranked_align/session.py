"""Session helpers: sends the package's code to the executors of a running session."""

from __future__ import annotations

import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

_shipped: dict[str, bool] = {}


def ship(spark: SparkSession) -> SparkSession:
    """Make this package importable in Python workers, once for each application.

    The driver serves one small zip file; nothing is expected on the executors' disks.
    """
    app = spark.sparkContext.applicationId
    if app not in _shipped:
        root = Path(__file__).resolve().parent
        target = Path(tempfile.mkdtemp(prefix="package-")) / f"{root.name}.zip"
        with zipfile.ZipFile(target, "w") as z:
            for path in sorted(root.rglob("*.py")):
                z.write(path, path.relative_to(root.parent))
        spark.sparkContext.addPyFile(str(target))
        _shipped[app] = True
    return spark


def checkpointed(df):
    """Cut the lineage through the folder that the cluster names in spark.checkpoint.dir; a folder of the warehouse where none is set."""
    spark = df.sparkSession
    if spark.sparkContext._jsc.sc().getCheckpointDir().isEmpty():
        spark.sparkContext.setCheckpointDir(spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_checkpoints")
    return df.checkpoint()
