"""Send this package to the executors, for sessions whose Python workers cannot import it by themselves."""

from __future__ import annotations

import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession


def ship(spark: SparkSession) -> None:
    """Once per context: Spark's own file server hands a zip of the package to every executor."""
    context, home = spark.sparkContext, Path(__file__).parent
    if getattr(context, "_recurra_shipped", False):
        return
    where = Path(tempfile.mkdtemp(prefix="recurra-ship-")) / "recurra_package.zip"
    with zipfile.ZipFile(where, "w") as out:
        for path in sorted(home.rglob("*.py")):
            out.write(path, path.relative_to(home.parent))
    context.addPyFile(str(where))
    context._recurra_shipped = True
