"""Getting this code to the workers."""

from __future__ import annotations

import os
import tempfile
import zipfile

from pyspark.sql import SparkSession

ROOT = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))


def ship(spark: SparkSession) -> None:
    """Send the package along as a zip, where workers can't import it from the path or the folder they start in."""
    context = spark.sparkContext
    path = os.environ.get("PYTHONPATH", "").split(os.pathsep)
    if ROOT in path or os.getcwd() == ROOT or getattr(context, "_appprov_shipped", False):
        return
    target = os.path.join(tempfile.mkdtemp(prefix="appprov-zip-"), "appprov.zip")
    with zipfile.ZipFile(target, "w", zipfile.ZIP_DEFLATED) as out:
        for folder, _, names in os.walk(os.path.join(ROOT, "appprov")):
            for n in names:
                if n.endswith(".py"):
                    full = os.path.join(folder, n)
                    out.write(full, os.path.relpath(full, ROOT))
    context.addPyFile(target)  # the driver serves it to the executors
    context._appprov_shipped = True
