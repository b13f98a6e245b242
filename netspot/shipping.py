"""Ships this package to the executors, so that their Python workers can import it without being installed there."""

from __future__ import annotations

import os
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession


def ship(spark: SparkSession) -> SparkSession:
    """Once per context: a small archive of the package's sources, served by the driver."""
    sc = spark.sparkContext
    if getattr(sc, "_netspot_shipped", False):
        return spark
    here = Path(__file__).parent
    folder = tempfile.mkdtemp(prefix="netspot-")
    archive = os.path.join(folder, "netspot_package.zip")
    with zipfile.ZipFile(archive, "w") as z:
        for p in sorted(here.rglob("*.py")):
            z.write(p, str(p.relative_to(here.parent)))
    sc.addPyFile(archive)
    sc._netspot_shipped = True
    return spark
