"""Python workers need this package wherever they run; it need not be installed there."""

from __future__ import annotations

import os
import tempfile
import zipfile

from pyspark.sql import SparkSession


def ship(spark: SparkSession) -> None:
    """Give Python workers this package, once per Spark context, as a zip that the
    driver serves."""
    sc = spark.sparkContext
    if getattr(sc, "_rangecube_shipped", False):
        return
    here = os.path.dirname(os.path.abspath(__file__))
    out = os.path.join(tempfile.mkdtemp(prefix="rangecube-"), "rangecube.zip")
    with zipfile.ZipFile(out, "w") as z:
        for top, _, names in os.walk(here):
            for n in sorted(names):
                if n.endswith(".py"):
                    full = os.path.join(top, n)
                    z.write(full, os.path.relpath(full, os.path.dirname(here)))
    sc.addPyFile(out)
    sc._rangecube_shipped = True
