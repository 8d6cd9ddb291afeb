"""Sends the package to the executors, which need not have it installed or be started in its folder."""

from __future__ import annotations

import atexit
import os
import shutil
import tempfile
import zipfile

from pyspark.sql import SparkSession

import walkprox

_sent: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Once for each application: the package's modules as an archive that the driver serves to Python workers.

    Needed only where executors neither have the package installed nor find it on their path.
    """
    sc = spark.sparkContext
    if sc.applicationId in _sent:
        return
    top = os.path.dirname(os.path.abspath(walkprox.__file__))
    # Spark reads the archive whenever an executor joins, so it stays as long as the driver
    place = tempfile.mkdtemp(prefix="walkprox-package-")
    atexit.register(shutil.rmtree, place, ignore_errors=True)
    path = os.path.join(place, "walkprox_package.zip")
    with zipfile.ZipFile(path, "w", zipfile.ZIP_DEFLATED) as out:
        for folder, _, names in os.walk(top):
            for name in sorted(names):
                if name.endswith(".py"):
                    full = os.path.join(folder, name)
                    out.write(full, os.path.relpath(full, os.path.dirname(top)))
    sc.addPyFile(path)
    _sent.add(sc.applicationId)
