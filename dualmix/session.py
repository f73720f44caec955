"""Sessions: settings for local work, and the package on executors."""

from __future__ import annotations

import os
import tempfile
import zipfile

from pyspark.sql import SparkSession

_SENT: set[str] = set()


def local(cpus: int | str = "*", memory: str = "8g", **conf: object) -> SparkSession:
    """A session on this machine for tests and benches."""
    b = SparkSession.builder.master(f"local[{cpus}]").appName("dualmix").config("spark.driver.memory", memory)
    settings = {"spark.sql.shuffle.partitions": 8, "spark.sql.session.timeZone": "UTC", "spark.ui.enabled": "false", "spark.sql.execution.arrow.pyspark.enabled": "true"} | conf
    for k, v in settings.items():
        b = b.config(k, v)
    return b.getOrCreate()


def ship(spark: SparkSession) -> SparkSession:
    """Send this package to the executors of ``spark``, once an application, so that they can import it wherever it lies."""
    app = spark.sparkContext.applicationId
    if app not in _SENT:
        _SENT.add(app)
        root = os.path.dirname(os.path.abspath(__file__))
        path = os.path.join(tempfile.mkdtemp(prefix="dualmix-"), "dualmix_code.zip")
        with zipfile.ZipFile(path, "w", zipfile.ZIP_DEFLATED) as z:
            for folder, _, names in os.walk(root):
                for n in names:
                    if n.endswith(".py"):
                        full = os.path.join(folder, n)
                        z.write(full, os.path.join("dualmix", os.path.relpath(full, root)))
        spark.sparkContext.addPyFile(path)
    return spark
