"""Sends this package to the Python workers, so that they need no copy of it on their path."""

from __future__ import annotations

import os
import tempfile
import zipfile
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

_SENT: set[str] = set()
BATCH = "spark.sql.execution.arrow.maxRecordsPerBatch"
#: Rows that a function sees at once.
ROWS = 1000


def ship(spark: SparkSession) -> None:
    """Add the package to the files of the session's application, once."""
    sc = spark.sparkContext
    if sc.applicationId in _SENT:
        return
    top = os.path.dirname(os.path.abspath(__file__))
    target = os.path.join(tempfile.mkdtemp(prefix="package-"), "basket_miner.zip")
    with zipfile.ZipFile(target, "w") as z:
        for folder, _, names in os.walk(top):
            for name in names:
                if name.endswith(".py"):
                    path = os.path.join(folder, name)
                    z.write(path, os.path.relpath(path, os.path.dirname(top)))
    sc.addPyFile(target)
    if int(spark.conf.get(BATCH)) > ROWS:  # a batch of long texts should stay a few MB
        spark.conf.set(BATCH, str(ROWS))
    _SENT.add(sc.applicationId)


def map_arrow(df: DataFrame, f: Callable, schema: str) -> DataFrame:
    """df.mapInArrow on workers that have the package, by slices of batches, so that memory stays small."""
    ship(df.sparkSession)

    def sliced(batches):
        for batch in batches:
            for start in range(0, batch.num_rows, ROWS):
                yield batch.slice(start, ROWS)

    return df.mapInArrow(lambda batches: f(sliced(batches)), schema)
