"""Makes this package importable in the Python workers, whatever their path."""

from __future__ import annotations

import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

_ROOT = Path(__file__).resolve().parents[1]
#: Bytes of an Arrow batch that goes to a Python worker, unless the session sets its own: a batch of long texts stays small.
BATCH_BYTES = 4 << 20
_BATCH_CONF = "spark.sql.execution.arrow.maxBytesPerBatch"


def ship(spark: SparkSession) -> None:
    """Send the package's modules to the workers, once a Spark context, and bound the batches that they get."""
    if spark.conf.get(_BATCH_CONF, None) is None:
        spark.conf.set(_BATCH_CONF, str(BATCH_BYTES))
    sc = spark.sparkContext
    if getattr(sc, "_strsim_shipped", False):
        return
    path = Path(tempfile.mkdtemp(prefix="strsim-code-")) / "strsim_code.zip"
    with zipfile.ZipFile(path, "w", zipfile.ZIP_DEFLATED) as z:
        for f in sorted(_ROOT.rglob("*.py")):
            z.write(f, f"{_ROOT.name}/{f.relative_to(_ROOT).as_posix()}")
    sc.addPyFile(str(path))
    sc._strsim_shipped = True
