"""Makes sure that Python workers can import this package."""

from __future__ import annotations

import io
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

_done: set[str] = set()


def ensure(spark: SparkSession) -> None:
    """Once an application: ask a worker whether it finds the package, else send it along as a zip file."""
    app = spark.sparkContext.applicationId
    if app in _done:
        return
    _done.add(app)

    def look(batches):
        import importlib.util

        import pyarrow as pa

        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array([importlib.util.find_spec("rankstore") is not None] * b.num_rows)], ["found"])

    if spark.range(1).mapInArrow(look, "found boolean").first()[0]:
        return
    root = Path(__file__).resolve().parent
    held = io.BytesIO()
    with zipfile.ZipFile(held, "w") as z:
        for p in sorted(root.rglob("*.py")):
            z.write(p, p.relative_to(root.parent))
    folder = Path(tempfile.mkdtemp())  # on the driver alone; Spark's own file server passes it on
    (folder / "rankstore.zip").write_bytes(held.getvalue())
    spark.sparkContext.addPyFile(str(folder / "rankstore.zip"))
