"""Sessions: the package is sent to the executors once per context, so that Python workers anywhere can import it."""

from __future__ import annotations

import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

_SENT: set[str] = set()


def ship(spark: SparkSession) -> SparkSession:
    """Add the package's sources to the context's Python files, unless this context has them already."""
    app = spark.sparkContext.applicationId
    if app not in _SENT:
        here = Path(__file__).resolve().parent
        if here.is_dir():
            archive = Path(tempfile.mkdtemp(prefix="pathsieve-src-")) / "pathsieve_sources.zip"
            with zipfile.ZipFile(archive, "w", zipfile.ZIP_DEFLATED) as z:
                for p in sorted(here.rglob("*.py")):
                    z.write(p, f"{here.name}/{p.relative_to(here)}")
            spark.sparkContext.addPyFile(str(archive))
        _SENT.add(app)
    return spark


def local(cpus: int | str = "*", partitions: int = 8, memory: str = "8g") -> SparkSession:
    """A session on this machine, for tests and small runs."""
    return (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.driver.memory", memory).config("spark.ui.enabled", "false")
        .config("spark.sql.shuffle.partitions", str(partitions)).config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate())
