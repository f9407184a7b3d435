"""Session factory, and shipping this package to Python workers."""

from __future__ import annotations

import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession


def local_session(cores: int = 8, shuffle_partitions: int = 8) -> SparkSession:
    """A local session for tests and benchmarks: UTC, adaptive execution."""
    return (
        SparkSession.builder.master(f"local[{cores}]")
        .config("spark.sql.shuffle.partitions", str(shuffle_partitions))
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.sql.adaptive.enabled", "true")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.driver.memory", "8g")
        .getOrCreate()
    )


def ship_package(spark: SparkSession) -> SparkSession:
    """Give the executors this package, once per application, so that their Python workers import it."""
    sc = spark.sparkContext
    if getattr(sc, "_progagg_shipped", False):
        return spark
    root = Path(__file__).resolve().parent
    out = Path(tempfile.mkdtemp(prefix="progagg-ship-")) / "progagg_package.zip"
    with zipfile.ZipFile(out, "w") as z:
        for p in sorted(root.rglob("*.py")):
            z.write(p, Path("progagg") / p.relative_to(root))
    sc.addPyFile(str(out))
    sc._progagg_shipped = True
    return spark


def scratch_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share, ``spark.checkpoint.dir``; a local session without one gets a temporary folder."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local["):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    own = spark.sparkContext.getCheckpointDir()
    if not own:
        spark.sparkContext.setCheckpointDir("file://" + tempfile.mkdtemp(prefix="progagg-"))
        own = spark.sparkContext.getCheckpointDir()
    return own.rstrip("/")
