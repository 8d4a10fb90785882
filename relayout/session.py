"""Sessions: what every job needs of one, and the settings of the training loop. Nothing fixed at start is ever changed."""

from __future__ import annotations

import contextlib
import gc
import os
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

_shipped: set[str] = set()


def local_session(cores: str = "*", partitions: int = 8) -> SparkSession:
    """A session for tests and the bench; jobs take whatever session they are given."""
    return (
        SparkSession.builder.master(f"local[{cores}]")
        .config("spark.sql.shuffle.partitions", str(partitions))
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.driver.memory", os.environ.get("RELAYOUT_DRIVER_MEMORY", "6g"))
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )


def ship(spark: SparkSession) -> None:
    """Sends this package to the executors, once an application, so that Python workers can import it wherever they run."""
    context = spark.sparkContext
    if context.applicationId in _shipped:
        return
    root = Path(__file__).resolve().parent
    target = Path(tempfile.mkdtemp(prefix="package-")) / f"{root.name}.zip"
    with zipfile.ZipFile(target, "w", zipfile.ZIP_DEFLATED) as z:
        for f in sorted(root.rglob("*.py")):
            z.write(f, f.relative_to(root.parent))
    context.addPyFile(str(target))
    _shipped.add(context.applicationId)


def tidy(spark: SparkSession) -> None:
    """Lets go of the shuffle files of plans that are no longer held; else they stay until the driver happens to collect its garbage."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def trim() -> None:
    """In a Python worker, gives freed memory back to the system: workers are used again, and what a large task had would stay theirs."""
    import ctypes

    import pyarrow as pa

    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # only where the C library has it
        ctypes.CDLL(None).malloc_trim(0)


def settled(df: DataFrame, held: list[DataFrame]) -> DataFrame:
    """The frame, kept without what it was made from: once it is in the checkpoint folder, ``held`` and all shuffle files behind it go.

    Without such a folder it is only kept.
    """
    df.persist()
    if df.sparkSession.sparkContext.getCheckpointDir() is None:
        return df
    out = df.checkpoint()
    for x in (df, *held):
        x.unpersist()
    held.clear()
    tidy(df.sparkSession)
    return out.persist()


#: The training loop keeps frames in a layout; these keep Spark from dealing them out anew.
TRAINING = {
    "spark.sql.adaptive.enabled": "false",
    "spark.sql.requireAllClusterKeysForCoPartition": "false",
    "spark.sql.requireAllClusterKeysForDistribution": "false",
}


@contextlib.contextmanager
def training_conf(spark: SparkSession):
    """The loop's run-time settings, put back afterwards."""
    before = {k: spark.conf.get(k, None) for k in TRAINING}
    try:
        for k, v in TRAINING.items():
            spark.conf.set(k, v)
        yield spark
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)
