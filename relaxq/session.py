"""Session helpers: shipping this package to the workers, and the shared folder."""

from __future__ import annotations

import atexit
import ctypes
import gc
import os
import shutil
import tempfile
import zipfile
from pathlib import Path

import pyarrow as pa
from pyspark.sql import SparkSession

_shipped: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Send the package to the Python workers once a context, so that kernels import it wherever they run."""
    sc = spark.sparkContext
    if sc.applicationId in _shipped:
        return
    root = Path(__file__).resolve().parent
    fd, path = tempfile.mkstemp(prefix="relaxq-", suffix=".zip")  # the driver serves it from here
    with os.fdopen(fd, "wb") as f, zipfile.ZipFile(f, "w", zipfile.ZIP_DEFLATED) as z:
        for p in sorted(root.rglob("*.py")):
            z.write(p, f"{root.name}/{p.relative_to(root)}")
    sc.addPyFile(path)
    _shipped.add(sc.applicationId)


def shared_dir(spark: SparkSession) -> str:
    """The checkpoint folder of the session. In local mode one of our own stands in where none is set, and goes with the process;
    on a cluster the executors share no folder that we could choose, so it must be set."""
    sc = spark.sparkContext
    found = sc._jsc.sc().getCheckpointDir()
    if found.isEmpty():
        wanted = spark.conf.get("spark.checkpoint.dir", None)
        if wanted is None:
            if not sc.master.startswith("local"):
                raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
            wanted = tempfile.mkdtemp(prefix="relaxq-ckpt-")
            atexit.register(shutil.rmtree, wanted, ignore_errors=True)
        sc.setCheckpointDir(wanted)
        found = sc._jsc.sc().getCheckpointDir()
    return found.get()


def trim() -> None:
    """Give what this process no longer uses back to the system."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    trimmed = getattr(ctypes.CDLL(None), "malloc_trim", None)  # glibc only
    if trimmed is not None:
        trimmed(0)


def release(spark: SparkSession) -> None:
    """Give what the driver no longer uses back to the system: both processes keep freed memory, and the JVM lets go of broadcasts and
    shuffles only once it collects garbage."""
    trim()
    spark.sparkContext._jvm.java.lang.System.gc()
