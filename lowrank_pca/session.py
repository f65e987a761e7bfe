"""Getting the package to the workers of a session that was started elsewhere."""

from __future__ import annotations

import os
import tempfile
import uuid
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

_shipped: set[str] = set()


def ship(spark: SparkSession) -> SparkSession:
    """Gives the workers this package, once per application, so that functions of its modules can run there."""
    sc = spark.sparkContext
    if sc.applicationId not in _shipped:
        root = Path(__file__).resolve().parent
        path = os.path.join(os.path.realpath(tempfile.mkdtemp()), f"{root.name}.zip")
        with zipfile.ZipFile(path, "w") as z:
            for f in sorted(root.rglob("*.py")):
                z.write(f, f.relative_to(root.parent))
        sc.addPyFile(path)
        _shipped.add(sc.applicationId)
    return spark


def scratch(spark: SparkSession) -> str:
    """A fresh path in the folder that driver and executors share; a temporary one only where Spark runs locally."""
    base = spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
    if not base and not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return f"{base or os.path.join(tempfile.gettempdir(), 'lowrank-scratch')}/{uuid.uuid4().hex}"


def written(df):
    """``df`` as a table in the shared folder, read back: cuts the lineage."""
    path = scratch(df.sparkSession)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out.written_at = path
    return out


def released(*frames) -> None:
    """Gives up what ``persist`` or ``written`` keeps of frames that nothing reads any more."""
    for df in frames:
        if df.is_cached:
            df.unpersist()
    dropped(*frames)


def _at(spark: SparkSession, path: str):
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    return where, where.getFileSystem(spark._jsc.hadoopConfiguration())


def size_of(df) -> int:
    """Bytes of the files of a ``written`` table."""
    where, fs = _at(df.sparkSession, df.written_at)
    return fs.getContentSummary(where).getLength()


def dropped(*frames) -> None:
    """Deletes ``written`` tables that nothing reads any more; other frames are left alone."""
    for df in frames:
        if path := getattr(df, "written_at", None):
            where, fs = _at(df.sparkSession, path)
            fs.delete(where, True)
