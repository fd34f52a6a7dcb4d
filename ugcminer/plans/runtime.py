"""What every plan needs from the session: shipped code, a shared scratch folder, materialised tables."""

from __future__ import annotations

import atexit
import os
import re
import tempfile
import uuid
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

_PACKAGE = Path(__file__).resolve().parents[1]
_scratch: dict[str, list[str]] = {}


def ship(spark: SparkSession) -> None:
    """Send this package to the executors once per application, so kernels are imported there by name."""
    sc = spark.sparkContext
    key = f"_ugcminer_shipped_{sc.applicationId}"
    if getattr(sc, "_ugcminer_shipped", None) == key:
        return
    target = Path(tempfile.mkdtemp(prefix="ugcminer-")) / "ugcminer_src.zip"
    with zipfile.ZipFile(target, "w") as z:
        for p in sorted(_PACKAGE.rglob("*.py")):
            z.write(p, p.relative_to(_PACKAGE.parent))
    sc.addPyFile(str(target))
    sc._ugcminer_shipped = key


def scratch_root(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``; a local one only for a local master without it."""
    shared = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not shared:
        if not re.match(r"local(\[|$)", spark.sparkContext.master):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        shared = f"file://{os.path.join(tempfile.gettempdir(), 'checkpoints')}"
    if spark.sparkContext._jsc.sc().getCheckpointDir().isEmpty():
        spark.sparkContext.setCheckpointDir(shared)
    return shared.rstrip("/")


def materialise(df: DataFrame, tag: str = "query", sort: list[str] | None = None) -> DataFrame:
    """Write ``df`` to the shared scratch folder and read it back: cuts lineage, survives lost executors.

    ``tag`` groups tables for :func:`release`. Files left at exit are deleted.
    """
    spark = df.sparkSession
    path = f"{scratch_root(spark)}/ugcminer-{uuid.uuid4().hex}"
    out = df.sortWithinPartitions(*sort) if sort else df
    out.write.option("compression", "zstd").parquet(path)
    if not _scratch:
        atexit.register(_forget)
    _scratch.setdefault(tag, []).append(path)
    return spark.read.schema(df.schema).parquet(path)


def release(spark: SparkSession, tag: str) -> None:
    """Delete the scratch tables of ``tag``; call it only when nothing lazily reads them any more."""
    jvm, conf = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    for path in _scratch.pop(tag, []):
        p = jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(conf).delete(p, True)


def _forget() -> None:
    spark = SparkSession.getActiveSession()
    if spark is None:
        return
    for tag in list(_scratch):
        try:
            release(spark, tag)
        except Exception:  # the JVM may be gone already; the folder is scratch space
            return


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
