"""Session helpers: shared folder, written tables, code for the workers."""

from __future__ import annotations

import atexit
import os
import shutil
import tempfile
import uuid
import zipfile
from collections.abc import Callable
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_SHIPPED: set[str] = set()
_TABLES: dict[tuple, str] = {}


def ship(spark: SparkSession) -> None:
    """Send this package to the Python workers, once per application."""
    app = spark.sparkContext.applicationId
    if app in _SHIPPED:
        return
    top = Path(__file__).resolve().parent
    target = Path(tempfile.mkdtemp(prefix="ship-")) / "walkcluster_code.zip"
    with zipfile.ZipFile(target, "w", zipfile.ZIP_DEFLATED) as z:
        for p in sorted(top.rglob("*.py")):
            z.write(p, p.relative_to(top.parent))
    spark.sparkContext.addPyFile(str(target))
    _SHIPPED.add(app)


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir; a local folder where it is unset and Spark runs in one process (tests)."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root and not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
        raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
    if not root:
        root = f"file://{tempfile.gettempdir()}/walkcluster-shared-{os.getpid()}"
        atexit.register(shutil.rmtree, root.removeprefix("file://"), ignore_errors=True)
        spark.sparkContext.setCheckpointDir(root)
        spark.conf.set("spark.checkpoint.dir", root)
    return root.rstrip("/")


def fresh_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/tables/{name}-{uuid.uuid4().hex}"


#: Shuffle files of a write go when it ends; Spark keeps them until the driver collects its garbage.
_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def save(df: DataFrame, path: str, mode: str = "errorifexists", partition: str | None = None, **options: str) -> None:
    """Write Parquet files, and let the shuffle files of the plan go with the end of the write."""
    spark = df.sparkSession
    before = spark.conf.get(_CLEANUP, None)
    spark.conf.set(_CLEANUP, "true")
    try:
        writer = df.write.mode(mode).options(**{"compression": "zstd"} | options)
        (writer.partitionBy(partition) if partition else writer).parquet(path)
    finally:
        if before is None:
            spark.conf.unset(_CLEANUP)
        else:
            spark.conf.set(_CLEANUP, before)


def written(df: DataFrame, name: str = "step") -> DataFrame:
    """Cut lineage by a table in the shared folder; it survives the loss of executors."""
    path = fresh_path(df.sparkSession, name)
    save(df, path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._wc_path = path
    return out


def written_in_turns(df: DataFrame, key: str, make: Callable[[DataFrame], DataFrame], name: str = "step", turns: int = 4) -> DataFrame:
    """written(make(df)) by shares of the keys, so that only a share of the rows lies in shuffle files at a time. make keeps keys apart."""
    path = fresh_path(df.sparkSession, name)
    for turn in range(turns):
        share = make(df.where(F.pmod(F.xxhash64(key, F.lit(turns)), F.lit(turns)) == turn))
        save(share, path, mode="append")
    out = df.sparkSession.read.schema(share.schema).parquet(path)
    out._wc_path = path
    return out


def drop_written(df: DataFrame) -> None:
    """Delete a written table that no later plan reads."""
    path = getattr(df, "_wc_path", None)
    if path:
        drop_path(df.sparkSession, path)


def drop_path(spark: SparkSession, path: str) -> None:
    """Delete a folder of files that no later plan reads."""
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)


def once(spark: SparkSession, key: tuple, make) -> DataFrame:
    """The table of a key, made and written the first time an application asks for it."""
    full = (spark.sparkContext.applicationId, *key)
    if full not in _TABLES:
        df = make()
        path = fresh_path(spark, "-".join(str(k).replace("/", "_") for k in key[-2:]))
        save(df, path)
        _TABLES[full] = path
    return spark.read.parquet(_TABLES[full])
