"""Session helpers: shipping the package, shared scratch tables."""

from __future__ import annotations

import atexit
import os
import tempfile
import uuid
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

_SHIPPED: set[str] = set()
ARROW_ROWS = "spark.sql.execution.arrow.maxRecordsPerBatch"


def ship_package(spark: SparkSession) -> None:
    """Send the package's sources to the executors, once per application.

    Kernels that run in Python workers are pickled by reference, so the workers
    have to be able to import this package whatever the driver's working folder is. The rows of an Arrow
    batch are lowered from Spark's default for the session, since rows are whole texts; another value is left alone.
    """
    if spark.conf.get(ARROW_ROWS, "10000") == "10000":
        spark.conf.set(ARROW_ROWS, "1024")
    app = spark.sparkContext.applicationId
    if app in _SHIPPED:
        return
    root = Path(__file__).resolve().parent
    handle, path = tempfile.mkstemp(prefix="docsim-", suffix=".zip")
    os.close(handle)
    with zipfile.ZipFile(path, "w") as z:
        for p in sorted(root.rglob("*.py")):
            z.write(p, p.relative_to(root.parent).as_posix())
    spark.sparkContext.addPyFile(path)
    _SHIPPED.add(app)


def scratch_root(spark: SparkSession) -> str:
    """The shared folder that ``spark.checkpoint.dir`` (or the context's checkpoint folder) names.

    Where neither is set, a session that runs in one process (``local``) gets a temporary folder; a cluster raises, since
    executors would not see it.
    """
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if root is None:
        if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        root = "file://" + tempfile.mkdtemp(prefix="docsim-scratch-")
        spark.sparkContext.setCheckpointDir(root)
    return root.rstrip("/")


_WRITTEN: dict[str, list[str]] = {}


def scratch_path(spark: SparkSession, name: str) -> str:
    """A new path in the shared scratch folder, cleared with the others."""
    path = f"{scratch_root(spark)}/docsim-{name}-{uuid.uuid4().hex}"
    app = spark.sparkContext.applicationId
    if app not in _WRITTEN:
        _WRITTEN[app] = []
        atexit.register(_clear_at_exit, spark, app)
    _WRITTEN[app].append(path)
    return path


def write_scratch(df: DataFrame, name: str, *, codec: str = "zstd") -> DataFrame:
    """Write ``df`` as Parquet into the shared scratch folder and read it back.

    This cuts the lineage the way a checkpoint does, keeps columnar pruning for the
    readers, and survives the loss of any executor. What is not dropped before goes when the driver ends, or by
    :func:`clear_scratch`: results are read lazily, so only their user knows when they are done.
    """
    spark = df.sparkSession
    path = scratch_path(spark, name)
    df.write.option("compression", codec).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def _delete(spark: SparkSession, path: str) -> None:
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def drop_scratch(df: DataFrame) -> None:
    """Delete the files behind a table that :func:`write_scratch` returned."""
    for folder in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        _delete(df.sparkSession, folder)


def clear_scratch(spark: SparkSession) -> None:
    """Delete every scratch table of this application. Results that still read from them fail afterwards."""
    written = _WRITTEN.get(spark.sparkContext.applicationId, [])
    while written:
        _delete(spark, written.pop())


def _clear_at_exit(spark: SparkSession, app: str) -> None:
    if spark.sparkContext._jsc is not None and spark.sparkContext.applicationId == app:
        clear_scratch(spark)
