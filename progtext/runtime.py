"""Session helpers shared by every part of the package."""

from __future__ import annotations

import atexit
import contextlib
import os
import shutil
import tempfile
import uuid
import zipfile
from collections.abc import Callable, Iterator
from contextvars import ContextVar

from pyspark.sql import DataFrame, SparkSession

_SHIPPED: set[str] = set()
#: Bytes in an Arrow batch at most, unless the session asks for fewer: four such batches are in flight for each task.
ARROW_BYTES = 4 << 20
_WRITTEN: list[tuple[SparkSession, str]] = []
_SCRATCH: ContextVar[dict[str, SparkSession] | None] = ContextVar("scratch", default=None)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables; any path that Spark can read will do."""
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")


def ensure_checkpoint_dir(spark: SparkSession) -> None:
    """Use the folder the cluster names; choose one only where none is named (tests, one machine)."""
    sc = spark.sparkContext
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        named = spark.conf.get("spark.checkpoint.dir", None)
        sc.setCheckpointDir(named or "/tmp/checkpoints/progtext")


def shared_folder(spark: SparkSession) -> str:
    """The checkpoint folder of this application, which driver and executors share."""
    ensure_checkpoint_dir(spark)
    return spark.sparkContext._jsc.sc().getCheckpointDir().get()


def checkpointed(df: DataFrame) -> DataFrame:
    """Cut the lineage through the shared checkpoint folder, so that a lost executor costs no recomputation."""
    ensure_checkpoint_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def ship_package(spark: SparkSession) -> None:
    """Give executors this package once per application, for clusters on which it isn't installed; bound Arrow batches."""
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    if int(spark._jvm.org.apache.spark.network.util.JavaUtils.byteStringAsBytes(spark.conf.get(key))) > ARROW_BYTES:
        spark.conf.set(key, str(ARROW_BYTES))
    app = spark.sparkContext.applicationId
    if app in _SHIPPED:
        return
    _SHIPPED.add(app)
    root = os.path.dirname(os.path.abspath(__file__))
    folder = tempfile.mkdtemp()
    atexit.register(shutil.rmtree, folder, ignore_errors=True)
    path = os.path.join(folder, "progtext.zip")
    with zipfile.ZipFile(path, "w", zipfile.ZIP_DEFLATED) as z:
        for inner, _, names in os.walk(root):
            for name in names:
                if name.endswith(".py"):
                    full = os.path.join(inner, name)
                    z.write(full, os.path.join("progtext", os.path.relpath(full, root)))
    spark.sparkContext.addPyFile(path)


def written(df: DataFrame, narrow: bool = False) -> DataFrame:
    """Write a table into the shared checkpoint folder and read it again: lineage ends here, compressed on disk.

    ``narrow``: rows of a few numbers, as iterations make them; at most two files for each core of the cluster, however
    many shuffle partitions there are, as a file costs more than what it holds.

    Iterations use this rather than checkpoint(), which hands on the plan's estimated size: joins multiply it, and its
    digits double from round to round until planning stops. The files go when the application ends, or with the ``scratch``
    around them.
    """
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/table-{uuid.uuid4().hex}"
    (df.coalesce(2 * spark.sparkContext.defaultParallelism) if narrow else df).write.parquet(path)
    if not _WRITTEN:
        atexit.register(_remove_written)
    _WRITTEN.append((spark, path))
    if _SCRATCH.get() is not None:
        _SCRATCH.get()[path] = spark
    out = spark.read.schema(df.schema).parquet(path)
    out._written_at = path
    return out


@contextlib.contextmanager
def scratch() -> Iterator[Callable[[DataFrame], DataFrame]]:
    """Removes the tables written inside when it ends, but for those passed to what it gives."""
    tables: dict[str, SparkSession] = {}

    def keep(table: DataFrame) -> DataFrame:
        tables.pop(table._written_at, None)
        return table

    token = _SCRATCH.set(tables)
    try:
        yield keep
    finally:
        _SCRATCH.reset(token)
        for path, spark in tables.items():
            _remove(spark, path)
            _WRITTEN.remove((spark, path))


def _remove(spark: SparkSession, path: str) -> None:
    with contextlib.suppress(Exception):  # the application may have ended before
        jvm, sc = spark._jvm, spark.sparkContext
        target = jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(sc._jsc.hadoopConfiguration()).delete(target, True)


def _remove_written() -> None:
    for spark, path in _WRITTEN:
        _remove(spark, path)
