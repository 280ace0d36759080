"""Session plumbing shared by every operator: shared scratch folder, lineage cuts, shipping the package."""

from __future__ import annotations

import atexit
import contextlib
import os
import shutil
import tempfile
import uuid
import zipfile

from pyspark.sql import DataFrame, SparkSession

BATCH_BYTES = 8 << 20
_LOCAL: dict[str, str] = {}
_CLEANED: set[str] = set()
_SCOPES: list[list[str]] = []


def checkpoint_root(spark: SparkSession) -> str:
    """The folder named by spark.checkpoint.dir, which driver and executors share.

    Where the session does not name one, a temporary folder of this machine stands in, and only on a local master.
    """
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    app = spark.sparkContext.applicationId
    if app not in _LOCAL:
        path = tempfile.mkdtemp(prefix="closurelake-")
        atexit.register(shutil.rmtree, path, ignore_errors=True)
        _LOCAL[app] = f"file://{path}"
        spark.sparkContext.setCheckpointDir(_LOCAL[app])
    return _LOCAL[app]


def scratch(spark: SparkSession, name: str) -> str:
    """A fresh URI under the shared folder; what is left under it goes when the session's process ends."""
    app = spark.sparkContext.applicationId
    home = f"{checkpoint_root(spark)}/closurelake/{app}"
    if app not in _CLEANED:
        _CLEANED.add(app)
        atexit.register(_clean, spark, home)
    return f"{home}/{name}-{uuid.uuid4().hex}"


def _clean(spark: SparkSession, home: str) -> None:
    with contextlib.suppress(Exception):  # the JVM may be gone
        discard(spark, home)


def discard(spark: SparkSession, path: str) -> None:
    """Delete a scratch folder through Hadoop's file system API, whatever store it is in."""
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


@contextlib.contextmanager
def temporary(spark: SparkSession):
    """What is materialized inside is deleted at the end, but for what has a scope of its own."""
    own: list[str] = []
    _SCOPES.append(own)
    try:
        yield
    finally:
        _SCOPES.remove(own)
        for path in own:
            discard(spark, path)


def scope() -> list[str]:
    """What ends with the innermost ``temporary``; outside of any, what stays as long as the session."""
    return _SCOPES[-1] if _SCOPES else []


class Version:
    """A written table with several readers; the writer that replaces it deletes it."""

    def __init__(self, spark: SparkSession, name: str, own: list[str]):
        self.spark, self.path, self.own = spark, scratch(spark, name), own
        own.append(self.path)

    def discard(self) -> None:
        discard(self.spark, self.path)
        if self.path in self.own:
            self.own.remove(self.path)


def materialize(df: DataFrame, name: str, partition: str | None = None, own: list[str] | None = None) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: cuts the lineage and survives lost executors.

    ``own``: the scope that it ends with, instead of the innermost.
    """
    path = scratch(df.sparkSession, name)
    writer = df.write.partitionBy(partition) if partition else df.write
    writer.parquet(path)
    (scope() if own is None else own).append(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._scratch = path
    return out


def superseded(*frames: DataFrame | None) -> None:
    """Delete what ``materialize`` wrote for these, now that nothing reads it any more."""
    for df in frames:
        path = getattr(df, "_scratch", None)
        if path:
            discard(df.sparkSession, path)
            for own in _SCOPES:
                if path in own:
                    own.remove(path)


def shuffle_width(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def ship_package(spark: SparkSession) -> None:
    """Send this package to the executors once a session, so that Python workers can import it anywhere.

    Also bounds the batches that go to them: texts are long, and a batch is held by the JVM and by the worker at once.
    """
    sc = spark.sparkContext
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(BATCH_BYTES))
    if getattr(sc, "_closurelake_shipped", False):
        return
    root = os.path.dirname(os.path.abspath(__file__))
    folder = tempfile.mkdtemp(prefix="closurelake-zip-")
    atexit.register(shutil.rmtree, folder, ignore_errors=True)
    target = os.path.join(folder, "closurelake_pkg.zip")
    with zipfile.ZipFile(target, "w") as z:
        for at, _, names in os.walk(root):
            for n in names:
                if n.endswith(".py"):
                    full = os.path.join(at, n)
                    z.write(full, os.path.join("closurelake", os.path.relpath(full, root)))
    sc.addPyFile(target)
    sc._closurelake_shipped = True


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
