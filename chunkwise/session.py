"""Session helpers: shipping the package to executors, size checks, scratch folders."""

from __future__ import annotations

import tempfile
import uuid
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_shipped: set[str] = set()
BROADCAST_BYTES = 256 << 20


def ship(spark: SparkSession) -> None:
    """Give executors this package, once per application, through the driver's file server."""
    context = spark.sparkContext
    if context.applicationId in _shipped:
        return
    root = Path(__file__).resolve().parent
    target = Path(tempfile.mkdtemp(prefix="chunkwise-")) / f"chunkwise-{uuid.uuid4().hex[:8]}.zip"
    with zipfile.ZipFile(target, "w") as z:
        for p in sorted(root.rglob("*.py")):
            z.write(p, str(p.relative_to(root.parent)))
    context.addPyFile(str(target))
    _shipped.add(context.applicationId)


def estimated_bytes(df: DataFrame) -> int:
    """Catalyst's size estimate of a frame."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def small(df: DataFrame, limit: int = BROADCAST_BYTES) -> DataFrame:
    """A broadcast hint where the estimate stays under the limit; otherwise Spark shuffles."""
    return F.broadcast(df) if estimated_bytes(df) <= limit else df


class Files:
    """Small control files wherever Spark can write, through its own file systems."""

    def __init__(self, spark: SparkSession):
        self.jvm, self.conf = spark._jvm, spark._jsc.hadoopConfiguration()

    def path(self, where: str):
        return self.jvm.org.apache.hadoop.fs.Path(where)

    def system(self, where: str):
        return self.path(where).getFileSystem(self.conf)

    def names(self, folder: str) -> list[str]:
        """Names in a folder, none where it does not exist."""
        fs = self.system(folder)
        return sorted(f.getPath().getName() for f in fs.listStatus(self.path(folder))) if fs.exists(self.path(folder)) else []

    def write(self, where: str, text: str) -> None:
        """Whole or not at all: the file gets its name once it is written."""
        fs, hidden = self.system(where), self.path(f"{where[: where.rindex('/')]}/_{uuid.uuid4().hex}")
        out = fs.create(hidden)
        out.write(bytearray(text.encode()))
        out.close()
        if not fs.rename(hidden, self.path(where)):
            raise OSError(f"cannot name {where}")

    def read(self, where: str) -> str:
        stream = self.system(where).open(self.path(where))
        try:
            return self.jvm.org.apache.commons.io.IOUtils.toString(stream, "UTF-8")
        finally:
            stream.close()

    def delete(self, where: str) -> None:
        self.system(where).delete(self.path(where), True)


def shared_folder(spark: SparkSession, name: str) -> str:
    """A new folder under the session's shared checkpoint folder; a temporary one where none is set, in one process only."""
    holder = spark.sparkContext._jsc.sc()
    if holder.getCheckpointDir().isEmpty():
        named = spark.conf.get("spark.checkpoint.dir", None)
        if named is None and not holder.isLocal():
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        spark.sparkContext.setCheckpointDir(named or tempfile.mkdtemp(prefix="chunkwise-checkpoints-"))
    return f"{holder.getCheckpointDir().get()}/{name}-{uuid.uuid4().hex}"
