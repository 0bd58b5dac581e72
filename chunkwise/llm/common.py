"""Helpers shared by the training-data operators."""

from __future__ import annotations

import contextlib
import tempfile
import uuid
from collections.abc import Iterator

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Fixed value: the word separators of every operator here (space and the five ASCII control blanks).
WORD_PATTERN = r"[^\x20\x09-\x0D]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
LOWER_BYTES = bytes.maketrans(UPPER.encode(), LOWER.encode())


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The shared folder of the session's checkpoints; a temporary one only where none is set, in one process (tests)."""
    holder = spark.sparkContext._jsc.sc()
    if holder.getCheckpointDir().isEmpty():
        named = spark.conf.get("spark.checkpoint.dir", None)
        if named is None and not holder.isLocal():
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        spark.sparkContext.setCheckpointDir(named or tempfile.mkdtemp(prefix="chunkwise-checkpoints-"))
    return holder.getCheckpointDir().get()


def small(df: DataFrame, limit: int) -> DataFrame:
    """A broadcast hint where Catalyst's size estimate stays under the limit; otherwise both sides are shuffled."""
    return F.broadcast(df) if int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())) <= limit else df


def scratch(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def remove(spark: SparkSession, path: str) -> None:
    """Delete a scratch folder that nothing reads any more."""
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def cut(df: DataFrame) -> DataFrame:
    """Materialise in the shared checkpoint folder, so that a lost executor costs no recomputation."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def cut_by(df: DataFrame, key: str, parts: int) -> DataFrame:
    """As cut, dealt by a key; frames that were dealt alike meet on it without another shuffle.

    Adaptive execution, which would hide how the rows are dealt, is off meanwhile.
    """
    with setting(df.sparkSession, "spark.sql.adaptive.enabled", "false"):
        return cut(df.repartition(parts, key))


@contextlib.contextmanager
def setting(spark: SparkSession, name: str, value: str) -> Iterator[None]:
    before = spark.conf.get(name, None)
    spark.conf.set(name, value)
    try:
        yield
    finally:
        spark.conf.unset(name) if before is None else spark.conf.set(name, before)


def dropping_shuffles(spark: SparkSession) -> contextlib.AbstractContextManager[None]:
    """Frames made inside drop their shuffle files as soon as the action that wrote them ends.

    For chains of checkpointed steps, whose shuffles nothing reads again.
    """
    return setting(spark, "spark.sql.classic.shuffleDependency.fileCleanup.enabled", "true")


def numbered(df: DataFrame) -> tuple[DataFrame, dict[str, str]]:
    """df under numbered column names, which no helper column can clash with, and the number of each name."""
    names = {c: f"__c{i}" for i, c in enumerate(df.columns)}
    return df.toDF(*names.values()), names


def renamed(names: dict[str, str], but: tuple[str, ...] = ()) -> list[Column]:
    """The numbered columns under their own names again, except those listed."""
    return [F.col(v).alias(c) for c, v in names.items() if c not in but]


def ascii_lower(text: Column) -> Column:
    return F.translate(text, UPPER, LOWER)


def words(text: Column) -> Column:
    """Non-blank words in order, repeats kept; null gives an empty array."""
    return F.filter(F.split(F.coalesce(text, F.lit("")), r"[\x20\x09-\x0D]+"), lambda w: w != "")


def fold(key: Column, modulus: int) -> Column:
    """crc32 of a key's decimal text, modulo a number; a null key counts as the empty text."""
    return F.crc32(F.coalesce(key.cast("string"), F.lit("")).cast("binary")) % F.lit(modulus)


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """Connected components of (u, v) long edges: rows (node, root), root the smallest node reachable.

    Alternates the two star contractions until no edge moves; every node ends one edge from its root.
    No step gathers a component anywhere: hubs only ever meet as join keys, which AQE splits.
    """
    spark = edges.sparkSession
    current = cut(edges.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct())
    seen = None
    for _ in range(max_rounds):
        mark = tuple(current.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
        if mark == seen or not mark[0]:
            break
        seen = mark
        both = current.unionByName(current.select(F.col("v").alias("u"), F.col("u").alias("v")))
        lowest = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(lowest, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        parent = large.groupBy("u").agg(F.min("v").alias("m"))
        moved = large.join(parent, "u")
        small = moved.select(F.greatest("v", "m").alias("u"), F.least("v", "m").alias("v")).unionByName(moved.select("u", F.col("m").alias("v")))
        current = cut(small.where("u <> v").distinct())
    else:
        raise RuntimeError("components did not settle")
    rooted = current.groupBy(F.col("u").alias("node")).agg(F.min("v").alias("root"))
    return rooted.unionByName(rooted.select(F.col("root").alias("node"), "root").distinct())
