"""Writes as changes of chunks, committed by swapping a manifest version."""

from __future__ import annotations

import hashlib
import random

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..session import Files, small
from ..sources import layout

CHUNK = ["part_id", "chunk_id"]


class WriteRefused(RuntimeError):
    """Copies of a write differ, so that it is not committed."""


class VersionedChunks:
    """Chunk folders plus manifest versions: a version lists, for each chunk, the folder that holds it and what is in it.

    Prepare: write changed chunks to new folders, one for each copy, and compare their contents. Commit:
    write the next manifest version. Readers pin a version, so running queries keep theirs; an interrupted
    write leaves the old version in force.
    """

    def __init__(self, spark: SparkSession, path: str, base: str = "lineorder", clustered: str | None = None, indexed: tuple[str, ...] = ()):
        self.spark, self.path, self.base, self.clustered, self.indexed = spark, path, base, clustered, indexed
        self.files = Files(spark)

    def create(self, df: DataFrame, copies: int = 1) -> int:
        """Write a whole table as the next version, with so many copies."""
        number = self.latest(-1) + 1
        self._prepare(df, number, copies).write.parquet(f"{self.path}/manifest/v{number}")
        return number

    def latest(self, none: int | None = None) -> int:
        """The last version whose manifest is complete."""
        found = [int(n[1:]) for n in self.files.names(f"{self.path}/manifest") if "_SUCCESS" in self.files.names(f"{self.path}/manifest/{n}")]
        if not found and none is None:
            raise LookupError(f"nothing is loaded in {self.path}")
        return max(found, default=none)

    def manifest(self, version: int | None = None) -> DataFrame:
        return self.spark.read.schema(layout.MANIFEST).parquet(f"{self.path}/manifest/v{self.latest() if version is None else version}")

    def digest(self, version: int | None = None) -> str:
        """What all chunks of a version hold, as one string; equal contents in equal chunks give equal digests."""
        rows = self.manifest(version).select(*CHUNK, "rows", "bits", "sums").collect()  # control data: one row per chunk
        return hashlib.sha256(repr(sorted(map(tuple, rows))).encode()).hexdigest()

    def copies(self, version: int | None = None) -> int:
        """How many copies the last write of a version has."""
        folder = max(r["folder"] for r in self.manifest(version).select("folder").distinct().collect())
        return len([n for n in self.files.names(folder[: folder.rindex("/")]) if n.startswith("copy=")])

    def read(self, version: int | None = None, copy: int = 0) -> DataFrame:
        current = self.manifest(version)
        folders = sorted(r["folder"] for r in current.select("folder").distinct().collect())  # one per write, not per row
        out = None
        for f in folders:
            part = self.spark.read.parquet(f.replace("/copy=0", f"/copy={copy}"))
            if len(folders) > 1:
                part = part.join(small(current.where(F.col("folder") == f).select(*CHUNK)), CHUNK, "left_semi")
            out = part if out is None else out.unionByName(part)
        if out is None:
            raise LookupError(f"version {version} has no chunks")
        return out

    def _prepare(self, rows: DataFrame, number: int, copies: int) -> DataFrame:
        """Write the rows' chunks; their manifest, once all copies agree."""
        root = f"{self.path}/data/v{number}"
        layout.write_chunks(rows, f"{root}/copy=0", self.clustered, self.indexed)
        mine = layout.file_manifest(self.spark, f"{root}/copy=0", self.base, self.clustered)
        told = [*CHUNK, "rows", "bits", "sums"]
        for r in range(1, copies):
            layout.write_chunks(self.spark.read.parquet(f"{root}/copy=0"), f"{root}/copy={r}", self.clustered, self.indexed)
            other = layout.file_manifest(self.spark, f"{root}/copy={r}", self.base, self.clustered)
            if not mine.select(*told).exceptAll(other.select(*told)).isEmpty() or mine.count() != other.count():
                raise WriteRefused(f"copy {r} of version {number} differs")
        return mine

    def _replace(self, touched: DataFrame, rows: DataFrame) -> int:
        """New contents of the touched chunks, with as many copies as there were, then the next version."""
        before = self.latest()
        number = before + 1
        if touched.isEmpty():
            self.manifest(before).write.parquet(f"{self.path}/manifest/v{number}")
            return number
        moved = self._prepare(rows, number, self.copies(before))
        kept = self.manifest(before).join(small(touched.distinct()), CHUNK, "left_anti")
        kept.unionByName(moved).write.parquet(f"{self.path}/manifest/v{number}")
        return number

    def delete(self, where: Column) -> int:
        rows = self.read()
        touched = rows.where(where).select(*CHUNK).distinct()
        return self._replace(touched, rows.join(small(touched), CHUNK, "left_semi").where(~F.coalesce(where, F.lit(False))))

    def update(self, where: Column, changes: dict[str, Column]) -> int:
        rows = self.read()
        touched = rows.where(where).select(*CHUNK).distinct()
        mine = rows.join(small(touched), CHUNK, "left_semi")
        return self._replace(touched, mine.withColumns({c: F.when(where, e.cast(mine.schema[c].dataType)).otherwise(F.col(c)) for c, e in changes.items()}))

    def insert(self, new: DataFrame, seed: int) -> int:
        """All new rows into one chunk, picked by the seed."""
        part, chunk = random.Random(seed).choice(sorted((r["part_id"], r["chunk_id"]) for r in self.manifest().select(*CHUNK).collect()))  # control data
        here = (F.col("part_id") == part) & (F.col("chunk_id") == chunk)
        added = new.withColumn("part_id", F.lit(part)).withColumn("chunk_id", F.lit(chunk))
        return self._replace(self.manifest().where(here).select(*CHUNK), self.read().where(here).unionByName(added))


def split_chunks(df: DataFrame, m: int, limit: int) -> DataFrame:
    """Divide chunks of more than limit rows into equal pieces with new numbers; small chunks keep theirs."""
    mine = Window.partitionBy("part_id", "chunk_id")
    place = F.row_number().over(mine.orderBy(*[c for c in df.columns if c not in ("part_id", "chunk_id")]))
    pieces = F.ceil(F.count("*").over(mine) / limit).cast("int")
    numbered = df.withColumn("__pieces", pieces).withColumn("__piece", ((place - 1) % F.col("__pieces")).cast("int"))
    return numbered.withColumn("chunk_id", (F.col("chunk_id") + F.col("__piece") * m).cast("int")).drop("__pieces", "__piece")
