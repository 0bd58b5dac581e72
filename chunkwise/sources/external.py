"""Bulk import and export, relational sources, and chunk files as a Python data source.

Cases: import_text keeps malformed lines apart and never drops them silently; the relational source
reads one partition where the table is empty or its key is all null; a folder without chunks gives no
rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from urllib.parse import urlparse

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.types import StringType, StructField, StructType

CORRUPT = "_malformed"


def import_text(spark: SparkSession, path: str, schema: str, kind: str = "csv", **options: str) -> tuple[DataFrame, DataFrame]:
    """(rows, rejected) of CSV or JSON lines under a declared schema; rejected holds the lines that do not fit it.

    A record is one line, so that files of any size are split. A CSV line that names the schema's
    columns in order is a header and is skipped. Blank lines are skipped.
    """
    if kind not in ("csv", "json"):
        raise ValueError(f"no text import for {kind!r}")
    typed = StructType.fromDDL(schema)
    names = typed.names
    lines = spark.read.text(path).where("trim(value) <> ''")
    settings = {"mode": "PERMISSIVE", "columnNameOfCorruptRecord": CORRUPT, **options}
    marked = StructType([*typed.fields, StructField(CORRUPT, StringType())])
    if kind == "csv":
        lines = lines.where(F.col("value") != options.get("sep", ",").join(names))
        parsed = F.from_csv("value", ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in marked.fields), settings)
    else:
        parsed = F.from_json("value", marked, settings)
    every = lines.select("value", parsed.alias("row"))
    wrong = F.col(f"row.{CORRUPT}").isNotNull()
    return every.where(~wrong).select(*[F.col(f"row.`{c}`") for c in names]), every.where(wrong).select(F.col("value").alias("line"))


def export_text(df: DataFrame, path: str, kind: str = "csv") -> None:
    """CSV with a header, or JSON lines, as one file per task."""
    writer = df.write.mode("overwrite")
    writer.option("header", "true").csv(path) if kind == "csv" else writer.json(path)


def jdbc(spark: SparkSession, url: str, name: str, key: str, partitions: int = 8, **options: str) -> DataFrame:
    """A table of a relational database, read in ranges of an integer key; filters and columns are pushed into its SQL."""
    whole = spark.read.format("jdbc").options(url=url, dbtable=name, **options)
    low, high = spark.read.format("jdbc").options(url=url, query=f"SELECT MIN({key}) AS LO, MAX({key}) AS HI FROM {name}", **options).load().first()
    if low is None:
        return whole.load()
    return whole.options(partitionColumn=key, lowerBound=str(low), upperBound=str(high + 1), numPartitions=str(partitions)).load()


class ChunkPart(InputPartition):
    def __init__(self, path: str, part: int, chunk: int):
        self.path, self.part, self.chunk = path, part, chunk


class ChunkReader(DataSourceReader):
    """One input partition per chunk folder of those wanted."""

    KEYS = ("part_id", "chunk_id")

    def __init__(self, path: str, schema: StructType, wanted: dict[str, set[int]]):
        self.path, self.names, self.wanted = path, schema.names, wanted

    def partitions(self) -> list[ChunkPart]:
        from pyarrow import fs

        system, root = located(self.path)
        out = []
        for part in system.get_file_info(fs.FileSelector(root, allow_not_found=True)):
            if not part.base_name.startswith("part_id="):
                continue
            for chunk in system.get_file_info(fs.FileSelector(part.path)):
                keys = [int(x.base_name.split("=")[1]) for x in (part, chunk) if "=" in x.base_name]
                if len(keys) == 2 and all(k in self.wanted.get(n, {k}) for n, k in zip(self.KEYS, keys, strict=True)):
                    out.append(ChunkPart(chunk.path, *keys))
        return out

    def read(self, partition: ChunkPart) -> Iterator:
        import pyarrow as pa
        import pyarrow.dataset as ds

        if partition is None:  # no chunk at all
            return
        system, _ = located(self.path)
        own = [n for n in self.names if n not in self.KEYS]
        for batch in ds.dataset(partition.path, filesystem=system, format="parquet").to_batches(columns=own):
            marks = [pa.array([v] * batch.num_rows, pa.int32()) for v in (partition.part, partition.chunk)]
            columns = {**dict(zip(own, batch.columns, strict=True)), **dict(zip(self.KEYS, marks, strict=True))}
            yield pa.RecordBatch.from_arrays([columns[n] for n in self.names], names=self.names)


class ChunkSource(DataSource):
    """Format ``chunked_fact``: option path, the folder of layout.write_chunks; part_id and chunk_id, comma lists that skip folders.

    The lists are options rather than pushed filters, since a reader that pushed filters have narrowed
    stays so for every later plan over the same frame.
    """

    @classmethod
    def name(cls) -> str:
        return "chunked_fact"

    def reader(self, schema: StructType) -> ChunkReader:
        wanted = {k: {int(x) for x in self.options[k].split(",")} for k in ChunkReader.KEYS if self.options.get(k)}
        return ChunkReader(self.options["path"], schema, wanted)


def located(path: str):
    """(file system, path there) of a folder name or URI."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(path) if urlparse(path).scheme else (fs.LocalFileSystem(), path)


def chunk_files(spark: SparkSession, path: str, schema: StructType, parts: tuple[int, ...] = (), chunks: tuple[int, ...] = ()) -> DataFrame:
    """Chunk files read by the Python source, all or those of some partitions and chunks; layout.read_chunks is the JVM-side way, and the faster one."""
    spark.dataSource.register(ChunkSource)
    read = spark.read.format("chunked_fact").schema(schema).option("path", path)
    for name, ids in zip(ChunkReader.KEYS, (parts, chunks), strict=True):
        read = read.option(name, ",".join(map(str, ids))) if ids else read
    return read.load()
