"""Partitioning, chunking, chunk files and their manifest."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..session import shared_folder, small

#: Fixed values of the portable multiplicative hash.
HASH_FACTOR, HASH_SPACE = 2654435761, 1 << 32


def portable_part(key: str, n: int) -> Column:
    """Hash partition that SQL engines can recompute exactly."""
    return F.expr(f"cast(((pmod({key}, 2147483648) * {HASH_FACTOR}) % {HASH_SPACE}) * {n} div {HASH_SPACE} as int)")


def with_partition(df: DataFrame, key: str, n: int, fn: str = "portable") -> DataFrame:
    part = portable_part(key, n) if fn == "portable" else F.pmod(F.xxhash64(key), F.lit(n)).cast("int")
    return df.withColumn("part_id", part)


def ranked(df: DataFrame, by: list[str]) -> DataFrame:
    """Adds __rank (from 0) and __size: each row's place among the rows of its part_id, in the order of by, and how many there are.

    Rows are dealt by ranges of the order itself, numbered within their range, and raised by what lies
    before; no task holds a partition. Numbers are fixed by a checkpoint before ranges are counted.
    """
    shared_folder(df.sparkSession, "ranks")
    dealt = df.repartitionByRange("part_id", *by).sortWithinPartitions("part_id", *by).withColumn("__id", F.monotonically_increasing_id())
    dealt = dealt.withColumn("__range", F.shiftrightunsigned("__id", 33)).checkpoint()
    counts = dealt.groupBy("__range", "part_id").agg(F.count("*").alias("n"), F.min("__id").alias("first"))
    mine = Window.partitionBy("part_id").orderBy("__range")  # one row per range and partition that meet
    offsets = counts.select("__range", "part_id", (F.sum("n").over(mine) - F.col("n") - F.col("first")).alias("__shift"), F.sum("n").over(Window.partitionBy("part_id")).alias("__size"))
    placed = dealt.join(small(offsets), ["__range", "part_id"])
    return placed.select(*df.columns, (F.col("__id") + F.col("__shift")).alias("__rank"), "__size")


def with_chunks_round_robin(df: DataFrame, m: int) -> DataFrame:
    """Exact round robin by rank over all columns (rows need not be unique)."""
    out = ranked(df, [c for c in df.columns if c != "part_id"])
    return out.select(*df.columns, (F.col("__rank") % m).cast("int").alias("chunk_id"))


def with_chunks_hashed(df: DataFrame, m: int, columns: list[str]) -> DataFrame:
    """Statistically even chunks without a sort or a shuffle; the form for large tables."""
    return df.withColumn("chunk_id", F.pmod(F.xxhash64(*columns, F.lit(29)), F.lit(m)).cast("int"))


def with_chunks_dealt(df: DataFrame, m: int) -> DataFrame:
    """Round robin in the order in which rows are stored: a count per (input split, partition), then places from each split's offset.

    Sizes of one partition's chunks differ by at most one. Nothing is sorted by value and no row leaves the JVM.
    """
    shared_folder(df.sparkSession, "splits")
    marked = df.withColumn("__id", F.monotonically_increasing_id()).withColumn("__split", F.shiftrightunsigned("__id", 33)).checkpoint()
    counts = marked.groupBy("__split", "part_id").agg(F.count("*").alias("n"))
    before = F.sum("n").over(Window.partitionBy("part_id").orderBy("__split")) - F.col("n")
    offsets = counts.select("__split", "part_id", before.alias("__before"))
    place = F.row_number().over(Window.partitionBy("__split", "part_id").orderBy("__id")) - 1  # one split's rows of one partition
    joined = marked.join(small(offsets), ["__split", "part_id"])
    return joined.select(*df.columns, ((place + F.col("__before")) % m).cast("int").alias("chunk_id"))


def with_chunks_by_range(df: DataFrame, column: str, m: int) -> DataFrame:
    """Chunks as slices of equal row counts along a column, so that range filters skip chunks."""
    out = ranked(df, [column, *[c for c in df.columns if c not in ("part_id", column)]])
    # The first (size mod m) slices have one row more than the others.
    slice_ = F.expr(f"case when __rank < (__size % {m}) * (__size div {m} + 1) then __rank div (__size div {m} + 1) else (__rank - __size % {m}) div greatest(__size div {m}, 1) end")
    return out.select(*df.columns, slice_.cast("int").alias("chunk_id"))


def chunk_name(base: str, part: Column, chunk: Column) -> Column:
    """base.partition.chunk, counted from one."""
    return F.concat_ws(".", F.lit(base), (part + 1).cast("string"), (chunk + 1).cast("string"))


def write_chunks(df: DataFrame, path: str, cluster: str | None = None, indexed: tuple[str, ...] = (), mode: str = "overwrite") -> None:
    """One folder per chunk; rows of a chunk meet in one task and are sorted within it. indexed columns get bloom filters."""
    out = df.repartition("part_id", "chunk_id")
    out = out.sortWithinPartitions("part_id", "chunk_id", cluster) if cluster else out
    writer = out.write.mode(mode).partitionBy("part_id", "chunk_id")
    for c in indexed:
        writer = writer.option(f"parquet.bloom.filter.enabled#{c}", "true")
    writer.parquet(path)


def read_chunks(spark: SparkSession, path: str, wanted: DataFrame | None = None) -> DataFrame:
    """Chunk files; wanted (part_id, chunk_id) rows prune folders dynamically."""
    df = spark.read.parquet(path)
    return df if wanted is None else df.join(small(wanted), ["part_id", "chunk_id"], "left_semi")


def checksum(columns: list[str]) -> list[Column]:
    """Two order-free sums over rows: together with the row count they tell contents apart."""
    h = F.xxhash64(*columns)
    return [F.bit_xor(h).alias("bits"), F.sum(F.shiftright(h, 32)).alias("sums")]


MANIFEST = "part_id int, chunk_id int, name string, folder string, rows long, bytes long, bits long, sums long, min_key long, max_key long"


def file_manifest(spark: SparkSession, path: str, base: str, clustered: str | None = None) -> DataFrame:
    """One row per chunk of chunk files: name, folder, rows, bytes, checksums, and the zone map of the clustered column."""
    df = spark.read.parquet(path)
    zone = F.col(clustered).cast("long") if clustered else F.lit(None).cast("long")
    columns = [c for c in df.columns if c not in ("part_id", "chunk_id")]
    by_file = df.groupBy("part_id", "chunk_id", F.col("_metadata.file_path").alias("file")).agg(F.count("*").alias("rows"), F.max("_metadata.file_size").alias("bytes"), F.min(zone).alias("min_key"), F.max(zone).alias("max_key"), *checksum(columns))
    grouped = by_file.groupBy("part_id", "chunk_id").agg(*[F.sum(c).alias(c) for c in ("rows", "bytes", "sums")], F.bit_xor("bits").alias("bits"), F.min("min_key").alias("min_key"), F.max("max_key").alias("max_key"))
    out = grouped.withColumn("name", chunk_name(base, F.col("part_id"), F.col("chunk_id"))).withColumn("folder", F.lit(path))
    return out.select(*[F.col(c.split()[0]).cast(c.split()[1]) for c in MANIFEST.split(", ")])


def manifest(df: DataFrame, date: str = "lo_datekey", base: str = "lineorder") -> DataFrame:
    """One row per chunk: name, rows and the zone map of the date key."""
    grouped = df.groupBy("part_id", "chunk_id").agg(F.count("*").alias("rows"), F.min(date).alias("min_date"), F.max(date).alias("max_date"))
    return grouped.withColumn("name", chunk_name(base, F.col("part_id"), F.col("chunk_id")))


def value_bytes(df: DataFrame) -> int:
    """Bytes of all values of a frame, read and added up: texts by their length, other types by their width, nulls none."""
    types = df._jdf.schema()
    width = lambda i, c: F.octet_length(c) if types.apply(i).dataType().typeName() in ("string", "binary") else F.when(F.col(c).isNotNull(), types.apply(i).dataType().defaultSize())
    numbered = df.toDF(*[f"c{i}" for i in range(len(df.columns))])
    row = sum((F.coalesce(width(i, c), F.lit(0)).cast("long") for i, c in enumerate(numbered.columns)), F.lit(0))
    return numbered.agg(F.sum(row)).first()[0] or 0


def prune(zones: DataFrame, low: int, high: int) -> DataFrame:
    """Chunks whose zone map meets [low, high]."""
    return zones.where((F.col("max_date") >= low) & (F.col("min_date") <= high))


def suggest_m(bytes_: Column, n: Column, target: int = 256 << 20, least: int = 10, most: int = 100, ceiling: int = 4 << 30, fixed_seconds: float = 0.1, bytes_a_second: float = 200e6, share: float = 0.1) -> Column:
    """Chunks per partition: of the target size, but so few that fixed costs stay under their share, within [least, most].

    More than most only where chunks would pass the ceiling, as a chunk is what a failure costs.
    """
    each = bytes_ / n
    bearable = F.floor(each / F.lit(bytes_a_second * fixed_seconds / share))
    wanted = F.least(F.ceil(each / F.lit(target)), bearable)
    return F.greatest(F.least(F.greatest(wanted, F.lit(least)), F.lit(most)), F.ceil(each / F.lit(ceiling))).cast("long")
