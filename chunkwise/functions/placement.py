"""Where copies of partitions live, and what their loss means; all frames here have one row per partition copy or worker."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def ring(spark: SparkSession, n: int, k: int, direction: int = 1) -> DataFrame:
    """Copy r of partition p on worker p + direction * r, around a ring."""
    if not 0 <= k < n:
        raise ValueError("0 <= k < n")
    parts = spark.range(n).select(F.col("id").cast("int").alias("part_id"), F.explode(F.sequence(F.lit(0), F.lit(k))).alias("copy"))
    return parts.withColumn("worker", F.pmod(F.col("part_id") + F.col("copy") * direction, F.lit(n)).cast("int")).withColumn("is_primary", F.col("copy") == 0)


def mirrored(spark: SparkSession, n: int) -> DataFrame:
    """Pairs of workers hold each other's partition (n even)."""
    parts = spark.range(n).select(F.col("id").cast("int").alias("part_id"), F.explode(F.sequence(F.lit(0), F.lit(1))).alias("copy"))
    partner = F.col("part_id").bitwiseXOR(F.lit(1))
    return parts.withColumn("worker", F.when(F.col("copy") == 0, F.col("part_id")).otherwise(partner).cast("int")).withColumn("is_primary", F.col("copy") == 0)


def availability(placement: DataFrame, down: list[int]) -> DataFrame:
    """Per partition, the holders still up, and whether it is available."""
    alive = F.count_if(~F.col("worker").isin(down) if down else F.lit(True))
    return placement.groupBy("part_id").agg(alive.alias("holders_up")).withColumn("available", F.col("holders_up") > 0)


def shared_domain_risk(placement: DataFrame, domains: DataFrame) -> DataFrame:
    """Partitions with two copies in one failure domain; domains: (worker, domain)."""
    joined = placement.join(F.broadcast(domains), "worker").groupBy("part_id").agg(F.count("*").alias("copies"), F.countDistinct("domain").alias("domains"))
    return joined.where("domains < copies")


def survival(hours: Column, mean_hours: float, n: int) -> Column:
    """Chance that none of n machines fails within some hours, one failure each in mean_hours."""
    return F.pow(1 - hours / F.lit(mean_hours), F.lit(n))


def partition_loss(p: Column, k: Column) -> Column:
    return F.pow(p, k + 1)


def failure_rates(attempts: DataFrame, failed: Column, *by: Column) -> DataFrame:
    """Share p of attempts that failed, in all or by columns; null where there are none."""
    counted = attempts.groupBy(*by).agg(F.count_if(failed).alias("failed"), F.count("*").alias("attempts"))
    return counted.withColumn("p", F.col("failed") / F.nullif(F.col("attempts"), F.lit(0)))


def any_loss_exact(spark: SparkSession, n: int, k: int, p: float | DataFrame) -> DataFrame:
    """Chance that some partition of a ring loses all holders, by enumeration of worker sets (small n); p may be a frame of rates."""
    rates = p if isinstance(p, DataFrame) else spark.range(1).select(F.lit(p).alias("p"))
    sets = spark.range(1 << n).crossJoin(F.broadcast(rates.select("p")))
    lost = F.lit(False)
    for i in range(n):
        mask = sum(1 << ((i + r) % n) for r in range(k + 1))
        lost = lost | (F.col("id").bitwiseAND(F.lit(mask)) == mask)
    chance = F.pow("p", F.bit_count("id")) * F.pow(1 - F.col("p"), n - F.bit_count("id"))
    summed = sets.groupBy("p").agg(F.round(F.sum(chance * lost.cast("double")), 12).alias("any_loss"))
    return summed.select("any_loss", F.lit(n).alias("n"), F.lit(k).alias("k"), "p")


def any_loss(n: int, k: int, p: float) -> float:
    """The same by a run-length recursion: no k+1 consecutive workers down, around the ring."""
    if k + 1 > n:
        return 0.0
    q, safe = 1 - p, 0.0
    # Condition on the run of down workers that begins the ring, then on a linear stretch after the first up worker.
    for lead in range(min(k, n) + 1):
        if lead == n:
            safe += p**n
            break
        state = [0.0] * (k + 1)
        state[0] = p**lead * q
        for _ in range(n - lead - 1):
            state = [q * sum(state), *[p * x for x in state[:-1]]]
        safe += sum(x for run, x in enumerate(state) if run + lead <= k)
    return 1 - safe


def ring_lower_bound(spark: SparkSession, work: list[float], speed: list[float], k: int) -> DataFrame:
    """Least finish time on a ring: over arcs of partitions, work over the speed of the workers that hold any of them."""
    n = len(work)
    rows = spark.createDataFrame([(i, float(work[i]), float(speed[i])) for i in range(n)], "i int, work double, speed double")
    twice = rows.unionByName(rows.withColumn("i", F.col("i") + n))
    arcs = rows.select("i", F.explode(F.sequence(F.lit(1), F.lit(n))).alias("size"))
    a = arcs.alias("a").join(F.broadcast(twice).alias("b"), (F.col("b.i") >= F.col("a.i")) & (F.col("b.i") < F.col("a.i") + F.least(F.col("a.size") + k, F.lit(n))))
    bounds = a.groupBy("a.i", "a.size").agg(F.sum(F.when(F.col("b.i") < F.col("a.i") + F.col("a.size"), F.col("b.work"))).alias("w"), F.sum("b.speed").alias("v"))
    return bounds.agg(F.max(F.when(F.col("v") > 0, F.col("w") / F.col("v")).otherwise(F.lit(float("inf")))).alias("bound"))


def least_finish(work: list[float], speed: list[float], k: int) -> float | None:
    """The same bound from plain numbers; None where some partition has no live holder."""
    n, worst = len(work), 0.0
    for i in range(n):
        for size in range(1, n + 1):
            power = sum(speed[(i + j) % n] for j in range(min(size + k, n)))
            if not power:
                return None
            worst = max(worst, sum(work[(i + j) % n] for j in range(size)) / power)
    return worst


def bytes_per_worker(placement: DataFrame, manifest: DataFrame, dimension_bytes: int) -> DataFrame:
    """Per worker, the bytes of the chunk files it holds copies of, and with the dimensions replicated to it."""
    sizes = manifest.groupBy("part_id").agg(F.sum("bytes").alias("bytes"))
    held = placement.join(F.broadcast(sizes), "part_id").groupBy("worker").agg(F.sum("bytes").alias("fact_bytes"))  # one row per partition
    return held.withColumn("all_bytes", F.col("fact_bytes") + F.lit(dimension_bytes))


def queue_loads(placement: DataFrame, queues: DataFrame) -> DataFrame:
    """Per worker, the jobs left in all queues it can see; queues: (part_id, remaining)."""
    return placement.join(F.broadcast(queues), "part_id").groupBy("worker").agg(F.sum("remaining").alias("load"))


def lqf_choice(placement: DataFrame, queues: DataFrame, worker: int) -> DataFrame:
    seen = placement.where(F.col("worker") == worker).join(F.broadcast(queues), "part_id").where("remaining > 0")
    return seen.withColumn("own", F.when(F.col("is_primary"), 0).otherwise(1)).orderBy(F.desc("remaining"), "own", "part_id").limit(1).select("part_id", "remaining")


def majorization_options(placement: DataFrame, queues: DataFrame, worker: int) -> DataFrame:
    """For each queue the worker sees: the load vector after one job of it, largest first."""
    loads = queue_loads(placement, queues)
    options = placement.where(F.col("worker") == worker).join(F.broadcast(queues), "part_id").where("remaining > 0").select(F.col("part_id").alias("option"), "is_primary")
    holds = placement.select(F.col("part_id").alias("option"), F.col("worker").alias("holder")).groupBy("option").agg(F.collect_set("holder").alias("holders"))
    table = options.join(holds, "option").join(F.broadcast(loads))  # a handful of workers each
    after = F.col("load") - F.when(F.array_contains("holders", F.col("worker")), 1).otherwise(0)
    return table.groupBy("option", "is_primary").agg(F.sort_array(F.collect_list(after), asc=False).alias("vector"))


def majorization_choice(placement: DataFrame, queues: DataFrame, worker: int) -> DataFrame:
    own = F.when(F.col("is_primary"), 0).otherwise(1)
    return majorization_options(placement, queues, worker).orderBy("vector", own, "option").limit(1).select(F.col("option").alias("part_id"), F.array_join(F.transform("vector", lambda x: x.cast("string")), ",").alias("vector"))


def share_over_time(trace: DataFrame, width: float) -> DataFrame:
    """Each worker's part of all busy time, by time slot."""
    slots = trace.select("scenario_id", "worker", "start", "finish", F.explode(F.sequence(F.floor(F.col("start") / width).cast("int"), F.floor(F.col("finish") / width).cast("int"))).alias("slot"))
    busy = F.greatest(F.least(F.col("finish"), (F.col("slot") + 1) * width) - F.greatest(F.col("start"), F.col("slot") * width), F.lit(0.0))
    summed = slots.groupBy("scenario_id", "slot", "worker").agg(F.sum(busy).alias("busy"))
    return summed.withColumn("share", F.col("busy") / F.nullif(F.sum("busy").over(Window.partitionBy("scenario_id", "slot")), F.lit(0.0)))
