"""The experiment workloads (W1-W9) on positions: costs depend on nothing else.

A setting is (name, size, base_rows, period); all settings of a sweep run in one plan, with the
setting as a part of every key.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.blocks import BLOCK, indexed, spread, task_count
from ..functions.draws import slot_of, uniform
from .cost import DISK, STRATEGIES, Device, blocks_of, epoch_traffic, io_counts, strategy_costs

BY = ("setting", "m", "epoch")


def settings_frame(spark: SparkSession, settings: list[tuple[int, int, int, int]]) -> DataFrame:
    return spark.createDataFrame(settings, "setting long, m long, base long, period long")


def inserted_epochs(settings: DataFrame, n: int) -> DataFrame:
    """(setting, m, epoch, n, first_pos) of the refresh periods up to position ``n``."""
    epochs = spread(settings, F.ceil((F.lit(n) - F.col("base")) / F.col("period")) + 1, "epoch", first=1)
    first = F.col("base") + (F.col("epoch") - 1) * F.col("period") + 1
    return epochs.select("setting", "m", F.col("epoch").cast("int").alias("epoch"), (F.least(first + F.col("period") - 1, F.lit(n)) - first + 1).alias("n"), first.alias("first_pos"))


def dealt(rows: DataFrame, first: int) -> DataFrame:
    """The positions of a table from ``first`` on, dealt to all tasks: a small file is read by one."""
    return rows.where(F.col("pos") >= first).select("pos").repartition(task_count(rows.sparkSession))


def sweep_positions(spark: SparkSession, settings: list[tuple[int, int, int, int]], n: int, seed: int, algo: str, by_setting: bool = False, rows: DataFrame | None = None) -> DataFrame:
    """(setting, m, epoch, pos): the accepted positions of every setting.

    One draw for each position serves all settings (LG7); rows that the largest size passes over
    go before the settings are looked at. ``by_setting``: the setting is the seed, so each has draws
    of its own (M10). ``rows``: a table with ``pos``, of which the positions are read; without it they
    are made.
    """
    first = min(s[2] for s in settings) + 1
    pos = spark.range(first, n + 1).withColumnRenamed("id", "pos") if rows is None else dealt(rows, first)
    each = F.array(*[F.struct(*[F.lit(v).cast("long").alias(k) for k, v in zip(("setting", "m", "base", "period"), s, strict=True)]) for s in settings])
    if by_setting:
        drawn = pos.select("pos", F.explode(each).alias("s"))
        taken = drawn.where((F.col("pos") > F.col("s.base")) & (uniform(F.col("s.setting"), "acc", "pos", algo=algo) < F.col("s.m") / F.col("pos")))
    else:
        drawn = pos.withColumn("u", uniform(seed, "acc", "pos", algo=algo)).where(F.col("u") < F.lit(max(s[1] for s in settings)) / F.col("pos"))
        taken = drawn.withColumn("s", F.explode(each)).where((F.col("pos") > F.col("s.base")) & (F.col("u") < F.col("s.m") / F.col("pos")))
    epoch = (F.floor((F.col("pos") - 1 - F.col("s.base")) / F.col("s.period")) + 1).cast("int")
    return taken.select("s.setting", "s.m", epoch.alias("epoch"), "pos")


def sweep_log(spark: SparkSession, settings: list[tuple[int, int, int, int]], n: int, seed: int, algo: str, block: int = BLOCK, by_setting: bool = False, rows: DataFrame | None = None) -> DataFrame:
    """(setting, m, epoch, idx, g, pos): the candidate log of every setting."""
    log = indexed(sweep_positions(spark, settings, n, seed, algo, by_setting, rows), "pos", "g", ("setting", "m"), block)
    firsts = log.groupBy(*BY).agg((F.min("g") - 1).alias("_g0"))
    return log.join(firsts, list(BY)).withColumn("idx", F.col("g") - F.col("_g0")).drop("_g0")


def traffic(spark: SparkSession, settings: list[tuple[int, int, int, int]], n: int, seed: int, algo: str = "xxhash64", block: int = BLOCK, by_setting: bool = False, rows: DataFrame | None = None) -> DataFrame:
    """What each epoch of each setting moves.

    All plans touch the same blocks in law (the survivors of the array plan have the law of the
    others'), and the array plan follows from the log alone: the last candidate thrown at each
    slot. So the work is the number of candidates, however many epochs or slots there are.
    """
    log = sweep_log(spark, settings, n, seed, algo, block, by_setting, rows=rows)
    key = F.col("setting") if by_setting else seed
    thrown = log.withColumn("slot", slot_of(F.col("g"), F.col("m"), key, algo)).groupBy(*BY, "slot")
    thrown = thrown.agg(F.count(F.lit(1)).alias("c"), F.max("idx").alias("idx"), F.max("pos").alias("pos"))
    return epoch_traffic(thrown, inserted_epochs(settings_frame(spark, settings), n), BY)


def total_costs(spark: SparkSession, settings: list[tuple[int, int, int, int]], n: int, seed: int, algo: str = "xxhash64", device: Device = DISK, by: tuple[str, ...] = ("setting",), block: int = BLOCK, rows: DataFrame | None = None) -> DataFrame:
    """Online, offline and total cost of every strategy and setting."""
    return strategy_costs(io_counts(traffic(spark, settings, n, seed, algo, block=block, rows=rows), BY), by, device)


def total_over_time(spark: SparkSession, size: int, base_rows: int, period: int, n: int, seed: int, algo: str = "xxhash64", device: Device = DISK, rows: DataFrame | None = None) -> DataFrame:
    """The accesses of every strategy up to the end of each period, weighted."""
    per_epoch = io_counts(traffic(spark, [(0, size, base_rows, period)], n, seed, algo, rows=rows), BY)
    upto = Window.partitionBy("method", "phase").orderBy("epoch").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    kinds = ("seq_read", "seq_write", "rand_read", "rand_write")
    summed = per_epoch.select("method", "phase", "epoch", *[F.sum(k).over(upto).alias(k) for k in kinds])
    return strategy_costs(summed, ("epoch",), device)


def online_counts(spark: SparkSession, settings: list[tuple[int, int, int, int]], n: int, seed: int, algo: str = "xxhash64", rows: DataFrame | None = None) -> DataFrame:
    """Candidates of each epoch, no refresh: (setting, m, epoch, n, c)."""
    counts = sweep_positions(spark, settings, n, seed, algo, rows=rows).groupBy(*BY).agg(F.count(F.lit(1)).alias("c"))
    return inserted_epochs(settings_frame(spark, settings), n).join(counts, list(BY), "left").withColumn("c", F.coalesce("c", F.lit(0)))


def online_costs(counts: DataFrame, by: tuple[str, ...] = ("setting",), restarts: bool = True, device: Device = DISK) -> DataFrame:
    """(by, method, ms) of immediate refresh, full log and candidate log; with ``restarts`` each
    epoch ends with one random access to the start of the log."""
    again = F.count(F.lit(1)) if restarts else F.lit(0)
    sums = counts.groupBy(*by).agg(F.sum("c").alias("c"), F.sum(blocks_of(F.col("c"))).alias("cb"), F.sum(blocks_of(F.col("n"))).alias("nb"), again.alias("k"))
    rows = [("immediate", F.col("c") * F.lit(device.rand_write)), ("full_log", F.col("nb") * F.lit(device.seq) + F.col("k") * F.lit(device.rand_write)), ("cand_log", F.col("cb") * F.lit(device.seq) + F.col("k") * F.lit(device.rand_write))]
    return sums.select(*by, F.inline(F.array(*[F.struct(F.lit(m).alias("method"), ms.alias("ms")) for m, ms in rows])))


def checkpoints(n: int, per_decade: int = 4) -> list[int]:
    """Numbers of insertions at equal steps of the logarithm, up to ``n``."""
    steps = sorted({round(10 ** (i / per_decade)) for i in range(200) if round(10 ** (i / per_decade)) < n})
    return [*steps, n]


def online_over_time(spark: SparkSession, size: int, base_rows: int, n: int, seed: int, algo: str = "xxhash64", device: Device = DISK, rows: DataFrame | None = None) -> DataFrame:
    """Cumulated online cost at checkpoints, without a refresh: (checkpoint, method, ms)."""
    marks = checkpoints(n - base_rows)
    every = spark.range(base_rows + 1, n + 1).withColumnRenamed("id", "pos") if rows is None else dealt(rows, base_rows + 1)
    rows = every.where(uniform(seed, "acc", "pos", algo=algo) < F.lit(size) / F.col("pos"))
    mark = F.element_at(F.filter(F.array(*map(F.lit, marks)), lambda x: x >= F.col("pos") - base_rows), 1)
    counted = rows.groupBy(mark.alias("checkpoint")).agg(F.count(F.lit(1)).alias("c"))
    every = spark.createDataFrame([(x,) for x in marks], "checkpoint long").join(counted, "checkpoint", "left")
    upto = Window.orderBy("checkpoint").rowsBetween(Window.unboundedPreceding, Window.currentRow)  # one row for each checkpoint
    summed = every.select("checkpoint", F.sum(F.coalesce("c", F.lit(0))).over(upto).alias("c"), F.col("checkpoint").alias("n"))
    return online_costs(summed, ("checkpoint",), restarts=False, device=device)


def run_statistics(spark: SparkSession, setting: tuple[int, int, int], n: int, runs: int = 100, algo: str = "xxhash64") -> DataFrame:
    """Mean and deviation of each strategy's total cost over ``runs`` seeds, for (size, base,
    period). Microseconds are added up as whole numbers, so the order of the sums does not matter."""
    counts = io_counts(traffic(spark, [(s, *setting) for s in range(runs)], n, 0, algo, by_setting=True), BY)
    per_run = run_microseconds(counts)
    sums = per_run.groupBy("strategy").agg(F.count(F.lit(1)).alias("runs"), F.sum("us").alias("s"), F.sum(F.col("us").cast("decimal(38,0)") * F.col("us")).cast("double").alias("q"))
    mean = F.col("s") / F.col("runs")
    return sums.select("strategy", "runs", (mean / 1000).alias("mean_ms"), (F.sqrt((F.col("q") - F.col("runs") * mean * mean) / (F.col("runs") - 1)) / 1000).alias("sd_ms"))


def run_microseconds(counts: DataFrame, device: Device = DISK) -> DataFrame:
    """(setting, strategy, us): the total cost of each strategy and setting in whole microseconds."""
    seq, read, write = (F.lit(round(1000 * x)).cast("long") for x in (device.seq, device.rand_read, device.rand_write))
    us = (F.col("seq_read") + F.col("seq_write")) * seq + F.col("rand_read") * read + F.col("rand_write") * write
    parts = [F.struct(F.lit(s).alias("strategy"), F.lit(m).alias("method")) for s, ms in STRATEGIES.items() for m in ms]
    named = counts.withColumn("_part", F.explode(F.filter(F.array(*parts), lambda p: p["method"] == F.col("method"))))
    return named.groupBy("setting", F.col("_part.strategy").alias("strategy")).agg(F.sum(us).alias("us"))


def observed_survivors(spark: SparkSession, candidates: DataFrame, size: int, grid: list[int], seed: int, algo: str = "xxhash64") -> DataFrame:
    """How many slots the first c candidates of a table (``pos``: their numbers) displace, for
    each c of ``grid``: each slot's first candidate, compared with the few grid points."""
    first = candidates.select("pos", slot_of(F.col("pos"), F.lit(size), seed, algo).alias("slot")).groupBy("slot").agg(F.min("pos").alias("first"))
    points = F.explode(F.filter(F.array(*[F.lit(c).cast("long") for c in grid]), lambda c: c >= F.col("first"))).alias("n_cand")
    counts = first.select(points).groupBy("n_cand").agg(F.count(F.lit(1)).alias("survivors"))
    every = spark.createDataFrame([(c,) for c in grid], "n_cand long")
    return every.join(counts, "n_cand", "left").select("n_cand", F.coalesce("survivors", F.lit(0)).alias("survivors"))


def time_refresh(spark: SparkSession, size: int, grid: list[int], seed: int) -> list[tuple[int, str, float]]:
    """W8, an action: seconds that each plan takes for each number of candidates."""
    import time

    from . import precompute

    out = []
    for c in grid:
        counts = precompute.one_epoch(spark, c)
        plans = {
            "array": lambda counts=counts: precompute.plan_array(counts, size, seed), "stack": lambda counts=counts: precompute.plan_stack(counts, size, seed),
            "nomem": lambda counts=counts: precompute.plan_nomem(counts, size, seed),
        }
        for name, plan in plans.items():
            began = time.perf_counter()
            plan().agg(F.sum("idx")).collect()
            out.append((c, name, time.perf_counter() - began))
    return out
