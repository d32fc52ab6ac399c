"""Cost and accuracy measures (M1-M16): block accesses, weighted time, memory, draws."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.blocks import task_count
from .precompute import expected_final

ELEMENTS = 128


@dataclass(frozen=True)
class Device:
    """Milliseconds a block: sequential access, random read, random write."""

    seq: float
    rand_read: float
    rand_write: float


# The measured access times of the experiments' disk, in milliseconds a block.
DISK = Device(seq=0.094, rand_read=8.45, rand_write=5.50)

METHODS = ("immediate", "full_log", "cand_log", "naive_full", "naive_cand", "array_unsorted", "planned_cand", "planned_full")


def blocks_of(n: Column, elements: int = ELEMENTS) -> Column:
    return F.ceil(n / elements).cast("long")


def expected_candidates(positions: DataFrame, size: int) -> DataFrame:
    """M2: the exact expectation over the positions of an epoch."""
    return positions.agg(F.sum(F.least(F.lit(1.0), F.lit(float(size)) / F.col("pos"))).alias("expected"))


def expected_blocks(size: Column, n_cand: Column, elements: int = ELEMENTS) -> Column:
    """M9: expected sample blocks that a refresh touches."""
    return size / elements * (1 - F.pow(1 - F.lit(float(elements)) / size, n_cand))


def survival_probability(size: Column, n_cand: Column, idx: Column) -> Column:
    """The chance that candidate ``idx`` is not overwritten by later ones."""
    return F.pow(1 - 1 / size.cast("double"), n_cand - idx)


def epoch_traffic(thrown: DataFrame, inserted: DataFrame, by: tuple[str, ...], elements: int = ELEMENTS) -> DataFrame:
    """What each epoch moves: inserts n, candidates c, survivors, and distinct blocks touched.

    ``thrown``: by, slot, c (candidates thrown at it), idx and pos of the last; ``inserted``: by, n,
    first_pos.
    """
    touched = thrown.join(inserted.select(*by, "first_pos"), list(by)).groupBy(*by).agg(
        F.sum("c").alias("c"),
        F.count(F.lit(1)).alias("survivors"),
        F.countDistinct(F.floor((F.col("idx") - 1) / elements)).alias("cand_blocks"),
        F.countDistinct(F.floor((F.col("pos") - F.col("first_pos")) / elements)).alias("full_blocks"),
        F.countDistinct(F.floor((F.col("slot") - 1) / elements)).alias("slot_blocks"),
    )
    joined = inserted.join(touched, list(by), "left")
    zero = [F.coalesce(F.col(c), F.lit(0)).cast("long").alias(c) for c in ("c", "survivors", "cand_blocks", "full_blocks", "slot_blocks")]
    return joined.select(*by, F.col("n").cast("long").alias("n"), *zero)


def io_counts(traffic: DataFrame, by: tuple[str, ...], refreshed: bool = True, rmw: bool = False, imm_read: bool = False) -> DataFrame:
    """M3: (by, method, phase) with seq_read, seq_write, rand_read, rand_write in blocks.

    ``refreshed``: whether the epochs end with a refresh, with its restart of the log (M6).
    ``rmw``: partly overwritten blocks are read too; ``imm_read``: so are those of immediate writes.
    """
    n, c = F.col("n"), F.col("c")
    restart = F.lit(1 if refreshed else 0)
    zero = F.lit(0)
    slots = F.col("slot_blocks")
    again, at_random = (slots if rmw else zero), (c if rmw else zero)
    rows = [
        ("immediate", "online", zero, zero, c if imm_read else zero, c),
        ("full_log", "online", zero, blocks_of(n), zero, restart),
        ("cand_log", "online", zero, blocks_of(c), zero, restart),
        ("naive_full", "refresh", blocks_of(n), zero, at_random, c),
        ("naive_cand", "refresh", blocks_of(c), zero, at_random, c),
        ("array_unsorted", "refresh", again, slots, F.col("survivors"), zero),
        ("planned_cand", "refresh", F.col("cand_blocks") + again, slots, zero, zero),
        ("planned_full", "refresh", F.col("full_blocks") + again, slots, zero, zero),
    ]
    names = ("method", "phase", "seq_read", "seq_write", "rand_read", "rand_write")
    entries = [F.struct(*[(F.lit(v) if isinstance(v, str) else v.cast("long")).alias(k) for k, v in zip(names, row, strict=True)]) for row in rows]
    return traffic.select(*by, F.inline(F.array(*entries)))


def weighted(device: Device = DISK, prefix: str = "") -> Column:
    """M4: milliseconds of the counted accesses."""
    seq_read, seq_write, rand_read, rand_write = (F.col(prefix + k) for k in ("seq_read", "seq_write", "rand_read", "rand_write"))
    return (seq_read + seq_write) * F.lit(device.seq) + rand_read * F.lit(device.rand_read) + rand_write * F.lit(device.rand_write)


#: Which counted parts make up the total cost of a strategy (M5).
STRATEGIES = {
    "immediate": ("immediate",),
    "full": ("full_log", "planned_full"),
    "candidate": ("cand_log", "planned_cand"),
    "naive_full": ("full_log", "naive_full"),
    "naive_candidate": ("cand_log", "naive_cand"),
}


def strategy_costs(counts: DataFrame, by: tuple[str, ...], device: Device = DISK) -> DataFrame:
    """M5: online, offline and total milliseconds of each strategy. Accesses are added up as whole
    numbers and weighted once."""
    parts = [F.struct(F.lit(s).alias("strategy"), F.lit(m).alias("method")) for s, ms in STRATEGIES.items() for m in ms]
    named = counts.withColumn("_part", F.explode(F.filter(F.array(*parts), lambda p: p["method"] == F.col("method"))))
    kinds = ("seq_read", "seq_write", "rand_read", "rand_write")
    sums = [F.sum(F.when(F.col("phase") == phase, F.col(k)).otherwise(0)).alias(f"{phase}_{k}") for phase in ("online", "refresh") for k in kinds]
    summed = named.groupBy(*by, F.col("_part.strategy").alias("strategy")).agg(*sums)
    return summed.select(*by, "strategy", weighted(device, "online_").alias("online_ms"), weighted(device, "refresh_").alias("offline_ms")).withColumn("total_ms", F.col("online_ms") + F.col("offline_ms"))


def phase_costs(counts: DataFrame) -> DataFrame:
    """M5: counts by method and phase, with subtotals."""
    sums = [F.sum(c).alias(c) for c in ("seq_read", "seq_write", "rand_read", "rand_write")]
    return counts.rollup("method", "phase").agg(*sums)


def speedup(costs: DataFrame, setting: str, value: str = "total_ms") -> DataFrame:
    """How many times the cheapest strategy each one costs, in each setting."""
    return costs.withColumn("times", F.col(value) / F.min(value).over(Window.partitionBy(setting)))


def memory_model(counts: DataFrame, size: int, element_bytes: int = 32, index_bytes: int = 4, state_words: int = 1) -> DataFrame:
    """M7: bytes that each method holds, by candidates ``n_cand``. The last row of each: a buffer
    that must hold the final candidates themselves."""
    final = F.least(expected_final(F.lit(size), F.col("n_cand")), F.lit(float(size)))
    rows = [("array", F.lit(float(index_bytes * size))), ("stack", index_bytes * final), ("nomem", F.lit(float(8 * state_words))), ("geometric_file", element_bytes * final)]
    return counts.select("n_cand", F.inline(F.array(*[F.struct(F.lit(m).alias("method"), b.alias("bytes")) for m, b in rows])))


def cpu_model(counts: DataFrame, size: int) -> DataFrame:
    """M8: random numbers drawn and entries sorted by each method."""
    final = expected_final(F.lit(size), F.col("n_cand"))
    rows = [("array", F.col("n_cand").cast("double"), final), ("stack", final, F.lit(0.0)), ("nomem", F.lit(2.0 * (size - 1)), F.lit(0.0))]
    return counts.select("n_cand", F.inline(F.array(*[F.struct(F.lit(m).alias("method"), d.alias("draws"), s.alias("sorted")) for m, d, s in rows])))


def repeat(df: DataFrame, seeds: int) -> DataFrame:
    """Each row once for each of ``seeds`` runs, as column ``seed``. The rows are dealt to all tasks
    before they are repeated, as a small file is read by one."""
    return df.repartition(task_count(df.sparkSession)).withColumn("seed", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(seeds - 1).cast("long"))))
