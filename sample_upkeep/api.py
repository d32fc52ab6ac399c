"""SampleKeeper: create a sample, record changes, refresh it, read it."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.blocks import indexed
from .operators.changes import after_deletes, apply_updates, assert_disjoint
from .operators.estimate import est_avg, est_count, est_total
from .operators.logging_phase import candidate_batch
from .operators.refresh import planned_writes
from .operators.seeding import candidates, last_in_slot, seed_bottom_k, subsample
from .plans.precompute import choose_plan
from .sources import feeds
from .sources.store import SampleStore, merged


def expected_survivors(state: dict, size: int) -> float:
    """Survivors that the open log promises: of its candidates or, in a full log, of the rows."""
    if size < 1:
        return 0.0
    n = float(state["n_cand"])
    if state["log"] == "full" and state["pending"]:
        before = max(state["rows_seen"] - state["pending"], size)
        n = size * math.log(max(state["rows_seen"], before) / before) + max(0, min(size, state["rows_seen"]) - (state["rows_seen"] - state["pending"]))
    return size * -math.expm1(n * math.log1p(-1 / size)) if size > 1 else float(n > 0)


@dataclass(frozen=True)
class Every:
    """P10: refresh after so many insertions."""

    n: int

    def due(self, state: dict, size: int) -> bool:
        return state["pending"] >= self.n


@dataclass(frozen=True)
class WhenFinal:
    """P10: refresh when so many survivors are expected."""

    n: float

    def due(self, state: dict, size: int) -> bool:
        return size > 0 and expected_survivors(state, size) >= self.n


@dataclass(frozen=True)
class OnRead:
    """P10: refresh when the sample is read."""

    def due(self, state: dict, size: int) -> bool:
        return False


class SampleKeeper:
    """A maintained sample. ``log``: candidate, full or immediate.

    Rows are numbered in the order of the ``order`` columns of their batch, nulls first and equal
    values by the other columns, after all rows seen before. A batch is staged once in that order;
    its numbers are places in the staged files, so they are the same however often it is read.
    """

    def __init__(self, spark: SparkSession, path: str, schedule=None, keep: int = 3):
        """``keep``: versions that stay readable."""
        self.spark, self.store, self.keep = spark, SampleStore(spark, path), keep
        self.state = self.store.manifest()
        if self.state is None:
            raise FileNotFoundError(f"no sample at {path}; make one with SampleKeeper.create")
        self.schedule = schedule or OnRead()

    @classmethod
    def create(
        cls, spark: SparkSession, path: str, base: DataFrame, size: int, seed: int, order: list[str], key: str,
        how: str = "reservoir", log: str = "candidate", schedule=None, algo: str = "xxhash64", keep: int = 3,
    ) -> SampleKeeper:
        """S1 on ``base``; its schema is frozen here."""
        if size < 1:
            raise ValueError("a sample has at least one row")
        if log not in ("candidate", "full", "immediate"):
            raise ValueError(f"unknown log {log!r}")
        store = SampleStore(spark, path)
        if store.manifest() is not None:
            raise FileExistsError(f"{path} holds a sample already")
        staged = store.log_path(0, 0)
        feeds.staged_in_order(base, order, staged)
        rows = feeds.numbered_files(spark, staged)
        seen = rows.count()
        if how == "bottom_k" and size > seen:
            raise ValueError("the base has fewer rows than the sample")
        if how == "reservoir":
            cands = candidates(rows, size, seed, algo)
            sample, g = last_in_slot(cands, ["row"]), cands.agg(F.max("g")).first()[0] or 0
        else:
            sample, g = seed_bottom_k(rows, size, seed, ["row"], algo), 0
        state = {
            "size": size, "seed": seed, "algo": algo, "order": order, "key": key, "log": log, "schema": base.schema.json(), "rows_seen": seen, "g": g,
            "generation": 0, "epoch": 1, "version": 0, "inserts": [], "deletes": [], "updates": [], "pending": 0, "n_cand": 0, "ledger": {}, "next_batch": 1,
        }
        whole = store.write_whole(sample.withColumn("epoch", F.lit(0)).select("slot", "pos", "epoch", "row"), state, 0)
        store.commit(state | whole)
        store.drop_log(0)
        return cls(spark, path, schedule, keep)

    def _known(self, batch_id: int | None, origin: str) -> bool:
        """Whether a batch was recorded before: ids of one origin only rise."""
        last = self.state["ledger"].get(origin)
        return batch_id is not None and last is not None and batch_id <= last

    def _recorded(self, batch_id: int | None, origin: str) -> dict:
        ledger = self.state["ledger"] | ({origin: batch_id} if batch_id is not None else {})
        return {"ledger": ledger, "next_batch": self.state["next_batch"] + 1}

    def insert(self, batch: DataFrame, batch_id: int | None = None, origin: str = "batch") -> None:
        """LG1, LG2, R1: record a batch. A batch whose id is not above the last one of its origin is
        a retry and changes nothing; a batch without an id is always a new one."""
        s = self.state
        if batch.schema.simpleString() != self.store.schema(s)["row"].dataType.simpleString():
            raise ValueError("the batch's schema differs from the sample's")
        if self._known(batch_id, origin):
            return
        number = s["next_batch"]
        staged = self.store.log_path(s["epoch"], number) if s["log"] == "full" else f"{self.store.path}/log/epoch={s['epoch']}/staged={number}"
        feeds.staged_in_order(batch, s["order"], staged)
        rows = feeds.numbered_files(self.spark, staged, s["rows_seen"])
        n = rows.count()
        n_cand = 0
        if s["log"] != "full":  # of a full log, candidates get their numbers at the refresh, when deletions are known
            self.store.write_batch(candidate_batch(rows, s["size"], s["g"], s["seed"], s["algo"], s["generation"]), s["epoch"], number)
            n_cand = self.store.read_log(s["epoch"], [number]).count()
            self.store.drop(f"log/epoch={s['epoch']}/staged={number}")
        self._advance(
            **self._recorded(batch_id, origin), inserts=[*s["inserts"], [number, s["rows_seen"]]],
            rows_seen=s["rows_seen"] + n, g=s["g"] + n_cand, n_cand=s["n_cand"] + n_cand, pending=s["pending"] + n,
        )
        if s["log"] == "immediate":
            self.refresh("naive")
        elif self.schedule.due(self.state, s["size"]):
            self.refresh()

    def delete(self, keys: DataFrame, batch_id: int | None = None, origin: str = "delete") -> None:
        """LG5: record deletions by key in the full log, for the next refresh."""
        s = self.state
        if s["log"] != "full":
            raise ValueError("a candidate log is invalid once rows are deleted; keep a full log")
        if self._known(batch_id, origin):
            return
        self.store.write_batch(keys.select(F.col(s["key"]).alias("key"), F.lit("D").alias("op")), s["epoch"], s["next_batch"])
        self._advance(**self._recorded(batch_id, origin), deletes=[*s["deletes"], s["next_batch"]])

    def update(self, changes: DataFrame, columns: list[str], batch_id: int | None = None, origin: str = "update") -> None:
        """LG4: record updates (the key, ``seq``, and the new values of ``columns``) in a log of their
        own; they are applied after the next refresh, batch by batch."""
        s = self.state
        if self._known(batch_id, origin):
            return
        self.store.write_batch(changes.select(F.col(s["key"]).alias("key"), "seq", F.struct(*columns).alias("changes")), s["epoch"], s["next_batch"])
        self._advance(**self._recorded(batch_id, origin), updates=[*s["updates"], [s["next_batch"], columns]])

    def _log(self) -> DataFrame | None:
        """The open log: candidates, or the numbered rows of a full log."""
        s = self.state
        if s["log"] != "full":
            return self.store.read_log(s["epoch"], [n for n, _ in s["inserts"]])
        out = None
        for number, start in s["inserts"]:
            rows = feeds.numbered_files(self.spark, self.store.log_path(s["epoch"], number), start)
            out = rows if out is None else out.unionByName(rows)
        return out

    def _gone(self, deletes: DataFrame | None) -> DataFrame | None:
        """The distinct keys that are deleted (k)."""
        s = self.state
        logged = self.store.read_log(s["epoch"], s["deletes"])
        found = [d.select(F.col(c).alias("k")) for d, c in ((deletes, s["key"]), (logged, "key")) if d is not None]
        return None if not found else (found[0] if len(found) == 1 else found[0].unionByName(found[1])).distinct()

    def refresh(
        self, plan: str = "auto", deletes: DataFrame | None = None, updates: DataFrame | None = None, columns: list[str] | None = None,
        net: bool = False, known: DataFrame | None = None,
    ) -> None:
        """Deletions first (full log only), then the log, then the updates.

        Deletions and updates are those recorded and those given here. Deleted keys count once;
        each must be the key of a row that exists, as the base is not read again - or ``known``
        gives the keys that exist, and others are ignored. A row inserted and deleted in one period
        is refused unless ``net``: then both vanish.
        """
        s = self.state
        size, seen, g, algo, generation = s["size"], s["rows_seen"], s["g"], s["algo"], s["generation"]
        before = seen - s["pending"]  # rows of the time of the sample
        log, sample, whole = self._log(), None, False
        gone = self._gone(deletes)
        if gone is not None and s["log"] != "full":
            raise ValueError("a candidate log is invalid once rows are deleted; keep a full log")
        if gone is not None:
            if known is not None:
                gone = gone.join(known.select(F.col(s["key"]).alias("k")).distinct(), "k", "left_semi")
            shift = gone.count()
            if log is not None:
                keyed = log.withColumn("k", F.col("row")[s["key"]])
                if net:
                    log = keyed.join(gone, "k", "left_anti").drop("k")
                    left = log.count()
                    vanished = s["pending"] - left
                    shift -= vanished
                    log = indexed(log.withColumnRenamed("pos", "_pos"), "_pos", "pos").withColumn("pos", F.col("pos") + F.lit(before)).select("pos", "row")
                    seen -= vanished
                else:
                    assert_disjoint(keyed, gone, "k")
                log = log.withColumn("pos", F.col("pos") - F.lit(shift))
            if shift or net:
                keyed = self.store.read_sample(s).withColumn("k", F.col("row")[s["key"]])
                sample = after_deletes(keyed, gone, "k").select("slot", "pos", "epoch", "row")
                if before >= size:  # a sample that is still being filled keeps its size
                    size = sample.count()
                seen, before, whole = seen - shift, before - shift, True
                generation += 1
        writes, n_final = None, 0.0
        if log is not None and size:
            first = s["g"] - s["n_cand"]
            if s["log"] == "full":
                log = candidate_batch(log, size, g, s["seed"], algo, generation)
            log = log.withColumn("epoch", F.lit(s["epoch"])).withColumn("idx", F.col("g") - F.lit(first))  # over all batches
            n_cand = log.count()
            g = s["g"] + n_cand if s["log"] == "full" else g
            n_final = expected_survivors({"n_cand": n_cand, "log": "candidate"}, size)
            chosen = choose_plan(n_cand, size) if plan == "auto" else plan
            if before < size:  # slots are still being filled: rows take their own
                own = F.when(F.col("pos") <= size, F.col("pos")).otherwise(F.col("slot"))
                writes, whole = last_in_slot(log.withColumn("slot", own), ["epoch", "row"]), True
            elif chosen == "naive":
                writes = last_in_slot(log, ["epoch", "row"])
            else:
                writes = planned_writes(log, size, s["seed"], chosen, algo, payload=["row"])
            writes = writes.select("slot", "pos", "epoch", "row")
        version, changes = s["version"] + 1, {}
        late = [(self.store.read_log(s["epoch"], [n]).select(F.col("key").alias(s["key"]), "seq", "changes.*"), c) for n, c in s["updates"]]
        late += [(updates, columns or [])] if updates is not None else []
        if whole or late:
            sample = sample if sample is not None else self.store.read_sample(s)
            sample = merged(sample, writes) if writes is not None else sample
            fields = sample.schema["row"].dataType.fieldNames()
            for one, changed in late:
                flat = apply_updates(sample.select("slot", "pos", "epoch", "row.*"), one, s["key"], changed)
                sample = flat.select("slot", "pos", "epoch", F.struct(*fields).alias("row"))
            changes = self.store.write_whole(sample, s | {"size": max(size, 1)}, version)
        elif writes is not None:
            changes = self.store.write_refresh(writes, s, version, n_final)
        epoch = s["epoch"]
        self._advance(
            **changes, size=size, rows_seen=seen, g=g, generation=generation, epoch=epoch + 1, version=version,
            inserts=[], deletes=[], updates=[], pending=0, n_cand=0,
        )
        self.store.drop_log(epoch)
        self.store.vacuum(self.keep)

    def _advance(self, **changes) -> None:
        self.store.commit(self.state | changes)
        self.state = self.store.manifest()

    def read(self, version: int | None = None) -> DataFrame:
        """The sample's rows with slot, pos and epoch; on the OnRead schedule it is refreshed first."""
        s = self.state
        if version is None and isinstance(self.schedule, OnRead) and (s["pending"] or s["deletes"] or s["updates"]):
            self.refresh()
        state = self.state if version is None else self.store.manifest(version)
        if state is None:
            raise ValueError(f"version {version} is not kept")
        return self.store.read_sample(state | {"size": max(state["size"], 1)}).select("slot", "pos", "epoch", "row.*")

    def subsample(self, m: int, seed: int) -> DataFrame:
        return subsample(self.read(), m, seed)

    def estimate_sum(self, value) -> DataFrame:
        return est_total(self.read(), value, self.state["rows_seen"])

    def estimate_count(self, hit) -> DataFrame:
        return est_count(self.read(), hit, self.state["rows_seen"])

    def estimate_avg(self, value) -> DataFrame:
        return est_avg(self.read(), value, self.state["rows_seen"])
