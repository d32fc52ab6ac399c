"""A versioned sample with its logs on shared storage.

Layout: ``sample/v=<n>/bucket=<k>`` (slots in ``buckets`` ranges, each range rewritten as a whole),
``sample/patch=<n>`` (written slots alone), ``log/epoch=<e>/batch=<b>`` (candidates, insertions,
deletions or updates), ``manifest-<n>.json``, renamed into place last. The manifest says which
version each bucket is of and which patches are newer, so a version that was not finished is never
seen, and a refresh leaves what it does not touch where it is. There is one writer at a time.
"""

from __future__ import annotations

import json
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType, LongType, StructField, StructType

#: Slots of a bucket, and most buckets: the manifest names each.
BUCKET_SLOTS = 4096
MOST_BUCKETS = 1024
#: Patches are merged once they hold this share of the slots.
PATCHED = 0.25


def work_dir(spark: SparkSession, tag: str) -> str:
    """A new folder below ``spark.checkpoint.dir`` that is removed when the driver's JVM ends; a
    temporary one on a local master without that setting."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if found is None:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        found = "file://" + tempfile.mkdtemp(prefix="upkeep-")
    path = f"{found.rstrip('/')}/{tag}-{uuid.uuid4().hex}"
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(where)
    return path


def written(df: DataFrame, tag: str) -> DataFrame:
    """``df`` written once in a ``work_dir`` and read back."""
    path, schema = work_dir(df.sparkSession, tag), df.schema
    df.write.parquet(path)
    return df.sparkSession.read.schema(schema).parquet(path)


def bucket_count(size: int) -> int:
    return max(1, min(MOST_BUCKETS, size // BUCKET_SLOTS))


def bucket_of(size: int, buckets: int) -> Column:
    """The range of slots that a slot is in."""
    return F.least(F.lit(buckets - 1), F.floor((F.col("slot") - 1) * buckets / size)).cast("int")


def how_to_write(size: int, buckets: int, n_final: float, patched: int) -> str:
    """``buckets`` (rewrite the touched ones) if that leaves half of them alone, else ``patch``
    while the patches stay small, else ``all``, which merges them."""
    if buckets * (1 - (1 - 1 / buckets) ** n_final) < buckets / 2:
        return "buckets"
    return "patch" if patched + n_final < PATCHED * size else "all"


class SampleStore:
    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path.rstrip("/")
        self._jvm = spark.sparkContext._jvm
        self._fs = self._at("").getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())

    def _at(self, name: str):
        return self._jvm.org.apache.hadoop.fs.Path(f"{self.path}/{name}" if name else self.path)

    def _names(self, folder: str) -> list[str]:
        where = self._at(folder)
        return [s.getPath().getName() for s in self._fs.listStatus(where)] if self._fs.exists(where) else []

    def _numbers(self) -> list[int]:
        return sorted(int(n[9:-5]) for n in self._names("") if n.startswith("manifest-") and n.endswith(".json"))

    def _load(self, number: int) -> dict:
        source = self._fs.open(self._at(f"manifest-{number}.json"))
        try:
            return json.loads(self._jvm.org.apache.commons.io.IOUtils.toString(source, "UTF-8"))
        finally:
            source.close()

    def manifest(self, version: int | None = None) -> dict | None:
        """The newest state, or the newest of a version that is still kept; None before the first."""
        for number in reversed(self._numbers()):
            state = self._load(number)
            if version is None or state["version"] == version:
                return state
        return None

    def commit(self, state: dict) -> None:
        """Publish a state under the next number: written under another name, then renamed."""
        numbers = self._numbers()
        number = (numbers[-1] + 1) if numbers else 0
        name, draft = f"manifest-{number}.json", f".draft-{uuid.uuid4().hex}"
        out = self._fs.create(self._at(draft), False)
        try:
            out.write(bytearray(json.dumps(state | {"number": number}).encode()))
        finally:
            out.close()
        if self._fs.exists(self._at(name)) or not self._fs.rename(self._at(draft), self._at(name)):
            self._fs.delete(self._at(draft), False)
            raise RuntimeError(f"{name} is there already: is there another writer?")

    def vacuum(self, keep: int) -> None:
        """Remove manifests and files that the last ``keep`` versions do not need."""
        states = {n: self._load(n) for n in self._numbers()}
        newest = {s["version"]: n for n, s in sorted(states.items())}
        kept = {newest[v] for v in sorted(newest)[-keep:]}
        used = {f"v={v}" for n in kept for v in states[n]["pieces"].values()} | {f"patch={v}" for n in kept for v, _ in states[n]["patches"]}
        for n in states:
            if n not in kept:
                self._fs.delete(self._at(f"manifest-{n}.json"), False)
        for name in self._names("sample"):
            if name not in used:
                self._fs.delete(self._at(f"sample/{name}"), True)

    # ---- the sample

    @staticmethod
    def schema(state: dict) -> StructType:
        row = StructType.fromJson(json.loads(state["schema"]))
        return StructType([StructField("slot", LongType()), StructField("pos", LongType()), StructField("epoch", IntegerType()), StructField("row", row)])

    def _write(self, rows: DataFrame, state: dict, version: int) -> list[int]:
        """Write buckets as a version; returns those that hold rows."""
        cut = rows.withColumn("bucket", bucket_of(state["size"], state["buckets"]))
        cut.repartition(state["buckets"], "bucket").write.mode("overwrite").partitionBy("bucket").parquet(f"{self.path}/sample/v={version}")
        return [int(n[7:]) for n in self._names(f"sample/v={version}") if n.startswith("bucket=")]

    def write_whole(self, rows: DataFrame, state: dict, version: int) -> dict:
        """All slots anew: the changes of the manifest."""
        state = state | {"buckets": bucket_count(state["size"])}
        return {"buckets": state["buckets"], "pieces": {str(b): version for b in self._write(rows, state, version)}, "patches": []}

    def write_refresh(self, writes: DataFrame, state: dict, version: int, n_final: float) -> dict:
        """Write the slots of a refresh and, at most, the rest of their buckets."""
        how = how_to_write(state["size"], state["buckets"], n_final, sum(n for _, n in state["patches"]))
        if how == "patch":
            path = f"{self.path}/sample/patch={version}"
            writes.write.mode("overwrite").parquet(path)
            return {"patches": [*state["patches"], [version, self.spark.read.parquet(path).count()]]}
        if how == "all":
            return self.write_whole(merged(self.read_sample(state), writes), state, version)
        touched = [r[0] for r in writes.select(bucket_of(state["size"], state["buckets"])).distinct().collect()]  # at most MOST_BUCKETS
        if not touched:
            return {}
        old = self.read_sample(state, touched)
        return {"pieces": state["pieces"] | {str(b): version for b in self._write(merged(old, writes), state, version)}}

    def read_sample(self, state: dict, only: list[int] | None = None) -> DataFrame:
        """slot, pos, epoch, row; patches count where they are newer than their bucket."""
        schema, size, buckets = self.schema(state), state["size"], state["buckets"]
        wanted = {b: v for b, v in state["pieces"].items() if only is None or int(b) in only}
        paths = [f"{self.path}/sample/v={v}/bucket={b}" for b, v in wanted.items()]
        base = self.spark.read.schema(schema).parquet(*paths) if paths else self.spark.createDataFrame([], schema)
        if not state["patches"]:
            return base
        since = F.element_at(F.array(*[F.lit(state["pieces"].get(str(b), -1)) for b in range(buckets)]), bucket_of(size, buckets) + 1)
        patches = None
        for version, _ in state["patches"]:
            one = self.spark.read.schema(schema).parquet(f"{self.path}/sample/patch={version}").withColumn("_v", F.lit(version))
            patches = one if patches is None else patches.unionByName(one)
        newer = patches.where(F.col("_v") > since)
        if only is not None:
            newer = newer.where(bucket_of(size, buckets).isin(*only))
        last = newer.groupBy("slot").agg(F.max_by(F.struct("pos", "epoch", "row"), "_v").alias("_new")).select("slot", "_new.*")
        return merged(base, last)

    # ---- logs

    def log_path(self, epoch: int, batch: int) -> str:
        return f"{self.path}/log/epoch={epoch}/batch={batch}"

    def write_batch(self, log: DataFrame, epoch: int, batch: int) -> None:
        """Log rows of one batch; a retry of the batch replaces them."""
        log.write.mode("overwrite").parquet(self.log_path(epoch, batch))

    def read_log(self, epoch: int, batches: list[int]) -> DataFrame | None:
        paths = [self.log_path(epoch, b) for b in batches]
        return self.spark.read.parquet(*paths) if paths else None

    def drop(self, name: str) -> None:
        self._fs.delete(self._at(name), True)

    def drop_log(self, epoch: int) -> None:
        """LG6: the log of a refreshed epoch is given back."""
        self.drop(f"log/epoch={epoch}")


def merged(sample: DataFrame, writes: DataFrame) -> DataFrame:
    """The sample with the written slots replaced or added; other rows are passed on as they are."""
    columns = ["slot", "pos", "epoch", "row"]
    new = writes.select(*columns)
    return sample.select(*columns).join(new.select("slot"), "slot", "left_anti").unionByName(new)
