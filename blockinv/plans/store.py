"""Durable results of steps: parquet per step, gated by the writer's success marker, resumable."""

from __future__ import annotations

import atexit
import functools
import shutil
import tempfile
import time
import uuid

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession

_DIRS: dict[str, str] = {}


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` if set (shared by executors), else a temporary folder for local runs."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    app = spark.sparkContext.applicationId
    if app not in _DIRS:
        local = tempfile.mkdtemp(prefix="blockinv-")
        atexit.register(shutil.rmtree, local, True)
        _DIRS[app] = "file://" + local
        spark.sparkContext.setCheckpointDir(_DIRS[app])
    return _DIRS[app]


class Interrupted(RuntimeError):
    """A step was made to fail."""


class Store:
    """How intermediate tiles are kept.

    separate: every step writes its own files and later steps read all of them;
    combined: all factors so far are rewritten as one file set after every step (ablation);
    memory: persisted, spilling to disk, with a reliable checkpoint every ``every`` steps.

    ``fail_at`` names a step that is made to fail, for tests of resuming. Files of a run without
    ``work_dir`` go when the driver ends, or with ``drop``.
    """

    def __init__(self, spark: SparkSession, mode: str = "separate", work_dir: str | None = None, resume: bool = False, every: int = 4, fail_at: str | None = None):
        if mode not in ("separate", "combined", "memory"):
            raise ValueError(f"store mode {mode}")
        self.spark, self.mode, self.resume, self.every = spark, mode, resume, every
        self.own = work_dir is None
        self.dir = work_dir or f"{shared_dir(spark)}/run-{uuid.uuid4().hex[:12]}"
        self.fail_at = fail_at
        self.manifest: list[dict] = []
        self.parts: list[tuple[int, int, str, DataFrame]] = []
        self.held: list[DataFrame] = []
        if self.own:
            atexit.register(self._drop_quietly)

    def _done(self, path: str) -> bool:
        jvm = self.spark.sparkContext._jvm
        at = jvm.org.apache.hadoop.fs.Path(path + "/_SUCCESS")
        return at.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).exists(at)

    def check(self, fingerprint: str) -> None:
        """Keep what the run is about beside its files; resuming another matrix or other options raises."""
        path = f"{self.dir}/fingerprint"
        if self.mode == "memory":
            return
        if self.resume and self._done(path):
            if self.spark.read.text(path).first()[0] != fingerprint:
                raise ValueError(f"{self.dir} belongs to another run")
        else:
            self.spark.createDataFrame([(fingerprint,)], "value string").coalesce(1).write.mode("overwrite").text(path)

    def jobs(self) -> int:
        """Steps of the pipeline that were run as jobs: partition, updates, inversion (leaves belong to one task each)."""
        return sum(s["kind"] in ("partition", "update", "inverse") for s in self.manifest)

    def put(self, name: str, df: DataFrame, kind: str = "step") -> DataFrame:
        """Materialise a step's result; with ``resume`` a finished step is read instead of run. A column
        ``part`` becomes folders, so that each part is read alone."""
        path, began, ran = f"{self.dir}/{name}", time.time(), True
        if name == self.fail_at:
            raise Interrupted(name)
        if self.mode == "memory":
            if len(self.manifest) % self.every == self.every - 1:
                shared_dir(self.spark)
                out = df.checkpoint(True)
            else:
                out = df.persist(StorageLevel.MEMORY_AND_DISK)
                out.write.format("noop").mode("overwrite").save()  # as a step of its own
                self.held.append(out)
        else:
            if self.resume and self._done(path):
                ran = False
            else:
                writer = df.write.mode("overwrite")
                (writer.partitionBy("part") if "part" in df.columns else writer).parquet(path)
            out = self.spark.read.schema(df.schema).parquet(path)
        self.manifest.append({"step": name, "path": path, "kind": kind, "done": True, "ran": ran, "seconds": time.time() - began})
        return out

    def add_factors(self, name: str, df: DataFrame, lo: int, hi: int) -> None:
        """Note factor tiles of the tile range [lo, hi); ``combined`` rewrites all so far into one file."""
        folder = f"{self.dir}/{name}"
        self.parts.append((lo, hi, folder if "update" not in name else f"{folder}/part=factor", df))
        if self.mode == "combined":
            whole = self.put(f"{name}-combined", self._read(self.parts).coalesce(1))
            low, high = min(p[0] for p in self.parts), max(p[1] for p in self.parts)
            self.parts = [(low, high, f"{self.dir}/{name}-combined", whole)]

    def _read(self, parts: list[tuple]) -> DataFrame:
        """One scan over the files of several steps (a union where they are in memory)."""
        if self.mode == "memory":
            return functools.reduce(DataFrame.unionByName, (p[3] for p in parts))
        return self.spark.read.schema(parts[0][3].schema).parquet(*(p[2] for p in parts))

    def factors(self, lo: int, hi: int) -> DataFrame:
        """Factor tiles of the steps whose range meets [lo, hi)."""
        return self._read([p for p in self.parts if p[0] < hi and p[1] > lo] if self.mode == "combined" else [p for p in self.parts if lo <= p[0] and p[1] <= hi])

    def drop(self) -> None:
        """Remove the run's files and persisted tables; results that are not written elsewhere go with them."""
        for df in self.held:
            df.unpersist()
        self.held = []
        if self.mode != "memory" and self.own:
            jvm = self.spark.sparkContext._jvm
            at = jvm.org.apache.hadoop.fs.Path(self.dir)
            at.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)

    def _drop_quietly(self) -> None:
        try:
            self.drop()
        except Exception:  # the session may already be gone
            pass
