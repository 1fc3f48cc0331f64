"""Generations of edges in a folder, and the manifest that says which one is current."""

from __future__ import annotations

import itertools
import json
import tempfile
import threading
import uuid
from dataclasses import asdict, dataclass

from pyspark import InheritableThread
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_folder(spark: SparkSession) -> str:
    """The folder of checkpoints, which driver and executors share; a new local one where none is set and the master is local."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    known = spark.sparkContext._jsc.sc().getCheckpointDir()
    if known.isDefined():
        return known.get().rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    root = tempfile.mkdtemp(prefix="ebbgraph-")
    spark.sparkContext.setCheckpointDir(root)
    return root


def _hadoop(spark: SparkSession, path: str):
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return p, p.getFileSystem(spark._jsc.hadoopConfiguration())


def remove(spark: SparkSession, path: str) -> None:
    p, fs = _hadoop(spark, path)
    fs.delete(p, True)


def put_text(spark: SparkSession, path: str, text: str) -> None:
    """Writes beside the target and renames, so a reader sees the old or the new text."""
    p, fs = _hadoop(spark, path)
    draft, _ = _hadoop(spark, f"{path}.{uuid.uuid4().hex}")
    out = fs.create(draft, True)
    out.write(bytearray(text.encode()))
    out.close()
    fs.delete(p, False)
    fs.rename(draft, p)


def get_text(spark: SparkSession, path: str) -> str:
    return "\n".join(r[0] for r in spark.read.option("wholetext", True).text(path).collect())


@dataclass
class Entry:
    """The current list of one partition."""

    sp: int
    gen: int
    path: str
    n_edges: int
    volume: int = 0
    state: str = "live"


class Manifest:
    """Entries by partition, and the history of generations; saved as JSON after each change."""

    def __init__(self, spark: SparkSession, root: str) -> None:
        self.spark, self.root = spark, root
        self.entries: dict[int, Entry] = {}
        self.history: list[dict] = []

    def promote(self, entries: list[Entry]) -> None:
        for e in entries:
            self.entries[e.sp] = e
            self.history.append(asdict(e) | {"state": "committed"})

    def cancelled(self, gen: int, parts: list[int]) -> None:
        self.history += [{"sp": p, "gen": gen, "state": "cancelled"} for p in parts]

    def paths(self, active: list[int]) -> dict[str, list[int]]:
        out: dict[str, list[int]] = {}
        for p in active:
            if p in self.entries:
                out.setdefault(self.entries[p].path, []).append(p)
        return out

    def save(self) -> None:
        put_text(self.spark, f"{self.root}/manifest.json", json.dumps({"entries": [asdict(e) for e in self.entries.values()], "history": self.history}))

    @staticmethod
    def load(spark: SparkSession, root: str) -> Manifest:
        m = Manifest(spark, root)
        told = json.loads(get_text(spark, f"{root}/manifest.json"))
        m.entries = {e["sp"]: Entry(**e) for e in told["entries"]}
        m.history = told["history"]
        return m


class GenerationStore:
    """Edge lists by generation; each lies in folders ``sp=...`` and is never rewritten.

    With ``buckets`` a list is an external table bucketed by source, so that joins
    on the source read it in place. With ``memory`` lists are written as well, which
    cuts their lineage, and are kept in memory from their first reading on.
    """

    def __init__(self, spark: SparkSession, volumes: list[str] | None, memory: bool = False, rows_per_file: int = 0, buckets: int = 0) -> None:
        run = uuid.uuid4().hex
        self.spark, self.memory, self.rows_per_file, self.buckets, self.run = spark, memory, rows_per_file, buckets, run
        self.roots = [f"{v.rstrip('/')}/traversal-{run}" for v in (volumes or [shared_folder(spark)])]
        self.manifest = Manifest(spark, self.roots[0])
        self.held: dict[str, DataFrame] = {}
        self.tables: dict[str, str] = {}
        self.numbers = itertools.count()

    def root(self, turn: int) -> str:
        """The volume whose turn it is."""
        return self.roots[turn % len(self.roots)]

    def write(self, df: DataFrame, path: str, key: str = "src", folder: str = "sp", mode: str = "overwrite") -> None:
        out = df.write.mode(mode)
        if self.rows_per_file:
            out = out.option("maxRecordsPerFile", self.rows_per_file)
        if not self.buckets:
            out.partitionBy(folder).parquet(path)
            return
        name = self.tables.setdefault(path, f"ebbgraph_{self.run}_{next(self.numbers)}")
        out.format("parquet").option("path", path).partitionBy(folder).bucketBy(self.buckets, key).saveAsTable(name)

    def scan(self, path: str, schema: str = "src bigint, dst bigint, sp int") -> DataFrame:
        if path in self.tables:
            df = self.spark.table(self.tables[path])
        else:
            df = self.spark.read.schema(schema).parquet(path)
        if self.memory and schema.startswith("src"):
            if path not in self.held:
                self.held[path] = df.persist()
            return self.held[path]
        return df

    def frames(self, active: list[int]) -> list[DataFrame]:
        """Current lists of the active partitions, one frame a generation; folders of the others are not opened."""
        return [self.scan(path).where(F.col("sp").isin(parts)) for path, parts in self.manifest.paths(active).items()]

    def read(self, active: list[int]) -> DataFrame | None:
        """All current lists of the active partitions as one."""
        out = None
        for f in self.frames(active):
            out = f if out is None else out.unionByName(f)
        return out

    def forget(self, path: str) -> None:
        """Removes a list and its files."""
        if path in self.held:
            self.held.pop(path).unpersist()
        if path in self.tables:
            self.spark.sql(f"DROP TABLE IF EXISTS {self.tables.pop(path)}")
        remove(self.spark, path)

    def drop_unused(self, keep_from: int) -> None:
        """Removes generations before ``keep_from`` that no partition uses."""
        used = {e.path for e in self.manifest.entries.values()}
        for h in self.manifest.history:
            path = h.get("path")
            if path and path not in used and h["gen"] < keep_from and not h.get("dropped"):
                h["dropped"] = True
                self.forget(path)

    def close(self) -> None:
        for df in self.held.values():
            df.unpersist()
        self.held = {}
        for path in list(self.tables):
            self.forget(path)
        for r in self.roots:
            remove(self.spark, r)


class ResidualWriter:
    """Writes residuals in background threads, each under a job group of its own that can be cancelled.

    ``most`` bounds the writes under way: beyond it ``submit`` waits. Writers use
    the FAIR pool ``residual`` where the scheduler has pools.
    """

    def __init__(self, store: GenerationStore, most: int) -> None:
        self.store = store
        self.slots = threading.Semaphore(most)
        self.jobs: dict[str, tuple[InheritableThread, dict]] = {}

    def submit(self, key: str, df: DataFrame, path: str) -> None:
        self.slots.acquire()
        state: dict = {"error": None, "path": path}
        sc = self.store.spark.sparkContext

        def work() -> None:
            try:
                sc.setJobGroup(key, f"residual {key}", True)
                sc.setLocalProperty("spark.scheduler.pool", "residual")
                self.store.write(df, path)
            except Exception as e:  # a cancelled or failed write only means that the old list is read again
                state["error"] = e
            finally:
                self.slots.release()

        thread = InheritableThread(target=work, daemon=True)
        self.jobs[key] = (thread, state)
        thread.start()

    def finished(self, key: str) -> bool:
        return not self.jobs[key][0].is_alive()

    def await_or_cancel(self, key: str, timeout_s: float | None) -> bool:
        """True if the list is complete; else the write is cancelled and what it left is removed."""
        thread, state = self.jobs.pop(key)
        thread.join(timeout_s)
        if thread.is_alive():
            self.store.spark.sparkContext.cancelJobGroup(key)
            thread.join()
            state["error"] = state["error"] or TimeoutError(key)
        if state["error"] is not None:
            self.store.forget(state["path"])
            return False
        return True
