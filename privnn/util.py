"""Shared folder, settled intermediate tables and the session's tables."""

from __future__ import annotations

import atexit
import tempfile
import uuid
from collections.abc import Callable, Iterator
from concurrent.futures import ThreadPoolExecutor

import numpy as np
import pyarrow as pa
from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession

_made: list[tuple[SparkSession, str]] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir of the
    session, else the context's checkpoint folder, else (local tests only) a
    new temporary folder."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    sc = spark.sparkContext
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        if not sc.master.startswith("local[") and sc.master != "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="privnn-"))
    return sc._jsc.sc().getCheckpointDir().get().rstrip("/")


def new_path(spark: SparkSession, name: str) -> str:
    """A fresh path below the shared folder; removed when the driver exits."""
    path = f"{shared_dir(spark)}/privnn-{name}-{uuid.uuid4().hex}"
    if not _made:
        atexit.unregister(_clean)
        atexit.register(_clean)
    _made.append((spark, path))
    return path


def _delete(spark: SparkSession, path: str) -> None:
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def _clean() -> None:
    for spark, path in _made:
        try:
            _delete(spark, path)
        except Exception:  # the context may be gone at exit
            return


def settle(df: DataFrame, name: str) -> DataFrame:
    """Write df as Parquet into the shared folder and read it back: cuts the
    lineage with files that outlive any executor."""
    spark = df.sparkSession
    path = new_path(spark, name)
    plain = {"compression": "uncompressed", "parquet.enable.dictionary": "false"} if df.columns == ["token", "chunk", "body"] else {}  # sealed bodies do not get smaller
    df.write.options(**plain).parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._settled = path
    return out


def drop(*tables: DataFrame) -> None:
    """Remove the files of settled tables that nothing reads any more."""
    for df in tables:
        if path := vars(df).get("_settled"):
            _delete(df.sparkSession, path)
            for m in [m for m in _made if m[1] == path]:  # other threads may add theirs
                _made.remove(m)


def at_once(spark: SparkSession, *jobs: Callable[[], object], threads: int | None = None) -> list:
    """What jobs return, each in a thread of the driver: many small Spark jobs leave
    cores idle one after another. With one thread they run one by one, in order."""
    with ThreadPoolExecutor(threads or max(1, len(jobs))) as pool:
        return [f.result() for f in [pool.submit(inheritable_thread_target(spark)(job)) for job in jobs]]


def runs(batches: Iterator[pa.RecordBatch], key: str, make: Callable[[pa.Table], pa.Table]) -> Iterator[pa.RecordBatch]:
    """What make gives for the table of each run of a key, of batches sorted by it."""
    held: list[pa.RecordBatch] = []
    last = None
    for batch in batches:
        v = batch.column(key).to_numpy()
        if not len(v):
            continue
        ends = [0, *(np.flatnonzero(v[1:] != v[:-1]) + 1).tolist(), len(v)]
        if held and v[0] != last:
            yield from make(pa.Table.from_batches(held)).to_batches()
            held = []
        for a, b in zip(ends, ends[1:], strict=False):
            if a:
                yield from make(pa.Table.from_batches(held)).to_batches()
                held = []
            held.append(batch.slice(a, b - a))
        last = v[-1]
    if held:
        yield from make(pa.Table.from_batches(held)).to_batches()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")

