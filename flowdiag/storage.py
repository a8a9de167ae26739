"""Where loops keep their rounds: a folder that all executors share."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """A new path under ``spark.checkpoint.dir``; only a single-process session without it uses a local folder."""
    conf = spark.sparkContext.getConf()
    root = conf.get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        master = conf.get("spark.master", "")
        single = master.startswith("local") and "cluster" not in master
        root = tempfile.gettempdir() if single else spark.conf.get("spark.sql.warehouse.dir")
    return f"{root.rstrip('/')}/flowdiag-rounds/{uuid.uuid4().hex}"


def keep(df: DataFrame) -> DataFrame:
    """df written to Parquet and read back: lineage ends, and a lost executor costs one round at most."""
    path = shared_folder(df.sparkSession)
    df.write.parquet(path)
    return _at(df.sparkSession.read.schema(df.schema).parquet(path), path)


def cut(df: DataFrame) -> DataFrame:
    """df written by ``checkpoint``: as ``keep``, but every row comes back in the partition it was in."""
    context = df.sparkSession.sparkContext
    if context.getCheckpointDir() is None:
        context.setCheckpointDir(shared_folder(df.sparkSession))
    done = df.checkpoint()
    file = done._jdf.queryExecution().analyzed().rdd().getCheckpointFile()
    return _at(done, file.get() if file.isDefined() else None)


@contextmanager
def dealt_into(spark: SparkSession, n: int | None) -> Iterator[None]:
    """What is planned inside deals sums into n tasks, uncoalesced; None leaves it to the session.

    Unlike an explicit repartition this leaves the engine's own partial sums below the exchange.
    """
    mine = {"spark.sql.shuffle.partitions": str(n), "spark.sql.adaptive.coalescePartitions.enabled": "false"} if n else {}
    before = {k: spark.conf.get(k) for k in mine}
    try:
        for k, v in mine.items():
            spark.conf.set(k, v)
        yield
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)


def keep_dealt(df: DataFrame, key: str, n: int, moved: bool = False) -> DataFrame:
    """df as a table bucketed and sorted by key: joins and sums by key need no exchange of it.  Rows that ``moved`` into
    n partitions by key before stay there, in the order they are in.

    The table lies in the shared folder and its name in the session's catalogue; ``discard`` removes both.
    """
    path, name = shared_folder(df.sparkSession), f"flowdiag_{uuid.uuid4().hex}"
    rows = df.write.bucketBy(n, key) if moved else df.repartition(n, key).write.bucketBy(n, key).sortBy(key)
    rows.format("parquet").option("path", path).saveAsTable(name)
    out = _at(df.sparkSession.table(name), path)
    out._flowdiag_table = name
    return out


def _at(df: DataFrame, path: str | None) -> DataFrame:
    df._flowdiag_path = path
    return df


def discard(*spent: DataFrame | None) -> None:
    """Delete what ``keep``, ``cut`` or ``keep_dealt`` wrote, once nothing reads it any more."""
    for df in spent:
        path = getattr(df, "_flowdiag_path", None)
        if path is None:
            continue
        spark = df.sparkSession
        if name := getattr(df, "_flowdiag_table", None):
            spark.sql(f"DROP TABLE IF EXISTS {name}")
        at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)
        df._flowdiag_path = None
