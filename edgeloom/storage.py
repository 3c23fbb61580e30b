"""Shared scratch storage: where intermediate tables go so that they outlive a lost executor.

Every multi-pass operator cuts its lineage by writing a Parquet table below the folder that the
cluster names in ``spark.checkpoint.dir``.  Parquet (rather than RDD checkpoints) keeps column
pruning and gives Catalyst an honest size estimate for the next join.
"""

from __future__ import annotations

import itertools
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: A side of a join is broadcast only when its counted rows stay below this.
BROADCAST_ROWS = 100_000
#: After so many scratch tables the driver's JVM collects its garbage.
COLLECT_EVERY = 4
#: Options of a Parquet table whose files are as large as its rows.
PLAIN = {"compression": "none", "parquet.enable.dictionary": "false"}


def shared_dir(spark: SparkSession) -> str:
    """The folder shared by driver and executors; a local one is set only where none is configured."""
    sc = spark.sparkContext
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        root = sc.getCheckpointDir()
        if not root:
            sc.setCheckpointDir(tempfile.mkdtemp(prefix="edgeloom-"))
            root = sc.getCheckpointDir()
    return root.rstrip("/")


def application_dir(spark: SparkSession) -> str:
    """The part of the shared folder that belongs to this application alone."""
    return f"{shared_dir(spark)}/edgeloom/{spark.sparkContext.applicationId}"


def scratch_path(spark: SparkSession, label: str) -> str:
    return f"{application_dir(spark)}/{label}-{uuid.uuid4().hex}"


def materialize(df: DataFrame, label: str, plain: bool = False) -> DataFrame:
    """Write ``df`` once to shared scratch and return a reader of it (lineage ends here).

    plain: without compression and dictionaries.  Catalyst takes a file's size for that of its rows, and ids and levels
    shrink so much that a table of some MB can fill the driver's memory when it is broadcast.
    """
    spark = df.sparkSession
    path = scratch_path(spark, label)
    writer = df.write.options(**PLAIN) if plain else df.write
    writer.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._edgeloom_path = path
    _collect_garbage(spark)
    for made in _scopes:
        made.append(out)
    return out


_written = itertools.count(1)


def _collect_garbage(spark: SparkSession) -> None:
    """Every ``COLLECT_EVERY``-th call frees what finished jobs left on the driver.

    Loops run some hundred small jobs, whose plans, generated classes, shuffles and broadcasts die at once.  Left alone,
    the JVM takes all of its heap before it looks for them, whatever the size of the input; a full collection also gives
    heap back, and lets Spark delete the shuffle files and broadcasts on executors.
    """
    if next(_written) % COLLECT_EVERY == 0:
        spark.sparkContext._jvm.System.gc()


#: Tables made since each open scope began.
_scopes: list[list[DataFrame]] = []


@contextmanager
def scratch_scope() -> Iterator[None]:
    """Delete what is materialized inside once nothing reads it any more, that is, on leaving."""
    made: list[DataFrame] = []
    _scopes.append(made)
    try:
        yield
    finally:
        _scopes.remove(made)
        discard(*made)


def write_text(spark: SparkSession, path: str, text: str) -> None:
    """A small file that appears whole or not at all (written aside, then renamed)."""
    jvm, conf = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    aside, at = jvm.org.apache.hadoop.fs.Path(f"{path}.tmp"), jvm.org.apache.hadoop.fs.Path(path)
    fs = at.getFileSystem(conf)
    out = fs.create(aside, True)
    out.write(bytearray(text.encode()))
    out.close()
    fs.delete(at, False)
    fs.rename(aside, at)


def read_texts(spark: SparkSession, folder: str) -> dict[str, str]:
    """Name and text of the small files of a folder (none if it isn't there)."""
    jvm, conf = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    at = jvm.org.apache.hadoop.fs.Path(folder)
    fs = at.getFileSystem(conf)
    out = {}
    for f in fs.listStatus(at) if fs.exists(at) else ():
        name = f.getPath().getName()
        if f.isFile() and not name.endswith(".tmp"):
            stream = fs.open(f.getPath())
            out[name] = bytes(jvm.org.apache.commons.io.IOUtils.toByteArray(stream)).decode()
            stream.close()
    return out


def rounds(most: int | None, what: str) -> Iterator[int]:
    """0, 1, ... for a loop that breaks when it has finished; past ``most`` rounds (None: no limit) it raises."""
    for r in itertools.count():
        if most is not None and r >= most:
            raise RuntimeError(f"{what} has not finished after {most} rounds")
        yield r


def discard(*tables: DataFrame) -> None:
    """Delete materialized tables that nothing reads any more (a no-op for other frames)."""
    for df in tables:
        path = getattr(df, "_edgeloom_path", None)
        if path:
            sc = df.sparkSession.sparkContext
            at = sc._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(sc._jsc.hadoopConfiguration()).delete(at, True)


def drop_scratch(spark: SparkSession) -> None:
    """Delete every scratch table of this application (call when results are written); others' stay."""
    jvm = spark.sparkContext._jvm
    path = jvm.org.apache.hadoop.fs.Path(application_dir(spark))
    path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def broadcast_if_small(df: DataFrame, limit: int = BROADCAST_ROWS) -> DataFrame:
    """Hint a broadcast only after counting (at most ``limit`` + 1) rows; otherwise leave the plan alone."""
    return F.broadcast(df) if df.limit(limit + 1).count() <= limit else df
