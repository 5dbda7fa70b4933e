"""Tables in the folder that driver and executors share: the cuts of lineage of this library."""

from __future__ import annotations

import atexit
import contextlib
import shutil
import tempfile
import uuid
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession

#: Scratch tables of this process that are still there: path to the session that wrote it.
_SCRATCH: dict[str, SparkSession] = {}


def shared_dir(spark: SparkSession) -> str:
    """The folder in ``spark.checkpoint.dir``. Unset: a temporary folder if Spark runs in this one process, else an error,
    since on a cluster no executor could read what another one wrote there."""
    sc = spark.sparkContext
    base = spark.conf.get("spark.checkpoint.dir", None) or sc.getConf().get("spark.checkpoint.dir", None)
    if not base:
        if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        base = getattr(sc, "_tidelake_dir", None)
        if base is None:
            base = sc._tidelake_dir = tempfile.mkdtemp(prefix="tidelake-")
            atexit.register(shutil.rmtree, base, ignore_errors=True)
    return base.rstrip("/")


def remove(spark: SparkSession, path: str) -> None:
    """Deletes a table of ``materialise``."""
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).delete(p, True)
    _SCRATCH.pop(path, None)


def materialise(df: DataFrame, name: str, partition_by: list[str] | None = None, scratch: bool = False) -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it back: a cut of lineage that survives lost executors.

    A ``scratch`` table serves one answer: ``scratch_tables`` deletes it at its end, ``sweep`` at any time.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    if scratch:
        _SCRATCH[path] = spark
    writer = df.write.option("compression", "zstd")
    (writer.partitionBy(*partition_by) if partition_by else writer).parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.__dict__["tidelake_path"] = path
    return out


def sweep(keep: frozenset[str] = frozenset()) -> int:
    """Deletes the scratch tables that are not in ``keep``; how many. Answers read from them must be finished."""
    gone = [(p, s) for p, s in _SCRATCH.items() if p not in keep]
    for path, spark in gone:
        remove(spark, path)
    return len(gone)


@contextlib.contextmanager
def scratch_tables() -> Iterator[None]:
    """Deletes, at its end, the scratch tables that were written inside."""
    before = frozenset(_SCRATCH)
    try:
        yield
    finally:
        sweep(before)


def _at_exit() -> None:
    with contextlib.suppress(Exception):  # the session may be gone, and the folder with it
        sweep()


atexit.register(_at_exit)
