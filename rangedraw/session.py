"""Session helpers: table readers, shared scratch tables and shipping of this package to executors."""

from __future__ import annotations

import atexit
import ctypes
import gc
import sys
import tempfile
import uuid
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir. Only on a local master, where all is one machine,
    is one of our own made where that is unset; a cluster without the setting is an error."""
    own = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if own:
        return own.rstrip("/")
    sc = spark.sparkContext
    if not sc.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    if not getattr(sc, "_rangedraw_scratch", None):
        sc._rangedraw_scratch = "file://" + tempfile.mkdtemp(prefix="rangedraw-shared-")
        sc.setCheckpointDir(sc._rangedraw_scratch)
    return sc._rangedraw_scratch


def free_names(taken: list[str], *names: str) -> list[str]:
    """The names, with underscores before those that a column has already (in any case of letters)."""
    have = {c.lower() for c in taken}
    out = []
    for name in names:
        while name.lower() in have:
            name = "_" + name
        have.add(name.lower())
        out.append(name)
    return out


def tasks_for(df: DataFrame, per_task: int = 64 << 20, most: int = 20000) -> int:
    """Partitions for a shuffle of df's rows: the session's own number, or more where the size that the plan states (for
    tables the size of their files) asks for it."""
    own = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    size = int(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())
    return max(own, min(most, size // per_task)) if size < 1 << 58 else own  # beyond that the size is not known


def drop_path(spark: SparkSession, path: str) -> None:
    """Delete a scratch table through Hadoop's file system; nothing happens where it is gone."""
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def stored(df: DataFrame, name: str = "t", partition_by: list[str] | None = None, codec: str | None = None) -> DataFrame:
    """Write df as Parquet to the shared folder and read it back: cuts the lineage and survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/rangedraw/{name}-{uuid.uuid4().hex}"
    writer = df.write.option("compression", codec) if codec else df.write
    (writer.partitionBy(*partition_by) if partition_by else writer).parquet(path)
    sc = spark.sparkContext

    def clean() -> None:
        if getattr(sc, "_jsc", None) is not None:
            try:
                drop_path(spark, path)
            except Exception:  # the JVM may be gone at exit
                pass

    atexit.register(clean)
    return spark.read.schema(df.schema).parquet(path)


def leave_room() -> None:
    """For the start of a Python task that needs no tokenizer. Workers live on from task to task: tokenizers and the pieces
    that an earlier operator has kept in this one go, and freed memory is given back to the system."""
    tokens = sys.modules.get("rangedraw.llm.tokens")
    if tokens is not None:
        tokens.encoder.cache_clear()
    give_back()


def give_back() -> None:
    """Return freed memory of this Python process to the system."""
    gc.collect()
    if "pyarrow" in sys.modules:
        sys.modules["pyarrow"].default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # another C library has no such call
        pass


def ship(spark: SparkSession) -> None:
    """Send this package to the Python workers, once for each context."""
    sc = spark.sparkContext
    if getattr(sc, "_rangedraw_shipped", False):
        return
    root = Path(__file__).resolve().parent
    target = Path(tempfile.mkdtemp(prefix="rangedraw-ship-")) / "rangedraw_pkg.zip"
    with zipfile.ZipFile(target, "w", zipfile.ZIP_DEFLATED) as z:
        for p in sorted(root.rglob("*.py")):
            z.write(p, p.relative_to(root.parent))
    sc.addPyFile(str(target))
    sc._rangedraw_shipped = True
