"""Session helpers: a local session for tests, and scratch space that every executor can reach."""

from __future__ import annotations

import atexit
import gc
import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def local_session(cores: int = 8, memory: str = "8g", shuffle_partitions: int | None = None) -> SparkSession:
    """A local session for tests and the bench; on a cluster use the session you are given."""
    return (
        SparkSession.builder.master(f"local[{cores}]")
        .config("spark.sql.shuffle.partitions", str(shuffle_partitions or cores))
        .config("spark.driver.memory", memory)
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )


def shared_dir(spark: SparkSession) -> str:
    """The folder of ``spark.checkpoint.dir``; a temporary one is set only where none is named, and only in one JVM (tests)."""
    jsc = spark.sparkContext._jsc.sc()
    named = spark.sparkContext.getConf().get("spark.checkpoint.dir") or (
        jsc.getCheckpointDir().get() if jsc.getCheckpointDir().isDefined() else None
    )
    if not named:
        if not re.match(r"local(\[|$)", spark.sparkContext.master):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        named = tempfile.mkdtemp(prefix="placegraph-")
        spark.sparkContext.setCheckpointDir(named)
    return named


def _delete(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


class Scratch:
    """Intermediate tables in the shared folder.

    ``keep(df)`` writes ``df`` as Parquet and reads it back: lineage is cut, a lost executor costs
    nothing that was already written, and the reread has sizes that AQE can use. ``drop`` removes
    what is no longer needed; the rest goes when the process ends.
    """

    def __init__(self, spark: SparkSession):
        self.spark = spark
        self.root = f"{shared_dir(spark).rstrip('/')}/placegraph-{uuid.uuid4().hex}"
        self.last = 0
        atexit.register(self.drop)

    def path(self) -> str:
        self.last += 1
        return f"{self.root}/t{self.last}"

    def keep(self, df: DataFrame) -> DataFrame:
        where = self.path()
        df.write.parquet(where)
        out = self.spark.read.schema(df.schema).parquet(where)
        out._scratch_path = where
        return out

    def stored(self, df: DataFrame) -> DataFrame:
        """``df`` itself if it was read back from scratch space already, else kept."""
        return df if getattr(df, "_scratch_path", None) else self.keep(df)

    def free(self, *dfs: DataFrame) -> None:
        """Remove kept tables that nothing reads any more."""
        for df in dfs:
            if getattr(df, "_scratch_path", None):
                _delete(self.spark, df._scratch_path)

    def settle(self) -> None:
        """Have Spark remove the shuffle files of plans that nothing holds any more; else they stay until the driver's heap is full."""
        gc.collect()
        self.spark.sparkContext._jvm.System.gc()

    def drop(self) -> None:
        try:
            _delete(self.spark, self.root)
        except Exception:  # the JVM may have ended first
            pass


#: Bytes of an Arrow batch sent to Python: bounds what a task holds outside the heap, and in the worker.
BATCH_BYTES = 8 << 20


def ship(spark: SparkSession) -> SparkSession:
    """Send this package to the Python workers (once a context), so that tasks can import it anywhere.

    Also lowers this session's limit of bytes in an Arrow batch from Spark's own to ``BATCH_BYTES`` (a runtime setting).
    """
    import os
    import zipfile

    limit = "spark.sql.execution.arrow.maxBytesPerBatch"
    if spark.conf.get(limit) == "67108864b":  # nobody chose it
        spark.conf.set(limit, str(BATCH_BYTES))
    sc = spark.sparkContext
    if getattr(sc, "_placegraph_shipped", None) != sc.applicationId:
        here = os.path.dirname(os.path.abspath(__file__))
        archive = os.path.join(tempfile.mkdtemp(prefix="placegraph-code-"), "placegraph_code.zip")
        with zipfile.ZipFile(archive, "w", zipfile.ZIP_DEFLATED) as z:
            for folder, _, names in os.walk(here):
                for name in names:
                    if name.endswith(".py"):
                        full = os.path.join(folder, name)
                        z.write(full, os.path.relpath(full, os.path.dirname(here)))
        sc.addPyFile(archive)
        sc._placegraph_shipped = sc.applicationId
    return spark
