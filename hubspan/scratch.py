"""Where intermediate tables go: the folder that the session names in ``spark.checkpoint.dir``."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

#: Stored tables of this process, in order.
_made: list[str] = []


def noted(path: str) -> str:
    """A folder that :func:`clear` deletes too."""
    _made.append(path)
    return path


def mark() -> int:
    """Where the tables made from now on begin, for :func:`clear`."""
    return len(_made)


def clear(spark: SparkSession, since: int = 0, but_last: int = 0) -> int:
    """Deletes the tables that :func:`stored` has made since a :func:`mark`, but for the last ones, once nothing reads them any more; the number of tables. Checkpoints go by ``spark.cleaner.referenceTracking.cleanCheckpoints``."""
    gone = 0
    conf = spark.sparkContext._jsc.hadoopConfiguration()
    old = _made[since : max(since, len(_made) - but_last)]
    del _made[since : since + len(old)]
    for name in old:
        path = spark._jvm.org.apache.hadoop.fs.Path(name)
        gone += bool(path.getFileSystem(conf).delete(path, True))
    return gone


def release(spark: SparkSession) -> None:
    """Has the driver drop what nothing refers to any more, for its shuffle files go with it; else they stay until its heap happens to fill."""
    spark._jvm.System.gc()


def shared_dir(spark: SparkSession) -> str:
    """The folder that the driver and all executors share; a temporary one is made only for a local session without the setting."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    sc = spark.sparkContext
    if not sc.getCheckpointDir():
        if sc.master.startswith("local[") or sc.master == "local":
            made = tempfile.mkdtemp(prefix="hubspan-")
            atexit.register(shutil.rmtree, made, True)
        else:
            made = spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_checkpoints"
        sc.setCheckpointDir(made)
    return sc.getCheckpointDir().rstrip("/")


def cut(df: DataFrame) -> DataFrame:
    """A reliable checkpoint: lineage ends here, and the copy outlives any executor."""
    spark = df.sparkSession
    home = shared_dir(spark)
    if not spark.sparkContext.getCheckpointDir():
        spark.sparkContext.setCheckpointDir(home)
    return df.checkpoint(eager=True)


def stored(df: DataFrame, name: str, by: str | None = None) -> DataFrame:
    """The same as :func:`cut` in columnar form, for wide or large tables; `by` names a column that becomes a level of folders."""
    path = noted(f"{shared_dir(df.sparkSession)}/{name}-{uuid.uuid4().hex}")
    (df.write.partitionBy(by) if by else df.write).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
