"""Session helpers shared by every operator: durable lineage cuts and small configuration reads."""

from __future__ import annotations

import tempfile
import threading

from pyspark.sql import DataFrame, SparkSession


def ensure_checkpoint_dir(spark: SparkSession) -> str:
    """The shared checkpoint folder of the session. Without one, a local session gets a temporary folder and a cluster an error."""
    sc = spark.sparkContext
    current = sc.getCheckpointDir()
    if current:
        return current
    named = sc.getConf().get("spark.checkpoint.dir", None) or spark.conf.get("spark.checkpoint.dir", None)
    if not named and not sc.master.split("[")[0] == "local":
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="latticespark-ckpt-"))
    return sc.getCheckpointDir()


def cut(df: DataFrame) -> DataFrame:
    """Materialise ``df`` once in the shared checkpoint folder and forget its lineage (survives lost executors).

    The shuffle files behind ``df`` are not needed any more. Spark's cleaner removes them once the driver has collected what refers to
    them, so a collection is asked for a little later: a long chain of steps then holds the disk of its largest steps and not of all.
    """
    spark = df.sparkSession
    ensure_checkpoint_dir(spark)
    out = df.checkpoint(eager=True)
    _collect_later(spark)
    return out


_pending: list[threading.Timer] = []


def _collect_later(spark: SparkSession, seconds: float = 1.5) -> None:
    """One collection on the driver after the released Python handles, which are let go once a second, have reached it."""

    def run() -> None:
        _pending.clear()
        try:
            spark.sparkContext._jvm.System.gc()
        except Exception:  # the session has ended meanwhile; nothing is left to release
            pass

    if not _pending:
        _pending.append(threading.Timer(seconds, run))
        _pending[0].daemon = True
        _pending[0].start()


def shuffle_partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))
