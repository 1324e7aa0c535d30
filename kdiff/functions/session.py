"""Runtime settings that the Arrow kernels rely on."""

from __future__ import annotations

import tempfile

from pyspark.sql import SparkSession

#: Bytes of a record batch between the JVM and Python; a row above it makes a batch of its own.
BATCH_BYTES = 2 << 20
_KEY = "spark.sql.execution.arrow.maxBytesPerBatch"


def bounded_batches(spark: SparkSession) -> None:
    """Record batches are bounded by bytes and not by rows alone, since rows here can be long texts or index shards."""
    now = spark.conf.get(_KEY).removesuffix("b")
    if not now.isdigit() or int(now) > BATCH_BYTES:
        spark.conf.set(_KEY, str(BATCH_BYTES))


def shared_folder(spark: SparkSession) -> str:
    """The folder of checkpoints, which driver and executors share; set from ``spark.checkpoint.dir`` if it isn't yet.

    Without one a cluster is refused; only a session in one process gets a temporary folder of its own.
    """
    sc = spark.sparkContext
    now = sc._jsc.sc().getCheckpointDir()
    found = sc.getConf().get("spark.checkpoint.dir") or now.getOrElse(None)
    if not found:
        if not sc.master.startswith("local[") and sc.master != "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        found = tempfile.mkdtemp(prefix="kdiff_checkpoint_")
    if now.isEmpty():
        sc.setCheckpointDir(found)
    return found.rstrip("/")
