"""Tables and files in the shared folder, and the size of what Python workers get at once."""

from __future__ import annotations

from pyspark.sql import SparkSession

from ..plans.scratch import forget, new_path, open_fs, shared_dir, stored

__all__ = ["forget", "new_path", "open_fs", "shared_dir", "small_batches", "stored"]

BATCH_BYTES = 16 << 20


def small_batches(spark: SparkSession) -> None:
    """Bounds the bytes of a batch of texts, however long they are; batches are bounded by rows alone, or by 64 MB, else."""
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(BATCH_BYTES))
