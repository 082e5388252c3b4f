"""Where intermediate tables live: the folder that all executors share."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

#: Used only on one machine (a local master) when the session names no shared folder.
FALLBACK_DIR = "/tmp/checkpoints/mvcube"


def shared_path(spark: SparkSession, name: str) -> str:
    """A fresh path in the folder that ``spark.checkpoint.dir`` names; on a cluster it has to be set."""
    root, master = spark.conf.get("spark.checkpoint.dir", None), spark.conf.get("spark.master", "local")
    if not root and (not master.startswith("local") or master.startswith("local-cluster")):
        raise RuntimeError("spark.checkpoint.dir has to name a folder that all executors share")
    root = root or FALLBACK_DIR
    return f"{root.rstrip('/')}/mvcube/{name}-{uuid.uuid4().hex}"


def persist(df: DataFrame, path: str, partition_by: str | None = None) -> DataFrame:
    """Writes the frame and reads it back: the lineage ends here and a lost executor costs no recomputation."""
    writer = df.write.mode("overwrite")
    (writer.partitionBy(partition_by) if partition_by else writer).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
