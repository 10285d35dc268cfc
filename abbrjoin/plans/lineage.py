"""Cutting lineage where a frame is read several times."""

from __future__ import annotations

from pyspark.sql import DataFrame


def cut(df: DataFrame) -> DataFrame:
    """A checkpoint in the shared folder that spark.checkpoint.dir names; where none is set, beside the session's tables or, in a local session, in a temporary folder."""
    spark = df.sparkSession
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        where = spark.conf.get("spark.checkpoint.dir", None)
        if not where and context.master.split("[")[0] == "local":
            import tempfile

            where = tempfile.mkdtemp(prefix="abbrjoin-")
        context.setCheckpointDir(where or spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/abbrjoin-checkpoints")
    return df.checkpoint()
