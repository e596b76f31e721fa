"""Small helpers around a session that somebody else has started."""

from __future__ import annotations

import os
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

ROOT = str(Path(__file__).resolve().parent.parent)
#: Bits of an estimated size from which it is dropped: it says nothing any more.
MOST_BITS = 512


def ship(spark: SparkSession) -> SparkSession:
    """Let Python workers started from now on import this package from the path the driver uses.

    A cluster that installs the package with ``--py-files`` or in its image does not need this; it
    is harmless there.
    """
    env = spark.sparkContext.environment
    parts = [p for p in (env.get("PYTHONPATH") or os.environ.get("PYTHONPATH", "")).split(os.pathsep) if p]
    if ROOT not in parts:
        parts.insert(0, ROOT)
    env["PYTHONPATH"] = os.pathsep.join(parts)
    return spark


def checkpointed(df: DataFrame, eager: bool = True) -> DataFrame:
    """Cut the lineage through reliable storage (never executor-local blocks).

    The folder is the one in ``spark.checkpoint.dir``. Only a local session may have none: it gets one under its
    warehouse. On a cluster that folder need not be shared, so there it is an error.

    Spark multiplies the estimated sizes of what is joined, exactly, and a checkpoint keeps the product: over the rounds of a
    loop the digits grow as a power and fill the driver's memory. Absurd estimates become that of a table of unknown size.
    """
    spark = df.sparkSession
    sc = spark.sparkContext
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        given = spark.conf.get("spark.checkpoint.dir", None)
        if not given and not sc.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        sc.setCheckpointDir(given or spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_checkpoints")
    kept = df.checkpoint(eager=eager)
    if estimated_bits(kept) <= MOST_BITS:
        return kept
    own = kept._jdf
    return DataFrame(spark._jsparkSession.internalCreateDataFrame(own.queryExecution().toRdd(), own.schema(), False), spark)


def estimated_bits(df: DataFrame) -> float:
    """Bits of the estimated size of the frame in bytes."""
    try:
        return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())).bit_length()
    except ValueError:  # more digits than Python reads
        return float("inf")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
