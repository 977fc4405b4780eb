"""What the engine needs of a Spark session; settings fixed at start are never touched."""

from __future__ import annotations

import os
import re
import tempfile
import uuid
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or a temporary one where it is unset and all run in one process (tests)."""
    where = spark.conf.get("spark.checkpoint.dir", None)
    if not where:
        if not re.match(r"local(\[|$)", spark.sparkContext.master):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        where = _local_dir()
    return where.rstrip("/")


_LOCAL: list[str] = []


def _local_dir() -> str:
    if not _LOCAL:
        _LOCAL.append("file://" + tempfile.mkdtemp(prefix="edgeldp-"))
    return _LOCAL[0]


def cut(df: DataFrame) -> DataFrame:
    """The same rows with a new lineage, read from reliable files in the shared folder.

    Spark deletes the shuffle files of a lineage when the driver's garbage collector finds it unused;
    it is called here, so that the files of finished steps don't stay until the job ends.
    """
    context = df.sparkSession.sparkContext
    if context._jsc.sc().getCheckpointDir().isEmpty():
        context.setCheckpointDir(shared_dir(df.sparkSession))
    made = df.checkpoint(eager=True)
    context._jvm.System.gc()
    return made


def scratch(spark: SparkSession, name: str) -> str:
    """A new path in the shared folder."""
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def written(df: DataFrame) -> DataFrame:
    """The same rows read from a Parquet table in the shared folder, for the steps of iterations.

    A checkpointed table keeps the size that was estimated for its plan.  Joins multiply these sizes, so
    that in a loop the number of their digits grows by a factor a round; a written one has the size of its files.
    """
    path = scratch(df.sparkSession, "step")
    df.write.parquet(path)
    df.sparkSession.sparkContext._jvm.System.gc()  # frees shuffle files, as in cut
    return df.sparkSession.read.schema(df.schema).parquet(path)


def ship_package(spark: SparkSession) -> None:
    """Let the executors' Python find this package unless their import path has it already; once for each context."""
    root = Path(__file__).resolve().parents[1]
    context = spark.sparkContext
    if str(root) in os.environ.get("PYTHONPATH", "").split(os.pathsep) or getattr(context, "_edgeldp_shipped", False):
        return
    if context.master.startswith("local") and not context.master.startswith("local-cluster"):
        context.environment["PYTHONPATH"] = os.pathsep.join(filter(None, [str(root), context.environment.get("PYTHONPATH")]))
    else:
        path = f"{tempfile.mkdtemp(prefix='edgeldp-')}/edgeldp.zip"  # executors fetch it from the driver as long as that lives
        with zipfile.ZipFile(path, "w") as z:
            for p in sorted(root.glob("edgeldp/**/*.py")):
                z.write(p, p.relative_to(root))
        context.addPyFile(path)
    context._edgeldp_shipped = True
