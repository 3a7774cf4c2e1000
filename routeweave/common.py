"""Session helpers: table scans, the shared scratch folder, memory of built frames."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch_dir(spark: SparkSession) -> str:
    """The shared folder that the cluster names in spark.checkpoint.dir. Without one, a temporary folder if driver and executors are one process, else an error: executors would write to their own disks."""
    shared = spark.sparkContext.getCheckpointDir() or spark.conf.get("spark.checkpoint.dir", None)
    if not shared:
        if not spark.sparkContext.master.startswith("local["):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        shared = tempfile.mkdtemp(prefix="routeweave-")
        spark.sparkContext.setCheckpointDir(shared)
    return shared.rstrip("/")


CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def materialize(df: DataFrame, name: str) -> DataFrame:
    """Cut the lineage by a table in the shared folder. What its job shuffled goes once the table is written, not when the driver happens to collect its garbage."""
    path, conf = f"{scratch_dir(df.sparkSession)}/{name}-{uuid.uuid4().hex}", df.sparkSession.conf
    before = conf.get(CLEANUP, None)
    conf.set(CLEANUP, "true")
    try:
        df.write.parquet(path)
    finally:
        if before is None:
            conf.unset(CLEANUP)
        else:
            conf.set(CLEANUP, before)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out.scratch_path = path
    return out


def discard(*tables: DataFrame) -> None:
    """Delete tables that materialize() wrote, once nothing that is still to run reads them."""
    for t in tables:
        context, path = t.sparkSession.sparkContext, t.scratch_path
        place = context._jvm.org.apache.hadoop.fs.Path(path)
        place.getFileSystem(context._jsc.hadoopConfiguration()).delete(place, True)


_kept: dict[tuple, object] = {}


def kept(spark: SparkSession, sf_dir: str, name: str, build) -> DataFrame:
    """A table built once for each application and input folder."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _kept:
        _kept[key] = materialize(build(), name)
    return _kept[key]


def pseudo(key: Column, n: Column | int) -> Column:
    """A repeatable pseudo-random number below n: the first eight hex digits of an md5, modulo n."""
    n = n if isinstance(n, Column) else F.lit(n)
    return F.pmod(F.conv(F.substring(F.md5(key), 1, 8), 16, 10).cast("long"), n)


def euclid_cost(ax, ay, bx, by) -> Column:
    """1 + the rounded up straight-line distance."""
    return (F.lit(1) + F.ceil(F.sqrt(((ax - bx) * (ax - bx) + (ay - by) * (ay - by)).cast("double")))).cast("long")
