"""Where intermediate results are kept between jobs."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir, which driver and executors share; a folder of our own only where it is unset and the master is local."""
    sc = spark.sparkContext
    at = spark.conf.get("spark.checkpoint.dir", None) or sc.getConf().get("spark.checkpoint.dir")
    if at:
        return at.rstrip("/")
    known = sc._jsc.sc().getCheckpointDir()
    if known.isDefined():
        return known.get().rstrip("/")
    if not sc.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir is unset: a cluster needs a folder that all its machines see")
    own = "file://" + tempfile.mkdtemp(prefix="cmpjoin-")
    sc.setCheckpointDir(own)
    return own


def fresh_path(spark: SparkSession, label: str) -> str:
    return f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"


def stage(df: DataFrame, label: str = "stage", group_bytes: int | None = None) -> DataFrame:
    """Write df to the shared folder and read it back: it is computed once, later uses share it, lineage ends here and lost executors cost nothing. group_bytes: size of the file's row groups where rows are large, as a group is held whole."""
    path = fresh_path(df.sparkSession, label)
    groups = {"parquet.block.size": str(group_bytes), "parquet.page.size.row.check.min": "8"} if group_bytes else {}
    df.write.options(**groups).parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._staged_at = path
    return out


def release(*staged: DataFrame) -> None:
    """Delete what stage wrote, once nothing that is still to be computed reads it. Others than results of stage are left alone."""
    for df in staged:
        path = df.__dict__.pop("_staged_at", None)
        if path:
            spark = df.sparkSession
            at = spark._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)
