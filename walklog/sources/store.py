"""Tables in the folder that driver and executors share: where lineage is cut and intermediate rows are kept."""

from __future__ import annotations

import tempfile
import uuid

from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

#: Folders made in this session, by the session's application.
_ROOTS: dict[str, str] = {}


def shared_dir(spark: SparkSession) -> str:
    """The folder the session names in spark.checkpoint.dir. A temporary one only where all runs on this machine."""
    at = spark.conf.get("spark.checkpoint.dir", None)
    if at:
        return at.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
    return tempfile.mkdtemp(prefix="walklog-")


def scratch(spark: SparkSession, name: str) -> str:
    """A fresh path in the shared folder; what lies there is deleted when the application ends."""
    app = spark.sparkContext.applicationId
    if app not in _ROOTS:
        root = f"{shared_dir(spark)}/walklog-{uuid.uuid4().hex}"
        path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(root)
        fs = path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
        fs.mkdirs(path)
        fs.deleteOnExit(path)
        _ROOTS[app] = root
    return f"{_ROOTS[app]}/{name}-{uuid.uuid4().hex}"


def keep(df: DataFrame, name: str = "kept") -> tuple[DataFrame, int]:
    """The rows written once and read back, and their number, counted while they are written."""
    seen, at = Observation(), scratch(df.sparkSession, name)
    df.observe(seen, F.count(F.lit(1)).alias("n")).write.parquet(at)
    out = df.sparkSession.read.schema(df.schema).parquet(at)
    try:
        return out, seen.get["n"]
    except Py4JJavaError:  # a plan found to be empty loses its observation
        return out, out.count()


def kept(df: DataFrame, name: str = "kept") -> DataFrame:
    return keep(df, name)[0]
