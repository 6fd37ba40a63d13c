"""Tables in the folder that driver and executors share.

Operators cut lineage by writing a Parquet table below ``spark.checkpoint.dir`` and reading it
again, so a lost executor costs the tasks in flight and never an earlier stage. Nothing here
touches a machine-local path on a cluster: a local folder is made only where the master is a
single JVM and the setting is absent, as in tests.
"""

from __future__ import annotations

import re
import tempfile
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

_KEY = "spark.checkpoint.dir"
_LOCAL_ROOTS: dict[str, str] = {}


def shared_root(spark: SparkSession) -> str:
    """The shared folder of this session, ending in a folder of this application's own."""
    app = spark.sparkContext.applicationId
    root = spark.conf.get(_KEY, None) or spark.sparkContext.getConf().get(_KEY)
    if not root:
        if not re.match(r"local(\[|$)", spark.sparkContext.master):
            raise ValueError(f"{_KEY} must name a folder that driver and executors share")
        root = _LOCAL_ROOTS.get(app)
        if root is None:
            root = _LOCAL_ROOTS[app] = tempfile.mkdtemp(prefix="boolsel-")
    return f"{root.rstrip('/')}/boolsel-{app}"


def fresh_path(spark: SparkSession, name: str) -> str:
    """A path in the shared folder that no other call gets."""
    return f"{shared_root(spark)}/{name}-{uuid.uuid4().hex}"


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` to the shared folder and return a scan of what was written."""
    return materialised(df, name)[0]


def materialised(df: DataFrame, name: str) -> tuple[DataFrame, str]:
    """``materialise``, and the table's name, by which it can be dropped."""
    spark = df.sparkSession
    path = fresh_path(spark, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path), path.rsplit("/", 1)[1]


def _folder(spark: SparkSession, path: str) -> tuple:
    path = spark._jvm.org.apache.hadoop.fs.Path(path)
    return path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), path


def made_in(spark: SparkSession) -> list[str]:
    """The names of this application's scratch tables."""
    fs, root = _folder(spark, shared_root(spark))
    return [s.getPath().getName() for s in fs.listStatus(root)] if fs.exists(root) else []


def drop(spark: SparkSession, names: list[str]) -> None:
    """Delete scratch tables by name; scans of them stop working."""
    for name in names:
        fs, path = _folder(spark, f"{shared_root(spark)}/{name}")
        fs.delete(path, True)


def materialise_alone(make: Callable[[], DataFrame], name: str, spark: SparkSession) -> DataFrame:
    """``materialise`` what ``make`` returns, and drop the tables that were made on the way to it.

    The caller sees to it that nothing else makes scratch tables meanwhile and that only the result is read later.
    """
    before = set(made_in(spark))
    df, own = materialised(make(), name)
    drop(spark, sorted(set(made_in(spark)) - before - {own}))
    return df


def drop_all(spark: SparkSession) -> None:
    """Delete every scratch table of this application; scans of them stop working."""
    fs, root = _folder(spark, shared_root(spark))
    fs.delete(root, True)
