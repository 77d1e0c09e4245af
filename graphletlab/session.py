"""What a job needs of its session: the package on the workers, and a folder that driver and executors share."""

from __future__ import annotations

import atexit
import os
import shutil
import tempfile
import uuid
import zipfile
from collections.abc import Callable
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

_SHIPPED: set[str] = set()
_OWN_DIR: list[str] = []


def ship_package(spark: SparkSession) -> None:
    """Sends this package to the Python workers once per application, as --py-files would."""
    app = spark.sparkContext.applicationId
    if app in _SHIPPED:
        return
    root = Path(__file__).resolve().parent
    if root.suffix == ".zip" or not root.is_dir():
        return
    folder = tempfile.mkdtemp(prefix="graphletlab-")
    target = os.path.join(folder, "graphletlab_package.zip")
    with zipfile.ZipFile(target, "w") as z:
        for p in sorted(root.rglob("*.py")):
            z.write(p, f"{root.name}/{p.relative_to(root)}")
    spark.sparkContext.addPyFile(target)
    _SHIPPED.add(app)
    atexit.register(shutil.rmtree, folder, True)


def shared_dir(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir; where that is unset, on a local master, a folder of our own that goes at exit."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if base:
        return base.rstrip("/")
    if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    if not _OWN_DIR:
        _OWN_DIR.append(tempfile.mkdtemp(prefix="graphletlab-shared-"))
        atexit.register(shutil.rmtree, _OWN_DIR[0], True)
    return f"file://{_OWN_DIR[0]}"


#: Paths that scratch_path() has given out, in order.
_MADE: list[str] = []


def scratch_path(spark: SparkSession, name: str) -> str:
    """A path in the shared folder that no other call gets."""
    _MADE.append(f"{shared_dir(spark)}/graphletlab/{name}-{uuid.uuid4().hex}")
    return _MADE[-1]


def write_scratch(df: DataFrame, name: str) -> DataFrame:
    """Cuts the lineage: writes df as Parquet into the shared folder and reads it back. It survives lost executors."""
    path = scratch_path(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def remove_path(spark: SparkSession, path: str) -> None:
    """Deletes a path through Hadoop's file systems, so that any store works."""
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def write_and_clear(make: Callable[[], DataFrame], name: str) -> DataFrame:
    """write_scratch() of what make() gives; then what was written on the way is deleted, since nothing reads it any more."""
    mark = len(_MADE)
    out = write_scratch(make(), name)
    spark, made = out.sparkSession, _MADE[mark:-1]
    del _MADE[mark:-1]
    for path in made:
        remove_path(spark, path)
    return out


def shuffle_partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))
