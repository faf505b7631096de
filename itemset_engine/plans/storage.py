"""Shared staging storage and code shipping.

Lineage is cut by writing a table below the folder that the cluster names in
``spark.checkpoint.dir``; every executor can read such a table again after another executor is
lost.  Only where that setting is absent (local tests) does a temporary folder stand in.
"""

from __future__ import annotations

import atexit
import contextlib
import os
import shutil
import tempfile
import uuid
import zipfile
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession

_LOCAL: dict[str, str] = {}


def shared_dir(spark: SparkSession) -> str:
    """The folder for staged tables: ``spark.checkpoint.dir``, else a temporary one (local mode only)."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a shared folder on a cluster")
    if "dir" not in _LOCAL:
        _LOCAL["dir"] = tempfile.mkdtemp(prefix="itemset-engine-")
        atexit.register(shutil.rmtree, _LOCAL["dir"], ignore_errors=True)
    return "file://" + _LOCAL["dir"]


def new_path(spark: SparkSession, label: str) -> str:
    return f"{shared_dir(spark)}/staged-{label}-{uuid.uuid4().hex}"


#: Paths of the tables staged inside each open ``owner``, the innermost last.
_OWNED: list[list[str]] = []


@contextlib.contextmanager
def owner(spark: SparkSession) -> Iterator[None]:
    """Tables staged inside are deleted at the end, so what is read from them has to be written or counted before."""
    paths: list[str] = []
    _OWNED.append(paths)
    try:
        yield
    finally:
        _OWNED.remove(paths)
        for path in paths:
            _delete(spark, path)


def _delete(spark: SparkSession, path: str) -> None:
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def stage(df: DataFrame, label: str, owned: bool = True) -> DataFrame:
    """Write ``df`` once as Parquet in the shared folder and return the table read back; an open ``owner`` deletes it unless ``owned`` is False."""
    path = new_path(df.sparkSession, label)
    if owned and _OWNED:
        _OWNED[-1].append(path)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def unstage(staged: DataFrame) -> None:
    """Delete a staged table that nothing will read again."""
    for path in {f.rsplit("/", 1)[0] for f in staged.inputFiles()}:
        _delete(staged.sparkSession, path)


def ship_package(spark: SparkSession) -> None:
    """Send this package to the Python workers once per Spark context."""
    sc = spark.sparkContext
    if getattr(sc, "_itemset_engine_shipped", False):
        return
    top = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    folder = tempfile.mkdtemp(prefix="itemset-engine-code-")
    atexit.register(shutil.rmtree, folder, ignore_errors=True)
    target = os.path.join(folder, "itemset_engine_code.zip")
    with zipfile.ZipFile(target, "w", zipfile.ZIP_DEFLATED) as z:
        for where, _, names in os.walk(top):
            for name in names:
                if name.endswith(".py"):
                    full = os.path.join(where, name)
                    z.write(full, os.path.join("itemset_engine", os.path.relpath(full, top)))
    sc.addPyFile(target)
    sc._itemset_engine_shipped = True
