"""Tables in the shared scratch folder, to cut long plans: they survive lost executors and keep plans from being run twice."""

from __future__ import annotations

import os
import tempfile
import uuid
import zipfile
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from typing import TypeVar

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession

T = TypeVar("T")
_scratch: dict[str, str] = {}
_shipped: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Sends the package to the executors, once for each application, so that their Python finds it wherever the driver has it from."""
    app = spark.sparkContext.applicationId
    top = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
    if app in _shipped or not os.path.isdir(os.path.join(top, "subtoken")):
        return
    name = os.path.join(tempfile.mkdtemp(), "subtoken_code.zip")
    with zipfile.ZipFile(name, "w") as z:
        for folder_, _, files in os.walk(os.path.join(top, "subtoken")):
            for f in files:
                if f.endswith(".py"):
                    z.write(os.path.join(folder_, f), os.path.relpath(os.path.join(folder_, f), top))
    spark.sparkContext.addPyFile(name)
    _shipped.add(app)


def folder(spark: SparkSession) -> str:
    """A folder of this application below spark.checkpoint.dir, or a local one where that is unset and all executors share this machine."""
    app = spark.sparkContext.applicationId
    if app not in _scratch:
        base = spark.conf.get("spark.checkpoint.dir", None)
        if not base and not spark.sparkContext.master.startswith("local["):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        base = base or "file://" + tempfile.mkdtemp()
        _scratch[app] = f"{base.rstrip('/')}/subtoken-{app}"
    return _scratch[app]


def fresh(spark: SparkSession, name: str) -> str:
    return f"{folder(spark)}/{name}-{uuid.uuid4().hex[:12]}"


def fresh_uri(spark: SparkSession, name: str) -> str:
    """A new folder in the scratch folder, as a URI that pyarrow's file systems open on any executor."""
    path = spark._jvm.org.apache.hadoop.fs.Path(fresh(spark, name))
    full = path.getFileSystem(spark._jsc.hadoopConfiguration()).makeQualified(path).toString()
    return "file://" + full[5:] if full.startswith("file:/") and not full.startswith("file:///") else full


def open_store(uri: str):
    """(file system, path) of a URI, for readers and writers of files that Spark has no format for."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri)


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Writes a table to the scratch folder and reads it back: cuts lineage and survives lost executors."""
    path = fresh(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def together(spark: SparkSession, *makes: Callable[[], T]) -> list[T]:
    """What each function makes, all at once: jobs of one fill the cores that another's small jobs leave idle."""
    ship(spark)
    folder(spark)
    with ThreadPoolExecutor(len(makes)) as pool:
        return [x.result() for x in [pool.submit(inheritable_thread_target(spark)(make)) for make in makes]]


def clean(spark: SparkSession) -> None:
    """Deletes what this application has left in the scratch folder; frames that read it can't be used afterwards."""
    path = spark._jvm.org.apache.hadoop.fs.Path(folder(spark))
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
