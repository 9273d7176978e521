"""Tables in the folder that driver and executors share, to cut lineage between stages."""

from __future__ import annotations

import pickle
import sys
import types
import uuid

from pyarrow import fs as pafs
from pyspark import cloudpickle
from pyspark.sql import DataFrame, SparkSession

from basketgrove.sources.staging import delete, discard
from basketgrove.sources.staging import shared_folder as folder

__all__ = ["Shared", "delete", "discard", "file_system", "folder", "materialise"]


def materialise(df: DataFrame) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: lost executors lose none of it."""
    path = folder(df.sparkSession)
    df.write.option("compression", "zstd").parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out.shared_path = path
    return out


def file_system(path: str) -> tuple[pafs.FileSystem, str]:
    """The file system that a Python worker reaches a path of Spark's through, and the path on it."""
    if path.startswith(("s3a://", "s3n://")):
        path = "s3" + path[3:]
    elif path.startswith("file:") and not path.startswith("file://"):
        path = "file://" + path[5:]
    return pafs.FileSystem.from_uri(path)


#: Broadcast values that a Python worker holds unpickled.
HELD = 4


class Shared:
    """A broadcast for workers that do not have this package: pickled by value, unpickled once in a worker."""

    def __init__(self, spark: SparkSession, value):
        self.key = uuid.uuid4().hex
        self.raw = spark.sparkContext.broadcast(cloudpickle.dumps(value))

    @property
    def value(self):
        worker = sys.modules.setdefault("basketgrove_worker", types.ModuleType("basketgrove_worker"))
        held = worker.__dict__.setdefault("shared", {})
        if self.key not in held:
            while len(held) >= HELD:
                held.pop(next(iter(held)))
            held[self.key] = pickle.loads(self.raw.value)
        return held[self.key]
