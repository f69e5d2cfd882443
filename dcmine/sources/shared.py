"""The shared work folder and stages written to it."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def work_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir of the session, or a folder of our own where it is unset (single-machine sessions)."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        sc = spark.sparkContext
        root = sc.getCheckpointDir()
        if not root:
            if not sc.master.startswith("local"):
                raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
            own = tempfile.mkdtemp(prefix="dcmine-")
            atexit.register(shutil.rmtree, own, ignore_errors=True)
            root = "file://" + own
            sc.setCheckpointDir(root)
    return root.rstrip("/")


def fresh_path(spark: SparkSession, tag: str) -> str:
    return f"{work_dir(spark)}/{tag}-{uuid.uuid4().hex}"


def written(df: DataFrame, tag: str) -> DataFrame:
    """Writes df and reads it back: a stage that outlives lost executors and restarts nothing before it."""
    path = fresh_path(df.sparkSession, tag)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def by_value(spark: SparkSession, value):
    """A call that gives `value` in a task, sent with its classes: workers need no copy of the package."""
    from pyspark import cloudpickle

    sent, held = spark.sparkContext.broadcast(cloudpickle.dumps(value)), []

    def load():
        import pickle

        if not held:
            held.append(pickle.loads(sent.value))
        return held[0]

    return load
