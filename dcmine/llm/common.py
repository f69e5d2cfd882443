"""What the operators share: the shared work folder, written stages, the fixed split of documents."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession, functions as F

#: White space of the text contracts: space and the five ASCII controls from tab to carriage return (fixed values).
BLANK = r"[\x20\x09-\x0D]"


def work_dir(spark: SparkSession) -> str:
    """The folder all executors share: spark.checkpoint.dir, or one of our own if that is unset (single-machine sessions)."""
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


def written(df: DataFrame, tag: str, partition_by: list[str] | None = None) -> DataFrame:
    """Writes df to the shared folder and reads it back: cuts the lineage with files that outlive executors."""
    spark = df.sparkSession
    path = fresh_path(spark, tag)
    writer = df.write.partitionBy(*partition_by) if partition_by else df.write
    writer.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def exists(spark: SparkSession, path: str) -> bool:
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(p)


def shared(spark: SparkSession, value):
    """A call that gives `value` in a task. It is broadcast by value, its classes too: workers need no copy of the package."""
    from pyspark import cloudpickle

    sent, held = spark.sparkContext.broadcast(cloudpickle.dumps(value)), []

    def load():
        import pickle

        if not held:
            held.append(pickle.loads(sent.value))
        return held[0]

    return load


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def split_remainder(mod: int, column: str = "doc_id") -> Column:
    """crc32 of the id's decimal text, modulo mod: the split of labelled rows that the classifiers use."""
    return F.pmod(F.crc32(F.col(column).cast("string").cast("binary")), F.lit(mod))


def with_text(docs: DataFrame, keys: tuple[str, ...]) -> tuple[DataFrame, str]:
    """The key columns and, last, the text (null as empty) under a name of its own; and the keys' part of a result schema.

    keys ("row",) stands for whole rows in one struct column, which holds the text: it is not sent twice then."""
    ready = docs.select("row") if keys == ("row",) else docs.select(*keys, text_or_empty().alias("whole text"))
    return ready, ", ".join(f"`{c}` {t}" for c, t in (ready.dtypes if keys == ("row",) else ready.dtypes[:-1]))


def texts_of(batch):
    """The text column of a batch of with_text's rows."""
    import pyarrow.compute as pc

    last = batch.column(batch.num_columns - 1)
    return pc.fill_null(pc.struct_field(last, "text"), "") if batch.schema.names == ["row"] else last


def keys_of(batch) -> tuple[list, list[str]]:
    """The key columns of a batch of with_text's rows, and their names."""
    n = 1 if batch.schema.names == ["row"] else batch.num_columns - 1
    return list(batch.columns[:n]), batch.schema.names[:n]


def tidy() -> None:
    """Gives freed memory back at the end of a task: idle Python workers share an executor's memory with later stages."""
    import ctypes
    import gc

    import pyarrow as pa

    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):
        pass  # not glibc


def tidied(run):
    """A function over a task's batches that tidies up at its end, when all that `run` held is free."""

    def to_the_end(batches):
        yield from run(batches)
        tidy()

    return to_the_end


def text_or_empty(column: str = "text") -> Column:
    return F.coalesce(F.col(column), F.lit(""))
