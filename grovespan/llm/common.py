"""Helpers the training-data operators share."""

from __future__ import annotations

import ctypes
import gc
import hashlib
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Every character class of the operators that splits words: space, and tab to carriage return.
WORD_PATTERN = r"[^\x20\x09-\x0D]+"
#: Texts that map_texts hands on at once.
PART = 1024
#: Rows of an intermediate table that are worth a file of their own.
FILE_ROWS = 100_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def fresh(df: DataFrame, name: str) -> str:
    """`name`, or the first `name_2`, `name_3` ... that no column of df bears (case is ignored, as Spark ignores it)."""
    taken = {c.lower() for c in df.columns}
    tries = [name, *(f"{name}_{k}" for k in range(2, len(taken) + 3))]
    return next(t for t in tries if t.lower() not in taken)


def shared_checkpoint_dir(spark: SparkSession) -> str:
    """The shared folder of the cluster.  Where none is set, a temporary one does on a single machine only."""
    context = spark.sparkContext
    if not context.getCheckpointDir():
        found = spark.conf.get("spark.checkpoint.dir", None)
        if not found and not context.master.split("[")[0] == "local":
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        context.setCheckpointDir(found or tempfile.mkdtemp(prefix="checkpoints-"))
    return context.getCheckpointDir()


def remove_folder(spark: SparkSession, folder: str) -> None:
    """Deletes a folder that this package has written, through Hadoop's file system."""
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(folder)
    path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def cut(df: DataFrame) -> DataFrame:
    """df, written once to the shared checkpoint folder, so that a lost executor costs no recomputation."""
    shared_checkpoint_dir(df.sparkSession)
    return df.checkpoint()


def release_finished(spark: SparkSession) -> None:
    """Lets Spark's cleaner remove the shuffle files of plans that nothing refers to any more.

    It learns of them by the driver's garbage collection, which an operator of many small jobs may not see before its end.
    """
    gc.collect()
    spark.sparkContext._jvm.System.gc()


class Workspace:
    """A folder of intermediate tables under the shared checkpoint folder, compressed by column; `with` removes it at its end."""

    def __init__(self, spark: SparkSession, name: str):
        self.spark, self.name = spark, f"{name}_{uuid.uuid4().hex}"
        self.folder = f"{shared_checkpoint_dir(spark)}/{self.name}"
        self.files: int | None = None
        self._count = 0

    def __enter__(self) -> Workspace:
        return self

    def __exit__(self, *_: object) -> None:
        remove_folder(self.spark, self.folder)

    def suit(self, rows: int) -> None:
        """From now on a table has no more files than so many rows are worth, or than two for each core if that is more.

        Where Hadoop has no native library, each file that a task begins costs a process that is forked off the executor.
        """
        self.files = max(2 * self.spark.sparkContext.defaultParallelism, -(-rows // FILE_ROWS))

    def gathered(self, df: DataFrame) -> DataFrame:
        return df.coalesce(self.files) if self.files else df

    def stored(self, df: DataFrame) -> DataFrame:
        """df, written once and read back: a lost executor costs no recomputation."""
        self._count += 1
        path = f"{self.folder}/{self._count}"
        self.gathered(df).write.option("compression", "zstd").parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)


_kept: dict[str, dict] = {}


def kept(kind: str) -> dict:
    """What this process keeps of a kind from task to task."""
    return _kept.setdefault(kind, {})


def drop_kept(but: str | None = None) -> None:
    """Gives up what is kept of other kinds, and its memory back to the system."""
    others = [kind for kind in _kept if kind != but and _kept[kind]]
    for kind in others:
        _kept[kind].clear()
    if others:
        gc.collect()
        trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # of glibc only
        if trim:
            trim(0)


def tidy(work: Callable[[Iterator], Iterator], keeps: str | None = None) -> Callable[[Iterator], Iterator]:
    """`work` on batches, with Arrow's unused memory given back to the system before and after: a worker that is used again would hold it through later steps.

    Of what earlier tasks kept in the process, only the kind `keeps` stays.
    """

    def run(batches: Iterator) -> Iterator:
        drop_kept(keeps)
        pa.default_memory_pool().release_unused()
        yield from work(batches)
        pa.default_memory_pool().release_unused()

    return run


def map_texts(df: DataFrame, text_col: str, keep: list[str], fields: list[T.StructField], work: Callable[[list], dict[str, list]]) -> DataFrame:
    """Columns `keep` of df and those that `work` makes of the texts of a batch (as bytes; null as b"")."""
    kept = [df.schema[c] for c in keep]
    schema = T.StructType([*kept, *fields])
    slot = fresh(df, "text_in")
    names = [f.name for f in fields]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import pyarrow.compute as pc

        # An empty batch is one part too; long ones are worked part by part, so that only a part's texts are held twice.
        parts = (batch.slice(at, PART) for batch in batches for at in range(0, max(batch.num_rows, 1), PART))
        for batch in parts:
            raw = pc.fill_null(batch.column(batch.schema.get_field_index(slot)), b"").to_pylist()
            made = work(raw)
            yield pa.RecordBatch.from_arrays(
                [batch.column(batch.schema.get_field_index(c)) for c in keep] + [pa.array(made[n]) if isinstance(made[n], list) else made[n] for n in names],
                names=[*keep, *names],
            )

    return df.select(*keep, F.col(text_col).cast("binary").alias(slot)).mapInArrow(tidy(run), schema)


def hex_digest(data: bytes) -> str:
    return hashlib.sha256(data).hexdigest()
