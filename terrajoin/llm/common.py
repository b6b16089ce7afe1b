"""Helpers shared by the text operators: Arrow kernels, lineage cuts and shared folders."""

from __future__ import annotations

import contextlib
import ctypes
import gc
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One input table; the path may be of any store Spark can read."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def texts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Only the id and the text, under fixed names, so that other columns can neither clash nor be read."""
    return docs.select(F.col(f"`{id_col}`").cast("long").alias("doc_id"), F.col(f"`{text_col}`").cast("string").alias("text"))


def map_docs(df: DataFrame, kernel: Callable[[list, list], dict[str, list]], schema: str) -> DataFrame:
    """Run ``kernel(ids, texts)`` over Arrow batches of a (doc_id, text) frame.

    The kernel returns columns in the order of ``schema``; it may return more or fewer rows than it got.
    """
    arrow = _arrow_schema(df.sparkSession, schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        with task_memory():
            for batch in batches:
                for part in slices(batch):
                    out = kernel(part.column(0).to_pylist(), part.column(1).to_pylist())
                    yield pa.RecordBatch.from_arrays([pa.array(out[f.name], type=f.type) for f in arrow], schema=arrow)

    return df.mapInArrow(run, schema)


def map_rows(df: DataFrame, change: Callable[[pa.RecordBatch], pa.RecordBatch]) -> DataFrame:
    """Filter or change whole rows in place, all columns carried along; nothing is shuffled."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        with task_memory():
            for batch in batches:
                for part in slices(batch):
                    yield change(part)

    return df.mapInArrow(run, df.schema)


def slices(batch: pa.RecordBatch, max_bytes: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    """Pieces of a batch with a bounded number of bytes (one row at least), so Python objects stay small."""
    rows = batch.num_rows
    if not rows:
        return
    step = max(1, min(rows, int(rows * max_bytes / max(batch.nbytes, 1))))
    for at in range(0, rows, step):
        yield batch.slice(at, step)


def _arrow_schema(spark: SparkSession, schema: str) -> pa.Schema:
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import StructType

    struct = StructType.fromDDL(schema)
    return to_arrow_schema(struct)


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: the session's checkpoint folder. Where none is set a new one of this
    machine serves, if all tasks run on it; on a cluster that is an error."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        folder = spark.conf.get("spark.checkpoint.dir", None)
        if folder is None:
            if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
                raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
            folder = tempfile.mkdtemp(prefix="shared-")
        sc.setCheckpointDir(folder)
    return sc.getCheckpointDir()


def new_folder(spark: SparkSession, name: str) -> str:
    """A fresh path under the shared folder, removed when the application ends."""
    path = f"{shared_dir(spark).rstrip('/')}/{name}-{uuid.uuid4().hex}"
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(p)
    return path


def stash(df: DataFrame, name: str) -> DataFrame:
    """Cut the lineage: write the frame as Parquet to the shared folder and read it again."""
    spark, schema = df.sparkSession, df.schema
    path = new_folder(spark, name)
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(schema).parquet(path)


#: What this worker keeps from task to task: one object, with its name.
_held: dict = {}


def held(name: tuple, make: Callable[[], object]) -> object:
    """The worker's object of this name, made if it has another one or none. Only the last is kept, so a worker that goes
    on to the next stage has the caches of one stage and not of all."""
    if name not in _held:
        _held.clear()
        _held[name] = make()
    used.add(name)
    return _held[name]


#: Names asked for by the task that runs.
used: set = set()


@contextlib.contextmanager
def task_memory() -> Iterator[None]:
    """For one task: objects of other tasks that this one didn't ask for go at its end, with the memory that Arrow and the
    allocator hold back. Many small objects without cycles are made, so the collector looks at them less often meanwhile."""
    before = gc.get_threshold()
    gc.set_threshold(100_000, 20, 100)
    used.clear()
    try:
        yield
    finally:
        gc.set_threshold(*before)
        for name in [n for n in _held if n not in used]:
            del _held[name]
        gc.collect(0)
        pa.default_memory_pool().release_unused()
        with contextlib.suppress(AttributeError, OSError):
            ctypes.CDLL(None).malloc_trim(0)
