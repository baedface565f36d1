"""Helpers that the training-data operators share."""

from __future__ import annotations

import ctypes
import os
import re
import tempfile
import uuid
import zipfile
from collections.abc import Iterator
from contextlib import contextmanager

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_SHIPPED: set[str] = set()


def ship_package(spark: SparkSession) -> None:
    """Give the executors this package, once per application.

    Python functions are pickled by reference, so workers have to be able to
    import ``mentionweave`` even where the driver found it on ``sys.path`` only.
    """
    app = spark.sparkContext.applicationId
    if app in _SHIPPED:
        return
    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    if os.path.isdir(root):
        path = os.path.join(tempfile.mkdtemp(prefix="mentionweave-"), "mentionweave_src.zip")
        with zipfile.ZipFile(path, "w") as z:
            for folder, _, names in os.walk(root):
                for name in names:
                    if name.endswith(".py"):
                        full = os.path.join(folder, name)
                        z.write(full, os.path.join("mentionweave", os.path.relpath(full, root)))
        spark.sparkContext.addPyFile(path)
    _SHIPPED.add(app)


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: ``spark.checkpoint.dir`` of the session.

    Only where that is unset and there is but one machine and process, as in tests, a temporary folder is set; on a cluster that is an error.
    """
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        configured = spark.conf.get("spark.checkpoint.dir", None)
        if not configured and not re.fullmatch(r"local(\[.*\])?", sc.master):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        sc.setCheckpointDir(configured or tempfile.mkdtemp(prefix="mentionweave-ckpt-"))
    return sc.getCheckpointDir()


#: Rows that a Python function sees at once, of the larger batches Spark sends.
SLICE = 1024


#: What a worker keeps from one task to the next.
_KEPT: list[dict] = []


def kept(things: dict) -> dict:
    """``things``, to be emptied by a worker that goes on with tasks which don't need them."""
    _KEPT.append(things)
    return things


def _let_go() -> None:
    for things in _KEPT:
        things.clear()


def _trim() -> None:
    """Give freed memory back to the system, where the C library can."""
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):
        pass


def lean(run, rows: int = SLICE, keeps: bool = False):
    """``run`` over slices of the batches, so that what it makes of a batch stays small, with buffers that go back to the system when they are freed.

    Unless it ``keeps`` them, what tasks of other operators left in the worker goes first: workers outlive a stage.
    """

    def sliced(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pa.set_memory_pool(pa.system_memory_pool())
        if not keeps:
            _let_go()
        _trim()
        yield from run(batch.slice(low, rows) for batch in batches for low in range(0, len(batch), rows))
        _trim()

    return sliced


#: Bytes, about, of the batches in which the rows of a table that is being written go to Python: JVM and worker both hold them.
BATCH_BYTES = 4_000_000


@contextmanager
def _small_batches(spark: SparkSession) -> Iterator[None]:
    """Batches of ``BATCH_BYTES`` for what is executed meanwhile, unless the session has a bound of its own."""
    name = "spark.sql.execution.arrow.maxBytesPerBatch"
    if spark.conf.get(name, None) is not None:
        yield
        return
    spark.conf.set(name, str(BATCH_BYTES))
    try:
        yield
    finally:
        spark.conf.unset(name)


def written(df: DataFrame, name: str, partitions: int | None = None) -> DataFrame:
    """Write ``df`` as a Parquet table in the shared folder and read it again.

    Cuts lineage: a lost executor costs no recomputation of what came before,
    and every reader sees one and the same set of rows.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    with _small_batches(spark):
        (df.coalesce(partitions) if partitions else df).write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ascii_lower(col):
    """Lower-case A-Z alone."""
    return F.translate(col, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def fresh(df: DataFrame, *names: str) -> list[str]:
    """``names``, lengthened where ``df`` has such a column (in any case)."""
    taken = {c.lower() for c in df.columns}
    out = []
    for name in names:
        while name.lower() in taken:
            name += "_"
        out.append(name)
    return out


def columns_of(df: DataFrame) -> list:
    """All columns by quoted name."""
    return [F.col(f"`{c}`") for c in df.columns]


def position_of(df: DataFrame, name: str) -> int:
    """Number of the column that Spark finds by ``name``: of that name, or else of that name in another case."""
    if name in df.columns:
        return df.columns.index(name)
    return [c.lower() for c in df.columns].index(name.lower())
