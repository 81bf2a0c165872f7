"""Shared helpers: table access, shared folders, materialised steps."""

from __future__ import annotations

import atexit
import contextlib
import ctypes
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: White space of the word contract, as a regular-expression class body.
BLANK = r"\x20\x09-\x0D"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


#: Bytes of one Arrow batch on its way to a Python worker.
BATCH_BYTES = 8 << 20


def small_batches(df: DataFrame) -> DataFrame:
    """``df``, in a session whose Arrow batches are bounded by bytes.

    The setting is one of those that a running session may change; a lower one
    is left as it is.  It bounds what a worker holds when texts are long.
    """
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    now = df.sparkSession.conf.get(key)
    if not now.rstrip("b").isdigit() or not 0 < int(now.rstrip("b")) <= BATCH_BYTES:
        df.sparkSession.conf.set(key, str(BATCH_BYTES))
    return df


def doc_text(docs: DataFrame) -> DataFrame:
    """The two columns every text operator reads; a null text becomes empty."""
    return small_batches(docs).select(
        F.col("doc_id").cast("long").alias("doc_id"),
        F.coalesce(F.col("text"), F.lit("")).alias("text"),
    )


def fresh(df: DataFrame, base: str) -> str:
    """A column name that ``df`` does not use, whatever its own columns are."""
    taken = {c.lower() for c in df.columns}
    name = f"__{base}"
    while name.lower() in taken:
        name = f"_{name}"
    return name


_own_root: dict[str, str] = {}


def shared_root(spark: SparkSession) -> str:
    """Folder that driver and executors share: the one the cluster names.

    Only where ``spark.checkpoint.dir`` is unset (a local session, as in tests)
    a folder of this process is used and given to the session.
    """
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("name a folder that all executors share in spark.checkpoint.dir")
    app = spark.sparkContext.applicationId
    if app not in _own_root:
        _own_root[app] = "file://" + tempfile.mkdtemp(prefix="condrules-shared-")
        spark.sparkContext.setCheckpointDir(_own_root[app])
    return _own_root[app]


def shared_path(spark: SparkSession, tag: str) -> str:
    """A new path under the shared folder, removed when the process ends."""
    path = f"{shared_root(spark)}/condrules-{tag}-{uuid.uuid4().hex}"
    _doomed.append((spark, path))
    return path


_doomed: list[tuple[SparkSession, str]] = []


def remove_path(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


@atexit.register
def _clean() -> None:
    for spark, path in _doomed:
        try:
            if spark.sparkContext._jsc is not None:
                remove_path(spark, path)
        except Exception:  # noqa: BLE001 - the session may already be gone
            return


def materialise(df: DataFrame, tag: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back.

    Cuts the lineage: a lost executor costs no recomputation of earlier steps.
    """
    path = shared_path(df.sparkSession, tag)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


#: Nodes of a plan whose rows come in the same order whenever a task runs again.
_STEADY = {"FileSourceScanExec", "ProjectExec", "FilterExec"}


def _nodes(plan) -> Iterator[str]:
    yield plan.getClass().getSimpleName()
    children = plan.children()
    for i in range(children.size()):
        yield from _nodes(children.apply(i))


def repeatable(df: DataFrame, tag: str) -> DataFrame:
    """``df`` if it is read from files with filters and expressions alone, else a written copy.

    A shuffled plan may deal its rows in another order when a task runs again.
    """
    return df if _STEADY.issuperset(_nodes(df._jdf.queryExecution().sparkPlan())) else materialise(df, tag)


def sliced(batch: pa.RecordBatch, column: int, most: int) -> Iterator[pa.RecordBatch]:
    """Parts of a batch with about ``most`` bytes in a text column, one row at least."""
    ends = np.cumsum(pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False))
    start = 0
    while start < len(ends):
        before = ends[start - 1] if start else 0
        stop = max(start + 1, int(np.searchsorted(ends, before + most, "right")))
        yield batch.slice(start, stop - start)
        start = stop


def trimmed(run):
    """A function of Arrow batches that gives memory back when its task ends.

    Worker processes outlive their tasks; without this each would hold on to the
    most that any task needed.
    """

    def outer(batches):
        try:
            yield from run(batches)
        finally:
            pa.default_memory_pool().release_unused()
            with contextlib.suppress(OSError, AttributeError):  # other C libraries have no such call
                ctypes.CDLL("libc.so.6").malloc_trim(0)

    return outer


#: Estimates from here on are the optimiser's way to say that it does not know.
_UNKNOWN = 1 << 52


def text_bytes(docs: DataFrame) -> int:
    """The size of the input: the optimiser's estimate, or else counted."""
    guess = int(str(docs._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    if guess < _UNKNOWN:
        return guess
    return docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
