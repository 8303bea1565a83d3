"""Places and helpers the corpus operators share: the folder every executor sees, lineage cuts, file access."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


_owner: list[str] = []
_tables: dict = {}


def claim_worker(owner: str) -> None:
    """A Python worker keeps the tables of one operator at a time: those of the one before are let go."""
    if _owner != [owner]:
        _owner[:] = [owner]
        _tables.clear()


def give_back() -> None:
    """Memory that this process has freed goes back to the system, as idle workers and the driver live on."""
    import ctypes

    import pyarrow as pa

    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # not every C library can
        pass


#: Most rows of an Arrow batch on its way to a worker and back.
BATCH_ROWS = 1000
_BATCH = "spark.sql.execution.arrow.maxRecordsPerBatch"


def _small_batches() -> None:
    """Batches of whole texts are held several times over (in the executor, in the worker, as strings), so they are kept
    small; a smaller setting of the session stays."""
    spark = SparkSession.getActiveSession()
    if spark is not None and not 0 < int(spark.conf.get(_BATCH, "10000")) <= BATCH_ROWS:
        spark.conf.set(_BATCH, str(BATCH_ROWS))


def in_worker(owner: str, run):
    """A function over Arrow batches as the work of one operator."""
    _small_batches()

    def work(frames):
        claim_worker(owner)
        try:
            yield from run(frames)
        finally:
            give_back()

    return work


def worker_table(owner: str, key, make):
    """What ``make`` gives, made once in a worker and kept while ``owner`` runs there."""
    claim_worker(owner)
    if key not in _tables:
        _tables[key] = make()
    return _tables[key]


def shared_root(spark: SparkSession) -> str:
    """The folder the cluster names in ``spark.checkpoint.dir``; a temporary one only where none is named (tests)."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    held = spark.sparkContext._jsc.sc().getCheckpointDir()
    if held.isDefined():
        return held.get().rstrip("/")
    root = "file://" + tempfile.mkdtemp(prefix="dqengine-")
    spark.sparkContext.setCheckpointDir(root)
    return root


def shared_folder(spark: SparkSession, label: str) -> str:
    return f"{shared_root(spark)}/{label}-{uuid.uuid4().hex}"


def settled(df: DataFrame) -> DataFrame:
    """The rows of ``df`` written to the shared folder, so that a lost executor costs no recomputation."""
    shared_root(df.sparkSession)
    return df.checkpoint()


def stored(df: DataFrame, label: str) -> DataFrame:
    """As :func:`settled`, but columnar: later readers prune columns."""
    spark = df.sparkSession
    path = shared_folder(spark, label)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def _has_map(kind: T.DataType) -> bool:
    if isinstance(kind, T.MapType):
        return True
    if isinstance(kind, T.ArrayType):
        return _has_map(kind.elementType)
    return isinstance(kind, T.StructType) and any(_has_map(f.dataType) for f in kind)


def row_name(df: DataFrame) -> Column:
    """128 bits of the whole row as text, which equal rows share whatever their ids are; maps go by their JSON."""
    values = [F.to_json(F.struct(F.col(f"`{f.name}`"))) if _has_map(f.dataType) else F.col(f"`{f.name}`") for f in df.schema]
    return F.concat_ws("-", F.hex(F.xxhash64(*values)), F.hex(F.xxhash64(F.lit("second"), *values)))


def file_access(uri: str):
    """(pyarrow file system, path) of a folder named by URI or by plain path."""
    from pyarrow import fs

    if uri.startswith("file:"):
        uri = "/" + uri[len("file:") :].lstrip("/")
    return fs.FileSystem.from_uri(uri)
