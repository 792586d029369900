"""Shared helpers: the scratch folder that all executors see, and row keys made from content."""

from __future__ import annotations

import atexit
import ctypes
import gc
import shutil
import tempfile
import uuid
import zipfile
from collections.abc import Callable, Iterator
from contextlib import contextmanager
from pathlib import Path

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type
from pyspark.sql.types import StructType

SPACE_CLASS = r"[\x20\x09-\x0D]+"

#: Rows and bytes that a Python worker is sent at a time: texts may be long.
BATCH_ROWS, BATCH_BYTES = 1_000, 16 << 20
_ARROW = {"spark.sql.execution.arrow.maxRecordsPerBatch": str(BATCH_ROWS), "spark.sql.execution.arrow.maxBytesPerBatch": str(BATCH_BYTES)}

_local_dir: list[str] = []
_shipped: set[str] = set()
#: Folders of the stashes made in each open scope, the outermost first.
_scopes: list[list[str]] = [[]]


def ship(spark: SparkSession) -> None:
    """Sends this package to the Python workers once per application, so that they need no path of the driver's.

    It also lowers the session's Arrow batches, if they are larger: results are lazy,
    and a plan reads the setting when it runs, so it cannot be set around a call.
    It changes no result, only how much an executor holds outside its heap.
    """
    context = spark.sparkContext
    if not 0 < int(spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")) <= BATCH_ROWS:
        for k, v in _ARROW.items():
            spark.conf.set(k, v)
    if context.applicationId in _shipped:
        return
    package = Path(__file__).resolve().parents[1]
    folder = tempfile.mkdtemp(prefix="llm-package-")  # the driver serves the file from there
    atexit.register(shutil.rmtree, folder, True)
    name = f"{folder}/{package.name}-{context.applicationId}.zip"
    with zipfile.ZipFile(name, "w") as z:
        for f in sorted(package.rglob("*.py")):
            z.write(f, f.relative_to(package.parent))
    context.addPyFile(name)
    _shipped.add(context.applicationId)


def scratch_root(spark: SparkSession) -> str:
    """The folder in spark.checkpoint.dir. Where that is unset, a temporary one on a single machine, and an error on a cluster, whose machines share no such folder."""
    shared = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if shared:
        return shared.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    if not _local_dir:
        _local_dir.append(tempfile.mkdtemp(prefix="llm-scratch-"))
        atexit.register(shutil.rmtree, _local_dir[0], True)
    return f"file://{_local_dir[0]}"


def stash(df: DataFrame, name: str, outer: bool = False) -> DataFrame:
    """Write df as Parquet in the shared scratch folder and read it back.

    Lineage ends there, so a lost executor costs a reread and not a rerun, and
    values that depend on task placement are computed once. The folder lasts as long
    as the scope it was made in, or with outer the one around that.
    """
    spark = df.sparkSession
    path = f"{scratch_root(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _scopes[-2 if outer and len(_scopes) > 1 else -1].append(path)
    return spark.read.schema(df.schema).parquet(path)


@contextmanager
def scope(spark: SparkSession) -> Iterator[None]:
    """Stashes made inside are deleted at the end. What is to last must be stashed with outer: a DataFrame that still reads a deleted one fails."""
    _scopes.append([])
    try:
        yield
    finally:
        hadoop = spark._jvm.org.apache.hadoop.fs.Path
        for path in _scopes.pop():
            at = hadoop(path)
            at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def row_key(id_col: str, text: Column) -> list[Column]:
    """Two longs that name a row by its id and its text. Rows equal in both share a key; every user of the key treats them alike."""
    ident = F.col(id_col)
    return [
        F.coalesce(ident.try_cast("long"), F.lit(0)).alias("key_id"),
        F.xxhash64(ident.isNull(), ident.cast("string"), text).alias("key_text"),
    ]


def local_rows(spark: SparkSession, rows: list, schema: StructType | str) -> DataFrame:
    """A few rows of the driver as a DataFrame. They go as Arrow: from a list of rows Spark makes an RDD that Python workers of another kind read, which then stay beside those of the operators."""
    schema = StructType.fromDDL(schema) if isinstance(schema, str) else schema
    columns = [pa.array([r[i] for r in rows], to_arrow_type(f.dataType)) for i, f in enumerate(schema)]
    return spark.createDataFrame(pa.Table.from_arrays(columns, names=schema.names), schema)


def text_of(text_col: str) -> Column:
    return F.coalesce(F.col(text_col), F.lit(""))


_loaded: dict[tuple, object] = {}


def once(kind: Callable, *args):
    """kind(*args), made once in each worker process and kept until a tidy task of another operator begins there."""
    key = (kind, *args)
    if key not in _loaded:
        _loaded[key] = kind(*args)
    return _loaded[key]


def forget(keeps: tuple[Callable, ...] = ()) -> None:
    """Lets go of all that once made in this process but for these kinds."""
    gone = [key for key in _loaded if key[0] not in keeps]
    for key in gone:
        del _loaded[key]
    if gone:
        give_back()


def tidy(run: Callable[[Iterator], Iterator], *keeps: Callable) -> Callable[[Iterator], Iterator]:
    """A task's function that gets batches of at most BATCH_ROWS rows and gives freed memory back to the system when the task ends: workers live on, and what one operator held would add to the next one's. keeps: the kinds of what once made that the operator's tasks share; all else goes when a task begins."""

    def tidied(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        forget(keeps)
        try:
            yield from run(b.slice(at, BATCH_ROWS) for b in batches for at in range(0, max(1, b.num_rows), BATCH_ROWS))
        finally:
            give_back()

    return tidied


def give_back() -> None:
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # another C library than glibc
        pass
