"""Helpers shared by the pipeline operators: shared scratch folder, lineage cuts, Arrow plumbing."""

from __future__ import annotations

import ctypes
import sys
import tempfile
import types
import uuid
from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark import cloudpickle
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

# Executors need not have this package installed: its functions travel by value.
cloudpickle.register_pickle_by_value(sys.modules[__name__.rpartition(".")[0]])

#: A word is a maximal run of characters other than space and \t \n \v \f \r.
WORD = r"[^\x20\x09-\x0D]+"

_own_folder: list[str] = []
_made: list[str] = []


def shared_folder(spark: SparkSession) -> str:
    """The folder all executors share (``spark.checkpoint.dir``); where it is unset, a temporary one if the
    driver is the only executor, else an error."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if folder:
        return folder.rstrip("/")
    if spark.sparkContext.master.split("[")[0] != "local":
        raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
    if not _own_folder:
        _own_folder.append("file://" + tempfile.mkdtemp(prefix="neighborank-"))
    return _own_folder[0]


def scratch(spark: SparkSession, tag: str) -> str:
    _made.append(f"{shared_folder(spark)}/{tag}-{uuid.uuid4().hex}")
    return _made[-1]


def clear(spark: SparkSession) -> int:
    """Delete the tables this session wrote to the shared folder; results read from them must not be used any
    more. Gives their number."""
    n = 0
    while _made:
        path = spark._jvm.org.apache.hadoop.fs.Path(_made.pop())
        n += bool(path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True))
    return n


def cut(df: DataFrame, tag: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: lineage ends there, lost executors cost nothing."""
    path = scratch(df.sparkSession, tag)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def text_or_empty(name: str = "text") -> Column:
    return F.coalesce(F.col(name), F.lit(""))


def slices(column: pa.Array, most_bytes: int = 4 << 20):
    """(first, last) row ranges of a string or binary column, each of about ``most_bytes`` or one row."""
    sizes = np.asarray(pa.compute.binary_length(column).fill_null(0), dtype=np.int64)
    ends, at = np.cumsum(sizes), 0
    while at < len(sizes):
        before = ends[at - 1] if at else 0
        to = max(at + 1, int(np.searchsorted(ends, before + most_bytes, side="right")))
        yield at, to
        at = to


def raw_texts(column: pa.Array) -> list[bytes]:
    """UTF-8 bytes of each text, null as empty, without decoding."""
    return [x or b"" for x in column.cast(pa.binary()).to_pylist()]


def give_back() -> None:
    """Return freed memory to the system, at the end of a task: Python workers are kept for later stages, and
    an executor's limit counts what their allocators hold."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # only some C libraries have it
    if trim is not None:
        trim(0)


def worker_memo(family: str, key: str, make: Callable[[], object]) -> object:
    """A value that outlives tasks in a reused Python worker; the last one of a family is kept. Functions sent by
    value bring fresh module globals with each task, so it is kept under a module name of its own."""
    kept = sys.modules.setdefault("_neighborank_worker_memo", types.ModuleType("_neighborank_worker_memo")).__dict__
    if kept.get(family, ("",))[0] != key:
        kept.pop(family, None)
        kept[family] = (key, make())
    return kept[family][1]
