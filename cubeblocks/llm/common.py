"""Helpers shared by the training-data operators: shared tables, word arrays, 64-bit word hashing."""

from __future__ import annotations

import re
import tempfile
import uuid

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: The characters that separate words (space, tab, line feed, vertical tab, form feed, carriage return).
WORD_SEPARATORS = " \t\n\x0b\x0c\r"
SEPARATOR_RUN = "[ \\t\\n\\x0B\\f\\r]+"

_own_dir: str | None = None


def shared_dir(spark: SparkSession) -> str:
    """The cluster's shared folder (spark.checkpoint.dir); where that is unset, a folder of our own on a local master, and an error on a cluster,
    whose executors would not see it."""
    global _own_dir
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found
    if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
        raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
    if _own_dir is None:
        _own_dir = "file://" + tempfile.mkdtemp(prefix="cubeblocks-")
    return _own_dir


def table_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Write df to the shared folder and read it back: cuts lineage and survives lost executors."""
    path = table_path(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def drop(spark: SparkSession, *tables: DataFrame) -> None:
    """Delete materialised tables that nothing needs any more."""
    jvm = spark.sparkContext._jvm
    for t in tables:
        for name in {f.rsplit("/", 1)[0] for f in t.inputFiles()}:
            path = jvm.org.apache.hadoop.fs.Path(name)
            path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def release(spark: SparkSession, *tables: DataFrame) -> None:
    """Delete materialised tables and let Spark drop the shuffle files of finished steps: it does so only when the driver's objects that stand for
    them are collected, which it asks for by itself every half hour."""
    import gc

    drop(spark, *tables)
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def shielded(docs: DataFrame) -> tuple[DataFrame, dict[str, Column], list[Column]]:
    """docs under internal column names, its columns by their own names, and the list that restores names and order. Operators that pass
    columns through work on the internal names, so no name in the input can clash with theirs."""
    inner = docs.toDF(*[f"__in{i}" for i in range(len(docs.columns))])
    by_name: dict[str, Column] = {}
    for i, n in enumerate(docs.columns):
        by_name.setdefault(n, F.col(f"__in{i}"))
    return inner, by_name, [F.col(f"__in{i}").alias(n) for i, n in enumerate(docs.columns)]


def free_name(name: str, taken: list[str]) -> str:
    """name, with as many underscores in front as it takes to differ from the names taken (Spark's names ignore case)."""
    held = {t.lower() for t in taken}
    while name.lower() in held:
        name = "_" + name
    return name


def bind(value: Column, body) -> Column:
    """body(value) with value computed once, even where body uses it inside other lambdas."""
    return F.transform(F.array(value), body)[0]


def words_of(text: Column) -> Column:
    """Words of a text as an array; empty for null."""
    return F.array_remove(F.split(F.coalesce(text, F.lit("")), SEPARATOR_RUN), "")


def n_words_of(text: Column) -> Column:
    return F.size(words_of(text)).cast("long")


def by_block(left: DataFrame, right: DataFrame, n: int):
    """The two frames' rows of each block together; n blocks in as many partitions, so that a task has about one however many there are."""
    n = max(1, n)
    return left.repartition(n, "block").groupBy("block").cogroup(right.repartition(n, "block").groupBy("block"))


# ---- vectorised hashing of words -------------------------------------------------------------------------------

_U = np.uint64
_POS = 64


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser on uint64 (wrapping arithmetic)."""
    x = x ^ (x >> _U(31))
    x = x * _U(0x9E3779B97F4A7C15)
    x = x ^ (x >> _U(29))
    x = x * _U(0xD6E8FEB86659FD93)
    return x ^ (x >> _U(32))


_TABLE = mix64(np.arange(_POS * 256, dtype=_U) * _U(0xA24BAED4963EE407) + _U(0x51ED270B7F4A7C15))
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_IS_SEP = np.zeros(256, dtype=bool)
_IS_SEP[[9, 10, 11, 12, 13, 32]] = True


def hash_words(data: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hash every word (A-Z lower-cased) of consecutive texts.

    data: the UTF-8 bytes; bounds: n+1 offsets of n texts in it. Returns the words' 64-bit hashes in order and n+1
    offsets of the texts in them. A word's hash is a sum of random values by (byte, position), finalised with its length.
    """
    lo, hi = int(bounds[0]), int(bounds[-1])
    if hi == lo:
        return np.zeros(0, _U), np.zeros(len(bounds), np.int64)
    raw = data[lo:hi]
    b = _LOWER[raw]
    word = ~_IS_SEP[b]
    before = np.empty(len(b), dtype=bool)
    before[0] = False
    before[1:] = word[:-1]
    starts = (bounds[:-1] - lo).astype(np.int64)
    before[starts[starts < len(b)]] = False
    first = np.flatnonzero(word & ~before)
    at = np.flatnonzero(word)
    if len(at) == 0:
        return np.zeros(0, _U), np.zeros(len(bounds), np.int64)
    head = np.searchsorted(at, first)
    lens = np.diff(np.append(head, len(at)))
    pos = np.arange(len(at), dtype=np.int64) - np.repeat(head, lens)
    part = _TABLE[((pos & (_POS - 1)) << 8) | b[at]]
    far = np.flatnonzero(pos >= _POS)
    if len(far):
        part[far] = mix64(part[far] + (pos[far] // _POS).astype(_U) * _U(0xC2B2AE3D27D4EB4F))
    total = np.add.reduceat(part, head)
    hashes = mix64(total + lens.astype(_U) * _U(0x165667B19E3779F9))
    return hashes, np.searchsorted(first, bounds - lo).astype(np.int64)


def text_chunks(array, most: int = 1 << 20):
    """(first row, data bytes, offsets) of slices of an Arrow string array, of about `most` bytes each; null counts as empty."""
    import pyarrow as pa

    array = array.cast(pa.large_string())
    if array.null_count:
        array = array.fill_null("")
    n = len(array)
    if n == 0:
        return
    offsets = np.frombuffer(array.buffers()[1], dtype=np.int64)[array.offset : array.offset + n + 1]
    data = np.frombuffer(array.buffers()[2], dtype=np.uint8) if array.buffers()[2] is not None else np.zeros(0, np.uint8)
    i = 0
    while i < n:
        j = max(i + 1, int(np.searchsorted(offsets, offsets[i] + most, side="right")) - 1)
        j = min(j, n)
        yield i, data, offsets[i : j + 1]
        i = j
