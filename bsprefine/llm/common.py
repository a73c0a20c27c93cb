"""Shared pieces of the text operators: scratch tables and input normalisation."""

from __future__ import annotations

import atexit
import contextlib
import shutil
import tempfile
import uuid

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Fixed value of the operator contracts: a word is a run of characters other than these six.
BLANKS = "\x20\x09\x0a\x0b\x0c\x0d"

_own_folder: str | None = None


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir`` of the session, or a temporary folder
    where that is unset (single-machine tests)."""
    global _own_folder
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if named:
        return named.rstrip("/")
    if _own_folder is None:
        _own_folder = tempfile.mkdtemp(prefix="bsprefine-")
        atexit.register(shutil.rmtree, _own_folder, ignore_errors=True)
    return f"file://{_own_folder}"


#: What Python workers remember between tasks, by kind; workers are reused by whatever operator comes next.
_memories: dict = {}


def remember(kind: str, forget) -> None:
    _memories[kind] = forget


def enter(kind: str) -> None:
    """Called where a task of one kind begins: a worker forgets what operators of other kinds have left in it."""
    for other, forget in _memories.items():
        if other != kind:
            forget()


def task(kind: str, run):
    """``run``, a function on batches, as a task of one kind: what other kinds left in its worker is forgotten before,
    and memory that is no longer used goes back to the system after it. Workers stay for whatever comes next."""

    def wrapped(batches):
        enter(kind)
        yield from run(batches)
        give_back()

    return wrapped


def give_back() -> None:
    import ctypes

    import pyarrow as pa

    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # other C libraries give memory back by themselves
        ctypes.CDLL("libc.so.6").malloc_trim(0)


@contextlib.contextmanager
def batches_of(spark: SparkSession, rows: int | None):
    """At most so many rows in an Arrow batch of the jobs inside; the session's own setting comes back after."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    own = spark.conf.get(key)
    try:
        if rows is not None:
            spark.conf.set(key, str(rows))
        yield
    finally:
        spark.conf.set(key, own)


class Scratch:
    """Tables that cut lineage: written to the shared folder under a name of their own and read back."""

    def __init__(self, spark: SparkSession, label: str):
        self.spark = spark
        self.root = f"{shared_folder(spark)}/{label}-{uuid.uuid4().hex[:12]}"

    def path(self, name: str) -> str:
        return f"{self.root}/{name}"

    def keep(self, df: DataFrame, name: str, compression: str = "zstd", batch_rows: int | None = None) -> DataFrame:
        """``batch_rows``: rows of a Python batch while this table is written, where rows are large."""
        with batches_of(self.spark, batch_rows):
            df.write.mode("overwrite").option("compression", compression).parquet(self.path(name))
        return self.read(name, df)

    def read(self, name: str, like: DataFrame) -> DataFrame:
        return self.spark.read.schema(like.schema).parquet(self.path(name))

    def free(self, *names: str) -> None:
        """Delete tables that no later step reads."""
        jvm = self.spark.sparkContext._jvm
        for name in names:
            path = jvm.org.apache.hadoop.fs.Path(self.path(name))
            path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def pick(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Only the id, a whole number (an id that isn't one counts as null), and the text (null: empty), whatever other
    columns there are."""
    return docs.select(column(id_col).try_cast("long").alias("doc_id"), F.coalesce(column(text_col), F.lit("")).alias("text"))


def words(text: Column) -> Column:
    """The words of a text as an array, without a regular expression: other blanks become spaces first."""
    spaced = F.translate(text, BLANKS[1:], " " * 5)
    return F.filter(F.split(spaced, " "), lambda w: w != F.lit(""))


def shuffle_partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


#: Rows of a side that may be broadcast: at under 100 bytes a row, tens of MB.
BROADCAST_ROWS = 400_000


def small(side: DataFrame, narrow_source: DataFrame) -> DataFrame:
    """``side`` with a broadcast hint if ``narrow_source``, a kept table with at least as many rows, has few enough;
    otherwise as it is, for a shuffled join."""
    return F.broadcast(side) if narrow_source.count() <= BROADCAST_ROWS else side


#: A key of more rows than this is joined by broadcasting its one row; there are at most HOT_KEYS such keys, since a
#: key also needs the HOT_KEYS-th part of all rows.
HOT_ROWS, HOT_KEYS = 2_000, 100_000


def skew_join(big: DataFrame, side: DataFrame, keys: list[str], weight: str) -> DataFrame:
    """Inner join with ``side``, a kept table with one row for each key and the number of rows that ``big`` has of it
    (column ``weight``, not in the result). Rows of hot keys stay where they are; all others are shuffled."""
    least = max(HOT_ROWS, (side.agg(F.sum(weight)).head()[0] or 0) // HOT_KEYS)
    hot = side.where(F.col(weight) > least).drop(weight)
    if hot.isEmpty():
        return big.join(side.drop(weight), keys)
    cold = big.join(F.broadcast(hot.select(*keys)), keys, "left_anti").join(side.where(F.col(weight) <= least).drop(weight), keys)
    return big.join(F.broadcast(hot), keys).unionByName(cold)


#: Most bits of a bitmap that tasks get: 32 MB.
MOST_BITS = 1 << 28


class Bitmap:
    """Bits of 64-bit keys: what isn't in it is not among the keys; what is may be. Of bounded size for any number of
    keys: with very many of them, it only lets more pass."""

    def __init__(self, keys: DataFrame, column: str):
        """``keys``: a kept table with different values in a long column."""
        n = keys.count()
        self.bits = min(MOST_BITS, max(1 << 16, 1 << (16 * n).bit_length()))
        self.n = n
        slot = F.col(column).bitwiseAND(F.lit(self.bits - 1)) + 1  # bucket numbers begin with 1
        parts = keys.select(F.bitmap_bucket_number(slot).alias("bucket"), F.bitmap_bit_position(slot).alias("bit"))
        parts = parts.groupBy("bucket").agg(F.bitmap_construct_agg("bit").alias("bits")).collect()  # 4 KB each, bits / 8 bytes in all
        self.bytes = np.zeros(self.bits // 8, np.uint8)
        for bucket, bits in parts:
            own = np.frombuffer(bits, np.uint8)
            at = (bucket - 1) * 4096
            self.bytes[at : at + 4096] = own[: len(self.bytes) - at]
        self.shared = keys.sparkSession.sparkContext.broadcast(self.bytes)

    def tester(self):
        """A function on arrays of keys, for tasks."""
        shared, last = self.shared, np.int64(self.bits - 1)

        def test(found: np.ndarray) -> np.ndarray:
            slot = found.view(np.int64) & last
            return (shared.value[slot >> 3] >> (slot & 7).astype(np.uint8)) & 1 == 1

        return test


def maybe(bitmap: Bitmap, key: Column) -> Column:
    """Whether a long key may be among the bitmap's."""
    test = bitmap.tester()

    @F.pandas_udf("boolean")
    def among(found: pd.Series) -> pd.Series:
        return pd.Series(test(found.to_numpy(np.int64)))

    return among(key)


def whole_row(df: DataFrame) -> Column:
    """All columns as one struct, so that a caller's names meet none of an operator's."""
    return F.struct(*[F.col(_quoted(c)) for c in df.columns])


def fields(row: str, columns: list[str], **new: Column) -> list[Column]:
    """The columns of ``whole_row``, with new values for some of them."""
    return [new.get(c, F.col(f"{row}.{_quoted(c)}")).alias(c) for c in columns]


def _quoted(name: str) -> str:
    return "`" + name.replace("`", "``") + "`"


def column(name: str) -> Column:
    """A top-level column, whatever signs its name has."""
    return F.col(_quoted(name))


def free_prefix(columns: list[str], base: str = "_x") -> str:
    """A prefix that no column's name begins with."""
    while any(c.lower().startswith(base) for c in columns):
        base = "_" + base
    return base
