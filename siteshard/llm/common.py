"""What the operators share: pinned intermediate tables, bounded Bloom filters, per-worker caches."""

from __future__ import annotations

import contextlib
import sys
import tempfile
import types
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bits of one hash function's part of a Bloom filter: at least, at most (2 parts of 2**27 bits are 32 MB, which bounds the broadcast).
MIN_BITS, MAX_BITS = 1 << 17, 1 << 27
#: Rows and bytes of texts in an Arrow batch; a batch has one row at least.
BATCH_ROWS, BATCH_BYTES = 1_000, 4 << 20
#: Bytes that a Python worker remembers of words at most.
CACHE_BYTES = 40 << 20
#: Tables that a loop keeps from one collection of the driver's garbage to the next.
KEPT = 10
#: Tasks for each core that collect the garbage of the executors.
COLLECTIONS = 2
#: Tasks for each core that read a kept table at least.
FILE_TASKS = 4
#: Bits in one bitmap of Spark's bitmap functions.
BITMAP_BITS = 32_768


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def checkpoint_root(spark: SparkSession) -> str:
    """The shared checkpoint folder. One of our own is set only if the session has none, as in tests."""
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        context.setCheckpointDir(context.getConf().get("spark.checkpoint.dir") or tempfile.mkdtemp(prefix="siteshard-checkpoint-"))
    return context.getCheckpointDir()


def pin(df: DataFrame) -> DataFrame:
    """Write df to the shared checkpoint folder, so that lost executors and later passes do not compute it again."""
    checkpoint_root(df.sparkSession)
    return df.checkpoint(eager=True)


class Scratch:
    """Tables in the shared checkpoint folder for loops: read back from Parquet, a plan is short and carries no old constraints."""

    def __init__(self, spark: SparkSession) -> None:
        self.spark, self.root, self.made = spark, f"{checkpoint_root(spark)}/scratch-{uuid.uuid4().hex}", 0

    def keep(self, df: DataFrame) -> DataFrame:
        self.made += 1
        if self.made % KEPT == 0:
            settle(self.spark)
        path = f"{self.root}/{self.made}"
        df.write.parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def drop(self) -> None:
        """Only when nothing reads the tables any more."""
        jvm = self.spark._jvm
        path = jvm.org.apache.hadoop.fs.Path(self.root)
        path.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(path, True)
        settle(self.spark)


def filter_bits(rows: int) -> int:
    """Eight bits for each row, as a power of two within the bounds. A full filter costs a shuffle of more rows, never a wrong result."""
    bits = MIN_BITS
    while bits < 8 * rows and bits < MAX_BITS:
        bits *= 2
    return bits


def bloom_slots(keys: list[Column], bits: int) -> Column:
    """Two slots for a key: each hash function has its own half of the filter."""
    return F.array(*[F.pmod(F.xxhash64(F.lit(seed), *keys), F.lit(bits)) + F.lit(seed * bits) for seed in (0, 1)])


def bloom(slots: DataFrame) -> DataFrame:
    """A Bloom filter as bitmaps of 32,768 bits from a table of one column, slot."""
    slot = F.col("slot")
    return slots.groupBy(F.expr("bitmap_bucket_number(slot)").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(slot)).alias("bits"))


def probe(df: DataFrame, filter_: DataFrame, keys: list[Column], bits: int, into: str) -> DataFrame:
    """df with a boolean column: whether both slots of the key are set. The filter is broadcast; MAX_BITS bounds it."""
    out = df.withColumn("_slots", bloom_slots(keys, bits))
    found = F.lit(True)
    for k in (0, 1):
        slot = F.col("_slots")[k]
        side = F.broadcast(filter_.select(F.col("bucket").alias(f"_bucket{k}"), F.col("bits").alias(f"_bits{k}")))
        out = out.join(side, F.expr(f"bitmap_bucket_number(_slots[{k}])") == F.col(f"_bucket{k}"), "left")
        at = F.bitmap_bit_position(slot)
        byte = F.conv(F.hex(F.substring(F.col(f"_bits{k}"), (at / 8).cast("int") + 1, F.lit(1))), 16, 10).cast("int")
        found = found & (F.getbit(byte, (at % 8).cast("int")) == 1)
    return out.withColumn(into, F.coalesce(found, F.lit(False))).drop("_slots", "_bucket0", "_bits0", "_bucket1", "_bits1")


def perhaps(df: DataFrame, key: str, keys: DataFrame) -> DataFrame:
    """The rows of df whose key may be in keys (one column, pinned): all that are, and few others. Nothing is shuffled but keys."""
    bits = filter_bits(keys.count())
    marks = bloom(keys.select(F.explode(bloom_slots([F.col(keys.columns[0])], bits)).alias("slot")))
    return probe(df, marks, [F.col(f"`{key}`")], bits, "_maybe").where("_maybe").drop("_maybe")


def text_mark(text: Column) -> Column:
    """With the id, what tells a row from others: decisions are taken back to documents by both, as ids may be null or repeat."""
    return F.xxhash64(F.coalesce(text.cast("string"), F.lit("")))


def _split(df: DataFrame, keys: list[Column], wanted: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame, list[Column], list[Column]]:
    """df, its columns numbered so that no name clashes, with keys _key0.., in two parts: the rows that a Bloom filter of wanted
    (the keys, in order; pinned) clears and the others; wanted as _want0.., when a row is in it (nulls are equal), and df's columns."""
    bits = filter_bits(wanted.count())
    wanted = wanted.toDF(*[f"_want{k}" for k in range(len(keys))])
    marks = bloom(wanted.select(F.explode(bloom_slots([F.col(c) for c in wanted.columns], bits)).alias("slot")))
    keyed = df.select(*[F.col(f"`{n}`").alias(f"_c{k}") for k, n in enumerate(df.columns)], *[k.alias(f"_key{n}") for n, k in enumerate(keys)])
    probed = probe(keyed, marks, [F.col(f"_key{n}") for n in range(len(keys))], bits, "_maybe")
    same = [F.col(f"_key{n}").eqNullSafe(F.col(f"_want{n}")) for n in range(len(keys))]
    names = [F.col(f"_c{k}").alias(n) for k, n in enumerate(df.columns)]
    return probed.where(~F.col("_maybe")), probed.where("_maybe"), wanted, same, names


def without(df: DataFrame, keys: list[Column], gone: DataFrame) -> DataFrame:
    """The rows of df whose keys are not in gone (the keys, in order; pinned; nulls are equal). Only rows that a Bloom filter cannot clear are shuffled."""
    clear, maybe, gone, same, names = _split(df, keys, gone)
    return clear.select(*names).unionByName(maybe.join(gone, same, "left_anti").select(*names))


def one_each(df: DataFrame, keys: list[Column], repeated: DataFrame) -> DataFrame:
    """df with one row for each key in repeated (keys that repeat, in order; pinned; nulls are equal); other rows pass straight through."""
    if repeated.isEmpty():
        return df
    clear, maybe, repeated, same, names = _split(df, keys, repeated)
    rest = maybe.join(repeated, same, "left_anti")
    one = maybe.join(repeated, same, "left_semi").dropDuplicates([f"_key{n}" for n in range(len(keys))])
    return clear.select(*names).unionByName(rest.select(*names)).unionByName(one.select(*names))


def worker_cache(name: str) -> dict:
    """A dict that lives as long as the Python worker, across the tasks of one operator; the next operator's takes its place.

    What the operator before it held is given back to the system, not only to Python.
    """
    holder = sys.modules.setdefault("_siteshard_worker_cache", types.ModuleType("_siteshard_worker_cache"))
    kept = holder.__dict__.setdefault("caches", {})
    if name not in kept:
        for old in kept.values():
            old.clear()
        kept.clear()
        give_back()
        kept[name] = {}
    return kept[name]


def give_back() -> None:
    """Freed memory to the system."""
    import ctypes
    import gc

    import pyarrow as pa

    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # another C library
        ctypes.CDLL("libc.so.6").malloc_trim(0)


def settle(spark: SparkSession) -> None:
    """The driver's garbage, Python's and the JVM's, to the system: in a long run of small jobs the JVM's heap grows to its bound before it is collected."""
    give_back()
    spark._jvm.System.gc()


def settle_executors(spark: SparkSession) -> None:
    """The garbage of the executors' JVMs to the system: a heap keeps what an operator before took, while the next one's Python workers need it.

    A task collects where it runs. There are several for each core, so that executors hardly go without one; where one does, nothing changes but its memory.
    """
    tasks = COLLECTIONS * spark.sparkContext.defaultParallelism
    spark.range(0, tasks, 1, tasks).select(F.expr("java_method('java.lang.System', 'gc')")).write.format("noop").mode("overwrite").save()


_ARROW = {"spark.sql.execution.arrow.maxRecordsPerBatch": BATCH_ROWS, "spark.sql.execution.arrow.maxBytesPerBatch": BATCH_BYTES}


@contextlib.contextmanager
def small_batches(spark: SparkSession):
    """While this lasts, Python reads texts in batches bounded by rows and bytes, as an executor holds each batch in the JVM and in Python.

    The settings are read when a job starts, so results are pinned or kept inside, and what the session had comes back.
    """
    before = {}
    for name, most in _ARROW.items():
        with contextlib.suppress(Exception):  # a Spark without the setting
            before[name] = spark.conf.get(name, None)
            had = int(str(before[name] or "0").rstrip("bB") or 0)
            spark.conf.set(name, str(min(had, most) if had > 0 else most))
    try:
        yield
    finally:
        _set_back(spark, before)


@contextlib.contextmanager
def spread_files(spark: SparkSession):
    """While this lasts, small files are read by several tasks for each core; the setting is read when a job starts, and what the session had comes back."""
    name = "spark.sql.files.minPartitionNum"
    before = {name: spark.conf.get(name, None)}
    spark.conf.set(name, str(max(int(before[name] or 0), FILE_TASKS * spark.sparkContext.defaultParallelism)))
    try:
        yield
    finally:
        _set_back(spark, before)


def _set_back(spark: SparkSession, before: dict[str, str | None]) -> None:
    for name, value in before.items():
        if value is None:
            spark.conf.unset(name)
        else:
            spark.conf.set(name, value)


def values(column, size: int = 128):
    """The values of an Arrow column, a few at a time: a batch of long texts is never held twice."""
    for at in range(0, len(column), size):
        yield from column.slice(at, size).to_pylist()
