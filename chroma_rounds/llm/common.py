"""Helpers that the training-data operators share."""

from __future__ import annotations

import atexit
import shutil
import sys
import tempfile
import types
import uuid
from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """The folder named by ``spark.checkpoint.dir``; one is set up only where none is set (tests)."""
    sc = spark.sparkContext
    base = sc.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    current = sc._jsc.sc().getCheckpointDir()
    if base:
        if current.isEmpty():
            sc.setCheckpointDir(base)
        return base.rstrip("/")
    if current.isEmpty():
        if sc.master.split("[")[0] != "local":
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        folder = tempfile.mkdtemp(prefix="spark-shared-")
        atexit.register(shutil.rmtree, folder, ignore_errors=True)
        sc.setCheckpointDir(f"file://{folder}")
        current = sc._jsc.sc().getCheckpointDir()
    return current.get().rstrip("/")


def stored(df: DataFrame, label: str) -> DataFrame:
    """``df`` written to the shared folder and read again: lineage ends there and lost executors lose nothing."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.stored_path = path
    return out


def discard(*tables: DataFrame) -> None:
    """Deletes what ``stored`` wrote for ``tables``, once nothing that is still to run reads it."""
    for df in tables:
        spark = df.sparkSession
        path = spark._jvm.org.apache.hadoop.fs.Path(df.stored_path)
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def worker_cache(key: tuple, make: Callable[[], object]):
    """What this worker process keeps between tasks: one thing at a time, so another operator's is dropped first."""
    store = sys.modules.setdefault("_kept_by_worker", types.ModuleType("_kept_by_worker")).__dict__
    if store.get("key") != key:
        store.update(key=None, value=None)
        give_back()
        store.update(key=key, value=make())
    return store["value"]


def give_back() -> None:
    """Hands memory that Arrow and the allocator hold without need back to the system."""
    import ctypes

    import pyarrow as pa

    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)


#: Rows and bytes of text that are taken out of an Arrow batch at once.
PART_ROWS = 1_024
PART_BYTES = 2 << 20


def parts(batch, *columns: str, rows: int = PART_ROWS, size: int = PART_BYTES) -> Iterator:
    """A batch in parts of limited rows and bytes of its text ``columns``; one row may be longer."""
    import numpy as np
    import pyarrow.compute as pc

    lens = np.zeros(batch.num_rows, np.int64)
    for c in columns:
        lens += pc.fill_null(pc.binary_length(batch.column(c)), 0).to_numpy(zero_copy_only=False)
    ends = np.cumsum(lens)
    at = 0
    while at < batch.num_rows:
        before = int(ends[at - 1]) if at else 0
        end = min(at + rows, max(at + 1, int(np.searchsorted(ends, before + size, "right"))), batch.num_rows)
        yield batch.slice(at, end - at)
        at = end


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def fresh_name(df: DataFrame, stem: str) -> str:
    """A column name that ``df`` doesn't have yet."""
    taken = {c.lower() for c in df.columns}
    name = stem
    while name.lower() in taken:
        name = "_" + name
    return name


def ranked(df: DataFrame, group: str, order: list, label: str, out: str = "slot") -> DataFrame:
    """Rows numbered from 0 within ``group`` by ``order`` without a window over a whole group.

    Rows are range-partitioned by (group, order), stored, and numbered inside each
    partition; only the row counts per partition and group meet, to shift the numbers.
    """
    spark = df.sparkSession
    n = partitions(spark)
    part, local = fresh_name(df, "_part"), fresh_name(df, "_local")
    keys = [F.col(group), *[F.col(c) if isinstance(c, str) else c for c in order]]
    dealt = (
        df.repartitionByRange(n, *keys)
        .sortWithinPartitions(*keys)
        .withColumn(part, F.spark_partition_id())
        .withColumn(local, F.monotonically_increasing_id().bitwiseAND((1 << 33) - 1))
    )
    dealt = stored(dealt, label)
    counts = dealt.groupBy(group, part).agg(F.count("*").alias("n"), F.min(local).alias("first")).collect()
    shift, run = [], {}
    for r in sorted(counts, key=lambda r: (str(r[group]), r[part])):
        shift.append((r[group], r[part], run.get(r[group], 0) - r["first"]))
        run[r[group]] = run.get(r[group], 0) + r["n"]
    kind = df.schema[group].dataType.simpleString()
    shifts = spark.createDataFrame(shift, f"`{group}` {kind}, `{part}` int, _shift long")
    return (
        dealt.join(F.broadcast(shifts), [group, part])
        .withColumn(out, F.col(local) + F.col("_shift"))
        .drop(part, local, "_shift")
    )


def release(spark: SparkSession) -> None:
    """Lets Spark drop the shuffle files of what is stored by now."""
    spark.sparkContext._jvm.System.gc()


BIT_BLOCK = 1 << 13
MOST_BITS = 1 << 28


def bit_places(keys, bits: int):
    """Two places of each 64-bit key in a table of ``bits`` bits."""
    import numpy as np

    h = keys.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    mask = np.uint64(bits - 1)
    return ((h >> np.uint64(20)) & mask).astype(np.int64), ((h ^ (h >> np.uint64(33))) & mask).astype(np.int64)


def bit_table(keys: DataFrame, most_bits: int = MOST_BITS):
    """A Bloom filter of the one long column of ``keys``, at most ``most_bits`` bits: what isn't in it isn't a key."""
    import zlib

    import numpy as np
    import pyarrow as pa

    bits = 1 << min(most_bits.bit_length() - 1, max((8 * BIT_BLOCK).bit_length() - 1, (12 * max(1, keys.count())).bit_length()))

    def fill(batches):
        table = np.zeros(bits, bool)
        for batch in batches:
            for places in bit_places(batch.column(0).to_numpy(zero_copy_only=False), bits):
                table[places] = True
        packed = np.packbits(table)
        for b in range(len(packed) // BIT_BLOCK):
            own = packed[b * BIT_BLOCK : (b + 1) * BIT_BLOCK]
            if own.any():
                yield pa.RecordBatch.from_arrays([pa.array([b], pa.int32()), pa.array([zlib.compress(own.tobytes(), 1)], pa.binary())], names=["block", "body"])

    def joined(table):
        out = np.zeros(BIT_BLOCK, np.uint8)
        for raw in table.column("body").to_pylist():
            out |= np.frombuffer(zlib.decompress(raw), np.uint8)
        return pa.table({"block": pa.array(table.column("block").to_pylist()[:1], pa.int32()), "body": pa.array([zlib.compress(out.tobytes(), 1)], pa.binary())})

    out = np.zeros(bits // 8, np.uint8)
    for r in keys.mapInArrow(fill, "block int, body binary").groupBy("block").applyInArrow(joined, "block int, body binary").collect():
        out[r["block"] * BIT_BLOCK : (r["block"] + 1) * BIT_BLOCK] = np.frombuffer(zlib.decompress(r["body"]), np.uint8)
    return out


def in_bits(keys, packed):
    """Which of ``keys`` may be in the Bloom filter ``packed``."""
    import numpy as np

    ok = np.ones(len(keys), bool)
    for places in bit_places(keys, 8 * len(packed)):
        ok &= (packed[places >> 3] >> (7 - (places & 7)).astype(np.uint8)) & 1 == 1
    return ok
