"""Shared plumbing: the work folder that every executor sees, row keys, and byte-level word splitting.

Work folder. Tables and files that executors must share go below ``spark.checkpoint.dir``. Only where that setting is
unset (as in tests) a temporary folder of this machine is used. Lineage is cut by writing a table there and reading it
back, so a lost executor never costs more than one stage.
"""

from __future__ import annotations

import atexit
import gc
import os
import re
import shutil
import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from xxhash import xxh3_64_intdigest

_OWN: list[str] = []


def _forget() -> None:
    for path in _OWN:
        shutil.rmtree(path, ignore_errors=True)


atexit.register(_forget)


def shared_folder(spark: SparkSession) -> str:
    """The folder named by ``spark.checkpoint.dir`` or, where it is unset, a fresh temporary one."""
    given = spark.conf.get("spark.checkpoint.dir", None)
    if not given:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        made = tempfile.mkdtemp(prefix="crowdgrid-")
        _OWN.append(made)
        given = f"file://{made}"
        spark.conf.set("spark.checkpoint.dir", given)
    return given.rstrip("/")


def fresh_folder(spark: SparkSession, what: str) -> str:
    """A path below the shared folder that no other run uses."""
    return f"{shared_folder(spark)}/crowdgrid-{what}-{uuid.uuid4().hex}"


_TABLES: list[tuple[SparkSession, str]] = []


def _drop_tables() -> None:
    """At the driver's end, delete the tables that were written to cut lineage."""
    for spark, path in _TABLES:
        try:
            jvm = spark.sparkContext._jvm
            where = jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).delete(where, True)
        except Exception:  # noqa: BLE001  the session may be over; the folder's owner clears it then
            return


atexit.register(_drop_tables)


def written(df: DataFrame, what: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back; cuts lineage without copies on one machine only.

    The table goes when the driver ends.
    """
    path = fresh_folder(df.sparkSession, what)
    _TABLES.append((df.sparkSession, path))
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


#: Bits of a key filter at most: 16 MB, whatever the number of keys (with more keys it only lets more rows through).
FILTER_BITS = 1 << 27


def with_membership(df: DataFrame, keys: DataFrame, key: str, flag: str = "_maybe") -> DataFrame:
    """Append ``flag``, false only where the row's ``key`` is surely not in ``keys`` (a table with a column of that name).

    The keys become a bitmap of 32 bits or more for each key, up to FILTER_BITS, in pieces of 4 KB that are broadcast. So a join
    that concerns few rows moves only these (and some more, by chance), and never the whole table; a null key is a value.
    """
    bits = min(FILTER_BITS, max(1 << 15, 1 << (32 * keys.count()).bit_length()))
    place = lambda c: F.pmod(F.xxhash64(F.lit(17), c), F.lit(bits)) + 1
    bitmap = keys.select(place(F.col(key)).alias("_p")).groupBy(F.bitmap_bucket_number("_p").alias("_b")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("_p")).alias("_map"))
    bit = F.bitmap_bit_position(place(F.col(key)))
    byte = F.conv(F.hex(F.substring("_map", (F.floor(bit / 8) + 1).cast("int"), F.lit(1))), 16, 10).cast("int")
    held = F.coalesce(F.getbit(byte.cast("long"), F.pmod(bit, F.lit(8)).cast("int")) == 1, F.lit(False))
    return df.withColumn("_b", F.bitmap_bucket_number(place(F.col(key)))).join(F.broadcast(bitmap), "_b", "left").withColumn(flag, held).drop("_b", "_map")


def only_keys(df: DataFrame, keys: DataFrame, key: str) -> DataFrame:
    """The rows of ``df`` whose ``key`` (not null) is in ``keys``; other rows are left before the shuffle."""
    return with_membership(df, keys, key).where("_maybe").drop("_maybe").join(keys.select(key).distinct(), key, "left_semi")


def without_keys(df: DataFrame, keys: DataFrame, key: str) -> DataFrame:
    """The rows of ``df`` whose ``key`` is not in ``keys``; only rows that may be in it are shuffled."""
    marked = with_membership(df, keys, key)
    rest = marked.where("_maybe").drop("_maybe").join(keys.select(key).distinct(), key, "left_anti")
    return marked.where("not _maybe").drop("_maybe").unionByName(rest.select(*df.columns))


def release(spark: SparkSession) -> None:
    """Let Spark delete the shuffle files of plans that nothing refers to any more."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


#: How to empty what a worker process keeps from task to task for one operator, by the operator.
_KEPT: dict[str, Callable[[], None]] = {}
_turn = ""


def keeps(operator: str, forget: Callable[[], None]) -> None:
    """Name the function that empties what a worker keeps for an operator."""
    _KEPT[operator] = forget


def turn_to(operator: str) -> None:
    """A task of ``operator`` begins in this worker: what it keeps for other operators goes, and freed memory goes back to the system.

    Workers outlive a query's stages, so they would otherwise hold the tables of all stages at once.
    """
    global _turn
    if operator == _turn:
        return
    import ctypes

    import pyarrow as pa

    for other, forget in _KEPT.items():
        if other != operator:
            forget()
    _turn = operator
    gc.collect()
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # not in every C library
    if trim:
        trim(0)


#: Rows and bytes of whole texts that a task reads, or hands to Python, at once. With Spark's own settings (4,096 and 10,000 rows)
#: a batch of long texts can outgrow an executor.
BATCH_SETTINGS = {"spark.sql.parquet.columnarReaderBatchSize": 512, "spark.sql.execution.arrow.maxRecordsPerBatch": 2000, "spark.sql.execution.arrow.maxBytesPerBatch": 4 << 20}


def text_batches(spark: SparkSession) -> None:
    """Lower the session's batch sizes to BATCH_SETTINGS where they are larger (settings that can be changed at any time)."""
    for name, most in BATCH_SETTINGS.items():
        now = re.fullmatch(r"(-?[0-9]+)(b?)", spark.conf.get(name))
        if now is None or not 0 < int(now[1]) <= most:
            spark.conf.set(name, str(most))


def local_path(uri: str) -> str | None:
    """The plain path of a ``file:`` URI or bare path; None for other schemes."""
    if uri.startswith("file:"):
        return "/" + uri[5:].lstrip("/")
    return None if ":" in uri.split("/", 1)[0] else uri


def open_store(uri: str):
    """(filesystem, path) for a folder URI, on driver and executors alike (local or shared mount, HDFS, S3, GCS)."""
    from pyarrow import fs

    plain = local_path(uri)
    return (fs.LocalFileSystem(), plain) if plain else fs.FileSystem.from_uri(uri)


def commit_bytes(store, path: str, temp: str, data: bytes) -> None:
    """Write ``data`` under a temporary name, then rename; a retry replaces the file by the same bytes."""
    store.create_dir(os.path.dirname(path), recursive=True)
    with store.open_output_stream(temp) as out:
        out.write(data)
    store.move(temp, path)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def with_row_key(df: DataFrame, id_col: str, text_col: str, key: str = "_key") -> DataFrame:
    """A key equal for repeated rows only: the id and a 64-bit hash of the text. Rows that share both are one row's copies."""
    return df.withColumn(key, F.struct(F.col(id_col).alias("id"), F.xxhash64(F.col(text_col)).alias("h")))


def even_partitions(df: DataFrame) -> int:
    """Partitions for a shuffle of about the input's size: one per input partition, at least the session's setting."""
    return max(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), df.rdd.getNumPartitions())


# ---------------------------------------------------------------------------------------------------------------------
# Words as byte runs: digits, ASCII letters folded to lower case, and every byte from 0x80 up.

WORD_MULTIPLIER = np.uint64(0x9E3779B97F4A7C15)
FOLD = bytes(
    c + 32 if 0x41 <= c < 0x5B else c if 0x30 <= c < 0x3A or 0x61 <= c < 0x7B or c >= 0x80 else 0x20 for c in range(256)
)


def words_of(data: bytes) -> list[bytes]:
    """The words of one text, in order, with A-Z in lower case."""
    return data.translate(FOLD).split()


def mix64(x: np.ndarray) -> np.ndarray:
    """Bijective finaliser: multiply and xor-shift twice."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def word_hashes(data: bytes) -> np.ndarray:
    """64-bit hashes of the words of one text, in order."""
    words = words_of(data)
    return np.fromiter(map(xxh3_64_intdigest, words), np.uint64, len(words))


def window_hashes(words: np.ndarray, size: int) -> np.ndarray:
    """Hashes of each run of ``size`` consecutive words (none if there are fewer words)."""
    n = len(words) - size + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    out = np.zeros(n, np.uint64)
    for k in range(size):
        out = out * WORD_MULTIPLIER + words[k : k + n]
    return mix64(out)


def utf8_column(column) -> list[bytes]:
    """The UTF-8 bytes of an Arrow string column's values; null gives b''."""
    import pyarrow as pa

    return [x or b"" for x in column.cast(pa.binary()).to_pylist()]


SLICE_BYTES = 4 << 20


def sliced(batches: Iterator, *at: int, limit: int = SLICE_BYTES) -> Iterator:
    """The batches in slices whose columns ``at`` (text or binary) hold about ``limit`` bytes at most; a longer value is a slice of its own."""
    import pyarrow as pa
    import pyarrow.compute as pc

    for batch in batches:
        size = np.zeros(batch.num_rows, np.int64)
        for k in at:
            size += pc.fill_null(pc.binary_length(batch.column(k).cast(pa.binary())), 0).to_numpy(zero_copy_only=False)
        total, start = np.cumsum(size), 0
        while start < batch.num_rows:
            end = max(start + 1, int(np.searchsorted(total, (total[start - 1] if start else 0) + limit, "right")))
            yield batch.slice(start, end - start)
            start = end


def by_runs(df: DataFrame, keys: list[str], schema: str, make: Callable, then: tuple[str, ...] = ()) -> DataFrame:
    """``make(table)`` (an Arrow table of ``schema``, or None) for all rows of each value of ``keys``, sorted by ``then``.

    The rows are dealt by the keys and sorted, and a task holds one run at a time; callers bound the runs. Unlike a grouped
    map, many small groups share one batch.
    """

    def walk(batches: Iterator) -> Iterator:
        import pyarrow as pa

        held, last = [], None

        def done():
            out = make(pa.Table.from_batches(held).combine_chunks())
            return out.to_batches() if out is not None else ()

        for batch in batches:
            names = list(zip(*(batch.column(k).to_pylist() for k in keys), strict=True))
            start = 0
            for at, name in enumerate(names):
                if name != last:
                    if at > start:
                        held.append(batch.slice(start, at - start))
                    if held:
                        yield from done()
                    held, last, start = [], name, at
            if len(names) > start:
                held.append(batch.slice(start))
        if held:
            yield from done()

    return df.repartition(*keys).sortWithinPartitions(*keys, *then).mapInArrow(walk, schema)
