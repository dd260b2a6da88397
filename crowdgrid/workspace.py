"""Tables that cut lineage, in the shared folder that ``spark.checkpoint.dir`` names (a temporary one only where it is unset)."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from collections.abc import Callable, Iterator, Sequence

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import StructType

_OWN: list[str] = []
atexit.register(lambda: [shutil.rmtree(p, ignore_errors=True) for p in _OWN])


def shared_folder(spark: SparkSession) -> str:
    given = spark.conf.get("spark.checkpoint.dir", None)
    if not given:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        _OWN.append(tempfile.mkdtemp(prefix="crowdgrid-"))
        given = f"file://{_OWN[-1]}"
        spark.conf.set("spark.checkpoint.dir", given)
    return given.rstrip("/")


def fresh_folder(spark: SparkSession, what: str) -> str:
    return f"{shared_folder(spark)}/crowdgrid-{what}-{uuid.uuid4().hex}"


_TABLES: list[tuple[SparkSession, str]] = []


def _drop_tables() -> None:
    """At the driver's end, delete the tables that were written to cut lineage."""
    for spark, path in _TABLES:
        try:
            where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).delete(where, True)
        except Exception:  # noqa: BLE001  the session may be over; the folder's owner clears it then
            return


atexit.register(_drop_tables)


def write(df: DataFrame, what: str) -> str:
    """Write ``df`` to the shared folder; the table goes when the driver ends."""
    path = fresh_folder(df.sparkSession, what)
    _TABLES.append((df.sparkSession, path))
    df.write.parquet(path)
    return path


def written(df: DataFrame, what: str) -> DataFrame:
    """``df`` written and read back."""
    path = write(df, what)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def by_runs(df: DataFrame, keys: list[str], schema: str | StructType, make: Callable[[dict[str, np.ndarray], np.ndarray], dict[str, np.ndarray] | Iterator[dict[str, np.ndarray]]], order: Sequence[str] = ()) -> DataFrame:
    """``make(columns, starts)`` over whole runs of equal ``keys``; rows are dealt by the keys and sorted by them, then by ``order``.

    Columns are numeric and come as arrays; ``starts`` are the places at which runs begin. What is made comes at once or in parts. A task gets as many runs at once as a
    batch holds, and keeps only an unfinished run from one batch to the next, so small groups cost little and no group is
    larger than a run.
    """
    names = df.columns

    def walk(batches: Iterator) -> Iterator:
        import pyarrow as pa

        held: list[dict[str, np.ndarray]] = []  # parts of an unfinished run

        def joined() -> dict[str, np.ndarray]:
            return held[0] if len(held) == 1 else {c: np.concatenate([h[c] for h in held]) for c in names}

        def done(columns: dict[str, np.ndarray], starts: np.ndarray) -> Iterator:
            made = make(columns, starts)
            for out in [made] if isinstance(made, dict) else made:
                yield pa.RecordBatch.from_arrays([pa.array(v) for v in out.values()], names=list(out))

        for batch in batches:
            if not batch.num_rows:
                continue
            columns = {c: batch.column(c).to_numpy(zero_copy_only=False) for c in names}
            if held and all(held[0][k][0] == columns[k][-1] for k in keys):
                held.append(columns)  # rows are sorted: the run goes on through the batch
                continue
            held.append(columns)
            columns = joined()
            new = np.zeros(len(columns[names[0]]), bool)
            new[0] = True
            for k in keys:
                new[1:] |= columns[k][1:] != columns[k][:-1]
            starts = np.flatnonzero(new)
            held = [{c: v[starts[-1] :] for c, v in columns.items()}]
            if len(starts) > 1:
                yield from done({c: v[: starts[-1]] for c, v in columns.items()}, starts[:-1])
        if held:
            yield from done(joined(), np.zeros(1, np.int64))

    return df.repartition(*keys).sortWithinPartitions(*keys, *order).mapInArrow(walk, schema)
