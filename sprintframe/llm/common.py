"""What several operators share: places for written tables, and summaries of fixed size."""

from __future__ import annotations

import atexit
import contextlib
import ctypes
import uuid
import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

_written: list[tuple[SparkSession, str]] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: spark.checkpoint.dir where it is set.

    Unset, a local master gets a folder under /tmp/checkpoints (driver and
    executor are one process there) and any other master the warehouse folder.
    """
    where = spark.conf.get("spark.checkpoint.dir", None)
    if not where:
        local = spark.sparkContext.master.startswith("local") and "cluster" not in spark.sparkContext.master
        where = "file:///tmp/checkpoints/sprintframe" if local else spark.conf.get("spark.sql.warehouse.dir")
    return where.rstrip("/")


def written(df: DataFrame, name: str) -> DataFrame:
    """df as a Parquet table in the shared folder: lineage ends there, and lost executors lose nothing.

    The table goes when forget() is told so, or when the driver's Python ends.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/sprintframe-{name}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    if not _written:
        atexit.register(_clean)
    _written.append((spark, path))
    out = spark.read.schema(df.schema).parquet(path)
    out._written_at = path
    return out


def forget(df: DataFrame) -> None:
    """Deletes the table of a frame that written() gave and that nothing will read again."""
    path = getattr(df, "_written_at", None)
    for entry in [x for x in _written if x[1] == path]:
        _written.remove(entry)
        _delete(*entry)


def broadcast_if_small(df: DataFrame, rows: int = 500_000) -> DataFrame:
    """A table of a few numbers a row, for one side of a join: broadcast up to so many rows, else as it is."""
    return F.broadcast(df) if df.count() <= rows else df


def _delete(spark: SparkSession, path: str) -> None:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)


def _clean() -> None:
    for spark, path in _written:
        if spark.sparkContext._jsc is None or spark.sparkContext._gateway is None:
            continue
        try:
            _delete(spark, path)
        except Exception:  # noqa: BLE001  the JVM may have ended before this process
            return


def small_batches(spark: SparkSession, rows: int = 1000, size: int = 4 << 20) -> None:
    """Lowers the session's limits on Arrow batches to so many rows and bytes; both are runtime settings.

    A batch is held by the JVM, by Arrow and by Python at once, so texts and sets
    of some kilobytes each make the default of 10 000 rows cost hundreds of MB a task.
    """
    for key, most in (("maxRecordsPerBatch", rows), ("maxBytesPerBatch", size)):
        now = spark.conf.get(f"spark.sql.execution.arrow.{key}")
        if not now.isdigit() or not 0 < int(now) <= most:  # sizes with a unit and "no limit" count as larger
            spark.conf.set(f"spark.sql.execution.arrow.{key}", str(most))


def give_back() -> None:
    """Returns freed memory to the system; workers stay between tasks and would keep it."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # only where the C library has it
        ctypes.CDLL("libc.so.6").malloc_trim(0)


def map_texts(df: DataFrame, fn: Callable[[Iterator[pd.DataFrame]], Iterator[pd.DataFrame]], schema: str, rows: int = 400) -> DataFrame:
    """mapInPandas, but only `rows` rows at a time become Python objects, so memory follows those and not Arrow's batches.

    Integer columns arrive as nullable integers, so ids keep all their digits.
    """
    kind = to_arrow_schema(T.StructType.fromDDL(schema))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def small() -> Iterator[pd.DataFrame]:
            for batch in batches:
                for lo in range(0, batch.num_rows, rows):
                    yield batch.slice(lo, rows).to_pandas(types_mapper={pa.int64(): pd.Int64Dtype(), pa.int32(): pd.Int32Dtype()}.get)

        for out in fn(small()):
            yield pa.RecordBatch.from_pandas(out, schema=kind, preserve_index=False)
        give_back()

    small_batches(df.sparkSession)
    return df.mapInArrow(run, schema)


def gathered(df: DataFrame, update: Callable[[np.ndarray | None, pd.DataFrame], np.ndarray], merge: Callable[[np.ndarray, np.ndarray], np.ndarray], ways: int = 16, in_place: bool = False) -> np.ndarray | None:
    """One array of fixed size made from all rows; None if there are no rows.

    Tasks fold their rows into one array each, batch by batch, and at most `ways`
    tasks do so at last; the driver merges those arrays and nothing else.  in_place:
    rows are folded where they lie and only arrays move, which suits many small
    rows; without it, rows move to the `ways` tasks, which suits few large ones.
    """
    kind = "dtype string, raw binary"

    def out(state: np.ndarray | None) -> Iterator[pd.DataFrame]:
        if state is not None:
            yield pd.DataFrame({"dtype": [state.dtype.str], "raw": [zlib.compress(state.tobytes(), 1)]})

    def read(dtype: str, raw: bytes) -> np.ndarray:
        return np.frombuffer(zlib.decompress(bytes(raw)), np.dtype(dtype))

    def fold(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        state = None
        for pdf in batches:
            if len(pdf):
                state = update(state, pdf)
        yield from out(state)

    def join(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        state = None
        for pdf in batches:
            for dtype, raw in zip(pdf["dtype"], pdf["raw"], strict=True):
                state = read(dtype, raw) if state is None else merge(state, read(dtype, raw))
        yield from out(state)

    parts = df.mapInPandas(fold, kind).repartition(ways).mapInPandas(join, kind) if in_place else df.repartition(ways).mapInPandas(fold, kind)
    total = None
    for row in parts.toLocalIterator():
        part = read(row.dtype, row.raw)
        total = part.copy() if total is None else merge(total, part)
    return total


def bitmap(hashes: DataFrame, bits: int) -> np.ndarray:
    """A bit for each value of the top `bits` bits of a long column: 2**bits / 8 bytes, whatever the number of rows."""
    name = hashes.columns[0]

    def update(state: np.ndarray | None, pdf: pd.DataFrame) -> np.ndarray:
        state = np.zeros(1 << bits >> 3, np.uint8) if state is None else state
        at = (pdf[name].to_numpy(np.int64).view(np.uint64) >> np.uint64(64 - bits)).astype(np.int64)
        np.bitwise_or.at(state, at >> 3, (1 << (at & 7)).astype(np.uint8))
        return state

    out = gathered(hashes.where(F.col(name).isNotNull()), update, np.bitwise_or, in_place=True)
    return np.zeros(1 << bits >> 3, np.uint8) if out is None else out


def in_bitmap(bm: np.ndarray, hashes: np.ndarray) -> np.ndarray:
    bits = int(len(bm) * 8).bit_length() - 1
    at = (hashes >> np.uint64(64 - bits)).astype(np.int64)
    return (bm[at >> 3] >> (at & 7).astype(np.uint8)) & 1 != 0


def ranked(values: DataFrame, rank: int, bins: int = 4096) -> float:
    """The value of a rank, from 0, in a column of finite doubles: values are counted in ever narrower bins, so none but the bins' counts moves."""
    v = F.col(values.columns[0])
    low, high = values.agg(F.min(v), F.max(v)).first()
    while low < high:
        place = F.least(F.floor((v - low) / (high - low) * bins), F.lit(bins - 1))
        for _, n, low, high in sorted(values.where(v.between(low, high)).groupBy(place).agg(F.count(F.lit(1)), F.min(v), F.max(v)).collect()):  # noqa: B007, B020
            if rank < n:
                break
            rank -= n
    return low


def text_bytes(text: object) -> bytes:
    """UTF-8 of a text; nothing for null."""
    return text.encode("utf-8", "surrogatepass") if isinstance(text, str) else b""
