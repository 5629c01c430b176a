"""Helpers shared by the corpus operators: staging in the shared folder, bounded broadcasts, batching."""

from __future__ import annotations

import atexit
import ctypes
import shutil
import tempfile
import uuid
import zlib
from collections.abc import Callable, Iterable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

_LOCAL_DIR: list[str] = []
_STAGED: list[str] = []

#: Largest estimated size, in bytes, of a table that is broadcast; beyond it the shuffle join is used.
BROADCAST_LIMIT = 8 << 20
#: Spark's setting to delete the shuffle files of a query at its end.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


#: Stands for a null id inside the operators, so that such rows come after all others; results have null again.
NO_ID = (1 << 63) - 2


def known_id(column: str) -> Column:
    return F.coalesce(F.col(column).cast("long"), F.lit(NO_ID))


def plain_id(column: str) -> Column:
    return F.nullif(F.col(column), F.lit(NO_ID))


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def shared_dir(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir, or the checkpoint folder set on the context. Only a local session without
    either (tests) gets a temporary folder of this process; on a cluster that would lose data, so it is refused."""
    conf = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    conf = conf or spark.sparkContext.getCheckpointDir()
    if conf:
        return conf.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    if not _LOCAL_DIR:
        _LOCAL_DIR.append(tempfile.mkdtemp(prefix="setsim-stage-"))
        atexit.register(shutil.rmtree, _LOCAL_DIR[0], ignore_errors=True)
    return f"file://{_LOCAL_DIR[0]}"


def stage(df: DataFrame, name: str, tidy: bool = False, **options: str | int) -> DataFrame:
    """Write df once into the shared folder and read it back, so that lost executors never rerun what made it. tidy: the
    shuffle files of the write go with its end, not with the frame, whenever that is collected."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    before = spark.conf.get(CLEANUP, None)
    if tidy:
        spark.conf.set(CLEANUP, "true")
    try:
        # the setting is read when a frame is made
        (df.select("*") if tidy else df).write.options(compression="zstd", **options).parquet(path)
    finally:
        if tidy:
            spark.conf.unset(CLEANUP) if before is None else spark.conf.set(CLEANUP, before)
    _STAGED.append(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.staged_path = path
    return out


def staged() -> int:
    """A mark for drop_staged."""
    return len(_STAGED)


def drop_staged(spark: SparkSession, since: int, *keep: DataFrame) -> None:
    """Delete the tables staged since a mark but for some. Only for tables that no frame still in use reads."""
    kept = {df.staged_path for df in keep}
    jvm, conf = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    for path in [p for p in _STAGED[since:] if p not in kept]:
        place = jvm.org.apache.hadoop.fs.Path(path)
        place.getFileSystem(conf).delete(place, True)
        _STAGED.remove(path)


def broadcast_if_small(df: DataFrame, rows: int, row_bytes: int, limit: int = BROADCAST_LIMIT) -> DataFrame:
    """A broadcast hint behind a check of the size; without it Spark shuffles both sides."""
    return F.broadcast(df) if rows * row_bytes <= limit else df


def crc_fold(doc_id: Column) -> Column:
    """The remainder that splits labelled rows: crc32 of the id as text, modulo 3."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 3, F.lit(0))


def unit_of(column: str, seed: int) -> Column:
    """A number from 0 to below 1 by a hash, fine enough for samples of a few rows out of 10^15."""
    return F.pmod(F.xxhash64(column, F.lit(seed)), F.lit(1 << 52)) / (1 << 52)


def fold_of(doc_id) -> int:
    return zlib.crc32(str(doc_id).encode()) % 3


def chunks_of(items: Iterable, weight, limit: int) -> Iterator[list]:
    """Consecutive items in lists whose weights sum to about limit; an item over the limit is a list of its own."""
    out, total = [], 0
    for x in items:
        w = weight(x)
        if out and total + w > limit:
            yield out
            out, total = [], 0
        out.append(x)
        total += w
    if out:
        yield out


def trim() -> None:
    """Give freed memory back, so that a worker that waits for its next task does not hold its last one's arrays."""
    pa.default_memory_pool().release_unused()
    give_back = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if give_back:
        give_back(0)


def trimmed(f: Callable) -> Callable:
    """A function of one group, or of two cogrouped ones, that trims memory behind itself."""

    def one(part):
        out = f(part)
        trim()
        return out

    def two(left, right):
        out = f(left, right)
        trim()
        return out

    return one if f.__code__.co_argcount == 1 else two


def lean(run: Callable) -> Callable:
    """A function of Arrow batches that trims memory when its partition is done."""

    def go(batches):
        yield from run(batches)
        trim()

    return go


def pieces(batches: Iterable[pa.RecordBatch], rows: int = 500) -> Iterator[pa.RecordBatch]:
    """The same rows in smaller batches, so that few texts are Python strings at a time."""
    for batch in batches:
        for i in range(0, batch.num_rows, rows):
            yield batch.slice(i, rows)
