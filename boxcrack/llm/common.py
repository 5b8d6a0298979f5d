"""Helpers shared by the training-data operators."""

from __future__ import annotations

import contextlib
import gc
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

# The ASCII letters that the contracts fold, and white space as the contracts list it.
UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LOWER = "abcdefghijklmnopqrstuvwxyz"
WHITE = r"[\x20\x09-\x0D]+"
NOT_WHITE = r"[^\x20\x09-\x0D]"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def text_of(col: str | Column = "text") -> Column:
    """The text, null as empty."""
    c = F.col(col) if isinstance(col, str) else col
    return F.coalesce(c.cast("string"), F.lit(""))


def ascii_lower(c: Column) -> Column:
    """Lower-case A-Z only. Texts without other letters take the faster built-in."""
    return F.when(F.octet_length(c) == F.char_length(c), F.lower(c)).otherwise(F.translate(c, UPPER, LOWER))


def split_words(c: Column, separators: str = WHITE) -> Column:
    """Words between runs of separators; an array without empty strings."""
    return F.array_remove(F.split(c, separators), "")


def fresh(df: DataFrame, name: str) -> str:
    """A column name that df does not have yet (tables may bring clashing extra columns)."""
    have = {c.lower() for c in df.columns}
    while name.lower() in have:
        name = "_" + name
    return name


def checkpoint_dir(spark: SparkSession) -> str:
    """The shared folder that the cluster names. A temporary one serves where none is set and all is on this machine (tests)."""
    sc = spark.sparkContext
    found = spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not found:
        if not sc.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        found = tempfile.mkdtemp(prefix="boxcrack-checkpoint-")
        sc.setCheckpointDir(found)
    return found


def cut(df: DataFrame) -> DataFrame:
    """Materialise in the shared checkpoint folder and cut the lineage there."""
    checkpoint_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def column(name: str) -> Column:
    """A column by its whole name, whatever characters it has."""
    return F.col("`" + name.replace("`", "``") + "`")


def let(value: Column, body) -> Column:
    """body(value) with the value computed once, also inside functions of array elements."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def stored(df: DataFrame, codec: str | None = None) -> DataFrame:
    """Write as Parquet (compressed, columnar) in the shared folder and read it back."""
    spark = df.sparkSession
    path = f"{checkpoint_dir(spark).rstrip('/')}/boxcrack-{uuid.uuid4().hex}"
    (df.write.option("compression", codec) if codec else df.write).parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.stored_at = path
    return out


def reads(df: DataFrame, *tables: DataFrame) -> DataFrame:
    """df, marked as the last reader of stored tables: drop_read() deletes them once df's own rows are stored."""
    df.reads_from = tables
    return df


def drop_read(df: DataFrame) -> None:
    for t in vars(df).get("reads_from", ()):
        drop_stored(t)


def drop_stored(df: DataFrame) -> None:
    """Delete what stored() wrote, when nothing reads it any more; other frames are left alone."""
    path = vars(df).get("stored_at")
    if path:
        spark = df.sparkSession
        p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


#: Rows, and about the bytes, that a Python worker gets at once; documents can be long.
BATCH_ROWS, BATCH_BYTES = 1000, 4 << 20
_BATCH = {"spark.sql.execution.arrow.maxRecordsPerBatch": BATCH_ROWS, "spark.sql.execution.arrow.maxBytesPerBatch": BATCH_BYTES}


def _limit_batches(spark: SparkSession) -> dict[str, str | None]:
    """Lower the session's Arrow batch limits to what texts need; what they were."""
    before = {}
    for key, most in _BATCH.items():
        now = before[key] = spark.conf.get(key, None)
        if now is None or not now.lstrip("-").isdigit() or not 0 < int(now) <= most:
            spark.conf.set(key, str(most))
    return before


def for_python(docs: DataFrame) -> DataFrame:
    """docs, in a session whose Arrow batches are small enough for texts (run-time settings; only ever lowered).

    For frames that are computed later; small_batches() is for those that are written at once.
    """
    _limit_batches(docs.sparkSession)
    return docs


@contextlib.contextmanager
def small_batches(spark: SparkSession):
    """Arrow batches small enough for texts within the block; the session's settings come back after it."""
    before = _limit_batches(spark)
    try:
        yield
    finally:
        for key, was in before.items():
            spark.conf.unset(key) if was is None else spark.conf.set(key, was)


def give_back() -> None:
    """Return a Python worker's free memory to the machine when its partition is done: workers live on between stages."""
    import ctypes

    import pyarrow

    gc.collect()
    pyarrow.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # other C libraries
        ctypes.CDLL("libc.so.6").malloc_trim(0)


#: Rows that a broadcast side may have; at some 100 bytes a row this stays within tens of MB.
BROADCAST_ROWS = 100_000


def small(df: DataFrame, rows: int = BROADCAST_ROWS) -> DataFrame:
    """df with a broadcast hint if it is proven to have at most so many rows, else df as it is (shuffle join)."""
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df


def doc_key(text: str = "text") -> list[Column]:
    """Rows of equal id and text are one document for joins back; the pair of id and text hash names it."""
    return [F.col("doc_id").alias("doc_id"), F.xxhash64(text_of(text)).alias("th")]
