"""Helpers shared by the text operators."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

#: White space and words as the contracts define them (fixed values).
WS = "\\x20\\x09-\\x0D"
WS_CHARS = " \t\n\x0b\x0c\r"

_own_dir: str | None = None


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or an own one where that is unset.

    An own folder is on the driver's machine, so it is made only where the executors are there too.
    """
    global _own_dir
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    if _own_dir is None:
        _own_dir = tempfile.mkdtemp(prefix="nbrmine-")
        atexit.register(shutil.rmtree, _own_dir, ignore_errors=True)
    return _own_dir


#: Rows of a file of a narrow table; bytes of input for each file of any table.
FILE_ROWS, FILE_BYTES = 250_000, 8 << 20


def useful_parts(docs: DataFrame) -> int:
    """How many partitions are worth a file each in what is made of ``docs``: FILE_BYTES of input for each, or four for
    each core. On a large input that is more than there are, so nothing changes; a small one makes no crowd of files."""
    size = int(str(docs._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return max(4 * docs.sparkSession.sparkContext.defaultParallelism, min(1 << 30, -(-size // FILE_BYTES)))


def compact(df: DataFrame, docs: DataFrame) -> DataFrame:
    """``df``, made of ``docs``, in no more partitions than are useful; no exchange."""
    return df.coalesce(useful_parts(docs))


def materialise(df: DataFrame, tag: str, rows: int | None = None, files: int | None = None) -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it again.

    It cuts the lineage and survives lost executors. The files go when the session's JVM ends. ``rows`` bounds the rows
    of a narrow table, where that is known: a small one is gathered into few files by one more exchange. ``files``:
    partitions beyond that number are joined as they are written.

    The driver then collects its garbage: what earlier steps broadcast and shuffled goes, and its heap shrinks to what
    is in use, where a long run would fill it to the limit with plans and metrics of steps that are over.
    """
    spark = df.sparkSession
    if rows is not None and (few := max(1, -(-rows // FILE_ROWS))) < int(spark.conf.get("spark.sql.shuffle.partitions")):
        df = df.repartition(few)
    elif files:
        df = df.coalesce(files)
    path = f"{shared_dir(spark)}/nbrmine-{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    jvm = spark.sparkContext._jvm
    at = jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(at)
    jvm.System.gc()
    return spark.read.schema(df.schema).parquet(path)


def store_for(docs: DataFrame):
    """``materialise`` for tables that are made of ``docs``."""
    files = useful_parts(docs)
    return lambda df, tag, rows=None: materialise(df, tag, rows, files)


#: Rows of a side that is broadcast at most (the driver holds such a table several times while it builds it); parts of a
#: key in larger joins; words of 64 bits of a filter that is sent instead of a larger table of ids.
SMALL_ROWS, SALTS, FILTER_WORDS = 100_000, 16, 1 << 16


def is_small(df: DataFrame) -> bool:
    return df.limit(SMALL_ROWS + 1).count() <= SMALL_ROWS


def small(df: DataFrame) -> DataFrame:
    """Broadcast if it has at most SMALL_ROWS rows, else joined by a shuffle."""
    from pyspark.sql import functions as F

    return F.broadcast(df) if is_small(df) else df


def split_by(df: DataFrame, key: str, ids: DataFrame, id_: str) -> tuple[DataFrame, DataFrame]:
    """(rows that may have their ``key`` among the written ``ids``, rows that certainly have not), by a bit for each hash.

    Only the bits go through the driver, FILTER_WORDS words of them at most, so a join with many ids need not move rows
    that meet none. Of ``df`` nothing is exchanged.
    """
    from pyspark.sql import functions as F

    def place(c: str):
        h = F.pmod(F.xxhash64(c), F.lit(64 * FILTER_WORDS))
        return F.shiftright(h, 6), h.bitwiseAND(F.lit(63)).cast("int")

    word, at = place(id_)
    bits = ids.select(word.alias("_filter_word"), F.call_function("shiftleft", F.lit(1).cast("long"), at).alias("_bit")).groupBy("_filter_word").agg(F.bit_or("_bit").alias("_filter_bits"))
    word, at = place(key)
    met = df.join(F.broadcast(bits), word == F.col("_filter_word"), "left")
    maybe = F.coalesce(F.call_function("getbit", F.col("_filter_bits"), at) == 1, F.lit(False))
    return met.where(maybe).select(*df.columns), met.where(~maybe).select(*df.columns)


def spread(many: DataFrame, one: DataFrame, keys: list[str], by: str, how: str = "inner") -> DataFrame:
    """Joins rows with a written table that has few rows for each key; the rows of a key are dealt over SALTS tasks."""
    from pyspark.sql import functions as F

    if is_small(one):
        return many.join(F.broadcast(one), keys, how)
    many = many.withColumn("_salt", F.pmod(F.xxhash64(by), F.lit(SALTS)).cast("int"))
    one = one.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    return many.join(one, [*keys, "_salt"], how).drop("_salt")


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


#: Rows, and bytes of Arrow data, that a worker turns into Python objects at once (a larger row is alone).
ROWS_AT_ONCE, BYTES_AT_ONCE = 512, 8 << 20


def _slices(batch):
    if batch.num_rows <= 1 or (batch.num_rows <= ROWS_AT_ONCE and batch.nbytes <= BYTES_AT_ONCE):
        yield batch
    else:
        half = batch.num_rows // 2
        yield from _slices(batch.slice(0, half))
        yield from _slices(batch.slice(half))


def give_back() -> None:
    """Returns memory that Arrow and the allocator hold without need; workers are used again by other stages."""
    import ctypes

    import pyarrow as pa

    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # not in every C library
    if trim is not None:
        trim(0)


def parts(batches):
    """The batches in slices of bounded rows and bytes; what is no longer needed goes back to the system."""
    try:
        for batch in batches:
            if batch.num_rows:
                yield from _slices(batch)
            else:
                yield batch
            del batch
    finally:
        give_back()


_held: dict = {}


def held(key, make):
    """What ``make`` builds, kept in the worker for the tasks that follow; only the latest key's, so that a worker
    that goes on to another stage frees the tables of the one before."""
    if key not in _held:
        _held.clear()
        _held[key] = make()
    return _held[key]


def with_arrow(df: DataFrame, fields: list, work) -> DataFrame:
    """``df`` with the columns ``fields`` (name, DDL type), which ``work(batch)`` returns as Arrow arrays.

    Columns of ``df`` with one of the new names are replaced. ``work`` sees all columns.
    """
    import pyarrow as pa
    from pyspark.sql.types import StructField, StructType, _parse_datatype_string

    new = [name for name, _ in fields]
    kept = [i for i, f in enumerate(df.schema.fields) if f.name not in new]
    schema = StructType([df.schema.fields[i] for i in kept] + [StructField(n, _parse_datatype_string(t)) for n, t in fields])
    names = schema.fieldNames()

    def run(batches):
        for batch in parts(batches):
            made = work(batch)
            yield pa.RecordBatch.from_arrays([*(batch.column(i) for i in kept), *made], names=names)

    return df.mapInArrow(run, schema)


def texts_of(batch, column: str) -> list:
    """The column as Python strings or None."""
    return batch.column(batch.schema.get_field_index(column)).to_pylist()
