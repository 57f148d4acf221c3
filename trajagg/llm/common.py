"""Shared pieces: scratch tables in the cluster's shared folder and text conventions.

White space is the ASCII set ``[\\x20\\x09-\\x0D]``; words are maximal runs of anything else.  Because every
white-space byte is ASCII, word boundaries are the same in code points and in UTF-8 bytes.
"""

from __future__ import annotations

import tempfile
import uuid
from contextlib import contextmanager

from py4j.protocol import Py4JError
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

WORD = r"[^\x20\x09-\x0D]+"
SPACE = r"[\x20\x09-\x0D]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder of ``spark.checkpoint.dir``; one of our own only on a local master that names none (tests)."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not folder:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        folder = "file://" + tempfile.mkdtemp(prefix="trajagg-scratch-")
        spark.sparkContext.setCheckpointDir(folder)
        folder = spark.sparkContext.getCheckpointDir()
    return folder.rstrip("/")


def stored(df: DataFrame, tag: str) -> DataFrame:
    """Cut the lineage: write ``df`` to the shared folder and read it back with its own schema.  What ``discard`` does not delete before goes with the session."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(at)
    out = spark.read.schema(df.schema).parquet(path)
    out._scratch = path
    return out


def discard(*tables: DataFrame) -> None:
    """Delete scratch tables that nothing still to be computed reads."""
    for t in tables:
        spark = t.sparkSession
        path = spark._jvm.org.apache.hadoop.fs.Path(t._scratch)
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def lower_ascii(col):
    """A-Z to a-z and nothing else."""
    return F.translate(col, UPPER, LOWER)


def shuffle_partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def sliced(batches, rows: int = 128, most: int = 4 << 20):
    """Arrow batches cut into smaller ones, of ``rows`` rows and ``most`` bytes (or one row), so that what a worker makes of a batch stays small; gives memory
    back at the end."""
    for b in batches:
        k = 0
        while k < max(b.num_rows, 1):
            n, part = rows, b.slice(k, rows)
            while n > 1 and part.nbytes > most:
                n //= 2
                part = b.slice(k, n)
            yield part
            k += n
    tidy()


def tidy() -> None:
    """Give freed memory back to the system: idle workers stay, and count against their executor."""
    import ctypes
    import gc

    import pyarrow

    from .hashing import forget

    forget()
    gc.collect()
    pyarrow.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # another C library: nothing to trim
        pass


def without(docs: DataFrame, lost: DataFrame, id_col: str) -> DataFrame:
    """``docs`` less the rows whose id is in ``lost`` (one column): few ids are sent out, so that no text is shuffled; many are joined."""
    lost = stored(lost.toDF("__lost").distinct(), "lost")
    return docs.join(F.broadcast(lost) if sendable(lost, "__lost") else lost, docs[id_col] == F.col("__lost"), "left_anti")


SMALL_IDS, ID_BYTES = 250_000, 20  # of ids that are sent out: their number, and bytes as text each on average


def sendable(df: DataFrame, key: str) -> bool:
    """Whether the ids of ``df`` may be sent to every executor: few, and short in all."""
    size = df.agg(F.count("*").alias("n"), F.coalesce(F.sum(F.octet_length(F.col(key).cast("string"))), F.lit(0)).alias("bytes")).first()
    return size["n"] <= SMALL_IDS and size["bytes"] <= SMALL_IDS * ID_BYTES
ROW = "__row"


def by_row(docs: DataFrame, id_col: str, work) -> DataFrame:
    """``work(docs, id_col)``, which goes by ids, done by rows: where ids are null or repeat, rows are numbered in the order of their ids (null last)
    and those numbers are the ids.  So a row never goes for another row's sake, and of repeated rows one can stay."""
    odd = docs.groupBy(F.col(id_col).alias("id")).agg(F.count("*").alias("rows")).filter("rows > 1 or id is null")
    if odd.isEmpty():
        return work(docs, id_col)
    order = [F.col(id_col).asc_nulls_last(), F.xxhash64(*docs.columns)]
    numbered = docs.repartitionByRange(*order).sortWithinPartitions(*order).withColumn(ROW, F.monotonically_increasing_id())
    return work(stored(numbered, "rows"), ROW).drop(ROW)


@contextmanager
def settings(spark: SparkSession, **values):
    """What is computed inside runs with these session settings (dots as two underscores); the session's own values return after."""
    values = {k.replace("__", "."): str(v) for k, v in values.items()}
    before = {k: spark.conf.get(k, None) for k in values}
    for k, v in values.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            if v is None:
                spark.conf.unset(k)
            else:
                spark.conf.set(k, v)


def arrow_rows(spark: SparkSession, rows: int):
    """What is computed inside gets Arrow batches of at most ``rows`` rows, so that wide rows do not fill a worker."""
    return settings(spark, spark__sql__execution__arrow__maxRecordsPerBatch=rows)


def short_plans(spark: SparkSession):
    """Plans are described in a few thousand characters: those with large literals would fill the driver with their descriptions, one for each job."""
    return settings(spark, spark__sql__maxPlanStringLength=8192)


def tidy_driver(spark: SparkSession) -> None:
    """The driver's garbage goes, in Python and in the JVM, and with it the files of shuffles and broadcasts that nobody reads any more; so does native memory
    that the JVM has freed."""
    tidy()
    spark._jvm.System.gc()
    trim_jvm(spark)


def trim_jvm(spark: SparkSession) -> None:
    """Give what the driver's JVM has freed outside its heap back to the system: the C library keeps that for its compilers and hundreds of planning threads,
    and it grows with the number of plans."""
    jvm, gateway = spark._jvm, spark.sparkContext._gateway
    try:
        server = jvm.java.lang.management.ManagementFactory.getPlatformMBeanServer()
        given = gateway.new_array(jvm.Object, 4)
        given[0], given[1] = jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand"), "systemTrimNativeHeap"
        for m in jvm.java.lang.Class.forName("javax.management.MBeanServer").getMethods():  # the server's own class is closed to reflection
            if m.getName() == "invoke":
                m.invoke(server, given)
    except Py4JError:  # another JVM without this command: nothing to trim
        pass


