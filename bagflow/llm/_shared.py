"""What the operators of this subpackage share: tables in the shared folder, null-safe helpers, connected components."""

from __future__ import annotations

import ctypes
import tempfile
import uuid

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_OWN: dict[str, str] = {}
BATCH_BYTES = "spark.sql.execution.arrow.maxBytesPerBatch"


def shared_folder(spark: SparkSession) -> str:
    """The folder that all executors share: spark.checkpoint.dir, or on a local master, where it may be unset, a folder of our own."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if found:
        return found
    if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    app = spark.sparkContext.applicationId
    return _OWN.setdefault(app, "file://" + tempfile.mkdtemp(prefix="bagflow-"))


def written(df: DataFrame, label: str = "t") -> DataFrame:
    """df as a Parquet table in the shared folder: computed once, read again after the loss of an executor.

    The table goes when the driver's JVM ends.
    """
    spark = df.sparkSession
    path = f"{shared_folder(spark).rstrip('/')}/bagflow-{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    jvm = spark.sparkContext._jvm
    at = jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(at)
    return spark.read.schema(df.schema).parquet(path)


def dropped(df: DataFrame) -> None:
    """Delete the files of a table made by `written` that nothing will read again."""
    spark = df.sparkSession
    jvm = spark.sparkContext._jvm
    conf = spark.sparkContext._jsc.hadoopConfiguration()
    for folder in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        if "/bagflow-" in folder:
            at = jvm.org.apache.hadoop.fs.Path(folder)
            at.getFileSystem(conf).delete(at, True)


def bounded_batches(spark: SparkSession, most: str = "4m") -> None:
    """From now on this session's rows go to Python in batches of `most` bytes, unless it has a limit of its own.

    An executor holds each batch several times, in Java's memory outside the heap and in the worker's, and long runs of large ones fragment both.
    """
    if BATCH_BYTES not in spark.conf.getAll:
        spark.conf.set(BATCH_BYTES, most)


def given_back(run):
    """run, for mapInArrow: after a task's last row its worker, which stays for other tasks, gives the memory that is free back to the system."""

    def whole(batches):
        try:
            yield from run(batches)
        finally:
            pa.default_memory_pool().release_unused()
            trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # of glibc
            if trim:
                trim(0)

    return whole


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def fold(doc_id, modulus: int):
    """crc32 of the id as text, modulo; null for a null id."""
    return F.crc32(F.col(doc_id).cast("string").cast("binary")) % modulus


def components(links: DataFrame, max_rounds: int = 64) -> DataFrame:
    """Connected components of links (a, b): one row (node, component) per linked node, component = smallest node reachable.

    Alternates two steps until only stars are left: every node sends its larger neighbours to its smallest one, then every
    node sends its smaller neighbours there. Each round keeps as many links as nodes at most after the first, is
    written to the shared folder, and the last comes after about log(diameter) rounds; whether stars are left is one aggregation.
    A hub with very many neighbours is aggregated before the shuffle; the join back to its links is one that adaptive execution splits.
    """
    cur = links.where("a is not null and b is not null and a <> b").select(
        F.greatest("a", "b").alias("hi"), F.least("a", "b").alias("lo")
    )
    cur = written(cur.distinct(), "links")
    for _ in range(max_rounds):
        if _only_stars(cur):
            break
        both = cur.select(F.col("hi").alias("u"), F.col("lo").alias("v")).union(cur.select(F.col("lo"), F.col("hi")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("hi"), F.col("m").alias("lo"))
        large = large.where("hi <> lo")
        down = large.groupBy("hi").agg(F.min("lo").alias("m"))
        small = (
            large.join(down, "hi")
            .select(F.explode(F.array(F.struct("hi", F.col("m").alias("lo")), F.struct(F.col("lo").alias("hi"), F.col("m").alias("lo")))).alias("e"))
            .select("e.hi", "e.lo")
            .where("hi <> lo")
            .distinct()
        )
        new = written(small, "links")
        dropped(cur)
        cur = new
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    return cur.select(F.col("hi").alias("node"), F.col("lo").alias("component"))


def _only_stars(links: DataFrame) -> bool:
    """Whether every node of distinct links (hi, lo) either has one link down and none up, or links up only: nothing is left to do then."""
    ends = links.select(F.col("hi").alias("node"), F.lit(1).alias("down"), F.lit(0).alias("up")).union(links.select("lo", F.lit(0), F.lit(1)))
    nodes = ends.groupBy("node").agg(F.sum("down").alias("down"), F.max("up").alias("up"))
    return nodes.where("down > 1 or down = 1 and up = 1").agg(F.count("*")).first()[0] == 0
