"""Shared plumbing of the corpus operators: shared folders, worker code shipping, components."""

from __future__ import annotations

import ctypes
import gc
import os
import re
import tempfile
import uuid
from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_PACKAGE_ROOT = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))


#: Bytes of one batch between Spark and a Python worker, where the session sets none: what a worker holds must not
#: grow with the length of texts.
ARROW_BYTES = 4 << 20


def ship(spark: SparkSession) -> None:
    """Let Python workers started for this session import the package from where the driver has it, and get batches of bounded size."""
    if spark.conf.get("spark.sql.execution.arrow.maxBytesPerBatch", None) is None:
        spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(ARROW_BYTES))
    env = spark.sparkContext.environment
    known = env.get("PYTHONPATH", os.environ.get("PYTHONPATH", ""))
    if _PACKAGE_ROOT not in known.split(":"):
        env["PYTHONPATH"] = f"{_PACKAGE_ROOT}:{known}" if known else _PACKAGE_ROOT


_HOLDER: list = ["", None]


def worker_of(operator: str, let_go: Callable[[], None] | None = None) -> None:
    """Called in a Python worker when a task of an operator begins. ``let_go`` drops what it remembers for its next tasks.

    Spark hands workers on from stage to stage. What the operator before has left there is dropped and given back
    to the system, so that a worker holds what one operator remembers and not that of all which ran before.
    """
    before, drop = _HOLDER
    _HOLDER[:] = operator, let_go
    if before in ("", operator):
        return
    if drop:
        drop()
    gc.collect()
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim:
        trim(0)


def shared_dir(spark: SparkSession) -> str:
    """The shared folder named by spark.checkpoint.dir. Where it is unset, a temporary one in local mode and an error on a cluster."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not found:
        if not re.match(r"local(\[|$)", spark.sparkContext.master):
            raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        found = os.environ.get("TAGSURGE_SCRATCH") or tempfile.mkdtemp(prefix="tagsurge-")
        os.environ["TAGSURGE_SCRATCH"] = found
    return found.rstrip("/")


def unused(columns: list[str], name: str) -> str:
    """A column name like ``name`` that none of ``columns`` has, whatever its case."""
    taken = {c.lower() for c in columns}
    while name.lower() in taken:
        name = f"_{name}"
    return name


def materialise(df: DataFrame, label: str, repeated: int | None = None) -> DataFrame:
    """Cut lineage by writing ``df`` as Parquet into the shared folder and reading it back.

    The written copy survives lost executors, unlike a cached one.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/tagsurge/{label}-{uuid.uuid4().hex}"
    (df.coalesce(repeated) if repeated else df).write.mode("overwrite").parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._tagsurge_path = path
    return out


def discard(*frames: DataFrame) -> None:
    """Delete copies made by :func:`materialise` that no later step reads."""
    for df in frames:
        path = getattr(df, "_tagsurge_path", None)
        if path:
            jvm = df.sparkSession._jvm
            target = jvm.org.apache.hadoop.fs.Path(path)
            target.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(target, True)


def connected_components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """Components of an undirected graph given as (src, dst) longs.

    Returns (node, component) with component = the smallest node reachable, for every node of an
    edge. Alternates the two star contractions on neighbour minima: each round is a pre-aggregated
    minimum per node and an equi-join that AQE can split, so a hub with many neighbours does not
    meet in one task. Each round is written to the shared folder; no links reach the driver.
    """
    links = edges.select(F.greatest("src", "dst").alias("hi"), F.least("src", "dst").alias("lo")).where("hi > lo").distinct()
    links = materialise(links, "links")
    before = None
    for _ in range(max_rounds):
        both = links.unionAll(links.select(F.col("lo").alias("hi"), F.col("hi").alias("lo"))).toDF("u", "v")
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(low, "u").select(F.col("v").alias("hi"), F.col("m").alias("lo")).where("hi > lo").distinct()
        low2 = large.groupBy("hi").agg(F.min("lo").alias("m"))
        joined = large.join(low2, "hi")
        small = joined.select(F.col("lo").alias("hi"), F.col("m").alias("lo")).unionAll(joined.select("hi", F.col("m").alias("lo"))).where("hi > lo").distinct()
        done = links
        links = materialise(small, "links")
        state = links.agg(F.count("*"), F.bit_xor(F.xxhash64("hi", "lo")), F.sum(F.pmod(F.xxhash64("lo", "hi"), F.lit(1 << 40)))).first()
        discard(done)
        if state == before:
            # A star forest: every node has one link, to its component's minimum.
            return links.select(F.col("hi").alias("node"), F.col("lo").alias("component")).unionAll(
                links.select(F.col("lo").alias("node"), F.col("lo").alias("component")).distinct()
            )
        before = state
    raise RuntimeError(f"components did not settle in {max_rounds} rounds")
