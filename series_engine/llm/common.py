"""Helpers shared by the training-data operators."""

from __future__ import annotations

import tempfile
import uuid

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_LOCAL_ROOT: list[str] = []


def scratch_root(spark: SparkSession) -> str:
    """Folder that driver and executors share: ``spark.checkpoint.dir``; a temporary one only in local mode."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    master = spark.sparkContext.master
    if not (master == "local" or master.startswith("local[")):
        raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
    if not _LOCAL_ROOT:
        _LOCAL_ROOT.append("file://" + tempfile.mkdtemp(prefix="series_engine_"))
    return _LOCAL_ROOT[0]


def scratch_path(spark: SparkSession, name: str) -> str:
    return f"{scratch_root(spark)}/{name}-{uuid.uuid4().hex}"


_BATCH = "spark.sql.execution.arrow.maxRecordsPerBatch"


def materialize(df: DataFrame, name: str, batch_rows: int = 2000) -> DataFrame:
    """Write ``df`` once as Parquet in the shared folder and read it back; cuts lineage, survives lost executors.

    While it is written, Arrow batches hold at most ``batch_rows`` rows, so that batches of whole texts stay small.
    """
    spark = df.sparkSession
    path = scratch_path(spark, name)
    before = spark.conf.get(_BATCH)
    spark.conf.set(_BATCH, str(min(int(before), batch_rows) if int(before) > 0 else batch_rows))
    try:
        df.write.parquet(path)
    finally:
        spark.conf.set(_BATCH, before)
    out = spark.read.schema(df.schema).parquet(path)
    out._scratch = path
    return out


def discard(df: DataFrame) -> None:
    """Deletes a table that ``materialize`` returned, when all that is made of it has been written."""
    spark = df.sparkSession
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(df._scratch)
    path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def sliced(batches, rows: int = 1024):
    """Rows in smaller batches: their Python objects are held at once."""
    for batch in batches:
        for lo in range(0, batch.num_rows, rows):
            yield batch.slice(lo, rows)
        pa.default_memory_pool().release_unused()


def row_key(*columns: str):
    """A number for the row's ``columns``; with ``doc_id`` it names the rows that a verdict on these columns holds for."""
    return F.xxhash64(*columns)


def without(docs: DataFrame, gone: DataFrame, columns: list[str], name: str) -> DataFrame:
    """Rows of ``docs`` whose ``doc_id`` (a null one too) and ``row_key(*columns)`` are not in ``gone(doc_id, row)``.

    ``gone`` is written first: its size is known then, so it is broadcast when small and the rows stay where they are.
    """
    gone = materialize(gone.select(F.col("doc_id").alias("_gone_id"), F.col("row").alias("_gone_row")).distinct(), name)
    return docs.join(gone, F.col("doc_id").eqNullSafe(F.col("_gone_id")) & (row_key(*columns) == F.col("_gone_row")), "left_anti")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """Connected components by alternating large-star and small-star rounds.

    ``edges(a, b)`` of longs -> ``(node, component)`` for every node with an edge to another node;
    ``component`` is the smallest reachable node. Every round is a few joins on data no larger than the
    edge list; hubs are aggregated with partial sums and joined where adaptive execution splits skewed keys.
    """
    e = materialize(
        edges.where("a <> b")
        .select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v"))
        .distinct(),
        "edges",
    )
    for _ in range(max_rounds):
        if _is_stars(e):
            break
        both = e.union(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u > v").distinct()
        low2 = large.groupBy("u").agg(F.min("v").alias("m"))
        hop = large.join(low2, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        e = materialize(hop.union(low2.select("u", F.col("m").alias("v"))).distinct(), "edges")
    else:
        raise RuntimeError("components did not settle")
    return e.select(F.col("u").alias("node"), F.col("v").alias("component")).union(
        e.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct()
    )


def _is_stars(e: DataFrame) -> bool:
    """Every node points to one smaller node that points nowhere."""
    chained = e.join(e.select(F.col("u").alias("v")).distinct(), "v", "left_semi").select("u")
    forked = e.groupBy("u").count().where("count > 1").select("u")
    return chained.union(forked).isEmpty()


def local_roots(n: int, i, j):
    """Smallest reachable position for positions 0..n-1 under the index pairs ``(i, j)`` (numpy)."""
    import numpy as np

    lab = np.arange(n)
    while len(i):
        low = np.minimum(lab[i], lab[j])
        new = lab.copy()
        np.minimum.at(new, i, low)
        np.minimum.at(new, j, low)
        new = new[new]
        if (new == lab).all():
            break
        lab = new
    return lab
