"""Structured Streaming over event tables: stateless translation, windowed cells, late data, joins,
and incremental maintenance of known cells and hierarchies per micro-batch."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lingsum.functions.vocabulary import Vocabulary
from lingsum.operators import maintain as M
from lingsum.operators.build import Options, build_cells, build_parallel
from lingsum.operators.hierarchy import Hierarchy, keep
from lingsum.operators.translate import candidates, cells, cook

#: Cells of the first micro-batch from which a hierarchy is built in branches.
PARALLEL_FROM = 20_000


def source(spark: SparkSession, path: str, schema, files: int = 1) -> DataFrame:
    """Parquet files as a stream, event time cast so that watermarks accept it."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def translated(stream: DataFrame, bk: Vocabulary) -> DataFrame:
    return candidates(cook(stream, bk), bk)


def run_to_table(stream: DataFrame, folder: str, mode: str = "append") -> DataFrame:
    """Drain what is there and return the emitted rows (complete mode: the last state)."""
    spark = stream.sparkSession
    name = f"out_{uuid.uuid4().hex}"
    if mode == "append":
        q = stream.writeStream.format("parquet").option("path", f"{folder}/{name}").option("checkpointLocation", f"{folder}/{name}-log").trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{folder}/{name}")
    # few rows: totals per window and cell
    q = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", f"{folder}/{name}-log").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name)


def windowed_cells(stream: DataFrame, bk: Vocabulary, size: str, slide: str | None = None, late: str = "1 hour") -> DataFrame:
    cand = translated(stream, bk).withWatermark("ts", late)
    window = F.window("ts", size, slide) if slide else F.window("ts", size)
    return cand.groupBy(window.alias("w"), *[f"p_{a}" for a in bk]).agg(F.sum("share").alias("weight"), F.count("*").alias("n_cand"))


def versions(spark: SparkSession, path: str) -> list[int]:
    """The numbers of the versions below a folder, by Spark's own file systems."""
    here = spark._jvm.org.apache.hadoop.fs.Path(path)
    system = here.getFileSystem(spark._jsc.hadoopConfiguration())
    names = [x.getPath().getName() for x in system.listStatus(here)] if system.exists(here) else []
    return sorted(int(n.split("=")[1]) for n in names if n.startswith("version="))


def forget(spark: SparkSession, path: str, below: int) -> None:
    """Delete versions that no batch can need any more."""
    for number in versions(spark, path):
        if number < below:
            here = spark._jvm.org.apache.hadoop.fs.Path(f"{path}/version={number}")
            here.getFileSystem(spark._jsc.hadoopConfiguration()).delete(here, True)


def maintain(stream: DataFrame, bk: Vocabulary, folder: str, sign: int = 1) -> DataFrame:
    """Known cells kept in a versioned table, updated once per micro-batch.

    A batch is folded into the newest version below its own id, so a batch that is run again after a
    failure gives the same version: the state lives in files, not in memory.  Of older versions, the
    one before that is the last that is kept.
    """
    spark = stream.sparkSession
    path = f"{folder}/cells-{uuid.uuid4().hex}"
    keys = [f"p_{a}" for a in bk]

    def fold(batch: DataFrame, number: int) -> None:
        session = batch.sparkSession
        delta = batch.groupBy(*keys).agg(F.sum("share").alias("weight"), F.count("*").alias("n_cand")).withColumns({"weight": F.col("weight") * sign, "n_cand": F.col("n_cand") * sign})
        older = [n for n in versions(session, path) if n < number]
        if older:
            delta = delta.unionByName(session.read.parquet(f"{path}/version={older[-1]}"))
        delta.groupBy(*keys).agg(F.sum("weight").alias("weight"), F.sum("n_cand").alias("n_cand")).write.mode("overwrite").parquet(f"{path}/version={number}")
        forget(session, path, number - 1)

    q = translated(stream, bk).select(*keys, "share").writeStream.foreachBatch(fold).option("checkpointLocation", f"{path}-log").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.parquet(f"{path}/version={versions(spark, path)[-1]}")


def maintain_hierarchy(stream: DataFrame, bk: Vocabulary, folder: str, options: Options | None = None) -> tuple[Hierarchy, DataFrame]:
    """A hierarchy and its cells, versioned; every micro-batch inserts its cells into the version before.

    Known cells only change weights, new ones are learned in the branches that they belong to, and a
    batch that is run again starts from the same version.
    """
    spark, options = stream.sparkSession, options or Options()
    path = f"{folder}/hierarchy-{uuid.uuid4().hex}"
    attrs = [c for a in bk for c in (f"p_{a}", f"d_{a}")]

    def fold(batch: DataFrame, number: int) -> None:
        session = batch.sparkSession
        delta = keep(cells(batch, bk))
        older = [n for n in versions(session, f"{path}/cells") if n < number]
        if delta.isEmpty():
            return
        if older:
            known = session.read.parquet(f"{path}/cells/version={older[-1]}")
            h, after = M.insert_batch(Hierarchy.load(session, path, version=older[-1]), known, delta, options)
        else:
            many = delta.limit(PARALLEL_FROM).count() == PARALLEL_FROM
            h, after = (build_parallel if many else build_cells)(delta, bk, options, order="cell_id"), delta
        h.save(path, number)
        after.write.mode("overwrite").parquet(f"{path}/cells/version={number}")
        for part in ("cells", "nodes", "extension", "about"):
            forget(session, f"{path}/{part}", older[-1] if older else 0)

    q = translated(stream, bk).select(*attrs, "share").writeStream.foreachBatch(fold).option("checkpointLocation", f"{path}-log").trigger(availableNow=True).start()
    q.awaitTermination()
    last = versions(spark, f"{path}/cells")[-1]
    return Hierarchy.load(spark, path, version=last), spark.read.parquet(f"{path}/cells/version={last}")
