"""Small helpers shared by the operators of this folder."""

from __future__ import annotations

import ctypes
import functools
import os
import tempfile
from collections.abc import Callable, Iterator

import pyarrow as pa
import pyarrow.compute
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows of a key from which the key is joined apart.
HOT = 500
WORD = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def fold(doc_id: str, parts: int) -> Column:
    """crc32 of the id's decimal text modulo ``parts``; a null id counts as remainder 0."""
    crc = F.crc32(F.col(doc_id).cast("string").cast("binary"))
    return F.coalesce(F.pmod(crc, F.lit(parts)), F.lit(0)).cast("int")


def saved(df: DataFrame) -> DataFrame:
    """Cut lineage with a reliable checkpoint in the folder that ``spark.checkpoint.dir`` names.

    Only where neither the session nor its context has such a folder (tests on one machine)
    is one made below the system's temporary folder.
    """
    spark = df.sparkSession
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        folder = spark.conf.get("spark.checkpoint.dir", None)
        context.setCheckpointDir(folder or tempfile.mkdtemp(prefix=f"ckpt-{os.getpid()}-"))
    return df.checkpoint(eager=True)


def give_back() -> None:
    """Return freed memory of this Python worker to the system; workers live on between tasks."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def lean(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable:
    """A function for ``mapInArrow`` that gives memory back after each batch and at its task's end."""

    @functools.wraps(run)
    def wrapped(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def each():
            for batch in batches:
                yield batch
                del batch
                give_back()

        yield from run(each())
        give_back()

    return wrapped


def by_bytes(batch: pa.RecordBatch, column: str, rows: int = 1000, most: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    """Slices of at most ``rows`` rows that hold about ``most`` bytes of a text column (a longer text is alone)."""
    sizes = pa.compute.fill_null(pa.compute.binary_length(batch.column(column)), 0).to_pylist()
    start, held = 0, 0
    for i, n in enumerate(sizes):
        if i > start and (held + n > most or i - start >= rows):
            yield batch.slice(start, i - start)
            start, held = i, 0
        held += n
    if start < len(sizes):
        yield batch.slice(start)


def salted_lookup(left: DataFrame, right: DataFrame, key: list[str], salts: int = 64) -> DataFrame:
    """Inner join of many rows with a table of one row per key, safe for hot keys.

    The right side is repeated once per salt and the left rows of one key spread over the
    salts, so no task receives more than a 1/salts share of the hottest key.  Null keys match.
    """
    many = right.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    spread = left.withColumn("_salt", F.pmod(F.xxhash64(F.monotonically_increasing_id()), F.lit(salts)).cast("int"))
    renamed = many.select(*[F.col(c).alias(f"_r_{c}") if c in key else F.col(c) for c in many.columns if c != "_salt"], F.col("_salt").alias("_r_salt"))
    on = F.col("_salt") == F.col("_r_salt")
    for c in key:
        on = on & F.col(c).eqNullSafe(F.col(f"_r_{c}"))
    return spread.join(renamed, on, "inner").drop("_salt", "_r_salt", *[f"_r_{c}" for c in key])


def lookup(left: DataFrame, right: DataFrame, key: list[str], rows: int = 20_000) -> DataFrame:
    """Join with a small per-key table: broadcast only while it is counted at no more than ``rows``."""
    if right.limit(rows + 1).count() > rows:
        return salted_lookup(left, right, key)
    renamed = right.select(*[F.col(c).alias(f"_r_{c}") if c in key else F.col(c) for c in right.columns])
    on = F.lit(True)
    for c in key:
        on = on & F.col(c).eqNullSafe(F.col(f"_r_{c}"))
    return left.join(F.broadcast(renamed), on, "inner").drop(*[f"_r_{c}" for c in key])


def by_class(left: DataFrame, right: DataFrame, key: list[str], count: str) -> DataFrame:
    """Inner join with one row per key on the right, where ``count`` says how many left rows meet it.

    Keys with many left rows are joined apart, by a counted broadcast or with salt; all others are
    too small to be uneven.
    """
    hot = right.where(F.col(count) > HOT).drop(count)
    many = hot.limit(20_001).count()
    cold = right.where(F.col(count) <= HOT).drop(count)
    if not many:
        return left.join(cold, key)
    if many <= 20_000:
        return left.join(F.broadcast(hot), key).unionByName(left.join(F.broadcast(hot.select(key)), key, "left_anti").join(cold, key))
    return salted_lookup(left, hot, key).unionByName(left.join(cold, key))
