"""Readers of record documents (element or attribute form), dirty numbers, and message sinks."""

from __future__ import annotations

import re
from collections import Counter

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def parse_number(value: Column) -> Column:
    """A number from text with thousands marks and blanks; null if there is none."""
    return F.regexp_replace(value, r"[\s,']", "").try_cast("double")


def tag_counts(text: str) -> Counter:
    """How often each element with children or attributes opens."""
    opened = Counter(m[1] for m in re.finditer(r"<([A-Za-z_][\w.-]*)(?:\s[^<>]*)?/?>\s*(?=<|$)", text) if not text[m.end() - 2 : m.end()] == "?>")
    rich = Counter(m[1] for m in re.finditer(r"<([A-Za-z_][\w.-]*)\s+[^<>]*=[^<>]*>", text))
    return opened + rich


def guess_row_tag(text: str) -> str:
    """The most repeated element that has children or attributes."""
    best = tag_counts(text)
    return max(best, key=lambda t: (best[t], -text.find(f"<{t}")))


def guess_row_tag_of(spark: SparkSession, path: str) -> str:
    """The same over all files, whole: each is counted where it is read; one row per tag reaches the driver."""

    def count(batches):
        for batch in batches:
            for text in batch.column("value").to_pylist():
                found = tag_counts(text)
                yield pa.RecordBatch.from_arrays([pa.array(found.keys(), pa.string()), pa.array(found.values(), pa.int64()), pa.array([text.find(f"<{t}") for t in found], pa.int64())], names=["tag", "n", "at"])

    tags = spark.read.text(path, wholetext=True).mapInArrow(count, "tag string, n long, at long").groupBy("tag").agg(F.sum("n").alias("n"), F.min("at").alias("at"))
    return tags.orderBy(F.desc("n"), "at", "tag").first()[0]


def read_xml_records(spark: SparkSession, path: str, row_tag: str | None = None) -> DataFrame:
    """Records of an XML document as rows; element and attribute form of a field become one column.

    The tag of a record is guessed from all files where none is given.
    """
    if row_tag is None:
        row_tag = guess_row_tag_of(spark, path)
    rows = spark.read.format("xml").option("rowTag", row_tag).option("attributePrefix", "_").option("inferSchema", "false").load(path)
    names = dict.fromkeys(c.lstrip("_") for c in rows.columns if c != "_VALUE")
    return rows.select(*[F.coalesce(*[F.col(f"`{x}`").cast("string") for x in (n, f"_{n}") if x in rows.columns]).alias(n) for n in names])


def to_messages(cand: DataFrame, columns: list[str], fmt: str = "json") -> DataFrame:
    """One self-contained message per candidate."""
    body = F.struct(*columns)
    return cand.select((F.to_json(body) if fmt == "json" else F.to_xml(body)).alias("message"))


def read_jdbc(spark: SparkSession, url: str, table: str, column: str, low: int, high: int, parts: int) -> DataFrame:
    """A database table read in parallel ranges of a numeric column; the source is only read."""
    return spark.read.format("jdbc").options(url=url, dbtable=table, partitionColumn=column, lowerBound=low, upperBound=high, numPartitions=parts).load()
