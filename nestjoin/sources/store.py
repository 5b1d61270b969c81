"""Trees from files, and the element store: Parquet by tag and bin of the number line, in order of document and start."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from nestjoin.sources import dom


def read_trees(spark: SparkSession, path: str, unclosed: str = "enclosing") -> DataFrame:
    """Elements of every marked-up file below a path, with the file's name; doc_id is a hash of the name.

    Files are read whole by Spark's own reader, so any store that it knows will do. An empty file has no elements.
    """
    files = spark.read.text(path, wholetext=True, recursiveFileLookup=True).select(F.col("value").alias("html"), F.col("_metadata.file_path").alias("file"))
    keyed = files.withColumn("page_id", F.xxhash64("file"))
    names = keyed.select(F.col("page_id").alias("doc_id"), "file")
    return dom.dom(keyed, unclosed).join(names, "doc_id")


def write_elements(elements: DataFrame, path: str, bin_width: int = 1 << 24, mode: str = "errorifexists") -> None:
    """One folder a tag and bin of starts: a tag's list, or a stretch of the line, is read without the rest. Big lists are
    many files by ranges of (document, start), each sorted, so row groups have narrow bounds on both."""
    binned = elements.withColumn("bin", F.floor(F.col("start") / bin_width))
    binned.repartitionByRange("tag", "bin", "doc_id", "start").sortWithinPartitions("tag", "bin", "doc_id", "start").write.partitionBy("tag", "bin").mode(mode).parquet(path)


def read_elements(spark: SparkSession, path: str, tag: str | None = None, within: tuple[int, int] | None = None, bin_width: int = 1 << 24) -> DataFrame:
    """Elements of the store, of one tag and with starts in [low, high] if asked: folders and row groups are pruned."""
    rows = spark.read.parquet(path)
    tests: list[Column] = [F.col("tag") == tag] if tag is not None else []
    if within:
        tests += [F.col("bin").between(within[0] // bin_width, within[1] // bin_width), F.col("start").between(*within)]
    for test in tests:
        rows = rows.where(test)
    return rows.drop("bin")
