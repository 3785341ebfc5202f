"""Packed corpora of integer codes, and stored cells."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def write_packed(encoded: DataFrame, path: str, files: int | None = None) -> None:
    """``(doc_id, ids)`` as Parquet in ranges of document ids."""
    rows = encoded.select("doc_id", F.col("ids").cast("array<int>").alias("ids"))
    rows = rows.repartitionByRange(files, "doc_id") if files else rows.repartitionByRange("doc_id")
    rows.write.mode("errorifexists").option("compression", "zstd").parquet(path)


def read_packed(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema("doc_id long, ids array<int>").parquet(path)


def pack(tokens: DataFrame, path: str) -> DataFrame:
    """Write a corpus once as integer codes, beside its vocabulary; counting reads it many times.  Returns the vocabulary."""
    from cooccur.operators import vocab

    spark = tokens.sparkSession
    vocab.build(tokens).write.parquet(f"{path}/vocabulary")
    known = spark.read.parquet(f"{path}/vocabulary")
    write_packed(vocab.encode(tokens, known), f"{path}/documents")
    return known


def coded_tokens(spark: SparkSession, path: str) -> DataFrame:
    """``(doc_id, tokens)`` of a packed corpus, tokens as codes: what the counting operators take."""
    return read_packed(spark, f"{path}/documents").withColumnRenamed("ids", "tokens")


def decoded_cells(cells: DataFrame, vocabulary: DataFrame) -> DataFrame:
    """Cells of codes as cells of words."""
    term = lambda name: vocabulary.select(F.col("term_id").cast("int").alias(name), F.col("term").alias(f"{name}_term"))
    out = cells.join(term("w"), "w").join(term("u"), "u")
    return out.select(F.col("w_term").alias("w"), F.col("u_term").alias("u"), "c")


def folder_bytes(spark: SparkSession, path: str) -> int:
    """Bytes of the files under a folder, wherever it is stored."""
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    return target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(target).getLength()


def write_cells(cells: DataFrame, path: str, buckets: int = 16) -> None:
    """Cells partitioned by a hash of the row word, so a row is read from one folder."""
    bucket = F.pmod(F.xxhash64("w"), F.lit(buckets)).cast("int")
    cells.withColumn("bucket", bucket).repartition("bucket").write.mode("errorifexists").partitionBy("bucket").parquet(path)


def read_row(spark: SparkSession, path: str, word: str, buckets: int = 16) -> DataFrame:
    """A row of stored cells; the partition filter prunes all folders but one."""
    bucket = F.pmod(F.xxhash64(F.lit(word)), F.lit(buckets)).cast("int")
    return spark.read.parquet(path).where((F.col("bucket") == bucket) & (F.col("w") == word)).drop("bucket")
