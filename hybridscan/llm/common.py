"""Shared helpers: whole-text words, reliable materialisation, held-out folds."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..storage import new_path

#: ASCII white space: the complement of the contracts' word class.
WORD = r"[^\x20\x09-\x0D]+"
SPACE = r"[\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def words_of(text: str | None) -> list[bytes]:
    """A-Z lower-cased words as UTF-8; ``bytes`` lower and split touch ASCII only, as the contracts ask."""
    return [] if text is None else text.encode("utf-8", "replace").lower().split()


def materialise(df: DataFrame, *partition_by: str) -> DataFrame:
    """Write to the shared folder and read back: cuts lineage and survives lost executors."""
    spark = df.sparkSession
    path = new_path(spark, "table")
    writer = df.write.mode("overwrite")
    (writer.partitionBy(*partition_by) if partition_by else writer).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def sifted(rows: DataFrame, keys: DataFrame, on: list[str], most: int = 1 << 27) -> DataFrame:
    """rows and a column ``maybe``: false only where no row of keys, a written table, has the same values in ``on`` (not null).

    A bitmap of the keys' hashes, of some 32 bits for each key and 16 MB at most, is broadcast, so that rows which
    a join on ``on`` would drop need not be shuffled.  A full bitmap lets more rows through, never fewer.
    """
    bits = min(most, max(1 << 18, 1 << (32 * keys.count()).bit_length()))
    at = lambda: F.pmod(F.xxhash64(F.lit(9), *on), F.lit(bits))
    told = keys.select(F.shiftright(at(), 15).alias("__page"), at().bitwiseAND(32767).alias("__bit")).repartition("__page")
    pages = told.groupBy("__page").agg(F.bitmap_construct_agg("__bit").alias("__bits"))
    both = rows.withColumn("__page", F.shiftright(at(), 15)).join(F.broadcast(pages), "__page", "left")
    byte = F.conv(F.hex(F.expr(f"substring(__bits, cast((pmod(xxhash64(9, {', '.join(on)}), {bits}L) & 32767) div 8 + 1 as int), 1)")), 16, 10).cast("int")
    return both.withColumn("maybe", F.coalesce(F.getbit(byte, at().bitwiseAND(7).cast("int")) == 1, F.lit(False))).drop("__page", "__bits")


def fold(doc_id: Column, modulus: int) -> Column:
    """crc32 of the id's text modulo ``modulus`` (null ids: null)."""
    return F.crc32(doc_id.cast("string").cast("binary")) % modulus
