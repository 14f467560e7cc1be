"""Reading and writing: tables, key fixtures, ordered results."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.spec import SortSpec

MERSENNE = 2**31 - 1


def load(spark: SparkSession, sf_dir: str, name: str, parts: int | None = None) -> DataFrame:
    """A table of a folder of Parquet tables; parts: dealt anew to so many partitions."""
    df = spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")
    return df.repartition(parts) if parts else df


def read(spark: SparkSession, path: str, kind: str = "parquet", schema=None, **options) -> DataFrame:
    """Any of Spark's file formats (parquet, orc, csv, json, text), a JDBC source or a catalogue table (kind="table")."""
    if kind == "table":
        return spark.table(path)
    reader = spark.read.format(kind).options(**options)
    reader = reader.schema(schema) if schema is not None else reader
    return reader.load(path) if kind != "jdbc" else reader.load()


def write_ordered(df: DataFrame, by: SortSpec, path: str, files: int = 8, kind: str = "parquet") -> None:
    """Files whose order by name is the query's order, each sorted: a top-k result that is read in order without sorting again."""
    keyed = by.with_key(df)
    keyed.repartitionByRange(files, *by.key_order()).sortWithinPartitions(*by.key_order()).drop(*by.columns()).write.format(kind).save(path)


def powers(n, exponent: int = 5, modulus: int = MERSENNE):
    """n^5 mod 2^31 - 1 by products that fit 64 bits: a bijection whose values come as if in random order."""
    squared = F.pmod(n * n, F.lit(modulus))
    return F.pmod(F.pmod(squared * squared, F.lit(modulus)) * n, F.lit(modulus))


def uniform_keys(spark: SparkSession, n: int, parts: int = 1) -> DataFrame:
    """(id, key): keys in 0..1 in mixed order."""
    return spark.range(1, n + 1, numPartitions=parts).select("id", (powers(F.col("id")) / float(MERSENNE)).alias("key"))


def mixed_rank(n: int):
    """A rank in 1..n for each row of lineitem, from its own columns."""
    return F.pmod(F.col("l_orderkey") * 7919 + F.col("l_partkey") * 104729 + F.col("l_suppkey") * 31 + F.col("l_linenumber"), F.lit(n)) + 1


def power_law(df: DataFrame, z: float, n: int) -> DataFrame:
    """lineitem with `r`, a mixed rank, and `key`, n / r^z."""
    return df.withColumn("r", mixed_rank(n)).withColumn("key", F.lit(float(n)) / F.pow(F.col("r").cast("double"), F.lit(z)))


def log_normal(df: DataFrame, n: int) -> DataFrame:
    """lineitem with `key`, exp(2 g), g normal by Box and Muller from two mixed ranks."""
    u = mixed_rank(n) / float(n + 1)
    v = (F.pmod(F.col("l_orderkey") * 15485863 + F.col("l_suppkey") * 32452843 + F.col("l_linenumber"), F.lit(n)) + 1) / float(n + 1)
    g = F.sqrt(-2 * F.log(u)) * F.cos(2 * F.lit(3.141592653589793) * v)
    return df.withColumn("key", F.round(F.exp(2 * g), 6))
