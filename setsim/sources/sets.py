"""Collections of sets: id, elems (sorted distinct longs), len; and the same as rows: id, elem."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from setsim.functions import tokens

FORMATS = ("parquet", "orc", "json", "csv", "text")


def read_table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def read_any(spark: SparkSession, kind: str, path: str, schema: str | None = None, **options) -> DataFrame:
    """Any built-in file source; a schema is asked for where it would else be inferred by a pass over the data."""
    if kind not in FORMATS:
        raise ValueError(f"unknown format {kind}")
    if kind in ("json", "csv") and schema is None:
        raise ValueError(f"{kind} needs a schema")
    reader = spark.read.options(**options)
    return (reader.schema(schema) if schema and kind != "text" else reader).format(kind).load(path)


def spread(df: DataFrame) -> DataFrame:
    """df over all cores if its files are fewer than those; large inputs come in enough files and are left alone."""
    cores = df.sparkSession.sparkContext.defaultParallelism
    return df.repartition(cores) if len(df.inputFiles()) < cores else df


def sets_of(df: DataFrame, id_: Column, elements: Column) -> DataFrame:
    out = df.select(id_.cast("bigint").alias("id"), elements.alias("elems")).where("id IS NOT NULL AND elems IS NOT NULL")
    return out.withColumn("len", F.size("elems").cast("bigint"))


def from_arrays(df: DataFrame, id_: str, column: str) -> DataFrame:
    """Sets from an array column; integers stay, all else is hashed. A null array is no set."""
    kind = df.schema[column].dataType.simpleString()
    whole = kind in ("array<bigint>", "array<int>", "array<smallint>", "array<tinyint>")
    return sets_of(df, F.col(id_), (tokens.numbers if whole else tokens.hashed)(F.col(column)))


def from_text(df: DataFrame, id_: str, text: str) -> DataFrame:
    # hashes are told apart faster than words: strings would be compared with all others
    return sets_of(df, F.col(id_), tokens.hashed(tokens.every_word(F.col(text))))


def from_groups(df: DataFrame, key: str, value: str) -> DataFrame:
    """The set of values that go with each key; integer values stay, others are hashed. One shuffle, partial sets first."""
    kind = df.schema[value].dataType.simpleString()
    element = F.col(value).cast("bigint") if kind in ("bigint", "int", "smallint", "tinyint") else F.xxhash64(value)
    grouped = df.where(F.col(value).isNotNull()).groupBy(F.col(key).cast("bigint").alias("id")).agg(F.array_sort(F.collect_set(element)).alias("elems"))
    return grouped.where("id IS NOT NULL").withColumn("len", F.size("elems").cast("bigint"))


from_rows = from_groups


def to_rows(sets: DataFrame) -> DataFrame:
    return sets.select("id", F.explode("elems").alias("elem"))


def write_bucketed(sets: DataFrame, table: str, buckets: int) -> DataFrame:
    """Sets bucketed and sorted by id, so that the two joins of verification need no shuffle of the sets."""
    sets.write.bucketBy(buckets, "id").sortBy("id").mode("overwrite").saveAsTable(table)
    return sets.sparkSession.table(table)


def write_pairs(pairs: DataFrame, path: str, *by: str) -> None:
    pairs.write.mode("overwrite").partitionBy(*by).parquet(path) if by else pairs.write.mode("overwrite").parquet(path)
