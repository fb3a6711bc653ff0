"""Reading record sets from the formats custodians hand in, and writing results; every schema is stated, none is inferred."""

from __future__ import annotations

from pyspark.sql import DataFrame, DataFrameReader, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Schemas of the given tables.
TABLES = {
    "documents": "doc_id long, text string, lang string, source string, n_chars long",
    "pages": "page_id long, url string, html string",
    "conversations": "conv_id long, turn long, role string, text string",
    "benchmark": "item_id long, text string",
    "labels": "doc_id long, quality long, toxic long",
    "embeddings": "vec_id long, embedding array<float>, label long",
}
RECORDS = "id long, f0 string, f1 string, f2 string, f3 string"
BAD = "_bad_row"


def read_table(spark: SparkSession, folder: str, name: str, columns: list[str] | None = None) -> DataFrame:
    """A given table with its pinned schema: the files' own types win where they are narrower or wider, names must be there."""
    df = spark.read.parquet(f"{folder}/{name}.parquet")
    wanted = T._parse_datatype_string(TABLES[name])
    chosen = [f for f in wanted.fields if columns is None or f.name in columns]
    return df.select(*(F.col(f.name).cast(f.dataType).alias(f.name) for f in chosen))


def read_records(spark: SparkSession, path: str, fmt: str, schema: str = RECORDS, mode: str = "PERMISSIVE", **options: str) -> DataFrame:
    """A record set in csv, json, orc or parquet. In PERMISSIVE mode a csv or json row that doesn't fit the schema is kept, its text in
    the column _bad_row, so that a custodian can be told; DROPMALFORMED and FAILFAST are Spark's."""
    if fmt not in ("csv", "json", "orc", "parquet"):
        raise ValueError(f"unknown format {fmt}")
    reader = spark.read.options(**options)
    if fmt in ("csv", "json"):
        if mode == "PERMISSIVE":
            schema, reader = f"{schema}, {BAD} string", reader.option("columnNameOfCorruptRecord", BAD)
        reader = reader.option("mode", mode)
        if fmt == "csv":  # an empty string isn't null
            reader = reader.option("header", "true").option("nullValue", "\\N").option("emptyValue", "")
    return reader.schema(schema).format(fmt).load(path)


def read_lines(spark: SparkSession, path: str) -> DataFrame:
    """(line) of text files."""
    return spark.read.schema("value string").text(path).withColumnRenamed("value", "line")


def jdbc_reader(spark: SparkSession, url: str, table: str, column: str, lo: int, hi: int, partitions: int, fetch: int = 10_000, **properties: str) -> DataFrameReader:
    """A reader of a database table in `partitions` ranges of a numeric column, a connection each; load() it."""
    if not lo < hi or partitions < 1:
        raise ValueError("lo < hi and a partition at least")
    options = {"url": url, "dbtable": table, "partitionColumn": column, "lowerBound": str(lo), "upperBound": str(hi), "numPartitions": str(partitions), "fetchsize": str(fetch), **properties}
    return spark.read.format("jdbc").options(**options)


def read_jdbc(spark: SparkSession, url: str, table: str, column: str, lo: int, hi: int, partitions: int, **properties: str) -> DataFrame:
    return jdbc_reader(spark, url, table, column, lo, hi, partitions, **properties).load()


def write(df: DataFrame, fmt: str, path: str | None = None, mode: str = "errorifexists", **options: str) -> None:
    """csv, json, orc, parquet or noop (which computes everything and keeps nothing)."""
    writer = df.write.mode("overwrite" if fmt == "noop" else mode).format(fmt).options(**options)
    if fmt == "csv":
        writer = writer.option("header", "true").option("nullValue", "\\N")
    writer.save() if fmt == "noop" else writer.save(path)


def write_pairs(pairs: DataFrame, path: str, by: str) -> None:
    """Pairs in one folder a value of `by`, which must have few values: readers that filter on it skip the rest."""
    pairs.write.partitionBy(by).parquet(path)
