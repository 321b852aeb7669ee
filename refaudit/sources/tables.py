"""Tables with declared schemas: nothing is inferred when a query runs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

SCHEMAS = {
    "lineitem": "l_orderkey long, l_partkey long, l_suppkey long, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp",
    "orders": "o_orderkey long, o_custkey long, o_orderstatus string, o_totalprice double, o_orderdate timestamp, o_orderpriority string",
    "part": "p_partkey long, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "supplier": "s_suppkey long, s_name string, s_nationkey int, s_acctbal double",
    "customer": "c_custkey long, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "region": "r_regionkey int, r_name string",
    "events": "event_id long, ts timestamp, user_id long, event_type string, value double, props string",
    "documents": "doc_id long, text string, lang string, source string, n_chars long",
    "labels": "doc_id long, quality int, toxic int",
    "embeddings": "vec_id long, embedding array<float>, label int",
    "pages": "page_id long, url string, html string",
    "benchmark": "item_id long, text string",
    "conversations": "conv_id long, turn long, role string, text string",
}


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table of the folder as Parquet. Timestamps keep the file's own kind (with or without zone)."""
    reader = spark.read
    if "timestamp" not in SCHEMAS[name]:
        reader = reader.schema(SCHEMAS[name])
    return reader.parquet(f"{sf_dir}/{name}.parquet")


def load_all(spark: SparkSession, sf_dir: str, *names: str) -> dict[str, DataFrame]:
    return {n: load(spark, sf_dir, n) for n in names}


def read_text_table(spark: SparkSession, path: str, fmt: str, schema: str, **options) -> DataFrame:
    """CSV or JSON with a declared schema; rows that do not fit it keep their text in `_corrupt_record` for audits."""
    if fmt not in ("csv", "json"):
        raise ValueError(f"{fmt} is not a text format")
    return spark.read.schema(f"{schema}, _corrupt_record string").options(mode="PERMISSIVE", columnNameOfCorruptRecord="_corrupt_record", **options).format(fmt).load(path)


def read_orc(spark: SparkSession, path: str, schema: str) -> DataFrame:
    return spark.read.schema(schema).orc(path)


def read_jdbc(spark: SparkSession, url: str, table: str, column: str, low: int, high: int, parts: int, **options) -> DataFrame:
    """A table of a relational database, read in `parts` ranges of a numeric column at once."""
    return spark.read.format("jdbc").options(url=url, dbtable=table, partitionColumn=column, lowerBound=low, upperBound=high, numPartitions=parts, **options).load()


def write_table(df: DataFrame, path: str, partition_by: tuple[str, ...] = (), mode: str = "error") -> None:
    df.write.mode(mode).partitionBy(*partition_by).parquet(path)


def write_bucketed(df: DataFrame, table: str, key: str, buckets: int) -> None:
    """A table whose files are dealt and sorted by a key, so that joins and groupings on it shuffle nothing."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)


def run_only(df: DataFrame) -> None:
    """Runs a plan to its end and keeps nothing, for timing."""
    df.write.format("noop").mode("overwrite").save()
