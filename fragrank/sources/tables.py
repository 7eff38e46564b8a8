"""Given tables and edge lists in common formats."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

EDGES = "src long, dst long"


#: The columns of the given tables.
SCHEMAS = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey bigint, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey bigint, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey bigint, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "lineitem": "l_orderkey bigint, l_partkey bigint, l_suppkey bigint, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "orders": "o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "events": "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string",
    "documents": "doc_id bigint, text string, lang string, source string, n_chars bigint",
    "labels": "doc_id bigint, quality int, toxic int",
    "benchmark": "item_id bigint, text string",
    "embeddings": "vec_id bigint, embedding array<float>, label int",
    "pages": "page_id bigint, url string, html string",
    "conversations": "conv_id bigint, turn bigint, role string, text string",
}


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table; a column that is missing or of another type than it shall be is an error, further columns are not."""
    found = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    kinds = dict(found.dtypes)
    for column in filter(None, SCHEMAS.get(name, "").split(", ")):
        column, kind = column.split(" ")
        if kinds.get(column) != kind:
            raise ValueError(f"{name}.{column} is {kinds.get(column)}, not {kind}")
    return found


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    """links(src, dst) of parquet, orc, json lines, csv, tsv or text of two numbers a line.

    Rows without two whole numbers are an error of the source in parquet and orc
    and are left out in the text formats.
    """
    if fmt in ("parquet", "orc"):
        found = spark.read.format(fmt).load(path).select(F.col("src").cast("long"), F.col("dst").cast("long"))
    elif fmt == "json":
        found = spark.read.schema(EDGES).json(path)
    elif fmt in ("csv", "tsv"):
        found = spark.read.schema(EDGES).csv(path, sep="," if fmt == "csv" else "\t", header=False)
    elif fmt == "text":
        parts = F.split(F.trim("value"), r"\s+")
        found = spark.read.text(path).select(parts.alias("v")).selectExpr("try_cast(get(v, 0) as long) src", "try_cast(get(v, 1) as long) dst")
    else:
        raise ValueError(f"unknown format {fmt}")
    return found.where("src is not null and dst is not null")


def write_edges(links: DataFrame, path: str, fmt: str = "parquet") -> None:
    out = links.select("src", "dst").write
    if fmt in ("parquet", "orc", "json"):
        out.format(fmt).save(path)
    elif fmt in ("csv", "tsv"):
        out.csv(path, sep="," if fmt == "csv" else "\t")
    elif fmt == "text":
        links.select(F.concat_ws(" ", "src", "dst").alias("value")).write.text(path)
    else:
        raise ValueError(f"unknown format {fmt}")


def read_jdbc(spark: SparkSession, url: str, table: str, key: str, bounds: tuple[int, int], parts: int, **options) -> DataFrame:
    """links of a database table, read in ``parts`` ranges of a key."""
    reader = spark.read.format("jdbc").options(url=url, dbtable=table, partitionColumn=key, lowerBound=bounds[0], upperBound=bounds[1], numPartitions=parts, **options)
    return reader.load().select(F.col("src").cast("long"), F.col("dst").cast("long"))


def save_bucketed(df: DataFrame, name: str, buckets: int, key: str = "peer_id") -> None:
    """A catalog table whose joins and aggregations by ``key`` need no shuffle."""
    df.write.bucketBy(buckets, key).sortBy(key).mode("overwrite").saveAsTable(name)
