"""The key streams of the experiments, each with the SQL that gives the same rows."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sketchpress.functions.keys import key_of
from sketchpress.sources.tables import table

TOKEN_SQL = r"""SELECT token, lang, source FROM (SELECT unnest(string_split_regex(lower(text), '[^\p{L}]+')) AS token, lang, source FROM documents) WHERE token <> ''"""
_SEP = "chr(31)"


def spread(rows: DataFrame) -> DataFrame:
    """Rows of a table that is read in fewer parts than there are cores, dealt out evenly; large tables stay as they are."""
    cores = rows.sparkSession.sparkContext.defaultParallelism
    return rows.repartition(cores) if rows.rdd.getNumPartitions() * 2 <= cores else rows


def tokens(spark: SparkSession, folder: str) -> DataFrame:
    """(token, lang, source) of every word of every document."""
    docs = spread(table(spark, folder, "documents").select("text", "lang", "source"))
    return docs.select(F.explode(F.split(F.lower("text"), r"[^\p{L}]+")).alias("token"), "lang", "source").where("token <> ''")


FIVE_SQL = f"""SELECT concat_ws({_SEP}, l_suppkey, l_returnflag, l_linestatus, l_linenumber, year(l_shipdate)) AS key, l_suppkey::VARCHAR AS first_key
FROM lineitem JOIN supplier ON l_suppkey = s_suppkey"""


FIVE = ["l_suppkey", "l_returnflag", "l_linestatus", "l_linenumber", "year"]


def five_attributes(spark: SparkSession, folder: str) -> DataFrame:
    """FIVE: supplier, two flags, line number and year of each line item."""
    items = table(spark, folder, "lineitem").select("l_suppkey", "l_returnflag", "l_linestatus", "l_linenumber", F.year("l_shipdate").alias("year"))
    suppliers = table(spark, folder, "supplier").select("s_suppkey")
    return items.join(suppliers, items["l_suppkey"] == suppliers["s_suppkey"]).select(*FIVE)


def five_tuples(spark: SparkSession, folder: str) -> DataFrame:
    """(key, first_key): the five attributes of each line item, and the supplier alone."""
    return five_attributes(spark, folder).select(key_of(*FIVE).alias("key"), F.col("l_suppkey").cast("string").alias("first_key"))


EVENT_SQL = f"""SELECT concat_ws({_SEP}, user_id, event_type, json_extract_string(props, '$.k')) AS key, user_id::VARCHAR AS first_key, event_id, ts FROM events"""


def event_keys(spark: SparkSession, folder: str) -> DataFrame:
    """(key, first_key, event_id, ts): user, type and property of each event, and the user alone."""
    return table(spark, folder, "events").select(key_of("user_id", "event_type", F.get_json_object("props", "$.k")).alias("key"), F.col("user_id").cast("string").alias("first_key"), "event_id", "ts")


PART_SQL = "SELECT l_partkey::VARCHAR AS key, l_quantity::BIGINT AS value FROM lineitem"


def part_keys(spark: SparkSession, folder: str) -> DataFrame:
    """(key, value): part and quantity of each line item; near-uniform."""
    return table(spark, folder, "lineitem").select(F.col("l_partkey").cast("string").alias("key"), F.col("l_quantity").cast("long").alias("value"))


CUSTOMER_SQL = "SELECT o_custkey::VARCHAR AS key FROM orders"


def customer_keys(spark: SparkSession, folder: str) -> DataFrame:
    return table(spark, folder, "orders").select(F.col("o_custkey").cast("string").alias("key"))


PAGE_SQL = r"""SELECT key FROM (SELECT unnest(string_split_regex(lower(html), '[^\p{L}]+')) AS key FROM pages) WHERE key <> ''"""


def page_words(spark: SparkSession, folder: str) -> DataFrame:
    return spread(table(spark, folder, "pages").select("html")).select(F.explode(F.split(F.lower("html"), r"[^\p{L}]+")).alias("key")).where("key <> ''")


def zipf_thresholds(skew: float, ranks: int = 2000) -> list[int]:
    """Upper ends, in 32-bit integers, of the ranks' shares of a Zipf distribution."""
    shares = [r**-skew for r in range(1, ranks + 1)]
    total, upto, out = sum(shares), 0.0, []
    for s in shares:
        upto += s
        out.append(int(upto / total * 2**32))
    return out[:-1] + [2**32]


def _row_hash_sql() -> str:
    return "('0x' || substr(md5(concat_ws(chr(31), l_orderkey, l_linenumber, l_partkey, l_suppkey, l_quantity::BIGINT, round(l_extendedprice * 100)::BIGINT)), 1, 8))::BIGINT"


def zipf_sql(skew: float) -> str:
    ends = ", ".join(map(str, zipf_thresholds(skew)))
    ranks = f"SELECT unnest([0, {ends}]::BIGINT[]) AS begin, unnest(range(1, 2002)) AS rank"
    return f"""SELECT rank::VARCHAR AS key FROM (SELECT {_row_hash_sql()} AS u FROM lineitem) r ASOF JOIN (SELECT begin, max(rank) AS rank FROM ({ranks}) GROUP BY begin) t ON r.u >= t.begin"""


def zipf_keys(spark: SparkSession, folder: str, skew: float) -> DataFrame:
    """(key): a rank for each line item, Zipf-distributed by a hash of the row."""
    row = F.concat_ws("\x1f", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.col("l_quantity").cast("long"), F.round(F.col("l_extendedprice") * 100).cast("long"))
    u = F.conv(F.substring(F.md5(row), 1, 8), 16, 10).cast("long")
    ends = np.array(zipf_thresholds(skew))

    @F.pandas_udf("string")
    def rank(hashes: pd.Series) -> pd.Series:
        return pd.Series(np.searchsorted(ends, hashes.to_numpy(), side="right") + 1).astype(str)

    return table(spark, folder, "lineitem").select(rank(u).alias("key"))
