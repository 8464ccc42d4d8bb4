"""Transaction databases (tid, item STRING), distinct and without nulls, on the given tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.builders import attribute_items, band, sign_items, token_items
from ..functions.session import table


def clean(pairs: DataFrame) -> DataFrame:
    """Set semantics: null items and repeats go; a null tid is an error of the source and stops the job."""
    tid = F.when(F.col("tid").isNull(), F.raise_error("a transaction without a tid")).otherwise(F.col("tid"))
    return pairs.where("item is not null").select(tid.alias("tid"), F.col("item").cast("string").alias("item")).distinct()


def customer_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    return clean(lines.join(orders, lines.l_orderkey == orders.o_orderkey).select(F.col("o_custkey").alias("tid"), F.col("l_partkey").alias("item")))


def customer_part_names(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    part = table(spark, sf_dir, "part").select("p_partkey", "p_name")
    joined = lines.join(orders, lines.l_orderkey == orders.o_orderkey).join(part, lines.l_partkey == part.p_partkey)
    return clean(joined.select(F.col("o_custkey").alias("tid"), F.col("p_name").alias("item")))


def order_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return clean(table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("tid"), F.col("l_partkey").alias("item")))


def order_brands(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines, part = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey"), table(spark, sf_dir, "part").select("p_partkey", "p_brand")
    return clean(lines.join(part, lines.l_partkey == part.p_partkey).select(F.col("l_orderkey").alias("tid"), F.col("p_brand").alias("item")))


def order_facts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders with their customer's segment, balance and region."""
    orders, customer = table(spark, sf_dir, "orders"), table(spark, sf_dir, "customer")
    nation, region = table(spark, sf_dir, "nation"), table(spark, sf_dir, "region")
    where = F.broadcast(nation.join(F.broadcast(region), nation.n_regionkey == region.r_regionkey).select("n_nationkey", "r_name"))
    return orders.join(customer, orders.o_custkey == customer.c_custkey).join(where, F.col("c_nationkey") == F.col("n_nationkey"))


def order_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    facts = {
        "st": F.col("o_orderstatus"), "pri": F.col("o_orderpriority"), "seg": F.col("c_mktsegment"), "reg": F.col("r_name"),
        "yr": F.year("o_orderdate"), "qtr": F.quarter("o_orderdate"), "price": band("o_totalprice", 100_000, 3).cast("long"),
        "acct": F.when(F.col("c_acctbal") < 0, "neg").otherwise("pos"),
    }
    return clean(attribute_items(order_facts(spark, sf_dir), "o_orderkey", facts))


def doc_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    return clean(token_items(table(spark, sf_dir, "documents"), "doc_id", "text"))


def embedding_signs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return clean(sign_items(table(spark, sf_dir, "embeddings"), "vec_id", "embedding"))


def hour_users(spark: SparkSession, sf_dir: str) -> DataFrame:
    hour = F.date_format(F.date_trunc("hour", "ts"), "yyyy-MM-dd HH:mm:ss")
    return clean(table(spark, sf_dir, "events").select(hour.alias("tid"), F.col("user_id").alias("item")))


DATABASES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f for f in (customer_parts, customer_part_names, order_parts, order_profile, order_brands, doc_words, embedding_signs, hour_users)
}

_LINES = "lineitem join orders on l_orderkey = o_orderkey"
#: The same databases in SQL, for checks by another engine.
DATABASE_SQL = {
    "customer_parts": f"select distinct o_custkey as tid, l_partkey::varchar as item from {_LINES}",
    "customer_part_names": f"select distinct o_custkey as tid, p_name as item from {_LINES} join part on l_partkey = p_partkey where p_name is not null",
    "order_parts": "select distinct l_orderkey as tid, l_partkey::varchar as item from lineitem",
    "order_brands": "select distinct l_orderkey as tid, p_brand as item from lineitem join part on l_partkey = p_partkey",
    "order_profile": """select distinct o_orderkey as tid, unnest(['st=' || o_orderstatus, 'pri=' || o_orderpriority, 'seg=' || c_mktsegment, 'reg=' || r_name, 'yr=' || year(o_orderdate), 'qtr=' || quarter(o_orderdate), 'price=' || least(3, floor(o_totalprice / 100000))::bigint, 'acct=' || case when c_acctbal < 0 then 'neg' else 'pos' end]) as item
  from orders join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey""",
    "doc_words": r"select distinct doc_id as tid, unnest(regexp_extract_all(lower(text), '[\p{L}]+')) as item from documents",
    "embedding_signs": "select distinct vec_id as tid, lpad((dim - 1)::varchar, 2, '0') as item from (select vec_id, unnest(embedding) as value, unnest(range(1, len(embedding) + 1)) as dim from embeddings) where value > 0",
    "hour_users": "select distinct strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M:%S') as tid, user_id::varchar as item from events",
}
