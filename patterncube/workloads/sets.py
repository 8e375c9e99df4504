"""Sequence sets on the given tables, in array form with a hash that SQL can recompute."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.columns import unit_hash
from ..sources.io import table
from ..sources.sequences import SequenceSpec, from_array

SEED, HASH = 42, "md5"
LINE_ORDER = ("l_linenumber", "l_shipdate", "l_partkey", "l_suppkey", "l_extendedprice")


def letters(spark: SparkSession, d: str) -> DataFrame:
    docs = table(spark, d, "documents", ["doc_id", "text", "n_chars"])
    syms = F.transform(F.regexp_extract_all("text", F.lit("[A-Za-z]+"), F.lit(0)), lambda w: F.lower(F.left(w, F.lit(1))))
    return from_array(docs, "doc_id", syms, F.col("n_chars"), SEED, HASH)


def words(spark: SparkSession, d: str) -> DataFrame:
    docs = table(spark, d, "documents", ["doc_id", "text"])
    low = F.translate("text", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    return from_array(docs, "doc_id", F.regexp_extract_all(low, F.lit("[^ \\t\\n\\r]+"), F.lit(0)), None, SEED, HASH)


def _events(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "events", ["event_id", "ts", "user_id", "event_type", "value", "props"]).withColumn("amount", F.col("value").cast("decimal(18,4)"))


USER_TYPES = SequenceSpec("user_id", ("ts", "event_id"), "event_type", "amount")


def user_types(spark: SparkSession, d: str) -> DataFrame:
    return USER_TYPES.to_arrays(_events(spark, d), SEED, HASH)


def user_large(spark: SparkSession, d: str) -> DataFrame:
    """Boolean symbols."""
    return SequenceSpec("user_id", ("ts", "event_id"), "large", "amount").to_arrays(_events(spark, d).withColumn("large", F.col("value") > 50), SEED, HASH)


def user_gaps(spark: SparkSession, d: str) -> DataFrame:
    """Null symbols: views keep their place and match nothing."""
    ev = _events(spark, d).withColumn("kind", F.when(F.col("event_type") != "view", F.col("event_type")))
    return SequenceSpec("user_id", ("ts", "event_id"), "kind", "amount").to_arrays(ev, SEED, HASH)


def user_keys(spark: SparkSession, d: str) -> DataFrame:
    ev = _events(spark, d).withColumn("key", F.get_json_object("props", "$.k").cast("int"))
    return SequenceSpec("user_id", ("ts", "event_id"), "key", "amount").to_arrays(ev, SEED, HASH)


def _lines(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "lineitem").withColumn("price", F.col("l_extendedprice").cast("decimal(18,2)"))


ORDER_FLAGS = SequenceSpec("l_orderkey", LINE_ORDER, "l_returnflag", "price")


def order_flags(spark: SparkSession, d: str) -> DataFrame:
    return ORDER_FLAGS.to_arrays(_lines(spark, d), SEED, HASH)


def order_brands(spark: SparkSession, d: str) -> DataFrame:
    part = table(spark, d, "part", ["p_partkey", "p_brand"])
    rows = _lines(spark, d).join(part, F.col("l_partkey") == F.col("p_partkey"))
    return SequenceSpec("l_orderkey", LINE_ORDER, "p_brand", "price").to_arrays(rows, SEED, HASH)


def cust_priority(spark: SparkSession, d: str) -> DataFrame:
    orders = table(spark, d, "orders").withColumn("total", F.col("o_totalprice").cast("decimal(18,2)"))
    return SequenceSpec("o_custkey", ("o_orderdate", "o_orderkey"), "o_orderpriority", "total").to_arrays(orders, SEED, HASH)


def cust_nations(spark: SparkSession, d: str) -> DataFrame:
    rows = (
        _lines(spark, d)
        .join(table(spark, d, "orders", ["o_orderkey", "o_custkey", "o_orderdate"]), F.col("l_orderkey") == F.col("o_orderkey"))
        .join(table(spark, d, "supplier", ["s_suppkey", "s_nationkey"]), F.col("l_suppkey") == F.col("s_suppkey"))
        .join(F.broadcast(table(spark, d, "nation", ["n_nationkey", "n_name"])), F.col("s_nationkey") == F.col("n_nationkey"))
    )
    order = ("o_orderdate", "o_orderkey", "l_shipdate", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice")
    return SequenceSpec("o_custkey", order, "n_name", "price").to_arrays(rows, SEED, HASH)


def supp_flags(spark: SparkSession, d: str) -> DataFrame:
    rows = _lines(spark, d).withColumn("flag", F.concat("l_returnflag", "l_linestatus")).withColumn("quantity", F.col("l_quantity").cast("decimal(18,2)"))
    order = ("l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_extendedprice")
    return SequenceSpec("l_suppkey", order, "flag", "quantity").to_arrays(rows, SEED, HASH)


def supp_discounts(spark: SparkSession, d: str) -> DataFrame:
    """Floating-point symbols."""
    order = ("l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_extendedprice")
    rows = _lines(spark, d).withColumn("quantity", F.col("l_quantity").cast("decimal(18,2)"))
    return SequenceSpec("l_suppkey", order, "l_discount", "quantity").to_arrays(rows, SEED, HASH)


def supp_draws(spark: SparkSession, d: str) -> DataFrame:
    """Parts as draws in [0, 1) by their key, to be sorted into any number of classes."""
    keys = ("l_shipdate", "l_orderkey", "l_linenumber", "l_partkey")
    rows = table(spark, d, "lineitem", ["l_suppkey", *keys]).withColumn("draw", unit_hash(F.col("l_partkey"), 8, HASH))
    return SequenceSpec("l_suppkey", keys, "draw").to_arrays(rows, SEED, HASH)


def page_tags(spark: SparkSession, d: str) -> DataFrame:
    pages = table(spark, d, "pages", ["page_id", "html"])
    tags = F.transform(F.regexp_extract_all("html", F.lit("<([a-zA-Z][a-zA-Z0-9]*)"), F.lit(1)), lambda w: F.lower(w))
    return from_array(pages, "page_id", tags, None, SEED, HASH)


def chat_roles(spark: SparkSession, d: str) -> DataFrame:
    rows = table(spark, d, "conversations", ["conv_id", "turn", "role"])
    return SequenceSpec("conv_id", ("turn", "role"), "role").to_arrays(rows, SEED, HASH)


SETS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f for f in (letters, words, user_types, user_keys, order_flags, order_brands, cust_priority, cust_nations, supp_flags, page_tags, chat_roles, user_large, user_gaps, supp_discounts, supp_draws)
}
