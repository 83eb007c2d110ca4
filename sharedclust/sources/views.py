"""Point views of the given tables: named attributes, before scaling."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.features import to_grid
from .tables import table

P2 = ("l_quantity", "l_extendedprice")
P3 = (*P2, "ship_day")
P6 = (*P2, "l_discount", "l_tax", "ship_day", "l_linenumber")
P12 = (*P6, "o_totalprice", "order_day", "p_size", "p_retailprice", "c_acctbal", "s_acctbal")
CU = ("c_acctbal", "n_orders", "spend", "discount")
EV = ("value", "hour", "weekday", "k")
DOC = ("n_chars", "n_words", "n_lines", "digit_share")


def days(column: str):
    return F.datediff(F.to_date(column), F.lit("1995-01-01").cast("date"))


def lineitem(spark: SparkSession, folder: str) -> DataFrame:
    return table(spark, folder, "lineitem").withColumn("ship_day", days("l_shipdate"))


def wide(spark: SparkSession, folder: str) -> DataFrame:
    """lineitem with its order, part, customer and supplier. At scale this join is done once and stored."""
    orders = table(spark, folder, "orders", ("o_orderkey", "o_custkey", "o_totalprice", "o_orderdate")).withColumn("order_day", days("o_orderdate"))
    joined = lineitem(spark, folder).join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    joined = joined.join(table(spark, folder, "part", ("p_partkey", "p_size", "p_retailprice")), F.col("l_partkey") == F.col("p_partkey"))
    joined = joined.join(table(spark, folder, "customer", ("c_custkey", "c_acctbal")), F.col("o_custkey") == F.col("c_custkey"))
    return joined.join(table(spark, folder, "supplier", ("s_suppkey", "s_acctbal")), F.col("l_suppkey") == F.col("s_suppkey"))


def customers(spark: SparkSession, folder: str) -> DataFrame:
    """One row a customer: balance, orders, spend in whole units and mean discount in percent."""
    lines = table(spark, folder, "lineitem", ("l_orderkey", "l_extendedprice", "l_discount"))
    orders = table(spark, folder, "orders", ("o_orderkey", "o_custkey", "o_totalprice"))
    spent = orders.groupBy("o_custkey").agg(F.count("*").alias("n_orders"), F.sum(F.round("o_totalprice").cast("long")).alias("spend"))
    cut = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_custkey").agg(F.sum(F.round(F.col("l_discount") * 100).cast("long")).alias("cut"), F.count("*").alias("n_lines"))
    known = spent.join(cut, "o_custkey", "left")
    return (
        table(spark, folder, "customer", ("c_custkey", "c_acctbal", "c_mktsegment", "c_nationkey"))
        .join(known, F.col("c_custkey") == F.col("o_custkey"), "left")
        .select(
            "c_custkey", "c_acctbal", "c_mktsegment", "c_nationkey",
            F.coalesce("n_orders", F.lit(0)).alias("n_orders"),
            F.coalesce("spend", F.lit(0)).alias("spend"),
            F.coalesce(F.col("cut").cast("double") / F.col("n_lines"), F.lit(0.0)).alias("discount"),
        )
    )


def events(spark: SparkSession, folder: str) -> DataFrame:
    df = table(spark, folder, "events")
    return df.select(
        "event_id", "user_id", "ts", "event_type", "value",
        F.hour("ts").alias("hour"),
        F.weekday("ts").alias("weekday"),
        F.coalesce(F.get_json_object("props", "$.k").cast("long"), F.lit(0)).alias("k"),
    )


def documents(spark: SparkSession, folder: str) -> DataFrame:
    text = F.coalesce("text", F.lit(""))
    return table(spark, folder, "documents").select(
        "doc_id",
        F.length(text).alias("n_chars"),
        F.regexp_count(text, F.lit("[A-Za-z]+")).alias("n_words"),
        (F.length(text) - F.length(F.replace(text, F.lit("\n"), F.lit(""))) + 1).alias("n_lines"),
        (F.regexp_count(text, F.lit("[0-9]")) / F.greatest(F.length(text), F.lit(1))).alias("digit_share"),
    )


def points(spark: SparkSession, folder: str, view: str, more: tuple[str, ...] = ()) -> DataFrame:
    """Grid points of a named view: P2, P3, P6, P12, CU, EV or DOC, with the view's key if it has one, and `more` columns of its source."""
    source, columns, keys = {
        "P2": (lineitem, P2, ()),
        "P3": (lineitem, P3, ()),
        "P6": (lineitem, P6, ()),
        "P12": (wide, P12, ()),
        "CU": (customers, CU, ("c_custkey",)),
        "EV": (events, EV, ("event_id",)),
        "DOC": (documents, DOC, ("doc_id",)),
    }[view]
    return to_grid(source(spark, folder), columns, (*keys, *more))


def vectors(spark: SparkSession, folder: str) -> DataFrame:
    """The given vectors as columns v0, v1, ... of a float grid, with id and label."""
    df = table(spark, folder, "embeddings")
    width = len(df.select("embedding").first()[0])
    return df.select("vec_id", "label", *[F.floor((F.col("embedding")[i].cast("double") + 1.0) / 2.0 * F.lit(1048576.0) + 0.5).cast("long").alias(f"g{i}") for i in range(width)])
