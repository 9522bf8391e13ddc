"""The flat relations that the methods work on, derived from the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Categorical attributes whose values describe one another (``size_band`` depends on ``size``).
CATALOG_CATEGORICAL = ["brand", "kind", "trait", "noun", "size_band"]
OFFER_ITEMS = ["brand", "kind", "flag", "linestatus", "status", "urgency", "segment", "ship_year", "quantity_band"]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def catalog(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts with five categorical and two numeric attributes, and the price in bands of ten."""
    words = F.split("p_name", " ")
    return table(spark, sf_dir, "part").select(
        "p_partkey",
        F.col("p_brand").alias("brand"),
        F.col("p_type").alias("kind"),
        words[0].alias("trait"),
        words[1].alias("noun"),
        F.expr("1 + (p_size - 1) div 10").cast("string").alias("size_band"),
        F.col("p_size").alias("size"),
        F.col("p_retailprice").alias("price"),
        F.floor((F.col("p_retailprice") - 900) / 10).cast("string").alias("price_band"),
    )


def offers(spark: SparkSession, sf_dir: str, line: DataFrame | None = None) -> DataFrame:
    """Line items (``line``, by default all) with their order, customer and part: the workload that preferences are mined
    from."""
    line, order = table(spark, sf_dir, "lineitem") if line is None else line, table(spark, sf_dir, "orders")
    customer, part = table(spark, sf_dir, "customer"), table(spark, sf_dir, "part")
    joined = (
        line.join(order, F.col("l_orderkey") == F.col("o_orderkey"))
        .join(customer, F.col("o_custkey") == F.col("c_custkey"))
        .join(part, F.col("l_partkey") == F.col("p_partkey"))
    )
    return joined.select(
        "l_orderkey",
        "l_partkey",
        "l_suppkey",
        "l_linenumber",
        F.col("p_brand").alias("brand"),
        F.col("p_type").alias("kind"),
        F.col("l_returnflag").alias("flag"),
        F.col("l_linestatus").alias("linestatus"),
        F.col("o_orderstatus").alias("status"),
        F.col("o_orderpriority").alias("urgency"),
        F.col("c_mktsegment").alias("segment"),
        F.year("l_shipdate").cast("string").alias("ship_year"),
        F.floor((F.col("l_quantity") - 1) / 10).cast("string").alias("quantity_band"),
        F.col("l_extendedprice").alias("price"),
        F.col("l_quantity").alias("quantity"),
        F.col("l_discount").alias("discount"),
    )


def doc_catalog(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Document metadata with labels: skewed values, and nulls where a document has no label."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "lang", "source", "n_chars")
    marks = table(spark, sf_dir, "labels").select("doc_id", "quality", "toxic")
    return docs.join(marks, "doc_id", "left")


def event_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    k = F.get_json_object("props", "$.k").cast("int").alias("k")
    return table(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type", "value", k)


def sales(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Catalog attributes of every line item: what buyers took, as a workload over the catalog's own values."""
    line = table(spark, sf_dir, "lineitem").select("l_partkey")
    return line.join(catalog(spark, sf_dir), F.col("l_partkey") == F.col("p_partkey")).drop("l_partkey")


def accounts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers with their nation and region; balances may be negative."""
    nation = table(spark, sf_dir, "nation").join(F.broadcast(table(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    joined = table(spark, sf_dir, "customer").join(F.broadcast(nation), F.col("c_nationkey") == F.col("n_nationkey"))
    return joined.select("c_custkey", F.col("c_mktsegment").alias("segment"), F.col("n_name").alias("nation"), F.col("r_name").alias("region"), F.col("c_acctbal").alias("acctbal"))


def vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "embeddings").select("vec_id", "embedding", "label")


def texts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Texts of several tables as one relation: ``kind, id, text``."""
    pages = table(spark, sf_dir, "pages").select(F.lit("page").alias("kind"), F.col("page_id").alias("id"), F.col("html").alias("text"))
    items = table(spark, sf_dir, "benchmark").select(F.lit("item").alias("kind"), F.col("item_id").alias("id"), "text")
    turns = table(spark, sf_dir, "conversations").select(F.lit("turn").alias("kind"), (F.col("conv_id") * 1000 + F.col("turn")).alias("id"), "text")
    return pages.unionByName(items).unionByName(turns)
