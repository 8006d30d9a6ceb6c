"""Graphs built from the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..plans.lineage import numbered
from ..schema import Graph, encode


def _edges(df: DataFrame, src, dst, weight=None) -> DataFrame:
    return df.select(src.alias("src"), dst.alias("dst"), (F.lit(1.0) if weight is None else weight.cast("double")).alias("weight"))


def _key(name: str, kind: str):
    return encode(F.col(name), kind)


def order_part(t, **_) -> DataFrame:
    return _edges(t("lineitem"), _key("l_orderkey", "order"), _key("l_partkey", "part"))


def part_supplier(t, **_) -> DataFrame:
    return _edges(t("lineitem").select("l_partkey", "l_suppkey").distinct(), _key("l_partkey", "part"), _key("l_suppkey", "supplier"))


def part_supplier_quantity(t, **_) -> DataFrame:
    least = t("lineitem").groupBy("l_partkey", "l_suppkey").agg(F.min("l_quantity").alias("q"))
    return _edges(least, _key("l_partkey", "part"), _key("l_suppkey", "supplier"), F.col("q"))


def customer_order(t, **_) -> DataFrame:
    return _edges(t("orders"), _key("o_custkey", "customer"), _key("o_orderkey", "order"))


def thin(t, **_) -> DataFrame:
    return customer_order(t).union(order_part(lambda n: t(n).where("l_quantity = 50")))


def _chain(df: DataFrame, by: list[str], order: list[str], vid) -> DataFrame:
    after = F.lead(vid).over(Window.partitionBy(*by).orderBy(*order))
    return _edges(df.select(vid.alias("a"), after.alias("b")).where("b is not null"), F.col("a"), F.col("b"))


def user_events(t, **_) -> DataFrame:
    return _chain(t("events"), ["user_id"], ["ts", "event_id"], _key("event_id", "event"))


def user_type_events(t, **_) -> DataFrame:
    return _chain(t("events"), ["user_id", "event_type"], ["ts", "event_id"], _key("event_id", "event"))


def turns(t, **_) -> DataFrame:
    return _chain(t("conversations"), ["conv_id"], ["turn"], encode(F.col("conv_id") * 1024 + F.col("turn"), "turn"))


def geography(t, **_) -> DataFrame:
    nations = _edges(t("nation"), _key("n_regionkey", "region"), _key("n_nationkey", "nation"))
    customers = _edges(t("customer"), _key("c_nationkey", "nation"), _key("c_custkey", "customer"))
    return nations.union(customers).union(_edges(t("supplier"), _key("s_nationkey", "nation"), _key("s_suppkey", "supplier")))


def co_purchase(t, **_) -> DataFrame:
    lines = t("lineitem").where("l_returnflag = 'R' and l_quantity >= 40").select("l_orderkey", "l_partkey")
    pairs = lines.alias("a").join(lines.alias("b"), "l_orderkey").where("a.l_partkey < b.l_partkey")
    pairs = pairs.select(F.col("a.l_partkey").alias("p"), F.col("b.l_partkey").alias("q")).distinct()
    return _edges(pairs, _key("p", "part"), _key("q", "part"))


def shared_lines(t, least: int = 40, **_) -> DataFrame:
    """A line of `least` characters in two documents or more links the smallest of them with each other one."""
    lines = t("documents").select("doc_id", F.explode(F.split("text", "\n")).alias("line")).where(F.length("line") >= least).select("doc_id", F.xxhash64("line").alias("h"), "line").distinct()
    first = lines.groupBy("line").agg(F.min("doc_id").alias("first"), F.max("doc_id").alias("last")).where("first < last")
    pairs = lines.join(first, "line").where("doc_id > first").select("first", "doc_id").distinct()
    return _edges(pairs, _key("first", "document"), _key("doc_id", "document"))


def links(t, **_) -> DataFrame:
    """A page and the targets of its links; equal targets share a number."""
    found = t("pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("href")).distinct()
    return _edges(found.join(numbered(found.select("href").distinct(), ["href"], "target"), "href"), _key("page_id", "page"), _key("target", "target"))


def hosts(t, **_) -> DataFrame:
    found = t("pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host")).where("host is not null")
    return _edges(found.join(numbered(found.select("host").distinct(), ["host"], "n"), "host"), _key("page_id", "page"), _key("n", "host"))


GRAPHS = {
    "order_part": order_part, "part_supplier": part_supplier, "part_supplier_quantity": part_supplier_quantity, "customer_order": customer_order,
    "thin": thin, "user_events": user_events, "user_type_events": user_type_events, "turns": turns, "geography": geography,
    "co_purchase": co_purchase, "shared_lines": shared_lines, "links": links, "hosts": hosts,
}


def from_tables(spark: SparkSession, sf_dir: str, name: str, **options) -> Graph:
    return Graph.of(GRAPHS[name](lambda n: spark.read.parquet(f"{sf_dir}/{n}.parquet"), **options), name=name)
