"""Groups of transaction datasets made from the star schema and the other tables.

Each group is one DataFrame of (dataset, tid, item) rows, which may repeat: a Collection gathers them by transaction.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .tables import table

REGIONS = {"ASIA": "A", "EUROPE": "B", "AMERICA": "C", "AFRICA": "D", "MIDDLE EAST": "E"}
LANGUAGES = {"en": "A", "fr": "B", "de": "C", "es": "D"}
PERTURB_PERCENT = 50
WORD_PERCENT = 30
SIGN_DIMENSIONS = 64


def _named(column: str, names: dict[str, str]) -> Column:
    out = F.when(F.lit(False), F.lit(""))
    for value, name in names.items():
        out = out.when(F.col(column) == value, name)
    return out


def _order_regions(spark: SparkSession, folder: str) -> DataFrame:
    """o_orderkey with the dataset of its region; the three dimensions are small next to orders."""
    regions = table(spark, folder, "region").select("r_regionkey", _named("r_name", REGIONS).alias("dataset"))
    nations = table(spark, folder, "nation").join(regions, F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "dataset")
    customers = table(spark, folder, "customer").join(nations, F.col("c_nationkey") == F.col("n_nationkey"))
    return table(spark, folder, "orders").join(customers, F.col("o_custkey") == F.col("c_custkey"))


def _items(rows: DataFrame, *columns) -> DataFrame:
    return rows.select("dataset", "tid", F.explode(F.array(*columns)).alias("item")).where("item is not null")


def _lines_by_region(spark: SparkSession, folder: str, parts: DataFrame) -> DataFrame:
    lines = table(spark, folder, "lineitem").select("l_orderkey", "l_partkey")
    rows = lines.join(parts, F.col("l_partkey") == F.col("p_partkey")).join(_order_regions(spark, folder).select("o_orderkey", "dataset"), F.col("l_orderkey") == F.col("o_orderkey"))
    return rows.withColumnRenamed("l_orderkey", "tid")


def basket_region(spark: SparkSession, folder: str) -> DataFrame:
    """Orders by region; items are brand, type and name of the parts ordered."""
    parts = table(spark, folder, "part").select("p_partkey", "p_brand", "p_type", "p_name")
    return _items(_lines_by_region(spark, folder, parts), "p_brand", "p_type", "p_name")


def brands(spark: SparkSession, folder: str) -> DataFrame:
    """(p_partkey, item): the brands of the parts, whether or not they are ordered."""
    own = F.filter(F.array("p_brand", "p_type", "p_name"), lambda x: x.startswith("Brand#"))
    return table(spark, folder, "part").select("p_partkey", F.explode(own).alias("item"))


def brand_only(spark: SparkSession, folder: str) -> DataFrame:
    """The same, but brands only: other items are left out before the parts meet their lines."""
    return _lines_by_region(spark, folder, brands(spark, folder)).select("dataset", "tid", "item")


def perturb(brand: Column, coin: Column, group: int, percent: int = PERTURB_PERCENT) -> Column:
    """The brand number, moved by 8 in its cycle of 25 if it belongs to the group and the coin says so."""
    return F.when((brand % 5 == group) & (coin < percent), (brand + 7) % 25 + 1).otherwise(brand)


def basket_perturbed(spark: SparkSession, folder: str, datasets: str = "ABCD") -> DataFrame:
    """Two bases (even and odd orders), each as two datasets: A as it is, B, C and D with one group of brands perturbed; of these the ``datasets`` asked for."""
    lines = table(spark, folder, "lineitem").select("l_orderkey", "l_partkey", "l_linenumber")
    sides = [side for side, pair in enumerate(("AB", "CD")) if set(pair) & set(datasets)]
    if len(sides) < 2:
        lines = lines.where((F.col("l_orderkey") % 2 == 0) == F.lit(sides == [0]))
    parts = table(spark, folder, "part").select("p_partkey", "p_brand", "p_type", "p_name")
    rows = lines.join(parts, F.col("l_partkey") == F.col("p_partkey")).select(F.col("l_orderkey").alias("tid"), F.regexp_extract("p_brand", r"(\d+)", 1).cast("int").alias("b"), ((F.col("l_orderkey") * 31 + F.col("l_partkey") * 17 + F.col("l_linenumber")) % 100).alias("coin"), "p_type", "p_name")
    b, coin = F.col("b"), F.col("coin")
    brands = {"A": b, "B": perturb(b, coin, 1), "C": perturb(b, coin, 2), "D": perturb(b, coin, 3)}
    even, odd = (F.array(*(F.struct(F.lit(d).alias("dataset"), brands[d].alias("b")) for d in pair if d in datasets)) for pair in ("AB", "CD"))
    own = F.when(F.col("tid") % 2 == 0, even).otherwise(odd) if len(sides) == 2 else (even, odd)[sides[0]]
    rows = rows.select("tid", "p_type", "p_name", F.explode(own).alias("x"))
    return _items(rows.select(F.col("x.dataset").alias("dataset"), "tid", "p_type", "p_name", F.concat(F.lit("b"), F.col("x.b").cast("string")).alias("brand")), "brand", "p_type", "p_name")


#: attribute name to its condition, over the columns of the order's aggregates.
DENSE_ATTRIBUTES = {
    "ship": "ship_year >= 1996", "xp": "max_price >= 30000", "cbal": "c_acctbal >= 0", "xq": "max_quantity >= 20", "nl2": "n_lines >= 2", "xd": "max_discount >= 5", "nt": "n_types >= 2", "ms": "max_size >= 25",
    "hasO": "has_o", "tot": "o_totalprice >= 60000", "mq": "min_quantity <= 25", "mt": "min_tax <= 3", "pr": "o_orderpriority <> '1-URGENT'", "seg": "c_mktsegment <> 'MACHINERY'", "hasR": "has_r", "st": "o_orderstatus <> 'P'",
}


def orders_dense(spark: SparkSession, folder: str) -> DataFrame:
    """Orders as records of two-valued attributes, by region."""
    parts = table(spark, folder, "part").select("p_partkey", "p_type", "p_size")
    lines = table(spark, folder, "lineitem").join(parts, F.col("l_partkey") == F.col("p_partkey")).groupBy("l_orderkey").agg(
        F.year(F.max("l_shipdate")).alias("ship_year"), F.max("l_extendedprice").alias("max_price"), F.max("l_quantity").alias("max_quantity"), F.min("l_quantity").alias("min_quantity"), F.count("*").alias("n_lines"),
        F.max(F.round(F.col("l_discount") * 100).cast("int")).alias("max_discount"), F.min(F.round(F.col("l_tax") * 100).cast("int")).alias("min_tax"), F.count_distinct("p_type").alias("n_types"), F.max("p_size").alias("max_size"),
        F.max(F.col("l_linestatus") == "O").alias("has_o"), F.max(F.col("l_returnflag") == "R").alias("has_r"))
    rows = lines.join(_order_regions(spark, folder), F.col("l_orderkey") == F.col("o_orderkey")).withColumn("tid", F.col("l_orderkey"))
    items = [F.concat(F.lit(name + "="), F.expr(test).cast("string")) for name, test in DENSE_ATTRIBUTES.items()]
    return _items(rows, *items)


def docs_lang(spark: SparkSession, folder: str) -> DataFrame:
    """Documents by language; items are the words that a given share of some language's documents have."""
    words = table(spark, folder, "documents").select(_named("lang", LANGUAGES).alias("dataset"), F.col("doc_id").alias("tid"), F.explode(F.array_distinct(F.regexp_extract_all(F.lower("text"), F.lit("([a-zà-ÿ]+)")))).alias("item")).where("dataset is not null")
    sizes = words.groupBy("dataset").agg(F.count_distinct("tid").alias("n"))
    usual = words.groupBy("dataset", "item").count().join(F.broadcast(sizes), "dataset").where(F.col("count") * 100 >= F.lit(WORD_PERCENT) * F.col("n")).select("item").distinct()
    return words.join(usual, "item", "left_semi").select("dataset", "tid", "item")


def embed_sign(spark: SparkSession, folder: str) -> DataFrame:
    """Vectors by label modulo 4; items are the signs of their components."""
    signs = F.transform(F.col("embedding"), lambda x, i: F.concat(F.lit("d"), i.cast("string"), F.when(x > 0, "+").otherwise("-")))
    return table(spark, folder, "embeddings").select(F.element_at(F.array(*map(F.lit, "ABCD")), (F.col("label") % 4 + 1).cast("int")).alias("dataset"), F.col("vec_id").alias("tid"), F.explode(signs).alias("item"))


def events_daily(spark: SparkSession, folder: str) -> DataFrame:
    """Days of users by user modulo 4; items are the types of their events."""
    rows = table(spark, folder, "events").select(F.element_at(F.array(*map(F.lit, "ABCD")), (F.col("user_id") % 4 + 1).cast("int")).alias("dataset"), (F.col("user_id") * 100000 + F.datediff(F.to_date("ts"), F.lit("1970-01-01"))).alias("tid"), F.col("event_type").alias("item"))
    return rows.distinct()


def events_sevenths(spark: SparkSession, folder: str) -> DataFrame:
    """Days of users by user modulo 7, the datasets of the worked plans; items are the types of their events."""
    dataset = F.element_at(F.array(*map(F.lit, "ABCDXYZ")), (F.col("user_id") % 7 + 1).cast("int"))
    return table(spark, folder, "events").select(dataset.alias("dataset"), (F.col("user_id") * 100000 + F.datediff(F.to_date("ts"), F.lit("1970-01-01"))).alias("tid"), F.col("event_type").alias("item"))


def events_sevenths(spark: SparkSession, folder: str) -> DataFrame:
    """Days of users by user modulo 7, the datasets of the worked plans; items are the types of their events."""
    dataset = F.element_at(F.array(*map(F.lit, "ABCDXYZ")), (F.col("user_id") % 7 + 1).cast("int"))
    return table(spark, folder, "events").select(dataset.alias("dataset"), (F.col("user_id") * 100000 + F.datediff(F.to_date("ts"), F.lit("1970-01-01"))).alias("tid"), F.col("event_type").alias("item"))


def event_sequences(spark: SparkSession, folder: str) -> DataFrame:
    """(dataset, tid, item, at): the events of user days in sequence, by user modulo 4."""
    dataset = F.element_at(F.array(*map(F.lit, "ABCD")), (F.col("user_id") % 4 + 1).cast("int"))
    tid = F.col("user_id") * 100000 + F.datediff(F.to_date("ts"), F.lit("1970-01-01"))
    return table(spark, folder, "events").select(dataset.alias("dataset"), tid.alias("tid"), F.col("event_type").alias("item"), F.struct("ts", "event_id").alias("at"))


GROUPS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "basket_region": basket_region, "basket_perturbed": basket_perturbed, "brand_only": brand_only, "orders_dense": orders_dense, "docs_lang": docs_lang, "embed_sign": embed_sign, "events_daily": events_daily, "events_sevenths": events_sevenths,
}
