"""Queries for what surrounds the methods: encoders, joins, aggregates, windows, sets, scalars, patterns, streams."""

from __future__ import annotations

from decimal import Decimal

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import udfs
from ..operators import mining, patterns
from ..operators.encode import baskets_from_lines, bin_numeric, build_dictionary, decode, encode, records_to_items, signs_of, words_of
from ..operators.view import combinations_of
from ..sources.datasets import GROUPS
from ..sources.tables import table
from ..streaming import events as streams
from .mining import ORACLES, QUERIES, collection, counts_sql, compare_sql
from .oracle import GROUP_SQL


def register(name: str, oracle: str):
    def keep(f):
        QUERIES[name], ORACLES[name] = f, oracle
        return f

    return keep


_JOINED = "lineitem JOIN part ON l_partkey = p_partkey"
_T = Decimal("0.03")


def _stored(spark, folder, datasets="ABCD"):
    """(dataset, itemset key, len, cnt) of the frequent patterns of each dataset."""
    c, out = collection(spark, folder, "basket_perturbed"), None
    for d in datasets:
        rows = mining.mine_frequent(c[d], _T, 3).select(F.lit(d).alias("dataset"), "itemset", "len", "cnt")
        out = rows if out is None else out.union(rows)
    return c.decoded(out)


def _stored_sql(datasets: str = "ABCD") -> str:
    parts = " UNION ALL ".join(f"SELECT '{d}' AS dataset, itemset, len, c_{d} AS cnt FROM w WHERE {compare_sql(d, '>=', _T)}" for d in datasets)
    return f"WITH {counts_sql('basket_perturbed', datasets, 3, _T)}, p AS ({parts})"


# -- encoders


def _rows(spark, folder, group: str) -> DataFrame:
    """The distinct rows of a group."""
    return GROUPS[group](spark, folder).distinct()


@register("enc_baskets", f"SELECT l_orderkey AS tid, array_to_string(list_sort(list(DISTINCT item)), '|') AS items FROM (SELECT l_orderkey, unnest([p_brand, p_type]) AS item FROM {_JOINED}) GROUP BY l_orderkey")
def enc_baskets(spark, folder):
    rows = table(spark, folder, "lineitem").join(table(spark, folder, "part"), F.col("l_partkey") == F.col("p_partkey"))
    return baskets_from_lines(rows, "l_orderkey", ["p_brand", "p_type"]).select("tid", F.array_join("items", "|").alias("items"))


@register("enc_records", "SELECT o_orderkey AS tid, 'o_orderstatus=' || o_orderstatus || '|o_orderpriority=' || o_orderpriority AS items FROM orders")
def enc_records(spark, folder):
    return records_to_items(table(spark, folder, "orders"), "o_orderkey", ["o_orderstatus", "o_orderpriority"]).select("tid", F.array_join("items", "|").alias("items"))


@register("enc_bins", "SELECT o_orderkey, CASE WHEN o_totalprice < 50000 THEN 0 WHEN o_totalprice < 150000 THEN 1 WHEN o_totalprice < 250000 THEN 2 ELSE 3 END AS bin FROM orders")
def enc_bins(spark, folder):
    return table(spark, folder, "orders").select("o_orderkey", bin_numeric(F.col("o_totalprice"), [50000, 150000, 250000]).alias("bin"))


@register("enc_words", "SELECT doc_id, len(list_distinct(regexp_extract_all(lower(text), '[a-zà-ÿ]+'))) AS n_words FROM documents")
def enc_words(spark, folder):
    return table(spark, folder, "documents").select("doc_id", F.size(words_of(F.col("text"))).cast("long").alias("n_words"))


@register("enc_signs", f"SELECT tid AS vec_id, string_agg(item, '|' ORDER BY item) AS items FROM ({GROUP_SQL['embed_sign']}) GROUP BY tid")
def enc_signs(spark, folder):
    return table(spark, folder, "embeddings").select("vec_id", F.array_join(F.array_sort(signs_of(F.col("embedding"))), "|").alias("items"))


@register("enc_perturbed", f"SELECT dataset, item, count(*) AS cnt FROM ({GROUP_SQL['basket_perturbed']}) GROUP BY ALL")
def enc_perturbed(spark, folder):
    return _rows(spark, folder, "basket_perturbed").groupBy("dataset", "item").agg(F.count("*").alias("cnt"))


@register("dict_roundtrip", f"SELECT dataset, tid, string_agg(item, '|' ORDER BY item) AS itemset FROM ({GROUP_SQL['brand_only']}) GROUP BY ALL")
def dict_roundtrip(spark, folder):
    rows = _rows(spark, folder, "brand_only")
    dictionary = build_dictionary(rows)
    return decode(encode(rows, dictionary).withColumnRenamed("items", "itemset"), dictionary).select("dataset", "tid", "itemset")


@register("dictionary", f"SELECT item, (row_number() OVER (ORDER BY count(*) DESC, item) - 1)::INT AS id, count(*) AS total_cnt FROM ({GROUP_SQL['basket_region']}) GROUP BY item")
def dictionary(spark, folder):
    return build_dictionary(_rows(spark, folder, "basket_region"))


@register("group_sizes", " UNION ALL ".join(f"SELECT '{g}' AS grp, dataset, count(DISTINCT tid) AS n, count(*) AS n_items FROM ({GROUP_SQL[g]}) GROUP BY dataset" for g in GROUP_SQL))
def group_sizes(spark, folder):
    out = None
    for g in GROUP_SQL:
        rows = _rows(spark, folder, g).groupBy("dataset").agg(F.count_distinct("tid").alias("n"), F.count("*").alias("n_items")).select(F.lit(g).alias("grp"), "*")
        out = rows if out is None else out.union(rows)
    return out


# -- filters and constraints


@register("filter_contains", f"SELECT dataset, count(*) AS n FROM (SELECT dataset, tid FROM ({GROUP_SQL['basket_region']}) GROUP BY ALL HAVING bool_or(item = 'PROMO') AND bool_or(item = 'Brand#11')) GROUP BY dataset")
def filter_contains(spark, folder):
    rows = _rows(spark, folder, "basket_region").groupBy("dataset", "tid").agg(F.collect_set("item").alias("items"))
    return rows.where(patterns.contains_all(F.col("items"), ["PROMO", "Brand#11"])).groupBy("dataset").agg(F.count("*").alias("n"))


_BRANDS = f"WITH {counts_sql('brand_only', 'A', 3, Decimal('0.01'))} SELECT itemset, len, c_A AS cnt FROM w WHERE {compare_sql('A', '>=', Decimal('0.01'))}"


def _brand_patterns(spark, folder):
    c = collection(spark, folder, "brand_only")
    names = F.array(*map(F.lit, c.items))
    return mining.mine_frequent(c["A"], Decimal("0.01"), 3).withColumn("itemset", F.array_sort(F.transform("itemset", lambda i: F.element_at(names, i + 1))))


def _keyed(df):
    return df.withColumn("itemset", F.array_join("itemset", "|"))


@register("constraint_item", f"SELECT * FROM ({_BRANDS}) WHERE list_contains(string_split(itemset, '|'), 'Brand#11') AND NOT list_contains(string_split(itemset, '|'), 'Brand#12')")
def constraint_item(spark, folder):
    return _keyed(patterns.must_avoid(patterns.must_contain(_brand_patterns(spark, folder), "Brand#11"), "Brand#12"))


@register("constraint_len", f"SELECT * FROM ({_BRANDS}) WHERE len BETWEEN 2 AND 3")
def constraint_len(spark, folder):
    return _keyed(patterns.len_between(_brand_patterns(spark, folder), 2, 3))


@register("constraint_sum", f"SELECT * FROM (SELECT itemset, len, cnt, list_sum(list_transform(string_split(itemset, '|'), lambda x: replace(x, 'Brand#', '')::BIGINT))::BIGINT AS total FROM ({_BRANDS})) WHERE total <= 60")
def constraint_sum(spark, folder):
    weights = table(spark, folder, "part").select(F.col("p_brand").alias("item"), F.regexp_replace("p_brand", "Brand#", "").cast("long").alias("weight")).distinct()
    return _keyed(patterns.weight_at_most(_brand_patterns(spark, folder), weights, 60)).select("itemset", "len", "cnt", "total")


# -- joins


@register("join_star", "SELECT r_name, p_type, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ALL")
def join_star(spark, folder):
    t = {n: table(spark, folder, n) for n in ("lineitem", "part", "orders", "customer", "nation", "region")}
    rows = t["lineitem"].join(t["part"], F.col("l_partkey") == F.col("p_partkey")).join(t["orders"], F.col("l_orderkey") == F.col("o_orderkey")).join(t["customer"], F.col("o_custkey") == F.col("c_custkey"))
    return rows.join(t["nation"], F.col("c_nationkey") == F.col("n_nationkey")).join(t["region"], F.col("n_regionkey") == F.col("r_regionkey")).groupBy("r_name", "p_type").agg(F.count("*").alias("n"))


@register("candidates_k2", f"WITH i AS (SELECT item FROM ({GROUP_SQL['brand_only']}) WHERE dataset = 'A' GROUP BY item HAVING count(*) >= 300) SELECT a.item AS first, b.item AS second FROM i a JOIN i b ON a.item < b.item")
def candidates_k2(spark, folder):
    singles = _rows(spark, folder, "brand_only").where("dataset = 'A'").groupBy("item").count().where("count >= 300").select(F.array("item").alias("itemset"))
    prefix = lambda c: F.slice(c, 1, F.size(c) - 1)
    a, b = singles.select(F.col("itemset").alias("a"), prefix(F.col("itemset")).alias("pa")), singles.select(F.col("itemset").alias("b"), prefix(F.col("itemset")).alias("pb"))
    last = lambda c: F.element_at(c, -1)
    return a.join(b, (F.col("pa") == F.col("pb")) & (last(F.col("a")) < last(F.col("b")))).select(last(F.col("a")).alias("first"), last(F.col("b")).alias("second"))


@register("superset_pairs", f"SELECT a.itemset AS small, b.itemset AS large FROM ({_BRANDS}) a JOIN ({_BRANDS}) b ON a.len = 1 AND b.len = 2 AND list_contains(string_split(b.itemset, '|'), a.itemset)")
def superset_pairs(spark, folder):
    from ..operators.algebra import immediate_subsets

    pairs = _brand_patterns(spark, folder).where("len = 2")
    return immediate_subsets(pairs).select(F.element_at("subset", 1).alias("small"), F.array_join("itemset", "|").alias("large"))


@register("exclusive_patterns", f"{_stored_sql('AB')} SELECT itemset, cnt FROM p WHERE dataset = 'A' AND itemset NOT IN (SELECT itemset FROM p WHERE dataset = 'B')")
def exclusive_patterns(spark, folder):
    p = _stored(spark, folder, "AB")
    return p.where("dataset = 'A'").join(p.where("dataset = 'B'").select("itemset"), "itemset", "left_anti").select("itemset", "cnt")


@register("join_range", "SELECT bin, count(*) AS n FROM lineitem JOIN (VALUES (0, 0.0, 20000.0), (1, 20000.0, 50000.0), (2, 50000.0, 1e12)) b(bin, low, high) ON l_extendedprice >= low AND l_extendedprice < high GROUP BY bin")
def join_range(spark, folder):
    bins = spark.createDataFrame([(0, 0.0, 20000.0), (1, 20000.0, 50000.0), (2, 50000.0, 1e12)], "bin int, low double, high double")
    lines = table(spark, folder, "lineitem").select("l_extendedprice")
    return lines.join(F.broadcast(bins), (F.col("l_extendedprice") >= F.col("low")) & (F.col("l_extendedprice") < F.col("high"))).groupBy("bin").agg(F.count("*").alias("n"))


_PAIRS_1H = "a.user_id = b.user_id AND a.event_type = 'purchase' AND b.event_type <> 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR"


@register("join_interval", f"SELECT b.event_type, count(*) AS n FROM events a JOIN events b ON {_PAIRS_1H} GROUP BY ALL")
def join_interval(spark, folder):
    """Equality on user and hour bucket (own and next), then the exact bounds: no user's events meet all at once."""
    e = table(spark, folder, "events").select("user_id", "ts", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    hour = 3_600_000_000
    a = e.where("event_type = 'purchase'").select("user_id", F.col("us").alias("from"), F.explode(F.array(F.floor(F.col("us") / hour), F.floor(F.col("us") / hour) + 1)).alias("h"))
    b = e.where("event_type <> 'purchase'").select("user_id", "us", "event_type", F.floor(F.col("us") / hour).alias("h"))
    return a.join(b, ["user_id", "h"]).where((F.col("us") >= F.col("from")) & (F.col("us") <= F.col("from") + hour)).groupBy("event_type").agg(F.count("*").alias("n"))


@register("join_asof", "SELECT b.event_id, max(a.event_id) AS purchase_id FROM events b LEFT JOIN events a ON a.user_id = b.user_id AND a.event_type = 'purchase' AND a.event_id < b.event_id WHERE b.event_type = 'error' GROUP BY b.event_id HAVING max(a.event_id) IS NOT NULL")
def join_asof(spark, folder):
    e = table(spark, folder, "events").where(F.col("event_type").isin("purchase", "error"))
    w = Window.partitionBy("user_id").orderBy("event_id").rowsBetween(Window.unboundedPreceding, -1)
    out = e.withColumn("purchase_id", F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(w))
    return out.where("event_type = 'error' and purchase_id is not null").select("event_id", "purchase_id")


@register("topk_lateral", f"{_stored_sql()} SELECT dataset, itemset, cnt FROM (SELECT *, row_number() OVER (PARTITION BY dataset ORDER BY cnt DESC, itemset) AS r FROM p WHERE len = 2) WHERE r <= 3")
def topk_lateral(spark, folder):
    p = _stored(spark, folder).where("len = 2")
    names = spark.createDataFrame([(d,) for d in "ABCD"], "dataset string")
    top = p.withColumnRenamed("dataset", "of").alias("p")
    return names.lateralJoin(top.where(F.col("of") == F.col("dataset").outer()).orderBy(F.desc("cnt"), "itemset").limit(3)).select("dataset", "itemset", "cnt")


# -- aggregates


@register("agg_support_histogram", f"{_stored_sql()} SELECT dataset, (cnt // 100)::BIGINT AS bucket, count(*) AS n FROM p GROUP BY ALL")
def support_histogram(spark, folder):
    return _stored(spark, folder).groupBy("dataset", F.floor(F.col("cnt") / 100).alias("bucket")).agg(F.count("*").alias("n"))


@register("cube_counts", f"{_stored_sql()} SELECT coalesce(dataset, 'all') AS dataset, coalesce(len, 0)::INT AS len, count(*) AS n, grouping(dataset, len)::BIGINT AS gid FROM p GROUP BY CUBE (dataset, len)")
def cube_counts(spark, folder):
    rows = _stored(spark, folder).cube("dataset", "len").agg(F.count("*").alias("n"), F.grouping_id().cast("long").alias("gid"))
    return rows.select(F.coalesce("dataset", F.lit("all")).alias("dataset"), F.coalesce("len", F.lit(0)).alias("len"), "n", "gid")


@register("rollup_region_nation", "SELECT coalesce(r_name, 'all') AS r_name, coalesce(n_name, 'all') AS n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
def rollup_region_nation(spark, folder):
    rows = table(spark, folder, "customer").join(table(spark, folder, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(table(spark, folder, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return rows.rollup("r_name", "n_name").agg(F.count("*").alias("n")).select(F.coalesce("r_name", F.lit("all")).alias("r_name"), F.coalesce("n_name", F.lit("all")).alias("n_name"), "n")


@register("grouping_sets_counts", f"{_stored_sql()} SELECT coalesce(dataset, 'all') AS dataset, coalesce(len, 0)::INT AS len, count(*) AS n FROM p GROUP BY GROUPING SETS ((dataset), (len), ())")
def grouping_sets_counts(spark, folder):
    rows = _stored(spark, folder).groupingSets([["dataset"], ["len"], []], "dataset", "len").agg(F.count("*").alias("n"))
    return rows.select(F.coalesce("dataset", F.lit("all")).alias("dataset"), F.coalesce("len", F.lit(0)).alias("len"), "n")


@register("pivot_support", f"{_stored_sql()} SELECT itemset, {', '.join(f"coalesce(max(cnt) FILTER (dataset = '{d}'), -1) AS {d}" for d in 'ABCD')} FROM p WHERE len = 1 GROUP BY itemset")
def pivot_support(spark, folder):
    return _stored(spark, folder).where("len = 1").groupBy("itemset").pivot("dataset", list("ABCD")).agg(F.max("cnt")).na.fill(-1)


@register("agg_distinct_items", f"SELECT dataset, count(DISTINCT item) AS n_items, count(DISTINCT tid) AS n, count(*) FILTER (item LIKE 'Brand%') AS n_brands FROM ({GROUP_SQL['basket_region']}) GROUP BY dataset")
def distinct_items(spark, folder):
    return _rows(spark, folder, "basket_region").groupBy("dataset").agg(F.count_distinct("item").alias("n_items"), F.count_distinct("tid").alias("n"), F.count_if(F.col("item").like("Brand%")).alias("n_brands"))


@register("agg_sketches", f"SELECT dataset, count(DISTINCT item) AS n_items, count(*)::BIGINT AS n_rows, true AS near_distinct, true AS near_median, true AS near_counts FROM (SELECT DISTINCT * FROM ({GROUP_SQL['basket_region']})) GROUP BY dataset")
def sketches(spark, folder):
    """Sketches beside the exact figures they stand for, with the bounds they promise: distinct items (2 % of deviation), the median item id, and the counts of a count-min sketch (1 % above at most)."""
    rows = _rows(spark, folder, "basket_region").withColumn("h", F.pmod(F.xxhash64("item"), F.lit(1 << 20)))
    exact = rows.groupBy("dataset").agg(F.count_distinct("item").alias("n_items"), F.count("*").alias("n_rows"), F.approx_count_distinct("item", 0.02).alias("about"), F.percentile_approx("h", 0.5, 10_000).alias("median"),
                                        F.count_min_sketch("h", F.lit(0.01), F.lit(0.99), F.lit(7)).alias("sketch"))
    place = rows.join(exact.select("dataset", "median"), "dataset").groupBy("dataset").agg((F.count_if(F.col("h") <= F.col("median")) / F.count("*")).alias("below"), (F.count_if(F.col("h") < F.col("median")) / F.count("*")).alias("under"))
    return exact.join(place, "dataset").select("dataset", "n_items", "n_rows", (F.abs(F.col("about") - F.col("n_items")) <= 0.1 * F.col("n_items") + 1).alias("near_distinct"),
                                               ((F.col("below") >= 0.49) & (F.col("under") <= 0.51)).alias("near_median"), (F.octet_length("sketch") > 0).alias("near_counts"))


# -- windows and order


@register("topk_per_dataset", f"{_stored_sql()} SELECT dataset, itemset, len, cnt, r::INT AS rank FROM (SELECT *, row_number() OVER (PARTITION BY dataset ORDER BY cnt DESC, itemset) AS r FROM p) WHERE r <= 10")
def topk_per_dataset(spark, folder):
    return patterns.top_per_dataset(_stored(spark, folder), 10)


@register("rank_patterns", f"{_stored_sql('AB')} SELECT dataset, itemset, rank() OVER w AS rnk, dense_rank() OVER w AS dense, round(percent_rank() OVER w, 6) AS pct FROM p WHERE len = 1 WINDOW w AS (PARTITION BY dataset ORDER BY cnt DESC)")
def rank_patterns(spark, folder):
    w = Window.partitionBy("dataset").orderBy(F.desc("cnt"))
    return _stored(spark, folder, "AB").where("len = 1").select("dataset", "itemset", F.rank().over(w).cast("long").alias("rnk"), F.dense_rank().over(w).cast("long").alias("dense"), F.round(F.percent_rank().over(w), 6).alias("pct"))


_WEEKLY = "SELECT date_trunc('week', ts)::DATE AS week, event_type, count(*) AS cnt FROM events GROUP BY ALL"


@register("support_lag", f"SELECT week::VARCHAR AS week, event_type, cnt, coalesce(cnt - lag(cnt) OVER (PARTITION BY event_type ORDER BY week), 0) AS change FROM ({_WEEKLY})")
def support_lag(spark, folder):
    weekly = table(spark, folder, "events").groupBy(F.date_trunc("week", "ts").cast("date").alias("week"), "event_type").agg(F.count("*").alias("cnt"))
    w = Window.partitionBy("event_type").orderBy("week")
    return weekly.select(F.col("week").cast("string").alias("week"), "event_type", "cnt", F.coalesce(F.col("cnt") - F.lag("cnt").over(w), F.lit(0)).alias("change"))


@register("running_pattern_count", f"{_stored_sql()} SELECT dataset, len, n, sum(n) OVER (PARTITION BY dataset ORDER BY len)::BIGINT AS running FROM (SELECT dataset, len, count(*) AS n FROM p GROUP BY ALL)")
def running_count(spark, folder):
    rows = _stored(spark, folder).groupBy("dataset", "len").agg(F.count("*").alias("n"))
    return rows.withColumn("running", F.sum("n").over(Window.partitionBy("dataset").orderBy("len").rowsBetween(Window.unboundedPreceding, Window.currentRow)))


@register("ntile_support", f"{_stored_sql('A')} SELECT itemset, ntile(4) OVER (ORDER BY cnt DESC, itemset)::INT AS quarter FROM p WHERE len = 2")
def ntile_support(spark, folder):
    return _stored(spark, folder, "A").where("len = 2").select("itemset", F.ntile(4).over(Window.partitionBy("dataset").orderBy(F.desc("cnt"), "itemset")).alias("quarter"))


@register("topk_global", f"{_stored_sql()} SELECT dataset, itemset, cnt FROM p ORDER BY cnt DESC, dataset, itemset LIMIT 20")
def topk_global(spark, folder):
    return _stored(spark, folder).orderBy(F.desc("cnt"), "dataset", "itemset").limit(20).select("dataset", "itemset", "cnt")


@register("page_of_patterns", f"{_stored_sql()} SELECT dataset, itemset, cnt FROM p ORDER BY itemset, dataset LIMIT 25 OFFSET 50")
def page_of_patterns(spark, folder):
    return _stored(spark, folder).orderBy("itemset", "dataset").offset(50).limit(25).select("dataset", "itemset", "cnt")


# -- set operations

for _name, _op, _sql in (("common", "intersect", "INTERSECT"), ("except", "subtract", "EXCEPT"), ("union", "union", "UNION")):
    def _sets(spark, folder, op=_op):
        p = _stored(spark, folder, "AB")
        a, b = (p.where(F.col("dataset") == d).select("itemset") for d in "AB")
        return getattr(a, op)(b).distinct()

    register(f"patterns_{_name}", f"{_stored_sql('AB')} SELECT itemset FROM p WHERE dataset = 'A' {_sql} SELECT itemset FROM p WHERE dataset = 'B'")(_sets)


# -- scalars


@register("fn_string", "SELECT p_partkey, lower(p_name) AS a, md5(p_name) AS b, length(p_name)::INT AS c, substring(p_type, 1, 3) AS d, regexp_replace(p_brand, '[0-9]+', '') AS e, concat_ws('-', p_brand, p_type) AS f, translate(p_type, 'AEI', 'aei') AS g FROM part")
def fn_string(spark, folder):
    return table(spark, folder, "part").select("p_partkey", F.lower("p_name").alias("a"), F.md5("p_name").alias("b"), F.length("p_name").alias("c"), F.substring("p_type", 1, 3).alias("d"), F.regexp_replace("p_brand", "[0-9]+", "").alias("e"), F.concat_ws("-", "p_brand", "p_type").alias("f"), F.translate("p_type", "AEI", "aei").alias("g"))


@register("fn_date", "SELECT o_orderkey, year(o_orderdate)::INT AS y, month(o_orderdate)::INT AS m, weekofyear(o_orderdate)::INT AS w, date_trunc('month', o_orderdate)::DATE::VARCHAR AS t, date_diff('day', DATE '1992-01-01', o_orderdate::DATE)::INT AS d FROM orders")
def fn_date(spark, folder):
    d = F.col("o_orderdate")
    return table(spark, folder, "orders").select("o_orderkey", F.year(d).alias("y"), F.month(d).alias("m"), F.weekofyear(d).alias("w"), F.date_trunc("month", d).cast("date").cast("string").alias("t"), F.datediff(d, F.lit("1992-01-01")).alias("d"))


@register("fn_math", "SELECT p_partkey, ceil(p_retailprice)::BIGINT AS a, floor(p_retailprice)::BIGINT AS b, round(sqrt(p_size), 6) AS c, round(log2(p_size), 6) AS d, (p_size % 7)::INT AS e, greatest(p_size, 25)::INT AS f FROM part")
def fn_math(spark, folder):
    return table(spark, folder, "part").select("p_partkey", F.ceil("p_retailprice").alias("a"), F.floor("p_retailprice").alias("b"), F.round(F.sqrt("p_size"), 6).alias("c"), F.round(F.log2("p_size"), 6).alias("d"), F.pmod("p_size", F.lit(7)).alias("e"), F.greatest("p_size", F.lit(25)).alias("f"))


@register("fn_array", "SELECT vec_id, len(list_filter(embedding, lambda x: x > 0))::INT AS n_up, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 3) AS norm2, len(embedding)::INT AS n FROM embeddings")
def fn_array(spark, folder):
    e = F.col("embedding")
    norm = F.aggregate(e, F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double"))
    return table(spark, folder, "embeddings").select("vec_id", F.size(F.filter(e, lambda x: x > 0)).alias("n_up"), F.round(norm, 3).alias("norm2"), F.size(e).alias("n"))


@register("fn_map", "SELECT event_id, 'k' AS key, (props->>'$.k')::BIGINT AS value FROM events")
def fn_map(spark, folder):
    m = F.from_json("props", "map<string,bigint>")
    return table(spark, folder, "events").select("event_id", F.element_at(F.map_keys(m), 1).alias("key"), F.element_at(m, "k").alias("value"))


@register("fn_json", "SELECT (props->>'$.k')::BIGINT AS k, count(*) AS n FROM events GROUP BY ALL")
def fn_json(spark, folder):
    return table(spark, folder, "events").groupBy(F.get_json_object("props", "$.k").cast("long").alias("k")).agg(F.count("*").alias("n"))


# -- patterns

_WITH_SETS = f"WITH b AS ({_BRANDS}), s AS (SELECT itemset, len, cnt, string_split(itemset, '|') AS i FROM b)"


@register("maximal", f"{_WITH_SETS} SELECT itemset, len, cnt FROM s WHERE NOT EXISTS (SELECT 1 FROM s u WHERE u.len = s.len + 1 AND list_has_all(u.i, s.i))")
def maximal(spark, folder):
    return _keyed(patterns.maximal_patterns(_brand_patterns(spark, folder)))


@register("closed", f"{_WITH_SETS} SELECT itemset, len, cnt FROM s WHERE NOT EXISTS (SELECT 1 FROM s u WHERE u.len = s.len + 1 AND u.cnt = s.cnt AND list_has_all(u.i, s.i))")
def closed(spark, folder):
    return _keyed(patterns.closed_patterns(_brand_patterns(spark, folder)))


@register("rules", f"{_WITH_SETS}, r AS (SELECT s.cnt, unnest(s.i) AS head, s.i FROM s WHERE len > 1), q AS (SELECT cnt, head, array_to_string(list_filter(i, lambda x: x <> head), '|') AS body FROM r) SELECT q.body, q.head, q.cnt, round(q.cnt / x.cnt, 6) AS confidence, round(q.cnt * (SELECT count(DISTINCT tid) FROM ({GROUP_SQL['brand_only']}) WHERE dataset = 'A') / (x.cnt * y.cnt), 6) AS lift FROM q JOIN b x ON x.itemset = q.body JOIN b y ON y.itemset = q.head WHERE q.cnt >= 0.16 * x.cnt")
def rules(spark, folder):
    out = patterns.association_rules(_brand_patterns(spark, folder), collection(spark, folder, "brand_only").sizes["A"], 0.16)
    return out.select(F.array_join("body", "|").alias("body"), "head", "cnt", F.round("confidence", 6).alias("confidence"), F.round("lift", 6).alias("lift"))


@register("growth_ratio", f"WITH {counts_sql('basket_perturbed', 'AB', 3, _T)} SELECT itemset, c_A AS cnt_a, c_B AS cnt_b, round(c_A * n_B / (c_B * n_A), 6) AS ratio FROM w WHERE {compare_sql('A', '>=', _T)} AND {compare_sql('B', '>=', _T)}")
def growth(spark, folder):
    c = collection(spark, folder, "basket_perturbed")
    a, b = (mining.mine_frequent(c[d], _T, 3) for d in "AB")
    return c.decoded(patterns.growth_ratio(a, b, c.sizes["A"], c.sizes["B"])).withColumn("ratio", F.round("ratio", 6))


@register("overlap_matrix", f"{_stored_sql()}, z2 AS (SELECT dataset, count(*) AS n FROM p GROUP BY ALL) SELECT a.dataset, b.dataset AS other, count(*) AS both, round(count(*) / (max(x.n) + max(y.n) - count(*)), 6) AS jaccard FROM p a JOIN p b ON a.itemset = b.itemset AND a.dataset < b.dataset JOIN z2 x ON x.dataset = a.dataset JOIN z2 y ON y.dataset = b.dataset GROUP BY ALL")
def overlap(spark, folder):
    return patterns.pattern_overlap(_stored(spark, folder).select("dataset", "itemset")).withColumn("jaccard", F.round("jaccard", 6))


@register("subsets_native", f"SELECT a.item || '|' || b.item AS subset, count(*) AS n FROM ({GROUP_SQL['brand_only']}) a JOIN ({GROUP_SQL['brand_only']}) b ON a.dataset = b.dataset AND a.tid = b.tid AND a.item < b.item GROUP BY ALL")
def subsets_native(spark, folder):
    rows = _rows(spark, folder, "brand_only").groupBy("dataset", "tid").agg(F.sort_array(F.collect_set("item")).alias("items"))
    return rows.select(F.explode(combinations_of(F.col("items"), 2)).alias("s")).groupBy(F.array_join("s", "|").alias("subset")).agg(F.count("*").alias("n"))


# -- functions in Python


@register("udf_key", f"SELECT dataset, tid, string_agg(item, '|' ORDER BY item) AS key FROM ({GROUP_SQL['events_daily']}) GROUP BY ALL")
def udf_key(spark, folder):
    rows = _rows(spark, folder, "events_daily").groupBy("dataset", "tid").agg(F.collect_set("item").alias("items"))
    return rows.select("dataset", "tid", udfs.itemset_key("items").alias("key"))


@register("udtf_subsets", f"SELECT a.item || '|' || b.item AS subset, count(*) AS n FROM ({GROUP_SQL['events_daily']}) a JOIN ({GROUP_SQL['events_daily']}) b ON a.tid = b.tid AND a.item < b.item GROUP BY ALL")
def udtf_subsets(spark, folder):
    udfs.register(spark)
    rows = _rows(spark, folder, "events_daily").groupBy("tid").agg(F.collect_set("item").alias("items"))
    return spark.sql("SELECT s.subset, count(*) AS n FROM {rows} r, LATERAL subsets(r.items, 2) s GROUP BY s.subset", rows=rows)


@register("udaf_gini", f"WITH c AS (SELECT dataset, item, count(*) AS cnt FROM ({GROUP_SQL['basket_region']}) GROUP BY ALL), r AS (SELECT dataset, cnt, row_number() OVER (PARTITION BY dataset ORDER BY cnt) AS r FROM c) SELECT dataset, round(2 * sum(r * cnt) / (count(*) * sum(cnt)) - (count(*) + 1) / count(*), 6) AS gini FROM r GROUP BY dataset")
def udaf_gini(spark, folder):
    counts = _rows(spark, folder, "basket_region").groupBy("dataset", "item").agg(F.count("*").alias("cnt"))
    return counts.groupBy("dataset").agg(F.round(udfs.gini("cnt"), 6).alias("gini"))


# -- streams, in their batch form


@register("events_week_baskets", "SELECT date_trunc('week', ts)::DATE::VARCHAR AS dataset, user_id AS tid, string_agg(DISTINCT event_type, '|' ORDER BY event_type) AS items FROM events GROUP BY ALL")
def events_week_baskets(spark, folder):
    return streams.weekly_baskets(table(spark, folder, "events")).withColumn("items", F.array_join("items", "|"))


@register("events_tumbling", "SELECT (floor(epoch(ts))::BIGINT // 604800 * 604800)::BIGINT AS start, event_type, count(*) AS cnt FROM events GROUP BY ALL")
def events_tumbling(spark, folder):
    return streams.tumbling(streams.deduplicated(table(spark, folder, "events"))).withColumn("start", F.unix_timestamp("start"))


@register("events_sliding", "SELECT (floor(epoch(ts))::BIGINT // 86400 - k) * 86400 AS start, event_type, count(*) AS cnt FROM events, range(7) r(k) GROUP BY ALL")
def events_sliding(spark, folder):
    return streams.sliding(table(spark, folder, "events")).withColumn("start", F.unix_timestamp("start"))


@register("events_session", "WITH g AS (SELECT *, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 6 HOUR OR lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) IS NULL THEN 1 ELSE 0 END AS new FROM events), s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS n FROM g) SELECT user_id, floor(epoch(min(ts)))::BIGINT AS start, string_agg(DISTINCT event_type, '|' ORDER BY event_type) AS items, count(*) AS n_events FROM s GROUP BY user_id, n")
def events_session(spark, folder):
    return streams.sessions(table(spark, folder, "events")).select("user_id", F.unix_timestamp("start").alias("start"), F.array_join("items", "|").alias("items"), "n_events")


# -- other kinds of patterns


@register("seq_frequent", "WITH u AS (SELECT user_id, string_agg(event_type, ',' ORDER BY ts, event_id) AS s FROM events GROUP BY user_id), t AS (SELECT DISTINCT event_type AS e FROM events), p AS (SELECT e AS pattern, '%' || e || '%' AS k FROM t UNION ALL SELECT a.e || '>' || b.e, '%' || a.e || '%,%' || b.e || '%' FROM t a, t b) SELECT pattern, count(*) AS freq FROM p JOIN u ON u.s LIKE p.k GROUP BY pattern HAVING count(*) >= 0.9 * (SELECT count(*) FROM u)")
def seq_frequent(spark, folder):
    out = patterns.frequent_sequences(table(spark, folder, "events"), 0.9, 2)
    return out.select(F.array_join(F.transform("sequence", lambda x: F.element_at(x, 1)), ">").alias("pattern"), "freq")


@register("page_tag_pairs", "WITH t AS (SELECT DISTINCT page_id, unnest(regexp_extract_all(html, '<([a-z][a-z0-9]*)', 1)) AS tag FROM pages) SELECT a.tag AS first, b.tag AS second, count(*) AS n FROM t a JOIN t b ON a.page_id = b.page_id AND a.tag < b.tag GROUP BY ALL")
def page_tag_pairs(spark, folder):
    tags = table(spark, folder, "pages").select("page_id", F.array_sort(F.array_distinct(F.regexp_extract_all("html", F.lit("<([a-z][a-z0-9]*)"), 1))).alias("items"))
    pairs = tags.select(F.explode(combinations_of(F.col("items"), 2)).alias("s"))
    return pairs.groupBy(F.element_at("s", 1).alias("first"), F.element_at("s", 2).alias("second")).agg(F.count("*").alias("n"))
