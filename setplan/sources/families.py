"""Transaction datasets cut out of the given tables; each family is a frame (dataset, items) and SQL rows (ds, tid, item)."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from .tables import TOY, load, toy


def by_key(rows: DataFrame, keys: list[str], *items: str) -> DataFrame:
    """(dataset, items) from rows: one transaction per dataset and key, the distinct values of the item columns."""
    sets = [F.collect_set(c) for c in items]
    union = sets[0]
    for s in sets[1:]:
        union = F.array_union(union, s)
    return rows.groupBy("dataset", *keys).agg(F.array_sort(union).alias("items")).where(F.size("items") > 0).select("dataset", "items")


def from_record(rows: DataFrame, attributes: dict[str, Column]) -> DataFrame:
    """One transaction per row, items ``name=value``; no shuffle."""
    items = F.array(*[F.concat(F.lit(f"{name}="), value.cast("string")) for name, value in attributes.items()])
    return rows.select("dataset", F.array_sort(F.filter(items, lambda x: x.isNotNull())).alias("items"))


def from_text(rows: DataFrame, text: str = "text", lengths: tuple[int, int] | None = (2, 12)) -> DataFrame:
    """One transaction per document: its distinct runs of letters a-z, lower-cased; of 2 to 12 letters, or of any length for None."""
    words = F.regexp_extract_all(F.lower(F.coalesce(text, F.lit(""))), F.lit("[a-z]+"), F.lit(0))
    if lengths:
        words = F.filter(words, lambda x: F.length(x).between(*lengths))
    return rows.select("dataset", F.array_sort(F.array_distinct(words)).alias("items")).where(F.size("items") > 0)


def _year(spark, d):
    orders = load(spark, d, "orders").select("o_orderkey", F.year("o_orderdate").alias("y")).where("y between 1995 and 1998")
    lines = load(spark, d, "lineitem").select("l_orderkey", "l_partkey")
    parts = load(spark, d, "part").select("p_partkey", "p_brand", "p_type")
    rows = lines.join(orders, lines.l_orderkey == orders.o_orderkey).join(parts, lines.l_partkey == parts.p_partkey)
    return by_key(rows.withColumn("dataset", F.expr("substring('abcd', y - 1994, 1)")), ["l_orderkey"], "p_brand", "p_type")


def _week(spark, d):
    events = load(spark, d, "events").select("user_id", "event_type", F.datediff("ts", F.lit("2024-01-01").cast("date")).alias("day"), F.hour("ts").alias("hour"), F.get_json_object("props", "$.k").cast("int").alias("k"))
    rows = events.where("day >= 0 and day < 28").select(
        F.expr("substring('abcd', int(day div 7) + 1, 1)").alias("dataset"), (F.col("user_id") * 100 + F.col("day")).alias("tid"), "event_type",
        F.expr("concat('k', cast(k div 10 as string))").alias("k"), F.expr("concat('h', cast(hour div 6 as string))").alias("h"),
    )
    return by_key(rows, ["tid"], "event_type", "k", "h")


def _region(spark, d):
    nation = load(spark, d, "nation").select("n_nationkey", "n_regionkey")
    customer = load(spark, d, "customer").select("c_custkey", "c_nationkey").join(F.broadcast(nation), F.expr("c_nationkey = n_nationkey"))
    orders = load(spark, d, "orders").select("o_orderkey", "o_custkey").join(customer, F.expr("o_custkey = c_custkey"))
    lines = load(spark, d, "lineitem").select("l_orderkey", "l_partkey").join(load(spark, d, "part").select("p_partkey", "p_name"), F.expr("l_partkey = p_partkey"))
    rows = lines.join(orders, lines.l_orderkey == orders.o_orderkey).withColumn("dataset", F.expr("substring('abcde', n_regionkey + 1, 1)"))
    return by_key(rows, ["l_orderkey"], "p_name")


def _segment(spark, d):
    customer = load(spark, d, "customer").select("c_custkey", "c_mktsegment")
    orders = load(spark, d, "orders").select("o_orderkey", "o_custkey").join(customer, F.expr("o_custkey = c_custkey"))
    lines = load(spark, d, "lineitem").select("l_orderkey", "l_partkey").join(load(spark, d, "part").select("p_partkey", "p_name"), F.expr("l_partkey = p_partkey"))
    rows = lines.join(orders, lines.l_orderkey == orders.o_orderkey)
    return by_key(rows.withColumn("dataset", F.lower(F.substring("c_mktsegment", 1, 4))), ["c_custkey"], "p_name")


def _records(spark, d):
    customer = load(spark, d, "customer").select("c_custkey", "c_mktsegment", "c_acctbal")
    orders = load(spark, d, "orders").select("o_orderkey", "o_custkey", "o_orderstatus", "o_orderpriority").join(customer, F.expr("o_custkey = c_custkey"))
    return load(spark, d, "lineitem").join(orders, F.expr("l_orderkey = o_orderkey")).join(load(spark, d, "part").select("p_partkey", "p_type", "p_size"), F.expr("l_partkey = p_partkey"))


def _priority(spark, d):
    rows = _records(spark, d).withColumn("dataset", F.concat(F.lit("p"), F.substring("o_orderpriority", 1, 1)))
    return from_record(rows, {
        "flag": F.col("l_returnflag"), "line": F.col("l_linestatus"), "disc": (F.col("l_discount") > 0.05).cast("int"), "tax": (F.col("l_tax") > 0.04).cast("int"),
        "qty": F.floor(F.col("l_quantity") / 13), "type": F.col("p_type"), "status": F.col("o_orderstatus"), "seg": F.col("c_mktsegment"), "year": F.year("l_shipdate"),
    })


def _skew(spark, d):
    which = F.when((F.col("l_quantity") >= 40) & (F.col("l_discount") >= 0.08), "a").when((F.col("l_returnflag") == "R") & (F.col("l_tax") <= 0.02), "b").when((F.col("p_type").startswith("ECONOMY")) & (F.col("p_size") <= 5), "c").otherwise("d")
    return from_record(_records(spark, d).withColumn("dataset", which), {
        "flag": F.col("l_returnflag"), "line": F.col("l_linestatus"), "disc": F.floor(F.col("l_discount") * 100 / 3), "tax": F.floor(F.col("l_tax") * 100 / 3),
        "qty": F.floor(F.col("l_quantity") / 13), "type": F.col("p_type"), "status": F.col("o_orderstatus"), "seg": F.col("c_mktsegment"),
        "year": F.year("l_shipdate"), "prio": F.col("o_orderpriority"), "size": F.floor(F.col("p_size") / 13), "bal": (F.col("c_acctbal") >= 0).cast("int"),
    })


def _lang(spark, d, lengths=(2, 12)):
    return from_text(load(spark, d, "documents").select(F.col("lang").alias("dataset"), "text"), lengths=lengths)


def perturb(rows: DataFrame, item: str, tid: str, seed: int, variant: int, n_items: int) -> DataFrame:
    """Replace a deterministic share (10 % per variant) of the item numbers."""
    hit = (F.col(tid) * 31 + F.col(item) * 17 + seed * 101) % 100 < 10 * variant
    return rows.withColumn(item, F.when(hit, (F.col(item) * 7 + seed) % n_items).otherwise(F.col(item)))


def _perturbed(spark, d):
    orders = load(spark, d, "orders").select("o_orderkey", "o_custkey", (F.year("o_orderdate") * 4 + F.quarter("o_orderdate")).alias("q"))
    parts = load(spark, d, "part").select("p_partkey", F.explode(F.array("p_brand", "p_type")).alias("name"))
    names = parts.select("name").distinct()
    numbered = names.join(names.select(F.col("name").alias("other")), F.expr("other < name"), "left").groupBy("name").agg(F.count("other").alias("item"))
    lines = load(spark, d, "lineitem").select("l_orderkey", "l_partkey", "l_linenumber")
    rows = lines.join(orders, F.expr("l_orderkey = o_orderkey")).join(parts, F.expr("l_partkey = p_partkey")).join(F.broadcast(numbered), "name")
    shapes = [rows.withColumn("tid", F.col("o_custkey") * 10000 + F.col("q")), rows.withColumn("tid", F.col("l_orderkey")), rows.where("l_linenumber <= 4").withColumn("tid", F.col("l_orderkey"))]
    out = None
    for i, shape in enumerate(shapes):
        for variant in range(3):
            part = perturb(shape.select("tid", "item").distinct(), "item", "tid", 3 * i + variant, variant, 31)
            part = part.select(F.lit("abcdefghi"[3 * i + variant]).alias("dataset"), "tid", F.format_string("i%02d", "item").alias("name"))
            out = part if out is None else out.unionByName(part)
    return by_key(out, ["tid"], "name")


FAMILIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "toy": lambda spark, d: toy(spark), "basket_year": _year, "event_week": _week, "name_region": _region, "segment_names": _segment,
    "record_priority": _priority, "record_skew": _skew, "doc_lang": _lang, "doc_words": lambda spark, d: _lang(spark, d, None), "perturbed_9": _perturbed,
}


def family(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return FAMILIES[name](spark, sf_dir)


#: Item rows of the families in DuckDB: ds, tid, item, without repeats.
ROWS_SQL = {
    "basket_year": """
SELECT DISTINCT substr('abcd', cast(year(o_orderdate) - 1994 AS BIGINT), 1) AS ds, l_orderkey AS tid, unnest([p_brand, p_type]) AS item
FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey WHERE year(o_orderdate) BETWEEN 1995 AND 1998""",
    "event_week": """
SELECT DISTINCT substr('abcd', day // 7 + 1, 1) AS ds, user_id * 100 + day AS tid,
  unnest([event_type, 'k' || cast(cast(json_extract_string(props, '$.k') AS INT) // 10 AS VARCHAR), 'h' || cast(hour(ts) // 6 AS VARCHAR)]) AS item
FROM (SELECT *, date_diff('day', DATE '2024-01-01', cast(ts AS DATE)) AS day FROM events) WHERE day >= 0 AND day < 28""",
    "name_region": """
SELECT DISTINCT substr('abcde', cast(n_regionkey + 1 AS BIGINT), 1) AS ds, l_orderkey AS tid, p_name AS item
FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN part ON l_partkey = p_partkey""",
    "doc_lang": r"""
SELECT DISTINCT lang AS ds, doc_id AS tid, unnest(list_filter(regexp_extract_all(lower(text), '[a-z]+'), lambda x: length(x) BETWEEN 2 AND 12)) AS item FROM documents""",
}
ROWS_SQL["toy"] = "SELECT * FROM (VALUES " + ", ".join(f"('{d}', {i}, '{x}')" for d, lines in TOY.items() for i, line in enumerate(lines) for x in line.split()) + ") AS t(ds, tid, item)"
