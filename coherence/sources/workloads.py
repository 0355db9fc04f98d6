"""Given tables as matrices; sums are of integers, so every engine agrees to the bit."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .. import store
from ..matrix import CellMatrix
from .io import load


def cents(col: str):
    return F.round(F.col(col) * 100).cast("long")


def _mean(rows: DataFrame, value) -> DataFrame:
    """Floor of the mean of an integer value per cell."""
    return rows.groupBy("obj", "attr").agg(F.expr("sum(w) div count(*)").alias("v")) if value is None else _mean(rows.withColumn("w", value), None)


def supplier_quarter(spark, sf):
    rows = load(spark, sf, "lineitem").select(
        F.col("l_suppkey").alias("obj"), ((F.year("l_shipdate") - 1995) * 4 + F.quarter("l_shipdate") - 1).alias("attr"), cents("l_quantity").alias("w"))
    return CellMatrix.of(_mean(rows, None), scale=100)


def nation_year(spark, sf):
    lines = load(spark, sf, "lineitem").select("l_suppkey", (F.year("l_shipdate") - 1995).alias("attr"), cents("l_extendedprice").alias("w"))
    rows = lines.join(load(spark, sf, "supplier").select("s_suppkey", "s_nationkey"), F.col("l_suppkey") == F.col("s_suppkey"))
    sums = rows.groupBy(F.col("s_nationkey").alias("obj"), "attr").agg(F.sum("w").alias("w"))
    return CellMatrix.of(sums.select("obj", "attr", F.floor(F.ln(F.col("w") / 100) * 10000).alias("v")), scale=10_000)


def user_type(spark, sf):
    events = load(spark, sf, "events")
    names = events.select("event_type").distinct().withColumn("attr", F.expr("row_number() over (order by event_type) - 1"))
    rows = events.join(F.broadcast(names), "event_type").select(F.col("user_id").alias("obj"), "attr", cents("value").alias("w"))
    return CellMatrix.of(_mean(rows, None), scale=100)


def user_day(spark, sf):
    rows = load(spark, sf, "events").groupBy(F.col("user_id").alias("obj"), (F.dayofmonth("ts") - 1).alias("attr")).agg(F.count("*").alias("v"))
    return CellMatrix.of(rows)


def _brand_ids(spark, sf):
    return load(spark, sf, "part").select("p_brand").distinct().withColumn("bid", F.expr("row_number() over (order by p_brand) - 1"))


def customer_brand(spark, sf):
    lines = load(spark, sf, "lineitem").select("l_orderkey", "l_partkey", cents("l_quantity").alias("w"))
    orders = load(spark, sf, "orders").select("o_orderkey", "o_custkey")
    part = load(spark, sf, "part").select("p_partkey", "p_brand").join(F.broadcast(_brand_ids(spark, sf)), "p_brand").select("p_partkey", "bid")
    rows = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(part, F.col("l_partkey") == F.col("p_partkey"))
    return CellMatrix.of(_mean(rows.select(F.col("o_custkey").alias("obj"), F.col("bid").alias("attr"), "w"), None), scale=100)


def customer_part(spark, sf):
    lines = load(spark, sf, "lineitem").select("l_orderkey", F.col("l_partkey").alias("attr"), cents("l_quantity").alias("w"))
    orders = load(spark, sf, "orders").select("o_orderkey", F.col("o_custkey").alias("obj"))
    return CellMatrix.of(_mean(lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")), None), scale=100)


def vector_dim(spark, sf):
    rows = load(spark, sf, "embeddings").select(F.col("vec_id").alias("obj"), F.posexplode("embedding").alias("attr", "e"))
    return CellMatrix.of(rows.select("obj", "attr", F.floor(F.col("e").cast("double") * 10000).alias("v")), scale=10_000)


FLAGS = ("AF", "AO", "NF", "NO", "RF", "RO")


def brand_flag(spark, sf):
    lines = load(spark, sf, "lineitem").select("l_partkey", F.concat("l_returnflag", "l_linestatus").alias("flag"), cents("l_quantity").alias("w"))
    part = load(spark, sf, "part").select("p_partkey", "p_brand").join(F.broadcast(_brand_ids(spark, sf)), "p_brand").select("p_partkey", F.col("bid").alias("obj"))
    attr = F.array_position(F.array(*[F.lit(x) for x in FLAGS]), F.col("flag")) - 1
    return CellMatrix.of(_mean(lines.join(part, F.col("l_partkey") == F.col("p_partkey")).select("obj", attr.alias("attr"), "w"), None), scale=100)


def nation_priority(spark, sf):
    orders = load(spark, sf, "orders").select("o_custkey", (F.substring("o_orderpriority", 1, 1).cast("int") - 1).alias("attr"), cents("o_totalprice").alias("w"))
    rows = orders.join(load(spark, sf, "customer").select("c_custkey", F.col("c_nationkey").alias("obj")), F.col("o_custkey") == F.col("c_custkey"))
    return CellMatrix.of(rows.groupBy("obj", "attr").agg(F.expr("sum(w) div (100 * count(*))").alias("v")))


def source_lang(spark, sf):
    docs = load(spark, sf, "documents")
    rows = docs.select(F.regexp_extract("source", r"(\d+)", 1).cast("long").alias("obj"), F.array_position(F.array(*[F.lit(x) for x in ("de", "en", "es", "fr")]), F.col("lang")).alias("p"), F.col("n_chars").alias("w"))
    return CellMatrix.of(_mean(rows.where("p > 0").select("obj", (F.col("p") - 1).alias("attr"), "w"), None))


def doc_letter(spark, sf):
    text = F.lower("text")
    counts = F.array(*[F.struct(F.lit(i).alias("attr"), (F.length(text) - F.length(F.replace(text, F.lit(chr(97 + i)), F.lit("")))).alias("n")) for i in range(26)])
    rows = load(spark, sf, "documents").select(F.col("doc_id").alias("obj"), F.explode(counts).alias("c")).select("obj", "c.attr", "c.n").where("n > 0")
    return CellMatrix.of(rows.select("obj", "attr", F.floor(F.ln("n") * 10000).alias("v")), scale=10_000)


def conv_turn(spark, sf):
    rows = load(spark, sf, "conversations").groupBy(F.col("conv_id").alias("obj"), F.col("turn").alias("attr")).agg(F.sum(F.length("text")).alias("v"))
    return CellMatrix.of(rows)


def dense_ids(rows: DataFrame, key: str) -> DataFrame:
    """``(key, obj)``: the place of every distinct key in order, from 0; ranges of keys are numbered apart and then put after one another."""
    parts = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    keys = store.cut(rows.select(key).distinct().repartitionByRange(parts, key).withColumn("part", F.spark_partition_id()), "keys")
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    # One row a range.
    start = keys.groupBy("part").agg(F.count("*").alias("n")).select("part", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("start"))
    return keys.join(F.broadcast(start), "part").select(key, (F.row_number().over(Window.partitionBy("part").orderBy(key)) - 1 + F.col("start")).alias("obj"))


TAGS = ("p", "a", "div", "li", "h1", "b")


def host_tag(spark, sf):
    host = F.regexp_extract("url", r"^[^/]*//([^/]+)", 1)
    pages = load(spark, sf, "pages").select(host.alias("host"), "html")
    ids = dense_ids(pages, "host")
    opened = F.array(*[F.struct(F.lit(i).alias("attr"), ((F.length("html") - F.length(F.replace("html", F.lit(f"<{t}>"), F.lit("")))) / (len(t) + 2)).cast("long").alias("n")) for i, t in enumerate(TAGS)])
    rows = pages.join(ids, "host").select("obj", F.explode(opened).alias("c")).groupBy("obj", "c.attr").agg(F.sum("c.n").alias("n")).where("n > 0")
    return CellMatrix.of(rows.select("obj", "attr", F.floor(F.ln("n") * 10000).alias("v")), scale=10_000)


MATRICES = {
    "supplier_quarter": supplier_quarter, "nation_year": nation_year, "user_type": user_type, "user_day": user_day, "customer_brand": customer_brand,
    "customer_part": customer_part, "vector_dim": vector_dim, "brand_flag": brand_flag, "nation_priority": nation_priority, "source_lang": source_lang,
    "doc_letter": doc_letter, "conv_turn": conv_turn, "host_tag": host_tag,
}

_MEAN = "CAST(floor(sum({w}) // count(*)) AS BIGINT)"
_CENTS = "CAST(round({c} * 100) AS BIGINT)"


def _sql(obj, attr, value, source, where="", group=True):
    return f"SELECT CAST({obj} AS BIGINT) AS obj, CAST({attr} AS INT) AS attr, CAST({value} AS BIGINT) AS v FROM {source} {where} {'GROUP BY ALL' if group else ''}"


def _cents(c):
    return _CENTS.format(c=c)


_BRANDS = "(SELECT p_partkey, dense_rank() OVER (ORDER BY p_brand) - 1 AS bid FROM part) p"

SQL = {
    "supplier_quarter": _sql("l_suppkey", "(year(l_shipdate) - 1995) * 4 + quarter(l_shipdate) - 1", f"sum({_cents('l_quantity')}) // count(*)", "lineitem"),
    "nation_year": f"SELECT CAST(obj AS BIGINT) AS obj, CAST(attr AS INT) AS attr, CAST(floor(ln(w / 100) * 10000) AS BIGINT) AS v FROM (SELECT s_nationkey AS obj, year(l_shipdate) - 1995 AS attr, sum({_cents('l_extendedprice')}) AS w FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY ALL)",
    "user_type": _sql("user_id", "t", f"sum({_cents('value')}) // count(*)", "(SELECT *, dense_rank() OVER (ORDER BY event_type) - 1 AS t FROM events)"),
    "user_day": _sql("user_id", "day(ts) - 1", "count(*)", "events"),
    "customer_brand": _sql("o_custkey", "bid", f"sum({_cents('l_quantity')}) // count(*)", f"lineitem JOIN orders ON l_orderkey = o_orderkey JOIN {_BRANDS} ON l_partkey = p_partkey"),
    "customer_part": _sql("o_custkey", "l_partkey", f"sum({_cents('l_quantity')}) // count(*)", "lineitem JOIN orders ON l_orderkey = o_orderkey"),
    "vector_dim": _sql("vec_id", "i", "floor(CAST(e AS DOUBLE) * 10000)", "(SELECT vec_id, unnest(embedding) AS e, generate_subscripts(embedding, 1) - 1 AS i FROM embeddings)", group=False),
    "brand_flag": _sql("bid", "list_position(['AF','AO','NF','NO','RF','RO'], l_returnflag || l_linestatus) - 1", f"sum({_cents('l_quantity')}) // count(*)", f"lineitem JOIN {_BRANDS} ON l_partkey = p_partkey"),
    "nation_priority": _sql("c_nationkey", "CAST(left(o_orderpriority, 1) AS INT) - 1", f"sum({_cents('o_totalprice')}) // (100 * count(*))", "orders JOIN customer ON o_custkey = c_custkey"),
    "source_lang": _sql("regexp_extract(source, '([0-9]+)', 1)", "list_position(['de','en','es','fr'], lang) - 1", "sum(n_chars) // count(*)", "documents", "WHERE lang IN ('de','en','es','fr') AND regexp_extract(source, '([0-9]+)', 1) <> ''"),
    "doc_letter": "SELECT doc_id AS obj, CAST(i AS INT) AS attr, CAST(floor(ln(n) * 10000) AS BIGINT) AS v FROM (SELECT doc_id, i, length(lower(text)) - length(replace(lower(text), chr(97 + i::INT), '')) AS n FROM documents, range(26) r(i)) WHERE n > 0",
    "conv_turn": _sql("conv_id", "turn", "sum(length(text))", "conversations", "WHERE conv_id IS NOT NULL AND turn IS NOT NULL"),
    "host_tag": """SELECT CAST(obj AS BIGINT) AS obj, CAST(attr AS INT) AS attr, CAST(floor(ln(n) * 10000) AS BIGINT) AS v FROM (
      SELECT h AS obj, i AS attr, sum((length(html) - length(replace(html, '<' || t || '>', ''))) // (length(t) + 2)) AS n
      FROM (SELECT dense_rank() OVER (ORDER BY regexp_extract(url, '^[^/]*//([^/]+)', 1)) - 1 AS h, html FROM pages),
        (SELECT unnest(['p','a','div','li','h1','b']) AS t, unnest([0,1,2,3,4,5]) AS i) GROUP BY ALL) WHERE n > 0""",
}
