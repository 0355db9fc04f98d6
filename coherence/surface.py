"""One query per operator around the methods, and its SQL."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from . import store
from .catalog import _attr_runs_sql, _m, _mine_sql, _obj_members_sql, _text, params
from .functions import udfs
from .operators import runs, wholespace
from .params import MineParams
from .sources import workloads as W
from .sources.io import load
from .streaming import stream

NY = "nation_year"


def _views(spark, sf, *names):
    for n in names:
        load(spark, sf, n).createOrReplaceTempView(n)


def scan_prune(spark, sf):
    return load(spark, sf, "lineitem").where("l_quantity >= 49 and l_returnflag = 'R'").select("l_orderkey", "l_linenumber", "l_quantity")


def array_source(spark, sf):
    """Every position of every vector as a row."""
    return load(spark, sf, "embeddings").select("vec_id", F.posexplode("embedding").alias("pos", "e")).select("vec_id", "pos", F.floor(F.col("e").cast("double") * 10000).alias("v"))


def long_to_wide(spark, sf):
    return W.user_type(spark, sf).cells.groupBy("obj").pivot("attr", [0, 1, 2, 3, 4]).agg(F.first("v")).select("obj", *[F.col(str(i)).alias(f"a{i}") for i in range(5)])


def wide_to_long(spark, sf):
    return long_to_wide(spark, sf).unpivot("obj", [f"a{i}" for i in range(5)], "attr", "v").where("v is not null").select("obj", F.substring("attr", 2, 3).cast("int").alias("attr"), "v")


def project_ticks(spark, sf):
    return load(spark, sf, "orders").select("o_orderkey", F.floor(F.col("o_totalprice") / 10).alias("ticks"), F.when(F.col("o_totalprice") > 200000, "high").otherwise("low").alias("band"))


def filter_predicates(spark, sf):
    x = load(spark, sf, "lineitem").join(load(spark, sf, "part"), F.col("l_partkey") == F.col("p_partkey"))
    return x.where(F.col("l_quantity").between(10, 20) & F.col("l_returnflag").isin("A", "R") & F.col("p_brand").like("Brand#1%") & F.col("p_brand").rlike("[0-9]$") & F.col("l_shipdate").isNotNull() & F.col("l_linestatus").eqNullSafe("F")).select("l_orderkey", "l_linenumber", "p_brand")


def names_join(spark, sf):
    n, r = load(spark, sf, "nation"), load(spark, sf, "region")
    return W.nation_year(spark, sf).cells.join(F.broadcast(n), F.col("obj") == F.col("n_nationkey")).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey")).select("obj", "attr", "v", "n_name", "r_name")


def smj_runs(spark, sf):
    m = W.nation_year(spark, sf)
    r = runs.obj_runs(m, params(NY))
    return r.hint("merge").join(runs.obj_members(m, r), ["a", "b", "run"]).groupBy("a", "b", "run").agg(F.count("*").alias("members"), F.max("n").alias("n"))


def shuffle_hash_join(spark, sf):
    l, o = load(spark, sf, "lineitem").select("l_orderkey", "l_quantity"), load(spark, sf, "orders").select("o_orderkey", "o_custkey")
    return l.join(o.hint("shuffle_hash"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_custkey").agg(F.sum(W.cents("l_quantity")).alias("w"))


def band_pairs(spark, sf):
    """Object pairs within tol on each attribute: neighbouring buckets of width tol joined by key, then the exact test."""
    tol = 3000
    c = W.nation_priority(spark, sf).cells
    left = c.select("attr", F.col("obj").alias("x"), F.col("v").alias("p"), F.floor(F.col("v") / tol).alias("k"))
    right = c.select("attr", F.col("obj").alias("y"), F.col("v").alias("q"), F.explode(F.array(*[F.floor(F.col("v") / tol) + d for d in (-1, 0, 1)])).alias("k"))
    return left.join(right, ["attr", "k"]).where(F.abs(F.col("p") - F.col("q")) <= tol).where("x < y").select("attr", "x", "y")


def asof_value(spark, sf):
    """Latest event value of each user before each day's start."""
    e = load(spark, sf, "events").select("user_id", F.col("ts").cast("timestamp_ntz").alias("t"), W.cents("value").alias("w"), "event_id")
    edges = e.select(F.date_trunc("day", F.col("t").cast("timestamp")).cast("timestamp_ntz").alias("t")).distinct().crossJoin(e.select("user_id").distinct())
    rows = e.select("user_id", "t", F.struct("t", "event_id", "w").alias("last"), F.lit(0).alias("edge")).unionByName(edges.withColumns({"last": F.lit(None).cast("struct<t:timestamp_ntz,event_id:bigint,w:bigint>"), "edge": F.lit(1)}))
    w = Window.partitionBy("user_id").orderBy("t", F.desc("edge"), "last.event_id").rowsBetween(Window.unboundedPreceding, 0)
    return rows.withColumn("seen", F.last("last", ignorenulls=True).over(w)).where("edge = 1 and seen is not null").select("user_id", F.col("t").cast("date").cast("string").alias("day"), F.col("seen.w").alias("w"))


def cross_probe(spark, sf):
    """Spread of every user against every other as the probe."""
    return wholespace.spreads(W.user_type(spark, sf).cells).select(F.col("x").alias("probe"), F.col("y").alias("obj"), "spread")


def semi_survivors(spark, sf):
    a = runs.attr_runs(W.nation_year(spark, sf), params(NY))
    wide = a.where(F.size("attrs") >= 5).select("x", "y")
    return a.join(wide, ["x", "y"], "left_semi").select("x", "y", "run")


def anti_covered(spark, sf):
    a = runs.attr_runs(W.nation_year(spark, sf), params(NY))
    return a.join(a.where(F.size("attrs") >= 5).select("x", "y"), ["x", "y"], "left_anti").select("x", "y", "run")


def lateral_longest(spark, sf):
    runs.attr_runs(W.nation_year(spark, sf), params(NY)).createOrReplaceTempView("attr_runs_v")
    return spark.sql("select p.x, p.y, t.n, t.lo from (select distinct x, y from attr_runs_v) p, lateral (select size(attrs) as n, lo from attr_runs_v r where r.x = p.x and r.y = p.y order by size(attrs) desc, lo limit 1) t")


def agg_hash(spark, sf):
    return load(spark, sf, "lineitem").groupBy("l_suppkey").agg(F.sum(W.cents("l_quantity")).alias("total"), F.count("*").alias("n"), F.round(F.avg("l_quantity"), 6).alias("mean"))


def agg_sort(spark, sf):
    return W.nation_year(spark, sf).cells.groupBy("attr").agg(F.array_join(F.array_sort(F.collect_list("obj")), ",").alias("objs"))


def agg_distinct(spark, sf):
    return load(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_suppkey", "l_partkey").alias("pairs"), F.count_distinct("l_suppkey").alias("suppliers"))


def agg_approx(spark, sf):
    return load(spark, sf, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users"), F.percentile_approx("value", 0.5).alias("median"))


def agg_filter_case(spark, sf):
    e = load(spark, sf, "events")
    return e.groupBy("user_id").agg(F.count_if(F.col("value") > 50).alias("big"), F.sum(F.when(F.col("event_type") == "click", 1).otherwise(0)).alias("clicks"), F.max_by("event_id", F.struct("value", "event_id")).alias("top"), F.bool_and(F.col("value") >= 0).alias("positive"))


def agg_corr(spark, sf):
    """Correlation of every two attributes over the objects that have both."""
    c = W.user_type(spark, sf).cells
    both = c.select("obj", F.col("attr").alias("a"), F.col("v").alias("p")).join(c.select("obj", F.col("attr").alias("b"), F.col("v").alias("q")), "obj").where("a < b")
    return both.groupBy("a", "b").agg(F.round(F.corr("p", "q"), 9).alias("r"), F.round(F.stddev("p"), 6).alias("sd"), F.round(F.covar_pop("p", "q"), 4).alias("cov"))


def _named(spark, sf):
    return names_join(spark, sf).select("r_name", "n_name", "attr", "v")


def agg_rollup(spark, sf):
    return _named(spark, sf).rollup("r_name", "n_name").agg(F.sum("v").alias("v"), F.count("*").alias("n"))


def agg_cube(spark, sf):
    return _named(spark, sf).cube("r_name", "attr").agg(F.sum("v").alias("v"), F.count("*").alias("n"))


def agg_sets(spark, sf):
    return _named(spark, sf).groupingSets([["r_name"], ["attr"], []], "r_name", "attr").agg(F.sum("v").alias("v"), F.grouping_id().cast("int").alias("g"))


def agg_bitmap(spark, sf):
    c = W.supplier_quarter(spark, sf).cells.select("attr", F.bitmap_bucket_number("obj").alias("bucket"), F.bitmap_bit_position("obj").alias("bit"))
    return c.groupBy("attr", "bucket").agg(F.bitmap_construct_agg("bit").alias("bits")).groupBy("attr").agg(F.sum(F.bitmap_count("bits")).alias("n"))


def having_support(spark, sf):
    m = W.nation_year(spark, sf)
    members = runs.obj_members(m, runs.obj_runs(m, params(NY)))
    return runs.candidate_pairs(members, params(NY))


def win_range(spark, sf):
    w = Window.partitionBy("attr").orderBy("v").rangeBetween(0, 200)
    return W.supplier_quarter(spark, sf).cells.select("obj", "attr", F.count("*").over(w).alias("n"), F.max("v").over(w).alias("hi"))


def win_lag(spark, sf):
    w = Window.partitionBy("attr").orderBy("v")
    return W.supplier_quarter(spark, sf).cells.select("attr", "v").distinct().select("attr", "v", F.lag("v").over(w).alias("before"), F.lead("v").over(w).alias("after"))


def win_rank(spark, sf):
    w, u = Window.partitionBy("attr").orderBy("v"), Window.partitionBy("attr").orderBy("v", "obj")
    return W.nation_priority(spark, sf).cells.select("obj", "attr", F.row_number().over(u).alias("k"), F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("d"), F.round(F.percent_rank().over(w), 9).alias("p"), F.round(F.cume_dist().over(w), 9).alias("c"), F.ntile(4).over(u).alias("q"))


def win_rows(spark, sf):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = load(spark, sf, "events").withColumn("w", W.cents("value"))
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return e.select("event_id", F.sum("w").over(w.rowsBetween(-2, 0)).alias("moving"), F.first_value("w").over(whole).alias("first"), F.last_value("w").over(whole).alias("last"), F.nth_value("w", 2).over(whole).alias("second"))


def win_means(spark, sf):
    c = W.brand_flag(spark, sf).cells
    return c.select("obj", "attr", *[F.round(F.avg("v").over(Window.partitionBy(*k)), 6).alias(n) for n, k in (("by_obj", ["obj"]), ("by_attr", ["attr"]), ("overall", []))])


def sort_diffs(spark, sf):
    """Differences of every pair of objects in order."""
    d = runs.diffs_of_objs(W.nation_year(spark, sf).cells)
    return d.withColumn("k", F.row_number().over(Window.partitionBy("x", "y").orderBy("s", "attr"))).orderBy("x", "y", "k")


def topk_runs(spark, sf):
    a = runs.attr_runs(W.nation_year(spark, sf), params(NY))
    return a.select("x", "y", "run", F.size("attrs").alias("n")).orderBy(F.desc("n"), "x", "y", "run").limit(10)


def topk_per_group(spark, sf):
    w = Window.partitionBy("attr").orderBy(F.desc("v"), "obj")
    return W.nation_priority(spark, sf).cells.withColumn("k", F.row_number().over(w)).where("k <= 3")


def _pairs_at(spark, sf, least):
    return runs.attr_runs(W.nation_year(spark, sf), params(NY)).where(F.size("attrs") >= least).select("x", "y")


def set_union(spark, sf):
    return _pairs_at(spark, sf, 5).union(_pairs_at(spark, sf, 4))


def set_intersect(spark, sf):
    return _pairs_at(spark, sf, 5).intersect(_pairs_at(spark, sf, 4))


def set_except(spark, sf):
    return _pairs_at(spark, sf, 4).exceptAll(_pairs_at(spark, sf, 5))


def array_sets(spark, sf):
    a = runs.attr_runs(W.nation_year(spark, sf), params(NY)).select("x", "y", "run", "attrs")
    both = a.join(a.select("x", F.col("y").alias("z"), F.col("run").alias("zrun"), F.col("attrs").alias("other")), "x").where("y < z")
    return both.select("x", "y", "run", "z", "zrun", _text(F.array_intersect("attrs", "other")).alias("common"), _text(F.array_except("attrs", "other")).alias("left_only"), _text(F.array_union("attrs", "other")).alias("either"), F.arrays_overlap("attrs", "other").alias("meet"))


def str_url(spark, sf):
    return load(spark, sf, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.element_at(F.split("url", "/"), 4).alias("lang"), F.regexp_extract("url", r"/(\d+)", 1).alias("number"))


def str_keys(spark, sf):
    a = runs.attr_runs(W.nation_year(spark, sf), params(NY))
    key = F.concat_ws("|", F.concat_ws(",", "x", "y"), F.array_join("attrs", ","))
    return a.select("x", "y", "run", F.sha2(key, 256).alias("id"))


def date_buckets(spark, sf):
    d = F.col("o_orderdate")
    return load(spark, sf, "orders").select("o_orderkey", F.year(d).alias("y"), F.quarter(d).alias("q"), F.date_trunc("month", d).cast("date").cast("string").alias("month"), F.datediff(F.lit("2002-01-01").cast("date"), d.cast("date")).alias("age"), (d.cast("date") + F.expr("interval 10 days")).cast("date").cast("string").alias("due"))


def math_gap(spark, sf):
    v = F.col("v")
    return W.nation_year(spark, sf).cells.select("obj", "attr", F.abs(v - 90000).alias("a"), F.floor(F.exp(v / 10000)).alias("e"), F.round(F.sqrt(v), 9).alias("s"), F.greatest(v, F.lit(100000)).alias("g"), F.least(v, F.lit(100000)).alias("l"), F.pmod(v, F.lit(7)).alias("m"))


def array_hof(spark, sf):
    e = load(spark, sf, "embeddings").select("vec_id", F.transform("embedding", lambda x: F.floor(x.cast("double") * 10000)).alias("v"))
    return e.select("vec_id", F.size(F.filter("v", lambda x: x > 0)).alias("positive"), F.aggregate("v", F.lit(0).cast("long"), lambda a, x: a + x).alias("total"), F.exists("v", lambda x: x > 3000).alias("big"), F.forall("v", lambda x: x < 9000).alias("small"),
                    F.aggregate(F.zip_with("v", F.sequence(F.lit(1), F.size("v")), lambda x, i: x * i), F.lit(0).cast("long"), lambda a, x: a + x).alias("weighted"), F.array_max("v").alias("top"), F.element_at(F.slice("v", 2, 1), 1).alias("second"))


def map_diff(spark, sf):
    """Sparse difference of two neighbouring customers' brand maps."""
    maps = W.customer_brand(spark, sf).cells.groupBy("obj").agg(F.map_from_entries(F.collect_list(F.struct("attr", "v"))).alias("m"))
    other = maps.select((F.col("obj") - 1).alias("obj"), F.col("m").alias("o"))
    z = maps.join(other, "obj").select("obj", F.explode(F.map_zip_with("m", "o", lambda k, p, q: p - q)).alias("attr", "s"))
    return z.where("s is not null")


def json_props(spark, sf):
    e = load(spark, sf, "events").select("event_id", "props")
    return e.select("event_id", F.from_json("props", "k long").alias("j"), F.get_json_object("props", "$.k").alias("t"), F.variant_get(F.parse_json("props"), "$.k", "long").alias("w")).select("event_id", F.col("j.k").alias("k"), F.col("t").cast("long").alias("t"), "w")


def turn_lengths(spark, sf):
    """Text length of every turn of a conversation, turns as rows."""
    return load(spark, sf, "conversations").groupBy("conv_id", "turn").agg(F.sum(F.length("text")).alias("n"))


def benchmark_letters(spark, sf):
    both = load(spark, sf, "documents").select(F.lit("d").alias("kind"), F.col("doc_id").alias("id"), "text").unionByName(load(spark, sf, "benchmark").select(F.lit("b").alias("kind"), F.col("item_id").alias("id"), "text"))
    low = F.lower("text")
    return both.select("kind", "id", (F.length(low) - F.length(F.replace(low, F.lit("e"), F.lit("")))).alias("e"))


def _events(spark, sf):
    return stream.events(spark, sf)


def stream_tumbling(spark, sf):
    return stream.drained(stream.tumbling(_events(spark, sf)), "tumbling", "complete").select("obj", F.col("start").cast("string").alias("start"), "v")


def stream_sliding(spark, sf):
    return stream.drained(stream.sliding(_events(spark, sf)), "sliding", "complete").select("event_type", F.col("start").cast("string").alias("start"), "n")


def stream_session(spark, sf):
    return stream.drained(stream.session(_events(spark, sf)), "session", "complete").select("user_id", F.col("start").cast("string").alias("start"), "n")


def stream_dedup(spark, sf):
    e = _events(spark, sf)
    return stream.drained(stream.unique(e.unionByName(e), "100 days"), "dedup").select("event_id", "user_id")


def stream_state(spark, sf):
    return stream.drained(stream.cell_means(_events(spark, sf)), "state", "update", ["obj", "event_type"])


def stream_late(spark, sf):
    """Hourly sums when events come in three parts: of the last part, rows of windows that the watermark has closed are dropped."""
    at = stream.arrivals(load(spark, sf, "events"), 3)
    rows = stream.events(spark, at, glob="*.parquet", files=1)
    return stream.drained(stream.tumbling(rows), "late").select("obj", F.col("start").cast("string").alias("start"), "v")


def stream_static(spark, sf):
    return stream.drained(stream.named(_events(spark, sf), load(spark, sf, "customer")), "static")


def _types(spark, sf):
    return [r.event_type for r in load(spark, sf, "events").select("event_type").distinct().orderBy("event_type").collect()]


STREAM = (2000, 4, 3)


def stream_mine(spark, sf):
    """Blocks of the sums per user and event type, mined again with every batch of the stream."""
    at = stream.arrivals(load(spark, sf, "events"), 2)
    found = stream.remined(stream.events(spark, at, glob="*.parquet", files=1), MineParams(*STREAM), _types(spark, sf)).blocks
    return found.select(_text("objs").alias("objs"), _text("attrs").alias("attrs"), "n_objs", "n_attrs")


def sink_roundtrip(spark, sf):
    """Attribute runs through the bucketed run store, read back and joined with themselves on the pair key."""
    t = store.write_runs(runs.attr_runs(W.nation_year(spark, sf), params(NY)).select("x", "y", "run", F.size("attrs").alias("n")), "coherence_attr_runs", ["x", "y"], 8)
    most = t.groupBy("x", "y").agg(F.max("n").alias("longest"))
    return t.join(most, ["x", "y"])


def stream_join(spark, sf):
    e = _events(spark, sf)
    return stream.drained(stream.follow_ups(e, "view", "purchase", "1 hour"), "join")


def udf_scalar(spark, sf):
    udfs.register(spark)
    W.user_type(spark, sf).wide(5).createOrReplaceTempView("wide_v")
    return spark.sql("select p.obj as x, q.obj as y, max_gap(p.vals, q.vals) as spread from wide_v p join wide_v q on q.obj = p.obj + 1")


def udf_agg(spark, sf):
    return W.user_type(spark, sf).cells.groupBy("attr").agg(udfs.spread(F.col("v")).alias("spread"))


def udtf_runs(spark, sf):
    """Runs of every pair of objects by the table function."""
    udfs.register(spark)
    d = runs.diffs_of_objs(W.nation_year(spark, sf).cells)
    d.groupBy("x", "y").agg(F.collect_list("s").alias("s"), F.collect_list("attr").alias("k")).createOrReplaceTempView("all_diffs_v")
    return spark.sql("select x, y, r.run, r.lo, r.hi, array_join(r.members, ',') as attrs from all_diffs_v, lateral runs_of(s, k, 500, 4) r")


def sql_surface(spark, sf):
    udfs.register(spark)
    W.user_type(spark, sf).wide(5).createOrReplaceTempView("wide_v")
    return spark.sql("select p.obj as x, q.obj as y, quad_gap(p.vals[0], p.vals[1], q.vals[0], q.vals[1]) as gap from wide_v p join wide_v q on p.obj < q.obj where coherent(p.vals, q.vals, 1500)")


_AR = f"a AS ({_attr_runs_sql(NY)}), s AS (SELECT *, len(string_split(attrs, ',')) AS size FROM a)"
_WT = f"WITH {_m('user_type')}"
_NAMED = f"WITH {_m(NY)}, z AS (SELECT r_name, n_name, attr, v FROM m JOIN nation ON obj = n_nationkey JOIN region ON n_regionkey = r_regionkey)"
_LIST = "list_transform(string_split({}, ','), lambda x: CAST(x AS INT))"

PAIRS = {
    "scan_prune": (scan_prune, "SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem WHERE l_quantity >= 49 AND l_returnflag = 'R'"),
    "array_source": (array_source, "SELECT vec_id, CAST(generate_subscripts(embedding, 1) - 1 AS INT) AS pos, CAST(floor(CAST(unnest(embedding) AS DOUBLE) * 10000) AS BIGINT) AS v FROM embeddings"),
    "long_to_wide": (long_to_wide, f"{_WT} SELECT obj, " + ", ".join(f"max(v) FILTER (attr = {i}) AS a{i}" for i in range(5)) + " FROM m GROUP BY obj"),
    "wide_to_long": (wide_to_long, f"{_WT} SELECT obj, attr, v FROM m"),
    "project_ticks": (project_ticks, "SELECT o_orderkey, CAST(floor(o_totalprice / 10) AS BIGINT) AS ticks, CASE WHEN o_totalprice > 200000 THEN 'high' ELSE 'low' END AS band FROM orders"),
    "filter_predicates": (filter_predicates, "SELECT l_orderkey, l_linenumber, p_brand FROM lineitem JOIN part ON l_partkey = p_partkey WHERE l_quantity BETWEEN 10 AND 20 AND l_returnflag IN ('A', 'R') AND p_brand LIKE 'Brand#1%' AND regexp_matches(p_brand, '[0-9]$') AND l_shipdate IS NOT NULL AND l_linestatus = 'F'"),
    "names_join": (names_join, f"WITH {_m(NY)} SELECT obj, attr, v, n_name, r_name FROM m JOIN nation ON obj = n_nationkey JOIN region ON n_regionkey = r_regionkey"),
    "smj_runs": (smj_runs, f"SELECT a, b, run, count(*) AS members, count(*) AS n FROM ({_obj_members_sql(NY)}) GROUP BY a, b, run"),
    "shuffle_hash_join": (shuffle_hash_join, "SELECT o_custkey, CAST(sum(CAST(round(l_quantity * 100) AS BIGINT)) AS BIGINT) AS w FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_custkey"),
    "band_pairs": (band_pairs, f"WITH {_m('nation_priority')} SELECT p.attr, p.obj AS x, q.obj AS y FROM m p JOIN m q ON p.attr = q.attr AND p.obj < q.obj AND abs(p.v - q.v) <= 3000"),
    "members_in_interval": (lambda spark, sf: runs.obj_members(W.nation_year(spark, sf), runs.obj_runs(W.nation_year(spark, sf), params(NY), prefilter=False)), _obj_members_sql(NY)),
    "asof_value": (asof_value, """WITH e AS (SELECT user_id, ts, event_id, CAST(round(value * 100) AS BIGINT) AS w FROM events), edges AS (SELECT * FROM (SELECT DISTINCT date_trunc('day', ts) AS t FROM e), (SELECT DISTINCT user_id FROM e))
      SELECT g.user_id, CAST(CAST(g.t AS DATE) AS VARCHAR) AS day, arg_max(e.w, (e.ts, e.event_id)) AS w FROM edges g JOIN e ON e.user_id = g.user_id AND e.ts < g.t GROUP BY ALL"""),
    "cross_probe": (cross_probe, f"{_WT} SELECT q.obj AS probe, p.obj, max(p.v - q.v) - min(p.v - q.v) AS spread FROM m p JOIN m q ON p.attr = q.attr AND p.obj <> q.obj GROUP BY p.obj, q.obj"),
    "semi_survivors": (semi_survivors, f"WITH {_AR} SELECT x, y, run FROM s WHERE EXISTS (SELECT 1 FROM s o WHERE o.x = s.x AND o.y = s.y AND o.size >= 5)"),
    "anti_covered": (anti_covered, f"WITH {_AR} SELECT x, y, run FROM s WHERE NOT EXISTS (SELECT 1 FROM s o WHERE o.x = s.x AND o.y = s.y AND o.size >= 5)"),
    "lateral_longest": (lateral_longest, f"WITH {_AR}, k AS (SELECT x, y, size, lo, row_number() OVER (PARTITION BY x, y ORDER BY size DESC, lo) AS k FROM s) SELECT x, y, CAST(size AS INT) AS n, lo FROM k WHERE k = 1"),
    "agg_hash": (agg_hash, "SELECT l_suppkey, CAST(sum(CAST(round(l_quantity * 100) AS BIGINT)) AS BIGINT) AS total, count(*) AS n, round(avg(l_quantity), 6) AS mean FROM lineitem GROUP BY l_suppkey"),
    "agg_sort": (agg_sort, f"WITH {_m(NY)} SELECT attr, string_agg(obj, ',' ORDER BY obj) AS objs FROM m GROUP BY attr"),
    "agg_distinct": (agg_distinct, "SELECT l_returnflag, count(DISTINCT (l_suppkey, l_partkey)) AS pairs, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY l_returnflag"),
    "agg_approx": (agg_approx, None),
    "agg_filter_case": (agg_filter_case, "SELECT user_id, count(*) FILTER (value > 50) AS big, CAST(count(*) FILTER (event_type = 'click') AS BIGINT) AS clicks, arg_max(event_id, (value, event_id)) AS top, bool_and(value >= 0) AS positive FROM events GROUP BY user_id"),
    "agg_corr": (agg_corr, f"{_WT} SELECT p.attr AS a, q.attr AS b, round(corr(p.v, q.v), 9) AS r, round(stddev(p.v), 6) AS sd, round(covar_pop(p.v, q.v), 4) AS cov FROM m p JOIN m q ON p.obj = q.obj AND p.attr < q.attr GROUP BY ALL"),
    "agg_rollup": (agg_rollup, f"{_NAMED} SELECT r_name, n_name, CAST(sum(v) AS BIGINT) AS v, count(*) AS n FROM z GROUP BY ROLLUP (r_name, n_name)"),
    "agg_cube": (agg_cube, f"{_NAMED} SELECT r_name, attr, CAST(sum(v) AS BIGINT) AS v, count(*) AS n FROM z GROUP BY CUBE (r_name, attr)"),
    "agg_sets": (agg_sets, f"{_NAMED} SELECT r_name, attr, CAST(sum(v) AS BIGINT) AS v, CAST(grouping(r_name, attr) AS INT) AS g FROM z GROUP BY GROUPING SETS ((r_name), (attr), ())"),
    "agg_bitmap": (agg_bitmap, f"WITH {_m('supplier_quarter')} SELECT attr, count(DISTINCT obj) AS n FROM m GROUP BY attr"),
    "having_support": (having_support, f"WITH o AS ({_obj_members_sql(NY)}), f AS (SELECT DISTINCT p.obj AS x, q.obj AS y, a, b FROM o p JOIN o q USING (a, b, run) WHERE p.obj < q.obj) SELECT x, y FROM f GROUP BY x, y HAVING count(*) >= 6"),
    "win_range": (win_range, f"WITH {_m('supplier_quarter')} SELECT obj, attr, count(*) OVER w AS n, max(v) OVER w AS hi FROM m WINDOW w AS (PARTITION BY attr ORDER BY v RANGE BETWEEN CURRENT ROW AND 200 FOLLOWING)"),
    "win_lag": (win_lag, f"WITH {_m('supplier_quarter')}, d AS (SELECT DISTINCT attr, v FROM m) SELECT attr, v, lag(v) OVER w AS before, lead(v) OVER w AS after FROM d WINDOW w AS (PARTITION BY attr ORDER BY v)"),
    "win_rank": (win_rank, f"WITH {_m('nation_priority')} SELECT obj, attr, CAST(row_number() OVER u AS INT) AS k, CAST(rank() OVER w AS INT) AS r, CAST(dense_rank() OVER w AS INT) AS d, round(percent_rank() OVER w, 9) AS p, round(cume_dist() OVER w, 9) AS c, CAST(ntile(4) OVER u AS INT) AS q FROM m WINDOW w AS (PARTITION BY attr ORDER BY v), u AS (PARTITION BY attr ORDER BY v, obj)"),
    "win_rows": (win_rows, """SELECT event_id, CAST(sum(w) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS moving, first_value(w) OVER g AS first, last_value(w) OVER g AS last, nth_value(w, 2) OVER g AS second
      FROM (SELECT *, CAST(round(value * 100) AS BIGINT) AS w FROM events) WINDOW g AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)"""),
    "win_means": (win_means, f"WITH {_m('brand_flag')} SELECT obj, attr, round(avg(v) OVER (PARTITION BY obj), 6) AS by_obj, round(avg(v) OVER (PARTITION BY attr), 6) AS by_attr, round(avg(v) OVER (), 6) AS overall FROM m"),
    "sort_diffs": (sort_diffs, f"WITH {_m(NY)} SELECT p.obj AS x, q.obj AS y, p.attr, p.v - q.v AS s, CAST(row_number() OVER (PARTITION BY p.obj, q.obj ORDER BY p.v - q.v, p.attr) AS INT) AS k FROM m p JOIN m q ON p.attr = q.attr AND p.obj < q.obj"),
    "topk_runs": (topk_runs, f"WITH {_AR} SELECT x, y, run, CAST(size AS INT) AS n FROM s ORDER BY n DESC, x, y, run LIMIT 10"),
    "topk_per_group": (topk_per_group, f"WITH {_m('nation_priority')} SELECT * FROM (SELECT obj, attr, v, CAST(row_number() OVER (PARTITION BY attr ORDER BY v DESC, obj) AS INT) AS k FROM m) WHERE k <= 3"),
    "set_union": (set_union, f"WITH {_AR} SELECT x, y FROM s WHERE size >= 5 UNION ALL SELECT x, y FROM s"),
    "set_intersect": (set_intersect, f"WITH {_AR} SELECT x, y FROM s WHERE size >= 5 INTERSECT SELECT x, y FROM s"),
    "set_except": (set_except, f"WITH {_AR} SELECT x, y FROM s EXCEPT ALL SELECT x, y FROM s WHERE size >= 5"),
    "array_sets": (array_sets, f"""WITH {_AR}, l AS (SELECT x, y, run, {_LIST.format('attrs')} AS t FROM s) SELECT p.x, p.y, p.run, q.y AS z, q.run AS zrun,
      array_to_string(list_sort(list_intersect(p.t, q.t)), ',') AS common, array_to_string(list_sort(list_filter(p.t, lambda e: NOT list_contains(q.t, e))), ',') AS left_only,
      array_to_string(list_sort(list_distinct(list_concat(p.t, q.t))), ',') AS either, list_has_any(p.t, q.t) AS meet FROM l p JOIN l q ON p.x = q.x AND p.y < q.y"""),
    "str_url": (str_url, "SELECT page_id, regexp_extract(url, '://([^/?#]+)', 1) AS host, string_split(url, '/')[4] AS lang, regexp_extract(url, '/([0-9]+)', 1) AS number FROM pages"),
    "str_keys": (str_keys, f"WITH {_AR} SELECT x, y, run, sha256(x || ',' || y || '|' || attrs) AS id FROM s"),
    "date_buckets": (date_buckets, "SELECT o_orderkey, CAST(year(o_orderdate) AS INT) AS y, CAST(quarter(o_orderdate) AS INT) AS q, CAST(CAST(date_trunc('month', o_orderdate) AS DATE) AS VARCHAR) AS month, CAST(date_diff('day', CAST(o_orderdate AS DATE), DATE '2002-01-01') AS INT) AS age, CAST(CAST(CAST(o_orderdate AS DATE) + INTERVAL 10 DAY AS DATE) AS VARCHAR) AS due FROM orders"),
    "math_gap": (math_gap, f"WITH {_m(NY)} SELECT obj, attr, abs(v - 90000) AS a, CAST(floor(exp(v / 10000)) AS BIGINT) AS e, round(sqrt(v), 9) AS s, greatest(v, 100000) AS g, least(v, 100000) AS l, v % 7 AS m FROM m"),
    "array_hof": (array_hof, """WITH e AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(CAST(x AS DOUBLE) * 10000) AS BIGINT)) AS v FROM embeddings)
      SELECT vec_id, CAST(len(list_filter(v, lambda x: x > 0)) AS INT) AS positive, CAST(list_sum(v) AS BIGINT) AS total, list_max(v) > 3000 AS big, list_max(v) < 9000 AS small,
      CAST(list_sum(list_transform(range(1, len(v) + 1), lambda i: v[i] * i)) AS BIGINT) AS weighted, list_max(v) AS top, v[2] AS second FROM e"""),
    "map_diff": (map_diff, f"WITH {_m('customer_brand')} SELECT p.obj, p.attr, p.v - q.v AS s FROM m p JOIN m q ON q.obj = p.obj + 1 AND p.attr = q.attr"),
    "json_props": (json_props, "SELECT event_id, CAST(props->>'$.k' AS BIGINT) AS k, CAST(props->>'$.k' AS BIGINT) AS t, CAST(props->>'$.k' AS BIGINT) AS w FROM events"),
    "turn_lengths": (turn_lengths, "SELECT conv_id, turn, CAST(sum(length(text)) AS BIGINT) AS n FROM conversations GROUP BY conv_id, turn"),
    "benchmark_letters": (benchmark_letters, "SELECT kind, id, CAST(length(lower(text)) - length(replace(lower(text), 'e', '')) AS INT) AS e FROM (SELECT 'd' AS kind, doc_id AS id, text FROM documents UNION ALL SELECT 'b', item_id, text FROM benchmark)"),
    "stream_tumbling": (stream_tumbling, "SELECT user_id AS obj, strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M:%S') AS start, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS v FROM events GROUP BY ALL"),
    "stream_sliding": (stream_sliding, "SELECT event_type, strftime(date_trunc('hour', ts) - INTERVAL 1 HOUR * d.d, '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM events, (SELECT unnest([0, 1]) AS d) d GROUP BY ALL"),
    "stream_session": (stream_session, """WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) <= INTERVAL 1 HOUR THEN 0 ELSE 1 END AS fresh FROM events), k AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g)
      SELECT user_id, regexp_replace(strftime(min(ts), '%Y-%m-%d %H:%M:%S.%f'), '\\.?0*$', '') AS start, count(*) AS n FROM k GROUP BY user_id, k"""),
    "stream_dedup": (stream_dedup, "SELECT DISTINCT event_id, user_id FROM events"),
    "stream_state": (stream_state, "SELECT user_id AS obj, event_type, count(*) AS n, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS total FROM events GROUP BY ALL"),
    "stream_late": (stream_late, """WITH e AS (SELECT user_id, ts, event_id % 3 AS part, date_trunc('hour', ts) AS h, CAST(round(value * 100) AS BIGINT) AS w FROM events), k AS (SELECT max(ts) FILTER (part = 0) - INTERVAL 1 HOUR AS closed, max(ts) - INTERVAL 1 HOUR AS ended FROM e)
      SELECT user_id AS obj, strftime(h, '%Y-%m-%d %H:%M:%S') AS start, CAST(sum(w) AS BIGINT) AS v FROM e, k WHERE (part < 2 OR h + INTERVAL 1 HOUR > closed) AND h + INTERVAL 1 HOUR <= ended GROUP BY user_id, h"""),
    "stream_static": (stream_static, "SELECT event_id, user_id, c_nationkey AS nation FROM events JOIN customer ON user_id = c_custkey"),
    "stream_mine": (stream_mine, _mine_sql("SELECT user_id AS obj, CAST(t AS INT) AS attr, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS v FROM (SELECT *, dense_rank() OVER (ORDER BY event_type) - 1 AS t FROM events) GROUP BY ALL", *STREAM, 5)),
    "sink_roundtrip": (sink_roundtrip, f"WITH {_AR} SELECT x, y, run, CAST(size AS INT) AS n, CAST(max(size) OVER (PARTITION BY x, y) AS INT) AS longest FROM s"),
    "stream_join": (stream_join, "SELECT p.user_id, p.event_id AS first_id, q.event_id AS then_id FROM events p JOIN events q ON p.user_id = q.user_id AND p.event_type = 'view' AND q.event_type = 'purchase' AND q.ts BETWEEN p.ts AND p.ts + INTERVAL 1 HOUR"),
    "udf_scalar": (udf_scalar, f"{_WT} SELECT p.obj AS x, q.obj AS y, max(p.v - q.v) - min(p.v - q.v) AS spread FROM m p JOIN m q ON q.obj = p.obj + 1 AND p.attr = q.attr GROUP BY ALL"),
    "udf_agg": (udf_agg, f"{_WT} SELECT attr, max(v) - min(v) AS spread FROM m GROUP BY attr"),
    "udtf_runs": (udtf_runs, _attr_runs_sql(NY)),
    "sql_surface": (sql_surface, f"""{_WT}, j AS (SELECT p.obj AS x, q.obj AS y, max(p.v - q.v) - min(p.v - q.v) AS s, max(p.v - q.v) FILTER (p.attr = 0) AS d0, max(p.v - q.v) FILTER (p.attr = 1) AS d1 FROM m p JOIN m q ON p.attr = q.attr AND p.obj < q.obj GROUP BY p.obj, q.obj)
      SELECT x, y, abs(d0 - d1) AS gap FROM j WHERE s <= 1500"""),
}

QUERIES = {k: v[0] for k, v in PAIRS.items()}
ORACLE_SQL = {k: v[1] for k, v in PAIRS.items() if v[1] is not None}
