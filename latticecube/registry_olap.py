"""Registered queries around cubes: navigation, joins, measure kinds, set operations, functions, streams, SQL functions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import sqlapi
from .operators import baselines, olap, sequential
from .operators import measures as M
from .operators.dims import CubeSpec, Dim
from .registry import RETAIL, RETAIL_CUBE_SQL, RETAIL_MEASURES, RETAIL_SQL, cube_sql, query, retail
from .sources.staging import Staging
from .sources.store import CubeStore
from .sources.tables import retail_facts, table
from .streaming import stream


def retail_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    cells, plan = retail(spark, sf_dir)
    return sequential.build_level(cells, RETAIL, plan)


def retail_states(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(gid declared, dimensions, states) of the whole retail cube."""
    cells, plan = retail(spark, sf_dir)
    bare = CubeSpec(RETAIL.dims, tuple(M.Measure(s, (lambda: F.lit(0),), (m,), lambda x: F.col(x)) for k in RETAIL.measures for s, m in zip(k.states, k.merge, strict=True)))
    cells = cells.select(*RETAIL.names, *[F.col(s).alias(f"{s}__0") for s in RETAIL.states])
    return sequential.build_level(cells, bare, plan)


def _by(group: str, where: str = "") -> str:
    return f"SELECT {group}, {RETAIL_MEASURES} FROM {RETAIL_SQL} {where} GROUP BY {group}"


# --------------------------------------------------------------------------- navigation
@query("slice_item_branch", _by("brand, nation, month", "WHERE brand = 'Brand#11' AND nation = 3"))
def slice_item_branch(spark: SparkSession, sf_dir: str) -> DataFrame:
    return olap.slice_(retail_cube(spark, sf_dir), 0, brand="Brand#11", nation=3).drop("gid")


@query("dice_period", _by("brand, month", "WHERE month BETWEEN 199601 AND 199606 AND brand IN ('Brand#11', 'Brand#22', 'Brand#33')"))
def dice_period(spark: SparkSession, sf_dir: str) -> DataFrame:
    cube = olap.dice(retail_cube(spark, sf_dir), 0b010, period=F.col("month").between(199601, 199606), item=F.col("brand").isin("Brand#11", "Brand#22", "Brand#33"))
    return cube.drop("gid", "nation")


@query("rollup_region", f"SELECT r_name AS region, month, {RETAIL_MEASURES} FROM {RETAIL_SQL} JOIN nation ON n_nationkey = nation JOIN region ON r_regionkey = n_regionkey GROUP BY ALL")
def rollup_region(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A hierarchy above a dimension, from the cuboid (nation, month)."""
    cuboid = retail_states(spark, sf_dir).where("gid = 4")
    nations = table(spark, sf_dir, "nation").join(table(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select(F.col("n_nationkey").alias("nation"), F.col("r_name").alias("region"))
    up = cuboid.join(olap.checked_broadcast(nations), "nation").groupBy("region", "month").agg(*[c for m in RETAIL.measures for c in m.merged()])
    return up.select("region", "month", *[m.value() for m in RETAIL.measures])


@query("drill_month", f"SELECT month // 100 AS year, month, {RETAIL_MEASURES} FROM {RETAIL_SQL} WHERE month // 100 = 1996 GROUP BY ALL")
def drill_month(spark: SparkSession, sf_dir: str) -> DataFrame:
    cube = retail_cube(spark, sf_dir).where("gid = 6 AND month div 100 = 1996")
    return cube.select(F.expr("CAST(month div 100 AS INT)").alias("year"), "month", "qty", "price", "n")


_PIVOT = [199601, 199602, 199603]


@query("pivot_brand_month", "SELECT brand, " + ", ".join(f'CAST(sum(CASE WHEN month = {m} THEN q END) AS BIGINT) AS "{m}"' for m in _PIVOT) + f" FROM {RETAIL_SQL} GROUP BY brand")
def pivot_brand_month(spark: SparkSession, sf_dir: str) -> DataFrame:
    return olap.cross_tab(retail_cube(spark, sf_dir).where("gid = 2"), "brand", "month", "qty", _PIVOT)


@query("unpivot_measures", f"SELECT brand, measure, CAST(v AS BIGINT) AS v FROM (SELECT brand, CAST(sum(q) AS BIGINT) AS qty, count(*) AS n FROM {RETAIL_SQL} GROUP BY brand) UNPIVOT (v FOR measure IN (qty, n))")
def unpivot_measures(spark: SparkSession, sf_dir: str) -> DataFrame:
    return retail_cube(spark, sf_dir).where("gid = 3").unpivot("brand", ["qty", "n"], "measure", "v")


@query("iceberg", f"SELECT * FROM ({RETAIL_CUBE_SQL}) WHERE n >= 30")
def iceberg(spark: SparkSession, sf_dir: str) -> DataFrame:
    return olap.iceberg(retail_cube(spark, sf_dir), "n", 30)


@query("topk_cells", f"SELECT gid, brand, nation, month, qty, CAST(rank AS INTEGER) AS rank FROM (SELECT *, row_number() OVER (PARTITION BY gid ORDER BY qty DESC, brand ASC NULLS FIRST, nation ASC NULLS FIRST, month ASC NULLS FIRST) AS rank FROM ({RETAIL_CUBE_SQL})) WHERE rank <= 3")
def topk_cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    return olap.top_k(retail_cube(spark, sf_dir), "qty", 3, RETAIL.names).select("gid", *RETAIL.names, "qty", "rank")


@query("share_of_parent", f"SELECT a.brand, a.nation, a.qty, CAST(a.qty AS DOUBLE) / CAST(b.qty AS DOUBLE) AS share FROM ({RETAIL_CUBE_SQL}) a JOIN ({RETAIL_CUBE_SQL}) b ON a.gid = 1 AND b.gid = 3 AND a.brand = b.brand")
def share_of_parent(spark: SparkSession, sf_dir: str) -> DataFrame:
    cube = retail_cube(spark, sf_dir)
    return olap.share_of_parent(cube.where("gid = 1").select("brand", "nation", "qty"), cube.where("gid = 3"), ["brand"], "qty")


_BM = f"(SELECT brand, month, CAST(sum(q) AS BIGINT) AS qty FROM {RETAIL_SQL} GROUP BY ALL)"


def _brand_month(spark: SparkSession, sf_dir: str) -> DataFrame:
    return retail_cube(spark, sf_dir).where("gid = 2").select("brand", "month", "qty")


@query("period_over_period", f"SELECT *, qty - previous AS change FROM (SELECT *, lag(qty) OVER (PARTITION BY brand ORDER BY month) AS previous FROM {_BM})")
def period_over_period(spark: SparkSession, sf_dir: str) -> DataFrame:
    return olap.period_over_period(_brand_month(spark, sf_dir), ["brand"], "month", "qty")


@query("running_total", f"SELECT *, CAST(sum(qty) OVER (PARTITION BY brand ORDER BY month) AS BIGINT) AS running FROM {_BM}")
def running_total(spark: SparkSession, sf_dir: str) -> DataFrame:
    return olap.running_total(_brand_month(spark, sf_dir), ["brand"], "month", "qty")


@query("moving_avg", f"SELECT *, CAST(sum(qty) OVER w AS DOUBLE) / count(*) OVER w AS moving FROM {_BM} WINDOW w AS (PARTITION BY brand ORDER BY month ROWS BETWEEN 2 PRECEDING AND CURRENT ROW)")
def moving_avg(spark: SparkSession, sf_dir: str) -> DataFrame:
    return olap.moving_average(_brand_month(spark, sf_dir), ["brand"], "month", "qty", 3)


@query("rank_kinds", f"SELECT *, CAST(rank() OVER w AS INTEGER) AS r, CAST(dense_rank() OVER w AS INTEGER) AS dr, CAST(ntile(4) OVER (PARTITION BY month ORDER BY qty DESC, brand) AS INTEGER) AS quarter, cume_dist() OVER w AS cd FROM {_BM} WINDOW w AS (PARTITION BY month ORDER BY qty DESC)")
def rank_kinds(spark: SparkSession, sf_dir: str) -> DataFrame:
    from pyspark.sql import Window

    w = Window.partitionBy("month").orderBy(F.col("qty").desc())
    return _brand_month(spark, sf_dir).withColumns({"r": F.rank().over(w), "dr": F.dense_rank().over(w), "quarter": F.ntile(4).over(Window.partitionBy("month").orderBy(F.col("qty").desc(), "brand")), "cd": F.cume_dist().over(w)})


@query("router_answer", f"SELECT brand, {RETAIL_MEASURES} FROM {RETAIL_SQL} WHERE month BETWEEN 199501 AND 199612 GROUP BY brand HAVING sum(q) > 100")
def router_answer(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Answered from the stored cuboid (brand, month), the smallest that covers the query."""
    store = CubeStore(spark, Staging(spark, "store").path, RETAIL)
    store.save(retail_states(spark, sf_dir))
    return store.answer(["brand"], F.col("month").between(199501, 199612), ["month"], having=F.col("qty") > 100)


@query("store_roundtrip", RETAIL_CUBE_SQL)
def store_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    store = CubeStore(spark, Staging(spark, "store").path, RETAIL)
    store.save(retail_states(spark, sf_dir))
    return store.load()


# --------------------------------------------------------------------------- joins
_PRIORITY = "SELECT o_orderpriority AS priority, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS qty, count(*) AS n FROM lineitem JOIN orders ON o_orderkey = l_orderkey GROUP BY ALL"


def _hinted(hint: str):  # noqa: ANN202
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        li = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_quantity")
        orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_orderpriority")
        # aggregate the fact by its key first: fewer rows meet the join
        li = li.groupBy("l_orderkey").agg(F.sum(F.col("l_quantity").cast("bigint")).alias("q"), F.count(F.lit(1)).alias("k"))
        right = olap.checked_broadcast(orders) if hint == "broadcast" else orders.hint(hint)
        return li.join(right, F.col("o_orderkey") == F.col("l_orderkey")).groupBy(F.col("o_orderpriority").alias("priority")).agg(F.sum("q").alias("qty"), F.sum("k").alias("n"))

    return run


for _name in ("broadcast", "merge", "shuffle_hash"):
    query(f"join_{_name}", _PRIORITY)(_hinted(_name))


@query("join_semi", "SELECT c_mktsegment AS segment, count(*) AS n FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderpriority = '1-URGENT') GROUP BY ALL")
def join_semi(spark: SparkSession, sf_dir: str) -> DataFrame:
    urgent = table(spark, sf_dir, "orders").where("o_orderpriority = '1-URGENT'").select(F.col("o_custkey").alias("c_custkey"))
    return table(spark, sf_dir, "customer").join(urgent, "c_custkey", "left_semi").groupBy(F.col("c_mktsegment").alias("segment")).agg(F.count(F.lit(1)).alias("n"))


@query("join_anti", "SELECT c_mktsegment AS segment, count(*) AS n FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderpriority = '1-URGENT') GROUP BY ALL")
def join_anti(spark: SparkSession, sf_dir: str) -> DataFrame:
    urgent = table(spark, sf_dir, "orders").where("o_orderpriority = '1-URGENT'").select(F.col("o_custkey").alias("c_custkey"))
    return table(spark, sf_dir, "customer").join(urgent, "c_custkey", "left_anti").groupBy(F.col("c_mktsegment").alias("segment")).agg(F.count(F.lit(1)).alias("n"))


@query("join_left", "SELECT p_partkey, coalesce(q, 0) AS qty FROM part LEFT JOIN (SELECT l_partkey, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS q FROM lineitem WHERE l_discount > 0.05 GROUP BY ALL) ON p_partkey = l_partkey")
def join_left(spark: SparkSession, sf_dir: str) -> DataFrame:
    sold = table(spark, sf_dir, "lineitem").where("l_discount > 0.05").groupBy(F.col("l_partkey").alias("p_partkey")).agg(F.sum(F.col("l_quantity").cast("bigint")).alias("q"))
    return table(spark, sf_dir, "part").select("p_partkey").join(sold, "p_partkey", "left").select("p_partkey", F.coalesce("q", F.lit(0)).alias("qty"))


@query("join_full", "SELECT nation, s, c FROM (SELECT s_nationkey AS nation, count(*) AS s FROM supplier GROUP BY ALL) FULL JOIN (SELECT c_nationkey AS nation, count(*) AS c FROM customer GROUP BY ALL) USING (nation)")
def join_full(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = table(spark, sf_dir, "supplier").groupBy(F.col("s_nationkey").alias("nation")).agg(F.count(F.lit(1)).alias("s"))
    c = table(spark, sf_dir, "customer").groupBy(F.col("c_nationkey").alias("nation")).agg(F.count(F.lit(1)).alias("c"))
    return s.join(c, "nation", "full")


@query("join_cross_scaffold", f"SELECT b.brand, m.month, coalesce(q, 0) AS qty FROM (SELECT DISTINCT brand FROM {RETAIL_SQL}) b CROSS JOIN (SELECT DISTINCT month FROM {RETAIL_SQL}) m LEFT JOIN (SELECT brand, month, CAST(sum(q) AS BIGINT) AS q FROM {RETAIL_SQL} WHERE nation = 3 GROUP BY ALL) c ON c.brand = b.brand AND c.month = m.month")
def join_cross_scaffold(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All elements of a two-dimensional array: the product of two one-dimensional cuboids, empty ones as 0."""
    cube = retail_cube(spark, sf_dir)
    frame = cube.where("gid = 3").select("brand").crossJoin(olap.checked_broadcast(cube.where("gid = 6").select("month")))
    some = cube.where("gid = 0 AND nation = 3").select("brand", "month", F.col("qty").alias("q"))
    return frame.join(some, ["brand", "month"], "left").select("brand", "month", F.coalesce("q", F.lit(0)).alias("qty"))


_BANDS = "(VALUES ('low', 0, 1000), ('middle', 1000, 1200), ('high', 1200, 100000)) b(band, lo, hi)"


@query("join_range", f"SELECT band, count(*) AS n FROM part JOIN {_BANDS} ON p_retailprice >= lo AND p_retailprice < hi GROUP BY ALL")
def join_range(spark: SparkSession, sf_dir: str) -> DataFrame:
    bands = spark.createDataFrame([("low", 0.0, 1000.0), ("middle", 1000.0, 1200.0), ("high", 1200.0, 100000.0)], "band string, lo double, hi double")
    return olap.range_join(table(spark, sf_dir, "part"), bands, "p_retailprice", "lo", "hi", 500.0).groupBy("band").agg(F.count(F.lit(1)).alias("n"))


@query("join_interval", "SELECT a.event_type AS type, count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND b.event_type <> a.event_type AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR GROUP BY ALL")
def join_interval(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events")
    a, b = e.select("user_id", "event_type", "ts"), e.select("user_id", F.col("event_type").alias("other"), F.col("ts").alias("later"))
    near = (F.col("later") > F.col("ts")) & (F.col("later") <= F.col("ts") + F.expr("INTERVAL 1 HOUR")) & (F.col("other") != F.col("event_type"))
    return a.join(b, "user_id").where(near).groupBy(F.col("event_type").alias("type")).agg(F.count(F.lit(1)).alias("n"))


@query("join_asof", "SELECT l.event_id, r.value FROM (SELECT * FROM events WHERE event_type = 'click') l ASOF LEFT JOIN (SELECT user_id, ts, max(value) AS value FROM events WHERE event_type = 'purchase' GROUP BY ALL) r ON l.user_id = r.user_id AND l.ts >= r.ts")
def join_asof(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events")
    left, right = e.where("event_type = 'click'").select("event_id", "user_id", "ts"), e.where("event_type = 'purchase'").select("user_id", "ts", "value")
    return olap.as_of_join(left, right, "user_id", "ts", "value").select("event_id", "value")


# --------------------------------------------------------------------------- measure kinds
_TWO = (Dim("flag", "l_returnflag"), Dim("status", "l_linestatus"))
_TWO_SQL = "(SELECT l_returnflag AS flag, l_linestatus AS status, CAST(l_quantity AS BIGINT) AS q, l_discount, l_partkey, l_extendedprice FROM lineitem)"


def _two(spark: SparkSession, sf_dir: str, *measures: M.Measure) -> DataFrame:
    spec = CubeSpec(_TWO, measures)
    cells = spec.cells(table(spark, sf_dir, "lineitem"))
    return sequential.build_level(cells, spec, spec.plan(cells))


query("agg_avg_var_cube", cube_sql(_TWO_SQL, ["flag", "status"], "CAST(sum(q) AS DOUBLE) / CAST(count(q) AS DOUBLE) AS mean, (CAST(sum(q * q) AS DOUBLE) - CAST(sum(q) AS DOUBLE) * CAST(sum(q) AS DOUBLE) / count(q)) / count(q) AS var"))(lambda s, d: _two(s, d, M.average("mean", "CAST(l_quantity AS BIGINT)"), M.variance("var", "l_quantity")))
query("agg_min_max_cube", cube_sql(_TWO_SQL, ["flag", "status"], "min(l_extendedprice) AS low, max(l_extendedprice) AS high"))(lambda s, d: _two(s, d, M.least("low", "l_extendedprice"), M.greatest("high", "l_extendedprice")))
query("agg_filtered_cube", cube_sql(_TWO_SQL, ["flag", "status"], "count(*) FILTER (WHERE l_discount > 0.05) AS cheap, count(*) AS n"))(lambda s, d: _two(s, d, M.count_if("cheap", "l_discount > 0.05"), M.count("n")))
query("agg_max_by_cube", "SELECT c.gid, c.flag, c.status, max(l.l_partkey) AS part FROM (" + cube_sql(_TWO_SQL, ["flag", "status"], "max(l_extendedprice) AS top") + ") c JOIN " + _TWO_SQL + " l ON l.l_extendedprice = c.top AND (c.flag IS NULL OR c.flag = l.flag) AND (c.status IS NULL OR c.status = l.status) GROUP BY ALL")(lambda s, d: _two(s, d, M.value_at_greatest("part", "l_partkey", "l_extendedprice")))
query("agg_distinct_hll_cube")(lambda s, d: _two(s, d, M.approx_distinct("parts", "l_partkey")))
query("agg_percentile_sketch_cube")(lambda s, d: _two(s, d, M.approx_percentile("median", "l_extendedprice")))


@query("agg_distinct_exact_cube", cube_sql(_TWO_SQL, ["flag", "status"], "count(DISTINCT l_partkey) AS parts"))
def agg_distinct_exact_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.holistic_from_facts(table(spark, sf_dir, "lineitem"), CubeSpec(_TWO, (M.exact_distinct("parts", "l_partkey"),)))


# --------------------------------------------------------------------------- set operations
_C1, _C2 = f"(SELECT brand FROM {RETAIL_SQL} WHERE month = 199601 GROUP BY brand HAVING sum(q) % 2 = 0)", f"(SELECT brand FROM {RETAIL_SQL} WHERE month = 199602 GROUP BY brand HAVING sum(q) % 2 = 0)"


def _sides(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    cube = retail_cube(spark, sf_dir).where("gid = 2 AND qty % 2 = 0")
    return cube.where("month = 199601").select("brand"), cube.where("month = 199602").select("brand")


query("set_union_cuboids", f"SELECT brand FROM {_C1} UNION SELECT brand FROM {_C2}")(lambda s, d: (lambda a, b: a.union(b).distinct())(*_sides(s, d)))
query("set_intersect_cuboids", f"SELECT brand FROM {_C1} INTERSECT SELECT brand FROM {_C2}")(lambda s, d: (lambda a, b: a.intersect(b))(*_sides(s, d)))
query("set_except_cuboids", f"SELECT brand FROM {_C1} EXCEPT SELECT brand FROM {_C2}")(lambda s, d: (lambda a, b: a.subtract(b))(*_sides(s, d)))

# --------------------------------------------------------------------------- functions as dimensions


@query("str_host_cube", cube_sql("(SELECT regexp_extract(url, '^([a-z]+):', 1) AS scheme, upper(regexp_extract(url, '^[a-z]+://([^/]+)', 1)) AS host, length(html) AS h FROM pages)", ["scheme", "host"], "count(*) AS n, CAST(sum(h) AS BIGINT) AS chars"))
def str_host_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    spec = CubeSpec((Dim("scheme", F.regexp_extract("url", "^([a-z]+):", 1)), Dim("host", F.upper(F.regexp_extract("url", "^[a-z]+://([^/]+)", 1)))), (M.count("n"), M.sum_of("chars", "length(html)")))
    cells = spec.cells(table(spark, sf_dir, "pages"))
    return sequential.build_level(cells, spec, spec.plan(cells))


@query("json_key_cube", cube_sql("(SELECT CAST(regexp_extract(props, '\"k\": *(-?[0-9]+)', 1) AS INTEGER) AS k, event_type AS type FROM events)", ["k", "type"], "count(*) AS n"))
def json_key_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    spec = CubeSpec((Dim("k", "CAST(get_json_object(props, '$.k') AS INT)"), Dim("type", "event_type")), (M.count("n"),))
    cells = spec.cells(table(spark, sf_dir, "events"))
    return sequential.build_level(cells, spec, spec.plan(cells))


@query("array_vec_cube", "SELECT CAST(grouping_id(label) AS INTEGER) AS gid, label, CAST(place - 1 AS INTEGER) AS \"at\", CAST(sum(CAST(round(CAST(x AS DOUBLE) * 1000000) AS BIGINT)) AS BIGINT) AS micro FROM (SELECT label, unnest(embedding) AS x, unnest(range(1, len(embedding) + 1)) AS place FROM embeddings) GROUP BY GROUPING SETS ((label, place), (place))")
def array_vec_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A vector measure: element-wise sums, in millionths so that they are exact."""
    flat = table(spark, sf_dir, "embeddings").select("label", F.posexplode("embedding").alias("at", "x"))
    micro = F.sum(F.round(F.col("x").cast("double") * 1_000_000).cast("bigint")).alias("micro")
    base = flat.groupBy("label", "at").agg(micro)
    return base.select(F.lit(0).alias("gid"), "label", "at", "micro").unionByName(base.groupBy("at").agg(F.sum("micro").alias("micro")).select(F.lit(1).alias("gid"), F.lit(None).cast("int").alias("label"), "at", "micro"))


@query("date_parts_cube", cube_sql("(SELECT CAST(year(o_orderdate) AS INTEGER) AS year, CAST(quarter(o_orderdate) AS INTEGER) AS quarter, o_orderpriority AS priority, CAST(o_totalprice AS DECIMAL(15,2)) AS p FROM orders)", ["year", "quarter", "priority"], "count(*) AS n, CAST(sum(p) AS DOUBLE) AS price"))
def date_parts_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    spec = CubeSpec((Dim("year", "year(o_orderdate)"), Dim("quarter", "quarter(o_orderdate)"), Dim("priority", "o_orderpriority")), (M.count("n"), M.money("price", "o_totalprice")))
    cells = spec.cells(table(spark, sf_dir, "orders"))
    return sequential.build_level(cells, spec, spec.plan(cells))


# --------------------------------------------------------------------------- streams
def _stream_agg() -> list[Column]:
    return [F.count(F.lit(1)).alias("n"), F.sum(F.col("value").cast("decimal(15,2)")).cast("double").alias("value")]


_STREAM_MEASURES = "count(*) AS n, CAST(sum(CAST(value AS DECIMAL(15,2))) AS DOUBLE) AS value"


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return stream.replay(spark, f"{sf_dir}/events.parquet")


def _stamped(df: DataFrame) -> DataFrame:
    """Window starts as local time without a zone, as the batch tables have them."""
    return df.withColumn("window_start", F.date_format("window_start", "yyyy-MM-dd HH:mm:ss"))


_DAY = "strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S')"


@query("stream_cube_tumbling", f"SELECT {_DAY} AS window_start, CAST(grouping_id(event_type) AS INTEGER) AS gid, event_type, {_STREAM_MEASURES} FROM events GROUP BY GROUPING SETS (({_DAY}, event_type), ({_DAY}))")
def stream_cube_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _stamped(stream.drain(stream.windowed_cube(_events(spark, sf_dir), ["event_type"], _stream_agg(), "1 day"), "complete"))


@query("stream_cube_sliding", "SELECT strftime(w, '%Y-%m-%d %H:%M:%S') AS window_start, CAST(grouping_id(event_type) AS INTEGER) AS gid, event_type, " + _STREAM_MEASURES + " FROM (SELECT event_type, value, date_trunc('day', ts) - to_days(CAST(k AS INTEGER)) AS w FROM events, range(2) r(k)) GROUP BY GROUPING SETS ((w, event_type), (w))")
def stream_cube_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _stamped(stream.drain(stream.windowed_cube(_events(spark, sf_dir), ["event_type"], _stream_agg(), "2 days", "1 day"), "complete"))


@query("stream_closed_windows", f"SELECT * FROM (SELECT {_DAY} AS window_start, CAST(grouping_id(event_type) AS INTEGER) AS gid, event_type, {_STREAM_MEASURES} FROM events WHERE date_trunc('day', ts) + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 2 DAY FROM events) GROUP BY GROUPING SETS (({_DAY}, event_type), ({_DAY})))")
def stream_closed_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Only windows that the watermark has closed, each written once."""
    return _stamped(stream.drain(stream.windowed_cube(_events(spark, sf_dir), ["event_type"], _stream_agg(), "1 day", late="2 days"), "append"))


@query("stream_late", f"SELECT * FROM (SELECT {_DAY} AS window_start, CAST(grouping_id(event_type) AS INTEGER) AS gid, event_type, {_STREAM_MEASURES} FROM events WHERE ts >= TIMESTAMP '2024-01-20' AND date_trunc('day', ts) + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 1 DAY FROM events) GROUP BY GROUPING SETS (({_DAY}, event_type), ({_DAY})))")
def stream_late(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows that arrive after the watermark has passed their window are dropped: here all before 20 January."""
    staging = Staging(spark, "late")
    events, cut, later = table(spark, sf_dir, "events"), *[F.lit(f"2024-01-{d}").cast("timestamp_ntz") for d in (20, 25)]
    # a batch drops rows by the watermark that the batch before it started with, so the late rows come third
    for part in (events.where(F.col("ts") >= later), events.where((F.col("ts") >= cut) & (F.col("ts") < later)), events.where(F.col("ts") < cut)):
        part.coalesce(1).write.mode("append").parquet(f"{staging.path}/in")
    source = stream.replay(spark, f"{staging.path}/in", files=1)
    return _stamped(stream.drain(stream.windowed_cube(source, ["event_type"], _stream_agg(), "1 day", late="1 day"), "append", staging))


@query("stream_session", """WITH e AS (SELECT user_id, ts, CASE WHEN ts <= lag(ts) OVER w + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
 s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e)
 SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS session_start, count(*) AS events FROM s GROUP BY user_id, k""")
def stream_session(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = stream.drain(stream.sessions(_events(spark, sf_dir), "user_id", "6 hours"), "complete")
    return out.select("user_id", F.date_format("session_start", "yyyy-MM-dd HH:mm:ss").alias("session_start"), "events")


@query("stream_merge_store", cube_sql("(SELECT event_type AS type, CAST(user_id % 16 AS INTEGER) AS u, CAST(value AS DECIMAL(15,2)) AS v FROM events)", ["type", "u"], "count(*) AS n, CAST(sum(v) AS DOUBLE) AS value"))
def stream_merge_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    spec = CubeSpec((Dim("type", "event_type"), Dim("u", "CAST(user_id % 16 AS INT)")), (M.count("n"), M.money("value", "value")))

    def build(cells: DataFrame) -> DataFrame:
        return cells.cube(*spec.names).agg(F.grouping_id().cast("int").alias("gid"), *[c for m in spec.measures for c in m.merged()]).select("gid", *spec.names, *spec.states)

    return spec.finish(stream.maintain(_events(spark, sf_dir), spec, build))


@query("stream_dedup", "SELECT event_type, count(*) AS n FROM events GROUP BY event_type")
def stream_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every event arrives twice; the copies within the watermark go."""
    staging = Staging(spark, "twice")
    events = table(spark, sf_dir, "events").select("event_id", "ts", "event_type")
    events.unionByName(events).write.parquet(f"{staging.path}/in")
    once = stream.deduplicated(stream.replay(spark, f"{staging.path}/in"), ["event_id"], late="60 days")
    return stream.drain(once, "append", staging).groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


@query("stream_static_join", "SELECT CAST(grouping_id(n_name, event_type) AS INTEGER) AS gid, n_name, event_type, count(*) AS n FROM events JOIN nation ON n_nationkey = user_id % 25 GROUP BY CUBE (n_name, event_type)")
def stream_static_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A cube over a dimension that a static table gives to the stream's rows."""
    static = table(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("long").alias("nation"), "n_name")
    events = stream.enriched(_events(spark, sf_dir).withColumn("nation", F.col("user_id") % 25), static, ["nation"])
    made = events.cube("n_name", "event_type").agg(F.grouping_id().cast("int").alias("gid"), F.count(F.lit(1)).alias("n"))
    return stream.drain(made.select("gid", "n_name", "event_type", "n"), "complete")


@query("stream_running_totals", "SELECT event_type, count(*) AS n, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS DOUBLE) / 100 AS total FROM events GROUP BY event_type")
def stream_running_totals(spark: SparkSession, sf_dir: str) -> DataFrame:
    """State kept by key across batches; the last row of a key has everything."""
    staging = Staging(spark, "parts")
    table(spark, sf_dir, "events").repartition(3, "event_id").write.parquet(f"{staging.path}/in")
    source = stream.replay(spark, f"{staging.path}/in", files=1)
    return stream.drain(stream.running_totals(source, "event_type", "value"), "update", staging).groupBy("event_type").agg(F.max("n").alias("n"), F.max_by("total", "n").alias("total"))


# --------------------------------------------------------------------------- functions from SQL
@query("udtf_tree", "SELECT CAST(g AS INTEGER) AS gid, CAST(g & (g - 1) AS INTEGER) AS parent_gid, CAST(4 - log2(g & -g) AS INTEGER) AS axis, CAST(g | ((g & -g) - 1) AS INTEGER) AS release_after, g % 2 = 1 AS leaf FROM range(1, 32) r(g)")
def udtf_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    sqlapi.register(spark)
    return spark.sql("SELECT * FROM cube_tree(5)")


@query("udtf_cuts", """SELECT CAST(i AS INTEGER) AS axis, CAST(k AS INTEGER) AS cuts FROM (
 SELECT a, b, c, d FROM range(4) w(a), range(4) x(b), range(4) y(c), range(4) z(d) WHERE a + b + c + d = 3
 ORDER BY 65 * 65 * 65 * ((1 << d) - 1) + 64 * 65 * 65 * ((1 << c) - 1) + 64 * 64 * 65 * ((1 << b) - 1) + 64 * 64 * 64 * ((1 << a) - 1), a DESC, b DESC, c DESC LIMIT 1), LATERAL (VALUES (0, a), (1, b), (2, c), (3, d)) v(i, k)""")
def udtf_cuts(spark: SparkSession, sf_dir: str) -> DataFrame:
    sqlapi.register(spark)
    return spark.sql("SELECT * FROM cube_cuts(array(64L, 64L, 64L, 64L), 3)")


@query("udtf_edges", "SELECT CAST(sum(pow(64, 4 - bit_count(g)) * ((1 << [1, 1, 1, 0][CAST(4 - log2(g & -g) AS INTEGER)]) - 1)) AS BIGINT) AS volume FROM range(1, 16) r(g)")
def udtf_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    sqlapi.register(spark)
    return spark.sql("SELECT sum(volume) AS volume FROM cube_edges(array(64L, 64L, 64L, 64L), array(1, 1, 1, 0))")


@query("udf_measure", "SELECT l_returnflag AS flag, round(exp(avg(ln(l_quantity))), 6) AS gm FROM lineitem GROUP BY ALL")
def udf_measure(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").groupBy(F.col("l_returnflag").alias("flag")).agg(F.round(sqlapi.geometric_mean("l_quantity"), 6).alias("gm"))
