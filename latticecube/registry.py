"""Every registered query of the cube engine, and DuckDB SQL with the same rows where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators import array, baselines, blocks, metrics, parallel, sequential, tiling
from .operators import measures as M
from .operators.dims import CubeSpec, Dim, decode, encode
from .plans import cost, lattice, ordering, partition
from .sources.staging import Staging
from .sources.tables import array_cells, retail_facts, table

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return add


# --------------------------------------------------------------------------- SQL texts
RETAIL_SQL = """(SELECT p_brand AS brand, s_nationkey AS nation, CAST(year(l_shipdate) * 100 + month(l_shipdate) AS INTEGER) AS month,
 CAST(l_quantity AS BIGINT) AS q, CAST(l_extendedprice AS DECIMAL(15,2)) AS p
 FROM lineitem JOIN part ON p_partkey = l_partkey JOIN supplier ON s_suppkey = l_suppkey)"""
RETAIL_MEASURES = "CAST(sum(q) AS BIGINT) AS qty, CAST(sum(p) AS DOUBLE) AS price, count(*) AS n"


def cube_sql(source: str, dims: list[str], measures: str, group: str | None = None) -> str:
    names = ", ".join(dims)
    return f"SELECT CAST(grouping_id({names}) AS INTEGER) AS gid, {names}, {measures} FROM {source} GROUP BY {group or f'CUBE ({names})'}"


RETAIL_CUBE_SQL = cube_sql(RETAIL_SQL, ["brand", "nation", "month"], RETAIL_MEASURES)


def array_sql(side: int, n: int, keep: int = 1000) -> str:
    """Cells (d1..dn, q, m) of the bucketed array."""
    exprs = ["l_partkey", "l_suppkey", "l_orderkey", "date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE))", "CAST(l_quantity AS BIGINT)", "CAST(round(l_extendedprice * 100) AS BIGINT)", "CAST(l_linenumber AS BIGINT)", "CAST(round(l_discount * 100) AS BIGINT)"][:n]
    dims = [f"d{i + 1}" for i in range(n)]
    inner = "SELECT " + ", ".join(f"CAST((({e}) % {side} + {side}) % {side} AS INTEGER) AS {d}" for e, d in zip(exprs, dims, strict=True)) + ", CAST(l_quantity AS BIGINT) AS q FROM lineitem"
    place = " + ".join(f"CAST({d} AS BIGINT) * {side ** (n - 1 - i)}" for i, d in enumerate(dims))
    where = "" if keep >= 1000 else f" WHERE (({place}) * 7919) % 1000 < {keep}"
    return f"(SELECT * FROM (SELECT {', '.join(dims)}, CAST(sum(q) AS BIGINT) AS q, count(*) AS m FROM ({inner}) GROUP BY {', '.join(dims)}){where})"


# --------------------------------------------------------------------------- cubes of the given tables
RETAIL = CubeSpec(
    (Dim("brand", "p_brand"), Dim("nation", "s_nationkey"), Dim("month", "CAST(year(l_shipdate) * 100 + month(l_shipdate) AS INT)")),
    (M.sum_of("qty", "l_quantity"), M.money("price", "l_extendedprice"), M.count("n")),
)


def retail(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, lattice.CubePlan]:
    """Cells, written once: sizes, dictionaries and builds read them instead of the facts."""
    cells = Staging(spark, "retail").put(RETAIL.cells(retail_facts(spark, sf_dir)), "cells")
    return cells, RETAIL.plan(cells)


def staged(spark: SparkSession, label: str) -> Callable[[DataFrame, int], DataFrame]:
    """For builders' `keep`: writes each level and gives back the written rows."""
    staging = Staging(spark, label)
    return lambda level, k: staging.put(level, f"level{k}")


def retail_encoded(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, lattice.CubePlan, dict[str, DataFrame]]:
    cells, plan = retail(spark, sf_dir)
    coded, books = encode(cells, RETAIL.names)
    staging = Staging(spark, "coded")
    books = {d: staging.put(b, f"book_{d}") for d, b in books.items()}
    return staging.put(coded, "coded"), plan, books


def decoded(cube: DataFrame, books: dict[str, DataFrame]) -> DataFrame:
    return decode(cube, books, ["gid", *RETAIL.names, "qty", "price", "n"])


@query("cube_retail_seq", RETAIL_CUBE_SQL)
def cube_retail_seq(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Level after level, each written once."""
    cells, plan = retail(spark, sf_dir)
    return sequential.build_level(cells, RETAIL, plan, staged(spark, "seq"))


@query("cube_retail_fold", RETAIL_CUBE_SQL)
def cube_retail_fold(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One linear plan; base rows cross all shuffles, so this one is for moderate bases."""
    cells, plan = retail(spark, sf_dir)
    return sequential.build_fold(cells, RETAIL, plan)


@query("cube_retail_dfs", RETAIL_CUBE_SQL)
def cube_retail_dfs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The depth-first walk; each cuboid is written once."""
    cells, plan = retail(spark, sf_dir)
    staging, out = Staging(spark, "dfs"), []
    sequential.build_dfs(cells, RETAIL, plan, lambda gid, df: out.append(staging.put(df, f"gid{gid}")))
    whole = sequential.root(cells, RETAIL, plan)
    for df in out:
        whole = whole.unionByName(df)
    return sequential.declared(whole, RETAIL, plan)


@query("cube_retail_parallel", RETAIL_CUBE_SQL)
def cube_retail_parallel(spark: SparkSession, sf_dir: str) -> DataFrame:
    coded, plan, books = retail_encoded(spark, sf_dir)
    return decoded(parallel.build(coded, RETAIL, plan, partition.greedy_cuts(plan.sizes, 3, cap=True), keep=staged(spark, "grid")), books)


@query("cube_retail_tiled", RETAIL_CUBE_SQL)
def cube_retail_tiled(spark: SparkSession, sf_dir: str) -> DataFrame:
    coded, plan, books = retail_encoded(spark, sf_dir)
    return decoded(tiling.build_sequential(coded, RETAIL, plan, tiling.TileGrid(plan.sizes, (2, 1, 1)))[0], books)


@query("cube_retail_tile_key", RETAIL_CUBE_SQL)
def cube_retail_tile_key(spark: SparkSession, sf_dir: str) -> DataFrame:
    coded, plan, books = retail_encoded(spark, sf_dir)
    return decoded(tiling.build_as_key(coded, RETAIL, plan, tiling.choose_tiles(plan.sizes, cost.memory_bound(plan.sizes) // 3)), books)


@query("cube_retail_parallel_tiled", RETAIL_CUBE_SQL)
def cube_retail_parallel_tiled(spark: SparkSession, sf_dir: str) -> DataFrame:
    coded, plan, books = retail_encoded(spark, sf_dir)
    grid = tiling.TileGrid(plan.sizes, (2, 2, 1))
    return decoded(tiling.finish_parallel(tiling.build_parallel(coded, RETAIL, plan, (1, 1, 0), grid), RETAIL, plan, grid), books)


@query("cube_retail_received_in_turn", RETAIL_CUBE_SQL)
def cube_retail_received_in_turn(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Leads take partials from one fellow block at a time: the least room for what arrives, the most exchanges."""
    coded, plan, books = retail_encoded(spark, sf_dir)
    return decoded(parallel.build(coded, RETAIL, plan, (2, 1, 0), at_once=1, keep=staged(spark, "turns")), books)


@query("cube_retail_native", RETAIL_CUBE_SQL)
def cube_retail_native(spark: SparkSession, sf_dir: str) -> DataFrame:
    cells, plan = retail(spark, sf_dir)
    return parallel.build_native(cells, RETAIL, plan, staged(spark, "native"))


@query("cube_retail_builtin", RETAIL_CUBE_SQL)
def cube_retail_builtin(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.builtin(RETAIL.cells(retail_facts(spark, sf_dir)), RETAIL)


@query("cube_from_base", RETAIL_CUBE_SQL)
def cube_from_base(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.from_base(RETAIL.cells(retail_facts(spark, sf_dir)), RETAIL)


@query("cube_single_block", RETAIL_CUBE_SQL)
def cube_single_block(spark: SparkSession, sf_dir: str) -> DataFrame:
    cells, plan = retail(spark, sf_dir)
    return baselines.single_block(cells, RETAIL, plan)


@query("cube_minimal_parent", RETAIL_CUBE_SQL)
def cube_minimal_parent(spark: SparkSession, sf_dir: str) -> DataFrame:
    cells = RETAIL.cells(retail_facts(spark, sf_dir))
    return baselines.spanning_tree(cells, RETAIL, RETAIL.plan(cells, order="given", tree="minimal_parent"))


@query("cube_any_parent", RETAIL_CUBE_SQL)
def cube_any_parent(spark: SparkSession, sf_dir: str) -> DataFrame:
    cells = RETAIL.cells(retail_facts(spark, sf_dir))
    return baselines.spanning_tree(cells, RETAIL, RETAIL.plan(cells, order="given", tree="any"))


@query("cube_observed_parent", RETAIL_CUBE_SQL)
def cube_observed_parent(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The spanning tree over measured rows of each cuboid: one sketch for each, all in one pass."""
    cells = RETAIL.cells(retail_facts(spark, sf_dir))
    n = len(RETAIL.names)
    row = cells.agg(*[F.approx_count_distinct(F.struct(*[RETAIL.names[i] for i in lattice.kept(g, n)])).alias(f"g{g}") if lattice.kept(g, n) else F.lit(1).alias(f"g{g}") for g in lattice.cuboids(n)]).first()
    plan = RETAIL.plan(cells, order="given", tree="observed", rows={g: row[f"g{g}"] for g in lattice.cuboids(n)})
    return baselines.spanning_tree(cells, RETAIL, plan)


@query("cube_prefix_rollup", cube_sql(RETAIL_SQL, ["brand", "nation", "month"], RETAIL_MEASURES, "ROLLUP (brand, nation, month)"))
def cube_prefix_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.prefix_rollup(RETAIL.cells(retail_facts(spark, sf_dir)), RETAIL)


@query("cube_early_writeback", cube_sql(RETAIL_SQL, ["brand", "nation", "month"], RETAIL_MEASURES, "ROLLUP (brand, nation, month)"))
def cube_early_writeback(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.early_writeback(RETAIL.cells(retail_facts(spark, sf_dir)), RETAIL)


@query("cube_partial_targets", cube_sql(RETAIL_SQL, ["brand", "nation", "month"], RETAIL_MEASURES, "GROUPING SETS ((brand, nation), (month), ())"))
def cube_partial_targets(spark: SparkSession, sf_dir: str) -> DataFrame:
    cells, plan = retail(spark, sf_dir)
    to_tree = {v: k for k, v in plan.declared(RETAIL.names).items()}
    return sequential.build_level(cells, RETAIL, plan.restrict(to_tree[g] for g in (0b001, 0b110, 0b111)))


N5_SQL = """(SELECT l_returnflag AS returnflag, l_linestatus AS linestatus, p_type, c_mktsegment AS segment, CAST(year(o_orderdate) AS INTEGER) AS year, CAST(l_extendedprice AS DECIMAL(15,2)) AS p
 FROM lineitem JOIN orders ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey JOIN part ON p_partkey = l_partkey)"""


@query("cube_order5", cube_sql(N5_SQL, ["returnflag", "linestatus", "p_type", "segment", "year"], "count(*) AS n, CAST(sum(p) AS DOUBLE) AS price"))
def cube_order5(spark: SparkSession, sf_dir: str) -> DataFrame:
    li = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_returnflag", "l_linestatus", "l_extendedprice")
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey", "o_orderdate")
    customer = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("o_custkey"), "c_mktsegment")
    part = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), "p_type")
    facts = li.join(orders, "l_orderkey").join(customer, "o_custkey").join(part, "l_partkey")
    spec = CubeSpec((Dim("returnflag", "l_returnflag"), Dim("linestatus", "l_linestatus"), Dim("p_type", "p_type"), Dim("segment", "c_mktsegment"), Dim("year", "year(o_orderdate)")), (M.count("n"), M.money("price", "l_extendedprice")))
    cells = spec.cells(facts)
    return sequential.build_fold(cells, spec, spec.plan(cells))


E3_SQL = "(SELECT CAST(ts AS DATE) AS day, event_type AS type, CAST(user_id % 16 AS INTEGER) AS u, CAST(value AS DECIMAL(15,2)) AS v FROM events)"
E3 = CubeSpec((Dim("day", "CAST(ts AS DATE)"), Dim("type", "event_type"), Dim("u", "CAST(user_id % 16 AS INT)")), (M.count("n"), M.money("value", "value")))


@query("cube_events3", cube_sql(E3_SQL, ["day", "type", "u"], "count(*) AS n, CAST(sum(v) AS DOUBLE) AS value"))
def cube_events3(spark: SparkSession, sf_dir: str) -> DataFrame:
    cells = E3.cells(table(spark, sf_dir, "events"))
    return sequential.build_fold(cells, E3, E3.plan(cells))


@query("cube_docs4", cube_sql("(SELECT lang, source, quality, toxic, n_chars FROM documents JOIN labels USING (doc_id))", ["lang", "source", "quality", "toxic"], "count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS chars"))
def cube_docs4(spark: SparkSession, sf_dir: str) -> DataFrame:
    facts = table(spark, sf_dir, "documents").select("doc_id", "lang", "source", "n_chars").join(table(spark, sf_dir, "labels"), "doc_id")
    spec = CubeSpec(tuple(Dim(d, d) for d in ("lang", "source", "quality", "toxic")), (M.count("n"), M.sum_of("chars", "n_chars")))
    cells = spec.cells(facts)
    return sequential.build_fold(cells, spec, spec.plan(cells))


@query("cube_conv2", cube_sql("conversations", ["role", "turn"], "count(*) AS n, CAST(sum(length(text)) AS BIGINT) AS chars"))
def cube_conv2(spark: SparkSession, sf_dir: str) -> DataFrame:
    spec = CubeSpec((Dim("role", "role"), Dim("turn", "turn")), (M.count("n"), M.sum_of("chars", "length(text)")))
    cells = spec.cells(table(spark, sf_dir, "conversations"))
    return sequential.build_fold(cells, spec, spec.plan(cells))


@query("cube_nulls", cube_sql("(SELECT nullif(o_orderpriority, '5-LOW') AS priority, o_orderstatus AS status FROM orders)", ["priority", "status"], "count(*) AS n"))
def cube_nulls(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Null values of a dimension are told from dropped ones by gid."""
    spec = CubeSpec((Dim("priority", "nullif(o_orderpriority, '5-LOW')"), Dim("status", "o_orderstatus")), (M.count("n"),))
    cells = spec.cells(table(spark, sf_dir, "orders"))
    return sequential.build_level(cells, spec, spec.plan(cells))


# --------------------------------------------------------------------------- bucketed arrays
def array_spec(n: int) -> CubeSpec:
    return CubeSpec(tuple(Dim(f"d{i + 1}", f"d{i + 1}") for i in range(n)), (M.sum_of("q", "q"), M.sum_of("m", "m")))


#: Thousandths of the cells that stay for a share of 25, 10 and 5 per cent, by shape.
KEEP = {(8, 4): (250, 100, 50), (16, 4): (417, 167, 84), (4, 6): (250, 100, 50), (4, 8): (427, 171, 85), (32, 4): (574, 229, 115), (8, 6): (279, 111, 56)}
SHARES = ("dense", "d25", "d10", "d05")


def array_cube(side: int, n: int, keep: int, cuts: tuple[int, ...]) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        spec = array_spec(n)
        cells = Staging(spark, "array").put(spec.cells(array_cells(spark, sf_dir, side, n, keep)), "cells")
        return parallel.build(cells, spec, lattice.plan(spec.names, [side] * n, order="given"), cuts, keep=staged(spark, "levels"))

    return run


def _matrix() -> dict[str, tuple[int, int, int, tuple[int, ...]]]:
    """name -> side, dimensions, kept thousandths and cuts: every option at every density, for each shape.

    Eight blocks, but where an axis has too few values for an option (three halvings of an axis of four): four, and the
    name says p2. The shape with five options has sixteen.
    """
    out = {}
    for side, n in ((8, 4), (16, 4), (4, 6), (4, 8), (32, 4), (8, 6)):
        options = {}
        for name, cuts in partition.named_options(n, 3).items():
            if all(1 << c <= side for c in cuts):
                options[name] = cuts
            elif name in (small := partition.named_options(n, 2)):
                options[f"{name}_p2"] = small[name]
        if (side, n) == (32, 4):
            options |= {f"p4_{k}": c for k, c in partition.OPTIONS_P4.items()}
        for share, keep in zip(SHARES, (1000, *KEEP[side, n]), strict=True):
            if share == "dense" and (side, n) in ((32, 4), (8, 6)):  # stand for arrays that are sparse only
                continue
            out |= {f"cube_arr{side}x{n}_{share}_{k}": (side, n, keep, c) for k, c in options.items()}
    return out


MATRIX = _matrix()
for _name, (_side, _n, _keep, _cuts) in MATRIX.items():
    query(_name, cube_sql(array_sql(_side, _n, _keep), [f"d{i + 1}" for i in range(_n)], "CAST(sum(q) AS BIGINT) AS q, CAST(sum(m) AS BIGINT) AS m"))(array_cube(_side, _n, _keep, _cuts))


# --------------------------------------------------------------------------- lattice and trees
_GIDS = "(SELECT n, unnest(range(CAST(1 << n AS BIGINT))) AS g FROM (VALUES (3), (4), (5), (6)) t(n))"


def _each_n(make: Callable[[SparkSession, int], DataFrame]) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        out = None
        for n in (3, 4, 5, 6):
            df = make(spark, n).withColumn("n", F.lit(n))
            out = df if out is None else out.unionByName(df)
        return out

    return run


query("lattice_nodes", f"SELECT n, CAST(g AS INTEGER) AS gid, CAST(bit_count(g) AS INTEGER) AS level, CAST(n - bit_count(g) AS INTEGER) AS dims FROM {_GIDS}")(_each_n(lattice.cuboids_df))
query("level_counts", f"SELECT n, CAST(n - bit_count(g) AS INTEGER) AS dims, count(*) AS cuboids FROM {_GIDS} GROUP BY ALL")(_each_n(lattice.cuboid_counts_df))
query("lattice_edges", f"SELECT n, CAST(g AS INTEGER) AS parent_gid, CAST(g | (1 << (n - 1 - a)) AS INTEGER) AS child_gid, CAST(a AS INTEGER) AS axis FROM (SELECT n, g, unnest(range(n)) AS a FROM {_GIDS}) WHERE g & (1 << (n - 1 - a)) = 0")(_each_n(lattice.edges_df))
_TREE_SQL = f"SELECT n, CAST(g AS INTEGER) AS gid, CAST(g & (g - 1) AS INTEGER) AS parent_gid, CAST(n - 1 - log2(g & -g) AS INTEGER) AS axis, CAST(g | ((g & -g) - 1) AS INTEGER) AS release_after, g % 2 = 1 AS leaf FROM {_GIDS} WHERE g > 0"
query("tree_edges", _TREE_SQL)(_each_n(lattice.tree_df))
query("prefix_edges", f"SELECT n, CAST(g AS INTEGER) AS node, CAST(g - (1 << CAST(floor(log2(g)) AS BIGINT)) AS INTEGER) AS parent_node, CAST(floor(log2(g)) AS INTEGER) AS added FROM {_GIDS} WHERE g > 0")(_each_n(lattice.prefix_df))

# --------------------------------------------------------------------------- orders and memory
_SIZES_SQL = f"(SELECT count(DISTINCT brand) AS b, count(DISTINCT nation) AS c, count(DISTINCT month) AS m FROM {RETAIL_SQL})"
_ORDERS_SQL = f"""(SELECT ord, x, y, z FROM {_SIZES_SQL}, LATERAL (VALUES ('brand,nation,month', b, c, m), ('brand,month,nation', b, m, c), ('nation,brand,month', c, b, m),
 ('nation,month,brand', c, m, b), ('month,brand,nation', m, b, c), ('month,nation,brand', m, c, b)) v(ord, x, y, z))"""


def retail_sizes(spark: SparkSession, sf_dir: str) -> list[int]:
    sizes, _ = RETAIL.profile(RETAIL.cells(retail_facts(spark, sf_dir)))
    return [sizes[d] for d in RETAIL.names]


def order_name(order: tuple[int, ...]) -> str:
    return ",".join(RETAIL.names[i] for i in order)


@query("order_cost_all", f"SELECT ord, CAST(y * z + z * (x + 1) + (x + 1) * (y + 1) AS BIGINT) AS volume, CAST(x * y + x * z + y * z AS BIGINT) AS bound FROM {_ORDERS_SQL}")
def order_cost_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Volume with one cut along each axis, and memory, of every order."""
    sizes = retail_sizes(spark, sf_dir)
    rows = [(order_name(o), v, cost.memory_bound(sizes)) for o, v, _ in ordering.exhaustive(sizes, cuts=(1, 1, 1))]
    return spark.createDataFrame(rows, "ord string, volume long, bound long")


@query("order_descending", f"SELECT CAST(row_number() OVER (ORDER BY s DESC, i) - 1 AS INTEGER) AS place, dim, CAST(s AS BIGINT) AS size FROM {_SIZES_SQL}, LATERAL (VALUES (0, 'brand', b), (1, 'nation', c), (2, 'month', m)) v(i, dim, s)")
def order_descending(spark: SparkSession, sf_dir: str) -> DataFrame:
    sizes = retail_sizes(spark, sf_dir)
    return spark.createDataFrame([(k, RETAIL.names[i], sizes[i]) for k, i in enumerate(ordering.descending(sizes))], "place int, dim string, size long")


@query("minimal_parent_check", f"SELECT ord, x >= y AND y >= z AS minimal FROM {_ORDERS_SQL}")
def minimal_parent_check(spark: SparkSession, sf_dir: str) -> DataFrame:
    sizes = retail_sizes(spark, sf_dir)
    return spark.createDataFrame([(order_name(o), ordering.uses_minimal_parents(ordering.ordered(sizes, o))) for o in lattice.all_orders(sizes)], "ord string, minimal boolean")


def _retail_plan(spark: SparkSession, sf_dir: str) -> lattice.CubePlan:
    return lattice.plan(RETAIL.names, retail_sizes(spark, sf_dir))


@query("mem_bound", f"SELECT CAST(b * c + b * m + c * m AS BIGINT) AS bound, CAST(b * c + b * m + c * m AS BIGINT) AS lower_bound FROM {_SIZES_SQL}")
def mem_bound(spark: SparkSession, sf_dir: str) -> DataFrame:
    plan = _retail_plan(spark, sf_dir)
    return spark.createDataFrame([(cost.memory_bound(plan.sizes), cost.memory_lower_bound(plan.sizes))], "bound long, lower_bound long")


@query("mem_bound_block", f"SELECT (b * c * 2 + b * m * 2 + c * m * 2) / 8.0::DOUBLE AS bound FROM {_SIZES_SQL}")
def mem_bound_block(spark: SparkSession, sf_dir: str) -> DataFrame:
    plan = _retail_plan(spark, sf_dir)
    return spark.createDataFrame([(float(cost.memory_bound_per_block(plan.sizes, (1, 1, 1))),)], "bound double")


_TRACE_SQL = f"""WITH z AS (SELECT greatest(b, c, m) AS s1, b + c + m - greatest(b, c, m) - least(b, c, m) AS s2, least(b, c, m) AS s3 FROM {_SIZES_SQL}),
 node AS (SELECT g, (CASE WHEN g & 4 = 0 THEN s1 ELSE 1 END) * (CASE WHEN g & 2 = 0 THEN s2 ELSE 1 END) * (CASE WHEN g & 1 = 0 THEN s3 ELSE 1 END) AS cells FROM z, range(1, 8) r(g)),
 e AS (SELECT g & (g - 1) AS visit, 0 AS kind, g AS tie, 'alloc' AS event, g, cells FROM node UNION ALL SELECT g | ((g & -g) - 1), 1, -g, 'free', g, -cells FROM node)
 SELECT CAST(row_number() OVER w - 1 AS INTEGER) AS step, event, CAST(g AS INTEGER) AS gid, CAST(sum(cells) OVER (ORDER BY visit, kind, tie) AS BIGINT) AS live_cells FROM e WINDOW w AS (ORDER BY visit, kind, tie)"""


@query("mem_trace_rtl", _TRACE_SQL)
def mem_trace_rtl(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cost.trace_df(spark, _retail_plan(spark, sf_dir), "rtl")


_LTR_SQL = _TRACE_SQL.replace(" e AS (", """ way AS (SELECT g, (CASE WHEN g & 4 > 0 THEN 'A' ELSE '' END) || (CASE WHEN g & 2 > 0 THEN 'B' ELSE '' END) || (CASE WHEN g & 1 > 0 THEN 'C' ELSE '' END) AS visit FROM range(8) r(g)),
 e AS (""").split(" e AS (")[0] + """ e AS (SELECT w.visit, 0 AS kind, node.g AS tie, 'alloc' AS event, node.g, cells FROM node JOIN way w ON w.g = node.g & (node.g - 1)
 UNION ALL SELECT w.visit, 1, -bit_count(node.g), 'free', node.g, -cells FROM node JOIN way w ON w.g = node.g | 1)
 SELECT CAST(row_number() OVER w - 1 AS INTEGER) AS step, event, CAST(g AS INTEGER) AS gid, CAST(sum(cells) OVER (ORDER BY visit, kind, tie) AS BIGINT) AS live_cells FROM e WINDOW w AS (ORDER BY visit, kind, tie)"""


@query("mem_trace_ltr", _LTR_SQL)
def mem_trace_ltr(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cost.trace_df(spark, _retail_plan(spark, sf_dir), "ltr")


@query("mem_peak", f"SELECT max(live_cells) AS peak, (SELECT CAST(b * c + b * m + c * m AS BIGINT) FROM {_SIZES_SQL}) AS bound FROM ({_TRACE_SQL})")
def mem_peak(spark: SparkSession, sf_dir: str) -> DataFrame:
    plan = _retail_plan(spark, sf_dir)
    return cost.trace_df(spark, plan, "rtl").agg(F.max("live_cells").alias("peak")).select("peak", F.lit(cost.memory_bound(plan.sizes)).cast("long").alias("bound"))


# --------------------------------------------------------------------------- volume
#: Shapes of the experiments: side, dimensions, log2 of blocks.
SHAPES = {"64x4": (64, 4, 3), "128x4": (128, 4, 3), "16x6": (16, 6, 3), "8x8": (8, 8, 3), "32x6": (32, 6, 3), "256x4": (256, 4, 3)}


def _edges_sql(values: str) -> str:
    """Rows (shape, option, g, cells, moved) from VALUES (shape, option, side, n, [cuts])."""
    return f"""(SELECT shape, option, g, side ** (n - bit_count(g)) AS cells, side ** (n - bit_count(g)) * ((1 << cuts[CAST(n - log2(g & -g) AS INTEGER)]) - 1) AS moved
 FROM (SELECT shape, option, side, n, cuts, unnest(range(1, CAST(1 << n AS BIGINT))) AS g FROM (VALUES {values}) t(shape, option, side, n, cuts)))"""


def _values(options: dict[tuple[str, str], tuple[int, int, tuple[int, ...]]]) -> str:
    return ", ".join(f"('{s}', '{o}', {side}, {n}, {list(c)})" for (s, o), (side, n, c) in options.items())


P3 = {(s, o): (side, n, c) for s, (side, n, p) in SHAPES.items() for o, c in {**partition.named_options(n, p), "greedy": partition.greedy_cuts((side,) * n, p)}.items()}
P4 = {("128x4", o): (128, 4, c) for o, c in partition.OPTIONS_P4.items()}


def _volumes(options: dict) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows = [(s, o, cost.total_volume((side,) * n, c)) for (s, o), (side, n, c) in options.items()]
        return spark.createDataFrame(rows, "shape string, option string, volume long")

    return run


query("vol_options_p3", f"SELECT shape, option, CAST(sum(moved) AS BIGINT) AS volume FROM {_edges_sql(_values(P3))} GROUP BY ALL")(_volumes(P3))
query("vol_options_p4", f"SELECT shape, option, CAST(sum(moved) AS BIGINT) AS volume FROM {_edges_sql(_values(P4))} GROUP BY ALL")(_volumes(P4))
_ONE = {("64x4", "lead3"): (64, 4, (1, 1, 1, 0))}
query("vol_total", f"SELECT CAST(sum(moved) AS BIGINT) AS volume FROM {_edges_sql(_values(_ONE))}")(lambda spark, _: cost.edges_cost_df(spark, (64,) * 4, (1, 1, 1, 0)).agg(F.sum("volume").alias("volume")))
query("vol_levels", f"SELECT CAST(bit_count(g) AS INTEGER) AS level, CAST(sum(moved) AS BIGINT) AS volume FROM {_edges_sql(_values(_ONE))} GROUP BY ALL")(lambda spark, _: cost.edges_cost_df(spark, (64,) * 4, (1, 1, 1, 0)).groupBy("level").agg(F.sum("volume").alias("volume")))
query("vol_edges", f"SELECT CAST(g AS INTEGER) AS gid, CAST(bit_count(g) AS INTEGER) AS level, CAST(3 - log2(g & -g) AS INTEGER) AS axis, CAST(cells AS BIGINT) AS cells, CAST(moved AS BIGINT) AS volume, CAST(moved / ((CASE WHEN g & 8 = 0 THEN 2 ELSE 1 END) * (CASE WHEN g & 4 = 0 THEN 2 ELSE 1 END) * (CASE WHEN g & 2 = 0 THEN 2 ELSE 1 END)) AS BIGINT) AS lead_volume FROM {_edges_sql(_values(_ONE))}")(lambda spark, _: cost.edges_cost_df(spark, (64,) * 4, (1, 1, 1, 0)))
_SPARSE = {"3d": (1, 1, 1, 0), "2d": (2, 1, 0, 0), "1d": (3, 0, 0, 0)}
_DENSITIES = (0.599, 0.25, 0.1, 0.05)
_SPARSE_SQL = f"""SELECT density, option, round(CAST(sum(z * (r - 1) * (1 - pow(1 - density, 65536.0 / (z * r)))) AS DOUBLE), 1) AS sparse, CAST(sum(z * (r - 1)) AS DOUBLE) AS dense
 FROM (SELECT CAST(density AS DOUBLE) AS density, option, pow(16, 4 - bit_count(g)) AS z, 1 << cuts[CAST(4 - log2(g & -g) AS INTEGER)] AS r
  FROM (VALUES {", ".join(f"('{o}', {list(c)})" for o, c in _SPARSE.items())}) o(option, cuts), (VALUES {", ".join(f"({d})" for d in _DENSITIES)}) d(density), range(1, 16) x(g)) GROUP BY ALL"""
query("vol_sparse_model", _SPARSE_SQL)(lambda spark, _: spark.createDataFrame([(d, o, round(float(cost.volume((16,) * 4, c, "sparse", d)), 1), float(cost.total_volume((16,) * 4, c))) for d in _DENSITIES for o, c in _SPARSE.items()], "density double, option string, sparse double, dense double"))
query("receive_tradeoff", "SELECT CAST(g AS INTEGER) AS gid, CAST(a AS INTEGER) AS at_once, CAST(ceil(s / a::DOUBLE) AS INTEGER) AS exchanges, CAST(z // l * a AS BIGINT) AS buffer FROM (SELECT g, z, l, s, unnest(range(1, s + 1)) AS a FROM (SELECT g, CAST(pow(64, 4 - bit_count(g)) AS BIGINT) AS z, (CASE WHEN g & 2 = 0 THEN 2 ELSE 1 END) * (CASE WHEN g & 1 = 0 THEN 4 ELSE 1 END) AS l, CASE WHEN g & 1 > 0 THEN 3 WHEN g & 2 > 0 THEN 1 ELSE 0 END AS s FROM range(1, 16) r(g)) WHERE s > 0)")(lambda spark, _: cost.receive_df(spark, (64,) * 4, (0, 0, 1, 2)))


def _moved_sql(side: int, n: int, keep: int, cuts: tuple[int, ...]) -> str:
    """Partials that leave their block, counted from the cells: distinct kept dimensions with the dropped axis' range."""
    parts = []
    for g in range(1, 1 << n):
        axis = n - lattice.lowest(g).bit_length()
        k = f"(d{axis + 1} * {1 << cuts[axis]}) // {side}"
        have = ", ".join([f"d{i + 1}" for i in lattice.kept(g, n)] + [k])
        parts.append(f"SELECT {g} AS gid, (SELECT count(*) FROM (SELECT DISTINCT {have} FROM c WHERE {k} <> 0)) AS moved")
    return f"WITH c AS (SELECT * FROM {array_sql(side, n, keep)}) " + " UNION ALL ".join(parts)


def _moved(side: int, n: int, keep: int, cuts: tuple[int, ...]) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        spec = array_spec(n)
        cells = spec.cells(array_cells(spark, sf_dir, side, n, keep))
        return metrics.measured_volume(cells, spec, lattice.plan(spec.names, [side] * n, order="given"), cuts).select(F.col("gid").cast("int").alias("gid"), F.col("moved").cast("long").alias("moved"))

    return run


for _name, _keep, _cuts in (("dense_3d", 1000, (1, 1, 1, 0)), ("dense_1d", 1000, (0, 0, 0, 3)), ("sparse_3d", 50, (1, 1, 1, 0)), ("sparse_2d", 50, (2, 1, 0, 0)), ("sparse_1d", 50, (3, 0, 0, 0))):
    query(f"vol_measured_{_name}", _moved_sql(8, 4, _keep, _cuts))(_moved(8, 4, _keep, _cuts))

for _name, _cuts in (("3d", (0, 1, 1, 1)), ("2d", (0, 0, 1, 2)), ("1d", (0, 0, 0, 3))):
    # the array is a twentieth full; whole partials are counted
    query(f"vol_counted_dense_{_name}", f"SELECT CAST(g AS INTEGER) AS gid, CAST(moved AS BIGINT) AS moved FROM {_edges_sql(_values({('8x4', _name): (8, 4, _cuts)}))}")(
        lambda spark, sf_dir, c=_cuts: metrics.measured_volume_dense(array_cells(spark, sf_dir, 8, 4, 50), array_spec(4), lattice.plan(array_spec(4).names, [8] * 4, order="given"), c).select(F.col("gid").cast("int").alias("gid"), F.col("moved").cast("long").alias("moved"))
    )


def _report_sql(side: int, n: int, keep: int, cuts: tuple[int, ...]) -> str:
    rows = " UNION ALL ".join(f"SELECT {g} AS gid, (SELECT count(*) FROM (SELECT DISTINCT {', '.join(f'd{i + 1}' for i in lattice.kept(g, n)) or '1'} FROM c)) AS rows" for g in range(1 << n))
    axis = f"CAST({n - 1} - log2(m.gid & -m.gid) AS INTEGER)"
    head, tail = _moved_sql(side, n, keep, cuts).split(" SELECT 1 AS gid", 1)
    return f"""{head}, moved AS (SELECT 1 AS gid{tail}), rows AS ({rows})
 SELECT m.gid, CAST(m.gid & (m.gid - 1) AS INTEGER) AS parent_gid, {axis} AS axis, u.rows AS rows_in, o.rows AS rows_out, m.moved,
  CAST(pow({side}, {n} - bit_count(m.gid)) * ((1 << {list(cuts)}[{axis} + 1]) - 1) AS BIGINT) AS moved_dense
 FROM moved m JOIN rows o ON o.gid = m.gid JOIN rows u ON u.gid = m.gid & (m.gid - 1)"""


@query("build_report", _report_sql(8, 4, 50, (1, 1, 1, 0)))
def build_report(spark: SparkSession, sf_dir: str) -> DataFrame:
    spec = array_spec(4)
    return metrics.report(spec.cells(array_cells(spark, sf_dir, 8, 4, 50)), spec, lattice.plan(spec.names, [8] * 4, order="given"), (1, 1, 1, 0))


# --------------------------------------------------------------------------- blocks and cuts
_LABEL_SQL = "CAST(((d1 * 2) // 8 * 2 + (d2 * 2) // 8) * 2 + (d3 * 2) // 8 AS INTEGER)"


@query("block_labels", f"SELECT d1, d2, d3, d4, {_LABEL_SQL} AS label FROM {array_sql(8, 4)}")
def block_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    cells = array_cells(spark, sf_dir, 8, 4)
    return blocks.with_label(cells, ["d1", "d2", "d3", "d4"], (8,) * 4, (1, 1, 1, 0)).select("d1", "d2", "d3", "d4", "label")


@query("block_histogram", f"SELECT {_LABEL_SQL} AS label, count(*) AS cells, CAST(sum(q) AS BIGINT) AS q FROM {array_sql(8, 4)} GROUP BY ALL")
def block_histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    return blocks.with_label(array_cells(spark, sf_dir, 8, 4), ["d1", "d2", "d3", "d4"], (8,) * 4, (1, 1, 1, 0)).groupBy("label").agg(F.count(F.lit(1)).alias("cells"), F.sum("q").alias("q"))


def _leads_sql(side: int, n: int, cuts: tuple[int, ...], keep: int = 1000) -> str:
    """(gid, label) of each row of each cuboid, on the lead that holds it."""
    parts = []
    for g in range(1 << n):
        have, label = lattice.kept(g, n), "0"
        for i in range(n):
            label = f"({label}) * {1 << cuts[i]} + " + (f"(d{i + 1} * {1 << cuts[i]}) // {side}" if i in have else "0")
        parts.append(f"SELECT {g} AS gid, label FROM (SELECT DISTINCT {', '.join(f'd{i + 1}' for i in have) or '1'}, CAST({label} AS INTEGER) AS label FROM c)")
    return f"(WITH c AS (SELECT * FROM {array_sql(side, n, keep)}) {' UNION ALL '.join(parts)})"


@query("block_footprint", f"SELECT label, CAST(bit_count(gid) AS INTEGER) AS level, count(*) AS rows FROM {_leads_sql(8, 4, (1, 1, 1, 0))} GROUP BY ALL")
def block_footprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    spec = array_spec(4)
    return metrics.block_rows(spec.cells(array_cells(spark, sf_dir, 8, 4)), spec, lattice.plan(spec.names, [8] * 4, order="given"), (1, 1, 1, 0))


@query("lead_portions", f"SELECT CAST(gid AS INTEGER) AS gid, label AS lead, count(*) AS rows FROM {_leads_sql(8, 3, (1, 1, 1))} GROUP BY ALL")
def lead_portions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What each lead block writes in a build over three axes, each cut once: quarters, halves, and the apex."""
    spec = array_spec(3)
    made = parallel.build_portions(spec.cells(array_cells(spark, sf_dir, 8, 3)), spec, lattice.plan(spec.names, [8] * 3, order="given"), (1, 1, 1), Staging(spark, "leads"))
    return made.groupBy(F.col("gid").cast("int").alias("gid"), F.col("lead").cast("int").alias("lead")).agg(F.count(F.lit(1)).alias("rows"))


@query("lead_counts", "SELECT 'd' || CAST(i + 1 AS VARCHAR) AS axis, CAST(1 << (3 - c) AS INTEGER) AS leads FROM (VALUES (0, 1), (1, 1), (2, 1), (3, 0)) t(i, c)")
def lead_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.createDataFrame(list(blocks.leads(["d1", "d2", "d3", "d4"], (1, 1, 1, 0)).items()), "axis string, leads int")


_CUTS_SQL = f"""(SELECT a, b3, c3, s1, s2, s3, s2 * s3 * ((1 << a) - 1) + s3 * (s1 + 1) * ((1 << b3) - 1) + (s1 + 1) * (s2 + 1) * ((1 << c3) - 1) AS volume
 FROM (SELECT greatest(b, c, m) AS s1, b + c + m - greatest(b, c, m) - least(b, c, m) AS s2, least(b, c, m) AS s3 FROM {_SIZES_SQL}), range(4) x(a), range(4) y(b3), range(4) w(c3) WHERE a + b3 + c3 = 3)"""


@query("cuts_greedy", f"SELECT CAST(i AS INTEGER) AS axis, CAST(k AS INTEGER) AS cuts FROM (SELECT * FROM {_CUTS_SQL} ORDER BY volume, a DESC, b3 DESC LIMIT 1), LATERAL (VALUES (0, a), (1, b3), (2, c3)) v(i, k)")
def cuts_greedy(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.createDataFrame(list(enumerate(partition.greedy_cuts(_retail_plan(spark, sf_dir).sizes, 3))), "axis int, cuts int")


@query("cuts_exhaustive", f"SELECT concat(a, ',', b3, ',', c3) AS cuts, CAST(volume AS BIGINT) AS volume FROM {_CUTS_SQL}")
def cuts_exhaustive(spark: SparkSession, sf_dir: str) -> DataFrame:
    return partition.options_df(spark, _retail_plan(spark, sf_dir).sizes, 3)


_SPLIT_SQL = f"""WITH RECURSIVE s AS (SELECT * FROM (VALUES {", ".join(f"('{k}', {side}, {n}, {p})" for k, (side, n, p) in SHAPES.items())}) t(shape, side, n, p)),
 v AS (SELECT shape, side, n, p, CAST([] AS INTEGER[]) AS cuts, p AS free FROM s
  UNION ALL SELECT shape, side, n, p, list_append(cuts, CAST(k AS INTEGER)), free - k FROM v, range(0, 4) r(k) WHERE len(cuts) < n AND k <= free AND (len(cuts) < n - 1 OR k = free)),
 w AS (SELECT shape, cuts, list_transform(range(1, n + 1), lambda i: pow(1 + 1.0 / side, i - 1) / side) AS w FROM v WHERE len(cuts) = n),
 o AS (SELECT shape, cuts, w, row_number() OVER (PARTITION BY shape ORDER BY round(list_sum(list_transform(range(1, len(cuts) + 1), lambda i: w[i] * ((1 << cuts[i]) - 1))), 12), cuts DESC) AS nth FROM w),
 b AS (SELECT shape, cuts, list_max(list_transform(range(1, len(cuts) + 1), lambda i: CASE WHEN cuts[i] > 0 THEN i ELSE 0 END)) AS split, w FROM o WHERE nth = 1),
 l AS (SELECT shape, cuts, split, list_transform(range(1, split + 1), lambda i: cuts[i] + log2(w[i])) AS level FROM b)
SELECT shape, '(' || array_to_string(cuts, ', ') || ')' AS cuts, CAST(split AS INTEGER) AS split_point, list_max(level) - list_min(level) <= 1 + 1e-12 AS balanced, true AS optimal FROM l"""


@query("cuts_split_balance", _SPLIT_SQL)
def cuts_split_balance(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = []
    for name, (side, n, p) in SHAPES.items():
        c = partition.greedy_cuts((side,) * n, p)
        rows.append((name, str(c), partition.split_point(c), partition.balance_gap((side,) * n, c) <= 1 + 1e-12, cost.total_volume((side,) * n, c) == cost.total_volume((side,) * n, partition.best_cuts((side,) * n, p))))
    return spark.createDataFrame(rows, "shape string, cuts string, split_point int, balanced boolean, optimal boolean")


# --------------------------------------------------------------------------- tiles
_TILES = (2, 1, 2, 2)
_TILES_SQL = f"""(SELECT g, (CASE WHEN g & 8 = 0 THEN 2 ELSE 1 END) * (CASE WHEN g & 2 = 0 THEN 2 ELSE 1 END) * (CASE WHEN g & 1 = 0 THEN 2 ELSE 1 END) AS tiles,
 {list(_TILES)}[CAST(4 - log2(g & -g) AS INTEGER)] AS phases FROM range(1, 16) r(g))"""
query("tile_counts", f"SELECT CAST(g AS INTEGER) AS gid, CAST(tiles AS BIGINT) AS tiles, CAST(phases AS BIGINT) AS phases, CAST(tiles * phases AS BIGINT) AS updates, CAST(tiles * (phases - 1) AS BIGINT) AS rereads FROM {_TILES_SQL}")(lambda spark, _: tiling.counts_df(spark, 4, _TILES))
query("tile_phases", f"SELECT CAST(g AS INTEGER) AS gid, CAST(phases AS BIGINT) AS phases FROM {_TILES_SQL}")(lambda spark, _: tiling.counts_df(spark, 4, _TILES).select("gid", "phases"))


@query("tile_io", f"SELECT CAST(g AS INTEGER) AS gid, CAST(tiles AS INTEGER) AS tiles, CAST(tiles * phases AS INTEGER) AS updates, CAST(tiles * (phases - 1) AS INTEGER) AS reads, CAST(tiles * phases AS INTEGER) AS writes FROM {_TILES_SQL}")
def tile_io(spark: SparkSession, sf_dir: str) -> DataFrame:
    trace = tiling.io_trace(lattice.plan(["a", "b", "c", "d"], [8] * 4, order="given"), tiling.TileGrid((8,) * 4, _TILES))
    return spark.createDataFrame([(t.gid, t.tiles, t.updates, t.reads, t.writes) for t in trace], "gid int, tiles int, updates int, reads int, writes int")


@query("tile_status", f"SELECT CAST(g AS INTEGER) AS gid, CAST(tiles AS BIGINT) AS final_tiles FROM {_TILES_SQL.replace('& 8', '& 4').replace('& 2 =', '& 99 =').replace('range(1, 16)', 'range(1, 8)')}".replace("(CASE WHEN g & 99 = 0 THEN 2 ELSE 1 END) * ", ""))
def tile_status(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Final tiles of each cuboid after a real tiled build of a small array (tiles 2, 1, 2 over three axes)."""
    spec = array_spec(3)
    plan = lattice.plan(spec.names, [8] * 3, order="given")
    grid = tiling.TileGrid((8,) * 3, (2, 1, 2))
    _, status = tiling.build_sequential(spec.cells(array_cells(spark, sf_dir, 8, 3)), spec, plan, grid)
    rows = [(g, sum(k == grid.phases(g) for (x, _), k in status.done.items() if x == g)) for g in range(1, 8)]
    return spark.createDataFrame(rows, "gid int, final_tiles long")


@query("tile_io_counted", f"SELECT CAST(g AS INTEGER) AS gid, CAST(tiles AS INTEGER) AS tiles, CAST(tiles * phases AS INTEGER) AS updates, CAST(tiles * (phases - 1) AS INTEGER) AS reads, CAST(tiles * phases AS INTEGER) AS writes FROM {_TILES_SQL.replace('& 8', '& 4').replace('& 2 =', '& 99 =').replace('range(1, 16)', 'range(1, 8)').replace('[2, 1, 2, 2]', '[2, 1, 2]').replace('(2, 1, 2, 2)', '[2, 1, 2]').replace('4 - log2', '3 - log2')}".replace("(CASE WHEN g & 99 = 0 THEN 2 ELSE 1 END) * ", ""))
def tile_io_counted(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tiles that a real build updated, read again and wrote (tiles 2, 1, 2 over three axes)."""
    spec = array_spec(3)
    _, status = tiling.build_sequential(spec.cells(array_cells(spark, sf_dir, 8, 3)), spec, lattice.plan(spec.names, [8] * 3, order="given"), tiling.TileGrid((8,) * 3, (2, 1, 2)))
    return spark.createDataFrame([(t.gid, t.tiles, t.updates, t.reads, t.writes) for t in status.counted()], "gid int, tiles int, updates int, reads int, writes int")


@query("tile_inherited", "SELECT CAST(g AS INTEGER) AS gid, CAST(4 // (CASE WHEN top IN (1, 2) THEN 2 ELSE 1 END) AS INTEGER) AS tiles FROM (SELECT g, 1 << CAST(floor(log2(g)) AS INTEGER) AS top FROM range(1, 16) r(g))")
def tile_inherited(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tiles that each cuboid has in a real block-parallel build: three axes cut, the last two tiled within blocks."""
    spec = array_spec(4)
    plan = lattice.plan(spec.names, [8] * 4, order="given")
    made = tiling.build_parallel(spec.cells(array_cells(spark, sf_dir, 8, 4)), spec, plan, (0, 1, 1, 1), tiling.TileGrid((8,) * 4, (1, 1, 2, 2)))
    return made.where("gid > 0").groupBy(F.col("gid").cast("int").alias("gid")).agg(F.countDistinct("tile").cast("int").alias("tiles"))


_PLAIN_SQL = """WITH t AS (SELECT 1 << i AS a, 1 << j AS b, 1 << k AS c FROM range(6) x(i), range(5) y(j), range(4) z(k)),
 m AS (SELECT a, b, c, 32 // a AS x, 16 // b AS y, 8 // c AS z, 128 * (a - 1) + 264 * (b - 1) + 561 * (c - 1) AS rereads FROM t),
 p AS (SELECT a * b * c AS tiles, rereads, x * y + x * z + y * z AS bounded, greatest(x * y + x * z + y * z + y + z + 1, x * y + x * z + x) AS plain FROM m),
 w AS (SELECT 'bounded' AS walk, bounded AS peak, tiles, rereads FROM p UNION ALL SELECT 'plain', plain, tiles, rereads FROM p)
SELECT CAST(budget AS INTEGER) AS budget, walk, CAST(min(tiles) AS INTEGER) AS tiles, CAST(min_by(rereads, tiles * 1000000 + rereads) AS BIGINT) AS rereads
FROM w, (SELECT unnest([912, 600, 300, 120, 60]) AS budget) WHERE peak <= budget GROUP BY ALL"""


@query("tile_plain_compare", _PLAIN_SQL)
def tile_plain_compare(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fewest tiles for a budget, and elements read again: the bounded walk, and the same tree without its bound."""
    plan = lattice.plan(["a", "b", "c"], [32, 16, 8])
    rows = []
    for budget in (912, 600, 300, 120, 60):
        for walk, direction in (("bounded", "rtl"), ("plain", "ltr")):
            grid = tiling.fewest_tiles(plan, budget, direction)
            rows.append((budget, walk, grid.count(), tiling.reread_cells(plan, grid)))
    return spark.createDataFrame(rows, "budget int, walk string, tiles int, rereads long")


# --------------------------------------------------------------------------- formats
_D4 = ["d1", "d2", "d3", "d4"]


@query("codec_encode", f"SELECT CAST((((d1 // 4) * 4 + d2 // 4) * 4 + d3 // 4) * 4 + d4 // 4 AS BIGINT) AS chunk_id, count(*) AS cells, CAST(min(((d1 % 4 * 4 + d2 % 4) * 4 + d3 % 4) * 4 + d4 % 4) AS INTEGER) AS first_offset, CAST(sum(q) AS BIGINT) AS q FROM {array_sql(16, 4)} WHERE q <> 0 GROUP BY ALL")
def codec_encode(spark: SparkSession, sf_dir: str) -> DataFrame:
    made = array.encode_chunks(array_cells(spark, sf_dir, 16, 4), _D4, (16,) * 4, (4,) * 4, "q")
    return made.select("chunk_id", F.size("data").cast("long").alias("cells"), F.col("data")[0]["offset"].alias("first_offset"), F.aggregate("data", F.lit(0).cast("long"), lambda a, x: a + x["value"]).alias("q"))


@query("codec_roundtrip", f"SELECT d1, d2, d3, d4, q FROM {array_sql(16, 4)} WHERE q <> 0")
def codec_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    made = array.encode_chunks(array_cells(spark, sf_dir, 16, 4), _D4, (16,) * 4, (4,) * 4, "q")
    return array.decode_chunks(made, _D4, (16,) * 4, (4,) * 4, "q")


@query("codec_dense", f"SELECT CAST(d1 // 4 * 2 + d2 // 4 AS BIGINT) AS chunk_id, CAST(16 AS BIGINT) AS elements, CAST(sum(q) AS BIGINT) AS q FROM {array_sql(8, 2)} WHERE q <> 0 GROUP BY ALL")
def codec_dense(spark: SparkSession, sf_dir: str) -> DataFrame:
    made = array.to_dense(array_cells(spark, sf_dir, 8, 2), ["d1", "d2"], (8, 8), (4, 4), "q")
    return made.select("chunk_id", F.size("data").cast("long").alias("elements"), F.aggregate("data", F.lit(0).cast("long"), lambda a, x: a + x).alias("q"))


@query("densify", f"SELECT CAST(a AS INTEGER) AS d1, CAST(b AS INTEGER) AS d2, CAST(c AS INTEGER) AS d3, CAST(d AS INTEGER) AS d4, coalesce(q, 0) AS q FROM range(8) w(a), range(8) x(b), range(8) y(c), range(8) z(d) LEFT JOIN {array_sql(8, 4, 50)} s ON s.d1 = a AND s.d2 = b AND s.d3 = c AND s.d4 = d")
def densify(spark: SparkSession, sf_dir: str) -> DataFrame:
    return array.densify(array_cells(spark, sf_dir, 8, 4, 50), _D4, (8,) * 4, "q")


@query("density_by_shape", " UNION ALL ".join(f"SELECT '{s}x{n}' AS shape, count(*) AS nnz, CAST({s**n} AS BIGINT) AS cells, count(*) / {s**n}::DOUBLE AS density, CASE WHEN count(*) / {s**n}::DOUBLE >= 0.4 THEN 'dense' ELSE 'sparse' END AS format FROM {array_sql(s, n)}" for s, n in ((8, 4), (16, 4), (4, 6), (4, 8))))
def density_by_shape(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for s, n in ((8, 4), (16, 4), (4, 6), (4, 8)):
        df = array.density(array_cells(spark, sf_dir, s, n), (s,) * n).select(F.lit(f"{s}x{n}").alias("shape"), "nnz", "cells", "density", F.when(F.col("density") >= array.DENSE_FROM, "dense").otherwise("sparse").alias("format"))
        out = df if out is None else out.unionByName(df)
    return out


# --------------------------------------------------------------------------- computation
_WORK_SQL = "(SELECT side, n, g, (1 << 0) * side ** (n - bit_count(g & (g - 1))) AS work, g & (g - 1) AS above FROM (SELECT side, n, unnest(range(1, CAST(1 << n AS BIGINT))) AS g FROM (VALUES (16, 4), (64, 4), (128, 4), (16, 6)) t(side, n)))"
_WORK = ((16, 4), (64, 4), (128, 4), (16, 6))
query("tree_cost", f"SELECT side, n, CAST(sum(work) AS BIGINT) AS updates FROM {_WORK_SQL} GROUP BY ALL")(lambda spark, _: spark.createDataFrame([(s, n, cost.tree_cost((s,) * n)) for s, n in _WORK], "side int, n int, updates long"))
query("first_level_share", f"SELECT side, n, CAST(sum(CASE WHEN above = 0 THEN work ELSE 0 END) AS DOUBLE) / CAST(sum(work) AS DOUBLE) AS share FROM {_WORK_SQL} GROUP BY ALL")(lambda spark, _: spark.createDataFrame([(s, n, cost.first_level_share((s,) * n)) for s, n in _WORK], "side int, n int, share double"))
_RATIO = {(f"{s}x{n}", "greedy"): (s, n, partition.greedy_cuts((s,) * n, 3)) for s, n in _WORK}
query("comm_comp_ratio", f"SELECT v.shape, CAST(v.moved AS DOUBLE) / CAST(w.work AS DOUBLE) AS ratio FROM (SELECT shape, sum(moved) AS moved FROM {_edges_sql(_values(_RATIO))} GROUP BY ALL) v JOIN (SELECT concat(side, 'x', n) AS shape, sum(work) AS work FROM {_WORK_SQL} GROUP BY ALL) w USING (shape)")(lambda spark, _: spark.createDataFrame([(s, cost.comm_comp_ratio((side,) * n, c)) for (s, _o), (side, n, c) in _RATIO.items()], "shape string, ratio double"))
