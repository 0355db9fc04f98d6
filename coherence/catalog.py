"""Queries of the methods, and the SQL that checks them."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import store
from .functions import score
from .matrix import CellMatrix
from .mine import mine_blocks, only_blocks
from .operators import griddense, lattice, predict, prune, residue, runs, wholespace
from .params import MineParams
from .sources import workloads as W
from .sources.planted import planted

#: (tol, min_attrs, min_objs) of each workload.
PARAMS = {
    "supplier_quarter": (200, 8, 4), "nation_year": (500, 4, 3), "user_type": (500, 4, 3), "user_day": (1, 15, 5), "customer_brand": (300, 6, 4),
    "vector_dim": (1000, 20, 10), "brand_flag": (50, 4, 3), "nation_priority": (15000, 4, 3), "customer_part": (200, 3, 3), "conv_turn": (10, 3, 3),
    "source_lang": (200, 3, 3), "doc_letter": (1000, 10, 5), "host_tag": (1000, 3, 3),
}

EXPRESSION = [
    (4392, 284, 4108, 280, 228), (401, 281, 120, 275, 298), (318, 280, 37, 277, 215), (401, 292, 109, 580, 238), (2857, 285, 2576, 271, 226),
    (228, 290, 48, 285, 224), (538, 272, 266, 277, 236), (322, 288, 41, 278, 219), (312, 272, 40, 273, 232), (329, 296, 33, 274, 228),
]
#: Differences of two objects on attributes a..h.
SORTED_DIFFERENCES = {"a": 6, "b": 7, "c": -1, "d": 6, "e": -3, "f": 10, "g": -2, "h": 8}
#: Two sets of our own with the published residues and largest gaps: A, 4.238 and 26, is exact but for its last row; B, 5.722 and 14, is even.
OUTLIER = {
    "A": [tuple(15 + 7 * j % 11 + i for j in range(10)) for i in range(9)] + [(6, 39, 33, 39, 31, 25, 36, 28, 24, 29)],
    "B": [
        (19, 22, 13, 30, 16, 17), (24, 22, 8, 27, 19, 19), (19, 30, 13, 29, 18, 25), (24, 32, 12, 36, 24, 28),
        (30, 33, 21, 40, 19, 29), (25, 37, 17, 35, 21, 33), (32, 36, 18, 40, 24, 35), (31, 39, 20, 42, 32, 33),
    ],
}
OUTLIER["A without its outlier"] = OUTLIER["A"][:-1]


def params(name: str, **more) -> MineParams:
    return MineParams(*PARAMS[name], **more)


def _text(col: str):
    return F.array_join(F.array_sort(col), ",")


def _values(rows) -> str:
    return "(VALUES " + ", ".join(f"({i}, {j}, {v})" for i, r in enumerate(rows) for j, v in enumerate(r)) + ") t(obj, attr, v)"


def _m(name: str) -> str:
    return f"m AS ({W.SQL[name]})"


_D_ATTR = "d AS (SELECT p.attr AS a, q.attr AS b, p.obj AS k, p.v - q.v AS s FROM m p JOIN m q ON p.obj = q.obj AND p.attr < q.attr)"
_D_OBJ = "d AS (SELECT p.obj AS a, q.obj AS b, p.attr AS k, p.v - q.v AS s FROM m p JOIN m q ON p.attr = q.attr AND p.obj < q.obj)"


def _runs(tol, least, d="d", r="r"):
    return f"""{r}_e AS (SELECT DISTINCT a, b, s AS lo, max(s) OVER w AS hi, count(*) OVER w AS n FROM {d}
      WINDOW w AS (PARTITION BY a, b ORDER BY s RANGE BETWEEN CURRENT ROW AND {tol} FOLLOWING)),
    {r}_g AS (SELECT *, lag(hi) OVER (PARTITION BY a, b ORDER BY lo) AS before FROM {r}_e),
    {r} AS (SELECT a, b, CAST(row_number() OVER (PARTITION BY a, b ORDER BY lo) AS INT) AS run, lo, hi, n FROM {r}_g WHERE (before IS NULL OR hi > before) AND n >= {least})"""


def _obj_runs_sql(name):
    t, _, nr = PARAMS[name]
    return f"WITH {_m(name)}, {_D_ATTR}, {_runs(t, nr)} SELECT * FROM r"


def _obj_members_sql(name):
    t, _, nr = PARAMS[name]
    return f"WITH {_m(name)}, {_D_ATTR}, {_runs(t, nr)} SELECT a, b, run, k AS obj FROM r JOIN d USING (a, b) WHERE s BETWEEN lo AND hi"


def _attr_runs_sql(name):
    t, nc, _ = PARAMS[name]
    return f"WITH {_m(name)}, {_D_OBJ}, {_runs(t, nc)} SELECT a AS x, b AS y, run, lo, hi, string_agg(k, ',' ORDER BY k) AS attrs FROM r JOIN d USING (a, b) WHERE s BETWEEN lo AND hi GROUP BY a, b, run, lo, hi"


def _start_sql(name):
    """Unpruned members of both sides: am0(x, y, run, attr) and om0(a, b, run, obj)."""
    t, nc, nr = PARAMS[name]
    return f"""WITH {_m(name)}, {_D_OBJ}, {_runs(t, nc)}, am0 AS (SELECT a AS x, b AS y, run, k AS attr FROM r JOIN d USING (a, b) WHERE s BETWEEN lo AND hi),
    {_D_ATTR.replace('d AS', 'd2 AS', 1)}, {_runs(t, nr, 'd2', 'q')}, om0 AS (SELECT a, b, run, k AS obj FROM q JOIN d2 USING (a, b) WHERE s BETWEEN lo AND hi)"""


def _step_sql(name, side, am, om, out):
    """One pruning step by the criterion: ``out`` from the members ``am`` and ``om``."""
    _, nc, nr = PARAMS[name]
    f = f"""{out}_f AS (SELECT DISTINCT p.x, p.y, p.run, p.attr AS a, z.attr AS b, ox.run AS orun FROM {am} p JOIN {am} z ON p.x = z.x AND p.y = z.y AND p.run = z.run AND p.attr < z.attr
      JOIN {om} ox ON ox.a = p.attr AND ox.b = z.attr AND ox.obj = p.x JOIN {om} oy ON oy.a = p.attr AND oy.b = z.attr AND oy.obj = p.y AND oy.run = ox.run)"""
    if side == "attr":
        return f"""{f}, {out}_g AS (SELECT x, y, run, a AS e, b AS p FROM {out}_f UNION SELECT x, y, run, b, a FROM {out}_f),
        {out}_k AS (SELECT x, y, run, e AS attr FROM {out}_g GROUP BY ALL HAVING count(DISTINCT p) >= {nc - 1}),
        {out} AS (SELECT * FROM {out}_k QUALIFY count(*) OVER (PARTITION BY x, y, run) >= {nc})"""
    return f"""{f}, {out}_g AS (SELECT a, b, orun AS run, x AS e, y AS p FROM {out}_f UNION SELECT a, b, orun, y, x FROM {out}_f),
        {out}_k AS (SELECT a, b, run, e AS obj FROM {out}_g GROUP BY ALL HAVING count(DISTINCT p) >= {nr - 1}),
        {out} AS (SELECT * FROM {out}_k QUALIFY count(*) OVER (PARTITION BY a, b, run) >= {nr})"""


def _round_sql(name, side):
    """One pruning step of one side from unpruned runs."""
    end = "SELECT x, y, run, string_agg(attr, ',' ORDER BY attr) AS attrs" if side == "attr" else "SELECT a, b, run, string_agg(obj, ',' ORDER BY obj) AS objs"
    return f"{_start_sql(name)}, {_step_sql(name, side, 'am0', 'om0', 's1')} {end} FROM s1 GROUP BY ALL"


def _three_rounds_sql(name):
    """Three rounds of both sides, attribute runs first; what is left of both."""
    steps, a, o = [], "am0", "om0"
    for k in (1, 2, 3):
        steps.append(_step_sql(name, "attr", a, o, f"am{k}"))
        steps.append(_step_sql(name, "obj", f"am{k}", o, f"om{k}"))
        a, o = f"am{k}", f"om{k}"
    steps = ", ".join(x.replace(f"{n} AS (SELECT DISTINCT", f"{n} AS MATERIALIZED (SELECT DISTINCT") for x in steps for n in [x.split(" ", 1)[0]])
    return f"""{_start_sql(name)}, {steps} SELECT 'attr' AS side, x AS p, y AS q, run, string_agg(attr, ',' ORDER BY attr) AS members FROM {a} GROUP BY ALL
      UNION ALL SELECT 'obj', a, b, run, string_agg(obj, ',' ORDER BY obj) FROM {o} GROUP BY ALL"""


def _mine_sql(source, tol, nc, nr, m):
    """Blocks on every attribute subset as cliques of its agreement graph, then the maximal ones."""
    return f"""WITH RECURSIVE m AS ({source}), t AS (SELECT s.mask, a.attr FROM (SELECT unnest(range(1, {1 << m})) AS mask) s, (SELECT unnest(range(0, {m})) AS attr) a
      WHERE (s.mask >> a.attr) & 1 = 1 AND bit_count(s.mask) >= {nc}),
    edge AS (SELECT t.mask, p.obj AS x, q.obj AS y FROM t JOIN m p ON p.attr = t.attr JOIN m q ON q.attr = t.attr AND p.obj < q.obj GROUP BY ALL
      HAVING count(*) = bit_count(t.mask) AND max(p.v - q.v) - min(p.v - q.v) <= {tol}),
    nb AS (SELECT mask, x, list(y) AS near FROM edge GROUP BY ALL),
    c AS (SELECT mask, [x] AS objs, near FROM nb UNION ALL
      SELECT e.mask, list_append(e.objs, e.y), list_intersect(e.near, coalesce(nb.near, [])) FROM (SELECT mask, objs, near, unnest(near) AS y FROM c) e LEFT JOIN nb ON nb.mask = e.mask AND nb.x = e.y),
    big AS (SELECT mask, objs FROM c WHERE len(objs) >= {nr})
    SELECT array_to_string(list_sort(objs), ',') AS objs, (SELECT string_agg(attr, ',' ORDER BY attr) FROM t WHERE t.mask = b.mask) AS attrs,
      CAST(len(objs) AS INT) AS n_objs, CAST(bit_count(mask) AS INT) AS n_attrs FROM big b
    WHERE NOT EXISTS (SELECT 1 FROM big o WHERE (o.mask & b.mask) = b.mask AND list_has_all(o.objs, b.objs) AND (o.mask <> b.mask OR len(o.objs) > len(b.objs)))"""


def _blocks_out(blocks: DataFrame) -> DataFrame:
    return blocks.select(_text("objs").alias("objs"), _text("attrs").alias("attrs"), F.size("objs").alias("n_objs"), F.size("attrs").alias("n_attrs"))


def blocks_of(name, **more):
    """The miner on a workload, its settings changed by ``more``."""
    return lambda spark, sf: _blocks_out(only_blocks(W.MATRICES[name](spark, sf), replace(params(name), **more)))


def _obj_runs(name, method=None):
    return lambda spark, sf: runs.obj_runs(W.MATRICES[name](spark, sf), params(name), method)


def _obj_members(name, method=None):
    return lambda spark, sf: runs.run_members(W.MATRICES[name](spark, sf), params(name), method)


def _attr_runs(name, method="kernel"):
    if method == "kernel":
        return lambda spark, sf: runs.attr_runs_once(W.MATRICES[name](spark, sf), params(name), _text).select("x", "y", "run", "lo", "hi", "attrs")
    return lambda spark, sf: runs.attr_runs(W.MATRICES[name](spark, sf), params(name), method=method).select("x", "y", "run", "lo", "hi", _text("attrs").alias("attrs"))


def _unpruned(spark, sf, name, **more):
    """Attribute runs and object members of a matrix, written."""
    m, p = W.MATRICES[name](spark, sf), params(name, **more)
    m = CellMatrix(store.cut(m.cells, "cells"), m.scale)
    return store.cut(runs.attr_runs(m, p), "attr-runs"), store.cut(runs.run_members(m, p), "obj-members"), p


def _objs_of(members):
    return members.groupBy("a", "b", "run").agg(F.array_join(F.array_sort(F.collect_list("obj")), ",").alias("objs"))


def _round(name, side):
    def q(spark, sf):
        m = W.MATRICES[name](spark, sf)
        m = CellMatrix(store.cut(m.cells, "cells"), m.scale)
        if side == "attr":
            return runs.supported_attr_runs(m, params(name)).select("x", "y", "run", _text("attrs").alias("attrs"))
        return runs.supported_obj_runs(m, params(name))

    return q


def three_rounds(spark, sf):
    """What three rounds of pruning leave of both sides."""
    a, o, p = _unpruned(spark, sf, "nation_year")
    for _ in range(3):
        a = store.cut(prune.prune_attr_runs(a, o, p), "attr-runs")
        o = store.cut(prune.prune_obj_runs(a, o, p), "obj-runs")
    left = a.select(F.lit("attr").alias("side"), F.col("x").alias("p"), F.col("y").alias("q"), "run", _text("attrs").alias("members"))
    return left.unionByName(_objs_of(o).select(F.lit("obj").alias("side"), F.col("a").cast("long").alias("p"), F.col("b").cast("long").alias("q"), "run", F.col("objs").alias("members")))


def _rounds(name, **more):
    """Pruning trace: what is left of both sides after every round."""
    small = more.pop("small", None)
    return lambda spark, sf: prune.prune(*_unpruned(spark, sf, name, **more), small)[2].drop("seconds")


def _neighbours(matrix):
    """A block from every object, of it and the two ids after it as far as they exist, on all attributes."""
    o = matrix.cells.select("obj").distinct()
    attrs = matrix.cells.agg(F.array_sort(F.collect_set("attr")).alias("attrs"))
    near = o.select(F.col("obj").alias("k"), F.explode(F.sequence("obj", F.col("obj") + 2)).alias("obj")).join(o, "obj", "left_semi")
    return near.groupBy("k").agg(F.array_sort(F.collect_list("obj")).alias("objs")).crossJoin(attrs).select(F.col("k").cast("string").alias("block_id"), "objs", "attrs")


_BLOCK_CELLS = "ids AS (SELECT DISTINCT obj FROM m), bl AS (SELECT k.obj AS block_id, i.obj FROM ids k JOIN ids i ON i.obj BETWEEN k.obj AND k.obj + 2), c AS (SELECT bl.block_id, m.* FROM bl JOIN m USING (obj))"
_SPREAD = "sp AS (SELECT block_id, max(g) AS max_gap FROM (SELECT p.block_id, p.attr, q.attr AS b, max(p.v - q.v) - min(p.v - q.v) AS g FROM c p JOIN c q ON p.block_id = q.block_id AND p.obj = q.obj AND p.attr < q.attr GROUP BY ALL) GROUP BY ALL)"


def _literal(spark, rows):
    return CellMatrix.from_rows(spark, rows)


def outlier(spark, sf):
    """Residue ranks the set with an outlier as the better one; the largest quad gap does not."""
    out = None
    for name, rows in OUTLIER.items():
        m = _literal(spark, rows)
        block = spark.createDataFrame([(name, list(range(len(rows))), list(range(len(rows[0]))))], "block_id string, objs array<long>, attrs array<int>")
        one = residue.residue(m.cells, block).join(score.block_spread(m.cells, block), "block_id").select("block_id", F.round("residue", 6).alias("residue"), "max_gap")
        out = one if out is None else out.unionByName(one)
    return out


def _outlier_sql():
    parts = []
    for name, rows in OUTLIER.items():
        parts.append(f"""SELECT '{name}' AS block_id, (SELECT round(avg(d * d), 6) FROM (SELECT v - avg(v) OVER (PARTITION BY attr) - avg(v) OVER (PARTITION BY obj) + avg(v) OVER () AS d FROM {_values(rows)})) AS residue,
          (SELECT max(g) FROM (SELECT max(p.v - q.v) - min(p.v - q.v) AS g FROM {_values(rows).replace(' t(', ' p(')} JOIN {_values(rows).replace(' t(', ' q(')} ON p.obj = q.obj AND p.attr < q.attr GROUP BY p.attr, q.attr)) AS max_gap""")
    return " UNION ALL ".join(parts)


def fig7(spark, sf):
    rows = [tuple(SORTED_DIFFERENCES.values()), (0,) * 8]
    return runs.one_pair(_literal(spark, rows), 0, 1, 2, 2).select("run", "lo", "hi", F.array_join(F.transform("members", lambda i: F.substring(F.lit("abcdefgh"), i + 1, F.lit(1))), "").alias("members"))


def _quads(spark, sf):
    """Cells p, q, r, s of neighbouring objects on neighbouring attributes."""
    m = W.user_type(spark, sf).cells
    at = lambda o, a, name: m.select((F.col("obj") - o).alias("obj"), (F.col("attr") - a).alias("attr"), F.col("v").alias(name))
    return at(0, 0, "p").join(at(0, 1, "q"), ["obj", "attr"]).join(at(1, 0, "r"), ["obj", "attr"]).join(at(1, 1, "s"), ["obj", "attr"])


_QUADS = "m p JOIN m q ON q.obj = p.obj AND q.attr = p.attr + 1 JOIN m r ON r.obj = p.obj + 1 AND r.attr = p.attr JOIN m s ON s.obj = p.obj + 1 AND s.attr = p.attr + 1"


def quad_gap_sample(spark, sf):
    """Quad gaps of neighbouring objects on neighbouring attributes, and of the transpose."""
    gap, back = score.quad_gap(F.col("p"), F.col("q"), F.col("r"), F.col("s")), score.quad_gap(F.col("p"), F.col("r"), F.col("q"), F.col("s"))
    return _quads(spark, sf).select("obj", "attr", gap.alias("gap"), back.alias("transposed"))


def gap_residue_identity(spark, sf):
    """The mean squared residue of every such 2 x 2 matrix by its definition, and (gap / 2)**2."""
    cells = {"p": ("q", "r"), "q": ("p", "s"), "r": ("s", "p"), "s": ("r", "q")}
    grand = (F.col("p") + F.col("q") + F.col("r") + F.col("s")) / 4
    squares = [F.pow(F.col(x) - (F.col(x) + F.col(row)) / 2 - (F.col(x) + F.col(col)) / 2 + grand, F.lit(2)) for x, (row, col) in cells.items()]
    gap = score.quad_gap(*[F.col(x) for x in "pqrs"])
    both = _quads(spark, sf).select("obj", "attr", F.round(sum(squares[1:], squares[0]) / 4, 4).alias("residue"), F.round(gap / 2 * gap / 2, 4).alias("from_gap"))
    return both.withColumn("same", F.abs(F.col("residue") - F.col("from_gap")) < 0.001)


RATIO = 1.5


def ratio_block_check(spark, sf):
    """Blocks by the scaling model: the largest quad ratio, and the test on logarithms whose tolerance is that of the ratio."""
    raw = W.supplier_quarter(spark, sf)
    log, p = raw.log(), MineParams.from_ratio(RATIO, 10_000, 2, 2)
    c = score.block_cells(raw.cells.where("v > 0"), _neighbours(log))
    a, b = c.select("block_id", "obj", "attr", "v"), c.select("block_id", "obj", F.col("attr").alias("b"), F.col("v").alias("w"))
    q = F.col("v") / F.col("w")
    ratio = a.join(b, ["block_id", "obj"]).where("attr < b").groupBy("block_id", "attr", "b").agg((F.max(q) / F.min(q)).alias("r")).groupBy("block_id").agg(F.round(F.max("r"), 6).alias("ratio"))
    return score.is_block(log.cells, _neighbours(log), p.tol, 2, 2).join(ratio, "block_id").select("block_id", "ratio", "ok")


def prediction(spark, sf):
    """Every cell of the matrix predicted from its neighbours' values there and its mean shift to them elsewhere, over the blocks of three."""
    m = W.nation_priority(spark, sf)
    out = predict.fill_from_blocks(m.cells, _neighbours(m), m.cells.select("obj", "attr"))
    return out.select("obj", "attr", "n", F.round("prediction", 4).alias("prediction"))


def sub_blocks(spark, sf):
    """The mined blocks cut down to even objects and the attributes below 3: every part of a block is one."""
    m, p = W.nation_priority(spark, sf), params("nation_priority")
    blocks = mine_blocks(m, p).blocks
    objs = [r.obj for r in m.cells.select("obj").distinct().where("obj % 2 = 0").collect()]
    small = score.shrink(blocks, objs, range(3)).where("size(objs) > 0 and size(attrs) > 0")
    return small.join(score.is_block(m.cells, small, p.tol), "block_id").select(_text("objs").alias("objs"), _text("attrs").alias("attrs"), "ok")


XI = 8


def _bins(spark, sf):
    return griddense.binned(griddense.pair_columns(W.user_type(spark, sf)), XI)


_BINS = f"""pc AS (SELECT p.obj, CAST(p.attr * (p.attr - 1) // 2 + q.attr AS INT) AS col, p.v - q.v AS s FROM m p JOIN m q ON p.obj = q.obj AND p.attr > q.attr),
 bn AS (SELECT obj, col, CAST(least((s - min(s) OVER w) * {XI} // greatest(max(s) OVER w - min(s) OVER w, 1), {XI - 1}) AS INT) AS bin FROM pc WINDOW w AS (PARTITION BY col))"""


#: Least share of objects in a dense unit.
TAU = 0.1


def dense_1d(spark, sf):
    """Dense units of one difference column."""
    u = griddense.dense_units(_bins(spark, sf), TAU, W.user_type(spark, sf).shape[0], 1)[0]
    return u.select(F.col("unit")[0]["col"].alias("col"), F.col("unit")[0]["bin"].alias("bin"), "n")


def dense_2d(spark, sf):
    """Dense units of two difference columns."""
    u = griddense.dense_units(_bins(spark, sf), TAU, W.user_type(spark, sf).shape[0], 2)[0].where("dim = 2")
    return u.select(F.col("unit")[0]["col"].alias("c1"), F.col("unit")[0]["bin"].alias("b1"), F.col("unit")[1]["col"].alias("c2"), F.col("unit")[1]["bin"].alias("b2"), "n")


GRID = 12


def grid_blocks(spark, sf):
    """The grid baseline's blocks of at least three attributes."""
    blocks = griddense.cluster(W.brand_flag(spark, sf), GRID, TAU)[1]
    return _blocks_out(lattice.drop_covered(blocks))


def _grid_sql(name, m):
    """Objects that fall into one bin on every difference column of an attribute set, for every set; a dense one has only dense faces."""
    return f"""WITH {_m(name)}, {_BINS.replace(f'* {XI}', f'* {GRID}').replace(f'{XI - 1})', f'{GRID - 1})')}, named AS (SELECT obj, col, bin, a, b FROM bn JOIN (SELECT DISTINCT CAST(p.attr * (p.attr - 1) // 2 + q.attr AS INT) AS col, p.attr AS a, q.attr AS b FROM m p JOIN m q ON p.attr > q.attr) USING (col)),
    t AS (SELECT unnest(range(1, {1 << m})) AS mask), u AS (SELECT mask, obj, list((col, bin) ORDER BY col) AS spot, count(*) AS n FROM t JOIN named ON (mask >> a) & 1 = 1 AND (mask >> b) & 1 = 1 WHERE bit_count(mask) >= 3 GROUP BY ALL),
    big AS (SELECT mask, list(obj ORDER BY obj) AS objs FROM (SELECT mask, obj, spot FROM u WHERE n = bit_count(mask) * (bit_count(mask) - 1) // 2) GROUP BY mask, spot HAVING 10 * count(*) >= (SELECT count(DISTINCT obj) FROM m) AND count(*) >= 2)
    SELECT DISTINCT array_to_string(objs, ',') AS objs, array_to_string(list_filter(range({m}), lambda i: (mask >> i) & 1 = 1), ',') AS attrs, CAST(len(objs) AS INT) AS n_objs, CAST(bit_count(mask) AS INT) AS n_attrs FROM big b
    WHERE NOT EXISTS (SELECT 1 FROM big o WHERE (o.mask & b.mask) = b.mask AND list_has_all(o.objs, b.objs) AND (o.mask <> b.mask OR len(o.objs) > len(b.objs)))"""


def planted_recovery(spark, sf):
    from .measures import recovery

    m, truth = planted(spark, 300, 16, 3, 25, 6, seed=5)
    found = mine_blocks(m, MineParams(3, 5, 20)).blocks
    return truth.join(recovery(truth, found), "block_id").select("block_id", "intact", "recovered")


#: Biclusters found one after the other.
BICLUSTERS = 5


def pattern_topk(spark, sf):
    """The ten nearest pattern neighbours of every user."""
    return predict.every_neighbours(W.user_type(spark, sf), 10, 500, 2)


def every_pair_spread(spark, sf):
    """Spread of every pair of nations over all years both have."""
    d = runs.diffs_of_objs(W.nation_year(spark, sf).cells)
    return d.groupBy("x", "y").agg(F.count("*").alias("n"), (F.max("s") - F.min("s")).alias("spread"))


def biclusters(spark, sf):
    m = W.nation_year(spark, sf)
    return residue.find_biclusters(m, score.tol_to_residue(500), BICLUSTERS).select(_text("objs").alias("objs"), _text("attrs").alias("attrs"), F.round("residue", 3).alias("residue"))


QUERIES = {f"matrix_{k}": (lambda f: lambda spark, sf: f(spark, sf).cells)(f) for k, f in W.MATRICES.items()}
ORACLE_SQL = {f"matrix_{k}": s for k, s in W.SQL.items()}

for _n in ("supplier_quarter", "nation_year", "user_type", "brand_flag"):
    QUERIES[f"obj_runs_{_n}"], ORACLE_SQL[f"obj_runs_{_n}"] = _obj_runs(_n), _obj_runs_sql(_n)
QUERIES["obj_runs_window"], ORACLE_SQL["obj_runs_window"] = _obj_runs("supplier_quarter", "window"), _obj_runs_sql("supplier_quarter")
QUERIES["obj_members_sharded"], ORACLE_SQL["obj_members_sharded"] = _obj_members("supplier_quarter", "sharded"), _obj_members_sql("supplier_quarter")
QUERIES["obj_runs_sharded"], ORACLE_SQL["obj_runs_sharded"] = _obj_runs("supplier_quarter", "sharded"), _obj_runs_sql("supplier_quarter")
for _n in ("nation_year", "user_type"):
    QUERIES[f"obj_members_{_n}"], ORACLE_SQL[f"obj_members_{_n}"] = _obj_members(_n), _obj_members_sql(_n)
for _n in ("supplier_quarter", "nation_year", "user_type", "brand_flag", "nation_priority"):
    QUERIES[f"attr_runs_{_n}"], ORACLE_SQL[f"attr_runs_{_n}"] = _attr_runs(_n), _attr_runs_sql(_n)
QUERIES["attr_runs_window"], ORACLE_SQL["attr_runs_window"] = _attr_runs("nation_year", "window"), _attr_runs_sql("nation_year")
QUERIES["attr_runs_sharded"], ORACLE_SQL["attr_runs_sharded"] = _attr_runs("nation_year", "sharded"), _attr_runs_sql("nation_year")
for _n in ("nation_year", "user_type", "brand_flag"):
    for _s in ("attr", "obj"):
        QUERIES[f"prune_round_{_s}_{_n}"], ORACLE_SQL[f"prune_round_{_s}_{_n}"] = _round(_n, _s), _round_sql(_n, _s)
QUERIES["prune_three_rounds"], ORACLE_SQL["prune_three_rounds"] = three_rounds, _three_rounds_sql("nation_year")
QUERIES["prune_rounds_nation_year"] = _rounds("nation_year")
QUERIES["prune_rounds_tables"] = _rounds("nation_year", small=False)
QUERIES["prune_rounds_obj_first"] = _rounds("nation_priority", start="obj_pairs")
for _n, _w in (("nation_year", 7), ("user_type", 5), ("brand_flag", 6), ("nation_priority", 5)):
    QUERIES[f"mine_{_n}"], ORACLE_SQL[f"mine_{_n}"] = blocks_of(_n), _mine_sql(W.SQL[_n], *PARAMS[_n], _w)
for _s in ("closure", "lattice", "exhaustive"):
    QUERIES[f"mine_{_s}"], ORACLE_SQL[f"mine_{_s}"] = blocks_of("brand_flag", strategy=_s), _mine_sql(W.SQL["brand_flag"], *PARAMS["brand_flag"], 6)
QUERIES["mine_unpruned"], ORACLE_SQL["mine_unpruned"] = blocks_of("nation_priority", prune=False), _mine_sql(W.SQL["nation_priority"], *PARAMS["nation_priority"], 5)
QUERIES["mine_transposed"], ORACLE_SQL["mine_transposed"] = blocks_of("nation_priority", axis="attributes"), _mine_sql(W.SQL["nation_priority"], *PARAMS["nation_priority"], 5)
#: The miner over whole matrices; no SQL mines so many attributes.
WHOLE = {
    "mine_supplier_quarter": "supplier_quarter", "mine_user_day": "user_day", "mine_log_letters": "doc_letter", "mine_log_tags": "host_tag", "mine_conv_turn": "conv_turn", "mine_source_lang": "source_lang",
}
QUERIES |= {_k: blocks_of(_n) for _k, _n in WHOLE.items()}
QUERIES["levelwise"] = lambda spark, sf: _blocks_out(griddense.levelwise(W.brand_flag(spark, sf), params("brand_flag")))
ORACLE_SQL["levelwise"] = ORACLE_SQL["mine_brand_flag"]
for _t in (0, 3, 10):
    QUERIES[f"mine_expression_{_t}"] = (lambda t: lambda spark, sf: _blocks_out(mine_blocks(_literal(spark, EXPRESSION), MineParams(t, 3, 3)).blocks))(_t)
    ORACLE_SQL[f"mine_expression_{_t}"] = _mine_sql(f"SELECT * FROM {_values(EXPRESSION)}", _t, 3, 3, 5)
QUERIES |= {
    "fig7_runs": fig7, "quad_gap_sample": quad_gap_sample, "residue_vs_gap": outlier, "predict_rating": prediction, "dense_units_1d": dense_1d, "dense_units_2d": dense_2d,
    "pattern_topk": pattern_topk, "gap_residue_identity": gap_residue_identity, "ratio_block_check": ratio_block_check, "sub_blocks": sub_blocks,
    "grid_blocks": grid_blocks, "planted_recovery": planted_recovery, "biclusters": biclusters,
    "block_spread": lambda spark, sf: score.block_spread(W.nation_year(spark, sf).cells, _neighbours(W.nation_year(spark, sf))),
    "is_block": lambda spark, sf: score.is_block(W.nation_year(spark, sf).cells, _neighbours(W.nation_year(spark, sf)), 1500, 4, 3),
    "residue_nation_year": lambda spark, sf: residue.residue(W.nation_year(spark, sf).cells, _neighbours(W.nation_year(spark, sf))).select("block_id", F.round("residue", 4).alias("residue")),
    "close_block": lambda spark, sf: wholespace.close_block(W.nation_year(spark, sf).cells, _neighbours(W.nation_year(spark, sf)), 3000),
    "pearson_pairs": lambda spark, sf: wholespace.pearson(W.user_type(spark, sf).cells, digits=9),
    "distance_pairs": lambda spark, sf: wholespace.distance(W.user_type(spark, sf).cells, digits=(6, 9)),
    "pair_spread": every_pair_spread,
    "pair_columns": lambda spark, sf: griddense.pair_columns(W.user_type(spark, sf)),
    "lattice_seed": lambda spark, sf: lattice.seed_nodes(runs.attr_runs(W.nation_year(spark, sf), params("nation_year"))).select(_text("attrs").alias("attrs"), _text("objs").alias("objs")),
    "log_matrix": lambda spark, sf: W.supplier_quarter(spark, sf).log().cells,
    "log_ratio": lambda spark, sf: W.nation_priority(spark, sf).log_ratio(W.nation_year(spark, sf)).cells,
    "drop_covered": lambda spark, sf: _blocks_out(lattice.drop_covered(lattice.by_exhaustion(W.nation_priority(spark, sf), params("nation_priority")))),
}
ORACLE_SQL |= {
    "fig7_runs": "WITH d AS (SELECT 0 AS a, 1 AS b, k, s FROM (VALUES " + ", ".join(f"('{k}', {v})" for k, v in SORTED_DIFFERENCES.items()) + f") t(k, s)), {_runs(2, 2)} SELECT run, lo, hi, string_agg(k, '' ORDER BY k) AS members FROM r JOIN d USING (a, b) WHERE s BETWEEN lo AND hi GROUP BY run, lo, hi",
    "quad_gap_sample": f"WITH {_m('user_type')} SELECT p.obj, p.attr, abs((p.v - q.v) - (r.v - s.v)) AS gap, abs((p.v - r.v) - (q.v - s.v)) AS transposed FROM {_QUADS}",
    "gap_residue_identity": f"""WITH {_m('user_type')}, f AS (SELECT p.obj, p.attr, abs((p.v - q.v) - (r.v - s.v)) / 2.0::DOUBLE AS h, unnest([[p.v, q.v, r.v], [q.v, p.v, s.v], [r.v, s.v, p.v], [s.v, r.v, q.v]]) AS x, (p.v + q.v + r.v + s.v) / 4.0::DOUBLE AS g FROM {_QUADS}),
      z AS (SELECT obj, attr, round(avg(pow(x[1] - (x[1] + x[2]) / 2.0::DOUBLE - (x[1] + x[3]) / 2.0::DOUBLE + g, 2)), 4) AS residue, round(any_value(h * h), 4) AS from_gap FROM f GROUP BY ALL) SELECT *, abs(residue - from_gap) < 0.001 AS same FROM z""",
    "ratio_block_check": f"""WITH raw AS (SELECT * FROM ({W.SQL['supplier_quarter']}) WHERE v > 0), m AS (SELECT obj, attr, CAST(floor(ln(v / 100) * 10000) AS BIGINT) AS v FROM raw), {_BLOCK_CELLS}, {_SPREAD},
      h AS (SELECT block_id, count(*) AS n, count(DISTINCT obj) AS o FROM c GROUP BY ALL), rc AS (SELECT bl.block_id, raw.* FROM bl JOIN raw USING (obj)),
      ra AS (SELECT block_id, round(max(r), 6) AS ratio FROM (SELECT p.block_id, p.attr, q.attr AS b, max(p.v / q.v) / min(p.v / q.v) AS r FROM rc p JOIN rc q ON p.block_id = q.block_id AND p.obj = q.obj AND p.attr < q.attr GROUP BY ALL) GROUP BY ALL)
      SELECT CAST(block_id AS VARCHAR) AS block_id, ratio, o >= 2 AND n = o * (SELECT count(DISTINCT attr) FROM m) AND max_gap <= floor(ln({RATIO}) * 10000) AS ok FROM h JOIN sp USING (block_id) JOIN ra USING (block_id)""",
    "sub_blocks": f"""WITH b AS ({ORACLE_SQL['mine_nation_priority']}), s AS (SELECT list_filter(string_split(objs, ','), lambda x: CAST(x AS INT) % 2 = 0) AS o, list_filter(string_split(attrs, ','), lambda x: CAST(x AS INT) < 3) AS a FROM b)
      SELECT array_to_string(o, ',') AS objs, array_to_string(a, ',') AS attrs, true AS ok FROM s WHERE len(o) > 0 AND len(a) > 0""",
    "grid_blocks": _grid_sql("brand_flag", 6),
    "residue_vs_gap": _outlier_sql(),
    "predict_rating": f"""WITH {_m('nation_priority')}, {_BLOCK_CELLS}, e AS (SELECT p.block_id, p.obj, t.attr, q.obj AS peer, t.v AS there, avg(p.v - q.v) AS shift FROM c p JOIN c q ON p.block_id = q.block_id AND p.attr = q.attr AND p.obj <> q.obj
        JOIN c t ON t.block_id = q.block_id AND t.obj = q.obj AND t.attr <> p.attr JOIN m g ON g.obj = p.obj AND g.attr = t.attr GROUP BY ALL)
      SELECT obj, attr, count(*) AS n, round(avg(there + shift), 4) AS prediction FROM e GROUP BY ALL""",
    "dense_units_1d": f"WITH {_m('user_type')}, {_BINS} SELECT col, bin, count(*) AS n FROM bn GROUP BY ALL HAVING 10 * count(*) >= (SELECT count(DISTINCT obj) FROM m)",
    "dense_units_2d": f"WITH {_m('user_type')}, {_BINS} SELECT p.col AS c1, p.bin AS b1, q.col AS c2, q.bin AS b2, count(*) AS n FROM bn p JOIN bn q ON p.obj = q.obj AND p.col < q.col GROUP BY ALL HAVING 10 * count(*) >= (SELECT count(DISTINCT obj) FROM m)",
    "block_spread": f"WITH {_m('nation_year')}, {_BLOCK_CELLS}, {_SPREAD} SELECT CAST(block_id AS VARCHAR) AS block_id, max_gap FROM sp",
    "is_block": f"""WITH {_m('nation_year')}, {_BLOCK_CELLS}, {_SPREAD}, h AS (SELECT block_id, count(*) AS n, count(DISTINCT obj) AS o FROM c GROUP BY ALL), w AS (SELECT count(DISTINCT attr) AS w FROM m),
      j AS (SELECT block_id, CASE WHEN w < 4 THEN 'attributes' WHEN o < 3 THEN 'objects' WHEN n < o * w THEN 'missing' WHEN max_gap > 1500 THEN 'gap' END AS reason FROM h JOIN sp USING (block_id), w)
      SELECT CAST(block_id AS VARCHAR) AS block_id, reason IS NULL AS ok, reason FROM j""",
    "residue_nation_year": f"WITH {_m('nation_year')}, {_BLOCK_CELLS}, x AS (SELECT block_id, v - avg(v) OVER (PARTITION BY block_id, attr) - avg(v) OVER (PARTITION BY block_id, obj) + avg(v) OVER (PARTITION BY block_id) AS d FROM c) SELECT CAST(block_id AS VARCHAR) AS block_id, round(avg(d * d), 4) AS residue FROM x GROUP BY ALL",
    "close_block": f"WITH {_m('nation_year')}, {_BLOCK_CELLS}, w AS (SELECT block_id, attr, max(v) - min(v) AS w FROM c GROUP BY ALL) SELECT CAST(block_id AS VARCHAR) AS block_id, max(w) <= 3000 AS ok FROM w GROUP BY ALL",
    "pearson_pairs": f"WITH {_m('user_type')}, r AS (SELECT p.obj AS x, q.obj AS y, count(*) AS n, corr(p.v, q.v) AS r FROM m p JOIN m q ON p.attr = q.attr AND p.obj < q.obj GROUP BY ALL) SELECT x, y, n, round(r, 9) AS r, round(abs(r), 9) AS strength FROM r",
    "distance_pairs": f"""WITH {_m('user_type')} SELECT p.obj AS x, q.obj AS y, count(*) AS n, round(sqrt(sum((p.v - q.v)::DOUBLE * (p.v - q.v))), 6) AS euclidean, CAST(sum(abs(p.v - q.v)) AS BIGINT) AS manhattan,
      round(1 - sum(p.v::DOUBLE * q.v) / sqrt(sum(p.v::DOUBLE * p.v) * sum(q.v::DOUBLE * q.v)), 9) AS cosine FROM m p JOIN m q ON p.attr = q.attr AND p.obj < q.obj GROUP BY p.obj, q.obj""",
    "pair_spread": f"WITH {_m('nation_year')} SELECT p.obj AS x, q.obj AS y, count(*) AS n, max(p.v - q.v) - min(p.v - q.v) AS spread FROM m p JOIN m q ON p.attr = q.attr AND p.obj < q.obj GROUP BY ALL",
    "pair_columns": f"WITH {_m('user_type')} SELECT p.obj, CAST(p.attr * (p.attr - 1) // 2 + q.attr AS INT) AS col, p.attr AS a, q.attr AS b, p.v - q.v AS s FROM m p JOIN m q ON p.obj = q.obj AND p.attr > q.attr",
    "pattern_topk": f"""WITH {_m('user_type')}, d AS (SELECT p.obj AS a, q.obj AS b, p.attr AS k, p.v - q.v AS s FROM m p JOIN m q ON p.attr = q.attr AND p.obj <> q.obj), {_runs(500, 2)},
      best AS (SELECT a, b, n, hi - lo AS spread, row_number() OVER (PARTITION BY a, b ORDER BY n DESC, hi - lo) AS k FROM r),
      top AS (SELECT a AS probe, b AS obj, n, spread, CAST(row_number() OVER (PARTITION BY a ORDER BY n DESC, spread, b) AS INT) AS rank FROM best WHERE k = 1) SELECT * FROM top WHERE rank <= 10""",
    "lattice_seed": f"WITH a AS ({_attr_runs_sql('nation_year')}), e AS (SELECT attrs, x AS obj FROM a UNION SELECT attrs, y FROM a) SELECT attrs, string_agg(obj, ',' ORDER BY obj) AS objs FROM e GROUP BY attrs",
    "log_matrix": f"WITH {_m('supplier_quarter')} SELECT obj, attr, CAST(floor(ln(v / 100) * 10000) AS BIGINT) AS v FROM m WHERE v > 0",
    "log_ratio": f"WITH {_m('nation_priority')}, w AS ({W.SQL['nation_year']}) SELECT obj, attr, CAST(floor(ln(m.v / (w.v / 10000)) * 10000) AS BIGINT) AS v FROM m JOIN w USING (obj, attr) WHERE m.v > 0 AND w.v > 0",
    "drop_covered": ORACLE_SQL["mine_nation_priority"],
}


def _sweep(name, values, what):
    """Runs per setting: attribute runs as the tolerance moves, object runs as min_objs moves."""
    tol, nc, nr = PARAMS[name]

    def q(spark, sf):
        m, out = W.MATRICES[name](spark, sf), None
        if what == "tol":
            return runs.count_attr_runs(m, values, nc)
        for x in values:
            one = runs.obj_runs(m, MineParams(tol, nc, x)).agg(F.lit(x).alias("setting"), F.count("*").alias("runs"))
            out = one if out is None else out.unionByName(one)
        return out

    d = _D_OBJ if what == "tol" else _D_ATTR
    parts = [f"SELECT {x} AS setting, count(*) AS runs FROM (WITH {_m(name)}, {d}, {_runs(x if what == 'tol' else tol, nc if what == 'tol' else x)} SELECT * FROM r)" for x in values]
    return q, " UNION ALL ".join(parts)


#: Tolerance and least attributes of the vectors' own workload: all 64 dimensions, not a part of them, need its larger least size.
ARRAY = PARAMS["vector_dim"][:2]


def array_runs(spark, sf):
    """Attribute runs of all dimensions."""
    return runs.attr_runs_as_text(W.vector_dim(spark, sf), MineParams(*ARRAY, 3))


def run_statistics(spark, sf):
    from .measures import run_stats

    m, p = W.nation_year(spark, sf), params("nation_year")
    return run_stats(runs.attr_runs(m, p), runs.run_members(m, p))


def label_purity(spark, sf):
    """Region purity of neighbouring nations."""
    from .measures import purity

    labels = spark.read.parquet(f"{sf}/nation.parquet").select(F.col("n_nationkey").cast("long").alias("obj"), F.col("n_regionkey").alias("label"))
    return purity(_neighbours(W.nation_year(spark, sf)), labels).select("block_id", "label", F.round("purity", 6).alias("purity"))


for _k, (_n, _v, _w) in {"sweep_tol": ("user_type", (100, 300, 500, 1000), "tol"), "sweep_nr": ("supplier_quarter", (4, 6, 8, 12), "nr")}.items():
    QUERIES[_k], ORACLE_SQL[_k] = _sweep(_n, _v, _w)
QUERIES |= {"array_runs": array_runs, "run_statistics": run_statistics, "label_purity": label_purity, "ratings_runs": _obj_runs("customer_brand")}
ORACLE_SQL |= {
    "array_runs": f"WITH {_m('vector_dim')}, {_D_OBJ}, {_runs(*ARRAY)} SELECT a AS x, b AS y, run, lo, hi, string_agg(k, ',' ORDER BY k) AS attrs FROM r JOIN d USING (a, b) WHERE s BETWEEN lo AND hi GROUP BY a, b, run, lo, hi",
    "run_statistics": f"""SELECT 'attr' AS side, count(DISTINCT (x, y)) AS pairs, count(*) AS runs, CAST(sum(len(string_split(attrs, ','))) AS BIGINT) AS members FROM ({_attr_runs_sql('nation_year')})
      UNION ALL SELECT 'obj', count(DISTINCT (a, b)), count(DISTINCT (a, b, run)), count(*) FROM ({_obj_members_sql('nation_year')})""",
    "label_purity": f"""WITH {_m('nation_year')}, {_BLOCK_CELLS}, n AS (SELECT block_id, n_regionkey AS label, count(*) AS n FROM bl JOIN nation ON n_nationkey = obj GROUP BY ALL)
      SELECT CAST(block_id AS VARCHAR) AS block_id, arg_max(label, (n, label)) AS label, round(max(n) / sum(n), 6) AS purity FROM n GROUP BY block_id""",
    "ratings_runs": _obj_runs_sql("customer_brand"),
}
