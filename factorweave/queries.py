"""Registered queries of the engine and their DuckDB oracles."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .combine import baselines, blocks, factor_first, selection
from .decompose.als import cp_als, cp_als_batched
from .io.session import settle, table
from .joinpush.factor_join import complex_query, composed, join_first
from .linalg.products import gram_rows, mttkrp, predicted, top_cells
from .measure.fit import fit, mode_grams, success_rate
from .model.domain import encode
from .model.factors import CpModel, hash_model, hashed, normalize, wide
from .model.tensor import CooTensor, density
from .relational import ops
from .workloads import experiments
from .workloads import oracles as O
from .workloads.fixtures import overlapping_pair, ranked_events, settled, tensor, words

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return add


def cells_of(name: str) -> str:
    return f"({O.CELLS[name]}) t"


def pair(spark: SparkSession, d: str, name: str = "T6", modes: tuple = (0,)) -> tuple[CooTensor, CooTensor]:
    t = tensor(spark, d, name)
    return settled(overlapping_pair(t.with_cells(settle(t.cells)), 0.2, modes))


def pair_ctes(name: str = "T6") -> list[tuple[str, str]]:
    return [("t", O.CELLS[name]), ("l", O.side("t", True)), ("r", O.side("t", False))]


def rounded(df: DataFrame, digits: int = 6) -> DataFrame:
    return df.select(*((F.round(c, digits) if t == "double" else F.col(c)).alias(c) for c, t in df.dtypes))


def one_row(spark: SparkSession, **values) -> DataFrame:
    return spark.createDataFrame([tuple(values.values())], ", ".join(f"{k} {'string' if isinstance(v, str) else 'double' if isinstance(v, float) else 'long'}" for k, v in values.items()))


# ---- tensors and relational operators ----------------------------------------------------------

for _n in ("T1", "T2", "T3", "T4", "T5", "T6", "T7"):
    query(f"t_occurrence_{_n.lower()}", O.CELLS[_n])(lambda s, d, n=_n: tensor(s, d, n).cells)
query("t_value", f"SELECT i0, i1, i2, round(v, 2) AS v FROM {cells_of('T8')}")(lambda s, d: rounded(tensor(s, d, "T8").cells, 2))


@query("t_domain_index", "SELECT p_type AS key, (row_number() OVER (ORDER BY p_type) - 1)::BIGINT AS idx FROM (SELECT DISTINCT p_type FROM part)")
def _(s, d):
    return encode(table(s, d, "part"), "p_type").keys


@query("t_domain_frequency", "SELECT event_type AS key, (row_number() OVER (ORDER BY n DESC, event_type) - 1)::BIGINT AS idx FROM (SELECT event_type, count(*) AS n FROM events GROUP BY 1)")
def _(s, d):
    return encode(table(s, d, "events"), "event_type", "frequency").keys


@query("t_domain_native", "SELECT DISTINCT l_partkey AS key, l_partkey AS idx FROM lineitem")
def _(s, d):
    return encode(table(s, d, "lineitem"), "l_partkey", "native").keys


@query("t_select", f"SELECT * FROM {cells_of('T1')} WHERE i2 IN (1, 5) AND i0 BETWEEN 100 AND 400")
def _(s, d):
    return ops.select(tensor(s, d, "T1"), F.col("i2").isin(1, 5) & F.col("i0").between(100, 400)).cells


@query("t_project", f"SELECT DISTINCT i0, i2 AS i1, 1.0::DOUBLE AS v FROM {cells_of('T1')}")
def _(s, d):
    return ops.project(tensor(s, d, "T1"), ["customer", "qbin"]).cells


@query("t_project_value", f"SELECT i0, round(sum(v), 2) AS v FROM {cells_of('T8')} GROUP BY i0")
def _(s, d):
    return rounded(ops.project(tensor(s, d, "T8"), ["nation"], "sum").cells, 2)


@query("t_cross", f"WITH a AS (SELECT DISTINCT i0, 1.0::DOUBLE AS v FROM {cells_of('T6')}), b AS (SELECT DISTINCT i2, 1.0::DOUBLE AS v FROM {cells_of('T7')}) SELECT a.i0, b.i2 AS i1, a.v * b.v AS v FROM a, b")
def _(s, d):
    return ops.cross(ops.project(tensor(s, d, "T6"), ["user"]), ops.project(tensor(s, d, "T7"), ["day"])).cells


@query("t_join", f"SELECT t.i0, t.i1, t.i2, w.i1 AS i3, t.v * w.v AS v FROM {cells_of('T1')} JOIN {O.DW} w ON t.i1 = w.i0")
def _(s, d):
    return ops.join(tensor(s, d, "T1"), words(s, d), ["part"]).cells


query("t_union", O.with_(pair_ctes(), "SELECT i0, i1, i2, max(v) AS v FROM (SELECT * FROM l UNION ALL SELECT * FROM r) GROUP BY ALL"))(lambda s, d: ops.union(*pair(s, d)).cells)
query("t_intersect", O.with_(pair_ctes(), "SELECT * FROM l INTERSECT SELECT * FROM r"))(lambda s, d: ops.intersect(*pair(s, d)).cells)
query("t_difference", O.with_(pair_ctes(), "SELECT * FROM l EXCEPT SELECT * FROM r"))(lambda s, d: ops.difference(*pair(s, d)).cells)
query("t_marginals_cube", f"SELECT i0, i1, i2, sum(v) AS v FROM {cells_of('T6')} GROUP BY CUBE (i0, i1, i2)")(lambda s, d: ops.marginals(tensor(s, d, "T6")))


@query("t_density", " UNION ALL ".join(f"SELECT '{n}' AS tensor, count(*)::BIGINT AS nnz, count(*) / ({' * '.join(f'count(DISTINCT i{m})::DOUBLE' for m in range(k))}) AS density FROM {cells_of(n)}" for n, k in (("T1", 3), ("T3", 3), ("T5", 4), ("T6", 3))))
def _(s, d):
    out = None
    for n in ("T1", "T3", "T5", "T6"):
        t = tensor(s, d, n)
        size = F.lit(1.0)
        for c in t.coords:
            size = size * F.count_distinct(c).cast("double")
        row = t.cells.agg(F.lit(n).alias("tensor"), F.count("*").alias("nnz"), (F.count("*") / size).alias("density"))
        out = row if out is None else out.unionByName(row)
    return out


_MARKS = [(f"m{n}", f"SELECT {n}::INTEGER AS mode, coalesce(a.i, b.i) AS idx, CASE WHEN b.i IS NULL THEN 'L' WHEN a.i IS NULL THEN 'R' ELSE 'C' END AS block FROM (SELECT DISTINCT i{n} AS i FROM l) a FULL JOIN (SELECT DISTINCT i{n} AS i FROM r) b ON a.i = b.i") for n in range(3)]
_BLOCK = [*pair_ctes(), *_MARKS]


def _cells_sql(side: str) -> str:
    return f"SELECT c.i0, c.i1, c.i2, c.v, m0.block || m1.block || m2.block AS block FROM {side} c JOIN m0 ON i0 = m0.idx JOIN m1 ON i1 = m1.idx JOIN m2 ON i2 = m2.idx"


query("t_block_map", O.with_(_BLOCK, "SELECT * FROM m0 UNION ALL SELECT * FROM m1 UNION ALL SELECT * FROM m2"))(lambda s, d: blocks.block_map(*pair(s, d)))


@query("t_cell_blocks", O.with_([*_BLOCK, ("cl", _cells_sql("l")), ("cr", _cells_sql("r"))], "SELECT * FROM cl WHERE block <> 'CCC' UNION ALL SELECT * FROM cr WHERE block <> 'CCC' UNION ALL SELECT * FROM cl WHERE block = 'CCC' AND (i0, i1, i2) IN (SELECT (i0, i1, i2) FROM r)"))
def _(s, d):
    a, b = pair(s, d)
    return blocks.grid_partition(a, b, blocks.block_map(a, b))


@query("t_overlap_degree", O.with_(_BLOCK, "SELECT mode, common::BIGINT AS common, total, common / total::DOUBLE AS share FROM (" + " UNION ALL ".join(f"SELECT {n}::INTEGER AS mode, count(*) FILTER (block = 'C') AS common, count(*) AS total FROM m{n}" for n in range(3)) + " UNION ALL SELECT -1, (SELECT count(*) FROM (SELECT * FROM l INTERSECT SELECT * FROM r)), (SELECT count(*) FROM (SELECT * FROM l UNION SELECT * FROM r)))"))
def _(s, d):
    return blocks.overlap_degree(*pair(s, d))


@query("t_overlap_disagreement", O.with_([("t", O.CELLS["T6"]), ("l", O.side("t", True)), ("r0", O.side("t", False)), ("r", "SELECT * FROM r0 WHERE (31 * i0 + 17 * i1 + 7 * i2) % 2 = 0 OR (i0, i1, i2) NOT IN (SELECT (i0, i1, i2) FROM l)"), *_MARKS, ("cl", _cells_sql("l")), ("cr", _cells_sql("r"))], "SELECT count(*)::BIGINT AS cells, count(*) FILTER (n = 1)::BIGINT AS one_sided FROM (SELECT i0, i1, i2, count(*) AS n FROM (SELECT * FROM cl UNION ALL SELECT * FROM cr) WHERE block = 'CCC' GROUP BY ALL)"))
def _(s, d):
    a, b = pair(s, d)
    there = a.cells.select(*a.coords, F.lit(True).alias("there"))
    rule = F.pmod(F.lit(31) * F.col("i0") + F.lit(17) * F.col("i1") + F.lit(7) * F.col("i2"), F.lit(2)) == 0
    b = b.with_cells(b.cells.join(there, b.coords, "left").filter(rule | F.col("there").isNull()))
    return blocks.overlap_disagreement(a, b)


@query("t_split_pair", O.with_([("t", O.CELLS["T1"]), *((f"{k}{round(100 * g)}", O.side("t", k == "l", g)) for g in (0.1, 0.2, 0.4, 0.6) for k in "lr")], " UNION ALL ".join(f"SELECT 'S{round(100 * g)}' AS split, (SELECT count(*) FROM l{round(100 * g)}) AS n_left, (SELECT count(*) FROM r{round(100 * g)}) AS n_right, (SELECT count(*) FROM (SELECT * FROM l{round(100 * g)} INTERSECT SELECT * FROM r{round(100 * g)})) AS n_both" for g in (0.1, 0.2, 0.4, 0.6))))
def _(s, d):
    t, out = tensor(s, d, "T1"), None
    t = t.with_cells(settle(t.cells))
    for g in (0.1, 0.2, 0.4, 0.6):
        a, b = overlapping_pair(t, g)
        both = a.cells.select(*t.coords, F.lit(1).alias("s")).unionByName(b.cells.select(*t.coords, F.lit(2).alias("s"))).groupBy(*t.coords).agg(F.sum("s").alias("s"))
        row = both.agg(F.lit(f"S{round(100 * g)}").alias("split"), F.sum((F.col("s") != 2).cast("long")).alias("n_left"), F.sum((F.col("s") != 1).cast("long")).alias("n_right"), F.sum((F.col("s") == 3).cast("long")).alias("n_both"))
        out = row if out is None else out.unionByName(row)
    return out


# ---- products and measures with start values ---------------------------------------------------


def start_factors(t: CooTensor, rank: int) -> dict[int, DataFrame]:
    return {n: t.cells.select(F.col(c).alias("idx")).distinct().select("idx", *(hashed(F.col("idx"), k, n, 0).alias(f"f{k}") for k in range(rank))) for n, c in enumerate(t.coords)}


def start_model(t: CooTensor, rank: int) -> CpModel:
    return hash_model([t.cells.select(F.col(c).alias("idx")).distinct() for c in t.coords], rank)


def _mttkrp_sql(name: str, order: int, mode: int, rank: int) -> str:
    rest = [m for m in range(order) if m != mode]
    joins = " ".join(f"JOIN b{m} ON i{m} = b{m}.idx" for m in rest)
    return O.with_([("t", O.CELLS[name]), *((f"b{m}", O.hashed_rows("t", m, rank)) for m in rest)], f"SELECT i{mode} AS idx, " + ", ".join(f"round(sum(v * {' * '.join(f'b{m}.f{k}' for m in rest)}), 6) AS p{k}" for k in range(rank)) + f" FROM t {joins} GROUP BY i{mode}")


for _st in ("broadcast", "shuffle", "fiber", "cells"):
    query(f"mttkrp_3_{_st}", _mttkrp_sql("T1", 3, 0, 3))(lambda s, d, st=_st: rounded(mttkrp((t := tensor(s, d, "T1")).cells, start_factors(t, 3), 0, 3, 3, strategy=st, sizes={0: 10_000, 1: 10_000_000, 2: 5})))
query("mttkrp_4", _mttkrp_sql("T4", 4, 1, 2))(lambda s, d: rounded(mttkrp((t := tensor(s, d, "T4")).cells, start_factors(t, 2), 1, 2, 4)))
query("gram", O.with_([("t", O.CELLS["T1"]), ("f", O.hashed_rows("t", 1, 3))], "SELECT " + ", ".join(f"round(sum(f{i} * f{j}), 6) AS g{i}_{j}" for i in range(3) for j in range(i, 3)) + " FROM f"))(lambda s, d: rounded(gram_rows(start_factors(tensor(s, d, "T1"), 3)[1], 3, [])))


@query("cross_gram", O.with_([*_BLOCK, ("a", O.hashed_rows("l", 0, 2)), ("b", "SELECT idx, f1 AS h0, f0 AS h1 FROM (" + O.hashed_rows("r", 0, 2) + ")")], " UNION ALL ".join(f"SELECT {i}::INTEGER AS i, {j}::INTEGER AS j, round(sum(f{i} * h{j}), 6) AS value FROM a JOIN b USING (idx)" for i in range(2) for j in range(2))))
def _(s, d):
    a, b = pair(s, d)
    p, q = start_model(a, 2), start_model(b, 2)
    swap = CpModel(q.factors.withColumn("row", F.array(F.col("row")[1], F.col("row")[0])), q.weights, 3)
    g = factor_first.block_grams(blocks.split_factors(p, swap), 3, 2)[0]["PQ"]
    return rounded(s.createDataFrame([(i, j, float(g[i, j])) for i in range(2) for j in range(2)], "i int, j int, value double"))


_T6F = [("t", O.CELLS["T6"]), *((f"b{m}", O.hashed_rows("t", m, 2)) for m in range(3))]
_NORM = "(" + " + ".join(" * ".join(f"(SELECT sum(f{i} * f{j}) FROM b{m})" for m in range(3)) for i in range(2) for j in range(2)) + ")"
_INNER = "(SELECT sum(v * (" + " + ".join(" * ".join(f"b{m}.f{k}" for m in range(3)) for k in range(2)) + ")) FROM t JOIN b0 ON i0 = b0.idx JOIN b1 ON i1 = b1.idx JOIN b2 ON i2 = b2.idx)"


@query("cp_norm", O.with_(_T6F, f"SELECT round(sqrt({_NORM}), 6) AS norm"))
def _(s, d):
    m = start_model(tensor(s, d, "T6"), 2)
    from .linalg.products import model_norm2

    return rounded(one_row(s, norm=float(np.sqrt(model_norm2(mode_grams(m), m.weights)))))


@query("cp_fit", O.with_(_T6F, f"SELECT round(1 - sqrt(n - 2 * {_INNER} + {_NORM}) / sqrt(n), 6) AS fit FROM (SELECT sum(v * v) AS n FROM t)"))
def _(s, d):
    t = tensor(s, d, "T6")
    return rounded(one_row(s, fit=fit(t, start_model(t, 2))))


@query("cp_predict", O.with_(_T6F, "SELECT i0, i1, i2, round(" + " + ".join(" * ".join(f"b{m}.f{k}" for m in range(3)) for k in range(2)) + ", 6) AS x FROM t JOIN b0 ON i0 = b0.idx JOIN b1 ON i1 = b1.idx JOIN b2 ON i2 = b2.idx"))
def _(s, d):
    t = tensor(s, d, "T6")
    m = start_model(t, 2)
    return rounded(predicted(t.cells.select(*t.coords), m.factors, m.weights, 3))


@query("normalize", O.with_(_T6F, " UNION ALL ".join(f"SELECT {m}::INTEGER AS mode, idx, round(f0 / sqrt((SELECT sum(f0 * f0) FROM b{m})), 6) AS f0, round(f1 / sqrt((SELECT sum(f1 * f1) FROM b{m})), 6) AS f1 FROM b{m}" for m in range(3))))
def _(s, d):
    return rounded(wide(normalize(start_model(tensor(s, d, "T6"), 2)).factors, 2))


def member_rows(m: CpModel, k: int) -> DataFrame:
    """Cluster read-out: the k strongest members of each (mode, component)."""
    x = m.factors.select("mode", "idx", F.posexplode("row").alias("component", "strength"))
    w = Window.partitionBy("mode", "component").orderBy(F.desc(F.abs("strength")), "idx")
    return x.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= k)


@query("cluster_members", O.with_(_T6F, "SELECT mode, idx, component, round(strength, 6) AS strength, rank FROM (SELECT *, row_number() OVER (PARTITION BY mode, component ORDER BY abs(strength) DESC, idx)::INTEGER AS rank FROM (" + " UNION ALL ".join(f"SELECT {m}::INTEGER AS mode, idx, {k}::INTEGER AS component, f{k} AS strength FROM b{m}" for m in range(3) for k in range(2)) + ")) WHERE rank <= 5"))
def _(s, d):
    return rounded(member_rows(start_model(tensor(s, d, "T6"), 2), 5))


# ---- decompositions ----------------------------------------------------------------------------


def model_rows(m: CpModel) -> DataFrame:
    spark = m.factors.sparkSession
    n = normalize(m)
    w = spark.createDataFrame([(-1, 0, float(n.weights[0]))], "mode int, idx long, value double")
    return rounded(n.factors.select("mode", "idx", F.col("row")[0].alias("value")).unionByName(w))


def _als_sql(name: str, order: int) -> str:
    ctes, names = O.als1("t", order, 2, "a")
    return O.with_([("t", O.CELLS[name]), *ctes], O.model1(names))


R1 = {"rank": 1, "max_sweeps": 2, "tol": 0}
query("cp_als_rank1", _als_sql("T6", 3))(lambda s, d: model_rows(cp_als(tensor(s, d, "T6"), **R1)))
query("cp_als_rank1_4mode", _als_sql("T5", 4))(lambda s, d: model_rows(cp_als(tensor(s, d, "T5"), rank=1, max_sweeps=2, tol=0)))


def _fit_als_sql() -> str:
    ctes, names = O.als1("t", 3, 2, "a")
    return O.with_([("t", O.CELLS["T7"]), *ctes], f"SELECT round({O.fit1('t', names)}, 6) AS fit")


query("cp_als_fit", _fit_als_sql())(lambda s, d: rounded(one_row(s, fit=cp_als(tensor(s, d, "T7"), **R1).fit)))


def _merge_first_sql() -> str:
    ctes, names = O.als1("t", 3, 2, "a")
    return O.with_([("t", O.CELLS["C6"]), *ctes], O.model1(names))


query("merge_first_r1", _merge_first_sql())(lambda s, d: model_rows(baselines.merge_first(*pair(s, d, "C6"), **R1)))


def _two_models(name: str) -> tuple[list, list, list]:
    a, p = O.als1("l", 3, 2, "p")
    b, q = O.als1("r", 3, 2, "q")
    return [*pair_ctes(name), *a, *b], p, q


def source_models(a: CooTensor, b: CooTensor, rank: int = 1, sweeps: int = 2) -> tuple[CpModel, CpModel]:
    m = cp_als_batched({"left": a, "right": b}, rank, sweeps, 0)
    return m["left"], m["right"]


for _side in ("left", "right"):
    _c, _p, _q = _two_models("T6")
    _m, _u = O.merge1(_p, _q, _side, 2)

    @query(f"factor_first_r1_{_side}", O.with_([*_c, *_m], O.model1(_u)))
    def _(s, d, side=_side):
        p, q = source_models(*pair(s, d))
        return model_rows(factor_first.merged(p, q, side, max_sweeps=2, tol=0)[0])


@query("cp_batched_r1", O.with_(_two_models("T6")[0], " UNION ALL ".join(f"SELECT '{k}' AS source, * FROM ({O.model1(n)})" for k, n in (("left", _two_models("T6")[1]), ("right", _two_models("T6")[2])))))
def _(s, d):
    p, q = source_models(*pair(s, d))
    return model_rows(p).withColumn("source", F.lit("left")).unionByName(model_rows(q).withColumn("source", F.lit("right")))


# ---- choice of the common sub-factors ----------------------------------------------------------


def _choose_sql(measure: str) -> str:
    c, p, q = _two_models("T6")
    unit = [(f"n{t}{n}", f"SELECT idx, f / sqrt((SELECT sum(f * f) FROM {x})) AS f FROM {x}") for t, xs in (("p", p), ("q", q)) for n, x in enumerate(xs)]
    lam = {t: " * ".join(f"sqrt((SELECT sum(f * f) FROM {x}))" for x in xs) for t, xs in (("p", p), ("q", q))}
    other = {"p": "q", "q": "p"}
    common = [(f"c{t}{n}", f"SELECT idx, f FROM n{t}{n} WHERE idx IN (SELECT idx FROM n{other[t]}{n})") for t in "pq" for n in range(3)]
    ctes = [*c, *unit, *common]
    norm = {t: " * ".join(f"sqrt((SELECT sum(f * f) FROM c{t}{n}))" for n in range(3)) for t in "pq"}
    if measure == "density":
        a, b = (f"(SELECT count(*) / (count(DISTINCT i0)::DOUBLE * count(DISTINCT i1) * count(DISTINCT i2)) FROM {x})" for x in "lr")
    elif measure == "overlap_norm":
        a, b = norm["p"], norm["q"]
    elif measure == "overlap_weighted_norm":
        a, b = (f"{lam[t]} * {norm[t]}" for t in "pq")
    elif measure == "overlap_fit":
        ctes.append(("shared", "SELECT * FROM l INTERSECT SELECT * FROM r"))
        a, b = (O.fit1("shared", [f"c{t}{n}" for n in range(3)], f"({lam[t]})") for t in "pq")
    else:
        ctes.append(("whole", "SELECT i0, i1, i2, max(v) AS v FROM (SELECT * FROM l UNION ALL SELECT * FROM r) GROUP BY ALL"))
        for t in "pq":
            for n in range(3):
                ctes.append((f"e{t}{n}", f"SELECT idx, f * pow({lam[t]}, 1.0 / 3) AS f FROM n{t}{n}"))
        for side in "pq":
            for n in range(3):
                ctes.append((f"i{side}{n}", f"SELECT idx, f FROM e{side}{n} UNION ALL SELECT idx, f FROM e{other[side]}{n} WHERE idx NOT IN (SELECT idx FROM e{side}{n})"))
        a, b = (O.fit1("whole", [f"i{side}{n}" for n in range(3)]) for side in "pq")
    return O.with_(ctes, f"SELECT CASE WHEN x >= y THEN 'left' ELSE 'right' END AS choice, round(x, 6) AS left_score, round(y, 6) AS right_score FROM (SELECT {a} AS x, {b} AS y)")


for _measure in selection.MEASURES:

    @query(f"choose_{_measure}", _choose_sql(_measure))
    def _(s, d, measure=_measure):
        a, b = pair(s, d)
        c, x, y = selection.choose_common(a, b, *source_models(a, b), measure)
        return rounded(one_row(s, choice=c, left_score=float(x), right_score=float(y)))


@query("grid_blocks_r1")
def _(s, d):
    a, b = pair(s, d, "C6", (0, 2))
    return model_rows(baselines.grid_blocks(a, b, 1, models=baselines.grid_models(a, b, 1, max_sweeps=2, tol=0), max_sweeps=2, tol=0))


# ---- joins -------------------------------------------------------------------------------------


def _factor_join_sql() -> str:
    a, p = O.als1("t", 3, 1, "a")
    b, q = O.als1("w", 2, 1, "b")
    rows = [f"SELECT 0::INTEGER AS mode, idx, f FROM {p[0]}", f"SELECT 1::INTEGER, x.idx, x.f * y.f FROM {p[1]} x JOIN {q[0]} y ON x.idx = y.idx", f"SELECT 2::INTEGER, idx, f FROM {p[2]}", f"SELECT 3::INTEGER, idx, f FROM {q[1]}"]
    ctes = [("t", O.CELLS["T1"]), ("w", f"SELECT * FROM {O.DW} x"), *a, *b, *((f"j{n}", r.replace(f"SELECT {n}::INTEGER AS mode, ", "SELECT ").replace(f"SELECT {n}::INTEGER, ", "SELECT ").replace("x.f * y.f", "x.f * y.f AS f").replace("x.idx,", "x.idx AS idx,")) for n, r in enumerate(rows))]
    return O.with_(ctes, O.model1([f"j{n}" for n in range(4)]))


@query("factor_join_r1", _factor_join_sql())
def _(s, d):
    t, u = tensor(s, d, "T1"), words(s, d)
    a, b = cp_als(t, 1, 1, 0), cp_als(u, 1, 1, 0)
    return model_rows(composed(a, b, t, u, ["part"]))


def _join_first_sql() -> str:
    ctes, names = O.als1("j", 4, 1, "a")
    return O.with_([("j", f"SELECT t.i0, t.i1, t.i2, w.i1 AS i3, t.v * w.v AS v FROM {cells_of('T1')} JOIN {O.DW} w ON t.i1 = w.i0"), *ctes], O.model1(names))


query("join_first_r1", _join_first_sql())(lambda s, d: model_rows(join_first(tensor(s, d, "T1"), words(s, d), ["part"], 1, max_sweeps=1, tol=0)))
query("plan_a_r1", _join_first_sql())(lambda s, d: model_rows(complex_query(*pair(s, d, "T1"), words(s, d), ["part"], "merge_join_decompose", 1, als_sweeps=1, als_tol=0)))


def _join_ctes(left: str, right: str, name: str) -> tuple[str, str]:
    return name, f"SELECT t.i0, t.i1, t.i2, w.i1 AS i3, t.v * w.v AS v FROM {left} t JOIN {right} w ON t.i1 = w.i0"


def _plan_b_sql() -> str:
    base = [("t", O.CELLS["T1"]), ("w", f"SELECT * FROM {O.DW} x"), ("l0", O.side("t", True)), ("r0", O.side("t", False)), _join_ctes("l0", "w", "l"), _join_ctes("r0", "w", "r")]
    a, p = O.als1("l", 4, 1, "p")
    b, q = O.als1("r", 4, 1, "q")
    m, u = O.merge1(p, q, "left", 2)
    return O.with_([*base, *a, *b, *m], O.model1(u))


def _plan_c_sql() -> str:
    base = [("t", O.CELLS["T1"]), ("w", f"SELECT * FROM {O.DW} x"), ("l", O.side("t", True)), ("r", O.side("t", False))]
    d, z = O.als1("w", 2, 1, "z")
    ctes, sides = [*base, *d], []
    for s in "lr":
        a, p = O.als1(s, 3, 1, f"{s}a")
        ctes += a
        ctes.append((f"{s}j1", f"SELECT x.idx AS idx, x.f * y.f AS f FROM {p[1]} x JOIN {z[0]} y ON x.idx = y.idx"))
        sides.append([p[0], f"{s}j1", p[2], z[1]])
    m, u = O.merge1(*sides, "left", 2)
    return O.with_([*ctes, *m], O.model1(u))


for _pl, _name, _sql in (("join_first+factor_first", "plan_b_r1", _plan_b_sql()), ("factor_join+factor_first", "plan_c_r1", _plan_c_sql())):
    query(_name, _sql)(lambda s, d, p=_pl: model_rows(complex_query(*pair(s, d, "T1"), words(s, d), ["part"], p, 1, chooser="left", max_sweeps=2, tol=0, als_sweeps=1, als_tol=0)))


@query("success_rate", """WITH r AS (SELECT l_returnflag AS measure, round(l_discount * 100)::BIGINT AS fit_left, round(l_tax * 100)::BIGINT AS fit_right, CASE WHEN l_linestatus = 'F' THEN 'left' ELSE 'right' END AS choice FROM lineitem)
SELECT measure, round(avg(CASE WHEN choice = 'left' THEN (fit_left >= fit_right)::INT ELSE (fit_right >= fit_left)::INT END)::DOUBLE, 6) AS success_rate, round(avg(CASE WHEN choice = 'left' THEN fit_left ELSE fit_right END)::DOUBLE, 6) AS average_fit FROM r GROUP BY measure""")
def _(s, d):
    """Every line is a run: its discount and tax in hundredths stand for the two fits, its status for the choice."""
    cents = lambda c: F.round(F.col(c) * 100).cast("long")
    runs = table(s, d, "lineitem").select(F.col("l_returnflag").alias("measure"), cents("l_discount").alias("fit_left"), cents("l_tax").alias("fit_right"), F.when(F.col("l_linestatus") == "F", "left").otherwise("right").alias("choice"))
    return rounded(success_rate(runs, ["measure"]))


# ---- windows and as-of joins -------------------------------------------------------------------


@query("sliding_window_tensor", f"SELECT DISTINCT usr AS i0, typ AS i1, dy - k AS i2, 1.0::DOUBLE AS v FROM {O.EVENTS} e, (SELECT unnest([0, 1, 2])::BIGINT AS k)")
def _(s, d):
    """Three-day windows that start every day: an event is in the three windows that cover its day."""
    e = ranked_events(s, d).withColumn("day", F.datediff("ts", F.lit("1970-01-01")).cast("long"))
    from .model.tensor import occurrence_tensor

    w = e.withColumn("start", F.explode(F.sequence(F.col("day") - 2, F.col("day"))))
    return occurrence_tensor(w, ["user", "type", "start"]).cells


@query("asof_model", f"WITH m AS (SELECT DISTINCT dy AS made FROM {O.EVENTS} e WHERE dy % 5 = 0), e AS (SELECT usr, typ, dy FROM {O.EVENTS} x) SELECT dy AS day, made, count(*)::BIGINT AS n FROM e ASOF LEFT JOIN m ON dy >= made GROUP BY ALL")
def _(s, d):
    """The latest model made on or before each event's day: events and models in one sorted stream, last value carried on."""
    e = ranked_events(s, d).select(F.datediff("ts", F.lit("1970-01-01")).cast("long").alias("day"))
    days = e.groupBy("day").count()
    made = days.filter("day % 5 = 0").select("day", F.col("day").alias("made"), F.lit(None).cast("long").alias("count"))
    w = Window.orderBy("day", F.col("made").isNull()).rowsBetween(Window.unboundedPreceding, 0)  # one row a day
    both = made.unionByName(days.withColumn("made", F.lit(None).cast("long")))
    return both.withColumn("made", F.last("made", True).over(w)).filter("count IS NOT NULL").select("day", "made", F.col("count").alias("n"))


@query("fold_three")
def _(s, d):
    """Three sources of ten days each, merged one after the other."""
    t = tensor(s, d, "T7")
    t = t.with_cells(settle(t.cells))
    low = t.cells.agg(F.min("i2")).first()[0]
    thirds = [t.with_cells(t.cells.filter(F.col("i2").between(low + 10 * k, low + 10 * k + 10))) for k in range(3)]
    return model_rows(factor_first.fold_sources(thirds, 1, chooser="left", als_sweeps=2, als_tol=0, max_sweeps=2, tol=0))


@query("tucker_small")
def _(s, d):
    from .decompose.tucker import tucker_hooi

    m = tucker_hooi(tensor(s, d, "T8"), (3, 2, 2), 2)
    return one_row(s, fit=m.fit)


# ---- rank 10 ------------------------------------------------------------------------------------


@query("rank10_factor_first")
def _(s, d):
    a, b = pair(s, d, "C6")
    m = factor_first.factor_first(a, b, 10, als_sweeps=4, als_tol=0, max_sweeps=20)
    return one_row(s, fit=fit(ops.union(a, b), m), sweeps=m.sweeps)


# ---- rank above one, and the experiments --------------------------------------------------------


def _rank2_sql() -> str:
    ctes, f = O.als2("t", 3)
    value = " + ".join("*".join(f"a{n}.f{k}" for n in range(3)) for k in range(2))
    joins = " ".join(f"JOIN {f[n]} a{n} ON i{n} = a{n}.idx" for n in range(3))
    return O.with_([("t", O.CELLS["T6"]), *ctes], f"SELECT i0, i1, i2, round({value}, 6) AS x FROM t {joins}")


@query("cp_als_rank2", _rank2_sql())
def _(s, d):
    """Model values at the cells after one sweep at rank 2."""
    t = tensor(s, d, "T6")
    t = t.with_cells(settle(t.cells))
    m = cp_als(t, 2, max_sweeps=1, tol=0)
    return rounded(predicted(t.cells.select("i0", "i1", "i2"), m.factors, m.weights, 3))


@query("top_cells_r2")
def _(s, d):
    """The 50 largest cells of a model of the whole T6 over its box."""
    t = tensor(s, d, "T6")
    t = t.with_cells(settle(t.cells))
    m = cp_als(t, 2, max_sweeps=3, tol=0)
    return top_cells(m.factors, m.weights, t.cells.agg(*(F.max(f"i{n}") + 1 for n in range(3))).first(), 50)


#: workloads at one setting each; experiments holds the full grids
query("w1_union_plans")(lambda s, d: experiments.union_plans(s, d, ("T6",), (0.2,), sweeps=3))
query("w2_measures")(lambda s, d: experiments.measures(s, d, ("T6",), (0.2,), sweeps=3))
query("w3_balance")(lambda s, d: experiments.table_balance(s, d, (1, 4), sweeps=2, tensor_name="T6"))
query("w3_overlap")(lambda s, d: experiments.table_overlap(s, d, (0.04, 0.36), sweeps=2))
query("w4_join_plans")(lambda s, d: experiments.join_plans(s, d, rank=4, sweeps=2))
query("w5_reuse")(lambda s, d: experiments.reuse(s, d, rank=4, sweeps=2))
