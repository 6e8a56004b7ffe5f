"""Tensors of the experiments from the given tables, overlapping pairs and random pairs."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..io.session import settle, table
from ..model.domain import encode, indexed
from ..model.tensor import CooTensor, occurrence_tensor, value_tensor


def qbin() -> Column:
    return F.ceil(F.col("l_quantity") / 10).cast("long")


def sales(spark: SparkSession, d: str) -> DataFrame:
    o = table(spark, d, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    return table(spark, d, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_quantity", "l_discount", "l_extendedprice").join(o, "l_orderkey")


def ranked_events(spark: SparkSession, d: str) -> DataFrame:
    e = table(spark, d, "events").select("user_id", "event_type", "ts", "value", "props")
    e = indexed(e, "event_type", encode(e, "event_type"), "type")
    return indexed(e.withColumnRenamed("user_id", "u"), "u", encode(e, "user_id"), "user")


def words(spark: SparkSession, d: str) -> CooTensor:
    """DW: (part, word); two words a part."""
    p = table(spark, d, "part").select(F.col("p_partkey").alias("part"), F.explode(F.split("p_name", " ")).alias("w"))
    return occurrence_tensor(indexed(p, "w", encode(p, "w"), "word"), ["part", "word"])


def tensor(spark: SparkSession, d: str, name: str) -> CooTensor:
    """T1..T8 and the clustered C1, C3, C6. Integer keys are their own index; strings and split modes are ranked."""
    s = F.col
    if name in ("T1", "C1"):
        rows = sales(spark, d).filter("o_custkey % 5 = l_partkey % 5") if name == "C1" else sales(spark, d)
        return occurrence_tensor(rows, {"customer": s("o_custkey"), "part": s("l_partkey"), "qbin": qbin()})
    if name == "T2":
        return occurrence_tensor(table(spark, d, "lineitem"), {"order": s("l_orderkey"), "part": s("l_partkey"), "discount": F.round(s("l_discount") * 100)})
    if name in ("T3", "C3"):
        rows = table(spark, d, "lineitem")
        return occurrence_tensor(rows.filter("l_suppkey % 5 = l_partkey % 5") if name == "C3" else rows, {"supplier": s("l_suppkey"), "part": s("l_partkey"), "qbin": qbin()})
    if name == "T4":
        from ..relational.ops import join, project

        return project(join(tensor(spark, d, "T1"), words(spark, d), ["part"]), ["customer", "part", "word", "qbin"])
    if name == "T4b":
        p = table(spark, d, "part").select("p_partkey", "p_type")
        kinds = indexed(p, "p_type", encode(p, "p_type"), "type")
        return occurrence_tensor(sales(spark, d).join(kinds, s("l_partkey") == s("p_partkey")), {"customer": s("o_custkey"), "part": s("l_partkey"), "type": s("type"), "qbin": qbin()})
    if name == "T5":
        return occurrence_tensor(sales(spark, d), {"customer": s("o_custkey"), "part": s("l_partkey"), "supplier": s("l_suppkey"), "qbin": qbin()})
    if name in ("T6", "C6"):
        e = ranked_events(spark, d)
        return occurrence_tensor(e.filter("user % 5 = type") if name == "C6" else e, {"user": s("user"), "type": s("type"), "hour": F.hour("ts")})
    if name == "T7":
        return occurrence_tensor(ranked_events(spark, d), {"user": s("user"), "type": s("type"), "day": F.datediff("ts", F.lit("1970-01-01"))})
    if name == "T8":
        c = table(spark, d, "customer").select(s("c_custkey").alias("o_custkey"), "c_nationkey")
        p = table(spark, d, "part").select("p_partkey", "p_type")
        kinds = indexed(p, "p_type", encode(p, "p_type"), "type")
        rows = sales(spark, d).join(c, "o_custkey").join(kinds, s("l_partkey") == s("p_partkey"))
        return value_tensor(rows, {"nation": s("c_nationkey"), "type": s("type"), "qbin": qbin()}, "l_extendedprice")
    raise ValueError(name)


def mixed_rank(idx: Column, size: int) -> Column:
    """A permutation of 0..size-1."""
    if size % 7919 == 0:
        raise ValueError("7919 divides the mode's size")
    return F.pmod(F.lit(7919) * idx + F.lit(13), F.lit(size))


def overlapping_pair(t: CooTensor, degree: float, modes: tuple[int, ...] = (0,)) -> tuple[CooTensor, CooTensor]:
    """Two sources whose chosen modes share `degree` of their indices; the others are common in full."""
    left = right = t.cells
    for n in modes:
        d = encode(t.cells, f"i{n}")
        p = mixed_rank(F.col("rank"), d.size)
        marks = d.keys.select(F.col("key").alias(f"i{n}"), F.col("idx").alias("rank")).withColumn("p", p).drop("rank")
        hi, lo = -(-round(d.size * (1 + degree) * 1000) // 2000), d.size * (1 - degree) // 2
        left = left.join(marks.filter(F.col("p") < hi).drop("p"), f"i{n}")
        right = right.join(marks.filter(F.col("p") >= int(lo)).drop("p"), f"i{n}")
    return t.with_cells(left), t.with_cells(right)


def settled(pair: tuple[CooTensor, ...]) -> tuple[CooTensor, ...]:
    return tuple(t.with_cells(settle(t.cells)) for t in pair)


def thinned(t: CooTensor, keep_one_in: int, outside: DataFrame | None = None) -> CooTensor:
    """A hash-like filter of cells; with `outside` (a source's cells) only cells that it hasn't are thinned."""
    rule = F.pmod(F.lit(31) * F.col("i0") + F.lit(17) * F.col("i1") + F.lit(7) * F.col("i2"), F.lit(keep_one_in)) == 0
    if outside is None:
        return t.with_cells(t.cells.filter(rule))
    marks = outside.select(*t.coords, F.lit(True).alias("there"))
    return t.with_cells(t.cells.join(marks, t.coords, "left").filter(F.col("there") | rule))


def random_pair(spark: SparkSession, dims: tuple[int, int, int] = (5000, 5000, 10), union_density: float = 1e-4, ratio: float = 1.0, overlap: float = 0.04, seed: int = 0) -> tuple[CooTensor, CooTensor]:
    """Random sources; `overlap` is the common share of the index box over the two large modes, `ratio` the balance of outside non-zeros."""
    n = round(dims[0] * dims[1] * dims[2] * union_density)
    h = lambda k: F.pmod(F.xxhash64(F.col("id"), F.lit(seed), F.lit(k)), F.lit(1 << 40)) / F.lit(float(1 << 40))
    share = overlap**0.5
    common = lambda u, d: F.floor(u * F.lit(d * share)) + F.lit(int(d * (1 - share) / 2))
    side = lambda u, d, left: F.floor(u * F.lit(d * (1 + share) / 2)) + (F.lit(0) if left else F.lit(d - int(d * (1 + share) / 2)))
    kind = F.when(h(0) < overlap, "C").when(h(1) < ratio / (1 + ratio), "L").otherwise("R")
    base = spark.range(n).withColumn("kind", kind)
    out = []
    for left, tag in ((True, "L"), (False, "R")):
        rows = base.filter(F.col("kind").isin("C", tag))
        pick = lambda k, d: F.when(F.col("kind") == "C", common(h(k), d)).otherwise(side(h(k), d, left))  # noqa: E731, B023
        out.append(occurrence_tensor(rows, {"a": pick(2, dims[0]), "b": pick(3, dims[1]), "c": F.floor(h(4) * dims[2])}))
    return out[0], out[1]


def planted(spark: SparkSession, dims: tuple[int, int, int] = (30, 20, 10), rank: int = 3, seed: int = 0) -> CooTensor:
    """PL: the full box with values of a rank-`rank` model of hashed factors."""
    from ..model.factors import hashed

    steps = lambda n: F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long")))
    box = spark.range(dims[0]).select(F.col("id").alias("i0"), steps(dims[1]).alias("i1")).withColumn("i2", steps(dims[2]))
    v = F.lit(0.0)
    for k in range(rank):
        v = v + hashed(F.col("i0"), k, 0, seed) * hashed(F.col("i1"), k, 1, seed) * hashed(F.col("i2"), k, 2, seed)
    return CooTensor(box.withColumn("v", v), ("a", "b", "c"))
