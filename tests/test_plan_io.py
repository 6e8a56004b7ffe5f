"""Plans, catalog, sources, functions and streams."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from factorweave.functions.udf import apply_map, cp_cell, gram, register_sql
from factorweave.io.catalog import Catalog
from factorweave.io.coo import read_coo, read_tensor, write_coo, write_tensor
from factorweave.model.factors import CpModel, hash_model
from factorweave.plan.compile import Run
from factorweave.plan.cost import Stats, choose_plan
from factorweave.plan.nodes import Combine, ComposeJoin, Decompose, Join, Reuse, Scan, Slice, Union
from factorweave.plan.rules import alternatives, rewrite
from factorweave.model.tensor import CooTensor

QUERY = Decompose(Join(Union(Scan("l"), Scan("r")), Scan("d"), ("part",)))
SIZES = {"customer": 1500.0, "part": 2000.0, "qbin": 5.0}
KNOWN = {"l": Stats(36e3, SIZES), "r": Stats(36e3, SIZES), "d": Stats(4e3, {"part": 2000.0, "word": 16.0})}


def test_rewrites():
    plans = alternatives(QUERY)
    assert isinstance(plans["join_first+factor_first"], Combine) and isinstance(plans["join_first+factor_first"].left.child, Join)
    assert isinstance(plans["factor_join+factor_first"].right, ComposeJoin)
    with pytest.raises(ValueError):
        rewrite(QUERY, ["decompose_over_union"])
    assert rewrite(Slice(Union(Scan("l"), Scan("r")), "i0 < 5"), ["slice_over_union"]) == Union(Slice(Scan("l"), "i0 < 5"), Slice(Scan("r"), "i0 < 5"))
    avg = Decompose(Union(Scan("l"), Scan("r"), "max"))
    assert rewrite(avg, ["decompose_over_union"], True) == avg
    assert "ComposeJoin" in plans["factor_join+factor_first"].explain()


def test_reuse_and_choice():
    stored = {Decompose(Scan("l")).fingerprint()}
    plan = alternatives(QUERY, stored.__contains__)["factor_join+factor_first"]
    assert isinstance(plan.left.left, Reuse)
    name, _, costs = choose_plan(QUERY, KNOWN)
    assert name == "factor_join+factor_first" and costs[name] < costs["merge_join_decompose"] / 5 or costs[name] < costs["merge_join_decompose"]
    assert choose_plan(QUERY, KNOWN, accuracy="exact")[0] == "merge_join_decompose"
    simple = Decompose(Union(Scan("l"), Scan("r")))
    everything = {Decompose(Scan(x)).fingerprint() for x in "lr"}
    _, _, fresh = choose_plan(simple, KNOWN)
    _, plan, reused = choose_plan(simple, KNOWN, everything.__contains__)
    assert isinstance(plan, Combine) and reused["join_first+factor_first"] < fresh["join_first+factor_first"] / 10


def small(spark, shift=0):
    rows = [(i + shift, (i * j) % 4, j, 1.0) for i in range(6) for j in range(3)]
    return CooTensor(spark.createDataFrame(rows, "i0 long, i1 long, i2 long, v double").dropDuplicates(["i0", "i1", "i2"]), ("customer", "part", "qbin"))


def test_catalog_and_compiled_plan(spark, tmp_path):
    c = Catalog(spark, f"file://{tmp_path}/models")
    plan = alternatives(Decompose(Union(Scan("l"), Scan("r")), 2))["join_first+factor_first"]
    tensors = {"l": small(spark), "r": small(spark, 3)}
    run = Run(tensors, c, {"max_sweeps": 1, "tol": 0}, chooser="left", max_sweeps=2)
    first = run.model(plan)
    assert run.decompositions == 2 and c.list().count() == 2
    again = alternatives(Decompose(Union(Scan("l"), Scan("r")), 2), c.has)["join_first+factor_first"]
    second = Run(tensors, c, chooser="left", max_sweeps=2)
    rows = lambda m: sorted((r.mode, r.idx, tuple(r.row)) for r in m.factors.collect())
    assert rows(second.model(again)) == rows(first) and second.decompositions == 0
    key = plan.left.fingerprint()
    c.invalidate(key)
    assert c.get(key) is None


def test_coordinate_files(spark, tmp_path):
    t = small(spark)
    write_coo(t, f"{tmp_path}/t.coo")
    want = sorted(map(tuple, t.cells.collect()))
    assert sorted(map(tuple, read_coo(spark, f"{tmp_path}/t.coo", t.names).cells.collect())) == want
    write_tensor(t, f"{tmp_path}/t.parquet")
    assert sorted(map(tuple, read_tensor(spark, f"{tmp_path}/t.parquet", t.names).cells.collect())) == want


def test_functions(spark):
    m = hash_model([spark.range(4).select(F.col("id").alias("idx"))], 2)
    x = np.array([r.row for r in m.factors.orderBy("idx").collect()])
    got = m.factors.select(cp_cell(F.col("row"), F.col("row")).alias("a"), "idx").orderBy("idx").collect()
    assert np.allclose([r.a for r in got], (x**2).sum(1))
    y = m.factors.select(apply_map(np.array([[0.0, 1.0], [1.0, 0.0]]))("row").alias("r"), "idx").orderBy("idx").collect()
    assert np.allclose([r.r for r in y], x[:, ::-1])
    assert np.allclose(m.factors.groupBy("mode").agg(gram("row").alias("g")).first().g, (x.T @ x).ravel())
    register_sql(spark)
    assert spark.sql("SELECT cp_cell(array(1D, 2D), array(3D, 4D), array(1D, 1D)) AS v").first().v == 11
    assert spark.sql("SELECT * FROM block_cells(2, 3, 1)").count() == 6
    assert tuple(spark.sql("SELECT * FROM unfold(1, array(1, 2, 3), array(4, 5, 6))").first()) == (2, 1 + 4 * 3)


def test_streaming_merge(spark, tmp_path):
    from factorweave.streaming.merge import StreamingUnion, daily_source, windowed_counts

    rows = [(i, i % 5, f"2024-01-0{1 + i // 10} 0{i % 9}:00:00", i % 3) for i in range(20)]
    df = spark.createDataFrame(rows, "event_id long, user_id long, ts string, event_type long").withColumn("ts", F.col("ts").cast("timestamp"))
    for k in range(2):
        df.filter(F.dayofmonth("ts") == k + 1).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    s = StreamingUnion(spark, f"file://{tmp_path}/models", "events", {"user": F.col("user_id"), "type": F.col("event_type"), "hour": F.hour("ts")}, 1, max_sweeps=1, tol=0)
    stream = daily_source(spark, f"{tmp_path}/in", df.schema)
    q = stream.writeStream.foreachBatch(s.process).option("checkpointLocation", f"{tmp_path}/cp").trigger(availableNow=True).start()
    q.awaitTermination(120)
    last, model = s.current()
    assert last == 1 and isinstance(model, CpModel) and model.of_mode(0).count() == 5
    s.process(df, 1)  # a repeated batch does nothing
    assert s.current()[0] == 1
    assert windowed_counts(df).agg(F.sum("count")).first()[0] == 20
