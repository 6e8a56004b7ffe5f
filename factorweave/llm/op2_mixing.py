"""Mixing sources to target weights by min-cost flow over membership patterns.

Documents may belong to several sources. They are aggregated by membership pattern (Spark), the
patterns' token capacity is routed to the sources' quotas with convex repetition costs (driver:
a graph of patterns and sources, whose size is checked), and documents are then selected by a
seeded order: whole rounds of a pattern first, the rest by a cut in the order of md5(seed, id),
found by three refining histograms, so that no source is ever sorted in one task.
"""

from __future__ import annotations

from collections.abc import Mapping, Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import WORD_PATTERN, read, settle, word_count

#: patterns that the driver's flow takes on; more raise
MAX_PATTERNS = 20_000
#: hex digits of the order key a histogram refines
DIGITS, LEVELS = 3, 3


def capped_quotas(sizes: Mapping, weights: Mapping, total: int, most: int) -> dict[object, float]:
    """Shares of total by weight, none above most times its size; excess goes to the others by weight."""
    open_, left, out = sorted(sizes, key=lambda s: most * sizes[s] / weights[s]), total, {}
    wsum = sum(weights[s] for s in open_)
    while open_:
        s = open_[0]
        if left * weights[s] <= most * sizes[s] * wsum:
            break
        out[s] = float(most * sizes[s])
        left, wsum = left - most * sizes[s], wsum - weights[s]
        open_ = open_[1:]
    return out | {s: left * weights[s] / wsum for s in open_}


def route(capacity: Mapping[object, int], members: Mapping[object, tuple], quota: Mapping[object, int], most: int) -> dict[tuple, int]:
    """Min-cost flow by shortest augmenting paths. Level k of a pattern (its k-th repetition) offers
    `capacity` tokens at cost k: convex, so early levels fill first. Returns tokens by (pattern, source)."""
    flow: dict[tuple, int] = {}
    used = dict.fromkeys(capacity, 0)
    for s in sorted(quota, key=lambda s: (s is None, s or "")):
        need = quota[s]
        while need > 0:
            # cheapest way to give s more: from its own pattern, or by rerouting another source's share of it
            best = {p: (used[p] // capacity[p], (p,)) for p in capacity if capacity[p] and used[p] < most * capacity[p]}
            changed = True
            while changed:
                changed = False
                for (p, t), f in flow.items():
                    if f > 0:
                        for q in [q for q in best if q != p and t in members[q]]:
                            if best[q][0] < best.get(p, (1e9,))[0] and p not in best[q][1]:
                                best[p], changed = (best[q][0], (*best[q][1], t, p)), True
            own = [p for p in best if s in members[p]]
            if not own:
                break
            path = best[min(own, key=lambda p: (best[p][0], str(p)))][1]
            room = capacity[path[0]] - used[path[0]] % capacity[path[0]]
            step = min([need, room, *(flow[path[i + 1], path[i]] for i in range(1, len(path), 2))])
            used[path[0]] += step
            for i in range(1, len(path), 2):
                flow[path[i - 1], path[i]] = flow.get((path[i - 1], path[i]), 0) + step
                flow[path[i + 1], path[i]] -= step
            flow[path[-1], s] = flow.get((path[-1], s), 0) + step
            need -= step
    return flow


def mix_sources(df: DataFrame, members: Column, weights, size: Column, doc_id: str = "doc_id", most: int = 3, seed: int = 7, total: int | None = None, keep: Sequence[str] = ()) -> DataFrame:
    """Select documents so that each source gets its share of all tokens.

    members: array of the sources a row belongs to; weights: {source: weight}, or a function of the
    sorted sources (by code point, null last). Shares stop at `most` times a source's size and the
    excess is shared again. Returns doc_id, pattern, size, source_size, target, taken, key: one row
    for each input row; source_size and target are sums over the pattern's sources. The seeded
    last document of a pattern is taken in part (its leading words), so quotas are met exactly where
    capacity allows. Nulls: a null member is a source of its own, a null array has no source and is
    never taken, a null size counts 0. Rows that
    repeat a doc_id are separate. Columns in `keep` come along. Empty table: no rows. More than MAX_PATTERNS patterns raise.
    """
    base = settle(df.select(F.col(doc_id).alias("doc_id"), F.array_sort(F.array_distinct(F.coalesce(members, F.array()))).alias("pattern"), F.coalesce(size, F.lit(0)).cast("long").alias("size"), F.md5(F.concat_ws(":", F.lit(str(seed)), F.col(doc_id).cast("string"))).alias("key"), *keep))
    sums = base.groupBy("pattern").agg(F.sum("size").alias("n")).limit(MAX_PATTERNS + 1).collect()
    if len(sums) > MAX_PATTERNS:
        raise ValueError(f"more than {MAX_PATTERNS} membership patterns")
    capacity = {tuple(r.pattern): int(r.n) for r in sums}
    sources = sorted({s for p in capacity for s in p}, key=lambda s: (s is None, s or ""))
    sizes = {s: sum(n for p, n in capacity.items() if s in p) for s in sources}
    weight = weights(sources) if callable(weights) else weights
    targets = capped_quotas(sizes, weight, sum(capacity.values()) if total is None else total, most)
    flow = route(capacity, {p: p for p in capacity}, {s: int(targets[s] + 0.5) for s in sources}, most)
    plan = []
    for p, n in capacity.items():
        t = sum(f for (q, _), f in flow.items() if q == p)
        plan.append((list(p), sum(sizes[s] for s in p), float(sum(targets[s] for s in p)), t // n if n else 0, t % n if n else 0))
    spark = df.sparkSession
    schema = "pattern array<string>, source_size long, target double, rounds long, rest long"
    told = spark.createDataFrame(plan, schema)  # at most MAX_PATTERNS rows: bounded
    cut = told.select("pattern", "rest", F.lit("").alias("prefix"))
    base = base.withColumn("pid", F.to_json("pattern", {"ignoreNullFields": "false"}))
    cut = cut.select(F.to_json("pattern", {"ignoreNullFields": "false"}).alias("pid"), "rest", "prefix")
    for level in range(LEVELS):
        digits = F.substring("key", 1, DIGITS * (level + 1))
        inside = base.join(F.broadcast(cut), "pid").filter(F.substring("key", 1, DIGITS * level) == F.col("prefix"))
        cells = inside.groupBy("pid", digits.alias("cell")).agg(F.sum("size").alias("n"), F.first("rest").alias("rest"))
        w = Window.partitionBy("pid").orderBy("cell").rowsBetween(Window.unboundedPreceding, 0)  # at most 16^DIGITS rows
        at = cells.withColumn("upto", F.sum("n").over(w)).filter((F.col("upto") > F.col("rest")) & (F.col("upto") - F.col("n") <= F.col("rest")))
        rows = at.select("pid", (F.col("rest") - F.col("upto") + F.col("n")).alias("rest"), F.col("cell").alias("prefix")).collect()
        cut = spark.createDataFrame([tuple(r) for r in rows], "pid string, rest long, prefix string")
    last = cut.withColumnRenamed("rest", "left")
    full = told.withColumn("pid", F.to_json("pattern", {"ignoreNullFields": "false"})).drop("pattern")
    row = base.join(F.broadcast(full), "pid").join(F.broadcast(last), "pid", "left")
    head = F.substring("key", 1, DIGITS * LEVELS)
    inner = row.filter(head == F.col("prefix"))
    order = Window.partitionBy("pid").orderBy("key", "doc_id", "size").rowsBetween(Window.unboundedPreceding, 0)  # one cell of 16^9
    inner = inner.withColumn("more", F.greatest(F.lit(0), F.least(F.col("size"), F.col("left") - F.sum("size").over(order) + F.col("size"))))
    outer = row.filter((head != F.col("prefix")) | F.col("prefix").isNull()).withColumn("more", F.when(head < F.col("prefix"), F.col("size")).otherwise(F.lit(0)))
    return outer.unionByName(inner).select("doc_id", "pattern", "size", "source_size", "target", (F.col("rounds") * F.col("size") + F.col("more")).cast("long").alias("taken"), "key", *keep)


def cycle(weights: tuple = (5, 2, 1)):
    return lambda sources: {s: weights[i % len(weights)] for i, s in enumerate(sources)}


def op2_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    return mix_sources(docs, F.array("source"), cycle(), word_count(F.col("text"))).select("doc_id", "size", "source_size", "target", "taken")


SQL = f"""
WITH d AS (
  SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '{WORD_PATTERN}'))::BIGINT AS size,
         md5('7' || coalesce(':' || doc_id::VARCHAR, '')) AS key
  FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source),
o AS (SELECT *, row_number() OVER (ORDER BY encode(source) NULLS LAST) - 1 AS i FROM s),
w AS (SELECT source, source_size, CASE i % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END AS w FROM o),
r AS (SELECT *, coalesce(sum(3 * source_size) OVER p, 0)::BIGINT AS capped, (sum(w) OVER () - coalesce(sum(w) OVER p, 0))::BIGINT AS wleft,
        (sum(source_size) OVER ())::BIGINT AS total
      FROM w WINDOW p AS (ORDER BY 3 * source_size / w, encode(source) NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
c AS (SELECT *, (total - capped) * w > 3 * source_size * wleft AS over FROM r),
f AS (SELECT (min(total) - coalesce(sum(3 * source_size) FILTER (over), 0))::BIGINT AS remaining, (sum(w) - coalesce(sum(w) FILTER (over), 0))::BIGINT AS wsum FROM c),
t AS (SELECT source, source_size, CASE WHEN over THEN (3 * source_size)::DOUBLE ELSE (remaining * w)::DOUBLE / wsum::DOUBLE END AS target FROM c, f),
q AS (SELECT *, floor(target + 0.5)::BIGINT AS quota FROM t),
k AS (SELECT d.doc_id, d.size, q.source_size, q.target, q.quota,
        sum(d.size) OVER (PARTITION BY d.source ORDER BY d.key, d.doc_id, d.size ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) - d.size AS before
      FROM d JOIN q ON d.source IS NOT DISTINCT FROM q.source)
SELECT doc_id, size, source_size, target,
  (CASE WHEN source_size = 0 THEN 0 ELSE (quota // source_size) * size + greatest(0, least(size, quota % source_size - before)) END)::BIGINT AS taken
FROM k
"""
