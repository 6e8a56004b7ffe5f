"""Active domains and exact distributed ranks."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..io.session import settle

LOCAL = (1 << 33) - 1


@dataclass(frozen=True)
class ModeDomain:
    """keys: (key, idx), idx 0-based."""

    keys: DataFrame
    size: int


def active_domain(df: DataFrame, col: Column | str) -> DataFrame:
    c = F.col(col) if isinstance(col, str) else col
    return df.select(c.alias("key")).dropna().distinct()


def dense_rank(rows: DataFrame, order: list[Column]) -> tuple[DataFrame, int]:
    """Number rows 0.. in a total order: range partitions, sorted, and one count for each partition on the driver."""
    at = F.monotonically_increasing_id()
    local = settle(rows.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("at", at))
    part = F.shiftright("at", 33)
    counts = sorted(tuple(r) for r in local.groupBy(part.alias("p")).count().collect())
    offsets, total = [], 0
    for p, n in counts:
        offsets.append((int(p), total))
        total += n
    told = F.broadcast(rows.sparkSession.createDataFrame(offsets, "p long, off long"))  # a row a partition
    return local.withColumn("p", part).join(told, "p").withColumn("idx", F.col("off") + F.col("at").bitwiseAND(LOCAL)).drop("p", "off", "at"), total


def encode(df: DataFrame, col: Column | str, order: str = "natural") -> ModeDomain:
    """natural: rank by value; frequency: most frequent first, ties by value; native: a whole number is its own index."""
    if order == "native":
        keys = active_domain(df, col).withColumn("idx", F.col("key").cast("long"))
        return ModeDomain(keys, keys.count())
    if order == "frequency":
        c = F.col(col) if isinstance(col, str) else col
        rows = df.select(c.alias("key")).dropna().groupBy("key").count()
        ranked, n = dense_rank(rows, [F.desc("count"), F.asc("key")])
    else:
        ranked, n = dense_rank(active_domain(df, col), [F.asc("key")])
    return ModeDomain(ranked.select("key", "idx"), n)


def indexed(df: DataFrame, col: str, domain: ModeDomain, name: str) -> DataFrame:
    """Replace a key by its index; the domain is left to Spark's own size check for broadcasting."""
    return df.join(domain.keys.select(F.col("key").alias(col), F.col("idx").alias(name)), col).drop(col)
