"""Left-only, common and right-only indices; cells and factors by block."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model.factors import CpModel
from ..model.tensor import CooTensor


def label(left, right):
    return F.when(right.isNull(), "L").when(left.isNull(), "R").otherwise("C")


def mode_indices(t: CooTensor) -> DataFrame:
    """(mode, idx) of the active indices, in one pass over the cells."""
    pairs = F.explode(F.array(*(F.struct(F.lit(n).alias("mode"), F.col(c).alias("idx")) for n, c in enumerate(t.coords))))
    return t.cells.select(pairs.alias("x")).select("x.mode", "x.idx").distinct()


def block_map(left: CooTensor, right: CooTensor) -> DataFrame:
    """(mode, idx, block): L, C or R for every index of either source."""
    a, b = mode_indices(left).withColumn("l", F.lit(1)), mode_indices(right).withColumn("r", F.lit(1))
    return a.join(b, ["mode", "idx"], "full_outer").select("mode", "idx", label(F.col("l"), F.col("r")).alias("block"))


def split_factors(left: CpModel, right: CpModel) -> DataFrame:
    """(mode, idx, block, p, q): both models' rows side by side; the block follows from who has the index."""
    p = left.factors.select("mode", "idx", F.col("row").alias("p"))
    q = right.factors.select("mode", "idx", F.col("row").alias("q"))
    return p.join(q, ["mode", "idx"], "full_outer").select("mode", "idx", label(F.col("p"), F.col("q")).alias("block"), "p", "q")


def labelled_cells(t: CooTensor, blocks: DataFrame) -> DataFrame:
    """Cells with `block`: a label for each mode, such as CLC."""
    out = t.cells
    for n, c in enumerate(t.coords):
        out = out.join(blocks.filter(F.col("mode") == n).select(F.col("idx").alias(c), F.col("block").alias(f"b{n}")), c)
    return out.select(*t.coords, "v", F.concat(*(F.col(f"b{n}") for n in range(t.order))).alias("block"))


def classify(vector: str) -> str:
    """left, right, common or void (holds both L and R: no source has such cells)."""
    if "L" in vector and "R" in vector:
        return "void"
    return "left" if "L" in vector else "right" if "R" in vector else "common"


def grid_partition(left: CooTensor, right: CooTensor, blocks: DataFrame) -> DataFrame:
    """All cells once, with their block; the common block holds the intersection of the sources."""
    ours, theirs = labelled_cells(left, blocks), labelled_cells(right, blocks)
    common = "C" * left.order
    both = ours.filter(F.col("block") == common).join(theirs.filter(F.col("block") == common).select(*left.coords), left.coords, "left_semi")
    return ours.filter(F.col("block") != common).unionByName(theirs.filter(F.col("block") != common)).unionByName(both)


def overlap_degree(left: CooTensor, right: CooTensor) -> DataFrame:
    """Index share by mode, and cell share as mode -1."""
    marks = block_map(left, right)
    index = marks.groupBy("mode").agg(F.sum((F.col("block") == "C").cast("long")).alias("common"), F.count("*").alias("total"))
    a = left.cells.select(*left.coords).withColumn("s", F.lit(1))
    b = right.cells.select(*right.coords).withColumn("s", F.lit(2))
    cells = a.unionByName(b).groupBy(*left.coords).agg(F.sum("s").alias("s"))
    share = cells.agg(F.lit(-1).alias("mode"), F.coalesce(F.sum((F.col("s") == 3).cast("long")), F.lit(0)).alias("common"), F.count("*").alias("total"))
    return index.unionByName(share).withColumn("share", F.col("common") / F.col("total"))


def overlap_disagreement(left: CooTensor, right: CooTensor) -> DataFrame:
    """Of the cells in the all-common block: how many only one source has."""
    blocks, common = block_map(left, right), "C" * left.order
    a = labelled_cells(left, blocks).filter(F.col("block") == common).select(*left.coords, F.lit(1).alias("s"))
    b = labelled_cells(right, blocks).filter(F.col("block") == common).select(*left.coords, F.lit(2).alias("s"))
    s = a.unionByName(b).groupBy(*left.coords).agg(F.sum("s").alias("s"))
    return s.agg(F.count("*").alias("cells"), F.coalesce(F.sum((F.col("s") != 3).cast("long")), F.lit(0)).alias("one_sided"))
