"""Coordinate text files ("i j k v" a line) as a Python data source, and a sink."""

from __future__ import annotations

import io
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..model.tensor import CooTensor


class Range(InputPartition):
    def __init__(self, path: str, begin: int, end: int):
        self.path, self.begin, self.end = path, begin, end


class CooReader(DataSourceReader):
    """Splits files at byte ranges; a line belongs to the range it begins in."""

    def __init__(self, options: dict, order: int):
        self.path, self.order, self.step = options["path"], order, int(options.get("splitBytes", 64 << 20))

    def partitions(self) -> list[InputPartition]:
        from pyarrow import fs

        system, path = fs.FileSystem.from_uri(self.path) if "://" in self.path else (fs.LocalFileSystem(), self.path)
        info = system.get_file_info(path)
        files = [info] if info.is_file else [f for f in system.get_file_info(fs.FileSelector(path)) if f.is_file and not f.base_name.startswith(("_", "."))]
        return [Range(f.path, b, min(b + self.step, f.size)) for f in files for b in range(0, f.size, self.step)]

    def read(self, part: Range) -> Iterator[tuple]:
        from pyarrow import fs

        system = fs.FileSystem.from_uri(self.path)[0] if "://" in self.path else fs.LocalFileSystem()
        with io.BufferedReader(system.open_input_file(part.path), 1 << 20) as f:
            f.seek(max(0, part.begin - 1))
            at = part.begin
            if part.begin:
                at = part.begin - 1 + len(f.readline())
            while at < part.end:
                line = f.readline()
                if not line:
                    break
                at += len(line)
                x = line.split()
                if x:
                    yield (*map(int, x[: self.order]), float(x[self.order]) if len(x) > self.order else 1.0)


class CooSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "coo"

    def order(self) -> int:
        return int(self.options.get("order", 3))

    def schema(self) -> str:
        return ", ".join(f"i{n} long" for n in range(self.order())) + ", v double"

    def reader(self, schema) -> CooReader:
        return CooReader(self.options, self.order())


def read_coo(spark: SparkSession, path: str, names: tuple[str, ...]) -> CooTensor:
    spark.dataSource.register(CooSource)
    return CooTensor(spark.read.format("coo").option("order", len(names)).load(path), names)


def write_coo(t: CooTensor, path: str) -> None:
    from pyspark.sql import functions as F

    t.cells.select(F.concat_ws(" ", *t.coords, F.col("v").cast("string"))).write.mode("overwrite").text(path)


def write_tensor(t: CooTensor, path: str, parts: int = 64) -> None:
    """Parquet partitioned by a coarse range of the leading mode, sorted within: slices prune files and row groups."""
    from pyspark.sql import functions as F

    t.cells.withColumn("part", F.pmod(F.floor(F.col("i0") / 4096), F.lit(parts)).cast("int")).repartitionByRange("part", "i0").sortWithinPartitions("part", *t.coords).write.mode("overwrite").partitionBy("part").parquet(path)


def read_tensor(spark: SparkSession, path: str, names: tuple[str, ...]) -> CooTensor:
    t = CooTensor(spark.read.parquet(path), names)
    return t.with_cells(t.cells)


def as_view(df: DataFrame, name: str) -> None:
    df.createOrReplaceTempView(name)
