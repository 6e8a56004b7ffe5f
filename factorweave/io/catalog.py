"""Stored decompositions: Parquet directories and manifest rows, keyed by plan fingerprint."""

from __future__ import annotations

import json
import uuid

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model.factors import CpModel

MANIFEST = "fingerprint string, version string, rank int, sweeps int, fit double, weights array<double>, modes array<string>, at long, live boolean"


class Catalog:
    """`root` is any path Spark reaches. A model becomes visible by its manifest row, written after its
    files; the newest row of a fingerprint counts, so replacing is atomic and repeating harmless."""

    def __init__(self, spark: SparkSession, root: str):
        self.spark, self.root = spark, root.rstrip("/")

    def _rows(self) -> DataFrame:
        jvm = self.spark.sparkContext._jvm
        path = jvm.org.apache.hadoop.fs.Path(f"{self.root}/manifest")
        if not path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).exists(path):
            return self.spark.createDataFrame([], MANIFEST)
        return self.spark.read.schema(MANIFEST).parquet(f"{self.root}/manifest")

    def list(self) -> DataFrame:
        newest = self._rows().groupBy("fingerprint").agg(F.max_by(F.struct("version", "rank", "sweeps", "fit", "weights", "modes", "at", "live"), F.struct("at", "version")).alias("m"))
        return newest.select("fingerprint", "m.*").filter("live")

    def _append(self, *row) -> None:
        import time

        told = (*row[:7], time.time_ns(), row[7])
        self.spark.createDataFrame([told], MANIFEST).coalesce(1).write.mode("append").parquet(f"{self.root}/manifest")

    def put(self, fingerprint: str, model: CpModel, modes: tuple[str, ...] = ()) -> CpModel:
        version = uuid.uuid4().hex
        model.factors.write.partitionBy("mode").parquet(f"{self.root}/models/{fingerprint}/{version}")
        self._append(fingerprint, version, model.rank, model.sweeps, model.fit, [float(x) for x in model.weights], list(modes) or [str(n) for n in range(model.order)], True)
        return self.get(fingerprint)

    def get(self, fingerprint: str) -> CpModel | None:
        row = self.list().filter(F.col("fingerprint") == fingerprint).first()
        if row is None:
            return None
        factors = self.spark.read.schema("idx long, row array<double>, mode int").parquet(f"{self.root}/models/{fingerprint}/{row.version}").select("mode", "idx", "row")
        return CpModel(factors, np.array(row.weights), len(row.modes), row.fit, row.sweeps)

    def has(self, fingerprint: str) -> bool:
        return not self.list().filter(F.col("fingerprint") == fingerprint).isEmpty()

    def invalidate(self, fingerprint: str) -> None:
        self._append(fingerprint, "", 0, 0, None, [], [], False)

    def describe(self) -> str:
        return json.dumps([r.asDict() for r in self.list().select("fingerprint", "rank", "fit").collect()])
