"""Rounds of a driver loop: durable tables with observed counts, and their resumption."""

from __future__ import annotations

import json
import uuid

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from sparkmatch.storage import durable, release

__all__ = ["checkpoint", "checkpoint_counted", "release", "Progress"]


def checkpoint(df: DataFrame) -> DataFrame:
    return durable(df)


def checkpoint_counted(df: DataFrame, files: int | None = None, codec: str = "none", **measures) -> tuple[DataFrame, dict]:
    """Write df and observe measures (rows at least) on the same job, so that no count job follows."""
    seen = Observation(uuid.uuid4().hex)
    out = durable(df.observe(seen, F.count(F.lit(1)).alias("rows"), *(c.alias(k) for k, c in measures.items())), files=files, codec=codec)
    return out, seen.get


class Progress:
    """The state of a loop in a folder: round tables and a small JSON file written after them."""

    def __init__(self, spark, path: str):
        self.spark, self.path = spark, path.rstrip("/")

    def _file(self):
        jvm = self.spark._jvm
        p = jvm.org.apache.hadoop.fs.Path(f"{self.path}/state.json")
        return p.getFileSystem(self.spark._jsc.hadoopConfiguration()), p

    def load(self) -> dict | None:
        fs, p = self._file()
        if not fs.exists(p):
            return None
        return json.loads("\n".join(r["value"] for r in self.spark.read.text(f"{self.path}/state.json").collect()))

    def save(self, state: dict) -> None:
        fs, p = self._file()
        out = fs.create(p, True)
        out.write(bytearray(json.dumps(state), "utf-8"))
        out.close()

    def table(self, name: str, round_no: int) -> str:
        return f"{self.path}/{name}/round={round_no}"

    def write(self, df: DataFrame, name: str, round_no: int) -> DataFrame:
        """Idempotent: a rerun of the round overwrites its own folder only."""
        df.write.mode("overwrite").parquet(self.table(name, round_no))
        return self.spark.read.schema(df.schema).parquet(self.table(name, round_no))
