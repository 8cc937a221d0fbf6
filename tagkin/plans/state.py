"""Written intermediate tables: lineage ends there, and any executor can read them again."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession


class Written:
    """Tables below ``spark.checkpoint.dir``; below the warehouse where the session names none, but only on one machine, as in tests."""

    def __init__(self, spark: SparkSession, name: str):
        root = spark.conf.get("spark.checkpoint.dir", None)
        if not root:
            master = spark.conf.get("spark.master", "local")
            if not master.startswith("local"):
                raise ValueError(f"set spark.checkpoint.dir to a folder that all executors of {master} share")
            root = spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_checkpoints"
        self.spark, self.root, self._n = spark, f"{root.rstrip('/')}/{name}-{uuid.uuid4().hex}", 0

    def keep(self, df: DataFrame) -> DataFrame:
        self._n += 1
        path = f"{self.root}/{self._n:03d}"
        df.write.parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)
