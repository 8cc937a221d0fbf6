"""Paths for intermediate tables, and small helpers shared by the operators."""

from __future__ import annotations

import ctypes
import uuid

from pyspark.sql import DataFrame, SparkSession


def table(spark: SparkSession, root: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{root}/{name}.parquet")


def unused(df: DataFrame, name: str) -> str:
    """``name``, or with underscores after it until no column of ``df`` is called so in any case."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def shared_folder(spark: SparkSession) -> str:
    """The folder of ``spark.checkpoint.dir``, which every executor can reach.

    Where the session names none, a folder below ``spark.sql.warehouse.dir``
    takes its place, but only on one machine, as in tests.
    """
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        master = spark.conf.get("spark.master", "local")
        if not master.startswith("local"):
            raise ValueError(f"set spark.checkpoint.dir to a folder that all executors of {master} share")
        root = spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_checkpoints"
    return root.rstrip("/")


#: What operators keep in a Python worker from one task to the next, by operator. Spark hands workers on to whatever stage comes next.
HELD: dict[str, dict] = {}


def release(owner: str | None = None) -> None:
    """Empty what all operators but ``owner`` hold in this process, and give the memory back."""
    some = [held for name, held in HELD.items() if name != owner and held]
    for held in some:
        held.clear()
    if some:
        try:
            ctypes.CDLL(None).malloc_trim(0)
        except (AttributeError, OSError):  # not glibc
            pass


#: Rows of a small table that one task writes.
ROWS_A_FILE = 20_000


class Scratch:
    """Written tables that cut lineage; ``keep`` returns the table as read again.

    ``rows``: how many there are at most, where that is known. Few rows are
    then written by few tasks: every file of a local folder costs its writer
    two processes that set its mode.
    """

    def __init__(self, spark: SparkSession, name: str):
        self.spark = spark
        self.root = f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"
        self._n = 0

    def keep(self, df: DataFrame, name: str = "t", rows: int | None = None) -> DataFrame:
        path = f"{self.root}/{self._n:02d}-{name}"
        if rows is not None:
            df = df.coalesce(max(1, -(-rows // ROWS_A_FILE)))
        self._n += 1
        df.write.parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)
