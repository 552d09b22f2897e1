"""Helpers used by several operators: scratch tables in the shared folder, table loading, output naming."""

from __future__ import annotations

import gc
import tempfile
import time
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder all executors and the driver see; a temporary one only where a local session names none (tests)."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not folder:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        folder = tempfile.mkdtemp(prefix="llm-scratch-")
        spark.sparkContext.setCheckpointDir(folder)
    return folder.rstrip("/")


class Scratch:
    """Written tables that cut lineage: they live in the shared folder, so a lost executor loses none of them."""

    def __init__(self, spark: SparkSession, label: str, block_mb: int = 32):
        """block_mb: size of row groups, which a task that writes holds in memory."""
        self.spark, self.block = spark, block_mb << 20
        self.root = f"{shared_folder(spark)}/{label}-{uuid.uuid4().hex}"

    def table(self, df: DataFrame, name: str, dictionary: bool = True) -> DataFrame:
        """The table written and read back.  dictionary: False where most values differ."""
        path = f"{self.root}/{name}"
        writer = df.write.mode("overwrite").option("compression", "zstd").option("parquet.block.size", self.block)
        writer.option("parquet.enable.dictionary", str(dictionary).lower()).parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def drop(self, name: str) -> None:
        """Remove a table that no later plan reads."""
        self._delete(f"{self.root}/{name}")

    def release(self) -> None:
        """Shuffle files of steps whose results are written go as soon as the driver's collector finds that nothing refers to them;
        by itself it may run long after, and a chain of steps would hold the files of all of them."""
        gc.collect()  # data frames that Python has dropped in a cycle still hold theirs
        for _ in range(2):  # the second round finds what the listeners of the last step have let go
            self.spark.sparkContext._jvm.System.gc()
            time.sleep(0.3)

    def _delete(self, path: str) -> None:
        jvm, jsc = self.spark.sparkContext._jvm, self.spark.sparkContext._jsc
        target = jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(jsc.hadoopConfiguration()).delete(target, True)


def packed(df: DataFrame, **columns: F.Column) -> DataFrame:
    """Each row as one column, row, beside the given ones: names of the input can't clash with inner ones."""
    return df.select(F.struct(*[F.col(f"`{c}`") for c in df.columns]).alias("row"), *[c.alias(n) for n, c in columns.items()])


def unpacked(df: DataFrame) -> list[F.Column]:
    """The columns that packed put into row."""
    return [F.col("row").getField(c).alias(c) for c in df.schema["row"].dataType.names]


def free_name(df: DataFrame, stem: str) -> str:
    """A column name that the input, compared without case, does not hold."""
    taken, name, k = {c.lower() for c in df.columns}, stem, 0
    while name.lower() in taken:
        k += 1
        name = f"{stem}_{k}"
    return name


def seeded_hex(seed: int, *cols) -> F.Column:
    """Hexadecimal seeded hash of the columns; the same on every run and in any SQL engine with md5."""
    parts = [F.coalesce(F.col(f"`{c}`").cast("string") if isinstance(c, str) else c.cast("string"), F.lit("")) for c in cols]
    return F.md5(F.concat_ws(":", F.lit(str(seed)), *parts))
