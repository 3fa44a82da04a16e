"""Shared helpers: table readers and a scratch area for cutting lineage."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

CHECKPOINT_KEY = "spark.checkpoint.dir"


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


#: A key with more than this part of all rows is hot; fewer than the inverse of it can be.
HOT_PART = 1 / 1000


def join_facts(rows: DataFrame, facts: DataFrame, key: list[str], rows_of: str, total: int) -> DataFrame:
    """``rows`` with the columns of ``facts``, which has one row a key and in ``rows_of`` how many rows have it.

    The fewer than 1,000 facts of hot keys are broadcast, so no hot key is dealt to one
    task; the others are joined as the optimizer sees fit. Keys must not be null.
    """
    least = max(1, int(total * HOT_PART))
    hot = F.broadcast(facts.filter(F.col(rows_of) > least))
    cold = facts.filter(F.col(rows_of) <= least)
    return rows.join(hot, key).unionByName(rows.join(F.broadcast(hot.select(*key)), key, "left_anti").join(cold, key))


class Scratch:
    """Parquet tables in the folder that driver and executors share.

    A stashed table cuts lineage: a lost executor costs only the stage that reads it,
    never the passes that made it. The folder is the session's ``spark.checkpoint.dir``;
    only where that is unset (tests, a single machine) a temporary folder serves.
    """

    def __init__(self, spark: SparkSession):
        base = spark.conf.get(CHECKPOINT_KEY, None) or spark.sparkContext.getConf().get(CHECKPOINT_KEY)
        if not base:
            if not spark.sparkContext.master.startswith("local"):
                raise RuntimeError(f"{CHECKPOINT_KEY} must name a folder that driver and executors share")
            base = "file://" + tempfile.mkdtemp(prefix="multisieve-")
        self.spark = spark
        self.root = f"{base.rstrip('/')}/multisieve-{uuid.uuid4().hex}"
        self.made = 0

    def stash(self, df: DataFrame) -> DataFrame:
        self.made += 1
        path = f"{self.root}/{self.made:03d}"
        df.write.parquet(path)
        back = self.spark.read.schema(df.schema).parquet(path)
        back._scratch_path = path
        return back

    def drop(self, *frames: DataFrame) -> None:
        """Delete stashed tables that nothing reads any more."""
        jvm = self.spark.sparkContext._jvm
        conf = self.spark.sparkContext._jsc.hadoopConfiguration()
        for df in frames:
            if path := getattr(df, "_scratch_path", None):
                target = jvm.org.apache.hadoop.fs.Path(path)
                target.getFileSystem(conf).delete(target, True)
