"""Tables written to the folder all executors share: they cut the lineage of iterative plans."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

_own: dict[str, str] = {}


def shared_dir(spark: SparkSession) -> str:
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    app = spark.sparkContext.applicationId
    if app not in _own:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        _own[app] = tempfile.mkdtemp(prefix="rxpath-core-")
        atexit.register(shutil.rmtree, _own[app], True)
    return f"file://{_own[app]}"


class Rounds:
    """Saves the relations of a loop, round by round, in a folder of the application."""

    def __init__(self, spark: SparkSession):
        self.graphs = None  # edges, automata and the graph that was last sent to the workers
        self.spark, self.root, self.n = spark, f"{application_dir(spark)}/rounds-{uuid.uuid4().hex}", 0

    def save(self, df: DataFrame) -> DataFrame:
        self.n += 1
        df.write.parquet(self.path())
        return self.spark.read.schema(df.schema).parquet(self.path())

    def path(self) -> str:
        """Where the last table is."""
        return f"{self.root}/{self.n}"

    def counted(self, df: DataFrame, **conditions) -> tuple[DataFrame, dict[str, int]]:
        """The saved table, its row count n and the rows that meet each condition: all from the one job that writes it."""
        seen = Observation()
        counts = [F.count(F.lit(1)).alias("n"), *(F.count_if(c).alias(k) for k, c in conditions.items())]
        return self.save(df.observe(seen, *counts)), seen.get


def application_dir(spark: SparkSession) -> str:
    return f"{shared_dir(spark)}/rxpath-{spark.sparkContext.applicationId}"


def release(spark: SparkSession) -> None:
    """Deletes what the loops of this application have saved. Results not yet read or written need it: call it after them."""
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(application_dir(spark))
    path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)
