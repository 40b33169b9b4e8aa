"""Edge tables: schema, table scans, edge-list files, helpers and the on-disk layout."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rxpath.scratch import Rounds

EDGE_SCHEMA = "src BIGINT, label STRING, dst BIGINT"


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def edge_set(df: DataFrame) -> DataFrame:
    """(src, label, dst) as a set, without self-loops and rows with a null: they never lie on a simple path."""
    cols = [F.col("src").cast("long").alias("src"), F.col("label").cast("string").alias("label"), F.col("dst").cast("long").alias("dst")]
    return df.select(*cols).where("src <> dst AND label IS NOT NULL").distinct()


@dataclass(frozen=True)
class EdgeGraph:
    """A directed edge-labelled graph over one edge table."""

    edges: DataFrame

    def where(self, labels) -> EdgeGraph:
        """Only these labels: the filter reaches the scan, and prunes a table partitioned by label."""
        return EdgeGraph(self.edges.where(F.col("label").isin(sorted(labels))))

    def stored(self) -> EdgeGraph:
        """Written once to the shared folder, so that rounds scan edges and do not derive them again."""
        return EdgeGraph(Rounds(self.edges.sparkSession).save(self.edges))

    def reverse(self) -> EdgeGraph:
        return EdgeGraph(self.edges.select(F.col("dst").alias("src"), "label", F.col("src").alias("dst")))

    def mirror(self) -> EdgeGraph:
        return EdgeGraph(self.edges.unionByName(self.reverse().edges).distinct())

    def inverse_labels(self) -> EdgeGraph:
        """Adds each edge backwards under the label ^x."""
        return EdgeGraph(self.edges.unionByName(self.reverse().edges.withColumn("label", F.concat(F.lit("^"), "label"))))

    def without(self, banned: DataFrame) -> EdgeGraph:
        """Less the vertices v of banned."""
        b = banned.select(F.col("v").alias("b"))
        return EdgeGraph(self.edges.join(b, F.col("src") == F.col("b"), "left_anti").join(b, F.col("dst") == F.col("b"), "left_anti"))

    def fraction(self, percent: int) -> EdgeGraph:
        """The same edges on every run and engine: a digest of the edge decides."""
        key = F.md5(F.concat_ws("|", F.col("src").cast("string"), "label", F.col("dst").cast("string")))
        return EdgeGraph(self.edges.where(F.pmod(F.conv(F.substring(key, 1, 8), 16, 10).cast("long"), F.lit(100)) < percent))

    def vertices(self) -> DataFrame:
        return self.edges.select(F.col("src").alias("v")).union(self.edges.select("dst")).distinct()

    def degrees(self) -> DataFrame:
        return self.edges.groupBy(F.col("src").alias("v"), "label").agg(F.count("*").alias("degree"))

    def stats(self, view: str) -> DataFrame:
        """view, vertices, edges, labels, density = E / (V * labels)."""
        v = self.vertices().agg(F.count("*").alias("vertices"))
        e = self.edges.agg(F.count("*").alias("edges"), F.count_distinct("label").alias("labels"))
        density = F.round(F.col("edges") / (F.col("vertices") * F.col("labels")), 4)
        return v.crossJoin(e).select(F.lit(view).alias("view"), "vertices", "edges", "labels", density.alias("density"))  # one row each

    def dictionary(self) -> DataFrame:
        """(label, label_id) by name."""
        return self.edges.select("label").distinct().select("label", F.dense_rank().over(_by_label()).cast("long").alias("label_id"))

    def save(self, path: str, table: str, buckets: int = 64) -> None:
        """Parquet partitioned by label; tables bucketed by src and, as `table`_by_dst, by dst, so that joins on either end of
        an edge leave the edges where they are."""
        self.edges.write.partitionBy("label").mode("overwrite").parquet(path)
        for end, name in (("src", table), ("dst", f"{table}_by_dst")):
            self.edges.write.bucketBy(buckets, end).sortBy(end).mode("overwrite").saveAsTable(name)


def _by_label():
    from pyspark.sql import Window

    return Window.orderBy("label")  # a row for each label


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet", sep: str = "\t") -> EdgeGraph:
    """Edges from Parquet, ORC, CSV, JSON, or text lines `src sep label sep dst` with # comments."""
    if fmt == "text":
        parts = F.split("value", sep)
        raw = spark.read.text(path).where("value NOT LIKE '#%' AND trim(value) <> ''")
        return EdgeGraph(edge_set(raw.select(parts[0].alias("src"), parts[1].alias("label"), parts[2].alias("dst"))))
    reader = spark.read.schema(EDGE_SCHEMA)
    if fmt == "csv":
        reader = reader.option("header", True)
    return EdgeGraph(edge_set(reader.format(fmt).load(path)))


def read_queries(spark: SparkSession, path: str, fmt: str = "json") -> DataFrame:
    return spark.read.schema("query_id BIGINT, family STRING, regex STRING, source BIGINT, target BIGINT").format(fmt).load(path)


def write_queries(df: DataFrame, path: str, fmt: str = "json") -> None:
    df.select("query_id", "family", "regex", "source", "target").write.mode("overwrite").format(fmt).save(path)


def write_paths(df: DataFrame, path: str, fmt: str = "parquet") -> None:
    """Answers as files; text has a line `query_id path` each."""
    if fmt == "text":
        df = df.select(F.concat_ws("\t", F.col("query_id").cast("string"), "path").alias("value"))
    df.write.mode("overwrite").format(fmt).save(path)
