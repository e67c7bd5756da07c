"""Where cells, samples and runs of experiments go."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def write_cells(cells: DataFrame, path: str, by: tuple[str, ...] = ("g",)) -> None:
    """Parquet in a folder for each grid; readers of one grid skip the others."""
    cells.write.mode("overwrite").partitionBy(*by).parquet(path)


def save_cells(cells: DataFrame, name: str, buckets: int = 8) -> DataFrame:
    """A table bucketed and sorted by cell: joins of such tables with each other on the cell need no shuffle."""
    cells.write.mode("overwrite").format("parquet").bucketBy(buckets, "g", "i", "j").sortBy("g", "i", "j").saveAsTable(name)
    return cells.sparkSession.table(name)


def write_clustered(points: DataFrame, path: str, a: int, b: int, files: int | None = None) -> None:
    """Points in ranges of tiles, sorted, so that a range query or a rescan of some cells skips files and row groups."""
    from heavybox.operators.grid import with_tile

    spark = points.sparkSession
    files = files or int(spark.conf.get("spark.sql.shuffle.partitions"))
    with_tile(points, a, b).repartitionByRange(files, "u", "v").sortWithinPartitions("u", "v").write.mode("overwrite").parquet(path)


def write_runs(runs: DataFrame, path: str, fmt: str = "json") -> None:
    """Runs of experiments for other tools: json, csv (with a header) or orc."""
    writer = runs.write.mode("overwrite").format(fmt)
    (writer.option("header", True) if fmt == "csv" else writer).save(path)


def read_back(spark: SparkSession, path: str, schema: str, fmt: str = "parquet") -> DataFrame:
    reader = spark.read.schema(schema).format(fmt)
    return (reader.option("header", True) if fmt == "csv" else reader).load(path)
