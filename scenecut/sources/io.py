"""Readers and writers of frames and scenes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from scenecut.functions.colour import image_histogram
from scenecut.schema import FRAME, PIXEL, require


def read_frames(spark: SparkSession, path: str, form: str = "parquet") -> DataFrame:
    """Frames of parquet, orc or json files; the schema is fixed, nothing is inferred."""
    return require(spark.read.schema(FRAME).format(form).load(path), FRAME)


def read_pixels_csv(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(PIXEL).option("header", True).csv(path)


def read_raw_frames(spark: SparkSession, path: str, channels: int = 3, fps: float = 29.97, pattern: str = r"(\d+)/(\d+)\.[a-z0-9]+$") -> DataFrame:
    """Frames of a folder of raw 8-bit sample files, film and frame taken from each file's path."""
    files = spark.read.format("binaryFile").load(path)
    no = lambda k: F.regexp_extract("path", pattern, k).cast("long")
    hist = image_histogram()(F.col("content"), F.lit(channels))
    return files.select(no(1).alias("film_id"), no(2).alias("frame_no"), (no(2) / F.lit(fps)).alias("t_sec"), F.floor(F.length("content") / channels).alias("n_px"), hist.alias("hist"))


def write_shots(shots: DataFrame, path: str, buckets: int = 256) -> None:
    """Parquet in folders of films by hash, rows in order of film and shot: one film is read without the others."""
    t = shots.withColumn("film_bucket", F.pmod(F.hash("film_id"), F.lit(buckets)))
    t.repartition("film_bucket").sortWithinPartitions("film_bucket", "film_id", "shot_no").write.partitionBy("film_bucket").mode("overwrite").parquet(path)


def save_bucketed(df: DataFrame, name: str, buckets: int = 64) -> None:
    """A table bucketed by film and sorted by it, so joins by film need no exchange."""
    df.write.bucketBy(buckets, "film_id").sortBy("film_id").mode("overwrite").saveAsTable(name)


def write_menu(menu: DataFrame, path: str, form: str = "json") -> None:
    menu.write.mode("overwrite").option("header", True).format(form).save(path)


class _Reader(DataSourceReader):
    def __init__(self, options):
        self.films, self.frames, self.scene = (int(options.get(k, v)) for k, v in (("films", 4), ("frames", 240), ("scene", 24)))

    def partitions(self):
        return [InputPartition(k) for k in range(self.films)]

    def read(self, partition):
        film = partition.value
        for k in range(self.frames):
            at = k // self.scene
            hist = [0] * 16
            hist[(film + 3 * at) % 8] = hist[8 + (at + k // 6) % 4] = hist[12 + (k * 7 + film) % 4] = 1
            yield film, k, float(k), 1, hist


class MadeFrames(DataSource):
    """format('made_frames'): films of plain scenes, alike on every read. Options films, frames (of each), scene (frames of one)."""

    @classmethod
    def name(cls):
        return "made_frames"

    def schema(self):
        return FRAME.replace("long", "bigint")

    def reader(self, schema):
        return _Reader(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(MadeFrames)
