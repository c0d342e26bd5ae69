"""Readers, writers, table functions."""

from pyspark.sql import functions as F

from scenecut.functions import udtf
from scenecut.plans.detect import detect_scenes
from scenecut.plans.workloads import PLANTED
from scenecut.sources import io, reels


def test_made_frames_read_back_in_every_format(spark, tmp_path):
    io.register(spark)
    f = spark.read.format("made_frames").option("films", 2).option("frames", 48).load()
    for form in ("parquet", "json", "orc"):
        f.write.format(form).save(str(tmp_path / form))
        assert io.read_frames(spark, str(tmp_path / form), form).exceptAll(f).count() == 0
    cut = detect_scenes(f.withColumn("shot_key", F.floor(F.col("frame_no") / 6).cast("string")), PLANTED, "shot_key")
    assert {24} <= {r.a for r in cut.collect()}


def test_raw_files(spark, tmp_path):
    (tmp_path / "7").mkdir()
    (tmp_path / "7" / "3.raw").write_bytes(bytes([255, 0, 0] * 4 + [128, 128, 128] * 2))
    r = io.read_raw_frames(spark, str(tmp_path / "7")).first()
    assert (r.film_id, r.frame_no, r.n_px, sum(r.hist), r.hist[0]) == (7, 3, 6, 18, 6)


def test_written_shots_prune(spark, tmp_path, sf):
    t = reels.truth(reels.planted(spark, sf)).withColumn("shot_no", F.col("scene_no"))
    io.write_shots(t, str(tmp_path / "s"), 4)
    back = spark.read.parquet(str(tmp_path / "s"))
    assert back.count() == t.count() and "film_bucket" in back.columns


def test_table_functions(spark):
    udtf.register(spark)
    assert spark.sql("select * from shot_frames(3L, 5L)").count() == 3
    r = spark.sql("select * from split_curve(6, array(1D,1D,0.05D,0.05D,0.05D,1D,0.05D,0.05D,0.05D,0.05D,0.05D,0.05D,1D,1D,1D))").orderBy("score").first()
    assert (r.k, round(r.score, 6)) == (2, 0.139535)
    assert [x.tag for x in spark.sql("select * from tag_stream('<p>a<b>x</b><br>')").collect()] == ["p", "b", "br"]
