"""The prose reel works by document: what is before a document comes from a row each of the others."""

import re
from itertools import groupby

from scenecut.sources import reels


def _plain(docs):
    """(film_id, frame_no, n_px, scene_key, the words a frame holds) word by word."""
    out = []
    for film, rows in groupby(sorted(docs, key=lambda r: (r[1], r[0])), key=lambda r: r[1]):
        seen, scene, was = [], 0, None
        for _, _, lang, text in rows:
            for word in [x for x in re.split("[ \t\r\n]+", text or "") if x]:
                scene += was is None or lang is None or was != lang
                was = lang
                seen.append(word)
                hues = [0] * 8
                for x in seen[-16:]:
                    hues[ord(x[0]) % 8] += 1
                out.append((int(film[1:]), len(seen) - 1, min(16, len(seen)), str(scene), hues))
    return out


def test_frames_reach_back_over_short_documents(spark, tmp_path):
    docs = [(1, "s1", "en", "a b. c"), (2, "s1", None, "d e f"), (3, "s1", "en", "x"), (4, "s1", "en", ""), (5, "s1", "en", None), (6, "s1", "en", "y. z"), (7, "s1", "fr", "q " * 40), (8, "s2", "en", "n m"), (9, "s2", "en", " ".join(["w."] * 30))]
    spark.createDataFrame(docs, "doc_id long, source string, lang string, text string").write.parquet(str(tmp_path / "documents.parquet"))
    got = reels.prose(spark, str(tmp_path)).select("film_id", "frame_no", "n_px", "scene_key", "hist").orderBy("film_id", "frame_no").collect()
    assert [(r.film_id, r.frame_no, r.n_px, r.scene_key, r.hist[:8]) for r in got] == _plain(docs)


def test_no_window_orders_the_words_of_a_film(spark, sf):
    plan = reels.prose(spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert not re.search(r"\[film_id#\d+L?\], \[frame_no#", plan)
