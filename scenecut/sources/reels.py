"""The given tables read as films: frames with the shot and scene each belongs to, where the table says so."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from scenecut.functions.colour import frame_histograms, hsv_bins, rgb_to_hsv, rolling_histograms

GIVEN = ("shot_key", "scene_key")


def _read(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet").select(*columns)


def _numbered(df: DataFrame, order: list[Column]) -> DataFrame:
    return df.withColumn("frame_no", F.row_number().over(Window.partitionBy("film_id").orderBy(*order)).cast("long") - 1)


def _word_pixel(word: Column) -> dict[str, Column]:
    n = F.char_length(word)
    return {"h": (F.ascii(word) % 8).cast("int"), "s": F.least(F.floor((n - 1) / 3), F.lit(3)).cast("int"), "v": (F.ascii(F.substr(word, n)) % 4).cast("int")}


def _words(df: DataFrame) -> DataFrame:
    words = F.filter(F.split(F.coalesce("text", F.lit("")), "[ \t\r\n]+"), lambda x: x != "")
    return df.select("*", F.posexplode(words).alias("pos", "word")).drop("text")


def talk(spark: SparkSession, sf_dir: str, pixels: int = 16, fps: float = 2.5, apart: bool = False) -> DataFrame:
    """Conversations, ten to a film; a frame ends at each word; shots are turns, scenes conversations. apart: no frame reaches back over a turn, so frames change
    gradually inside shots and sharply between, and shots can be detected."""
    rows = _words(_read(spark, sf_dir, "conversations", "conv_id", "turn", "text")).withColumn("film_id", F.floor(F.col("conv_id") / 10).cast("long"))
    px = _numbered(rows, [F.col("conv_id"), F.col("turn"), F.col("pos")]).withColumns(_word_pixel(F.col("word")))
    px = px.withColumns({"shot_key": F.concat_ws("/", "conv_id", "turn"), "scene_key": F.col("conv_id").cast("string")})
    return rolling_histograms(px, pixels, fps=fps, keep=GIVEN, within=("shot_key",) if apart else ())


def prose(spark: SparkSession, sf_dir: str, pixels: int = 16, words: int | None = None, fps: float = 2.5) -> DataFrame:
    """Documents of a source, whole or cut to so many words; shots are sentences of ten words or more, scenes runs of a language.

    Only a row a document meets its film in a task: what is before it (frames, scenes, the last words) is worked out there and joined to its words, which stay by document. doc_id is a key."""
    listed = F.filter(F.split(F.coalesce("text", F.lit("")), "[ \t\r\n]+"), lambda x: x != "")
    docs = _read(spark, sf_dir, "documents", "source", "doc_id", "lang", "text").select(
        F.regexp_extract("source", r"(\d+)$", 1).cast("long").alias("film_id"), "doc_id", "lang", (listed if words is None else F.slice(listed, 1, words)).alias("words")
    )
    film, reach = Window.partitionBy("film_id").orderBy("doc_id"), pixels - 1
    n = F.size("words").cast("long")
    heads = docs.where("size(words) > 0").select("film_id", "doc_id", "lang", n.alias("n"), F.slice("words", F.greatest(F.size("words") - reach + 1, F.lit(1)), reach).alias("last"))
    # without a language each word is a scene of its own
    first = F.coalesce(F.lag("lang").over(film) != F.col("lang"), F.lit(True)).cast("long")
    heads = heads.withColumn("scenes", F.when(F.col("lang").isNull(), F.col("n")).otherwise(first))
    tail = F.flatten(F.collect_list("last").over(film.rowsBetween(-max(reach, 1), -1)))
    so_far = film.rowsBetween(Window.unboundedPreceding, 0)
    heads = heads.select(
        F.col("film_id").alias("_film"), F.col("doc_id").alias("_doc"), (F.sum("n").over(so_far) - F.col("n")).alias("at"),
        (F.sum("scenes").over(so_far) - F.when(F.col("lang").isNull(), F.col("n")).otherwise(0)).alias("scene"), tail.alias("tail"),
    ).withColumn("tail", F.slice("tail", F.greatest(F.size("tail") - reach + 1, F.lit(1)), reach))
    met = docs.join(heads, F.col("film_id").eqNullSafe(F.col("_film")) & F.col("doc_id").eqNullSafe(F.col("_doc")))
    # a document's words behind those that its first frames reach back to, which have negative places
    rows = met.select("film_id", "doc_id", "lang", "at", "scene", F.size("tail").alias("before"), F.posexplode(F.concat("tail", "words")).alias("pos", "word")).withColumn("pos", F.col("pos") - F.col("before"))
    px = rows.withColumns({"frame_no": F.col("at") + F.col("pos"), "own": F.col("pos") >= 0}).withColumns(_word_pixel(F.col("word")))
    px = px.withColumn("scene_key", F.when(F.col("lang").isNull(), F.col("scene") + F.col("pos") + 1).otherwise(F.col("scene")).cast("string"))
    doc = Window.partitionBy("film_id", "doc_id").orderBy("pos")
    ends = ((F.col("pos") > 0) & F.lag(F.col("word").endswith(".")).over(doc)).cast("int")
    px = px.withColumn("sentence", F.sum(F.coalesce(ends, F.lit(0))).over(doc))
    # a sentence of under ten words belongs to the one before it in its document
    size = F.count_if("own").over(Window.partitionBy("film_id", "doc_id", "sentence"))
    opens = F.col("own") & ((F.col("pos") == 0) | ((F.col("size") >= 10) & (F.coalesce(F.lag("sentence").over(doc), F.lit(-1)) != F.col("sentence"))))
    px = px.withColumn("size", size).withColumn("opens", opens.cast("int"))
    px = px.withColumn("shot_key", F.concat_ws("/", "doc_id", F.sum("opens").over(doc)))
    return rolling_histograms(px, pixels, fps=fps, keep=(*GIVEN, "own"), within=("doc_id",)).where("own").drop("own")


def planted(spark: SparkSession, sf_dir: str, pixels: int = 1, irregular: bool = False, paced: bool = False, pooled: int = 1, apart: bool = False) -> DataFrame:
    """Line items of a supplier by brand; a frame is a line; shots are runs of brand and quantity quartile, or (irregular) groups of 3 + (7 brand) mod 9
    frames within a brand whose rest of one joins the group before; scenes are brands. paced: inside shots of even brands lines are sorted by hue change, so
    scenes differ in activity. pooled: so many suppliers are one film. apart: no frame reaches back over a shot, as in talk()."""
    part = _read(spark, sf_dir, "part", "p_partkey", "p_brand")
    line = _read(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_discount", "l_shipdate")
    brand = F.regexp_extract("p_brand", r"(\d+)$", 1).cast("int")
    rows = line.join(part, line.l_partkey == part.p_partkey).withColumns({
        "film_id": F.floor(F.col("l_suppkey") / pooled).cast("long"), "brand": brand, "quart": F.least(F.floor((F.col("l_quantity") - 1) / 12.5), F.lit(3)).cast("int"),
    })
    rows = rows.withColumns({"h": (F.col("brand") % 8).cast("int"), "s": F.col("quart"), "v": F.least(F.floor(F.round(F.col("l_discount") * 100) / 3), F.lit(3)).cast("int")})
    total = [F.col(c) for c in ("l_orderkey", "l_linenumber", "l_partkey", "l_shipdate", "l_suppkey")]
    pace = [F.when(F.col("brand") % 2 == 0, F.col("v")).otherwise(0)] if paced else []
    px = _numbered(rows, [F.col("brand"), F.col("quart"), *pace, *total])
    if irregular:
        size = 3 + (7 * F.col("brand")) % 9
        scene = Window.partitionBy("film_id", "brand")
        at, n = F.row_number().over(scene.orderBy("frame_no")) - 1, F.count("*").over(scene)
        px = px.withColumns({"at": at, "n": n})
        last = F.floor((F.col("n") - 1) / size)
        lone = (F.col("n") % size == 1) & (last > 0)
        group = F.least(F.floor(F.col("at") / size), F.when(lone, last - 1).otherwise(last))
        px = px.withColumn("shot_key", F.concat_ws("/", "brand", group))
    else:
        px = px.withColumn("shot_key", F.concat_ws("/", "brand", "quart"))
    return rolling_histograms(px.withColumn("scene_key", F.col("brand").cast("string")), pixels, fps=1.0, keep=GIVEN, within=("shot_key",) if apart else ())


def ticks(spark: SparkSession, sf_dir: str, pixels: int = 16) -> DataFrame:
    """Events of a user, by time: nothing is given, shots are to be detected."""
    rows = _read(spark, sf_dir, "events", "event_id", "ts", "user_id", "event_type", "value", "props").withColumn("film_id", F.col("user_id").cast("long"))
    px = _numbered(rows, [F.col("ts"), F.col("event_id")]).withColumns(event_pixel())
    return rolling_histograms(px, pixels, fps=1.0)


def event_pixel() -> dict[str, Column]:
    value = F.col("value")
    # fixed values: codes of the event types
    kinds = {"view": 0, "click": 1, "signup": 2, "purchase": 3, "error": 4}
    code = F.lit(5)
    for name, k in kinds.items():
        code = F.when(F.col("event_type") == name, k).otherwise(code)
    k = F.coalesce(F.get_json_object("props", "$.k").cast("int"), F.lit(0))
    return {"h": code.cast("int"), "s": F.when(value < 20, 0).when(value < 50, 1).when(value < 100, 2).otherwise(3).cast("int"), "v": F.least(F.floor(k / 25), F.lit(3)).cast("int")}


def vector_pixels(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(film_id label, frame_no by vec_id, r, g, b): 21 colours from each vector of 64."""
    rows = _numbered(_read(spark, sf_dir, "embeddings", "vec_id", "embedding", "label").withColumn("film_id", F.col("label").cast("long")), [F.col("vec_id")])
    byte = lambda x: F.greatest(F.lit(0), F.least(F.lit(255), F.floor((x.cast("double") + 0.5) * 255 + 0.5))).cast("int")
    triple = F.transform(F.sequence(F.lit(0), F.lit(20)), lambda k: F.struct(*[byte(F.get("embedding", 3 * k + c)).alias(x) for c, x in enumerate("rgb")]))
    return rows.select("film_id", "frame_no", F.posexplode(triple).alias("px_no", "p")).select("film_id", "frame_no", "px_no", "p.r", "p.g", "p.b")


def vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Embeddings of a label as frames of 21 pixels; shots are blocks of ten frames; a control without scenes."""
    px = vector_pixels(spark, sf_dir).withColumn("bin", hsv_bins(rgb_to_hsv(F.col("r"), F.col("g"), F.col("b")))).select("film_id", "frame_no", "bin.*")
    return frame_histograms(px, fps=1.0).withColumn("shot_key", F.floor(F.col("frame_no") / 10).cast("string"))


def orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders of 64 groups of customers by date; shots are months, scenes years."""
    rows = _read(spark, sf_dir, "orders", "o_orderkey", "o_custkey", "o_orderstatus", "o_totalprice", "o_orderdate", "o_orderpriority").withColumn("film_id", (F.col("o_custkey") % 64).cast("long"))
    px = _numbered(rows, [F.col("o_orderdate"), F.col("o_orderkey")]).withColumns({
        "h": (F.substring("o_orderpriority", 1, 1).cast("int") - 1).cast("int"), "s": F.when(F.col("o_orderstatus") == "F", 0).when(F.col("o_orderstatus") == "O", 1).otherwise(2),
        "v": F.least(F.floor(F.col("o_totalprice") / 125000), F.lit(3)).cast("int"), "shot_key": F.date_format("o_orderdate", "yyyy-MM"), "scene_key": F.date_format("o_orderdate", "yyyy"),
    })
    return rolling_histograms(px, 1, fps=1.0, keep=GIVEN)


def markup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tags of a page: hue by name's length, saturation by place in the page, value by the text that follows."""
    tag = F.regexp_extract_all(F.coalesce("html", F.lit("")), F.lit(r"<([a-zA-Z][a-zA-Z0-9]*)[^>]*>[^<]*"), F.lit(0))
    rows = _read(spark, sf_dir, "pages", "page_id", "html").select(F.col("page_id").cast("long").alias("film_id"), F.posexplode(tag).alias("pos", "piece"))
    px = rows.withColumns({"frame_no": F.col("pos").cast("long"), "name": F.lower(F.regexp_extract("piece", r"^<([a-zA-Z][a-zA-Z0-9]*)", 1)), "size": F.char_length(F.regexp_replace("piece", r"^<[^>]*>", ""))})
    px = px.withColumns({"h": (F.char_length("name") - 1) % 8, "s": F.least(F.floor(F.col("pos") / 10), F.lit(3)).cast("int"), "v": F.when(F.col("size") == 0, 0).when(F.col("size") < 40, 1).when(F.col("size") < 200, 2).otherwise(3)})
    return rolling_histograms(px, 4, fps=1.0)


def truth(frames: DataFrame, source: str = "table") -> DataFrame:
    """Scene starts: where scene_key changes."""
    w = Window.partitionBy("film_id").orderBy("frame_no")
    starts = frames.select("film_id", "frame_no", "scene_key", F.lag("scene_key").over(w).alias("was")).where("was is null or was <> scene_key")
    return starts.select("film_id", F.row_number().over(w).cast("int").alias("scene_no"), F.col("frame_no").alias("start_frame"), F.col("scene_key").alias("title"), F.lit(source).alias("source"))


REELS = {"talk": talk, "prose": prose, "planted": planted, "ticks": ticks, "vectors": vectors, "orders": orders, "markup": markup}
