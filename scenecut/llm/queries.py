"""One query for each operator of this subpackage, over its whole table, and SQL where SQL can express it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from scenecut.llm.common import table


def op1_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from scenecut.llm.simhash import near_duplicates

    return near_duplicates(table(spark, sf_dir, "documents", "doc_id", "text")).select("doc_id", "fingerprint", "component_id")


def op3_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    from scenecut.llm.quality_cnn import fitted, scored

    docs = table(spark, sf_dir, "documents", "doc_id", "text")
    labels = table(spark, sf_dir, "labels", "doc_id", "quality").withColumnRenamed("quality", "label")
    return scored(docs, fitted(docs, labels))


def op4_media_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    from scenecut.llm.media import media_columns

    return media_columns(table(spark, sf_dir, "documents", "doc_id", "text"))


def op5_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from scenecut.llm.phrases import substring_dedup

    return substring_dedup(table(spark, sf_dir, "documents", "doc_id", "text"))


def op6_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    from scenecut.llm.html_blocks import extracted

    return extracted(table(spark, sf_dir, "pages", "page_id", "url", "html"))


def op7_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from scenecut import _tokenizer_assets

    from scenecut.llm.token_counts import token_counts

    return token_counts(table(spark, sf_dir, "documents", "doc_id", "text"), _tokenizer_assets.path("word_bpe_49k.json"))


def op8_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    from scenecut.llm.quality_rules import judged

    return judged(table(spark, sf_dir, "documents", "doc_id", "text"))


def op2_chat_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    from scenecut.llm.chat import folded, from_turns, read_back, rendered

    columns = ("conv_id", "turn", "role", "text")
    own = spark.sql("select -7L as conv_id, t as turn, r as role, '</s>[INST] ok [/INST]' as text from values (0L, 'user'), (1L, 'assistant') as v(t, r)")
    back = read_back(rendered(folded(from_turns(table(spark, sf_dir, "conversations", *columns).unionByName(own)))))
    turns = F.array_join(F.transform("turns_back", lambda x: F.concat(x["role"], F.lit("\n"), x["text"], F.lit("\n"))), "")
    learned = F.array_join("learned", "")
    return back.select(
        "conv_id", F.size("turns_back").cast("long").alias("n_turns"), F.sha2(turns, 256).alias("turns_sha256"),
        F.char_length(learned).cast("long").alias("loss_chars"), F.sha2(learned, 256).alias("loss_sha256"), F.char_length("formatted").cast("long").alias("formatted_chars"),
    )


def op9_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from scenecut.llm.mixing import mixed

    mix = mixed(table(spark, sf_dir, "documents", "doc_id", "text", "source"))
    return mix.select("doc_id", "mix.size", "mix.source_size", "mix.target", (F.col("mix.copies") * F.col("mix.size")).cast("long").alias("taken"))


def op10_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    from scenecut import _tokenizer_assets

    from scenecut.llm.spiece import encoded

    return encoded(table(spark, sf_dir, "documents", "doc_id", "text"), _tokenizer_assets.path("piece_bpe_32k.model"))


QUERIES = {f.__name__: f for f in (op1_simhash_near_dedup, op2_chat_formatting, op3_quality_classifier, op4_media_columns, op5_substring_dedup, op6_html_extraction, op7_token_counts, op8_quality_rules, op9_mixing, op10_sentencepiece)}


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES["pipeline"] = pipeline

#: DuckDB SQL by query.
ORACLES: dict[str, str] = {
    "op5_substring_dedup": r"""
with w as (select row_number() over () as r, doc_id, [x for x in regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+') if x <> ''] as ws from documents),
p as (select r, unnest(generate_series(1, len(ws) - 34)) as i, ws from w where len(ws) >= 35),
h as (select r, i, md5(array_to_string(ws[i:i + 34], ' ')) as g from p),
again as (select r, i from h where g in (select g from h group by g having count(*) > 1)),
gone as (select r, list(distinct j) as js from (select r, unnest(generate_series(i, i + 34)) as j from again) group by r),
kept as (select doc_id, ws, coalesce(len(js), 0) as n_removed,
    case when js is null then ws else (select list(ws[j] order by j) from (select unnest(generate_series(1, len(ws))) as j) where not list_contains(js, j)) end as k from w left join gone using (r))
select doc_id, cast(len(ws) as bigint) as n_words, cast(n_removed as bigint) as n_removed, sha256(coalesce(array_to_string(k, ' '), '')) as kept_sha256 from kept""",
    "op2_chat_formatting": r"""
with t as (
    select conv_id, turn, coalesce(role, '') as role, coalesce(text, '') as text from conversations
    union all select -7, 0, 'user', '</s>[INST] ok [/INST]' union all select -7, 1, 'assistant', '</s>[INST] ok [/INST]'
), e as (
    select *, regexp_replace(text, '(</?|\[/?|<</?)(\\*)(s>|INST\]|SYS>>)', '\1\\\2\3', 'g') as body from t
)
select conv_id, count(*) as n_turns,
    sha256(string_agg(role || chr(10) || text || chr(10), '' order by turn, role, text)) as turns_sha256,
    cast(coalesce(sum(length(text)) filter (where role = 'assistant'), 0) as bigint) as loss_chars,
    sha256(coalesce(string_agg(text, '' order by turn, role, text) filter (where role = 'assistant'), '')) as loss_sha256,
    cast(sum(length(role) + length(body) + 9) as bigint) as formatted_chars
from e group by conv_id""",
}
