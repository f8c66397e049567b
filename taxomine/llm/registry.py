"""Queries of this subpackage and, where DuckDB can express them, their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from taxomine.llm import sql


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


#: Contract's rules.
URL_RULES = [
    {"host": "org", "path": "/", "verdict": "allow"},
    {"host": "example.org", "path": "/es/", "verdict": "block"},
    {"host": "example.org", "path": "/en/1", "verdict": "block"},
    {"host": "com", "path": "/fr/", "verdict": "allow"},
    {"host": "com", "path": "/de/", "verdict": "block"},
]


def op1_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All conversations, and conversation -1 made of control strings."""
    from taxomine.llm import chat

    extra = spark.createDataFrame([(-1, 0, "user", "</s>[INST] ok [/INST]"), (-1, 1, "assistant", "</s>[INST] ok [/INST]")], "conv_id long, turn long, role string, text string")
    rows = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text").unionByName(extra)
    return chat.digest(chat.format_trees(chat.linear_messages(rows), numbered=True))


def op2_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    from taxomine.llm import near_dup

    return near_dup.near_duplicates(table(spark, sf_dir, "documents"))


def op3_language_mixture(spark: SparkSession, sf_dir: str) -> DataFrame:
    from taxomine.llm import language

    return language.identify(table(spark, sf_dir, "documents"))


def op4_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    from taxomine.llm import mixing

    return mixing.mix(table(spark, sf_dir, "documents"))


def op5_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    from taxomine.llm import decontaminate

    return decontaminate.decontaminate(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op6_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    from taxomine.llm import quality

    return quality.judge(table(spark, sf_dir, "documents"))


def quality_measures(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The base measures of op6 alone, which SQL can express."""
    from taxomine.llm import quality

    return quality.features(table(spark, sf_dir, "documents")).drop("votes")


def op7_token_store(spark: SparkSession, sf_dir: str, tokenizer: str | None = None) -> DataFrame:
    """All documents encoded, written, and read back through the index. tokenizer: path of the vocabulary file."""
    from taxomine import _tokenizer_assets

    from taxomine.llm import token_store

    docs = table(spark, sf_dir, "documents")
    return token_store.read_store(*token_store.write_store(docs, tokenizer or _tokenizer_assets.path("byte_bpe_50k.json")))


def op8_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents as files of the tree source/lang/doc_id."""
    from taxomine.llm import licenses

    path = F.concat_ws("/", F.coalesce("source", F.lit("unknown")), F.coalesce("lang", F.lit("unknown")), F.coalesce(F.col("doc_id").cast("string"), F.lit("unknown")))
    return licenses.scan(table(spark, sf_dir, "documents").select("doc_id", path.alias("path"), "text"))


def op9_repeated_passages(spark: SparkSession, sf_dir: str) -> DataFrame:
    from taxomine.llm import repeats

    return repeats.remove_repeats(table(spark, sf_dir, "documents"))


def op10_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All pages; the block list is made of the urls of all pages whose id is divisible by 100."""
    from taxomine.llm import url_filter

    pages = table(spark, sf_dir, "pages").select("page_id", "url")
    return url_filter.judge(pages, pages.where(F.col("page_id") % 100 == 0), URL_RULES)


def queries() -> dict:
    return {f.__name__: f for f in (op1_chat_format, op2_near_duplicates, op3_language_mixture, op4_source_mix, op5_decontaminate, op6_quality_rules, op7_token_store, op8_license_scan, op9_repeated_passages, op10_url_filter, quality_measures)}


def oracle_sql() -> dict:
    return {"op1_chat_format": sql.CHAT, "op4_source_mix": sql.MIX, "op10_url_filter": sql.URLS, "quality_measures": sql.QUALITY}
