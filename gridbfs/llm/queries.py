"""The registered queries of this subpackage: operators over whole tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridbfs.llm import content_sort, line_dedup, minhash, mixing, packing, pii, quality_cnn, quality_rules, secret_scan, sharding
from gridbfs.sources.tables import load_table

Query = Callable[[SparkSession, str], DataFrame]


def _kind_counts(spans: str, kinds: list[tuple[int, str]]) -> list:
    def count(o: int, name: str):
        return F.size(F.filter(spans, lambda x: x["o"] == o)).cast("long").alias(f"n_{name}")

    return [count(o, name) for o, name in kinds]


def op1_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = pii.find_pii(load_table(spark, sf_dir, "documents"))
    base = F.filter("spans", lambda x: x["o"] < 4)
    return found.select(
        "doc_id", *_kind_counts("spans", [(o, k.name) for o, k in enumerate(pii.KINDS) if k.base]),
        F.sha2(pii.joined(base), 256).alias("base_sha256"), pii.joined(F.col("spans")).alias("spans"),
    )


def op2_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minhash.near_duplicates(load_table(spark, sf_dir, "documents"), width=3, percent=85)


def op3_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = secret_scan.find_secrets(load_table(spark, sf_dir, "documents"))
    base = F.filter("spans", lambda x: x["o"] < 3)
    return found.select(
        "doc_id", *_kind_counts("spans", list(enumerate(secret_scan.KINDS[:3]))),
        F.sha2(secret_scan.joined(base), 256).alias("base_sha256"), secret_scan.joined(F.col("spans")).alias("spans"),
    )


def op4_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    placed = sharding.shard_by_bytes(load_table(spark, sf_dir, "documents"), 24)
    return placed.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def op5_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    book = quality_rules.apply_policy(quality_rules.ledger(load_table(spark, sf_dir, "documents")))
    failed = F.col("failures").bitwiseAND(F.lit(quality_rules.BASE_MASK).cast("long")) != 0
    return book.select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words",
        failed.alias("base_failed"), (~failed & F.col("kept")).alias("kept"), "failures",
    )


def op6_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    mixed = mixing.mix_sources(load_table(spark, sf_dir, "documents"), mixing.TARGETS)
    return mixed.select("doc_id", "domain", "lang", "source", "tokens", "times")


def op7_quality_cnn(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_cnn.classify(load_table(spark, sf_dir, "documents"), load_table(spark, sf_dir, "labels"))


def op8_content_sort(spark: SparkSession, sf_dir: str) -> DataFrame:
    return content_sort.exact_dedup(load_table(spark, sf_dir, "documents"), keep="largest")


def op9_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = line_dedup.dedup_lines(load_table(spark, sf_dir, "documents"))
    return done.select("doc_id", "n_deleted", "deleted_runs", F.sha2("text", 256).alias("text_sha256"))


def op10_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(load_table(spark, sf_dir, "documents"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Query]:
    own = (op1_pii, op2_minhash, op3_secrets, op4_sharding, op5_quality_rules, op6_mixing, op7_quality_cnn, op8_content_sort, op9_line_dedup, op10_packing, pipeline)
    return {f.__name__: f for f in own}


def oracle_sql() -> dict[str, str]:
    from gridbfs.llm.oracles import ORACLES

    return ORACLES
