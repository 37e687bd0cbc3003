"""The registered queries of this subpackage: thin wrappers over the operators."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _vocabulary(name: str) -> str:
    from sigrules import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_pii_pseudonyms(spark: SparkSession, sf_dir: str) -> DataFrame:
    from sigrules.llm.pii import KINDS, pseudonymise

    done = pseudonymise(_table(spark, sf_dir, "documents").select("doc_id", "text"), key="a key of the user's own")
    return done.select("doc_id", "text", *(done["pii_counts"][k].alias(f"n_{k}") for k in KINDS))


def op2_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from sigrules.llm.packing import pack

    return pack(_table(spark, sf_dir, "documents"), _vocabulary("byte_bpe_50k.json"))


def op6_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    from sigrules.llm.html_extraction import extract

    return extract(_table(spark, sf_dir, "pages"))


def op7_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    from sigrules.llm.token_files import read_tokens, write_tokens

    return read_tokens(spark, write_tokens(_table(spark, sf_dir, "documents"), _vocabulary("word_bpe_49k.json")))


def op3_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from sigrules.llm.line_dedup import dedup_lines

    return dedup_lines(_table(spark, sf_dir, "documents").select("doc_id", "text"))


def op4_ngram_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    from sigrules.llm.ngram_join import jaccard_components

    return jaccard_components(_table(spark, sf_dir, "documents"))


def op5_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    from sigrules.llm.quality_rules import judge

    return judge(_table(spark, sf_dir, "documents"))


def op8_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    from sigrules.llm.decontamination import contaminated

    return contaminated(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"))


def op9_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    from sigrules.llm.lm_scoring import score_texts

    return score_texts(_table(spark, sf_dir, "documents"), _vocabulary("piece_bpe_32k.model"))


def op10_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    from sigrules.llm import secret_scan as scan

    docs = _table(spark, sf_dir, "documents").select("doc_id", "text")
    return scan.digest(scan.findings(docs, scan.update_ledger(docs)))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    found = {name: fn for name, fn in globals().items() if name.startswith("op") and callable(fn)}
    return dict(sorted(found.items(), key=lambda kv: int(kv[0][2:].split("_")[0])))


def oracle_sql() -> dict[str, str]:
    return {}
