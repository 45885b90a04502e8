"""The registered queries of this subpackage: each applies one operator to its whole table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _documents(module: str) -> Callable[[SparkSession, str], DataFrame]:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        from importlib import import_module

        return import_module(f"simspark.llm.{module}").as_query(_table(spark, sf_dir, "documents"))

    return query


def _rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    from simspark.llm import rules

    return rules.as_query(_table(spark, sf_dir, "documents"), rules.QUERY_THRESHOLDS)


def _quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from simspark.llm import quality

    return quality.as_query(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels"))


def _ann(spark: SparkSession, sf_dir: str) -> DataFrame:
    from simspark.llm import ann

    return ann.as_query(_table(spark, sf_dir, "embeddings"))


def _pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_pii": _documents("pii"),
        "op2_mixing": _documents("mixing"),
        "op3_sharding": _documents("sharding"),
        "op4_quality": _quality,
        "op5_langid": _documents("langid"),
        "op6_rules": _rules,
        "op7_line_dedup": _documents("linededup"),
        "op8_bpe": _documents("bpe"),
        "op9_ann": _ann,
        "op10_simhash": _documents("simhash"),
        "pipeline": _pipeline,
    }


def oracle_sql() -> dict[str, str]:
    """Twins of what SQL can express; the others are tested against plain versions in tests/llm."""
    from simspark.llm import oracles

    return {"op6_rules": oracles.RULES, "op7_line_dedup": oracles.LINE_DEDUP}
