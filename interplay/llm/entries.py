"""Registered queries of the subpackage, one per operator, and their SQL where there is any."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import anisotropic, langid, linededup, mtree, order_minhash, packing, quality, sentencepiece, sharding, warc
from .common import table


def op1_warc_archives(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.archived_pages(table(spark, sf_dir, "pages"))


def op2_sentencepiece_lattice(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sentencepiece.encoded_documents(table(spark, sf_dir, "documents"))


def op3_anisotropic_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    return anisotropic.search(table(spark, sf_dir, "embeddings"))


def op4_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.packed_documents(table(spark, sf_dir, "documents"))


def op5_site_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op6_mtree_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mtree.search(table(spark, sf_dir, "embeddings"))


def op7_crf_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.label_documents(table(spark, sf_dir, "documents"))


def op8_line_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return linededup.clean_documents(table(spark, sf_dir, "documents"))


def op9_rendezvous_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.sharded_documents(table(spark, sf_dir, "documents"))


def op10_order_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return order_minhash.class_documents(table(spark, sf_dir, "documents"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    found = (
        op1_warc_archives, op2_sentencepiece_lattice, op3_anisotropic_neighbours, op4_best_fit_packing, op5_site_quality, op6_mtree_topk,
        op7_crf_language, op8_line_runs, op9_rendezvous_sharding, op10_order_minhash,
    )
    return {f.__name__: f for f in found}


def oracle_sql() -> dict[str, str]:
    return {}
