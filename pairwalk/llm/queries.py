"""The registered queries of this package: each operator over its whole table, and the pipeline."""

from __future__ import annotations

from pairwalk import _tokenizer_assets

from . import additive_quant, bag_minhash, byte_bpe, fingerprints, licenses, mixing, secret_scan, sharding, suffix_dedup, toxicity
from .common import table

VOCABULARY = "byte_bpe_multi_50k.tiktoken"


def op1_band_fingerprints(spark, sf_dir):
    return fingerprints.fingerprint_documents(table(spark, sf_dir, "documents"))


def op2_suffix_intervals(spark, sf_dir):
    return suffix_dedup.repeat_report(table(spark, sf_dir, "documents"))


def op3_hash_tree_sharding(spark, sf_dir):
    tree = sharding.even_tree(4, 2, 5)
    return sharding.shard_documents(table(spark, sf_dir, "documents"), tree, tree.with_region((1.0,)))


def op4_license_inheritance(spark, sf_dir):
    return licenses.license_scan(licenses.documents_as_files(table(spark, sf_dir, "documents")))


def op5_bag_minhash(spark, sf_dir):
    return bag_minhash.near_duplicates(table(spark, sf_dir, "documents"))


def op6_secret_novelty(spark, sf_dir):
    return secret_scan.scan_documents(table(spark, sf_dir, "documents"))


def op7_toxicity_machine(spark, sf_dir):
    return toxicity.score_documents(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op8_additive_quantisation(spark, sf_dir):
    return additive_quant.nearest(table(spark, sf_dir, "embeddings"))


def op9_byte_bpe(spark, sf_dir):
    return byte_bpe.round_trip(table(spark, sf_dir, "documents"), _tokenizer_assets.path(VOCABULARY), _tokenizer_assets.PATTERN)


def op10_budget_mixing(spark, sf_dir):
    return mixing.mix_report(table(spark, sf_dir, "documents"))


QUERIES = {f.__name__: f for f in (op1_band_fingerprints, op2_suffix_intervals, op3_hash_tree_sharding, op4_license_inheritance, op5_bag_minhash, op6_secret_novelty, op7_toxicity_machine, op8_additive_quantisation, op9_byte_bpe, op10_budget_mixing)}
ORACLES: dict[str, str] = {"op1_band_fingerprints": fingerprints.oracle(), "op4_license_inheritance": licenses.oracle()}
