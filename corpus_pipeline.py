"""A training corpus in five stages: each takes the documents that its predecessor kept.

Toxic documents go; of each group of near-duplicates one document stays; secrets are
blanked; sources are mixed to their target weights (documents repeat as often as they are
taken); texts are encoded, and decoded again. No stage can be told in SQL, so
``ORACLE_SQL`` is None and tests compare with brute force.
"""

from __future__ import annotations

from pairwalk import _tokenizer_assets

from pairwalk.llm import bag_minhash, byte_bpe, mixing, secret_scan, toxicity
from pairwalk.llm.common import table, written
from pairwalk.llm.queries import VOCABULARY

ORACLE_SQL = None


def without_toxic(spark, docs, sf_dir):
    """Documents whose toxicity score is under 0.5; the machine is trained on the labelled ones among them."""
    return toxicity.drop_toxic(docs, table(spark, sf_dir, "labels"))


def without_near_duplicates(spark, docs, sf_dir):
    """The document of least doc_id of each class of near-duplicates."""
    return bag_minhash.drop_near_duplicates(docs)


def without_secrets(spark, docs, sf_dir):
    """All documents, with a mark in place of each secret."""
    return secret_scan.redact(docs)


def mixed_sources(spark, docs, sf_dir):
    """The mix: each document as often as it is taken."""
    return mixing.mixed(docs)


def encoded(spark, docs, sf_dir):
    """doc_id, n_tokens, ids_sha256 and decoded_sha256 of every document of the mix."""
    return byte_bpe.round_trip(docs, _tokenizer_assets.path(VOCABULARY), _tokenizer_assets.PATTERN)


STAGES = [
    ("toxicity", without_toxic),
    ("near_duplicates", without_near_duplicates),
    ("secrets", without_secrets),
    ("mixing", mixed_sources),
    ("byte_bpe", encoded),
]


def run(spark, sf_dir):
    """The last stage's rows; every stage's documents are a Parquet table in the shared folder."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
