"""From raw documents to packed training sequences: five stages, each written and read again.

Defined cases.  Null texts pass every filter, are no copies of each other, stay null when
redacted, weigh 0 tokens (one copy) in the mix and end as the end id alone.  Rows with a null
doc_id are kept by every stage.  Of repeated rows (equal id and text) one stays.  Ties in groups
of copies go to the smallest doc_id.  An empty table gives no sequences.  Extra columns travel
up to the last stage."""

from __future__ import annotations

from seriesmend.llm import mixing, near_dedup, packing, pii, toxicity
from seriesmend.llm.common import stash, table


def reject_toxic(spark, docs, sf_dir):
    """Documents judged toxic go."""
    return toxicity.drop_toxic(docs, table(spark, sf_dir, "labels"))


def deduplicate(spark, docs, sf_dir):
    """One document of each near-duplicate group stays."""
    return near_dedup.drop_near_duplicates(docs, w=5, percent=80)


def redact_personal_data(spark, docs, sf_dir):
    """Personal data in texts becomes tags."""
    return pii.redact(docs)


def mix_sources(spark, docs, sf_dir):
    """Rows are repeated or left out by their fitted rates."""
    return mixing.apply_mix(docs, domain="source")


def pack_sequences(spark, docs, sf_dir):
    """Token ids of all documents, packed into sequences of several lengths."""
    from seriesmend import _tokenizer_assets

    return packing.sequences(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [("toxicity", reject_toxic), ("minhash_dedup", deduplicate), ("pii", redact_personal_data), ("mixing", mix_sources), ("packing", pack_sequences)]

#: Fitted models and iterative stages have no SQL form; tests/llm/test_pipeline.py holds the stages against brute force.
ORACLE_SQL = None


def run(spark, sf_dir):
    """The packed sequences: bin_id, capacity, n_tokens, doc_ids, pieces, lengths, ids."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = stash(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return docs
