"""The stages of corpus_pipeline, each against brute force on its own input."""

import itertools
import re
from collections import Counter

import pytest

import corpus_pipeline
from seriesmend.llm import mixing, token_store, toxicity
from seriesmend.llm.common import stash, table
from tests.llm.test_operators import AWKWARD, PATTERNS, base_by_hand, components_by_hand, ids_by_hand

SF = "/root/testdata/sf0.001"
STAGE = dict(corpus_pipeline.STAGES)


@pytest.fixture(scope="module")
def docs(spark):
    """The smallest documents, with awkward rows, copies and repeated rows added."""
    d = table(spark, SF, "documents")
    extra = [(10_000 + i, t, "en", "s0", len(t or "")) for i, t in enumerate(AWKWARD)]
    first = d.orderBy("doc_id").limit(3).collect()
    extra += [(20_000 + i, r["text"], r["lang"], r["source"], r["n_chars"]) for i, r in enumerate(first)] + [tuple(first[0]), (None, "no id here", "en", "s0", 10)]
    return stash(d.unionByName(spark.createDataFrame(extra, d.schema)), "test-docs")


def _texts(df):
    return Counter((r["doc_id"], r["text"]) for r in df.select("doc_id", "text").collect())


def test_names_and_order():
    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "minhash_dedup", "pii", "mixing", "packing"] and corpus_pipeline.ORACLE_SQL is None


def test_toxicity_keeps_what_is_not_judged_toxic(spark, docs):
    out = STAGE["toxicity"](spark, docs, SF)
    judged = {r["doc_id"]: r["toxic"] for r in toxicity.severity(docs, table(spark, SF, "labels")).collect()}
    assert out.columns == docs.columns
    assert _texts(out) == Counter({k: n for k, n in _texts(docs).items() if not judged[k[0]]})


def test_dedup_keeps_one_of_each_group(spark, docs):
    out = STAGE["minhash_dedup"](spark, docs, SF)
    texts = {k: t for (k, t) in _texts(docs) if k is not None}
    kept = {k for k, (_, c) in components_by_hand(texts, 5).items() if k == c}
    assert out.columns == docs.columns
    assert _texts(out) == Counter({(k, texts[k]): 1 for k in kept} | {(None, "no id here"): 1})


def test_redaction_leaves_no_base_span(spark, docs):
    out = STAGE["pii"](spark, docs, SF)
    assert out.columns == docs.columns and out.count() == docs.count()
    before, after = ({r["doc_id"]: r for r in d.collect()} for d in (docs, out))
    for k, r in before.items():
        spans = base_by_hand(r["text"])
        got = after[k]["text"]
        assert (got is None) == (r["text"] is None)
        assert not base_by_hand(got)
        # What is not a span stays: every base span is one tag, the rest is untouched or tagged.
        outside = re.sub(r"\[(?:EMAIL|IP|CARD|PHONE|SECRET)\]", "", got or "")
        if not spans and "[" not in (got or ""):
            assert got == r["text"]
        assert len(outside) <= len(r["text"] or "") and r[3] == after[k][3]
    assert PATTERNS


def test_mixing_repeats_rows_by_their_copies(spark, docs):
    out = STAGE["mixing"](spark, docs, SF)
    copies = {}
    for r in mixing.mix(docs, domain="source").collect():
        copies[r["doc_id"]] = max(r["copies"], copies.get(r["doc_id"], 0))
    copies[None] = 1
    assert out.columns == docs.columns
    assert _texts(out) == Counter({k: n * copies[k[0]] for k, n in _texts(docs).items() if copies[k[0]]})


def test_packing_holds_every_token_once(spark, docs):
    from seriesmend import _tokenizer_assets

    path = _tokenizer_assets.path("word_bpe_49k.json")
    some = docs.where("doc_id % 7 = 0 OR doc_id >= 10000 OR doc_id IS NULL")
    rows = STAGE["packing"](spark, some, SF).collect()
    parts = Counter()
    for r in rows:
        assert r["n_tokens"] == len(r["ids"]) == sum(r["lengths"]) <= r["capacity"]
        ends = list(itertools.accumulate(r["lengths"]))
        for doc, piece, n, end in zip(r["doc_ids"], r["pieces"], r["lengths"], ends, strict=True):
            parts[doc, piece, tuple(r["ids"][end - n : end])] += 1
    want = Counter()
    for (doc, text), n in _texts(some).items():
        ids = ids_by_hand(path, text)
        for k in range(0, len(ids), 2048):
            want[doc, k // 2048, tuple(ids[k : k + 2048])] += n
    assert parts == want and token_store.id_width(path) == 2


def test_run(spark):
    out = corpus_pipeline.run(spark, SF)
    rows = out.collect()
    assert rows and all(r["n_tokens"] <= r["capacity"] for r in rows)
    known = {r["doc_id"] for r in table(spark, SF, "documents").select("doc_id").collect()}
    assert {k for r in rows for k in r["doc_ids"]} <= known
    used, room = sum(r["n_tokens"] for r in rows), sum(r["capacity"] for r in rows)
    assert used / room > 0.9


def test_empty(spark, docs):
    d = docs.limit(0)
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, d, SF).count() == 0, name
