"""Every stage of the pipeline on all that the one before it kept."""

import zlib

import numpy as np
from eccspark import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

import corpus_pipeline
from eccspark.llm import exact_dedup, quality, simhash
from eccspark.llm.common import TO_LOWER

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def stages(spark, tmp_path_factory):
    at = tmp_path_factory.mktemp("stages")
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    out = [docs]
    for name, f in corpus_pipeline.STAGES:
        f(spark, docs, SF).write.parquet(f"{at}/{name}")
        docs = spark.read.parquet(f"{at}/{name}")
        out.append(docs)
    return out


def test_stages(stages, spark):
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality_rules", "exact_dedup", "simhash_dedup", "pii", "packing"]
    raw, good, unlike, apart, private, packed = stages
    ids = lambda df: sorted(r["doc_id"] for r in df.select("doc_id").collect())
    for df in stages[:5]:
        assert df.columns == raw.columns
    verdict = quality.quality_rules(raw, quality.labels_of(spark, SF)).where("kept")
    assert ids(good) == ids(verdict)
    assert ids(unlike) == ids(exact_dedup.exact_dedup(good).where("kept"))
    assert ids(apart) == ids(simhash.simhash_components(unlike).where("doc_id = component_id"))
    assert ids(private) == ids(apart)
    pieces = packed.collect()
    assert sorted({p["doc_id"] for p in pieces}) == ids(private)
    assert all(0 < p["offset"] + p["length"] <= 4096 for p in pieces)
    # The ids of the pieces, put together, are the library's ids of the texts that the stage before kept, and of nothing else.
    tok = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    whole = {}
    for p in sorted(pieces, key=lambda p: (p["doc_id"], p["start"])):
        assert len(p["ids"]) == 4 * p["length"] and zlib.crc32(p["ids"]) == p["ids_crc32"]
        whole[p["doc_id"]] = whole.get(p["doc_id"], b"") + bytes(p["ids"])
    for r in private.collect():
        want = [*tok.encode(r["text"], add_special_tokens=False).ids, 2]
        assert np.frombuffer(whole[r["doc_id"]], "<u4").tolist() == want


def test_dedup_stages_against_plain_python(stages):
    _, good, unlike, apart, _, _ = stages
    low = lambda t: (t or "").translate(TO_LOWER)
    best = {}
    for r in good.collect():
        best[low(r["text"])] = max(best.get(low(r["text"]), r["doc_id"]), r["doc_id"])
    rows = {r["doc_id"]: r["text"] for r in unlike.collect()}
    assert sorted(rows) == sorted(best.values())
    left, kept = {i: simhash.fingerprint(t or "") for i, t in rows.items()}, set()
    while left:
        group, todo = set(), [min(left)]
        while todo:
            i = todo.pop()
            if i in left and i not in group:
                group.add(i)
                todo += [j for j, f in left.items() if (f ^ left[i]).bit_count() <= 2]
        kept.add(min(group))
        left = {i: f for i, f in left.items() if i not in group}
    assert sorted(r["doc_id"] for r in apart.select("doc_id").collect()) == sorted(kept)
