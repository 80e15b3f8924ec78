"""Each pipeline stage against plain Python, on the small table and on no rows at all."""

import pytest
from test_operators import DATA, NON_SPACE, base_counts, brute_components, hit_words

from boundq.llm import packing, registry
from boundq.llm.shared import durable

pipeline = pytest.importorskip("corpus_pipeline")


def texts(df):
    return {r["doc_id"]: r["text"] for r in df.select("doc_id", "text").collect()}


@pytest.fixture(scope="module")
def stages(spark):
    docs = spark.read.parquet(f"{DATA}/documents.parquet")
    out = [docs]
    for name, stage in pipeline.STAGES:
        docs = durable(stage(spark, docs, DATA), name)
        out.append(docs)
    return out


def test_stages_are_named_in_order():
    assert [n for n, _ in pipeline.STAGES] == ["quality_rules", "near_dedup", "substring_dedup", "decontamination", "packing"]


def test_all_but_the_last_return_documents(stages):
    assert all(s.columns == pipeline.COLUMNS for s in stages[1:-1])


def test_quality(stages):
    before, after = texts(stages[0]), texts(stages[1])
    for key, text in before.items():
        n, _, _, _, again = base_counts(text)
        if n < 20 or 100 * again > 30 * n:
            assert key not in after
    assert all(before[k] == t for k, t in after.items())


def test_near_duplicates(stages):
    before, after = texts(stages[1]), texts(stages[2])
    want = brute_components(list(before.items()), 5)
    assert set(after) == {k for k, (_, c) in want.items() if k == c}


def test_repeated_passages(stages):
    before, after = texts(stages[2]), texts(stages[3])
    first = {}
    for key in sorted(before):
        words = NON_SPACE.findall(before[key] or "")
        gone = [False] * len(words)
        for i in range(len(words) - 49):
            if first.setdefault(tuple(words[i : i + 50]), key) < key:
                gone[i : i + 50] = [True] * 50
        rest = " ".join(w for w, g in zip(words, gone, strict=True) if not g) if any(gone) else before[key]
        assert after.get(key, "") == rest
    assert all(r["n_chars"] == len(r["text"]) for r in stages[3].collect())


def test_no_benchmark_passage_is_left(spark, stages):
    items = [tuple(r) for r in spark.read.parquet(f"{DATA}/benchmark.parquet").select("item_id", "text").collect()]
    before, after = texts(stages[3]), texts(stages[4])
    for key, text in before.items():
        words, hit, _ = hit_words(text, items)
        if not any(hit):
            assert after[key] == text
        elif key in after:
            left = [w for w, h in zip(words, hit, strict=True) if not h]
            assert hit_words(after[key], [])[0] == left
        else:
            assert sum(hit) > 0.5 * len(words)


def test_packing_keeps_every_document(stages):
    own = {}
    for p in stages[5].collect():
        own.setdefault(p["doc_id"], []).append((p["start"], p["length"], p["doc_tokens"]))
    encode = packing.byte_bpe(packing.default_vocabulary())
    want = texts(stages[4])
    assert set(own) == set(want)
    for key, text in want.items():
        assert sum(n for _, n, _ in own[key]) == own[key][0][2] == len(encode(text or "")) + 1


def test_no_documents(spark):
    docs = spark.read.parquet(f"{DATA}/documents.parquet").limit(0)
    for name, stage in pipeline.STAGES:
        docs = durable(stage(spark, docs, DATA), name)
        assert docs.count() == 0


@pytest.mark.parametrize("name", ["op4_decontamination", "op8_near_duplicates", "op9_substring_dedup", "op10_license_scan"])
def test_queries_equal_sql(name, same_rows):
    same_rows(registry.queries()[name], registry.oracle_sql()[name])
