import re
from collections import Counter

import corpus_pipeline as C
from nestagg.llm import quality
from tests.llm.test_alike import slow_groups

SF = "/root/testdata/sf0.001"


def test_stages_against_plain_versions(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    good = C.quality_filter(spark, docs, SF)
    assert good.columns == docs.columns
    want = {r.doc_id for r in quality.classify(docs, labels).collect() if r.predicted == 1}
    rows = good.collect()
    assert {r.doc_id for r in rows} == want and len(rows) == len(want)
    one = C.near_duplicates(spark, good, SF)
    # the stage's contract: five-word shingle sets linked by all pairs at 0.8 or more, the smallest id stays
    rows.sort(key=lambda r: r.doc_id)
    grouped = slow_groups([r.text for r in rows])
    assert sorted(r.doc_id for r in one.collect()) == sorted({rows[k].doc_id for k in grouped})
    clean = C.personal_data(spark, one, SF)
    assert clean.columns == docs.columns and clean.count() == one.count()
    assert not [r for r in clean.collect() if re.search(r"\w@mail\d|\+1 \(\d{3}\)", r.text)]
    mix = C.source_mix(spark, clean, SF)
    assert mix.columns == docs.columns
    words = lambda t: len(re.findall(r"[^\x20\x09-\x0D]+", t or ""))
    have, took = Counter(), Counter()
    for r in clean.collect():
        have[r.source] += words(r.text)
    for r in mix.collect():
        took[r.source] += words(r.text)
    total = sum(have.values())
    assert all(took[s] <= 2 * have[s] for s in have)
    assert abs(sum(took.values()) - 1.5 * total) <= len(have)


def test_run_packs_without_gaps(spark):
    out = C.run(spark, SF).collect()
    by = {}
    for r in out:
        by.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for spans in by.values():
        at = 0
        for off, n in sorted(spans):
            assert off == at
            at += n
        assert at <= 2048
    tokens = sum(r.length for r in out)
    assert len(by) <= 1.05 * tokens / 2048 + 2


def test_empty_tables(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").limit(0)
    for _, stage in C.STAGES:
        docs = stage(spark, docs, SF)
        assert docs.count() == 0
