"""The pipeline's stages, each against brute force on what its predecessor kept."""

import zlib
from collections import Counter, defaultdict

import numpy as np

from tests.llm.test_table_operators import expected_components, fill_targets
from tests.llm.test_text_operators import base_spans
from tilecomp.llm import packing, toxicity
from tilecomp.llm._tables import written


def rows(df):
    return [(r.doc_id, r.text, r.source) for r in df.select("doc_id", "text", "source").collect()]


def test_stages_do_what_they_say(spark, sf):
    import corpus_pipeline as cp

    assert [n for n, _ in cp.STAGES] == ["toxicity", "near-duplicates", "secrets", "mixing", "packing"]
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    out = [docs]
    for _, stage in cp.STAGES:
        out.append(written(stage(spark, out[-1], sf), "test-stage"))
    for df in out[:-1]:
        assert df.columns == docs.columns and [t for _, t in df.dtypes] == [t for _, t in docs.dtypes]
    given, clean, single, hidden, mixed = map(rows, out[:-1])

    bad = {r.doc_id for r in toxicity.score(docs, toxicity.train(docs, labels)).where("toxic").collect()}
    assert sorted(clean) == sorted(r for r in given if r[0] not in bad)
    top = expected_components(clean, 5)
    assert sorted(single) == sorted(r for r in clean if top[r[0]][1] == r[0])
    before = dict((i, t) for i, t, _ in single)
    assert sorted(i for i, _, _ in hidden) == sorted(before)
    for i, t, _ in hidden:
        assert base_spans(t) == "" and (base_spans(before[i]) != "" or t == before[i])
    times, sizes, taken = Counter(i for i, _, _ in mixed), defaultdict(int), defaultdict(int)
    for i, t, s in hidden:
        n = len((t or "").encode().split())
        sizes[s] += n
        taken[s] += n * times[i]
    assert max(times.values()) <= 2 and set(times) <= set(before)
    want = fill_targets(sizes)
    assert sum(abs(taken[s] - want[s]) for s in want) <= 0.1 * sum(want.values())
    ids, seen = {}, Counter()
    enc = packing.encoder(packing.vocabulary_path(), packing.END_ID)
    for i, t, _ in mixed:
        ids[i] = enc.encode([(t or "").encode()])[0].astype("<u4")
    for p in out[-1].collect():
        assert zlib.crc32(ids[p.doc_id][p.start : p.start + p.length].tobytes()) == p.ids_crc32
        seen[p.doc_id] += p.length
    assert seen == {i: len(ids[i]) * times[i] for i in times}
    assert np.all([p.doc_tokens == len(ids[p.doc_id]) for p in out[-1].collect()])


def test_run_applies_the_stages(spark, sf):
    import corpus_pipeline as cp

    assert cp.run(spark, sf).columns[:7] == ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]
    assert cp.ORACLE_SQL is None
