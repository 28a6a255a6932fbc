"""Near-duplicates, mixing, archives, neighbours and packing against plain Python."""

import base64
import hashlib
import random
import zlib
from collections import defaultdict
from math import comb

import numpy as np
import pytest

from tilecomp.llm import mixing, near_dedup, packing, vptree, warc
from tilecomp.llm.components import components
from tilecomp.llm.sketch import likely_similarity, registers


def docs(spark, rows):
    return spark.createDataFrame([(i, t, s, "x") for i, t, s in rows], "doc_id long, text string, source string, size string")


def words(seed, n, vocabulary=300):
    r = random.Random(seed)
    return [f"w{r.randrange(vocabulary)}" for _ in range(n)]


def shingle_set(text, k):
    w = (text or "").encode().lower().split()
    return frozenset(tuple(w[i : i + k]) for i in range(len(w) - k + 1)) if len(w) >= k else frozenset([tuple(w)] if w else [])


def expected_components(rows, k):
    sets = {i: shingle_set(t, k) for i, t, _ in rows if i is not None}
    top = {i: i for i in sets}

    def find(x):
        while top[x] != x:
            x = top[x]
        return x

    ids = sorted(sets)
    for n, i in enumerate(ids):
        for j in ids[n + 1 :]:
            a, b = sets[i], sets[j]
            if a and b and 100 * len(a & b) >= 80 * len(a | b):
                x, y = find(i), find(j)
                top[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), find(i)) for i in ids}


@pytest.mark.parametrize("k", [2, 5])
def test_near_duplicates_lose_no_link(spark, k):
    r, rows = random.Random(1), []
    for family in range(6):
        base = words(family, 60 + 40 * family, 3000)
        for _ in range(7):  # drifting copies: links form chains
            for _ in range(r.randint(0, 3)):
                base[r.randrange(len(base))] = f"new{r.random()}"
            rows.append((len(rows), " ".join(base), "s"))
    rows += [(100, "A b", "s"), (101, "a B", "s"), (102, "a", "s"), (103, "a", None), (104, "", "s"), (105, None, "s"), (106, " \n", "s"), (107, rows[0][1].upper(), "s")]
    got = {x.doc_id: (x.n_shingles, x.component_id) for x in near_dedup.near_duplicates(docs(spark, rows), k).collect()}
    assert got == expected_components(rows, k)


def test_near_duplicates_of_repeated_rows_and_missing_ids(spark):
    rows = [(1, "a b c d e f", "s"), (1, "a b c d e f", "s"), (None, "a b c d e f", "s"), (2, "A B C D E F", "s")]
    got = near_dedup.near_duplicates(docs(spark, rows), 2).collect()
    assert sorted((str(x.doc_id), x.n_shingles, str(x.component_id), x.kept) for x in got) == [("1", 5, "1", True), ("1", 5, "1", True), ("2", 5, "1", False), ("None", 5, "None", True)]
    kept = near_dedup.keep_one(docs(spark, [(1, "a b c d e f", "s"), (2, "a b c d e f", "s"), (3, "x", "s")]), 2)
    assert sorted(x.doc_id for x in kept.collect()) == [1, 3] and kept.columns == ["doc_id", "text", "source", "size"]
    assert near_dedup.near_duplicates(docs(spark, []), 2).count() == 0


def test_texts_that_share_an_id_are_judged_apart(spark):
    one, two, three = (" ".join(words(x, 60, 5000)) for x in (1, 2, 3))
    rows = [(1, one, "s"), (4, one, "s"), (4, two, "s"), (4, two + " more", "s"), (4, three, "s"), (9, three, "s"), (4, three, "s"), (4, "", "s"), (4, None, "s"), (None, one, "s")]
    got = near_dedup.near_duplicates(docs(spark, rows), 5).collect()
    assert sorted((str(x.doc_id), str(x.component_id)) for x in got) == sorted([("1", "1"), ("4", "1"), *[("4", "4")] * 6, ("9", "4"), ("None", "None")])
    kept = near_dedup.keep_one(docs(spark, rows), 5).collect()
    assert sorted((str(x.doc_id), str(x.text)) for x in kept if x.text not in (two, two + " more")) == sorted([("1", one), ("4", three), ("4", ""), ("4", "None"), ("None", one)])
    assert len([x for x in kept if x.text in (two, two + " more")]) == 1


def test_links_across_components_of_one_bucket_are_found(spark, monkeypatch):
    """Families whose members are likely links of each other but mostly aren't: pivots fail, blocks decide."""
    monkeypatch.setattr(near_dedup, "BLOCK", 8)
    monkeypatch.setattr(near_dedup, "HELD_SHINGLES", 100)
    r, rows = random.Random(5), []
    base = words(50, 150, 5000)
    for _ in range(60):
        w = list(base)
        for i in r.sample(range(len(w)), r.randint(6, 9)):
            w[i] = f"new{r.random()}"
        rows.append((len(rows), " ".join(w), "s"))
    got = {x.doc_id: (x.n_shingles, x.component_id) for x in near_dedup.near_duplicates(docs(spark, rows), 2).collect()}
    assert got == expected_components(rows, 2) and 1 < len({c for _, c in got.values()}) < 60


def test_sketch_merges_and_estimates():
    r = np.random.default_rng(0)
    h = r.integers(0, 1 << 64, 3000, dtype=np.uint64)
    a, b = h[:2000], h[500:2500]
    ra, rb, ru = (registers(np.sort(x), np.array([0, len(x)])) for x in (a, b, h[:2500]))
    assert np.array_equal(np.maximum(ra, rb), ru)
    got = likely_similarity(ra.astype(int), rb.astype(int), np.array([2000.0]), np.array([2000.0]))
    assert abs(got[0] - 1500 / 2500) < 0.1


def test_bands_and_likelihood_together_miss_few_pairs_at_the_threshold():
    n = near_dedup.REGISTERS
    differ = np.tri(n, n, 0, int)[:, ::-1]  # row i: i + 1 registers differ, half of them each way
    differ[:, 1::2] *= -1
    got = likely_similarity(differ, np.zeros((n, n), int), np.full(n, 500.0), np.full(n, 500.0))
    passed = int((got >= near_dedup._least(80)).sum())  # so many registers may differ
    cut = sum(comb(n, s) * 0.8**s * 0.2 ** (n - s) for s in range(n - passed))
    bands = (1 - 0.8**near_dedup.BAND) ** near_dedup.BANDS
    assert cut < 2e-6 and cut + bands < 1.4e-5


def test_components_of_chains(spark):
    links = spark.createDataFrame([(i, i + 1) for i in range(1, 40)] + [(50, 60), (60, 70)], "a long, b long")
    labels = {r.node: r.component for r in components(links).collect()}
    assert set(labels[i] for i in range(1, 41)) == {1} and labels[70] == 50
    more = components(links.union(spark.createDataFrame([(40, 70), (80, 90)], "a long, b long")))
    assert {r.node: r.component for r in more.collect()} == {**{i: 1 for i in [*range(1, 41), 50, 60, 70]}, 80: 80, 90: 80}


def fill_targets(sizes):
    names = sorted((s for s in sizes if s is not None)) + ([None] if None in sizes else [])
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(names)}
    target, open_, left = {}, set(names), 1.5 * sum(sizes.values())
    while open_:
        w = sum(weight[s] for s in open_)
        over = {s for s in open_ if left * weight[s] / w >= 2 * sizes[s]}
        if not over:
            return target | {s: left * weight[s] / w for s in open_}
        for s in over:
            target[s] = 2.0 * sizes[s]
        left -= sum(target[s] for s in over)
        open_ -= over
    return target


def test_mixing_targets_and_copies(spark):
    r = random.Random(2)
    rows = [(i, " ".join(["w"] * r.randint(0, 40)), r.choice(["a", "b", "c", "d", None, "e"])) for i in range(900)] + [(1000, None, "a"), (None, "x y", "b"), (1001, "", "empty")]
    got = mixing.mixing_report(docs(spark, rows)).collect()
    assert len(got) == len(rows)
    sizes, source = defaultdict(int), {i: s for i, _, s in rows}
    for i, t, s in rows:
        sizes[s] += len((t or "").split())
    want, taken = fill_targets(sizes), defaultdict(int)
    for x in got:
        s = source[x.doc_id]
        assert x.source_size == sizes[s] and abs(x.target - want[s]) < 1e-6 and 0 <= x.taken <= 2 * x.size
        taken[s] += x.taken
    assert all(abs(taken[s] - want[s]) <= 0.03 * want[s] + 3 for s in want)
    mixed = mixing.mix_documents(docs(spark, rows))
    assert mixed.columns == ["doc_id", "text", "source", "size"]
    assert sum(len((x.text or "").split()) for x in mixed.collect()) == sum(taken.values())
    assert sorted(map(str, got)) == sorted(map(str, mixing.mixing_report(docs(spark, rows)).collect()))
    assert mixing.mixing_report(docs(spark, [])).count() == 0


def test_archive_round_trip(spark):
    html = [None, "", "<p>é</p>", "<p>é</p>", "a\r\n\r\nWARC/1.1\r\nx", "x" * 200_000]
    rows = [(i, None if i == 2 else f"http://e/{i} b", h) for i, h in enumerate(html)] + [(None, "u", "<p>é</p>"), (7, "u", "only"), (7, "u", "only")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    got = warc.archive_round_trip(pages).collect()
    assert len(got) == len(rows)
    first = {}
    for i, _, h in sorted(rows, key=lambda r: (r[0] is None, r[0] or 0)):
        first.setdefault(h or "", i)
    want = []
    for i, _, h in rows:
        b, ref = (h or "").encode(), first[h or ""]
        revisit = i != ref
        want.append((str(i), len(b), base64.b32encode(hashlib.sha1(b).digest()).decode(), "revisit" if revisit else "response", str(ref if revisit else None)))
    assert sorted((str(x.page_id), x.payload_bytes, x.payload_digest, x.record_type, str(x.refers_to)) for x in got) == sorted(want)


def test_salvage_recovers_after_damage():
    records = [warc.build(i, f"http://e/{i}", f"payload {i} ".encode() * 50) for i in range(6)]
    members = [warc.member(r) for r in records]
    data = bytearray(b"".join(members))
    begin = len(members[0]) + len(members[1])
    data[begin + 30 : begin + 40] = b"\0" * 10  # in the third member
    got = list(warc.salvage(bytes(data)))
    assert [int(x.headers["x-page-id"]) for x in got if isinstance(x, warc.Record)] == [0, 1, 3, 4, 5]
    gap = next(x for x in got if isinstance(x, warc.Gap))
    assert (gap.offset, gap.length) == (begin, len(members[2]))
    cut = b"".join(members)[:-7]
    assert [type(x).__name__ for x in warc.salvage(cut)] == ["Record"] * 5 + ["Gap"]
    plain = records[0] + b"garbage" + records[1].replace(b"payload 1", b"payload X", 1) + records[2]
    got = list(warc.salvage(plain))
    assert [int(x.headers["x-page-id"]) for x in got if isinstance(x, warc.Record)] == [0, 2]
    assert sum(x.length for x in got if isinstance(x, warc.Gap)) == len(records[1]) + 7
    assert list(warc.salvage(b"")) == []


def test_salvage_reads_members_of_several_records():
    records = [warc.build(i, f"http://e/{i}", f"payload {i} ".encode() * 50) for i in range(5)]
    ids = lambda data: [int(x.headers["x-page-id"]) if isinstance(x, warc.Record) else (x.offset, x.length) for x in warc.salvage(data)]
    assert ids(warc.member(b"".join(records))) == [0, 1, 2, 3, 4]
    bad = records[2].replace(b"payload 2", b"payload X", 1)
    first = warc.member(records[0])
    assert ids(first + warc.member(records[1] + bad + records[3]) + warc.member(records[4])) == [0, 1, (len(first), len(bad)), 3, 4]
    assert ids(warc.member(records[0] + b"tail")) == [0, (0, 4)]
    assert ids(first + warc.member(bad + b"tail") + warc.member(records[4]))[::2] == [0, 4]


def brute(vectors, queries, k):
    out = {}
    for q, x in queries:
        scored = sorted((-(np.dot(x, y) / (np.linalg.norm(x) * np.linalg.norm(y))), v) for v, y in vectors if v != q)
        out[q] = [v for _, v in scored[:k]]
    return out


def test_neighbours_exact_at_factor_one(spark):
    r = np.random.default_rng(4)
    x = r.normal(size=(600, 16)).astype(np.float32)
    x[100:160] = x[7]  # one vector many times
    rows = [(i, [float(c) for c in v]) for i, v in enumerate(x)] + [(900, None), (901, [0.0] * 16), (902, [float("nan")] * 16), (903, [None] * 16), (None, [1.0] * 16)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = defaultdict(list)
    for row in vptree.nearest(df, df.where("vec_id % 50 = 0"), factor=1.0, shard_rows=150, block=5).orderBy("query_id", "rank").collect():
        got[row.query_id].append(row.vec_id)
    wide = x.astype(np.float64)
    assert dict(got) == brute(list(enumerate(wide)), [(i, wide[i]) for i in range(0, 600, 50)], 5)
    few = spark.createDataFrame([(0, [1.0, 0.0]), (1, [0.0, 2.0])], "vec_id long, embedding array<float>")
    assert [tuple(z) for z in vptree.nearest(few, few.where("vec_id = 0")).collect()] == [(0, 1, 1, 0.0)]
    assert vptree.nearest(df.limit(0), df.limit(0)).count() == 0


def test_recall_of_the_default_factor(spark):
    df = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet")
    rows = [(r.vec_id, np.array(r.embedding, float)) for r in df.collect()]
    want = brute(rows, [x for x in rows if x[0] % 50 == 0], 5)
    got = defaultdict(set)
    for r in vptree.nearest(df, df.where("vec_id % 50 = 0")).collect():
        got[r.query_id].add(r.vec_id)
    assert np.mean([len(got[q] & set(v)) / 5 for q, v in want.items()]) >= 0.9


def test_packing_is_an_exact_round_trip(spark):
    from tokenizers import Tokenizer

    r = random.Random(5)
    texts = [None, "", " ", "İstanbul ΣΑΣ é don't <|endoftext|> x<|startoftext|>y <|ENDOFTEXT|>", "naïve, co-op. A.B., ...,", "word " * 3000]
    texts += [" ".join(r.choice(["Alpha", "beta,", "gamma.", "delta9", "ñandú"]) + str(r.randrange(50)) for _ in range(r.randint(1, 400))) for _ in range(60)]
    rows = [(i, t, r.choice(["a", "b", None])) for i, t in enumerate(texts)] + [(7, texts[7], "a")]
    got = packing.pack(docs(spark, rows), window=256, shard_windows=4).collect()
    tool = Tokenizer.from_file(packing.vocabulary_path())
    ids = {i: np.array([*tool.encode(t or "", add_special_tokens=False).ids, 2], "<u4") for i, t, _ in rows}
    seen, sequences = defaultdict(int), defaultdict(list)
    for p in got:
        part = ids[p.doc_id][p.start : p.start + p.length]
        assert p.doc_tokens == len(ids[p.doc_id]) and len(part) == p.length and zlib.crc32(part.tobytes()) == p.ids_crc32
        sequences[p.sequence_id].append((p.offset, p.length))
        for k in range(p.start, p.start + p.length):
            seen[p.doc_id, k] += 1
    times = {i: sum(j == i for j, _, _ in rows) for i in ids}
    assert seen == {(i, k): times[i] for i in ids for k in range(len(ids[i]))}
    for pieces in sequences.values():
        pieces.sort()
        total = sum(n for _, n in pieces)
        assert [o for o, _ in pieces] == [sum(n for _, n in pieces[:k]) for k in range(len(pieces))]
        assert total == 256 or total & (total - 1) == 0
    assert packing.pack(docs(spark, [])).count() == 0


def test_deficits_carry_across_windows():
    queues = {"a": [(("a", i), 70) for i in range(60)], "b": [(("b", i), 50) for i in range(28)]}
    total = {s: sum(n for _, n in q) for s, q in queues.items()}
    share, taken, got = total["a"] / sum(total.values()), 0, list(packing.fill(queues, {s: x / sum(total.values()) for s, x in total.items()}, {"a": 0.0, "b": 0.0}, 256))
    for w in range(20):
        taken += sum(n for s, _, tag, _, n in got if s == w and tag[0] == "a")
        assert abs(taken - share * 256 * (w + 1)) <= 71


def test_packing_fills_windows_to_given_weights(spark):
    rows = [(i, " ".join(words(i, 400)), "abc"[i % 3]) for i in range(120)]
    got = packing.pack(docs(spark, rows), shard_windows=4, weights={"a": 3, "b": 1}).collect()
    held = defaultdict(lambda: defaultdict(int))
    for x in got:
        held[x.sequence_id][x.source] += x.length
    first = [h for s, h in sorted(held.items()) if s % packing.STRIDE == 0 and sum(h.values()) == 4096]
    assert first and all(abs(h["a"] - 3072) <= 1500 and h["a"] > 2 * h["b"] and not h["c"] for h in first)
    plain = packing.pack(docs(spark, rows), shard_windows=4).collect()
    assert sum(x.length for x in got) == sum(x.length for x in plain)


def test_neighbours_of_an_id_with_several_vectors(spark):
    rows = [(0, [1.0, 0.0]), (0, [0.0, 1.0]), (1, [1.0, 0.1]), (2, [0.1, 1.0]), (2, [0.1, 1.0])]
    df = spark.createDataFrame([(i, v, "x") for i, v in rows], "vec_id long, embedding array<double>, score string")
    got = [(x.query_id, x["rank"], x.vec_id) for x in vptree.nearest(df, df.where("vec_id = 0"), factor=1.0).collect()]
    assert sorted(got) == [(0, 1, 1), (0, 1, 2), (0, 2, 1), (0, 2, 2)]


def test_archives_log_spans_and_lost_records(spark, tmp_path):
    good = [warc.build(i, "http://e/", b"payload %d" % i) for i in range(3)]
    false = warc.build(7, "http://e/", b"x" * 2000).replace(b"WARC-Payload-Digest: sha1:", b"WARC-Payload-Digest: sha1:Q", 1)
    data = [warc.member(r) for r in (good[0], false, good[1], good[2])]
    (tmp_path / "a.warc.gz").write_bytes(b"".join(data))
    manifest = spark.createDataFrame([("a.warc.gz", 4, 0)], warc.MANIFEST)
    read = warc.read_archives(manifest, str(tmp_path)).cache()
    assert [tuple(x) for x in warc.quarantined(read).collect()] == [("a.warc.gz", len(data[0]), len(data[1]), "payload digest does not fit")]
    assert [tuple(x) for x in warc.lost_records(manifest, read).collect()] == [("a.warc.gz", 4, 3)]
    assert sorted(x.page_id for x in read.where("reason is null").collect()) == [0, 1, 2]
    pages = spark.createDataFrame([], "page_id long, url string, html string, payload_digest string")
    assert warc.archive_round_trip(pages).count() == 0
