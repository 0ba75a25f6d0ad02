"""Tokens, similarity join, repeated strings and the pipeline, against brute force and on odd rows."""

import hashlib
import random
import re
from collections import Counter

import numpy as np
import pytest
from terrain import _tokenizer_assets
import tiktoken
from hypothesis import given, settings
from hypothesis import strategies as st

from terrain.llm import bwt, byte_bpe, graph, jaccard_join, suffix_dedup
from terrain.llm.hashing import CHUNK, Powers, distinct_sorted, shingles

LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
RANKS = byte_bpe.read_ranks(_tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"))
ENCODING = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=RANKS, special_tokens={})
sha = lambda b: hashlib.sha256(b).hexdigest()


@settings(max_examples=300, deadline=None)
@given(st.binary(min_size=1, max_size=200))
def test_merge(piece):
    assert byte_bpe.merge(piece, RANKS) == ENCODING._core_bpe.encode_single_piece(piece)


def test_merge_long():
    for piece in (b" " * 3000, b"a" * 5000, "né".encode() * 900):
        assert byte_bpe.merge(piece, RANKS) == ENCODING._core_bpe.encode_single_piece(piece)


@pytest.mark.parametrize("block", [byte_bpe.BLOCK, 2000])
def test_bpe(docs, odd, none, monkeypatch, block):
    monkeypatch.setattr(byte_bpe, "BLOCK", block)
    for df in (docs, odd):
        want = Counter()
        for r in df.collect():
            ids = ENCODING.encode_ordinary(r.text or "")
            want[r.doc_id, len(ids), sha(",".join(map(str, ids)).encode()), sha((r.text or "").encode())] += 1
        assert Counter(map(tuple, byte_bpe.byte_bpe(df).collect())) == want
    assert byte_bpe.byte_bpe(none).collect() == []


def test_bpe_full(odd):
    for r in byte_bpe.byte_bpe(odd, full=True).collect():
        assert ENCODING.decode_bytes(r.ids) == bytes(r.decoded) and len(r.ids) == r.n_tokens


def word_sets(rows):
    out = {}
    for i, t in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", (t or "").translate(LOWER))
        out.setdefault(i, []).append(frozenset(tuple(w[k : k + 5]) for k in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else []))
    return out


def brute_components(rows, percent=80):
    sets = [(i, s) for i, many in word_sets(rows).items() for s in many if i is not None]
    parent = {i: i for i, _ in sets}

    def find(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for a, (i, x) in enumerate(sets):
        for j, y in sets[:a]:
            k = len(x & y)
            if k and 100 * k >= percent * (len(x) + len(y) - k):
                low, high = sorted((find(i), find(j)))
                parent[high] = low
    return {i: find(i) for i in parent}


def check_join(df):
    rows = [(r.doc_id, r.text) for r in df.collect()]
    label = brute_components(rows)
    want = Counter((i, len(s), label.get(i)) for i, many in word_sets(rows).items() for s in many)
    assert Counter(map(tuple, jaccard_join.jaccard_join(df).collect())) == want


def test_join(docs, odd, none):
    check_join(docs.select("doc_id", "text"))
    check_join(odd)
    assert jaccard_join.jaccard_join(none).collect() == []


def near_copies(seed=2):
    """Families whose members lie just above and below the threshold, a passage that all share, and copies."""
    random.seed(seed)
    word = lambda: "".join(random.choice("abcdefgh") for _ in range(5))
    passage = [word() for _ in range(40)]
    rows = []
    for family in range(6):
        base = [word() for _ in range(random.choice((30, 90, 160)))]
        for _ in range(30):
            own = list(base)
            for _ in range(random.randint(0, len(own) // 25)):
                own[random.randrange(len(own))] = word()
            at = random.randrange(len(own))
            rows.append((len(rows), " ".join(own[:at] + passage + own[at:] if random.random() < 0.7 else own)))
    return rows + [(len(rows) + i, rows[3][1]) for i in range(20)]


@pytest.mark.parametrize("hot", [4, 48])
def test_join_near_the_threshold(spark, monkeypatch, hot):
    monkeypatch.setattr(jaccard_join, "HOT", hot)
    monkeypatch.setattr(jaccard_join, "PART", 500)
    check_join(spark.createDataFrame(near_copies(), "doc_id long, text string").repartition(7))


def test_join_keeps_links_of_null_and_repeated_ids(spark):
    """A copy without an id takes no prefix from the one with an id; an id with two texts is compared by both."""
    random.seed(5)
    x, y = (" ".join("".join(random.choice("abcdefgh") for _ in range(6)) for _ in range(60)) for _ in range(2))
    near = lambda t: t.rsplit(" ", 2)[0]
    for rows, want in (
        ([(None, x), (7, x), (9, near(x))], {7: 7, 9: 7, None: None}),
        ([(3, x), (5, x), (5, y), (9, near(y))], {3: 3, 5: 3, 9: 3}),
        ([(None, y), (3, x), (5, near(x)), (5, y), (9, near(y)), (11, y)], {None: None, 3: 3, 5: 3, 9: 3, 11: 3}),
    ):
        df = spark.createDataFrame(rows, "doc_id long, text string").coalesce(1)
        check_join(df)
        assert {r.doc_id: r.component_id for r in jaccard_join.jaccard_join(df).collect()} == want


@pytest.mark.parametrize("hot", [4, 48])
def test_join_of_repeated_ids_near_the_threshold(spark, monkeypatch, hot):
    """The families under ids that each stand for several of their texts, some without an id."""
    monkeypatch.setattr(jaccard_join, "HOT", hot)
    monkeypatch.setattr(jaccard_join, "PART", 500)
    rows = [(None if i % 9 == 0 else i if i % 4 else i // 40, t) for i, t in near_copies(3)]
    check_join(spark.createDataFrame(rows, "doc_id long, text string").repartition(3))


def test_join_inside_of_groups(spark, monkeypatch):
    """Documents of equal prefixes and size, some linked with others of their group but not with its first."""
    width = jaccard_join.Powers()
    names = lambda t: jaccard_join.distinct_sorted(*jaccard_join.shingles(np.frombuffer(t.encode(), np.uint8), np.array([0, len(t)]), width))[0]
    random.seed(4)
    word = lambda: "".join(random.choice("abcdefgh") for _ in range(6))
    groups = []
    while len(groups) < 6:  # texts whose last words change nothing in the prefix, by trial
        base = [word() for _ in range(14)]
        size = 10
        kept = {}
        for _ in range(3000):
            own = base[:-3] + [word() for _ in range(3)]
            h = names(" ".join(own))
            if len(h) == size:
                kept.setdefault(tuple(h[:3]), []).append(" ".join(own))
        groups += [v[:8] for v in kept.values() if len(v) > 5][:1]
    rows = [t for g in groups for t in g] + [g[0] + " " + word() for g in groups] + [groups[0][2]] * 4 + [g[2].rsplit(" ", 1)[0] + " " + word() for g in groups for _ in range(3)]
    df = spark.createDataFrame(list(enumerate(rows)), "doc_id long, text string").repartition(3)
    join = jaccard_join.JaccardJoin(df)
    assert join.grouped(join.ranked()).count() >= 6
    for percent in (80, 60, 50):
        sets = word_sets(enumerate(rows))
        label = brute_components(list(enumerate(rows)), percent)
        want = Counter((i, len(s), label[i]) for i, (s,) in sets.items())
        assert Counter(map(tuple, jaccard_join.jaccard_join(df, percent).collect())) == want


def test_one_of_each(odd):
    left = jaccard_join.one_of_each(odd)
    assert left.columns == odd.columns
    assert left.count() == odd.count()  # ids are repeated, but no row is another id's copy


def test_components_of_a_chain(spark):
    edges = [(i, i + 1) for i in range(40)] + [(100, 103), (103, 101), (7, 7)]
    got = dict(map(tuple, graph.components(spark.createDataFrame(edges, "a long, b long")).collect()))
    assert got == {i: 0 for i in range(41)} | {100: 100, 103: 100, 101: 100}
    assert graph.components(spark.createDataFrame([], "a long, b long")).collect() == []


def test_components_take_few_tasks(spark):
    """What a round writes is read by few tasks, however many partitions wrote it, and only the result's table stays."""
    held = {"spark.sql.shuffle.partitions": "64", "spark.sql.adaptive.coalescePartitions.enabled": "false"}
    before = {k: spark.conf.get(k) for k in held}
    edges = spark.createDataFrame([(i, i + 1) for i in range(40)], "a long, b long")
    context = spark.sparkContext
    tracker = context.statusTracker()
    try:
        for k, v in held.items():
            spark.conf.set(k, v)
        context.setJobGroup("few tasks", "")
        label = graph.components(edges)
        assert {r.component for r in label.collect()} == {0}
    finally:
        context.setLocalProperty("spark.jobGroup.id", None)
        for k, v in before.items():
            spark.conf.set(k, v)
    stages = [tracker.getStageInfo(s) for j in tracker.getJobIdsForGroup("few tasks") for s in tracker.getJobInfo(j).stageIds]
    assert sum(s.numCompletedTasks for s in stages if s) < 4000
    assert len({f.rsplit("/", 1)[0] for f in label.inputFiles()}) == 1


@settings(max_examples=60, deadline=None)
@given(st.lists(st.text(alphabet="aAbé \t\n\x0b🙂", max_size=40), max_size=8))
def test_shingle_sets(texts):
    """Batched hashes name the same windows as Python's own words do."""
    raw = [t.encode() for t in texts]
    offsets = np.concatenate([[0], np.cumsum([len(b) for b in raw])]).astype(np.int64)
    h, first = distinct_sorted(*shingles(np.frombuffer(b"".join(raw), np.uint8), offsets, Powers()))
    names = {}
    for i, t in enumerate(texts):
        own = word_sets([(0, t)])[0][0]
        assert first[i + 1] - first[i] == len(own)
        names.setdefault(own, set()).add(tuple(h[first[i] : first[i + 1]]))
    assert all(len(v) == 1 for v in names.values())
    assert CHUNK > 0


@settings(max_examples=40, deadline=None)
@given(st.integers(1, 60), st.integers(1, 9), st.integers(1, 20), st.randoms(use_true_random=False))
def test_merged_transforms(n, length, shard, rnd):
    x = np.array([[rnd.randint(0, 2) for _ in range(length)] for _ in range(n)], np.uint8)
    merged = bwt.merge_all([bwt.Transform.of(x[i : i + shard], np.arange(i, min(n, i + shard))) for i in range(0, n, shard)])
    assert [bytes(x[i]) for i in merged.order] == sorted(map(bytes, x))
    assert np.array_equal(merged.columns, bwt.Transform.of(x, np.arange(n)).columns)
    for depth in range(length + 1):
        of = merged.classes(depth)
        assert all((of[i] == of[j]) == (bytes(x[i][:depth]) == bytes(x[j][:depth])) for i in range(n) for j in range(i))


def brute_removed(texts):
    counts = Counter()
    for t in texts:
        b = (t or "").encode()
        counts.update(sha(b[i : i + 400]) for i in range(len(b) - 399))
    out = []
    for t in texts:
        b = (t or "").encode()
        marks = np.zeros(len(b) + 1, int)
        for i in range(len(b) - 399):
            if counts[sha(b[i : i + 400])] > 1:
                marks[i] += 1
                marks[i + 400] -= 1
        covered = np.cumsum(marks[:-1]) > 0
        starts = np.diff(np.concatenate([[0], covered.astype(int)])) == 1
        out.append((len(b), int(covered.sum()), int(starts.sum()), sha(bytes(np.frombuffer(b, np.uint8)[~covered])) if b else sha(b"")))
    return out


@pytest.mark.parametrize(("shard", "hot"), [(6, 1000), (8192, 1000), (8192, 3), (8192, 0)])
def test_repeats(spark, monkeypatch, shard, hot):
    monkeypatch.setattr(suffix_dedup, "SHARD", shard)
    monkeypatch.setattr(suffix_dedup, "HOT", hot)
    random.seed(3)
    base = "".join(random.choice("abcdé \n🙂") for _ in range(2500))
    texts = [base, base, base[:1500], base[700:1101], "x" * 900, "x" * 401, "ab" * 700, base[:399], "", None, "y" + base[100:499] + "z", base[100:500], "q" + base[200:620] + "r" + base[300:900], "x" * 400, "no repeat here"]
    for _ in range(25):
        own = list(base)
        for _ in range(random.randint(1, 9)):
            own[random.randrange(len(own))] = random.choice("XYZ")
        texts.append("".join(own))
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(5)
    got = {r.doc_id: r for r in suffix_dedup.suffix_dedup(df, full=True).collect()}
    assert {i: tuple(r)[1:5] for i, r in got.items()} == dict(enumerate(brute_removed(texts)))
    assert all(sha(bytes(r.kept)) == r.kept_sha256 and bytes(r.kept).decode("utf-8", "replace") == r.text for r in got.values())


def test_passages_around_the_length(spark):
    """One passage just above and just below 400 bytes in many documents with other surroundings, some more than once, and near copies of it."""
    random.seed(8)
    noise = lambda n: "".join(random.choice("abcdefghijklmnop ") for _ in range(n))
    passage, short = noise(460), noise(399)
    texts = [noise(random.randint(0, 300)) + random.choice((passage, short, passage[: random.randint(380, 460)], passage[:200] + "#" + passage[201:], passage + passage)) + noise(random.randint(0, 300)) for _ in range(300)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(6)
    got = {r.doc_id: tuple(r)[1:] for r in suffix_dedup.suffix_dedup(df).collect()}
    assert got == dict(enumerate(brute_removed(texts)))


def test_repeats_on_tables(docs, odd, none):
    for df in (docs, odd):
        rows = df.select("doc_id", "text").collect()
        want = Counter((r.doc_id, *w) for r, w in zip(rows, brute_removed([r.text for r in rows]), strict=True))
        assert Counter(map(tuple, suffix_dedup.suffix_dedup(df).collect())) == want
    assert suffix_dedup.suffix_dedup(none).collect() == []


def test_pipeline(spark, docs, texts, labels, benchmark):
    import corpus_pipeline
    from terrain.llm import decontaminate, pii, quality_model
    from terrain.llm.queries import sites

    folder = "/root/testdata/sf0.001"
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality", "near_duplicates", "decontamination", "personal_data", "encoding"]
    kept = [r.doc_id for r in quality_model.quality_classifier(docs, labels, *sites(docs)).where("kept").collect()]
    label = brute_components([(i, texts[i]) for i in kept])
    kept = sorted(i for i in kept if label.get(i, i) == i)
    hit = {r.doc_id for r in decontaminate.decontaminate(docs.where(docs.doc_id.isin(kept)), benchmark).collect()}
    kept = [i for i in kept if i not in hit]
    found = pii.find(pii.train(), [texts[i] for i in kept])
    want = Counter()
    for i, (_, spans) in zip(kept, found, strict=True):
        text = pii.redacted(texts[i], spans)
        ids = ENCODING.encode_ordinary(text)
        want[i, len(ids), sha(",".join(map(str, ids)).encode()), sha(text.encode())] += 1
    assert Counter(map(tuple, corpus_pipeline.run(spark, folder).collect())) == want


def test_pipeline_stages_on_odd_rows(spark, odd):
    """Nulls, empty and long texts, repeated rows and ids, more columns: a stage drops rows or changes texts, and nothing else."""
    import corpus_pipeline

    rows = [r for r in odd.collect()]
    key = lambda r: (r.doc_id, r.text)
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, odd, "/root/testdata/sf0.001")
        got = out.collect()
        if name == "encoding":
            assert Counter(r.doc_id for r in got) == Counter(r.doc_id for r in rows)
            continue
        assert out.columns == odd.columns
        if name == "personal_data":
            assert Counter(r.doc_id for r in got) == Counter(r.doc_id for r in rows)
            assert all((r.text is None) == (r.doc_id == 1 or (r.doc_id is None and r.lang is None)) for r in got)
            assert all(r.n_chars == (None if r.text is None else len(r.text)) for r in got)
        else:
            assert not Counter(map(key, got)) - Counter(map(key, rows))
            assert name == "quality" or len(got) == len(rows)  # no row is another's copy under another id, none holds an item


def test_pipeline_stages_on_nothing(spark, none):
    import corpus_pipeline

    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, none, "/root/testdata/sf0.001")
        assert out.count() == 0
        assert out.columns == none.columns or name == "encoding"
