"""License, secret and quality rules, and decontamination, against brute force and on odd rows."""

import hashlib
import re
from collections import Counter

import pytest
from pyspark.sql import functions as F

from terrain.llm import decontaminate, license_scan, quality_rules, secret_scan

LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def plain_words(text):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (text or "").translate(LOWER))


def license_base(text):
    words, starts, labels = plain_words(text), [], set()
    for phrase, label in license_scan.PHRASES:
        p = phrase.split()
        for i in range(len(words) - len(p) + 1):
            if words[i : i + len(p)] == p:
                starts.append(i)
                labels.add(label)
    return len(words), len(starts), min(starts, default=None), max(starts, default=None), ",".join(sorted(labels))


def test_license_base(docs, texts):
    rows = license_scan.license_scan(docs).collect()
    assert len(rows) == len(texts)
    for r in rows:
        assert license_base(texts[r.doc_id]) == (r.n_words, r.n_base, r.first_word, r.last_word, r.base_labels)
        assert set(filter(None, r.base_labels.split(","))) <= set(filter(None, r.labels.split(",")))


def test_license_span_with_words_left_out(spark):
    text = license_scan.TEMPLATES[0][1].split()
    cut = " ".join(text[:20] + ["indeed"] + text[20:40] + text[41:])
    half = " ".join(text[: len(text) // 3])
    df = spark.createDataFrame([(1, cut), (2, half), (3, "cc by nc cc by nc")], "doc_id long, text string")
    got = {r.doc_id: r for r in license_scan.license_scan(df).collect()}
    assert got[1].labels == "mit" and 0.7 <= got[1].score < 1
    assert got[2].labels == "" and got[2].score == 0
    assert (got[3].n_base, got[3].first_word, got[3].last_word) == (2, 0, 3)


def test_license_odd(odd, none):
    rows = license_scan.license_scan(odd).collect()
    assert Counter(r.doc_id for r in rows) == Counter(r.doc_id for r in odd.collect())
    assert {r.n_words for r in rows if r.doc_id in (1, 2)} == {0}
    assert [r.base_labels for r in rows if r.doc_id == 5] == ["mit"]
    assert license_scan.license_scan(none).collect() == []


def secret_base(text):
    text, spans = text or "", []
    for m in re.finditer(r"""(?:(?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", text, re.ASCII):
        spans += [(m.start(), 0, m.end())] if len(m[1]) >= 8 else []
    spans += [(m.start(), 1, m.end()) for m in re.finditer(r"AKIA[A-Z0-9]+", text) if len(m[0]) >= 16]
    spans += [(m.start(), 2, m.end()) for m in re.finditer(r"[0-9a-f]+", text) if len(m[0]) >= 32]
    return sorted(spans)


def test_secret_base(docs, texts, odd, spark):
    tricky = ["token=token=abcdefgh", "secret: password: abcdefghij", "token: secret: abcdefghij", "API_KEY='0123456789'", "AKIAAKIA AKIA" + "A" * 12, "🙂 passwd: " + "x" * 8, "f" * 31 + " " + "e" * 32, "Token  abc", "apikey:=short"]
    more = spark.createDataFrame(list(enumerate(tricky, 10**6)), "doc_id long, text string")
    all_texts = texts | dict(enumerate(tricky, 10**6))
    for r in secret_scan.secret_scan(docs.select("doc_id", "text").union(more)).collect():
        spans = secret_base(all_texts[r.doc_id])
        named = [f"{secret_scan.KINDS[k]}:{s}:{e}" for s, k, e in spans]
        assert r.base_sha256 == hashlib.sha256(",".join(named).encode()).hexdigest()
        assert (r.n_assign, r.n_access, r.n_hex) == tuple(sum(k == j for _, k, _ in spans) for j in range(3))
        assert set(named) <= set(r.spans.split(","))
    rows = secret_scan.secret_scan(odd).collect()
    assert len(rows) == odd.count()
    assert [r.spans for r in rows if r.doc_id in (1, 2)] == ["", ""]


def test_entropy_windows(spark):
    cases = ["x " + "aGk7Qz9PbX2mVt4LwR8sYc1N" + " y", "thisisjustaverylongwordofletters", "123e4567-e89b-12d3-a456-426614174000", "a" * 40, "1234567890123456789012345"]
    df = spark.createDataFrame(list(enumerate(cases)), "doc_id long, text string")
    got = {r.doc_id: r.spans for r in secret_scan.secret_scan(df).collect()}
    assert got[0] == "entropy64:2:26"
    assert not any("entropy" in got[i] for i in (1, 2, 3, 4))


def entropy_spans(text):
    """All dense windows of all candidate strings, each window counted anew; and whether one lies on the bound itself."""
    import math

    out, on_bound = [], False
    allowed = "(?:" + "|".join(secret_scan.ALLOWED) + ")"
    for kind, pattern, _, window, least in secret_scan.CLASSES:
        for m in re.finditer(pattern, text):
            s = m[0]
            if re.search(secret_scan.RULES, s) or len(s) <= secret_scan.ALLOWED_LENGTH and re.fullmatch(allowed, s):
                continue
            runs = []
            for i in range(len(s) - window + 1):
                entropy = -sum(n / window * math.log2(n / window) for n in Counter(s[i : i + window]).values())
                on_bound |= abs(entropy - least) < 1e-9
                if entropy >= least:
                    if runs and i <= runs[-1][1]:
                        runs[-1][1] = i + window
                    else:
                        runs.append([i, i + window])
            out += [(m.start() + a, secret_scan.KINDS.index(kind), m.start() + b) for a, b in runs]
    return out, on_bound


def test_secret_spans_by_loops(spark, texts, odd):
    """Every span of whole texts, the method's own ones too; texts with data from prose, tokens and look-alikes put together."""
    import random

    rnd = random.Random(3)
    alphabet = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_=-"
    token = lambda chars: "".join(rnd.choice(chars) for _ in range(rnd.randint(15, 70)))
    made = {-i: " ".join(rnd.choice((token(alphabet), token("0123456789abcdef"), "a-plain/word_or2", "ünï🙂", "x" * 30, token("abc"), token(alphabet[:52]), "password=" + token(alphabet))) for _ in range(30)) for i in range(1, 40)}
    all_texts = texts | made
    df = spark.createDataFrame(list(all_texts.items()), "doc_id long, text string").repartition(8)
    compared = own = 0
    for r in secret_scan.secret_scan(df).collect():
        more, on_bound = entropy_spans(all_texts[r.doc_id])
        if not on_bound:
            named = [f"{secret_scan.KINDS[k]}:{s}:{e}" for s, k, e in sorted(secret_base(all_texts[r.doc_id]) + more)]
            assert r.spans == ",".join(named)
            compared, own = compared + 1, own + len(more)
    assert compared > 0.9 * len(all_texts) and own > 100


def test_entropy_allow_list(spark):
    """Words are let off whatever parts them; letters that change their case at random, and very long strings, are judged by entropy."""
    words = ["getElementByIdFromTheDocument", "a_rather_long_name-of/some_file_path", "HTTPServerConnectionTimeoutError", "=" * 400, "0123456789" * 30, "src/main/Java8/parser2_utils/Reader"]
    secret = ["sk_live_" + "qXvZrTjWkPyHnBfLgDmScAeUoIq", "aQzXsWcDeRfVtGbYhNuJmKiOlPqAwSxEdCrFvTgBy"]
    long = ["/".join(["ab"] * 60_000), "".join(f"{i * 7919 % 1000003:x}Q" for i in range(20_000))]
    rows = [(i, f"see {w} there") for i, w in enumerate(words + secret + long)]
    got = {r.doc_id: r.spans for r in secret_scan.secret_scan(spark.createDataFrame(rows, "doc_id int, text string")).collect()}
    assert [i for i in range(len(words + secret)) if "entropy" in got[i]] == [len(words), len(words) + 1]
    assert "entropy64" in got[len(rows) - 1]


def test_places_of_many_matches(spark):
    """More matches than one block, and exactly one or two blocks."""
    texts = ["".join(f" {'x' * (i % 7)}AKIA{'B' * (12 + i % 5)}🙂" for i in range(n)) for n in (1, 255, 256, 257, 512, 1500)]
    df = spark.createDataFrame(list(enumerate(texts)), "i int, t string").select("i", secret_scan.places(F.col("t"), secret_scan.ACCESS).alias("p"))
    for r in df.collect():
        assert [(x.s, x.e, x.m) for x in r.p] == [(m.start(), m.end(), m[0]) for m in re.finditer(secret_scan.ACCESS, texts[r.i])]


def test_entropy_by_counting(spark):
    """The sliding sums equal entropies counted anew in each window."""
    import math
    import random

    random.seed(5)
    kind, _, alphabet, window, least = secret_scan.CLASSES[1]
    strings = ["".join(random.choice("abcdefghijKLMN0123"[: random.randint(6, 18)]) for _ in range(random.randint(20, 90))) for _ in range(30)]
    df = spark.createDataFrame(list(enumerate(strings)), "i int, s string").select("i", secret_scan.dense_windows(F.col("s"), alphabet, window, least).alias("d"))
    for r in df.collect():
        s, want = strings[r.i], []
        for a in range(len(s) - window + 1):
            counts = Counter(s[a : a + window]).values()
            if math.log2(window) - sum(c * math.log2(c) for c in counts) / window >= least - 1e-12:
                if want and a <= want[-1][1]:
                    want[-1][1] = a + window
                else:
                    want.append([a, a + window])
        assert [[x.s, x.e] for x in r.d] == want


def quality_base(text):
    text = text or ""
    words = [w for w in re.split(r"[\x20\x09-\x0D]+", text) if w]
    windows = [tuple(words[i : i + 5]) for i in range(len(words) - 4)]
    counts, covered = Counter(windows), set()
    for i, w in enumerate(windows):
        if counts[w] > 1:
            covered |= set(range(i, i + 5))
    lines = [x for x in text.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    n, repeats = len(words), len(covered)
    return n, sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text)), len(lines) - len(set(lines)), repeats, n < 10 or 100 * repeats > 20 * n


@pytest.mark.parametrize("which", ["docs", "odd"])
def test_quality_base(which, request):
    df = request.getfixturevalue(which)
    want = Counter((r.doc_id, *quality_base(r.text)) for r in df.collect())
    rows = quality_rules.quality_rules(df).collect()
    assert Counter((r.doc_id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) for r in rows) == want
    assert not any(r.kept and r.base_failed for r in rows)


def test_quality_posterior(docs, labels, none):
    got = {r.doc_id: r.kept for r in quality_rules.quality_rules(docs).collect()}
    known = [(got[r.doc_id], r.quality) for r in labels.collect()]
    good = [k for k, q in known if q == 1]
    assert sum(good) / len(good) > 0.93
    assert not any(k for k, q in known if q == 0)
    assert quality_rules.quality_rules(none).collect() == []


def shingles(text):
    w = plain_words(text)
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()


def contained(docs_rows, items):
    out = Counter()
    for i, t in docs_rows:
        d = shingles(t)
        for j, u in items:
            s = shingles(u)
            if s and 5 * len(s & d) >= 4 * len(s):
                out[i, j, len(s), len(s & d)] = 1
    return out


def test_decontamination(docs, benchmark, texts):
    rows = decontaminate.decontaminate(docs, benchmark).collect()
    assert Counter((r.doc_id, r.item_id, r.n_item, r.n_shared) for r in rows) == contained(texts.items(), [(r.item_id, r.text) for r in benchmark.collect()])


def test_containment_at_the_threshold(spark):
    """Items of every size from 1 to 60 words, with as many words changed as may be, and one more."""
    rows, items = [], []
    for n in range(1, 61):
        words = [f"w{n}x{i}" for i in range(n)]
        items.append((n, " ".join(words)))
        for cut in range(0, max(1, n // 3)):
            rows.append((1000 * n + cut, "before that " + " ".join(words[: n - cut]) + " and after " + "filler " * 50))
    rows.append((None, items[20][1]))
    df, it = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    got = Counter((r.doc_id, r.item_id, r.n_item, r.n_shared) for r in decontaminate.decontaminate(df, it).collect())
    assert got == contained(rows, items)


def test_decontamination_odd(odd, none, benchmark, spark):
    items = spark.createDataFrame([(1, None), (2, ""), (None, "with a few words more than before"), (7, "with a few words more than before")], "item_id long, text string")
    got = {(r.doc_id, r.item_id) for r in decontaminate.decontaminate(odd, items).collect()}
    assert got == {(3, None), (3, 7)}
    assert decontaminate.decontaminate(none, benchmark).collect() == [] == decontaminate.decontaminate(odd, benchmark.limit(0)).collect()
    left = decontaminate.without_items(odd, items)
    assert left.columns == odd.columns and left.count() == odd.count() - 1
