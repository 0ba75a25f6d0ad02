"""Quality classifier, toxicity and personal data: held-out accuracy, brute force for what is fixed, odd rows."""

import hashlib
import re
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from terrain.llm import pii, quality_model, toxicity
from terrain.llm.queries import sites


def test_quality_classifier(docs, labels):
    rows = quality_model.quality_classifier(docs, labels, *sites(docs)).collect()
    got = {r.doc_id: r.kept for r in rows}
    assert len(rows) == docs.count()
    assert np.mean([got[r.doc_id] == bool(r.quality) for r in labels.collect()]) > 0.97


def test_quality_held_out(spark):
    """On rows whose labels were not learned from."""
    folder = "/root/testdata/sf0.01"
    docs, labels = (spark.read.parquet(f"{folder}/{t}.parquet") for t in ("documents", "labels"))
    rest = toxicity.held_out(F.col("doc_id"))
    got = quality_model.quality_classifier(docs, labels.where(~rest), *sites(docs))
    rows = got.join(labels.where(rest), "doc_id").select("kept", "quality").collect()
    assert len(rows) > 50 and {r.quality for r in rows} == {0, 1}
    assert np.mean([r.kept == bool(r.quality) for r in rows]) > 0.95


def brute_rates(rows):
    """Host and path rates of (host, path, p), by loops over documents."""
    groups, hosts = {}, {}
    for h, q, p in rows:
        groups.setdefault((h, q), []).append(p)
        hosts.setdefault(h, []).append(p)
    n = len(rows)
    top = min(max(sum(p for *_, p in rows) / n, 1e-6), 1 - 1e-6)

    def weight(own, rate):
        size = sum(len(v) for v in own.values())
        between = sum(len(v) * (np.mean(v) - rate[k]) ** 2 for k, v in own.items()) / size
        mean = np.mean([rate[k] * (1 - rate[k]) for k in own])
        return min(10_000, max(5, mean / max(between - mean * len(own) / size, 1e-6)))

    w = weight(hosts, dict.fromkeys(hosts, top))
    host_rate = {h: (sum(v) + w * top) / (len(v) + w) for h, v in hosts.items()}
    w = weight(groups, {k: host_rate[k[0]] for k in groups})
    return top, host_rate, {k: (sum(v) + w * host_rate[k[0]]) / (len(v) + w) for k, v in groups.items()}


def test_quality_by_loops(docs, labels, odd):
    """Rates, combined odds and decisions from each document's evidence, on the table and on odd rows."""
    for df in (docs, odd):
        rows = quality_model.quality_classifier(df, labels, *sites(df)).collect()
        chance = lambda x: 1 / (1 + np.exp(-x))
        top, host, path = brute_rates([(r.host, r.path, chance(r.evidence)) for r in rows])
        odds = lambda x: np.log(x / (1 - x))
        for r in rows:
            assert r.host_rate == pytest.approx(host[r.host], rel=1e-9) and r.path_rate == pytest.approx(path[r.host, r.path], rel=1e-9)
            score = chance(r.evidence + 0.5 * (odds(path[r.host, r.path]) - odds(top)))
            assert r.score == pytest.approx(score, rel=1e-9) and r.kept == (r.score >= 0.5)
    by_id = {}
    for r in rows:
        by_id.setdefault(r.doc_id, []).append(r.evidence)
    assert by_id[1] == by_id[2]  # a null text is an empty one


def test_quality_evidence_by_loops(docs, labels):
    """The regression's features and log-odds, from counts made in Python."""
    model = quality_model.train(quality_model.measures(docs, "doc_id", "text"), labels)
    rows = {r.doc_id: r.evidence for r in quality_model.quality_classifier(docs, labels, *sites(docs)).select("doc_id", "evidence").collect()}
    for r in docs.select("doc_id", "text").collect():
        w = re.findall(r"[^\x20\x09-\x0D]+", r.text)
        lines = [x for x in r.text.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
        seen = Counter(tuple(w[i : i + 5]) for i in range(len(w) - 4))
        inside = {i + k for i in range(len(w) - 4) if seen[tuple(w[i : i + 5])] > 1 for k in range(5)}
        n, c = max(len(w), 1), max(sum(map(len, w)), 1)
        symbols = len(re.findall(r"[#*$%&|<>]", r.text))
        x = [np.log1p(len(w)) / 10, min(c / n / 10, 3), min(symbols / n, 2), symbols / c, (len(lines) - len(set(lines))) / max(len(lines), 1), len(inside) / n, sum(ch.isupper() for ch in r.text) / c, min(r.text.count("!") / n, 2), len(set(w)) / n]
        assert rows[r.doc_id] == pytest.approx(np.clip(model.bias + np.dot(model.weights, x), -12, 12), abs=1e-6)


def test_quality_shrinkage(spark):
    """A host's rate lies between its own share and the global rate, nearer to its own with more documents."""
    rows = [("big", "p", 0.9)] * 400 + [("small", "p", 0.1)] * 3 + [("mid", "a", 0.6)] * 100 + [("mid", "b", 0.95)] * 100
    got = {(r.host, r.path): r for r in quality_model.site_rates(spark.createDataFrame(rows, "host string, path string, p double")).collect()}
    glob = got["big", "p"].global_rate
    assert abs(got["big", "p"].host_rate - 0.9) < 0.02
    assert 0.1 < got["small", "p"].host_rate < glob
    assert abs(got["small", "p"].host_rate - 0.1) > abs(got["big", "p"].host_rate - 0.9)
    assert got["mid", "a"].path_rate < got["mid", "a"].host_rate < got["mid", "b"].path_rate


def test_quality_salted_join_is_the_same(docs, labels, monkeypatch):
    one = {r.doc_id: round(r.score, 9) for r in quality_model.quality_classifier(docs, labels, *sites(docs)).collect()}
    monkeypatch.setattr(quality_model, "BROADCAST_ROWS", 0)
    two = {r.doc_id: round(r.score, 9) for r in quality_model.quality_classifier(docs, labels, *sites(docs)).collect()}
    assert one == two


def test_quality_odd(odd, none, labels):
    rows = quality_model.quality_classifier(odd, labels, *sites(odd)).collect()
    assert len(rows) == odd.count()
    assert quality_model.quality_classifier(none, labels.limit(0), *sites(none)).collect() == []
    kept = quality_model.good_documents(odd, labels, *sites(odd))
    assert kept.columns == odd.columns and kept.count() == sum(r.kept for r in rows)


def test_split_url(spark):
    df = spark.createDataFrame([("https://Ex.org/a/b?c",), ("x.de/only",), ("http://h.com",), (None,)], "u string")
    got = [tuple(r) for r in df.select(*quality_model.split_url(F.col("u"))).collect()]
    assert got == [("ex.org", "a"), ("x.de", ""), ("h.com", ""), (None, None)]


def test_toxicity_contract(docs, labels, odd, none):
    rows = toxicity.toxicity(docs, labels).collect()
    assert len(rows) == docs.count()
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) and r.predicted == (r.score >= 0.5) and 0 <= r.score <= 1 for r in rows)
    assert len(toxicity.toxicity(odd, labels).collect()) == odd.count()
    assert toxicity.toxicity(none, labels.limit(0)).collect() == []
    # without labels of both kinds: the share
    assert [r.score for r in toxicity.toxicity(docs, labels.limit(0)).limit(1).collect()] == pytest.approx([1e-6])


def test_toxicity_by_loops(docs, labels, odd, monkeypatch):
    """Scores of a fixed model by loops over passages, words and n-grams, on the table and on odd rows."""
    model = toxicity.learn(docs, labels)

    def word(w):
        marked = f"<{w}>"
        parts = [marked] + [marked[i : i + k] for k in (3, 4, 5) for i in range(len(marked) - k + 1)]
        return np.mean([model.share[zlib.crc32(x.encode("utf-32-le", "surrogatepass")) % toxicity.BUCKETS] for x in parts])

    def score(text):
        values = [word(w) for w in re.findall(r"[^\W_]+", (text or "").lower())]
        starts = list(range(0, max(len(values) - 8, 0), 4)) + [max(len(values) - 8, 0)]
        worst = max(sum(values[s : s + 8]) / 8 for s in starts)
        return 1 / (1 + np.exp(-min(max(model.bias + worst, -30), 30)))

    monkeypatch.setattr(toxicity, "learn", lambda *a: model)
    for df in (docs, odd):
        got, want = {}, {}
        for r in toxicity.toxicity(df, labels).collect():
            got.setdefault(r.doc_id, []).append(r.score)
        for r in df.collect():
            want.setdefault(r.doc_id, []).append(score(r.text))
        assert got.keys() == want.keys() and all(sorted(got[k]) == pytest.approx(sorted(want[k]), abs=1e-9) for k in got)
    assert got[1] == got[2] == [pytest.approx(1 / (1 + np.exp(-model.bias)))]  # a null text is an empty one


def test_toxicity_accuracy(spark):
    """On the larger table, on rows whose labels were not learned from."""
    folder = "/root/testdata/sf0.1"
    docs, labels = (spark.read.parquet(f"{folder}/{t}.parquet") for t in ("documents", "labels"))
    rows = toxicity.toxicity(docs, labels).join(labels, "doc_id").where("held_out").collect()
    toxic, clean = [r.score for r in rows if r.toxic == 1], [r.score for r in rows if r.toxic == 0]
    # a fifth of these toxic texts hold only words that clean texts hold as well, or none at all
    assert np.mean(np.array(toxic) >= 0.5) > 0.65 and np.mean(np.array(clean) >= 0.5) < 0.02
    assert np.searchsorted(np.sort(clean), toxic).mean() / len(clean) > 0.93


def test_toxicity_learns_from_all_labels_of_the_sample(spark, monkeypatch):
    """More than 6 000 labelled rows that aren't held out: none of them is dropped below 8 000, and no more than 8 000 are used."""
    got = []
    monkeypatch.setattr(toxicity, "train", lambda texts, y: got.append((len(texts), len(y))))
    for n in (9_000, 12_000):
        docs = spark.range(n).selectExpr("id AS doc_id", "concat('text ', id) AS text")
        own = docs.selectExpr("doc_id", "cast(doc_id % 3 = 0 AS int) AS toxic")
        known = own.where(~toxicity.held_out(F.col("doc_id"))).count()
        assert known > 6_000
        toxicity.learn(docs, own)
        assert got.pop() == (min(known, 8_000),) * 2


def test_toxicity_shares_ngrams():
    texts = ["a plain and calm sentence about trees"] * 60 + ["you are such an horribleword for real"] * 60
    model = toxicity.train(texts, np.array([0.0] * 60 + [1.0] * 60))
    assert model.word("horiblewordd") > model.word("sentences") and model.word("horribleword") > 0


def brute_pii(t):
    out = []
    patterns = (r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", r"[0-9]([\x20-]?[0-9])+", r"\+[0-9][\x20().0-9-]+[0-9]")
    for kind, pattern in enumerate(patterns):
        for m in re.finditer(pattern, t):
            digits = re.sub("[^0-9]", "", m[0])
            if kind == 1 and any(int(p) > 255 for p in m[0].split(".")):
                continue
            if kind == 2 and not (16 <= len(digits) <= 19 and pii.luhn(digits)):
                continue
            if kind == 3 and not 8 <= len(digits) <= 15:
                continue
            out.append((kind, m.start(), m.end()))
    return out


TRICKY = ["a@b.c_d@e.f", "a@b@c.d", "@x.y", "x@y", "1.2.3.4.5.6.7.8", "01.002.3.255 256.1.1.1", "4111 1111 1111 1111-", "+1 (234) 567-89 +12", "..a..@b-.-c", "4111111111111111 4111111111111112", "+4111 1111 1111 1111", "é.x@ü.de a@b.cé"]


def test_pii_base(docs, texts, spark, odd, none):
    for t in [*TRICKY, *texts.values()]:
        assert pii.base_spans(t) == brute_pii(t)
    for r in pii.pii_spans(docs).collect():
        base = brute_pii(texts[r.doc_id])
        assert r.base_sha256 == hashlib.sha256(pii.written(base).encode()).hexdigest()
        assert (r.n_email, r.n_ip, r.n_card, r.n_phone) == tuple(sum(x[0] == k for x in base) for k in range(4))
        assert {f"{pii.KINDS[k]}:{s}:{e}" for k, s, e in base} <= set(r.spans.split(",")) | {""}
    rows = pii.pii_spans(odd).collect()
    assert Counter(r.doc_id for r in rows) == Counter(r.doc_id for r in odd.collect())
    assert pii.pii_spans(none).collect() == []


def test_pii_model():
    """Recall and precision by kind on whole texts that were not trained on, and of spelled addresses that hold no digit and no @."""
    made = pii.made_texts(500, 99)
    want, hit, extra = Counter(), Counter(), Counter()
    for (text, spans), (_, found) in zip(made, pii.find(pii.train(), [t for t, _ in made]), strict=True):
        for kind, a, b in spans:
            names = [pii.KINDS[kind]]
            if kind == 0 and not any(c.isdigit() or c == "@" for c in text[a:b]):
                names.append("spelled")
            for name in names:
                want[name] += 1
                hit[name] += (kind, a, b) in found
        extra.update(pii.KINDS[k] for k, s, e in found if not any(s < b and a < e for _, a, b in spans))
    for name in (*pii.KINDS, "spelled"):
        assert want[name] > 50 and hit[name] / want[name] >= 0.9, (name, hit[name], want[name])
    assert all(extra[k] <= 0.03 * want[k] for k in pii.KINDS)


def test_pii_reads_what_all_windows_give(texts):
    """Windows are decoded around what a span needs; the spans are those of decoding every window."""
    model = pii.train()
    made = [t for t, _ in pii.made_texts(200, 5)] + list(texts.values()) + TRICKY + ["", " ", "at", "a@b.cd" * 30, "12.34.56.78 " * 20, "x at-at-at.bc d", "+" * 99 + "1 (234) 567-8901", "mail me[at]my-host.com" + "a" * 90]
    assert pii.find(model, made) == pii.find(model, made, every=True)
    pii.find(model, ["-at" * 200_000, "1.2" * 200_000])


def test_pii_reads_addresses_without_digit_or_at_sign(spark):
    """Spelled addresses in plain prose, far from any digit or @, are found and redacted; prose with `at` and dots is left alone."""
    lead, tail = "plain words in a long line of prose that no number interrupts and a note to ", " when there is time for it, and an answer comes soon after. That is all."
    own = ["abcde[at]hostname.com", "maria.lopez[at]example.com", "abcde(at)hostname.com"]
    prose = "we were at home. Then we sat at the lake, late at night. At last"
    docs = spark.createDataFrame([(i, lead + x + tail) for i, x in enumerate(own)] + [(9, prose)], "doc_id long, text string")
    for r in pii.pii_spans(docs).collect():
        assert r.spans == ("" if r.doc_id == 9 else f"email:{len(lead)}:{len(lead) + len(own[r.doc_id])}")
    texts = [r.text for r in pii.redact_texts(docs).orderBy("doc_id").collect()]
    assert texts == [lead + "[EMAIL]" + tail] * 3 + [prose]
    assert pii.find(pii.train(), ["call 212-555-0147 today"])[0][1] == [(3, 5, 17)]


def test_pii_gradients():
    """Against differences of the loss."""
    rng = np.random.default_rng(1)
    x, y = pii.examples(6, 3)
    model = pii.Tagger({k: v.astype(np.float64) + rng.normal(0, 0.05, v.shape) for k, v in pii.train(200, 1).weights.items()})
    loss, grads = pii._gradients(model, x, y)
    for name in ("f_h", "r_x", "out", "moves", "embed", "f_b"):
        place = tuple(rng.integers(0, s) for s in model.weights[name].shape)
        if name == "embed":
            place = (int(x[0, 0]), place[1])
        before = model.weights[name][place]
        model.weights[name][place] = before + 1e-4
        up, _ = pii._gradients(model, x, y)
        model.weights[name][place] = before - 1e-4
        down, _ = pii._gradients(model, x, y)
        model.weights[name][place] = before
        assert abs((up - down) / 2e-4 - grads[name][place]) < 2e-3 * max(1, abs(grads[name][place]))


def test_pii_redaction(odd):
    got = pii.redact_texts(odd)
    assert got.columns == odd.columns and got.count() == odd.count()
    assert [r.text for r in got.where("doc_id = 5").collect()][0].endswith("[EMAIL]")
    assert got.where("doc_id = 1").first().text is None
    assert pii.redacted("a 1@b.cd e", [(0, 2, 8), (2, 3, 5)]) == "a [EMAIL] e"
