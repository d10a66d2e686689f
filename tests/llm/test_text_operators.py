"""Operators on whole texts against plain versions."""

import hashlib
import math
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from roomflow.llm import queries
from roomflow.llm.operators import components, exact_dedup, fingerprints, language_id, near_dedup, secrets, suffix_dedup

WORDS = re.compile(r"[^\x20\x09-\x0D]+")


@pytest.fixture(scope="module")
def docs(sf):
    return pd.read_parquet(f"{sf}/documents.parquet")


# language identification

def plain_bits(texts, order, text):
    """Code length by counting in dictionaries, one context at a time."""
    seen = defaultdict(Counter)
    for t in texts:
        for i, c in enumerate(t):
            for k in range(min(order, i) + 1):
                seen[t[i - k : i]][c] += 1
    total = 0.0
    for i, c in enumerate(text):
        for k in range(min(order, i), -1, -1):
            ctx = seen.get(text[i - k : i])
            if not ctx:
                continue
            n, d = sum(ctx.values()), len(ctx)
            if c in ctx:
                total -= math.log2(ctx[c] / (n + d))
                break
            total -= math.log2(d / (n + d))
        else:
            total += 8
    return total


def test_ppm_code_lengths():
    samples = {"en": [b"the cat and the dog", b"another day in the sun"], "de": ["der Hund und die Katze".encode(), "über den Bäumen".encode()]}
    model = language_id.train(samples, order=3)
    texts = [b"the dog", "der Baum \xff".encode("latin-1"), b"zzz", "über".encode(), b"t", b""]
    got = model.bits(texts)
    for i, t in enumerate(texts):
        for j, lang in enumerate(model.languages):
            assert got[i, j] == pytest.approx(plain_bits(samples[lang], 3, t), rel=1e-4, abs=1e-3)


def test_ppm_slices(monkeypatch):
    model = language_id.train({"en": [b"the cat and the dog and the sun"], "fr": [b"le chat et le chien"]}, order=3)
    text = b"the cat et le chien and the sun le dog" * 20
    whole = model.bits([text, b"the", text])
    monkeypatch.setattr(language_id, "SLICE", 100)
    assert np.allclose(model.bits([text, b"the", text]), whole, rtol=1e-5)


def test_language_held_out(spark, sf, docs):
    out = queries.op2_language_id(spark, sf).toPandas().merge(docs, on="doc_id")
    assert len(out) == len(docs)
    assert (out.held_out == [zlib.crc32(str(i).encode()) % 5 == 0 for i in out.doc_id]).all()
    own = out[out.held_out]
    assert (own.lang_pred == own.lang).mean() > 0.97 and out.score.between(0, 1).all()


def test_language_odd(odd_docs, no_docs):
    got = {(r.doc_id, r.lang_pred) for r in language_id.identify(odd_docs).collect()}
    assert {(3, "und"), (4, "und"), (5, "und"), (6, "und")} <= got and (9, "fr") in got
    assert language_id.identify(no_docs).count() == 0


# secrets

def test_base_spans():
    text = 'password=abcdefgh api-key: x token = "12345678" Secret:short7x PASSWD:"aaaaaaaaa token=secret:abcdefghij AKIAABCDEFGHIJKL ' + "f" * 40
    spans = [(secrets.KINDS[k], text[s:e]) for s, k, e in secrets.base_spans(text)]
    assert ("assign", "password=abcdefgh") in spans and ("assign", 'token = "12345678') in spans and ("assign", 'PASSWD:"aaaaaaaaa') in spans
    assert not any("secret:abcdefghij" in t or "short7x" in t for _, t in spans)  # taken by a match that fails
    assert ("access", "AKIAABCDEFGHIJKL") in spans and ("hex", "f" * 40) in spans
    assert secrets.base_spans("\u017fecret=abcdefgh to\u212aen=abcdefgh") == []  # ASCII case only


def test_cnn_gradient():
    rng = np.random.default_rng(1)
    net = secrets.CharCnn.new(rng, embed=3, filters=4, hidden=3)
    net.p = {k: v.astype(np.float64) for k, v in net.p.items()}
    x, y = rng.integers(0, 256, (5, secrets.WIDTH)), np.array([0, 1, 1, 0, 1.0])

    def loss():
        z, _ = net.forward(x)
        return float((np.log1p(np.exp(z)) - y * z).mean())

    z, saved = net.forward(x)
    g = net.backward(saved, (1 / (1 + np.exp(-z)) - y) / len(y))
    for name, grad in g.items():
        at = np.unravel_index(np.abs(grad).argmax(), grad.shape)
        keep = net.p[name][at]
        net.p[name][at] = keep + 1e-6
        up = loss()
        net.p[name][at] = keep - 1e-6
        assert (up - loss()) / 2e-6 == pytest.approx(grad[at], rel=1e-3, abs=1e-8)
        net.p[name][at] = keep


def test_cnn_held_out():
    net = secrets.train(*secrets.made_findings(3000))
    windows, labels = secrets.made_findings(800, seed=99)
    p, labels = net.probability(windows), np.array(labels)
    assert (p[labels == 1] >= net.threshold).mean() >= 0.95 and (p[labels == 0] >= net.threshold).mean() <= 0.05


def test_scan(spark, odd_docs, no_docs):
    net = secrets.train(*secrets.made_findings(1000), epochs=2)
    rows = [(1, "xx password=abcdefgh1 yy"), (2, None), (3, "")]
    out = {r.doc_id: r for r in secrets.scan(spark.createDataFrame(rows, "doc_id long, text string"), net).collect()}
    assert (out[1].n_assign, out[1].n_access, out[1].n_hex) == (1, 0, 0)
    assert out[1].base_sha256 == hashlib.sha256(b"assign:3:21").hexdigest() and "assign:3:21" in out[1].spans.split(",")
    assert out[2].base_sha256 == out[3].base_sha256 == hashlib.sha256(b"").hexdigest() and out[2].spans == ""
    assert secrets.scan(odd_docs, net).count() == 12 and secrets.scan(no_docs, secrets.fit(no_docs, made=200)).count() == 0


def plain_spans(text):
    """The three patterns as the contract words them, one kind after the other."""
    out = []
    for kind, (name, pattern, group, least) in enumerate((("assign", r"""(?:[Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 1, 8), ("access", "AKIA[A-Z0-9]+", 0, 16), ("hex", "[0-9a-f]+", 0, 32))):
        out += [(m.start(), kind, f"{name}:{m.start()}:{m.end()}") for m in re.finditer(pattern, text) if len(m.group(group)) >= least]
    return [x for _, _, x in sorted(out)]


def test_base_spans_of_the_table(spark):
    sf = "/root/testdata/sf0.01"  # the smallest table holds few secrets
    docs, out = pd.read_parquet(f"{sf}/documents.parquet"), queries.op3_secret_scan(spark, sf).toPandas().set_index("doc_id")
    assert len(out) == len(docs) and out[["n_assign", "n_access", "n_hex"]].sum().sum() > 0
    for doc, text in zip(docs.doc_id, docs.text, strict=True):
        want, row = plain_spans(text or ""), out.loc[doc]
        assert row.base_sha256 == hashlib.sha256(",".join(want).encode()).hexdigest()
        assert [row.n_assign, row.n_access, row.n_hex] == [sum(x.startswith(k) for x in want) for k in ("assign:", "access:", "hex:")]
        assert set(want) <= set(row.spans.split(",")) | {""} and len(row.spans.split(",")) - (not row.spans) == len(want) + row.n_learned


def test_planted_secrets(spark):
    """Keys without a telling word in front, in formats that the patterns do not know, are found by
    the network; ordinary long runs are left alone."""
    rng = np.random.default_rng(21)
    letters = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"
    keys = ["ghp_" + "".join(letters[i] for i in rng.integers(0, 62, 36)) for _ in range(60)] + ["".join(letters[i] for i in rng.integers(0, 62, 40)) for _ in range(60)]
    plain = [f"die-unabhaengigkeitserklaerung/kapitel-{i}/abschnitt.html" for i in range(60)] + [f"www.beispiel-seite-{i}.example.com" for i in range(60)]
    rows = [(i, f"please look at {x} before the day ends") for i, x in enumerate(keys + plain)]
    net = secrets.train(*secrets.made_findings(4000))
    out = secrets.scan(spark.createDataFrame(rows, "doc_id long, text string"), net).toPandas().set_index("doc_id")
    assert (out.n_learned[range(120)] > 0).mean() >= 0.95 and (out.n_learned[range(120, 240)] > 0).mean() <= 0.05


# repeated substrings

def plain_repeats(texts, window, later):
    count, seen, out = Counter(t[i : i + window] for t in texts for i in range(len(t) - window + 1)), set(), []
    for t in texts:
        gone = np.zeros(len(t), bool)
        for i in range(len(t) - window + 1):
            k = t[i : i + window]
            if (k in seen) if later else count[k] > 1:
                gone[i : i + window] = True
            seen.add(k)
        runs = int(((gone[1:] & ~gone[:-1]).sum()) + (gone[0] if len(gone) else 0))
        out.append((int(gone.sum()), runs, hashlib.sha256(np.frombuffer(t, np.uint8)[~gone].tobytes()).hexdigest()))
    return out


@pytest.fixture(scope="module")
def passages(spark):
    rng = np.random.default_rng(5)

    def prose(n):
        return "".join("abcdefghij é\n"[i] for i in rng.integers(0, 13, n))

    shared = [prose(n) for n in (150, 300, 600, 1500)]
    texts = [prose(200) + shared[i % 4] + prose(int(rng.integers(0, 90))) + shared[(i * 7 + 1) % 4][: int(rng.integers(50, 600))] for i in range(24)]
    texts += ["x" * 500, "ab" * 300, "", shared[3], shared[3], shared[2] + shared[2], "ab" * 200 + "c", prose(900), "\0" * 130 + "\0q"]
    return spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), [t.encode() for t in texts]


@pytest.mark.parametrize("later", [False, True])
@pytest.mark.parametrize("most", [2000, 2])
def test_repeats(passages, later, most, monkeypatch):
    monkeypatch.setattr(suffix_dedup, "MOST_CONTEXTS", most)
    monkeypatch.setattr(suffix_dedup, "SEGMENT", 700)
    df, raw = passages
    out = suffix_dedup.remove_repeats(df, 120, later).toPandas().sort_values("doc_id")
    assert list(zip(out.n_removed, out.n_spans, out.kept_sha256, strict=True)) == plain_repeats(raw, 120, later)


def test_previous_factors():
    text = b"abracadabra abracadabra banana"
    sa = sorted(range(len(text)), key=lambda i: text[i:])

    def common(a, b):
        n = 0
        while max(a, b) + n < len(text) and text[a + n] == text[b + n]:
            n += 1
        return n

    lcp = np.array([0] + [common(a, b) for a, b in zip(sa, sa[1:], strict=False)])
    got = suffix_dedup.previous_factors(np.array(sa), lcp)
    for i, f in zip(sa, got, strict=True):
        assert f == max([common(i, j) for j in range(i)], default=0)


def test_repeats_odd(odd_docs, no_docs):
    out = suffix_dedup.remove_repeats(odd_docs, 400).collect()
    assert len(out) == 12 and {r.doc_id: r.n_removed for r in out if r.doc_id in (3, 4, 5)} == {3: 0, 4: 0, 5: 0}
    by = {r.doc_id: r for r in out}
    # the long text is periodic, so the blank before the last word is repeated, too
    assert by[7].n_removed == by[7].n_bytes and by[8].n_bytes - by[8].n_removed == len("end")
    assert suffix_dedup.remove_repeats(no_docs, 400).count() == 0


# fingerprints

def test_sampler_matches_jaccard():
    rng = np.random.default_rng(2)
    sampler, errors = fingerprints.WeightedSampler(512, most=600), []
    for k in range(40):
        names = [f"t{k}_{i}" for i in range(100)]
        a = {t: int(rng.integers(1, 6)) for t in names if rng.random() < 0.8}
        b = {t: a.get(t, 2) if rng.random() < 0.7 else int(rng.integers(1, 6)) for t in names if rng.random() < 0.8}
        x, y = sampler.signatures([a, b])
        errors.append(fingerprints.likeness(x, y) - sum((Counter(a) & Counter(b)).values()) / sum((Counter(a) | Counter(b)).values()))
    assert abs(np.mean(errors)) < 0.01 and np.std(errors) < 0.05


def test_sampler_parts():
    big = {f"w{i}": 1 + i % 3 for i in range(500)}
    assert (fingerprints.WeightedSampler(64, most=100).signatures([big])[0] == fingerprints.WeightedSampler(64).signatures([big])[0]).all()


def test_gamma_quantiles():
    x = fingerprints.gamma_quantiles()
    assert np.allclose(1 - (1 + x) * np.exp(-x), (np.arange(65536) + 0.5) / 65536, atol=1e-9)


def test_likeness_of_the_table(spark, sf, docs):
    """near_edited and near_next against the exact generalised Jaccard similarity of every pair."""
    out = queries.op5_fingerprints(spark, sf).toPandas().set_index("doc_id")
    down = docs.sort_values("doc_id", ascending=False)
    texts, ids = [t or "" for t in down.text], down.doc_id.tolist()
    errors = []
    for doc, text, after in zip(ids, texts, texts[1:] + texts[:1], strict=True):
        k = len(text) // 3
        for name, other in (("near_edited", text[: len(text) - k] + after[:k]), ("near_next", after)):
            a, b = fingerprints.terms(text), fingerprints.terms(other)
            union = sum((a | b).values())
            errors.append(out.loc[doc, name] - (sum((a & b).values()) / union if union else 1.0))
    assert abs(np.mean(errors)) < 0.01 and np.std(errors) < 0.06


def test_next_of_repeated_ids(spark):
    df = spark.createDataFrame([(1, "a b"), (1, "c d"), (1, "a b"), (0, "a b")], "doc_id long, text string")
    got = sorted((r.doc_id, r.n_chars, r.near_next) for r in fingerprints.compare_with_next(df).collect())
    assert got == [(0, 3, 0.0), (1, 3, 0.0), (1, 3, 1.0), (1, 3, 1.0)]  # c d, a b, a b, then 0's a b


def test_next_documents(spark, sf, docs):
    out = queries.op5_fingerprints(spark, sf).toPandas().set_index("doc_id")
    down = docs.sort_values("doc_id", ascending=False).text.tolist()
    assert len(out) == len(docs) and out.near_edited.between(0, 1).all()
    for doc, text, after in zip(docs.sort_values("doc_id", ascending=False).doc_id, down, down[1:] + down[:1], strict=True):
        k = len(text) // 3
        assert out.edited_sha256[doc] == hashlib.sha256((text[: len(text) - k] + after[:k]).encode()).hexdigest()


def test_fingerprints_odd(odd_docs, no_docs):
    out = fingerprints.compare_with_next(odd_docs).collect()
    assert len(out) == 12 and len({r.fingerprint for r in out if r.doc_id == 1}) == 1
    assert {r.fingerprint for r in out if r.doc_id in (3, 4, 5)} == {""}
    assert fingerprints.compare_with_next(no_docs).count() == 0
    one = fingerprints.compare_with_next(odd_docs.where("doc_id = 7")).first()
    assert one.near_next == 1.0


# near duplicates

def plain_components(texts, k, percent):
    low = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    sets = {}
    for i, t in texts.items():
        w = WORDS.findall((t or "").translate(low))
        n = min(k, len(w))
        sets[i] = frozenset(tuple(w[j : j + n]) for j in range(len(w) - n + 1)) if w else frozenset()
    root = {i: i for i in sets}

    def find(a):
        while root[a] != a:
            a = root[a]
        return a

    ids = sorted(sets)
    for x, i in enumerate(ids):
        for j in ids[:x]:
            both = len(sets[i] & sets[j])
            if both and 100 * both >= percent * (len(sets[i]) + len(sets[j]) - both):
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return {i: (len(sets[i]), find(i)) for i in ids}


@pytest.mark.parametrize("block", [1000, 3])
def test_near_duplicates(spark, block, monkeypatch):
    monkeypatch.setattr(near_dedup, "BLOCK", block)
    rng = np.random.default_rng(3)
    base = [[f"w{rng.integers(0, 5000)}" for _ in range(120)] for _ in range(6)]
    texts = {}
    for i in range(90):
        w = list(base[i % 6])
        for _ in range(int(rng.integers(0, 7))):
            w[int(rng.integers(0, len(w)))] = f"v{rng.integers(0, 9999)}"
        texts[i] = " ".join(w[: 120 - int(rng.integers(0, 12))])
    texts |= {100: "A b C d e", 101: "a B c d e", 102: "a b c d e f", 103: "a", 104: "A", 105: "", 106: None, 107: "one two three four five six seven", 108: "one two three four five six seven eight"}
    df = spark.createDataFrame(list(texts.items()), "doc_id long, text string").repartition(4)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in near_dedup.near_duplicates(df, 4, 80).collect()}
    want = plain_components(texts, 4, 80)
    want |= {i: (0, i) for i in (105, 106)}
    assert got == want


def test_near_duplicates_odd(odd_docs, no_docs):
    out = near_dedup.near_duplicates(odd_docs).collect()
    assert len(out) == 12 and {(r.doc_id, r.component_id) for r in out} >= {(3, 3), (4, 4), (2, 1), (8, 7), (None, 9), (9, 9)}
    assert near_dedup.near_duplicates(no_docs).count() == 0 and near_dedup.drop_near_copies(no_docs).count() == 0
    kept = near_dedup.drop_near_copies(odd_docs)
    assert kept.columns == odd_docs.columns and sorted(r.doc_id for r in kept.collect()) == [1, 1, 3, 4, 5, 6, 7, 9, 10]


def test_registers_estimate():
    rng = np.random.default_rng(8)
    a = np.unique(rng.integers(0, 2**63, 3000).astype(np.uint64))
    b = np.unique(np.concatenate([a[:2600], rng.integers(0, 2**63, 300).astype(np.uint64)]))
    true = len(np.intersect1d(a, b)) / len(np.union1d(a, b))
    est, err = near_dedup.estimate(near_dedup.registers(a), near_dedup.registers(b)[None], len(a), np.array([len(b)]))
    assert abs(est[0] - true) < 5 * err[0]
    far, _ = near_dedup.estimate(near_dedup.registers(a), near_dedup.registers(rng.integers(0, 2**63, 3000).astype(np.uint64))[None], 3000, np.array([3000]))
    assert abs(far[0]) < 0.02


def test_components(spark):
    path = [(i, i + 1) for i in range(40)] + [(100, 200), (300, 200), (300, 400), (7, 7)]
    got = {r.node: r.component for r in components.components(spark.createDataFrame(path, "a long, b long")).collect()}
    assert got == {i: 0 for i in range(41)} | {i: 100 for i in (100, 200, 300, 400)}


# exact duplicates

def test_exact(spark, sf, docs, odd_docs, no_docs):
    out = queries.op9_exact_dedup(spark, sf).toPandas().set_index("doc_id")
    docs = docs.assign(norm=docs.text.fillna("").str.replace(r"[\x20\x09-\x0D]", "", regex=True))
    for _, g in docs.groupby("norm"):
        keep = min(zip(-g.text.str.len(), g.doc_id, strict=True))[1]
        assert (out.keep_id[g.doc_id] == keep).all() and (out.group_size[g.doc_id] == len(g)).all()
    got = {(r.doc_id, r.keep_id, r.group_size, r.kept) for r in exact_dedup.exact_groups(odd_docs).collect()}
    assert {(2, 2, 3, True), (1, 2, 3, False), (5, 5, 3, True), (3, 5, 3, False), (None, 9, 2, False), (9, 9, 2, True)} <= got
    kept = exact_dedup.drop_copies(odd_docs)
    assert kept.columns == odd_docs.columns and sorted(r.doc_id for r in kept.collect()) == [2, 5, 6, 7, 8, 9, 10]
    assert exact_dedup.exact_groups(no_docs).count() == 0 and exact_dedup.drop_copies(no_docs).count() == 0


def test_tree_rounds(spark, monkeypatch):
    monkeypatch.setattr(exact_dedup, "BLOB", 3)
    rows = [(f"{i * 2654435761 % 7919 % 50:064x}", i % 3 // 2, 9, i % 11, i, i) for i in range(3000)]
    df = spark.createDataFrame(rows, "digest string, check long, chars long, len long, id long, row long").repartition(40)
    want = {}
    for d, c, n, size, i, _ in rows:  # equal digests of unlike texts stay apart
        best, count = want.get((d, c, n), ((-size, i), 0))
        want[d, c, n] = min(best, (-size, i)), count + 1
    for fanout in (2, 16):
        got = {(r.digest, r.check, r.chars): ((-r.best_len, r.best_id), r["size"]) for r in exact_dedup.tree_merge(df, fanout=fanout, run_rows=7).collect()}
        assert got == want and len(got) == 100


def test_multiway_merge():
    """Runs as blobs in order of first key give what sorting everything gives, in order."""
    rng = np.random.default_rng(8)
    runs = [sorted({bytes([0] * 30 + [int(x) // 256, int(x) % 256]) for x in rng.integers(0, 700, n)}) for n in (1, 40, 300, 300)]
    blobs = sorted((exact_dedup.packed([exact_dedup.Entry((k, 0, 1), (-j, False, j, j), 1) for k in run[i : i + 16]]) for j, run in enumerate(runs) for i in range(0, len(run), 16)), key=lambda b: b[:32])
    out = [(e.key[0], e.best[0], e.size) for e in exact_dedup.multiway(blobs)]
    assert out == [(k, -max(j for j, r in enumerate(runs) if k in r), sum(k in r for r in runs)) for k in sorted(set().union(*runs))]
