"""Secret scan: fixed patterns, and a character convolutional network over further candidates."""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..common import small_batches, text_slices

ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE | re.ASCII)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
LONG_HEX = re.compile(r"[0-9a-f]{32,}")  # same runs: a run is taken from its start or not at all
CANDIDATE = re.compile(r"[A-Za-z0-9+/_=.-]{16,}")
PART = re.compile(r"[A-Za-z0-9+_-]{16,}")  # of a candidate, between delimiters
PREFIX = re.compile(r"(?:gh[a-z]_|xox[a-z]-|sk_[a-z]+_|AIza|eyJ)[A-Za-z0-9+/_=-]{16}")
MIXED = re.compile(r"[A-Za-z0-9]{16,}")
KINDS = ("assign", "access", "hex", "learned")

BEFORE, HEAD, TAIL, AFTER = 24, 40, 24, 16  # characters of a window
WIDTH = BEFORE + HEAD + TAIL + AFTER
SLICE, STEP = HEAD + TAIL, 24  # of candidates longer than a window
MOST = 8192  # windows scored together


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind number, end) of the fixed patterns, in order."""
    out = [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= 8]
    out += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= 16]
    out += [(m.start(), 2, m.end()) for m in LONG_HEX.finditer(text)]
    return sorted(out)


def candidates(text: str) -> list[tuple[int, int]]:
    """Unbroken runs of 16 or more characters that keys are made of."""
    return [m.span() for m in CANDIDATE.finditer(text)]


def window(text: str, start: int, end: int) -> bytes:
    """Character classes of a candidate and its surroundings, one byte each: its first and last
    characters, and what stands before and after. Letters of other scripts share a class; the
    high bit marks characters of the candidate."""
    head = text[start : min(end, start + HEAD)]
    tail = text[max(start + HEAD, end - TAIL) : end]
    parts = ((text[max(0, start - BEFORE) : start].rjust(BEFORE, "\0"), 0), (head.ljust(HEAD, "\0"), 128), (tail.ljust(TAIL, "\0"), 128), (text[end : end + AFTER].ljust(AFTER, "\0"), 0))
    return b"".join(bytes((ord(c) if ord(c) < 128 else 127) | inside if c != "\0" else 0 for c in s) for s, inside in parts)


def pieces(text: str, start: int, end: int) -> Iterator[tuple[int, int]]:
    """Spans to look at in a candidate: itself, its parts between delimiters and, where a window
    would leave out its middle, overlapping slices. Any SLICE - STEP + 1 characters in a row lie in
    a slice."""
    yield start, end
    yield from (m.span() for m in PART.finditer(text, start, end) if m.span() != (start, end))
    if end - start > SLICE:
        yield from ((i, min(i + SLICE, end)) for i in range(start, end - SLICE + STEP, STEP))


def key_like(text: str) -> bool:
    """Does it hold what public key formats look like: a known prefix, or a run that mixes digits
    with small and large letters?"""
    runs = (m.group() for m in MIXED.finditer(text))
    return bool(PREFIX.search(text)) or any(re.search("[0-9]", r) and re.search("[a-z]", r) and re.search("[A-Z]", r) for r in runs)


@dataclass
class CharCnn:
    """Embedding, one convolution over five characters, maximum over places, two dense layers;
    then a logistic calibration and a threshold. All numpy."""

    p: dict[str, np.ndarray]
    scale: float = 1.0
    shift: float = 0.0
    threshold: float = 0.5
    precision: float = 0.0  # on the held findings, at the threshold
    K = 5

    @classmethod
    def new(cls, rng: np.random.Generator, embed: int = 8, filters: int = 32, hidden: int = 16) -> CharCnn:
        def w(a: int, b: int) -> np.ndarray:
            return rng.normal(0, np.sqrt(2 / a), (a, b)).astype(np.float32)

        return cls({"e": rng.normal(0, 0.5, (256, embed)).astype(np.float32), "c": w(cls.K * embed, filters), "cb": np.zeros(filters, np.float32), "h": w(filters, hidden), "hb": np.zeros(hidden, np.float32), "o": w(hidden, 1), "ob": np.zeros(1, np.float32)})

    def forward(self, x: np.ndarray) -> tuple[np.ndarray, tuple]:
        """Logits of windows (n, WIDTH) of character classes, and what backward() needs."""
        p, (n, width) = self.p, x.shape
        e = p["e"][x]
        cols = np.lib.stride_tricks.sliding_window_view(e, self.K, axis=1).transpose(0, 1, 3, 2).reshape(n, width - self.K + 1, -1)
        conv = cols @ p["c"] + p["cb"]
        place = conv.argmax(1)
        pooled = np.take_along_axis(conv, place[:, None, :], 1)[:, 0]
        act = np.maximum(pooled, 0)
        hid = np.maximum(act @ p["h"] + p["hb"], 0)
        return (hid @ p["o"] + p["ob"])[:, 0], (x, cols, place, pooled, act, hid)

    def backward(self, saved: tuple, d: np.ndarray) -> dict[str, np.ndarray]:
        """Gradients for d = dLoss/dlogit."""
        x, cols, place, pooled, act, hid = saved
        p, g, n = self.p, {}, len(x)
        g["o"], g["ob"] = hid.T @ d[:, None], d.sum(keepdims=True)
        dh = (d[:, None] @ p["o"].T) * (hid > 0)
        g["h"], g["hb"] = act.T @ dh, dh.sum(0)
        dp = (dh @ p["h"].T) * (pooled > 0)
        g["cb"] = dp.sum(0)
        chosen = np.take_along_axis(cols, place[:, :, None], 1)  # (n, filters, K * embed)
        g["c"] = np.einsum("nfk,nf->kf", chosen, dp)
        de = (dp[:, :, None] * p["c"].T[None]).reshape(n, dp.shape[1], self.K, -1)
        at = place[:, :, None] + np.arange(self.K)
        g["e"] = np.zeros_like(p["e"])
        np.add.at(g["e"], np.take_along_axis(x, at.reshape(n, -1), 1).ravel(), de.reshape(-1, de.shape[-1]))
        return g

    def probability(self, windows: list[bytes]) -> np.ndarray:
        """Calibrated probabilities."""
        out = np.empty(len(windows))
        for i in range(0, len(windows), 512):
            part = windows[i : i + 512]
            z, _ = self.forward(np.frombuffer(b"".join(part), np.uint8).reshape(len(part), WIDTH).astype(np.int64))
            out[i : i + 512] = 1 / (1 + np.exp(-np.clip(self.scale * z + self.shift, -50, 50)))
        return out


def train(windows: list[bytes], labels: list[int], recall: float = 0.98, epochs: int = 12, batch: int = 64, seed: int = 7) -> CharCnn:
    """Adam on the logistic loss over three quarters of the findings. On the last quarter, a
    logistic fit calibrates the scores, and of the thresholds that keep `recall` of the true
    findings the highest is taken, whatever precision that costs."""
    rng = np.random.default_rng(seed)
    x = np.frombuffer(b"".join(windows), np.uint8).reshape(-1, WIDTH).astype(np.int64)
    y = np.array(labels, np.float32)
    order = rng.permutation(len(y))
    held, used = order[: len(y) // 4], order[len(y) // 4 :]
    net = CharCnn.new(rng)
    m, v, step = {k: np.zeros_like(a) for k, a in net.p.items()}, {k: np.zeros_like(a) for k, a in net.p.items()}, 0
    for _ in range(epochs):
        rng.shuffle(used)
        for i in range(0, len(used), batch):
            own = used[i : i + batch]
            z, saved = net.forward(x[own])
            g = net.backward(saved, ((1 / (1 + np.exp(-z)) - y[own]) / len(own)).astype(np.float32))
            step += 1
            for k, a in net.p.items():
                m[k] = 0.9 * m[k] + 0.1 * g[k]
                v[k] = 0.999 * v[k] + 0.001 * g[k] ** 2
                a -= (2e-3 * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.999**step)) + 1e-8)).astype(np.float32)
    z, _ = net.forward(x[held])
    scale, shift = 1.0, 0.0
    for _ in range(300):  # two numbers: plain descent will do
        d = 1 / (1 + np.exp(-np.clip(scale * z + shift, -50, 50))) - y[held]
        scale, shift = scale - 0.05 * float((d * z).mean() + 1e-3 * scale), shift - 0.05 * float(d.mean())
    net.scale, net.shift = scale, shift
    p, true = net.probability([windows[i] for i in held]), y[held] > 0
    kept = np.sort(p[true])
    net.threshold = float(kept[int((1 - recall) * len(kept))]) if len(kept) else 1.1
    net.precision = float(true[p >= net.threshold].mean()) if true.any() else 0.0
    return net


def made_findings(n: int, seed: int = 11, inside: bool = False) -> tuple[list[bytes], list[int]]:
    """Labelled findings of public key formats, and look-alikes that are none: long words, paths,
    addresses, dates, versions, card-like numbers. With `inside`, they are in the middle of long
    candidates, whose pieces are labelled: true where one holds the key (or a slice's worth of it),
    false where it holds nothing of it; pieces with less of a key are left out. What surrounds them
    there is syllables and letters at random, or the network would take any new word for a key."""
    rng = np.random.default_rng(seed)

    def pick(alphabet: str, k: int) -> str:
        return "".join(alphabet[i] for i in rng.integers(0, len(alphabet), k))

    low, digits = "abcdefghijklmnopqrstuvwxyz", "0123456789"
    mixed = low + low.upper() + digits
    syllables = "an er ing th on re ti es or en al st ver con der ung keit que ment ción".split()

    def word(k: int) -> str:
        return "".join(syllables[i] for i in rng.integers(0, len(syllables), k))

    def spoken() -> str:  # consonants and vowels in turn, unlike any format's random letters
        return "".join(("bcdfghklmnprstvwz", "aeiou")[k % 2][int(rng.integers(0, (17, 5)[k % 2]))] for k in range(int(rng.integers(3, 11))))

    def named(joint: str) -> str:
        parts = [word(int(rng.integers(1, 4))) if rng.random() < 0.5 else spoken() for _ in range(int(rng.integers(2, 5)))]
        return joint.join([*parts, *([str(int(rng.integers(0, 2100)))] if rng.random() < 0.4 else [])]).rjust(16, "a")

    def ending() -> str:
        return (".html", ".com", ".org", ".pdf", ".example.com", "/", "")[int(rng.integers(0, 7))]

    secret = [
        lambda: "ghp_" + pick(mixed, 36), lambda: "xoxb-" + pick(digits, 11) + "-" + pick(mixed, 24), lambda: "sk_live_" + pick(mixed, 24),
        lambda: "AIza" + pick(mixed + "_-", 35), lambda: "eyJ" + pick(mixed, 30) + "." + pick(mixed + "_-", 60), lambda: pick(mixed + "+/", 40),
        lambda: "AKIA" + pick(low.upper() + digits, 16), lambda: pick("0123456789abcdef", 40), lambda: pick(mixed, int(rng.integers(20, 48))),
    ]
    other = [
        lambda: word(int(rng.integers(5, 9))), lambda: word(2) + "/" + word(3) + "/" + word(2) + ".html", lambda: word(2) + "." + pick(digits, 2) + "." + word(3) + ".com",
        lambda: pick(digits, 16), lambda: "20" + pick(digits, 2) + "-0" + pick(digits, 1) + "-1" + pick(digits, 1) + "T0" + pick(digits, 1) + "-00-00", lambda: word(3).upper() + "-" + word(3).upper(),
        lambda: "-" * 20, lambda: "=" * int(rng.integers(16, 40)), lambda: "." * 18, lambda: word(3).capitalize() + "_" + word(3),
        # names that people write: words joined by signs, now and then a number, a host, an ending
        lambda: named("-"), lambda: named("_"), lambda: named("/") + ending(), lambda: named("-") + "/" + named("-") + ending(), lambda: "www." + named("-") + "." + named("") + ending(),
        lambda: "".join(spoken().capitalize() for _ in range(int(rng.integers(3, 6)))), lambda: named(".") + ending(),
    ]
    windows, labels = [], []
    for i in range(n):
        before, after = " ".join(word(2) for _ in range(4)) + " ", " " + " ".join(word(2) for _ in range(3))
        token = (secret if i % 2 else other)[int(rng.integers(0, len(secret if i % 2 else other)))]()
        if inside:
            joint = ("/", ".", "=", "-", "_", "")[int(rng.integers(0, 6))]
            lead, rest = (joint.join(word(int(rng.integers(1, 4))) if rng.random() < 0.5 else pick(low, int(rng.integers(2, 8))) for _ in range(int(rng.integers(6, 14)))) for _ in range(2))
            text, at = before + lead + joint + token + joint + rest + after, len(before) + len(lead) + len(joint)
            to, least = at + len(token), min(len(token), SLICE - STEP + 1)
            spans = list(pieces(text, len(before), len(text) - len(after)))[1:]
            held = [min(e, to) - max(s, at) for s, e in spans]
            for (s, e), part in zip(spans, held, strict=True):
                if part <= 0 or part >= least or not i % 2:
                    windows.append(window(text, s, e))
                    labels.append(int(i % 2 and part > 0))
            continue
        windows.append(window(before + token + after, len(before), len(before) + len(token)))
        labels.append(i % 2)
    return windows, labels


def _labelled(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in text_slices(batches):
        rows = []
        for text in b.column(0).to_pylist():
            base = base_spans(text or "")
            rows += [(window(text, s, e), 1) for s, _, e in base]
            others = [c for c in candidates(text or "") if not key_like(text[c[0] : c[1]]) and not any(c[0] < y and x < c[1] for x, _, y in base)]
            rows += [(w, 0) for s, e in others for w in dict.fromkeys(window(text, *p) for p in pieces(text, s, e))]
        yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.binary()), pa.array([r[1] for r in rows], pa.int32())], names=["window", "label"])


def fit(docs: DataFrame, sample_rows: int = 4000, most_windows: int = 6000, made: int = 4000, text_col: str = "text", id_col: str = "doc_id") -> CharCnn:
    """Learns from labelled findings: those of the fixed patterns and other candidates (less those
    that look like keys, which nobody has labelled) in about `sample_rows` rows chosen by a hash
    (at most `most_windows` windows reach the driver), `made` generated ones, and pieces of a fifth
    as many inside long candidates."""
    n = max(1, docs.count())
    rows = docs.where(F.pmod(F.xxhash64(F.col(id_col), F.lit("findings")), F.lit(1_000_000)) < min(1_000_000, -(-1_000_000 * sample_rows // n))).select(text_col)
    found = rows.mapInArrow(_labelled, "window binary, label int").withColumn("h", F.xxhash64("window")).orderBy("h").limit(most_windows).collect()
    windows, labels = made_findings(made)
    inner, inner_labels = made_findings(made // 5, seed=12, inside=True)
    return train(windows + inner + [bytes(r.window) for r in found], labels + inner_labels + [r.label for r in found])


def best_scores(net: CharCnn, found: list[tuple[str, int, int]]) -> list[float]:
    """The best probability among all pieces of each candidate (text, start, end). Equal windows
    are scored once; at most MOST are held."""
    best, held = [0.0] * len(found), {}

    def settle() -> None:
        for p, owners in zip(net.probability(list(held)), held.values(), strict=True):
            for i in owners:
                best[i] = max(best[i], float(p))
        held.clear()

    for i, (text, start, end) in enumerate(found):
        for s, e in pieces(text, start, end):
            held.setdefault(window(text, s, e), set()).add(i)
            if len(held) >= MOST:
                settle()
    settle()
    return best


SCHEMA = "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string, n_learned long, top_score double"


def scan(docs: DataFrame, net: CharCnn, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Findings of every whole text: counts of the fixed patterns, the digest of their spans, all
    spans as kind:start:end, the number the network added, and the best score of a candidate.

    Fixed findings stay whatever the network says. The network scores every candidate over its
    whole length, by the best of its pieces; one that
    touches no fixed finding is added when its calibrated probability reaches the threshold. A
    null or empty text has no spans (and the digest of an empty string); repeated rows get equal
    results; an empty table gives none.
    """
    shared = docs.sparkSession.sparkContext.broadcast(net)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = shared.value
        for b in text_slices(batches):
            ids, texts = b.column(0).to_pylist(), [t or "" for t in b.column(1).to_pylist()]
            base = [base_spans(t) for t in texts]
            asked = [(i, s, e) for i, t in enumerate(texts) for s, e in candidates(t)]
            scores = best_scores(own, [(texts[i], s, e) for i, s, e in asked])
            spans, top, learned = [list(x) for x in base], [0.0] * len(texts), [0] * len(texts)
            for (i, s, e), p in zip(asked, scores, strict=True):
                top[i] = max(top[i], float(p))
                if p >= own.threshold and not any(s < y and x < e for x, _, y in base[i]):
                    spans[i].append((s, 3, e))
                    learned[i] += 1
            text_of = [",".join(f"{KINDS[k]}:{s}:{e}" for s, k, e in sorted(x)) for x in (*base, *spans)]
            digests = [hashlib.sha256(x.encode()).hexdigest() for x in text_of[: len(texts)]]
            counts = [[sum(k == j for _, k, _ in x) for x in base] for j in range(3)]
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), *(pa.array(c, pa.int64()) for c in counts), pa.array(digests, pa.string()), pa.array(text_of[len(texts) :], pa.string()), pa.array(learned, pa.int64()), pa.array(top, pa.float64())], names=[x.split()[0] for x in SCHEMA.split(", ")])

    return small_batches(docs.select(F.col(id_col).cast("long"), text_col)).mapInArrow(run, SCHEMA)
