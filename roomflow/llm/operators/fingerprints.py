"""Document fingerprints by consistent weighted sampling."""

from __future__ import annotations

import functools
import hashlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..common import shuffle_parts, small_batches, text_slices

SAMPLES = 128
#: Increments and multipliers of a published 64-bit mixing function.
GOLDEN, MIX1, MIX2 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * MIX1
    x = (x ^ (x >> np.uint64(27))) * MIX2
    return x ^ (x >> np.uint64(31))


@functools.cache
def gamma_quantiles(bits: int = 16) -> np.ndarray:
    """Quantiles of the gamma distribution of shape 2 at the centres of 2^bits equal parts, by
    Newton's method on 1 - (1 + x) exp(-x) = q."""
    q = (np.arange(1 << bits) + 0.5) / (1 << bits)
    x = np.sqrt(2 * q) - np.log1p(-q)
    for _ in range(60):
        x = np.maximum(x - (1 - (1 + x) * np.exp(-x) - q) / (x * np.exp(-x)), x / 4)
    return x


class WeightedSampler:
    """Signatures of weighted sets whose places agree with the probability that equals the
    generalised Jaccard similarity (sum of minima over sum of maxima).

    For a term and each sample there are two gamma variates (shape 2) and a uniform one, each read
    from 16 bits of a hash of the term; from them and the weight follow a level and a rank, and
    the term of lowest rank is sampled with its level. Ranks of (term, weight) pairs are kept for
    reuse, `most` at a time.
    """

    def __init__(self, samples: int = SAMPLES, most: int = 80_000):
        self.samples, self.most = samples, most
        self.streams = (np.arange(samples, dtype=np.uint64) + np.uint64(1)) * GOLDEN
        self.known: dict[tuple[str, int], int] = {}
        self.rank, self.sign = np.empty((most, samples), np.float32), np.empty((most, samples), np.uint16)
        self.uses = np.zeros(most, np.int64)
        gamma = gamma_quantiles()
        self.r, self.per_r, self.log_c = gamma.astype(np.float32), (1 / gamma).astype(np.float32), np.log(gamma).astype(np.float32)

    def _draw(self, pairs: list[tuple[str, int]], at: int) -> None:
        seed = np.array([xxhash.xxh64_intdigest(t) for t, _ in pairs], np.uint64)[:, None]
        log_weight = np.log(np.array([w for _, w in pairs], np.float32))[:, None]
        words = _mixed(seed + self.streams).view(np.uint16).reshape(len(pairs), self.samples, 4)
        r, beta = self.r[words[:, :, 0]], (words[:, :, 2] + np.float32(0.5)) * np.float32(2.0**-16)
        level = np.floor(log_weight * self.per_r[words[:, :, 0]] + beta)
        self.rank[at : at + len(pairs)] = self.log_c[words[:, :, 1]] - r * (level - beta + 1)
        self.sign[at : at + len(pairs)] = words[:, :, 3] ^ (level.astype(np.int32) * 40503).astype(np.uint16)

    def _places(self, sets: list[dict[str, int]]) -> list[np.ndarray]:
        """Rows of the kept ranks; callers give sets of `most` different pairs in all at most."""
        fresh = list({p for s in sets for p in s.items() if p not in self.known})
        if len(self.known) + len(fresh) > self.most:
            self._make_room(max(0, min(self.most // 2, self.most - sum(map(len, sets)))))
            fresh = list({p for s in sets for p in s.items() if p not in self.known})
        for i in range(0, len(fresh), 512):
            part, at = fresh[i : i + 512], len(self.known)
            self._draw(part, at)
            self.known.update(zip(part, range(at, at + len(part)), strict=True))
        known = self.known
        out = [np.fromiter(map(known.__getitem__, s.items()), np.int64, len(s)) for s in sets]
        for at in out:
            self.uses[at] += 1
        return out

    def _make_room(self, keep: int) -> None:
        names, n = list(self.known), len(self.known)
        best = np.sort(np.argsort(-self.uses[:n], kind="stable")[:keep])
        self.rank[: len(best)], self.sign[: len(best)] = self.rank[best], self.sign[best]
        self.uses[: len(best)], self.uses[len(best) :] = self.uses[best] // 2, 0
        self.known = {names[i]: k for k, i in enumerate(best.tolist())}

    def signatures(self, sets: list[dict[str, int]]) -> list[np.ndarray | None]:
        """16 bits a sample; None for an empty set."""
        out: list[np.ndarray | None] = []
        group: list[dict[str, int]] = []
        for s in sets:
            if sum(map(len, group)) + len(s) > self.most:
                out += self._signatures(group)
                group = []
            if len(s) > self.most:  # the lowest rank of parts is the lowest of all
                items = list(s.items())
                parts = [self._lowest(self._places([dict(items[i : i + self.most])])[0]) for i in range(0, len(items), self.most)]
                ranks, signs = np.stack([p[0] for p in parts]), np.stack([p[1] for p in parts])
                out.append(signs[ranks.argmin(0), np.arange(self.samples)])
            else:
                group.append(s)
        return out + self._signatures(group)

    def _signatures(self, sets: list[dict[str, int]]) -> list[np.ndarray | None]:
        return [self._lowest(at)[1] if len(at) else None for at in self._places(sets)]

    def _lowest(self, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        rank, every = self.rank[at], np.arange(self.samples)
        low = rank.argmin(0)
        return rank[low, every], self.sign[at[low], every]


def terms(text: str) -> dict[str, int]:
    """Words with the number of times they occur."""
    return Counter(text.lower().split())


def likeness(a: np.ndarray | None, b: np.ndarray | None) -> float:
    """Share of agreeing samples; two empty sets are alike, an empty one is unlike all others."""
    if a is None or b is None:
        return 1.0 if a is None and b is None else 0.0
    return float((a == b).mean())


def as_hex(sig: np.ndarray | None) -> str:
    return "" if sig is None else sig.astype(">u2").tobytes().hex()


def _bucket(key: Column, splits: list[int], fine: int) -> Column:
    """Number of the key's range, rising with the key: a balanced comparison tree over `splits`,
    each range cut evenly into `fine` parts."""
    if len(splits) < 2:
        return F.lit(0).cast("long")

    def tree(lo: int, hi: int) -> Column:
        if lo == hi:
            a, b = splits[lo], splits[lo + 1]
            part = F.floor((key.cast("double") - F.lit(float(a))) / F.lit(float(b - a)) * fine)
            return F.lit(lo * fine).cast("long") + F.greatest(F.lit(0), F.least(F.lit(fine - 1), part))
        mid = (lo + hi) // 2
        return F.when(key < F.lit(splits[mid + 1]), tree(lo, mid)).otherwise(tree(mid + 1, hi))

    return tree(0, len(splits) - 2)


def in_descending_pairs(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(bucket, halo, key, doc_id, text) in partitions sorted so that within a bucket every
    document stands before the next one in descending order of ids (repeated ids: by text), the
    first of the following bucket closing it as a halo row. One shuffle of the texts; what the
    driver learns is a maximum for each bucket."""
    spark = docs.sparkSession
    low = -(1 << 63)
    keyed = docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(low)).alias("key"), F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    parts = shuffle_parts(spark)
    coarse = min(4 * parts, 128)
    cuts = keyed.where(F.col("key") > low).approxQuantile("key", [i / coarse for i in range(coarse + 1)], 0.25 / coarse)
    bucket = _bucket(F.col("key"), sorted({int(x) for x in cuts}), -(-4 * parts // coarse))
    keyed = keyed.withColumn("bucket", bucket)
    tops = sorted((r.bucket, r.top) for r in keyed.groupBy("bucket").agg(F.max("key").alias("top")).collect())
    heads = [(top, tops[(i + 1) % len(tops)][0]) for i, (_, top) in enumerate(tops)]
    heads = spark.createDataFrame(heads, "top long, to long")  # one row a bucket
    keyed = keyed.join(F.broadcast(heads), F.col("key") == F.col("top"), "left")
    here, there = F.struct(F.col("bucket"), F.lit(0).alias("halo")), F.struct(F.col("to").alias("bucket"), F.lit(1).alias("halo"))
    keyed = keyed.withColumn("at", F.explode(F.when(F.col("to").isNull(), F.array(here)).otherwise(F.array(here, there))))
    keyed = keyed.select("at.bucket", "at.halo", "key", "doc_id", "text")
    return keyed.repartition(parts, "bucket").sortWithinPartitions("bucket", "halo", F.desc("key"), F.desc("text"))


SCHEMA = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def _compare(samples: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sampler, last = WeightedSampler(samples), None
        for b in text_slices(batches):
            rows = list(zip(*(b.column(i).to_pylist() for i in (0, 1, 3, 4)), strict=True))
            texts = [r[3] or "" for r in rows]
            signs = sampler.signatures([terms(t) for t in texts])
            line = [(*r[:3], t, s) for r, t, s in zip(rows, texts, signs, strict=True)]
            pairs = [(x, y) for x, y in zip([last, *line] if last else line, line if last else line[1:], strict=False) if not x[1] and x[0] == y[0]]
            last = line[-1]
            edits = []
            for x, y in pairs:
                third = len(x[3]) // 3
                edits.append(x[3][: len(x[3]) - third] + y[3][:third])
            new = sampler.signatures([terms(t) for t in edits])
            out = [(x[2], len(x[3]), hashlib.sha256(t.encode()).hexdigest(), as_hex(x[4]), as_hex(s), likeness(x[4], s), likeness(x[4], y[4])) for (x, y), t, s in zip(pairs, edits, new, strict=True)]
            if out:
                cols, kinds = list(zip(*out, strict=True)), (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64())
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds, strict=True)], names=[x.split()[0] for x in SCHEMA.split(", ")])

    return run


def compare_with_next(docs: DataFrame, samples: int = SAMPLES, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Fingerprints of every whole text and of its edited text (its last third replaced by as many
    first characters of the next document, descending ids, the first after the last), and how
    like each is to the document's own.

    A null text counts as empty; an empty text has an empty fingerprint, like only to another
    empty one. Null ids come last in the order; rows of equal id follow each other by text. A
    single row is its own next document; an empty table gives no rows. Extra columns are ignored.
    """
    return small_batches(in_descending_pairs(docs, id_col, text_col)).mapInArrow(_compare(samples), SCHEMA)


def fingerprint(docs: DataFrame, samples: int = SAMPLES, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id and fingerprint of every text, without any shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sampler = WeightedSampler(samples)
        for b in text_slices(batches):
            signs = sampler.signatures([terms(t or "") for t in b.column(1).to_pylist()])
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([as_hex(s) for s in signs], pa.string())], names=["doc_id", "fingerprint"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col)).mapInArrow(run, "doc_id long, fingerprint string")
