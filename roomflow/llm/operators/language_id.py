"""Language identification by prediction by partial matching over bytes."""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..common import small_batches, text_slices

UNKNOWN = "und"
LETTER = re.compile(r"[^\W\d_]")
SLICE = 1 << 19  # bytes scored at a time
GENERAL = 64  # bytes of evidence that a score rests on at most


@dataclass
class PpmModel:
    """Frozen statistics of all languages over one shared context tree.

    A node is a byte string seen in training; step[j] leads from a node of length j and a next
    byte class to the node of length j + 1 (0: none). cost[j][node] is the exact code length, in
    bits and for each language, of the node's last byte after the bytes before it; escape[j][node]
    is the cost of leaving the node as a context (0 where a language never saw it)."""

    languages: list[str]
    classes: np.ndarray
    step: list[np.ndarray]
    cost: list[np.ndarray]
    escape: list[np.ndarray]

    @property
    def order(self) -> int:
        return len(self.cost) - 1

    def nodes(self, sym: np.ndarray) -> list[np.ndarray]:
        """Node of each length that ends at every position."""
        width, out = int(self.classes.max()) + 1, [sym]
        for step in self.step:
            before = np.zeros_like(sym)
            before[1:] = out[-1][:-1]
            out.append(step[before * width + sym] * (before > 0))
        return out

    def position_costs(self, sym: np.ndarray) -> np.ndarray:
        """Bits of every position for each language: the longest known context that has the byte
        pays its cost, contexts longer than that pay their escapes."""
        nodes = self.nodes(sym)
        out = self.cost[-1][nodes[-1]]
        at = np.flatnonzero(nodes[-1] == 0)
        paid = np.zeros((len(at), out.shape[1]), np.float32)
        for j in range(self.order - 1, -1, -1):
            inner = at > 0
            paid[inner] += self.escape[j][nodes[j][at[inner] - 1]]
            hit = (nodes[j][at] > 0) if j else np.ones(len(at), bool)
            out[at[hit]] = paid[hit] + self.cost[j][nodes[j][at[hit]]]
            at, paid = at[~hit], paid[~hit]
        return out

    def bits(self, texts: list[bytes]) -> np.ndarray:
        """Code length of every text under each language; whole texts, in slices that carry their
        context over."""
        total, keep = np.zeros((len(texts), len(self.languages))), self.order + 1
        parts, owner, skip = [], [], []
        size = 0

        def flush() -> None:
            if not parts:
                return
            sym = self.classes[np.frombuffer(b"".join(parts), np.uint8)].astype(np.int32)
            ends = np.cumsum([len(p) for p in parts])
            starts = ends - [len(p) for p in parts]
            sym_of = self._separated(sym, starts)
            costs = self.position_costs(sym_of)
            # a separator stands before each part
            first = starts + np.arange(1, len(parts) + 1) + np.array(skip)
            sums = np.add.reduceat(np.vstack([costs, np.zeros((1, costs.shape[1]), np.float32)]), np.column_stack([first, ends + np.arange(1, len(parts) + 1)]).ravel(), axis=0, dtype=np.float64)[::2]
            empty = first >= ends + np.arange(1, len(parts) + 1)
            sums[empty] = 0
            np.add.at(total, owner, sums)
            parts.clear(), owner.clear(), skip.clear()

        for i, t in enumerate(texts):
            for at in range(0, len(t), SLICE):
                back = min(at, keep)
                parts.append(t[at - back : at + SLICE])
                owner.append(i), skip.append(back)
                size += len(parts[-1])
                if size >= SLICE:
                    flush()
                    size = 0
        flush()
        return total

    @staticmethod
    def _separated(sym: np.ndarray, starts: np.ndarray) -> np.ndarray:
        """Puts class 0, which belongs to no node, before each part: no context crosses it."""
        return np.insert(sym, starts, 0)


def train(samples: dict[str, list[bytes]], order: int = 4) -> PpmModel:
    """Counts the samples of every language; escapes by method C (a context's number of different
    successors), no exclusion. Bytes that no language saw share one class."""
    languages = sorted(samples)
    if not languages:
        return PpmModel([], np.zeros(256, np.int32), [], [], [])
    docs = [(i, np.frombuffer(d, np.uint8)) for i, k in enumerate(languages) for d in samples[k]]
    seen = np.zeros(256, bool)
    for _, d in docs:
        seen[d] = True
    classes = np.where(seen, np.cumsum(seen), 0).astype(np.int32)
    width = int(classes.max()) + 1
    empty = np.zeros(1, np.int32)
    sym = np.concatenate([x for _, d in docs for x in (empty, classes[d])] or [empty])
    lang = np.concatenate([np.full(len(d) + 1, i, np.int32) for i, d in docs] or [empty])
    n, nodes, steps, suffix, parents = len(languages), [sym], [], [None], [None]
    for _ in range(order):
        before = np.zeros_like(sym)
        before[1:] = nodes[-1][:-1]
        ok = (before > 0) & (sym > 0)
        code = before[ok].astype(np.int64) * width + sym[ok]
        found, first, inverse = np.unique(code, return_index=True, return_inverse=True)
        step = np.zeros((int(nodes[-1].max()) + 1) * width, np.int32)
        step[found] = np.arange(1, len(found) + 1)
        own = np.zeros_like(sym)
        own[ok] = inverse + 1
        suffix.append(np.concatenate([[0], nodes[-1][np.flatnonzero(ok)[first]]]))
        parents.append(np.concatenate([[0], found // width]).astype(np.int64))
        steps.append(step)
        nodes.append(own)
    cost, escape = [], []
    with np.errstate(divide="ignore", invalid="ignore"):
        for j, own in enumerate(nodes):
            count = np.stack([np.bincount(own[lang == i], minlength=int(own.max()) + 1) for i in range(n)], 1).astype(np.float64)
            count[0] = 0
            if j == 0:
                total, kinds = np.broadcast_to(count.sum(0), count.shape), np.broadcast_to((count > 0).sum(0), count.shape)
                leave = -np.log2(kinds / (total + kinds))
                lower = np.full(count.shape, 8.0)
            else:
                tot, kind = (np.stack([np.bincount(parents[j], x[:, i], minlength=len(nodes_at)) for i in range(n)], 1) for x in (count, (count > 0) * 1.0))
                esc = np.where(tot > 0, -np.log2(kind / (tot + kind)), 0.0)
                esc[0] = 0
                escape.append(esc.astype(np.float32))
                total, kinds, leave = tot[parents[j]], kind[parents[j]], esc[parents[j]]
                lower = cost[-1][suffix[j]]
            c = np.where(count > 0, -np.log2(count / (total + kinds)), leave + lower)
            if j:
                c[0] = 0
            cost.append(c.astype(np.float32))
            nodes_at = count
    return PpmModel(languages, classes, steps, cost, escape)


def training_sample(docs: DataFrame, training: Column, bytes_per_language: int, doc_bytes: int, lang_col: str, text_col: str, id_col: str) -> dict[str, list[bytes]]:
    """Texts of labelled rows by language: about `bytes_per_language` bytes of each, chosen by a
    hash of the id at the rate that the language's total size asks for, `doc_bytes` of a text at
    most. The driver holds no more than that for each language."""
    rows = docs.where(training & F.col(lang_col).isNotNull() & (F.length(text_col) > 0)).select(
        F.col(lang_col).alias("lang"), F.left(F.col(text_col), F.lit(doc_bytes)).alias("text"), F.pmod(F.xxhash64(F.col(id_col), F.lit("sample")), F.lit(1_000_000)).alias("h")
    )
    sizes = rows.groupBy("lang").agg(F.sum(F.octet_length("text")).alias("n"))
    rate = {r.lang: max(1, round(1e6 * bytes_per_language / max(1, r.n))) for r in sizes.collect()}
    if not rate:
        return {}
    limit = F.create_map(*[x for k, v in sorted(rate.items()) for x in (F.lit(k), F.lit(v))])
    out: dict[str, list[bytes]] = {k: [] for k in rate}
    for r in rows.where(F.col("h") < limit[F.col("lang")]).orderBy("lang", "h", "text").toLocalIterator():
        if sum(map(len, out[r.lang])) < 2 * bytes_per_language:
            out[r.lang].append(r.text.encode())
    return {k: v for k, v in out.items() if v}


def predict(docs: DataFrame, model: PpmModel, id_col: str = "doc_id", text_col: str = "text", keep: list[str] | None = None) -> DataFrame:
    """`keep` columns (default: the id) with lang_pred, score and bits_per_byte for whole texts.

    The language with the shortest code wins, the first by name among equals. The score is its
    posterior under equal priors, with the evidence scaled down to 64 bytes of text. A null text,
    or one without a letter, is `und` with score 0; so is every text when nothing was learned.
    """
    keep = keep or [id_col]
    shared = docs.sparkSession.sparkContext.broadcast(model)
    fields = [docs.schema[c] for c in keep]
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in fields) + ", lang_pred string, score double, bits_per_byte double"

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for b in text_slices(batches):
            texts = b.column(b.num_columns - 1).to_pylist()
            able = [i for i, t in enumerate(texts) if t and m.languages and LETTER.search(t)]
            raw = [texts[i].encode() for i in able]
            lang, score, rate = [UNKNOWN] * len(texts), [0.0] * len(texts), [None] * len(texts)
            if able:
                bits, size = m.bits(raw), np.array([len(r) for r in raw])
                best = bits.argmin(1)
                gap = (bits - bits.min(1, keepdims=True)) * np.minimum(1, GENERAL / size)[:, None]
                p = 1 / np.exp2(-gap).sum(1)
                for k, i in enumerate(able):
                    lang[i], score[i], rate[i] = m.languages[best[k]], float(p[k]), float(bits[k, best[k]] / size[k])
            yield pa.RecordBatch.from_arrays([*b.columns[:-1], pa.array(lang, pa.string()), pa.array(score, pa.float64()), pa.array(rate, pa.float64())], names=[*keep, "lang_pred", "score", "bits_per_byte"])

    return small_batches(docs.select(*keep, F.col(text_col).alias("_text"))).mapInArrow(score, schema)


def held_out(id_col: Column) -> Column:
    """crc32 of the id as text is divisible by 5; a null id is never held out."""
    return F.coalesce(F.pmod(F.crc32(id_col.cast("string")), F.lit(5)) == 0, F.lit(False))


def fit(docs: DataFrame, order: int = 4, bytes_per_language: int = 400_000, doc_bytes: int = 20_000, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> PpmModel:
    """Learns from a bounded sample of the labelled rows that are not held out."""
    return train(training_sample(docs, ~held_out(F.col(id_col)), bytes_per_language, doc_bytes, lang_col, text_col, id_col), order)


def identify(docs: DataFrame, **options) -> DataFrame:
    """doc_id, held_out, lang_pred, score, bits_per_byte for every row of `docs`. Repeated rows
    get equal predictions; an empty table or one without labels yields no or only `und` rows."""
    return predict(docs, fit(docs, **options)).select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score", "bits_per_byte")
