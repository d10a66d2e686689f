"""Removal of long repeated substrings by longest-previous-factor arrays over suffix arrays."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..common import shuffle_parts, small_batches, staged, text_slices
from .fingerprints import MIX2, _mixed

GRAM = 64  # bytes of an anchor
SEGMENT = 1 << 19  # windows handled at a time
PLACE = np.uint64((1 << 20) - 1)
BATCH_BYTES = 1 << 18  # of contexts in one suffix array, unless one group has more
MOST_CONTEXTS = 2000  # of one anchor in one suffix array; more are refined step by step
STEPS = (48, 7, 1)  # windows of a node in each refinement step
BROADCAST_DOCS = 2_000_000
#: Fixed value: an odd base for polynomial hashes modulo 2^64; each byte stands for a random word.
BASE = np.uint64(0x9FB21C651E98DF25)
BYTE_WORDS = _mixed(np.arange(1, 257, dtype=np.uint64) * MIX2)

ANCHOR = "doc_id long, text_id long, key long, c1 long, c2 long, lo long, hi long, at long"


def gram_hashes(x: np.ndarray, size: int) -> np.ndarray:
    """Hash of the `size` bytes from every place on."""
    n = len(x)
    powers = np.full(n, BASE)
    powers[0] = 1
    powers = np.cumprod(powers)
    inverse = np.full(n, np.uint64(pow(int(BASE), -1, 1 << 64)))
    inverse[0] = 1
    inverse = np.cumprod(inverse)
    sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(BYTE_WORDS[x] * powers)])
    return _mixed((sums[size:] - sums[:-size]) * inverse[: n - size + 1])


def window_minima(h: np.ndarray, width: int) -> np.ndarray:
    """Minimum of every `width` neighbours, from running minima to both sides in blocks."""
    n = len(h)
    pad = -n % width
    blocks = np.concatenate([h, np.full(pad, np.iinfo(h.dtype).max, h.dtype)]).reshape(-1, width)
    left = np.minimum.accumulate(blocks, 1).ravel()
    right = np.minimum.accumulate(blocks[:, ::-1], 1)[:, ::-1].ravel()
    return np.minimum(right[: n - width + 1], left[width - 1 : n])


def anchors(x: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """For every `window` bytes, the leftmost gram of smallest hash is the window's anchor: equal
    windows have equal anchors at equal places. Returns, for each run of windows with one anchor:
    anchor place, its hash, first and last window start."""
    h = gram_hashes(x, GRAM)
    low = window_minima((h & ~PLACE) | np.arange(len(h), dtype=np.uint64), window - GRAM + 1)
    place = (low & PLACE).astype(np.int64)
    first = np.flatnonzero(np.concatenate([[True], place[1:] != place[:-1]]))
    last = np.concatenate([first[1:], [len(place)]]) - 1
    return place[first], h[place[first]], first, last


def _anchors(window: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = [c.split()[0] for c in ANCHOR.split(", ")]

        def emit(held: list[tuple[int, int, int, bytes]]) -> pa.RecordBatch:
            raw = b"".join(h[3] for h in held)
            ends = np.cumsum([len(h[3]) for h in held])
            place, key, first, last = anchors(np.frombuffer(raw, np.uint8), window)
            # runs end with their document; windows that would leave it don't count
            doc = np.searchsorted(ends, first, "right")
            spread = np.searchsorted(ends, last, "right") - doc
            if spread.any():
                again = np.repeat(np.arange(len(first)), spread + 1)
                step = np.arange(len(again)) - np.repeat(np.cumsum(spread + 1) - spread - 1, spread + 1)
                doc = doc[again] + step
                start = ends - [len(h[3]) for h in held]
                first, last, place, key = np.maximum(first[again], start[doc]), np.minimum(last[again], ends[doc] - 1), place[again], key[again]
            last = np.minimum(last, ends[doc] - window)
            ok = first <= last
            doc, first, last, place, key = doc[ok], first[ok], last[ok], place[ok], key[ok]
            begin = (ends - [len(h[3]) for h in held] - [h[2] for h in held])[doc]
            hashes = [xxhash.xxh128_digest(raw[a : b + window], p - a) for a, b, p in zip(first.tolist(), last.tolist(), place.tolist(), strict=True)]
            two = np.frombuffer(b"".join(hashes), np.int64).reshape(-1, 2)
            ids = pa.array([h[0] for h in held], pa.int64()).take(pa.array(doc))
            return pa.RecordBatch.from_arrays([ids, pa.array(np.array([h[1] for h in held])[doc]), pa.array(key.view(np.int64)), pa.array(two[:, 0]), pa.array(two[:, 1]), pa.array(first - begin), pa.array(last - begin), pa.array(place - first)], names=names)

        held, size = [], 0
        for b in text_slices(batches):
            for doc, text_id, text in zip(*(c.to_pylist() for c in b.columns), strict=True):
                data = (text or "").encode()
                for at in range(0, len(data) - window + 1, SEGMENT):
                    part = data[at : at + SEGMENT + window - 1]
                    if size + len(part) > PLACE:
                        yield emit(held)
                        held, size = [], 0
                    held.append((doc, text_id, at, part))
                    size += len(part)
                if size >= SEGMENT:
                    yield emit(held)
                    held, size = [], 0
        if held:
            yield emit(held)

    return run


def _previous_smaller(pos: np.ndarray) -> np.ndarray:
    """Index of the nearest earlier entry with a smaller value, -1 if none: a descent over a table
    of minima of doubling lengths."""
    n, table = len(pos), [pos]
    while (1 << len(table)) <= n:
        half = 1 << (len(table) - 1)
        table.append(np.minimum(table[-1][half:], table[-1][:-half]))
    at = np.arange(n)
    for k in range(len(table) - 1, -1, -1):
        start = at - (1 << k)
        go = start >= 0
        go[go] = table[k][start[go]] > pos[go]
        at = np.where(go, start, at)
    return at - 1


def previous_factors(pos: np.ndarray, lcp: np.ndarray) -> np.ndarray:
    """Longest previous factor of every suffix, in suffix order. `pos` is the suffixes' place in
    the text order, lcp[i] the common prefix of suffixes i - 1 and i (lcp[0] = 0). The earlier
    match of greatest length is the previous or the next smaller place in suffix order."""
    n, table = len(pos), [lcp]
    while (1 << len(table)) <= n:
        half = 1 << (len(table) - 1)
        table.append(np.minimum(table[-1][half:], table[-1][:-half]))

    def common(a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Least lcp in (a, b], a < b."""
        k = np.frexp((b - a).astype(np.float64))[1] - 1
        out = np.empty(len(a), lcp.dtype)
        for level in np.unique(k):
            own = k == level
            out[own] = np.minimum(table[level][a[own] + 1], table[level][b[own] + 1 - (1 << level)])
        return out

    out, every = np.zeros(n, lcp.dtype), np.arange(n)
    before, after = _previous_smaller(pos), n - 1 - _previous_smaller(pos[::-1])[::-1]
    own = before >= 0
    out[own] = common(before[own], every[own])
    own = after < n
    out[own] = np.maximum(out[own], common(every[own], after[own]))
    return out


def repeated_windows(groups: np.ndarray, texts: list[bytes], window: int, later_only: bool) -> list[np.ndarray]:
    """For each text, which of its windows occur in its group elsewhere (or, with `later_only`,
    earlier in the order of the texts).

    All window starts of all texts are sorted by group and content: the suffix array of these
    places, read `window` bytes deep. From it come common prefixes and longest previous factors,
    and by reversing the text order longest next factors.
    """
    counts = np.array([len(t) - window + 1 for t in texts])
    rows = np.empty((counts.sum(), window + 4), np.uint8)
    at = 0
    for g, t, n in zip(groups, texts, counts, strict=True):
        rows[at : at + n, :4] = np.frombuffer(int(g).to_bytes(4, "big"), np.uint8)
        rows[at : at + n, 4:] = np.lib.stride_tricks.sliding_window_view(np.frombuffer(t, np.uint8), window)
        at += n
    order = np.argsort(rows.view(f"S{window + 4}").ravel(), kind="stable")
    differs = np.empty(len(order), np.int32)
    differs[0] = 0
    for i in range(1, len(order), 8192):  # common prefixes, at most window + 4 bytes deep
        own = rows[order[i - 1 : i + 8192]]
        unlike = own[1:] != own[:-1]
        differs[i : i + 8192] = np.where(unlike.any(1), unlike.argmax(1), window + 4)
    lcp = np.maximum(differs - 4, 0)
    # a factor is no longer than the longer of the two neighbouring common prefixes
    able = np.maximum(lcp, np.concatenate([lcp[1:], [0]])) >= window
    found = np.zeros(len(order), bool)
    if able.any():
        pos, near = order[able], np.where(np.concatenate([[False], able[:-1]])[able], lcp[able], 0)
        factor = previous_factors(pos, near)
        if not later_only:
            factor = np.maximum(factor, previous_factors(-pos, near))
        found[pos] = factor >= window
    return np.split(found, np.cumsum(counts)[:-1])


def _runs(flags: np.ndarray) -> list[tuple[int, int]]:
    """First and last index of each run of true values."""
    edge = np.flatnonzero(np.diff(np.concatenate([[0], flags.astype(np.int8), [0]])))
    return list(zip(edge[::2].tolist(), (edge[1::2] - 1).tolist(), strict=True))


SPAN = "doc_id long, text_id long, s long, e long"
CONTEXT = "doc_id long, text_id long, key long, n long, members long, lo long, hi long, at long, body binary"


def _cut_contexts(window: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = [c.split()[0] for c in CONTEXT.split(", ")]
        kinds = [pa.int64()] * 8 + [pa.binary()]
        for b in text_slices(batches):
            out = []
            for doc, text_id, text, asked in zip(*(c.to_pylist() for c in b.columns), strict=True):
                data = text.encode()
                out += [(doc, text_id, r["key"], r["n"], r["members"], r["lo"], r["hi"], r["at"], data[r["lo"] : r["hi"] + window]) for r in asked]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out, strict=True), kinds, strict=True)], names=names)

    return run


def _resolve(window: int, later_only: bool):
    """Contexts come sorted by key; whole groups are gathered into suffix arrays of bounded size."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def solve(rows: list[dict]) -> pa.RecordBatch:
            rows.sort(key=lambda r: (r["key"], r["doc_id"] is None, r["doc_id"] or 0, r["text_id"], r["lo"]))
            group = np.unique([r["key"] for r in rows], return_inverse=True)[1]
            out = []
            for r, flags in zip(rows, repeated_windows(group, [r["body"] for r in rows], window, later_only), strict=True):
                if later_only or r["n"] == 1:
                    out += [(r["doc_id"], r["text_id"], r["lo"] + a, r["lo"] + b + window) for a, b in _runs(flags)]
            cols = list(zip(*out, strict=True)) or [[]] * 4
            return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], names=["doc_id", "text_id", "s", "e"])

        held, size = [], 0
        for b in batches:
            for i in range(0, b.num_rows, 512):
                for r in b.slice(i, 512).to_pylist():
                    if size >= BATCH_BYTES and r["key"] != held[-1]["key"]:
                        yield solve(held)
                        held, size = [], 0
                    held.append(r)
                    size += len(r["body"])
        if held:
            yield solve(held)

    return run


NODE = CONTEXT + ", done boolean, slab long, core string, whole string, a long, b long"


def _nodes(step: int, window: int):
    """Cuts what a context owns into nodes of `step` windows, counted from the anchor. `core` is
    what all windows of the slab share; `whole` is all bytes of the node's own windows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = None
        for b in batches:
            for i in range(0, b.num_rows, 256):
                part, out = b.slice(i, 256), []
                for r in part.to_pylist():
                    place, body, x = r["lo"] + r["at"], r["body"], r["a"]
                    while x <= r["b"]:
                        slab = (x - place) // step
                        y = min(r["b"], place + slab * step + step - 1)
                        first, last = place + slab * step, place + slab * step + step - 1
                        core = xxhash.xxh128_hexdigest(body[last - r["lo"] : first - r["lo"] + window])
                        whole = xxhash.xxh128_hexdigest(body[x - r["lo"] : y - r["lo"] + window], (x - first) * 1000 + y - x)
                        out.append(r | {"slab": slab, "core": core, "whole": whole, "a": x, "b": y})
                        x = y + 1
                schema = schema or pa.schema([(c.split()[0], {"long": pa.int64(), "binary": pa.binary(), "boolean": pa.bool_(), "string": pa.string()}[c.split()[1]]) for c in NODE.split(", ")])
                yield pa.RecordBatch.from_pylist(out, schema=schema)

    return run


def _refine(contexts: DataFrame, window: int, later_only: bool) -> DataFrame:
    """Spans of groups too large for one suffix array, by counting: a node whose windows all
    occur elsewhere is a span, one whose core occurs nowhere else is none, any other is cut
    further, down to single windows. Counts combine on the map side, so nothing is gathered."""
    order = F.struct("doc_id", "text_id", "a")
    nodes = contexts.withColumns({"done": (F.col("n") > 1) & F.lit(not later_only), "a": F.col("lo"), "b": F.col("hi")})
    spans = None
    for step in STEPS:
        cut = staged(nodes.select(*[c.split()[0] for c in CONTEXT.split(", ")], "done", "a", "b").mapInArrow(_nodes(step, window), NODE), "nodes")
        alike = staged(cut.groupBy("key", "slab", "core", "whole").agg(F.count("*").alias("same"), F.min(order).alias("first"), F.max(~F.col("done")).alias("open")), "alike")
        cores = alike.groupBy("key", "slab", "core").agg(F.count("*").alias("kinds"), F.max(F.col("open") & (F.lit(later_only) | (F.col("same") == 1))).alias("asked"))
        cores = staged(cores.where("kinds > 1 AND asked"), "cores")
        seen = cut.join(alike.drop("open"), ["key", "slab", "core", "whole"]).withColumn("own", order.eqNullSafe(F.col("first")))
        hit = (F.col("same") > 1) & ~F.col("done") & (~F.col("own") if later_only else F.lit(True))
        new = seen.where(hit).select("doc_id", "text_id", F.col("a").alias("s"), (F.col("b") + window).alias("e"))
        spans = new if spans is None else spans.unionByName(new)
        nodes = seen.where("own").join(cores, ["key", "slab", "core"])
        nodes = nodes.withColumn("done", F.col("done") | ((F.col("same") > 1) & F.lit(not later_only)))
    return spans


def _identified(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    text: Column = F.coalesce(F.col(text_col), F.lit(""))
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.xxhash64(text).alias("text_id"), text.alias("text"))


def repeated_spans(docs: DataFrame, window: int = 400, later_only: bool = False, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, text_id, s, e): byte spans of a text that strings of `window` bytes cover which
    also start elsewhere (with `later_only`: earlier, in the order of ids). Spans may overlap.

    Every `window` bytes have one anchor, a gram of smallest hash, which depends on their content
    alone; so equal strings meet under equal anchors. Neighbouring windows of one anchor form a
    context. Contexts that occur once under an anchor that occurs once are settled by counting, as
    are identical contexts (the inside of copies, however many). What is left are the borders of
    repeats: different contexts under one anchor, one of each, which suffix arrays and longest
    previous factors settle exactly, group by group.

    One anchor may have a third of all contexts (a line in very many documents). Counts combine on
    the map side and are staged before they are joined, so that both sides of every join on an
    anchor are plain shuffles, whose hot keys the adaptive planner splits.
    """
    spark = docs.sparkSession
    texts = _identified(docs, id_col, text_col)
    found = staged(small_batches(texts).mapInArrow(_anchors(window), ANCHOR), "anchors")
    several = staged(found.groupBy("key").agg(F.count("*").alias("k")).where("k > 1").select("key"), "several")
    found = staged(found.join(several, "key"), "shared-anchors")
    place = F.struct("doc_id", "text_id", "lo", "hi", "at")
    alike = staged(found.groupBy("key", "c1", "c2").agg(F.count("*").alias("n"), F.min(place).alias("first")), "contexts")
    whole = found.join(alike.where("n > 1"), ["key", "c1", "c2"])
    if later_only:
        whole = whole.where(~place.eqNullSafe(F.col("first")))
    spans = whole.select("doc_id", "text_id", F.col("lo").alias("s"), (F.col("hi") + window).alias("e"))

    asked = alike.groupBy("key").agg(F.count("*").alias("members"), F.min("n").alias("least")).where("members > 1" if later_only else "members > 1 AND least = 1").drop("least")
    asked = staged(asked, "asked-keys")
    edges = alike.join(asked, "key").select("first.doc_id", "first.text_id", F.struct("key", "n", "members", "first.lo", "first.hi", "first.at").alias("r"))
    edges = staged(edges.groupBy("doc_id", "text_id").agg(F.collect_list("r").alias("asked")), "asked")
    ids = edges.select(F.col("doc_id").alias("_id")).distinct()
    able = texts.join(F.broadcast(ids), F.col("doc_id").eqNullSafe(F.col("_id")), "left_semi") if edges.count() <= BROADCAST_DOCS else texts
    able = able.withColumnsRenamed({"doc_id": "_doc", "text_id": "_text"})
    joined = able.join(edges, F.col("_doc").eqNullSafe(F.col("doc_id")) & (F.col("_text") == F.col("text_id")))
    contexts = staged(joined.select("doc_id", "text_id", "text", "asked").mapInArrow(_cut_contexts(window), CONTEXT), "context-texts")
    usual = contexts.where(F.col("members") <= MOST_CONTEXTS).repartition(4 * shuffle_parts(spark), "key").sortWithinPartitions("key")
    spans = spans.unionByName(usual.mapInArrow(_resolve(window, later_only), SPAN))
    large = contexts.where(F.col("members") > MOST_CONTEXTS)
    return spans if large.isEmpty() else spans.unionByName(_refine(large, window, later_only))


RESULT = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string"


def _merged(spans: list[dict] | None) -> list[list[int]]:
    out: list[list[int]] = []
    for s, e in sorted((x["s"], x["e"]) for x in spans or ()):
        if out and s <= out[-1][1]:
            out[-1][1] = max(out[-1][1], e)
        else:
            out.append([s, e])
    return out


def _apply(with_text: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = [pa.int64()] * 4 + [pa.string()] * (1 + with_text)
        names = [c.split()[0] for c in RESULT.split(", ")] + ["kept"] * with_text
        for b in text_slices(batches):
            out = []
            for doc, text, spans in zip(*(c.to_pylist() for c in b.columns), strict=True):
                data, runs = text.encode(), _merged(spans)
                cuts = [0, *(x for r in runs for x in r), len(data)]
                kept = b"".join(data[i:j] for i, j in zip(cuts[::2], cuts[1::2], strict=True))
                row = (doc, len(data), len(data) - len(kept), len(runs), hashlib.sha256(kept).hexdigest())
                out.append((*row, kept.decode(errors="ignore")) if with_text else row)
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out, strict=True), kinds, strict=True)], names=names)

    return run


def remove_repeats(docs: DataFrame, window: int = 400, later_only: bool = False, with_text: bool = False, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per row: doc_id, n_bytes, n_removed, n_spans, kept_sha256 (and `kept`, the remaining text
    without characters cut in half, with `with_text`).

    Removes each byte covered by a string of `window` bytes that also starts elsewhere, or, with
    `later_only`, that starts earlier: then the first copy stays. Null texts are empty; texts
    shorter than the window stay whole. Rows repeated whole are copies of each other: without
    `later_only` both lose what is long enough, with it they share one verdict. Extra columns are
    ignored; an empty table gives no rows.
    """
    spans = repeated_spans(docs, window, later_only, id_col, text_col).groupBy("doc_id", "text_id").agg(F.collect_list(F.struct("s", "e")).alias("spans"))
    spans = spans.withColumnsRenamed({"doc_id": "_doc", "text_id": "_text"})
    texts = _identified(docs, id_col, text_col)
    joined = texts.join(spans, F.col("doc_id").eqNullSafe(F.col("_doc")) & (F.col("text_id") == F.col("_text")), "left")
    return small_batches(joined.select("doc_id", "text", "spans")).mapInArrow(_apply(with_text), RESULT + ", kept string" * with_text)
