"""Best-fit packing of token sequences by minimum bin slack over a histogram of lengths."""

from __future__ import annotations

import functools
import os
import re
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..common import small_batches, staged, text_slices

PIECE = "doc_id long, row long, piece int, start long, length long, ids_crc32 long"
SALTS = 64
CHUNK = re.compile("[^ \t\n\r]+")
PLAIN = re.compile("[!-&(-~À-ÖØ-öø-ÿ]+")
PART = re.compile("[A-Za-zÀ-ÖØ-öø-ÿ]+|[0-9]|[^0-9A-Za-zÀ-ÖØ-öø-ÿ]+")


def byte_letters() -> dict[int, str]:
    """The tokenizer's letters for bytes: printable bytes stand for themselves, the others for the
    characters from 256 on, in order."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in plain]
    return {b: chr(b) for b in plain} | {b: chr(256 + i) for i, b in enumerate(rest)}


class ChunkEncoder:
    """Ids of whole texts, encoded one white-space-free chunk at a time.

    The tokenizer's pre-tokenizer drops white space and never matches across it, and no character
    composes with a preceding blank, so the ids of a text are those of its chunks in turn. Chunks
    repeat, and so the ids of up to `most` different ones are kept, and of as many of their parts.
    A chunk of Latin-1 letters and ASCII signs without an apostrophe falls into parts (a run of
    letters, a digit, a run of signs) that the pre-tokenizer would make too, and these go straight
    to the merge model; all other chunks, and those with a string that the tokenizer has added to
    its vocabulary (such as a mark of a text's end), take the tokenizer's whole way.
    """

    def __init__(self, path: str, most: int = 100_000):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # Spark has a task on every core
        from tokenizers import Tokenizer

        self.tokenizer, self.known, self.parts, self.most = Tokenizer.from_file(path), {}, {}, most
        self.model, self.letters = self.tokenizer.model, byte_letters()
        added = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.added = re.compile("|".join(map(re.escape, added)) if added else r"(?!)")

    def _part(self, part: str) -> bytes:
        own = part if part.isascii() else "".join(map(self.letters.get, part.encode()))
        ids = b"".join([t.id.to_bytes(4, "little") for t in self.model.tokenize(own)])
        self.parts[part] = ids
        return ids

    def _chunk(self, chunk: str) -> bytes | None:
        word = chunk if chunk[-1] not in ",." else chunk[:-1]
        if word.isalpha() and chunk.isascii():  # the most common kind: letters and at most one sign
            low, sign = word.lower(), chunk[len(word) :]
            ids = self.parts.get(low) or self._part(low)
            if sign:
                ids += self.parts.get(sign) or self._part(sign)
            self.known[chunk] = ids
            return ids
        if not PLAIN.fullmatch(chunk) or self.added.search(chunk):
            return None
        parts = self.parts
        ids = b"".join([parts.get(p) or self._part(p) for p in PART.findall(chunk.lower())])
        self.known[chunk] = ids
        return ids

    def encode(self, texts: list[str]) -> list[bytes]:
        """Ids as little-endian unsigned 32-bit numbers."""
        if len(self.known) > self.most:
            self.known = {}
        if len(self.parts) > self.most:
            self.parts = {}
        known, out = self.known, []
        for text in texts:
            own = CHUNK.findall(text)
            ids = [known.get(c) or self._chunk(c) for c in own]
            if None in ids:
                odd = list({c for c, i in zip(own, ids, strict=True) if i is None})
                for c, e in zip(odd, self.tokenizer.encode_batch_fast(odd, add_special_tokens=False), strict=True):
                    known[c] = b"".join([x.to_bytes(4, "little") for x in e.ids])
                ids = [known[c] if i is None else i for c, i in zip(own, ids, strict=True)]
            out.append(b"".join(ids))
        return out


@functools.cache
def encoder(path: str) -> ChunkEncoder:
    """One for each worker process: tasks that follow each other share it."""
    return ChunkEncoder(path)


def _pieces(path: str, capacity: int, end_id: int):
    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own_encoder = encoder(path)
        for b in text_slices(batches):
            docs, rows, texts = (c.to_pylist() for c in b.columns)
            out = []
            for doc, row, ids in zip(docs, rows, own_encoder.encode([t or "" for t in texts]), strict=True):
                ids += end_id.to_bytes(4, "little")
                for k, at in enumerate(range(0, len(ids), 4 * capacity)):
                    own = ids[at : at + 4 * capacity]
                    out.append((doc, row, k, at // 4, len(own) // 4, zlib.crc32(own)))
            cols = list(zip(*out, strict=True))
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()), strict=True)], names=["doc_id", "row", "piece", "start", "length", "ids_crc32"])

    return cut


def token_pieces(docs: DataFrame, tokenizer_path: str, capacity: int = 2048, end_id: int = 0, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Pieces of at most `capacity` ids of every document, closed by `end_id`: doc_id, row (a
    number of the row's own), piece, start, length, ids_crc32. Null texts count as empty."""
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.monotonically_increasing_id().alias("row"), F.col(text_col).alias("text"))
    return small_batches(rows).mapInArrow(_pieces(tokenizer_path, capacity, end_id), PIECE)


def fullest(counts: dict[int, int], room: int) -> dict[int, int]:
    """The multiset of available lengths with the largest sum of at most `room`: subset sums are
    the bits of one integer, longest lengths first, a length's copies split into powers of two."""
    reach, mask, layers = 1, (1 << room + 1) - 1, []
    for length in sorted(counts, reverse=True):
        if length > room:
            continue
        left, take = min(counts[length], room // length), 1
        while left > 0:
            take = min(take, left)
            layers.append((length, take, reach))
            reach |= reach << length * take & mask
            left, take = left - take, take * 2
        if reach >> room & 1:
            break
    at, out = reach.bit_length() - 1, {}
    for length, take, before in reversed(layers):
        if not before >> at & 1:
            at -= length * take
            out[length] = out.get(length, 0) + take
    return out


def min_slack_plan(histogram: dict[int, int], capacity: int) -> list[tuple[int, int, int, int, int, int]]:
    """Rows (length, lo, hi, each, base, offset): pieces of that length with rank in [lo, hi) go,
    `each` to a bin, to the bins from `base` on, the first at `offset`.

    A bin starts with the longest piece left and is filled by the fullest combination of the
    others; the same combination serves as many bins as the counts allow at once. The plan's size
    depends on the capacity, not on the number of pieces.
    """
    left, used, plan, base = dict(histogram), dict.fromkeys(histogram, 0), [], 0
    while left:
        first = max(left)
        others = {k: n - (k == first) for k, n in left.items() if n - (k == first) > 0}
        chosen = fullest(others, capacity - first)
        chosen[first] = chosen.get(first, 0) + 1
        times, offset = min(left[k] // n for k, n in chosen.items()), 0
        for k, n in sorted(chosen.items(), reverse=True):
            plan.append((k, used[k], used[k] + n * times, n, base, offset))
            offset += k * n
            used[k] += n * times
            left[k] -= n * times
            if not left[k]:
                del left[k]
        base += times
    return plan


def pack(pieces: DataFrame, capacity: int = 2048) -> DataFrame:
    """`pieces` (staged; doc_id, row, piece, length) with sequence_id and offset.

    The driver sees a histogram of at most `capacity` lengths. Pieces are ranked within their
    length in salted groups, so a length that a third of all pieces share is spread over 64 tasks,
    and a broadcast of the plan (its size is set by the capacity) tells rank and length their
    place. Rows repeated whole are told apart by `row`. No pieces give no sequences.
    """
    spark = pieces.sparkSession
    pieces = pieces.withColumn("salt", F.pmod(F.xxhash64("row", "piece"), F.lit(SALTS)).cast("int"))
    counts = staged(pieces.groupBy("length", "salt").count(), "packing-counts")
    histogram = {r["length"]: r["n"] for r in counts.groupBy("length").agg(F.sum("count").alias("n")).collect()}
    plan = spark.createDataFrame(min_slack_plan(histogram, capacity), "length long, lo long, hi long, each long, base long, at long")
    before = F.sum("count").over(W.partitionBy("length").orderBy("salt").rowsBetween(W.unboundedPreceding, -1))
    starts = counts.select("length", "salt", F.coalesce(before, F.lit(0)).alias("first"))
    own = W.partitionBy("length", "salt").orderBy("row", "piece")
    ranked = pieces.withColumn("nth", F.row_number().over(own)).join(starts, ["length", "salt"])
    ranked = ranked.withColumn("rank", F.col("first") + F.col("nth") - 1)
    placed = ranked.join(F.broadcast(plan), (ranked["length"] == plan["length"]) & (F.col("rank") >= F.col("lo")) & (F.col("rank") < F.col("hi"))).drop(plan["length"])
    slot = F.col("rank") - F.col("lo")
    placed = placed.withColumns({"sequence_id": (F.col("base") + F.expr("(rank - lo) div each")), "offset": F.col("at") + F.pmod(slot, F.col("each")) * F.col("length")})
    return placed.drop("salt", "nth", "first", "rank", "lo", "hi", "each", "base", "at")


def pack_documents(docs: DataFrame, tokenizer_path: str, capacity: int = 2048) -> DataFrame:
    """Tokenises once (into a staged table without texts), then packs."""
    out = pack(staged(token_pieces(docs, tokenizer_path, capacity), "pieces"), capacity)
    return out.select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")
