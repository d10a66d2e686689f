"""Exact deduplication by a tree merge of sorted digest runs."""

from __future__ import annotations

import heapq
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..common import BLANKS, at_hand, shuffle_parts, staged

BLOB = 4096  # entries of a run that travel as one row
RUN = "bucket int, run int, first binary, entries binary"
BEST = "digest string, check long, chars long, best_len long, best_id long, best_row long, size long"
KEY = ["digest", "check", "chars"]


@dataclass
class Entry:
    """What is known of one text: its key (SHA-256, then an independent hash and the length, which
    verify it), the row that stays and the number of rows. Rows compare as (-length, no id, id,
    row): the longest original text, then the smallest id (a null id comes last), then the first."""

    key: tuple[bytes, int, int]
    best: tuple[int, bool, int, int]
    size: int

    def add(self, other: Entry) -> None:
        self.best, self.size = min(self.best, other.best), self.size + other.size


def packed(entries: list[Entry]) -> bytes:
    """Entries as digests followed by a table of eight-byte numbers."""
    numbers = np.array([(*e.key[1:], *e.best, e.size) for e in entries], np.int64)
    return b"".join(e.key[0] for e in entries) + numbers.tobytes()


def unpacked(data: bytes) -> Iterator[Entry]:
    n = len(data) // (32 + 7 * 8)
    for i, (check, chars, length, lone, doc, row, size) in enumerate(np.frombuffer(data, np.int64, offset=32 * n).reshape(n, 7).tolist()):
        yield Entry((data[32 * i : 32 * i + 32], check, chars), (length, bool(lone), doc, row), size)


def multiway(blobs: Iterable[bytes]) -> Iterator[Entry]:
    """Merges the blobs of several sorted runs, which come in order of their first key: a heap
    holds the head of each open blob, one a run, and a blob opens when the heads reach its first
    key. Entries of equal keys become one; the row that stays is compared anew."""
    heap: list[tuple[tuple[bytes, int, int], int, Entry, Iterator[Entry]]] = []
    last: Entry | None = None
    count = 0

    def below(limit: bytes | None) -> Iterator[Entry]:
        nonlocal last
        while heap and (limit is None or heap[0][0][0] < limit):
            _, order, own, rest = heap[0]
            after = next(rest, None)
            if after is None:
                heapq.heappop(heap)
            else:
                heapq.heapreplace(heap, (after.key, order, after, rest))
            if last and last.key == own.key:
                last.add(own)
                continue
            if last:
                yield last
            last = own

    for data in blobs:
        yield from below(data[:32])
        own = unpacked(data)
        head, count = next(own), count + 1
        heapq.heappush(heap, (head.key, count, head, own))
    yield from below(None)
    if last:
        yield last


def _rows(bucket: int, run: int, entries: Iterable[Entry]) -> Iterator[pa.RecordBatch]:
    held: list[Entry] = []

    def row() -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array([bucket], pa.int32()), pa.array([run], pa.int32()), pa.array([held[0].key[0]], pa.binary()), pa.array([packed(held)], pa.binary())], names=["bucket", "run", "first", "entries"])

    for e in entries:
        held.append(e)
        if len(held) == BLOB:
            yield row()
            held = []
    if held:
        yield row()


def _first_runs(run_rows: int, buckets: int):
    """Cuts a partition into runs; each holds a key once, sorted, in parts by digest range."""

    def runs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[tuple, Entry] = {}
        run = TaskContext.get().partitionId()

        def emit() -> Iterator[pa.RecordBatch]:
            parts: dict[int, list[Entry]] = {}
            for key in sorted(held):
                parts.setdefault(int.from_bytes(key[0][:4]) * buckets >> 32, []).append(held[key])
            for bucket, entries in parts.items():
                yield from _rows(bucket, run, entries)

        for b in batches:
            for digest, check, chars, n, doc, row in zip(*(c.to_pylist() for c in b.columns), strict=True):
                own = Entry((bytes(digest), check, chars), (-n, doc is None, doc or 0, row), 1)
                was = held.setdefault(own.key, own)
                if was is not own:
                    was.add(own)
            if len(held) >= run_rows:
                yield from emit()
                held = {}
        yield from emit()

    return runs


def _groups(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[tuple[int, int], Iterator[bytes]]]:
    """(bucket, run) and its blobs, as they come side by side."""
    import itertools

    rows = ((r["bucket"], r["run"], r["entries"]) for b in batches for i in range(b.num_rows) for r in b.slice(i, 1).to_pylist())
    for key, own in itertools.groupby(rows, lambda r: r[:2]):
        yield key, (bytes(r[2]) for r in own)


def _merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for (bucket, run), blobs in _groups(batches):
        yield from _rows(bucket, run, multiway(blobs))


def _last_merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The last round's merge, as rows."""
    kinds = [pa.string(), *[pa.int64()] * 6]

    def batch(held: list[Entry]) -> pa.RecordBatch:
        cols = zip(*((e.key[0].hex(), *e.key[1:], -e.best[0], None if e.best[1] else e.best[2], e.best[3], e.size) for e in held), strict=True)
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds, strict=True)], names=[c.split()[0] for c in BEST.split(", ")])

    for _, blobs in _groups(batches):
        held: list[Entry] = []
        for e in multiway(blobs):
            held.append(e)
            if len(held) == BLOB:
                yield batch(held)
                held = []
        if held:
            yield batch(held)


def tree_merge(digests: DataFrame, fanout: int = 16, run_rows: int = 200_000) -> DataFrame:
    """One row per text: digest, check, chars, best_len, best_id, best_row, size.

    `digests` has digest, check, chars, len, id and a unique row. Every partition sorts its rows
    into runs that hold a text once (so a hot group shrinks to one entry a run at once). Runs then
    meet in rounds of a tree: in each, the runs of `fanout` neighbours of the same digest range are
    exchanged and merged into one by a heap, as they are sorted, until one run is left in every
    range; with fanout=2 the tree is binomial. Runs travel in blobs of 4096 entries, ordered by
    their first key, and a task holds one blob of each run. Ranges are merged side by side, so no
    task holds all digests. At every level entries are one only if digest, an independent 64-bit
    hash and the length of the normalised text agree.
    """
    spark = digests.sparkSession
    parts, buckets = digests.rdd.getNumPartitions(), shuffle_parts(spark)
    runs = digests.select(F.unhex("digest").alias("digest"), "check", "chars", "len", "id", "row").mapInArrow(_first_runs(run_rows, buckets), RUN)
    while True:
        parts = -(-parts // fanout)
        runs = runs.withColumn("run", (F.col("run") / fanout).cast("int"))
        met = runs.repartition(buckets, "bucket", "run").sortWithinPartitions("bucket", "run", "first")
        if parts <= 1:
            return met.mapInArrow(_last_merge, BEST)
        runs = met.mapInArrow(_merge, RUN)


def normalised(text: Column) -> Column:
    """The text without white space; null counts as empty."""
    return F.translate(F.coalesce(text, F.lit("")), BLANKS, "")


def digest_table(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, digest, check, chars (of the normalised text), len (code points of the original) and a
    unique row number, staged: texts are read once."""
    text, plain = F.coalesce(F.col(text_col), F.lit("")), normalised(F.col(text_col))
    return staged(
        docs.select(
            F.col(id_col).cast("long").alias("id"),
            F.sha2(plain.cast("binary"), 256).alias("digest"),
            F.xxhash64(F.lit("check"), plain).alias("check"),
            F.length(plain).cast("long").alias("chars"),
            F.length(text).cast("long").alias("len"),
            F.monotonically_increasing_id().alias("row"),
        ),
        "digests",
    )


def exact_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per document: doc_id, keep_id, group_size, kept, text_sha256.

    Texts are equal when identical without white space; of a group the row with the longest
    original text stays, then the smallest id, then (rows repeated whole) the first row. Null
    texts count as empty and form one group with them; a null id loses to any other and, where
    only such rows exist, keep_id is null. The group's verdict returns to its members by a join
    on the digest whose hot keys the adaptive planner splits.
    """
    table = digest_table(docs, id_col, text_col)
    best = tree_merge(table)
    return table.join(best, KEY).select(
        F.col("id").alias("doc_id"),
        F.col("best_id").alias("keep_id"),
        F.col("size").alias("group_size"),
        (F.col("row") == F.col("best_row")).alias("kept"),
        F.col("digest").alias("text_sha256"),
    )


def drop_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of `docs` that stay, with all their columns; one row of each group.

    Rows of an id of their own are kept or dropped by id, without moving texts while the dropped
    ids are few enough to be at hand. Rows that share an id are told apart by digest and length.
    """
    table = digest_table(docs, id_col, text_col)
    best = staged(tree_merge(table), "kept-digests")
    judged = table.join(best, KEY).groupBy("id").agg(F.count("*").alias("n"), F.max(F.col("row") == F.col("best_row")).alias("kept"))
    judged = staged(judged.where("n > 1 OR NOT kept").select(F.col("id").alias("_id"), (F.col("n") > 1).alias("_shared")), "dropped")
    same_id = F.col(id_col).cast("long").eqNullSafe(F.col("_id"))
    single = docs.join(at_hand(judged.select("_id")), same_id, "left_anti")
    shared = docs.join(at_hand(staged(judged.where("_shared").select("_id"), "shared-ids")), same_id, "left_semi")
    shared = shared.withColumns({"_own": F.sha2(normalised(F.col(text_col)).cast("binary"), 256), "_n": F.length(F.coalesce(F.col(text_col), F.lit(""))).cast("long")})
    kept = best.select(F.col("digest").alias("_digest"), F.col("best_id").alias("_id"), F.col("best_len").alias("_len"))
    shared = shared.join(kept, (F.col("_own") == F.col("_digest")) & same_id & (F.col("_n") == F.col("_len")), "left_semi")
    return single.unionByName(shared.dropDuplicates([id_col, "_own"]).drop("_own", "_n"))
