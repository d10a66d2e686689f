"""Near-duplicate detection by HyperMinHash registers, banding and exact verification."""

from __future__ import annotations

import functools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..common import at_hand, shuffle_parts, small_batches, staged, text_slices
from .components import components
from .fingerprints import MIX1, _mixed

BANDS, ROWS = 40, 5  # a pair of similarity 0.8 misses all bands once in 8 million
REGISTERS = BANDS * ROWS
MANTISSA = 10  # bits kept behind the leading one; a register is 6 + 10 bits
POLY = np.uint64(0xD6E8FEB86659FD93)
BLOCK = 1000  # classes compared with one another in one call


class Shingler:
    """Sorted 64-bit hashes of a text's distinct word shingles."""

    def __init__(self, words: int, most: int = 100_000):
        self.words, self.known, self.most = words, {}, most

    def __call__(self, text: str | None) -> np.ndarray:
        own = text.encode().lower().split() if text else []  # bytes: A-Z only, the six ASCII blanks
        if not own:
            return np.empty(0, np.uint64)
        known = self.known
        if len(known) > self.most:
            known.clear()
        for w in own:
            if w not in known:
                known[w] = xxhash.xxh64_intdigest(w)
        h = np.fromiter((known[w] for w in own), np.uint64, len(own))
        k = min(self.words, len(h))
        n, out = len(h) - k + 1, np.zeros(len(h) - k + 1, np.uint64)
        for i in range(k):
            out = (out + h[i : i + n]) * POLY
        return np.unique(_mixed(out + np.uint64(k)))


def registers(shingles: np.ndarray) -> np.ndarray:
    """One register a bucket: the leading zeros of the bucket's smallest hash plus one, then the
    bits behind its leading one; 0 where the bucket is empty."""
    x = _mixed(shingles * MIX1)
    low = np.full(REGISTERS, np.iinfo(np.uint64).max)
    np.minimum.at(low, ((shingles >> np.uint64(32)) * np.uint64(REGISTERS) >> np.uint64(32)).astype(np.int64), x | np.uint64(1))
    full = low != np.iinfo(np.uint64).max
    top = np.frexp((low >> np.uint64(11)).astype(np.float64))[1].clip(1)  # 53 high bits: exact
    lead = (53 - top).clip(0, 62)
    rest = (low << (lead + 1).astype(np.uint64)) >> np.uint64(64 - MANTISSA)
    return np.where(full, ((lead + 1) << MANTISSA) | rest.astype(np.int64), 0).astype(np.uint16)


@functools.cache
def expected_collisions(size_a: int, size_b: int) -> float:
    """Chance that a bucket's registers agree though its smallest hashes differ, for sets that
    spread size / REGISTERS hashes to a bucket; sizes are powers of two."""
    lead = np.arange(40)[:, None]
    cell = 2.0 ** (-lead - 1) * (1 + np.arange(1 << MANTISSA)[None] / (1 << MANTISSA))
    step = 2.0 ** (-lead - 1 - MANTISSA)

    def share(n: float) -> np.ndarray:
        return np.exp(-n * cell) - np.exp(-n * (cell + step))

    return float((share(size_a / REGISTERS) * share(size_b / REGISTERS)).sum())


def estimate(a: np.ndarray, b: np.ndarray, size_a: int, size_b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Collision-corrected similarity of one register row to many, and its standard error at the
    threshold's worst case."""
    used = ((a > 0) | (b > 0)).sum(1).clip(1)
    same = ((a == b) & (a > 0)).sum(1)
    near = 1 << max(0, int(size_a).bit_length() - 1)
    chance = np.array([expected_collisions(near, 1 << max(0, int(n).bit_length() - 1)) for n in size_b])
    return (same / used - chance) / (1 - chance), 0.4 / np.sqrt(used)


def linked(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    """Exact: 100 * intersection >= percent * union of two sorted sets."""
    if len(a) > len(b):
        a, b = b, a
    if 100 * len(a) < percent * len(b):
        return False
    both = int((b[np.searchsorted(b, a).clip(max=len(b) - 1)] == a).sum())
    return 100 * both >= percent * (len(a) + len(b) - both)


SIGNS = "doc_id long, row long, n_shingles long, set_hash string, regs binary"


def _signs(words: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingle = Shingler(words)
        for b in text_slices(batches):
            sets = [shingle(t) for t in b.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [b.column(0), b.column(1), pa.array([len(s) for s in sets], pa.int64()), pa.array([xxhash.xxh128_hexdigest(s.tobytes()) if len(s) else None for s in sets], pa.string()), pa.array([registers(s).tobytes() if len(s) else None for s in sets], pa.binary())],
                names=["doc_id", "row", "n_shingles", "set_hash", "regs"],
            )

    return run


def _sets(words: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingle = Shingler(words)
        for b in text_slices(batches):
            own = [(d, s) for d, t in zip(*(c.to_pylist() for c in b.columns[:2]), strict=True) if len(s := shingle(t))]
            docs, sets = [d for d, _ in own], [s for _, s in own]
            yield pa.RecordBatch.from_arrays([pa.array(docs, pa.int64()), pa.array([xxhash.xxh128_hexdigest(s.tobytes()) for s in sets], pa.string()), pa.array([s.tobytes() for s in sets], pa.binary())], names=["doc_id", "set_hash", "shingles"])

    return run


def _might(percent: int):
    """Pairs whose estimate lies no more than six standard errors below the threshold."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(0, batch.num_rows, 1024):
                rows, out = batch.slice(i, 1024).to_pylist(), []
                for r in rows:
                    est, err = estimate(np.frombuffer(r["ra"], np.uint16), np.frombuffer(r["rb"], np.uint16)[None], r["na"], np.array([r["nb"]]))
                    if est[0] >= percent / 100 - 6 * err[0]:
                        out.append((r["a"], r["b"]))
                yield pa.RecordBatch.from_arrays([pa.array([x[k] for x in out], pa.int64()) for k in (0, 1)], names=["a", "b"])

    return run


def _verify(percent: int):
    """Pairs that pass on their full sets."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(0, batch.num_rows, 256):
                rows = batch.slice(i, 256).to_pylist()
                out = [(r["a"], r["b"]) for r in rows if linked(np.frombuffer(r["sa"], np.uint64), np.frombuffer(r["sb"], np.uint64), percent)]
                yield pa.RecordBatch.from_arrays([pa.array([x[k] for x in out], pa.int64()) for k in (0, 1)], names=["a", "b"])

    return run


def _groups(batches: Iterator[pa.RecordBatch]) -> Iterator[list[dict]]:
    """Rows of one (key, i, j) after the other; a group has two blocks at most."""
    held: list[dict] = []
    for b in batches:
        for at in range(0, b.num_rows, 512):
            for r in b.slice(at, 512).to_pylist():
                if held and (r["key"], r["i"], r["j"]) != (held[0]["key"], held[0]["i"], held[0]["j"]):
                    yield held
                    held = []
                if not held or held[-1]["cls"] != r["cls"]:
                    held.append(r)
    if held:
        yield held


def _within(percent: int, exact: bool):
    """Searches a group for links between different components, every pair by its estimate. Not
    `exact`: returns the rows that have such a partner. `exact`: verifies on full sets until the
    components are one and returns the links, fewer than the group has members."""

    def pairs(rows: list[dict]) -> Iterator[tuple[int, np.ndarray]]:
        regs, size = np.stack([np.frombuffer(r["regs"], np.uint16) for r in rows]), np.array([r["n"] for r in rows])
        comp, block = np.array([r["component"] for r in rows]), np.array([r["block"] for r in rows])
        crossing = rows[0]["i"] != rows[0]["j"]
        for i in range(len(rows) - 1):
            other = comp[i + 1 :] != comp[i]
            other &= 100 * np.minimum(size[i], size[i + 1 :]) >= percent * np.maximum(size[i], size[i + 1 :])
            if crossing:
                other &= block[i + 1 :] != block[i]
            at = np.flatnonzero(other) + i + 1
            if len(at):
                est, err = estimate(regs[i], regs[at], size[i], size[at])
                yield i, at[est >= percent / 100 - 6 * err]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in _groups(batches):
            if not exact:
                able = sorted({k for i, at in pairs(rows) for k in (i, *at.tolist()) if len(at)})
                cols = [[rows[k][c] for k in able] for c in ("key", "i", "j", "cls", "component", "block")]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.int32()), strict=True)], names=["key", "i", "j", "cls", "component", "block"])
                continue
            sets, root, out = [np.frombuffer(r["shingles"], np.uint64) for r in rows], {r["component"]: r["component"] for r in rows}, []

            def find(c: int, root: dict = root) -> int:
                while root[c] != c:
                    root[c] = c = root[root[c]]
                return c

            for i, at in pairs(rows):
                for j in at.tolist():
                    a, b = find(rows[i]["component"]), find(rows[j]["component"])
                    if a != b and linked(sets[i], sets[j], percent):
                        root[max(a, b)] = min(a, b)
                        out.append((rows[i]["cls"], rows[j]["cls"]))
            yield pa.RecordBatch.from_arrays([pa.array([x[k] for x in out], pa.int64()) for k in (0, 1)], names=["a", "b"])

    return run


def near_classes(docs: DataFrame, words: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> tuple[DataFrame, DataFrame]:
    """(rows, labels): rows has doc_id, row, n_shingles and set_hash for every row of `docs`;
    labels has set_hash and component_id, the smallest doc_id that verified links reach.

    Documents of equal sets are one class. A class has 200 compressed registers; those in bands of
    five meet by band key. Links are sought in steps; pairs are estimated by their registers first
    and what may pass is verified on full sets. Each class is compared with the first, then the
    last class of its groups (of several, with the one it meets in most bands). Groups that then
    still hold several components are searched pair by pair, equal groups once, large ones in
    blocks of 1000; they return links between different components only. So no group of copies
    becomes all its pairs, no group is cut, and a pair of the given similarity is left out only if
    all 40 bands miss it.
    """
    spark = docs.sparkSession
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.monotonically_increasing_id().alias("row"), F.col(text_col).alias("text"))
    signs = staged(small_batches(rows).mapInArrow(_signs(words), SIGNS), "signatures")
    some = signs.where("n_shingles > 0")
    classes = staged(some.groupBy("set_hash").agg(F.min("row").alias("cls"), F.min("doc_id").alias("low"), F.first("n_shingles").alias("n")), "classes")
    # band keys of one row of each class; an all-empty band says nothing
    reps = some.join(at_hand(classes.select(F.col("cls").alias("row"))), "row", "left_semi")
    width = 2 * ROWS
    keyed = F.expr(f"transform(sequence(0, {BANDS - 1}), i -> if(substring(regs, i * {width} + 1, {width}) = unhex('{'00' * width}'), null, xxhash64(i, substring(regs, i * {width} + 1, {width}))))")
    bands = reps.select("row", F.explode(keyed).alias("key")).where("key IS NOT NULL").select("key", F.col("row").alias("cls"))
    shared = staged(bands.groupBy("key").agg(F.count("*").alias("size")).where("size > 1"), "shared-keys")
    members = bands.join(at_hand(shared), "key").join(at_hand(classes.select("cls", "n")), "cls")
    members = staged(members, "members")
    able = members.select("cls").distinct()
    regs = some.join(at_hand(staged(able.withColumnRenamed("cls", "row"), "candidates")), "row", "left_semi")
    regs = staged(regs.select(F.col("row").alias("cls"), F.col("n_shingles").alias("n"), "regs", "doc_id", "set_hash"), "registers")
    texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))

    def sets_of(wanted: DataFrame) -> DataFrame:
        """cls, shingles of the classes in `wanted`, from their documents' texts."""
        wanted = staged(regs.join(at_hand(wanted), "cls", "left_semi").select("cls", F.col("doc_id").alias("doc"), F.col("set_hash").alias("hash")), "wanted")
        own = texts.join(at_hand(wanted.select("doc").distinct()), F.col("doc_id").eqNullSafe(F.col("doc")), "left_semi")
        sets = small_batches(own).mapInArrow(_sets(words), "doc_id long, set_hash string, shingles binary")
        same = (F.col("set_hash") == F.col("hash")) & F.col("doc_id").eqNullSafe(F.col("doc"))
        return sets.join(at_hand(wanted), same).select("cls", "shingles")

    def verified(pairs: DataFrame) -> DataFrame:
        a = regs.select(F.col("cls").alias("a"), F.col("n").alias("na"), F.col("regs").alias("ra"))
        b = regs.select(F.col("cls").alias("b"), F.col("n").alias("nb"), F.col("regs").alias("rb"))
        pairs = staged(pairs.join(a, "a").join(b, "b").mapInArrow(_might(percent), "a long, b long"), "pairs")
        sets = staged(sets_of(staged(pairs.select(F.explode(F.array("a", "b")).alias("cls")).distinct(), "ends")), "sets")
        a = sets.select(F.col("cls").alias("a"), F.col("shingles").alias("sa"))
        b = sets.select(F.col("cls").alias("b"), F.col("shingles").alias("sb"))
        return staged(pairs.join(a, "a").join(b, "b").mapInArrow(_verify(percent), "a long, b long").distinct(), "links")

    fits = 100 * F.least("n", "m") >= percent * F.greatest("n", "m")
    links, labels = None, classes.select(F.col("cls").alias("node"), F.col("cls").alias("component")).limit(0)
    for end in (F.min, F.max):
        now = members.join(labels.withColumnRenamed("node", "cls"), "cls", "left").withColumn("component", F.coalesce("component", "cls"))
        heads = now.groupBy("key").agg(end(F.struct("cls", "n", "component")).alias("h"), F.min("component").alias("c0"), F.max("component").alias("c1")).where("c0 <> c1")
        pairs = now.join(heads.select("key", F.col("h.cls").alias("a"), F.col("h.n").alias("m"), F.col("h.component").alias("of")), "key")
        pairs = pairs.where((F.col("component") != F.col("of")) & fits).groupBy("a", F.col("cls").alias("b")).agg(F.count("*").alias("bands"))
        new = verified(pairs.groupBy("b").agg(F.max_by("a", F.struct("bands", "a")).alias("a")).select("a", "b"))
        links = new if links is None else links.unionByName(new)
        labels = staged(components(links), "labels")

    # what is left: groups that hold several components still, those of equal members once
    now = staged(members.join(labels.withColumnRenamed("node", "cls"), "cls", "left").withColumn("component", F.coalesce("component", "cls")), "labelled")
    mixed = now.groupBy("key", "size").agg(F.min("component").alias("c0"), F.max("component").alias("c1"), F.min("cls").alias("lo"), F.bit_xor(F.xxhash64("cls")).alias("mix")).where("c0 <> c1")
    mixed = mixed.groupBy("size", "lo", "mix").agg(F.min("key").alias("key")).select("key")
    left = now.join(mixed, "key").withColumn("blocks", F.ceil(F.col("size") / BLOCK).cast("int"))
    left = left.withColumn("block", F.pmod(F.xxhash64("cls"), F.col("blocks")).cast("int"))
    left = left.withColumn("other", F.explode(F.expr("sequence(0, blocks - 1)")))
    left = left.select("key", F.least("block", "other").alias("i"), F.greatest("block", "other").alias("j"), "cls", "component", "block")
    parts, order = 4 * shuffle_parts(spark), ["key", "i", "j", "cls"]
    left = left.join(regs.select("cls", "n", "regs"), "cls").repartition(parts, "key", "i", "j").sortWithinPartitions(*order)
    left = left.mapInArrow(_within(percent, exact=False), "key long, i int, j int, cls long, component long, block int")
    left = staged(left.repartition("key", "i", "j"), "near")  # little is left: few files
    sets = sets_of(staged(left.select("cls").distinct(), "ends"))
    left = left.join(regs.select("cls", "n", "regs"), "cls").join(sets, "cls").repartition(parts, "key", "i", "j").sortWithinPartitions(*order)
    new = left.mapInArrow(_within(percent, exact=True), "a long, b long")
    labels = components(links.unionByName(staged(new.repartition("a", "b"), "links")))

    low = classes.join(labels.withColumnRenamed("node", "cls"), "cls", "left").withColumn("component", F.coalesce("component", "cls")).select("set_hash", "component", "low")
    low = staged(low, "lows")
    least = low.groupBy("component").agg(F.min("low").alias("component_id"))
    return signs.drop("regs"), low.join(least, "component").select("set_hash", "component_id")


def near_duplicates(docs: DataFrame, words: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per row: doc_id, n_shingles, component_id, kept.

    A text shorter than `words` words is one shingle; a null text, or one without words, has none
    and is linked with nothing: its component is itself. Rows of equal id share their verdict. A
    null id loses to any other; a component of null ids alone has a null component_id. Extra
    columns are ignored; an empty table gives no rows.
    """
    rows, labels = near_classes(docs, words, percent, id_col, text_col)
    out = rows.where("set_hash IS NOT NULL").join(labels, "set_hash").select("doc_id", "n_shingles", "component_id")
    out = out.unionByName(rows.where("set_hash IS NULL").select("doc_id", "n_shingles", F.col("doc_id").alias("component_id")))
    return out.withColumn("kept", F.col("doc_id").eqNullSafe(F.col("component_id")))


def drop_near_copies(docs: DataFrame, words: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of `docs` whose document is the smallest of its component, with all columns. An id
    that several texts share stays while one of them does."""
    judged = near_duplicates(docs, words, percent, id_col, text_col).groupBy("doc_id").agg(F.max("kept").alias("kept"))
    gone = staged(judged.where("NOT kept").select(F.col("doc_id").alias("_gone")), "gone")
    return docs.join(at_hand(gone), F.col(id_col).cast("long").eqNullSafe(F.col("_gone")), "left_anti")
