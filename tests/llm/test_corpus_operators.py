"""WARC archives, mixing, packing, URL filter and the pipeline against plain versions."""

import base64
import hashlib
import io
import zlib
from itertools import combinations

import duckdb
import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from roomflow.llm import queries
from roomflow.llm.operators import mixing, packing, url_filter, warc

# WARC


def test_archive_round_trip():
    records = [f"WARC/1.1\r\nWARC-Type: response\r\n\r\nrecord {i} of some text that repeats {i % 7}".encode() * 20 for i in range(200)]
    data = warc.pack_archive(records, dict_bytes=2048)
    assert int.from_bytes(data[:4], "little") == warc.DICT_MAGIC and list(warc.unpack_archive(io.BytesIO(data), chunk=777)) == records
    assert list(warc.unpack_archive(io.BytesIO(warc.pack_archive(records[:2])))) == records[:2]
    with pytest.raises(ValueError):
        list(warc.unpack_archive(io.BytesIO(data[:-3])))


def test_pages(spark, tmp_path):
    rows = [(5, "http://a/", "same"), (3, None, "same"), (4, "http://b\r\nX: y", "same"), (None, "http://c", "same"), (8, "u", None), (9, "u", ""), (10, "u", "ü" * 3000), (11, "u", "ü" * 3000), (None, "u", "lonely")]
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    got = {(r.page_id, r.payload_bytes, r.payload_digest, r.record_type, r.refers_to) for r in warc.round_trip(spark, df).collect()}

    def want(i, html, kind, of):
        raw = (html or "").encode()
        return i, len(raw), base64.b32encode(hashlib.sha1(raw).digest()).decode(), kind, of

    assert got == {want(5, "same", "revisit", 3), want(3, "same", "response", None), want(4, "same", "revisit", 3), want(None, "same", "revisit", 3), want(8, "", "response", None), want(9, "", "revisit", 8), want(10, "ü" * 3000, "response", None), want(11, "ü" * 3000, "revisit", 10), want(None, "lonely", "response", None)}
    folder = str(tmp_path / "w")
    manifest = warc.write_archives(df, folder, min_bytes=5)
    back = {r.page_id: r for r in warc.read_archives(manifest, folder).collect()}
    assert back[5].record_type == "response" and back[11].record_type == "revisit" and back[10].payload == "ü" * 3000
    assert warc.round_trip(spark, df.limit(0)).count() == 0


def test_long_pages(spark, tmp_path):
    """A payload longer than an archive, columns of clashing names, repeated rows."""
    rows = [(1, "u", "x" * 3_000_000, "a"), (1, "u", "x" * 3_000_000, "b"), (2, "u", "y", "c")]
    df = spark.createDataFrame(rows, "page_id long, url string, html string, sha1 string").withColumns({"payload_bytes": F.lit(1), "first_id": F.lit(1)})
    folder = str(tmp_path / "w")
    manifest = warc.write_archives(df, folder, archive_bytes=1 << 20)
    back = warc.read_archives(manifest, folder).toPandas()
    assert sorted(back.payload_bytes) == [1, 3_000_000, 3_000_000] and set(back.record_type) == {"response"} and manifest.count() >= 2


def test_every_archive_has_a_dictionary():
    for records in ([b"one"], [b"same"] * 9, [b"", b"q"], [b"record %d of many" % i for i in range(99)]):
        data = warc.pack_archive(records, 2048)
        assert int.from_bytes(data[:4], "little") == warc.DICT_MAGIC and list(warc.unpack_archive(io.BytesIO(data))) == records


def test_pages_table(spark, sf):
    pages = pd.read_parquet(f"{sf}/pages.parquet")
    out = queries.op1_warc_archives(spark, sf).toPandas().merge(pages, on="page_id")
    assert len(out) == len(pages) and (out.url_x == out.url_y).all()
    assert (out.payload_digest == [base64.b32encode(hashlib.sha1(h.encode()).digest()).decode() for h in out.html]).all()


# mixing


def test_targets():
    got = mixing.capped_targets([100, 10, 1000, 0], [5, 2, 1, 5], 1.5, 2.0)
    assert got == [200, 20, 1445, 0]
    assert mixing.capped_targets([100, 100, 100], [5, 2, 1], 1.5, 2.0) == pytest.approx([200, 250 * 2 / 3, 250 / 3])
    assert mixing.capped_targets([], [], 1.5, 2.0) == []


def test_flow_is_cheapest():
    """Against every integer assignment of a small network."""
    patterns, targets = [((0,), 3), ((0, 1), 2), ((1,), 1)], [5, 4]
    flow = mixing.route(patterns, targets, 2)
    assert sum(q for (_, i), q in flow.items() if i == 0) == 5 and sum(q for (_, i), q in flow.items() if i == 1) == 4
    used = [sum(q for (j, _), q in flow.items() if j == k) for k in range(3)]
    cost = sum(max(0, u - n) for u, (_, n) in zip(used, patterns, strict=True))
    best = min(max(0, a - 3) + max(0, 5 - a + b - 2) + max(0, 4 - b - 1) for a in range(6) for b in range(5) if a <= 6 and 5 - a + b <= 4 and 4 - b <= 2)
    assert cost == best


def test_mix(spark, sf, odd_docs, no_docs):
    docs = pd.read_parquet(f"{sf}/documents.parquet")
    out = queries.op7_mix_sources(spark, sf).toPandas()
    again = queries.op7_mix_sources(spark, sf).toPandas()
    assert out.sort_values("doc_id").reset_index(drop=True).equals(again.sort_values("doc_id").reset_index(drop=True))
    out = out.merge(docs[["doc_id", "source", "text"]], on="doc_id")
    assert len(out) == len(docs) and (out["size"] == out.text.str.split(r"[\x20\x09-\x0D]+", regex=True).map(lambda w: sum(map(bool, w)))).all()
    assert (out.taken <= 2 * out["size"]).all()
    for _, g in out.groupby("source"):
        assert g.source_size.iloc[0] == g["size"].sum() and abs(g.taken.sum() - g.target.iloc[0]) <= g["size"].max()
    assert out.taken.sum() == pytest.approx(1.5 * out["size"].sum(), rel=0.05)
    sized = odd_docs.select("doc_id", "source", "size", F.length(F.coalesce("text", F.lit(""))).cast("long").alias("n"))
    assert mixing.mix(sized, F.array("source"), F.col("n"), queries.MIX).count() == 12
    assert mixing.mix(no_docs.withColumn("n", F.lit(1)), F.array("source"), F.col("n"), queries.MIX).count() == 0


def test_mix_overlapping(spark):
    """Each source takes what the flow routes to it, of documents that are its members."""
    rows = [(i, ["a"] if i < 400 else ["a", "b"] if i < 700 else ["b", None], 10) for i in range(1000)]
    df = spark.createDataFrame(rows, "doc_id long, sources array<string>, n long")
    targets = [3000.0, 5000.0, 1000.0]
    out = mixing.mix(df, F.col("sources"), F.col("n"), lambda names, sizes: targets).toPandas()
    assert len(out) == 1000 and out.copies.max() <= 2
    assert all((None if pd.isna(r.source) else r.source) in r.sources for r in out.itertuples())
    took = (out.copies * out["size"]).groupby(out.source.fillna("null")).sum()
    for name, target in zip(("a", "b", "null"), targets, strict=True):
        assert took[name] == pytest.approx(target, rel=0.12)
    assert took.sum() == pytest.approx(9000, rel=0.05)
    none = mixing.mix(df, F.col("sources"), F.col("n"), lambda names, sizes: [0.0, 0.0, 0.0]).toPandas()
    assert len(none) == 1000 and none.copies.max() == 0


# packing


def test_fullest():
    rng = np.random.default_rng(4)
    for _ in range(200):
        lengths = rng.integers(1, 30, rng.integers(1, 9)).tolist()
        room = int(rng.integers(1, 60))
        counts = {x: lengths.count(x) for x in lengths}
        got = packing.fullest(counts, room)
        assert all(n <= counts[k] for k, n in got.items())
        assert sum(k * n for k, n in got.items()) == max(sum(c) for r in range(len(lengths) + 1) for c in combinations(lengths, r) if sum(c) <= room)


def test_pack(spark, sf, odd_docs, no_docs):
    from tokenizers import Tokenizer

    path = queries.tokenizer_path()
    t = Tokenizer.from_file(path)
    docs = pd.read_parquet(f"{sf}/documents.parquet")
    out = queries.op8_best_fit_packing(spark, sf).toPandas()
    own = {k: g.sort_values("piece") for k, g in out.groupby("doc_id")}
    for doc, text in zip(docs.doc_id, docs.text, strict=True):
        ids = np.array([*t.encode(text, add_special_tokens=False).ids, 0], "<u4")
        want = [(k, a, len(ids[a : a + 2048]), zlib.crc32(ids[a : a + 2048].tobytes())) for k, a in enumerate(range(0, len(ids), 2048))]
        assert list(own[doc][["piece", "start", "length", "ids_crc32"]].itertuples(index=False, name=None)) == want
    for _, g in out.groupby("sequence_id"):
        g = g.sort_values("offset")
        assert (g.offset == g.length.cumsum() - g.length).all() and g.length.sum() <= 2048
    assert out.sequence_id.nunique() <= -(-out.length.sum() // 2048) + 2
    odd = packing.pack_documents(odd_docs, path).collect()
    assert len({r.doc_id for r in odd}) == 11 and {r.length for r in odd if r.doc_id in (3, 4, 5)} == {1}
    assert packing.pack_documents(no_docs, path).count() == 0


@pytest.mark.parametrize("text", ["it's the dog's I'LL", "e\u0301 \u0130 \u00b2 \u00aa x\u00a0y \x1c \u2028", "abc123,,,DEF!!", "<|endoftext|> <|startoftext|>", "a <|endoftext|> b", "a<|endoftext|>b's<|EndOfText|>c <|startoftext|><|endoftext|>", "\u4e2d\u6587\U0001f600 na\u00efve \u00c9COLE stra\u00dfe", "'", "", " \t\n", "a'sb don't", "\u03a3\u03a3 \u0301x"])
def test_chunks_encode_alike(text):
    from tokenizers import Tokenizer

    e = packing.ChunkEncoder(queries.tokenizer_path())
    want = np.array(Tokenizer.from_file(queries.tokenizer_path()).encode(text, add_special_tokens=False).ids, "<u4").tobytes()
    assert e.encode([text])[0] == want == e.encode([text])[0]


# URL filter


def test_urls(spark):
    rows = [(1, "http://A.Example.ORG/es/x?y"), (2, "http://example.org/en/12"), (3, "http://notexample.org/es/"), (4, "http://x.com"), (5, "http://x.com/de/1#f"), (6, None), (7, "nothing"), (8, "ftp://x.net/listed/?a"), (9, "http://x.net/LISTED"), (10, "http://org/q"), (11, "a://b.com/fr/://c.com/de/")]
    pages = spark.createDataFrame([(*r, "clash") for r in rows], "page_id long, url string, rule string")
    listed = spark.createDataFrame([("x.net/listed",), ("x.com/de/1",), (None,), ("",)], "canonical_url string")
    for size in (32 << 20, 0):  # with a broadcast filter and with a shuffled one
        got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in url_filter.filter_urls(pages, queries.RULES, listed, broadcast_bytes=size).collect()}
        assert got == {1: ("a.example.org", "/es/x", "example.org/es/", "block"), 2: ("example.org", "/en/12", "example.org/en/1", "block"), 3: ("notexample.org", "/es/", "org/", "allow"), 4: ("x.com", "", None, "allow"), 5: ("x.com", "/de/1", "com/de/", "block"), 6: ("", "", None, "allow"), 7: ("", "", None, "allow"), 8: ("x.net", "/listed/", None, "block"), 9: ("x.net", "/LISTED", None, "allow"), 10: ("org", "/q", "org/", "allow"), 11: ("b.com", "/fr/://c.com/de/", "com/fr/", "allow")}
    assert url_filter.filter_urls(pages.limit(0), queries.RULES, listed.limit(0)).count() == 0


def test_odd_urls(spark):
    """Repeated rows each get their verdict; very long addresses are judged whole."""
    long = "http://x.net/" + "a" * 200_000
    pages = spark.createDataFrame([(1, long), (1, long), (2, long + "b"), (3, long + "/?q")], "page_id long, url string").withColumns({"host": F.lit("h"), "_url": F.lit("v")})
    listed = spark.createDataFrame([(long.removeprefix("http://"),)] * 2, "canonical_url string")
    for size in (32 << 20, 0):
        out = [(r.page_id, r.host, r.verdict) for r in url_filter.filter_urls(pages, queries.RULES, listed, broadcast_bytes=size).collect()]
        assert sorted(out) == [(1, "x.net", "block"), (1, "x.net", "block"), (2, "x.net", "allow"), (3, "x.net", "block")]


def test_bloom_has_no_misses(spark):
    keys = spark.range(3000).select(F.concat(F.lit("k"), "id").alias("u"))
    asked = spark.range(2000, 9000).select(F.concat(F.lit("k"), "id").alias("u"))
    assert url_filter.listed_in(asked, "u", keys).count() == 1000


@pytest.mark.parametrize("name", sorted(queries.ORACLES))
def test_oracles(spark, sf, name):
    con = duckdb.connect()
    for t in ("documents", "pages"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    want, got = con.execute(queries.ORACLES[name]).df(), queries.QUERIES[name](spark, sf).toPandas()

    def rows(df):
        return sorted(tuple("" if pd.isna(v) else str(v) for v in r) for r in df[sorted(df.columns)].itertuples(index=False))

    assert sorted(want.columns) == sorted(got.columns) and rows(want) == rows(got)


# pipeline


def test_pipeline(spark, sf, odd_docs, no_docs):
    import corpus_pipeline as p

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    n = docs.count()
    kept = p.identify_language(spark, docs, sf)
    assert kept.columns == docs.columns and kept.count() >= 0.98 * n
    once = p.drop_exact_copies(spark, kept, sf)
    norm = {"".join(r.text.split()) for r in kept.collect()}
    assert once.count() == len(norm)
    near = p.drop_near_copies(spark, once, sf)
    mixed = p.mix_sources(spark, near, sf)
    assert near.count() <= once.count() and mixed.columns == docs.columns and mixed.groupBy("doc_id").count().agg(F.max("count")).first()[0] <= 2
    packed = p.run(spark, sf)
    assert packed.select("doc_id").distinct().count() == mixed.select("doc_id").distinct().count()
    for docs in (odd_docs, no_docs):
        for i, (_, stage) in enumerate(p.STAGES):
            docs = stage(spark, docs, sf)
            assert docs.count() >= 0 and (i == 4 or docs.columns == odd_docs.columns)
