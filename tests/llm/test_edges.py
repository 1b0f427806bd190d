"""Nulls, empty and long texts, ties, repeated rows, empty tables and clashing extra columns, for every operator and stage."""

import hashlib
import zlib

import pytest

_tokenizer_assets = pytest.importorskip("heavysets._tokenizer_assets")

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, rep string, mark long, _row string, size string, lang_pred string, h1 int"
LONG = " ".join(f"w{i % 977}x{i % 31}" for i in range(30_000))
PASSAGE = " ".join(f"passage{i}" for i in range(60))


def _row(i, text, lang="en", source="a"):
    return (i, text, lang, source, len(text) if text is not None else None, "r", 1, "x", "y", "z", 3)


@pytest.fixture(scope="module")
def docs(spark):
    rows = [
        _row(1, "The cat sat on the mat and then it went away to the sea again."),
        _row(2, "The cat sat on the mat and then it went away to the sea again."),
        _row(2, "The cat sat on the mat and then it went away to the sea again."),
        _row(3, None, None, None),
        _row(4, ""),
        _row(5, " \n\t ", source=None),
        _row(None, "a document that has no number of its own but some words", lang=None),
        _row(None, "The cat sat on the mat and then it went away to the sea again."),
        _row(6, LONG, source="b"),
        _row(7, "123 456 !!", lang=None),
        _row(8, "Größe und Übermut führen zur Straße", lang="de", source="b"),
        _row(9, "one " + PASSAGE + " end", source="b"),
        _row(10, " ".join(f"other{i}" for i in range(40)) + " " + PASSAGE + " and after", source="c"),
        _row(11, "no break  double  blanks <|endoftext|> it's"),
        _row(12, "\x00\x01 nul"),
    ]
    return spark.createDataFrame(rows, SCHEMA)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def test_language(docs, empty):
    from heavysets.llm.language import identify

    got = {(r["doc_id"], r["lang_pred"]) for r in identify(docs).collect()}
    assert {(3, "und"), (4, "und"), (5, "und"), (7, "und")} <= got
    assert all(lang != "und" for i, lang in got if i in (1, 2, 6, 8, 9))
    assert identify(docs).count() == 15
    assert identify(empty).collect() == []


def test_shards(docs, empty):
    from heavysets.llm.sharding import shard_documents

    rows = shard_documents(docs, 4).collect()
    assert len(rows) == 15
    counts = [sum(r["shard"] == s for r in rows) for s in range(4)]
    assert max(counts) - min(counts) <= 1
    for s in range(4):
        assert sorted(r["slot"] for r in rows if r["shard"] == s) == list(range(counts[s]))
    null = next(r for r in rows if r["doc_id"] == 3)
    assert (null["size"], null["text_crc32"]) == (16, 0)
    assert shard_documents(empty).collect() == []


def test_a_full_cell_is_ranked_in_parts(spark):
    from pyspark.sql import functions as F

    from heavysets.llm.sharding import assign

    df = spark.range(300).select((F.col("id") % 3).alias("k"), "id")
    for slack in (0.0, 0.2):
        rows = assign(df, F.xxhash64("k"), [F.col("id")], 7, slack, cells=256, ranked=20).collect()
        assert sorted(r["id"] for r in rows) == list(range(300))
        loads = {}
        for r in rows:
            loads.setdefault(r["shard"], []).append(r["slot"])
        assert all(sorted(s) == list(range(len(s))) for s in loads.values())
        assert slack or {len(s) for s in loads.values()} == {42, 43}


def test_media(docs, empty):
    from heavysets.llm.media import text_media

    rows = text_media(docs).collect()
    assert len(rows) == 15
    by = {}
    for r in rows:
        by.setdefault(r["doc_id"], []).append(r)
    assert by[3][0]["n_bytes"] == 0 and by[3][0]["payload_bytes"] == 192
    assert by[3][0]["payload_sha256"] == hashlib.sha256(b" " * 192).hexdigest() == by[4][0]["payload_sha256"]
    assert by[1][0]["fingerprint"] == by[2][0]["fingerprint"]
    long = LONG.encode()
    assert by[6][0]["n_bytes"] == len(long)
    assert by[6][0]["tail_crc32"] == zlib.crc32(long.ljust(-(-len(long) // 192) * 192)[-16:])
    assert text_media(empty).collect() == []


def test_packing(docs, empty):
    from heavysets.llm.packing import pack_documents

    path = _tokenizer_assets.path("word_bpe_49k.json")
    rows = pack_documents(docs, path).collect()
    assert {r["doc_id"] for r in rows} == {None, *range(1, 13)}
    by = {}
    for r in rows:
        by.setdefault(r["sequence_id"], []).append(r)
    for part in by.values():
        at = 0
        for r in sorted(part, key=lambda r: r["offset"]):
            assert r["offset"] == at
            at += r["length"]
        assert at <= 2048
    assert next(r for r in rows if r["doc_id"] == 3)["length"] == 1
    assert [r["length"] for r in sorted((r for r in rows if r["doc_id"] == 6), key=lambda r: r["piece"])][:-1] == [2048] * (max(r["piece"] for r in rows if r["doc_id"] == 6))
    assert pack_documents(empty, path).collect() == []


def test_mixing(docs, empty):
    from heavysets.llm.mixing import mix

    rows = mix(docs).collect()
    assert len(rows) == 15
    assert all(0 <= r["copies"] <= 3 and r["taken"] == r["copies"] * r["size"] for r in rows)
    assert next(r for r in rows if r["doc_id"] == 3)["size"] == 0
    again = mix(docs.repartition(7)).collect()
    key = lambda r: (str(r["doc_id"]), r["size"], r["copies"])
    assert sorted(map(key, rows)) == sorted(map(key, again))
    assert mix(empty).collect() == []


def test_near_duplicates(docs, empty):
    from heavysets.llm.neardup import near_duplicates

    rows = near_duplicates(docs, 3, 85).collect()
    assert len(rows) == 15
    by = {}
    for r in rows:
        by.setdefault(r["doc_id"], []).append(r)
    assert {r["component_id"] for r in by[2]} == {1} and not by[2][0]["kept"] and by[1][0]["kept"]
    assert [(r["n_shingles"], r["component_id"]) for i in (3, 4, 5) for r in by[i]] == [(0, 3), (0, 4), (0, 5)]
    assert {(r["component_id"], r["kept"]) for r in by[None]} == {(1, False), (None, True)}
    assert near_duplicates(empty).collect() == []


def test_repeated_spans(docs, empty):
    from heavysets.llm.substrings import repeated_spans

    rows = repeated_spans(docs).collect()
    got = {(r["doc_id"], r["first_doc"]) for r in rows}
    assert (10, 9) in got
    assert not {i for i, _ in got} & {1, 3, 4, 5, 6, 7, 8, 9, 11, 12}
    assert next(r for r in rows if r["doc_id"] == 10)["n_words"] > 40
    assert repeated_spans(empty).collect() == []


def test_records(docs, empty):
    from tokenizers import Tokenizer

    from heavysets.llm.records import tokenize_to_records

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    rows = sorted(tokenize_to_records(docs, path).collect(), key=lambda r: r["start"])
    assert [r["doc_id"] for r in rows] == [None, None, 1, 2, 2, *range(3, 13)]
    at = 0
    for r in rows:
        assert r["start"] == at
        at += r["n_tokens"]
    whole = Tokenizer.from_file(path)
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    import numpy as np

    for r in rows:
        if r["doc_id"] is not None:
            ids = [*whole.encode(texts[r["doc_id"]] or "", add_special_tokens=False).ids, 0]
            assert r["n_tokens"] == len(ids) and r["ids_crc32"] == zlib.crc32(np.array(ids, dtype="<u4").tobytes())
    assert tokenize_to_records(empty, path).collect() == []


def test_stages(docs, empty):
    from heavysets.llm import stages

    path = _tokenizer_assets.path("word_bpe_49k.json")
    steps = [stages.keep_languages, stages.drop_near_duplicates, stages.drop_repeated_spans, stages.mix_sources]
    expected = [11, 8, 8, None]
    now, none = docs, empty
    for step, n in zip(steps, expected, strict=True):
        now = step(now)
        assert now.columns == docs.columns
        rows = now.collect()
        if n is not None:
            assert len(rows) == n, step
        now = now.sparkSession.createDataFrame(rows, docs.schema)
        none = step(none)
        assert none.columns == docs.columns and none.count() == 0
        none = empty
    assert stages.pack_sequences(now, path).count() >= len(rows)
    # a stage on the raw table, with everything in it
    for step in steps[1:]:
        assert step(docs).count() > 0


def test_vectors(spark):
    from heavysets.llm.vectors import vector_links

    nan, inf = float("nan"), float("inf")
    rows = [
        (1, [1.0, 0.0, 0.0], 1), (2, [2.0, 0.0, 0.0], 1), (3, [1.0, 0.0, 0.0], 1), (4, [1.0, 0.0, 0.0], 2), (5, [1.0, 0.0, 0.0], None),
        (6, None, 1), (7, [0.0, 0.0, 0.0], 1), (8, [nan, 0.0, 0.0], 1), (9, [inf, 0.0, 0.0], 1), (10, [None, 1.0, 0.0], 1), (11, [], 1),
        (12, [1.0, 0.0], 1), (13, [3.0, 0.0], 1), (None, [1.0, 0.0, 0.0], 1), (14, [0.0, 1.0, 0.0], 1), (3, [1.0, 0.0, 0.0], 1),
    ]
    df = spark.createDataFrame([(*r, 0) for r in rows], "vec_id long, embedding array<float>, label int, rep int")
    got = {(r["vec_id"], r["n_links"], r["component_id"], r["kept"]) for r in vector_links(df).collect()}
    assert {(1, 3, 1, True), (2, 3, 1, False), (3, 3, 1, False), (4, 0, 4, True), (12, 1, 12, True), (13, 1, 12, False)} <= got
    assert all((i, 0, i, True) in got for i in (5, 6, 7, 8, 9, 10, 11, 14))
    assert vector_links(df.limit(0)).collect() == []


def test_warc(spark):
    from heavysets.llm.warc import MAGIC, read_archives, record, round_trip, write_archives

    fake = record(99, "http://x", b"inner page", "0" * 64, None).decode()
    body = "<p>" + "long enough to be compared with others " * 5
    rows = [
        (1, "http://a/ b\r\nc", body), (2, None, body), (3, "http://c", None), (4, "http://d", "short"), (5, "http://e", "short"),
        (6, "http://f", fake * 3 + MAGIC.decode() + "tail"), (None, "http://g", body), (1, "http://a", body), (7, "u", "ü" * 200_000),
    ]
    df = spark.createDataFrame([(*r, 1) for r in rows], "page_id long, url string, html string, digest int").repartition(2)
    out = round_trip(df, block=1 << 12).collect()
    assert len(out) == len(rows)
    for i, _, html in rows:
        data = (html or "").encode()
        assert any(r["page_id"] == i and r["payload_bytes"] == len(data) and r["payload_digest"] == hashlib.sha256(data).hexdigest() for r in out)
    kinds = {(r["page_id"], r["record_type"], r["refers_to"]) for r in out}
    assert {(1, "response", None), (2, "revisit", 1), (None, "revisit", 1), (4, "response", None), (5, "response", None)} <= kinds
    assert not any(r["page_id"] == 99 for r in out)
    assert round_trip(df.limit(0)).collect() == []
    wide = [(i, f"http://{i}/" + "x" * n, "page " * i) for i, n in enumerate((0, 70_000, 10, 300_000, 65_400))]
    long = spark.createDataFrame(wide, "page_id long, url string, html string").coalesce(1)
    for block in (1 << 12, 1 << 17, 8 << 20):
        got = read_archives(write_archives(long), block).collect()
        assert sorted((r["page_id"], r["url"]) for r in got) == [(i, u) for i, u, _ in wide]
    big = read_archives(write_archives(df), block=1 << 20)
    assert big.count() == len(rows)
