"""The stages and the whole pipeline: no row is lost, replaced or spoilt."""

import os

import pytest

_tokenizer_assets = pytest.importorskip("heavysets._tokenizer_assets")
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, _id long, _row string, component_id int, name string, copies int, _copy string, length int"


def _words(tag, n):
    return " ".join(f"{tag}{chr(97 + i % 26)}{chr(97 + i // 26 % 26)}" for i in range(n))


def _docs(spark, rows):
    return spark.createDataFrame([(i, t, lang, s, None if t is None else len(t), 1, "r", 2, extra, 5, "c", 3) for i, t, lang, s, extra in rows], SCHEMA)


PASSAGE = _words("passage", 60)


def test_rows_of_one_id_are_documents_of_their_own(spark):
    from heavysets.llm import stages

    rows = [
        (1, _words("one", 90) + " " + PASSAGE, "en", "a", "p"),
        (2, _words("two", 80) + " " + PASSAGE + " end of two", "en", "a", "q"),
        (2, _words("deux", 80) + " größer als alles übrige", "de", "b", "r"),
        (2, _words("deux", 80) + " größer als alles übrige", "de", "c", "s"),
        (None, _words("none", 70), "en", "a", "t"),
        (None, _words("nil", 70), "en", "b", "u"),
        (None, _words("nil", 70), "en", "b", "u"),
        (7, "", "en", "a", "v"),
        (7, "", "en", "a", "v"),
        (8, None, None, None, "w"),
    ]
    docs = _docs(spark, rows)
    got = sorted((r["name"], r["doc_id"], r["text"]) for r in stages.drop_near_duplicates(docs).collect())
    assert [x for x, *_ in got] in (["p", "q", s, "t", "u", "v", "v", "w"] for s in "rs")
    assert all((i, t) in {(i, t) for i, t, *_ in rows} for _, i, t in got)

    cut = {(r["name"], r["text"], r["n_chars"]) for r in stages.drop_repeated_spans(docs).collect()}
    texts = {x: t for _, t, _, _, x in rows}
    assert ("p", texts["p"], len(texts["p"])) in cut
    assert ("q", _words("two", 80) + "  end of two", len(_words("two", 80)) + 12) in cut
    assert {("r", texts["r"]), ("t", texts["t"])} <= {c[:2] for c in cut} or ("s", texts["s"]) in {c[:2] for c in cut}
    assert {c[0] for c in cut} >= {"p", "q", "t", "u", "v", "w"}

    mixed = stages.mix_sources(docs).collect()
    assert {(r["name"], r["doc_id"], r["text"], r["source"]) for r in mixed} <= {(x, i, t, s) for i, t, _, s, x in rows}
    from heavysets.llm.mixing import mix

    plan = {}
    for r in mix(docs).collect():
        plan[r["doc_id"], r["size"]] = plan.get((r["doc_id"], r["size"]), 0) + r["copies"]
    taken = {}
    for r in mixed:
        key = (r["doc_id"], len((r["text"] or "").split()))
        taken[key] = taken.get(key, 0) + 1
    assert taken == {k: n for k, n in plan.items() if n}


def _table(folder, docs):
    docs.write.parquet(f"{folder}/documents.parquet")
    return str(folder)


def test_pipeline_against_brute_force(spark, tmp_path):
    import corpus_pipeline

    rows = [(i, _words(f"w{i}x", 120 + i), "en", "a", None) for i in range(12)]
    rows += [(20 + i, rows[i][1] + " more", "en", "a", None) for i in range(6)]  # near copies, which go
    rows += [(40 + i, _words(f"z{i}y", 60) + " " + PASSAGE, "en", "a", None) for i in range(4)]  # the passage stays in one
    rows += [(60, "123 456", "en", "a", None), (61, None, "en", "a", None), (62, "  ", None, "a", None)]  # no language
    folder = _table(tmp_path, _docs(spark, rows))
    packed = corpus_pipeline.run(spark, folder).collect()
    # A single source is taken as it is, so every document that is kept is packed once.
    from tokenizers import Tokenizer

    whole = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    texts = {i: t for i, t, *_ in rows if i < 12} | {40 + i: _words(f"z{i}y", 60) + " " + (PASSAGE if not i else "") for i in range(4)}
    lengths = {i: len(whole.encode(t, add_special_tokens=False).ids) + 1 for i, t in texts.items()}
    got = {}
    for r in packed:
        got[r["doc_id"]] = got.get(r["doc_id"], 0) + r["length"]
    first = min(range(40, 44), key=lambda i: -got.get(i, 0))  # whichever row came first keeps the passage
    lengths |= {i: len(whole.encode(_words(f"z{i - 40}y", 60) + " " + (PASSAGE if i == first else ""), add_special_tokens=False).ids) + 1 for i in range(40, 44)}
    assert got == lengths


@pytest.mark.parametrize("rows", [[], [(None, None, None, None, None)], [(1, "", None, None, None), (1, " ", "en", None, None)], [(1, "short text", "en", "a", "x")]])
def test_pipeline_on_odd_tables(spark, tmp_path, rows):
    import corpus_pipeline

    out = corpus_pipeline.run(spark, _table(tmp_path, _docs(spark, rows)))
    assert out.columns[:7] == ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"]
    assert out.count() == sum(bool(t and t.strip()) for _, t, *_ in rows)


def test_tables_on_the_way_go(spark, tmp_path):
    from heavysets.llm.common import scratch, written

    with scratch() as tables:
        lost = written(spark.range(3))
        kept = tables.keep(written(spark.range(4)))
        path = lost.inputFiles()[0].removeprefix("file://")
        assert os.path.exists(path)
    assert not os.path.exists(path) and kept.count() == 4
