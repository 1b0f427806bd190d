"""Repeated spans against brute force over all windows of words."""

import random
import re


def _spans(spark, texts, **options):
    from heavysets.llm.substrings import repeated_spans

    rows = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    return rows, repeated_spans(rows, **options)


def _words(seed, n):
    rng = random.Random(seed)
    return ["".join(rng.choice("abcdefghij") for _ in range(rng.randint(2, 8))) for _ in range(n)]


def test_span_stands_in_one_document(spark):
    """Ten-word pieces of four documents side by side are no repeat, one word over and over is none beyond its first copy's length."""
    pieces = [_words(i, 10) for i in range(4)]
    texts = {i: " ".join(_words(50 + i, 30) + p + _words(90 + i, 30)) for i, p in enumerate(pieces)}
    texts[10] = " ".join(sum(pieces, []))
    texts[11], texts[12] = " ".join(["so"] * 3 + _words(7, 20)), " ".join(["so"] * 60)
    assert _spans(spark, texts)[1].collect() == []


def test_every_passage_is_found_whole(spark):
    from heavysets.llm.substrings import LEAST, cut_spans

    rng = random.Random(3)
    gap = [" ", " ", "  ", "\n"]
    texts = {i: "".join(w + rng.choice(gap) for w in _words(i, rng.randint(5, 90))) for i in range(40)}
    for i in range(40, 160):  # passages of 10 to 60 words, in part of the small set of words of a few letters
        parts = []
        for _ in range(rng.randint(1, 4)):
            source = texts[rng.randrange(i)].split(" ")
            at = rng.randrange(len(source))
            parts += [*source[at : at + rng.randint(10, 60)], *rng.choices(["a", "b", "ü"], k=rng.randint(0, 30))]
        texts[i] = " ".join(parts)
    rows, spans = _spans(spark, texts)
    got = spans.collect()
    seen, covered = {}, {}
    for i, text in texts.items():
        raw = text.encode()
        ends = [m.span() for m in re.finditer(rb"[^\x20\x09-\x0D]+", raw)]
        for (a, _), (_, b) in zip(ends, ends[LEAST - 1 :], strict=False):
            if seen.setdefault(raw[a:b], i) < i:
                covered.setdefault(i, set()).update(range(a, b))
    found = {}
    for r in got:
        raw = texts[r["doc_id"]].encode()[r["start_byte"] : r["end_byte"]]
        assert r["first_doc"] < r["doc_id"] and raw in texts[r["first_doc"]].encode()
        assert r["n_words"] == len(raw.split()) >= LEAST
        found.setdefault(r["doc_id"], set()).update(range(r["start_byte"], r["end_byte"]))
    assert covered and found == covered
    cut = {r["doc_id"]: r["text"] for r in cut_spans(rows, spans).collect()}
    for i, text in texts.items():
        left = bytes(c for at, c in enumerate(text.encode()) if at not in covered.get(i, ())).decode()
        assert cut[i] == left or (not left.strip() and cut[i] == "")


def test_later_copies_inside_a_document(spark):
    one = " ".join(_words(1, 20))
    rows = _spans(spark, {1: one + " between " + one}, within=True)[1].collect()
    assert [(r["start_byte"], r["n_words"]) for r in rows] == [(len(one) + 9, 20)]


def test_what_is_folded_inside_a_task_changes_nothing(spark):
    """A passage in every document: the same spans, whole, however the rows are dealt."""
    passage = " ".join(_words(1, 70))
    texts = {i: " ".join(_words(100 + i, 25)) + " " + passage + " " + " ".join(_words(900 + i, 25)) for i in range(60)}
    from heavysets.llm.substrings import repeated_spans

    rows = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    got = [sorted(map(tuple, repeated_spans(rows.repartition(n, "doc_id")).drop("first_docs").collect())) for n in (1, 7, 60)]
    assert got[0] == got[1] == got[2]
    whole = [r for r in got[0] if r[4] == 0]
    assert len(whole) == 59 and sum(r[3] >= 70 for r in whole) > 54  # an edge word may be another document's too


def test_copies_inside_one_document_all_go(spark):
    """A stretch that a document has twice and an earlier one in part: both copies are found."""
    shared = " ".join(_words(3, 30))
    texts = {1: " ".join(_words(1, 40)) + " " + shared, 2: " ".join([*_words(8, 20), shared, *_words(9, 20), shared, *_words(9, 20)])}
    spans = _spans(spark, texts)[1].collect()
    raw = texts[2].encode()
    starts = sorted(r["start_byte"] for r in spans)
    assert [raw[a:].startswith(shared.encode()) for a in starts] == [True, True]
