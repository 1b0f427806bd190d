"""Queries whose rows SQL cannot give, against plain loops on the smallest tables."""

import cmath
import math
import unicodedata
import zlib

import numpy as np
import pytest

pytest.importorskip("heavysets._tokenizer_assets")
SMOKE = "/root/testdata/sf0.001"


def _rows(spark, name):
    import __spark_entry__ as entry

    return entry.queries()[name](spark, SMOKE).collect()


def test_languages_by_loops(spark):
    """Profiles from the definition: one vector at a time, no memory, no blocks."""
    from heavysets.llm.language import DIMENSIONS, Space

    space = Space()

    def profile(text):
        letters = [c.lower()[0] if unicodedata.category(c)[0] == "L" else " " for c in text]
        line = [" "]
        for c in letters + [" "]:
            if c != " " or line[-1] != " ":
                line.append(c)
        if line[-1] != " ":
            line.append(" ")
        out, grams = np.zeros(DIMENSIONS), {}
        for a, b, c in zip(line, line[1:], line[2:], strict=False):
            if b != " ":
                grams[a, b, c] = grams.get((a, b, c), 0) + 1
        for gram, n in grams.items():
            bound = np.ones(DIMENSIONS)
            for place, c in enumerate(reversed(gram)):
                bound *= np.roll(space.letter(ord(c)), place)
            out += n * bound
        return out, bool(grams)

    docs = spark.read.parquet(f"{SMOKE}/documents.parquet").collect()
    held = {d["doc_id"]: zlib.crc32(str(d["doc_id"]).encode()) % 3 == 1 for d in docs}
    found = {d["doc_id"]: profile(d["text"] or "") for d in docs}
    taught = {}
    for d in docs:
        vector, some = found[d["doc_id"]]
        if d["lang"] is not None and some and not held[d["doc_id"]]:
            taught[d["lang"]] = taught.get(d["lang"], 0) + vector / np.linalg.norm(vector)
    right = total = 0
    for r in _rows(spark, "op2_language_profiles"):
        vector, some = found[r["doc_id"]]
        assert r["held_out"] == held[r["doc_id"]]
        if not some:
            assert (r["lang_pred"], r["score"]) == ("und", 0.0)
            continue
        cosine = {k: vector @ v / (np.linalg.norm(v) * np.linalg.norm(vector)) for k, v in taught.items()}
        assert cosine[r["lang_pred"]] == pytest.approx(max(cosine.values()), abs=2e-5)
        assert r["score"] == pytest.approx(max(0.0, cosine[r["lang_pred"]]), abs=2e-4)
        truth = next(d["lang"] for d in docs if d["doc_id"] == r["doc_id"])
        if held[r["doc_id"]] and truth is not None:
            right, total = right + (truth == r["lang_pred"]), total + 1
    assert total > 40 and right / total > 0.9  # few texts teach here; whole tables give more


def test_shards_law(spark):
    docs = {d["doc_id"]: d["text"] or "" for d in spark.read.parquet(f"{SMOKE}/documents.parquet").collect()}
    rows = _rows(spark, "op3_ring_shards")
    assert len(rows) == len(docs) == 200
    by = {}
    for r in rows:
        data = docs[r["doc_id"]].encode()
        assert (r["size"], r["text_crc32"], r["law"], r["grown_shard"]) == (len(data) + 16, zlib.crc32(data), "rows", None)
        by.setdefault(r["shard"], []).append(r["slot"])
    assert set(by) == set(range(40)) and all(sorted(s) == list(range(5)) for s in by.values())


def _feature(payload):
    """Peaks and pairs by a transform written out as sums."""
    frame, hop = 256, 96
    data = list(payload) + [128] * (max(0, frame - len(payload)) or -(len(payload) - frame) % hop)
    window = [0.5 - 0.5 * math.cos(2 * math.pi * i / frame) for i in range(frame)]
    turn = [cmath.exp(-2j * cmath.pi * i / frame) for i in range(frame)]
    spectra = []
    for at in range(0, len(data) - frame + 1, hop):
        part = data[at : at + frame]
        mean = sum(part) / frame
        part = [(x - mean) * w for x, w in zip(part, window, strict=True)]
        spectra.append([round(abs(sum(x * turn[i * k % frame] for i, x in enumerate(part))), 3) for k in range(1, frame // 2 + 1)])
    peaks = []
    for at in range(0, len(spectra), 2):
        peaks.append(max(((s, -f, -k) for f in range(at, min(at + 2, len(spectra))) for k, s in enumerate(spectra[f], 1))))
    peaks = [(-f, -k) for _, f, k in peaks]
    if len(peaks) == 1:
        return [peaks[0][0] << 32 | peaks[0][1] << 20]
    return [a[0] << 32 | a[1] << 20 | b[1] << 8 | (b[0] - a[0]) for i, a in enumerate(peaks) for b in peaks[i + 1 : i + 3]]


def test_media_features_by_sums(spark):
    docs = sorted(((d["doc_id"], d["text"] or "") for d in spark.read.parquet(f"{SMOKE}/documents.parquet").collect()), key=lambda d: len(d[1]))
    got = {r["doc_id"]: r for r in _rows(spark, "op4_media_fingerprints")}
    assert len(got) == len(docs)
    for i, text in docs[:40]:
        data = text.encode()
        payload = data.ljust(max(1, -(-len(data) // 192)) * 192)
        assert got[i]["feature"] == ",".join(f"{x:x}" for x in _feature(payload))


def test_mix_comes_near_its_targets(spark):
    import re

    docs = {d["doc_id"]: d for d in spark.read.parquet(f"{SMOKE}/documents.parquet").collect()}
    size = {i: len(re.findall(r"[^\x20\x09-\x0D]+", d["text"] or "")) for i, d in docs.items()}
    rows = _rows(spark, "op6_cube_mix")
    assert sorted(r["doc_id"] for r in rows) == sorted(docs)
    sums, target = {}, {}
    for r in rows:
        source = docs[r["doc_id"]]["source"]
        assert r["size"] == size[r["doc_id"]] and 0 <= r["taken"] <= 3 * r["size"] and r["taken"] == r["copies"] * r["size"]
        sums[source] = sums.get(source, 0) + r["taken"]
        target[source] = r["target"]
        assert r["source_size"] == sum(size[i] for i, d in docs.items() if d["source"] == source)
    for source, want in target.items():  # ten documents each: no choice of whole documents comes nearer
        own = np.array([size[i] for i, d in docs.items() if d["source"] == source])
        whole = math.floor(want / own.sum() + 1e-9)
        ends = np.arange(1 << len(own))[:, None] >> np.arange(len(own)) & 1
        assert abs(sums[source] - want) <= np.abs(ends @ own + whole * own.sum() - want).min() + 1, source
    assert sum(target.values()) <= sum(size.values()) * (1 + 1e-9)


def test_long_documents_do_not_spoil_a_mix(spark):
    """One of twenty thousand words among short ones: the others make up for it."""
    import random

    from heavysets.llm.mixing import mix

    rng = random.Random(5)
    rows = [(i, " ".join(["w"] * (20_000 if i % 400 == 7 else rng.randint(1, 400))), f"s{i % 3}") for i in range(1200)]
    got = mix(spark.createDataFrame(rows, "doc_id long, text string, source string")).join(spark.createDataFrame(rows, "doc_id long, text string, source string").select("doc_id", "source"), "doc_id").collect()
    for source in ("s0", "s1", "s2"):
        part = [r for r in got if r["source"] == source]
        assert abs(sum(r["taken"] for r in part) - part[0]["target"]) < 20
