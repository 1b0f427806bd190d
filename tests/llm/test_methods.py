"""The operators against brute force, closed forms and held-out data."""

import itertools
import random

import numpy as np
import pyarrow as pa
import pytest

_tokenizer_assets = pytest.importorskip("heavysets._tokenizer_assets")


def test_pieces_equal_whole_texts():
    from heavysets.llm.tokens import Encoder

    odd = [None, "", " ", "a  b", "a <|endoftext|> b", "it's 'S don't", "é é İ ΑΣ x", "a\n b", "  lead", "tab\tx y\n\nz", "a.b c.. d,", "Äö Ü", "1st 2nd", "a.\nB", "A. ", "we'll, x", "trail ", "x  y", "日本 語", "é a"]
    rng = random.Random(4)
    made = ["".join(rng.choice("ab é.,'\n 1S\t") for _ in range(40)) for _ in range(300)]
    for kind, name in (("word", "word_bpe_49k.json"), ("byte", "byte_bpe_50k.json")):
        e = Encoder(_tokenizer_assets.path(name), kind, remembered=50)
        for texts in (odd, made):
            ids, offsets = e.encode(pa.array(texts, pa.string()))
            for i, t in enumerate(texts):
                assert ids[offsets[i] : offsets[i + 1]].tolist() == e.tokenizer.encode(t or "", add_special_tokens=False).ids, repr(t)


def test_crc32c():
    from heavysets.llm.records import TABLE, crc32c, masked

    assert int(crc32c(np.frombuffer(b"123456789", dtype=np.uint8), np.array([0, 9]))[0]) == 0xE3069283
    rng = np.random.default_rng(0)
    data = rng.integers(0, 256, 5000, dtype=np.uint8)
    offsets = np.array([0, 0, 1, 3, 4, 10, 265, 266, 1300, 5000])
    for got, a, b in zip(crc32c(data, offsets).tolist(), offsets[:-1], offsets[1:], strict=True):
        crc = 0xFFFFFFFF
        for x in data[a:b].tolist():
            crc = int(TABLE[(crc ^ x) & 255]) ^ (crc >> 8)
        assert got == crc ^ 0xFFFFFFFF
    assert int(masked(np.array([0], dtype=np.uint32))[0]) == 0xA282EAD8


def test_chains_reject_magic_in_payloads():
    from heavysets.llm.warc import candidates, leave, record

    inner = record(9, "http://in", b"x" * 50, "0" * 64, None)
    parts = [record(i, "http://a", inner * (i % 3) + b"tail", "1" * 64, None) for i in range(20)]
    data = b"".join(parts)
    starts = set(np.cumsum([0, *map(len, parts)])[:-1].tolist())
    offsets, after = candidates(data, 0, len(data), len(data))
    assert len(offsets) > len(starts) and starts <= set(offsets.tolist())
    seen, at, step = set(), 0, dict(zip(offsets.tolist(), after.tolist(), strict=True))
    while at < len(data):
        seen.add(at)
        at = step[at]
    assert seen == starts
    cut = len(data) // 2
    few, to = candidates(data, 0, cut, len(data))
    out = dict(zip(few.tolist(), leave(few, to, cut).tolist(), strict=True))
    at = 0
    while at < cut:
        at = step[at]
    assert out[0] == at


def test_ring_moves_little():
    from heavysets.llm.sharding import flow, owners, ring

    nodes = ring(40)
    assert len({c for c, _ in nodes}) == 40 * 32
    before = [nodes[i][1] for i in owners(nodes)]
    more = ring(41)
    after = [more[i][1] for i in owners(more)]
    moved = [a for a, b in zip(after, before, strict=True) if a != b]
    assert len(moved) < 0.1 * len(before)
    counts = {c: random.Random(c).randint(0, 9) for c in range(8192)}
    for shards, slack in ((40, 0.0), (7, 0.0), (40, 0.25)):
        load, rank = [0] * shards, {}
        for cell, first, end, shard, slot, _ in flow(counts, shards, slack):
            assert slot == load[shard]
            load[shard] += end - first
            rank.setdefault(cell, []).append((first, end))
        total = sum(counts.values())
        assert sum(load) == total and max(load) <= -(-total * (1 + slack) // shards) + 1
        assert slack or max(load) - min(load) <= 1
        for cell, parts in rank.items():
            assert sorted(parts)[0][0] == 0 and sorted(parts)[-1][1] == counts[cell] and sum(b - a for a, b in parts) == counts[cell]


def _optimum(items, size):
    best = [len(items)]

    def place(i, bins):
        if len(bins) >= best[0]:
            return
        if i == len(items):
            best[0] = len(bins)
            return
        for b in sorted(set(bins)):
            if b >= items[i]:
                rest = list(bins)
                rest.remove(b)
                place(i + 1, [*rest, b - items[i]])
        place(i + 1, [*bins, size - items[i]])

    place(0, [])
    return best[0]


def test_bin_completion_is_optimal_on_small_cases():
    from heavysets.llm.packing import best_fit, lower_bound, places, solve

    rng = random.Random(2)
    for _ in range(150):
        size = rng.choice([10, 20, 50])
        items = sorted((rng.randint(1, size) for _ in range(rng.randint(0, 9))), reverse=True)
        counts = {n: items.count(n) for n in items}
        for patterns in (solve(counts, size).patterns, best_fit(counts, size)):
            used = {}
            for filling, n in patterns:
                assert sum(a * b for a, b in filling) <= size
                for a, b in filling:
                    used[a] = used.get(a, 0) + b * n
            assert used == counts
        packing = solve(counts, size)
        assert lower_bound(counts, size) <= _optimum(items, size) == packing.sequences == sum(n for _, n in packing.patterns)
        assert packing.proven and packing.completed == packing.sequences
        spans = {}
        for length, first, end, *_ in places(packing.patterns):
            spans.setdefault(length, []).append((first, end))
        for length, parts in spans.items():
            parts.sort()
            assert parts[0][0] == 0 and parts[-1][1] == counts[length] and all(a[1] == b[0] for a, b in itertools.pairwise(parts))


def test_bin_completion_beats_best_fit():
    from heavysets.llm.packing import best_fit, solve

    worse = 0
    rng = random.Random(0)
    for _ in range(400):
        size, items = 100, [rng.randint(18, 52) for _ in range(11)]
        counts = {n: items.count(n) for n in items}
        plain, packing = sum(n for _, n in best_fit(counts, size)), solve(counts, size)
        assert packing.sequences == _optimum(sorted(items, reverse=True), size) <= plain
        worse += packing.sequences < plain
    assert worse >= 3


def test_fillings_are_the_undominated_ones():
    """Against every filling and every exchange of some of its pieces for a longer one, by enumeration."""
    from heavysets.llm.packing import Fillings

    rng = random.Random(6)
    for _ in range(300):
        room, items = rng.randint(4, 24), sorted((rng.randint(1, 14) for _ in range(rng.randint(1, 8))), reverse=True)
        counts = [items.count(n) for n in range(26)]
        feasible = {c for k in range(len(items) + 1) for c in itertools.combinations(items, k) if sum(c) <= room}

        def dominated(c, items=items, counts=counts, room=room):
            for x in {n for n in items if counts[n] > c.count(n)}:
                for k in range(len(c) + 1):
                    for part in itertools.combinations(c, k):
                        if sum(part) <= x and part != (x,) and sum(c) - sum(part) + x <= room:
                            return True
            return False

        want = sorted((room - sum(c), [-n for n in c]) for c in feasible if not dominated(c))
        got = [(waste, [-n for n, t in filling for _ in range(t)]) for waste, filling in Fillings(counts, sorted(set(items), reverse=True), room).in_order(room)]
        assert got == want
        for at, (waste, filling) in enumerate(Fillings(counts, sorted(set(items), reverse=True), room).in_order(room)):
            rest = list(Fillings(counts, sorted(set(items), reverse=True), room).in_order(room, (waste, filling)))
            assert len(rest) == len(want) - at - 1


def test_large_tables_are_packed_by_the_search():
    from heavysets.llm.packing import best_fit, solve

    rng = random.Random(9)
    counts = {}
    for _ in range(60_000):
        n = min(2048, int(rng.lognormvariate(5.5, 1.1)) + 1)
        counts[n] = counts.get(n, 0) + 1
    packing = solve(counts)
    assert packing.completed == packing.sequences <= sum(n for _, n in best_fit(counts))
    assert packing.sequences - packing.bound <= 3


def test_flight_keeps_sums():
    from heavysets.llm.mixing import Flight

    rng = random.Random(1)
    sizes = sorted((rng.randint(1, 500) for _ in range(2000)), reverse=True)
    flight = Flight("x")
    taken = [(row, p) for i, s in enumerate(sizes) for row, p in flight.add(0.37, s, (i, s))]
    left = [(w[2], w[0]) for w in flight.wait]
    assert len(left) <= 2 and all(p in (0.0, 1.0) for _, p in taken)
    assert abs(sum(p for _, p in taken + left) - 0.37 * 2000) < 1e-6
    assert abs(sum(p * r[1] for r, p in taken + left) - 0.37 * sum(sizes)) < 1e-4


def test_targets(spark):
    from heavysets.llm.mixing import targets

    sizes = {"a": 100, "b": 10_000, "c": 50, "d": 7, "é": 300, None: 20}
    df = spark.createDataFrame([(k, v) for k, v in sizes.items()], "source string, size long")
    got = {r["source"]: r["target"] for r in targets(df).collect()}
    names = [*sorted(k for k in sizes if k is not None), None]
    weight = dict(zip(names, [5, 2, 1, 5, 2, 1], strict=True))
    total, full = sum(sizes.values()), set()
    while True:
        left = total - sum(3 * sizes[k] for k in full)
        share = {k: left * weight[k] / sum(weight[j] for j in names if j not in full) for k in names if k not in full}
        over = {k for k in share if share[k] > 3 * sizes[k]}
        if not over:
            break
        full |= over
    for k in names:
        assert got[k] == pytest.approx(3 * sizes[k] if k in full else share[k])


def _shingles(text, k):
    words = text.translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")).split()
    return frozenset(tuple(words[i : i + k]) for i in range(len(words) - k + 1)) if len(words) >= k else frozenset([tuple(words)] if words else [])


def test_near_duplicates_equal_brute_force(spark):
    from heavysets.llm.neardup import near_duplicates

    rng = random.Random(7)
    base = [f"w{rng.randint(0, 5000)}" for _ in range(150)]
    texts = {}
    for i in range(160):  # a group whose members are partly linked, with pairs on both sides of the threshold
        words = list(base)
        for _ in range(rng.randint(0, 7)):
            words[rng.randrange(len(words))] = f"x{rng.randint(0, 10**6)}"
        texts[i] = " ".join(words).upper() if i % 5 == 0 else " ".join(words)
    for i in range(160, 220):
        texts[i] = " ".join(f"w{rng.randint(0, 300)}" for _ in range(rng.randint(0, 60)))
    for i in range(220, 240):
        texts[i] = texts[i - 60]
    sets = {i: _shingles(t, 3) for i, t in texts.items()}
    parent = {i: i for i in texts}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in itertools.combinations(texts, 2):
        n = len(sets[a] & sets[b])
        if n and 100 * n >= 85 * (len(sets[a]) + len(sets[b]) - n):
            a, b = find(a), find(b)
            parent[max(a, b)] = min(a, b)
    df = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    for chunk in (512, 16):
        got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in near_duplicates(df, 3, 85, chunk).collect()}
        assert got == {i: (len(sets[i]), find(i)) for i in texts}


def test_sketches_estimate_similarity():
    from heavysets.llm.shingles import sketches

    rng = np.random.default_rng(3)
    for share in (0.3, 0.6, 0.9):
        same = []
        for _ in range(60):
            n = int(rng.integers(3, 400))
            common = rng.integers(0, 1 << 62, n).astype(np.uint64)
            k = round(n * (1 - share) / (2 * share))
            a, b = (np.concatenate((common, rng.integers(0, 1 << 62, k).astype(np.uint64))) for _ in range(2))
            s = sketches(np.concatenate((a, b)), np.array([0, len(a), len(a) + len(b)]), 64)
            assert (s != np.iinfo(np.uint64).max).all()
            same.append((s[0] == s[1]).mean() - len(common) / (len(common) + 2 * k))
        assert abs(np.mean(same)) < 0.03


def test_chunks_resist_insertions(spark):
    from heavysets.llm.substrings import chunk_table

    rng = random.Random(5)
    words = ["".join(rng.choice("abcdefghij") for _ in range(rng.randint(2, 8))) for _ in range(3000)]
    shifted = [*words[:700], "inserted", "words", "here", *words[700:]]
    rows = spark.createDataFrame([(1, " ".join(words).encode()), (2, " ".join(shifted).encode()), (3, b""), (4, b"a few words")], "doc_id long, text binary")
    chunks = chunk_table(rows, 16).collect()
    by = {i: {r["digest"]: r["words"] & 0xFFFFFFFF for r in chunks if r["doc_id"] == i} for i in (1, 2, 3, 4)}
    assert not by[3] and not by[4]
    assert sum(by[1].values()) == 3000 - 15 and len(by[1]) > 300
    assert len(set(by[1]) - set(by[2])) <= 6 and sum(n for d, n in by[1].items() if d not in by[2]) <= 48


def test_components(spark):
    from heavysets.llm.components import components

    rng = random.Random(3)
    edges = [(rng.randint(0, 400), rng.randint(0, 400)) for _ in range(250)] + [(1000 + i, 1001 + i) for i in range(60)] + [(2000, 2000 + i) for i in range(50)]
    parent = {x: x for e in edges for x in e}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in edges:
        a, b = find(a), find(b)
        parent[max(a, b)] = min(a, b)
    got = {r["node"]: r["component"] for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {x: find(x) for e in edges if e[0] != e[1] for x in e}


def test_index_recall(spark):
    from heavysets.llm.vectors import vector_links

    rng = np.random.default_rng(1)
    centres = rng.normal(size=(300, 32))
    x = np.concatenate([centres, centres[:150] + rng.normal(size=(150, 32)) * 0.1, np.repeat(centres[:1], 40, axis=0), centres[:1] + rng.normal(size=(80, 32)) * 0.1]).astype(np.float32)
    label = [i % 3 for i in range(300)] + [i % 3 for i in range(150)] + [0] * 120
    df = spark.createDataFrame([(i, v.tolist(), k) for i, (v, k) in enumerate(zip(x, label, strict=True))], "vec_id long, embedding array<float>, label int")
    e = x.astype(np.float64)
    e /= np.linalg.norm(e, axis=1)[:, None]
    linked = (e @ e.T >= 0.98) & (np.array(label)[:, None] == np.array(label)[None, :])
    np.fill_diagonal(linked, False)
    for chunk, recall in ((1024, 0.9995), (32, 1.0)):
        got = {r["vec_id"]: r["n_links"] for r in vector_links(df, chunk=chunk, recall=recall).collect()}
        found = sum(got.values())
        assert all(got[i] <= linked[i].sum() for i in got)
        assert found >= (0.99 if recall < 1 else 1) * linked.sum() and linked.sum() > 1000


def test_language_held_out(spark):
    from heavysets.llm.language import identify

    rng = random.Random(8)
    syllables = {"xx": ["ka", "lo", "mi", "tu"], "yy": ["sch", "er", "ung", "ei"], "zz": ["ção", "nh", "os", "ar"]}
    rows = [(i, " ".join("".join(rng.choice(s) for _ in range(3)) for _ in range(20)), lang) for i, (lang, s) in enumerate(list(syllables.items()) * 60)]
    df = spark.createDataFrame([(i, t, None if i % 11 == 0 else lang) for i, t, lang in rows], "doc_id long, text string, lang string")
    truth = {i: lang for i, _, lang in rows}
    got = identify(df).collect()
    assert sum(r["held_out"] for r in got) > 20
    assert all(r["lang_pred"] == truth[r["doc_id"]] and 0 <= r["score"] <= 1 for r in got)
