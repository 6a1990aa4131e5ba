import hashlib
import random
import re

import numpy as np
import pytest
from coupled_spark.llm.components import connected_components
from coupled_spark.llm.jaccard import Region, jaccard_components, maybe_linked, shown, signature
from coupled_spark.llm.shingles import shingle_sets
from coupled_spark.llm.substring import keep_characters, parse, remove_digests, remove_repeats, sliding_min, window_ranks

WORD = re.compile(r"[^\x20\x09-\x0D]+")
LOW = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def shingles(text):
    w = WORD.findall((text or "").translate(LOW))
    return frozenset(tuple(w[k : k + 5]) for k in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else [])


def brute(rows):
    sets = {i: shingles(t) for i, t in rows}
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(sets)
    for a in ids:
        for b in ids:
            if a < b and sets[a] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), find(i)) for i in ids}


def corpus(seed=3, n=150):
    r = random.Random(seed)
    words = [f"w{k}" for k in range(400)]
    passage = r.choices(words, k=25)
    bases = [r.choices(words, k=r.randint(3, 120)) for _ in range(25)]
    rows = []
    for i in range(n):
        w = list(r.choice(bases)) if r.random() < 0.8 else r.choices(words, k=r.randint(0, 60))
        for _ in range(r.choice((0, 0, 1, 2, 4))):
            if w:
                w[r.randrange(len(w))] = r.choice(words)
        if r.random() < 0.3:
            w += passage
        text = r.choice((" ", "\n", "  ")).join(w)
        rows.append((i, text.upper() if r.random() < 0.1 else text))
    return rows + [(1000, None), (1001, ""), (1002, " \n"), (1003, "w1 w2"), (1004, "W1\tw2"), (1005, "é É w1 w2 w3 w4")]


@pytest.mark.parametrize("max_region", [5000, 4])
def test_components_equal_brute_force(spark, docs_of, max_region):
    rows = corpus()
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_components(docs_of(rows, clash=True), max_region=max_region).collect()}
    assert got == brute(rows)


def test_cells_split_again_and_lose_no_link():
    r = random.Random(12)
    hot = [f"w{k}" for k in range(90)]
    rows = []
    for i in range(260):
        w = list(hot) if i % 3 == 0 else [f"{i % 23}v{k}" for k in range(60)]
        for _ in range(r.choice((0, 1, 1, 2, 3, 5))):
            w[r.randrange(len(w))] = f"x{r.randrange(40)}"
        rows.append((i, " ".join(w)))
    packed = {s.tobytes(): i for i, s in reversed(list(enumerate(shingle_sets([t.encode() for _, t in rows], 5))))}
    ids, sets = list(packed.values()), [np.frombuffer(b, dtype=np.uint64) for b in packed]
    whole = brute([(i, rows[i][1]) for i in ids])
    for leaf, pivots in ((1, 2), (3, 8), (16, 8), (10_000, 8)):
        region = Region(ids, sets, ids, 80, leaf, pivots)
        split = []
        join = region.join
        region.join = lambda cell, join=join, split=split: split.append(len(out := join(cell))) or out
        root = {i: i for i in ids}

        def find(x, root=root):
            while root[x] != x:
                x = root[x]
            return x

        for a, b in region.links():
            a, b = find(a), find(b)
            root[max(a, b)] = min(a, b)
        assert {i: find(i) for i in ids} == {i: c for i, (_, c) in whole.items()}
        assert leaf > 100 or sum(map(bool, split)) >= 1


def test_jaccard_edges(spark, docs_of):
    assert jaccard_components(docs_of([])).count() == 0
    got = jaccard_components(docs_of([(None, "a b c d e f"), (2, "a b c d e f"), (3, "a b c d e f"), (3, "a b c d e f")])).collect()
    assert sorted((r.doc_id or 0, r.component_id) for r in got) == [(0, 2), (2, 2), (3, 2), (3, 2)]


def test_signatures_never_hide_a_link():
    r = np.random.default_rng(0)
    for n in (1, 5, 70, 700):
        for _ in range(30):
            x = np.unique(r.integers(0, 1 << 62, n, dtype=np.uint64))
            drop = r.integers(0, max(1, n // 8) + 1)
            y = np.unique(np.concatenate([x[drop:], r.integers(0, 1 << 62, drop // 2, dtype=np.uint64)]))
            both, union = len(np.intersect1d(x, y)), len(np.union1d(x, y))
            if 100 * both >= 80 * union:
                assert maybe_linked([1, 2], [len(x), len(y)], [signature(x), signature(y)], 80) == [(1, 2)]
    assert shown(5, 80) == 2 and shown(0, 80) == 0 and shown(1, 80) == 1


@pytest.mark.parametrize("size", [400, 30])
def test_loose_members_of_a_dense_region_are_told_apart_by_signatures(size):
    """Of edited copies that mostly do not link few pairs are measured, and no link is lost."""
    rng = np.random.default_rng(5)
    base, sets = rng.integers(0, 1 << 64, size, dtype=np.uint64), []
    for _ in range(300):
        m = int(rng.integers(0, size * 2 // 5))
        sets.append(np.unique(np.concatenate([base[rng.permutation(size)[m:]], rng.integers(0, 1 << 64, m, dtype=np.uint64)])))
    measured = 0

    class Counted(Region):
        def overlaps(self, p, members):
            nonlocal measured
            measured += len(members)
            return super().overlaps(p, members)

    ids = list(range(len(sets)))
    region = Counted(ids, sets, ids, 80)
    links = region.links()
    root = ids[:]
    for i in ids:
        held = np.array([len(np.intersect1d(sets[i], s)) for s in sets])
        for j in np.flatnonzero(100 * held >= 80 * (len(sets[i]) + np.array([len(s) for s in sets]) - held)):
            a, b = root[i], root[j]
            root = [min(a, b) if r in (a, b) else r for r in root]
    found = ids[:]
    for a, b in links:
        x, y = found[a], found[b]
        found = [min(x, y) if r in (x, y) else r for r in found]
    assert found == root and 1 < len(set(root)) < len(ids)
    assert measured < 0.2 * len(ids) ** 2


def test_shingles_ignore_separators_and_neighbours():
    a, b = shingle_sets([b"one two three four five six", b"ONE\ttwo  three\nfour five six"], 5)
    assert (a == b).all() and len(a) == 2
    alone = shingle_sets([b"x y"], 5)[0]
    assert (shingle_sets([b"p q r", b"x y", b""], 5)[1] == alone).all() and len(shingle_sets([b""], 5)[0]) == 0


def test_connected_components(spark):
    r = random.Random(1)
    edges = [(r.randrange(60), r.randrange(60)) for _ in range(45)] + [(k, k + 1) for k in range(100, 130)]
    root = {x: x for e in edges for x in e if e[0] != e[1]}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in edges:
        if a != b:
            a, b = find(a), find(b)
            root[max(a, b)] = min(a, b)
    df = spark.createDataFrame(edges, "x long, y long")
    assert {r.node: r.component for r in connected_components(df, "x", "y").collect()} == {x: find(x) for x in root}


def brute_removed(rows, length):
    seen = {}
    for i, t in rows:
        b = (t or "").encode()
        for k in range(len(b) - length + 1):
            seen[b[k : k + length]] = seen.get(b[k : k + length], 0) + 1
    out = {}
    for i, t in rows:
        b = (t or "").encode()
        gone = np.zeros(len(b), dtype=bool)
        for k in range(len(b) - length + 1):
            if seen[b[k : k + length]] > 1:
                gone[k : k + length] = True
        runs = int((gone[1:] & ~gone[:-1]).sum() + gone[:1].sum())
        out[i] = (len(b), int(gone.sum()), runs, hashlib.sha256(np.frombuffer(b, dtype=np.uint8)[~gone].tobytes()).hexdigest())
    return out


@pytest.mark.parametrize("max_phrases", [8000, 1])
def test_substrings_equal_brute_force(spark, docs_of, max_phrases):
    r = random.Random(5)
    passages = ["".join(r.choice("abc é") for _ in range(60)) for _ in range(5)]
    parts = [lambda: "".join(r.choice("abcdefgh ñ") for _ in range(r.randint(1, 40))), lambda: r.choice(passages)[r.randint(0, 20) :], lambda: "ab" * r.randint(1, 40), lambda: "z" * r.randint(1, 90)]
    rows = [(i, "".join(r.choice(parts)() for _ in range(r.randint(0, 10)))) for i in range(150)] + [(1000, None), (1001, "")]
    got = {q.doc_id: tuple(q)[1:] for q in remove_digests(docs_of(rows, clash=True), length=24, gram=8, max_phrases=max_phrases).collect()}
    assert got == brute_removed(rows, 24)


def test_substring_edges(spark, docs_of):
    r = random.Random(2)
    long = "".join(r.choice("abcdefghij") for _ in range(60_000))
    rows = [(1, long), (2, "x" + long[100:900] + "y"), (3, "short"), (3, "short"), (None, long)]
    got = {q.doc_id: q for q in remove_digests(docs_of(rows)).collect()}
    assert got[2].n_removed == 800 and got[1].n_removed == 800 and got[1].n_spans == 1 and got[3].n_removed == 0 and got[None].n_removed == 0
    assert remove_digests(docs_of([])).count() == 0
    cut = {r.doc_id: r for r in remove_repeats(docs_of([(1, long), (2, "x" + long[100:900] + "y"), (4, None)], clash=True)).collect()}
    assert cut[2].text == "xy" and cut[4].text is None and cut[2].token == "x"
    assert keep_characters("aéb".encode(), [(0, 2)]) == "éb"


def test_periodic_text_has_few_phrases():
    for text in (b"a" * 50_000, b"abcde" * 10_000):
        owner, start, n, *_ = parse([text], 400, 32)
        assert n.sum() == len(text) - 399 and len(n) <= len(text) // 400 + 1


def test_a_periodic_run_that_stands_once_goes(spark, docs_of):
    r = random.Random(31)
    say = lambda n: "".join(r.choice("abcdefghijklmnop") for _ in range(n))
    rows = [(i, say(200) + unit * (n // len(unit)) + say(150)) for i, (unit, n) in enumerate([("x", 24), ("x y", 27), ("qrs", 25), ("The ", 90), (say(13), 60), (say(30), 500), (say(23), 47), (say(23), 46)])]
    for most in (8000, 1):
        got = {q.doc_id: tuple(q)[1:] for q in remove_digests(docs_of(rows), length=24, gram=8, max_phrases=most).collect()}
        assert got == brute_removed(rows, 24)


def test_a_passage_under_the_length_stays_and_one_over_it_goes(spark, docs_of):
    r = random.Random(21)
    say = lambda n: " ".join("".join(r.choice("abcdefghij") for _ in range(r.randint(2, 9))) for _ in range(n))
    passages = [say(n) for n in (51, 55, 60, 70, 80, 95, 110)]
    rows = [(i, say(40) + " " + passages[i % len(passages)] + " " + say(40)) for i in range(70)]
    got = {q.doc_id: tuple(q)[1:] for q in remove_digests(docs_of(rows)).collect()}
    assert got == brute_removed(rows, 400)
    assert all((got[i][1] > 0) == (len(passages[i % len(passages)]) + 2 >= 400) for i, _ in rows)


def test_parse_puts_each_window_in_one_phrase():
    r = random.Random(9)
    docs = ["".join(r.choice("abc") for _ in range(n)).encode() for n in (0, 5, 200, 0, 333)]
    owner, start, n, *_ = parse(docs, 30, 8)
    windows = sorted((o, s + k) for o, s, c in zip(owner, start, n, strict=True) for k in range(c))
    assert windows == [(i, k) for i, d in enumerate(docs) for k in range(len(d) - 29)]
    x = np.array([5, 3, 9, 1, 7, 7], dtype=np.uint64)
    assert sliding_min(x, 3).tolist() == [3, 1, 1, 1]
    data = np.frombuffer(b"abcabcabcabd" * 3, dtype=np.uint8)
    ranks = window_ranks(data, 12)
    for i in range(len(data) - 11):
        for j in range(len(data) - 11):
            a, b = data[i : i + 12].tobytes(), data[j : j + 12].tobytes()
            assert (ranks[i] < ranks[j]) == (a < b) and (ranks[i] == ranks[j]) == (a == b)
