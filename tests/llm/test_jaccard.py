import random
import re
from collections import Counter, defaultdict

import numpy as np
import pytest

from virtab.llm import jaccard, shingles
from virtab.llm.components import components


def brute(docs, width, num):
    sets = {}
    for i, x in docs:
        ws = ["".join(c.lower() if c < "\x80" else c for c in s) for s in re.findall(r"[^\x20\x09-\x0D]+", x or "")]
        sets[i] = {tuple(ws[j : j + width]) for j in range(max(1, len(ws) - width + 1))} if ws else set()
    parent = {i: i for i in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    seen = defaultdict(list)
    for i in sorted(sets):
        for j, n in Counter(j for s in sets[i] for j in seen[s]).items():
            if 100 * n >= num * (len(sets[i]) + len(sets[j]) - n):
                a, b = find(i), find(j)
                parent[max(a, b)] = min(a, b)
        for s in sets[i]:
            seen[s].append(i)
    return {i: (len(sets[i]), find(i)) for i in sets}


def corpus(seed: int, n: int = 300):
    r = random.Random(seed)
    words = [f"w{i}" for i in range(400)]
    common = [r.choice(words) for _ in range(60)]
    docs, texts = [], []
    for i in range(n):
        kind = r.random()
        if kind < 0.5 or not texts:
            t = [r.choice(words) for _ in range(r.randint(1, 120))]
            if r.random() < 0.3:
                t += common  # a passage that many share
        else:
            t = list(r.choice(texts[-12:] if kind < 0.8 else texts[:3]))
            for _ in range(r.choice([0, 1, 1, 2, 3, 6])):
                t[r.randrange(len(t))] = r.choice(words)
        texts.append(t)
        docs.append((i * 7 % 1009, r.choice([" ", "\n", "\t "]).join(t).upper() if r.random() < 0.1 else " ".join(t)))
    return docs + [(2000, None), (2001, ""), (2002, " \n"), (2003, "one"), (2004, "ONE"), (2005, "One two"), (2006, "Ünï"), (2007, "ünï")]


@pytest.mark.parametrize("seed,width,num", [(1, 3, 90), (2, 5, 80), (3, 2, 50)])
def test_components_match_brute_force(spark, seed, width, num):
    docs = corpus(seed)
    df = spark.createDataFrame([(i, t, "k", 1) for i, t in docs], "doc_id long, text string, k string, n int").repartition(5)
    got = jaccard.jaccard_components(df, width, num, 100, max_common=50 if seed == 1 else 1 << 19, broadcast_ids=10 if seed == 2 else 1 << 20).collect()
    want = brute(docs, width, num)
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in got} == want


def test_near_copies_in_one_large_group(spark):
    r = random.Random(5)
    base = [f"b{i}" for i in range(80)]
    docs = []
    for i in range(250):
        t = list(base)
        for _ in range(r.randint(0, 3)):
            t[r.randrange(80)] = f"x{r.randrange(10**6)}"
        docs.append((i, " ".join(t)))
    df = spark.createDataFrame(docs, "doc_id long, text string").repartition(4)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard.jaccard_components(df, 3, 90, 100).collect()}
    assert got == brute(docs, 3, 90)


def test_small_blocks_lose_no_pair(spark):
    docs = corpus(9, 120)
    rows = []
    words = shingles.WordHashes()
    for i, t in docs[:100]:
        h = shingles.shingle_set((t or "").encode(), 2, words)
        rows.append((1, len(h), i, True, i, 100, bytearray(shingles.folded(shingles.parity(h)))))
    df = spark.createDataFrame(rows, "k long, n int, id long, q boolean, label long, size long, short binary")
    one = {tuple(r) for r in jaccard.tile_pairs(df, 50, 100, False).collect()}
    many = {tuple(r) for r in jaccard.tile_pairs(df, 50, 100, False, block=8).collect()}
    assert one == many and one


def test_empty_and_null_ids(spark):
    df = spark.createDataFrame([], "doc_id long, text string")
    assert jaccard.jaccard_components(df).count() == 0
    df = spark.createDataFrame([(None, "a b c"), (1, "a b c"), (1, "a b c")], "doc_id long, text string")
    got = jaccard.jaccard_components(df, 3, 90, 100).collect()
    assert sorted((r.doc_id or -1, r.component_id or -1) for r in got) == [(-1, -1), (1, 1), (1, 1)]


def test_word_hashes_of_pieces_and_long_words():
    words = shingles.WordHashes()
    text = b" ".join([b"A" * 70, b"b", b"c" * 400_000, b"d", b"e" * 300_000 + b" f" * 200_000])
    pieces = re.findall(rb"[^\x20\x09-\x0D]+", text)
    h = words(text)
    assert len(h) == len(pieces)
    seen = {}
    for w, x in zip(pieces, h):
        assert seen.setdefault(w.lower(), x) == x
    assert len(set(seen.values())) == len(seen)
    assert words(b"a")[0] == words(b"x A")[1] != words(b"x A")[0]


def test_parity_bounds_the_difference():
    r = np.random.default_rng(0)
    for n in (5, 300, 5000, 9000):
        a = np.unique(r.integers(0, 2**63, n).astype(np.uint64))
        b = np.unique(np.concatenate([a[: len(a) - n // 10], r.integers(0, 2**63, 3).astype(np.uint64)]))
        true = len(np.setxor1d(a, b))
        assert shingles.differing_bits(shingles.parity(a), shingles.parity(b)) <= true
        short = shingles.differing_bits(shingles.folded(shingles.parity(a)), shingles.folded(shingles.parity(b)))
        assert short <= true and len(shingles.folded(shingles.parity(a))) * 8 == shingles.SKETCH_BITS


def test_components_of_chains_and_stars(spark):
    links = [(i, i + 1) for i in range(0, 40)] + [(100, i) for i in range(101, 140)] + [(500, 400), (7, 7)]
    got = {r.id: r.label for r in components(spark.createDataFrame(links, "a long, b long")).collect()}
    assert all(got[i] == 0 for i in range(41)) and all(got[i] == 100 for i in range(100, 140)) and got[500] == got[400] == 400
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0
