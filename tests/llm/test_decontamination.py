import hashlib
import random
import re

import numpy as np
import pytest

from virtab.llm import decontamination as dc
from virtab.llm.fm_index import FMIndex, Wavelet

W = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def words(t):
    return W.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))


def brute(docs, items, width=13):
    win = {}
    for i, x in items:
        w = words(x)
        for j in range(max(1, len(w) - width + 1) if w else 0):
            win.setdefault(tuple(w[j : j + width]), set()).add(str(i))
    out = {}
    for i, x in docs:
        w, hit, found = words(x), set(), set()
        for n in {len(k) for k in win}:
            for j in range(len(w) - n + 1):
                g = win.get(tuple(w[j : j + n]))
                if g:
                    hit.update(range(j, j + n))
                    found |= g
        out[i] = (len(w), len(hit), len(found), hashlib.sha256(",".join(sorted(found)).encode()).hexdigest(), bool(hit) and 20 * len(hit) >= len(w))
    return out


def case(seed):
    r = random.Random(seed)
    vocab = [f"w{i}" for i in range(30)] + ["éa", "1", "Zed"]
    items = [(k, " ".join(r.choice(vocab) for _ in range(r.choice([2, 5, 12, 13, 14, 30])))) for k in range(12)] + [(50, None), (51, "..."), (52, items_text := "w1 w2")]
    docs = []
    for i in range(120):
        t = [r.choice(vocab) for _ in range(r.randint(0, 80))]
        if r.random() < 0.5:
            p = (r.choice(items)[1] or "").split()
            at = r.randint(0, len(t))
            t[at:at] = p[r.randint(0, 3) :]
        docs.append((i, r.choice([" ", ", ", "\n"]).join(t)))
    assert items_text
    return docs + [(900, None), (901, ""), (902, "!?")], items


@pytest.mark.parametrize("seed,shard,block", [(1, 2_000_000, 32 << 20), (2, 50, 32 << 20), (3, 300, 200)])
def test_matches_brute_force(spark, seed, shard, block):
    docs, items = case(seed)
    df = spark.createDataFrame([(i, t, 5, "x") for i, t in docs], "doc_id long, text string, n_words int, items string").repartition(3)
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = dc.verdicts(dc.contaminated_spans(df, bench, shard_words=shard, block_bytes=block)).collect()
    assert {r.doc_id: (r.n_words, r.n_hit, r.n_items, r.items_sha256, r.contaminated) for r in got} == brute(docs, items)


def test_drop_and_cut(spark):
    docs, items = case(4)
    want = brute(docs, items)
    df = spark.createDataFrame(docs, "doc_id long, text string")
    bench = spark.createDataFrame(items, "item_id long, text string")
    assert {r.doc_id for r in dc.drop_contaminated(df, bench).collect()} == {i for i in want if not want[i][4]}
    assert dc.drop_contaminated(df, bench.limit(0)).count() == len(docs)
    assert dc.drop_contaminated(df.limit(0), bench).count() == 0
    assert dc.cut_spans("One, two three. Four!".encode(), [1], [3]) == b"One, . Four!"


@pytest.mark.parametrize("block", [60, 200])
def test_several_blocks_judge_each_row_on_its_own(spark, block):
    docs, items = case(5)
    texts = [t for _, t in docs]
    want = brute(list(enumerate(texts)), items)
    kind = "doc_id long, text string, n_words int"
    df = spark.createDataFrame([(None if k % 3 == 0 else k % 4, t, 5) for k, t in enumerate(texts)], kind).repartition(3)
    bench = spark.createDataFrame(items, "item_id long, text string").repartition(2)
    got = dc.verdicts(dc.contaminated_spans(df, bench, block_bytes=block, shard_words=50)).collect()
    row = lambda k: (k is None, k or 0)
    assert sorted((*row(r.doc_id), r.n_words, r.n_hit, r.n_items, r.items_sha256, r.contaminated) for r in got) == sorted((*row(None if k % 3 == 0 else k % 4), *want[k]) for k in want)
    kept = dc.drop_contaminated(df, bench, block_bytes=block)
    assert kept.columns == df.columns and sorted(map(str, (r.text for r in kept.collect()))) == sorted(str(texts[k]) for k in want if not want[k][4])


def test_more_than_64_blocks(spark):
    df = spark.createDataFrame([(1, "w1 x"), (1, "y")], "doc_id long, text string")
    bench = spark.createDataFrame([(k, f"w{k}") for k in range(40)], "item_id long, text string")
    assert [r.text for r in dc.drop_contaminated(df, bench, block_bytes=1).collect()] == ["y"]


def test_spans_are_merged(spark):
    df = spark.createDataFrame([(1, "a b c d e x a b")], "doc_id long, text string")
    bench = spark.createDataFrame([(1, "a b c"), (2, "b c d e"), (3, "A B")], "item_id long, text string")
    r = dc.contaminated_spans(df, bench).first()
    assert list(zip(r.starts, r.ends)) == [(0, 5), (6, 8)] and r["items"] == ["1", "2", "3"]


def test_phrases_hold_each_window_once():
    items = [(str(k), t.encode()) for k, t in case(6)[1] if t] + [("0", b"w1 w2 w3"), ("0", b"w1 w2 w3")]
    p = dc.Phrases(items, 13)
    got, want = {}, {}
    for n, places, edges, owners in p.groups:
        for k, at in enumerate(places):
            key = tuple(p.words[at : at + n].tolist())
            assert key not in got
            got[key] = {p.names[x] for x in owners[edges[k] : edges[k + 1]]}
    for i, t in items:
        w = [p.vocab[x.encode()] for x in words(t.decode())]
        for j in range(max(1, len(w) - 12) if w else 0):
            want.setdefault(tuple(w[j : j + 13]), set()).add(i)
    assert got == want


def test_a_block_stays_small():
    import pickle

    r = random.Random(0)
    items = [(str(k), " ".join(f"w{r.randrange(50_000)}" for _ in range(500)).encode()) for k in range(400)]
    assert len(pickle.dumps(dc.Phrases(items, 13))) < 3 * sum(len(t) for _, t in items)


def test_fm_index_against_brute_force():
    r = np.random.default_rng(0)
    for _ in range(120):
        runs = [r.integers(1, 4, r.integers(1, 12)) for _ in range(r.integers(1, 6))]
        s = np.concatenate([np.append(x, 0) for x in runs])
        f = FMIndex(s, sample=4)
        pats = r.integers(1, 5, (8, r.integers(1, 4)))
        lo, hi = f.search(lambda which, j: pats[which, j], *pats.shape)
        for p, a, b in zip(pats, lo, hi):
            want = [i for i in range(len(s) - len(p) + 1) if (s[i : i + len(p)] == p).all()]
            assert sorted(f.locate(np.arange(a, b)).tolist()) == want


def test_wavelet_ranks():
    r = np.random.default_rng(1)
    for n in (1, 63, 64, 65, 500):
        s = r.integers(0, 9, n)
        w = Wavelet(s, 9)
        for c in range(9):
            at = r.integers(0, n + 1, 5)
            assert w.rank(np.full(5, c), at).tolist() == [(s[:a] == c).sum() for a in at]
