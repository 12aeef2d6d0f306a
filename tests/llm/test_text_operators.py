import hashlib
import random
import struct

import pytest
from pyspark.sql import functions as F

from virtab.llm import language_id as li
from virtab.llm import sentencepieces as sps
from virtab.llm import token_counts as tc

spm = pytest.importorskip("sentencepiece")
tokenizers = pytest.importorskip("virtab._tokenizer_assets")
ALPHABET = "aeinst  ▁\n\t é𝄞\x00<s>中ß' .0123\ufffd"
EDGES = ["", " ", "  a  ", "a" * 3000, " " * 100 + "x" + " " * 57, "<s>", "</s> x", "<0x0A>", "▁", "▁▁a▁", "\x00", "x" * 49, "the " * 30]


def texts(n=400, seed=1):
    r = random.Random(seed)
    return ["".join(r.choice(ALPHABET) for _ in range(r.randint(0, 60))) for _ in range(n)] + EDGES


@pytest.fixture(scope="module")
def library():
    return spm.SentencePieceProcessor(model_file=tokenizers.path("piece_bpe_32k.model"))


@pytest.fixture(scope="module")
def codec():
    return sps.Codec(sps.model_blob())


def test_encoding_and_decoding_equal_the_library(codec, library):
    for t in texts():
        want = library.encode(t, add_bos=True, add_eos=True)
        assert codec.encode(t) == want == codec.encode_aligned(t)[0].tolist()
        assert codec.decode(want) == library.decode(want)


def test_decoding_any_ids(codec, library):
    r = random.Random(2)
    for _ in range(2000):
        ids = [r.choice([r.randrange(3, 259), r.randrange(32000), 259, 1, 2]) for _ in range(r.randint(0, 8))]
        assert codec.decode(ids) == library.decode(ids), ids


def library_spans(library, text):
    """Digest of the byte spans by the library's own offsets."""
    return hashlib.sha256(b"".join(struct.pack("<QQ", b, e) for _, b, e in sp_pb(library, text))).hexdigest()


def sp_pb(library, text):
    """(id, begin, end) of each piece, in bytes; the library gives all byte pieces of a character but the last an empty span."""
    out, held = [], []
    for p in library.encode(text, return_type="proto").pieces:
        if library.is_byte(p.id) and p.begin == p.end:
            held.append(p.id)
            continue
        out += [(i, p.begin, p.end) for i in held] + [(p.id, p.begin, p.end)]
        held = []
    assert not held
    return out


def test_spans_equal_the_library(codec, library):
    for t in texts(200, 5):
        assert codec.encode_spans(t) == sp_pb(library, t), t


@pytest.mark.parametrize("squeeze", [False, True])
def test_mapped_texts_go_through_the_query(spark, squeeze, tmp_path):
    """The same pieces under a compiled character map: fields that follow in a model file are merged into the earlier ones."""
    blob = sps.model_blob() + spm.SentencePieceNormalizer(rule_name="nmt_nfkc").serialized_model_proto() + bytes([0x1A, 2, 0x20, squeeze])
    library = spm.SentencePieceProcessor(model_proto=blob)
    assert sps.read_model(blob).charmap and sps.read_model(blob).squeeze_spaces == squeeze
    path = tmp_path / "mapped.model"
    path.write_bytes(blob)
    rows = list(enumerate([*texts(150, 6), "ｶﾞﾊﾟ ﬁne Ⅷ  x", "ＡＢＣ①　é ㍿", "a\u0301  𝄞", None]))
    got = {r.doc_id: r for r in sps.piece_digests(spark.createDataFrame(rows, "doc_id long, text string"), model_path=str(path)).collect()}
    for i, t in rows:
        ids = library.encode(t or "", add_bos=True, add_eos=True)
        assert got[i].ids_sha256 == hashlib.sha256(struct.pack(f"<{len(ids)}I", *ids)).hexdigest(), t
        assert got[i].decoded_sha256 == hashlib.sha256(library.decode(ids).encode()).hexdigest()
    codec = sps.Codec(blob)
    for _, t in rows:
        spans = codec.encode_spans(t)
        assert [i for i, _, _ in spans] == library.encode(t or "")
        for (i, b, e), (j, lb, le) in zip(spans, sp_pb(library, t or "")):
            assert i == j and b == lb, (t, spans)


def test_scan_and_heap_merge_alike(codec):
    for t in texts(200, 3):
        for run in codec.runs(codec.normalise(t)[0]):
            scanned = codec._merge_scanned(run)
            old, sps.SCANNED = sps.SCANNED, 0
            try:
                assert codec._merge(run) == scanned
            finally:
                sps.SCANNED = old


def test_parts_are_cut_where_no_piece_joins(codec, library):
    assert codec.parts("▁the,▁the.\nx▁▁") == ["▁the", ",", "▁the", ".\n", "x", "▁▁"] and codec.parts("") == []
    r = random.Random(8)
    for t in ["".join(r.choices("abé1 ²_.,!{\n界▁", k=r.randint(0, 30))) for _ in range(500)]:
        s = codec.normalise(t)[0]
        parts = codec.parts(s)
        assert "".join(parts) == s and all(parts)
        assert [p for part in parts for p in codec._merge(part)] == [p for run in codec.runs(s) for p in codec._merge(run)]
        assert codec.encode(t) == library.encode(t, add_bos=True, add_eos=True)
    assert codec.parts("▁a²." * 2) == ["▁a²."] * 2  # a piece joins ² and the full stop


def test_spans_cover_the_text(codec):
    for t in texts(200, 4):
        raw = t.encode()
        spans = codec.encode_spans(t)
        assert [i for i, _, _ in spans] == codec.encode(t, ends=False)
        at = 0
        for i, s, e in spans:
            assert s <= e and (s == at or (s, e) == last), (t, spans)  # noqa: F821  bytes of one character share a span
            at, last = max(at, e), (s, e)
            if codec.model.types[i] == sps.NORMAL and "▁" not in codec.model.pieces[i]:
                assert raw[s:e].decode() == codec.model.pieces[i]
        assert at == len(raw) or not spans


def test_compiled_character_map_normalises_like_the_library():
    n = spm.SentencePieceNormalizer(rule_name="nmt_nfkc")
    c = sps.Codec.__new__(sps.Codec)
    c.model = sps.read_model(n.serialized_model_proto())
    c.map = sps.CharMap(c.model.charmap)
    for t in ["ｶﾞﾊﾟ ﬁne Ⅷ  x", " a  b ", "ＡＢＣ①　é", "é​\x01z", "", "㍿ｱ", "a\u0301"]:
        s, at = c.normalise(t)
        assert s == n.normalize(t)
        assert len(at) == len(s) + 1 and at.tolist() == sorted(at) and at[-1] <= len(t.encode())


def test_piece_digests_and_spans_frames(spark, library):
    rows = [(i, t) for i, t in enumerate(texts(60))] + [(900, None), (3, "again")]
    df = spark.createDataFrame([(i, t, 1) for i, t in rows], "doc_id long, text string, n_tokens int")
    got = sorted(map(tuple, sps.piece_digests(df).collect()))
    want = []
    for i, t in rows:
        ids = library.encode(t or "", add_bos=True, add_eos=True)
        packed = b"".join(x.to_bytes(4, "little") for x in ids)
        want.append((i, len(ids), hashlib.sha256(packed).hexdigest(), hashlib.sha256(library.decode(ids).encode()).hexdigest(), library_spans(library, t or "")))
    assert got == sorted(want)
    assert sps.piece_digests(df.limit(0)).count() == 0
    assert {r.doc_id: len(r.ids) for r in sps.piece_spans(df).collect()}[900] == 0


def naive(word, vocab, lead, unknown="bytes"):
    s, i, n, bad = lead + word, 0, 0, False
    while i < len(s):
        for k in range(len(s) - i, 0, -1):
            if s[i : i + k] in vocab:
                n, i = n + 1, i + k
                break
        else:
            n, i, bad = n + len(s[i].encode()), i + 1, True
    return 1 if bad and unknown == "word" else n


@pytest.mark.parametrize("unknown", ["bytes", "word"])
def test_linear_counts_equal_greedy_matching(unknown):
    r = random.Random(0)
    for _ in range(1500):
        vocab = {"".join(r.choice("abc") for _ in range(r.randint(1, 5))) for _ in range(6)}
        c = tc.Counter(vocab, unknown=unknown)
        w = "".join(r.choice("abcé") for _ in range(r.randint(1, 14)))
        assert c.count(w) == c[w] == naive(w, vocab, "", unknown), (vocab, w)


def test_pieces_inside_a_word_equal_the_library(spark, tmp_path):
    from tokenizers import Tokenizer, models

    r = random.Random(4)
    for k in range(300):
        vocab = {"".join(r.choice("abc") for _ in range(r.randint(1, 4))) for _ in range(5)} | {"##" + "".join(r.choice("abc") for _ in range(r.randint(1, 4))) for _ in range(6)} | {"[UNK]"}
        model = Tokenizer(models.WordPiece({p: i for i, p in enumerate(sorted(vocab))}, unk_token="[UNK]", max_input_chars_per_word=10**6))
        c = tc.Counter(vocab - {"[UNK]"}, "", "word", "##")
        for _ in range(20):
            w = "".join(r.choice("abcd" if r.random() < 0.1 else "abc") for _ in range(r.randint(1, 14)))
            assert c.count(w) == len(model.encode(w).ids), (vocab, w)
    path = tmp_path / "vocab.txt"
    path.write_text("un\n##able\n##a\n##ff\nable\n##fable\n[UNK]\n")
    df = spark.createDataFrame([(1, "unable unaffable xyz"), (2, None)], "doc_id long, text string")
    assert {x.doc_id: (x.n_words, x.n_tokens) for x in tc.token_counts(df, model_path=str(path)).collect()} == {1: (3, 2 + 4 + 1), 2: (0, 0)}


def test_token_counts_of_documents(spark):
    m = sps.read_model(sps.model_blob())
    vocab = {p for p, t in zip(m.pieces, m.types) if t == sps.NORMAL}
    rows = [(i, t) for i, t in enumerate(["Hello wörld 𝄞", "", " ", "the the\nthe", "x" * 500])] + [(9, None)]
    df = spark.createDataFrame([(i, t, 0, "z") for i, t in rows], "doc_id long, text string, n_words int, c string")
    got = {r.doc_id: (r.n_words, r.n_tokens) for r in tc.token_counts(df).collect()}
    assert got == {i: (len((t or "").split()), sum(naive(w, vocab, "▁") for w in (t or "").split())) for i, t in rows}
    assert tc.token_counts(df.limit(0)).count() == 0


# language -----------------------------------------------------------------
EN, DE = "the house and the garden with many of these things that were there", "das haus und der garten mit vielen dieser dinge die dort waren"


@pytest.fixture(scope="module")
def model(spark):
    r = random.Random(3)
    rows = [(i, " ".join(r.choice((EN, DE)[i % 2].split()) for _ in range(30)), ("en", "de")[i % 2]) for i in range(200)] + [(900, None, "en"), (901, "x", None)]
    return li.fit(spark.createDataFrame(rows, "doc_id long, text string, lang string"))


def test_language_predictions(spark, model):
    rows = [(1, EN), (2, DE), (3, None), (4, ""), (5, "123 !?"), (6, EN), (6, DE), (7, "garten"), (8, "é" * 5000)]
    df = spark.createDataFrame([(i, t, "p", 2.0) for i, t in rows], "doc_id long, text string, lang_pred0 string, p double")
    got = sorted((r.doc_id, r.lang_pred) for r in li.predict(df, model).collect())
    assert got[:5] == [(1, "en"), (2, "de"), (3, "und"), (4, "und"), (5, "und")] and got[5:7] == [(6, "de"), (6, "en")]
    assert all(0 <= r.score <= 1 for r in li.predict(df, model).collect())
    assert li.predict(df.limit(0), model).count() == 0


def test_clashing_columns(spark, model):
    df = spark.createDataFrame([(1, EN, "p", 2.0, "q"), (2, "12", "p", 2.0, "q"), (3, None, None, None, None)], "doc_id long, text string, lang_pred string, score double, row string")
    got = li.predict(df, model)
    assert got.columns == ["doc_id", "text", "row", "lang_pred", "score"] and {r.doc_id: r.lang_pred for r in got.collect()} == {1: "en", 2: "und", 3: "und"}
    kept = li.accepted(df, model, 0.05)
    assert kept.columns == df.columns and [tuple(r) for r in kept.collect()] == [(1, EN, "p", 2.0, "q")]


def brute_language(rows, text, switch=6.0):
    """Counts by hand, a score for every word and language, and the best of all paths by a full table."""
    import math
    import re
    from collections import Counter, defaultdict

    find = re.compile(r"[^\W\d_]+").findall
    count = {k: defaultdict(Counter) for k in "wgs"}
    for _, t, lang in rows:
        if t is None or lang is None:
            continue
        for w in map(str.lower, find(t)):
            count["w"][lang][w] += 1
            count["s"][lang][li.script_of(w)] += 1
            p = f" {w} "
            for j in range(len(p) - 2):
                count["g"][lang][p[j : j + 3]] += 1
    langs = sorted(count["w"])
    log = lambda kind, lang, item: math.log((count[kind][lang][item] + 0.1) / (sum(count[kind][lang].values()) + 1.0))
    none = lambda kind, lang: math.log(0.1 / (sum(count[kind][lang].values()) + 1.0))
    words = find(text or "")
    if not any(c.isalpha() for w in words for c in w) or not langs:
        return "und", 0.0
    table = []
    for w in words:
        p, low = f" {w.lower()} ", w.lower()
        grams = [p[j : j + 3] for j in range(len(p) - 2)]
        known_g = {g for g in grams if any(count["g"][x][g] for x in langs)}
        g = {x: sum(log("g", x, k) if k in known_g else none("g", x) for k in grams) / len(grams) for x in langs}
        known = any(count["w"][x][low] for x in langs)
        own = {x: log("w", x, low) if known else none("w", x) + g[x] - max(g.values()) for x in langs}
        score = {x: 0.5 * g[x] + 0.5 * own[x] for x in langs}
        used = {x for x in langs if (count["s"][x][li.script_of(w)] + 0.1) / (sum(count["s"][x].values()) + 1.0) > 1e-3}
        if used and any(count["s"][x][li.script_of(w)] for x in langs):
            least = min(score.values()) - 20.0
            score = {x: score[x] if x in used else least for x in langs}
        table.append(score)
    best = [{x: (table[0][x], [x]) for x in langs}]
    for row in table[1:]:
        best.append({x: max(((v - (y != x) * switch + row[x], path + [x]) for y, (v, path) in best[-1].items()), key=lambda o: o[0]) for x in langs})
    value, path = max(best[-1].values(), key=lambda o: o[0])
    share = {x: sum(len(w) for w, y in zip(words, path) if y == x) for x in langs}
    lang = max(langs, key=lambda x: (share[x], [-ord(c) for c in x]))
    mine = [row for row, y in zip(table, path) if y == lang]
    edge = sum(r[lang] - max(r[x] for x in langs if x != lang) for r in mine) / len(mine)
    return lang, share[lang] / sum(share.values()) / (1 + math.exp(-max(-30.0, min(30.0, 2 * edge))))


def test_predictions_equal_brute_force(spark):
    r = random.Random(8)
    vocab = {"en": EN.split(), "de": DE.split(), "ru": "дом и сад со многими из этих вещей".split()}
    rows = [(i, " ".join(r.choice(vocab[x]) for _ in range(12)), x) for i, x in enumerate(["en", "de", "ru"] * 20)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    model = li.fit(df)
    every = [w for v in vocab.values() for w in v] + ["unknown", "wörter", "слово", "x", "ΑΒΓ"]
    tests = [(i, " ".join(r.choice(every if i % 2 else vocab[r.choice("en de ru".split())]) for _ in range(r.randint(1, 14)))) for i in range(80)] + [(90, None), (91, "12 !"), (92, f"{EN} {DE}")]
    got = {x.doc_id: (x.lang_pred, x.score) for x in li.predict(spark.createDataFrame(tests, "doc_id long, text string"), model).collect()}
    for i, text in tests:
        want = brute_language(rows, text)
        assert got[i][0] == want[0] and got[i][1] == pytest.approx(want[1], abs=1e-9), text


def test_spans_of_mixed_text(spark, model):
    lab = li.Labeller(model)
    spans = lab.spans(f"{EN}. {DE}! {EN}")
    assert [s[2] for s in spans] == ["en", "de", "en"]
    frame = li.label_spans(spark.createDataFrame([(1, f"{EN}. {DE}"), (2, None)], "doc_id long, text string"), model)
    assert [r.lang for r in frame.orderBy("start").collect()] == ["en", "de"]


def test_constant_path_test_agrees_with_viterbi(model):
    r, lab = random.Random(1), li.Labeller(model)
    vocab = (EN + " " + DE).split()
    for _ in range(300):
        words = [r.choice(vocab) for _ in range(r.randint(1, 25))]
        w, path, s = lab.path(" ".join(words))
        full = li.viterbi(s, model.switch)
        value = lambda p: sum(s[t, k] for t, k in enumerate(p)) - model.switch * sum(a != b for a, b in zip(p, p[1:]))
        assert abs(value(path) - value(full)) < 1e-9


def test_viterbi_is_optimal():
    import itertools

    import numpy as np

    r = np.random.default_rng(0)
    for _ in range(50):
        s = r.normal(size=(6, 3)) * 4
        best = max(itertools.product(range(3), repeat=6), key=lambda p: sum(s[t, k] for t, k in enumerate(p)) - 3 * sum(a != b for a, b in zip(p, p[1:])))
        assert tuple(li.viterbi(s, 3.0)) == best


def test_no_labels_and_scripts(spark):
    empty = li.fit(spark.createDataFrame([], "doc_id long, text string, lang string"))
    assert li.Labeller(empty).predict("any text") == ("und", 0.0)
    rows = [(i, t, l) for i, (t, l) in enumerate([("привет мир это текст", "ru"), ("hello world this is text", "en")] * 20)]
    m = li.fit(spark.createDataFrame(rows, "doc_id long, text string, lang string"))
    lab = li.Labeller(m)
    assert lab.predict("неизвестное слово")[0] == "ru" and lab.predict("unknown wording")[0] == "en"
    assert not m.scripts["cyrillic"][m.langs.index("en")]


def test_fit_rows_are_found_among_unlabelled_ones(spark):
    rows = [(i, f"{'abcdefghij'[i % 10]}{'abcdefghij'[i // 10]}word", "xy"[i % 2]) for i in range(60)] + [(i, "other", None) for i in range(100, 3000)] + [(i, None, "x") for i in range(3000, 3100)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    m = li.fit(df, fit_rows=20)
    assert len(m.words) == 20 and m.langs == ["x", "y"]
    assert len(li.fit(df, fit_rows=100).words) == 60
    assert li.fit(spark.createDataFrame([(None, "word", "x")] * 300, df.schema), fit_rows=20).langs == ["x"]


def test_held_out_accuracy(spark):
    from conftest import SF

    got = li.op8_language_id(spark, SF)
    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "lang")
    r = got.filter("held_out").join(docs, "doc_id").agg(F.avg((F.col("lang") == F.col("lang_pred")).cast("double")).alias("a"), F.count(F.lit(1)).alias("n")).first()
    assert r.a > 0.98 and r.n > 200
