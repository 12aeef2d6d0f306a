import hashlib

import pytest
from test_decontamination import brute as contaminated
from test_jaccard import brute as near

import corpus_pipeline
from virtab.llm import exact_dedup

spm = pytest.importorskip("sentencepiece")
P = pytest.importorskip("virtab._tokenizer_assets")


def test_run_equals_brute_force(spark):
    from conftest import SF

    docs = {r.doc_id: r.text for r in spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text").collect()}
    bench = [(r.item_id, r.text) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    kept = {i: t for i, t in docs.items() if any(c.isalpha() for c in t or "")}
    groups = {}
    for i, t in kept.items():
        groups.setdefault("".join(c for c in t if c not in exact_dedup.SPACE), []).append(i)
    kept = {i: kept[i] for g in groups.values() for i in [min(g, key=lambda i: (-len(kept[i]), i))]}
    comp = near(list(kept.items()), 5, 80)
    kept = {i: t for i, t in kept.items() if comp[i][1] == i}
    bad = contaminated(list(kept.items()), bench)
    kept = {i: t for i, t in kept.items() if not bad[i][4]}
    sp = spm.SentencePieceProcessor(model_file=P.path("piece_bpe_32k.model"))
    want = {}
    for i, t in kept.items():
        ids = sp.encode(t, add_bos=True, add_eos=True)
        want[i] = (len(ids), hashlib.sha256(b"".join(x.to_bytes(4, "little") for x in ids)).hexdigest(), hashlib.sha256(sp.decode(ids).encode()).hexdigest())
    got = {r.doc_id: (r.n_tokens, r.ids_sha256, r.decoded_sha256) for r in corpus_pipeline.run(spark, SF).collect()}
    assert got == want


def test_stages_keep_columns_and_take_odd_rows(spark):
    from conftest import TINY

    kind = "doc_id long, text string, lang string, source string, n_chars long, score double, lang_pred string, row string, label long, h string, id string, gone long"
    rows = [(1, "the house is here", "en", "s", 5), (2, None, None, None, None), (3, "", "en", "s", 0), (4, "123", "de", "s", 3), (None, "das haus ist hier", "de", "s", 1), (1, "the house is here", "en", "s", 5), (7, "the  house is here", "en", "t", 6)]
    docs = spark.createDataFrame([(*r, 0.5, "x", "y", 3, "z", "w", 7) for r in rows], kind)
    ends = []
    for frame in (docs, docs.limit(0)):
        for name, stage in corpus_pipeline.STAGES[:-1]:
            frame = stage(spark, frame, TINY)
            assert frame.columns == docs.columns, name
        ends.append(corpus_pipeline.STAGES[-1][1](spark, frame, TINY).collect())
    sp = spm.SentencePieceProcessor(model_file=P.path("piece_bpe_32k.model"))
    want = {i: len(sp.encode(t, add_bos=True, add_eos=True)) for i, t in ((7, "the  house is here"), (None, "das haus ist hier"))}
    assert {r.doc_id: r.n_tokens for r in ends[0]} == want and len(ends[0]) == 2 and ends[1] == []
    assert [n for n, _ in corpus_pipeline.STAGES] == ["language_id", "exact_dedup", "near_duplicates", "decontamination", "sentencepiece"]


def test_a_benchmark_of_several_blocks(spark):
    """The stage gives the same rows whatever the size of a block is."""
    from conftest import SF

    from virtab.llm import decontamination

    docs, bench = (spark.read.parquet(f"{SF}/{t}.parquet") for t in ("documents", "benchmark"))
    whole = {r.doc_id for r in corpus_pipeline.drop_contaminated(spark, docs, SF).select("doc_id").collect()}
    parts = {r.doc_id for r in decontamination.drop_contaminated(docs, bench, block_bytes=4000).select("doc_id").collect()}
    assert whole == parts and len(whole) < docs.count()
