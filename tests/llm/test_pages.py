import base64
import hashlib
import re

import pytest

from virtab.llm import html_text as ht
from virtab.llm import url_filter as uf
from virtab.llm import warc
from virtab.llm.store import new_path

PAGE = """<html><body><header class=top><h2>Site</h2></header><div id=menu><ul><li><a href=x>Home</a><li><a href=y>Other</a></ul></div><div class="cookie-notice">We use cookies, ok?</div>
<div id="content"><h1>The &eacute;t&eacute; title</h1><p>First paragraph, with some words, and a <a href=z>link</a> here   that is
long enough to count.<p>Second one &amp; more, also long enough to be counted as prose, surely.<ul><li>item one of the list in the text<li>item two</ul><form><input><p>Sign up now, please, it is free and good for you</form>
<div class="ad">Buy this, now, or later, whenever you want to</div><blockquote>Quote.</blockquote></div>
<div class=sidebar><p>Sidebar text that is long, long, long, long, long, long.</p></div><section id=comments><p>I think, as a reader, that this is great, great, great, great, great</p></section><footer>foot</footer>"""


def test_main_text_of_a_whole_page():
    assert ht.main_text(PAGE).split("\n") == [
        "The été title", "First paragraph, with some words, and a link here that is long enough to count.", "Second one & more, also long enough to be counted as prose, surely.", "item one of the list in the text", "item two", "Quote."]


LONG = "This sentence is long enough, and has commas, to be taken as a real paragraph of prose."


@pytest.mark.parametrize("page", [
    f"<nav><a href=1>Menu</a></nav><article><p>{LONG}</p><p>{LONG}</p></article><aside><p>{LONG}</p></aside>",
    f"<main><div><p>{LONG}<p>{LONG}</div></main><div class='share social'>Share {LONG}</div>",
    f"<div class=header>{LONG}</div><div class=post><p>{LONG}</p><p>{LONG}</p></div><div class='comments'><p>{LONG}</p></div>",
    f"<article><b>{LONG}<br><p>{LONG}</p></article><script>var a='<p>no</p>';</script><style>p{{}}</style>",
    f"<article><p>{LONG}</p><p>{LONG}<div style='display:none'>{LONG}</div><div role=navigation>{LONG}</div>",
    f"<article><header><nav>Menu</nav></header><p>{LONG}</p><figure><img></figure><p>{LONG}</p><footer>{LONG}</footer></article>"])
def test_templates(page):
    assert ht.main_text(f"<!DOCTYPE html><html><body>{page}</body></html>") == f"{LONG}\n{LONG}"


def test_broken_and_empty_pages():
    assert ht.main_text(None) == ht.main_text("") == ht.main_text("<p") == ht.main_text("<script>x") == ""
    assert ht.main_text("just text") == "just text"
    assert ht.main_text("<p>a < b &amp c &#233; <!-- x --> d") == "a < b & c é d"
    assert ht.main_text("<div>" * 5000 + LONG) == LONG
    assert ht.main_text("<article><p>" + "word " * 200_000 + "</p></article>") == ("word " * 200_000).strip()


def test_extract_frame_equals_article_text(spark):
    import html

    from conftest import SF

    rows = spark.read.parquet(f"{SF}/pages.parquet").collect()
    got = {r.page_id: r for r in ht.op4_html_text(spark, SF).collect()}
    assert len(got) == len(rows)
    for r in rows:
        a = r.html.split("<article>")[1].split("</article>")[0]
        parts = [re.sub(r"\s+", " ", html.unescape(re.sub(r"<[^>]*>", "", x.replace("<br>", " ")))).strip() for x in re.split(r"</?(?:p|h1)>|(?<=</p>)(?=<b>)", a)]
        assert got[r.page_id].text == "\n".join(x for x in parts if x) and got[r.page_id].n_chars == len(got[r.page_id].text) and got[r.page_id].url == r.url


def test_the_container_wins_without_its_tag(spark):
    """The same text where the article is an unmarked box: the points decide, not the tag."""
    from conftest import SF

    different = 0
    rows = spark.read.parquet(f"{SF}/pages.parquet").collect()
    for r in rows:
        bare = r.html.replace("<article>", "<div>").replace("</article>", "</div>")
        different += ht.main_text(bare) != ht.main_text(r.html)
    assert different <= 0.02 * len(rows), different


@pytest.mark.parametrize("page,want", [
    (f"<article><p title=5\">{LONG}</p><p>{LONG}</p></article>", f"{LONG}\n{LONG}"),
    (f"<article><p title=\"a>b\" class='x>y' data-q=it's>{LONG}</p><p a=>{LONG}</article>", f"{LONG}\n{LONG}"),
    (f"<article><p>{LONG} <math><mi>x</mi><mo>=</mo><mn>1</mn></math></p><svg width=1 /><p>{LONG}<svg><path d=x /><text>drawn</text></svg></p></article>", f"{LONG} x=1\n{LONG}drawn"),
    (f"<article><p>{LONG}</p><h2>References</h2><ol><li><a href=1>First source</a></li><li><a href=2>Second</a></li><li><a href=3>Third</a></li></ol></article>", f"{LONG}\nReferences\nFirst source\nSecond\nThird"),
    (f"<article><p>{LONG}</p><div class=share-price><p>{LONG}</p></div><p class='post-tags-story'>{LONG}</p><div id=cookie-recipes>{LONG}</div></article>", "\n".join([LONG] * 4)),
    (f"<article><p>{LONG}</p><div class=share-buttons>{LONG}</div><p class='cookieNotice'>{LONG}</p><div id=comments-area>{LONG}</div><div class='x ad-slot-2'>{LONG}</div><p>{LONG}</p></article>", f"{LONG}\n{LONG}"),
    (f"<div id=wrap><div class=post><div class=part><p>{LONG}</p><p>{LONG}</p></div></div><ul><li><a href=/>Home</a><li><a href=/a>News</a><li><a href=/b>Contact</a></ul></div>", f"{LONG}\n{LONG}"),
    (f"<article><section><p>{LONG}</p><p>{LONG}</p></section><section><p>Short.</p></section><section><h3>Tiny</h3>x</section></article>", f"{LONG}\n{LONG}\nShort.\nTiny\nx"),
    (f"<main><ul>{'<li><a href=x>A menu entry of the site, with a comma</a></li>' * 40}</ul><div class=entry><p>{LONG}</p><p>{LONG}</p></div></main>", f"{LONG}\n{LONG}")])
def test_nothing_of_the_article_is_lost(page, want):
    assert ht.main_text(f"<html><body>{page}</body></html>") == want


@pytest.mark.parametrize("unit,close", [("<div>", ""), ("<span>", ""), ("<li>", ""), ("<div></b></section>", ""), ("<blockquote>", ""), ("<div><p>", ""), ("<span><p>", ""), ("<table><tr><td>", ""), ("<p a='", ""), ("<body>", ""), ("<header>", ""), ("<div>x</div></p>", "")])
def test_time_is_linear_in_the_nesting(unit, close):
    import time

    def seconds(n):
        began = time.process_time()
        ht.main_text(unit * n + LONG)
        return time.process_time() - began

    seconds(500)
    assert seconds(32_000) < 12 * seconds(8_000) + 0.2  # a quadratic step takes 16 times as long, and seconds


def test_extract_edges(spark):
    df = spark.createDataFrame([(1, "u", None, "t"), (1, None, "<p>é</p>", "t")], "page_id long, url string, html string, text string")
    assert sorted((r.text, r.n_chars) for r in ht.extract(df).collect()) == [("", 0), ("é", 1)]
    assert ht.extract(df.limit(0)).count() == 0


# urls ------------------------------------------------------------------------
def brute_parts(u):
    if u is None or "://" not in u:
        return "", ""
    rest = u.split("://", 1)[1]
    host = re.match(r"[^/?#]*", rest, re.S)[0]
    path = re.match(r"[^?#]*", rest[len(host) :], re.S)[0]
    return "".join(c.lower() if "A" <= c <= "Z" else c for c in host), path


def brute_rule(h, p):
    best = None
    for rh, rp, v in uf.RULES:
        if (h == rh or h.endswith("." + rh)) and p.startswith(rp) and (best is None or len(rh + rp) > len(best[0])):
            best = (rh + rp, v)
    return best or (None, None)


URLS = [None, "", "nourl", "://", "HTTP://A.Net", "x://net/", "x://b.org/fr/é?q#", "a://b://c/d", "h://example.com/de/x#?", "h://Ex.example.NET?en/", "https://m.example.net/en/1", "http://xnet/", "http://a.net/x\ny",
        "http://free-bets.example.com/en/1", "http://www.freebetscasino.com/win", "http://citylibrary.org/fr/books", "http://citylibrary.org/books", "http://ÄÖ.com/Ü", "http://" + "a" * 5000 + ".com/" + "b" * 5000]


def test_urls(spark):
    df = spark.createDataFrame([(i, u, "r") for i, u in enumerate(URLS)] + [(3, "://", "r")], "page_id long, url string, rule string")
    got = uf.judge_urls(df).collect()
    assert len(got) == len(URLS) + 1
    verdicts = {}
    for r in got:
        h, p = brute_parts(URLS[r.page_id])
        rule, verdict = brute_rule(h, p)
        assert (r.host, r.path, r.rule) == (h, p, rule), URLS[r.page_id]
        assert r.verdict == (verdict or ("block" if r.score > 0 else "allow"))
        verdicts[URLS[r.page_id]] = r.verdict
    assert verdicts["http://free-bets.example.com/en/1"] == verdicts["http://www.freebetscasino.com/win"] == "block"
    assert verdicts["http://citylibrary.org/books"] == verdicts[None] == verdicts[""] == "allow"
    assert uf.judge_urls(df.limit(0)).count() == 0


def test_segmentation_is_the_likeliest_cut():
    import itertools

    m = uf.fit({"the": 500, "then": 60, "end": 40, "hen": 20, "a": 300, "nd": 3})
    value = lambda ws: sum(m.logs[w] if w in m.logs else m.unknown - 2.5 * len(w) for w in ws)
    for name in ("thenend", "theand", "ahenxq", "aaathe"):
        cuts = [[name[i:j] for i, j in zip((0, *c), (*c, len(name)))] for n in range(len(name)) for c in itertools.combinations(range(1, len(name)), n)]
        assert abs(value(m.words(name)) - max(map(value, cuts))) < 1e-9
    assert m.words("cheapviagrapills") == ["cheap", "viagra", "pills"]


def test_runs_of_any_length_are_cut(spark):
    df = spark.createDataFrame([(k, f"http://a.com/{'casinopokerpills' * k}") for k in (16, 17, 300)], "page_id long, url string")
    got = {r.page_id: r for r in uf.judge_urls(df).collect()}
    assert {r.verdict for r in got.values()} == {"block"} and got[16].score < got[17].score < got[300].score


UNSEEN_BAD = "casino-win free-bets cheap-pills spam-farm ads-track adult-x onlinepokerbonus buyviagraonline hotsexcams freemoneyloans crackserialkeys".split()
UNSEEN_GOOD = "city-books school-guide public-garden tech-review weatherreport hospitalguide librarynews trainschedule the-river old-house bookmuseum".split()


def test_names_that_no_example_holds():
    """Held-out names: the hosts of the given tables stand in no list."""
    examples = set((uf.BLOCKED + uf.ALLOWED).split())
    assert not examples & {*UNSEEN_BAD, *UNSEEN_GOOD}
    m = uf.fit({"the": 500, "river": 30, "house": 40, "old": 20, "tionsh": 100})
    wrong = [n for n, bad in [*((n, True) for n in UNSEEN_BAD), *((n, False) for n in UNSEEN_GOOD)] if (m.score(f"www.{n}.example.com", "/en/1") > 0) != bad]
    assert not wrong


def brute_score(m, host, path):
    """Log odds word by word: every cut of every run of letters is tried, and the classes are counted anew."""
    import itertools
    import math
    from collections import Counter

    bad, good = (Counter(w for n in names.split() for w in n.split("-")) for names in (uf.BLOCKED, uf.ALLOWED))
    vocab = set(bad) | set(good)
    share = lambda c, w: (c[w] + 0.5) / (sum(c.values()) + 0.5 * len(vocab))
    total = m.prior
    for part, weight in ((host, m.host_weight), (path, 1.0)):
        for run in re.findall(r"[^\W\d_]+", part.lower()):
            cuts = [(run,)] if run in vocab else [tuple(run[i:j] for i, j in zip((0, *c), (*c, len(run)))) for n in range(len(run)) for c in itertools.combinations(range(1, len(run)), n)]
            best = max(cuts, key=lambda ws: sum(m.logs[w] if w in m.logs else m.unknown - 2.5 * len(w) for w in ws))
            total += weight * sum(math.log(share(bad, w) / share(good, w)) for w in best if w in vocab)
    return total


def test_every_verdict_of_the_score_equals_brute_force(spark):
    from conftest import SF

    pages = spark.read.parquet(f"{SF}/pages.parquet")
    extra = spark.createDataFrame([(10_000 + i, f"http://{n}.com/en/{n[:5]}") for i, n in enumerate(UNSEEN_BAD + UNSEEN_GOOD) if len(n) < 13], "page_id long, url string")
    both = pages.select("page_id", "url").unionAll(extra)
    got = uf.judge_urls(both).collect()
    m = uf.fit(uf.token_table(both.select("page_id", uf.host_of(uf.F.col("url")).alias("host"), uf.path_of(uf.F.col("url")).alias("path"))))
    known = {}
    for r in got:
        at = (r.host, re.sub(r"\d+", "", r.path))
        if at not in known:
            known[at] = brute_score(m, r.host, r.path)
        assert abs(known[at] - r.score) < 1e-9
        if r.rule is None:
            assert r.verdict == ("block" if known[at] > 0 else "allow")


def test_a_recurring_name_is_cut_like_a_rare_one(spark):
    rare = [f"http://{n}.com/{i}" for i, n in enumerate(["cheapviagrapills", "thecasinos", "citylibrary", "green"])]
    words = [f"http://the-{w}.org/s" for w in ("river", "house", "tree") for _ in range(40)]
    names = [n for n in ("cheapviagrapills", "thecasinos", "citylibrary", "casinowin") for _ in range(30)]
    for urls in (rare + words, [f"http://{n}.com/" for n in names] + words + rare):
        df = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
        got = {(r.host, r.verdict) for r in uf.judge_urls(df).collect()}
        assert {("cheapviagrapills.com", "block"), ("thecasinos.com", "block"), ("citylibrary.com", "allow"), ("green.com", "allow")} <= got
    assert ("casinowin.com", "block") in got and len({h for h, _ in got}) == len(got)
    m = uf.fit({"casinowin": 3, "thecasinos": 9, "casinos": 9, "the": 300, "river": 5, "s": 50})
    assert not {"casinowin", "casinos", "thecasinos"} & set(m.logs) and {"the", "river"} <= set(m.logs)
    assert m.words("casinowin") == ["casino", "win"]


def test_no_word_is_left_out_at_any_number(spark):
    """What the driver fits and what joins fit is one model, whatever the bound; words past any number and of any length take part."""
    import itertools

    rare = ["".join(w) for w in itertools.islice(itertools.product("bdfgklmn", repeat=3), 300)]
    long = "qu" * 25
    hosts = [*rare, *(f"casino{w}" for w in rare[::7]), "casinowin", "casinos", "thecasinos", "essexriver", "essex", "essex", f"{long}sex", f"x{long}sexcasino", long, "ads" * 40 + long, "http-the-pills", "İcasino²win", ""]
    df = spark.createDataFrame([(i % 250, f"http://{h}.com/{h[::-1]}/s{i}/casino-{h[:4]}") for i, h in enumerate(hosts * 2)] + [(None, None), (7, "no"), (7, "no")], "page_id long, url string")
    key = lambda r: (str(r.page_id), r.host, r.path, r.rule, r.verdict)
    here, there = (sorted((*key(r), round(r.score, 9)) for r in uf.judge_urls(df, keep_words=k).collect()) for k in (50_000, 0))
    assert here == there and len(here) == df.count()
    assert len({r[-1] for r in here}) > 5
    parts = df.select("page_id", uf.host_of(uf.F.col("url")).alias("host"), uf.path_of(uf.F.col("url")).alias("path"))
    got = uf.token_table(parts)
    counts = {}
    for r in parts.collect():
        for w in re.findall(r"[^\W\d_²]+", f"{r.host}/{r.path}".lower().replace("\u0307", "/")):
            counts[w] = counts.get(w, 0) + 1
    assert got.rest == sum(counts.values()) - sum(got.values()) and all(counts[w] == n for w, n in got.items())
    whole, part = uf.fit(counts), uf.fit(got)
    assert all(whole.words(w) == part.words(w) for w in counts if re.search(uf.holding(uf.class_odds()), w))
    assert long in got and abs(whole.unknown - part.unknown) < 1e-12


# archives ----------------------------------------------------------------------
PAYLOADS = [(5, "u5", "x" * 5000 + "é"), (2, "u 2\n", "x" * 5000 + "é"), (9, None, ""), (3, "u3", None), (7, "u7", "\r\n\r\nWARC/1.1\r\n"), (8, "u8", "\r\n\r\nWARC/1.1\r\n"), (4, "u4", "a" * 777 * 2), (11, "u", "y")]


@pytest.mark.parametrize("least,broadcast", [(0, 1 << 20), (10, 0)])
def test_archives_round_trip(spark, least, broadcast):
    df = spark.createDataFrame([(i, u, h, "z") for i, u, h in PAYLOADS], "page_id long, url string, html string, r_id string").repartition(3)
    folder = new_path(spark, "warc-test")
    man = warc.write_archives(df, folder, least_revisit=least, file_bytes=300, chunk_bytes=64, broadcast_rows=broadcast)
    chunks = warc.read_archives(man, folder, chunk_bytes=777)
    first = {}
    for i, _, h in sorted(PAYLOADS):
        first.setdefault(h or "", i)
    for r in warc.records(chunks).collect():
        raw = dict((i, h or "") for i, _, h in PAYLOADS)[r.page_id]
        f = first[raw] if len(raw.encode()) >= least else r.page_id
        assert (r.payload_bytes, r.payload_digest) == (len(raw.encode()), base64.b32encode(hashlib.sha1(raw.encode()).digest()).decode()) and r.intact
        assert (r.record_type, r.refers_to) == (("response", None) if f == r.page_id else ("revisit", f))
    parts = {}
    for r in chunks.orderBy("page_id", "chunk_no").collect():
        if r.record_type == "response":
            parts.setdefault(r.page_id, []).append(bytes(r.chunk))
            assert len(r.chunk) <= 777 and r.digest_so_far == base64.b32encode(hashlib.sha1(b"".join(parts[r.page_id])).digest()).decode()
    assert all(b"".join(v).decode() == dict((i, h or "") for i, _, h in PAYLOADS)[k] for k, v in parts.items())


def test_archive_edges(spark):
    df = spark.createDataFrame([(1, "a", "p"), (1, "a", "p"), (None, "b", "p"), (2, "c", "p")], "page_id long, url string, html string")
    folder = new_path(spark, "warc-test")
    got = warc.records(warc.read_archives(warc.write_archives(df, folder), folder)).collect()
    assert sorted((r.page_id or 0, r.record_type, r.refers_to or 0) for r in got) == [(0, "response", 0), (1, "response", 0), (1, "response", 0), (2, "revisit", 1)]
    assert warc.read_archives(warc.write_archives(df.limit(0), folder), folder).count() == 0


def test_long_urls_and_long_payloads(spark):
    urls = ["u" * n for n in (10, 1 << 18, (1 << 20) + 5, 3 << 20)]
    df = spark.createDataFrame([(i, u, "p" * (i * 700_000)) for i, u in enumerate(urls)], "page_id long, url string, html string")
    folder = new_path(spark, "warc-test")
    chunks = warc.read_archives(warc.write_archives(df, folder), folder, data=False)
    assert {r.page_id: (r.payload_bytes, r.intact) for r in warc.records(chunks).collect()} == {i: (i * 700_000, True) for i in range(4)}
    assert {r.page_id: r.url for r in chunks.filter("chunk_no = 0").collect()} == dict(enumerate(urls))


def test_files_outside_the_manifest_are_not_read(spark):
    df = spark.createDataFrame([(1, "a", "p")], "page_id long, url string, html string")
    folder = new_path(spark, "warc-test")
    first = warc.write_archives(df, folder)
    warc.write_archives(df, folder)  # as a lost task's files would lie there
    assert warc.records(warc.read_archives(first, folder)).count() == 1


def test_cut_archive_is_an_error(spark):
    import gzip
    import io

    whole = warc._head(1, "u", 5, "D", None) + b"hello" + warc.BREAK
    rows = list(warc._chunks(warc._Stream(io.BytesIO(gzip.compress(whole)), 7), 2, True))
    assert b"".join(r[-1] for r in rows) == b"hello" and [r[4] for r in rows] == [0, 1, 2]
    with pytest.raises(ValueError):
        list(warc._chunks(warc._Stream(io.BytesIO(gzip.compress(whole[:-6])), 7), 2, True))
