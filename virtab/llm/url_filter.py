"""URL filters: rules first, then naive Bayes over words that Viterbi finds in host and path.

Rules. A rule fits its host and all its subdomains where the path starts with the rule's path; the
longest rule that fits decides.

Method. Names that run words together are cut into the likeliest words: a unigram model scores each
known word by its share and an unknown one by its length, and Viterbi finds the best cut. The model
counts the tokens of all urls of the table, with the words of the classes below: all of them are known words,
whatever their number and length. Runs of
letters of any length are cut. A token that the other words cut into pieces with a class word among them
is no word, however often it occurs: its pieces are counted in its place. The words of host and path are then scored by multinomial naive Bayes,
fitted on the example names of each class. Host words weigh as ``host_weight`` path words.

Size. Only a token that holds a class word as a part can be cut into pieces that tell, and only words that
are parts of such tokens take part in their cuts; of the rest the model needs the number alone. Where these words are
at most ``keep_words``, the driver fits the model and tasks score by it; where they are more, the same model is
fitted by joins of the tokens with their parts, and urls are scored by a join with the tokens' scores. No word is left out
on either way, and both give the same scores.

Defined results: a null url, or one without ``://``, has an empty host and path, no rule, and is allowed, as is
any url without a telling word; a tie is allowed; urls that repeat are judged alike; other columns are not looked at.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator, Mapping
from dataclasses import dataclass

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .store import materialise, ship, table

#: The rules of the query.
RULES = (("net", "/", "block"), ("example.net", "/en/", "allow"), ("example.com", "/de/", "block"), ("org", "/fr/", "allow"))

#: Example names of each class, words cut by hyphens; naive Bayes and the unigram model are fitted on them.
BLOCKED = """
casino-royal casino-online online-casino best-casino casino-bonus casino-slots slots-jackpot jackpot-win poker-room poker-online poker-stars bet-win bets-today big-bets sports-bets sports-betting
betting-tips betting-odds bookmaker-odds roulette-table blackjack-live lotto-win lottery-jackpot gambling-site gamble-now bingo-hall free-spins spins-bonus win-big win-cash
adult-films adult-video adult-chat adult-dating xxx-video xxx-free free-xxx porn-tube porn-video hot-porn sex-video sex-cam sex-chat live-cams cam-girls hot-girls nude-pics nude-girls milf-tube erotic-stories
escort-service escorts-vip hookup-tonight adult-shop fetish-club hentai-tube x-rated
pills-cheap pills-online buy-pills viagra-cheap cheap-viagra buy-viagra cialis-online cialis-cheap pharmacy-online cheap-pharmacy cheap-meds meds-online diet-pills weight-loss-pills xanax-buy tramadol-cheap steroids-buy
no-prescription-meds levitra-discount
spam-network link-farm seo-spam spam-mail spam-bot spam-blog spam-links comment-spam content-farm buy-links backlinks-cheap cheap-backlinks buy-followers cheap-followers buy-likes traffic-bot click-farm auto-clicks
ads-network ad-tracker track-click click-track tracker-pixel pixel-track ad-server ads-server adserver-host banner-ads popup-ads popunder-ads pop-ads ads-click adclick-track affiliate-track tracking-pixel click-bait ads-serve
free-money make-money-fast money-fast earn-cash easy-cash cash-loans payday-loans quick-loan loans-fast cheap-loans get-rich rich-quick bitcoin-doubler crypto-giveaway crypto-scam forex-robot binary-options
free-iphone free-gift win-iphone prize-winner claim-prize gift-card-free cheap-watches replica-watches replica-bags fake-id fake-documents
warez-crack crack-serial keygen-download serial-keys torrent-pirate pirate-movies free-movies-stream hack-tool hacked-accounts malware-download phishing-login virus-download trojan-dropper free-ringtones
"""
ALLOWED = """
news-daily daily-news local-news world-news city-times morning-post evening-herald weekly-review tribune-online science-news health-news sports-news
blog-travel travel-blog food-blog tech-blog my-blog cooking-recipes recipes-home garden-tips home-garden book-review book-club reading-list music-school art-gallery museum-history history-archive
university-research research-lab college-library public-library library-books school-district education-center learn-math learn-english language-course course-notes student-portal academic-journal journal-medicine
open-source source-code code-docs docs-project project-wiki wiki-articles developer-guide guide-python python-tutorial linux-forum software-docs data-science cloud-services support-center help-desk
city-council government-services state-department public-health health-clinic medical-center hospital-care dental-clinic law-office legal-aid tax-office
weather-today maps-route train-times bus-schedule airport-info hotel-guide travel-guide national-park hiking-trails bike-shop
garden-shop book-store hardware-store furniture-store coffee-house bakery-shop restaurant-menu family-farm farm-market green-energy energy-report solar-power
finance-report bank-services insurance-advice market-analysis stock-report business-times company-profile about-us contact-page privacy-policy terms-service
film-review movie-times theatre-season photo-album photo-gallery video-lectures podcast-archive radio-station
article articles post posts story stories category section author topic
card-games board-games chess-club game-review free-library free-course free-software gift-ideas
"""
#: The log odds before any word, and the weight of a word of the host.
PRIOR, HOST_WEIGHT = -0.5, 2.0
#: Letters of the longest parts that are joined whole; longer words meet the tokens that hold them by their first letters.
PART = 40
_TOKEN = re.compile(r"[^\W\d_]+")


def class_words(names: str) -> Counter:
    return Counter(w for n in names.split() for w in n.split("-"))


class Tokens(dict):
    """Counts of tokens that can take part in telling cuts; ``rest`` tokens of the table are others, ``usual`` is the count of its thousandth most frequent one."""

    rest = 0
    usual: int | None = None


@dataclass
class UrlModel:
    logs: dict[str, float]
    unknown: float
    sizes: list[int]
    odds: dict[str, float]
    prior: float
    host_weight: float

    def words(self, name: str, own: bool = True) -> list[str]:
        """The likeliest cut of a run of letters; without ``own``, as if the run were no known word itself."""
        n = len(name)
        if name in self.odds:
            return [name]
        logs, sizes = self.logs, [k for k in self.sizes if k < n or own and k == n]  # lengths of known words, longest first
        best, back = [0.0] * (n + 1), [0] * (n + 1)
        free, since = -math.inf, 0  # the best cut that ends in an unknown word, and where that word starts
        for end in range(1, n + 1):
            if best[end - 1] + self.unknown > free:
                free, since = best[end - 1] + self.unknown, end - 1
            free -= 2.5
            most, at = -math.inf, 0
            for k in sizes:
                if k <= end and (w := name[end - k : end]) in logs and best[end - k] + logs[w] > most:
                    most, at = best[end - k] + logs[w], end - k
            best[end], back[end] = (most, at) if most >= free else (free, since)
        out, end = [], n
        while end:
            out.append(name[back[end] : end])
            end = back[end]
        return out[::-1]

    def tokens(self, part: str) -> list[str]:
        return [w for t in _TOKEN.findall(part.lower()) for w in self.words(t)]

    def score(self, host: str, path: str) -> float:
        """Log odds of block against allow."""
        s = self.prior
        for part, weight in ((host, self.host_weight), (path, 1.0)):
            s += weight * sum(self.odds.get(w, 0.0) for w in self.tokens(part))
        return s


def class_odds() -> dict[str, float]:
    """Log odds of block against allow for each class word, with add-half smoothing."""
    bad, good = class_words(BLOCKED), class_words(ALLOWED)
    vocab = set(bad) | set(good)
    nb, ng = sum(bad.values()) + 0.5 * len(vocab), sum(good.values()) + 0.5 * len(vocab)
    return {w: math.log((bad[w] + 0.5) / nb) - math.log((good[w] + 0.5) / ng) for w in vocab}


def holding(odds: Mapping[str, float]) -> str:
    """A pattern that finds any class word."""
    return "|".join(sorted(odds))


def usual_count(counts: list[int]) -> int:
    """Class words are known words even where the table lacks them: they count as its thousandth most frequent token, at least."""
    return max(3, sorted(counts, reverse=True)[min(len(counts), 1000) - 1]) if counts else 3


def fit(counts: Mapping[str, int], prior: float = PRIOR, host_weight: float = HOST_WEIGHT) -> UrlModel:
    """Unigram shares of the table's tokens and the class words; naive Bayes over the class words."""
    odds = class_odds()
    vocab, total = set(odds), Counter(counts)
    rest, usual = getattr(counts, "rest", 0), getattr(counts, "usual", None) or usual_count(list(counts.values()))
    for w in vocab:
        total[w] = max(total[w], usual)
    holds = re.compile(holding(odds))
    doubtful = [w for w in total if w not in vocab and holds.search(w)]
    names: dict[str, int] = {}
    model = UrlModel({}, 0.0, sorted({len(w) for w in total}, reverse=True), odds, prior, host_weight)

    def weigh(words: Counter) -> None:
        n = sum(words.values()) + rest
        model.logs, model.unknown = {w: math.log(c / n) for w, c in words.items()}, math.log(1 / n)

    weigh(total)
    while gone := [w for w in doubtful if not vocab.isdisjoint(model.words(w, own=False))]:
        names |= {w: total.pop(w) for w in gone}
        doubtful = [w for w in doubtful if w not in names]
        for w in gone:
            del model.logs[w]
        words = total.copy()
        for w, c in names.items():
            for p in model.words(w):
                if p in total:
                    words[p] += c
        weigh(words)
    return model


def host_of(url: Column) -> Column:
    """After the first :// up to / ? # or the end, A-Z lower-cased; null urls and those without :// give ''."""
    at = F.instr(url, "://")
    rest = F.substring(url, at + 3, F.length(url))
    raw = F.regexp_extract(rest, r"(?s)^[^/?#]*", 0)
    return F.when(F.coalesce(at, F.lit(0)) > 0, F.translate(raw, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")).otherwise(F.lit(""))


def path_of(url: Column) -> Column:
    at = F.instr(url, "://")
    rest = F.substring(url, at + 3, F.length(url))
    return F.when(F.coalesce(at, F.lit(0)) > 0, F.regexp_extract(rest, r"(?s)^[^/?#]*([^?#]*)", 1)).otherwise(F.lit(""))


def rule_of(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """(rule, its verdict) of the longest rule that fits, null where none does. Rules are a short list in the plan."""
    name, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for h, p, v in sorted(rules, key=lambda r: len(r[0] + r[1])):
        fits = ((host == h) | host.endswith(f".{h}")) & path.startswith(p)
        name, verdict = F.when(fits, F.lit(h + p)).otherwise(name), F.when(fits, F.lit(v)).otherwise(verdict)
    return name, verdict


def letters(part: Column) -> Column:
    """Runs of letters, lower-cased; what lies between them is one /."""
    return F.regexp_replace(F.lower(part), r"[^\p{L}]+", "/")


def tokens_of(part: Column) -> Column:
    return F.filter(F.split(letters(part), "/"), lambda w: w != "")


@dataclass
class UrlWords:
    """What the model needs of the table's words: class words and their counts, the tokens that hold one, and the other words within these."""

    own: dict[str, int]
    usual: int
    total: int
    doubtful: DataFrame  # id (digest of the token), w, n
    links: DataFrame  # id, w, n: a word that is a part of the token, and the word's count; class words are among them

    def tokens(self) -> Tokens:
        """The counts, brought to the driver."""
        inner = self.links.filter(~F.col("w").isin(list(class_odds()))).select("w", "n").distinct()
        got = Tokens(self.own)
        for r in [*self.doubtful.select("w", "n").collect(), *inner.collect()]:
            got[r.w] = r.n
        got.rest, got.usual = self.total - sum(got.values()), self.usual
        return got

    def at_most(self, n: int) -> bool:
        return self.doubtful.count() <= n and self.links.select("w").distinct().count() <= n


def _parts(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Per token the distinct parts of at most PART letters, the token itself left out."""
    for b in batches:
        ids, found = [], []
        for i, w in zip(b["id"], b["w"]):
            for size in range(1, min(PART, len(w) - 1) + 1):
                got = {w[k : k + size] for k in range(len(w) - size + 1)}
                found += got
                ids += [i] * len(got)
                if len(ids) > 50_000:
                    yield pd.DataFrame({"id": ids, "w": found})
                    ids, found = [], []
        yield pd.DataFrame({"id": ids, "w": found})


def url_words(parts: DataFrame) -> UrlWords:
    """Counts all tokens of host and path, and finds the words within tokens that hold a class word."""
    spark, odds = parts.sparkSession, class_odds()
    is_class = F.col("w").isin(list(odds))
    words = parts.select(F.explode(tokens_of(F.concat_ws("/", "host", "path"))).alias("w"))
    counts = materialise(words.groupBy("w").agg(F.count(F.lit(1)).alias("n")), "url-words")
    usual = usual_count([r.n for r in counts.select("n").orderBy(F.desc("n")).limit(1000).collect()])
    own = {r.w: r.n for r in counts.filter(is_class).collect()}
    total = counts.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    doubtful = materialise(counts.filter(~is_class & F.col("w").rlike(holding(odds))).select(F.sha2("w", 256).alias("id"), "w", "n"), "url-doubtful")
    lifted = spark.createDataFrame([(w, max(own.get(w, 0), usual)) for w in odds], "w string, n long")
    known = counts.filter(~is_class).unionAll(lifted)
    pieces = doubtful.select("id", "w").mapInPandas(_parts, "id string, w string")
    links = pieces.join(known.filter(F.length("w") <= PART), "w").select("id", "w", "n")
    start = F.col("w").substr(1, PART)
    long = known.filter(F.length("w") > PART).select(F.col("w").alias("inner"), F.col("n").alias("m"), start.alias("start"))
    meet = pieces.filter(F.length("w") == PART).withColumnRenamed("w", "start").join(long, "start").join(doubtful, "id")
    within = meet.filter((F.col("w") != F.col("inner")) & F.contains("w", "inner")).select("id", F.col("inner").alias("w"), F.col("m").alias("n"))
    return UrlWords(own, usual, total, doubtful, materialise(links.unionAll(within), "url-links"))


def token_table(parts: DataFrame) -> Tokens:
    """The counts of all words that a telling cut can hold, on the driver."""
    return url_words(parts).tokens()


def spread_scores(found: UrlWords) -> DataFrame:
    """(w, s): log odds of each token that holds class words, by the model that ``fit`` gives; rounds of joins, no word on the driver."""
    spark, odds = found.doubtful.sparkSession, class_odds()
    gone = spark.createDataFrame([], "id string, w string, n long")
    extra = spark.createDataFrame([], "w string, more long")
    whole = found.total + sum(max(0, found.usual - found.own.get(w, 0)) for w in odds)

    def cut(tokens: DataFrame, total: int, own: bool) -> DataFrame:
        def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            for b in batches:
                rows = []
                for i, w, n, known in zip(b["id"], b["w"], b["n"], b["known"]):
                    logs = {k["w"]: math.log(k["c"] / total) for k in known}
                    model = UrlModel(logs, math.log(1 / total), sorted({len(k) for k in logs}, reverse=True), odds, PRIOR, HOST_WEIGHT)
                    pieces = model.words(w, own)
                    rows.append((i, w, n, any(p in odds for p in pieces), [p for p in pieces if p in logs], sum(odds.get(p, 0.0) for p in pieces)))
                yield pd.DataFrame(rows, columns=["id", "w", "n", "bad", "pieces", "s"])

        left = found.links.join(gone.select("w"), "w", "left_anti").join(extra, "w", "left")
        known = left.groupBy("id").agg(F.collect_list(F.struct("w", (F.col("n") + F.coalesce("more", F.lit(0))).alias("c"))).alias("known"))
        return tokens.join(known, "id").select("id", "w", "n", "known").mapInPandas(run, "id string, w string, n long, bad boolean, pieces array<string>, s double")

    total = whole
    while True:
        fresh = materialise(cut(found.doubtful.join(gone.select("id"), "id", "left_anti"), total, False).filter("bad").select("id", "w", "n"), "url-fresh")
        if fresh.isEmpty():
            break
        gone = materialise(gone.unionAll(fresh), "url-gone")
        pieces = cut(gone, total, True).select("n", F.explode("pieces").alias("w"))
        extra = materialise(pieces.groupBy("w").agg(F.sum("n").alias("more")), "url-extra")
        total = whole - gone.agg(F.sum("n")).first()[0] + (extra.agg(F.sum("more")).first()[0] or 0)
    return cut(gone, total, True).select("w", "s").unionAll(spark.createDataFrame(list(odds.items()), "w string, s double"))


def _joined(parts: DataFrame, found: UrlWords) -> DataFrame:
    """parts with the column score, by a join of the urls' tokens with the tokens' scores."""
    telling = lambda part, weight: F.transform(F.filter(tokens_of(F.col(part)), lambda w: w.rlike(holding(class_odds()))), lambda w: F.struct(w.alias("w"), F.lit(weight).alias("k")))
    urls = parts.select("host", "path").distinct().select("host", "path", F.explode(F.concat(telling("host", HOST_WEIGHT), telling("path", 1.0))).alias("t"))
    scores = materialise(spread_scores(found), "url-scores")
    each = urls.select("host", "path", "t.w", "t.k").join(scores, "w").groupBy("host", "path").agg(F.array_sort(F.collect_list(F.col("k") * F.col("s"))).alias("each"))
    summed = each.select("host", "path", F.aggregate("each", F.lit(0.0), lambda a, b: a + b).alias("sum"))
    return parts.join(summed, ["host", "path"], "left").withColumn("score", F.lit(PRIOR) + F.coalesce("sum", F.lit(0.0)))


def judge_urls(pages: DataFrame, rules=RULES, id_col: str = "page_id", url_col: str = "url", keep_words: int = 50_000) -> DataFrame:
    """Per row: id, host, path, rule, verdict, score (log odds of block). Up to ``keep_words`` words the driver fits the model; with more, joins do."""
    spark = pages.sparkSession
    ship(spark)
    url = F.col(url_col).cast("string")
    parts = pages.select(F.col(id_col), host_of(url).alias("host"), path_of(url).alias("path"))
    found = url_words(parts)
    rule, verdict = rule_of(F.col("host"), F.col("path"), rules)
    scored = _fitted(parts, found) if found.at_most(keep_words) else _joined(parts, found)
    out = scored.withColumn("rule", rule).withColumn("said", verdict)
    return out.select(id_col, "host", "path", "rule", F.coalesce("said", F.when(F.col("score") > 0, F.lit("block")).otherwise(F.lit("allow"))).alias("verdict"), "score")


def _fitted(parts: DataFrame, found: UrlWords) -> DataFrame:
    """parts with the column score, by the model fitted on the driver."""
    model = parts.sparkSession.sparkContext.broadcast(fit(found.tokens()))

    @F.pandas_udf("double")
    def scored(batches: Iterator[tuple[pd.Series, pd.Series]]) -> Iterator[pd.Series]:
        known: dict[tuple[str, str], float] = {}
        for hosts, paths in batches:
            out = []
            for key in zip(hosts, paths):
                if key not in known:
                    if len(known) > 100_000:
                        known.clear()
                    known[key] = model.value.score(*key)
                out.append(known[key])
            yield pd.Series(out, dtype=float)

    return parts.withColumn("score", scored(letters(F.col("host")), letters(F.col("path"))))


def op5_url_filter(spark, sf_dir: str) -> DataFrame:
    return judge_urls(table(spark, sf_dir, "pages"))
