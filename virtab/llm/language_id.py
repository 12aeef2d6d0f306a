"""Language identification: scripts narrow the candidates, word scores and Viterbi label the spans.

Fit. From labelled rows (at most ``fit_rows``, those whose ids hash lowest) the words and character
three-grams of each language are counted, and the scripts it uses. A word's score in a language is
the log of its smoothed share, mixed with the mean log share of its three-grams; only languages that
use a word's script are candidates for it.

Prediction. Each word is a step of a chain whose states are the languages; a change of language costs
``switch``. The best path labels spans, and the language with the most letters in them is predicted;
the score is its share of the letters times how sure its words are of it. Where no stretch of words
prefers another language by more than one change costs, the constant path is best, which a running
minimum shows for all such texts at once; the others go through the chain word by word.

Defined results: a null text, and one without a letter, gives ``und`` with score 0; ties go to the
language that sorts first; without labelled rows every text is ``und``; texts are read whole; extra
columns are not looked at, and rows that repeat an id are judged each on its own.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .store import materialise, ship, table

_WORD = re.compile(r"[^\W\d_]+")
#: First code points of script ranges of the Unicode standard; the last column names the script.
SCRIPTS = (
    (0x0000, "latin"), (0x0370, "greek"), (0x0400, "cyrillic"), (0x0530, "armenian"), (0x0590, "hebrew"), (0x0600, "arabic"),
    (0x0900, "devanagari"), (0x0980, "bengali"), (0x0A00, "gurmukhi"), (0x0A80, "gujarati"), (0x0B80, "tamil"), (0x0C00, "telugu"),
    (0x0C80, "kannada"), (0x0D00, "malayalam"), (0x0E00, "thai"), (0x10A0, "georgian"), (0x1100, "hangul"), (0x1E00, "latin"),
    (0x1F00, "greek"), (0x2000, "other"), (0x2C00, "other"), (0x3040, "kana"), (0x3100, "other"), (0x3400, "han"), (0xA000, "other"),
    (0xAC00, "hangul"), (0xD7B0, "other"), (0xF900, "han"), (0xFB00, "other"), (0xFF66, "kana"), (0xFFA0, "other"), (0x20000, "han"))
_STARTS = [s for s, _ in SCRIPTS]


def script_of(word: str) -> str:
    c = ord(word[0])
    if c < 0x370:
        return "latin"
    return SCRIPTS[int(np.searchsorted(_STARTS, c, side="right")) - 1][1]


@dataclass
class LanguageModel:
    """Log shares per language: row 0 of ``word_logs`` and ``gram_logs`` is for unknown items."""

    langs: list[str]
    words: dict[str, int]
    word_logs: np.ndarray
    grams: dict[str, int]
    gram_logs: np.ndarray
    scripts: dict[str, np.ndarray]
    switch: float

    def scores(self, words: list[str]) -> np.ndarray:
        """Per word and language: half the mean of its three-grams' logs, half its own; far below all others where the script is not used."""
        grams, padded = self.grams, [f" {w.lower()} " for w in words]
        at = np.array([grams.get(p[j : j + 3], 0) for p in padded for j in range(len(p) - 2)], np.int64)
        n = np.array([len(p) - 2 for p in padded])
        g = np.add.reduceat(self.gram_logs[at], np.cumsum(n) - n, axis=0) / n[:, None]
        w = np.array([self.words.get(p[1:-1], 0) for p in padded])
        own = self.word_logs[w]
        own[w == 0] += (g - g.max(axis=1, keepdims=True))[w == 0]
        s = 0.5 * g + 0.5 * own
        names = ["latin" if x[0] < "\u0370" else script_of(x) for x in words]
        for name in set(names):
            allowed = self.scripts.get(name)
            if allowed is not None and not allowed.all():
                here = np.array([x == name for x in names])
                s[here] = np.where(allowed, s[here], s[here].min(axis=1, keepdims=True) - 20.0)
        return s


def fit(labelled: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", fit_rows: int = 4000, keep_words: int = 50_000, keep_grams: int = 30_000, switch: float = 6.0) -> LanguageModel:
    """Fits on at most ``fit_rows`` rows; counts are made on the executors, and at most keep_words + keep_grams of them reach the driver."""
    spark = labelled.sparkSession
    ship(spark)
    usable = labelled.filter(F.col(lang_col).isNotNull() & F.col(text_col).isNotNull())
    # only so many of the lowest hashes that the wanted number is sure to be among them: what tasks send does not grow with the table
    rows = usable.count()
    share = 3.0 * fit_rows / max(1, rows)
    while True:
        low = usable if share >= 1 else usable.filter(F.xxhash64(id_col) < F.lit(int(-(1 << 63) + share * (1 << 64))))
        ids = low.select(F.xxhash64(id_col).alias("h")).orderBy("h").limit(fit_rows)
        bound, found = ids.agg(F.max("h"), F.count(F.lit(1))).first()
        if share >= 1 or found >= min(fit_rows, rows):
            break
        share *= 4  # ids that repeat may all lie higher
    if bound is None:
        return LanguageModel([], {}, np.zeros((1, 0)), {}, np.zeros((1, 0)), {}, switch)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: Counter = Counter()

        def flush():
            rows = list(total.items())
            total.clear()
            return pa.RecordBatch.from_arrays([pa.array([r[0][k] for r in rows], pa.string()) for k in range(3)] + [pa.array([r[1] for r in rows], pa.int64())], names=["lang", "kind", "item", "n"])

        for batch in batches:
            for lang, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                for w, n in Counter(map(str.lower, _WORD.findall(text))).items():
                    total[lang, "w", w] += n
                    total[lang, "s", script_of(w)] += n
                    p = f" {w} "
                    for j in range(len(p) - 2):
                        total[lang, "g", p[j : j + 3]] += n
                if len(total) > 400_000:
                    yield flush()
        yield flush()

    sample = usable.filter(F.xxhash64(id_col) <= bound).select(F.col(lang_col).cast("string").alias("lang"), F.col(text_col).alias("text"))
    counts = materialise(sample.mapInArrow(count, "lang string, kind string, item string, n long").groupBy("lang", "kind", "item").agg(F.sum("n").alias("n")), "lang-counts")
    langs = sorted(r.lang for r in counts.select("lang").distinct().collect())

    def top(kind: str, keep: int) -> tuple[dict[str, int], np.ndarray]:
        rows = counts.filter(F.col("kind") == kind)
        most = rows.groupBy("item").agg(F.sum("n").alias("n"), F.map_from_entries(F.collect_list(F.struct("lang", "n"))).alias("by")).orderBy(F.desc("n"), "item").limit(keep)
        totals = {r.lang: r.n for r in rows.groupBy("lang").agg(F.sum("n").alias("n")).collect()}
        all_n = np.array([totals.get(x, 0) for x in langs], float) + 1.0
        found = most.collect()
        n = np.array([[0] * len(langs), *([r.by.get(x, 0) for x in langs] for r in found)], float)
        return {r.item: i for i, r in enumerate(found, 1)}, np.log((n + 0.1) / all_n)

    words, word_logs = top("w", keep_words)
    grams, gram_logs = top("g", keep_grams)
    seen, script_logs = top("s", 1000)
    scripts = {k: used for k, i in seen.items() if (used := np.exp(script_logs[i]) > 1e-3).any()}
    return LanguageModel(langs, words, word_logs, grams, gram_logs, scripts, switch)


def viterbi(scores: np.ndarray, switch: float) -> np.ndarray:
    """Best language of each word, a change of language costing ``switch``."""
    n, k = scores.shape
    back = np.empty((n, k), np.int32)
    best = scores[0].copy()
    own = np.arange(k)
    for t in range(1, n):
        top = int(best.argmax())
        change = best[top] - switch
        back[t] = np.where(best >= change, own, top)
        best = np.maximum(best, change) + scores[t]
    path = np.empty(n, np.int32)
    path[-1] = best.argmax()
    for t in range(n - 1, 0, -1):
        path[t - 1] = back[t, path[t]]
    return path


class Labeller:
    """Labels texts; remembers the scores of up to ``remembered`` words."""

    def __init__(self, model: LanguageModel, remembered: int = 300_000):
        self.m, self.remembered = model, remembered
        self._reset()

    def _reset(self) -> None:
        self.at: dict[str, int] = {}
        self.table = np.zeros((1024, len(self.m.langs)))

    def _rows(self, words: list[str]) -> np.ndarray:
        try:
            return np.fromiter(map(self.at.__getitem__, words), np.int64, len(words))
        except KeyError:
            if len(self.at) >= self.remembered:
                self._reset()
            at = self.at
            new = [w for w in dict.fromkeys(words) if w not in at]
            n = len(self.at)
            while n + len(new) > len(self.table):
                self.table = np.concatenate([self.table, np.zeros_like(self.table)])
            self.table[n : n + len(new)] = self.m.scores(new)
            self.at.update(zip(new, range(n, n + len(new))))
            return np.fromiter(map(self.at.__getitem__, words), np.int64, len(words))

    def path(self, text: str | None) -> tuple[list[str], np.ndarray, np.ndarray] | None:
        """(words, language number of each, scores), or None where there is no letter."""
        if not text or not self.m.langs:
            return None
        words = _WORD.findall(text)
        if not any(map(str.isalpha, words)) and not any(c.isalpha() for w in words for c in w):
            return None
        s = self.table_scores(words)
        total = s.sum(axis=0)
        main = int(total.argmax())
        gain = np.delete(s, main, axis=1).max(axis=1) - s[:, main] if s.shape[1] > 1 else np.full(len(s), -1.0)
        run = np.concatenate([[0.0], np.cumsum(gain)])
        if (run - np.minimum.accumulate(run)).max() <= self.m.switch:
            return words, np.full(len(words), main, np.int32), s
        return words, viterbi(s, self.m.switch), s

    def table_scores(self, words: list[str]) -> np.ndarray:
        rows = self._rows(words)
        return self.table[rows]

    def predict(self, text: str | None) -> tuple[str, float]:
        got = self.path(text)
        if got is None:
            return "und", 0.0
        words, path, s = got
        letters = np.fromiter(map(len, words), np.int64, len(words))
        share = np.bincount(path, weights=letters, minlength=len(self.m.langs))
        best = int(share.argmax())
        mine = s[path == best]
        rest = np.delete(mine, best, axis=1)
        edge = float((mine[:, best] - rest.max(axis=1)).mean()) if rest.shape[1] else 10.0
        return self.m.langs[best], float(share[best] / share.sum()) / (1.0 + math.exp(-max(-30.0, min(30.0, 2.0 * edge))))

    def spans(self, text: str | None) -> list[tuple[int, int, str]]:
        """(start, end, language) of maximal stretches, in code points from their first word to their last."""
        got = self.path(text)
        if got is None:
            return []
        out: list[tuple[int, int, str]] = []
        for m, k in zip(_WORD.finditer(text), got[1]):
            lang = self.m.langs[k]
            if out and out[-1][2] == lang:
                out[-1] = (out[-1][0], m.end(), lang)
            else:
                out.append((m.start(), m.end(), lang))
        return out


def _judged(docs: DataFrame, model: LanguageModel, text_col: str) -> DataFrame:
    """(row, p): each row as a struct, and its language and score."""
    spark = docs.sparkSession
    ship(spark)
    shared = spark.sparkContext.broadcast(model)  # bounded by the fit's keep_words and keep_grams

    @F.pandas_udf("lang_pred string, score double")
    def judge(batches: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        labeller = Labeller(shared.value)
        for texts in batches:
            yield pd.DataFrame([labeller.predict(t) for t in texts], columns=["lang_pred", "score"])

    return docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("row"), judge(docs[text_col]).alias("p"))


def predict(docs: DataFrame, model: LanguageModel, text_col: str = "text") -> DataFrame:
    """All columns of docs, and lang_pred and score; columns of docs that have one of these names give way."""
    names = [c for c in docs.columns if c.lower() not in ("lang_pred", "score")]
    return _judged(docs, model, text_col).select(*[F.col("row").getField(c).alias(c) for c in names], F.col("p.lang_pred").alias("lang_pred"), F.col("p.score").alias("score"))


def accepted(docs: DataFrame, model: LanguageModel, least_score: float, text_col: str = "text") -> DataFrame:
    """The rows, with the columns of docs, whose language is known with at least this score."""
    kept = _judged(docs, model, text_col).filter((F.col("p.lang_pred") != "und") & (F.col("p.score") >= least_score))
    return kept.select(*[F.col("row").getField(c).alias(c) for c in docs.columns])


def label_spans(docs: DataFrame, model: LanguageModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, start, end, lang): a row per span, in code points of the text."""
    ship(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        labeller = Labeller(shared.value)
        for batch in batches:
            rows = [(i, *s) for i, t in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()) for s in labeller.spans(t)]
            cols = list(zip(*rows)) or [(), (), (), ()]
            yield pa.RecordBatch.from_arrays([pa.array(cols[0], batch.column(0).type), pa.array(cols[1], pa.int32()), pa.array(cols[2], pa.int32()), pa.array(cols[3], pa.string())], names=["id", "start", "end", "lang"])

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).mapInArrow(run, f"id {kind}, start int, `end` int, lang string").withColumnRenamed("id", id_col)


def held_out(id_col: str = "doc_id") -> Column:
    return F.coalesce(F.pmod(F.crc32(F.col(id_col).cast("string").cast("binary")), F.lit(4)) == 2, F.lit(False))


def op8_language_id(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = fit(docs.filter(~held_out()))
    return predict(docs.select("doc_id", "text"), model).select("doc_id", held_out().alias("held_out"), "lang_pred", "score")
