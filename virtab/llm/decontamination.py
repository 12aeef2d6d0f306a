"""Benchmark decontamination with an FM-index per training shard.

A task reads documents until a shard is full (``shard_words``), turns words into the numbers they
have in the benchmark's vocabulary, and indexes the runs of known words; a run shorter than the
shortest test phrase cannot hold one and is left out. All distinct windows of the benchmark are then
searched backwards at once, their occurrences located by sampled suffix positions, and the spans
merged per document. Nothing shuffles. The benchmark comes in blocks of about ``block_bytes`` of
text; with more than one block, rows are numbered and stored once, each block is searched in a pass
of its own, and the blocks' spans are merged by row number.

Defined results: null, empty and wordless texts have no words and are clean; wordless or null items
have no windows; item ids that repeat count once; rows that repeat an id, or have none, are judged
each on its own; extra columns are not looked at.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .fm_index import FMIndex
from .store import materialise, new_path, ship

#: Bytes that are no part of a word ([\x00-\x2F\x3A-\x60\x7B-\x7F] after lower-casing A-Z) become spaces.
WORDS = bytes(c + 32 if 65 <= c <= 90 else c if 48 <= c <= 57 or 97 <= c <= 122 or c >= 128 else 32 for c in range(256))
#: Text of the benchmark that the driver reads at a time; its arrays take about ten times as much there, and three times as much travels.
BLOCK_BYTES = 8 << 20
_WORD = re.compile(rb"[0-9A-Za-z\x80-\xff]+")


class Phrases:
    """Windows of benchmark items: each distinct one by the place where it first begins, with the items that hold it.

    All is flat arrays: the items' words as numbers, one behind the other, and per length of window the places and the
    numbers of their items. Windows are told apart by a 64-bit hash and then word by word.
    """

    def __init__(self, items: list[tuple[str, bytes]], width: int):
        self.vocab: dict[bytes, int] = {}
        self.names = sorted({i for i, _ in items})
        number = {name: k for k, name in enumerate(self.names)}
        parts, starts, owners, lengths, at = [], [], [], [], 0
        for item, text in items:
            w = text.translate(WORDS).split()
            if not w:
                continue
            parts.append(np.fromiter((self.vocab.setdefault(x, len(self.vocab) + 1) for x in w), np.int32, len(w)))
            n = min(width, len(w))
            starts.append(np.arange(at, at + len(w) - n + 1))
            owners.append(np.full(len(w) - n + 1, number[item], np.int32))
            lengths.append(np.full(len(w) - n + 1, n, np.int32))
            at += len(w)
        self.words = np.concatenate(parts) if parts else np.empty(0, np.int32)
        self.groups: list[tuple[int, np.ndarray, np.ndarray, np.ndarray]] = []
        if parts:
            start, owner, length = (np.concatenate(x) for x in (starts, owners, lengths))
            for n in np.unique(length).tolist():
                mine = length == n
                self.groups.append((n, *self._distinct(start[mine], owner[mine], n)))
        self.shortest = min((g[0] for g in self.groups), default=0)

    def _distinct(self, start: np.ndarray, owner: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(places, edges, owners): owners[edges[k]:edges[k + 1]] are the items of the window at places[k]."""
        h = np.zeros(len(start), np.uint64)
        for j in range(n):
            h = (h + self.words[start + j].astype(np.uint64)) * np.uint64(0x9E3779B97F4A7C15)
            h ^= h >> np.uint64(29)
        _, first, group = np.unique(h, return_index=True, return_inverse=True)
        same = np.ones(len(start), bool)
        for j in range(n):
            same &= self.words[start + j] == self.words[start[first[group]] + j]
        odd = np.flatnonzero(~same)  # of equal hash but other words: a window of its own
        group[odd] = len(first) + np.arange(len(odd))
        places = np.concatenate([start[first], start[odd]])
        pairs = np.unique(group.astype(np.int64) * len(self.names) + owner)
        edges = np.searchsorted(pairs, np.arange(len(places) + 1) * len(self.names)).astype(np.int32)
        return places.astype(np.int32), edges, (pairs % len(self.names)).astype(np.int32)


def _counting(sizes: np.ndarray) -> np.ndarray:
    """0, 1, ... for each size in turn."""
    return np.arange(sizes.sum()) - np.repeat(np.cumsum(sizes) - sizes, sizes)


class Shard:
    def __init__(self, phrases: Phrases):
        self.phrases = phrases
        self.parts: list[np.ndarray] = []
        self.sizes: list[int] = []
        self.words = 0

    def add(self, text: bytes | None) -> None:
        words = (text or b"").translate(WORDS).split()
        self.parts.append(np.fromiter(map(self.phrases.vocab.get, words, repeat(0)), np.int32, len(words)))
        self.sizes.append(len(words))
        self.words += len(words)

    def spans(self) -> list[tuple[list[tuple[int, int]], set[str]]]:
        """Per document: merged word spans, and the items found."""
        out: list[tuple[list[tuple[int, int]], set[str]]] = [([], set()) for _ in self.sizes]
        if not self.words or not self.phrases.groups:
            return out
        size = np.array(self.sizes)
        # one separator after each document
        s = np.concatenate([x for p in self.parts for x in (p, np.zeros(1, np.int32))])
        begin = np.concatenate([[0], np.cumsum(size + 1)])
        edge = np.diff(np.concatenate([[0], (s > 0).astype(np.int8), [0]]))
        a, b = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
        long = b - a >= self.phrases.shortest
        a, b = a[long], b[long]
        if not len(a):
            return out
        size_with_end = b + 1 - a  # the separator or unknown word after a run ends it
        starts = np.concatenate([[0], np.cumsum(size_with_end)])
        where = np.arange(starts[-1]) + np.repeat(a - starts[:-1], size_with_end)
        index = FMIndex(s[where].astype(np.int64))
        found, held = [], []
        for n, places, edges, owners in self.phrases.groups:
            lo, hi = index.search(lambda which, j: self.phrases.words[places[which] + j], len(places), n)
            hits = np.flatnonzero(hi > lo)
            if not len(hits):
                continue
            count = hi[hits] - lo[hits]
            each = np.repeat(hits, count)
            at = where[index.locate(lo[each] + _counting(count))]
            doc = np.searchsorted(begin, at, side="right") - 1
            found.append((doc, at - begin[doc], np.full(len(at), n)))
            pair = np.unique(doc * len(places) + each)
            d, p = pair // len(places), pair % len(places)
            size = edges[p + 1] - edges[p]
            held.append(np.stack([np.repeat(d, size), owners[np.repeat(edges[p], size) + _counting(size)]]))
        if held:
            names = self.phrases.names
            for d, k in np.unique(np.concatenate(held, axis=1), axis=1).T.tolist():
                out[d][1].add(names[k])
        if found:
            doc, at, n = (np.concatenate(x) for x in zip(*found))
            order = np.lexsort((at, doc))
            for d, x, m in zip(doc[order].tolist(), at[order].tolist(), n[order].tolist()):
                spans = out[d][0]
                if spans and x <= spans[-1][1]:
                    spans[-1] = (spans[-1][0], max(spans[-1][1], x + m))
                else:
                    spans.append((x, x + m))
        return out


def _blocks(bench: DataFrame, item_col: str, text_col: str, block_bytes: int) -> tuple[int, Iterator[list[tuple[str, bytes]]]]:
    """How many blocks of about block_bytes the benchmark's texts make, and the blocks, read to the driver one at a time."""
    size = bench.agg(F.coalesce(F.sum(F.octet_length(F.col(text_col))), F.lit(0)).alias("b")).first()["b"]
    n = -(-max(size, 1) // block_bytes)
    rows = bench.select(F.col(item_col).cast("string").alias("i"), F.col(text_col).cast("binary").alias("t")).filter("i is not null and t is not null")
    return n, ([(r.i, bytes(r.t)) for r in rows.filter(F.pmod(F.xxhash64("i"), F.lit(n)) == k).collect()] for k in range(n))


def _spans(docs: DataFrame, items: list[tuple[str, bytes]], width: int, shard_words: int, within: str | None = None) -> DataFrame:
    """(every column of docs but text_bytes, n_words, starts, ends, items). The text is the column text_bytes, or field ``within`` of the only column."""
    names = [c for c in docs.columns if c != "text_bytes"]

    def texts(batch: pa.RecordBatch) -> pa.Array:
        return batch.column("text_bytes") if within is None else batch.column(0).field(within).cast(pa.binary())

    shared = docs.sparkSession.sparkContext.broadcast(Phrases(items, width))  # a block of the benchmark

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shard, held = Shard(shared.value), []

        def flush():
            got = shard.spans()
            i = 0
            for rows in held:
                part, size = got[i : i + rows.num_rows], shard.sizes[i : i + rows.num_rows]
                i += rows.num_rows
                extra = [pa.array(size, pa.int64()), *(pa.array([[s[k] for s in p[0]] for p in part], pa.list_(pa.int32())) for k in (0, 1)), pa.array([sorted(p[1]) for p in part], pa.list_(pa.string()))]
                yield pa.RecordBatch.from_arrays([*rows.columns, *extra], names=[*names, "n_words", "starts", "ends", "items"])

        for batch in batches:
            done = 0
            for j, t in enumerate(texts(batch)):
                shard.add(t.as_py())
                if shard.words >= shard_words:
                    held.append(batch.select(names).slice(done, j + 1 - done))
                    done = j + 1
                    yield from flush()
                    shard, held = Shard(shared.value), []
            if done < batch.num_rows:
                held.append(batch.select(names).slice(done))
        if held:
            yield from flush()

    kinds = ", ".join(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in names)
    return docs.mapInArrow(run, f"{kinds}, n_words long, starts array<int>, ends array<int>, items array<string>")


def _merge_blocks(every: DataFrame, key: str) -> DataFrame:
    """Joins the spans that several blocks found in the row of a number."""
    pairs = F.array_sort(F.flatten(F.collect_list(F.arrays_zip("starts", "ends"))))
    merged = F.aggregate(
        F.col("spans"), F.expr("cast(array() as array<struct<starts:int,ends:int>>)"),
        lambda acc, x: F.when((F.size(acc) > 0) & (F.element_at(acc, -1)["ends"] >= x["starts"]),
                              F.concat(F.slice(acc, 1, F.size(acc) - 1), F.array(F.struct(F.element_at(acc, -1)["starts"].alias("starts"), F.greatest(F.element_at(acc, -1)["ends"], x["ends"]).alias("ends")))))
        .otherwise(F.concat(acc, F.array(F.struct(x["starts"].alias("starts"), x["ends"].alias("ends"))))))
    one = every.groupBy(key).agg(F.first("n_words").alias("n_words"), pairs.alias("spans"), F.array_sort(F.array_distinct(F.flatten(F.collect_list("items")))).alias("items"))
    return one.withColumn("spans", merged).select(key, "n_words", F.col("spans.starts").alias("starts"), F.col("spans.ends").alias("ends"), "items")


def _search_blocks(rows: DataFrame, blocks: Iterator[list[tuple[str, bytes]]], width: int, shard_words: int) -> DataFrame:
    """(row_no, n_words, starts, ends, items) of stored, numbered rows (row_no, text_bytes). A block is let go before the next is read."""
    spark, folder = rows.sparkSession, new_path(rows.sparkSession, "block-spans")
    for k, items in enumerate(blocks):
        found = _spans(rows, items, width, shard_words)
        # the first block's rows tell the sizes of all, the others' only what they found
        (found if k == 0 else found.filter(F.size("starts") > 0)).write.mode("append").parquet(folder)
    return _merge_blocks(spark.read.schema(found.schema).parquet(folder), "row_no")


def contaminated_spans(docs: DataFrame, bench: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text", width: int = 13, shard_words: int = 2_000_000, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """Per document: id, n_words, word spans to remove (starts, ends) and the items found."""
    ship(docs.sparkSession)
    rows = docs.select(F.col(id_col), F.col(text_col).cast("binary").alias("text_bytes"))
    n, blocks = _blocks(bench, item_col, item_text, block_bytes)
    if n == 1:
        return _spans(rows, next(blocks), width, shard_words)
    rows = materialise(rows.withColumn("row_no", F.monotonically_increasing_id()), "numbered")
    found = _search_blocks(rows.select("row_no", "text_bytes"), blocks, width, shard_words)
    return rows.select("row_no", id_col).join(found, "row_no").drop("row_no")


def verdicts(spans: DataFrame) -> DataFrame:
    """Adds n_hit, n_items, items_sha256 and contaminated: hit words make a twentieth of all, at least."""
    hit = F.aggregate(F.zip_with("starts", "ends", lambda a, b: b - a), F.lit(0).cast("long"), lambda x, y: x + y)
    out = spans.withColumn("n_hit", hit).withColumn("n_items", F.size("items").cast("long")).withColumn("items_sha256", F.sha2(F.array_join("items", ","), 256))
    return out.withColumn("contaminated", (F.col("n_hit") > 0) & (F.col("n_hit") * 20 >= F.col("n_words")))


def drop_contaminated(docs: DataFrame, bench: DataFrame, text_col: str = "text", **options) -> DataFrame:
    """The clean rows with all their columns, in one pass over the documents for each block of the benchmark."""
    ship(docs.sparkSession)
    n, blocks = _blocks(bench, options.get("item_col", "item_id"), options.get("item_text", "text"), options.get("block_bytes", BLOCK_BYTES))
    width, shard_words = options.get("width", 13), options.get("shard_words", 2_000_000)
    rows = docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("row"))
    if n == 1:
        return verdicts(_spans(rows, next(blocks), width, shard_words, text_col)).filter("not contaminated").select("row.*")
    rows = materialise(rows.withColumn("row_no", F.monotonically_increasing_id()), "numbered")
    texts = rows.select("row_no", F.col("row").getField(text_col).cast("binary").alias("text_bytes"))
    gone = verdicts(_search_blocks(texts, blocks, width, shard_words)).filter("contaminated").select("row_no")
    return rows.join(gone, "row_no", "left_anti").select("row.*")


def cut_spans(text: bytes, starts: list[int], ends: list[int]) -> bytes:
    """The text without its words numbered start to end - 1, and what stands between them."""
    at = [m.span() for m in _WORD.finditer(text)]
    out, i = [], 0
    for s, e in zip(starts, ends):
        out.append(text[i : at[s][0]])
        i = at[e - 1][1]
    return b"".join([*out, text[i:]])


def items_digest(items: list[str]) -> str:
    return hashlib.sha256(",".join(sorted(items)).encode()).hexdigest()


def op6_decontamination(spark, sf_dir: str) -> DataFrame:
    read = lambda t: spark.read.parquet(f"{sf_dir}/{t}.parquet")
    return verdicts(contaminated_spans(read("documents"), read("benchmark"))).select("doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated")
