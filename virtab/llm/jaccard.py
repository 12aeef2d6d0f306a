"""Exact Jaccard join of word-shingle sets, and its connected components.

Tiles: a set is filed under its rarest shingles, as many as two sets of the wanted similarity must
share at least one of (length n - ceil(t*n) + 1 in one global order). The order puts shingles that
many documents hold last, so common passages and lines open no tiles for documents that merely
quote them. Within a tile, sets stand by size and meet only those of a compatible size.
Two sets of a tile are first bounded by their hashed bitmaps: the bits in which their parity
sketches differ bound the symmetric difference from below, and so the overlap from above. Only pairs
that pass meet by sorted arrays.

Members of a tile are first compared with a leader of their size band only. Components of those links
are taken, and then just the pairs of a tile that still lie in different components are compared, so
a group of thousands of near copies costs about its size, and no link between components is lost.
Tiles are cut by ranges of (key, size, id): a hot key is spread over as many tasks as it needs.

Any order is right, so the table of common shingles has a bounded size (``max_common``) at no cost to
the result. Ids to fetch are broadcast up to ``broadcast_ids``, and joined by shuffle beyond it.

Defined results: null, empty and blank texts have no shingles and are linked with nothing; ids must be
distinct and non-null for distinct rows (rows that repeat an id are treated as one document, and the
component of a null id is null); ids are long; other columns are not looked at.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .components import components
from .shingles import WordHashes, differing_bits, folded, mix, parity, shingle_set
from .store import materialise, most_frequent, ship

def _signed(h: np.ndarray) -> pa.Array:
    return pa.array(h.view(np.int64))


def _text_rows(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return docs.selectExpr(f"cast(`{id_col}` as long) as id", f"cast(`{text_col}` as binary) as text")


def common_shingles(rows: DataFrame, width: int, num: int, den: int, often: int = 12, keep: int = 1 << 19) -> np.ndarray:
    """Hashes of shingles that many documents would be filed under by hash order alone, rarest first; at most ``keep``.

    Counted over all documents. A document without any of them keeps the keys that the hash order gives it.
    """

    def lowest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = WordHashes()
        for batch in batches:
            keys = [h[: prefix(len(h), num, den)] for h in (shingle_set(t.as_py(), width, known) for t in batch.column(1))]
            if keys:
                yield pa.RecordBatch.from_arrays([_signed(np.concatenate(keys))], names=["h"])

    counts = materialise(rows.mapInArrow(lowest, "h long").groupBy("h").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") >= often), "common")
    top = most_frequent(counts, "h", "n", keep).toArrow()
    h, n = (top.column(c).to_numpy().astype(np.int64) for c in ("h", "n"))
    return h.view(np.uint64)[np.lexsort((h, n))]


def prefix(n: int, num: int, den: int) -> int:
    """Keys of a set of n: two sets that link share one of their first so many."""
    return n - -(-num * n // den) + 1 if n else 0


def sketches(rows: DataFrame, width: int, num: int, den: int, common: np.ndarray) -> DataFrame:
    """(id, n, s1, s2, short, bits, keys): size, two sums that identify the set, parity sketch in short and (if longer) in full, prefix shingles."""
    by_hash = np.argsort(common)
    spark = rows.sparkSession
    shared = spark.sparkContext.broadcast((common[by_hash], by_hash.astype(np.int64)))  # at most max_common * 16 bytes

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = WordHashes()
        table, rank = shared.value
        for batch in batches:
            n, s1, s2, short, bits, keys = [], [], [], [], [], []
            for t in batch.column(1):
                h = shingle_set(t.as_py(), width, known)
                n.append(len(h))
                s1.append(int(np.bitwise_xor.reduce(h)) if len(h) else 0)
                s2.append(int(mix(h).sum(dtype=np.uint64)))
                full = parity(h)
                short.append(folded(full))
                bits.append(full if len(full) > len(short[-1]) else b"")
                p = prefix(len(h), num, den)
                if len(table) and p:
                    reach = p
                    while True:  # as far up the hashes as it takes to find p that are not common
                        part = h[:reach]
                        at = np.searchsorted(table, part)
                        at[at == len(table)] = 0
                        is_common = table[at] == part
                        rare = part[~is_common]
                        if len(rare) >= p or reach >= len(h):
                            break
                        reach = 2 * reach + 16
                    if len(rare) < p:
                        c, r = part[is_common], rank[at[is_common]]
                        rare = np.concatenate([rare, c[np.argsort(r, kind="stable")]])
                    h = rare
                keys.append(h[:p].view(np.int64))
            ends = np.cumsum([0, *map(len, keys)]).astype(np.int32)
            lists = pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(keys) if keys else np.empty(0, np.int64)))
            sums = [_signed(np.array(s, np.uint64)) for s in (s1, s2)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int32()), *sums, pa.array(short, pa.binary()), pa.array(bits, pa.binary()), lists], names=["id", "n", "s1", "s2", "short", "bits", "keys"])

    return rows.mapInArrow(run, "id long, n int, s1 long, s2 long, short binary, bits binary, keys array<long>")


def tile_members(filed: DataFrame, num: int, den: int) -> DataFrame:
    """(k, n, id, q, lead, prev): members of tiles that hold two or more, each with a leader of compatible size and its neighbour. Needs (k, n, id, q).

    A tile that begins or ends a task's range may go on in the next, so those members are always given.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["k", "n", "id", "q", "lead", "prev"]
        last = None  # the last row, its leader, the leader's size, whether it shares its key with the row before
        opening = True  # still in the key that the range began with
        for batch in batches:
            if not batch.num_rows:
                continue
            k, n, i, q = (batch.column(c).to_numpy(zero_copy_only=False) for c in range(4))
            if last is not None:
                k, n, i, q = (np.concatenate([[x], y]) for x, y in zip(last[:4], (k, n, i, q)))
            same = np.concatenate([[last is not None and last[6]], k[1:] == k[:-1]])
            starts = np.flatnonzero(np.concatenate([[True], ~same[1:]]))
            ends = np.append(starts[1:], len(k))
            lead, lead_n = i.copy(), n.copy()
            for s, e in zip(starts.tolist(), ends.tolist()):
                if s == 0 and last is not None:
                    lead[0], lead_n[0] = last[4], last[5]
                if e - s == 1:
                    continue
                if int(n[e - 1]) * num <= den * int(lead_n[s]):
                    lead[s:e], lead_n[s:e] = lead[s], lead_n[s]
                else:
                    for j in range(s + 1, e):
                        if int(n[j]) * num <= den * int(lead_n[j - 1]):
                            lead[j], lead_n[j] = lead[j - 1], lead_n[j - 1]
            give = same[:-1] | same[1:]
            if opening:
                give[: ends[0]] = True
                opening = len(starts) == 1
            prev = np.where(same, np.concatenate([[i[0] if last is None else last[7]], i[:-1]]), i)
            last = (k[-1], n[-1], i[-1], q[-1], lead[-1], lead_n[-1], bool(same[-1]), prev[-1])
            if give.any():
                yield pa.RecordBatch.from_arrays([pa.array(x[:-1][give]) for x in (k, n, i, q, lead, prev)], names=names)
        if last is not None:
            yield pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip((*last[:5], last[7]), (pa.int64(), pa.int32(), pa.int64(), pa.bool_(), pa.int64(), pa.int64()))], names=names)

    return filed.repartitionByRange("k", "n", "id").sortWithinPartitions("k", "n", "id").mapInArrow(run, "k long, n int, id long, q boolean, lead long, prev long")


def tile_pairs(rows: DataFrame, num: int, den: int, closest: bool, block: int = 2048) -> DataFrame:
    """(a, b): pairs of a tile, in different components and of compatible sizes, that their short bitmaps allow. Needs (k, n, id, q, label, size, short).

    With ``closest``, each member gives only the one whose bitmap differs least, so the pairs are no more than the rows.

    A tile of more than ``block`` members is dealt by size band, each smaller neighbour visiting the next band, and
    by pairs of hashed blocks, so no task holds more than two blocks of one tile.
    """
    band = F.floor(F.log(F.greatest("n", F.lit(1))) / F.lit(float(np.log(den / num)))).cast("int")
    parts = F.ceil(F.col("size") / F.lit(block)).cast("int")
    mine = F.pmod(F.xxhash64("id"), parts.cast("long")).cast("int")
    whole = F.array(F.struct(F.lit(-1).alias("g"), F.lit(0).alias("i"), F.lit(0).alias("j"), F.lit(0).alias("at"), F.lit(False).alias("guest")))
    place = lambda g, guest: F.transform(F.sequence(F.lit(0), parts - 1), lambda o: F.struct(g.alias("g"), F.least(mine, o).alias("i"), F.greatest(mine, o).alias("j"), mine.alias("at"), F.lit(guest).alias("guest")))
    dealt = rows.withColumn("p", F.explode(F.when(F.col("size") <= block, whole).otherwise(F.concat(place(band, False), place(band + 1, True)))))
    flat = dealt.select("k", "p.g", "p.i", "p.j", "p.at", "p.guest", "n", "id", "q", "label", "short")

    def meet(group: list[np.ndarray], bits: np.ndarray, i: int, j: int) -> tuple[np.ndarray, np.ndarray]:
        at, guest, n, ids, q, label = group
        a, b = [], []
        other = np.flatnonzero(at == j)
        for x in np.flatnonzero(at == i):
            y = other[other > x] if i == j else other
            y = y[(label[y] != label[x]) & ~(guest[y] & guest[x]) & (n[y] * num <= den * n[x]) & (n[x] * num <= den * n[y])]
            less = (n[x] < n[y]) | ((n[x] == n[y]) & (ids[x] < ids[y]))
            y = y[np.where(less, q[x], q[y])]
            if len(y):
                differ = np.bitwise_count(bits[x] ^ bits[y]).sum(axis=1, dtype=np.int64)
                both = n[x] + n[y]
                most = (both - differ) // 2
                ok = den * most >= num * (both - most)
                y = y[ok]
                if closest and len(y):
                    y = y[[differ[ok].argmin()]]
                a.append(np.minimum(ids[x], ids[y]))
                b.append(np.maximum(ids[x], ids[y]))
        none = np.empty(0, np.int64)
        return (np.concatenate(a), np.concatenate(b)) if a else (none, none)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []

        def solve(end_all: bool):
            table = pa.Table.from_batches(held).combine_chunks()
            held.clear()
            key = np.stack([table.column(c).to_numpy() for c in ("k", "g", "i", "j")])
            cut = np.flatnonzero((key[:, 1:] != key[:, :-1]).any(axis=0)) + 1
            edges = [0, *cut.tolist(), table.num_rows]
            if not end_all:
                held.extend(table.slice(edges[-2]).to_batches())
                edges.pop()
            if len(edges) < 2:
                return None
            cols = [table.column(c).to_numpy() for c in ("at", "guest", "n", "id", "q", "label")]
            cols[2] = cols[2].astype(np.int64)
            bits = np.frombuffer(b"".join(table.column("short").to_pylist()), np.uint64).reshape(table.num_rows, -1)
            found = [meet([c[s:e] for c in cols], bits[s:e], int(key[2, s]), int(key[3, s])) for s, e in zip(edges, edges[1:]) if e - s > 1]
            return pa.RecordBatch.from_arrays([pa.array(np.concatenate([f[k] for f in found])) if found else pa.array([], pa.int64()) for k in (0, 1)], names=["a", "b"])

        size = 0
        for batch in batches:
            held.append(batch)
            size += batch.num_rows
            if size >= 16_384:
                got = solve(False)
                size = sum(h.num_rows for h in held)
                if got is not None:
                    yield got
        if held:
            got = solve(True)
            if got is not None:
                yield got

    keys = ["k", "g", "i", "j"]
    return flat.repartition(*keys).sortWithinPartitions(*keys).mapInArrow(run, "a long, b long")


def bounded(pairs: DataFrame, marks: DataFrame, num: int, den: int) -> DataFrame:
    """Of the pairs (a, b), those that their bitmaps allow: (a, b, differ, equal). ``marks`` holds (id, n, s1, s2, short, bits)."""
    full = F.when(F.octet_length("bits") > 0, F.col("bits")).otherwise(F.col("short")).alias("bits")
    slim = marks.select("id", "n", "s1", "s2", full)
    side = lambda x: slim.select(F.col("id").alias(x), *[F.col(c).alias(f"{x}_{c}") for c in ("n", "s1", "s2", "bits")])
    known = pairs.join(side("a"), "a").join(side("b"), "b")

    def bound(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            col = {c: batch.column(j) for j, c in enumerate(batch.schema.names)}
            na, nb = (col[c].to_numpy().astype(np.int64) for c in ("a_n", "b_n"))
            differ = np.fromiter(map(differing_bits, col["a_bits"].to_pylist(), col["b_bits"].to_pylist()), np.int64, len(na))
            most = (na + nb - differ) // 2  # of the overlap
            ok = (den * most >= num * (na + nb - most)) & (na > 0) & (nb > 0)
            equal = (na == nb) & (col["a_s1"].to_numpy() == col["b_s1"].to_numpy()) & (col["a_s2"].to_numpy() == col["b_s2"].to_numpy())
            keep = pa.array(ok)
            yield pa.RecordBatch.from_arrays([col["a"].filter(keep), col["b"].filter(keep), pa.array(differ[ok]), pa.array(equal[ok])], names=["a", "b", "differ", "equal"])

    return materialise(known.mapInArrow(bound, "a long, b long, differ long, equal boolean"), "bounded")


def linked(pairs: DataFrame, rows: DataFrame, width: int, num: int, den: int, broadcast_ids: int) -> DataFrame:
    """Of the pairs (a, b), those that link, by their sorted arrays; only the texts of these documents are read again."""
    ids = materialise(pairs.select(F.explode(F.array("a", "b")).alias("want")).distinct(), "wanted")
    wanted = F.broadcast(ids) if ids.count() <= broadcast_ids else ids

    def arrays(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, ids_, sets, size = WordHashes(), [], [], 0

        def give():
            return pa.RecordBatch.from_arrays([pa.array(ids_, pa.int64()), pa.array(sets, pa.list_(pa.int64()))], names=["id", "s"])

        for batch in batches:
            for i, t in zip(batch.column(0).to_pylist(), batch.column(1)):
                ids_.append(i)
                sets.append(shingle_set(t.as_py(), width, words).view(np.int64))
                size += len(sets[-1])
                if size >= 500_000:
                    yield give()
                    ids_, sets, size = [], [], 0
        if ids_:
            yield give()
        pa.default_memory_pool().release_unused()

    def exact(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ok = np.zeros(batch.num_rows, bool)
            for j, (x, y) in enumerate(zip(batch.column(2), batch.column(3))):
                x, y = (v.values.to_numpy() for v in (x, y))
                both = np.concatenate([x, y])
                both.sort()
                shared = int((both[1:] == both[:-1]).sum())
                ok[j] = den * shared >= num * (len(both) - shared)
            keep = pa.array(ok)
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(keep), batch.column(1).filter(keep)], names=["a", "b"])
        pa.default_memory_pool().release_unused()

    sets = materialise(rows.join(wanted, rows.id == ids.want, "left_semi").mapInArrow(arrays, "id long, s array<long>"), "sets")
    full = pairs.select("a", "b").join(sets.select(F.col("id").alias("a"), F.col("s").alias("sa")), "a").join(sets.select(F.col("id").alias("b"), F.col("s").alias("sb")), "b")
    return materialise(full.select("a", "b", "sa", "sb").mapInArrow(exact, "a long, b long"), "linked")


def join_components(docs: DataFrame, width: int = 5, num: int = 80, den: int = 100, id_col: str = "doc_id", text_col: str = "text", max_common: int = 1 << 19, broadcast_ids: int = 1 << 20) -> tuple[DataFrame, DataFrame]:
    """(sizes, labels): (id, n) of every row, and (id, label) of every linked id, label being the smallest id it reaches."""
    spark = docs.sparkSession
    ship(spark)
    rows = _text_rows(docs, id_col, text_col)
    common = common_shingles(rows, width, num, den, keep=max_common)
    all_marks = materialise(sketches(rows, width, num, den, common), "sketches")
    marks = all_marks.select("id", "n", "s1", "s2", "short", "bits")
    # copies of one set: all but the least id leave the tiles; a list of them that is too long to broadcast is joined by a shuffle
    twins = materialise(marks.filter("n > 0 and id is not null").groupBy("s1", "s2", "n").agg(F.min("id").alias("first"), F.count(F.lit(1)).alias("c")).filter("c > 1"), "twins")
    thin = marks.select("id", "n", "s1", "s2")
    same = (thin.s1 == twins.s1) & (thin.s2 == twins.s2) & (thin.n == twins.n)
    copies = materialise(thin.join(twins, same).filter("id > first").select("id", "first").distinct(), "copies")
    filed = all_marks.filter("id is not null").select("id", "n", "keys")
    gone = copies.select("id")
    filed = filed.join(F.broadcast(gone) if copies.count() <= broadcast_ids else gone, "id", "left_anti")
    # of two sets the smaller needs only its first keys, as the first key they share has all their overlap behind it
    first_keys = F.col("n") - F.ceil(F.lit(2 * num) * F.col("n") / F.lit(num + den)) + 1
    flat = filed.select(F.posexplode("keys").alias("at", "k"), "n", "id").select("k", "n", "id", (F.col("at") < first_keys).alias("q"))
    members = materialise(tile_members(flat, num, den), "tiles")

    def closest(pairs: DataFrame) -> DataFrame:
        """One pair for each a: those verified first, as their links spare most of the others."""
        return pairs.groupBy("a").agg(F.min(F.struct("differ", "b")).alias("p")).select("a", F.col("p.b").alias("b"))

    def joined(labels: DataFrame, links: DataFrame) -> DataFrame:
        return labels if links.isEmpty() else components(labels.select(F.col("id").alias("a"), F.col("label").alias("b")).unionAll(links))

    # first a leader and a neighbour each
    others = members.select("id", F.explode(F.array_distinct(F.array("lead", "prev"))).alias("other")).filter("id <> other")
    leads = others.select(F.greatest("id", "other").alias("a"), F.least("id", "other").alias("b")).distinct()
    near = bounded(leads, marks, num, den)
    links = linked(closest(near.filter("not equal")), rows, width, num, den, broadcast_ids)
    labels = components(links.unionAll(near.filter("equal").select("a", "b")).unionAll(copies.select(F.col("id").alias("a"), F.col("first").alias("b"))))
    # then the members of tiles that still lie in several components: first the closest other of each, then all that is left
    place = members.select("k", "n", "id", "q")
    for nearest in (True, False):
        lab = labels.select(F.col("id").alias("l_id"), "label")
        placed = materialise(place.join(lab, place.id == lab.l_id, "left").select("k", "n", "id", "q", F.coalesce("label", "id").alias("label")), "placed")
        tiles = placed.groupBy("k").agg(F.min("label").alias("lo"), F.max("label").alias("hi"), F.count(F.lit(1)).alias("size"), F.bool_or("q").alias("any"))
        split = materialise(tiles.filter("lo <> hi and any").select(F.col("k").alias("k2"), "size"), "split")
        left = materialise(placed.join(split, placed.k == split.k2).drop("k2"), "left")
        short = marks.select(F.col("id").alias("m_id"), "short")
        rest = tile_pairs(left.join(short, left.id == short.m_id).drop("m_id"), num, den, nearest).distinct()
        found = bounded(rest, marks, num, den).select("a", "b")
        if not found.isEmpty():
            labels = joined(labels, linked(found, rows, width, num, den, broadcast_ids))
        place = left.select("k", "n", "id", "q")
    return marks.select("id", "n"), labels


def jaccard_components(docs: DataFrame, width: int = 5, num: int = 80, den: int = 100, id_col: str = "doc_id", text_col: str = "text", **bounds) -> DataFrame:
    """One row per document: id, n_shingles, component_id."""
    sizes, labels = join_components(docs, width, num, den, id_col, text_col, **bounds)
    lab = labels.select(F.col("id").alias("l_id"), "label")
    return sizes.join(lab, sizes.id == lab.l_id, "left").select(F.col("id").alias(id_col), F.col("n").cast("long").alias("n_shingles"), F.coalesce("label", "id").alias("component_id"))


def op9_jaccard_join(spark, sf_dir: str) -> DataFrame:
    return jaccard_components(spark.read.parquet(f"{sf_dir}/documents.parquet"), width=3, num=90, den=100)
