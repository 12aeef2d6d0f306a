"""SentencePiece encoding and decoding that keeps byte offsets of the original text.

The model file is read field by field from its protobuf wire form. Normalisation replaces the
longest prefix that the compiled character map knows (a double-array trie followed by its
replacement strings) and notes, for every normalised character, the original byte it starts at.
Pairs then merge by score, leftmost first; characters outside the vocabulary become byte pieces.
A piece's span is read off the alignment: ids and spans come from the same pass. Where the map is empty
and spaces stay, every prefix stands for itself and the alignment is that of the characters. Pieces never hold the space mark after another
character in such models, so each run "space marks, then other characters" is encoded on its own.
Runs are cut further between a letter and a sign where no piece of the vocabulary joins the two (read off the
model), as no merge can cross such a place. Parts are remembered in a table of bounded size; one that is
forgotten is encoded anew. Decoding joins the pieces' bytes.

Defined results: null and empty texts encode to the begin and end ids alone and decode to "";
invalid byte sequences of byte pieces decode to U+FFFD; a text of any length is encoded whole.
"""

from __future__ import annotations

import hashlib
import heapq
import re
import struct
from array import array
from collections.abc import Iterator
from dataclasses import dataclass, field
from itertools import repeat
from operator import add

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .store import ship

MARK = "▁"
#: Fixed values of the model format: piece types, and the bound of remembered runs.
NORMAL, UNKNOWN, CONTROL, USER, UNUSED, BYTE = 1, 2, 3, 4, 5, 6
REMEMBERED = 400_000
#: Runs of up to so many characters merge by a scan for the least cost, longer ones with a heap.
SCANNED = 48


def _varint(b: bytes, i: int) -> tuple[int, int]:
    out = shift = 0
    while True:
        out |= (b[i] & 127) << shift
        shift += 7
        i += 1
        if b[i - 1] < 128:
            return out, i


def _fields(b: bytes) -> Iterator[tuple[int, object]]:
    i = 0
    while i < len(b):
        tag, i = _varint(b, i)
        kind = tag & 7
        if kind == 0:
            value, i = _varint(b, i)
        elif kind == 2:
            n, i = _varint(b, i)
            value, i = b[i : i + n], i + n
        else:
            n = 4 if kind == 5 else 8
            value, i = b[i : i + n], i + n
        yield tag >> 3, value


class CharMap:
    """Longest-prefix lookups in a compiled character map; an empty map changes nothing."""

    def __init__(self, blob: bytes):
        n = struct.unpack("<I", blob[:4])[0] if blob else 0
        self.units = struct.unpack(f"<{n // 4}I", blob[4 : 4 + n])
        self.strings = blob[4 + n :]

    def longest(self, key: bytes, at: int) -> tuple[int, bytes] | None:
        """(bytes consumed, replacement) of the longest entry that starts at ``at``."""
        if not self.units:
            return None
        units, found = self.units, None
        node = self._child_base(0)
        for i in range(at, len(key)):
            node ^= key[i]
            unit = units[node]
            if unit & 0x800000FF != key[i]:
                break
            node = node ^ self._offset(unit)
            if unit >> 8 & 1:
                found = i + 1 - at, units[node] & 0x7FFFFFFF
        if found is None:
            return None
        start = found[1]
        return found[0], self.strings[start : self.strings.index(b"\0", start)]

    def _child_base(self, node: int) -> int:
        return node ^ self._offset(self.units[node])

    @staticmethod
    def _offset(unit: int) -> int:
        return unit >> 10 << ((unit & 512) >> 6)


@dataclass
class Model:
    pieces: list[str] = field(default_factory=list)
    scores: list[float] = field(default_factory=list)
    types: list[int] = field(default_factory=list)
    charmap: bytes = b""
    dummy_prefix: bool = True
    squeeze_spaces: bool = True
    escape_spaces: bool = True
    kind: int = 1
    byte_fallback: bool = False
    bos: int = 1
    eos: int = 2
    unk: int = 0


def read_model(blob: bytes) -> Model:
    m = Model()
    for tag, value in _fields(blob):
        if tag == 1:
            piece = dict(_fields(value))
            m.pieces.append(piece.get(1, b"").decode())
            m.scores.append(struct.unpack("<f", piece[2])[0] if 2 in piece else 0.0)
            m.types.append(piece.get(3, NORMAL))
        elif tag == 2:
            spec = dict(_fields(value))
            m.kind, m.byte_fallback = spec.get(3, 1), bool(spec.get(35, 0))
            m.unk, m.bos, m.eos = spec.get(40, 0), spec.get(41, 1), spec.get(42, 2)
        elif tag == 3:
            spec = dict(_fields(value))
            m.charmap = spec.get(2, m.charmap)  # a field that comes twice is merged
            m.dummy_prefix, m.squeeze_spaces, m.escape_spaces = (bool(spec.get(k, was)) for k, was in ((3, m.dummy_prefix), (4, m.squeeze_spaces), (5, m.escape_spaces)))
    return m


class Codec:
    def __init__(self, blob: bytes):
        m = self.model = read_model(blob)
        if m.kind != 2:
            raise ValueError("only pair-merging models are handled")
        self.map = CharMap(m.charmap)
        self.vocab = {p: i for i, (p, t) in enumerate(zip(m.pieces, m.types)) if t in (NORMAL, USER)}
        if USER in m.types or any(MARK in p.lstrip(MARK) for p in self.vocab):
            raise ValueError("pieces that cross a space mark, or user symbols, are not handled")
        self.cost = {p: -m.scores[i] for p, i in self.vocab.items()}
        self.pair = {p: struct.pack("<II", i, len(p)) for p, i in self.vocab.items()}
        self.cut = self._cuts()
        byte_ids = {p: i for i, (p, t) in enumerate(zip(m.pieces, m.types)) if t == BYTE}
        self.byte_id = [byte_ids.get(f"<0x{b:02X}>", m.unk) for b in range(256)]
        self.plain = [b"" if t == CONTROL else bytes([int(p[3:5], 16)]) if t == BYTE else (" ⁇ " if t == UNKNOWN else p.replace(MARK, " ")).encode() for p, t in zip(m.pieces, m.types)]
        self.is_byte = [t == BYTE for t in m.types]
        self.packed: dict[str, bytes] = {}

    # normalisation ---------------------------------------------------------
    def normalise(self, text: str) -> tuple[str, np.ndarray]:
        """Normalised text, and for each of its characters (and its end) the original byte offset."""
        m, raw = self.model, text.encode("utf-8", "replace")
        if not self.map.units and not m.squeeze_spaces:
            s, at = self._unmapped(raw)
        else:
            s, at = self._mapped(raw)
        if m.dummy_prefix and s:
            s, at = " " + s, np.concatenate([at[:1], at])
        return (s.replace(" ", MARK) if m.escape_spaces else s), at

    @staticmethod
    def _unmapped(raw: bytes) -> tuple[str, np.ndarray]:
        """Where no prefix of any text is in the map, each character stands for itself and starts at its first byte."""
        s = raw.decode()
        if len(s) == len(raw):
            return s, np.arange(len(raw) + 1)
        return s, np.append(np.flatnonzero((np.frombuffer(raw, np.uint8) & 0xC0) != 0x80), len(raw))

    def _mapped(self, raw: bytes) -> tuple[str, np.ndarray]:
        squeeze = self.model.squeeze_spaces
        out, at, i = [], [], 0
        while i < len(raw):
            hit = self.map.longest(raw, i)
            if hit:
                n, put = hit[0], hit[1].decode()
            else:
                b = raw[i]
                n = 1 if b < 0x80 else 2 if b < 0xE0 else 3 if b < 0xF0 else 4
                put = raw[i : i + n].decode()
            for c in put:
                if squeeze and c == " " and (not out or out[-1] == " "):
                    continue
                out.append(c)
                at.append(i)
            i += n
        end = len(raw)
        while squeeze and out and out[-1] == " ":
            out.pop()
            end = at.pop()
        return "".join(out), np.array([*at, end], np.int64)

    # encoding --------------------------------------------------------------
    @staticmethod
    def runs(s: str) -> list[str]:
        """Cuts before each mark that follows another character; joined, the runs give s."""
        if not s:
            return []
        parts = s.split(MARK)
        out, lead = ([parts[0]] if parts[0] else []), 0
        for p in parts[1:]:
            lead += 1
            if p:
                out.append(MARK * lead + p)
                lead = 0
        if lead:
            out.append(MARK * lead)
        return out

    def _cuts(self) -> re.Pattern:
        """Parts of a text: space marks, then characters without a place where a letter meets a sign. Characters that some piece joins to a sign, and _, are neither."""
        meet = {c for p in self.vocab for x in re.findall(r"(?=(\w[^\w▁]|[^\w▁]\w))", p) for c in x if re.match(r"\w", c)}
        neither = "".join(map(re.escape, sorted(meet | {"_"})))
        letters, signs = rf"[^\W{neither}]+", r"[^\w▁]+"
        return re.compile(f"▁*(?:{letters}|{signs})?(?:[{neither}]+(?:{letters}|{signs})?)*")

    def parts(self, s: str) -> list[str]:
        """Parts that merge independently; joined, they give s."""
        return self.cut.findall(s)[:-1]  # the last match is the empty one at the end

    def _merge(self, run: str) -> list[str]:
        """Merges the best-scored pair, leftmost first, until no pair is in the vocabulary."""
        if len(run) <= SCANNED:
            return self._merge_scanned(run)
        vocab, scores = self.vocab, self.model.scores
        part = list(run)
        n = len(part)
        left, right = list(range(-1, n - 1)), [*range(1, n), -1]
        heap: list[tuple[float, int, int, str]] = []

        def offer(a: int, b: int) -> None:
            if a >= 0 and b >= 0 and (i := vocab.get(joined := part[a] + part[b])) is not None:
                heapq.heappush(heap, (-scores[i], a, b, joined))

        for a in range(n - 1):
            offer(a, a + 1)
        while heap:
            _, a, b, joined = heapq.heappop(heap)
            if not part[a] or right[a] != b or len(part[a]) + len(part[b]) != len(joined):
                continue
            part[a], part[b] = joined, ""
            right[a] = right[b]
            if right[a] >= 0:
                left[right[a]] = a
            offer(left[a], a)
            offer(a, right[a])
        return [p for p in part if p]

    def _merge_scanned(self, run: str) -> list[str]:
        part, cost = list(run), self.cost
        get, none = cost.get, float("inf")
        pair = list(map(get, map(add, part, part[1:]), repeat(none)))
        while pair:
            least = min(pair)
            if least == none:
                break
            i = pair.index(least)
            joined = part[i] + part.pop(i + 1)
            part[i] = joined
            del pair[i]
            if i:
                pair[i - 1] = get(part[i - 1] + joined, none)
            if i < len(pair):
                pair[i] = get(joined + part[i + 1], none)
        return part

    def _run(self, run: str) -> bytes:
        """Pairs (id, step) of a run: how many of its characters each id moves on. Byte pieces of one character move with the last of them."""
        pieces = self._merge(run)
        try:
            got = b"".join(map(self.pair.__getitem__, pieces))
        except KeyError:
            pairs = array("I")
            for p in pieces:
                i = self.vocab.get(p)
                if i is not None:
                    pairs.extend((i, len(p)))
                else:  # one character outside the vocabulary
                    own = [self.byte_id[b] for b in p.encode()] if self.model.byte_fallback else [self.model.unk]
                    for b in own[:-1]:
                        pairs.extend((b, 0))
                    pairs.extend((own[-1], 1))
            got = pairs.tobytes()
        if len(run) <= 64:
            if len(self.packed) >= REMEMBERED:
                self.packed.clear()
            self.packed[run] = got
        return got

    def encode_aligned(self, text: str | None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """All ids with begin and end as little-endian unsigned 32-bit integers, and the byte spans of those between them."""
        s, at = self.normalise(text or "")
        known, run = self.packed.get, self._run
        pairs = np.frombuffer(b"".join([known(r) or run(r) for r in self.parts(s)]), "<u4")
        ids = np.empty(len(pairs) // 2 + 2, "<u4")
        ids[0], ids[1:-1], ids[-1] = self.model.bos, pairs[::2], self.model.eos
        steps = pairs[1::2].astype(np.int64)
        last = np.cumsum(steps)
        first = last - steps
        return ids, at[first], at[np.maximum(last, first + 1)]

    def encode(self, text: str | None, ends: bool = True) -> list[int]:
        ids = self.encode_aligned(text)[0].tolist()
        return ids if ends else ids[1:-1]

    def encode_spans(self, text: str | None) -> list[tuple[int, int, int]]:
        """(id, start, end) per piece: bytes of the original text; byte pieces of one character share its span."""
        ids, starts, ends = self.encode_aligned(text)
        return list(zip(ids[1:-1].tolist(), starts.tolist(), ends.tolist()))

    # decoding --------------------------------------------------------------
    def decode(self, ids: list[int]) -> str:
        """Joins the pieces' bytes; begin and end ids give nothing, and end a sequence of byte pieces."""
        m = self.model
        ids = ids[bool(ids) and ids[0] == m.bos : len(ids) - (bool(ids) and ids[-1] == m.eos)]
        parts = [[]] if (m.bos in ids or m.eos in ids) else [ids]
        if parts == [[]]:
            for i in ids:
                if i in (m.bos, m.eos):
                    parts.append([])
                else:
                    parts[-1].append(i)
        first = next((p[0] for p in parts if p), None)
        text = "".join(self._text(b"".join(map(self.plain.__getitem__, p))) for p in parts)
        return text[1:] if m.dummy_prefix and first is not None and m.pieces[first].startswith(MARK) else text

    def _text(self, raw: bytes) -> str:
        try:
            return raw.decode()
        except UnicodeDecodeError:
            return self._lenient(raw)

    @staticmethod
    def _lenient(raw: bytes) -> str:
        """Each byte that starts no valid sequence becomes U+FFFD, one for one."""
        out, i = [], 0
        while i < len(raw):
            b = raw[i]
            n = 1 if b < 0x80 else 2 if b < 0xE0 else 3 if b < 0xF0 else 4
            try:
                out.append(raw[i : i + n].decode())
                i += n
            except UnicodeDecodeError:
                out.append("�")
                i += 1
        return "".join(out)


_codecs: dict[str, Codec] = {}


def codec(key: str, blob: bytes) -> Codec:
    if key not in _codecs:
        _codecs[key] = Codec(blob)
    return _codecs[key]


def model_blob(path: str | None = None) -> bytes:
    if path is None:
        from virtab import _tokenizer_assets

        path = _tokenizer_assets.path("piece_bpe_32k.model")
    with open(path, "rb") as f:
        return f.read()


def spans_digest(starts: np.ndarray, ends: np.ndarray) -> str:
    """Lowercase hex SHA-256 of start, end, start, end ... as little-endian unsigned 64-bit integers."""
    return hashlib.sha256(np.stack([starts, ends], axis=1).astype("<u8").tobytes()).hexdigest()


def piece_digests(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", model_path: str | None = None) -> DataFrame:
    """Per document: n_tokens, ids_sha256, decoded_sha256, spans_sha256 (of the byte spans of all pieces). The model (under 1 MB) travels with the task."""
    ship(docs.sparkSession)
    blob = model_blob(model_path)
    if len(blob) > 16 << 20:
        raise ValueError("model files over 16 MB are not sent with tasks")
    key = hashlib.sha256(blob).hexdigest()
    names = ["id", "n_tokens", "ids_sha256", "decoded_sha256", "spans_sha256"]

    def digest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(key, blob)
        try:
            for batch in batches:
                n, found = [], [[], [], []]
                for t in batch.column(1):
                    pieces, starts, ends = c.encode_aligned(t.as_py())
                    n.append(len(pieces))
                    decoded = c.decode(pieces.tolist())
                    for out, d in zip(found, (hashlib.sha256(pieces).hexdigest(), hashlib.sha256(decoded.encode()).hexdigest(), spans_digest(starts, ends))):
                        out.append(d)
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), *(pa.array(x, pa.string()) for x in found)], names=names)
        finally:  # the worker lives on: what it remembers must not
            c.packed.clear()

    kind = docs.schema[id_col].dataType.simpleString()
    rows = docs.selectExpr(f"`{id_col}` as id", f"`{text_col}` as text")
    return rows.mapInArrow(digest, f"id {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string, spans_sha256 string").withColumnRenamed("id", id_col)


def piece_spans(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", model_path: str | None = None) -> DataFrame:
    """Per document: arrays ids, starts, ends, the last two in bytes of the original text."""
    ship(docs.sparkSession)
    blob = model_blob(model_path)
    key = hashlib.sha256(blob).hexdigest()

    def spans(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(key, blob)
        for batch in batches:
            got = []
            for t in batch.column(1):
                pieces, starts, ends = c.encode_aligned(t.as_py())
                got.append((pieces[1:-1], starts, ends))
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array([g[k] for g in got], pa.list_(pa.int64())) for k in range(3))], names=["id", "ids", "starts", "ends"])

    kind = docs.schema[id_col].dataType.simpleString()
    rows = docs.selectExpr(f"`{id_col}` as id", f"`{text_col}` as text")
    return rows.mapInArrow(spans, f"id {kind}, ids array<long>, starts array<long>, ends array<long>").withColumnRenamed("id", id_col)


def op10_sentencepiece(spark, sf_dir: str) -> DataFrame:
    return piece_digests(spark.read.parquet(f"{sf_dir}/documents.parquet"))
