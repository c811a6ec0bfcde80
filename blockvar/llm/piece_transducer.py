"""SentencePiece encoding and decoding as a weighted finite-state transducer.

The model file, which is read here field by field, compiles to three machines. The normaliser rewrites the longest
prefix that one of its rules spells, drops repeated spaces if the model says so, maps a space to the space mark and puts
one in front. The lexicon is a trie of the pieces whose leaves give ids; a character that no piece spells takes its bytes instead, at a
weight above any path of pieces. For merge (BPE) models a third machine has a state per piece and an arc from piece a
to piece b if merging the characters of ab gives back exactly a and b; a sequence is what merging would give exactly if
each neighbouring pair has an arc, so forbidden pairs weigh infinity and the one path of finite weight is the encoding.
For unigram models arcs weigh minus the log probability. Both take the shortest path in the tropical semiring over the
composition with each stretch of input, left to right.

No piece spells a space mark after another character, nor a line end, so no path crosses such a place and stretches
between them are composed once and remembered (the last ``KEPT`` or more new stretches; frequent ones stay).

Defined cases: a null text is empty and has no ids; an empty table gives an empty result; rows are independent, so
repeated rows and ids give equal results; columns other than those named are ignored.
"""

from __future__ import annotations

import hashlib
import re
import struct
import zlib
from collections.abc import Iterable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockvar.llm.common import freeing, id_in, id_out, utf8

MARK = "▁"
KEPT = 500_000
#: Arcs between pieces that a worker remembers at most.
ARCS_KEPT = 1_000_000
BYTE = re.compile(r"<0x([0-9A-F]{2})>$")


def wire_fields(raw: bytes) -> Iterator[tuple[int, int | bytes]]:
    """Numbers and values of the fields of a protocol-buffer message; fixed-width values as bytes."""
    at = 0

    def number() -> int:
        nonlocal at
        value = shift = 0
        while True:
            byte = raw[at]
            at += 1
            value |= (byte & 127) << shift
            shift += 7
            if byte < 128:
                return value

    while at < len(raw):
        tag = number()
        kind = tag & 7
        if kind == 0:
            yield tag >> 3, number()
            continue
        size = number() if kind == 2 else {1: 8, 5: 4}[kind]
        yield tag >> 3, raw[at : at + size]
        at += size


class Normaliser:
    """The first machine. ``rules`` is a double-array trie over UTF-8 whose leaves point into ``targets``, strings that end in 0."""

    def __init__(self, spec: bytes = b""):
        # field numbers of a normaliser's message, and their defaults
        found = {2: b"", 3: 1, 4: 1, 5: 1} | dict(wire_fields(spec))
        rules, self.prefix, self.squeeze, self.escape = found[2], bool(found[3]), bool(found[4]), bool(found[5])
        size = struct.unpack_from("<I", rules)[0] if rules else 0
        self.units = np.frombuffer(rules, "<u4", size // 4, 4).tolist() if size else []
        self.targets = rules[4 + size :]
        self.rewritten: dict[int, str] = {}

    @staticmethod
    def child(unit: int) -> int:
        """Distance of a unit's children."""
        return (unit >> 10) << ((unit & 512) >> 6)

    def longest(self, raw: bytes, at: int) -> tuple[int, int]:
        """Bytes of the longest rule that ``raw`` spells from ``at`` on, and its target; (0, 0) if there is none."""
        units, best = self.units, (0, 0)
        place = self.child(units[0])
        for i in range(at, len(raw)):
            place ^= raw[i]
            if place >= len(units) or units[place] & 0x800000FF != raw[i]:
                break
            unit = units[place]
            place ^= self.child(unit)
            if unit >> 8 & 1:
                best = (i + 1 - at, units[place] & 0x7FFFFFFF)
        return best

    def target(self, place: int) -> str:
        if place not in self.rewritten:
            self.rewritten[place] = self.targets[place : self.targets.index(b"\0", place)].decode()
        return self.rewritten[place]

    def rewrite(self, text: str) -> str:
        if not self.units:
            return text
        raw, out, at = text.encode("utf-8", "replace"), [], 0
        while at < len(raw):
            size, place = self.longest(raw, at)
            if size:
                out.append(self.target(place))
            else:
                size = 1 if raw[at] < 0x80 else 2 if raw[at] < 0xE0 else 3 if raw[at] < 0xF0 else 4
                out.append(raw[at : at + size].decode("utf-8", "replace"))
            at += size
        return "".join(out)

    def __call__(self, text: str) -> str:
        text = self.rewrite(text)
        if self.squeeze:
            text = re.sub(" +", " ", text).strip(" ")
        if not text:
            return ""
        text = " " + text if self.prefix else text
        return text.replace(" ", MARK) if self.escape else text


class PieceTransducer:
    """The compiled machines of one model."""

    def __init__(self, pieces: list[str], scores: list[float], kinds: list[str], merges: bool, normaliser: Normaliser | None = None):
        """``kinds``: normal, byte, unknown, control or unused for each id. Without a normaliser spaces are kept and one is put in front."""
        self.normaliser = normaliser or Normaliser(b"\x20\x00")
        self.pieces, self.scores, self.merges = pieces, scores, merges
        self.ids = {p: i for i, (p, k) in enumerate(zip(pieces, kinds, strict=True)) if k == "normal"}
        self.byte_ids = {int(BYTE.match(p)[1], 16): i for i, (p, k) in enumerate(zip(pieces, kinds, strict=True)) if k == "byte"}
        self.unknown = next((i for i, k in enumerate(kinds) if k == "unknown"), 0)
        self.trie: dict = {}
        for p, i in self.ids.items():
            node = self.trie
            for c in p:
                node = node.setdefault(c, {})
            node[""] = i
        # what decoding writes for each id
        self.spelled = [bytes([int(BYTE.match(p)[1], 16)]) if k == "byte" else b"" if k in ("control", "unused") else b" \xe2\x81\x87 " if k == "unknown" else p.replace(MARK, " ").encode() for p, k in zip(pieces, kinds, strict=True)]
        inner = any(MARK in p.lstrip(MARK) for p in self.ids)
        line = any("\n" in p for p in self.ids)
        self.stretch = re.compile(r"\A.*\Z" if inner else f"{MARK}*[^{MARK}]+|{MARK}+" if line else f"\n|{MARK}*[^{MARK}\n]+|{MARK}+", re.S)
        self.arcs: dict[int, bool] = {}
        self.paths: dict[str, tuple[int, ...]] = {}
        self.older: dict[str, tuple[int, ...]] = {}

    def merged(self, text: str) -> list[str]:
        """Characters merged by the best-scored pair, leftmost first, until none is a piece."""
        parts = list(text)
        while len(parts) > 1:
            best, at = None, -1
            for i in range(len(parts) - 1):
                got = self.ids.get(parts[i] + parts[i + 1])
                if got is not None and (best is None or self.scores[got] > best):
                    best, at = self.scores[got], i
            if best is None:
                break
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
        return parts

    def arc(self, a: int, b: int) -> bool:
        """Whether piece b may follow piece a (a = -1: at the start, or after bytes)."""
        key = (a + 1) * len(self.pieces) + b
        known = self.arcs.get(key)
        if known is None:
            if len(self.arcs) >= ARCS_KEPT:
                self.arcs.clear()
            pair = [self.pieces[b]] if a < 0 else [self.pieces[a], self.pieces[b]]
            known = self.arcs[key] = self.merged("".join(pair)) == pair
        return known

    def shortest(self, text: str) -> tuple[int, ...]:
        """Ids on the shortest path of the composition with ``text``."""
        n, trie, arcs, size = len(text), self.trie, self.arcs, len(self.pieces)
        best: list[tuple[float, int, int] | None] = [None] * (n + 1)  # weight, last piece (-1: bytes), where it starts
        best[0] = (0.0, -1, 0)
        for i in range(n):
            if best[i] is None:
                continue
            weight, last, _ = best[i]
            node, j, spelled = trie, i, False
            base = (last + 1) * size
            while j < n:
                node = node.get(text[j])
                if node is None:
                    break
                j += 1
                b = node.get("")
                if b is None:
                    continue
                spelled |= j == i + 1
                if self.merges:
                    if best[j] is None:
                        known = arcs.get(base + b)
                        if known if known is not None else self.arc(last, b):
                            best[j] = (0.0, b, i)
                elif best[j] is None or weight - self.scores[b] < best[j][0]:
                    best[j] = (weight - self.scores[b], b, i)
            if not spelled:
                far = weight + (0.0 if self.merges else 10.0 - min(self.scores))
                if best[i + 1] is None or far < best[i + 1][0]:
                    best[i + 1] = (far, -1, i)
        out: list[int] = []
        j = n
        while j:
            _, b, i = best[j]
            out += [b] if b >= 0 else self.byte_path(text[i:j])[::-1]
            j = i
        return tuple(out[::-1])

    def byte_path(self, text: str) -> list[int]:
        if not self.byte_ids:
            return [self.unknown]
        return [self.byte_ids[b] for b in text.encode("utf-8", "surrogatepass")]

    def encode(self, text: str) -> list[int]:
        if not text:
            return []
        paths, out = self.paths, []
        for s in self.stretch.findall(self.normaliser(text)):
            path = paths.get(s)
            if path is None:
                path = self.older.get(s)
                if path is None:
                    path = self.shortest(s)
                if len(s) < 64:
                    if len(paths) >= KEPT:
                        self.older = paths
                        paths = self.paths = {}
                    paths[s] = path
            out.extend(path)
        return out

    def decode(self, ids: Iterable[int]) -> str:
        raw = b"".join(map(self.spelled.__getitem__, ids))
        return (raw[1:] if raw[:1] == b" " and self.normaliser.prefix else raw).decode("utf-8", "replace")


def default_model() -> str:
    from blockvar import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


_compiled: dict[str, PieceTransducer] = {}


def compile_model(path: str) -> PieceTransducer:
    """The transducer of a model file, once per worker."""
    if path not in _compiled:
        with open(path, "rb") as file:
            raw = file.read()
        pieces, scores, kinds, merges, spec = [], [], [], False, b""
        for field, value in wire_fields(raw):
            if field == 1:  # a piece: its text, its score, its kind
                one = {2: b"\0\0\0\0", 3: 1} | dict(wire_fields(value))
                pieces.append(one[1].decode())
                scores.append(struct.unpack("<f", one[2])[0])
                kinds.append({2: "unknown", 3: "control", 5: "unused", 6: "byte"}.get(one[3], "normal"))
            elif field == 2:  # how it was trained: kind 2 merges pairs, kind 1 is a unigram model
                merges = dict(wire_fields(value)).get(3, 1) == 2
            elif field == 3:
                spec = value
        _compiled[path] = PieceTransducer(pieces, scores, kinds, merges, Normaliser(spec))
    return _compiled[path]


def encode_pieces(docs: DataFrame, model: str | None = None, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """doc_id, ids."""
    path = model or default_model()

    def run(frames: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        machine = compile_model(path)
        for frame in frames:
            yield pd.DataFrame({"doc_id": frame["i"], "ids": [machine.encode(utf8(t).decode("utf-8", "replace")) for t in frame["t"]]})

    return id_out(docs.select(id_in(doc_id).alias("i"), F.col(f"`{text}`").alias("t")).mapInPandas(freeing(run), "doc_id long, ids array<int>"), "doc_id")


def decode_pieces(encoded: DataFrame, model: str | None = None) -> DataFrame:
    """doc_id, text."""
    path = model or default_model()

    def run(frames: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        machine = compile_model(path)
        for frame in frames:
            yield pd.DataFrame({"doc_id": frame["doc_id"], "text": [machine.decode(ids) for ids in frame["ids"]]})

    return id_out(encoded.select(id_in("doc_id").alias("doc_id"), "ids").mapInPandas(freeing(run), "doc_id long, text string"), "doc_id")


def piece_table(docs: DataFrame, model: str | None = None) -> DataFrame:
    """doc_id, n_ids, n_bytes_ids (ids of single bytes), ids_crc32 (ids as little-endian 32-bit words), decoded_sha256, round_trip."""
    path = model or default_model()

    def run(frames: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        machine = compile_model(path)
        as_bytes = np.zeros(len(machine.pieces), bool)
        as_bytes[list(machine.byte_ids.values())] = True
        for frame in frames:
            rows = []
            for i, t in zip(frame["doc_id"], frame["text"], strict=True):
                text = utf8(t).decode("utf-8", "replace")
                ids = machine.encode(text)
                decoded, packed = machine.decode(ids), np.array(ids, "<u4")
                rows.append((i, len(ids), int(as_bytes[packed].sum()), zlib.crc32(packed.tobytes()), hashlib.sha256(decoded.encode()).hexdigest(), decoded == text))
            yield pd.DataFrame(rows, columns=["doc_id", "n_ids", "n_byte_ids", "ids_crc32", "decoded_sha256", "round_trip"])

    return id_out(docs.select(id_in("doc_id").alias("doc_id"), "text").mapInPandas(freeing(run), "doc_id long, n_ids long, n_byte_ids long, ids_crc32 long, decoded_sha256 string, round_trip boolean"), "doc_id")
