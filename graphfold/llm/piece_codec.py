"""SentencePiece encoding and decoding that keeps offsets.

Normalisation replaces the longest prefix that the model's compiled character map knows, as often as there is text
left, and records for every normalised byte the source bytes it came from; pieces are projected through that record to
byte spans of the original text: a byte piece to its own byte, a replacement to the whole prefix that it replaces. Ids come from the library itself. A model whose pieces hold the space mark only at
their start never merges across one, so words are encoded once and remembered; texts where that does not hold to the
letter (runs of spaces, the mark itself, spaces at an end) are encoded whole. Under an empty map each character stands
for itself, and the record is made for all bytes at once. encode() gives the rows, digest() hashes of the same rows.
"""

from __future__ import annotations

import hashlib
import struct
from collections.abc import Iterator
from functools import cache
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from graphfold.llm.tokenizers import model_path

MARK = "▁"
#: Words that a worker remembers; beyond that it starts anew.
REMEMBERED = 400_000
#: Characters of texts whose words are learnt together.
TOGETHER = 1 << 20


def _fields(b: bytes) -> Iterator[tuple[int, int, bytes | int]]:
    """Fields of a serialized protocol buffer: number, wire type, value."""
    i = 0

    def varint() -> int:
        nonlocal i
        v = s = 0
        while True:
            c = b[i]
            i += 1
            v |= (c & 127) << s
            if c < 128:
                return v
            s += 7

    while i < len(b):
        key = varint()
        kind = key & 7
        if kind == 0:
            yield key >> 3, kind, varint()
        else:
            n = varint() if kind == 2 else {1: 8, 5: 4}[kind]
            yield key >> 3, kind, b[i : i + n]
            i += n


class CharacterMap:
    """The compiled map of a model: a double-array trie of byte prefixes whose values are offsets of replacements."""

    def __init__(self, blob: bytes):
        if blob:
            n = struct.unpack_from("<I", blob)[0]
            self.units = struct.unpack_from(f"<{n // 4}I", blob, 4)
            self.text = blob[4 + n :]
        else:
            self.units, self.text = (), b""

    def longest(self, raw: bytes, at: int) -> tuple[int, bytes] | None:
        """Length and replacement of the longest known prefix of raw[at:]."""
        if not self.units:
            return None
        u, node, found = self.units, 0, None
        offset = lambda x: (x >> 10) << ((x & (1 << 9)) >> 6)
        node ^= offset(u[0])
        for k in range(at, len(raw)):
            node ^= raw[k]
            if node >= len(u) or (u[node] & 0x800000FF) != raw[k]:
                break
            leaf, node = (u[node] >> 8) & 1, node ^ offset(u[node])
            if leaf:
                start = u[node] & 0x7FFFFFFF
                found = k + 1 - at, self.text[start : self.text.index(b"\0", start)]
        return found


class Codec:
    def __init__(self, path: str):
        import sentencepiece

        self.sp = sentencepiece.SentencePieceProcessor(model_file=path)
        model = self.sp.serialized_model_proto()
        spec = {k: v for k, _, v in _fields(next((v for k, _, v in _fields(model) if k == 3), b""))}
        self.map = CharacterMap(spec.get(2, b""))
        self.dummy, self.squeeze, self.escape = (bool(spec.get(k, 1)) for k in (3, 4, 5))
        self.pieces = pieces = [self.sp.id_to_piece(i) for i in range(self.sp.get_piece_size())]
        self.by_word = self.dummy and not self.squeeze and self.escape and not self.map.units and not any(MARK in p.lstrip(MARK) for p in pieces)
        self.end = self.sp.eos_id()
        self.known: dict[str, list[int]] = {}
        self.known_text: dict[str, str] = {}
        self.number = [str(i) for i in range(len(pieces))]
        self.plain = not self.map.units and not self.squeeze
        self.length = np.array([1 if self.sp.is_byte(i) else len(p.encode()) for i, p in enumerate(pieces)], np.int64)

    def ids(self, text: str | None) -> list[int]:
        return self.sp.encode(text or "") + [self.end]

    def _apart(self, text: str) -> bool:
        """Whether a text can be encoded word by word."""
        return self.by_word and bool(text) and MARK not in text and "  " not in text and text[0] != " " and text[-1] != " "

    def learn(self, texts: list[str]) -> None:
        """Encodes the words of texts that are not known yet, in one call."""
        lack = set(chain.from_iterable(t.split(" ") for t in texts if self._apart(t))).difference(self.known)
        if len(self.known) + len(lack) > REMEMBERED:
            self.known.clear()
            self.known_text.clear()
            lack = set(chain.from_iterable(t.split(" ") for t in texts if self._apart(t)))
        if lack:
            words = list(lack)
            ids = self.sp.encode(words, num_threads=1)
            self.known.update(zip(words, ids, strict=True))
            number = self.number
            self.known_text.update((w, " ".join([number[k] for k in i])) for w, i in zip(words, ids, strict=True))

    def coded(self, text: str) -> tuple[list[int], str]:
        """The ids with the end id, and the same as text. Words that are not known are learnt."""
        if not self._apart(text):
            ids = self.ids(text)
            return ids, " ".join(map(str, ids))
        words = text.split(" ")
        try:
            ids = list(chain.from_iterable(map(self.known.__getitem__, words)))
        except KeyError:
            self.learn([text])
            ids = list(chain.from_iterable(map(self.known.__getitem__, words)))
        ids.append(self.end)
        return ids, " ".join(map(self.known_text.__getitem__, words)) + f" {self.end}"

    def normalized(self, text: str) -> tuple[bytes, list[tuple[int, int]]]:
        """The text as the model sees it, and for each of its bytes the source bytes (start, end) that it stands for.

        A byte that the map leaves alone stands for itself, all bytes of a replacement for the whole prefix that it
        replaces, the bytes of a space mark for the space, and those of the dummy prefix for nothing at 0."""
        raw, out, came = text.encode("utf-8", "surrogatepass"), bytearray(), []
        mark = MARK.encode() if self.escape else b" "

        def put(b: bytes, spans: list[tuple[int, int]]) -> None:
            for c, at in zip(b, spans, strict=True):
                piece = mark if c == 32 else bytes((c,))
                out.extend(piece)
                came.extend([at] * len(piece))

        i, spaced = 0, self.squeeze
        if self.dummy and raw:
            put(b" ", [(0, 0)])
        while i < len(raw):
            hit = self.map.longest(raw, i)
            if hit:
                n, b = hit
                at = [(i, i + n)] * len(b)
            else:
                n = 1 if raw[i] < 0x80 else 2 if raw[i] < 0xE0 else 3 if raw[i] < 0xF0 else 4
                b, at = raw[i : i + n], [(i + k, i + k + 1) for k in range(n)]
            if self.squeeze:  # runs of spaces count once, those at the start not at all
                own = [k for k, c in enumerate(b) if c != 32 or not (spaced if k == 0 else b[k - 1] == 32)]
                spaced = b.endswith(b" ") if b else spaced
                b, at = bytes(b[k] for k in own), [at[k] for k in own]
            put(b, at)
            i += n
        while self.squeeze and out.endswith(mark):
            del out[-len(mark) :], came[-len(mark) :]
        return bytes(out), came

    def sources(self, text: str) -> tuple[np.ndarray, np.ndarray]:
        """normalized()'s record of source bytes, as arrays of starts and ends."""
        if not self.plain or not text:
            came = np.array(self.normalized(text)[1], np.int64).reshape(-1, 2)
            return came[:, 0], came[:, 1]
        raw = np.frombuffer(text.encode("utf-8", "surrogatepass"), np.uint8)
        mark = len(MARK.encode()) if self.escape else 1
        at = np.repeat(np.arange(len(raw)), np.where(raw == 32, mark, 1))
        return np.concatenate([np.zeros(mark * self.dummy, np.int64), at]), np.concatenate([np.zeros(mark * self.dummy, np.int64), at + 1])

    def _spans(self, text: str, ids: list[int]) -> np.ndarray:
        """(start, end) of every piece in bytes of the text."""
        own = np.array(ids, np.int64)
        long = self.length[own]
        if (own == self.sp.unk_id()).any():  # an unknown piece is a run of the normalised text up to the next known one
            norm, at = self.normalized(text)[0], 0
            for k, i in enumerate(ids):
                if self.sp.is_unknown(i):
                    after = next((j for j in ids[k + 1 :] if not self.sp.is_unknown(j)), None)
                    end = norm.find(self.pieces[after].encode(), at + 1) if after is not None and not self.sp.is_byte(after) else len(norm)
                    one = len(norm[at:].decode("utf-8", "replace")[0].encode())
                    long[k] = one if k + 1 < len(ids) and self.sp.is_unknown(ids[k + 1]) else max(one, (len(norm) if end < 0 else end) - at)
                at += int(long[k])
        start, end = self.sources(text)
        stop = np.cumsum(long)
        return np.stack([start[stop - long], end[stop - 1]], axis=1)

    def spans(self, text: str | None) -> list[tuple[int, str, int, int]]:
        """(id, piece, start, end) of every piece, in bytes of the original text."""
        if not text:
            return []
        ids = self.sp.encode(text)
        return [(i, self.pieces[i], *at) for i, at in zip(ids, self._spans(text, ids).tolist(), strict=True)]

    def row(self, text: str) -> tuple[list[int], str, np.ndarray]:
        """The ids with the end id, the same as text, and (start, end) of every piece in bytes of the text."""
        ids, s = self.coded(text)
        return ids, s, self._spans(text, ids[:-1]) if text else np.zeros((0, 2), np.int64)


@cache
def codec(path: str) -> Codec:
    return Codec(path)


def _rows(c: Codec, texts: pa.Array) -> Iterator[tuple[list[int], str, np.ndarray]]:
    """row() of every text, null as empty; words of neighbouring texts are learnt together."""
    held, size = [], 0
    for k, t in enumerate(texts):
        held.append(t.as_py() or "")
        size += len(held[-1])
        if size > TOGETHER or k + 1 == len(texts):
            c.learn(held)
            yield from map(c.row, held)
            held, size = [], 0


def _hex(s: str) -> str:
    return hashlib.sha256(s.encode("utf-8", "surrogatepass")).hexdigest()


class _Digest:
    def __init__(self, path: str):
        self.path = path

    def __call__(self, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(self.path)
        for b in batches:
            n, ids, back, spans = [], [], [], []
            for own, s, at in _rows(c, b.column(1)):
                n.append(len(own))
                ids.append(_hex(s))
                back.append(_hex(c.sp.decode(own)))
                spans.append(hashlib.sha256(at.astype("<i4").tobytes()).hexdigest())
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n, pa.int64()), pa.array(ids), pa.array(back), pa.array(spans)], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256", "spans_sha256"])


class _Encode:
    def __init__(self, path: str):
        self.path = path

    def __call__(self, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(self.path)
        kind = pa.list_(pa.struct([("id", pa.int32()), ("piece", pa.string()), ("start", pa.int32()), ("end", pa.int32())]))
        for b in batches:
            rows = list(_rows(c, b.column(1)))
            spans = [[dict(id=i, piece=c.pieces[i], start=x, end=y) for i, (x, y) in zip(ids, at.tolist(), strict=False)] for ids, _, at in rows]
            ids = [r[0] for r in rows]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(ids, pa.list_(pa.int32())), pa.array(spans, kind), pa.array([c.sp.decode(i) for i in ids])], names=["doc_id", "ids", "spans", "decoded"])


def encode(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, ids (with the end id), spans (id, piece, start and end byte in the text), decoded for every row of docs.

    Null texts are as empty ones: the end id alone, no spans, an empty decoded text. Every row is encoded by itself."""
    kind = "doc_id long, ids array<int>, spans array<struct<id:int,piece:string,start:int,end:int>>, decoded string"
    return docs.select("doc_id", "text").mapInArrow(_Encode(path or model_path()), kind)


def digest(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256, spans_sha256: encode()'s row of every whole text, as hashes.

    spans_sha256 is over start and end of each piece in turn, as 32-bit little-endian numbers."""
    return docs.select("doc_id", "text").mapInArrow(_Digest(path or model_path()), "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string, spans_sha256 string")
