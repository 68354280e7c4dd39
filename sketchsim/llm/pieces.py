"""SentencePiece encoding and decoding with an Aho-Corasick automaton.

All pieces are loaded into one automaton.  A single pass over a text follows its
output links, so each position sees every piece that ends there, and relaxes the
best score of a segmentation up to that position (Viterbi).  For a unigram model the
score is the sum of the piece scores.  A model of merge type orders its pieces by
rank instead; there the same pass only relaxes along a piece that the merges would
really leave next to the one before it, which makes the result equal to the merge
procedure's.  Characters outside the vocabulary become byte pieces.

No piece of the given vocabularies has a mark of white space after another
character, and none mixes letters with other characters, so a text is cut there and
the segmentations of the chunks are remembered: a text costs one look-up per word.
Both properties are read off the vocabulary; where one fails, the cuts are fewer.

Null text counts as empty and has no ids.  Any text comes back unchanged by
decoding, save that models with other normalisers than identity are refused.  Texts are
encoded whole, however long; repeated rows and rows with a null id each; an empty table
gives an empty one.  Own columns named ids, n_tokens or decoded_same are replaced, all
others pass.
"""

from __future__ import annotations

import re
import struct
from array import array
from collections.abc import Iterator
from functools import lru_cache

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import slices

SPACE = "▁"
#: Fixed values of the model format: piece and model types.
NORMAL, UNKNOWN, CONTROL, USER_DEFINED, UNUSED, BYTE = 1, 2, 3, 4, 5, 6
UNIGRAM, MERGES = 1, 2
LETTER = re.compile(r"[^\W\d_]")
#: A character without a piece scores this much less than the worst piece.
UNKNOWN_PENALTY = 10.0
#: Chunks longer than this are not remembered; the memory of a task stays bounded.
MEMO_CHUNKS, MEMO_CHARS, MEMO_PAIRS = 200_000, 48, 500_000


def default_model() -> str:
    from sketchsim import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


def _varint(data: bytes, at: int) -> tuple[int, int]:
    value = shift = 0
    while True:
        byte = data[at]
        at += 1
        value |= (byte & 0x7F) << shift
        shift += 7
        if byte < 0x80:
            return value, at


def _fields(data: bytes) -> Iterator[tuple[int, int | bytes]]:
    at = 0
    while at < len(data):
        key, at = _varint(data, at)
        if key & 7 == 0:
            value, at = _varint(data, at)
        elif key & 7 == 1:
            value, at = data[at : at + 8], at + 8
        elif key & 7 == 5:
            value, at = data[at : at + 4], at + 4
        else:
            size, at = _varint(data, at)
            value, at = data[at : at + size], at + size
        yield key >> 3, value


class PieceModel:
    """Encoder and decoder of one model file, given as bytes (so it can be shipped)."""

    def __init__(self, data: bytes, kind: int | None = None) -> None:
        self.pieces, self.kind, self.prefix = [], UNIGRAM, True
        for field, value in _fields(data):
            if field == 1:
                p = dict(_fields(value))
                self.pieces.append((p.get(1, b"").decode(), struct.unpack("<f", p[2])[0] if 2 in p else 0.0, p.get(3, NORMAL)))
            elif field == 2:
                self.kind = dict(_fields(value)).get(3, UNIGRAM)
            elif field == 3:
                spec = dict(_fields(value))
                if spec.get(1, b"identity") != b"identity" or spec.get(2, b"") or spec.get(4, 1):
                    raise ValueError("only models that leave the text as it is are supported")
                self.prefix = bool(spec.get(3, 1))
        self.kind = kind or self.kind
        self.unknown = next(i for i, p in enumerate(self.pieces) if p[2] == UNKNOWN)
        self.byte_ids = {int(p[0][1:-1], 16): i for i, p in enumerate(self.pieces) if p[2] == BYTE}
        self.ids = {p[0]: i for i, p in enumerate(self.pieces) if p[2] in (NORMAL, USER_DEFINED)}
        self.scores = {p: self.pieces[i][1] for p, i in self.ids.items()}
        self.floor = min(self.scores.values()) - UNKNOWN_PENALTY
        self.crossing = any(SPACE in p.lstrip(SPACE) for p in self.ids)
        self.automaton = ahocorasick.Automaton()
        for piece, i in self.ids.items():
            self.automaton.add_word(piece, (len(piece), i, self.scores[piece]))
        self.automaton.make_automaton()
        self.memo: dict[str, bytes] = {}  # ids as 32-bit integers
        self.known = frozenset(p for p in self.ids if len(p) == 1)
        self.strange = re.compile("([^" + "".join(map(re.escape, sorted(self.known))) + "])")
        kinds = [[bool(LETTER.match(c)) for c in p.lstrip(SPACE)] for p in self.ids]
        if self.crossing:
            self.cut = re.compile("(?s).+")
        elif any(len(set(k)) > 1 for k in kinds):
            self.cut = re.compile(f"{SPACE}*[^{SPACE}]+|{SPACE}+")
        else:  # no piece mixes letters and others: cut between them too
            self.cut = re.compile(rf"{SPACE}*(?:[^\W\d_]+|(?:(?!{SPACE})[\W\d_])+)|{SPACE}+")
        self.pairs: dict[int, bool] = {}

    # -- segmentation -----------------------------------------------------------

    def _merge(self, text: str) -> list[str]:
        """The merge procedure on a short string: best-scored neighbour pair first, leftmost on ties."""
        parts = list(text)
        while len(parts) > 1:
            best, at = None, -1
            for i in range(len(parts) - 1):
                score = self.scores.get(parts[i] + parts[i + 1])
                if score is not None and (best is None or score > best):
                    best, at = score, i
            if at < 0:
                break
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
        return parts

    def _leaves(self, left: int, right: int) -> bool:
        """Whether the merges leave piece `right` whole after piece `left` (-1: at the
        start).  Remembered per pair; the pairs are bounded by MEMO_PAIRS."""
        key = (left << 20) | right if left >= 0 else ~right
        known = self.pairs.get(key)
        if known is None:
            before, piece = self.pieces[left][0] if left >= 0 else "", self.pieces[right][0]
            known = self._merge(before + piece) == [x for x in (before, piece) if x]
            if len(self.pairs) >= MEMO_PAIRS:
                self.pairs.clear()
            self.pairs[key] = known
        return known

    def _segment_merges(self, chunk: str) -> list[int]:
        """The pass for merge models over known characters.  Exactly one piece can end
        the merged form of a prefix, so the first that fits settles its position."""
        n = len(chunk)
        last, back = [-2] * (n + 1), [0] * (n + 1)
        last[0] = -1
        pairs, leaves = self.pairs, self._leaves
        for end, (size, i, _) in self.automaton.iter(chunk):
            end += 1
            if last[end] == -2 and (left := last[end - size]) != -2:
                fits = pairs.get((left << 20) | i if left >= 0 else ~i)
                if leaves(left, i) if fits is None else fits:
                    last[end], back[end] = i, size
        out = []
        while n:
            if not back[n]:
                raise ValueError("no piece of the vocabulary ends here as the merges would leave it")
            out.append(last[n])
            n -= back[n]
        return out[::-1]

    def _segment(self, chunk: str) -> list[str]:
        """One pass over the automaton's matches; back[i] is the length of the last
        piece of the best segmentation of chunk[:i]."""
        n = len(chunk)
        best, back = [None] * (n + 1), [0] * (n + 1)
        best[0] = 0.0
        ends: list[list] = [[] for _ in range(n)]
        for end, out in self.automaton.iter(chunk):
            ends[end].append(out)
        for i in range(1, n + 1):
            top, last = None, 0
            for size, _, score in ends[i - 1]:
                before = best[i - size]
                if before is None:
                    continue
                if top is None or before + score > top:
                    top, last = before + score, size
            if chunk[i - 1] not in self.ids and best[i - 1] is not None and (top is None or best[i - 1] + self.floor > top):
                top, last = best[i - 1] + self.floor, 1
            best[i], back[i] = top, last
        out = []
        while n:
            out.append(chunk[n - back[n] : n])
            n -= back[n]
        return out[::-1]

    def _chunk_ids(self, chunk: str) -> bytes:
        got = self.memo.get(chunk)
        if got is None:
            got = array("i", self._fresh_ids(chunk)).tobytes()
            if len(chunk) <= MEMO_CHARS:
                if len(self.memo) >= MEMO_CHUNKS:
                    self.memo.clear()
                self.memo[chunk] = got
        return got

    def _fresh_ids(self, chunk: str) -> list[int]:
        if self.kind == MERGES and self.known.issuperset(chunk):
            return self._segment_merges(chunk)
        flat: list[int] = []
        if self.kind == MERGES:  # nothing merges across an unknown character
            for part in self.strange.split(chunk):
                if part and self.known.issuperset(part):
                    flat += self._segment_merges(part)
                else:
                    self._spell(part, flat)
            return flat
        for piece in self._segment(chunk):
            i = self.ids.get(piece)
            if i is None:
                self._spell(piece, flat)
            else:
                flat.append(i)
        return flat

    def _spell(self, text: str, flat: list[int]) -> None:
        """Characters outside the vocabulary: their bytes, else one unknown a run."""
        if self.byte_ids:
            flat += [self.byte_ids[b] for b in text.encode("utf-8", "replace")]
        elif text and (not flat or flat[-1] != self.unknown):
            flat.append(self.unknown)

    def encode(self, text: str) -> list[int]:
        return self.encoded(text).tolist()

    def encoded(self, text: str) -> np.ndarray:
        if not text:
            return np.empty(0, np.int32)
        text = ((" " if self.prefix else "") + text).replace(" ", SPACE)
        chunks = self.cut.findall(text)
        got = list(map(self.memo.get, chunks))
        if None in got:
            got = list(map(self._chunk_ids, chunks))
        return np.frombuffer(b"".join(got), np.int32)

    def forget(self) -> None:
        """Drop the chunks that were remembered, so that a worker that goes on holds the
        model and the outcomes of piece pairs only (MEMO_PAIRS at most, some 36 MB)."""
        self.memo.clear()

    def decode(self, ids) -> str:
        """The text of the ids; runs of byte pieces are read as UTF-8."""
        if not hasattr(self, "_bytes"):
            self._bytes = [
                bytes([int(p[1:-1], 16)]) if k == BYTE else b"" if k == CONTROL else b" \xe2\x81\x87 " if k == UNKNOWN else p.replace(SPACE, " ").encode()
                for p, _, k in self.pieces
            ]
        table = self._bytes
        text = b"".join([table[i] for i in ids]).decode("utf-8", "replace")
        return text[1:] if self.prefix and text.startswith(" ") else text


@lru_cache(maxsize=4)
def _loaded(data: bytes, kind: int | None) -> PieceModel:
    """One model per Python worker, built once."""
    return PieceModel(data, kind)


def _encoded(model: PieceModel, col: pa.Array) -> list[pa.Array]:
    """ids, n_tokens and decoded_same of a column of texts."""
    texts = [t or "" for t in col.to_pylist()]
    ids = [model.encoded(t) for t in texts]
    same = [model.decode(x.tolist()) == t for x, t in zip(ids, texts, strict=True)]
    sizes = np.array([len(x) for x in ids], np.int64)
    offsets = np.r_[0, np.cumsum(sizes)].astype(np.int32)
    flat = pa.array(np.concatenate(ids) if ids else np.empty(0, np.int32))
    return [pa.ListArray.from_arrays(pa.array(offsets), flat), pa.array(sizes), pa.array(same, pa.bool_())]


def encode_texts_beside(docs: DataFrame, model_path: str | None = None, kind: int | None = None, text_col: str = "text") -> DataFrame:
    """docs with ids array<int>, n_tokens and decoded_same after its own columns (own
    columns of these names are replaced).

    The model is read on the driver and travels with the plan (about half a megabyte,
    the size of one vocabulary, whatever the input).  decoded_same holds the round
    trip: decoding the ids gives the text, character for character."""
    with open(model_path or default_model(), "rb") as f:
        data = f.read()
    docs = docs.drop("ids", "n_tokens", "decoded_same")
    at = docs.columns.index(text_col)
    kinds = {"ids": "array<int>", "n_tokens": "bigint", "decoded_same": "boolean"}
    schema = docs.withColumns({c: F.lit(None).cast(k) for c, k in kinds.items()}).schema

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = _loaded(data, kind)
        for part in slices(batches):
            yield pa.RecordBatch.from_arrays([*part.columns, *_encoded(model, part.column(at))], names=schema.names)
        model.forget()

    return docs.mapInArrow(run, schema)


def encode_texts(docs: DataFrame, model_path: str | None = None, kind: int | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id_col, ids, n_tokens, decoded_same) of every whole text."""
    part = docs.select(F.col(id_col).cast("long").alias(id_col), F.col(text_col).cast("string").alias("text"))
    return encode_texts_beside(part, model_path, kind).drop("text")


def decode_ids(encoded: DataFrame, model_path: str | None = None, ids_col: str = "ids", out_col: str = "text") -> DataFrame:
    """`encoded` with the decoded text in out_col; null ids count as empty."""
    with open(model_path or default_model(), "rb") as f:
        data = f.read()

    @F.pandas_udf("string")
    def back(ids):
        model = _loaded(data, None)
        return ids.map(lambda x: "" if x is None else model.decode([int(i) for i in x]))

    return encoded.withColumn(out_col, back(F.col(ids_col)))
