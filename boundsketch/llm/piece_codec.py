"""Exact merge-type piece encoding by backtracking, and decoding.

A sequence of pieces is what greedy merging yields if and only if each piece merges to
itself and each two neighbours, merged anew, stay as they are. The encoder therefore walks the text with the longest piece at
each place (all matches from one Aho-Corasick pass), accepts it if it is compatible with the piece before, tries
shorter ones otherwise, steps back when none is left, and marks such places in a bitfield so
that none is tried twice.

Texts are first cut where no piece can span: before each space mark that follows another
character (checked against the vocabulary), around line ends and around characters outside every longer piece.
Each stretch is encoded alone; a bounded memo keeps frequent ones.

Defined cases: null and empty texts encode to begin and end ids only and decode to the
empty text; texts of any length are encoded whole; repeated rows are encoded one by one; other columns pass through untouched.
"""

from __future__ import annotations

import hashlib
import re
import struct
from array import array
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from .common import small_slices

MARK = "▁"
#: Piece types of the model file.
NORMAL, UNKNOWN, CONTROL, USER_DEFINED, UNUSED, BYTE = 1, 2, 3, 4, 5, 6


def _varint(data: bytes, at: int) -> tuple[int, int]:
    value = shift = 0
    while True:
        byte = data[at]
        value |= (byte & 0x7F) << shift
        at, shift = at + 1, shift + 7
        if byte < 0x80:
            return value, at


def _fields(data: bytes) -> Iterator[tuple[int, object]]:
    """(number, value) of a protocol-buffer message; nested messages stay bytes."""
    at = 0
    while at < len(data):
        tag, at = _varint(data, at)
        number, kind = tag >> 3, tag & 7
        if kind == 0:
            value, at = _varint(data, at)
        elif kind == 2:
            size, at = _varint(data, at)
            value, at = data[at : at + size], at + size
        elif kind == 5:
            value, at = struct.unpack_from("<f", data, at)[0], at + 4
        else:
            value, at = data[at : at + 8], at + 8
        yield number, value


class PieceModel:
    """The vocabulary and settings of a merge-type model file."""

    def __init__(self, data: bytes):
        self.pieces: list[tuple[str, float, int]] = []
        trainer: dict[int, object] = {}
        normalizer: dict[int, object] = {}
        for number, value in _fields(data):
            if number == 1:
                piece = dict(_fields(value))
                self.pieces.append((piece[1].decode("utf-8"), piece.get(2, 0.0), piece.get(3, NORMAL)))
            elif number == 2:
                trainer = dict(_fields(value))
            elif number == 3:
                normalizer = dict(_fields(value))
        if trainer.get(3, 1) != 2:
            raise ValueError("only merge-type models are supported")
        if normalizer.get(2) or normalizer.get(4, 1):
            raise ValueError("only models without text normalisation are supported")
        if any(kind in (USER_DEFINED, UNUSED) for _, _, kind in self.pieces):
            raise ValueError("user-defined and unused pieces are not supported")
        self.dummy_prefix, self.byte_fallback = bool(normalizer.get(3, 1)), bool(trainer.get(35, 0))
        self.unknown, self.begin, self.end = trainer.get(40, 0), trainer.get(41, 1), trainer.get(42, 2)
        surface = trainer.get(44)
        self.unknown_surface = surface.decode() if surface else " ⁇ "


class PieceCodec:
    def __init__(self, data: bytes, memo: int = 300_000):
        import ahocorasick

        self.model = m = PieceModel(data)
        self.memo_size = memo
        self.rank = {p: (-score, i) for i, (p, score, kind) in enumerate(m.pieces) if kind == NORMAL}
        self.byte_id = {int(p[3:5], 16): i for i, (p, _, kind) in enumerate(m.pieces) if kind == BYTE}
        whole = [p for p in self.rank if self.merge(p) == [p]]
        self.matcher = ahocorasick.Automaton()
        for p in whole:
            if len(p) > 1:
                self.matcher.add_word(p, (p, len(p) - 1))
        self.matcher.make_automaton()
        known = set(whole)
        #: The next shorter piece that begins a piece.
        self.shorter = {p: next((p[:n] for n in range(len(p) - 1, 0, -1) if p[:n] in known or n == 1), None) for p in whole}
        spanned = {c for p in self.rank if len(p) > 1 for c in p}
        if any(MARK in p.lstrip(MARK) for p in self.rank):
            raise ValueError("pieces that hold a space mark after another character are not supported")
        self.cuts_lines = "\n" not in spanned
        line = "\n" if self.cuts_lines else ""
        self.stretches = re.compile(f" +[^ {line}]*|[^ {line}]+" + "|\n" * self.cuts_lines).findall
        self.pair_fits: dict[tuple[str, str], bool] = {}
        #: Two generations of known stretches; the older one goes when the newer is full.
        self.memo: dict[str, bytes] = {}
        self.older: dict[str, bytes] = {}
        self.surface = ["" if kind in (CONTROL, BYTE) else m.unknown_surface if kind == UNKNOWN else p.replace(MARK, " ") for p, _, kind in m.pieces]
        self.byte_of = {i: b for b, i in self.byte_id.items()}
        self.silent = {i for i, (_, _, kind) in enumerate(m.pieces) if kind == CONTROL}

    def merge(self, text: str) -> list[str]:
        """Greedy merging: of all neighbours that make a piece, the best, the leftmost of equals. For short texts."""
        parts = list(text)
        while len(parts) > 1:
            best, at = min((self.rank.get(parts[k] + parts[k + 1], (float("inf"), 0))[0], k) for k in range(len(parts) - 1))
            if best == float("inf"):
                break
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
        return parts

    def fits(self, left: str, right: str) -> bool:
        """Whether two neighbours, merged anew, stay as they are; remembered."""
        if len(self.pair_fits) >= self.memo_size:
            self.pair_fits.clear()
        known = self.pair_fits[left, right] = self.merge(left + right) == [left, right]
        return known

    def split(self, text: str) -> list[str]:
        """The pieces of a stretch, by backtracking."""
        size = len(text)
        longest = list(text)
        for end, (piece, before) in self.matcher.iter(text):  # ends ascend, so the last for a start is the longest
            longest[end - before] = piece
        failed = bytearray(size // 8 + 1)
        any_failed = False
        taken: list[str] = []
        pair_fits = self.pair_fits
        at, piece, last = 0, longest[0] if size else None, None
        while at < size:
            after = at + len(piece)
            if not (any_failed and failed[after >> 3] >> (after & 7) & 1):
                fits = last is None or pair_fits.get((last, piece))
                if fits is None:
                    fits = self.fits(last, piece)
                if fits:
                    taken.append(piece)
                    at, last = after, piece
                    if at < size:
                        piece = longest[at]
                    continue
            piece = self.shorter.get(piece)
            while piece is None:
                failed[at >> 3] |= 1 << (at & 7)
                any_failed = True
                if not taken:
                    raise ValueError("no compatible sequence of pieces")
                gone = taken.pop()
                at -= len(gone)
                piece = self.shorter.get(gone)
            last = taken[-1] if taken else None
        return taken

    def ids_of(self, stretch: str) -> bytes:
        """The ids of a stretch, four bytes each; packed, so that a memo of many stretches stays small."""
        ids = array("I")
        unknown_before = False
        for piece in self.split(stretch.replace(" ", MARK)):
            known = self.rank.get(piece)
            if known:
                ids.append(known[1])
            elif self.model.byte_fallback:
                ids.extend(self.byte_id[b] for b in piece.encode("utf-8"))
            elif not unknown_before:
                ids.append(self.model.unknown)
            unknown_before = not known
        return ids.tobytes()

    def encode(self, text: str | None) -> array:
        ids = array("I", [self.model.begin])
        if text:
            if MARK in text:  # the mark itself means a space
                text = text.replace(MARK, " ")
            memo, packed = self.memo, bytearray()
            for stretch in self.stretches(" " + text if self.model.dummy_prefix else text):
                part = memo.get(stretch)
                if part is None:
                    part = self.older.get(stretch) or self.ids_of(stretch)
                    if len(stretch) <= 24:
                        if len(memo) >= self.memo_size:
                            self.older, self.memo = memo, {}
                            memo = self.memo
                        memo[stretch] = part
                packed += part
            ids.frombytes(packed)
        ids.append(self.model.end)
        return ids

    def decode(self, ids) -> str:
        surface, byte_of = self.surface, self.byte_of
        parts: list[str] = []
        held = bytearray()
        started = not self.model.dummy_prefix
        for i in ids:
            byte = byte_of.get(i)
            if byte is not None:
                held.append(byte)
                started = True
                continue
            if held:
                parts.append(text_of_bytes(held))
                held.clear()
            if i in self.silent:
                continue
            piece = surface[i]
            if not started:
                started = True
                if piece[:1] == " " and i != self.model.unknown:
                    piece = piece[1:]
            parts.append(piece)
        if held:
            parts.append(text_of_bytes(held))
        return "".join(parts)


def text_of_bytes(data: bytes) -> str:
    """UTF-8 with one replacement character for each byte that is in no valid character."""
    try:
        return data.decode("utf-8")
    except UnicodeDecodeError:
        out, at = [], 0
        while at < len(data):
            for size in (1, 2, 3, 4):
                try:
                    out.append(bytes(data[at : at + size]).decode("utf-8"))
                    at += size
                    break
                except UnicodeDecodeError:
                    continue
            else:
                out.append("�")
                at += 1
        return "".join(out)


_CODECS: dict[bytes, PieceCodec] = {}


def codec_of(data: bytes) -> PieceCodec:
    """The codec of a model, kept between the tasks of a worker process."""
    name = hashlib.sha256(data).digest()
    if name not in _CODECS:
        _CODECS.clear()
        _CODECS[name] = PieceCodec(data)
    return _CODECS[name]


def encode_decode(df: DataFrame, model_path: str, text: str = "text", keep_ids: bool = True, dropped: tuple[str, ...] = ()) -> DataFrame:
    """``df`` without ``dropped``, plus n_tokens, ids_sha256, decoded_sha256 and, if wanted, token_ids. Map-only.

    The model file is read on the driver and broadcast (its size is the tokenizer's, not the data's).
    """
    with open(model_path, "rb") as file:
        data = df.sparkSession.sparkContext.broadcast(file.read())
    made = [T.StructField("n_tokens", T.LongType()), T.StructField("ids_sha256", T.StringType()), T.StructField("decoded_sha256", T.StringType())]
    if keep_ids:
        made.append(T.StructField("token_ids", T.ArrayType(T.IntegerType())))
    fields = [f for f in df.schema if f.name not in dropped and f.name not in {x.name for x in made}]
    kept = [f.name for f in fields]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = codec_of(data.value)
        for batch in small_slices(batches):
            column = dict(zip(batch.schema.names, batch.columns, strict=True))
            counts, ids_digests, text_digests, all_ids = [], [], [], []
            for body in column[text].to_pylist():
                ids = codec.encode(body)
                counts.append(len(ids))
                ids_digests.append(hashlib.sha256(ids.tobytes()).hexdigest())
                text_digests.append(hashlib.sha256(codec.decode(ids).encode("utf-8", "replace")).hexdigest())
                if keep_ids:
                    all_ids.append(pa.array(memoryview(ids).cast("B").cast("i"), pa.int32()))
            arrays = [column[n] for n in kept] + [pa.array(counts, pa.int64()), pa.array(ids_digests, pa.string()), pa.array(text_digests, pa.string())]
            if keep_ids:
                ends = [0]
                for n in counts:
                    ends.append(ends[-1] + n)
                arrays.append(pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.concat_arrays(all_ids) if all_ids else pa.array([], pa.int32())))
            yield pa.RecordBatch.from_arrays(arrays, names=kept + [x.name for x in made])

    return df.mapInArrow(run, T.StructType(fields + made))
