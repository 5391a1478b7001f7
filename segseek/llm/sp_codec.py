"""SentencePiece encoding with byte offsets, and decoding.

The model's own normaliser is rebuilt here: its compiled character map (a double-array trie and replacement strings) is
matched by longest prefix, and every normalised byte records the original byte it came from. The library segments the
text; piece lengths then project each piece to the span of original bytes that it stands for. A dummy prefix stands for
no bytes, so the spans of a text's pieces tile it.

Defined results: a null text is the empty text, which has the end id alone; control ids have empty spans; bytes that
the character map removes belong to the piece before them (at the start, to the first); texts of any length are encoded
whole; rows that repeat are encoded each; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from segseek.llm.common import small_batches, text_of

SPACE = "▁".encode()


class CharacterMap:
    """Longest-prefix replacement through a compiled map: trie size, trie units, then strings that end in NUL."""

    def __init__(self, blob: bytes) -> None:
        self.units: tuple[int, ...] = ()
        if blob:
            (size,) = struct.unpack("<I", blob[:4])
            self.units = struct.unpack(f"<{size // 4}I", blob[4 : 4 + size])
            self.strings = blob[4 + size :]

    def longest(self, data: bytes, at: int) -> tuple[int, bytes] | None:
        """(number of bytes, replacement) of the longest key at a place."""
        found, units = None, self.units
        node = self.jump(units[0])
        for n, byte in enumerate(data[at:], 1):
            node ^= byte
            unit = units[node]
            if unit & 0x800000FF != byte:
                break
            node ^= self.jump(unit)
            if unit >> 8 & 1:
                value = units[node] & 0x7FFFFFFF
                found = n, self.strings[value : self.strings.index(b"\0", value)]
        return found

    @staticmethod
    def jump(unit: int) -> int:
        return (unit >> 10) << ((unit & 0x200) >> 6)

    def apply(self, data: bytes) -> tuple[bytes, np.ndarray]:
        """The replaced bytes and, for each and for the end, the original byte it starts at."""
        if not self.units:
            return data, np.arange(len(data) + 1)
        out, origin, at = bytearray(), [], 0
        while at < len(data):
            n, new = self.longest(data, at) or (0, b"")
            if not n:
                n = 1 if data[at] < 0x80 else 2 if data[at] < 0xE0 else 3 if data[at] < 0xF0 else 4
                new = data[at : at + n]
                origin += range(at, at + n)
            else:
                origin += [at] * len(new)
            out += new
            at += n
        return bytes(out), np.array([*origin, len(data)])


class Codec:
    """A model: ids with spans, and texts."""

    def __init__(self, path: str) -> None:
        import sentencepiece as spm
        from sentencepiece import sentencepiece_model_pb2 as pb

        self.model = spm.SentencePieceProcessor(model_file=path)
        proto = pb.ModelProto()
        proto.ParseFromString(self.model.serialized_model_proto())
        self.rules = proto.normalizer_spec
        self.suffix = proto.trainer_spec.treat_whitespace_as_suffix
        self.map = CharacterMap(self.rules.precompiled_charsmap)
        kinds = pb.ModelProto.SentencePiece
        length = {kinds.CONTROL: 0, kinds.UNKNOWN: -1, kinds.BYTE: 1}
        self.lengths = np.array([length.get(p.type, len(p.piece.encode())) for p in proto.pieces])
        self.end = self.model.eos_id()
        self.names = [str(i) for i in range(len(self.lengths))]

    def normalised(self, text: str) -> tuple[bytes, np.ndarray]:
        """The bytes that the library segments, and for each and the end the original byte it starts at."""
        data, origin = self.map.apply(text.encode())
        b = np.frombuffer(data, np.uint8)
        if self.rules.remove_extra_whitespaces and len(b):
            blank = b == 32
            keep = ~(blank & np.concatenate([[True], blank[:-1]]))
            while keep.any() and blank[last := np.flatnonzero(keep)[-1]]:
                keep[last] = False
            b, origin = b[keep], np.append(origin[:-1][keep], origin[-1])
        if not len(b):
            return b"", np.array([len(text.encode())])
        dummy = self.rules.add_dummy_prefix
        if self.rules.escape_whitespaces:
            width = np.where(b == 32, 3, 1)
            start = np.repeat(origin[:-1], width)
            data = b.tobytes().replace(b" ", SPACE)
        else:
            start, data = origin[:-1], b.tobytes()
        gap = SPACE if self.rules.escape_whitespaces else b" "
        if dummy and self.suffix:
            return data + gap, np.concatenate([start, np.full(len(gap) + 1, origin[-1])])
        if dummy:
            return gap + data, np.concatenate([np.full(len(gap), start[0]), start, origin[-1:]])
        return data, np.append(start, origin[-1])

    def encode(self, text: str, end: bool = True) -> list[int]:
        return self.model.encode(text, add_eos=end)

    def spans(self, text: str, ids: list[int]) -> tuple[np.ndarray, np.ndarray]:
        """The original bytes [start, end) that each id stands for."""
        data, origin = self.normalised(text)
        n = self.lengths[np.array(ids, np.int64)] if ids else np.empty(0, np.int64)
        if (n < 0).any():  # an unknown piece takes what its neighbours leave
            if (n < 0).sum() > 1:
                return self.library_spans(text, ids)
            n = np.where(n < 0, len(data) - n[n >= 0].sum(), n)
        at = np.concatenate([[0], np.cumsum(n)])
        if at[-1] != len(data):
            raise ValueError("pieces do not cover the normalised text")
        return self.projected(at[:-1], at[1:], origin, len(text.encode()))

    def library_spans(self, text: str, ids: list[int]) -> tuple[np.ndarray, np.ndarray]:
        offsets = self.model.encode(text, out_type="offset_mapping")["offsets"]
        size = np.concatenate([[0], np.cumsum([len(c.encode()) for c in text])])
        total = int(size[-1])
        start, end = [int(size[a]) for a, _ in offsets], [int(size[b]) for _, b in offsets]
        more = len(ids) - len(start)
        return np.array(start + [total] * more), np.array(end + [total] * more)

    @staticmethod
    def projected(start: np.ndarray, end: np.ndarray, origin: np.ndarray, total: int) -> tuple[np.ndarray, np.ndarray]:
        first = origin[start]
        if len(first):
            first[0] = 0
        return first, np.append(first[1:], total) if len(first) else first

    def decode(self, ids: list[int]) -> str:
        return self.model.decode(ids)


def encoded(docs: DataFrame, model: str, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The columns `keep` of docs, ids, starts and ends (bytes of the original text) of every text, with the end id."""

    def encode(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        codec = Codec(model)
        for pdf in batches:
            for at in range(0, len(pdf), 64):
                part = pdf.iloc[at : at + 64]
                ids = [codec.encode(t) for t in part["_text"]]
                spans = [codec.spans(t, i) for t, i in zip(part["_text"], ids, strict=True)]
                column = lambda x, part=part: pd.Series(x, index=part.index, dtype=object)
                yield part.drop(columns="_text").assign(
                    ids=column(ids), starts=column([s for s, _ in spans]), ends=column([e for _, e in spans])
                )

    rows = small_batches(docs).select(*keep, text_of().alias("_text"))
    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema.fields[:-1]), "ids array<int>, starts array<long>, ends array<long>"])
    return rows.mapInPandas(encode, schema)


def decoded(rows: DataFrame, model: str, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The columns `keep` and text of rows with ids."""

    def decode(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        codec = Codec(model)
        for pdf in batches:
            yield pdf.drop(columns="ids").assign(text=[codec.decode([int(i) for i in x]) for x in pdf["ids"]])

    rows = rows.select(*keep, "ids")
    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema.fields[:-1]), "text string"])
    return rows.mapInPandas(decode, schema)


def round_trips(docs: DataFrame, model: str) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256, n_bytes, spans_crc32) of every text, encoded and decoded in turn.

    n_bytes is the end of the last span; spans_crc32 is over the starts as little-endian 64-bit integers.
    """

    def digest(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        codec = Codec(model)
        for pdf in batches:
            out = []
            for doc_id, text in zip(pdf["doc_id"], pdf["text"], strict=True):
                ids = codec.encode(text)
                starts, ends = codec.spans(text, ids)
                listed = " ".join(map(codec.names.__getitem__, ids))
                out.append((doc_id, len(ids), hashlib.sha256(listed.encode()).hexdigest(), hashlib.sha256(codec.decode(ids).encode()).hexdigest(), int(ends[-1]), zlib.crc32(starts.astype("<i8").tobytes())))
            made = pd.DataFrame(out, columns=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256", "n_bytes", "spans_crc32"])
            yield made.assign(doc_id=pd.array(made["doc_id"], "Int64"))

    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string, n_bytes long, spans_crc32 long"
    return small_batches(docs).select(F.col("doc_id").cast("long"), text_of().alias("text")).mapInPandas(digest, schema)
