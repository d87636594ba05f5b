"""SentencePiece encoding and decoding that keeps offsets.

Normalisation takes the longest prefix found in the model's compiled character map and records, for each normalised
byte, where it comes from. The library's pieces are laid over the normalised bytes and projected to original byte spans.
"""

from __future__ import annotations

import functools
import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table

_SPACE = "▁".encode()
#: Results of so many distinct texts are remembered in a worker, so that copies cost a lookup.
MEMO = 20_000


class CharMap:
    """The compiled map: a double-array trie whose values are offsets of replacement strings."""

    def __init__(self, blob: bytes):
        size = int.from_bytes(blob[:4], "little") if blob else 0
        self.units = np.frombuffer(blob[4 : 4 + size], dtype="<u4").tolist()
        self.strings = blob[4 + size :]

    @staticmethod
    def _child_base(unit: int) -> int:
        return (unit >> 10) << ((unit & (1 << 9)) >> 6)

    def longest(self, data: bytes, at: int) -> tuple[bytes, int] | None:
        """Replacement of the longest mapped prefix of ``data[at:]`` and the prefix's length."""
        if not self.units:
            return None
        best, node = None, self._child_base(self.units[0])
        for i in range(at, len(data)):
            node ^= data[i]
            unit = self.units[node] if node < len(self.units) else 0
            if unit & 0x800000FF != data[i]:
                break
            node ^= self._child_base(unit)
            if unit >> 8 & 1:
                best = self.units[node] & 0x7FFFFFFF, i + 1 - at
        if best is None:
            return None
        return self.strings[best[0] : self.strings.index(b"\0", best[0])], best[1]


def _char_length(first: int) -> int:
    return 1 if first < 0xC0 else 2 if first < 0xE0 else 3 if first < 0xF0 else 4


class Normaliser:
    """``run(text)``: normalised bytes and, for each of them and the end, the original byte they stem from."""

    def __init__(self, charmap: bytes, dummy_prefix: bool, squeeze: bool, escape: bool):
        self.map = CharMap(charmap) if charmap else None
        self.dummy, self.squeeze, self.space = dummy_prefix, squeeze, _SPACE if escape else b" "

    def run(self, data: bytes) -> tuple[bytes, np.ndarray]:
        if not data:
            return b"", np.zeros(1, np.int64)
        return self._plain(data) if self.map is None and not self.squeeze else self._mapped(data)

    def _plain(self, data: bytes) -> tuple[bytes, np.ndarray]:
        """Nothing but spaces changes."""
        wide = len(self.space)
        length = np.where(np.frombuffer(data, np.uint8) == 32, wide, 1)
        source = np.repeat(np.arange(len(data)), length)
        lead = wide if self.dummy else 0
        return self.space * bool(lead) + data.replace(b" ", self.space), np.concatenate([np.zeros(lead, np.int64), source, [len(data)]])

    def _mapped(self, data: bytes) -> tuple[bytes, np.ndarray]:
        parts: list[tuple[bytes, int]] = []
        at = 0
        while at < len(data):
            found = self.map.longest(data, at) if self.map else None
            text, used = found or (data[at : at + _char_length(data[at])], _char_length(data[at]))
            parts.append((text, at))
            at += used
        out, source = bytearray(), []
        after_space = self.squeeze  # blanks at the start go if runs are squeezed
        if self.dummy:
            out += self.space
            source += [0] * len(self.space)
        for text, start in parts:
            for k in range(len(text)):
                if text[k] == 32:
                    if self.squeeze and after_space:
                        continue
                    out += self.space
                    source += [start] * len(self.space)
                    after_space = True
                else:
                    out.append(text[k])
                    source.append(start)
                    after_space = False
        end = len(data)
        while self.squeeze and out.endswith(self.space):
            end = source[-1]
            del out[-len(self.space) :], source[-len(self.space) :]
        return bytes(out), np.array([*source, end], dtype=np.int64)


class Pieces:
    def __init__(self, path: str):
        import sentencepiece
        from sentencepiece import sentencepiece_model_pb2 as model

        self.library = sentencepiece.SentencePieceProcessor(model_file=path)
        spec = model.ModelProto()
        with open(path, "rb") as f:
            spec.ParseFromString(f.read())
        n = spec.normalizer_spec
        self.normaliser = Normaliser(n.precompiled_charsmap, n.add_dummy_prefix, n.remove_extra_whitespaces, n.escape_whitespaces)
        kind = model.ModelProto.SentencePiece
        width = {kind.BYTE: 1, kind.CONTROL: 0}
        #: Normalised bytes under each piece; -1: known only from the text.
        self.width = np.array([-1 if p.type == kind.UNKNOWN else width.get(p.type, len(p.piece.encode())) for p in spec.pieces], dtype=np.int64)
        self.decimal = [str(i) for i in range(len(self.width))]

    def encode(self, text: str) -> tuple[list[int], np.ndarray, np.ndarray]:
        """Ids with the end id, and the first and the past-the-last original byte of each. Control pieces have empty spans."""
        ids = self.library.encode(text, add_eos=True)
        normal, source = self.normaliser.run(text.encode("utf-8", "replace"))
        width = self.width[ids]
        if (width < 0).any():
            shown = [len(p.surface.encode()) for p in self.library.encode(text, out_type="immutable_proto").pieces]
            # an unknown run's surface is original text; its normalised length is what the known pieces leave
            unknown = np.flatnonzero(width < 0)
            width[unknown] = [shown[i] for i in unknown]
        edge = np.concatenate([[0], np.cumsum(width)])
        if edge[-1] != len(normal):
            raise ValueError(f"pieces cover {edge[-1]} of {len(normal)} normalised bytes")
        at = source[edge]
        return ids, at[:-1], at[1:]


@functools.lru_cache(maxsize=2)
def pieces(path: str) -> Pieces:
    """One model per Python worker."""
    return Pieces(path)


def _digests(path: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, memo = pieces(path), {}
        for batch in batches:
            texts, rows = batch.column("text"), []
            for i in range(len(texts)):
                text = texts[i].as_py()
                key = hashlib.blake2b(text.encode("utf-8", "replace"), digest_size=20).digest()
                if key not in memo:
                    if len(memo) >= MEMO:
                        memo.clear()
                    got, _, last = own.encode(text)
                    decoded = own.library.decode(got).encode()
                    shown = " ".join([own.decimal[x] for x in got]).encode()
                    memo[key] = len(got), hashlib.sha256(shown).hexdigest(), hashlib.sha256(decoded).hexdigest(), int(last[-1])
                rows.append(memo[key])
            n, a, b, end = zip(*rows, strict=True) if rows else ((), (), (), ())
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), pa.array(n, pa.int64()), pa.array(a, pa.string()), pa.array(b, pa.string()), pa.array(end, pa.int64())],
                ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256", "bytes_covered"],
            )

    return run


def _spans(path: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = pieces(path)
        for batch in batches:
            for i in range(batch.num_rows):  # a batch for each text: spans of very long texts don't add up
                ids, first, last = own.encode(batch.column("text")[i].as_py())
                yield pa.RecordBatch.from_arrays(
                    [batch.column("doc_id").slice(i, 1), pa.array([ids], pa.list_(pa.int32())), pa.array([first], pa.list_(pa.int64())), pa.array([last], pa.list_(pa.int64()))],
                    ["doc_id", "ids", "first_byte", "end_byte"],
                )

    return run


def _source(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))


def encode_with_spans(docs: DataFrame, model_path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of ``docs``: doc_id, ids (with the end id), first_byte, end_byte (one span of the UTF-8 text for each id)."""
    return _source(docs, id_col, text_col).mapInArrow(_spans(model_path), "doc_id long, ids array<int>, first_byte array<long>, end_byte array<long>")


def decode(rows: DataFrame, model_path: str, ids_col: str = "ids") -> DataFrame:
    """``rows`` with a column ``decoded``; null ids give null."""

    @F.pandas_udf("string")
    def text(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        own = pieces(model_path)
        for batch in batches:
            yield pd.Series([None if ids is None else own.library.decode([int(i) for i in ids]) for ids in batch], dtype=object)

    return rows.withColumn("decoded", text(F.col(ids_col)))


def encode_digests(docs: DataFrame, model_path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of ``docs``: doc_id, n_tokens, ids_sha256, decoded_sha256, bytes_covered (end of the last span).

    Null text is empty and has the end id alone. Null and repeated ids keep their rows; other columns are not read.
    """
    return _source(docs, id_col, text_col).mapInArrow(_digests(model_path), "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string, bytes_covered long")


def op4_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    from calcunits import _tokenizer_assets

    return encode_digests(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))


SQL = None
