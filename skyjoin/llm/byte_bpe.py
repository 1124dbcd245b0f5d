"""Byte-level BPE encoding in linear time, and decoding.

A piece of text is covered from the left with the longest vocabulary token (an Aho-Corasick automaton over the
piece's bytes as Latin-1), going back to shorter tokens wherever two neighbours are not what the merges would
leave. Whether two tokens may stand side by side depends on these two alone, so it is remembered. This is the
published backtracking method; it gives the ids of rank-order merging exactly."""

from __future__ import annotations

import base64
from collections.abc import Iterator
from struct import pack

import ahocorasick
import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from .common import map_texts, use

#: Pieces whose ids a worker remembers, and the longest of those in characters.
CACHE, CACHED_CHARS = 200_000, 48
PAIR_CACHE = 100_000


def read_ranks(path: str) -> dict[bytes, int]:
    """The ranks of a tiktoken file: base64 token and rank a line."""
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}


class ByteBPE:
    """Encoder and decoder for ranks that hold all 256 bytes; a token's id is its rank."""

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks = ranks
        self.names: dict[int, bytes] = {i: t for t, i in ranks.items()}
        self.finder = ahocorasick.Automaton()
        for token, i in ranks.items():
            self.finder.add_word(token.decode("latin-1"), i)
        self.lengths = {i: len(t) for t, i in ranks.items()}
        self.finder.make_automaton()
        self.shorter = {i: self._prefix(t) for t, i in ranks.items()}
        self.parts: dict[int, tuple[int, int]] = {}
        self.merged: dict[tuple[int, int], int] = {}
        self._fits: dict[tuple[int, int], bool] = {}
        for i in sorted(self.names):
            self._split(i)
        self._fits.clear()

    def _prefix(self, token: bytes) -> int:
        """The longest token that starts this one and is not all of it; -1 if none."""
        return next((i for n in range(len(token) - 1, 0, -1) if (i := self.ranks.get(token[:n])) is not None), -1)

    def _split(self, i: int) -> None:
        """Finds the two earlier tokens whose merge is token i; single bytes have none."""
        token, left = self.names[i], self.shorter[i]
        while left >= 0:
            right = self.ranks.get(token[len(self.names[left]) :])
            if right is not None and left < i and right < i and self._beside(left, right):
                self.parts[i] = (left, right)
                self.merged[left, right] = i
                return
            left = self.shorter[left]

    def _beside(self, left: int, right: int) -> bool:
        """Whether merging in rank order would leave these two tokens side by side.

        Undoes the merges of both from the latest on; at each state the tokens at the border must not have been
        due for a merge with one another before the merge undone last."""
        limit = None
        while True:
            due = self.merged.get((left, right))
            if due is not None and (limit is None or due < limit):
                return False
            a, b = self.parts.get(left), self.parts.get(right)
            if left > right and a or b is None:
                if a is None:
                    return True
                limit, left = left, a[1]
            else:
                limit, right = right + 1, b[0]

    def fits(self, left: int, right: int) -> bool:
        known = self._fits.get((left, right))
        if known is None:
            if len(self._fits) >= PAIR_CACHE:
                self._fits.clear()
            known = self._fits[left, right] = self._beside(left, right)
        return known

    def piece(self, data: bytes) -> list[int]:
        """The ids of one piece (no splitting inside)."""
        if not data:
            return []
        if (whole := self.ranks.get(data)) is not None:
            return [whole]
        size, lengths, shorter, known = len(data), self.lengths, self.shorter, self._fits
        longest = [-1] * size
        for end, i in self.finder.iter(data.decode("latin-1")):  # ends ascend, so a start's last match is its longest
            longest[end - lengths[i] + 1] = i
        barred: set[int] = set()
        out: list[int] = []
        at, token = 0, longest[0]
        while True:
            end = at + lengths[token]
            if end not in barred and (not out or (known.get((out[-1], token)) or self.fits(out[-1], token))):
                out.append(token)
                if end == size:
                    return out
                at = end
                token = longest[at]
            elif shorter[token] >= 0:
                token = shorter[token]
            else:  # nothing fits here: this place can be no border
                barred.add(at)
                token = out.pop()
                at -= lengths[token]

    def decode(self, ids) -> bytes:
        return b"".join(map(self.names.__getitem__, ids))


class _Pieces(dict):
    """Piece -> ids as bytes (int32); short pieces are remembered. When there are too many, those not seen since the
    last time go."""

    def __init__(self, bpe: ByteBPE):
        super().__init__()
        self.bpe = bpe
        self.before: dict[str, bytes] = {}

    def __missing__(self, piece: str) -> bytes:
        ids = self.before.get(piece)
        if ids is None:
            found = self.bpe.piece(piece.encode("utf-8", "surrogatepass"))
            ids = pack(f"{len(found)}i", *found)
        if len(piece) <= CACHED_CHARS:
            if len(self) >= CACHE:
                self.before = dict(self)
                self.clear()
            self[piece] = ids
        return ids


def _worker(key: int, ranks) -> tuple[ByteBPE, _Pieces]:
    """The tables of this worker, built once from the broadcast ranks."""
    kept = use("byte_bpe")
    if key not in kept:
        kept.clear()
        bpe = ByteBPE(ranks.value)
        kept[key] = (bpe, _Pieces(bpe))
    return kept[key]


def _sent(docs: DataFrame, path: str):
    ranks = read_ranks(path)
    return hash(frozenset(ranks.items())), docs.sparkSession.sparkContext.broadcast(ranks)


def encode(docs: DataFrame, path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text", round_trip: bool = False) -> DataFrame:
    """One row for each of docs: id, n_tokens, token_ids of the whole text. Null counts as empty, which has no token.

    pattern splits a text into pieces, each encoded by itself; every character must be in some match. round_trip
    adds decoded (binary), decoded from the ids in the same pass, so that one worker's tables serve both ways."""
    key, ranks = _sent(docs, path)

    def make():
        split = regex.compile(pattern).findall
        bpe, pieces = _worker(key, ranks)

        def work(texts):
            flat: list[np.ndarray] = []
            decoded: list[bytes] = []
            ends = [0]
            for text in texts:
                ids = np.frombuffer(b"".join(map(pieces.__getitem__, split(text or ""))), np.int32)
                flat.append(ids)
                if round_trip:
                    decoded.append(bpe.decode(ids.tolist()))
                ends.append(ends[-1] + len(ids))
            counts = np.diff(np.array(ends, np.int64))
            lists = pa.ListArray.from_arrays(pa.array(np.array(ends, np.int32)), pa.array(np.concatenate(flat)), type=pa.list_(pa.field("element", pa.int32(), False)))
            return [pa.array(counts), lists, *([decoded] if round_trip else [])]

        return work

    fields = [T.StructField("n_tokens", T.LongType()), T.StructField("token_ids", T.ArrayType(T.IntegerType(), False))]
    fields += [T.StructField("decoded", T.BinaryType())] if round_trip else []
    return map_texts(docs, [F.col(id_col), F.col(text_col).cast("string")], fields, make)


def decode(df: DataFrame, path: str, ids_col: str = "token_ids", out_col: str = "decoded") -> DataFrame:
    """df with the bytes (binary) that its lists of ids stand for; a null list gives null."""
    key, ranks = _sent(df, path)
    schema = T.StructType([*(T.StructField(f.name, f.dataType) for f in df.schema.fields), T.StructField(out_col, T.BinaryType())])
    arrow, at = to_arrow_schema(schema), df.columns.index(ids_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe, _ = _worker(key, ranks)
        for b in batches:
            lists = b.column(at)
            flat, ends = lists.values.to_numpy(zero_copy_only=False).tolist(), lists.offsets.to_pylist()
            made = [bpe.decode(flat[lo:hi]) if ok.as_py() else None for lo, hi, ok in zip(ends, ends[1:], lists.is_valid(), strict=False)]
            yield pa.RecordBatch.from_arrays([*(c.cast(arrow.field(i).type) for i, c in enumerate(b.columns)), pa.array(made, pa.binary())], schema=arrow)

    return df.mapInArrow(run, schema)


def digests(encoded: DataFrame, id_col: str = "doc_id", keep: tuple[str, ...] = ()) -> DataFrame:
    """The digest columns of encoded and decoded texts, and of the other columns those asked for."""
    ids = F.array_join(F.col("token_ids").cast("array<string>"), " ")
    return encoded.select(id_col, "n_tokens", *keep, F.sha2(ids, 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256"))
