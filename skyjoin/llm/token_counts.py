"""Token counts by a map-side two-tier lookup.

First tier: a compact table of frequent pre-tokens and their token counts, found once over all texts and sent to
every worker. Second tier: what the table lacks is encoded by the tokenizer library and remembered by the worker.
Pre-tokens are never shuffled; only each task's bounded summary of its frequent ones is."""

from __future__ import annotations

import hashlib
import json
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from tokenizers import Tokenizer

from .common import map_texts, sha256_hex, sliced, use

#: Pre-tokens that a task's summary keeps, that the broadcast table holds, and that a worker remembers.
SUMMARY, TABLE, CACHE = 4_000, 20_000, 400_000
LONGEST = 48
#: Fixed value: the pattern by which byte-level BPE of this kind splits text.
PATTERN = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
#: Characters on which both regex engines have the same Unicode tables; a text with others goes to the library whole.
ODD = regex.compile(r"[^\x00-ӿ‐-⁠]")


def _byte_level(spec: dict) -> bool:
    """Whether the pre-token route gives the library's counts for this tokenizer."""
    pre = spec.get("pre_tokenizer") or {}
    plain = pre.get("type") == "ByteLevel" and pre.get("use_regex") and not pre.get("add_prefix_space") and not spec.get("normalizer") and not spec.get("truncation") and not spec.get("padding")
    model = spec.get("model", {})
    return bool(plain and model.get("type") == "BPE" and not model.get("dropout") and all(not (x["single_word"] or x["lstrip"] or x["rstrip"]) for x in spec.get("added_tokens", [])))


class PieceCounter(dict):
    """Pre-token -> number of its tokens, by table, memory or the library."""

    def __init__(self, spec: str, table: bytes, counts: np.ndarray):
        super().__init__()
        self.tokenizer = Tokenizer.from_str(spec)
        parsed = json.loads(spec)
        self.table = dict(zip(table.decode().split("\0"), counts.tolist(), strict=True)) if len(counts) else {}
        self.update(self.table)
        self.split = regex.compile(PATTERN).findall
        added = sorted((x["content"] for x in parsed.get("added_tokens", [])), key=len, reverse=True)
        self.special = regex.compile("|".join(map(regex.escape, added))) if added else None
        self.plain = _byte_level(parsed)
        self.alphabet = _alphabet()

    def __missing__(self, piece: str) -> int:
        n = len(self.tokenizer.model.tokenize(piece.encode("utf-8", "surrogatepass").decode("latin-1").translate(self.alphabet)))
        if len(piece) <= LONGEST:
            if len(self) >= CACHE:
                self.clear()
                self.update(self.table)
            self[piece] = n
        return n

    def count(self, text: str) -> int:
        if not text:
            return 0
        if not self.plain or ODD.search(text):
            return len(self.tokenizer.encode(text, add_special_tokens=False).ids)
        if self.special and self.special.search(text):
            parts = self.special.split(text)
            return len(parts) - 1 + sum(sum(map(self.__getitem__, self.split(x))) for x in parts)
        return sum(map(self.__getitem__, self.split(text)))


def _alphabet() -> dict[int, int]:
    """The published rule that gives each byte a printable character: bytes that are printable in Latin-1 stand for
    themselves, the others, in order, take the characters from 256 on."""
    shown = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    hidden = [b for b in range(256) if b not in shown]
    return {b: 256 + i for i, b in enumerate(hidden)}


def frequent(docs: DataFrame, text_col: str = "text", rows: int = TABLE) -> list[str]:
    """Frequent pre-tokens over all texts: each task keeps a bounded summary (Misra-Gries counters), and these add up."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        split, seen = regex.compile(PATTERN).findall, Counter()
        for b in sliced(batches):
            for text in b.column(0).to_pylist():
                seen.update(split(text))
                if len(seen) > 8 * SUMMARY:
                    least = sorted(seen.values(), reverse=True)[SUMMARY]
                    seen = Counter({k: v - least for k, v in seen.items() if v > least})
        top = [(k, v) for k, v in seen.most_common(SUMMARY) if len(k) <= LONGEST and "\0" not in k]
        yield pa.RecordBatch.from_arrays([pa.array([k for k, _ in top], pa.string()), pa.array([v for _, v in top], pa.int64())], names=["piece", "n"])

    parts = docs.where(F.col(text_col).isNotNull()).select(F.col(text_col).cast("string")).mapInArrow(run, "piece string, n bigint")
    top = parts.groupBy("piece").agg(F.sum("n").alias("n")).orderBy(F.desc("n"), "piece").limit(rows)
    return [r["piece"] for r in top.collect()]


def _counter(key: str, sent) -> PieceCounter:
    """The counter of this worker with what it remembers, made once from the broadcast table."""
    kept = use("token_counts")
    if key not in kept:
        kept.clear()
        kept[key] = PieceCounter(*sent.value)
    return kept[key]


def _model(key: str, sent):
    kept = use("token_counts")
    if key not in kept:
        import sentencepiece

        kept.clear()
        kept[key] = sentencepiece.SentencePieceProcessor(model_proto=sent.value)
    return kept[key]


def count_tokens(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", limit: int = 512, table: list[str] | None = None) -> DataFrame:
    """One row for each of docs: id, n_bytes, n_tokens, over_limit (more than `limit` tokens), over whole texts.

    Null counts as empty, with 0 of both. Special strings in a text count as the library's default has it. path is
    a tokenizers .json file or a sentencepiece .model file; tokenizers that are not plain byte-level BPE, and texts
    with characters whose class differs between Unicode versions, are encoded whole by the library."""
    sc = docs.sparkSession.sparkContext
    if path.endswith(".model"):
        with open(path, "rb") as f:
            proto = f.read()
        sent, key = sc.broadcast(proto), hashlib.sha256(proto).hexdigest()

        def make():
            model = _model(key, sent)
            return lambda texts: [[len((t or "").encode()) for t in texts], [len(model.encode(t or "", num_threads=1)) for t in texts]]
    else:
        with open(path, encoding="utf-8") as f:
            spec = f.read()
        known = (frequent(docs, text_col) if table is None else table) if _byte_level(json.loads(spec)) else []
        first = PieceCounter(spec, b"", np.empty(0, np.uint16))
        counts = np.array([first[p] for p in known], np.uint16)
        sent = sc.broadcast((spec, "\0".join(known).encode(), counts))
        key = sha256_hex("\0".join([spec, *known]))

        def make():
            counter = _counter(key, sent)
            return lambda texts: [[len((t or "").encode()) for t in texts], [counter.count(t or "") for t in texts]]

    fields = [T.StructField("n_bytes", T.LongType()), T.StructField("n_tokens", T.LongType())]
    out = map_texts(docs, [F.col(id_col), F.col(text_col).cast("string")], fields, make)
    return out.withColumn("over_limit", F.col("n_tokens") > limit)
