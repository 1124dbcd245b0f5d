"""Language identification with hyperdimensional profiles.

Each letter has a random vector of -1 and 1; an n-gram's vector binds (multiplies) the vectors of its letters, each
permuted (rotated) by its place; a text's profile bundles (adds) its n-grams, a language's prototype bundles the
texts of that language. The language of a text is that of the prototype with the largest cosine."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import map_texts, sliced

DIMENSIONS = 1024
GRAM = 3
#: Languages whose prototypes may be broadcast (4 KB each).
MOST_LANGUAGES = 2_000
#: n-gram vectors that a worker keeps (1 KB each).
CACHE = 60_000
UNKNOWN = "und"
_SPACE = 0x20
#: Stands between texts that are bundled in one go; valid text holds no lone surrogate. No n-gram reaches across it.
_BORDER, _BORDER_CODE = "\ud800", 0x1FFFFF
_CHUNK = 1 << 20

_letters: np.ndarray | None = None
_kept: dict[int, int] = {}
_vectors = np.empty((0, DIMENSIONS), np.int8)


def letter_table() -> np.ndarray:
    """Code point -> its lower-case letter, or a space for what is no letter."""
    global _letters
    if _letters is None:
        table = np.full(0x110000, _SPACE, np.uint32)
        for c in range(0x110000):
            if (x := chr(c)).isalpha():
                table[c] = ord(x.lower()[0])
        table[ord(_BORDER)] = _BORDER_CODE
        _letters = table
    return _letters


def letter_vector(code: int) -> np.ndarray:
    return np.random.default_rng([code, 77]).integers(0, 2, DIMENSIONS, dtype=np.int8) * np.int8(2) - np.int8(1)


def gram_vector(code: int) -> np.ndarray:
    """Binds the letters of a packed n-gram, the first rotated most."""
    out = np.ones(DIMENSIONS, np.int8)
    for place in range(GRAM):
        out *= np.roll(letter_vector(code >> (21 * place) & 0x1FFFFF), place)
    return out


def _rows(codes: np.ndarray) -> np.ndarray:
    """Where the vectors of distinct n-grams are in the worker's table."""
    global _vectors
    missing = [c for c in codes.tolist() if c not in _kept]
    if len(_kept) + len(missing) > CACHE:
        _kept.clear()
        missing = codes.tolist()
    if missing:
        at = len(_kept)
        if at + len(missing) > len(_vectors):
            grown = np.empty((max(2 * len(_vectors), at + len(missing), 1024), DIMENSIONS), np.int8)
            grown[:at] = _vectors[:at]
            _vectors = grown
        for c in missing:
            _kept[c] = at
            _vectors[at] = gram_vector(c)
            at += 1
    return np.fromiter(map(_kept.__getitem__, codes.tolist()), np.int64, len(codes))


def profile(text: str | None) -> np.ndarray | None:
    """The bundle of all n-grams of a whole text; None if it has no letter. Runs of other characters count as one
    space, and the ends of the text as well."""
    if not text:
        return None
    out, carry = None, np.array([_SPACE], np.uint32)
    for i in range(0, len(text) + 1, _CHUNK):
        part = text[i : i + _CHUNK] if i < len(text) else " "
        codes = letter_table()[np.frombuffer(part.encode("utf-32-le", "surrogatepass"), np.uint32)]
        last = i + _CHUNK > len(text)
        codes = np.concatenate((carry, codes, np.array([_SPACE], np.uint32) if last else np.empty(0, np.uint32)))
        space = codes == _SPACE
        codes = codes[~(space & np.concatenate(([False], space[:-1])))]
        if len(codes) >= GRAM:
            wide = codes.astype(np.int64)
            packed = wide[2:] | wide[1:-1] << 21 | wide[:-2] << 42
            border = codes == _BORDER_CODE
            if border.any():
                packed = packed[~(border[2:] | border[1:-1] | border[:-2])]
            grams, counts = np.unique(packed, return_counts=True)
            for lo in range(0, len(grams), 4096):
                piece = counts[lo : lo + 4096].astype(np.float32) @ _vectors_of(grams[lo : lo + 4096])
                out = piece if out is None else out + piece
        carry = codes[-2:]
        if last:
            break
    return out


def _vectors_of(grams: np.ndarray) -> np.ndarray:
    at = _rows(grams)
    return _vectors[at].astype(np.float32)


def has_letters(text: str | None) -> bool:
    return any(map(str.isalpha, text or ""))


def prototypes(docs: DataFrame, text_col: str = "text", lang_col: str = "lang") -> dict[str, np.ndarray]:
    """A unit vector a language, bundled over every labelled row: tasks add up their rows, one partial sum for each
    language and dimension goes into the shuffle, and languages x DIMENSIONS numbers reach the driver."""
    src = docs.where(F.col(lang_col).isNotNull() & F.col(text_col).isNotNull()).select(F.col(text_col).cast("string"), F.col(lang_col).cast("string"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[str, np.ndarray] = {}
        for b in sliced(batches):
            texts: dict[str, list[str]] = {}
            for text, lang in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                texts.setdefault(lang, []).append(text)
            for lang, some in texts.items():  # in one go, since bundling is a sum
                if (v := profile(f" {_BORDER} ".join(some))) is not None:
                    sums[lang] = sums.get(lang, 0.0) + np.asarray(v, np.float64)
            if len(sums) > MOST_LANGUAGES:
                raise ValueError(f"over {MOST_LANGUAGES} languages")
        for lang, v in sums.items():
            yield pa.RecordBatch.from_arrays([pa.array([lang]), pa.array([v.tolist()], pa.list_(pa.float64()))], names=["lang", "v"])

    parts = src.mapInArrow(run, "lang string, v array<double>").select("lang", F.posexplode("v").alias("d", "x"))
    parts = parts.groupBy("lang", "d").agg(F.sum("x").alias("x")).groupBy("lang").agg(F.sort_array(F.collect_list(F.struct("d", "x"))).alias("v"))
    found = parts.limit(MOST_LANGUAGES + 1).collect()
    if len(found) > MOST_LANGUAGES:
        raise ValueError(f"over {MOST_LANGUAGES} languages")
    out = {r["lang"]: np.array([x["x"] for x in r["v"]]) for r in found}
    return {k: (v / n).astype(np.float32) for k, v in sorted(out.items()) if (n := np.linalg.norm(v))}


def predict(docs: DataFrame, known: dict[str, np.ndarray], id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row for each of docs: id, lang_pred, score (cosine, 0 to 1).

    Null text, text without letters, and every text if no language is known give `und` and 0; on equal cosines the
    first language by name wins. Only id and text are read."""
    names = list(known)
    matrix = np.stack(list(known.values()), 1) if names else None

    def make():
        def work(texts):
            langs, scores = [], []
            for text in texts:
                v = profile(text) if names else None
                if v is None:
                    langs.append(UNKNOWN)
                    scores.append(0.0)
                    continue
                cosines = v @ matrix / max(float(np.linalg.norm(v)), 1e-9)
                best = int(np.argmax(cosines))
                langs.append(names[best])
                scores.append(float(min(1.0, max(0.0, cosines[best]))))
            return [langs, scores]

        return work

    fields = [T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType())]
    return map_texts(docs, [F.col(id_col), F.col(text_col).cast("string")], fields, make)


def held_out(id_col: str = "doc_id") -> Column:
    """The rows that no prototype learns from."""
    return F.coalesce(F.pmod(F.crc32(F.col(id_col).cast("string").cast("binary")), F.lit(4)) == 2, F.lit(False))


def identify(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """Learns prototypes from the labelled rows that are not held out, then predicts every row.

    Null text or text without letters is `und` with score 0 and teaches nothing, nor does a row with a null lang; rows that
    repeat count as often; an empty table gives an empty result. Only id, text and lang are read."""
    known = prototypes(docs.where(~held_out(id_col)), text_col, lang_col)
    out = predict(docs, known, id_col, text_col)
    return out.select(id_col, held_out(id_col).alias("held_out"), "lang_pred", "score")
