"""Benchmark decontamination: one Aho-Corasick automaton over normalised benchmark windows.

Items are normalised to words (A-Z lower-cased; ASCII digits, letters and everything beyond ASCII are word
characters) and cut into windows; the automaton holds the windows, words joined and framed by spaces, so that only
whole words match. Each text is scanned once, and matches are mapped back to words and to code points of the original.
A benchmark whose windows exceed a bound goes through in passes, each with an automaton of bounded size; what they find
is united by document."""

from __future__ import annotations

import re
from bisect import bisect_right
from functools import reduce

import ahocorasick
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import cut, joined_digest, map_texts, sha256_hex, sliced, text_of, use

#: The word pattern, over text with A-Z lower-cased.
WORD = re.compile("[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+")
WINDOW = 10
#: Characters of windows in one automaton at most (about 60 bytes each in a worker, and as they are on the driver).
PASS_CHARS = 8_000_000


def lowered(text: str) -> str:
    """A-Z in lower case, every other character as it is; the length stays."""
    return text.encode("utf-8", "surrogatepass").lower().decode("utf-8", "surrogatepass")


def windows(text: str | None, size: int = WINDOW) -> list[str]:
    """The windows of an item: every run of `size` words, or all words if they are fewer; none without words."""
    words = WORD.findall(lowered(text or ""))
    if not words:
        return []
    return [" ".join(words[i : i + size]) for i in range(max(1, len(words) - size + 1))]


def holders(items: list[tuple], size: int = WINDOW) -> list[tuple[str, tuple]]:
    """Distinct windows, sorted, with the items that hold them."""
    found: dict[str, set] = {}
    for item, text in items:
        for w in windows(text, size):
            found.setdefault(w, set()).add(item)
    return [(w, tuple(sorted(held, key=str))) for w, held in sorted(found.items())]


def automaton(shard: list[tuple[str, tuple]]) -> ahocorasick.Automaton:
    """Value of a window: its length in characters with the frame, in words, and its items."""
    found = ahocorasick.Automaton()
    for w, held in shard:
        found.add_word(f" {w} ", (len(w) + 2, w.count(" ") + 1, held))
    found.make_automaton()
    return found


def _of_worker(key: str, sent) -> ahocorasick.Automaton:
    """The automaton of a broadcast benchmark, built once a worker."""
    kept = use("decontaminate")
    if key not in kept:
        kept.clear()
        kept[key] = automaton(sent.value)
    return kept[key]


def scan(text: str | None, finder: ahocorasick.Automaton) -> tuple[int, list[tuple[int, int]], set]:
    """Of a text: how many words it has, the disjoint word ranges [from, to) that windows cover, the items hit."""
    words = WORD.findall(lowered(text or ""))
    if not words:
        return 0, [], set()
    line = f" {' '.join(words)} "
    spans, items, starts = [], set(), None
    for end, (length, n, held) in finder.iter(line) if len(finder) else ():
        if starts is None:
            starts, at = [], 1
            for w in words:
                starts.append(at)
                at += len(w) + 1
        first = bisect_right(starts, end - length + 2) - 1
        spans.append((first, first + n))
        items.update(held)
    merged: list[tuple[int, int]] = []
    for lo, hi in sorted(spans):
        if merged and lo <= merged[-1][1]:
            merged[-1] = (merged[-1][0], max(hi, merged[-1][1]))
        else:
            merged.append((lo, hi))
    return len(words), merged, items


def original_spans(text: str, ranges: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Word ranges as code point ranges of the original text."""
    if not ranges:
        return []
    at = [m.span() for m in WORD.finditer(lowered(text))]
    return [(at[lo][0], at[hi - 1][1]) for lo, hi in ranges]


def passes(benchmark: DataFrame, item_col: str = "item_id", text_col: str = "text", size: int = WINDOW) -> list[DataFrame]:
    """The benchmark's rows (item, text) with a text, in as few parts as keep each below PASS_CHARS characters of windows.

    A window is counted as `size` of its item's average words and never as more than the item. Parts are drawn by hash,
    smaller the more there are, until all fit; an item that exceeds the bound alone is a part with nothing else added."""
    rows = benchmark.where(F.col(text_col).isNotNull()).select(F.col(item_col).alias("item"), F.col(text_col).cast("string").alias("text"))
    words = F.greatest(F.lit(1), F.regexp_count(F.lower("text"), F.lit(WORD.pattern)))
    chars = F.length("text") * F.least(F.lit(size), words)
    total, largest = rows.agg(F.coalesce(F.sum(chars), F.lit(0)), F.coalesce(F.max(chars), F.lit(0))).first()
    if total <= PASS_CHARS:
        return [rows]
    parts, least = -(-total // PASS_CHARS), max(PASS_CHARS, largest)
    while True:
        dealt = rows.withColumn("part", F.pmod(F.xxhash64("item", "text"), F.lit(parts)))
        if dealt.groupBy("part").agg(F.sum(chars).alias("n")).agg(F.max("n")).first()[0] <= least or parts > 4 * total // PASS_CHARS + 64:
            return [dealt.where(F.col("part") == i).drop("part") for i in range(parts)]
        parts += 1 + parts // 4


def _sent(docs: DataFrame, part: DataFrame, size: int) -> tuple[str, object]:
    """A part's windows for the workers, and a name that tells them and their items from others."""
    found = holders([(r[0], r[1]) for r in part.collect()], size)  # bounded by passes()
    return sha256_hex(repr(found)), docs.sparkSession.sparkContext.broadcast(found)


_SPAN = T.StructType([T.StructField(x, T.LongType()) for x in ("lo", "hi", "start", "end")])


def _scanned(docs: DataFrame, inputs: list[Column], part: DataFrame, size: int) -> DataFrame:
    """Inputs (all but the text, which is the last), n_words, ranges (words lo to hi, code points start to end), items."""
    key, sent = _sent(docs, part, size)

    def make():
        def work(texts):
            finder, out = _of_worker(key, sent), [[], [], []]
            for text in texts:
                n, ranges, items = scan(text, finder)
                spans = original_spans(text or "", ranges)
                row = (n, [{"lo": lo, "hi": hi, "start": s, "end": e} for (lo, hi), (s, e) in zip(ranges, spans, strict=True)], sorted(map(str, items)))
                for column, value in zip(out, row, strict=True):
                    column.append(value)
            return out

        return work

    fields = [T.StructField("n_words", T.LongType()), T.StructField("ranges", T.ArrayType(_SPAN)), T.StructField("items", T.ArrayType(T.StringType()))]
    return map_texts(docs, inputs, fields, make, carry=len(inputs) - 1)


def _united(ranges: Column) -> Column:
    """Sorted disjoint ranges from ranges of several passes; those that meet are one."""
    span = "array<struct<lo:bigint,hi:bigint,start:bigint,end:bigint>>"

    def add(done: Column, r: Column) -> Column:
        last = F.try_element_at(done, F.lit(-1))
        longer = F.struct(last["lo"].alias("lo"), F.greatest(last["hi"], r["hi"]).alias("hi"), last["start"].alias("start"), F.greatest(last["end"], r["end"]).alias("end"))
        return F.when(r["lo"] <= last["hi"], F.concat(F.slice(done, F.lit(1), F.size(done) - 1), F.array(longer))).otherwise(F.concat(done, F.array(r)))

    return F.aggregate(F.array_sort(ranges), F.array().cast(span), add)


def contamination(
    docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text", size: int = WINDOW
) -> DataFrame:
    """One row for each of docs: id, n_words, n_hit (words inside any occurrence of a window), items (ids as strings,
    sorted), spans (code points of the original, end exclusive), contaminated.

    Null text has no words; so has a text of separators only. Null items count as none; items may repeat. An empty
    benchmark hits nothing. Only the named columns are read, so others may have any name. With several passes, hits are
    united by id and a digest of the text, without a shuffle of texts."""
    inputs = [F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text")]
    parts = passes(benchmark, item_col, item_text, size)
    if len(parts) == 1:
        found = _scanned(docs, inputs, parts[0], size)
    else:
        inputs.insert(1, F.sha2(text_of(text_col), 256).alias("sha"))
        each = [cut(_scanned(docs, inputs, part, size), "decontaminate-pass") for part in parts]
        hits = [x.where(F.size("ranges") > 0).select("id", "sha", "ranges", "items").distinct() for x in each]
        hits = reduce(DataFrame.unionByName, hits).groupBy("id", "sha")
        hits = hits.agg(_united(F.flatten(F.collect_list("ranges"))).alias("ranges"), F.array_sort(F.array_distinct(F.flatten(F.collect_list("items")))).alias("items"))
        hits = hits.withColumnsRenamed({"id": "hit_id", "sha": "hit_sha"}).hint("merge")
        base = each[0].select("id", "sha", "n_words")
        found = base.join(hits, F.col("id").eqNullSafe(F.col("hit_id")) & (F.col("sha") == F.col("hit_sha")), "left")
        found = found.withColumns({"ranges": F.coalesce("ranges", F.array().cast(T.ArrayType(_SPAN))), "items": F.coalesce("items", F.array().cast("array<string>"))})
    hit = F.aggregate("ranges", F.lit(0).cast("bigint"), lambda n, r: n + r["hi"] - r["lo"])
    spans = F.transform("ranges", lambda r: F.struct(r["start"].alias("start"), r["end"].alias("end")))
    return found.select(F.col("id").alias(id_col), "n_words", hit.alias("n_hit"), "items", spans.alias("spans"), (F.size("ranges") > 0).alias("contaminated"))


def keep(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = WINDOW) -> DataFrame:
    """docs, all columns, without contaminated documents; one scan of the texts a pass, and they stay in their partitions.

    Null and empty texts stay, as does everything if the benchmark is empty; rows that repeat are judged each by itself.
    Columns may have any name."""
    at = docs.columns.index(text_col)
    for n, part in enumerate(passes(benchmark, size=size)):
        if n:
            docs = cut(docs, "decontaminate-kept")
        docs = _filtered(docs, at, *_sent(docs, part, size))
    return docs


def _filtered(docs: DataFrame, at: int, key: str, sent) -> DataFrame:
    def run(batches):
        for b in sliced(batches):
            yield b.filter(_clean(b.column(at).to_pylist(), key, sent))

    return docs.mapInArrow(run, docs.schema)


def _clean(texts: list, key: str, sent) -> pa.Array:
    finder = _of_worker(key, sent)
    return pa.array([not scan(t, finder)[1] for t in texts], pa.bool_())


def digest(items: list) -> str:
    return joined_digest(sorted(map(str, items)))
