"""Secret scans over a trigram inverted index.

Each rule's regex gives a Boolean query over trigrams that every match must hold. The index maps trigrams to the ids of a
block of texts, in postings; a rule's query intersects and unites them, and only candidates are verified with the regex.
Rules without mandatory trigrams scan every row. The index folds A-Z to lower case."""

from __future__ import annotations

import re
from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from .common import cut, map_texts, sliced, small_enough
from .decontaminate import lowered

try:  # where the standard library keeps its regex parser, from 3.11 on and before
    from re import _constants as sre
    from re import _parser as sre_parse
except ImportError:
    import sre_constants as sre
    import sre_parse

#: Exact strings that a part of a regex may stand for before they are turned into trigrams.
MOST_STRINGS = 16


@dataclass(frozen=True)
class Rule:
    """A kind of secret; accept drops matches, and start:end are the whole match."""

    kind: str
    pattern: str
    flags: int = 0
    accept: Callable[[re.Match], bool] = lambda m: True


#: The base kinds, in the order by which spans of equal start are listed.
BASE = (
    Rule("assign", r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE | re.ASCII, lambda m: len(m[2]) >= 6),
    Rule("access", r"AKIA[A-Z0-9]+", 0, lambda m: len(m[0]) >= 20),
    Rule("hex", r"[0-9a-f]{24,}"),  # a greedy run of 24 or more: the same spans as any run, shorter ones dropped
)
#: Further kinds that the scan adds: published formats of keys and tokens.
MORE = (
    Rule("private_key", r"-----BEGIN [A-Z ]{0,40}PRIVATE KEY-----"),
    Rule("jwt", r"\beyJ[A-Za-z0-9_-]{10,}\.eyJ[A-Za-z0-9_-]{10,}\.[A-Za-z0-9_-]{10,}", re.ASCII),
    Rule("forge_token", r"\bgh[pousr]_[A-Za-z0-9]{36,}", re.ASCII),
    Rule("chat_token", r"\bxox[abprs]-[A-Za-z0-9-]{20,}", re.ASCII),
    Rule("maps_key", r"\bAIza[A-Za-z0-9_-]{35}", re.ASCII),
)
RULES = (*BASE, *MORE)

#: A query is None (anything may match), a trigram, or ("and" | "or", parts).
Query = str | tuple | None


def _both(kind: str, parts: Iterable[Query]) -> Query:
    """Joins queries; an anything among the parts of an `or` makes all of it anything."""
    parts = list(dict.fromkeys(parts))
    if kind == "or" and None in parts:
        return None
    parts = [p for p in parts if p is not None]
    return None if not parts else parts[0] if len(parts) == 1 else (kind, tuple(parts))


def _held(strings: set[str]) -> Query:
    """What a match holds if one of these strings is in it."""
    return _both("or", (_both("and", (s[i : i + 3] for i in range(len(s) - 2))) for s in sorted(strings)))


#: ASCII letters that characters beyond ASCII also match where case is ignored and a pattern is not ASCII-only.
_WIDE = frozenset("iks")


def _letter(code: int, flags: int) -> str | None:
    """A literal as the index has it, with A-Z folded; None if it also matches what that folding does not reach."""
    c = lowered(chr(code))
    if flags & re.IGNORECASE and not flags & re.ASCII and (code > 127 or c in _WIDE):
        return None
    return c


def _walk(node, flags: int) -> tuple[set[str] | None, Query]:
    """Of a parsed regex: all strings that it matches, if these are few, else None; and its query."""
    parts: list[Query] = []
    run: set[str] = {""}
    exact = True

    def flush() -> None:
        nonlocal run, exact
        parts.append(_held(run))
        run, exact = {""}, False

    for op, arg in node:
        strings, query = _one(op, arg, flags)
        if strings is not None and len(run) * len(strings) > MOST_STRINGS:
            flush()
        if strings is None or len(strings) > MOST_STRINGS:
            flush()
            parts.append(query if strings is None else _held(strings))
        else:
            run = {a + b for a in run for b in strings}
    if exact:
        return run, None
    parts.append(_held(run))
    return None, _both("and", parts)


def _one(op, arg, flags: int) -> tuple[set[str] | None, Query]:
    if op is sre.LITERAL:
        c = _letter(arg, flags)
        return ({c}, None) if c is not None else (None, None)
    if op is sre.IN:
        chars: set[str | None] = set()
        for kind, x in arg:
            if kind is sre.LITERAL:
                chars.add(_letter(x, flags))
            elif kind is sre.RANGE and x[1] - x[0] < MOST_STRINGS:
                chars |= {_letter(c, flags) for c in range(x[0], x[1] + 1)}
            else:
                return None, None
        return (chars, None) if None not in chars and len(chars) <= MOST_STRINGS else (None, None)
    if op is sre.SUBPATTERN:
        _, more, less, inner = arg
        return _walk(inner, (flags | more) & ~less)
    if op is sre.AT:
        return {""}, None
    if op is sre.BRANCH:
        found = [_walk(x, flags) for x in arg[1]]
        if all(s is not None for s, _ in found) and len(u := set().union(*(s for s, _ in found))) <= MOST_STRINGS:
            return u, None
        return None, _both("or", (q if s is None else _held(s) for s, q in found))
    if op in (sre.MAX_REPEAT, sre.MIN_REPEAT):
        low, high, inner = arg
        strings, query = _walk(inner, flags)
        if low == 0:
            return ({""} | strings, None) if high == 1 and strings is not None else (None, None)
        if low == high == 1:
            return strings, query
        return None, query if strings is None else _held(strings)
    return None, None  # anything else asks for nothing


def trigram_query(pattern: str, flags: int = 0) -> Query:
    """The trigrams, of text with A-Z in lower case, that every match of a regex must hold."""
    parsed = sre_parse.parse(pattern, flags)
    strings, query = _walk(parsed, parsed.state.flags)
    return query if strings is None else _held(strings)


def grams_of(query: Query) -> set[str]:
    return set() if query is None else {query} if isinstance(query, str) else set().union(*map(grams_of, query[1]))


def postings_of(texts: list[str], grams: Iterable[str] | None) -> dict[str, set[int]]:
    """The inverted index of a block: of the given trigrams, or of all that occur."""
    out: dict[str, set[int]] = {}
    low = list(map(lowered, texts))
    if grams is None:
        for row, text in enumerate(low):
            for g in {text[i : i + 3] for i in range(len(text) - 2)}:
                out.setdefault(g, set()).add(row)
        return out
    for g in grams:
        if rows := {row for row, text in enumerate(low) if g in text}:
            out[g] = rows
    return out


def verify(text: str, rule: Rule, compiled: re.Pattern) -> list[tuple[int, int]]:
    return [m.span() for m in compiled.finditer(text) if rule.accept(m)]


SPANS = T.ArrayType(T.StructType([T.StructField("kind", T.StringType()), T.StructField("start", T.LongType()), T.StructField("end", T.LongType())]))


def build_index(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", grams: Iterable[str] | None = None) -> DataFrame:
    """An index to keep: (block, gram, ids), a block being at most 1,000 rows of one task; grams narrows it to some
    trigrams. Null text counts as empty, which has none."""
    src = docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text"), F.spark_partition_id().alias("part"))
    wanted = None if grams is None else sorted(grams)
    schema = T.StructType([T.StructField("block", T.StringType()), T.StructField("gram", T.StringType()), T.StructField("ids", T.ArrayType(src.schema["id"].dataType))])
    kind = to_arrow_schema(schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for n, b in enumerate(sliced(batches)):
            ids, block = b.column(0), f"{b.column(2)[0].as_py()}:{n}"
            found = postings_of([t or "" for t in b.column(1).to_pylist()], wanted)
            rows = [sorted(x) for x in found.values()]
            ends = pa.array(np.concatenate(([0], np.cumsum([len(x) for x in rows]))), pa.int32())
            lists = pa.ListArray.from_arrays(ends, ids.take(pa.array([r for x in rows for r in x], pa.int32())))
            yield pa.RecordBatch.from_arrays([pa.array([block] * len(found), pa.string()), pa.array(list(found), pa.string()), lists.cast(kind.field(2).type)], schema=kind)

    return src.mapInArrow(run, schema)


def _posted(query: Query, of: Callable[[str], Column], none: Column) -> Column:
    """The ids that a query allows in a block: postings intersected and united."""
    if isinstance(query, str):
        return F.coalesce(of(query), none)
    parts = [_posted(q, of, none) for q in query[1]]
    out = parts[0]
    for p in parts[1:]:
        out = F.array_intersect(out, p) if query[0] == "and" else F.array_union(out, p)
    return out


def candidates(index: DataFrame, rules: Iterable[Rule] = RULES) -> DataFrame:
    """(id, rules): the kinds of the rules that may match in a row, by postings alone; rules without a query are not
    listed. Postings meet block by block, so no gram's list is gathered from all over."""
    asked = {r.kind: q for r in rules if (q := trigram_query(r.pattern, r.flags)) is not None}
    grams = sorted(set().union(*map(grams_of, asked.values()))) if asked else []
    blocks = index.where(F.col("gram").isin(grams)).groupBy("block").agg(F.map_from_entries(F.collect_list(F.struct("gram", "ids"))).alias("m"))
    none = F.array().cast(index.schema["ids"].dataType)
    named = lambda kind: lambda i: F.struct(i.alias("id"), F.lit(kind).alias("rule"))
    hits = [F.transform(_posted(q, lambda g: F.try_element_at(F.col("m"), F.lit(g)), none), named(kind)) for kind, q in asked.items()]
    if not hits:
        return index.select(F.explode("ids").alias("id"), F.array(F.lit("")).alias("rules")).where("false")
    each = blocks.select(F.explode(F.concat(*hits)).alias("x")).select("x.id", "x.rule")
    return each.groupBy("id").agg(F.collect_set("rule").alias("rules"))


def scan_secrets(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", rules: tuple[Rule, ...] = RULES, index: DataFrame | None = None) -> DataFrame:
    """One row for each of docs: id, spans (kind, start, end in code points, end exclusive; by start, then rule order).

    An index of the rules' trigrams over docs is written to the shared folder, unless one is given; its candidates are
    verified, and rules without mandatory trigrams are tried on every row. Candidates, few beside all rows, are joined by
    broadcast up to BROADCAST_ROWS of them, then by sort-merge. Null counts as empty, which has no span. Rows that repeat
    an id share its candidates, and a row without an id is tried with every rule. Only id and text are read."""
    asked = {r.kind: trigram_query(r.pattern, r.flags) for r in rules}
    if index is None:
        index = cut(build_index(docs, id_col, text_col, set().union(*map(grams_of, asked.values()))), "secret-index")
    found = cut(candidates(index, rules).withColumnRenamed("id", "__id"), "secret-candidates")
    src = docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text"))
    src = src.join(F.broadcast(found) if small_enough(found) else found.hint("merge"), F.col("id") == F.col("__id"), "left")
    tried = F.when(F.col("id").isNull(), F.lit(sorted(asked)).cast("array<string>")).otherwise(F.col("rules"))

    def make():
        compiled = [(rule, asked[rule.kind] is None, re.compile(rule.pattern, rule.flags)) for rule in rules]

        def work(texts, may):
            out = []
            for text, kinds in zip(texts, may, strict=True):
                text, kinds = text or "", kinds or ()
                spans = [(s, rank, e) for rank, (rule, always, regex) in enumerate(compiled) if always or rule.kind in kinds for s, e in verify(text, rule, regex)]
                out.append([{"kind": rules[k].kind, "start": s, "end": e} for s, k, e in sorted(spans)])
            return [out]

        return work

    return map_texts(src, [F.col("id").alias(id_col), F.col("text"), tried.alias("rules")], [T.StructField("spans", SPANS)], make)


def joined(spans: str | Column = "spans", kinds: Iterable[str] | None = None) -> Column:
    """Spans, of some kinds, as kind:start:end joined by commas."""
    c = F.col(spans) if isinstance(spans, str) else spans
    if kinds is not None:
        names = list(kinds)
        c = F.filter(c, lambda x: x["kind"].isin(names))
    return F.array_join(F.transform(c, lambda x: F.concat_ws(":", x["kind"], x["start"].cast("string"), x["end"].cast("string"))), ",")


def count_kind(kind: str, spans: str = "spans") -> Column:
    return F.size(F.filter(F.col(spans), lambda x: x["kind"] == kind)).cast("bigint")
