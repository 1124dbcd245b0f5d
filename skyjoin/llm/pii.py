"""Personal data by fixed patterns and a semi-Markov conditional random field.

Patterns give base spans. The field scores whole candidate segments (runs of up to MOST tokens) by features of the
segment as a whole and of the word before it, and a dynamic program over segments chooses boundaries and types
together. It adds what the patterns do not reach: national and dotted phone numbers, written-out or spaced e-mail
addresses, defanged addresses, cards with other separators, names with a title, street addresses.

It is trained here, by likelihood with the exact forward-backward recursion, on windows of two origins: weak labels, a
bounded sample of windows of each base kind out of all documents; and forms generated from lists and rules
(examples()), with numbers and prose that are no personal data beside them.

A segment can only score if it holds a trigger (a digit, an @, a written-out dot or at, a title) and no line feed, so
texts are decoded reach by reach: tokens that are triggers and the MOST - 1 tokens of their line on either side, which
hold all candidates. Outside, leaving everything untyped is the best path."""

from __future__ import annotations

import random
import re
from array import array
from bisect import bisect_left
from collections import deque
from collections.abc import Iterator
from math import exp, log

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import cut, map_texts, sha256_hex, sliced
from .secrets import SPANS

KINDS = ("email", "ip", "card", "phone")
#: What the field tells apart: the base kinds, and two of its own.
FIELD = (*KINDS, "name", "address")
#: Tokens of a segment at most: an entity of more is none.
MOST = 24
#: Blanks inside a segment at most. What starts with a letter must also hold an @, a written-out at or dot, or a title.
MOST_SPACES = 6
#: Windows of each kind (and without base spans) that the field is fitted on, rounds and step of the fit, log-odds that
#: an added span needs.
SAMPLE_WINDOWS, ROUNDS, STEP, MARGIN = 240, 10, 0.3, 1.0

# The base patterns.
DOMAIN = re.compile(r"[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
NUMBERS = re.compile(r"[0-9]+(?:\.[0-9]+)*")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")

TOKEN = re.compile(r"[A-Za-z]+|[0-9]+|\S")
DIGITAL = re.compile(r"[0-9@]")
TITLES = ("Mr", "Mrs", "Ms", "Dr", "Prof")
TRIGGER = re.compile(rf"[0-9@]|(?<![^\W_])(?:dot|{'|'.join(TITLES)})(?![^\W_])|[\[(](?:at|dot|\.)[\])]")
WRITTEN = re.compile(r"[\w.%+-]+ ?[\[(]?(?:at|@)[\])]? ?[\w-]+(?: ?[\[(]?(?:dot|\.)[\])]? ?[\w-]+)+")
PLACED = re.compile(r"[0-9]{1,4}[A-Za-z]?(?: [A-Z][a-z]+){2,3}")
MARKED = re.compile(r"@|(?<![^\W_])dot(?![^\W_])|[\[(](?:at|dot|\.)[\])]")
BEFORE = re.compile(r"([A-Za-z]+)[^A-Za-z\n]{0,2}$")
SPACE = re.compile(r"\s")
LINE = re.compile(r"[^\n]+")


def luhn(digits: str) -> bool:
    total = 0
    for i, d in enumerate(reversed(digits)):
        n = int(d) * (1 + i % 2)
        total += n - 9 * (n > 9)
    return total % 10 == 0


def _digits(text: str) -> str:
    return "".join(c for c in text if "0" <= c <= "9")


def _small(part: str) -> bool:
    part = part.lstrip("0")
    return len(part) <= 3 and int(part or "0") <= 255


def emails(text: str) -> Iterator[tuple[int, int]]:
    """What the leftmost search for local@domain.tld finds, in time linear in the text: each @ with the run of local
    characters before it, as far as the last match's end."""
    free = 0
    at = text.find("@")
    while at >= 0:
        start = at
        while start > free and text[start - 1] in LOCAL:
            start -= 1
        m = DOMAIN.match(text, at + 1) if start < at else None
        if m:
            free = m.end()
            yield start, free
        at = text.find("@", max(at + 1, free))


def quads(text: str) -> Iterator[tuple[int, int]]:
    """What the leftmost search for four numbers with dots between them finds, in time linear in the text: numbers joined
    by single dots, four at a time."""
    for m in NUMBERS.finditer(text):
        parts = m[0].split(".")
        at = m.start()
        for i in range(0, len(parts) - 3, 4):
            four = parts[i : i + 4]
            end = at + sum(map(len, four)) + 3
            if all(map(_small, four)):
                yield at, end
            at = end + 1


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, rank of the kind, end) of the base spans; matches that fail their test are dropped without a retry."""
    out = [(s, 0, e) for s, e in emails(text)]
    if DIGITAL.search(text):
        out += [(s, 1, e) for s, e in quads(text)]
        for m in CARD.finditer(text):
            if m.end() - m.start() >= 14 and 14 <= len(d := _digits(m[0])) <= 19 and luhn(d):
                out.append((m.start(), 2, m.end()))
        for m in PHONE.finditer(text):
            if 10 <= len(_digits(m[0])) <= 15:
                out.append((m.start(), 3, m.end()))
    return sorted(out)


def islands(text: str) -> Iterator[tuple[int, int]]:
    """Runs of words that hold a digit or an @, separated by one white-space character each."""
    lo = hi = -1
    pos = 0
    while m := DIGITAL.search(text, pos):
        start = m.start()
        while start > pos and not text[start - 1].isspace():
            start -= 1
        s = SPACE.search(text, m.end())
        end = s.start() if s else len(text)
        if lo >= 0 and start <= hi + 1:
            hi = end
        else:
            if lo >= 0:
                yield lo, hi
            lo, hi = start, end
        pos = end
    if lo >= 0:
        yield lo, hi


def reaches(text: str) -> Iterator[list[tuple[int, int]]]:
    """Tokens that candidate segments may hold, by line: those at most MOST - 1 tokens from one with a digit or an @.
    Stretches of a line that meet are one."""
    for line in LINE.finditer(text):
        if not TRIGGER.search(text, line.start(), line.end()):
            continue
        kept: list[tuple[int, int]] = []
        before: deque[tuple[int, int]] = deque(maxlen=MOST - 1)
        after = 0  # tokens that are still near the last trigger
        for m in TOKEN.finditer(text, line.start(), line.end()):
            if TRIGGER.match(text, m.start()):
                kept += before
                kept.append(m.span())
                before.clear()
                after = MOST - 1
            elif after:
                kept.append(m.span())
                after -= 1
            else:
                if kept and len(before) == MOST - 1:
                    yield kept
                    kept = []
                before.append(m.span())
        if kept:
            yield kept


def tokens(text: str, lo: int, hi: int) -> list[tuple[int, int]]:
    return [m.span() for m in TOKEN.finditer(text, lo, hi)]


def shape(found: list[str]) -> str:
    """The kinds of a segment's tokens: digits by number, words by case (markers as they are), other characters."""
    out = []
    for t in found:
        if t[0].isdigit():
            out.append(f"d{min(len(t), 5)}")
        elif t.isalpha():
            out.append(t.lower() if t in ("at", "dot") or t in TITLES else "U" if t.isupper() and len(t) > 1 else "X" if t[0].isupper() else "x")
        else:
            out.append(t)
    return "".join(out)


def features(text: str, start: int, end: int) -> list[str] | None:
    """Features of a whole segment; None for one that can be no entity."""
    s = text[start:end]
    if s[-1] in " (+.-[" or s[0] in " ).-]" or s.count(" ") > MOST_SPACES or "\n" in s or not TRIGGER.search(s):
        return None
    if s[0].isalpha() and not MARKED.search(s) and not s.startswith(TITLES):
        return None
    digits = _digits(s)
    n, letters = len(digits), sum(map(str.isalpha, s))
    dots = s.split(".")
    left, right = text[start - 1 : start], text[end : end + 1]
    out = ["bias", f"digits{min(n, 20) // 2}", f"letters{letters > 0}", f"at{min(s.count('@'), 2)}", f"dots{min(len(dots) - 1, 5)}"]
    if s.count("@") == 1:
        user, _, host = s.partition("@")
        out.append(f"mail{bool(user) and '.' in host and host[-1:].isalnum() and all(host.split('.'))}{bool(DOMAIN.fullmatch(host))}{all(c in LOCAL for c in user)}")
    elif not letters:
        if len(dots) == 4 and all(map(str.isdigit, dots)):
            out.append(f"quad{all(map(_small, dots)) if s.isascii() else False}")
        if 14 <= n <= 19:
            out += [f"card{luhn(digits) and not set(s) - set('0123456789 -')}", f"luhn{luhn(digits)}"]
        if 10 <= n <= 15:
            out.append(f"phone{s[0] == '+'}{not set(s) - set('0123456789 ().-+')}{s.count('+') > 1}")
        out.append(f"marks{''.join(sorted(set(s) - set('0123456789')))[:6]}")
    found = TOKEN.findall(s)
    out.append(f"shape{shape(found)}" if len(found) <= 9 else "long")
    if letters:
        out += [f"first{found[0].lower()}", f"last{found[-1].lower()}"]
        named = [t for t in found[1:] if t != "."]
        out.append(f"titled{found[0] in TITLES and bool(named) and all(t[0].isupper() and t.isalpha() for t in named)}{min(len(named), 4)}")
        out.append(f"written{WRITTEN.fullmatch(s) is not None}{n > 0}")
        out.append(f"placed{PLACED.fullmatch(s) is not None}{len(found)}")
    before = BEFORE.search(text, max(0, start - 20), start)
    out.append(f"before{before[1].lower() if before else ''}")
    out.append(f"left{'w' if left.isalnum() else 's' if not left or left.isspace() else 'p'}")
    out.append(f"right{'w' if right.isalnum() else 's' if not right or right.isspace() else 'p'}")
    return out


def triggers(text: str, toks: list[tuple[int, int]]) -> list[int]:
    """For each border, the number of the last trigger token before it; -1 if there is none."""
    out, last = [-1], -1
    for n, (start, _) in enumerate(toks):
        if TRIGGER.match(text, start):
            last = n
        out.append(last)
    return out


def ending(text: str, toks: list[tuple[int, int]], j: int, held: list[int]) -> Iterator[tuple[int, list[str]]]:
    """Where segments start that end before token j, and their features. The last trigger is in all."""
    for i in range(max(0, j - MOST), held[j] + 1):
        if (f := features(text, toks[i][0], toks[j - 1][1])) is not None:
            yield i, f


def segments(text: str, toks: list[tuple[int, int]]) -> list[list[tuple[int, list[str]]]]:
    """For each token at which a segment may end (its number + 1): where segments start, and their features."""
    held = triggers(text, toks)
    return [list(ending(text, toks, j, held)) for j in range(len(toks) + 1)]


class Field:
    """Weights of (kind, feature); an untyped token scores 0."""

    def __init__(self, weights: dict[tuple[int, str], float] | None = None):
        self.weights = weights or {}
        self.names = {f for _, f in self.weights}
        self.known: dict[tuple[str, ...], tuple[float, int]] = {}

    def score(self, kind: int, found: list[str]) -> float:
        get = self.weights.get
        return sum(get((kind, f), 0.0) for f in found)

    def typed(self, found: list[str]) -> tuple[float, int]:
        """The best kind for these features and its score less MARGIN; remembered, for few sets of features differ."""
        if (got := self.known.get(key := tuple([f for f in found if f in self.names]))) is None:
            if len(self.known) >= 50_000:
                self.known.clear()
            score, kind = max((self.score(k, found), -k) for k in range(len(FIELD)))
            self.known[key] = got = score - MARGIN, -kind
        return got

    def decode(self, text: str, toks: list[tuple[int, int]]) -> list[tuple[int, int, int]]:
        """The best segmentation's entities, as (start, kind, end) in characters.

        Uncut at any length: a token keeps a score, a border and a kind; features live while one border is settled."""
        if not self.weights:
            return []
        held = triggers(text, toks)
        best, back, kinds = array("d", [0.0]), array("q", [0]), array("b", [-1])
        for j in range(1, len(toks) + 1):
            top, start, typed = best[j - 1], j - 1, -1
            for i, found in ending(text, toks, j, held):
                s, kind = self.typed(found)
                if (s := best[i] + s) > top:
                    top, start, typed = s, i, kind
            best.append(top)
            back.append(start)
            kinds.append(typed)
        out, j = [], len(toks)
        while j:
            if kinds[j] >= 0:
                out.append((toks[back[j]][0], kinds[j], toks[j - 1][1]))
            j = back[j]
        return out[::-1]

    def fit(self, windows: list[tuple[str, list[tuple[int, int, int]]]]) -> Field:
        """Gradient ascent on the likelihood of the windows' gold segmentations, one window after another."""
        made = []
        for text, gold in windows:
            toks = tokens(text, 0, len(text))
            first, last = {s: i for i, (s, _) in enumerate(toks)}, {e: i + 1 for i, (_, e) in enumerate(toks)}
            want = {(first[s], last[e], k) for s, k, e in gold if s in first and e in last and last[e] - first[s] <= MOST}
            held = segments(text, toks)
            reach = {(i, j) for j in range(len(held)) for i, _ in held[j]}
            if all((i, j) in reach for i, j, _ in want):
                made.append((len(toks), held, want))
        for turn in range(ROUNDS):
            step = STEP / (1 + turn)
            for n, held, want in made:
                self._ascend(n, held, want, step)
        self.names = {f for _, f in self.weights}
        self.known.clear()
        return self

    def _ascend(self, n: int, held, want, step: float) -> None:
        scores = [[[self.score(k, f) for k in range(len(FIELD))] for _, f in held[j]] for j in range(n + 1)]
        for i, j, kind, p in self.marginals(n, held, scores):
            g = ((i, j, kind) in want) - p
            if abs(g) > 1e-3:
                for name in dict(held[j])[i]:
                    self.weights[kind, name] = self.weights.get((kind, name), 0.0) + step * g

    @staticmethod
    def marginals(n: int, held, scores) -> list[tuple[int, int, int, float]]:
        """(start, border after the end, kind, chance) of every segment and kind, by forward and backward sums."""
        ahead = [0.0] * (n + 1)  # log sums over segmentations of what comes before each border
        for j in range(1, n + 1):
            ahead[j] = _log_sum([ahead[j - 1]] + [ahead[i] + s for (i, _), each in zip(held[j], scores[j], strict=True) for s in each])
        after = [0.0] * (n + 1)  # and of what follows it
        terms: list[list[float]] = [[] for _ in range(n + 1)]
        for j in range(n, 0, -1):
            after[j] = 0.0 if j == n else _log_sum(terms[j])
            terms[j - 1].append(after[j])
            for (i, _), each in zip(held[j], scores[j], strict=True):
                terms[i] += [after[j] + s for s in each]
        return [
            (i, j, kind, exp(min(0.0, ahead[i] + s + after[j] - ahead[n])))
            for j in range(1, n + 1)
            for (i, _), each in zip(held[j], scores[j], strict=True)
            for kind, s in enumerate(each)
        ]


def _log_sum(values: list[float]) -> float:
    top = max(values)
    return top + log(sum(exp(v - top) for v in values))


# Words that generated examples are made of.
GIVEN = "Anna John Maria Peter Laura Paul Nina Mark Sofia David Julia Tom Elena Hugo Clara Felix".split()
FAMILY = "Smith Novak Rossi Garcia Weber Martin Kowalski Jones Silva Meyer Brown Dubois Costa Fischer".split()
PLACES = "Oak Mill Church Baker Green Park Lake Station Victoria Maple Hill River".split()
WAYS = "Street Road Avenue Lane Drive Square Court Place St Rd Ave".split()
ENDS = "com org net edu de fr es io".split()
ASIDE = (
    "on 2024-01-0{0}", "at 1{0}:30", "price {0}2.50 euro", "version {0}.2.3", "{0}2 of 30", "pages {0}10-995", "section {0}.{0}.1", "the dot on the map", "look at the dot",
    "1,23{0},567", "order {0}2345678", "in 199{0} and 2003", "{0}.5 percent", "a {0}-year plan", "Prof of the year", "dot by dot", "{0}00 Green apples",
)


def examples(each: int, seed: int = 11, given: list[str] = GIVEN, family: list[str] = FAMILY, places: list[str] = PLACES) -> list[tuple[str, list[tuple[int, int, int]]]]:
    """Windows (text, gold spans): `each` of every form that the patterns miss, between made-up words, and as many of
    each kind of number or phrase that is no personal data."""
    rng = random.Random(seed)
    pick, some = rng.choice, lambda n: "".join(rng.choices("0123456789", k=n))
    syllables = "ba ce di fo gu la me ni po ru sa te vi zo en ar".split()
    word = lambda: "".join(rng.choices(syllables, k=rng.randint(1, 3)))

    def card() -> str:
        body = "4" + some(14)
        return next(body + d for d in "0123456789" if luhn(body + d))

    def forms() -> Iterator[tuple[int, str]]:
        user, host, end = pick((word(), f"{pick(given).lower()}.{pick(family).lower()}", f"{word()}{some(2)}")), word(), pick(ENDS)
        area, mid, last = str(rng.randint(2, 9)) + some(2), some(3), some(4)
        for form in ("{} [at] {} [dot] {}", "{} (at) {} (dot) {}", "{} at {} dot {}", "{} @ {} . {}", "{}[at]{}.{}", "{} (at) {}.{}"):
            yield 0, form.format(user, host, end)
        quad = [str(rng.randint(0, 255)) for _ in range(4)]
        yield 1, "[.]".join(quad)
        yield 1, " . ".join(quad)
        number = card()
        yield 2, ".".join(number[i : i + 4] for i in range(0, 16, 4))
        yield 2, "/".join(number[i : i + 4] for i in range(0, 16, 4))
        for form in ("({}) {}-{}", "{}-{}-{}", "0{} {} {}", "{}.{}.{}", "({}) {} {}", "0{}/{}{}"):
            yield 3, form.format(area, mid, last)
        for title in TITLES:
            yield 4, f"{title}{pick(('', '.'))} {pick((pick(given) + ' ', '', pick(given)[0] + '. '))}{pick(family)}"
        way = pick(WAYS)
        yield 5, f"{rng.randint(1, 300)}{pick(('', '', 'A', 'b'))} {pick(places)} {way}"
        yield 5, f"{rng.randint(1, 99)} {pick(given)} {pick(family)} {way}"

    out = []
    for _ in range(each):
        for kind, form in forms():
            before = " ".join(word() for _ in range(rng.randint(0, 3)))
            lead = f"{before} {pick(('', 'call ', 'mail ', 'from ', 'see ', 'to '))}".lstrip()
            out.append((f"{lead}{form}{pick((' ', ', ', '. '))}{word()} {word()}", [(len(lead), kind, len(lead) + len(form))]))
        out += [(f"{word()} {x.format(rng.randint(1, 9))} {word()}", []) for x in ASIDE]
    return out


#: Generated windows of each form that the field is fitted on.
SAMPLE_FORMS = 30


def windows_of(text: str) -> list[tuple[str, list[tuple[int, int, int]]]]:
    """Training windows of a text: islands of up to 160 characters with their gold spans, the first four that hold each
    kind and the first four without base spans."""
    gold = base_spans(text)
    out, room = [], [4] * (len(KINDS) + 1)
    for lo, hi in islands(text):
        if hi - lo <= 160:
            left = max(0, lo - 12)
            inside = [(s - left, k, e - left) for s, k, e in gold[bisect_left(gold, (lo,)) : bisect_left(gold, (hi,))] if e <= hi]
            if all(a[2] <= b[0] for a, b in zip(inside, inside[1:], strict=False)) and any(room[k] > 0 for k in kinds_of(inside)):
                for k in kinds_of(inside):
                    room[k] -= 1
                out.append((text[left : hi + 1], inside))
    return out


def kinds_of(gold: list[tuple[int, int, int]]) -> set[int]:
    """Kinds among the spans of a window; len(KINDS) for none."""
    return {k for _, k, _ in gold} or {len(KINDS)}


def fit(docs: DataFrame, text_col: str = "text") -> Field:
    """The field, fitted on at most SAMPLE_WINDOWS windows that hold each of KINDS, and as many without base spans.

    They are those of least hash among the windows of all documents, equal ones counted once, so a rare kind has its
    windows however common another one is. Generated windows, SAMPLE_FORMS of each form, come beside them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        best: list[dict] = [{} for _ in range(len(KINDS) + 1)]
        for b in sliced(batches):
            for t in b.column(0).to_pylist():
                for w, g in windows_of(t or ""):
                    key = sha256_hex(f"{w}\0{g}")
                    for k in kinds_of(g):
                        best[k][key] = (w, [x for span in g for x in span])
                        if len(best[k]) >= 4 * SAMPLE_WINDOWS:
                            best[k] = dict(sorted(best[k].items())[:SAMPLE_WINDOWS])
        rows = [(k, key, *x) for k, held in enumerate(best) for key, x in sorted(held.items())[:SAMPLE_WINDOWS]]
        columns = zip((pa.int32(), pa.string(), pa.string(), pa.list_(pa.int64())), range(4), strict=True)
        yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for t, i in columns], names=["kind", "key", "text", "gold"])

    found = docs.select(F.col(text_col).cast("string")).mapInArrow(run, "kind int, key string, text string, gold array<bigint>")
    found = cut(found, "pii-windows")  # SAMPLE_WINDOWS of each kind at most for each task
    rows = {}
    for k in range(len(KINDS) + 1):
        least = found.where(F.col("kind") == k).select("key", "text", "gold").distinct().orderBy("key").limit(SAMPLE_WINDOWS)
        rows |= {r["key"]: r for r in least.collect()}
    windows = [(r["text"], [tuple(r["gold"][i : i + 3]) for i in range(0, len(r["gold"]), 3)]) for _, r in sorted(rows.items())]
    return Field().fit(windows + examples(SAMPLE_FORMS))


def find(text: str, field: Field) -> list[tuple[int, int, int]]:
    """Base spans, and the field's spans that touch none of them, by start and kind."""
    base = base_spans(text)
    if not field.weights:
        return base
    more = []
    for toks in reaches(text):
        more += field.decode(text, toks)
    if not more:
        return base
    out, held = list(base), sorted((s, e) for s, _, e in base)
    at = 0
    for s, k, e in sorted(more):
        while at < len(held) and held[at][1] <= s:
            at += 1
        if not any(a < e and s < b for a, b in held[max(0, at - 4) : at + 4]):
            out.append((s, k, e))
    return sorted(out)


def find_pii(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", field: Field | None = None) -> DataFrame:
    """One row for each of docs: id, spans and base (kind, start, end in code points, end exclusive; by start, then
    kind in the order of FIELD): all spans, and those of the patterns alone.

    Null counts as empty, which has no span. The field is fitted on docs unless given. Only id and text are read."""
    field = field or fit(docs, text_col)

    def make():
        pack = lambda spans: [{"kind": FIELD[k], "start": s, "end": e} for s, k, e in spans]

        def work(texts):
            return [[pack(find(t or "", field)) for t in texts], [pack(base_spans(t or "")) for t in texts]]

        return work

    return map_texts(docs, [F.col(id_col), F.col(text_col).cast("string")], [T.StructField("spans", SPANS), T.StructField("base", SPANS)], make)
