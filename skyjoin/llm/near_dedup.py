"""Near-duplicate documents by HyperMinHash registers, banding, corrected estimates and exact verification.

Every document's set of word shingles is hashed once. The hash's top bits choose a register; a register keeps its
smallest hash as a leading-zero count and some mantissa bits (published HyperMinHash sketch). Four registers make
a band of eight bytes, and documents that agree on a band are candidates. Candidates pass a size test and the
sketch's Jaccard estimate, corrected for register collisions, before whole shingle sets are compared.

Groups of copies are never expanded into pairs. Equal sets count once. Each bucket first links its members to two
hubs, one of them the member with the most candidates, which in a group of edited copies is the text they were
made from. What shares a bucket with members of another component after that is gathered into clusters, and a
cluster's blocks are compared in tasks of bounded size that give back links only."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import cut, join_ids, map_texts, unused, use

REGISTERS_LOG2 = 7
REGISTERS = 1 << REGISTERS_LOG2
MANTISSA = 10
PER_BAND = 4
BANDS = REGISTERS // PER_BAND
#: Members of a cluster beyond which its buckets are compared one by one, and rows of a block; a task holds two blocks.
CLUSTER, BLOCK = 4_000, 500
#: Standard deviations that an estimate may lie under the threshold and still be verified.
SLACK = 5.0
WORD_CACHE = 150_000


class _Words(dict):
    """Word -> 64-bit hash; emptied when full."""

    def __missing__(self, word: bytes) -> int:
        if len(self) >= WORD_CACHE:
            self.clear()
        self[word] = h = xxhash.xxh3_64_intdigest(word)
        return h


def _hashes() -> _Words:
    return use("near_dedup").setdefault("words", _Words())


_ODD = np.random.default_rng(20240229).integers(1, 2**63, 64, dtype=np.uint64) | np.uint64(1)


_SEEDS = np.random.default_rng(20240301).integers(1, 2**63, REGISTERS, dtype=np.uint64)
_FULL = np.uint64(2**64 - 1)


def _mix(x: np.ndarray) -> np.ndarray:
    """The finishing steps of the published SplitMix64 generator."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def shingle_hashes(text: str | None, words: int) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the word shingles of a whole text.

    Words are what ASCII white space separates, A-Z in lower case; a text of fewer words than a shingle is one
    shingle, and a text without words has none."""
    found = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not found:
        return np.empty(0, np.uint64)
    h = np.fromiter(map(_hashes().__getitem__, found), np.uint64, len(found))
    if len(found) < words:
        total = np.full(1, len(found), np.uint64)
        for x in h:
            total = _mix(total + x)
        return total
    n = len(h) - words + 1
    total = h[:n] * _ODD[0]
    for i in range(1, words):
        total += h[i : i + n] * _ODD[i % 64]
    return np.unique(_mix(total))


def _compressed(low: np.ndarray, used: np.ndarray) -> np.ndarray:
    """Leading zeros and mantissa of the least hashes of registers, 0 for those not used."""
    zeros = np.clip(64 - np.frexp(low.astype(np.float64))[1], 0, 62)
    mantissa = (low << (zeros + 1).astype(np.uint64)) >> np.uint64(64 - MANTISSA)
    return np.where(used, ((zeros + 1) << MANTISSA).astype(np.uint16) | mantissa.astype(np.uint16), np.uint16(0))


def registers(hashes: np.ndarray) -> np.ndarray:
    """The sketch of a set: a uint16 for each register, 0 where no element fell."""
    low, used = np.zeros(REGISTERS, np.uint64), np.zeros(REGISTERS, bool)
    if len(hashes):
        at = (hashes >> np.uint64(64 - REGISTERS_LOG2)).astype(np.int64)
        first = np.flatnonzero(np.concatenate(([True], at[1:] != at[:-1])))  # sorted, so each register's least comes first
        low[at[first]], used[at[first]] = hashes[first] << np.uint64(REGISTERS_LOG2), True
    return _compressed(low, used)


def size_classes(n: int) -> range:
    """Register counts (as powers of two) by which a set of n elements is banded.

    A register should see two elements or more: with fewer, a band would rest on a single element, and whatever shares
    that one would be a candidate. Sets that can link differ in size by a fifth at most; one near a border between
    classes is banded in both."""
    least, most = (min(REGISTERS_LOG2, max(2, int(x).bit_length() - 2)) for x in (n * 0.79, n * 1.27 + 1))
    return range(least, most + 1)


def band_keys(hashes: np.ndarray) -> np.ndarray:
    """The band keys of a set, about BANDS for each class: four compressed registers each, empty bands left out.

    A class of fewer registers than REGISTERS makes up for it by as many hash orders, so that all classes have the
    same number of bands, and miss a pair of the threshold's similarity as rarely: (1 - 0.8^4)^32 is 5e-8."""
    out = []
    for size in size_classes(len(hashes)) if len(hashes) else ():
        orders = REGISTERS >> size
        if orders == 1:
            bands = registers(hashes).view(np.int64)
        else:
            mixed = _mix(hashes[None, :] + _SEEDS[:orders, None])
            at = (mixed >> np.uint64(64 - size)).astype(np.int64) + (np.arange(orders) << size)[:, None]
            low = np.full(REGISTERS, _FULL)
            np.minimum.at(low, at.ravel(), (mixed << np.uint64(size)).ravel())
            bands = _compressed(low, low != _FULL).view(np.int64)
        place = np.flatnonzero(bands)
        out.append(_mix(bands[place].view(np.uint64) + (place + 64 * size).astype(np.uint64) * _ODD[2]))
    return np.concatenate(out).view(np.int64) if out else np.empty(0, np.int64)


def sketches(docs: DataFrame, id_col: str, text_col: str, words: int) -> DataFrame:
    """(id, n, sum, xor, bands, keys): the size of each set, two order-free 64-bit digests of it, its registers, its
    band keys."""

    def make():
        def work(texts):
            n, total, mixed, bands, keys = [], [], [], [], []
            for text in texts:
                h = shingle_hashes(text, words)
                n.append(len(h))
                total.append(int(h.sum(dtype=np.uint64).view(np.int64)) if len(h) else 0)
                mixed.append(int(np.bitwise_xor.reduce(_mix(h + _ODD[1])).view(np.int64)) if len(h) else 0)
                bands.append(registers(h).view(np.int64))
                keys.append(band_keys(h))
            return [n, total, mixed, _lists(bands), _lists(keys)]

        return work

    long, longs = T.LongType(), T.ArrayType(T.LongType(), False)
    fields = [T.StructField("n", long), T.StructField("sum", long), T.StructField("xor", long), T.StructField("bands", longs), T.StructField("keys", longs)]
    return map_texts(docs, [F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text")], fields, make)


def estimate(a: np.ndarray, b: np.ndarray, na: np.ndarray, nb: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Corrected Jaccard estimates of pairs of sketches (rows of uint16) and the registers that either uses.

    Equal registers include chance collisions; their published approximate number, 0.169919487 times registers
    times 2^-mantissa, scaled by how alike the two sizes are, is taken off."""
    used = ((a | b) != 0).sum(1)
    same = ((a == b) & (a != 0)).sum(1)
    ratio = np.maximum(na, nb) / np.maximum(np.minimum(na, nb), 1)
    chance = 0.169919487 * used / 2**MANTISSA * (4 * ratio / (1 + ratio) ** 2)
    return np.maximum(same - chance, 0) / np.maximum(used, 1), used


def _likely(pairs: DataFrame, classes: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b) whose estimate may stand for a similarity of the threshold."""
    side = lambda x: classes.select(F.col("id").alias(x), F.col("n").alias(f"n{x}"), F.col("bands").alias(f"k{x}"))
    wide = pairs.join(side("a").hint("merge"), "a").join(side("b").hint("merge"), "b").select("a", "b", "na", "nb", "ka", "kb")
    t = percent / 100

    def run(batches):
        for x in batches:
            if not x.num_rows:
                continue
            a, b = (x.column(i).flatten().to_numpy(zero_copy_only=False).astype(np.int64).view(np.uint16).reshape(-1, REGISTERS) for i in (4, 5))
            na, nb = (x.column(i).to_numpy(zero_copy_only=False) for i in (2, 3))
            j, used = estimate(a, b, na, nb)
            ok = j >= t - (SLACK * np.sqrt(t * (1 - t) * used) + 1) / np.maximum(used, 1)
            yield pa.RecordBatch.from_arrays([x.column(0), x.column(1)], names=["a", "b"]).filter(pa.array(ok))

    kept = T.StructType([T.StructField(c, wide.schema[c].dataType) for c in ("a", "b")])
    return wide.mapInArrow(run, kept)


def _sets(ids: DataFrame, docs: DataFrame, id_col: str, text_col: str, words: int, tag: str) -> DataFrame:
    """(__id, set) of the documents of some ids (__id): their sorted shingle hashes."""
    texts = docs.select(F.col(id_col).alias("__id"), F.col(text_col).cast("string").alias("__text"))
    field = [T.StructField("set", T.ArrayType(T.LongType(), False))]

    def make():
        return lambda texts: [_lists([shingle_hashes(t, words) for t in texts])]

    return cut(map_texts(join_ids(texts, cut(ids, f"{tag}-ids"), "__id", "left_semi"), [F.col("__id"), F.col("__text")], field, make), f"{tag}-sets")


def _lists(arrays: list[np.ndarray]) -> pa.Array:
    ends = np.concatenate(([0], np.cumsum([len(x) for x in arrays]))).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(arrays).view(np.int64)), type=pa.list_(pa.field("element", pa.int64(), False)))


def _verified(pairs: DataFrame, docs: DataFrame, id_col: str, text_col: str, words: int, percent: int, tag: str) -> DataFrame:
    """Pairs (a, b) of the threshold's similarity by their whole shingle sets."""
    pairs = cut(pairs, f"{tag}-likely")
    sets = _sets(pairs.select(F.explode(F.array("a", "b")).alias("__id")).distinct(), docs, id_col, text_col, words, tag)
    side = lambda x: sets.select(F.col("__id").alias(x), F.col("set").alias(f"s{x}"))
    both = pairs.join(side("a").hint("merge"), "a").join(side("b").hint("merge"), "b")
    both = both.select("a", "b", F.size("sa").alias("na"), F.size("sb").alias("nb"), F.size(F.array_intersect("sa", "sb")).alias("both"))
    return cut(both.where(F.lit(100) * F.col("both") >= F.lit(percent) * (F.col("na") + F.col("nb") - F.col("both"))).select("a", "b"), f"{tag}-links")


def components(links: DataFrame, tag: str = "cc") -> DataFrame:
    """(id, component) of every id in links (a, b): the least id that can be reached.

    Alternates the published large-star and small-star steps; each round's links are a table in the shared folder."""
    at = cut(links.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b").distinct(), tag)
    state = None
    while True:
        now = at.agg(F.count("*").alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("h")).first()
        if tuple(now) == state or not now["n"]:
            break
        state = tuple(now)
        two = at.unionByName(at.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = cut(two.groupBy("a").agg(F.least(F.col("a"), F.min("b")).alias("m")), f"{tag}-least")
        large = two.join(least, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b"))
        large = cut(large.where("a <> b").distinct(), f"{tag}-large")
        least = cut(large.groupBy("a").agg(F.min("b").alias("m")), f"{tag}-min")
        small = large.join(least, "a").select(F.explode(F.array(F.struct("a", F.col("m").alias("b")), F.struct(F.col("b").alias("a"), F.col("m").alias("b")))).alias("x"))
        small = small.select(F.col("x.a").alias("a"), F.col("x.b").alias("b"))
        at = cut(small.where("a <> b").distinct(), tag)
    roots = at.select(F.col("b").alias("id"), F.col("b").alias("component")).distinct()
    return at.select(F.col("a").alias("id"), F.col("b").alias("component")).unionByName(roots)


def _compare(ids: np.ndarray, sets: list[np.ndarray], labels: np.ndarray, blocks: np.ndarray, percent: int) -> list[tuple[int, int]]:
    """Links between rows of different labels, likeliest first; a link joins the labels, so no more than that are found.

    With two kinds of blocks, only rows of different blocks are compared."""
    sizes = np.array([len(x) for x in sets])
    sketch = np.stack([registers(x) for x in sets])
    two, t, out = blocks.min() != blocks.max(), percent / 100, []
    for i in range(len(ids) - 1):
        rest = slice(i + 1, None)
        near = (labels[rest] != labels[i]) & (sizes[rest] * 100 >= sizes[i] * percent) & (sizes[i] * 100 >= sizes[rest] * percent)
        if two:
            near &= blocks[rest] != blocks[i]
        at = np.flatnonzero(near) + i + 1
        if not len(at):
            continue
        j, used = estimate(sketch[at], sketch[i][None, :], sizes[at], np.full(len(at), sizes[i]))
        ok = j >= t - (SLACK * np.sqrt(t * (1 - t) * used) + 1) / np.maximum(used, 1)
        at, j = at[ok], j[ok]
        for k in at[np.argsort(-j, kind="stable")]:
            if labels[k] == labels[i]:
                continue
            both = np.concatenate((sets[i], sets[k]))
            both.sort()
            shared = int((both[1:] == both[:-1]).sum())
            if 100 * shared >= percent * (sizes[i] + sizes[k] - shared):
                out.append((int(ids[i]), int(ids[k])))
                labels[labels == labels[k]] = labels[i]
    return out


def _cross(rows: DataFrame, docs: DataFrame, id_col: str, text_col: str, words: int, percent: int) -> DataFrame:
    """Links (a, b) between members of a bucket in different components; rows (bucket, id, component)."""
    mixed = rows.groupBy("bucket").agg(F.min("component").alias("x"), F.max("component").alias("y"), F.min("id").alias("first")).where("x <> y")
    rows = cut(rows.join(cut(mixed.select("bucket", "first"), "near-mixed"), "bucket"), "near-mixed-rows")
    links = rows.select(F.col("id").alias("a"), F.col("first").alias("b"))
    cluster = components(links, "near-clusters").select("id", F.col("component").alias("cluster"))
    sizes = cut(cluster.groupBy("cluster").agg(F.count("*").alias("m")), "near-cluster-sizes")
    cluster = cut(cluster.join(sizes, "cluster"), "near-clustered")
    small = cluster.where(F.col("m") <= CLUSTER).select(F.concat(F.lit("c"), F.col("cluster").cast("string")).alias("unit"), "id", "m")
    large = rows.join(cluster.where(F.col("m") > CLUSTER).select("id").hint("merge"), "id", "left_semi").select("bucket", "id")
    counts = cut(large.groupBy("bucket").agg(F.count("*").alias("m")), "near-large")
    large = large.join(counts, "bucket").select(F.concat(F.lit("b"), F.col("bucket").cast("string")).alias("unit"), "id", "m")
    labels = rows.groupBy("id").agg(F.min("component").alias("component"))
    many = F.ceil(F.col("m") / BLOCK)
    units = small.unionByName(large).join(labels.hint("merge"), "id").withColumn("block", F.pmod(F.xxhash64("id"), many))
    units = units.withColumn("other", F.explode(F.sequence(F.lit(0).cast("bigint"), many - 1)))
    units = units.select("unit", F.least("block", "other").alias("lo"), F.greatest("block", "other").alias("hi"), "block", "id", F.xxhash64("component").alias("label"))
    sets = _sets(rows.select(F.col("id").alias("__id")).distinct(), docs, id_col, text_col, words, "near-cross")
    units = units.join(sets.withColumnRenamed("__id", "id").hint("merge"), "id")
    kind = pa.list_(pa.int64())

    def links_of(table: pa.Table) -> pa.Table:
        ids = table.column("id")
        sets = [np.asarray(x.values.to_numpy(zero_copy_only=False), np.int64).view(np.uint64) for x in table.column("set").cast(kind)]
        found = _compare(np.arange(len(ids)), sets, table.column("label").to_numpy().copy(), table.column("block").to_numpy(), percent)
        pick = lambda side: ids.take(pa.array([x[side] for x in found], pa.int64()))
        return pa.table({"a": pick(0), "b": pick(1)})

    schema = T.StructType([T.StructField(c, units.schema["id"].dataType) for c in ("a", "b")])
    return cut(units.groupBy("unit", "lo", "hi").applyInArrow(links_of, schema).distinct(), "near-cross-links")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 5, percent: int = 80) -> DataFrame:
    """One row for each of docs: id, n_shingles, component_id, kept.

    Documents link where 100 * intersection >= percent * union of their shingle sets; component_id is the least id
    reachable over links, itself included; kept is whether that is its own. Texts that are null, empty or white
    space have no shingle and link with nothing. Rows with equal sets are linked without any comparison. Rows
    that repeat an id count as one id. Only id and text are read, so other columns cannot clash; an empty table
    gives an empty result."""
    base = cut(sketches(docs, id_col, text_col, words), "near-sketch")
    key = ["n", "sum", "xor"]
    classes = base.where("n > 0").groupBy(*key).agg(F.min("id").alias("id"), F.count("*").alias("rows"), F.first("bands").alias("bands"), F.first("keys").alias("keys"))
    classes = cut(classes, "near-classes")
    bands = classes.select("id", "n", F.explode("keys").alias("bucket"))
    counts = cut(bands.groupBy("bucket").agg(F.count("*").alias("m")).where("m > 1"), "near-counts")
    rows = cut(bands.join(counts, "bucket"), "near-buckets")
    degree = rows.groupBy("id").agg(F.sum("m").alias("degree"))
    ranked = rows.join(degree.hint("merge"), "id")
    central, drawn = F.col("degree") * 2**16 + F.pmod(F.xxhash64("id"), F.lit(2**16)), F.xxhash64("id")
    picked = [F.max_by(c, central).alias(f"{c}1") for c in ("id", "n")] + [F.min_by(c, drawn).alias(f"{c}2") for c in ("id", "n")]
    hubs = cut(ranked.groupBy("bucket").agg(*picked), "near-hubs")
    star = rows.join(hubs, "bucket").select("id", "n", F.explode(F.array(*(F.struct(F.col(f"id{i}").alias("hub"), F.col(f"n{i}").alias("hub_n")) for i in (1, 2)))).alias("h"))
    star = star.select("id", "n", "h.hub", "h.hub_n").where((F.col("id") != F.col("hub")) & (F.col("n") * 100 >= F.col("hub_n") * percent) & (F.col("hub_n") * 100 >= F.col("n") * percent))
    star = star.select(F.least("id", "hub").alias("a"), F.greatest("id", "hub").alias("b")).distinct()
    links = _verified(_likely(star, classes, percent), docs, id_col, text_col, words, percent, "near-star")
    found = cut(components(links, "near-cc"), "near-found")
    rows = rows.select("bucket", "id").join(found.hint("merge"), "id", "left").select("bucket", "id", F.coalesce("component", "id").alias("component"))
    more = _cross(rows, docs, id_col, text_col, words, percent)
    if not more.isEmpty():
        found = cut(components(links.unionByName(more), "near-cc"), "near-found")
    linked = classes.join(found.hint("merge"), "id", "left").where("rows > 1 or component is not null")
    linked = cut(linked.select(*key, F.coalesce("component", "id").alias("component")), "near-linked")
    out = base.select("id", *key).join(linked.hint("merge"), key, "left")
    component = F.coalesce("component", "id")
    return out.select(F.col("id").alias(id_col), F.col("n").alias("n_shingles"), component.alias("component_id"), F.col("id").eqNullSafe(component).alias("kept"))


def keep(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 5, percent: int = 80) -> DataFrame:
    """docs, all columns, with one document of each near-duplicate component: the one of the least id.

    A document is an id: rows that share one stay or go together, whatever their texts, so ids should be unique (exact
    dedup leaves one of rows that repeat). Texts without words stay; an empty table stays empty; columns may have any
    name. Texts are shuffled only if the dropped ids exceed BROADCAST_ROWS."""
    found = near_duplicates(docs, id_col, text_col, words, percent)
    name = unused(docs, "id")["id"]
    drop = cut(found.where("not kept").select(F.col(id_col).alias(name)).distinct(), "near-drop")
    out = join_ids(docs.withColumn(name, F.col(id_col)), drop, name, "left_anti")
    return out.select(*(F.col(f"`{c}`") for c in docs.columns))
