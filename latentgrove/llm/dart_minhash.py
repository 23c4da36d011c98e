"""Near-duplicate classes by weighted minwise hashing with darts.

Every element (a word shingle) owns a plane of weight by time, on which darts
fall at unit density, at places drawn from the element's hash and so alike in
all documents. A document sees the darts below its elements' weights. Each dart
belongs to one of ``k`` coordinates, and a signature keeps the earliest dart of
each. Two signatures agree at a coordinate with the probability of the weighted
Jaccard similarity. Time is walked in slabs of doubling length, just far enough
that k coordinates are met, so a signature costs about one step per element and
slab and k log k darts, not k steps per element.

Signatures are cut into bands. Documents that share a band meet, each with each:
in a small bucket as pairs, in a larger one as blocks of signatures, which put out
no more than the links that connect its members. Sure estimates make classes.
Doubtful ones join classes to crowds, and within a crowd every two texts of
different classes are compared on their exact shingle counts, again by blocks. So
neither a foreign leader, nor a chain of edits, nor a passage shared by very many
documents hides a link, and no table holds the pairs of a large group.

Defined results: exact copies (equal word sequences) always share a class;
documents without words share one only with the same text; null texts and texts
below ``words`` words join no near copy; equal ids keep a row each; an empty
table gives no row; extra columns take no part. The class id is the smallest id.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .components import components, merged
from .store import discard, table
from .text import ascii_lower, text_of, words

_M1, _M2, _M3 = (np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xBF58476D1CE4E5B9, 0x94D049BB133111EB))


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser, elementwise."""
    x = x + _M1
    x = (x ^ (x >> np.uint64(30))) * _M2
    x = (x ^ (x >> np.uint64(27))) * _M3
    return x ^ (x >> np.uint64(31))


def unit(x: np.ndarray) -> np.ndarray:
    return (x >> np.uint64(11)).astype(np.float64) * 2.0**-53


#: Area up to which the number of darts is drawn at once; exp(-area) stays far above the least float.
AREA = 256.0


def _poisson(cell: np.ndarray, area: float) -> np.ndarray:
    """Numbers of darts in cells of that area, from their hashes; large cells are drawn in equal parts."""
    parts = max(1, int(np.ceil(area / AREA)))
    if parts > 1:
        return sum(_poisson(mix(cell + np.uint64(j)), area / parts) for j in range(parts))
    u = unit(mix(cell))
    n, p = np.zeros(len(u), np.int64), np.exp(-area)
    at, total = 0, p
    while (more := u >= total).any() and at < 60 + 10 * area:
        n += more
        at += 1
        p *= area / at
        total += p
    return n


class Darts:
    """Signatures of ``k`` coordinates. ``base``: time at which the first slab ends."""

    def __init__(self, k: int = 120, seed: int = 1, base: float = 2.0**-6):
        self.k, self.base = k, base
        self.seed = mix(np.array([seed], np.uint64))
        self.target = k * np.log(k) + 2 * k

    def _slab(self, owner: np.ndarray, element: np.ndarray, weight: np.ndarray, slab: int, best: np.ndarray, name: np.ndarray) -> None:
        """Throw the darts of one time slab for elements of documents ``owner`` and keep the earliest."""
        start = 0.0 if slab == 0 else self.base * 2.0 ** (slab - 1)
        length = self.base if slab == 0 else start
        level = 0
        while len(element):
            # weight slabs [0, 1), [1, 2), [2, 4), ...
            low, width = (0.0, 1.0) if level == 0 else (2.0 ** (level - 1), 2.0 ** (level - 1))
            cell = mix(element + self.seed + mix(np.array([slab * 64 + level], np.uint64)))
            n = _poisson(cell, width * length)
            has = np.flatnonzero(n)
            if len(has):
                at = np.repeat(has, n[has])
                nth = np.arange(len(at)) - np.repeat(np.cumsum(n[has]) - n[has], n[has])
                dart = mix(cell[at] ^ mix(nth.astype(np.uint64) + _M1))
                seen = low + width * unit(mix(dart + _M1)) < weight[at]
                at, dart = at[seen], dart[seen]
                time = start + length * unit(mix(dart + _M2))
                spot = owner[at] * self.k + (mix(dart + _M3) % np.uint64(self.k)).astype(np.int64)
                order = np.lexsort((dart, time))[::-1]  # the earliest is written last
                spot, time, dart = spot[order], time[order], dart[order]
                first = time < best[spot]
                spot, time, dart = spot[first], time[first], dart[first]
                best[spot], name[spot] = time, dart
            level += 1
            up = weight > 2.0 ** (level - 1)
            owner, element, weight = owner[up], element[up], weight[up]

    def signatures(self, owner: np.ndarray, element: np.ndarray, weight: np.ndarray, n: int) -> np.ndarray:
        """n x k dart names; rows without elements are all ones. owner: row of each element."""
        best, name = np.full(n * self.k, np.inf), np.full(n * self.k, np.uint64(2**64 - 1))
        total = np.bincount(owner, weight, n)
        # slabs until the expected number of darts is reached, then on while a coordinate is empty
        need = np.ceil(np.log2(np.maximum(1e-300, self.target / np.maximum(total, 1e-300) / self.base))).clip(0, 900)
        slab, live = 0, total > 0
        while live.any():
            mine = live[owner]
            self._slab(owner[mine], element[mine], weight[mine], slab, best, name)
            empty = np.isinf(best.reshape(n, self.k)).any(1)
            slab += 1
            live &= (slab <= need) | empty
        return name.reshape(n, self.k)


def shingles(hashes: np.ndarray, ends: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, shingle, count) of rows of word hashes; ends: where each row stops."""
    if len(hashes) < size:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64), np.zeros(0)
    h = np.zeros(len(hashes) - size + 1, np.uint64)
    for j in range(size):
        h = mix(h ^ hashes[j : len(h) + j])
    row = np.searchsorted(ends, np.arange(len(h)), "right")
    inside = np.arange(len(h)) + size <= ends[row]
    row, h = row[inside], h[inside]
    order = np.lexsort((h, row))
    row, h = row[order], h[order]
    new = np.ones(len(h), bool)
    new[1:] = (row[1:] != row[:-1]) | (h[1:] != h[:-1])
    at = np.flatnonzero(new)
    return row[at], h[at], np.diff(np.append(at, len(h))).astype(np.float64)


#: Words whose darts are thrown at once, unless one text alone has more.
WORDS = 1 << 18


def _slices(batch, col: int, rows: int):
    """The batch in runs of at most ``rows`` rows and about WORDS words."""
    _, ends = _hashes(batch, col)
    at = 0
    while at < batch.num_rows:
        base = ends[at - 1] if at else 0
        stop = min(at + rows, max(at + 1, int(np.searchsorted(ends, base + WORDS, "right"))))
        yield batch.slice(at, stop - at)
        at = stop


def _hashes(batch, col: int) -> tuple[np.ndarray, np.ndarray]:
    arr = batch.column(col)
    offsets = np.asarray(arr.offsets)
    return np.asarray(arr.flatten()).view(np.uint64), (offsets[1:] - offsets[0]).astype(np.int64)


def _word_rows(docs: DataFrame, doc_id: str, text: str) -> DataFrame:
    """(id, th long, node binary, hw array<long>): id, hash of the very text, hash of its word sequence, hashes of its words."""
    w = docs.select(F.col(doc_id).alias("id"), text_of(text).alias("t"), F.col(text).isNull().alias("none")).withColumn("w", words(ascii_lower(F.col("t"))))
    named = F.when(F.col("none"), F.concat(F.lit("null "), F.coalesce(F.col("id").cast("string"), F.lit("")))).when(F.size("w") == 0, F.concat(F.lit("raw "), F.md5("t"))).otherwise(F.concat(F.lit("words "), F.array_join("w", " ")))
    return w.select("id", F.when(~F.col("none"), F.xxhash64("t")).alias("th"), F.unhex(F.md5(named)).alias("node"), F.transform("w", lambda x: F.xxhash64(x)).alias("hw"))


def sign(docs: DataFrame, k: int = 120, band: int = 5, size: int = 5, doc_id: str = "doc_id", text: str = "text", rows: int = 256) -> DataFrame:
    """(id, th, node, sig array<int>, keys array<long>): signatures and band keys; both null where no shingle is."""

    def run(batches):
        darts = Darts(k)
        for whole in batches:
            for batch in _slices(whole, 3, rows):
                h, ends = _hashes(batch, 3)
                row, element, weight = shingles(h, ends, size)
                sig = darts.signatures(row, element, weight, batch.num_rows)
                none = ~np.isin(np.arange(batch.num_rows), row)
                key = np.zeros((batch.num_rows, k // band), np.uint64) + np.arange(k // band, dtype=np.uint64)
                for j in range(band):
                    key = mix(key ^ sig[:, j : k // band * band : band])
                lists = []
                for m, kind in ((sig.astype(np.uint32).view(np.int32), pa.int32()), (key.view(np.int64), pa.int64())):
                    # a null list must be empty: Arrow gives its values to the row before it
                    off = pa.array(np.append(0, np.cumsum(~none)) * m.shape[1], pa.int32(), mask=np.append(none, False))
                    lists.append(pa.ListArray.from_arrays(off, pa.array(m[~none].ravel(), kind)))
                yield pa.RecordBatch.from_arrays([*batch.columns[:3], *lists], ["id", "th", "node", "sig", "keys"])

    kind = docs.schema[doc_id].dataType.simpleString()
    return _word_rows(docs, doc_id, text).mapInArrow(run, f"id {kind}, th bigint, node binary, sig array<int>, keys array<bigint>")


def agreement(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: (x == y).cast("int")), F.lit(0), lambda s, x: s + x) / F.size(a)


#: Bits of the filter that picks the texts to read again; 4 MB at most, whatever the input.
FILTER_BITS = 1 << 25


def _listed(docs: DataFrame, ids: DataFrame, doc_id: str) -> DataFrame:
    """Documents whose id may be among ``ids`` (column id): a bitmap of hashed ids, built by partial aggregates and broadcast."""
    cell = lambda c: F.pmod(F.xxhash64(c), F.lit(FILTER_BITS))
    b = ids.select(cell("id").alias("b"))
    maps = b.groupBy(F.expr("b div 32768").alias("__m")).agg(F.bitmap_construct_agg(F.expr("b % 32768")).alias("__bits"))
    d = docs.withColumn("__c", cell(doc_id)).withColumn("__mm", F.expr("__c div 32768"))
    byte = F.conv(F.hex(F.substring("__bits", F.expr("cast((__c % 32768) div 8 as int) + 1"), F.lit(1))), 16, 10).cast("int")
    return d.join(F.broadcast(maps), F.col("__m") == F.col("__mm")).filter(F.pmod(F.floor(byte / F.pow(F.lit(2), F.col("__c") % 8)), F.lit(2)) == 1).select(*docs.columns)


def _counted(nodes: DataFrame, docs: DataFrame, ids: DataFrame, size: int, doc_id: str, text: str) -> DataFrame:
    """(node, el array<long>, wt array<int>): shingles and their counts of some nodes, from their texts. ``ids``: (node, id) of a document of each node."""

    def count(batches):
        for batch in batches:
            h, ends = _hashes(batch, 1)
            row, element, weight = shingles(h, ends, size)
            off = np.searchsorted(row, np.arange(batch.num_rows + 1)).astype(np.int32)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(off, pa.array(element.view(np.int64))), pa.ListArray.from_arrays(off, pa.array(weight.astype(np.int32)))], ["node", "el", "wt"])

    wanted = table(nodes.join(ids, "node"))
    own = _word_rows(_listed(docs.select(doc_id, text), wanted, doc_id), doc_id, text).select(F.col("node").alias("own"), "hw")
    # null-safe: else "node is not null" is inferred, pushed below the filter, and every text is cut into words
    own = own.join(wanted.select("node"), F.col("own").eqNullSafe(F.col("node")), "left_semi").withColumnRenamed("own", "node").dropDuplicates(["node"])
    out = table(own.mapInArrow(count, "node binary, el array<bigint>, wt array<int>"), batch=512)
    discard(wanted)
    return out


#: Members of a bucket that meet as pairs; more of them meet in blocks.
SMALL = 8
#: Signatures that meet in one task at most: those of two blocks.
BLOCK = 4096
#: Shingles of a crowd that meet in one task, about, unless one text alone has more.
ENTRIES = 1 << 22


def _rated(pairs: DataFrame, sig: DataFrame) -> DataFrame:
    """(a, b, est): pairs rated by their signatures."""
    both = pairs.join(sig.select(F.col("node").alias("a"), F.col("sig").alias("sa")), "a").join(sig.select(F.col("node").alias("b"), F.col("sig").alias("sb")), "b")
    return both.select("a", "b", agreement(F.col("sa"), F.col("sb")).alias("est"))


def _dealt(members: DataFrame, group: str, parts: Column) -> DataFrame:
    """Members by task ``g``, sorted: a group's members fall into ``parts`` blocks, and every two blocks meet in one task."""
    m = members.withColumn("parts", parts.cast("int")).withColumn("own", F.pmod(F.xxhash64("node"), F.col("parts")).cast("int"))
    others = F.filter(F.sequence(F.lit(0), F.col("parts") - 1), lambda x: (x != F.col("own")) | (F.col("parts") == 1))
    m = m.withColumn("x", F.explode(others)).withColumn("g", F.xxhash64(group, F.least("own", "x"), F.greatest("own", "x")))
    return m.repartition("g").sortWithinPartitions("g")


def _runs(batches):
    """Tables of the rows that agree in the first column, which is sorted."""
    held, last = [], None
    for batch in batches:
        if not batch.num_rows:
            continue
        g = batch.column(0).to_numpy()
        if held and g[0] != last:
            yield pa.Table.from_batches(held)
            held = []
        cuts = [0, *(np.flatnonzero(g[1:] != g[:-1]) + 1).tolist(), len(g)]
        for at, stop in zip(cuts[:-1], cuts[1:], strict=True):
            held.append(batch.slice(at, stop - at))
            if stop < len(g):
                yield pa.Table.from_batches(held)
                held = []
        last = g[-1]
    if held:
        yield pa.Table.from_batches(held)


def bonds(sig: np.ndarray, sure: float, doubt: float) -> tuple[np.ndarray, np.ndarray]:
    """A row of each row's class, which the pairs of at least ``sure`` connect, and of its crowd, which those of at least ``doubt`` do.

    A row is compared with all that no class has yet. So two rows that were never compared are in one class by sure pairs.
    """
    n, k = sig.shape
    left, rest, cls, crowd = np.arange(n), np.ascontiguousarray(sig.T), np.arange(n), np.arange(n)
    todo: list[int] = []
    while len(left):
        if not todo:
            todo.append(left[0])
            left, rest = left[1:], rest[:, 1:]
            continue
        i = todo.pop()
        est = np.add.reduce((rest == sig[i][:, None]).view(np.uint8), axis=0, dtype=np.uint8 if k < 256 else np.int32) / k
        near = np.flatnonzero(est >= doubt)
        if not len(near):
            continue
        other = np.unique(crowd[left[near]])
        if (other != crowd[i]).any():
            crowd[np.isin(crowd, other)] = crowd[i]
        mine = est[near] >= sure
        if mine.any():
            cls[left[near[mine]]] = cls[i]
            todo += left[near[mine]].tolist()
            keep = np.ones(len(left), bool)
            keep[near[mine]] = False
            left, rest = left[keep], np.ascontiguousarray(rest[:, keep])
    return cls, crowd


def _bonded(large: DataFrame, sig: DataFrame, sure: float, doubt: float) -> DataFrame:
    """(a, b, sure): links that connect what shares a bucket of ``large`` (node, key, n) and is similar enough, as stars."""

    def run(batches):
        for t in _runs(batches):
            node, s = t.column(1).to_pylist(), t.column(2).combine_chunks()
            out = []
            low: dict = {}  # smallest node of each class and crowd
            labels = bonds(np.asarray(s.flatten()).reshape(len(node), -1), sure, doubt)
            for kind, of in enumerate(labels):
                for x, i in zip(node, of.tolist(), strict=True):
                    low[kind, i] = min(x, low.get((kind, i), x))
            for x, c, w in zip(node, *(of.tolist() for of in labels), strict=True):
                own, top = low[0, c], low[1, w]
                if x != own:
                    out.append((own, x, True))
                elif x != top:
                    out.append((top, x, False))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, kind) for c, kind in zip(zip(*out, strict=True), (pa.binary(), pa.binary(), pa.bool_()), strict=True)], ["a", "b", "sure"])

    dealt = _dealt(large.join(sig, "node"), "key", F.when(F.col("n") <= BLOCK, 1).otherwise(F.ceil(F.col("n") * 2 / BLOCK)))
    return dealt.select("g", "node", "sig").mapInArrow(run, "a binary, b binary, sure boolean")


def joints(ends: np.ndarray, element: np.ndarray, weight: np.ndarray, cls: np.ndarray, threshold: float) -> list[tuple[int, int]]:
    """Pairs of rows, fewer than there are classes, that connect all classes with a pair of at least that weighted Jaccard similarity.

    ``ends``: where each row's elements stop. A row is compared with all rows of classes not yet reached, of sizes that can be similar enough.
    """
    voc, spot = np.unique(element, return_inverse=True)
    start = np.append(0, ends[:-1])
    total = np.add.reduceat(weight, start)
    members: dict = {}
    for i, c in enumerate(cls.tolist()):
        members.setdefault(c, []).append(i)
    spread = np.zeros(len(voc), weight.dtype)

    def packed(rows):
        """Rows with their elements end to end."""
        n = ends[rows] - start[rows]
        stop = np.cumsum(n)
        at = np.repeat(start[rows] - (stop - n), n) + np.arange(n.sum())
        return rows, total[rows], stop - n, stop, spot[at], weight[at]

    rest = packed(np.argsort(total, kind="stable"))
    live = np.ones(len(rest[0]), bool)  # rows of classes not yet reached
    out, todo = [], []

    def reach(c):
        mine = members.pop(c)
        todo.extend(mine)
        live[mine] = False

    while members:
        if not todo:
            reach(next(iter(members)))
        if 2 * live[rest[0]].sum() <= len(rest[0]):
            rest = packed(rest[0][live[rest[0]]])
        i = todo.pop()
        rows, tot, begin, stop, at, w = rest
        low, high = np.searchsorted(tot, threshold * total[i] - 1e-6), np.searchsorted(tot, total[i] / threshold + 1e-6, "right")
        if low == high:
            continue
        own = spot[start[i] : ends[i]]
        spread[own] = weight[start[i] : ends[i]]
        part = slice(begin[low], stop[high - 1])
        common = np.add.reduceat(np.minimum(spread[at[part]], w[part]), begin[low:high] - begin[low])
        spread[own] = 0
        hit = rows[low:high][common >= threshold * (total[i] + tot[low:high] - common) - 1e-9]
        for j in hit[live[hit]].tolist():
            if live[j]:
                out.append((i, j))
                reach(cls[j])
    return out


def _joined(crowds: DataFrame, counts: DataFrame, threshold: float) -> DataFrame:
    """(a, b): links between roots of one crowd whose texts are similar enough. ``crowds``: (node, root, crowd)."""

    def run(batches):
        for t in _runs(batches):
            root, el, wt = t.column(1).to_pylist(), t.column(2).combine_chunks(), t.column(3).combine_chunks()
            number = {r: i for i, r in enumerate(dict.fromkeys(root))}
            if len(number) == 1:
                continue
            ends = np.cumsum(np.asarray(el.value_lengths()).astype(np.int64))
            found = joints(ends, np.asarray(el.flatten()), np.asarray(wt.flatten()).astype(np.float64), np.array([number[r] for r in root]), threshold)
            if found:
                yield pa.RecordBatch.from_arrays([pa.array([root[x[e]] for x in found], pa.binary()) for e in (0, 1)], ["a", "b"])

    m = crowds.join(counts, "node")
    size = crowds.join(counts.select("node", F.size("el").alias("s")), "node").groupBy("crowd").agg(F.sum("s").alias("s"), F.count("*").alias("n"))
    size = size.select("crowd", F.when(F.col("s") <= ENTRIES, 1).otherwise(F.least(F.ceil(F.col("s") * 2 / ENTRIES), F.col("n"))).alias("n_parts"))
    dealt = _dealt(m.join(size, "crowd"), "crowd", F.col("n_parts"))
    return dealt.select("g", "root", "el", "wt").mapInArrow(run, "a binary, b binary")


def linked(signed: DataFrame, docs: DataFrame, threshold: float = 0.8, k: int = 120, band: int = 5, size: int = 5, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(node, root): classes of the nodes that have links. ``signed``: node, low, sig, keys.

    A sure estimate settles a pair. A doubtful one puts its classes into one crowd, whose texts meet on their exact counts.
    """
    slack = 3.8 * (threshold * (1 - threshold) / k) ** 0.5  # beyond it an estimate settles a link
    sure, doubt = threshold + slack, threshold - slack
    sig, ids = signed.select("node", "sig"), signed.select("node", F.col("low").alias("id"))
    member = signed.select("node", F.explode("keys").alias("key"))
    shared = table(member.join(member.groupBy("key").agg(F.count("*").alias("n")).filter(F.col("n") > 1), "key"))
    small, large = shared.filter(F.col("n") <= SMALL), shared.filter(F.col("n") > SMALL)
    met = small.select("key", F.col("node").alias("a")).join(small.select("key", F.col("node").alias("b")), "key").filter(F.col("a") < F.col("b")).select("a", "b").distinct()
    pairs = _rated(met, sig).filter(F.col("est") >= doubt).select("a", "b", (F.col("est") >= sure).alias("sure"))
    found = table(pairs.union(_bonded(large, sig, sure, doubt)), batch=4096)
    discard(shared)
    roots = merged(None, found.filter("sure").select("a", "b"))
    side = lambda c: roots.select(F.col("node").alias(c), F.col("root").alias(f"r{c}"))
    open_ = found.filter("NOT sure").select("a", "b").distinct().join(side("a"), "a", "left").join(side("b"), "b", "left")
    open_ = table(open_.select(F.coalesce("ra", "a").alias("a"), F.coalesce("rb", "b").alias("b")).filter(F.col("a") != F.col("b")).distinct())
    discard(found)
    if open_.isEmpty():
        discard(open_)
        return roots
    tops = components(open_)
    alone = tops.join(roots.select("node"), "node", "left_anti").select("node", F.col("node").alias("root"), F.col("root").alias("crowd"))
    crowds = table(roots.join(tops.select(F.col("node").alias("root"), F.col("root").alias("crowd")), "root").select("node", "root", "crowd").union(alone))
    discard(open_, tops)
    counts = _counted(crowds.select("node"), docs, ids, size, doc_id, text)
    links = table(_joined(crowds, counts, threshold), batch=512)
    discard(crowds, counts)
    roots = merged(roots, links)
    discard(links)
    return roots


def _grouped(docs: DataFrame, threshold: float, k: int, band: int, size: int, doc_id: str, text: str) -> tuple[DataFrame, DataFrame]:
    """Rows (id, node) and nodes (node, low, th, n, root): the smallest id, its text's hash, how many rows have both, and the class's root node."""
    rows = table(sign(docs, k, band, size, doc_id, text).withColumn("tag", F.monotonically_increasing_id()), batch=512)
    # narrow columns decide which row stands for a node; its signature is fetched once
    each = rows.groupBy("node", "id", "th").agg(F.count("*").alias("n"), F.min("tag").alias("tag"))
    nodes = table(each.groupBy("node").agg(F.min("id").alias("low"), F.min_by(F.struct("th", "n", "tag"), F.struct(F.col("id").isNull(), "id", "th")).alias("x")).select("node", "low", "x.*"))
    signed = table(rows.filter(F.col("sig").isNotNull()).select("tag", "sig", "keys").join(nodes.select("tag", "node", "low"), "tag").drop("tag"))
    roots = linked(signed, docs, threshold, k, band, size, doc_id, text)
    discard(signed)
    return rows.select("id", "node"), nodes.select("node", "low", "th", "n").join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))


def classes(docs: DataFrame, threshold: float = 0.8, k: int = 120, band: int = 5, size: int = 5, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, class_id), one row per document row."""
    rows, nodes = _grouped(docs, threshold, k, band, size, doc_id, text)
    low = nodes.groupBy("root").agg(F.min("low").alias("class_id"))
    return rows.join(nodes.join(low, "root").select("node", "class_id"), "node").select(F.col("id").alias(doc_id), "class_id")


def representatives(docs: DataFrame, threshold: float = 0.8, k: int = 120, band: int = 5, size: int = 5, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One document row of each class, that of the smallest id, with its own columns."""
    _, nodes = _grouped(docs, threshold, k, band, size, doc_id, text)
    place = F.struct(F.col("low").isNull(), "low", "node")
    chosen = nodes.groupBy("root").agg(F.min_by(F.struct("low", "th", "n"), place).alias("__x")).select("__x")
    own = docs.withColumn("__th", F.xxhash64(F.col(text).cast("string"))).withColumn("__th", F.when(F.col(text).isNotNull(), F.col("__th")))
    own = own.join(chosen, F.col(doc_id).eqNullSafe(F.col("__x.low")) & F.col("__th").eqNullSafe(F.col("__x.th")))
    alone, again = own.filter(F.col("__x.n") == 1), own.filter(F.col("__x.n") > 1).dropDuplicates([doc_id, "__th"])
    return alone.unionByName(again).select(*docs.columns)
