"""Near-duplicate join on word shingles: exact Jaccard links by count vectors in an R-tree.

A document's set holds the hashes of its distinct ``words``-word shingles.  Equal sets become one node.

1. Spreading.  Shingles get a global order, rare words first (by how often the hash bucket of each shingle's rarest
   word occurs in the corpus).  Two sets that link share at least ``lacking`` shingles among the first
   n - ceil(t * n) + 1 of either, so only these travel, as (shingle, node, size), to the shingle's partition; shingles
   met by one node end there, and groups of the same members become one.
2. Points.  A node's shingle hashes fall into ``GROUPS`` hash groups and the counts are its point.  The sum over
   coordinates of the smaller counts bounds the overlap of two sets, that with a box's largest counts the overlap with
   every set in the box.
3. Seeds.  Every node that may have a link proposes the partner with the highest bound.  Members of a family of near
   copies meet in many groups; large groups of the same least member become one, and here a node searches only four of
   its large groups, those of least hash.  Verified links are contracted to components.
4. Index.  What is left is worked off exactly.  A group of at most ``leaf`` nodes is one leaf of points.  A larger one
   gets an R-tree per cell of at most ``cell`` points, and only nodes outside the group's largest component ask it; for
   each of the other components an asking node proposes its best partners, 1,024 at first, then ever more.  Proposals are
   verified on the whole sets and links contracted, until a round had no proposal held back.

A pair inside one component changes nothing, so no link between different components is lost and no group's pairs are
all formed.  Components come from a distributed star contraction.  Row, node and shingle hashes have 64 bits.

Defined cases: a null text, or one without words, has no shingles, links with nothing and is its own component; fewer
words than a shingle make one shingle of all words; repeated rows and copies are one node; a null id takes part but is
never a component's name, unless nothing else is in it (then null); other columns are ignored.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netquery.llm.common import lean, partitions, release, row_key, settled, utf8
from netquery.llm.graph import components

GROUPS = 256
#: a coordinate this high stands for any count
FULL = 255
#: fixed odd multipliers of the shingle hash
P, Q = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xD6E8FEB86659FD93)


class WordTable(dict):
    """word -> number; arrays hold its hash and, from the hash, its frequency class by number."""

    def __init__(self, classes: np.ndarray, most: int = 250_000):
        super().__init__()
        self.classes, self.most, self.fresh = classes, most, []
        self.hash, self.rarity = np.empty(most, np.uint64), np.empty(most, np.uint64)

    def __missing__(self, word: bytes) -> int:
        self[word] = at = len(self)
        self.fresh.append(word)
        return at

    def numbers(self, run: list[bytes]) -> np.ndarray:
        """The words' numbers, with the arrays filled up to them."""
        if len(self) > self.most:
            self.clear()
        ids = np.fromiter(map(self.__getitem__, run), np.int64, len(run))
        if self.fresh:
            begin, end = len(self) - len(self.fresh), len(self)
            if end > len(self.hash):
                self.hash, self.rarity = (np.concatenate((x, np.empty(end, np.uint64))) for x in (self.hash, self.rarity))
            self.hash[begin:end] = [xxhash.xxh64_intdigest(w) for w in self.fresh]
            self.rarity[begin:end] = self.classes[(self.hash[begin:end] & np.uint64(len(self.classes) - 1)).astype(np.int64)]
            self.fresh.clear()
        return ids


def _mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(32))) * Q
    return h ^ (h >> np.uint64(29))


def _distinct(x: np.ndarray) -> np.ndarray:
    x = np.sort(x)
    return x[np.concatenate(([True], x[1:] != x[:-1]))] if len(x) > 1 else x


def _ranked(shingles: np.ndarray, rare: np.ndarray) -> np.ndarray:
    """The shingles' places in the global order: the frequency class of the rarest word, then the hash."""
    return (rare << np.uint64(58)) | (shingles >> np.uint64(6))


def shingle_sets(texts: list[bytes | None], table: WordTable, words: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """For each text its sorted distinct shingle hashes, and their sorted ranks."""
    none = (np.empty(0, np.uint64), np.empty(0, np.uint64))
    at = 0
    while at < len(texts):
        run: list[bytes] = []
        stops = []
        while at < len(texts) and len(run) < 60_000:
            run += (texts[at] or b"").lower().split()
            stops.append(len(run))
            at += 1
        ids = table.numbers(run)
        h, rare = table.hash[ids], table.rarity[ids]
        m = max(0, len(run) - words + 1)
        mixed, least = np.zeros(m, np.uint64), np.full(m, 63, np.uint64)
        for i in range(words):
            mixed *= P
            mixed += h[i : i + m]
            np.minimum(least, rare[i : i + m], out=least)
        mixed = _mix(mixed + np.uint64(words))
        rank = _ranked(mixed, least)
        begin = 0
        for stop in stops:
            if stop == begin:
                yield none
            elif stop - begin < words:
                one = np.zeros(1, np.uint64)
                for x in h[begin:stop]:
                    one = one * P + x
                one = _mix(one + np.uint64(stop - begin))
                yield one, _ranked(one, rare[begin:stop].min(keepdims=True))
            else:
                yield _distinct(mixed[begin : stop - words + 1]), _distinct(rank[begin : stop - words + 1])
            begin = stop


def count_vector(shingles: np.ndarray) -> np.ndarray:
    """Shingles per hash group, one byte each."""
    return np.minimum(np.bincount((shingles & np.uint64(GROUPS - 1)).astype(np.int64), minlength=GROUPS), FULL).astype(np.uint8)


def points_of(vectors) -> np.ndarray:
    """Rows of counts; a full coordinate becomes so large that it never lowers a bound."""
    p = np.frombuffer(b"".join(vectors), np.uint8).reshape(-1, GROUPS)
    return np.where(p == FULL, np.int32(1 << 20), p.astype(np.int32)) if (p == FULL).any() else p


def needed(a, b, percent: int):
    """The least overlap with which sizes a and b link: 100 * o >= percent * (a + b - o)."""
    return -(-percent * (a + b) // (100 + percent))


def prefix_length(n: int, percent: int) -> int:
    return n - -(-percent * n // 100) + 1


def _node(shingles: np.ndarray) -> int:
    return int(np.uint64(xxhash.xxh3_64_intdigest(shingles.tobytes())).astype(np.int64))


def frequency_classes(docs: DataFrame, buckets: int) -> np.ndarray:
    """The logarithm of each word-hash bucket's count over all documents, 0 up to twice the median bucket.

    Words rarer than their bucket's other words look as frequent as those; that costs pruning and loses no link.
    """

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, total = Counter(), np.zeros(buckets, np.int64)

        def add() -> None:
            h = np.fromiter(map(xxhash.xxh64_intdigest, held), np.uint64, len(held))
            np.add.at(total, (h & np.uint64(buckets - 1)).astype(np.int64), np.fromiter(held.values(), np.int64, len(held)))
            held.clear()

        for batch in batches:
            for i in range(0, len(batch), 1000):
                for text in utf8(batch.column(0).slice(i, 1000)):
                    held.update((text or b"").lower().split())
                    if len(held) > 200_000:
                        add()
        add()
        some = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(some.astype(np.int32)), pa.array(total[some])], names=["bucket", "c"])

    got = docs.select(F.col("text").cast("string")).mapInArrow(lean(count), "bucket int, c long").groupBy("bucket").agg(F.sum("c").alias("c")).toArrow()
    c = np.zeros(buckets)
    c[got["bucket"].to_numpy()] = got["c"].to_numpy()
    floor = 2 * max(1.0, float(np.median(c)))
    return np.clip(1 + 2 * np.log2(np.maximum(c, 1e-9) / floor), 0, 63).astype(np.uint64)


FIELDS = {"kind": pa.int8(), "key": pa.int64(), "n": pa.int32(), "node": pa.int64(), "m": pa.int32(), "doc_id": pa.int64(), "vector": pa.binary()}
SCHEMA = "kind byte, key long, n int, node long, m int, doc_id long, vector binary"
#: a group of more rows than this is sent on row by row, as it may grow without end
GIANT = 65_536


def _batch(**columns) -> pa.RecordBatch:
    """A batch of FIELDS; columns left out are null."""
    size = len(next(iter(columns.values())))
    return pa.RecordBatch.from_arrays([pa.array(columns[c], t) if c in columns else pa.nulls(size, t) for c, t in FIELDS.items()], names=[*FIELDS])


def pack_prefixes(prefixes: list[np.ndarray], nodes: list[int], sizes: list[int], parts: int) -> Iterator[tuple[int, bytes]]:
    """(part, packed rows) of prefix shingles dealt to parts; a node stands once for its run of shingles."""
    keys = np.concatenate(prefixes)
    owner = np.repeat(np.arange(len(prefixes)), [len(x) for x in prefixes])
    part = (keys % np.uint64(parts)).astype(np.int64)
    order = np.argsort(part, kind="stable")
    ends = np.searchsorted(part[order], np.arange(parts + 1))
    node, size = np.array(nodes, np.int64), np.array(sizes, np.int32)
    for k in np.flatnonzero(np.diff(ends)):
        at = order[ends[k] : ends[k + 1]]
        own, run = np.unique(owner[at], return_counts=True)
        yield int(k), np.array([len(own)], np.int64).tobytes() + node[own].tobytes() + size[own].tobytes() + run.astype(np.int32).tobytes() + keys[at].tobytes()


def unpack_prefixes(packed: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """key, n, node of each row."""
    runs = int(np.frombuffer(packed, np.int64, 1)[0])
    node, size, run = (np.frombuffer(packed, t, runs, 8 + at * runs) for t, at in ((np.int64, 0), (np.int32, 8), (np.int32, 12)))
    return np.frombuffer(packed, np.int64, -1, 8 + 16 * runs), np.repeat(size, run), np.repeat(node, run)


def sets_and_prefixes(docs: DataFrame, classes: np.ndarray, words: int, percent: int) -> DataFrame:
    """One pass over the texts.  kind 0: row key, doc_id, n, node (null without shingles) and vector of each document;
    kind 1: key (a group of nodes that share m prefix shingles), n and node; kind 2: key and so many shingles more.

    Prefix shingles are dealt to parts in packed rows.  Groups of the same members are one group, under a key made of
    the members; rows that several tasks send under one key add up their m.
    """
    sent, parts = docs.sparkSession.sparkContext.broadcast(classes), max(12, partitions(docs.sparkSession) // 3)

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table, told = WordTable(sent.value), set()
        prefixes, nodes, sizes, held = [], [], [], 0

        def give() -> pa.RecordBatch:
            part, packed = zip(*pack_prefixes(prefixes, nodes, sizes, parts), strict=True)
            return _batch(kind=np.ones(len(part), np.int8), key=part, vector=packed)

        for batch in batches:
            ids, rows = batch.column(1).to_pylist(), batch.column(2)
            of_docs: dict[str, list] = {"n": [], "node": [], "vector": []}
            for own, ranks in chain.from_iterable(shingle_sets(utf8(batch.column(0).slice(i, 1000)), table, words) for i in range(0, len(ids), 1000)):
                node = _node(own) if len(own) else None
                fresh = node is not None and node not in told
                of_docs["n"].append(len(own))
                of_docs["node"].append(node)
                of_docs["vector"].append(count_vector(own).tobytes() if fresh else None)
                if not fresh:
                    continue  # without shingles, or a copy that this task has sent already
                if len(told) < 1_000_000:
                    told.add(node)
                prefixes.append(ranks[: prefix_length(len(own), percent)].copy())
                nodes.append(node)
                sizes.append(len(own))
                held += len(prefixes[-1])
                if held > 250_000:  # packed rows stay small for the JVM's heap
                    yield give()
                    prefixes, nodes, sizes, held = [], [], [], 0
            yield _batch(kind=np.zeros(len(ids), np.int8), key=rows, doc_id=ids, **of_docs)
        if held:
            yield give()

    def group_up(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list = []  # rows that are not grouped yet, packed or as arrays
        giants = np.empty(0, np.int64)  # keys of groups that are being sent row by row
        size, limit = 0, 4_000_000
        seen: dict[int, int] = {}  # members' hash -> place in times
        times: list[int] = []

        def whole(k, n, node) -> pa.RecordBatch:
            return _batch(kind=np.ones(len(k), np.int8), key=k, n=n, node=node, m=np.ones(len(k), np.int32))

        def slice_of(i: int, slices: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
            """One slice of the held rows by key, sorted; the same row from several tasks counts once."""
            some = []
            for x in held:
                rows = unpack_prefixes(x) if isinstance(x, bytes) else x
                own = (rows[0] >> 20) % slices == i
                some.append(tuple(c[own] for c in rows))
            k, n, node = (np.concatenate(c) for c in zip(*some, strict=True))
            order = np.lexsort((node, k))
            k, n, node = k[order], n[order], node[order]
            fresh = np.ones(len(k), bool)
            fresh[1:] = (k[1:] != k[:-1]) | (node[1:] != node[:-1])
            return k[fresh], n[fresh], node[fresh]

        for batch in batches:
            documents = pc.equal(batch.column(0), 0)
            own = batch.filter(documents)
            if len(own):
                yield own
            for packed in batch.filter(pc.invert(documents)).column(6).to_pylist():
                held.append(packed)
                size += len(packed) // 10  # about
            if size > limit:
                kept, size = [], 0
                for i in range(16):
                    k, n, node = slice_of(i, 16)
                    starts = np.flatnonzero(np.concatenate(([True], k[1:] != k[:-1]))) if len(k) else np.empty(0, np.int64)
                    giants = np.union1d(giants, k[starts][np.diff(np.append(starts, len(k))) > GIANT])
                    big = np.isin(k, giants)
                    if big.any():
                        yield whole(k[big], n[big], node[big])
                    kept.append((k[~big], n[~big], node[~big]))
                    size += int((~big).sum())
                held, limit = kept, max(limit, 2 * size)
        slices = max(1, -(-size // 200_000))
        for i in range(slices if held else 0):
            k, n, node = slice_of(i, slices)
            big = np.isin(k, giants)
            if big.any():
                yield whole(k[big], n[big], node[big])
                k, n, node = k[~big], n[~big], node[~big]
            starts = np.flatnonzero(np.concatenate(([True], k[1:] != k[:-1]))) if len(k) else np.empty(0, np.int64)
            sizes = np.diff(np.append(starts, len(k)))
            new, marks = [], []
            for s, e in zip(starts[sizes > 1], (starts + sizes)[sizes > 1], strict=True):
                mark = xxhash.xxh64_intdigest(node[s:e].tobytes())
                place = seen.setdefault(mark, len(times))
                if place < len(times):
                    times[place] += 1
                else:
                    times.append(1)
                    new.append((s, e))
                    marks.append(mark)
            if new:
                at, sizes = np.concatenate([np.arange(s, e) for s, e in new]), np.array([e - s for s, e in new])
                yield _batch(kind=np.ones(len(at), np.int8), key=np.repeat(np.array(marks, np.uint64).view(np.int64), sizes), n=n[at], node=node[at], m=np.ones(len(at), np.int32))
        # members met again: the number of further shingles, under the group's key alone
        again = np.flatnonzero(np.array(times, np.int64) > 1)
        if len(again):
            marks = np.fromiter(seen, np.uint64, len(seen)).view(np.int64)[again]
            yield _batch(kind=np.full(len(again), 2, np.int8), key=marks, m=np.array(times, np.int32)[again] - 1)

    rows = docs.select(F.col("text").cast("string").alias("text"), F.col("doc_id").cast("long").alias("doc_id"), row_key().alias("row")).mapInArrow(lean(emit), SCHEMA)
    return rows.repartition(parts, "key").mapInArrow(lean(group_up), SCHEMA)


def _bitmap(ids: DataFrame, most_bits: int = 1 << 28) -> np.ndarray:
    """One bit for each id's hash, about 16 bits per id and never more than most_bits in all."""
    bits = 1 << 15
    n = ids.count()
    while bits < 16 * n and bits < most_bits:
        bits *= 2
    place = F.pmod(F.xxhash64("id"), F.lit(bits)) + 1
    rows = ids.select(F.bitmap_bucket_number(place).alias("b"), F.bitmap_bit_position(place).alias("p")).groupBy("b").agg(F.bitmap_construct_agg("p").alias("m"))
    out = np.zeros(bits // 8, np.uint8)
    for r in rows.toLocalIterator():
        part = np.frombuffer(r["m"], np.uint8)
        at = (r["b"] - 1) * len(part)
        out[at : at + len(part)] = part[: len(out) - at]
    return out


def sets_of(asked: DataFrame, docs: DataFrame, words: int) -> DataFrame:
    """node, high, low: the sets of the asked nodes, and some others, as the upper and the lower 32 bits of their sorted
    hashes.  asked: node and rep, the key of a row that has it.

    A bitmap of the row keys lets the scan build the sets where the texts are, so that no text is moved; what it lets
    through by mistake, at most every row once it is full, is dropped by the joins that follow.
    """
    sent = docs.sparkSession.sparkContext.broadcast(_bitmap(asked.select(F.col("rep").alias("id"))))

    def build(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table, told, bits = WordTable(np.zeros(1, np.uint64)), set(), sent.value
        for batch in batches:
            place = batch.column(1).to_numpy()
            texts = utf8(batch.column(0).filter(pa.array((bits[place >> 3] >> (place & 7).astype(np.uint8)) & 1 == 1)))
            for i in range(0, len(texts), 512):
                sets = []
                for own, _ in shingle_sets(texts[i : i + 512], table, words):
                    if len(own) and (node := _node(own)) not in told:
                        sets.append((node, (own >> np.uint64(32)).astype(np.uint32).tobytes(), own.astype(np.uint32).tobytes()))
                        if len(told) < 1_000_000:
                            told.add(node)
                yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in sets], pa.int64()), *(pa.array([x[c] for x in sets], pa.binary()) for c in (1, 2))], names=["node", "high", "low"])

    place = F.pmod(F.xxhash64(row_key()), F.lit(len(sent.value) * 8)).alias("place")
    return settled(docs.select(F.col("text").cast("string").alias("text"), place).mapInArrow(lean(build), "node long, high binary, low binary"))


def only(sets: DataFrame, nodes: DataFrame) -> DataFrame:
    """The sets of these nodes, and some others: a bitmap spares the joins what they would drop."""
    sent = sets.sparkSession.sparkContext.broadcast(_bitmap(nodes.select(F.col("node").alias("id"))))
    schema = sets.schema

    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bits = sent.value
        for batch in batches:
            place = batch.column(batch.num_columns - 1).to_numpy()
            yield batch.select(range(batch.num_columns - 1)).filter(pa.array((bits[place >> 3] >> (place & 7).astype(np.uint8)) & 1 == 1))

    place = F.pmod(F.xxhash64("node"), F.lit(len(sent.value) * 8))
    return sets.select("*", place.alias("place")).mapInArrow(lean(keep), schema)


def common(a: np.ndarray, b: np.ndarray) -> int:
    """How many values two sorted arrays share, repeated ones as often as in both."""
    if len(a) > len(b):
        a, b = b, a
    both = np.concatenate((a, b))
    both.sort(kind="stable")
    if not (len(a) and (a[1:] == a[:-1]).any() or (b[1:] == b[:-1]).any()):
        return int((both[1:] == both[:-1]).sum())
    values, counts = np.unique(a, return_counts=True)
    return int(np.minimum(counts, np.searchsorted(b, values, "right") - np.searchsorted(b, values, "left")).sum())


def chance(n: int, m: int) -> int:
    """As many different hashes of two sets as this do not agree in 32 bits by chance, but for odds of 2**-64."""
    mean, s, odds = n * m / 2**32, 0, n * m / 2**32
    while odds > 2**-64:
        s += 1
        odds *= mean / (s + 1)
    return s


def _met(pairs: DataFrame, sets: DataFrame, columns: list[str], judge) -> DataFrame:
    """a, b, verdict of judge(x, y), where it has one; x, y: the columns of a's and b's set.

    Only the second set of a pair travels to the first, whose place is its own hash; a node of many pairs is a skewed
    join of two plain shuffles, which Spark splits.
    """
    own = sets.select("node", *columns)
    sent = pairs.join(own.hint("merge"), pairs["b"] == own["node"]).select("a", "b", *(F.col(c).alias(f"y_{c}") for c in columns))
    both = sent.join(own.hint("merge"), sent["a"] == own["node"]).select("a", "b", *columns, *(f"y_{c}" for c in columns))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        width = len(columns)
        for batch in batches:
            found = []
            for a, b, *items in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if verdict := judge(items[:width], items[width:]):
                    found.append((a, b, verdict))
            rows = list(zip(*found, strict=True)) or [(), (), ()]
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(rows, (pa.int64(), pa.int64(), pa.int8()), strict=True)], names=["a", "b", "verdict"])

    return both.mapInArrow(lean(run), "a long, b long, verdict byte")


def links_of(pairs: DataFrame, sets: DataFrame, percent: int, tasks: int) -> DataFrame:
    """The pairs (a, b) whose sets link.

    Half of each hash decides almost all: what two sets share in it is never less than what they share, and more by
    chance by a few at most.  Pairs within that few of the threshold are decided by the whole hashes.
    """

    def by_half(x: list[bytes], y: list[bytes]) -> int:
        p, q = (np.frombuffer(z[0], np.uint32) for z in (x, y))
        over = common(p, q) - int(needed(len(p), len(q), percent))
        return 0 if over < 0 else 1 if over >= chance(len(p), len(q)) else 2

    def by_whole(x: list[bytes], y: list[bytes]) -> int:
        p, q = (np.frombuffer(z[0], np.uint32).astype(np.uint64) << np.uint64(32) | np.frombuffer(z[1], np.uint32) for z in (x, y))
        return int(common(p, q) >= needed(len(p), len(q), percent))

    first = settled(_met(pairs, sets, ["high"], by_half).coalesce(tasks))
    links, close = first.filter("verdict = 1").select("a", "b"), first.filter("verdict = 2").select("a", "b")
    if close.isEmpty():
        return links
    ends = close.select(F.col("a").alias("node")).union(close.select("b")).distinct()
    return links.union(_met(close, only(sets, ends), ["high", "low"], by_whole).select("a", "b"))


class CountTree:
    """An R-tree over count vectors, packed top-down; only the upper corner of a box bounds an overlap.

    Points are halved by size while their sizes differ too much to link, else by the coordinate that varies most, so
    that a leaf holds sets of like sizes and counts.
    """

    def __init__(self, points: np.ndarray, sizes: np.ndarray, percent: int, leaf: int = 32, fan: int = 4):
        self.points, self.sizes, self.percent, self.fan = points, sizes, percent, fan
        todo, leaves = [np.arange(len(points))], []
        while todo:
            own = todo.pop()
            if len(own) <= leaf:
                leaves.append(own)
                continue
            s = sizes[own]
            by = s if 100 * s.min() < percent * s.max() else points[own][:, points[own].var(axis=0).argmax()]
            ranked = own[np.argsort(by, kind="stable")]
            todo += [ranked[len(own) // 2 :], ranked[: len(own) // 2]]
        self.leaves = leaves
        corners, least, most = (np.array([f(x[own], axis=0) for own in leaves]) for f, x in ((np.max, points), (np.min, sizes), (np.max, sizes)))
        self.levels = [(corners, least, most)]
        while len(corners) > fan:
            cuts = np.arange(0, len(corners), fan)
            corners, least, most = np.maximum.reduceat(corners, cuts), np.minimum.reduceat(least, cuts), np.maximum.reduceat(most, cuts)
            self.levels.append((corners, least, most))

    def near(self, corner: np.ndarray, low: int, high: int) -> np.ndarray:
        """Numbers of the points in leaves that may hold a partner of a set under this corner, of size low to high."""
        at = np.arange(len(self.levels[-1][0]))
        for depth in range(len(self.levels) - 1, -1, -1):
            corners, least, most = self.levels[depth]
            bound = np.minimum(corners[at], corner).sum(axis=1, dtype=np.int64)
            at = at[(bound >= needed(least[at], low, self.percent)) & (100 * most[at] >= self.percent * low) & (100 * high >= self.percent * least[at])]
            if depth:
                at = (at[:, None] * self.fan + np.arange(self.fan)).ravel()
                at = at[at < len(self.levels[depth - 1][0])]
        return np.concatenate([self.leaves[i] for i in at]) if len(at) else np.empty(0, np.int64)

    def survivors(self, points: np.ndarray, sizes: np.ndarray, block: int = 32) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """For blocks of queries: their numbers, numbers of points, and the bounds of their Jaccard similarities, -1
        where the bound of the overlap is too low."""
        order = np.lexsort((points.argmax(axis=1), sizes)) if len(points) > block else np.arange(len(points))
        for i in range(0, len(order), block):
            own = order[i : i + block]
            q, n = points[own], sizes[own]
            at = self.near(q.max(axis=0), n.min(), n.max())
            if not len(at):
                continue
            bound = np.concatenate([np.minimum(q[:, None], self.points[None, at[j : j + 128]]).sum(axis=2, dtype=np.int64) for j in range(0, len(at), 128)], axis=1)
            x, y = n[:, None], self.sizes[None, at]
            fits = (bound >= needed(x, y, self.percent)) & (100 * np.minimum(x, y) >= self.percent * np.maximum(x, y))
            yield own, at, np.where(fits, np.minimum(bound, x) / np.maximum(1, x + y - np.minimum(bound, x)), -1.0)


def spanning_pairs(points: np.ndarray, sizes: np.ndarray, percent: int, nearest: int = 4) -> list[tuple[int, int]]:
    """A forest of highest bounds over each point's few best partners."""
    edges = []
    for own, at, score in CountTree(points, sizes, percent).survivors(points, sizes):
        score[own[:, None] == at[None]] = -1
        take = min(nearest, len(at))
        best = np.argpartition(-score, take - 1, axis=1)[:, :take]
        for x, row, kept in zip(own, best, np.take_along_axis(score, best, axis=1), strict=True):
            edges += [(-s, int(x), int(y)) for s, y in zip(kept, at[row], strict=True) if s >= 0]
    parent = list(range(len(points)))

    def find(x: int) -> int:
        while parent[x] != x:
            parent[x] = x = parent[parent[x]]
        return x

    out = []
    for _, x, y in sorted(edges):
        if (a := find(x)) != (b := find(y)):
            parent[a] = b
            out.append((x, y))
    return out


def lacking(a, b, percent: int):
    """How many prefix shingles two sets of sizes a and b share at least if they link.

    Let the first of the two prefixes to end, in the order of shingles, be that of set x.  What both sets have up to
    there lies in both prefixes; what they have beyond it is no more than x has outside its prefix.
    """
    biggest = F.greatest(a, b)
    return F.ceil(percent * (a + b) / (100 + percent)) - F.ceil(percent * biggest / 100) + 1


def small_pairs(rows: DataFrame, nodes: DataFrame, percent: int, leaf: int) -> DataFrame:
    """a, b, score: pairs that meet in a group of one leaf, share enough prefix shingles and pass the vector bound.

    A pair shares what its leaves say and at most what the lesser of the two has in larger groups.
    """
    totals = rows.groupBy("node").agg(F.sum("m").alias("total"), F.sum(F.when(F.col("size") > leaf, F.col("m")).otherwise(0)).alias("wide"))
    member = F.struct("node", "n", "total", "wide")
    small = rows.filter(F.col("size") <= leaf).join(totals.hint("merge"), "node").groupBy("key").agg(F.collect_list(member).alias("g"), F.first("m").alias("m"))
    x, y = F.col("x"), F.col("y")
    sized = 100 * F.least(x["n"], y["n"]) >= percent * F.greatest(x["n"], y["n"])
    enough = F.least(x["total"], y["total"]) >= lacking(x["n"], y["n"], percent)
    lack = lacking(x["n"], y["n"], percent) - F.least(x["wide"], y["wide"])
    met = small.select("g", "m", F.explode("g").alias("x")).select("x", "m", F.explode("g").alias("y")).filter((y["node"] > x["node"]) & sized & enough)
    met = met.select(x["node"].alias("a"), y["node"].alias("b"), "m", lack.alias("lack")).groupBy("a", "b").agg(F.sum("m").alias("m"), F.first("lack").alias("lack"))
    a, b = (nodes.select(F.col("node").alias(c), F.col("vector").alias(f"v{c}"), F.col("n").alias(f"n{c}")) for c in "ab")

    def bound(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n, m = (batch.column(c).to_numpy().astype(np.int64) for c in (4, 5))
            v, w = (points_of(batch.column(c).to_pylist()) for c in (2, 3))
            both = np.minimum(np.minimum(v, w).sum(axis=1, dtype=np.int64), np.minimum(n, m))
            kept = both >= needed(n, m, percent)
            score = (both / np.maximum(1, n + m - both))[kept]
            yield pa.RecordBatch.from_arrays([*(batch.column(c).filter(pa.array(kept)) for c in (0, 1)), pa.array(score)], names=["a", "b", "score"])

    pairs = met.filter("m >= lack").select("a", "b")
    both = pairs.join(a.hint("merge"), "a").join(b.hint("merge"), "b").select("a", "b", "va", "vb", "na", "nb")
    return both.mapInArrow(lean(bound), "a long, b long, score double")


def best_of_each(pairs: DataFrame) -> DataFrame:
    """a, b: every node's pair of the highest score."""
    both = pairs.select(F.col("a").alias("q"), "b", "score").union(pairs.select("b", "a", "score"))
    best = both.groupBy("q").agg(F.max(F.struct("score", "b")).alias("x")).select("q", F.col("x.b").alias("p"))
    return best.select(F.least("q", "p").alias("a"), F.greatest("q", "p").alias("b")).distinct()


def _by_group(rows: DataFrame, order: list[str], work, schema: str) -> DataFrame:
    """work(columns as lists) for each (key, i), in groups of bounded size."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        for batch in batches:
            for r in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if held and held[0][:2] != r[:2]:
                    yield work([*zip(*held, strict=True)])
                    held = []
                held.append(r)
        if held:
            yield work([*zip(*held, strict=True)])

    ordered = rows.repartition(partitions(rows.sparkSession), "key", "i").sortWithinPartitions(*order)
    return ordered.mapInArrow(lean(run), schema)


def needed_rows(large: DataFrame, percent: int) -> DataFrame:
    """The rows of large groups that a link needs: node, key, n, size, m in; node, key, n, wide out, under new keys.

    Two sets that meet in no small group share at least ``lacking`` prefix shingles in large ones.  Order the groups by
    size: the first one that such a pair shares is followed by lacking - 1 more shingles in either's list.  So each node
    may leave its last groups, the largest, as long as they hold less than the least ``lacking`` that any partner's size
    allows; every pair still meets.

    Then groups that have the same least member become one, under its name.  Members of a family of near copies share
    hundreds of groups, all of about the same members and so of few least ones (a least hash agrees as often as two
    groups are alike); whoever met before still meets, but in few groups instead of hundreds.
    """
    sizes = large.groupBy("key").agg(F.min("n").alias("lo"), F.max("n").alias("hi"), F.min("node").alias("least"))
    rows = large.join(sizes.hint("merge"), "key")
    each = rows.groupBy("node").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"), F.first("n").alias("n"), F.sum("m").alias("wide"), F.sort_array(F.collect_list(F.struct("size", "key", "m", "least")), asc=False).alias("g"))
    # partners of other sizes than these, or that cannot link for their size, do not count
    low, high = F.greatest("lo", F.ceil(percent * F.col("n") / 100)), F.least("hi", F.floor(100 * F.col("n") / percent))
    # lacking rises up to a partner of equal size and then falls, there by steps that may dip by one
    each = each.withColumn("spare", F.least(lacking(F.col("n"), low, percent), lacking(F.col("n"), high, percent) - 1) - 1)
    kept = F.aggregate(
        "g", F.struct(F.lit(0).cast("long").alias("gone"), F.array().cast("array<bigint>").alias("kept")),
        lambda s, x: F.when((F.size(s["kept"]) == 0) & (s["gone"] + x["m"] <= F.col("spare")), F.struct((s["gone"] + x["m"]).cast("long").alias("gone"), s["kept"].alias("kept"))).otherwise(F.struct(s["gone"].alias("gone"), F.array_append(s["kept"], x["least"]).alias("kept"))),
    )["kept"]
    return each.select("node", "n", "wide", F.explode(F.array_distinct(kept)).alias("key")).select("key", "node", "n", "wide")


def large_seeds(large: DataFrame, nodes: DataFrame, percent: int, cell: int) -> DataFrame:
    """a, b: in four of each node's large groups, a forest of its members."""
    chosen = large.groupBy("node").agg(F.first("n").alias("n"), *(F.min(F.struct(F.xxhash64("key", F.lit(s)).alias("h"), "key")).alias(f"k{s}") for s in (1, 2, 3, 4)))
    chosen = chosen.select("node", "n", F.explode(F.array_distinct(F.array("k1.key", "k2.key", "k3.key", "k4.key"))).alias("key"))
    cells = chosen.groupBy("key").agg(F.ceil(F.count("*") / cell).cast("int").alias("cells"))
    dealt = chosen.join(cells.hint("merge"), "key").select("key", F.pmod(F.xxhash64("node"), F.col("cells")).cast("int").alias("i"), "node", "n")
    points = dealt.join(nodes.select("node", "vector").hint("merge"), "node").select("key", "i", "node", "n", "vector")

    def work(columns) -> pa.RecordBatch:
        node = np.array(columns[2], np.int64)
        found = np.array(spanning_pairs(points_of(columns[4]), np.array(columns[3], np.int64), percent), np.int64).reshape(-1, 2)
        a, b = node[found[:, 0]], node[found[:, 1]]
        return pa.RecordBatch.from_arrays([pa.array(np.minimum(a, b)), pa.array(np.maximum(a, b))], names=["a", "b"])

    return _by_group(points, ["key", "i"], work, "a long, b long").distinct()


def large_pairs(large: DataFrame, roots: DataFrame, nodes: DataFrame, percent: int, cell: int, most: int) -> DataFrame:
    """a, b, more: for each node outside its group's largest component and for each other component there, the ``most``
    partners of highest bounds; more: whether the bounds allow others."""
    rows = large.join(roots.hint("merge"), "node", "left").withColumn("root", F.coalesce("root", "node"))
    own = rows.groupBy("key", "root").agg(F.count("*").alias("c")).groupBy("key").agg(F.max(F.struct("c", "root")).alias("x"), F.sum("c").alias("size"), F.count("*").alias("parts"))
    own = own.filter("parts > 1").select("key", F.col("x.root").alias("main"), F.ceil(F.col("size") / cell).cast("int").alias("cells"))
    rows = rows.join(own.hint("merge"), "key").join(nodes.select("node", "vector").hint("merge"), "node")
    i = F.pmod(F.xxhash64("node"), F.col("cells")).cast("int")
    told = ["node", "n", "root", "wide", "main", "vector"]
    points = rows.select("key", i.alias("i"), F.lit(0).alias("asks"), *told)
    queries = rows.filter("root <> main").select("key", F.explode(F.sequence(F.lit(0), F.col("cells") - 1)).alias("i"), F.lit(1).alias("asks"), *told)

    def work(columns) -> pa.RecordBatch:
        asks, node, size, root, wide, main = (np.array(columns[c], np.int64) for c in range(2, 8))
        points, out = points_of(columns[8]), []
        here, ask = np.flatnonzero(asks == 0), np.flatnonzero(asks == 1)
        if len(here) and len(ask):
            tree = CountTree(points[here], size[here], percent)
            for q, p, score in tree.survivors(points[ask], size[ask]):
                q, p = ask[q], here[p]
                biggest = np.maximum(size[q][:, None], size[p][None])
                least = -(-percent * (size[q][:, None] + size[p][None]) // (100 + percent)) - -(-percent * biggest // 100) + 1
                fits = (score >= 0) & (root[q][:, None] != root[p][None]) & ((root[p] == main[p])[None] | (node[p][None] > node[q][:, None]))
                fits &= np.minimum(wide[q][:, None], wide[p][None]) >= least
                x, y = np.nonzero(fits)
                ranked = np.lexsort((node[p[y]], -score[x, y], root[p[y]], x))
                x, y = x[ranked], y[ranked]
                fresh = np.ones(len(x), bool)
                fresh[1:] = (x[1:] != x[:-1]) | (root[p[y[1:]]] != root[p[y[:-1]]])
                starts = np.flatnonzero(fresh)
                place = np.arange(len(x)) - np.repeat(starts, np.diff(np.append(starts, len(x))))
                last = np.append(fresh[1:], True)[: len(x)]
                kept = place < most
                out.append((node[q[x[kept]]], node[p[y[kept]]], ((place == most - 1) & ~last)[kept]))
        a, b, more = (np.concatenate(c) if c else np.empty(0, np.int64) for c in (zip(*out, strict=True) if out else ((), (), ())))
        return pa.RecordBatch.from_arrays([pa.array(np.minimum(a, b), pa.int64()), pa.array(np.maximum(a, b), pa.int64()), pa.array(more.astype(bool))], names=["a", "b", "more"])

    return _by_group(points.union(queries), ["key", "i"], work, "a long, b long, more boolean").groupBy("a", "b").agg(F.max("more").alias("more"))


def joined(docs: DataFrame, words: int = 5, percent: int = 75, cell: int = 4096, leaf: int = 32, buckets: int = 1 << 18) -> DataFrame:
    """row (its key), doc_id, n, root and component_id: one row per document; root is null without shingles."""
    spark = docs.sparkSession
    both = settled(sets_and_prefixes(docs, frequency_classes(docs, buckets), words, percent))
    release(spark)
    rows = both.filter("kind = 1").groupBy("key", "node").agg(F.sum("m").alias("m"), F.first("n").alias("n"))
    more = both.filter("kind = 2").groupBy("key").agg(F.sum("m").alias("more"))
    sizes = rows.groupBy("key").agg(F.count("*").alias("size"))
    rows = rows.join(sizes.hint("merge"), "key").join(more.hint("merge"), "key", "left")
    rows = settled(rows.withColumn("m", F.col("m") + F.coalesce("more", F.lit(0))).drop("more"))
    # what follows is no larger than these rows: as many tasks as they need, however many partitions they came in
    tasks = max(spark.sparkContext.defaultParallelism, -(-rows.count() // 20_000))
    small = lambda df: settled(df.coalesce(tasks))
    rows = rows.coalesce(tasks)
    sets = both.filter("kind = 0").select(F.col("key").alias("row"), "doc_id", "n", "node", "vector")
    found = sets.filter("node is not null").groupBy("node").agg(F.min("row").alias("rep"), F.min("doc_id").alias("doc_id"), F.first("vector", ignorenulls=True).alias("vector"), F.first("n").alias("n"))
    nodes = small(found.join(rows.select("node").distinct().hint("merge"), "node", "left_semi"))  # the others meet nobody
    near = small(small_pairs(rows, nodes, percent, leaf))
    release(spark)
    large = rows.filter(F.col("size") > leaf)
    wide = not large.isEmpty()
    if wide:
        large = small(needed_rows(large, percent))
        points = small(nodes.select("node", "vector").join(large.select("node").distinct().hint("merge"), "node", "left_semi"))
    held = None  # nodes whose sets are built, and the sets
    root_of = lambda c: F.coalesce(f"r{c}", c)
    roots = nodes.select("node", F.col("node").alias("root"))

    def verified(pairs: DataFrame) -> DataFrame:
        nonlocal held
        ends = small(pairs.select(F.col("a").alias("node")).union(pairs.select("b")).distinct())
        asked = ends if held is None else ends.join(held[0].hint("merge"), "node", "left_anti")
        asked = small(asked.join(nodes.select("node", "rep").hint("merge"), "node"))
        first = held is None
        if not asked.isEmpty():
            fresh = sets_of(asked, docs, words)
            held = (asked.select("node"), fresh) if first else (held[0].union(asked.select("node")), held[1].union(fresh))
        return small(links_of(pairs, held[1] if first else only(held[1], ends), percent, tasks))

    def by_roots(pairs: DataFrame) -> DataFrame:
        """Pairs of different components, with their roots."""
        of = lambda c: roots.select(F.col("node").alias(c), F.col("root").alias(f"r{c}")).hint("merge")
        return pairs.join(of("a"), "a", "left").join(of("b"), "b", "left").select("a", "b", root_of("a").alias("x"), root_of("b").alias("y")).filter("x <> y")

    def contract(links: DataFrame) -> None:
        """Components of components."""
        nonlocal roots
        joined = small(by_roots(links).select(F.col("x").alias("a"), F.col("y").alias("b")).distinct())
        if not joined.isEmpty():
            top = components(joined).select(F.col("node").alias("root"), F.col("root").alias("top"))
            roots = small(roots.join(top.hint("merge"), "root", "left").select("node", F.coalesce("top", "root").alias("root")))

    tried = best_of_each(near)
    tried = small(tried.union(large_seeds(large, points, percent, cell)).distinct() if wide else tried)
    some = not tried.isEmpty()
    more = wide or some
    if some:
        contract(verified(tried))
        release(spark)
    most, first = 1024, True
    while more:
        pairs, more = by_roots(near.select("a", "b")).select("a", "b") if first else None, False
        if wide:
            asked = small(large_pairs(large, roots, points, percent, cell, most))
            more = not asked.filter("more").isEmpty()
            pairs = asked.select("a", "b") if pairs is None else pairs.union(asked.select("a", "b")).distinct()
        if pairs is not None:
            pairs = small(pairs.join(tried.hint("merge"), ["a", "b"], "left_anti"))
            if not pairs.isEmpty():
                contract(verified(pairs))
                tried = tried.union(pairs)
        release(spark)
        most, first = 64 * most, False
    ends = settled(found.select("node", "doc_id").join(roots.hint("merge"), "node", "left").select("node", "doc_id", F.coalesce("root", "node").alias("root")))
    names = ends.groupBy("root").agg(F.min("doc_id").alias("component_id"))
    by_node = ends.join(names.hint("merge"), "root").select("node", "root", "component_id")
    each = sets.select("row", "doc_id", "n", "node").join(by_node.hint("merge"), "node", "left")
    return each.select("row", "doc_id", "n", "root", F.when(F.col("node").isNull(), F.col("doc_id")).otherwise(F.col("component_id")).alias("component_id"))


def near_duplicates(docs: DataFrame, **sizes) -> DataFrame:
    """doc_id, n_shingles, component_id: one row per document."""
    return joined(docs, **sizes).select("doc_id", F.col("n").cast("long").alias("n_shingles"), "component_id")


def one_of_each(docs: DataFrame, **sizes) -> DataFrame:
    """One document of each component, that of the smallest id (null last); rows equal in id and text are one document.

    Every document without shingles stays.
    """
    each = joined(docs, **sizes)
    first = each.groupBy("root", F.when(F.col("root").isNull(), F.col("row"))).agg(F.min(F.struct(F.col("doc_id").isNull().alias("x"), "doc_id", "row")).alias("x"))
    kept = first.select(F.col("x.row").alias("kept"))
    return docs.join(kept.hint("merge"), row_key() == kept["kept"], "left_semi")
