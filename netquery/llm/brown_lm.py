"""A class-based bigram language model, and scores of texts under it.

Tokens are the text's words (A-Z lowered, cut at \\x20 and \\x09-\\x0D) and one end token.  Each word has one class;
P(text) is the product over tokens of P(class | class before) * P(word | class).

* Word counts cover all training documents and stay a distributed table; the ``head`` most frequent words are sent to
  the tasks, the counts of all others reach the documents' rare words by a join, so every count is used exactly.
* Exchange clustering works on the ``words`` most frequent words.  Their bigram counts over all training documents lie
  in slices by word, once by the first and once by the second word, so a slice has the whole context of its words.  The
  ``core`` most frequent ones are exchanged one by one on the driver until no move raises the likelihood; then every
  slice proposes moves for its words against the broadcast class bigrams, a part of the vocabulary at a time, and a part
  whose moves lower the likelihood of the training text is taken back and cut finer.  This ends when a cycle over all
  words raises the likelihood by less than ``tolerance`` per token.
* Every other head word takes, in one exchange step, the class that its neighbours' classes make likeliest.  Words
  beyond the head, unknown ones included, are taken together by their last two bytes, and each ending is classed in the
  same way; so a word's class never needs a lookup of a rare word.
* Transitions are interpolated with the classes' own frequencies, emissions get ``delta`` per word and for one unknown
  word per class, so that probabilities sum to one.

Defined cases: a null text is empty (one end token); without training documents every count is 0 and classes are
those of no data; null ids count as training; repeated rows are scored each; other columns are ignored.
"""

from __future__ import annotations

import zlib
from collections import Counter
from collections.abc import Iterator
from itertools import repeat
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from netquery.llm.common import lean, partitions, remainder_is, row_key, row_mark, settled, utf8

END = b"\n"  # cannot be a word
ENDINGS = 1 << 16


def tokens(text: bytes | None) -> list[bytes]:
    found = (text or b"").lower().split()
    found.append(END)
    return found


def ending(word: bytes) -> int:
    return word[-1] | (word[-2] << 8 if len(word) > 1 else 0)


def _blocks(batches: Iterator[pa.RecordBatch], column: int, size: int = 60_000) -> Iterator[tuple[list[bytes], list[int], list[tuple]]]:
    """Runs of whole documents: their tokens in one list, the place after each document, and their other columns."""
    run, stops, rows = [], [], []
    for batch in batches:
        others = [c.to_pylist() for i, c in enumerate(batch.columns) if i != column]
        for i, text in enumerate(utf8(batch.column(column))):
            run += tokens(text)
            stops.append(len(run))
            rows.append(tuple(c[i] for c in others))
            if len(run) >= size:
                yield run, stops, rows
                run, stops, rows = [], [], []
    if rows:
        yield run, stops, rows


def _texts(docs: DataFrame, *others) -> DataFrame:
    return docs.select(F.col("text").cast("string").alias("text"), *others)


def count_words(docs: DataFrame, flush: int = 300_000) -> DataFrame:
    """word binary, c long over all documents."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: Counter = Counter()

        def give() -> pa.RecordBatch:
            out = pa.RecordBatch.from_arrays([pa.array(held.keys(), pa.binary()), pa.array(held.values(), pa.int64())], names=["word", "c"])
            held.clear()
            return out

        for batch in batches:
            for text in utf8(batch.column(0)):
                held.update(tokens(text))
                if len(held) > flush:
                    yield give()
        yield give()

    return _texts(docs).mapInArrow(lean(count), "word binary, c long").groupBy("word").agg(F.sum("c").alias("c"))


class Numbering:
    """Words to small numbers: head words by rank, all others by their ending, after the head."""

    def __init__(self, words: list[bytes]):
        self.rank = {w: i for i, w in enumerate(words)}
        self.size = len(words)

    def of(self, run: list[bytes]) -> np.ndarray:
        ids = np.fromiter(map(self.rank.get, run, repeat(-1)), np.int32, len(run))
        miss = np.flatnonzero(ids < 0)
        ids[miss] = [self.size + ending(run[i]) for i in miss]
        return ids


def _pairs(docs: DataFrame, numbering, place, width: int) -> DataFrame:
    """a, b, n: how often number b follows number a.  place: from numbering's numbers to 0..width-1."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        end, total = int(place.value[numbering.value.rank[END]]), np.zeros(width * width, np.int64)
        for run, _, _ in _blocks(batches, 0):
            now = place.value[numbering.value.of(run)].astype(np.int64)
            total += np.bincount(np.concatenate(([end], now[:-1])) * width + now, minlength=width * width)
        some = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array((some // width).astype(np.int32)), pa.array((some % width).astype(np.int32)), pa.array(total[some])], names=["a", "b", "n"])

    return _texts(docs).mapInArrow(lean(count), "a int, b int, n long").groupBy("a", "b").agg(F.sum("n").alias("n"))


def _square(pairs: DataFrame, width: int) -> np.ndarray:
    got, out = pairs.toArrow(), np.zeros((width, width))
    out[got["a"].to_numpy(), got["b"].to_numpy()] = got["n"].to_numpy()
    return out


def _core_square(table: DataFrame, core: int, words: int, slices: int, total: int) -> np.ndarray:
    """The bigram counts of the first core words; the last row and column are all other words."""
    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part, side, *packed in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                run, other, n = Side.unpacked(*packed)
                word, other = np.repeat(np.arange(part, words, slices), run), np.minimum(other, core).astype(np.int64)
                kept = (word < core) & ((side == 0) | (other == core))
                pair = (word * (core + 1) + other if side == 0 else other * (core + 1) + word)[kept]
                yield pa.RecordBatch.from_arrays([pa.array(pair), pa.array(n[kept].astype(np.int64))], names=["pair", "n"])

    got, out = table.mapInArrow(lean(cut), "pair long, n long").groupBy("pair").agg(F.sum("n").alias("n")).toArrow(), np.zeros((core + 1) ** 2)
    out[got["pair"].to_numpy()] = got["n"].to_numpy()
    out[-1] = total - out.sum()
    return out.reshape(core + 1, core + 1)


def _xlogx(x: np.ndarray) -> np.ndarray:
    return x * np.log(np.maximum(x, 1e-300))


def exchange(bigrams: np.ndarray, classes: int) -> np.ndarray:
    """Classes of the words 0..n-1 of an (n+1)-square count matrix; the last row and column are all other words.

    Starts from words dealt round by rank.  A word moves to the class that raises the likelihood most; only a round
    without a move ends the search.  A move must gain more than rounding can, so the likelihood rises strictly and the
    search ends.
    """
    n = len(bigrams) - 1
    word = np.arange(n) % classes
    k = np.append(word, classes)  # the others keep a class of their own
    full = classes + 1
    right, left = np.zeros((n + 1, full)), np.zeros((n + 1, full))  # counts to and from classes
    for c in range(full):
        right[:, c], left[:, c] = bigrams[:, k == c].sum(axis=1), bigrams[k == c].sum(axis=0)
    between = np.zeros((full, full))
    np.add.at(between, k, right)
    out_n, in_n = bigrams.sum(axis=1), bigrams.sum(axis=0)
    least = max(1e-9, 1e-12 * float(_xlogx(out_n.sum())))
    moves = 1
    while moves:
        moves = 0
        for w in range(n):
            own, self_n = k[w], bigrams[w, w]
            to, fro = right[w].copy(), left[w].copy()
            to[own] -= self_n
            fro[own] -= self_n
            rest = between.copy()
            rest[own] -= to
            rest[:, own] -= fro
            rest[own, own] -= self_n
            row, col = rest.sum(axis=1) + fro, rest.sum(axis=0) + to  # of the classes without w, w's neighbours counted in full
            base_r, base_c = _xlogx(rest + to), _xlogx(rest.T + fro)  # row c: class c with w's counts added
            gain = (base_r - _xlogx(rest)).sum(axis=1) + (base_c - _xlogx(rest.T)).sum(axis=1)
            d = np.arange(full)
            gain -= (base_r - _xlogx(rest))[d, d] + (base_c - _xlogx(rest.T))[d, d]
            gain += _xlogx(rest[d, d] + to + fro + self_n) - _xlogx(rest[d, d])
            gain -= _xlogx(row + out_n[w]) - _xlogx(row) + _xlogx(col + in_n[w]) - _xlogx(col)
            best = int(np.argmax(gain[:classes]))
            if gain[best] > gain[own] + least:
                k[w], moves = best, moves + 1
                right[:, own] -= bigrams[:, w]
                right[:, best] += bigrams[:, w]
                left[:, own] -= bigrams[w]
                left[:, best] += bigrams[w]
                own = best
            between = rest
            new_to, new_fro = right[w].copy(), left[w].copy()
            new_to[own] -= self_n
            new_fro[own] -= self_n
            between[own] += new_to
            between[:, own] += new_fro
            between[own, own] += self_n
    return k[:n]


def _likelihood(between: np.ndarray) -> float:
    return float(_xlogx(between).sum() - _xlogx(between.sum(axis=0)).sum() - _xlogx(between.sum(axis=1)).sum())


def gains(to: np.ndarray, fro: np.ndarray, self_n: np.ndarray, own: np.ndarray, between: np.ndarray) -> np.ndarray:
    """What the likelihood gains, up to a term of each word's own, when it alone moves to each class.

    to, fro: each word's counts to and from the classes, its own bigram left out; between: the class bigrams of now.
    """
    m, full = to.shape
    d, out = np.arange(full), np.empty((m, full))
    for i in range(0, m, 256):
        t, f, s, o = (x[i : i + 256] for x in (to, fro, self_n, own))
        at = np.arange(len(t))
        rest = np.repeat(between[None], len(t), axis=0)
        rest[at, o] -= t
        rest[at, :, o] -= f
        rest[at, o, o] -= s
        rest = np.maximum(rest, 0)
        row, col = rest.sum(axis=2) + f, rest.sum(axis=1) + t
        up, down = _xlogx(rest + t[:, None]) - _xlogx(rest), _xlogx(rest + f[:, :, None]) - _xlogx(rest)
        corner = rest[:, d, d]
        gain = up.sum(axis=2) + down.sum(axis=1) - up[:, d, d] - down[:, d, d] + _xlogx(corner + t + f + s[:, None]) - _xlogx(corner)
        out_n, in_n = (t.sum(axis=1) + s)[:, None], (f.sum(axis=1) + s)[:, None]
        out[i : i + 256] = gain - _xlogx(row + out_n) + _xlogx(row) - _xlogx(col + in_n) + _xlogx(col)
    return out


def _merged(keys: list[np.ndarray], counts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    key, place = np.unique(np.concatenate(keys), return_inverse=True)
    return key, np.bincount(place, np.concatenate(counts)).astype(np.int64)


class Side(NamedTuple):
    """One side of a slice: the bigrams of each of its words, in order of word and other."""

    run: np.ndarray  # bigrams of each word
    other: np.ndarray
    n: np.ndarray

    def packed(self) -> list[bytes]:
        return [zlib.compress(x.tobytes(), 1) for x in self]

    @staticmethod
    def unpacked(run: bytes, other: bytes, n: bytes) -> Side:
        return Side(*(np.frombuffer(zlib.decompress(x), t) for x, t in ((run, np.int32), (other, np.uint16), (n, np.uint32))))


SIDES = "slice int, side byte, run binary, other binary, n binary"


def bigram_slices(docs: DataFrame, numbering, words: int, slices: int, flush: int = 2_000_000) -> DataFrame:
    """slice, side, run, other, n: all bigrams with a word of rank < words, packed; other words are ``words``.  side 0:
    other follows; side 1: other stands before.  One row for each slice and side."""
    width = words + 1

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        end, held, size = numbering.value.rank[END], [], 0

        def give() -> pa.RecordBatch:
            pair, n = np.unique(np.concatenate(held), return_counts=True)
            a, b = pair // width, pair % width
            out: dict[str, list] = {"slice": [], "side": [], "key": [], "n": []}
            for side, (x, y) in enumerate(((a, b), (b, a))):
                kept = np.flatnonzero(x < words)
                kept = kept[np.argsort(x[kept] % slices, kind="stable")]
                ends = np.searchsorted(x[kept] % slices, np.arange(slices + 1))
                for k in np.flatnonzero(np.diff(ends)):
                    at = kept[ends[k] : ends[k + 1]]
                    out["slice"].append(k)
                    out["side"].append(side)
                    out["key"].append((x[at] * width + y[at]).tobytes())
                    out["n"].append(n[at].astype(np.int32).tobytes())
            return pa.RecordBatch.from_arrays([pa.array(out["slice"], pa.int32()), pa.array(out["side"], pa.int8()), pa.array(out["key"], pa.binary()), pa.array(out["n"], pa.binary())], names=[*out])

        for run, _, _ in _blocks(batches, 0):
            now = np.minimum(numbering.value.of(run), words).astype(np.int64)
            before = np.concatenate(([end], now[:-1]))
            held.append((before * width + now)[(before < words) | (now < words)])
            size += len(now)
            if size >= flush:
                yield give()
                held, size = [], 0
        if held:
            yield give()

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        of, keys, counts = None, [], []

        def give() -> pa.RecordBatch:
            key, n = _merged(keys, counts)
            word = key // width
            run = np.bincount(word // slices, minlength=len(range(of[0], words, slices))).astype(np.int32)
            side = Side(run, (key - word * width).astype(np.uint16), np.minimum(n, 2**32 - 1).astype(np.uint32)).packed()
            return pa.RecordBatch.from_arrays([pa.array([of[0]], pa.int32()), pa.array([of[1]], pa.int8()), *(pa.array([x], pa.binary()) for x in side)], names=["slice", "side", "run", "other", "n"])

        for batch in batches:
            for k, side, key, n in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if of != (k, side):
                    if of:
                        yield give()
                    of, keys, counts = (k, side), [], []
                keys.append(np.frombuffer(key, np.int64))
                counts.append(np.frombuffer(n, np.int32))
                if sum(map(len, keys)) > 4_000_000 and len(keys) > 8:
                    keys, counts = ([x] for x in _merged(keys, counts))
        if of:
            yield give()

    schema = "slice int, side byte, key binary, n binary"
    rows = _texts(docs).mapInArrow(lean(count), schema).repartition(slices, "slice").sortWithinPartitions("slice", "side")
    return settled(rows.mapInArrow(lean(merge), SIDES))


def _contexts_of(batches: Iterator[pa.RecordBatch], k: np.ndarray, words: int, slices: int, full: int) -> Iterator[tuple]:
    """word, to, fro (counts to and from classes, own bigram left out), own bigrams, bigrams after other words, for each
    slice."""
    held: dict = {}
    for batch in batches:
        for part, side, *packed in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            run, other, n = Side.unpacked(*packed)
            own = np.arange(part, words, slices)
            word = np.repeat(np.arange(len(own), dtype=np.int32), run)
            self_n, far = np.zeros(len(own)), np.zeros(len(own))
            alone = np.flatnonzero(other == own[word])
            self_n[word[alone]] = n[alone]
            beyond = np.flatnonzero(other == words)
            far[word[beyond]] = n[beyond]
            to = np.bincount(word * np.int32(full) + k[other], n, len(own) * full).reshape(len(own), full)
            to[np.arange(len(own)), k[own]] -= self_n
            held[side] = to, self_n, far
            if side == 1:
                to, self_n, _ = held.get(0, (np.zeros((len(own), full)), np.zeros(len(own)), None))
                yield own, to, held[1][0], self_n, held[1][2]
                held = {}


def _round(table: DataFrame, k: np.ndarray, between: np.ndarray | None, movable: np.ndarray, words: int, slices: int, full: int, total: int, least: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """One pass: the class bigrams of these classes, and movable words with the classes that raise the likelihood most.

    between: the class bigrams to weigh moves against, at best of these classes; those of a round before differ by its
    few moves, and what comes of it is weighed again before it is kept.  None: no moves are asked for.
    """
    sent = table.sparkSession.sparkContext.broadcast((k.astype(np.int32), between, movable))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        k, between, movable = sent.value
        out = np.zeros((full, full))
        for own, to, fro, self_n, far in _contexts_of(batches, k, words, slices, full):
            mine = k[own]
            for c in range(full):
                out[c] += to[mine == c].sum(axis=0)
            out[np.arange(full), np.arange(full)] += np.bincount(mine, self_n, full)
            out[full - 1] += np.bincount(mine, far, full)
            asks = np.flatnonzero(movable[own]) if between is not None else np.empty(0, np.int64)
            if not len(asks):
                continue
            gain = gains(to[asks], fro[asks], self_n[asks], mine[asks], between)
            at = np.arange(len(asks))
            best = gain[:, : full - 1].argmax(axis=1)
            now = np.where(mine[asks] == full - 1, -np.inf, gain[at, mine[asks]])
            moves = gain[at, best] > now + least
            yield pa.RecordBatch.from_arrays([pa.array(own[asks][moves].astype(np.int32)), pa.array(best[moves].astype(np.float64))], names=["i", "x"])
        some = np.flatnonzero(out)
        yield pa.RecordBatch.from_arrays([pa.array((-1 - some).astype(np.int32)), pa.array(out.ravel()[some])], names=["i", "x"])

    got = table.mapInArrow(lean(work), "i int, x double").toArrow()
    sent.unpersist()
    i, x = got["i"].to_numpy(), got["x"].to_numpy()
    out = np.bincount(-1 - i[i < 0], x[i < 0], full * full)
    out[-1] = 0
    out[-1] = total - out.sum()  # bigrams of two other words
    return out.reshape(full, full), i[i >= 0], x[i >= 0].astype(np.int64)


def exchange_all(table: DataFrame, k: np.ndarray, words: int, slices: int, classes: int, total: int, tolerance: float, parts: int = 4) -> tuple[np.ndarray, np.ndarray]:
    """Classes of all words and the class bigrams.  k: classes so far, ``classes`` for words without one.

    Words without a class get one in groups of doubling size.  Then parts of the words, dealt by rank, take turns.
    """
    full, least = classes + 1, max(1e-9, 1e-12 * total * np.log(total + 2))
    none = np.zeros(words, bool)
    step = lambda x, against, movable: _round(table, np.append(x, classes), against, movable, words, slices, full, total, least)
    between, _, _ = step(k, None, none)
    while (todo := np.flatnonzero(k == classes)).size:
        movable = none.copy()
        movable[todo[: max(1, words - todo.size)]] = True
        _, w, c = step(k, between, movable)
        k = k.copy()
        k[w] = c
        k[movable & (k == classes)] = 0  # no context that tells
        between, _, _ = step(k, None, none)
    now, turn, begun = _likelihood(between), 0, None
    tried, moves = k, True
    while words > 1 and total:
        # the pass that weighs the last moves as they are asks for the next part's
        movable = np.arange(words) % parts == turn % parts
        fresh, w, c = step(tried, between, movable)
        then = _likelihood(fresh)
        if moves and then > now or begun is None:
            k, between, now = tried, fresh, then
        elif moves:  # so many moves at once disturb each other: back to what was, in finer parts
            parts, tried, moves, turn = min(2 * parts, words), k, False, turn + 1
            continue
        if begun is None:
            begun = now
        elif turn % parts == 0:
            if now - begun < tolerance * total:
                break
            begun = now
        tried, moves = k.copy(), bool(len(w))
        tried[w] = c
        turn += 1
    return k, between


def _likeliest(docs: DataFrame, numbering, classes_of, words: int, classes: int, onward: np.ndarray, slices: int) -> tuple[np.ndarray, np.ndarray]:
    """Numbers from ``words`` up, and the class that their neighbours' classes make likeliest."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, own = numbering.value, classes_of.value
        more = ids.size + ENDINGS - words
        total = np.zeros(more * 2 * classes, np.int32)
        kind = np.concatenate((own, np.full(more, -1)))
        for run, _, _ in _blocks(batches, 0):
            now = ids.of(run).astype(np.int64)
            before, after = kind[np.concatenate(([ids.rank[END]], now[:-1]))], kind[np.append(now[1:], words)]
            at = (now - words) * (2 * classes)
            np.add.at(total, (at + before)[(before >= 0) & (at >= 0)], 1)
            np.add.at(total, (at + classes + after)[(after >= 0) & (at >= 0)], 1)
        some = np.flatnonzero(total)
        part = some // (2 * classes) % slices
        some = some[np.argsort(part, kind="stable")]
        ends = np.searchsorted(some // (2 * classes) % slices, np.arange(slices + 1))
        held = [k for k in range(slices) if ends[k + 1] > ends[k]]
        cut = lambda x: [x[ends[k] : ends[k + 1]].tobytes() for k in held]
        yield pa.RecordBatch.from_arrays([pa.array(held, pa.int32()), pa.array(cut(some), pa.binary()), pa.array(cut(total[some]), pa.binary())], names=["slice", "key", "n"])

    def choose(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        of, total = None, None
        rows = -(-(numbering.value.size + ENDINGS - words) // slices)

        def give() -> pa.RecordBatch:
            context = total.reshape(rows, 2 * classes)
            some = np.flatnonzero(context.any(axis=1))
            fits = context[some, :classes] @ onward + context[some, classes:] @ onward.T
            return pa.RecordBatch.from_arrays([pa.array((some * slices + of + words).astype(np.int32)), pa.array(fits.argmax(axis=1).astype(np.int32))], names=["id", "c"])

        for batch in batches:
            for k, key, n in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if of != k:
                    if of is not None:
                        yield give()
                    of, total = k, np.zeros(rows * 2 * classes)
                key = np.frombuffer(key, np.int64)
                total[key // (2 * classes) // slices * (2 * classes) + key % (2 * classes)] += np.frombuffer(n, np.int32)
        if of is not None:
            yield give()

    rows = _texts(docs).mapInArrow(lean(count), "slice int, key binary, n binary").repartition(slices, "slice").sortWithinPartitions("slice")
    got = rows.mapInArrow(lean(choose), "id int, c int").toArrow()
    return got["id"].to_numpy(), got["c"].to_numpy()


class Model(NamedTuple):
    numbering: Numbering
    klass: np.ndarray  # of each number
    count: np.ndarray  # of each head word
    steps: np.ndarray  # log10 P(class | class before), row-major
    scale: np.ndarray  # log10 of each class's emission denominator
    delta: float
    n: int
    v: int


def _log_steps(counts: np.ndarray) -> np.ndarray:
    own = counts.sum(axis=0) + 0.5
    own = own / own.sum()
    seen = counts.sum(axis=1, keepdims=True)
    trust = seen / (seen + (counts > 0).sum(axis=1, keepdims=True) + 1)
    return np.log10(trust * counts / np.maximum(seen, 1) + (1 - trust) * own)


def fit(training: DataFrame, counts: DataFrame, head: int = 200_000, words: int = 16_384, core: int = 1024, classes: int = 32, delta: float = 0.5, tolerance: float = 1e-3) -> Model:
    """counts: count_words(training), kept.  What reaches the driver is bounded by the four sizes and 2**16 endings."""
    send = training.sparkSession.sparkContext.broadcast
    n, v = counts.agg(F.coalesce(F.sum("c"), F.lit(0)), F.count("*")).first()
    top = counts.orderBy(F.desc("c"), "word").limit(head).toArrow()
    texts, count = top["word"].to_pylist(), top["c"].to_pylist()
    if END not in texts[:core]:  # it opens every text, so it needs a number
        c_end = next((c for w, c in zip(texts, count, strict=True) if w == END), 0)
        kept = [(w, c) for w, c in zip(texts, count, strict=True) if w != END]
        texts, count = [END, *(w for w, _ in kept)], [c_end, *(c for _, c in kept)]
    core, words, slices = min(core, len(texts)), min(words, len(texts)), partitions(training.sparkSession)
    if words > 46_340:
        raise ValueError("pairs of words are numbered in 31 bits: words <= 46340")
    numbering = Numbering(texts)
    sent = send(numbering)
    table = bigram_slices(training, sent, words, slices)
    k = np.full(words, classes)
    k[:core] = exchange(_core_square(table, core, words, slices, n), classes)
    k, between = exchange_all(table, k, words, slices, classes, n, tolerance)
    onward = np.log((between[:classes, :classes] + 0.1) / (between[:classes, :classes] + 0.1).sum(axis=1, keepdims=True))
    ids, found = _likeliest(training, sent, send(k), words, classes, onward, slices)
    klass = np.zeros(len(texts) + ENDINGS, np.int32)
    klass[:words] = k
    klass[ids] = found
    kinds = send(klass)
    steps = _log_steps(_square(_pairs(training, sent, kinds, classes), classes))
    mass, types = np.zeros(classes), np.zeros(classes)

    def sizes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m, t = np.zeros(classes, np.int64), np.zeros(classes, np.int64)
        for batch in batches:
            k = kinds.value[sent.value.of(batch.column(0).to_pylist())]
            m += np.bincount(k, batch.column(1).to_numpy(), classes).astype(np.int64)
            t += np.bincount(k, minlength=classes)
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(classes, dtype=np.int32)), pa.array(m), pa.array(t)], names=["k", "m", "t"])

    for r in counts.select("word", "c").mapInArrow(lean(sizes), "k int, m long, t long").groupBy("k").agg(F.sum("m"), F.sum("t")).collect():
        mass[r[0]], types[r[0]] = r[1], r[2]
    return Model(numbering, klass, np.array(count, np.int64), steps.ravel(), np.log10(mass + delta * (types + 1)), delta, n, v)


def score(docs: DataFrame, counts: DataFrame, model: Model, held: Column | None = None) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score: one row per document.

    The text's own row and its rare words meet again under 96 bits of hash of text and id, which are the same wherever a
    row is read; repeated rows add up there and are parted again.
    """
    spark = docs.sparkSession
    sent, classes = spark.sparkContext.broadcast(model), len(model.scale)
    base_scale = float(np.log10(model.n + 0.5 * (model.v + 1)))
    fields = {"row": pa.int64(), "mark": pa.int32(), "doc_id": pa.int64(), "held_out": pa.bool_(), "word": pa.binary(), "tf": pa.int64(), "known": pa.int64(), "base": pa.float64(), "own": pa.float64()}

    def run_blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = sent.value
        size, end = m.numbering.size, int(m.klass[m.numbering.rank[END]])
        log_base, log_own = np.log10(m.count + 0.5), np.log10(m.count + m.delta)
        for run, stops, rows in _blocks(batches, 0):
            ids = m.numbering.of(run)
            k = m.klass[ids].astype(np.int64)
            step = m.steps[np.concatenate(([end], k[:-1])) * classes + k] - m.scale[k]
            rare = ids >= size
            safe = np.where(rare, 0, ids)
            starts = np.array([0, *stops[:-1]])  # of integers also where a block holds one document
            add = lambda x: np.add.reduceat(x, starts)
            doc = np.repeat(np.arange(len(rows)), np.diff(stops, prepend=0))
            at = np.flatnonzero(rare)
            met = Counter(zip(doc[at].tolist(), map(run.__getitem__, at.tolist()), strict=True))
            none, own = [None] * len(met), list(zip(*rows, strict=True))
            # a document's own row stands under a word that no text can hold
            yield pa.RecordBatch.from_pydict({c: pa.array([*x, *y], t) for (c, t), x, y in zip(fields.items(), (
                own[0], own[1], own[2], own[3], (b" %d" % r[0] for r in rows), np.diff(stops, prepend=0).tolist(),
                add((~rare & (m.count[safe] > 0)).astype(np.int64)).tolist(),
                (add(np.where(rare, 0.0, log_base[safe])) - base_scale * np.diff(stops, prepend=0)).tolist(),
                add(step + np.where(rare, 0.0, log_own[safe])).tolist(),
            ), (
                (rows[d][0] for d, _ in met), (rows[d][1] for d, _ in met), none, none, (w for _, w in met), met.values(), none, none, none,
            ), strict=True)})

    held = F.lit(None).cast("boolean") if held is None else held
    parts = _texts(docs, row_key().alias("row"), row_mark().alias("mark"), F.col("doc_id").cast("long"), held.alias("held_out"))
    parts = parts.mapInArrow(lean(run_blocks), "row long, mark int, doc_id long, held_out boolean, word binary, tf long, known long, base double, own double")
    met = parts.join(counts.hint("merge"), "word", "left")
    c, rare = F.coalesce("c", F.lit(0)), F.col("known").isNull()
    copies = F.count("known")
    each = met.groupBy("row", "mark").agg(
        F.min("doc_id").alias("doc_id"), F.max("held_out").alias("held_out"), copies.alias("copies"),
        (F.sum(F.when(~rare, F.col("tf"))) / copies).cast("long").alias("n_tokens"),
        (F.sum(F.when(rare, F.when(c > 0, F.col("tf")).otherwise(0)).otherwise(F.col("known"))) / copies).cast("long").alias("n_known"),
        F.lit(model.n).cast("long").alias("train_tokens"),
        (F.sum(F.when(rare, F.col("tf") * F.log10(c + 0.5)).otherwise(F.col("base"))) / copies).alias("base_score"),
        (F.sum(F.when(rare, F.col("tf") * F.log10(c + F.lit(model.delta))).otherwise(F.col("own"))) / copies).alias("score"),
    )
    return each.withColumn("copy", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int")))).drop("copy", "copies", "row", "mark")


def held_out_scores(docs: DataFrame, modulus: int = 5, value: int = 1, **sizes) -> DataFrame:
    """Fits on the documents whose remainder differs from value and scores all."""
    held = remainder_is(F.col("doc_id"), modulus, value)
    training = docs.filter(~held)
    counts = settled(count_words(training))
    return score(docs, counts, fit(training, counts, **sizes), held)


def perplexity(scores: DataFrame, by: str = "held_out") -> DataFrame:
    """Perplexity per token of the model and of the unigram base, by group."""
    of = lambda c: F.pow(10.0, -F.sum(c) / F.sum("n_tokens"))
    return scores.groupBy(by).agg(of("score").alias("perplexity"), of("base_score").alias("base_perplexity"))
