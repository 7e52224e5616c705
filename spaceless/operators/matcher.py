"""Places of listed words in blocks of texts, in numpy: what the estimators count, without a row for each place."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spaceless.operators.decode import DENSE, FROZEN_WORDS, TURN, _codes, _mix, _rolling, _Table

#: Letters of a block, the code that stands between two texts, and texts below which a walk goes on in plain Python.
BLOCK, BORDER, FEW = 1 << 20, 0xFFFFFFFF, 32


class Matcher:
    """A word list as arrays: words by 64-bit rolling hashes, and every hit is compared letter by letter."""

    def __init__(self, words: list[str]):
        self.words = sorted(set(words), key=len)
        sizes = np.array([len(w) for w in self.words], dtype=np.int64)
        self.codes = _codes("".join(self.words))
        self.first = np.cumsum(sizes) - sizes
        hashes, prefixes = np.zeros(len(sizes), dtype=np.uint64), np.zeros(len(sizes), dtype=np.uint64)
        for k in np.unique(sizes).tolist():
            at = np.flatnonzero(sizes == k)
            rolled = _rolling(self.codes[self.first[at[0]] : self.first[at[0]] + len(at) * k].reshape(len(at), k).T)
            hashes[at], prefixes[at] = rolled[k], rolled[min(k, DENSE)]
        #: Whether each word has a hash of its own; else the list must be joined.
        self.distinct = len(np.unique(hashes)) == len(hashes)
        self.sizes, self.table = sizes, _Table(hashes, np.arange(len(sizes)))
        self.dense = np.unique(sizes[sizes <= DENSE]).tolist()
        long = np.flatnonzero(sizes > DENSE)
        self.long_sizes = set(sizes[long].tolist())
        starts, which = np.unique(prefixes[long], return_inverse=True)
        self.longest = np.zeros(len(starts), dtype=np.int64)
        np.maximum.at(self.longest, which, sizes[long])
        self.prefixes = _Table(starts, np.arange(len(starts)))

    def find(self, codes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """b, e, word of every place, by b and then e."""
        values, found = _mix(codes.astype(np.uint64) + np.uint64(1)), []
        h, turn, size = np.zeros(len(codes) + 1, dtype=np.uint64), np.uint64(TURN), len(codes)
        at = np.arange(0)
        for k in range(1, min(max([*self.dense, DENSE * bool(self.long_sizes)], default=0), size) + 1):
            h = h[: size - k + 1] * turn + values[k - 1 :]
            if k in self.dense:
                found.append(self._same(codes, *self.table.find(h), k))
            if k == DENSE and self.long_sizes:
                at, which = self.prefixes.find(h)
                h, far = h[at], self.longest[which]
        k = DENSE
        while len(at):
            k += 1
            on = (far >= k) & (at + k <= size)
            at, far, h = at[on], far[on], h[on]
            h = h * turn + values[at + k - 1]
            if k in self.long_sizes:
                where, which = self.table.find(h)
                found.append(self._same(codes, at[where], which, k))
        b, e, w = (np.concatenate([x[i] for x in found]) if found else np.arange(0) for i in range(3))
        order = np.lexsort((e, b))
        return b[order], e[order], w[order]

    def _same(self, codes: np.ndarray, b: np.ndarray, w: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        on = self.sizes[w] == k
        b, w = b[on], w[on]
        for i in range(k):
            on = codes[b + i] == self.codes[self.first[w] + i]
            if not on.all():
                b, w = b[on], w[on]
        return b, b + k, w


def longest(b: np.ndarray, e: np.ndarray, w: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The longest place at each start, of places by b and then e."""
    last = np.append(b[1:] != b[:-1], True)[: len(b)]
    return b[last], e[last], w[last]


def maximal(b: np.ndarray, e: np.ndarray, w: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Of the longest places: starts and words of those that end beyond all earlier ones. Texts follow each other, so no text needs a window of its own."""
    kept = np.append(True, e[1:] > np.maximum.accumulate(e)[:-1])[: len(e)]
    return b[kept], w[kept]


def walk(at: np.ndarray, stop: np.ndarray, b: np.ndarray, e: np.ndarray, w: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """(text, word) of the greedy cuts from ``at`` to ``stop``, all texts a step at a time; a letter where no word begins is skipped."""
    to, word = np.arange(1, size + 2), np.full(size + 1, -1, dtype=np.int64)
    to[b], word[b] = e, w
    texts, found = np.flatnonzero(at < stop), [(np.arange(0), np.arange(0))]
    at = at[texts]
    while len(texts) > FEW:
        took = word[at]
        found.append((texts[took >= 0], took[took >= 0]))
        at = to[at]
        on = at < stop[texts]
        texts, at = texts[on], at[on]
    for t, x in zip(texts.tolist(), at.tolist(), strict=True):
        end = int(stop[t])
        near_to, near_word, some, low = to[x:end].tolist(), word[x:end].tolist(), [], x
        while x < end:
            some.append(near_word[x - low])
            x = near_to[x - low]
        some = np.array([s for s in some if s >= 0], dtype=np.int64)
        found.append((np.full(len(some), t), some))
    return tuple(np.concatenate([x[i] for x in found]) for i in range(2))


def _greedy(codes, starts, ends, b, e, w, direction: str) -> tuple[np.ndarray, np.ndarray]:
    if direction == "ltr":
        return walk(starts, ends, *longest(b, e, w), len(codes))
    size = len(codes)  # from the right: the same walk over mirrored places
    order = np.lexsort((size - b, size - e))
    return walk(size - ends, size - starts, *longest((size - e)[order], (size - b)[order], w[order]), size)


def counts_of(rule: str, codes, starts, ends, mult, b, e, w, words: int) -> np.ndarray:
    """A row of totals for each word: of multiplicities; ``places``: also of places, starts and ends."""
    text = lambda at: np.searchsorted(starts, at, side="right") - 1
    if rule in ("sf", "places"):
        t = text(b)
        cells = [mult[t]] if rule == "sf" else [mult[t], np.ones(len(b), dtype=np.int64), b - starts[t], e - starts[t]]
    elif rule == "lsf":
        at, w = maximal(*longest(b, e, w))
        cells = [mult[text(at)]]
    else:
        cuts = [_greedy(codes, starts, ends, b, e, w, d) for d in (("ltr", "rtl") if rule == "both" else (rule,))]
        if rule == "both":
            n = [np.bincount(t, minlength=len(starts)) for t, _ in cuts]
            left = n[0] <= n[1]
            cuts = [(t[on], x[on]) for (t, x), on in zip(cuts, (left[cuts[0][0]], ~left[cuts[1][0]]), strict=True)]
        t, w = (np.concatenate([c[i] for c in cuts]) for i in range(2))
        cells = [mult[t]]
    out = np.zeros((len(cells), words), dtype=np.int64)
    for row, values in zip(out, cells, strict=True):
        np.add.at(row, w, values)
    return out


def blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[list[str], list[int]]]:
    texts, mult, letters = [], [], 0
    for batch in batches:
        for t, m in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            texts.append(t)
            mult.append(m)
            letters += len(t) + 1
            if letters >= BLOCK:
                yield texts, mult
                texts, mult, letters = [], [], 0
    if texts:
        yield texts, mult


def word_totals(texts: DataFrame, lexicon: DataFrame, rules: tuple[str, ...], floors: tuple[int, ...] = ()) -> DataFrame | None:
    """rule, k, w, n (``places``: also places, sum_b, sum_e) of the listed words that occur, or None where the list is too large for every worker to hold.

    Rules: ``sf`` every place, ``lsf`` maximal matches, ``ltr``, ``rtl`` and ``both`` the greedy cuts. ``floors``: a
    count for each of the lists of words with n0 >= k, all from the places of the whole list. Each task adds up its
    texts, so a row for each word leaves it, not one for each place.
    """
    rows = lexicon.where("w <> ''").select("w", (F.col("n0") if floors else F.lit(0)).cast("long").alias("n0")).limit(FROZEN_WORDS + 1).toArrow()
    matcher = Matcher(rows.column("w").to_pylist()) if rows.num_rows <= FROZEN_WORDS else None
    if matcher is None or not matcher.distinct:
        return None
    of = dict(zip(rows.column("w").to_pylist(), rows.column("n0").to_pylist(), strict=True))
    held = texts.sparkSession.sparkContext.broadcast((matcher, np.array([of[w] for w in matcher.words], dtype=np.int64)))
    cases = [(rule, k) for rule in rules for k in (floors or (0,))]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        matcher, n0 = held.value
        totals = np.zeros((len(cases), 4, len(n0)), dtype=np.int64)
        for some, mult in blocks(batches):
            sizes, mult = np.array([len(t) for t in some]), np.array(mult, dtype=np.int64)
            ends = np.cumsum(sizes + 1) - 1
            codes = _codes("\0".join(some) + "\0").copy()
            codes[ends] = BORDER
            places = matcher.find(codes)
            for k in {k for _, k in cases}:
                on = n0[places[2]] >= k
                kept = [x[on] for x in places]
                for i, (rule, floor) in enumerate(cases):
                    if floor == k:
                        cells = counts_of(rule, codes, ends - sizes, ends, mult, *kept, len(n0))
                        totals[i, : len(cells)] += cells
        for (rule, k), (n, *others) in zip(cases, totals, strict=True):
            seen = np.flatnonzero(n)
            for start in range(0, len(seen), 10_000):
                at = seen[start : start + 10_000]
                columns = [pa.array([rule] * len(at), pa.string()), pa.array([k] * len(at), pa.int32()), pa.array([matcher.words[i] for i in at.tolist()], pa.string()), *(pa.array(x[at], pa.int64()) for x in (n, *others))]
                yield pa.RecordBatch.from_arrays(columns, names=["rule", "k", "w", "n", "places", "sum_b", "sum_e"])

    rows = texts.select("text", "mult").where("text <> ''").mapInArrow(run, "rule string, k int, w string, n long, places long, sum_b long, sum_e long")
    return rows.groupBy("rule", "k", "w").agg(*[F.sum(c).alias(c) for c in ("n", "places", "sum_b", "sum_e")])
