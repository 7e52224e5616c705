"""Best cuts by dynamic programming: on a lattice of joined edges, or with a frozen lexicon in an Arrow kernel.

Ties go to the longer last word, position by position, in every engine.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from spaceless.operators.model import Model
from spaceless.session import written

#: Words that a frozen lexicon may hold in each Python worker; larger ones are joined.
FROZEN_WORDS = 2_000_000
#: Words that it may hold as hashes and costs only (12 bytes a word, 4 of filter, and some 12 more for a long one), and words of a piece that passes the driver.
HASHED_WORDS, PIECE_WORDS = 16_000_000, 1_000_000


def letter_costs(texts: DataFrame, model: Model) -> DataFrame:
    """text, sums: running sums of letter costs, the first 0."""
    letters = texts.select("text").distinct().select("text", F.posexplode(F.split("text", "")).alias("pos", "ch")).where("ch <> ''")
    priced = letters.join(model.letters, "ch", "left").select("text", "pos", F.coalesce("cost", F.lit(model.unseen)).alias("cost"))
    running = Window.partitionBy("text").orderBy("pos")
    summed = priced.withColumn("upto", F.sum("cost").over(running)).groupBy("text").agg(F.sort_array(F.collect_list(F.struct("pos", "upto"))).alias("xs"))
    return summed.select("text", F.concat(F.array(F.lit(0).cast("long")), F.transform("xs", lambda x: x["upto"])).alias("sums"))


def lattice(texts: DataFrame, model: Model) -> DataFrame:
    """text, edges (array of e, b, c sorted): listed words, and unlisted substrings up to the model's longest."""
    longest = len(model.lengths)
    sums = letter_costs(texts, model)
    limit = model.words.agg(F.coalesce(F.max(F.length("w")), F.lit(0)).alias("far"))
    starts = sums.crossJoin(F.broadcast(limit)).withColumn("b", F.explode(F.sequence(F.lit(0), F.length("text") - 1)))
    spans = starts.withColumn("e", F.explode(F.sequence(F.col("b") + 1, F.least(F.length("text"), F.col("b") + F.greatest("far", F.lit(longest))))))
    spans = spans.withColumn("w", F.substr("text", F.col("b") + 1, F.col("e") - F.col("b")))
    k = F.col("e") - F.col("b")
    length_cost = F.get(F.array(*[F.lit(c).cast("long") for c in model.lengths]), k - 1)
    unlisted = F.when(k <= longest, F.lit(model.unlisted).cast("long") + length_cost + F.get("sums", F.col("e")) - F.get("sums", F.col("b")))
    edges = spans.join(model.words, "w", "left").select("text", F.struct("e", "b", F.coalesce("cost", unlisted).alias("c")).alias("x")).where("x.c is not null")
    return edges.groupBy("text").agg(F.sort_array(F.collect_list("x")).alias("edges"))


def _fold(text: Column, edges: Column) -> Column:
    """struct<cost, words>: forward over end positions, then back."""
    first = F.array(F.struct(F.lit(0).cast("long").alias("c"), F.lit(0).alias("b")))

    def forward(best: Column, e: Column) -> Column:
        ends = F.filter(edges, lambda x: x["e"] == e)
        return F.array_append(best, F.array_min(F.transform(ends, lambda x: F.struct((F.get(best, x["b"])["c"] + x["c"]).alias("c"), x["b"].alias("b")))))

    best = F.aggregate(F.sequence(F.lit(1), F.length(text)), first, forward)
    start = F.struct(F.length(text).alias("at"), F.array().cast("array<string>").alias("ws"))

    def finish(best: Column) -> Column:
        def back(acc: Column, _: Column) -> Column:
            b = F.get(best, acc["at"])["b"]
            took = F.struct(b.alias("at"), F.array_prepend(acc["ws"], F.substr(text, b + 1, acc["at"] - b)).alias("ws"))
            return F.when(acc["at"] > 0, took).otherwise(acc)

        return F.struct(F.get(best, F.length(text))["c"].alias("cost"), F.aggregate(F.sequence(F.lit(1), F.length(text)), start, back, lambda acc: acc["ws"]).alias("words"))

    return F.get(F.transform(F.array(best), finish), F.lit(0))


def best_cut(edges: dict[int, list[tuple[int, int]]] | list[list[tuple[int, int]]], m: int, k: int = 1) -> list[tuple[int, list[int]]]:
    """The ``k`` cheapest cuts as (cost, starts); ``edges[e]``: (cost, b) of the words that end at e."""
    best: list[list[tuple[int, int, int]]] = [[(0, 0, 0)]] + [[] for _ in range(m)]
    for e in range(1, m + 1):
        if k == 1:
            found = min(((best[b][0][0] + c, b, 0) for c, b in edges[e] if best[b]), default=None)
            best[e] = [found] if found else []
        else:
            best[e] = sorted((cost + c, b, r) for c, b in edges[e] for r, (cost, _, _) in enumerate(best[b]))[:k]
    out = []
    for cost, b, r in best[m]:
        starts = [b] if m else []
        while b > 0:
            _, b, r = best[b][r]
            starts.append(b)
        out.append((cost, starts[::-1]))
    return out


def _words(text: str, starts: list[int]) -> list[str]:
    return [text[a:b] for a, b in zip(starts, [*starts[1:], len(text)], strict=True)]


#: Listed words up to so many letters are looked up at every position; longer ones only where their first so many letters stand.
DENSE = 16
#: Cells (position, length, text) of a block, the multiplier of the rolling hash, bits of the filter before a lookup, and a cost beyond all.
CELLS, TURN, FILTER_BITS, BEYOND = 1 << 22, 0x9E3779B97F4A7C15, 22, 1 << 60


def _codes(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), dtype="<u4")


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
    return x ^ (x >> np.uint64(29))


def _rolling(codes: np.ndarray) -> np.ndarray:
    """Hashes of all prefixes along the first axis, the empty one first."""
    values = _mix(codes.astype(np.uint64) + np.uint64(1))
    out = np.zeros((len(codes) + 1, *codes.shape[1:]), dtype=np.uint64)
    for i in range(len(codes)):
        out[i + 1] = out[i] * np.uint64(TURN) + values[i]
    return out


def _hashes(words: list[str], some: int = 10_000) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sizes of words, their hashes and those of their first DENSE letters, as :func:`_rolling` has them, from one running sum over the letters of ``some`` words."""
    if len(words) > some:
        parts = [_hashes(words[i : i + some]) for i in range(0, len(words), some)]
        return tuple(np.concatenate([p[i] for p in parts]) for i in range(3))
    sizes = np.array([len(w) for w in words], dtype=np.int64)
    ends = np.cumsum(sizes)
    turns, back = np.full(int(sizes.sum()) + 1, TURN, dtype=np.uint64), np.full(int(sizes.sum()) + 1, pow(TURN, -1, 1 << 64), dtype=np.uint64)
    turns[0] = back[0] = 1
    turns, back = np.multiply.accumulate(turns), np.multiply.accumulate(back)
    sums = np.append(np.uint64(0), np.cumsum(_mix(_codes("".join(words)).astype(np.uint64) + np.uint64(1)) * back[:-1], dtype=np.uint64))
    starts = ends - sizes
    upto = lambda e: (sums[e] - sums[starts]) * turns[np.maximum(e - 1, 0)]
    return sizes, upto(ends), upto(np.minimum(ends, starts + DENSE))


def _power(k: int) -> np.uint64:
    return np.uint64(pow(TURN, k, 1 << 64))


class _Table:
    """64-bit hashes of words, sorted, with a filter that most other hashes fail."""

    def __init__(self, hashes: np.ndarray, values: np.ndarray):
        order = np.argsort(hashes, kind="stable")
        self.hashes, self.values = hashes[order], values[order]
        bits = max(FILTER_BITS, min(32, (32 * len(hashes)).bit_length()))
        self.shift = np.uint64(64 - bits)
        self.filter = np.zeros(1 << (bits - 3), dtype=np.uint8)
        for start in range(0, len(hashes), 1 << 20):
            at = self.hashes[start : start + (1 << 20)] >> self.shift
            np.bitwise_or.at(self.filter, at >> np.uint64(3), np.left_shift(np.uint8(1), (at & np.uint64(7)).astype(np.uint8)))

    def find(self, asked: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Where (flat) an asked hash is listed, and its value."""
        flat = asked.ravel()
        bit = flat >> self.shift
        maybe = np.flatnonzero(np.right_shift(self.filter[bit >> np.uint64(3)], bit.astype(np.uint8) & np.uint8(7)) & np.uint8(1))
        if not len(maybe) or not len(self.hashes):
            return maybe[:0], self.values[:0]
        at = np.minimum(np.searchsorted(self.hashes, flat[maybe]), len(self.hashes) - 1)
        hit = self.hashes[at] == flat[maybe]
        return maybe[hit], self.values[at[hit]]


class _Frozen:
    """A model as arrays: words by 64-bit rolling hashes, letters by code point.

    Texts of similar length are cut together: a block is a matrix with a column for each text, and one
    step over its end positions serves all of them.
    """

    def __init__(self, words: list[str], costs: list[int], letters: dict[str, int], lengths: list[int], unlisted: int, unseen: int):
        self.word_list, self.word_costs = words, np.array(costs, dtype=np.int64)
        self._words: dict[str, int] | None = None
        sizes, hashes, prefixes = _hashes(words)
        self._index(hashes, self.word_costs, np.unique(sizes), prefixes[sizes > DENSE], sizes[sizes > DENSE], letters, lengths, unlisted, unseen)

    @classmethod
    def of_hashes(cls, *index) -> _Frozen:
        """Of words that are known by their hashes only: it cuts, but has no :meth:`edges`."""
        out = cls.__new__(cls)
        out._index(*index)
        return out

    def _index(self, hashes: np.ndarray, costs: np.ndarray, sizes: np.ndarray, prefixes: np.ndarray, long_sizes: np.ndarray, letters: dict[str, int], lengths: list[int], unlisted: int, unseen: int) -> None:
        """``sizes``: all that occur; ``prefixes`` and ``long_sizes``: of the words of more than DENSE letters."""
        self.letters, self.lengths, self.unlisted, self.unseen = letters, lengths, unlisted, unseen
        self.table = _Table(hashes, costs)
        self.dense = sorted({*range(1, len(lengths) + 1), *sizes[sizes <= DENSE].tolist()}, reverse=True)
        order = np.lexsort((long_sizes, prefixes))
        prefixes, long_sizes = prefixes[order], long_sizes[order]
        other = np.append(True, (prefixes[1:] != prefixes[:-1]) | (long_sizes[1:] != long_sizes[:-1]))[: len(prefixes)]
        prefixes, self.long_sizes = prefixes[other], long_sizes[other].astype(np.int32)
        found, first, count = np.unique(prefixes, return_index=True, return_counts=True)
        self.prefixes = _Table(found, np.arange(len(found), dtype=np.int32))
        self.long_first, self.long_count = first.astype(np.int32), count.astype(np.int32)
        codes = np.array(sorted(map(ord, letters)), dtype=np.uint32)
        self.letter_codes, self.letter_costs = codes, np.array([letters[chr(c)] for c in codes.tolist()], dtype=np.int64)

    @property
    def words(self) -> dict[str, int]:
        if self._words is None:
            self._words = dict(zip(self.word_list, self.word_costs.tolist(), strict=True))
        return self._words

    def edges(self, text: str) -> list[list[tuple[int, int]]]:
        """The lattice of one text by plain lookups: ``edges[e]``: (cost, b) of the words that end at e."""
        m, get, letters, unseen, longest = len(text), self.words.get, self.letters, self.unseen, len(self.lengths)
        known = sorted({*self.dense, *self.long_sizes.tolist()})
        sums = [0]
        for ch in text:
            sums.append(sums[-1] + letters.get(ch, unseen))
        out: list[list[tuple[int, int]]] = [[] for _ in range(m + 1)]
        for b in range(m):
            for k in known:
                e = b + k
                if e > m:
                    break
                cost = get(text[b:e])
                if cost is None:
                    if k > longest:
                        continue
                    cost = self.unlisted + self.lengths[k - 1] + sums[e] - sums[b]
                out[e].append((cost, b))
        return out

    def cut(self, texts: list[str]) -> list[tuple[int, list[int]]]:
        """(cost, starts) of the best cut of each text, as :func:`best_cut` gives them."""
        out: list[tuple[int, list[int]]] = [(0, [])] * len(texts)
        order = sorted((i for i, t in enumerate(texts) if t), key=lambda i: len(texts[i]))
        while order:
            longest = len(texts[order[-1]])
            take = max(1, CELLS // ((longest + 1) * max(1, len(self.dense))))
            block = [i for i in order[-take:] if 2 * len(texts[i]) > longest]
            del order[len(order) - len(block) :]
            for i, found in zip(block, self._block([texts[i] for i in block]), strict=True):
                out[i] = found
        return out

    def _block(self, texts: list[str]) -> list[tuple[int, list[int]]]:
        sizes = np.array([len(t) for t in texts])
        m, n = int(sizes.max()), len(texts)
        codes = np.zeros((m, n), dtype=np.uint32)
        for i, t in enumerate(texts):
            codes[: len(t), i] = _codes(t)
        price = np.full(codes.shape, self.unseen, dtype=np.int64)
        if len(self.letter_codes):
            at = np.minimum(np.searchsorted(self.letter_codes, codes), len(self.letter_codes) - 1)
            price = np.where(self.letter_codes[at] == codes, self.letter_costs[at], price)
        sums = np.concatenate([np.zeros((1, n), dtype=np.int64), np.cumsum(price, axis=0)])
        rolled = _rolling(codes)
        ks = [k for k in self.dense if k <= m]
        costs = np.full((m + 1, len(ks), n), BEYOND, dtype=np.int64)
        for j, k in enumerate(ks):
            if k <= len(self.lengths):
                costs[k:, j] = sums[k:] - sums[:-k] + (self.unlisted + self.lengths[k - 1])
            where, cost = self.table.find(rolled[k:] - rolled[:-k] * _power(k))
            e, i = np.divmod(where, n)
            costs[e + k, j, i] = cost
        far = self._long(rolled, sizes)
        best, back = np.full((m + 1, n), BEYOND, dtype=np.int64), np.zeros((m + 1, n), dtype=np.int64)
        best[0] = 0
        steps, every = np.array(ks), np.arange(n)
        for e in range(1, m + 1):
            ok = np.searchsorted(-steps, -e)  # lengths stand from the longest down
            total = best[e - steps[ok:]] + costs[e, ok:]
            pick = total.argmin(axis=0)  # the first minimum has the longest last word
            best[e], back[e] = total[pick, every], e - steps[ok:][pick]
            for i, b, c in far.get(e, ()):
                if (best[b, i] + c, b) < (best[e, i], back[e, i]):
                    best[e, i], back[e, i] = best[b, i] + c, b
        out = []
        for i, e in enumerate(sizes.tolist()):
            cost, column, starts = int(best[e, i]), back[:, i], []
            while e > 0:
                e = int(column[e])
                starts.append(e)
            out.append((cost, starts[::-1]))
        return out

    def _long(self, rolled: np.ndarray, sizes: np.ndarray) -> dict[int, list[tuple[int, int, int]]]:
        """Words of more than DENSE letters by end: (text, start, cost)."""
        n, out = rolled.shape[1], {}
        if len(rolled) <= DENSE or not len(self.long_sizes):
            return out
        where, which = self.prefixes.find(rolled[DENSE:] - rolled[:-DENSE] * _power(DENSE))
        b, i = np.divmod(where, n)
        for x in range(int(self.long_count[which].max(initial=0))):
            some = np.flatnonzero(self.long_count[which] > x)
            k = self.long_sizes[self.long_first[which[some]] + x].astype(np.int64)
            fits = b[some] + k <= sizes[i[some]]
            some, k = some[fits], k[fits]
            powers = {s: _power(s) for s in set(k.tolist())}
            turn = np.array([powers[s] for s in k.tolist()], dtype=np.uint64)
            hit, cost = self.table.find(rolled[b[some] + k, i[some]] - rolled[b[some], i[some]] * turn)
            for h, c in zip(hit.tolist(), cost.tolist(), strict=True):
                out.setdefault(int(b[some[h]] + k[h]), []).append((int(i[some[h]]), int(b[some[h]]), c))
        return out


#: First letters of a word that are looked up before the word is searched for in a few texts.
FIRST_LETTERS = 4


def occurring(words: DataFrame, texts: DataFrame) -> DataFrame:
    """The rows of ``words`` whose w stands in one of a few texts; the texts go to the workers, not the words to the driver."""
    some = [r["text"] for r in texts.select("text").where("text <> ''").distinct().collect()]
    heads = {t[i : i + k] for t in some for k in range(1, FIRST_LETTERS + 1) for i in range(len(t) - k + 1)}
    held, at = words.sparkSession.sparkContext.broadcast((some, heads)), words.columns.index("w")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        some, heads = held.value
        for batch in batches:
            ws = batch.column(at).to_pylist()
            yield batch.filter(pa.array([w is not None and w[:FIRST_LETTERS] in heads and (len(w) <= FIRST_LETTERS or any(w in t for t in some)) for w in ws], pa.bool_()))

    return words.mapInArrow(run, words.schema)


def frozen(model: Model, texts: DataFrame | None = None) -> _Frozen | None:
    """The model as plain tables, or None where its lexicon is too large for every worker to hold; ``texts``: only the words that stand in these few."""
    words = model.words.select("w", "cost")
    if texts is None and words.count() > FROZEN_WORDS:
        return None
    rows = (words if texts is None else occurring(words, texts)).limit(FROZEN_WORDS + 1).toArrow()
    if rows.num_rows > FROZEN_WORDS:
        return None
    return _Frozen(rows.column("w").to_pylist(), rows.column("cost").to_pylist(), {r["ch"]: r["cost"] for r in model.letters.collect()}, model.lengths, model.unlisted, model.unseen)


class _Hashed:
    """A model whose words are known by hashes and costs only, in broadcast pieces that each worker puts together once."""

    def __init__(self, pieces: list, *others):
        self.pieces, self.others = pieces, others

    def cut(self, texts: list[str]) -> list[tuple[int, list[int]]]:
        first = self.pieces[0].value
        if "whole" not in first:
            arrays = [p.value.pop("arrays") for p in self.pieces]
            hashes, costs, sizes, prefixes, long_sizes = (np.concatenate([a.pop(0) for a in arrays]) for _ in range(5))
            first["whole"] = _Frozen.of_hashes(hashes, costs, np.unique(sizes), prefixes, long_sizes, *self.others)
        return first["whole"].cut(texts)


def hashed(model: Model) -> _Hashed | None:
    """The model for cuts of a larger lexicon, or None beyond HASHED_WORDS. Tasks make the hashes, and no word itself comes to the driver."""
    if model.words.count() > HASHED_WORDS:
        return None
    types = (np.uint64, np.int32, np.int32, np.uint64, np.int32)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sizes, hashes, prefixes = _hashes(batch.column(0).to_pylist())
            long = sizes > DENSE
            arrays = (hashes, np.array(batch.column(1)), np.unique(sizes), prefixes[long], sizes[long])
            yield pa.RecordBatch.from_arrays([pa.array([a.astype(t).tobytes()], pa.binary()) for a, t in zip(arrays, types, strict=True)], names=list("abcde"))

    spark, pieces, some = model.words.sparkSession, [], []

    def put() -> None:
        arrays = [np.concatenate([np.frombuffer(r[i], dtype=t) for r in some] or [np.zeros(0, dtype=t)]) for i, t in enumerate(types)]
        pieces.append(spark.sparkContext.broadcast({"arrays": arrays}))
        some.clear()

    held = 0
    for row in model.words.where("w <> ''").select("w", "cost").mapInArrow(run, "a binary, b binary, c binary, d binary, e binary").toLocalIterator():
        some.append(row)
        held += len(row[0]) // 8
        if held >= PIECE_WORDS:
            put()
            held = 0
    if some or not pieces:
        put()
    return _Hashed(pieces, {r["ch"]: r["cost"] for r in model.letters.collect()}, model.lengths, model.unlisted, model.unseen)


def segment(texts: DataFrame, model: Model, engine: str = "arrow", k: int = 1, few: bool = False, keep: tuple[str, ...] = ()) -> DataFrame:
    """text, rank, cost, words of the ``k`` best cuts of every distinct text that isn't empty or null.

    ``arrow`` runs a kernel over a frozen lexicon, bounded by FROZEN_WORDS (for the best cuts of many texts only hashes
    are frozen, bounded by HASHED_WORDS), and joins beyond that bound; ``native`` always joins, and folds with DataFrame functions (k = 1).
    ``few``: the texts fit the driver, as the test sentences do, and no word that doesn't stand in them is frozen.
    ``keep``: columns that go along, and then every row is cut where it is, so that no text is shuffled.
    """
    given = texts.select("text", *keep).where("text <> ''")
    rows = given if keep else given.distinct()
    ice = None
    if engine == "arrow":
        ice = hashed(model) if k == 1 and not few else frozen(model, rows.select("text") if few else None)
    if ice is None and keep:
        return given.join(segment(given, model, "native" if engine == "native" else "joined", k), "text").select("text", "rank", "cost", "words", *keep)
    if ice is None and k == 1 and engine == "native":
        return lattice(rows, model).select("text", F.lit(1).alias("rank"), _fold(F.col("text"), F.col("edges")).alias("x")).select("text", "rank", "x.cost", "x.words")
    if ice is None:
        return fold_edges(lattice(rows, model), k=k)
    held = ice if isinstance(ice, _Hashed) else rows.sparkSession.sparkContext.broadcast(ice)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ready = held if isinstance(held, _Hashed) else held.value
        for batch in batches:
            for start in range(0, batch.num_rows, 2000):
                part = batch.slice(start, 2000)
                every = part.column(0).to_pylist()
                texts = list(dict.fromkeys(every))
                if k == 1:
                    found = {t: (t, 1, cost, _words(t, starts)) for t, (cost, starts) in zip(texts, ready.cut(texts), strict=True)}
                    out = _as_batch([found[t] for t in every])
                else:
                    edges = {t: ready.edges(t) for t in texts}
                    cuts = [(i, (t, r + 1, cost, _words(t, starts))) for i, t in enumerate(every) for r, (cost, starts) in enumerate(best_cut(edges[t], len(t), k))]
                    out, part = _as_batch([x for _, x in cuts]), part.take(pa.array([i for i, _ in cuts], pa.int64()))
                yield pa.RecordBatch.from_arrays([*out.columns, *part.columns[1:]], names=[*out.schema.names, *keep])

    return rows.mapInArrow(run, ", ".join(["text string, rank int, cost long, words array<string>", *(f"{c} {kind}" for c, kind in rows.dtypes[1:])]))


def _batch(rows: list[tuple[str, list[list[tuple[int, int]]]]], k: int) -> pa.RecordBatch:
    return _as_batch([(t, r + 1, cost, _words(t, starts)) for t, edges in rows for r, (cost, starts) in enumerate(best_cut(edges, len(t), k))])


def _as_batch(out: list[tuple[str, int, int, list[str]]]) -> pa.RecordBatch:
    types = [pa.string(), pa.int32(), pa.int64(), pa.list_(pa.string())]
    return pa.RecordBatch.from_arrays([pa.array([x[i] for x in out], t) for i, t in enumerate(types)], names=["text", "rank", "cost", "words"])


def fold_edges(rows: DataFrame, k: int = 1) -> DataFrame:
    """Best cuts of rows (text, edges) whose lattice was joined."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for t, xs in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                edges: list[list[tuple[int, int]]] = [[] for _ in range(len(t) + 1)]
                for x in xs:
                    edges[x["e"]].append((x["c"], x["b"]))
                out.append((t, edges))
            yield _batch(out, k)

    return rows.select("text", "edges").mapInArrow(run, "text string, rank int, cost long, words array<string>")


def segment_grid(rows: DataFrame) -> DataFrame:
    """config, text, cost, words of rows (config, text, sums, edges, lengths, unlisted): many models in one job.

    ``edges`` holds the listed words (e, b, c) of the row's model; unlisted spans are priced here.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for x in batch.to_pylist():
                text, sums, lengths = x["text"], x["sums"], x["lengths"]
                m = len(text)
                listed = {(s["b"], s["e"]): s["c"] for s in x["edges"] or []}
                edges: list[list[tuple[int, int]]] = [[] for _ in range(m + 1)]
                for (b, e), c in listed.items():
                    edges[e].append((c, b))
                for b in range(m):
                    for e in range(b + 1, min(m, b + len(lengths)) + 1):
                        if (b, e) not in listed:
                            edges[e].append((x["unlisted"] + lengths[e - b - 1] + sums[e] - sums[b], b))
                for cost, starts in best_cut(edges, m):
                    out.append((x["config"], text, cost, _words(text, starts)))
            types = [pa.string(), pa.string(), pa.int64(), pa.list_(pa.string())]
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], t) for i, t in enumerate(types)], names=["config", "text", "cost", "words"])

    return rows.select("config", "text", "sums", "edges", "lengths", "unlisted").mapInArrow(run, "config string, text string, cost long, words array<string>")


def segment_exhaustive(texts: DataFrame, model: Model, longest: int = 14) -> DataFrame:
    """text, cost, words by pricing all cuts of texts of at most ``longest`` letters (for tests)."""
    rows = texts.select("text").where((F.length("text") <= longest) & (F.col("text") != "")).distinct()
    edges = lattice(rows, model)
    cuts = edges.withColumn("mask", F.explode(F.expr("sequence(0, shiftleft(1, length(text) - 1) - 1)")))
    bounds = F.expr("filter(sequence(0, length(text)), i -> i = 0 or i = length(text) or (shiftright(mask, i - 1) & 1) = 1)")
    spans = cuts.withColumn("at", bounds).withColumn("span", F.expr("transform(sequence(0, size(at) - 2), i -> struct(at[i] as b, at[i + 1] as e))"))
    priced = spans.withColumn("costs", F.expr("transform(span, s -> get(filter(edges, x -> x.b = s.b and x.e = s.e), 0).c)")).where("not exists(costs, c -> c is null)")
    total = priced.withColumn("cost", F.expr("aggregate(costs, 0L, (a, c) -> a + c)")).withColumn("words", F.expr("transform(span, s -> substr(text, s.b + 1, s.e - s.b))"))
    return total.select("text", "cost", "words")


def score_segmentation(sents: DataFrame, model: Model, words: str = "words") -> DataFrame:
    """text, cost of a given cut; null where it holds an unlisted word longer than the model allows."""
    rows = sents.select("text", F.col(words).alias("ws"))
    parts = rows.select("text", "ws", F.posexplode("ws").alias("k", "w")).join(model.words, "w", "left")
    letters = parts.where("cost is null").select("w").distinct().select("w", F.explode(F.split("w", "")).alias("ch")).where("ch <> ''")
    spelled = letters.join(model.letters, "ch", "left").groupBy("w").agg(F.sum(F.coalesce("cost", F.lit(model.unseen))).alias("spelled"))
    length_cost = F.get(F.array(*[F.lit(c).cast("long") for c in model.lengths]), F.length("w") - 1)
    price = F.coalesce("cost", F.col("spelled") + length_cost + F.lit(model.unlisted))
    priced = parts.join(spelled, "w", "left").withColumn("price", price)
    return priced.groupBy("text", "ws").agg(F.when(F.count("price") == F.count(F.lit(1)), F.sum("price")).alias("cost")).select("text", F.col("ws").alias("words"), "cost")


def segment_sql(texts: DataFrame, model: Model, levels: int = 402) -> DataFrame:
    """The same best cuts' costs as one recursive query, a level for each letter."""
    spark = texts.sparkSession
    written(lattice(texts, model), "lattice").createOrReplaceTempView("spaceless_lattice")  # else each level would join it anew
    return spark.sql(f"""
        WITH RECURSIVE walk(text, e, best) MAX RECURSION LEVEL {levels} AS (
          SELECT text, 0, array(named_struct('c', 0L, 'b', 0)) FROM spaceless_lattice
          UNION ALL
          SELECT w.text, w.e + 1, array_append(w.best, array_min(transform(filter(l.edges, x -> x.e = w.e + 1), x -> named_struct('c', w.best[x.b].c + x.c, 'b', x.b))))
          FROM walk w JOIN spaceless_lattice l ON w.text = l.text WHERE w.e < length(w.text))
        SELECT text, best[e].c AS cost FROM walk WHERE e = length(text)""")
