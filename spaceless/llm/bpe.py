"""Byte-level BPE encoding and decoding in length-bucketed numpy matrices.

The distinct pieces of a batch are padded into matrices of similar lengths. In each round every row
merges its leftmost pair of minimum rank; pairs are found in an open-addressing hash table, rows
without a pair leave the matrix, and the matrix is compacted to its longest row. A piece beyond the
widest bucket is a matrix of one row in which all places of the minimum pair are merged in a round.
"""

from __future__ import annotations

import base64
import hashlib
import os
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
import regex
from pyspark import SparkFiles
from pyspark.sql import DataFrame
from pyspark.sql import types as T

WIDTHS = (4, 8, 16, 32, 64, 128)
CACHED_PIECES = 200_000
CHUNK_CHARS = 1_000_000
NONE = np.int64(1) << 40


class PairTable:
    """Ranks of adjacent token pairs under open addressing with linear probing."""

    def __init__(self, pairs: dict[tuple[int, int], int]):
        self.bits = max(4, int(np.ceil(np.log2(max(1, len(pairs)) * 3))))
        self.keys = np.full(1 << self.bits, -1, dtype=np.int64)
        self.ranks = np.full(1 << self.bits, NONE, dtype=np.int64)
        keys = np.array([(a << 32) | b for a, b in pairs], dtype=np.int64)
        ranks = np.fromiter(pairs.values(), dtype=np.int64, count=len(pairs))
        at = self._slot(keys)
        while len(keys):  # all that meet an empty slot first take it, the others probe on
            free = np.flatnonzero(self.keys[at] == -1)
            _, first = np.unique(at[free], return_index=True)
            won = free[first]
            self.keys[at[won]], self.ranks[at[won]] = keys[won], ranks[won]
            rest = np.ones(len(keys), dtype=bool)
            rest[won] = False
            keys, ranks, at = keys[rest], ranks[rest], (at[rest] + 1) & ((1 << self.bits) - 1)

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        mixed = keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
        return (mixed >> np.uint64(64 - self.bits)).astype(np.int64)

    def find(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Rank of each pair, NONE where there is none or a side is padding (-1)."""
        out = np.full(left.shape, NONE, dtype=np.int64)
        todo = np.flatnonzero((left >= 0).ravel() & (right >= 0).ravel())
        keys = (left.ravel()[todo] << 32) | right.ravel()[todo]
        at, flat = self._slot(keys), out.ravel()
        while len(todo):
            seen = self.keys[at]
            hit = seen == keys
            flat[todo[hit]] = self.ranks[at[hit]]
            on = ~hit & (seen != -1)
            todo, keys, at = todo[on], keys[on], (at[on] + 1) & ((1 << self.bits) - 1)
        return flat.reshape(left.shape)


class Codec:
    def __init__(self, rank_lines: bytes, pattern: str):
        rows = [line.split() for line in rank_lines.splitlines() if line.strip()]
        self.ranks = {base64.b64decode(a): int(b) for a, b in rows}
        self.tokens = [b""] * (max(self.ranks.values(), default=-1) + 1)
        for token, rank in self.ranks.items():
            self.tokens[rank] = token
        get = self.ranks.get
        self.table = PairTable({(a, b): r for t, r in self.ranks.items() for i in range(1, len(t)) if (a := get(t[:i])) is not None and (b := get(t[i:])) is not None})
        self.byte_ids = np.array([self.ranks[bytes([i])] for i in range(256)], dtype=np.int64)
        self.find_pieces = regex.compile(pattern).findall
        self.known: dict[str, bytes] = {}

    def _matrix(self, pieces: list[bytes], width: int) -> list[np.ndarray]:
        ids = np.full((len(pieces), width), -1, dtype=np.int64)
        for i, p in enumerate(pieces):
            ids[i, : len(p)] = self.byte_ids[np.frombuffer(p, dtype=np.uint8)]
        out: list[np.ndarray] = [ids[:0]] * len(pieces)
        row = np.arange(len(pieces))
        lengths = np.array([len(p) for p in pieces])
        ranks = self.table.find(ids[:, :-1], ids[:, 1:])
        while len(row):
            best = ranks.argmin(axis=1)  # the leftmost of the minima
            rank = ranks[np.arange(len(row)), best]
            ended = rank == NONE
            for i in np.flatnonzero(ended):
                out[row[i]] = ids[i, : lengths[i]]
            go = ~ended
            if not go.any():
                break
            row, ids, ranks, best, rank, lengths = row[go], ids[go], ranks[go], best[go], rank[go], lengths[go] - 1
            width = int(lengths.max())
            column = np.arange(width)
            ids[np.arange(len(row)), best] = rank
            take = column[None, :] + (column[None, :] > best[:, None])
            ids = np.take_along_axis(ids, take, axis=1)
            ids[column[None, :] >= lengths[:, None]] = -1
            if width == 1:
                ranks = np.full((len(row), 1), NONE, dtype=np.int64)
                continue
            ranks = np.take_along_axis(ranks, np.minimum(take[:, : width - 1], ranks.shape[1] - 1), axis=1)
            ranks[column[None, : width - 1] >= lengths[:, None] - 1] = NONE
            every = np.arange(len(row))
            for at in (best - 1, best):  # only the pairs on both sides of the new token differ
                ok = (at >= 0) & (at < lengths - 1)
                ranks[every[ok], at[ok]] = self.table.find(ids[every[ok], at[ok]], ids[every[ok], at[ok] + 1])
        return out

    def _wide(self, piece: bytes) -> np.ndarray:
        """A matrix of one row, where all places of the pair of minimum rank are merged in a round, from the left.

        Merging them one by one gives the same as long as no pair that a merge makes has a lower rank; in a
        round where one has, only the leftmost place is merged. So rounds follow the distinct ranks, not the length.
        """
        ids = self.byte_ids[np.frombuffer(piece, dtype=np.uint8)]
        ranks = self.table.find(ids[:-1], ids[1:])
        while len(ranks) and (rank := ranks.min()) != NONE:
            at = np.flatnonzero(ranks == rank)
            first = np.concatenate([[True], np.diff(at) > 1])
            run = np.arange(len(at)) - np.maximum.accumulate(np.where(first, np.arange(len(at)), 0))
            at = at[run % 2 == 0]  # places next to each other overlap
            merged = self._merged(ids, ranks, at, rank)
            if len(at) > 1 and merged[2] < rank:
                merged = self._merged(ids, ranks, at[:1], rank)
            ids, ranks, _ = merged
        return ids

    def _merged(self, ids: np.ndarray, ranks: np.ndarray, at: np.ndarray, rank: int) -> tuple[np.ndarray, np.ndarray, int]:
        """Ids and pair ranks after the merges at ``at``, and the least rank of the pairs they made."""
        keep = np.ones(len(ids), dtype=bool)
        keep[at + 1] = False
        old = np.flatnonzero(keep)
        new = ids[old]
        place = np.searchsorted(old, at)
        new[place] = rank
        out = ranks[old[:-1]] if len(old) > 1 else ranks[:0]
        near = np.unique(np.concatenate([place - 1, place]))
        near = near[(near >= 0) & (near < len(out))]
        out[near] = self.table.find(new[near], new[near + 1])
        return new, out, int(out[near].min(initial=int(NONE)))

    def encode_pieces(self, pieces: list[bytes]) -> list[np.ndarray]:
        """Ids of each non-empty piece, as merging alone gives them."""
        out: list[np.ndarray] = [np.empty(0, dtype=np.int64)] * len(pieces)
        least = 0
        for width in WIDTHS:
            at = [i for i, p in enumerate(pieces) if least < len(p) <= width]
            for k in range(0, len(at), 1 << 14):
                part = at[k : k + (1 << 14)]
                for i, ids in zip(part, self._matrix([pieces[i] for i in part], width), strict=True):
                    out[i] = ids
            least = width
        for i, p in enumerate(pieces):
            if len(p) > least:
                out[i] = self._wide(p)
        return out

    def _learn(self, new: set[str]) -> None:
        todo = []
        for p in new:
            raw = p.encode("utf-8")
            if (r := self.ranks.get(raw)) is not None:
                self.known[p] = r.to_bytes(4, "little")
            else:
                todo.append((p, raw))
        for (p, _), ids in zip(todo, self.encode_pieces([raw for _, raw in todo]), strict=True):
            self.known[p] = ids.astype("<u4").tobytes()

    def encode(self, texts: list[str]) -> list[bytes]:
        """Ids of each text as little-endian unsigned 32-bit integers."""
        split = [self.find_pieces(t) for t in texts]
        pieces = set().union(*split)
        new = pieces - self.known.keys()
        if len(self.known) + len(new) > CACHED_PIECES:
            self.known.clear()
            new = pieces
        if new:
            self._learn(new)
        return [b"".join(map(self.known.__getitem__, p)) for p in split]

    def decode(self, ids: bytes) -> bytes:
        return b"".join(map(self.tokens.__getitem__, np.frombuffer(ids, dtype="<u4").tolist()))


@cache
def _codec(name: str, pattern: str) -> Codec:
    with open(SparkFiles.get(name), "rb") as f:
        return Codec(f.read(), pattern)


def chunks(texts: list[str | None]) -> Iterator[list[str]]:
    """Texts (null: empty) in runs of about CHUNK_CHARS characters, to bound memory."""
    part, size = [], 0
    for t in texts:
        part.append(t or "")
        size += len(part[-1])
        if size >= CHUNK_CHARS:
            yield part
            part, size = [], 0
    if part:
        yield part


def encode_documents(docs: DataFrame, ranks_path: str, pattern: str, key: str = "doc_id", text: str = "text", with_ids: bool = False) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 of every row, and with ``with_ids`` the ids (binary).

    A null text counts as empty: no tokens and the digests of nothing. Rows are independent, so ties,
    repeated rows, empty tables and further columns need no rule.
    """
    spark, name = docs.sparkSession, os.path.basename(ranks_path)
    spark.sparkContext.addFile(ranks_path)
    kind = docs.schema[key].dataType
    fields = [T.StructField(key, kind), T.StructField("n_tokens", T.LongType()), T.StructField("ids_sha256", T.StringType()), T.StructField("decoded_sha256", T.StringType())]
    schema = T.StructType(fields + [T.StructField("ids", T.BinaryType())] * with_ids)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = _codec(name, pattern)
        for batch in batches:
            at = 0
            for start in range(0, batch.num_rows, 512):
                for part in chunks(batch.column(1).slice(start, 512).to_pylist()):
                    ids = codec.encode(part)
                    columns = [
                        batch.column(0).slice(at, len(part)),
                        pa.array([len(x) // 4 for x in ids], pa.int64()),
                        pa.array([hashlib.sha256(x).hexdigest() for x in ids], pa.string()),
                        pa.array([hashlib.sha256(codec.decode(x)).hexdigest() for x in ids], pa.string()),
                    ]
                    at += len(part)
                    yield pa.RecordBatch.from_arrays(columns + [pa.array(ids, pa.binary())] * with_ids, names=schema.names)

    return docs.select(key, text).mapInArrow(run, schema)
