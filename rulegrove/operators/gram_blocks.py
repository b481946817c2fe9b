"""Pairs of similar gram sets without a block key: blocks of records of like sizes meet, two at a time.

A text has few thousand kinds of grams however many texts there are, so a join by single
grams lists nearly all pairs of long texts. Here pairs are never rows: records are dealt by
the size of their sets into blocks, and two blocks whose sizes allow it are compared inside
one task, by bitmaps, then by prefix, then gram by gram. All three are exact.
"""

from __future__ import annotations

import math
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rulegrove.sources.storage import written

#: Bitmaps have 64 bits a word, and words enough for a fiftieth of the set, a power of two between these.
WORDS = (8, 64)
#: Rows of pairs that a task hands over at a time.
ROWS = 1 << 16
#: Weight of a block of records: that of all divided by BLOCKS, within these bounds. A record of HEAVY grams weighs 1, a larger one more.
BLOCKS, BLOCK, HEAVY = 32, (1024, 16384), 1024


def gram_keys(text: str) -> np.ndarray:
    """Distinct 3-grams as sorted numbers, 21 bits a character, so no two grams fall together; a shorter text is one gram."""
    c = np.frombuffer(text.encode("utf-32-le"), np.uint32).astype(np.uint64) + np.uint64(1)
    if len(c) < 3:
        c = np.concatenate([c, np.zeros(3 - len(c), np.uint64)])
    return np.unique(c[:-2] << np.uint64(42) | c[1:-1] << np.uint64(21) | c[2:])


def bitmap(keys: np.ndarray) -> np.ndarray:
    """For each bit whether an odd number of grams falls on it: a gram that only one of two sets has changes one bit at most."""
    words = WORDS[0]
    while words < WORDS[1] and words * 50 < len(keys):
        words *= 2
    h = keys * np.uint64(0x9E3779B97F4A7C15)
    h = (h ^ (h >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9) >> np.uint64(40)
    return np.packbits((np.bincount((h % np.uint64(words * 64)).astype(np.int64), minlength=words * 64) & 1).astype(np.uint8)).view(np.uint64)


def folded(maps: list[bytes], words: int) -> np.ndarray:
    """The bitmaps with that many words each, one column a record; bit numbers are taken modulo the length."""
    return np.stack([np.bitwise_xor.reduce(np.frombuffer(m, np.uint64).reshape(-1, words), axis=0) for m in maps], axis=1)


def near_rows(a: np.ndarray, na: np.ndarray, b: np.ndarray, nb: np.ndarray, least: float) -> Iterator[tuple[int, np.ndarray]]:
    """For each column of `a` the columns of `b` that the bitmaps and sizes do not rule out."""
    rows = max(1, 32768 // b.shape[1])
    apart, slack = (1 - least) / (1 + least) + 1e-8, least - 1e-9
    for start in range(0, a.shape[1], rows):
        part, n = a[:, start : start + rows], na[start : start + rows]
        bits = np.zeros((part.shape[1], b.shape[1]), np.uint16)
        for w in range(len(b)):
            bits += np.bitwise_count(part[w][:, None] ^ b[w][None, :])
        most = int((n.max() + nb.max()) * apart)
        if bits.min() > most:
            continue
        i, j = np.nonzero(bits <= most)
        ok = (bits[i, j] <= (n[i] + nb[j]) * apart) & (np.minimum(n[i], nb[j]) >= np.maximum(n[i], nb[j]) * slack)
        i, j = i[ok], j[ok]
        for k, others in zip(*_runs(i, j)):
            yield start + k, others


def _runs(i: np.ndarray, j: np.ndarray) -> tuple[list[int], list[np.ndarray]]:
    """The numbers of ascending `i`, and for each its numbers of `j`."""
    rows, first = np.unique(i, return_index=True)
    return rows.tolist(), np.split(j, first[1:]) if len(rows) else []


class Blocks:
    """Where records go, by how many records there are of each size; made at the driver, of one row a size."""

    def __init__(self, sizes: list[tuple[int, int]], least: float):
        sizes = sorted(sizes)
        self.sizes = np.array([n for n, _ in sizes], np.int64)
        self.counts = np.array([c for _, c in sizes], np.int64)
        self.weight = np.maximum(self.sizes / HEAVY, 1.0)
        ends = np.cumsum(self.counts * self.weight)
        self.starts = ends - self.counts * self.weight
        self.block = min(max(ends[-1] / BLOCKS, BLOCK[0]), BLOCK[1])
        first, last = (self.starts / self.block).astype(int), np.ceil(ends / self.block).astype(int)
        self.low, self.high = {}, {}
        for n, f, l in zip(self.sizes.tolist(), first.tolist(), last.tolist()):
            for k in range(f, l + 1):
                self.low.setdefault(k, n)
                self.high[k] = n
        self.least = least

    def of(self, ids: np.ndarray, n: np.ndarray) -> np.ndarray:
        k = np.searchsorted(self.sizes, n)
        spread = ids.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(11)
        return ((self.starts[k] + spread / 2.0**53 * self.counts[k] * self.weight[k]) / self.block).astype(np.int64)

    def partners(self, k: int) -> list[int]:
        """Blocks that may hold a similar set, this one too: the two are the key of the task that compares them."""
        fits = lambda a, b: self.low[b] * self.least <= self.high[a] + 1e-6 if a <= b else self.low[a] * self.least <= self.high[b] + 1e-6
        return [j for j in self.low if fits(k, j)]


def _signed(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for at in range(0, batch.num_rows, 256):
            b = batch.slice(at, 256)
            keys = [gram_keys(t.as_py()) for t in b.column(2)]
            yield pa.RecordBatch.from_pydict({"id": b.column(0), "digest": b.column(1), "n": pa.array(list(map(len, keys)), pa.int64()), "bits": pa.array([bitmap(k).tobytes() for k in keys], pa.binary())})


def signed(records: DataFrame, lower: Column) -> DataFrame:
    """(id, digest, n, bits): number of grams and bitmap of each record's text, written."""
    return written(records.select("id", F.sha2(lower, 256).alias("digest"), lower.alias("t")).mapInArrow(_signed, "id long, digest string, n long, bits binary"))


def _sides(t: pa.Table) -> list[np.ndarray]:
    """Rows of the lower block and of the higher; a block that meets itself is both."""
    own, low, high = (t.column(c).to_numpy() for c in ("own", "low", "high"))
    return [np.flatnonzero(own == low), np.flatnonzero(own == high)]


def _tiles(t: pa.Table, n: np.ndarray, maps: list[bytes], least: float) -> Iterator[tuple[int, np.ndarray]]:
    """(row, other rows) that the bitmaps leave of the two blocks, each pair once."""
    left, right = _sides(t)
    if not (len(left) and len(right)):
        return
    words = min(map(len, maps)) // 8
    m = folded(maps, words)
    same = bool(t.column("low")[0].as_py() == t.column("high")[0].as_py())
    for k, others in near_rows(np.ascontiguousarray(m[:, left]), n[left], np.ascontiguousarray(m[:, right]), n[right], least):
        others = others[others > k] if same else others
        if len(others):
            yield int(left[k]), right[others]


def similar(signs: DataFrame, records: DataFrame, members: DataFrame, lower: Column, least: float) -> DataFrame:
    """(id_a, id_b, both, n) of all pairs of different texts with similarity both / n of about `least` or more; `signs` of one record of each text, `records` with
    their texts; `members` are (id, rep). Pairs of copies are listed where their texts are judged, so pairs are never exchanged."""
    blocks = Blocks([(r["n"], r["count"]) for r in signs.groupBy("n").count().collect()] or [(1, 0)], least)

    def deal(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        partners = {k: np.array(blocks.partners(k)) for k in blocks.low}
        for batch in batches:
            for at in range(0, batch.num_rows, 1024):
                b = batch.slice(at, 1024)
                own = blocks.of(b.column(0).to_numpy(), b.column(1).to_numpy())
                to = [partners[k] for k in own.tolist()]
                row = np.repeat(np.arange(b.num_rows), list(map(len, to)))
                own, other = own[row], np.concatenate(to)
                rows = b.take(pa.array(row))
                yield pa.RecordBatch.from_arrays([pa.array(np.minimum(own, other)), pa.array(np.maximum(own, other)), pa.array(own), *rows.columns], ["low", "high", "own", "id", "n", "bits"])

    def meet(t: pa.Table) -> pa.Table:
        keep = np.zeros(t.num_rows, bool)
        for row, others in _tiles(t, t.column("n").to_numpy(), t.column("bits").to_pylist(), least):
            keep[row] = True
            keep[others] = True
        return t.select(["low", "high", "own", "id"]).filter(pa.array(keep))

    def cut(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                b = batch.slice(at, 256)
                yield pa.RecordBatch.from_arrays([*b.columns[:4], pa.array([gram_keys(t.as_py()).tobytes() for t in b.column(4)], pa.binary()), b.column(5)], ["low", "high", "own", "id", "grams", "copies"])

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = pa.Table.from_batches(list(batches))
        copies = [np.array(c, np.int64) for c in t.column("copies").to_pylist()]
        many = np.array(list(map(len, copies)), np.int64)
        keys = [np.frombuffer(g, np.uint64) for g in t.column("grams").to_pylist()]
        n = np.array(list(map(len, keys)), np.int64)
        _, at, df = np.unique(np.concatenate(keys), return_inverse=True, return_counts=True)
        # grams by number, from rare to common among these records
        rank = np.empty(len(df), np.int64)
        rank[np.argsort(df, kind="stable")] = np.arange(len(df))
        sets = [np.sort(s) for s in np.split(rank[at], np.cumsum(n)[:-1])]
        # two sets that similar share a gram among each one's first n - ceil(least * n) + 1
        heads = [s[: len(s) - math.ceil(least * len(s) - 1e-9) + 1] for s in sets]
        out, ready, mark = [], 0, np.zeros(len(df), bool)
        shared = lambda of, rows: np.add.reduceat(mark[np.concatenate([of[r] for r in rows])], np.cumsum([0, *(len(of[r]) for r in rows[:-1])]), dtype=np.int64)
        batch = lambda: pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in zip(*out)], ["id_a", "id_b", "both", "n"])
        for row, others in _tiles(t, n, [bitmap(k).tobytes() for k in keys], least):
            for p in range(0, len(others), 4096):
                some = others[p : p + 4096]
                mark[heads[row]] = True
                some = some[shared(heads, some) > 0]
                mark[sets[row]] = True
                both = shared(sets, some) if len(some) else np.zeros(0, np.int64)
                mark[sets[row]] = False
                union = n[row] + n[some] - both
                ok = both >= union * (least - 1e-8)
                if not ok.any():
                    continue
                some, both, union = some[ok], np.repeat(both[ok], many[some[ok]]), np.repeat(union[ok], many[some[ok]])
                y = np.concatenate([copies[r] for r in some])
                for x in copies[row]:
                    out.append((np.minimum(x, y), np.maximum(x, y), both, union))
                    ready += len(y)
                    if ready >= ROWS:
                        yield batch()
                        out, ready = [], 0
        if out:
            yield batch()

    dealt = signs.select("id", "n", "bits").mapInArrow(deal, "low long, high long, own long, id long, n long, bits binary")
    near = written(dealt.groupBy("low", "high").applyInArrow(meet, "low long, high long, own long, id long"))
    copies = members.groupBy(F.col("rep").alias("id")).agg(F.collect_list("id").alias("copies"))
    texts = near.join(records.select("id", lower.alias("t")), "id").join(copies, "id").select("low", "high", "own", "id", "t", "copies")
    texts = texts.mapInArrow(cut, "low long, high long, own long, id long, grams binary, copies array<long>")
    return texts.groupBy("low", "high").applyInArrow(judge, "id_a long, id_b long, both long, n long")
