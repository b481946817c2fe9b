"""Benchmark decontamination (operator 3): seed words join documents to test items, Smith-Waterman scores the alignment.

Words are runs of letters, digits and underscores in lower case. A document's
words are aligned to an item's (match 2, mismatch and gap -1; local); a pair is
reported if the best score reaches `min_score` of a perfect one. Nothing that
passes is lost on the way to the alignment: a score of that size needs
`least` = min_score x length matched words of the item, so of any length - least
+ n of its words n are matched. The item's rarest ones in the corpus are its
seeds (n = 1) and, with a few more, its core. A document with n places of the
core as near each other as a passing alignment is long is aligned if it has
`least` of the item's words and if its words that are the item's, at 2 each,
less the others between them, come to the score. Text is cut only where more
words that are not the item's stand than its score could pay for. Words are cut
and looked up, and near places found, for a block of documents at once.

Items of two or three words must stand as a whole, as half of one is chance;
items of one word, null or empty texts and items match nothing. How rare the
words are saves work only: an item of common words, or one that makes up much of
the corpus, has its seeds, too. Of several alignments of a document to an item
with the same score the one that ends first is reported.

Items are a stated set that travels with the tasks, SET_CHARS characters at a
time: a larger set is split, and the documents are passed once for each part, as
items are judged independently. A text of any length is read whole. A null doc_id
or item_id is carried on. Repeated rows give repeated results. No items: no
pairs. No documents: no pairs. Other columns are not read.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterable, Iterator
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .base import BLOCK_BYTES, blocks, documents, keyed_texts

WORD = re.compile(r"\w+")
#: What is neither ASCII nor of a word; no text without one of the second has one, and those are found faster.
OTHER, UNUSUAL = re.compile(r"[^\w\x00-\x7f]+"), re.compile(r"[^\x00-\x7f\xdf-\xf6\xf8-\xff]")
#: ASCII that is not of a word, as spaces.
SPACED = bytes(c if c > 127 or WORD.match(chr(c)) else 32 for c in range(256))
#: Items of so many words at most must stand as a whole.
SHORT = 3
#: Characters of the items that travel together.
SET_CHARS = 16_000_000
MATCH, MISS, GAP = 2, -1, -1
#: At least so many of an item's rarer words, or all that it asks for, must stand near each other before it is looked at.
FEW = 4
#: Places of such words, once for each item, that are compared at a time.
ENTRIES = 1_000_000


def words_of(text: str | None) -> list[str]:
    return WORD.findall((text or "").lower())


def align(item: np.ndarray, passage: np.ndarray) -> tuple[int, int, int]:
    """Best local score of two id arrays, and where it ends in each."""
    best, at_item, at_passage = 0, -1, -1
    row = np.zeros(len(passage) + 1, np.int64)
    slope = np.arange(len(passage) + 1) * -GAP
    for k, w in enumerate(item):
        diagonal = row[:-1] + np.where(passage == w, MATCH, MISS)
        new = np.zeros(len(row), np.int64)
        new[1:] = np.maximum(0, np.maximum(diagonal, row[1:] + GAP))
        # gaps along the passage: the best of what lies before, less its distance
        new = np.maximum(new, np.maximum.accumulate(new + slope) - slope)
        row = new
        if (top := int(row.max())) > best:
            best, at_item, at_passage = top, k, int(row.argmax()) - 1
    return best, at_item, at_passage


def word_ids(texts: list[str], vocabulary: pa.LargeBinaryArray) -> tuple[np.ndarray, np.ndarray]:
    """The words of all texts as places in a vocabulary (UTF-8), -1 for others, and where each text's words begin and the last one's end.

    The same words as `words_of` gives, cut all at once: what is no word becomes a space, and runs between spaces are looked up.
    """
    parts = []
    for t in texts:
        t = t.lower()
        parts.append((t if t.isascii() or not UNUSUAL.search(t) else OTHER.sub(" ", t)).encode())
    raw = b" ".join([b"", *parts, b""]).translate(SPACED)
    gap = np.frombuffer(raw, np.uint8) == 32
    edges = np.flatnonzero(gap[1:] != gap[:-1]) + 1
    # runs of spaces and words in turn, spaces first
    offsets = np.concatenate(([0], edges, [len(raw)])).astype(np.int64)
    runs = pa.Array.from_buffers(pa.large_binary(), len(offsets) - 1, [None, pa.py_buffer(offsets), pa.py_buffer(raw)])
    ids = pc.index_in(runs, value_set=vocabulary).fill_null(-1).to_numpy()[1::2]
    begins = np.cumsum([1, *(len(x) + 1 for x in parts)])
    return ids, np.searchsorted(edges[::2], begins)


def utf8(words: Iterable[str]) -> pa.LargeBinaryArray:
    return pa.array([w.encode() for w in words], pa.large_binary())


def block_bytes(vocabulary: pa.LargeBinaryArray) -> int:
    """Bytes of text to look up at once: more for a large vocabulary, which is hashed anew each time."""
    return min(8 * BLOCK_BYTES, max(BLOCK_BYTES, 8 * vocabulary.nbytes))


class Items:
    """The test items, their seed words, and the alignment."""

    def __init__(self, rows: list[tuple[int, list[str]]], counts: dict[str, int], min_score: float):
        self.names = [i for i, _ in rows]
        self.ids: dict[str, int] = {}
        self.words = [np.array([self.ids.setdefault(w, len(self.ids)) for w in ws], np.int64) for _, ws in rows]
        self.vocabulary = utf8(self.ids)
        #: Each item's words, and how often it has them.
        self.bags = [np.unique(ws, return_counts=True) for ws in self.words]
        #: The score and the number of matched words that an item asks for.
        self.need = [MATCH * len(ws) * (min_score if len(ws) > SHORT else 1.0) for _, ws in rows]
        self.least = [max(1, math.ceil(n / MATCH - 1e-9)) for n in self.need]
        #: An alignment that passes spans no more words of a document than this,
        self.span = np.array([math.floor(MATCH * len(ws) + len(ws) - n + 1e-9) for (_, ws), n in zip(rows, self.need)], np.int64)
        #: and there it matches so many of these, the rarest words with as many more as may be unmatched.
        self.some = np.array([min(n, max(FEW, n // 4)) for n in self.least], np.int64)
        self.seeds: list[np.ndarray] = []
        core = []
        for k, (_, ws) in enumerate(rows):
            rarest, free = sorted(ws, key=lambda w: (counts.get(w, 0), w)), len(ws) - self.least[k]
            places = lambda some: np.array(sorted({self.ids[w] for w in some}), np.int64)
            core.append(places(rarest[: free + self.some[k]] if len(ws) > 1 else []))
            self.seeds.append(places(rarest[: free + 1] if len(ws) > 1 else []))
        #: For each word the items that have it in their core: how many, where they begin, and the items; the last word is any other.
        of = np.concatenate([np.zeros(0, np.int64), *core])
        self.fan = np.bincount(of, minlength=len(self.ids) + 1)
        self.first = np.cumsum(self.fan) - self.fan
        items = np.repeat(np.arange(len(rows)), [len(c) for c in core])
        # 16 bits are sorted in linear time
        self.core = items[np.argsort(of, kind="stable")].astype(np.uint16 if len(rows) <= 1 << 16 else np.int64)

    def near(self, ids: np.ndarray, firsts: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
        """Texts, and for each the items so many of whose core words stand within their span."""
        upto = np.concatenate(([0], np.cumsum(self.fan[ids])))[firsts]
        start, n = 0, len(firsts) - 1
        while start < n:
            stop = max(start + 1, int(upto.searchsorted(upto[start] + ENTRIES, "right")) - 1)
            if upto[stop] - upto[start] > ENTRIES:
                # one text of very many places: the items with so many anywhere in it
                counts = np.bincount(ids[firsts[start] : firsts[stop]] + 1, minlength=len(self.fan))[1:]
                places = np.bincount(self.core, np.repeat(counts, self.fan[:-1]), len(self.names))
                yield start, np.flatnonzero(places >= self.some)
            elif upto[stop] > upto[start]:
                yield from self.close(ids, firsts, start, stop)
            start = stop

    def close(self, ids: np.ndarray, firsts: np.ndarray, start: int, stop: int) -> Iterator[tuple[int, np.ndarray]]:
        at = firsts[start] + np.flatnonzero(self.fan[ids[firsts[start] : firsts[stop]]])
        n = self.fan[ids[at]]
        text = np.searchsorted(firsts, at, "right") - 1
        # an entry for each place and item, by item; texts are further apart than any span
        ends = np.cumsum(n)
        item = self.core[np.arange(ends[-1]) + np.repeat(self.first[ids[at]] - ends + n, n)]
        order = np.argsort(item, kind="stable")
        item, word = item[order], np.repeat(np.arange(len(at)), n)[order]
        place = (at + text * self.span.max())[word]
        other = np.arange(len(item)) + self.some[item] - 1
        one = np.flatnonzero(other < len(item))
        other = other[one]
        one = one[(item[one] == item[other]) & (place[other] - place[one] < self.span[item[one]])]
        pairs = np.unique(text[word[one]] * len(self.names) + item[one])
        texts, items = np.divmod(pairs, len(self.names))
        heads = np.flatnonzero(np.diff(texts, prepend=-1))
        yield from zip(texts[heads].tolist(), np.split(items, heads[1:]))

    def best(self, k: int, at: np.ndarray, words: np.ndarray) -> tuple[int, int]:
        """An item's best score in a document, and the place where it ends, given the places of its words there."""
        item = self.words[k]
        best = (0, -1)
        # an alignment that crosses so many other words is no better than what comes behind them
        for part in np.split(at, np.flatnonzero(np.diff(at) > MATCH * len(item)) + 1):
            if bound(part) >= self.need[k]:
                low, high = int(part[0]), int(part[-1]) + 1
                score, _, end = align(item, words[low:high])
                if score > best[0]:
                    best = (score, low + end)
        return best

    def found(self, ids: np.ndarray, firsts: np.ndarray) -> list[list[dict]]:
        """For each text its items, given the words of all texts and where each text's begin."""
        out: list[list[dict]] = [[] for _ in firsts[1:]]
        if not len(self.core):
            return out
        known, own = np.zeros((2, len(self.fan)), bool)
        for text, items in self.near(ids, firsts):
            words = ids[firsts[text] : firsts[text + 1]]
            places = np.flatnonzero(words >= 0)
            there = words[places]
            known[there] = True
            for k in items.tolist():
                bag, times = self.bags[k]
                if times[known[bag]].sum() < self.least[k]:
                    continue
                own[bag] = True
                at = places[own[there]]
                own[bag] = False
                if bound(at) < self.need[k]:
                    continue
                score, end = self.best(k, at, words)
                if score >= self.need[k]:
                    n = int(np.isin(there, self.seeds[k]).sum())
                    out[text].append({"item_id": self.names[k], "score": score / (MATCH * len(self.words[k])), "n_seeds": n, "end_word": end})
            known[there] = False
        return out

    def hits(self, words: list[str]) -> list[dict]:
        return self.found(np.array([self.ids.get(w, -1) for w in words], np.int64), np.array([0, len(words)]))[0]

    def judged(self, batches: Iterable[pa.RecordBatch], column: int = 1) -> Iterator[tuple[pa.RecordBatch, list[list[dict]]]]:
        """Blocks of the batches, and for each of their texts its items."""
        for b in blocks(batches, block_bytes(self.vocabulary), column):
            yield b, self.found(*word_ids(b.column(column).to_pylist(), self.vocabulary))


def bound(at: np.ndarray) -> int:
    """No local score is more, if an item's words stand at these places: a match for each of a run, less the other words between."""
    if not len(at):
        return 0
    # a run from place i to place j has MATCH * (j - i + 1) - ((at[j] - at[i]) - (j - i))
    gain = np.arange(len(at)) * (MATCH + 1) - at
    return MATCH + int((gain - np.minimum.accumulate(gain)).max())


def word_counts(docs: DataFrame, vocabulary: list[str]) -> dict[str, int]:
    """How often each word of a stated vocabulary stands in all documents. Counted within tasks first."""

    def run(batches):
        known = utf8(vocabulary)
        counts = np.zeros(len(vocabulary) + 1, np.int64)
        for b in blocks(batches, block_bytes(known)):
            counts += np.bincount(word_ids(b.column(1).to_pylist(), known)[0] + 1, minlength=len(counts))
        some = np.flatnonzero(counts[1:])
        yield pa.RecordBatch.from_pydict({"word": pa.array([vocabulary[k] for k in some], pa.string()), "n": pa.array(counts[1:][some], pa.int64())})

    rows = keyed_texts(docs).mapInArrow(run, "word string, n long").groupBy("word").agg(F.sum("n").alias("n")).collect()
    return {r["word"]: r["n"] for r in rows}


def read_items(benchmark: DataFrame, docs: DataFrame, min_score: float = 0.5, most: int = SET_CHARS) -> list[Items]:
    """The items in sets of `most` characters, or one item."""
    items = benchmark.select(F.col("item_id").cast("long"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    out, rows, held = [], [], 0

    def put():
        vocabulary = sorted({w for _, ws in rows for w in ws})
        out.append(Items(rows, word_counts(docs, vocabulary) if vocabulary else {}, min_score))

    for r in items.orderBy("item_id", "text").toLocalIterator():
        if rows and held + len(r["text"]) > most:
            put()
            rows, held = [], 0
        rows.append((r["item_id"], words_of(r["text"])))
        held += len(r["text"])
    put()
    return out


PAIRS = pa.schema([("doc_id", pa.int64()), ("item_id", pa.int64()), ("score", pa.float64()), ("n_seeds", pa.int64()), ("end_word", pa.int64())])


def contaminated(docs: DataFrame, sets: list[Items]) -> DataFrame:
    """doc_id, item_id, score, n_seeds, end_word for every document and item that align."""

    def finds(items: Items):
        def run(batches):
            for b, found in items.judged(batches):
                rows = [{"doc_id": i} | hit for i, hits in zip(b.column(0).to_pylist(), found) for hit in hits]
                if rows:
                    yield pa.RecordBatch.from_pylist(rows, PAIRS)

        return run

    found = [keyed_texts(docs).mapInArrow(finds(items), "doc_id long, item_id long, score double, n_seeds long, end_word long") for items in sets]
    return reduce(DataFrame.union, found)


def drop_contaminated(docs: DataFrame, sets: list[Items]) -> DataFrame:
    """The documents that align to no item, all columns as they were; judged beside the row, so nothing is joined."""
    from pyspark.sql.functions import pandas_udf

    def clean(items: Items):
        @pandas_udf("boolean")
        def judge(texts):
            batch = pa.RecordBatch.from_arrays([pa.array(texts, pa.large_string(), from_pandas=True)], ["text"])
            return pd.Series([not hits for _, found in items.judged([batch], 0) for hits in found], dtype=bool)

        return judge

    for items in sets:
        docs = docs.where(clean(items)(F.coalesce(F.col("text").cast("string"), F.lit(""))))
    return docs


def op3_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    return contaminated(docs, read_items(spark.read.parquet(f"{sf_dir}/benchmark.parquet"), docs))


QUERIES = {"op3_decontamination": op3_decontamination}
ORACLES: dict[str, str] = {}
