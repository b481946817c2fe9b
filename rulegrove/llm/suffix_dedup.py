"""Suffix-array dedup (operator 2): difference cover in buckets of suffixes removes bytes that repeat 100 bytes seen earlier.

A byte goes if a 100-byte string that covers it also starts earlier (in a
document with a smaller id, or earlier in the same one). Steps:

1. Whole texts that equal an earlier document's text go at once (by digest).
2. Every window of 100 bytes has a fingerprint: the least of its 24-byte hashes,
   leftmost if equal. Equal windows have equal fingerprints, so a window whose
   fingerprint stands at one place of the corpus only is unique; windows in a
   row that share a place make a piece. Fingerprints are counted with partial
   aggregation; only pieces of repeated ones go on. That join has bare exchanges
   on both sides, so adaptive execution can split the partition of a hot one.
3. Equal pieces fold where they are cut: of those that a task sees only the
   earliest goes on, the others are marked at once. A fingerprint with over WIDE
   pieces is replaced by fingerprints of whole windows, so no bucket is large.
4. Pieces meet by fingerprint; the suffixes of a bucket are independent of all
   others. Equal pieces are next to each other after sorting; all but the first
   are marked as they stream by and need no suffixes. The suffixes of the rest
   are sorted by difference cover modulo 3: triples at two of three places are
   sorted and named, the names are sorted by recursion, the remaining suffixes by
   their first byte and the rank after it, and both are merged. The recursion
   ends once names are unique or reach over 100 bytes. Neighbours with 100 equal
   bytes are a class; all of a class but its earliest window are marked.
5. Marked ranges return to their documents by doc_id.

All texts are partitioned by doc_id once; three joins reuse that exchange.

A null or empty text is 0 bytes, nothing removed. A row with a null doc_id takes
part in nothing and keeps its text. Rows that repeat a doc_id and text are one
document with repeated results; of rows that share a doc_id but not the text the
one with the least digest is the document, the others take part in nothing and
keep their text. Texts of any length are scanned whole, CHUNK bytes at a time. No
rows in, no rows out; other columns are not read.
"""

from __future__ import annotations

from hashlib import sha256

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .base import blocks, documents, keyed_texts
from .shingles import bytes_of, mix, table

LENGTH, GRAM = 100, 24
SPAN = LENGTH - GRAM + 1
PLACE_BITS = np.uint64(28)
BUCKET_BYTES = 1 << 19
#: Pieces of a fingerprint from which on whole windows are its fingerprints; distinct pieces a task folds at a time; bytes scanned at once.
WIDE, HELD, CHUNK = 1 << 16, 1 << 17, 1 << 22


# ---- difference cover ------------------------------------------------------


def _packed(*columns: np.ndarray) -> np.ndarray:
    """One integer for each tuple, in the same order; ranks stand for values where the values would need too many bits."""
    out = columns[0]
    for c in columns[1:]:
        top = int(c.max(initial=0)) + 1
        if (int(out.max(initial=0)) + 1) * top >= 1 << 63:
            out = np.unique(out, return_inverse=True)[1]
        out = out * top + c
    return out


def _ranks(key: np.ndarray) -> tuple[np.ndarray, np.ndarray, int]:
    """Order of the keys, their dense ranks, how many differ."""
    order = np.argsort(key)
    new = np.zeros(len(key), np.int64)
    sorted_key = key[order]
    new[1:] = sorted_key[1:] != sorted_key[:-1]
    rank = np.empty(len(key), np.int64)
    rank[order] = np.cumsum(new)
    return order, rank, int(new.sum()) + 1


def suffix_order(s: np.ndarray, key: np.ndarray | None = None) -> np.ndarray:
    """Places of s (values over 0) in the order of their suffixes. `key` may order places by three or more values from there on."""
    n = len(s)
    if n < 8:
        return np.array(sorted(range(n), key=lambda i: s[i:].tolist()), np.int64)
    t = np.concatenate([s, np.zeros(4, np.int64)])
    # place n, all zeros, joins the sample where nothing else would part its two halves
    sample = np.concatenate([np.arange(1, n + (n % 3 == 1), 3), np.arange(2, n, 3)])
    order, names, distinct = _ranks(_packed(t[sample], t[sample + 1], t[sample + 2]) if key is None else np.append(key, 0)[sample])
    if distinct < len(sample):
        order = suffix_order(names + 1)
        names[order] = np.arange(len(sample))
    rank = np.zeros(n + 5, np.int64)
    rank[sample] = names + 1
    sampled = sample[order]
    sampled = sampled[sampled < n]
    others = np.arange(0, n, 3)
    one, two = sampled[sampled % 3 == 1], sampled[sampled % 3 == 2]
    both = np.concatenate([others, one])
    key1 = _packed(t[both], rank[both + 1])
    mine = np.argsort(key1[: len(others)])
    before = np.searchsorted(key1[len(others) :], key1[: len(others)][mine])
    others = others[mine]
    both = np.concatenate([others, two])
    key2 = _packed(t[both], t[both + 1], rank[both + 2])
    before += np.searchsorted(key2[len(others) :], key2[: len(others)])
    out = np.empty(n, np.int64)
    at = before + np.arange(len(others))
    taken = np.zeros(n, bool)
    taken[at] = True
    out[at], out[~taken] = others, sampled
    return out


def equal_windows(data: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Windows (places in `starts`) in suffix order, and for each whether its first LENGTH bytes differ from those before it."""
    wanted = np.zeros(len(data) + 1, bool)
    wanted[starts] = True
    padded = np.concatenate([data, np.zeros(8, np.uint8)])
    words = np.lib.stride_tricks.as_strided(padded, (len(data) + 1, 8), (1, 1))
    # the first names come from seven bytes at once; only the last places, where no window starts, may be out of order by that
    key = np.ascontiguousarray(words[:-1]).view(">u8")[:, 0] >> np.uint64(8)
    order = suffix_order(data.astype(np.int64) + 1, key.astype(np.int64))
    order = order[wanted[order]]
    new = np.ones(len(order), bool)
    if len(order) > 1:
        same = np.ones(len(order) - 1, bool)
        for k in (*range(0, LENGTH - 7, 8), LENGTH - 8):
            w = np.ascontiguousarray(words[order + k]).view(np.uint64)[:, 0]
            same &= w[1:] == w[:-1]
        new[1:] = ~same
    return order, new


# ---- pieces ----------------------------------------------------------------


def pieces_of(data: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(text number, fingerprint, first window, number of windows) of every piece; windows count from their text's start."""
    n = len(data)
    none = np.zeros(0, np.int64)
    if n < LENGTH:
        return none, none, none, none
    sums = np.zeros(n + 1, np.uint64)
    np.cumsum((data.astype(np.uint64) + np.uint64(1)) * table("up", n), out=sums[1:])
    h = mix((sums[GRAM:] - sums[:-GRAM]) * table("down", n - GRAM + 1))
    least = (h >> PLACE_BITS << PLACE_BITS) | np.arange(len(h), dtype=np.uint64)
    width = 1
    while 2 * width <= SPAN:
        least = np.minimum(least[:-width], least[width:])
        width *= 2
    if width < SPAN:
        least = np.minimum(least[: len(least) - (SPAN - width)], least[SPAN - width :])
    place = (least & ((np.uint64(1) << PLACE_BITS) - np.uint64(1))).astype(np.int64)
    text = np.repeat(np.arange(len(at) - 1), np.diff(at))
    window = np.flatnonzero(np.arange(len(place)) + LENGTH <= at[1:][text[: len(place)]])
    if not len(window):
        return none, none, none, none
    chosen = place[window]
    new = np.ones(len(window), bool)
    new[1:] = (chosen[1:] != chosen[:-1]) | (np.diff(window) > 1)
    first = np.flatnonzero(new)
    begin = window[first]
    return text[begin], h[chosen[first]].view(np.int64), begin - at[text[begin]], np.diff(np.append(first, len(window)))


def scan_pieces(batches):
    for b in blocks(batches):
        data, at = bytes_of(b.column(1))
        ids = b.column(0).to_numpy(zero_copy_only=False)
        for low in range(0, max(1, len(data)), CHUNK if b.num_rows == 1 else len(data) + 1):
            part = data[low : low + CHUNK + LENGTH - 1] if b.num_rows == 1 else data
            text, h, start, n = pieces_of(part, np.array([0, len(part)]) if b.num_rows == 1 else at)
            yield pa.RecordBatch.from_pydict({"doc_id": ids[text], "h": h, "run": (start + low) * 128 + n})


def window_hashes(data: np.ndarray) -> np.ndarray:
    """A hash of each window of LENGTH bytes."""
    sums = np.zeros(len(data) + 1, np.uint64)
    np.cumsum((data.astype(np.uint64) + np.uint64(1)) * table("up", len(data)), out=sums[1:])
    return mix(mix((sums[LENGTH:] - sums[:-LENGTH]) * table("down", len(data) - LENGTH + 1))).view(np.int64)


def whole_windows(raw: bytes, doc: int, run: int, begin: int):
    """(doc, fingerprint, run, bytes) of each window of a piece that starts at `begin` of `raw`."""
    n = run % 128
    keys = window_hashes(np.frombuffer(raw, np.uint8, n + LENGTH - 1, begin)).tolist()
    for k in range(n):
        yield doc, keys[k], (run // 128 + k) * 128 + 1, raw[begin + k : begin + k + LENGTH]


def cut_pieces(batches):
    """Texts of the pieces that a document's array of (fingerprint, run) names, negative runs by whole windows. Of equal ones that this task holds together the earliest is kept; the others become rows without a text."""
    held: dict[tuple[int, bytes], tuple[int, int]] = {}

    def rows(kept, later):
        doc, run = ([x[k] for x in kept] + [x[k] for x in later] for k in (1, 2))
        # what needs no bucket is dealt out evenly
        spread = mix(np.array([x[1] for x in later], np.int64).view(np.uint64) * np.uint64(31) + np.array([x[2] for x in later], np.int64).view(np.uint64)).view(np.int64)
        h = np.append(np.array([x[0][0] for x in kept], np.int64), spread)
        return pa.RecordBatch.from_pydict({"doc_id": pa.array(doc, pa.int64()), "h": h, "run": pa.array(run, pa.int64()), "piece": pa.array([x[0][1] for x in kept] + [None] * len(later), pa.binary())})

    for b in blocks(batches):
        lists = b.column(2)
        counts = pc.list_value_length(lists).to_numpy(zero_copy_only=False)
        flat = lists.flatten()
        h, run = flat.field("h").to_pylist(), flat.field("run").to_numpy()
        data, at = bytes_of(b.column(1))
        raw = data.tobytes()
        wide = run < 0
        run = np.abs(run)
        base = (np.repeat(at[:-1], counts) + run // 128).tolist()
        docs = np.repeat(b.column(0).to_numpy(), counts).tolist()
        later = []
        for doc, key, r, begin, whole in zip(docs, h, run.tolist(), base, wide.tolist()):
            for d, k, one, piece in whole_windows(raw, doc, r, begin) if whole else ((doc, key, r, raw[begin : begin + r % 128 + LENGTH - 1]),):
                mine = (d, one)
                first = held.setdefault((k, piece), mine)
                if first != mine:
                    if mine < first:
                        held[k, piece] = mine
                        mine = first
                    later.append((None, *mine))
        if later:
            yield rows([], later)
        if len(held) > HELD:
            yield rows([(k, *v) for k, v in held.items()], [])
            held = {}
    yield rows([(k, *v) for k, v in held.items()], [])


def ranges(doc: np.ndarray, begin: np.ndarray, end: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_pydict({"doc_id": doc, "begin": begin.astype(np.int64), "end": end.astype(np.int64)})


def _marks(t: pa.Table):
    """Marked ranges (doc_id, begin, end) of whole buckets of distinct pieces, each at its first place."""
    doc, h, run = (t.column(k).to_numpy() for k in range(3))
    alone = np.ones(len(doc), bool)
    if len(doc) > 1:
        same = h[1:] == h[:-1]
        alone[1:] &= ~same
        alone[:-1] &= ~same
    keep = np.flatnonzero(~alone)  # a bucket with one distinct piece has no equal windows in it: its fingerprint has one place there
    if not len(keep):
        return
    doc, h, run = doc[keep], h[keep], run[keep]
    start, n = run // 128, run % 128
    parts = t.column(3).combine_chunks().take(pa.array(keep)).to_pylist()
    sizes = np.fromiter(map(len, parts), np.int64, len(parts))
    at = np.cumsum(sizes) - sizes
    data = np.frombuffer(b"".join(parts), np.uint8)
    of = np.repeat(np.arange(len(keep)), n)
    inner = np.arange(len(of)) - np.repeat(np.cumsum(n) - n, n)
    begins = at[of] + inner
    order, new = equal_windows(data, begins)
    back = np.zeros(len(data) + 1, np.int64)
    back[begins] = np.arange(len(begins))
    w = back[order]
    bucket = h[of[w]]
    new[1:] |= bucket[1:] != bucket[:-1]
    d, p = doc[of[w]], start[of[w]] + inner[w]
    group = np.cumsum(new) - 1
    by = np.lexsort((p, d, group))
    g, d, p = group[by], d[by], p[by]
    head = np.ones(len(g), bool)
    head[1:] = g[1:] != g[:-1]
    lead = np.maximum.accumulate(np.where(head, np.arange(len(g)), 0))
    marked = ~head & ((d != d[lead]) | (p != p[lead]))
    by = np.lexsort((p[marked], d[marked]))
    d, p = d[marked][by], p[marked][by]
    if len(d):
        cut = np.ones(len(d), bool)
        cut[1:] = (d[1:] != d[:-1]) | (p[1:] > p[:-1] + LENGTH)
        first = np.flatnonzero(cut)
        yield ranges(d[first], p[first], p[np.append(first[1:], len(d)) - 1] + LENGTH)


def mark_buckets(batches):
    """Marked ranges from pieces sorted by fingerprint, piece, doc_id, run. Pieces equal to the one before stream by; BUCKET_BYTES of whole buckets of the others are held."""
    waiting: list[pa.RecordBatch] = []
    held = 0
    last = None  # (fingerprint, piece, doc_id, start) of the first of the latest equal pieces
    for b in blocks(batches, BUCKET_BYTES, 3):
        doc, h, run = (b.column(k).to_numpy() for k in range(3))
        piece, start, n = b.column(3), run // 128, run % 128
        loose = piece.is_null().to_numpy(zero_copy_only=False)
        twin = np.zeros(len(doc), bool)
        twin[1:] = (h[1:] == h[:-1]) & pc.fill_null(pc.equal(piece[1:], piece[:-1]), False).to_numpy(zero_copy_only=False)
        twin[0] = last is not None and not loose[0] and last[0] == h[0] and last[1] == piece[0].as_py()
        lead = np.maximum.accumulate(np.where(twin, -1, np.arange(len(doc))))
        lead_doc = np.where(lead >= 0, doc[lead], last[2] if last else 0)
        lead_start = np.where(lead >= 0, start[lead], last[3] if last else 0)
        out = loose | (twin & ((doc != lead_doc) | (start != lead_start)))
        if out.any():
            yield ranges(doc[out], start[out], start[out] + n[out] + LENGTH - 1)
        if lead[-1] >= 0:
            k = int(lead[-1])
            last = None if loose[k] else (h[k], piece[k].as_py(), doc[k], start[k])
        if len(own := np.flatnonzero(~twin & ~loose)):
            waiting.append(b.take(pa.array(own)))
            held += waiting[-1].nbytes
        if held < BUCKET_BYTES:
            continue
        t = pa.Table.from_batches(waiting)
        hs = t.column(1).to_numpy()
        whole = int(np.flatnonzero(hs != hs[-1])[-1]) + 1 if hs[0] != hs[-1] else 0
        if whole:
            yield from _marks(t.slice(0, whole))
            waiting = t.slice(whole).combine_chunks().to_batches()
            held = sum(x.nbytes for x in waiting)
    if waiting:
        yield from _marks(pa.Table.from_batches(waiting))


# ---- documents -------------------------------------------------------------


def spans_of(size: int, marks: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Maximal runs of the union of ranges."""
    out: list[list[int]] = []
    for a, z in sorted(marks):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], z)
        else:
            out.append([a, z])
    return [(a, min(z, size)) for a, z in out]


def _finish(batches):
    for b in blocks(batches):
        rows = []
        for doc_id, text, marks, copy in zip(*(b.column(k).to_pylist() for k in range(4))):
            raw = text.encode()
            spans = [(0, len(raw))] if copy and len(raw) >= LENGTH else spans_of(len(raw), [(m["begin"], m["end"]) for m in marks or ()])
            kept, at = [], 0
            for a, z in spans:
                kept.append(raw[at:a])
                at = z
            kept.append(raw[at:])
            rest = b"".join(kept)
            rows.append((doc_id, len(raw), len(raw) - len(rest), len(spans), sha256(rest).hexdigest(), rest.decode("utf-8", "replace"), [{"begin": a, "end": z} for a, z in spans]))
        names = ("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept_text", "spans")
        types = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.list_(pa.struct([("begin", pa.int64()), ("end", pa.int64())])))
        yield pa.RecordBatch.from_pydict({k: pa.array([r[i] for r in rows], t) for i, (k, t) in enumerate(zip(names, types))})


OUT = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept_text string, spans array<struct<begin:long,end:long>>"


def remove_repeats(docs: DataFrame) -> DataFrame:
    """doc_id, sizes, digest of what is kept, the kept text and the removed ranges of every document."""
    keyed = keyed_texts(docs)
    # a digest that may be null would be filtered before some uses of the exchange and not before others, so it could not be shared
    rows = keyed.where("doc_id is not null").withColumn("digest", F.coalesce(F.sha2("text", 256), F.lit("")))
    texts = rows.repartition("doc_id")
    owners = rows.groupBy("digest").agg(F.min("doc_id").alias("doc_id")).groupBy("doc_id").agg(F.min("digest").alias("own"))
    known = texts.join(owners, "doc_id", "left")
    # said by two comparisons, as an equality would become a key of the join and ask for another exchange of the texts
    first = known.where("digest >= own and digest <= own").select("doc_id", "text")
    pieces = first.mapInArrow(scan_pieces, "doc_id long, h long, run long")
    # the counts are dealt out once more, as only a join of bare exchanges can be split where a fingerprint is hot
    repeated = pieces.groupBy("h").agg(F.count("*").alias("n")).where("n > 1").select("h", (F.col("n") > WIDE).alias("wide")).repartition(F.col("h") + 1)
    shared = pieces.hint("merge").join(repeated, "h").select("doc_id", "h", F.when(F.col("wide"), -F.col("run")).otherwise(F.col("run")).alias("run"))
    lists = shared.groupBy("doc_id").agg(F.collect_list(F.struct("h", "run")).alias("pieces"))
    cut = first.join(lists, "doc_id").select("doc_id", "text", "pieces").mapInArrow(cut_pieces, "doc_id long, h long, run long, piece binary")
    marks = cut.repartition("h").sortWithinPartitions("h", "piece", "doc_id", "run").mapInArrow(mark_buckets, "doc_id long, begin long, end long")
    per_doc = marks.groupBy("doc_id").agg(F.collect_list(F.struct("begin", "end")).alias("marks"))
    joined = known.join(per_doc, "doc_id", "left").select("doc_id", "text", F.when(F.expr("digest = own"), F.col("marks")).alias("marks"), F.col("own").isNull().alias("copy"))
    return joined.mapInArrow(_finish, OUT).union(
        keyed.where("doc_id is null").select("doc_id", "text", F.lit(None).cast("array<struct<begin:long,end:long>>").alias("marks"), F.lit(False).alias("copy")).mapInArrow(_finish, OUT)
    )


def op2_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_repeats(documents(spark, sf_dir)).select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256")


QUERIES = {"op2_suffix_dedup": op2_suffix_dedup}
ORACLES: dict[str, str] = {}
