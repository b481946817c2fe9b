"""MinHash near-dedup (operator 9): BagMinHash signatures of shingle multisets, banding, exact verification.

A document is the multiset of its five-word shingles. BagMinHash: the weights
(counts) are discretised to whole steps; a Poisson process runs over each dyadic
interval of weight of each shingle, its points arriving in time and falling on
one of the signature's components; a point counts if its place in the interval
lies below the shingle's weight. A component keeps its earliest time, and two
documents agree in a component with a probability equal to their weighted
Jaccard similarity. Points later than a document's last first arrival are not
made: only as many as fill the components.

Documents with the same multiset are one representative. Representatives that
share a band form clusters (connected by shared bands, so no pair is listed).
Inside a cluster documents meet in blocks of bounded size. Within a block the
signatures, made again from the texts, choose the pairs to verify by exact
multiset overlap; pairs already connected are passed over, as a link between them
changes no class. A cluster of several blocks is met in two rounds. First every
block by itself, with three documents of the cluster as guests in all of them:
copies of a template become one class here, in linear work. Then the documents
outside a cluster's largest class meet each other and those of that class, block
by block; only if most of a cluster is outside is that quadratic. Verified links
are connected to classes. Nothing is capped, no link between different texts is
lost but those that no band shows (similarity 0.8: 7 in 10,000).

A text without words is in no class but its own. A null doc_id gets a null class
and is never removed. Rows with the same doc_id are one document. A text of any
length is read whole. An empty table gives no rows; extra columns are not read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .base import blocks, documents, keyed_texts, saved
from .components import components, split_join
from .shingles import mix, shingle_counts

SIMILARITY = 0.8
BANDS, ROWS = 24, 6
COMPONENTS = BANDS * ROWS
#: Verify every pair whose signatures agree in this share of components: five standard deviations under SIMILARITY.
AGREE = 0.63
#: Documents and shingles of one block of a cluster.
BLOCK_DOCS, BLOCK_SHINGLES = 2048, 1_000_000
GOLDEN = np.uint64(0x9E3779B97F4A7C15)  # fixed value: the step of SplitMix64
POINTS_AT_ONCE = 1 << 19


def _unit(x: np.ndarray) -> np.ndarray:
    """Uniform in (0, 1] from 64 random bits."""
    return ((x >> np.uint64(11)).astype(np.float64) + 1) * (1.0 / (1 << 53))


def _scatter(out: np.ndarray, doc, seed, rate, low, weight, until, count: int) -> None:
    """The first `count` points, and on while they are not later than `until`, of each process into the times of (document, component)."""
    step = max(1, POINTS_AT_ONCE // count)
    for a in range(0, len(doc), step):
        d, s, r, lo, w, t_end = (x[a : a + step] for x in (doc, seed, rate, low, weight, until))
        at, n = np.zeros(len(d)), 0
        while len(d):
            bits = mix(s[:, None] + GOLDEN * np.arange(n + 1, n + count + 1, dtype=np.uint64))
            time = at[:, None] + np.cumsum(-np.log(_unit(bits)) / r[:, None], axis=1)
            more = mix(bits + np.uint64(1))
            place = lo[:, None] + ((more & np.uint64(0xFFFFFFFF)).astype(np.float64) * np.maximum(lo, 1)[:, None] / 4294967296.0).astype(np.int64)
            good = (time <= t_end[:, None]) & (place < w[:, None])
            component = ((more >> np.uint64(32)) * np.uint64(COMPONENTS) >> np.uint64(32)).astype(np.int64)
            np.minimum.at(out, (d[:, None] * COMPONENTS + component)[good], time[good])
            on = time[:, -1] <= t_end
            d, s, r, lo, w, t_end, at, n = d[on], s[on], r[on], lo[on], w[on], t_end[on], time[on, -1], n + count


def signatures(doc: np.ndarray, shingle: np.ndarray, weight: np.ndarray, n_docs: int) -> np.ndarray:
    """BagMinHash signatures (times) of documents given as sorted (document, shingle, weight); infinite for those without shingles."""
    out = np.full(n_docs * COMPONENTS, np.inf)
    total = np.bincount(doc, weight, n_docs)
    parts = []
    level = 0
    while True:
        low = 1 << (level - 1) if level else 0
        has = weight > low if level else weight > 0
        if not has.any():
            break
        parts.append((doc[has], mix(shingle[has] + np.uint64(int(GOLDEN) * (1000 + level) % (1 << 64))), np.full(has.sum(), float(max(low, 1))), np.full(has.sum(), low, np.int64), weight[has]))
        level += 1
    if not parts:
        return out.reshape(n_docs, COMPONENTS)
    d, seed, rate, low, w = (np.concatenate(x) for x in zip(*parts))
    horizon = COMPONENTS * (np.log(COMPONENTS) + 7) / np.maximum(total, 1)
    todo = total > 0
    while todo.any():
        pick = todo[d]
        dd, ss, rr, ll, ww = d[pick], seed[pick], rate[pick], low[pick], w[pick]
        until = horizon[dd]
        need = until * rr
        size = np.int64(2) ** np.ceil(np.log2(need + 4 * np.sqrt(need) + 3)).astype(np.int64)
        for count in np.unique(size):
            on = size == count
            _scatter(out, dd[on], ss[on], rr[on], ll[on], ww[on], until[on], int(count))
        todo &= ~np.isfinite(out.reshape(n_docs, COMPONENTS)).all(1)
        horizon[todo] *= 2
    return out.reshape(n_docs, COMPONENTS)


def band_keys(times: np.ndarray) -> np.ndarray:
    """A key for each band of each signature."""
    bits = times.astype(np.float32).view(np.uint32).astype(np.uint64).reshape(len(times), BANDS, ROWS)
    key = np.broadcast_to(np.arange(BANDS, dtype=np.uint64), (len(times), BANDS)).copy()
    for k in range(ROWS):
        key = mix(key * GOLDEN + bits[:, :, k] + np.uint64(k))
    return key.view(np.int64)


def sign(docs: DataFrame) -> DataFrame:
    """doc_id, two halves of a digest of the shingle multiset, number of shingles, band keys."""

    def run(batches):
        for b in blocks(batches):
            n = b.num_rows
            doc, shingle, weight = shingle_counts(b.column(1))
            each = mix(shingle + GOLDEN * weight.astype(np.uint64))
            halves = np.zeros((2, n), np.uint64)
            np.add.at(halves[0], doc, each)
            np.add.at(halves[1], doc, mix(each + np.uint64(7)))
            keys = band_keys(signatures(doc, shingle, weight, n))
            yield pa.RecordBatch.from_pydict({
                "doc_id": b.column(0), "d1": halves[0].view(np.int64), "d2": halves[1].view(np.int64), "n_shingles": np.bincount(doc, weight, n).astype(np.int64),
                "bands": pa.FixedSizeListArray.from_arrays(pa.array(keys.reshape(-1)), BANDS).cast(pa.list_(pa.int64())),
            })

    return keyed_texts(docs).mapInArrow(run, "doc_id long, d1 long, d2 long, n_shingles long, bands array<long>")


def jaccard(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray]) -> float:
    """Weighted Jaccard similarity of two multisets (sorted distinct hashes, counts)."""
    _, x, y = np.intersect1d(a[0], b[0], assume_unique=True, return_indices=True)
    both = np.minimum(a[1][x], b[1][y]).sum()
    return both / (a[1].sum() + b[1].sum() - both)


def block_links(ids: list[int], side: np.ndarray, column: pa.Array, crossing: bool, similarity: float) -> list[tuple[int, int]]:
    """Verified links of a block that connect all that its links of at least `similarity` connect; `crossing`: only between the two sides."""
    doc, shingle, weight = shingle_counts(column)
    n = len(ids)
    bits = signatures(doc, shingle, weight, n).astype(np.float32)
    cut = np.searchsorted(doc, np.arange(n + 1))
    bags = [(shingle[a:b], weight[a:b]) for a, b in zip(cut, cut[1:])]
    group, out = np.arange(n), []
    for k in range(1, n):
        agree = (bits[:k] == bits[k]).sum(1)
        near = (agree >= AGREE * COMPONENTS) & ~((side[:k] == side[k]) if crossing else False)
        for j in (c := np.flatnonzero(near))[np.argsort(-agree[c], kind="stable")]:
            if group[j] != group[k] and jaccard(bags[j], bags[k]) >= similarity:
                group[group == group[j]] = group[k]
                out.append((ids[k], ids[int(j)]))
    return out


def met_links(placed: DataFrame, docs: DataFrame, similarity: float) -> DataFrame:
    """Links (a, b) from (doc_id, cluster, side, meets): in the meeting (cluster, i, j) of each pair of blocks in `meets`, documents of both sides are compared, or all if there is one side."""
    # a broadcast of clusters would grow with the data, so both sides are always dealt out by doc_id
    texts = placed.hint("merge").join(keyed_texts(docs), "doc_id")
    met = texts.select("doc_id", "text", "cluster", "side", F.explode("meets").alias("m")).select("doc_id", "text", "cluster", "side", "m.i", "m.j")

    def run(batches):
        kept: list[pa.RecordBatch] = []
        key = None

        def ended():
            if not kept:
                return
            t = pa.Table.from_batches(kept).combine_chunks()
            ids = t.column("doc_id").to_pylist()
            first = [k for k, x in enumerate(ids) if not k or x != ids[k - 1]]
            if len(first) > 1:
                t = t.take(pa.array(first)).combine_chunks()
                links = block_links(t.column("doc_id").to_pylist(), t.column("side").to_numpy(), t.column("text").chunk(0), key[1] != key[2], similarity)
                if links:
                    yield pa.RecordBatch.from_pydict({"a": pa.array([x for x, _ in links], pa.int64()), "b": pa.array([y for _, y in links], pa.int64())})

        for b in batches:
            c, i, j = (b.column(x).to_numpy() for x in (2, 4, 5))
            edges = [0, *(np.flatnonzero((c[1:] != c[:-1]) | (i[1:] != i[:-1]) | (j[1:] != j[:-1])) + 1), b.num_rows] if b.num_rows else [0]
            for x, y in zip(edges, edges[1:]):
                if (now := (int(c[x]), int(i[x]), int(j[x]))) != key:
                    yield from ended()
                    kept, key = [], now
                kept.append(b.slice(x, y - x))
        yield from ended()

    return met.repartition("cluster", "i", "j").sortWithinPartitions("cluster", "i", "j", "doc_id").mapInArrow(run, "a long, b long")


def n_blocks() -> Column:
    return F.greatest(F.ceil(F.count("*") / BLOCK_DOCS), F.ceil(F.sum("n_shingles") / BLOCK_SHINGLES)).cast("int")


def dealt(n: Column | str) -> Column:
    """The block of a document among n."""
    return F.pmod(F.xxhash64("doc_id"), n).cast("int")


def meeting(i: Column, j: Column) -> Column:
    return F.struct(i.cast("int").alias("i"), j.cast("int").alias("j"))


def verified_links(clusters: DataFrame, docs: DataFrame, similarity: float) -> DataFrame:
    """Links (a, b) that connect what links of at least `similarity` connect inside each cluster of (doc_id, cluster, n_shingles)."""
    by_hash = F.struct(F.xxhash64("doc_id"), "doc_id")
    sizes = clusters.groupBy("cluster").agg(n_blocks().alias("n"), F.array(F.min("doc_id"), F.min(by_hash)["doc_id"], F.max(by_hash)["doc_id"]).alias("guests"))
    placed = saved(split_join(clusters, sizes, "cluster"))
    own = meeting(dealt("n"), dealt("n"))
    everywhere = F.transform(F.sequence(F.lit(0), F.col("n") - 1), lambda k: meeting(k, k))
    links = saved(met_links(placed.select("doc_id", "cluster", F.lit(0).alias("side"), F.when(F.array_contains("guests", F.col("doc_id")), everywhere).otherwise(F.array(own)).alias("meets")), docs, similarity))
    several = placed.where("n > 1").select("doc_id", "cluster", "n_shingles")
    if several.isEmpty():
        return links
    classes = components(links, "a", "b")
    named = saved(several.join(classes, F.col("doc_id") == F.col("node"), "left").select("doc_id", "cluster", "n_shingles", F.coalesce("root", "doc_id").alias("class")))
    largest = named.groupBy("cluster", "class").agg(F.count("*").alias("size")).groupBy("cluster").agg(F.max_by("class", F.struct("size", "class")).alias("largest"))
    sided = split_join(named, largest, "cluster").withColumn("inside", F.expr("class = largest"))
    blocks_of = sided.groupBy("cluster").agg(F.ceil(F.count_if(~F.col("inside")) / BLOCK_DOCS).alias("d"), F.ceil(F.sum(F.when(~F.col("inside"), F.col("n_shingles"))) / BLOCK_SHINGLES).alias("s"), n_blocks().alias("n_in"))
    blocks_of = blocks_of.select("cluster", F.greatest("d", "s").cast("int").alias("n_out"), "n_in").where("n_out > 0")
    both = split_join(sided, blocks_of, "cluster")
    # blocks 0 .. n_out-1 are of documents outside the largest class, n_out .. n_out+n_in-1 of those inside
    side = F.when(F.col("inside"), F.col("n_out") + dealt("n_in")).otherwise(dealt("n_out"))
    outer, inner = F.sequence(F.lit(0), F.col("n_out") - 1), F.sequence(F.col("n_out"), F.col("n_out") + F.col("n_in") - 1)
    both = both.withColumn("side", side)
    meets = F.when(F.col("inside"), F.transform(outer, lambda k: meeting(k, F.col("side")))).otherwise(
        F.concat(F.transform(outer, lambda k: meeting(F.least(k, "side"), F.greatest(k, "side"))), F.transform(inner, lambda k: meeting(F.col("side"), k)))
    )
    return links.union(met_links(both.select("doc_id", "cluster", "side", meets.alias("meets")), docs, similarity))


def near_classes(docs: DataFrame, similarity: float = SIMILARITY) -> DataFrame:
    """doc_id, class_id (the smallest doc_id of the class), n_shingles for every row."""
    signed = saved(sign(docs))
    full = signed.where("n_shingles > 0 and doc_id is not null")
    reps = saved(full.groupBy("d1", "d2").agg(F.min("doc_id").alias("rep"), F.min("n_shingles").alias("n_shingles"), F.any_value("bands").alias("bands")))
    banded = reps.select("rep", F.explode("bands").alias("band"))
    shared = banded.groupBy("band").agg(F.min("rep").alias("pivot"), F.max("rep").alias("last")).where("pivot < last").select("band", "pivot")
    met = components(split_join(banded, shared, "band").where("rep != pivot"), "rep", "pivot")
    clusters = saved(met.select(F.col("node").alias("rep"), F.col("root").alias("cluster")).join(reps.select("rep", "n_shingles"), "rep").groupBy(F.col("rep").alias("doc_id"), "cluster").agg(F.max("n_shingles").alias("n_shingles")))
    classes = components(verified_links(clusters, docs, similarity), "a", "b")
    named = reps.select("d1", "d2", "rep").join(classes, F.col("rep") == F.col("node"), "left").select("d1", "d2", F.coalesce("root", "rep").alias("class_id"))
    out = full.select("doc_id", "d1", "d2", "n_shingles").join(named, ["d1", "d2"]).select("doc_id", "class_id", "n_shingles")
    return out.union(signed.where("not (n_shingles > 0 and doc_id is not null)").select("doc_id", F.col("doc_id").alias("class_id"), "n_shingles"))


def drop_near_copies(docs: DataFrame, similarity: float = SIMILARITY) -> DataFrame:
    """One document of each class, that with the smallest doc_id; all columns as they were."""
    kept = near_classes(docs, similarity).where("doc_id = class_id").select("doc_id").distinct().hint("merge")
    return docs.where("doc_id is not null").join(kept, "doc_id", "left_semi").dropDuplicates(["doc_id"]).select(*docs.columns).union(docs.where("doc_id is null"))


def op9_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_classes(documents(spark, sf_dir)).withColumn("kept", F.col("doc_id") == F.col("class_id"))


QUERIES = {"op9_near_dedup": op9_near_dedup}
ORACLES: dict[str, str] = {}
