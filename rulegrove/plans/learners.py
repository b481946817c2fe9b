"""Learned classifiers: naive Bayes as aggregates, exact k nearest neighbours in blocks, linear SVM, and their ensemble."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Queries of a nearest-neighbour search that may travel to every task.
MOST_QUERIES = 100_000
#: Queries compared with a batch at a time, so the matrix of similarities is bounded.
QUERIES_AT_ONCE = 512


def naive_bayes(train: DataFrame, test: DataFrame, label: str = "label") -> DataFrame:
    """(item_id, type, score): the likeliest type of each test item, multinomial with add-one smoothing, ties by name.

    Only words that a type has are joined; the rest follows from a title's length and the type's totals.
    """
    words = train.select(F.col(label).alias("type"), F.explode("tokens").alias("word"))
    counts = words.groupBy("type", "word").agg(F.count("*").alias("n"))
    vocabulary = words.agg(F.countDistinct("word").alias("v"))
    prior = train.groupBy(F.col(label).alias("type")).agg(F.count("*").alias("n_items"))
    totals = counts.groupBy("type").agg(F.sum("n").alias("n_words")).join(prior, "type").crossJoin(F.broadcast(vocabulary)).crossJoin(F.broadcast(train.agg(F.count("*").alias("n_all"))))
    stats = totals.select("type", F.log(F.col("n_items") / F.col("n_all")).alias("prior"), F.log(F.col("n_words") + F.col("v")).alias("each"))
    found = test.select("item_id", F.explode("tokens").alias("word")).join(counts, "word").groupBy("item_id", "type").agg(F.sum(F.log(F.col("n") + 1)).alias("s"))
    scored = test.select("item_id", F.size("tokens").alias("length")).crossJoin(F.broadcast(stats)).join(found, ["item_id", "type"], "left")
    scored = scored.select("item_id", "type", F.round(F.col("prior") - F.col("length") * F.col("each") + F.coalesce("s", F.lit(0.0)), 6).alias("score"))
    return scored.groupBy("item_id").agg(F.min_by(F.struct("type", "score"), F.struct(-F.col("score"), "type")).alias("b")).select("item_id", "b.*")


def nearest(train: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """(query_id, vec_id, label, sim, rank): the k nearest of all train rows by cosine for a stated set of queries.

    The queries travel to the tasks; each task keeps its best k per batch, so no pairs but those meet in the final ranking.
    """
    rows = queries.select("vec_id", "embedding").limit(MOST_QUERIES + 1).collect()
    if len(rows) > MOST_QUERIES:
        raise ValueError(f"more than {MOST_QUERIES} queries; ask in several sets")
    ids = np.array([r[0] for r in rows], np.int64)
    probe = np.array([r[1] for r in rows], np.float64)
    probe /= np.maximum(np.linalg.norm(probe, axis=1, keepdims=True), 1e-300)

    def run(batches):
        for b in batches:
            if not b.num_rows or not len(ids):
                continue
            x = np.array(b.column(1).to_pylist(), np.float64)
            x /= np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-300)
            own, label = b.column(0).to_numpy(), np.array(b.column(2).to_pylist())
            for low in range(0, len(ids), QUERIES_AT_ONCE):
                sims = np.round(probe[low : low + QUERIES_AT_ONCE] @ x.T, 6)
                # all that are as near as the k-th nearest, then the first k of these
                least = -np.partition(-sims, min(k, len(own)) - 1, axis=1)[:, min(k, len(own)) - 1]
                q, j = np.nonzero(sims >= least[:, None])
                order = np.lexsort((own[j], -sims[q, j], q))
                q, j = q[order], j[order]
                place = np.arange(len(q)) - np.searchsorted(q, q)
                q, j = q[place < k], j[place < k]
                yield pa.RecordBatch.from_pydict({"query_id": ids[low + q], "vec_id": own[j], "label": pa.array(label[j], pa.int32()), "sim": sims[q, j]})

    best = train.select("vec_id", "embedding", F.col("label").cast("int")).mapInArrow(run, "query_id long, vec_id long, label int, sim double")
    w = Window.partitionBy("query_id").orderBy(F.desc("sim"), "vec_id")
    return best.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


def knn_classify(train: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """(query_id, label): the most frequent label of the k nearest, ties by label."""
    votes = nearest(train, queries, k).groupBy("query_id", "label").agg(F.count("*").alias("n"))
    return votes.groupBy("query_id").agg(F.min_by("label", F.struct(-F.col("n"), "label")).alias("label"))


def svm(train: DataFrame, test: DataFrame, label: str = "label", features: int = 256, rounds: int = 2) -> DataFrame:
    """(item_id, type) by one-vs-rest linear SVM on hashed words."""
    from pyspark.ml import Pipeline
    from pyspark.ml.classification import LinearSVC, OneVsRest
    from pyspark.ml.feature import IDF, HashingTF, IndexToString, StringIndexer

    index = StringIndexer(inputCol=label, outputCol="y", handleInvalid="skip").fit(train)
    flow = Pipeline(stages=[HashingTF(inputCol="tokens", outputCol="tf", numFeatures=features), IDF(inputCol="tf", outputCol="x")]).fit(train)
    model = OneVsRest(classifier=LinearSVC(maxIter=rounds, featuresCol="x", labelCol="y"), featuresCol="x", labelCol="y").fit(flow.transform(index.transform(train)))
    out = model.transform(flow.transform(test))
    return IndexToString(inputCol="prediction", outputCol="predicted", labels=index.labels).transform(out).select("item_id", F.col("predicted").alias("type"))


def majority_by(train: DataFrame, test: DataFrame, keys: list[str], label: str = "label") -> DataFrame:
    """(item_id, type): the most frequent label of training items with the same keys, ties by name."""
    best = train.groupBy(*keys, label).agg(F.count("*").alias("n")).groupBy(*keys).agg(F.min_by(label, F.struct(-F.col("n"), label)).alias("type"))
    return test.select("item_id", *keys).join(best, keys).select("item_id", "type")
