"""Quality rules (operator 10): a linear-chain CRF marks each line as content or boilerplate; the share of content decides.

Each line has a few binary features; the chain has a weight for each feature and
label and for each pair of neighbouring labels. Weights are fitted by gradient
ascent on the likelihood of line labels. These come from the `max_documents`
labelled documents with the smallest ids, of which whole texts are read:

* a line that recurs in the sample with RECURS different neighbourhoods is
  boilerplate wherever it stands (copies of a document have one neighbourhood);
* other lines are content in documents of quality 1, boilerplate in those of 0;
* into half of the documents of quality 1 runs of lines of a document of quality 0 are
  put, so the labels change inside documents there, too.

Viterbi decoding labels the lines; a document whose characters in content lines
are under `min_share` of all is rejected, and so is one that fails the base rules.

Words are runs without space, tab, newline, vertical tab, form feed and return.
A null or empty text has no words and fails the base rules; lines without a word
have no label. A null doc_id stays null; repeated rows give repeated results;
rows that repeat a labelled doc_id give the sample one text; of two labels of a
document the lower holds; without labels of both kinds PRIOR decides. Texts of
any length are judged whole, in linear time. No rows in, no rows out; other
columns are not read.
"""

from __future__ import annotations

import random
import re
from collections import Counter
from hashlib import blake2b

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .base import documents, map_texts

WORD = re.compile(r"[^\x20\x09-\x0d]+")
SYMBOLS = "#*$%&|<>"
SIGNS = re.compile(r"[^\w\s.,;:!?'\"()-]")
LINK = re.compile(r"https?://|www\.|cookie|subscribe|sign in|log in|click here|all rights reserved", re.IGNORECASE)
FEATURES = ("bias", "signs", "many_signs", "shouts", "bars", "few_words", "no_end", "repeats", "seen_before", "links", "long_words", "digits", "one_word", "capitals", "short", "long", "first")
#: Weight of each feature for boilerplate against content where there is nothing to fit on.
PRIOR = (-3.0, 1.0, 3.0, 2.0, 2.0, 0.3, 0.3, 3.0, 0.5, 1.0, 1.0, 0.5, 0.0, 2.0, 0.0, 0.0, 0.0)
PRIOR_CHAIN = 1.0  # for a line that has the label of the line before
CONTENT, BOILERPLATE = 0, 1
FIRST = FEATURES.index("first")
#: Neighbourhoods from which on a line is boilerplate; and the lines of one training sequence (longer documents make several).
RECURS, SEQUENCE = 3, 256


def line_features(line: str, words: list[str], seen: bool, first: bool) -> tuple[int, ...]:
    n, chars = len(words), len(line)
    signs = len(SIGNS.findall(line))
    return tuple(k for k, on in enumerate((
        True, signs > 0, signs * 12 > chars, "!!" in line, " | " in line, n < 4, line.rstrip()[-1:] not in ".!?:;\"'",
        n >= 6 and 2 * len(set(words)) < n, seen, LINK.search(line) is not None, chars > 25 * n, 4 * sum(map(str.isdigit, line)) > chars,
        n == 1, n > 2 and line.isupper(), chars < 80, chars >= 200, first,
    )) if on)


def lines_of(text: str) -> list[tuple[str, list[str], bool]]:
    """Lines with a word: the line, its words, whether an earlier line is equal."""
    seen: set[str] = set()
    out = []
    for line in text.split("\n"):
        if words := WORD.findall(line):
            out.append((line, words, line in seen))
            seen.add(line)
    return out


def features_of(lines: list[tuple[str, list[str], bool]]) -> list[tuple[int, ...]]:
    return [line_features(*x, k == 0) for k, x in enumerate(lines)]


class Chain:
    """A linear chain over two labels; the weights are those of BOILERPLATE, CONTENT has none."""

    def __init__(self, weights=PRIOR, chain=((PRIOR_CHAIN, 0.0), (0.0, PRIOR_CHAIN))):
        self.weights, self.chain = np.array(weights, float), np.array(chain, float)
        self.known: dict[tuple[int, ...], float] = {}

    def score(self, features: tuple[int, ...]) -> float:
        if (got := self.known.get(features)) is None:
            got = self.known[features] = float(self.weights[list(features)].sum())
        return got

    def viterbi(self, lines: list[tuple[int, ...]]) -> list[int]:
        """The likeliest labels; content wins a tie."""
        (stay0, go1), (go0, stay1) = self.chain.tolist()
        a, b, back = 0.0, 0.0, []
        for k, features in enumerate(lines):
            s = self.score(features)
            if k:
                from0, from1 = (a + stay0, a + go1), (b + go0, b + stay1)
                back.append((from1[0] > from0[0], from1[1] > from0[1]))
                a, b = max(from0[0], from1[0]), max(from0[1], from1[1]) + s
            else:
                b = s
        if not lines:
            return []
        out = [int(b > a)]
        for step in reversed(back):
            out.append(int(step[out[-1]]))
        return out[::-1]

    def fit(self, sequences: list[tuple[list[tuple[int, ...]], list[int]]], rounds: int = 100, rate: float = 0.1, pull: float = 0.0005) -> Chain:
        """Gradient ascent (steps scaled by running moments) on the mean log-likelihood of label sequences, less `pull` / 2 times the squared weights."""
        cut = [(s[k : k + SEQUENCE], y[k : k + SEQUENCE]) for s, y in sequences for k in range(0, len(s), SEQUENCE)]
        if len({label for _, y in cut for label in y}) < 2:
            return self
        groups: dict[int, list] = {}
        for s, y in cut:
            groups.setdefault((len(s) - 1).bit_length(), []).append((s, y))
        batches = [self._batch(g) for g in groups.values()]
        total = sum(there.sum() for _, there, _ in batches)
        n = len(FEATURES)
        w, mean, square = np.zeros((3, n + 4))
        for k in range(1, rounds + 1):
            step = -pull * w
            for x, there, gold in batches:
                more_w, more_chain = self._gradient(x, there, gold, w[:n], w[n:].reshape(2, 2))
                step += np.append(more_w, more_chain) / total
            mean = 0.9 * mean + 0.1 * step
            square = 0.99 * square + 0.01 * step**2
            w = w + rate * (mean / (1 - 0.9**k)) / (np.sqrt(square / (1 - 0.99**k)) + 1e-8)
        return Chain(w[:n], w[n:].reshape(2, 2))

    @staticmethod
    def _batch(group: list) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Features, presence and labels of sequences of like lengths."""
        shape = (len(group), max(len(s) for s, _ in group))
        x, there, gold = np.zeros((*shape, len(FEATURES)), np.float32), np.zeros(shape, bool), np.zeros(shape, np.int64)
        for r, (s, y) in enumerate(group):
            there[r, : len(s)], gold[r, : len(s)] = True, y
            for c, on in enumerate(s):
                x[r, c, list(on)] = 1
        return x, there, gold

    @staticmethod
    def _gradient(x: np.ndarray, there: np.ndarray, gold: np.ndarray, w: np.ndarray, chain: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """What the labels count of each feature of BOILERPLATE and each pair of labels, less what the chain expects."""
        shape = there.shape
        unary = np.stack([np.zeros(shape), x @ w], 2)
        forward, backward = np.zeros((*shape, 2)), np.zeros((*shape, 2))
        forward[:, 0] = unary[:, 0]
        for c in range(1, shape[1]):
            step = np.logaddexp(forward[:, c - 1, :1] + chain[0], forward[:, c - 1, 1:] + chain[1]) + unary[:, c]
            forward[:, c] = np.where(there[:, c, None], step, forward[:, c - 1])
        for c in range(shape[1] - 2, -1, -1):
            nxt = unary[:, c + 1] + backward[:, c + 1]
            step = np.logaddexp(nxt[:, :1] + chain[:, 0], nxt[:, 1:] + chain[:, 1])
            backward[:, c] = np.where(there[:, c + 1, None], step, 0)
        z = np.logaddexp(forward[:, -1, 0], forward[:, -1, 1])
        p1 = np.exp(np.minimum(0, forward[:, :, 1] + backward[:, :, 1] - z[:, None])) * there
        both = there[:, 1:]
        pair = forward[:, :-1, :, None] + chain + (unary + backward)[:, 1:, None, :] - z[:, None, None, None]
        expected = (np.exp(np.minimum(0, pair)) * both[:, :, None, None]).sum((0, 1))
        observed = np.bincount((2 * gold[:, :-1] + gold[:, 1:])[both], minlength=4).reshape(2, 2)
        return np.einsum("rcf,rc->f", x, gold * there - p1), observed - expected


# ---- line labels -----------------------------------------------------------


def line_labels(documents_: list[tuple[int, list[int]]]) -> list[list[int]]:
    """Labels of the lines (hashes) of documents with a quality: see the top."""
    around: dict[int, set[tuple[int, int]]] = {}
    for _, lines in documents_:
        for before, line, after in zip([0, *lines], lines, [*lines[1:], 0]):
            around.setdefault(line, set()).add((before, after))
    return [[BOILERPLATE if quality == 0 or len(around[x]) >= RECURS else CONTENT for x in lines] for quality, lines in documents_]


def with_junk(sequences: list[tuple[int, list, list[int]]], seed: int = 11) -> list[tuple[list, list[int]]]:
    """(features, labels) of documents with a quality; every second one of quality 1 gets a run of lines of one of quality 0."""
    r = random.Random(seed)
    junk, out = [s for q, s, _ in sequences if q == 0], []
    for k, (quality, s, y) in enumerate(sequences):
        if quality and junk and k % 2:
            run = r.choice(junk)
            run = run[: r.randrange(1, 2 + len(run))]
            at = r.randrange(len(s) + 1)
            s, y = s[:at] + run + s[at:], y[:at] + [BOILERPLATE] * len(run) + y[at:]
            s = [tuple(f for f in x if f != FIRST) + ((FIRST,) if k == 0 else ()) for k, x in enumerate(s)]
        out.append((s, y))
    return out


def labelled_lines(docs: DataFrame, labels: DataFrame, max_documents: int, skip: int = 0) -> list[tuple[int, list[tuple[int, ...]], list[int]]]:
    """(quality, line features, line hashes) of the labelled documents with the smallest ids after `skip` of them. Lines stay on the executors, only their features come."""
    usable = labels.where("doc_id is not null and quality in (0, 1)").groupBy("doc_id").agg(F.min("quality").cast("int").alias("quality"))
    quality = {r["doc_id"]: r["quality"] for r in usable.orderBy("doc_id").limit(skip + max_documents).collect()[skip:]}
    if not quality:
        return []

    def each(texts: list[str]) -> dict[str, list]:
        lines = [lines_of(t) for t in texts]
        return {"features": [[sum(1 << f for f in x) for x in features_of(ls)] for ls in lines], "lines": [[int.from_bytes(blake2b(x[0].encode(), digest_size=7).digest()) for x in ls] for ls in lines]}

    chosen = docs.where(F.col("doc_id").between(min(quality), max(quality)) & F.col("doc_id").isin(list(quality)) & F.col("text").isNotNull())
    rows = map_texts(chosen, lambda: each, "features array<long>, lines array<long>").groupBy("doc_id").agg(F.min(F.struct("features", "lines")).alias("x")).orderBy("doc_id").select("doc_id", "x.*").collect()
    return [(quality[r["doc_id"]], [tuple(f for f in range(len(FEATURES)) if x >> f & 1) for x in r["features"]], r["lines"]) for r in rows if r["lines"]]


def fit_chain(docs: DataFrame, labels: DataFrame, max_documents: int = 600) -> Chain:
    """A chain fitted on the lines of the `max_documents` labelled documents with the smallest ids."""
    rows = labelled_lines(docs, labels, max_documents)
    gold = line_labels([(q, lines) for q, _, lines in rows])
    return Chain().fit(with_junk([(q, s, y) for (q, s, _), y in zip(rows, gold)]))


def repeated_words(words: list[str]) -> int:
    """Words that stand in a window of three words found twice or more."""
    windows = list(zip(words, words[1:], words[2:]))
    if len(set(windows)) == len(windows):
        return 0
    counts = Counter(windows)
    n, covered = 0, 0
    for k, window in enumerate(windows):
        if counts[window] > 1:
            n += k + 3 - max(covered, k)
            covered = k + 3
    return n


def judge(text: str, chain: Chain, min_share: float) -> dict:
    words = WORD.findall(text)
    lines = lines_of(text)
    repeats = repeated_words(words)
    labels = chain.viterbi(features_of(lines))
    content = sum(len(x[0]) for x, y in zip(lines, labels) if y == CONTENT)
    share = content / max(1, sum(len(x[0]) for x in lines))
    failed = len(words) < 50 or 100 * repeats > 50 * len(words)
    return {
        "n_words": len(words), "word_chars": sum(map(len, words)), "n_symbols": sum(map(text.count, SYMBOLS)), "n_dup_lines": sum(x[2] for x in lines), "n_repeat_words": repeats,
        "base_failed": failed, "kept": not failed and share >= min_share, "n_content_lines": labels.count(CONTENT), "content_share": share,
    }


SCHEMA = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, n_content_lines long, content_share double"


def line_quality(docs: DataFrame, chain: Chain, min_share: float = 0.5) -> DataFrame:
    """doc_id, the base measures, kept and the share of content for every whole text."""

    def each(texts: list[str]) -> dict[str, list]:
        rows = [judge(t, chain, min_share) for t in texts]
        return {k: [r[k] for r in rows] for k in rows[0]}

    return map_texts(docs, lambda: each, SCHEMA)


def keep_good(docs: DataFrame, chain: Chain, min_share: float = 0.5) -> DataFrame:
    """The documents that the rules keep, all columns as they were. The verdict is made beside the row, so nothing is joined."""
    from pyspark.sql.functions import pandas_udf

    @pandas_udf("boolean")
    def kept(texts):
        return texts.map(lambda t: judge(t or "", chain, min_share)["kept"]).astype(bool)

    return docs.where(kept(F.coalesce(F.col("text").cast("string"), F.lit(""))))


def op10_line_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    return line_quality(docs, fit_chain(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))


QUERIES = {"op10_line_quality": op10_line_quality}
ORACLES: dict[str, str] = {}
