"""Personal data (operator 5): high-recall generators, boosted trees over format and context, calibrated thresholds.

Base spans (email, ip, card, phone) follow fixed patterns and always stand. Other
generators propose spans on purpose too often: assigned secrets, long runs of hex
or mixed letters and digits, spelled-out addresses, phone numbers without a plus,
digit groups, account numbers. Their spans may overlap each other and base ones.
Boosted trees of depth two score each proposal by its format and by what stands
around it. Scores are calibrated for each kind on examples kept out of fitting,
and a kind's threshold is the lowest calibrated score from which on the share of
personal ones, less two standard errors, is at least `precision`; a kind that never
gets there selects nothing. Precision and recall of each kind are measured on a third part
(`Redactor.measured`). A selected span inside a base span, or inside another
selected one, adds nothing and is left out.

Examples are made by `example` from a fixed seed, as no table says which spans
are personal: their number is a parameter and doesn't grow with the input.
Formats and cues of personal and other spans overlap in them (a run of 40 hex
digits may be a key or a commit, a cue may be missing or the wrong one), so no
rule parts them and the thresholds decide.

A null or empty text has no spans. A null doc_id stays null; repeated rows give
repeated results; no rows in, no rows out; other columns are not read. Texts of
any length are scanned whole, in linear time.
"""

from __future__ import annotations

import math
import random
import re
from collections import Counter
from functools import lru_cache
from hashlib import sha256

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .base import documents, map_texts

# The base kinds in order, and their patterns. Addresses are found from their @ on and numbers from their
# first digit, which gives the same matches as trying the whole pattern at each place, in linear time.
BASE_KINDS = ("email", "ip", "card", "phone")
DOMAIN = re.compile(r"@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
NOT_LOCAL = re.compile(r"[^A-Za-z0-9._%+-]")
IP = re.compile(r"(?<![0-9])[0-9]++(\.[0-9]++)(\.[0-9]++)(\.[0-9]++)")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")

DIGIT = re.compile(r"[0-9]")
NOT_DIGIT = re.compile(r"[^0-9]")
GENERATORS = {
    "secret": re.compile(r"(?i:\b(?:api[_-]?key|token|password|passwd|pwd|secret)\b)\s*+[:=]\s*+[\"']?([^\s\"']{4,})"),
    "key": re.compile(r"(?<![A-Za-z0-9+/_-])(?=[A-Za-z_-]{0,128}[0-9])(?=[0-9_-]{0,128}[A-Za-z])([A-Za-z0-9+/_-]{16,128}+)(?![A-Za-z0-9+/_-])"),
    "address": re.compile(r"(?<![A-Za-z0-9._-])([A-Za-z0-9._-]++\s?(?:\(at\)|\[at\]| at )\s?[A-Za-z0-9-]++\s?(?:\(dot\)|\[dot\]| dot )\s?[A-Za-z]{2,})"),
    "number": re.compile(r"(?<![\w+.-])(\(?[0-9]{2,4}\)?(?:[ .-][0-9]{2,4}){2,4})(?![\w-])"),
    "account": re.compile(r"(?<!\w)([A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){3,7})(?!\w)"),
}
EXTRA_KINDS = tuple(GENERATORS)
KINDS = BASE_KINDS + EXTRA_KINDS
CUES = re.compile(r"(?i)phone|tel|call|fax|mobile|account|iban|mail|contact|key|token|pass|secret|pwd|ssn|social")
COUNTER_CUES = re.compile(r"(?i)version|page|figure|chapter|isbn|commit|release|revision|build|serial|section|part|sha|md5|hash")


def luhn(digits: str) -> bool:
    total = 0
    for k, c in enumerate(reversed(digits)):
        d = int(c) * (1 + k % 2)
        total += d - 9 * (d > 9)
    return total % 10 == 0


def emails(text: str) -> list[tuple[int, int, int]]:
    """(start, 0, end) of addresses: what stands before each @, as far as the match or the other character before it, and the domain."""
    out, low, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > low and not NOT_LOCAL.match(text, start - 1):
            start -= 1
        low = at + 1
        if start < at and (m := DOMAIN.match(text, at)):
            out.append((start, 0, m.end()))
            low = m.end()
        at = text.find("@", low)
    return out


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, rank of the kind, end) of the base kinds, in order."""
    out = []
    if "@" in text:
        out += emails(text)
    if DIGIT.search(text):
        out += [(m.start(), 1, m.end()) for m in IP.finditer(text) if all(len(p.lstrip("0")) <= 3 and int(p) <= 255 for p in m[0].split("."))]
        for m in CARD.finditer(text):
            digits = NOT_DIGIT.sub("", m[0])
            if 14 <= len(digits) <= 19 and luhn(digits):
                out.append((m.start(), 2, m.end()))
        if "+" in text:
            out += [(m.start(), 3, m.end()) for m in PHONE.finditer(text) if 10 <= len(NOT_DIGIT.sub("", m[0])) <= 15]
    return sorted(out)


def proposals(text: str) -> list[tuple[int, int, int]]:
    """(start, rank of the kind after the base kinds, end) of everything that a generator proposes."""
    numbers = DIGIT.search(text) is not None
    may = {"secret": "=" in text or ":" in text, "key": numbers, "address": "dot" in text, "number": numbers, "account": numbers}
    out = []
    for k, (kind, pattern) in enumerate(GENERATORS.items(), len(BASE_KINDS)):
        if may[kind]:
            out += [(m.start(1), k, m.end(1)) for m in pattern.finditer(text)]
    return sorted(out)


def features(text: str, start: int, kind: int, end: int) -> list[float]:
    """Format of the span and cues around it; the context is a few dozen characters to either side."""
    span = text[start:end]
    before, after = text[max(0, start - 32) : start], text[end : end + 16]
    n = len(span)
    digits = sum(map(str.isdigit, span))
    letters = sum(map(str.isalpha, span))
    counts = Counter(span).values()
    entropy = -sum(c / n * math.log2(c / n) for c in counts)
    groups = re.split(r"[ .()-]+", span)
    return [
        kind, n, digits / n, letters / n, entropy, sum(map(str.isupper, span)) / n, sum(span.count(c) for c in " .-"), len(groups), max(map(len, groups)), min(map(len, groups)),
        bool(CUES.search(before)), bool(COUNTER_CUES.search(before)), before[-1:] in "\"'=:", "=" in before[-4:], before[-1:].isalnum(), after[:1].isalnum(), "(" in span or "[" in span,
        bool(re.fullmatch(r"[0-9a-f]+", span)), n in (10, 16, 18, 20, 32, 36, 40, 64), digits,
    ]


# ---- examples -------------------------------------------------------------

#: Words around examples.
FILLER = "the of and in to was by re une la de und die wie los esta text found there note with more from".split()
HEXES, MIXED, LOWER, DIGITS, PARTS = "0123456789abcdef", "abcdefghijkmnpqrstuvwxyzABCDEFGHJKLMNPQRSTUVWXYZ0123456789", "abcdefghijklmnopqrstuvwxyz", "0123456789", "ABCDEFGHKLMNP0123456789"
#: Cues of personal spans and of others, by kind.
SAID = {
    "secret": (["password=", "token = \"", "api_key: ", "secret=", "pwd: ", "token: '"], ["token: ", "secret: ", "password: ", "pwd=", "token = \""]),
    "key": (["key ", "token ", "secret: ", "auth ", ""], ["commit ", "sha ", "md5 ", "build ", "version ", "page ", "hash ", ""]),
    "address": (["mail ", "contact ", "write to ", ""], ["look ", "was ", "met ", ""]),
    "number": (["phone ", "tel: ", "call ", "ssn ", "mobile: ", "fax ", ""], ["page ", "isbn ", "section ", "figure ", "in ", "part ", "version ", "serial ", ""]),
    "account": (["iban ", "account: ", "account ", "pay to ", ""], ["part ", "serial ", "build ", "release ", ""]),
}
#: How often a span has a cue of the other side, and the format of the other side.
WRONG_CUE, WRONG_FORMAT = 0.08, 0.06


def made_span(r: random.Random, kind: str, personal: bool) -> str:
    """A span in a format that personal, or other, spans of the kind have."""
    some = lambda chars, n: "".join(r.choice(chars) for _ in range(n))
    if kind == "secret":
        if personal:
            return some(r.choice([HEXES, MIXED, MIXED + "!%&._"]), r.randrange(8, 48))
        return r.choice(["none", "null", "true", "required", "changeme", "optional", some(LOWER, r.randrange(4, 12)), "<" + some(LOWER, 5) + ">", "${" + some(LOWER, 4) + "}", some(LOWER, 5) + "." + some(LOWER, 6) + "()"])
    if kind == "key":
        span = some(r.choice([HEXES, MIXED]), r.choice([20, 24, 32, 40, r.randrange(17, 64)])) if personal else r.choice([some(HEXES, r.choice([16, 32, 40, 64])), "-".join(some(LOWER, 5) for _ in range(3)) + "-" + some(DIGITS, 2), some(LOWER, 12) + "/" + some(DIGITS, 4), some(LOWER, 15) + some(DIGITS, 3)])
        return span if any(c.isdigit() for c in span) and any(c.isalpha() for c in span) else span + "a1"
    if kind == "address":
        at, dot = r.choice([("(at)", "(dot)"), ("[at]", "[dot]"), (" (at) ", " (dot) "), (" at ", " dot ")]) if personal else (" at ", " dot ")
        return f"{some(LOWER + '._', r.randrange(3, 12))}x{at}{some(LOWER, r.randrange(3, 9))}{dot}{r.choice(['com', 'org', 'net', 'de'])}" if personal else f"{some(LOWER, r.randrange(2, 7))}{at}{some(LOWER, r.randrange(2, 7))}{dot}{some(LOWER, r.randrange(2, 7))}"
    if kind == "number":
        if personal:
            return r.choice([f"({some(DIGITS, 3)}) {some(DIGITS, 3)}-{some(DIGITS, 4)}", f"{some(DIGITS, 3)}-{some(DIGITS, 2)}-{some(DIGITS, 4)}", f"{some(DIGITS, 3)} {some(DIGITS, 3)} {some(DIGITS, 4)}", f"{some(DIGITS, 3)}.{some(DIGITS, 3)}.{some(DIGITS, 4)}"])
        return r.choice([f"{r.randrange(1900, 2030)}-{r.randrange(10, 13)}-{r.randrange(10, 29)}", " ".join(some(DIGITS, r.randrange(2, 5)) for _ in range(r.randrange(3, 5))), f"{some(DIGITS, 3)}.{some(DIGITS, 2)}.{some(DIGITS, 2)}", f"{some(DIGITS, 3)}-{some(DIGITS, 4)}-{some(DIGITS, 2)}"])
    if personal:
        return r.choice(["DE", "FR", "ES", "GB"]) + some(DIGITS, 2) + "".join(r.choice(["", " "]) + some(DIGITS, 4) for _ in range(r.randrange(4, 6)))
    return some("ABCDEFGHKLMNP", 2) + some(DIGITS, 2) + "".join(some(PARTS, 4) for _ in range(r.randrange(3, 5)))


def example(r: random.Random) -> tuple[str, int, int, int, bool]:
    """A text, one proposed span in it, and whether that is personal."""
    kind = r.randrange(len(EXTRA_KINDS))
    name, personal = EXTRA_KINDS[kind], r.random() < 0.5
    cue = r.choice(SAID[name][(not personal) ^ (r.random() < WRONG_CUE)])
    span = made_span(r, name, personal ^ (r.random() < WRONG_FORMAT))
    left = " ".join(r.choices(FILLER, k=4)) + " " + cue
    return left + span + r.choice(['" ', " ", ", ", ". "]) + " ".join(r.choices(FILLER, k=3)), len(left), kind + len(BASE_KINDS), len(left) + len(span), personal


# ---- boosted trees ---------------------------------------------------------


class BoostedTrees:
    """Logistic boosting of trees of depth two on histogram cuts."""

    def __init__(self, rounds: int = 40, rate: float = 0.3, bins: int = 16, least: int = 10):
        self.rounds, self.rate, self.bins, self.least, self.trees, self.bias = rounds, rate, bins, least, [], 0.0

    @staticmethod
    def split(x, cuts, g, h, rows, least):
        """Best (gain, feature, cut) over the rows."""
        best = (1e-9, 0, np.inf)
        gt, ht = g[rows].sum(), h[rows].sum()
        for f, values in enumerate(cuts):
            left = x[rows, f][:, None] <= values
            n, gl, hl = left.sum(0), (g[rows, None] * left).sum(0), (h[rows, None] * left).sum(0)
            gain = gl**2 / (hl + 1) + (gt - gl) ** 2 / (ht - hl + 1) - gt**2 / (ht + 1)
            gain[(n < least) | (rows.sum() - n < least)] = -1
            if len(gain) and gain.max() > best[0]:
                best = (gain.max(), f, values[gain.argmax()])
        return best[1:]

    def fit(self, x: np.ndarray, y: np.ndarray) -> BoostedTrees:
        cuts = [np.unique(np.quantile(c, np.linspace(0, 1, self.bins + 1)[:-1])) for c in x.T]
        self.bias = math.log((y.mean() + 1e-9) / (1 - y.mean() + 1e-9))
        margin = np.full(len(y), self.bias)
        for _ in range(self.rounds):
            p = 1 / (1 + np.exp(-margin))
            g, h = y - p, p * (1 - p)
            rows = np.ones(len(y), bool)
            top = self.split(x, cuts, g, h, rows, self.least)
            right = x[:, top[0]] > top[1]
            tree = [top]
            for side in (~right, right):
                f, cut = self.split(x, cuts, g, h, side, self.least)
                over = x[:, f] > cut
                leaves = [self.rate * g[side & o].sum() / (h[side & o].sum() + 1) for o in (~over, over)]
                tree.append((f, cut, *leaves))
                margin[side] += np.where(over[side], leaves[1], leaves[0])
            self.trees.append(tree)
        return self

    def margin(self, x: np.ndarray) -> np.ndarray:
        out = np.full(len(x), self.bias)
        for (f, cut), low, high in self.trees:
            right = x[:, f] > cut
            for side, (g, c, a, b) in ((~right, low), (right, high)):
                out += side * np.where(x[:, g] > c, b, a)
        return out


class Redactor:
    """Trees, for each kind the calibration of their margins and a threshold, and what both come to on examples seen by neither."""

    def __init__(self, examples: int = 8_000, precision: float = 0.9, seed: int = 7):
        r = random.Random(seed)
        rows = [example(r) for _ in range(examples)]
        x, y = np.array([features(*e[:4]) for e in rows], float), np.array([e[4] for e in rows], float)
        part = np.arange(examples) % 4  # two quarters to fit, one to calibrate, one to measure
        self.trees = BoostedTrees().fit(x[part < 2], y[part < 2])
        margin, kinds = self.trees.margin(x), x[:, 0].astype(int)
        self.curve: dict[int, tuple[float, float]] = {}
        self.threshold: dict[int, float] = {}
        #: kind -> (precision, recall) on the last quarter.
        self.measured: dict[str, tuple[float, float]] = {}
        for k in range(len(BASE_KINDS), len(KINDS)):
            on = (part == 2) & (kinds == k)
            self.curve[k] = self.calibrate(margin[on], y[on])
            p, truth = self.probability(margin[on], kinds[on]), y[on]
            order = np.argsort(-p, kind="stable")
            n = np.arange(1, len(truth) + 1)
            p, right = p[order], np.cumsum(truth[order]) / n
            sure = right - 2 * np.sqrt(right * (1 - right) / n)
            last = np.append(p[1:] < p[:-1], True)  # equal scores stand or fall together
            good = np.flatnonzero(last & (sure >= precision))
            self.threshold[k] = float(p[good[-1]]) if len(good) else math.inf
            on = (part == 3) & (kinds == k)
            chosen = self.probability(margin[on], kinds[on]) >= self.threshold[k]
            hits = float((chosen * y[on]).sum())
            self.measured[KINDS[k]] = (round(hits / max(1, int(chosen.sum())), 3), round(hits / max(1, int(y[on].sum())), 3))

    @staticmethod
    def calibrate(margin: np.ndarray, truth: np.ndarray, steps: int = 50) -> tuple[float, float]:
        """Slope and offset of a logistic curve through the margins, by Newton steps with a little shrinkage."""
        w = np.array([1.0, 0.0])
        z = np.stack([margin, np.ones_like(margin)], 1)
        for _ in range(steps):
            p = 1 / (1 + np.exp(-np.clip(z @ w, -30, 30)))
            w += np.linalg.solve((z * (p * (1 - p))[:, None]).T @ z + np.eye(2) * 0.1, z.T @ (truth - p) - 0.1 * (w - np.array([1.0, 0.0])))
        return float(w[0]), float(w[1])

    def probability(self, margin: np.ndarray, kinds: np.ndarray) -> np.ndarray:
        slope, offset = np.array([self.curve[k] for k in kinds.tolist()]).reshape(-1, 2).T
        return 1 / (1 + np.exp(-np.clip(slope * margin + offset, -30, 30)))

    def extra_spans(self, text: str, base: list[tuple[int, int, int]]) -> list[tuple[int, int, int]]:
        """Proposals that the model selects, but for those inside a base span or inside another selected one."""
        found = proposals(text)
        if not found:
            return []
        x = np.array([features(text, *s) for s in found], float)
        p = self.probability(self.trees.margin(x), x[:, 0].astype(int))
        chosen = [(a, k, b) for (a, k, b), q in zip(found, p) if q >= self.threshold[k]]
        out, reach = [], -1
        # by start, longer ones first: a span that ends no later than one before it lies inside that one; base ones come first of equals
        for a, extra, b, k in sorted([(a, 0, -b, k) for a, k, b in base] + [(a, 1, -b, k) for a, k, b in chosen], key=lambda s: (s[0], s[2], s[1], s[3])):
            if extra and -b > reach:
                out.append((a, k, -b))
            reach = max(reach, -b)
        return out

    def spans(self, text: str) -> tuple[list[tuple[int, int, int]], list[tuple[int, int, int]]]:
        base = base_spans(text)
        return base, sorted([*base, *self.extra_spans(text, base)])


@lru_cache(maxsize=2)
def redactor(examples: int = 8_000, precision: float = 0.9) -> Redactor:
    return Redactor(examples, precision)



def written(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in spans)


def redact(text: str, spans: list[tuple[int, int, int]]) -> str:
    """The text with each maximal run of spans replaced by the kind of its first span in brackets."""
    out, at = [], 0
    runs: list[list[int]] = []
    for a, k, b in spans:
        if runs and a < runs[-1][2]:
            runs[-1][2] = max(runs[-1][2], b)
        else:
            runs.append([a, k, b])
    for a, k, b in runs:
        out += [text[at:a], f"[{KINDS[k].upper()}]"]
        at = b
    return "".join(out) + text[at:]


SCHEMA = "n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_extra long"


def find_pii(docs: DataFrame, examples: int = 8_000, precision: float = 0.9) -> DataFrame:
    """doc_id, counts of the base kinds, digest of the base spans, all spans, the number of added ones."""

    def each(texts: list[str]) -> dict[str, list]:
        model = redactor(examples, precision)
        out: dict[str, list] = {c.split()[0]: [] for c in SCHEMA.split(", ")}
        for t in texts:
            base, every = model.spans(t)
            for k, kind in enumerate(BASE_KINDS):
                out[f"n_{kind}"].append(sum(s[1] == k for s in base))
            out["base_sha256"].append(sha256(written(base).encode()).hexdigest())
            out["spans"].append(written(every))
            out["n_extra"].append(len(every) - len(base))
        return out

    return map_texts(docs, lambda: each, SCHEMA)


def redact_documents(docs: DataFrame, examples: int = 8_000, precision: float = 0.9) -> DataFrame:
    """The documents with personal data in their texts replaced; all other columns as they were."""
    from pyspark.sql.functions import pandas_udf

    @pandas_udf("string")
    def clean(texts):
        model = redactor(examples, precision)
        return texts.map(lambda t: t if t is None else redact(t, model.spans(t)[1]))

    out = docs.withColumn("text", clean(F.col("text").cast("string")))
    return out.withColumn("n_chars", F.length("text").cast("long")) if "n_chars" in docs.columns else out


def op5_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return find_pii(documents(spark, sf_dir))


QUERIES = {"op5_pii": op5_pii}
ORACLES: dict[str, str] = {}
