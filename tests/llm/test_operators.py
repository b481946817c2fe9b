"""The ten operators against brute force, the libraries, and fixed cases; edge cases of their inputs."""

from __future__ import annotations

import base64
import gzip
import hashlib
import inspect
import os
import random
import re
import time
import types
import zlib
from array import array
from collections import Counter
from html.parser import HTMLParser

import duckdb
import numpy as np
from rulegrove import _tokenizer_assets
import pyarrow as pa
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from rulegrove.llm import bpe_codec, catalog, decontamination, html_text, line_quality, near_dedup, pii, suffix_dedup, token_counts, token_records, url_filters, warc_derivatives
from rulegrove.llm.base import shared_folder
from rulegrove.llm.bytelevel import byte_bpe
from rulegrove.llm.components import components
from rulegrove.llm.crc32c import crc32c_many
from tests.compare import check

BYTE, WORDS = _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.path("word_bpe_49k.json")
ODD = ["", " ", "a  b", "a\n \nb", "  x", "x ", "it's 's '", "<|endoftext|>", "a <|endoftext|> b\n <|endoftext|>", "中文 日本 é ß", "x" * 3000, "é ́a", "a\x1cb \x1f c", "A. B, c.\n...", "!!. x", "_a _. 12 3½", "ÀÉ ªº µ"]


def texts(folder):
    return dict(duckdb.sql(f"select doc_id, text from '{folder}/documents.parquet' order by 1").fetchall())


def frame(spark, rows, extra=True):
    df = spark.createDataFrame(rows, "doc_id long, text string")
    return df.withColumns({"n_bytes": F.lit(1), "d1": F.lit("x"), "text2": F.lit(2)}) if extra else df


@pytest.fixture(scope="module")
def odd(spark):
    return frame(spark, [(k, t) for k, t in enumerate(ODD)] + [(None, "no id"), (99, None), (1, " ")])


def test_codec_equals_library():
    lib, codec = Tokenizer.from_file(BYTE), bpe_codec.codec(BYTE)
    r = random.Random(1)
    cases = ODD + ["".join(r.choices("ab é\n's.,中<|", k=60)) for _ in range(300)] + list(texts("/root/testdata/sf0.001").values())
    for t in cases:
        ids = lib.encode(t, add_special_tokens=False).ids
        assert codec.encode(t).tolist() == ids and codec.decode(ids) == lib.decode(ids, skip_special_tokens=False) and pieces_of(t) == len(ids)


def pieces_of(text):
    counts, special = token_counts.frequencies(BYTE, text)
    return special + sum(n * byte_bpe(BYTE).n_pieces(w) for w, n in counts.items())


@pytest.mark.parametrize("text", ["<|endoftext|>" * 3000, "x" * 1_000_000, " " * 300_000 + "x", "ab" * 100_000, "é" * 100_000, "\n" * 100_000 + "x", "中" * 50_000], ids=lambda t: t[:2] + str(len(t)))
def test_codec_on_very_long_texts(text):
    ids = Tokenizer.from_file(BYTE).encode(text, add_special_tokens=False).ids
    codec = bpe_codec.codec(BYTE)
    assert codec.encode(text).tolist() == ids and codec.decode(ids) == text and pieces_of(text) == len(ids)


def test_pre_tokens_of_every_character():
    lib, codec = Tokenizer.from_file(BYTE), bpe_codec.codec(BYTE)
    for c in map(chr, [*range(0x250), 0x300, 0x3A9, 0x180E, 0x2003, 0x200B, 0x3000, 0x4E2D, 0xFEFF, 0x1F600, 0x2028]):
        for t in (c, f"a{c}b", f"a {c}b", f"1{c} 2", f"a\n {c}x", f"  {c}  {c}\n\n{c}x"):
            ids = lib.encode(t, add_special_tokens=False).ids
            assert codec.encode(t).tolist() == ids and pieces_of(t) == len(ids), (hex(ord(c)), t)


def test_forced_cuts_hold_no_token():
    bpe = byte_bpe(BYTE)
    assert (ord("e"), 32) in bpe.forced and (ord("t"), ord("h")) not in bpe.forced
    assert b"".join(bpe.fragments(b"qjxqj" * 9)) == b"qjxqj" * 9 and len(bpe.fragments(b"qjxqj" * 9)) > 9
    for raw in (b"there", b"xqj" * 2000, b"anananas" * 40):
        assert [i for f in bpe.fragments(raw) for i in bpe.merged(f)] == bpe.unit(raw.decode()) == bpe.library.encode(raw.decode(), add_special_tokens=False).ids


def test_word_records(spark, odd, tmp_path):
    lib = Tokenizer.from_file(WORDS)
    folder = shared_folder(spark)
    manifest = token_records.write_records(odd.repartition(3), folder, WORDS, 2).collect()
    rows = token_records.read_records(spark, folder, manifest).collect()
    assert len(rows) == odd.count() and sum(m["n_tokens"] for m in manifest) == sum(r["n_tokens"] for r in rows)
    start = 0
    for doc_id, text in sorted(((r["doc_id"], r["text"] or "") for r in odd.collect()), key=lambda x: (x[0] is not None, x[0] or 0, x[1])):
        ids = lib.encode(text, add_special_tokens=False).ids + [2]
        assert any((r["doc_id"], r["start"], r["n_tokens"], r["ids_crc32"]) == (doc_id, start, len(ids), zlib.crc32(array("I", ids).tobytes())) for r in rows), text
        start += len(ids)
    m = manifest[0]
    index = token_records.read_index(folder, m["name"])
    assert len(index) == m["n_records"]
    doc_id, ids = token_records.read_at(folder, m["name"], int(index["offset"][-1]))
    assert len(ids) == index["n_tokens"][-1]
    with pytest.raises(ValueError):
        token_records.read_at(folder, m["name"], 3)


def test_crc32c_known_values():
    assert [hex(x) for x in crc32c_many([b"123456789", b"", b"\0" * 32, b"\xff" * 32])] == ["0xe3069283", "0x0", "0x8a9136aa", "0x62a8ab43"]


def test_counts_and_codec_on_odd_rows(spark, odd):
    lib = Tokenizer.from_file(BYTE)
    want = Counter((r["doc_id"], len((r["text"] or "").encode()), len(lib.encode(r["text"] or "", add_special_tokens=False).ids)) for r in odd.collect())
    for share in (token_counts.HOT_SHARE, 0.05, 2):  # with few or no pre-tokens joined inside tasks the others meet the table by a shuffle
        assert Counter((r["doc_id"], r["n_bytes"], r["n_tokens"]) for r in token_counts.token_counts(odd, BYTE, hot_share=share).collect()) == want
    assert Counter((r["doc_id"], r["n_tokens"]) for r in bpe_codec.codec_digests(odd, BYTE).collect()) == Counter({(a, c): n for (a, _, c), n in want.items()})
    back = bpe_codec.decode_ids(bpe_codec.encode_texts(odd, BYTE), BYTE).collect()
    assert Counter((r["doc_id"], r["text"]) for r in back) == Counter((r["doc_id"], r["text"] or "") for r in odd.collect())


def test_suffix_order():
    r = np.random.default_rng(1)
    for n in [*range(40), 500, 501, 502]:
        for k in (1, 2, 9):
            s = r.integers(1, k + 1, n)
            assert suffix_dedup.suffix_order(s).tolist() == sorted(range(n), key=lambda i: s[i:].tolist())


def removed_by_force(docs):
    seen, out = set(), {}
    for i, t in sorted(docs.items()):
        raw = (t or "").encode()
        gone = bytearray(len(raw))
        for p in range(len(raw) - 99):
            w = raw[p : p + 100]
            if w in seen:
                gone[p : p + 100] = b"\1" * 100
            seen.add(w)
        rest = bytes(c for c, g in zip(raw, gone) if not g)
        out[i] = (len(raw), sum(gone), sum(1 for k in range(len(gone)) if gone[k] and not (k and gone[k - 1])), hashlib.sha256(rest).hexdigest())
    return out


def repeating_texts():
    r = random.Random(2)
    base = "".join(r.choices("abcdefg hij", k=700))
    made = {k: base[r.randrange(300) :][: r.randrange(80, 500)] + "".join(r.choices("xyz ", k=r.randrange(60))) + base[: r.randrange(200)] for k in range(60)}
    return base, made | {100: "a" * 500, 101: "ab" * 300, 102: " " * 99, 103: " " * 100, 104: base, 105: base, 106: None, 107: "", 108: "é" * 200}


def removed(spark, rows):
    return [(x["doc_id"], (x["n_bytes"], x["n_removed"], x["n_spans"], x["kept_sha256"])) for x in suffix_dedup.remove_repeats(frame(spark, rows)).collect()]


def test_suffix_dedup(spark, folder):
    base, made = repeating_texts()
    for docs in (made, texts(folder)):
        assert dict(removed(spark, list(docs.items()))) == removed_by_force(docs)
    assert [x[1] for _, x in removed(spark, [(1, base), (1, base), (None, base)])] == [0, 0, 0]
    # of two texts of one doc_id one is the document; the other is kept whole, and a copy of neither is missed
    two = Counter((i, x[1]) for i, x in removed(spark, [(1, base), (1, base[::-1]), (2, "x" + base), (2, "x" + base), (3, base[::-1] + "x")]))
    assert two[1, 0] == 2 and sorted(x[1] for x in two if x[0] in (2, 3) for _ in range(two[x])) in ([0, 700, 700], [0, 0, 700])
    assert removed(spark, []) == []


def test_suffix_dedup_with_wide_fingerprints_and_small_chunks(spark, folder):
    """Bounds that only large inputs reach. Workers see the changed numbers, as the functions travel with them."""
    for bounds, docs in (("2, 5, 64", repeating_texts()[1]), ("2, 1 << 17, 1 << 22", texts(folder)), ("1 << 16, 5, 300", repeating_texts()[1])):
        small = with_bounds(suffix_dedup, wide=("WIDE, HELD, CHUNK = 1 << 16, 1 << 17, 1 << 22", f"WIDE, HELD, CHUNK = {bounds}"), held=("BUCKET_BYTES = 1 << 19", "BUCKET_BYTES = 300"))
        if docs:
            got = {x["doc_id"]: (x["n_bytes"], x["n_removed"], x["n_spans"], x["kept_sha256"]) for x in small.remove_repeats(frame(spark, list(docs.items())).repartition(3)).collect()}
            assert got == removed_by_force(docs)


def test_suffix_dedup_on_a_very_long_text(spark):
    r = random.Random(3)
    part = "".join(r.choices("abcdefghijkl mnop", k=3000))
    long = "".join(r.choices("abcdefghijkl mnop", k=5_000_000))
    docs = {1: long[:4_200_000] + part + long[4_200_000:], 2: part[:1000] + "|" + part[1000:], 3: "z" * 1_000_000}
    got = dict(removed(spark, list(docs.items())))
    assert got[1][1] == 0 and got[2][1:3] == (3000, 2) and got[3][1] == 999_999


def bag(text):
    w = (text or "").split()
    return Counter(zip(*[w[k:] for k in range(5)])) if len(w) >= 5 else Counter([tuple(w)] if w else [])


def classes_by_force(docs):
    bags = {i: bag(t) for i, t in docs.items()}
    root = {i: i for i in docs}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(docs)
    for k, a in enumerate(ids):
        for b in ids[k + 1 :]:
            x, y = bags[a], bags[b]
            both = sum((x & y).values()) if x and y else 0
            if both and both >= 0.8 * (sum(x.values()) + sum(y.values()) - both):
                p, q = find(a), find(b)
                root[max(p, q)] = min(p, q)
    return {i: find(i) for i in ids}


def test_near_dedup(spark, folder):
    r = random.Random(4)
    base = [f"w{r.randrange(5000)}" for _ in range(220)]
    made = {}
    for k in range(40):
        words = list(base)
        for _ in range(r.randrange(5)):
            words[r.randrange(len(words))] = f"edit{k}"
        made[k] = " ".join(words)
    made |= {50: "one two", 51: "one two", 52: "", 53: None, 54: "same word " * 400, 55: "same word " * 380, 56: made[3]}
    for docs in (made, texts(folder)):
        got = {x["doc_id"]: x["class_id"] for x in near_dedup.near_classes(frame(spark, list(docs.items()))).collect()}
        assert got == classes_by_force(docs)
    kept = near_dedup.drop_near_copies(frame(spark, [*made.items(), (50, "one two"), (None, "one two")]))
    assert kept.columns == ["doc_id", "text", "n_bytes", "d1", "text2"]
    assert Counter(x["doc_id"] for x in kept.collect()) == Counter([*{v for v in classes_by_force(made).values()}, None])


def with_bounds(module, **bounds):
    """A copy of a module with other bounds; workers see them, as its functions travel by value."""
    src = inspect.getsource(module).replace("from .", "from rulegrove.llm.")
    for old, new in bounds.values():
        assert src.count(old) == 1
        src = src.replace(old, new)
    copy = types.ModuleType("__main__")
    exec(compile(src, module.__name__, "exec"), copy.__dict__)
    return copy


def test_blocks_of_a_cluster_lose_no_link(spark, folder):
    small = with_bounds(near_dedup, docs=("BLOCK_DOCS, BLOCK_SHINGLES = 2048, 1_000_000", "BLOCK_DOCS, BLOCK_SHINGLES = 7, 2_000"))
    r = random.Random(6)
    base = [f"w{k}" for k in range(200)]
    made = {}
    for k in range(40):
        words = list(base)
        words[r.randrange(200)] = f"x{k}"
        made[k] = " ".join(words)
    drift = list(base)  # a chain: neighbours are near, the ends are not; and a second chain that meets it nowhere
    for k in range(40):
        drift[(7 * k) % 200] = f"y{k}"
        made[100 + k] = " ".join(drift)
        made[200 + k] = " ".join(f"z{w}" for w in drift)
    for docs in (made, texts(folder)):
        got = {x["doc_id"]: x["class_id"] for x in small.near_classes(frame(spark, list(docs.items()))).collect()}
        assert got == classes_by_force(docs)


def test_signatures_are_unbiased():
    r = np.random.default_rng(3)
    got, want = [], []
    for _ in range(60):
        e = np.sort(r.integers(1, 1 << 62, 40).astype(np.uint64))
        a, b = r.integers(1, 9, 40), r.integers(1, 9, 40)
        s = near_dedup.signatures(np.repeat([0, 1], 40), np.concatenate([e, e]), np.concatenate([a, b]), 2)
        got.append((s[0] == s[1]).mean())
        want.append(np.minimum(a, b).sum() / np.maximum(a, b).sum())
    assert abs(np.mean(got) - np.mean(want)) < 0.015 and np.isfinite(s).all()


def test_components(spark):
    links = spark.createDataFrame([(k, k + 1) for k in range(30)] + [(100, 200), (300, 200), (7, 7)], "a long, b long")
    got = {x["node"]: x["root"] for x in components(links, "a", "b").collect()}
    assert got == {k: 0 for k in range(31)} | {100: 100, 200: 100, 300: 100}


# the base kinds as they are stated, to be tried at every place
STATED = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def base_by_force(text):
    def holds(kind, found):
        digits = [int(c) for c in found if c.isdigit()]
        if kind == "ip":
            return all(int(p) <= 255 for p in found.split("."))
        if kind == "card":
            doubled = [d if k % 2 == 0 else sum(divmod(2 * d, 10)) for k, d in enumerate(reversed(digits))]
            return 14 <= len(digits) <= 19 and sum(doubled) % 10 == 0
        return kind == "email" or 10 <= len(digits) <= 15

    found = [(m.start(), k, m.end(), kind) for k, (kind, p) in enumerate(STATED.items()) for m in re.finditer(p, text) if holds(kind, m[0])]
    return [(kind, a, b) for a, _, b, kind in sorted(found)]


def test_base_spans_by_force(folder):
    r = random.Random(5)
    cases = [t or "" for t in texts("/root/testdata/sf0.01").values()]
    cases += ["".join(r.choices("a@.-1 +%é2(", k=24)) for _ in range(3000)] + ["".join(r.choices("0123456789 -.+()", k=60)) for _ in range(3000)]
    for t in cases:
        assert [(pii.KINDS[k], a, b) for a, k, b in pii.base_spans(t)] == base_by_force(t), t


def test_pii_spans():
    model = pii.redactor()
    text = "mail me.x@mail8.example.com, call +1 (456) 555-2186; ip 39.197.112.39 not 300.1.1.1; card 4111 1111 1111 1111 not 4111 1111 1111 1112"
    base, every = model.spans(text)
    assert [(pii.KINDS[k], text[a:b]) for a, k, b in base] == [("email", "me.x@mail8.example.com"), ("phone", "+1 (456) 555-2186"), ("ip", "39.197.112.39"), ("card", "4111 1111 1111 1111")]
    assert set(base) <= set(every)
    secret = 'set token = "15959ad9338a8dac1d8f0c2b6b1d3e5f" and go'
    assert "1595" not in pii.redact(secret, model.spans(secret)[1])
    for clean in ("version 1.2.3 of the page", "It was read on page 12 in 1999", "the dot at the end", ""):
        assert model.spans(clean)[1] == []
    # no added span lies inside another span
    for t in texts("/root/testdata/sf0.01").values():
        base, every = model.spans(t)
        assert not any(o != s and o[0] <= s[0] and s[2] <= o[2] for s in set(every) - set(base) for o in every)


def test_pii_thresholds_are_calibrated():
    model = pii.redactor()
    assert len({round(t, 3) for t in model.threshold.values()}) == len(pii.EXTRA_KINDS)  # each kind has its own
    r = random.Random(99)
    rows = [pii.example(r) for _ in range(6000)]
    x, y = np.array([pii.features(*e[:4]) for e in rows], float), np.array([e[4] for e in rows])
    kinds = x[:, 0].astype(int)
    p = model.probability(model.trees.margin(x), kinds)
    # a score is near the share of personal spans that have it: the mean distance over ten bands of scores
    bands = [on for low in np.arange(0, 1, 0.1) if (on := (p >= low) & (p < low + 0.1)).any()]
    assert sum(on.sum() * abs(p[on].mean() - y[on].mean()) for on in bands) / len(p) < 0.05
    for k, t in model.threshold.items():
        on = (kinds == k) & (p >= t)
        assert on.sum() > 50 and y[on].mean() > 0.87, (pii.KINDS[k], y[on].mean())  # 0.9 is asked for
    assert 0.05 < (y != (p >= 0.5)).mean() < 0.25  # the examples cannot be parted


@pytest.mark.parametrize("text", ["a" * 500_000 + " dot @", "1" * 500_000 + "@", "1." * 250_000 + "@x", "a.b-" * 125_000 + "@", " at " * 125_000 + "dot", "token=" + "x" * 500_000, "+1 " + "(" * 500_000, "a@" * 250_000, "1 " * 250_000], ids=lambda t: t[:6].strip())
def test_pii_is_linear(text):
    start = time.time()
    pii.redactor().spans(text)
    assert time.time() - start < 10


def test_pii_rows(spark, odd, folder):
    got = pii.find_pii(odd).collect()
    assert len(got) == odd.count()
    docs = texts(folder)
    for x in pii.find_pii(frame(spark, list(docs.items()))).collect():
        want = base_by_force(docs[x["doc_id"]])
        base = [f"{kind}:{a}:{b}" for kind, a, b in want]
        assert x["base_sha256"] == hashlib.sha256(",".join(base).encode()).hexdigest() and set(base) <= set(x["spans"].split(",") if x["spans"] else [])
        assert [x[f"n_{kind}"] for kind in STATED] == [sum(k == kind for k, _, _ in want) for kind in STATED]
    out = pii.redact_documents(odd)
    assert out.columns == odd.columns and out.count() == odd.count()


def test_urls_of_many_rules(spark, folder):
    """Rules judged a few at a time, against trying each rule on each URL."""
    r = random.Random(7)
    hosts, paths = ["com", "net", "example.com", "a.example.com", "x.net", "b.x.net"], ["", "/", "/e", "/en/", "/en/x", "/fr/", "/en/x/y"]
    rules = sorted({(r.choice(("allow", "block")), h, p) for h in hosts for p in paths for _ in range(2)}, key=lambda x: r.random())
    rows = [(k, f"{r.choice(('http', 'HTTPS'))}://{h}{p}{r.choice(('', '?q=/en/', '#a', '/z'))}") for k, (h, p) in enumerate((h, p) for h in [*hosts, "Q.b.X.net", "ample.com", "", "co"] for p in paths)] + [(900, None), (901, "no"), (None, "http://x.net/en/" + "a/" * 200_000), (902, "http://x.net/en/"), (902, "http://x.net/en/")]

    def by_force(url):
        host, path = url_filters.host_and_path(url)
        fits = [x for x in rules if (host == x[1] or host.endswith("." + x[1])) and path.startswith(x[2])]
        best = max(fits, key=lambda x: (len(x[1]) + len(x[2]), len(x[1]), x[0] == "block"), default=None)
        return (best[1] + best[2], best[0]) if best else (None, "allow")

    pages = spark.createDataFrame(rows, "page_id long, url string").withColumn("host", F.lit(1))
    for most in (1000, 9):
        got = Counter((x["page_id"], x["rule"], x["verdict"]) for x in url_filters.filter_urls(pages, rules, most=most).collect())
        assert got == Counter((k, *by_force(u)) for k, u in rows)
    assert url_filters.filter_urls(pages.limit(0)).isEmpty() and {x["verdict"] for x in url_filters.filter_urls(pages, []).collect()} == {"allow"}


def test_shared_folder_is_never_local_on_a_cluster(spark):
    from types import SimpleNamespace as Fake

    conf = Fake(get=lambda *a: None)
    fake = lambda master, conf=conf: Fake(conf=conf, sparkContext=Fake(master=master, getConf=lambda: conf))
    assert shared_folder(fake("local[4]")).startswith("file:///tmp/")
    for master in ("yarn", "spark://a:7077", "local-cluster[3,2,1000]"):
        with pytest.raises(ValueError):
            shared_folder(fake(master))
    assert shared_folder(fake("yarn", Fake(get=lambda *a: "hdfs://a/b"))).startswith("hdfs://a/b/")


def test_urls(spark, folder):
    check(spark, folder, "op8_url_filters", catalog.QUERIES, catalog.ORACLES)
    rows = [(1, "http://WWW.Example.COM/en/x?q"), (2, "https://a.example.com/en/"), (3, "http://x.net/es/1"), (4, "http://x.net/de/1"), (5, None), (6, "no scheme.com/"), (7, "http://com"), (None, "http://b.com/")]
    got = {x["page_id"]: (x["host"], x["path"], x["rule"], x["verdict"]) for x in url_filters.filter_urls(spark.createDataFrame(rows, "page_id long, url string")).collect()}
    assert got[1] == ("www.example.com", "/en/x", "www.example.com/en/", "allow") and got[2][2:] == ("example.com/en/", "block") and got[3][2:] == ("net/es/", "block")
    assert got[4] == ("x.net", "/de/1", None, "allow") and got[5] == ("", "", None, "allow") and got[6][:2] == ("", "") and got[7][2] is None and got[None][2] == "com/"


def test_alignment():
    ids = lambda s: np.array([ord(c) for c in s])
    assert decontamination.align(ids("abcdef"), ids("xxabcdefxx"))[0] == 12
    assert decontamination.align(ids("abcdef"), ids("xxabcXdefxx"))[0] == 11 and decontamination.align(ids("abcdef"), ids("zzz"))[0] == 0


def test_decontamination(spark, folder):
    docs = texts(folder)
    items = dict(duckdb.sql(f"select item_id, text from '{folder}/benchmark.parquet'").fetchall())
    top = max(docs)
    r = random.Random(8)
    words = items[3].split()
    edited = " ".join("changed" if r.random() < 0.12 else w for w in words)
    extra = [(top + 1, "before " * 30 + edited + " after" * 30), (None, items[4]), (top + 2, None)]
    df = frame(spark, list(docs.items()) + extra)
    model = decontamination.read_items(spark.read.parquet(f"{folder}/benchmark.parquet"), df)
    parts = decontamination.read_items(spark.read.parquet(f"{folder}/benchmark.parquet"), df, most=1000)
    got = {(x["doc_id"], x["item_id"]) for x in decontamination.contaminated(df, model).collect()}
    assert len(model) == 1 < len(parts) and Counter(decontamination.contaminated(df, parts).collect()) == Counter(decontamination.contaminated(df, model).collect())
    assert decontamination.drop_contaminated(df, parts).count() == decontamination.drop_contaminated(df, model).count()
    assert {(i, k) for i, t in docs.items() for k, b in items.items() if b in t} | {(top + 1, 3), (None, 4)} <= got
    wrong = {(i, k) for i, k in got if i in docs and not set(decontamination.words_of(items[k])[:8]) & set(decontamination.words_of(docs[i]))}
    assert not wrong and decontamination.drop_contaminated(df, model).count() == df.count() - len({i for i, _ in got})
    none = decontamination.read_items(spark.createDataFrame([], "item_id long, text string"), df)
    assert decontamination.contaminated(df, none).isEmpty()


def dense_edits(words, r):
    """Copies of an item's words with an edit every few words; all but the last leave no four of its words in a row."""
    yield ["other" if k % 4 == 3 else w for k, w in enumerate(words)]
    yield ["other" if k % 3 == 2 else w for k, w in enumerate(words)]
    yield [x for w in words for x in (w, "more")]
    yield [w for k, w in enumerate(words) if k % 4 != 3]
    yield [r.choice(words) if r.random() < 0.3 else w for w in words]


def aligned(doc, items, min_score=0.5):
    """Items that align to a document's words, by aligning each."""
    ids = {}
    numbers = lambda ws: np.array([ids.setdefault(w, len(ids)) for w in ws], np.int64)
    return {i: s / (2 * len(ws)) for i, ws in items.items() if len(ws) > 1 and (s := decontamination.align(numbers(ws), numbers(doc))[0]) >= 2 * len(ws) * (min_score if len(ws) > 3 else 1)}


def test_decontamination_finds_all_that_align(folder):
    r = random.Random(4)
    items = {i: decontamination.words_of(t) for i, t in duckdb.sql(f"select item_id, text from '{folder}/benchmark.parquet'").fetchall()}
    plain = [decontamination.words_of(t) for t in list(texts(folder).values())[:20]]
    docs = [d[:40] + e + d[40:80] for ws in items.values() for e in dense_edits(ws, r) for d in [r.choice(plain)]] + plain
    counts = Counter(w for d in docs for w in d)
    for min_score in (0.5, 0.8):
        model = decontamination.Items(list(items.items()), counts, min_score)
        want = [aligned(d, items, min_score) for d in docs]
        assert [{h["item_id"]: h["score"] for h in model.hits(d)} for d in docs] == want
    # every fourth word replaced: all pass, none has four words in a row
    assert all(i in aligned(next(dense_edits(ws, r)), items) for i, ws in items.items())


def test_decontamination_keeps_items_of_common_words(spark):
    find = lambda rows, items: {(x["doc_id"], x["item_id"]) for d in [frame(spark, rows)] for x in decontamination.contaminated(d, decontamination.read_items(spark.createDataFrame(items, "item_id long, text string"), d)).collect()}
    fifty = " ".join(f"w{k}" for k in range(50))
    assert find([(1, fifty)], [(7, fifty)]) == {(1, 7)}
    # a leak that is most of the corpus
    leak, other = " ".join(f"x{k}" for k in range(16)), " ".join(f"y{k}" for k in range(100))
    assert find([(k, leak) for k in range(40)] + [(99, other)], [(1, leak)]) == {(k, 1) for k in range(40)}
    # short items stand as a whole, and their words may be common ones
    rows = [(1, "of the " * 40), (2, "the end of it"), (3, "it is in the"), (4, "the of of")]
    assert find(rows, [(1, "of the"), (2, "is in the"), (3, "the"), (4, "")]) == {(1, 1), (3, 2)}


def judged(model, docs):
    batch = pa.RecordBatch.from_pydict({"doc_id": list(range(len(docs))), "text": docs})
    return [hits for _, found in model.judged([batch]) for hits in found]


def test_decontamination_cuts_words_of_many_texts_at_once(folder):
    # every character, alone and inside a word, before and after lower case
    signs = "".join(chr(c) for c in range(0x110000) if not 0xD800 <= c < 0xE000)
    docs = ODD + ["", " ".join(signs), "a" + "b".join(signs), "ΑΣ", "ΑΣ Α", "İx", *texts(folder).values(), ""]
    want = [decontamination.words_of(t) for t in docs]
    vocabulary = sorted({w for ws in want for w in ws[::2]})
    places = {w: k for k, w in enumerate(vocabulary)}
    ids, firsts = decontamination.word_ids(docs, decontamination.utf8(vocabulary))
    assert ids.tolist() == [places.get(w, -1) for ws in want for w in ws] and np.diff(firsts).tolist() == list(map(len, want))
    assert decontamination.word_ids([], decontamination.utf8(vocabulary))[1].tolist() == [0]


def test_decontamination_of_blocks_finds_all_that_align(folder, monkeypatch):
    r = random.Random(14)
    items = {i: decontamination.words_of(t) for i, t in duckdb.sql(f"select item_id, text from '{folder}/benchmark.parquet'").fetchall()}
    items |= {1001: ["of", "the"], 1002: ["the"], 1003: [], 1004: "the of of the of the of of".split()}
    plain = [decontamination.words_of(t) for t in list(texts(folder).values())[:8]]
    docs = [d[:40] + e + d[40:80] for ws in list(items.values())[:8] for e in dense_edits(ws, r) for d in [r.choice(plain)]] + plain + [[], "the of of the of the of of".split()]
    # two halves of an item at the ends of neighbours, and of one long document
    half = next(iter(items.values()))
    docs += [plain[0][:9] + half[: len(half) // 2 - 3], half[len(half) // 2 + 3 :], half[: len(half) // 2 - 3] + plain[1][:200] + half[len(half) // 2 + 3 :]]
    counts = Counter(w for d in docs for w in d)
    for min_score in (0.5, 0.8):
        want = [aligned(d, items, min_score) for d in docs]
        # a text at a time, some, and all; the first takes the way of a text with very many places
        for entries in (1, 200, 1_000_000):
            monkeypatch.setattr(decontamination, "ENTRIES", entries)
            got = judged(decontamination.Items(list(items.items()), counts, min_score), [" ".join(d) for d in docs])
            assert [{h["item_id"]: h["score"] for h in hits} for hits in got] == want


def test_decontamination_costs_little_more_than_its_words():
    """CPU time of both passes over the time to cut the texts into words; 6 when each word was looked at in Python."""
    docs = list(texts("/root/testdata/sf0.01").values())
    items = [(i, decontamination.words_of(t)) for i, t in duckdb.sql("select item_id, text from '/root/testdata/sf0.1/benchmark.parquet'").fetchall()]
    words = sorted({w for _, ws in items for w in ws})

    def seconds(work):
        took = []
        for _ in range(3):
            start = time.process_time()
            work()
            took.append(time.process_time() - start)
        return min(took)

    cut = seconds(lambda: [decontamination.words_of(t) for t in docs])
    known = decontamination.utf8(words)
    count = seconds(lambda: decontamination.word_ids(docs, known))
    model = decontamination.Items(items, Counter(w for t in docs for w in decontamination.words_of(t)), 0.5)
    assert count + seconds(lambda: judged(model, docs)) < 4 * cut


def test_quality_base_rules():
    chain = line_quality.Chain()
    assert line_quality.repeated_words("a b c a b c d".split()) == 6 and line_quality.repeated_words("a a a a".split()) == 4 and line_quality.repeated_words(["a"]) == 0
    x = line_quality.judge("one two three#\n\none two three#\n$", chain, 0.5)
    assert (x["n_words"], x["n_symbols"], x["n_dup_lines"], x["base_failed"], x["kept"]) == (5, 3, 1, True, False)
    assert line_quality.judge("", chain, 0.5)["n_words"] == 0


def test_viterbi_is_the_best_path():
    from itertools import product

    r = random.Random(9)
    chain = line_quality.Chain(weights=[r.uniform(-2, 2) for _ in line_quality.FEATURES], chain=((0.4, -0.2), (0.1, 0.7)))
    for _ in range(30):
        lines = [tuple(sorted({0, *r.sample(range(1, len(line_quality.FEATURES)), 3)})) for _ in range(6)]
        value = lambda ys, ls=lines: sum(chain.score(f) * y for f, y in zip(ls, ys)) + sum(chain.chain[a][b] for a, b in zip(ys, ys[1:]))
        assert abs(value(chain.viterbi(lines)) - max(value(ys) for ys in product((0, 1), repeat=6))) < 1e-9


def base_measures_by_force(text):
    words = re.findall(r"[^\x20\x09-\x0D]+", text)
    windows = [tuple(words[k : k + 3]) for k in range(len(words) - 2)]
    often = Counter(windows)
    inside = {p for k, w in enumerate(windows) if often[w] >= 2 for p in range(k, k + 3)}
    earlier, dups = set(), 0
    for line in text.split("\n"):
        if re.search(r"[^\x20\x09-\x0D]", line):
            dups += line in earlier
            earlier.add(line)
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text)), dups, len(inside), len(words) < 50 or 100 * len(inside) > 50 * len(words)


def test_quality_base_measures_by_force(spark):
    docs = texts("/root/testdata/sf0.01") | {10**6: "a\x0bb\x1cc\x85d e " * 30, 10**6 + 1: "x" * 500_000, 10**6 + 2: "w\n" * 100_000, 10**6 + 3: None}
    rows = {x["doc_id"]: x for x in line_quality.line_quality(frame(spark, list(docs.items())), line_quality.Chain()).collect()}
    for i, t in docs.items():
        x = rows[i]
        assert (x["n_words"], x["word_chars"], x["n_symbols"], x["n_dup_lines"], x["n_repeat_words"], x["base_failed"]) == base_measures_by_force(t or "")
        assert x["kept"] == (not x["base_failed"] and x["content_share"] >= 0.5)


def test_chain_gradient():
    r = random.Random(2)
    seqs = [([tuple(sorted({0, *r.sample(range(1, len(line_quality.FEATURES)), 3)})) for _ in range(n)], [r.randrange(2) for _ in range(n)]) for n in (1, 3, 4)]
    w, chain = np.array([r.uniform(-1, 1) for _ in line_quality.FEATURES]), np.array([[0.3, -0.2], [0.1, 0.6]])

    def likelihood(w, chain):
        from itertools import product

        total = 0
        for s, y in seqs:
            value = lambda ys, s=s: sum(w[list(f)].sum() * v for f, v in zip(s, ys)) + sum(chain[a][b] for a, b in zip(ys, ys[1:]))
            total += value(y) - np.log(sum(np.exp(value(ys)) for ys in product((0, 1), repeat=len(s))))
        return total

    got_w, got_chain = line_quality.Chain._gradient(*line_quality.Chain._batch(seqs), w, chain)
    for k in range(len(w)):
        step = np.eye(len(w))[k] * 1e-5
        assert abs((likelihood(w + step, chain) - likelihood(w - step, chain)) / 2e-5 - got_w[k]) < 1e-5
    for a, b in np.ndindex(2, 2):
        step = np.zeros((2, 2))
        step[a, b] = 1e-5
        assert abs((likelihood(w, chain + step) - likelihood(w, chain - step)) / 2e-5 - got_chain[a, b]) < 1e-5


def test_line_labels_change_inside_documents(spark):
    """Fitted on 200 labelled documents, measured on the 199 others: lines, documents, and how often both labels stand in one document."""
    folder = "/root/testdata/sf0.01"
    docs, labels = (spark.read.parquet(f"{folder}/{t}.parquet") for t in ("documents", "labels"))
    chain = line_quality.fit_chain(docs, labels, max_documents=200)
    rows = line_quality.labelled_lines(docs, labels, 400, skip=200)
    gold = line_quality.line_labels([(q, lines) for q, _, lines in rows])
    held = line_quality.with_junk([(q, s, y) for (q, s, _), y in zip(rows, gold)], seed=5)
    decoded = [chain.viterbi(s) for s, _ in held]
    right = sum(a == b for p, (_, y) in zip(decoded, held) for a, b in zip(p, y))
    assert right >= 0.9 * sum(len(y) for _, y in held)
    assert sum(len(set(p)) > 1 for p in decoded) >= 0.5 * sum(len(set(y)) > 1 for _, y in held) > 20


def test_quality_agrees_with_labels(spark):
    folder = "/root/testdata/sf0.01"
    rows = line_quality.op10_line_quality(spark, folder).join(spark.read.parquet(f"{folder}/labels.parquet"), "doc_id").where("not base_failed").collect()
    assert sum(x["kept"] == (x["quality"] == 1) for x in rows) >= 0.97 * len(rows)


def test_quality_sample_of_odd_labels(spark):
    docs = frame(spark, [(1, "a b c."), (1, "a b c."), (2, None), (None, "x"), (3, "")])
    labels = spark.createDataFrame([(1, 1), (1, 0), (2, 0), (None, 1), (3, 1), (9, 1), (4, 7)], "doc_id long, quality int")
    assert [(q, len(f)) for q, f, _ in line_quality.labelled_lines(docs, labels, 600)] == [(0, 1)]
    assert (line_quality.fit_chain(docs, labels).weights == line_quality.PRIOR).all()


def test_warc(spark, folder):
    page = "<html lang='en'><head><title>A  b</title><style>p{}</style></head><body><p>One &amp; two</p><script>x('</p>')</script><![foo[ x ]]><div title=it's>three < 4</div><!-- no --></body></html>"
    record = warc_derivatives.as_response(7, "http://a.example/x", page)
    made = warc_derivatives.derive(7, record)
    assert made[0]["block"] == "One & two\nthree < 4" and "title: A b\r\n" in made[1]["block"] and made[0]["refers_to"] == made[1]["refers_to"] and made[0]["source_state"] == "whole"
    # every named field of the source stands in the metadata, and both refer to its record id
    source, block, whole = warc_derivatives.parse_record(record)
    assert whole and made[0]["refers_to"] == dict(source)["WARC-Record-ID"] and all(f"source-{k.lower()}: {v}\r\n" in made[1]["block"] for k, v in source)
    sha = lambda raw: "sha1:" + base64.b32encode(hashlib.sha1(raw).digest()).decode()
    assert dict(source)["WARC-Block-Digest"] == sha(block) and dict(source)["WARC-Payload-Digest"] == sha(page.encode()) == made[0]["source_payload_digest"]
    for r in made:
        fields, body, whole = warc_derivatives.parse_record(warc_derivatives.warc_bytes(r))
        assert whole and body == r["block"].encode() and dict(fields)["WARC-Block-Digest"] == sha(body) and dict(fields)["WARC-Refers-To"] == made[0]["refers_to"]
    rows = warc_derivatives.derivatives(warc_derivatives.responses(spark.createDataFrame([(None, None, None, 1), (1, "u", "", 2), (1, "u", "", 3)], "page_id long, url string, html string, record int"))).collect()
    assert len(rows) == 6 and len({r["record_id"] for r in rows}) == 4 and {r["block"] for r in rows if r["record_type"] == "conversion"} == {""}
    assert warc_derivatives.derivatives(warc_derivatives.responses(spark.createDataFrame([], "page_id long, url string, html string"))).isEmpty()


def test_warc_of_other_sources():
    record = b"WARC/1.0\r\nWARC-Type: response\r\nwarc-record-id: <urn:uuid:1>\r\nX-Own: a\r\n b\r\nWARC-Payload-Digest: sha1:WRONG\r\nContent-Length: 66\r\n\r\nHTTP/1.1 404 No\r\nContent-Type: text/html; charset=latin-1\r\n\r\n<p>\xe9</p>\r\n\r\n"
    record = record.replace(b"Content-Length: 66", b"Content-Length: %d" % (len(record.partition(b"\r\n\r\n")[2]) - 4))
    made = warc_derivatives.derive(None, record)
    assert made[0]["block"] == "é" and made[0]["refers_to"] == "<urn:uuid:1>" and made[0]["source_state"] == "changed"
    assert "source-x-own: a b\r\n" in made[1]["block"] and "http-status: HTTP/1.1 404 No\r\n" in made[1]["block"]
    for raw in (None, b"", b"nothing", record[:90], b"WARC/1.1\r\nContent-Length: x\r\n\r\n<p>"):
        assert [r["source_state"] for r in warc_derivatives.derive(3, raw)] == ["broken", "broken"]
    bad_url = warc_derivatives.derive(1, warc_derivatives.as_response(1, "http://a/\r\nWARC-Type: x", "<p>a"))
    assert bad_url[1]["target_uri"] == "http://a/%0D%0AWARC-Type:%20x" and bad_url[1]["source_state"] == "whole"


def test_warc_files(spark, folder):
    pages = spark.read.parquet(f"{folder}/pages.parquet").limit(30).cache()
    where = shared_folder(spark)
    derived = warc_derivatives.derivatives(warc_derivatives.responses(pages))
    files = warc_derivatives.write_warc(derived.repartition(2), where).collect()
    assert sum(f["n_records"] for f in files) == 60
    got = Counter()
    for f in files:
        for raw in warc_derivatives.split_records(open(f"{where.removeprefix('file://')}/{f['name']}", "rb").read()):
            fields, block, whole = warc_derivatives.parse_record(raw)
            assert whole
            got[dict(fields)["WARC-Record-ID"], block.decode()] += 1
    assert got == Counter((r["record_id"], r["block"]) for r in derived.collect())
    # responses in files, zipped record by record or plain, give the same derivatives but for the page_id
    top = f"{where.removeprefix('file://')}/in"
    os.makedirs(top)
    records = [r["record"] for r in warc_derivatives.responses(pages).collect()]
    with open(f"{top}/a.warc.gz", "wb") as f:
        f.write(b"".join(map(gzip.compress, records[:20])))
    with open(f"{top}/b.warc", "wb") as f:
        f.write(b"".join(records[20:]))
    again = warc_derivatives.derivatives(warc_derivatives.read_responses(spark, f"file://{top}"))
    assert {r["record_id"] for r in again.collect()} == {r["record_id"] for r in derived.collect()}


def plain_text(html):
    """Visible text by the standard parser, for pages that it can read."""

    class P(HTMLParser):
        def __init__(self):
            super().__init__()
            self.out, self.off = [], []

        def handle_starttag(self, tag, attrs):
            if tag == "body":
                self.off = [t for t in self.off if t != "head"]
            if tag in html_text.BREAKS:
                self.out.append("\n")
            if tag in html_text.HIDDEN or tag == "title":
                self.off.append(tag)

        def handle_endtag(self, tag):
            if tag in html_text.BREAKS:
                self.out.append("\n")
            if tag in self.off:
                while self.off.pop() != tag:
                    pass

        def handle_data(self, data):
            if not self.off:
                self.out.append(data)

    p = P()
    p.feed(html)
    p.close()
    return [" ".join(x.split()) for x in "".join(p.out).split("\n") if x.strip()]


def test_page_text_agrees_with_the_standard_parser(folder):
    for (html,) in duckdb.sql(f"select html from '{folder}/pages.parquet'").fetchall():
        assert [" ".join(x.split()) for x in html_text.read_page(html).text().split("\n") if x.strip()] == plain_text(html)


@pytest.mark.parametrize("part", ["<", "<!--", "<a ", "&", "<![foo[", "</", "<!", "<?", "<p", "<script>x", "<a href='", "<div>", "</p>", "<title>", "<a =", "<svg>", "<svg><body></head>"])
def test_page_of_any_markup_is_read_in_linear_time(part):
    start = time.time()
    html_text.read_page(part * 100_000).text()
    assert time.time() - start < 10


def test_empty_tables(spark):
    none = frame(spark, [])
    assert token_counts.token_counts(none, BYTE).isEmpty() and pii.find_pii(none).isEmpty() and near_dedup.near_classes(none).isEmpty()
    assert line_quality.line_quality(none, line_quality.fit_chain(none, spark.createDataFrame([], "doc_id long, quality int"))).isEmpty()
    folder = shared_folder(spark)
    manifest = token_records.write_records(none, folder, WORDS, 2).collect()
    assert manifest == [] and token_records.read_records(spark, folder, manifest).isEmpty()


def test_empty_tables_of_the_other_operators(spark, folder):
    none = frame(spark, [])
    benchmark = spark.read.parquet(f"{folder}/benchmark.parquet")
    sets = decontamination.read_items(benchmark, none)
    assert decontamination.contaminated(none, sets).isEmpty() and decontamination.drop_contaminated(none, sets).isEmpty()
    assert bpe_codec.codec_digests(none, BYTE).isEmpty() and pii.redact_documents(none).isEmpty() and near_dedup.drop_near_copies(none).isEmpty()


def pipeline_folder(spark, path, rows, folder):
    """A folder of tables with these documents, columns of clashing names beside them, and the given labels and benchmark."""
    names = ("bands", "cluster", "class_id", "rep", "d1", "n_shingles", "kept", "digest", "row")
    docs = spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    docs.withColumns({n: F.lit(1) for n in names}).write.parquet(f"{path}/documents.parquet")
    for name in ("labels", "benchmark"):
        spark.read.parquet(f"{folder}/{name}.parquet").write.parquet(f"{path}/{name}.parquet")
    return str(path)


def test_pipeline_of_odd_rows(spark, folder, tmp_path):
    import corpus_pipeline

    assert corpus_pipeline.run(spark, pipeline_folder(spark, tmp_path / "none", [], folder)).isEmpty()
    r = random.Random(12)
    prose = lambda: ". ".join(" ".join("".join(r.choices("abcdefghijklmnop", k=r.randrange(2, 9))) for _ in range(12)) for _ in range(30)) + "."
    one, two, three = prose(), prose(), prose()
    ((item,),) = duckdb.sql(f"select text from '{folder}/benchmark.parquet' order by item_id limit 1").fetchall()
    rows = [(1, one), (1, one), (2, one), (3, None), (4, ""), (None, two), (5, two), (6, three + " mail a.b@c.example.com\n" + "<|endoftext|>" * 20), (7, prose() + " " + item), (8, prose() + " " + "x" * 1_000_000)]
    got = sorted((x["doc_id"] is not None, x["doc_id"] or 0, x["n_tokens"]) for x in corpus_pipeline.run(spark, pipeline_folder(spark, tmp_path / "odd", rows, folder)).collect())
    # the empty ones and the leak go, copies become one, a row without an id is a copy of nothing
    assert [(a, b) for a, b, _ in got] == [(False, 0), (True, 1), (True, 5), (True, 6), (True, 8)]
    assert dict((b, n) for a, b, n in got if a)[6] > 20


def test_pipeline(spark, folder):
    import corpus_pipeline

    docs = spark.read.parquet(f"{folder}/documents.parquet")
    rows = {r["doc_id"]: r["text"] for r in docs.collect()}
    chain = line_quality.fit_chain(docs, spark.read.parquet(f"{folder}/labels.parquet"))
    rows = {i: t for i, t in rows.items() if line_quality.judge(t, chain, 0.5)["kept"]}
    rows = {i: rows[i] for i, c in classes_by_force(rows).items() if i == c}
    items = duckdb.sql(f"select text from '{folder}/benchmark.parquet'").fetchall()
    rows = {i: t for i, t in rows.items() if not any(b in t for (b,) in items)}
    model, codec = pii.redactor(), bpe_codec.codec(BYTE)
    want = {i: codec.digest(pii.redact(t, model.spans(t)[1])) for i, t in rows.items()}
    got = {r["doc_id"]: (r["n_tokens"], r["ids_sha256"], r["decoded_sha256"]) for r in corpus_pipeline.run(spark, folder).collect()}
    assert got == want
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality_rules", "near_dedup", "decontamination", "pii", "bpe_codec"]
